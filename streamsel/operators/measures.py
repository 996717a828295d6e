"""Accuracy, error bounds and cost."""

from __future__ import annotations

import time
from math import sqrt

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

# ---------------------------------------------------------------- clusters against labels


def contingency(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """cluster, label, n."""
    return assigned.join(truth, "point_id").groupBy("cluster", "label").agg(F.count(F.lit(1)).alias("n"))


def nmi(assigned: DataFrame, truth: DataFrame, norm: str = "max") -> DataFrame:
    """One row: nmi. Entropies come from the contingency table alone; one cluster or one label gives 0."""
    cells = contingency(assigned, truth)
    sizes = cells.agg(F.sum("n").alias("all_n"))
    joint = cells.crossJoin(F.broadcast(sizes))  # one row
    p = F.col("n") / F.col("all_n")

    def entropy(by: str) -> DataFrame:
        one = joint.groupBy(by).agg(F.sum(p).alias("p"))
        return one.agg((-F.sum(F.col("p") * F.log("p"))).alias("h_" + by))

    both = joint.agg((-F.sum(p * F.log(p))).alias("h_both"))
    row = both.crossJoin(entropy("cluster")).crossJoin(entropy("label"))
    a, b = F.col("h_cluster"), F.col("h_label")
    base = {"max": F.greatest(a, b), "min": F.least(a, b), "mean": (a + b) / 2, "sqrt": F.sqrt(a * b)}[norm]
    value = F.when((a < 1e-12) | (b < 1e-12), 0.0).otherwise((a + b - F.col("h_both")) / base)
    return row.select(value.alias("nmi"))


def local_nmi(a: np.ndarray, b: np.ndarray, norm: str = "max") -> float:
    _, i = np.unique(a, return_inverse=True)
    _, j = np.unique(b, return_inverse=True)
    table = np.zeros((i.max() + 1, j.max() + 1))
    np.add.at(table, (i, j), 1 / len(i))
    pa_, pb = table.sum(1), table.sum(0)
    ha, hb = -(pa_ * np.log(pa_)).sum(), -(pb * np.log(pb)).sum()
    if min(ha, hb) < 1e-12:
        return 0.0
    live = table > 0
    mutual = float((table[live] * np.log(table[live] / np.outer(pa_, pb)[live])).sum())
    return mutual / {"max": max(ha, hb), "min": min(ha, hb), "mean": (ha + hb) / 2, "sqrt": sqrt(ha * hb)}[norm]


def mean_nmi(results: DataFrame) -> DataFrame:
    """subset, method, value -> method, subsets, mean_nmi, sd_nmi (of the subsets given)."""
    return results.groupBy("method").agg(F.count("value").alias("subsets"), F.avg("value").alias("mean_nmi"), F.stddev_pop("value").alias("sd_nmi"))


def nmi_ratio(results: DataFrame, base: str) -> DataFrame:
    """setting, method, value -> setting, method, ratio to the method `base` in the same setting."""
    of = results.where(F.col("method") == base).select("setting", F.col("value").alias("of"))
    other = results.where(F.col("method") != base).join(of, "setting")
    return other.select("setting", "method", F.when(F.col("of") != 0, F.col("value") / F.col("of")).alias("ratio"))


def speedup(seconds: DataFrame, of: str) -> DataFrame:
    """n, method, seconds -> n, method, times: how many times as long as `of` each method takes."""
    own = seconds.where(F.col("method") == of).select("n", F.col("seconds").alias("own"))
    return seconds.where(F.col("method") != of).join(own, "n").select("n", "method", (F.col("seconds") / F.col("own")).alias("times"))


def nmi_by_step(assigned: DataFrame, truth: DataFrame, norm: str = "max") -> DataFrame:
    """t, nmi: one value for each timestep of `assigned` (t, point_id, cluster), in one pass."""
    return nmi_of_cells(assigned.join(truth, "point_id").groupBy("t", "cluster", "label").agg(F.count(F.lit(1)).alias("n")), norm)


def nmi_of_many(assigned: DataFrame, truth: DataFrame, norm: str = "max") -> DataFrame:
    """t, nmi: one value for each place in `clusters` of `assigned` (point_id, clusters; -1 is none). Points
    meet their labels once, before their clusters are unfolded."""
    each = assigned.join(truth, "point_id").select("label", F.posexplode("clusters").alias("t", "cluster")).where("cluster >= 0")
    return nmi_of_cells(each.groupBy("t", "cluster", "label").agg(F.count(F.lit(1)).alias("n")), norm)


def nmi_of_cells(cells: DataFrame, norm: str = "max") -> DataFrame:
    """t, nmi from contingency tables (t, cluster, label, n)."""
    sizes = cells.groupBy("t").agg(F.sum("n").alias("all_n"))
    joint = cells.join(sizes, "t").withColumn("p", F.col("n") / F.col("all_n"))

    def entropy(by: str) -> DataFrame:
        return joint.groupBy("t", by).agg(F.sum("p").alias("p")).groupBy("t").agg((-F.sum(F.col("p") * F.log("p"))).alias("h_" + by))

    both = joint.groupBy("t").agg((-F.sum(F.col("p") * F.log("p"))).alias("h_both"))
    row = both.join(entropy("cluster"), "t").join(entropy("label"), "t")
    a, b = F.col("h_cluster"), F.col("h_label")
    base = {"max": F.greatest(a, b), "min": F.least(a, b), "mean": (a + b) / 2, "sqrt": F.sqrt(a * b)}[norm]
    return row.select("t", F.when((a < 1e-12) | (b < 1e-12), 0.0).otherwise((a + b - F.col("h_both")) / base).alias("nmi"))


def win_counts(results: DataFrame, a: str, b: str) -> DataFrame:
    """subset, method, value -> how often each of two methods is ahead."""
    wide = results.groupBy("subset").agg(F.max(F.when(F.col("method") == a, F.col("value"))).alias("a"), F.max(F.when(F.col("method") == b, F.col("value"))).alias("b"))
    return wide.agg(F.count(F.when(F.col("a") > F.col("b"), 1)).alias(f"{a}_wins"), F.count(F.when(F.col("b") > F.col("a"), 1)).alias(f"{b}_wins"), F.count(F.when(F.col("a") == F.col("b"), 1)).alias("ties"))


def wcss(assigned: DataFrame) -> DataFrame:
    return assigned.agg(F.sum("d2").alias("wcss"))


# ---------------------------------------------------------------- weights against weights


def weight_error(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: the Euclidean distance of two weight vectors (a missing weight is 0), and its share."""
    both = a.select("feature_id", F.col("weight").alias("x")).join(b.select("feature_id", F.col("weight").alias("y")), "feature_id", "full")
    x, y = F.coalesce("x", F.lit(0.0)), F.coalesce("y", F.lit(0.0))
    return both.agg(F.sqrt(F.sum((x - y) * (x - y))).alias("error"), (F.sqrt(F.sum((x - y) * (x - y))) / F.sqrt(F.sum(x * x))).alias("relative"))


def topset_overlap(a: DataFrame, b: DataFrame, h: int) -> DataFrame:
    from streamsel.operators.select import top_h

    x, y = top_h(a.select("feature_id", "weight"), h).select("feature_id"), top_h(b.select("feature_id", "weight"), h).select("feature_id")
    return x.intersect(y).agg(F.count(F.lit(1)).alias("shared")).select("shared", (F.col("shared") / (2 * h - F.col("shared"))).alias("jaccard"))


def align_signs(u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """v with its columns' signs set to agree with u's."""
    return v * np.where((u * v).sum(0) < 0, -1.0, 1.0)


def error_chain(u: np.ndarray, s: np.ndarray, u2: np.ndarray, s2: np.ndarray, alpha: float) -> dict[str, float]:
    """The steps from the distance of weights to distances of directions and of scales, each no
    smaller than the one before."""
    u2 = align_signs(u, u2)
    k = len(s)
    ridge = lambda x: np.divide(x, x * x + alpha, out=np.zeros_like(x), where=x * x + alpha > 0)
    d, d2 = ridge(s), ridge(s2)
    return {
        "weights": float(np.linalg.norm(np.abs(u * d).max(1) - np.abs(u2 * d2).max(1))),
        "coefficients": float(np.linalg.norm(u * d - u2 * d2)),
        "split": float(np.linalg.norm((u - u2) * d) + np.linalg.norm(u2 * (d - d2))),
        "bound": float(np.linalg.norm(u - u2) * d.max() + sqrt(k) * np.abs(d - d2).max()),
    }


def spectrum_terms(s_all: np.ndarray, b_s: np.ndarray, k: int, ell: int, alpha: float, m: int, values: np.ndarray | None = None) -> dict[str, float]:
    """Condition, the two ratios, the eigen-gap, needed sketch sizes and the bounds, with a flag for
    whether their conditions hold (constants of order notation taken as 1)."""
    safe = lambda a, b: a / b if b > 1e-300 else np.inf
    y_k, b_k = float((s_all[:k] ** 2).sum()), float((b_s[:k] ** 2).sum())
    norm, tail = float(s_all[0]), float((s_all[k:] ** 2).sum())
    kappa = safe(norm, float(s_all[k - 1]))
    gamma_a = safe(kappa**2 * y_k - b_k, y_k - b_k)
    gamma_b = 1 + safe(2.0, kappa**2 - safe(float(b_s[0]) ** 2, norm**2))
    lam = np.sort(s_all**2 if values is None else values)[::-1]
    gap = float(np.min(lam[:-1] - lam[1:])) if len(lam) > 1 else 0.0
    need = safe(sqrt(m) * kappa**2 * norm**2 * gamma_a * gamma_b * k * tail, gap**2)
    simple = safe(sqrt(m) * norm**2 * tail, gap**2)
    sk = float(b_s[k - 1])
    u_bound = sqrt(2 * gap) / (sqrt(gap + 8 * kappa**2 * norm**2) * sqrt(gap**2 + 16 * kappa**4 * norm**4) + 1e-300)
    u_bound_theorem = sqrt(2) * gap / (sqrt(gap + 8 * kappa**2 * norm**2) * sqrt(gap**2 + 16 * kappa**4 * norm**4) + 1e-300)
    d_bound = safe(sqrt(tail), sk * sk + alpha) * sqrt(gamma_a * gamma_b * k / (ell - k)) if ell > k else np.inf
    total = safe(k * sqrt(tail), sk * sk + alpha) * sqrt(gamma_a * gamma_b / (ell - k)) + safe(float(s_all[k - 1]), float(s_all[k - 1]) ** 2 + alpha) * u_bound_theorem if ell > k else np.inf
    return {"kappa": kappa, "gamma_a": gamma_a, "gamma_b": gamma_b, "gap": gap, "ell_needed": need, "ell_needed_simple": simple, "u_bound": u_bound, "u_bound_theorem": u_bound_theorem, "d_bound": d_bound, "weight_bound": total, "conditions_hold": float(gap > 0 and ell >= need)}


def d_error(s: np.ndarray, s2: np.ndarray, alpha: float) -> tuple[float, float]:
    """Largest difference of ridge scales, and its bound by singular values."""
    d, d2 = s / (s * s + alpha), s2 / (s2 * s2 + alpha)
    return float(np.abs(d - d2).max()), float((np.abs(s - s2) / (s2 * s2 + alpha)).max())


def sketch_error(gram: np.ndarray, state, k: int) -> dict[str, float]:
    """Spectral error of a sketch beside its three bounds."""
    lam = np.sort(np.linalg.eigvalsh(gram))[::-1]
    diff = np.linalg.eigvalsh(gram - state.b @ state.b.T)
    tail = float(np.maximum(lam[k:], 0).sum())
    return {"error": float(np.abs(diff).max()), "least": float(diff.min()), "taken": state.taken, "energy_bound": (float(np.trace(gram)) - float((state.sigma**2).sum())) / state.ell, "tail_bound": tail / (state.ell - k) if state.ell > k else np.inf}


# ---------------------------------------------------------------- cost


def cost_model(spark: SparkSession, grid: DataFrame | list[tuple[int, int, int, int, int]]) -> DataFrame:
    """m, n_t, n, k, ell -> operations and doubles of the streaming and the offline method."""
    df = grid if isinstance(grid, DataFrame) else spark.createDataFrame(grid, "m long, n_t long, n long, k long, ell long")
    return df.select("*", F.greatest(F.col("m") * F.col("n_t") * F.col("ell"), F.col("m") * F.col("ell") * F.col("ell")).alias("step_ops"), (F.col("m") * F.col("ell")).alias("state"), (F.col("m") * F.col("n_t")).alias("working"), (F.col("m") * F.col("n") * F.col("k")).alias("offline_ops"), (F.col("m") * F.col("n")).alias("offline_space"))


def default_ell_of(m: Column, k: Column) -> Column:
    """`sketch.default_ell` of columns."""
    return F.least(F.greatest(F.ceil(F.sqrt(m)), k + 1), m)


def stream_shapes(cells: DataFrame) -> DataFrame:
    """The shape of a stream at each step of `cells` (t, feature, label), one row a point: t, m, n_t, n, k,
    ell - features and points of the step, points so far, labels of the step, and the default ell."""
    step = cells.groupBy("t").agg(F.countDistinct("feature").alias("m"), F.count(F.lit(1)).alias("n_t"), F.countDistinct("label").alias("k"))
    so_far = Window.orderBy("t").rowsBetween(Window.unboundedPreceding, 0)  # one row a step
    return step.select("t", "m", "n_t", F.sum("n_t").over(so_far).alias("n"), "k", default_ell_of(F.col("m"), F.col("k")).alias("ell"))


def feasibility(spark: SparkSession, grid: DataFrame | list[tuple[str, int, int, int]], memory: int) -> DataFrame:
    """name, n, m, ell -> bytes that each method holds at once, and whether they fit."""
    df = grid if isinstance(grid, DataFrame) else spark.createDataFrame(grid, "name string, n long, m long, ell long")
    parts = {"affinity": 8 * F.col("n") * F.col("n"), "offline": 8 * F.col("n") * F.col("m"), "sketch": 8 * F.col("m") * F.col("ell")}
    rows = F.explode(F.array(*[F.struct(F.lit(k).alias("method"), v.alias("bytes")) for k, v in parts.items()])).alias("x")
    return df.select("name", "n", "m", rows).select("name", "n", "m", "x.method", "x.bytes", (F.col("x.bytes") <= memory).alias("fits"))


def timed(run) -> tuple[object, float]:
    start = time.perf_counter()
    out = run()
    return out, time.perf_counter() - start
