"""Regressions on flat embeddings: ridge by normal equations, lasso by coordinate descent and by
least-angle steps, and the closed forms for orthogonal designs.

All take the Gram matrix g = Y Y.T and q = Y A (m x k); the targets themselves are not needed.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def ridge_normal(g: np.ndarray, q: np.ndarray, alpha: float) -> np.ndarray:
    return np.linalg.solve(g + alpha * np.eye(len(g)), q) if alpha else np.linalg.lstsq(g, q, rcond=None)[0]


def lasso_cd(g: np.ndarray, q: np.ndarray, alpha: float, tol: float = 1e-8, most_sweeps: int = 500) -> np.ndarray:
    """One target: minimise x.T g x - 2 q.x + alpha |x|_1 by coordinate steps."""
    x, rest = np.zeros(len(q)), q.copy()
    size = np.diag(g)
    for _ in range(most_sweeps):
        moved = 0.0
        for i in np.flatnonzero(size > 0):
            old = x[i]
            pull = rest[i] + size[i] * old
            new = np.sign(pull) * max(abs(pull) - alpha / 2, 0.0) / size[i]
            if new != old:
                rest -= g[:, i] * (new - old)
                x[i] = new
                moved = max(moved, abs(new - old))
        if moved < tol:
            break
    return x


def lasso_kkt(g: np.ndarray, q: np.ndarray, alpha: float, x: np.ndarray) -> float:
    """How far x is from being optimal."""
    pull = q - g @ x
    on, off = x != 0, x == 0
    return max(float(np.abs(pull[on] - np.sign(x[on]) * alpha / 2).max(initial=0)), float((np.abs(pull[off]) - alpha / 2).max(initial=0)), 0.0)


def solved(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """x with a x = b; the least one of those that come nearest where `a` is singular."""
    try:
        x = np.linalg.solve(a, b)
        if np.abs(a @ x - b).max(initial=0) < 1e-9:
            return x
    except np.linalg.LinAlgError:
        pass
    return np.linalg.lstsq(a, b, rcond=None)[0]


def lars_path(g: np.ndarray, q: np.ndarray, most_nonzero: int) -> np.ndarray:
    """Lasso path by least-angle steps until `most_nonzero` coefficients are active."""
    m = len(q)
    x, active, pull = np.zeros(m), [], q.copy()
    banned: set[int] = set()
    for _ in range(8 * most_nonzero + 8):
        top = np.abs(pull)
        level = top[active].max() if active else top.max()
        if level < 1e-10:
            break
        free = np.ones(m, bool)
        free[active] = False
        free[list(banned)] = False
        outside = np.flatnonzero(free)
        if not active:
            first = int(outside[top[outside].argmax()])
            active.append(first)
            outside = outside[outside != first]
        sign = np.sign(pull[active])
        way = solved(g[np.ix_(active, active)], sign)
        slope = g[:, active] @ way
        step, event, who = level, "end", -1
        num = np.stack([level - pull[outside], level + pull[outside]], 1)
        den = np.stack([1 - slope[outside], 1 + slope[outside]], 1)
        far = np.divide(num, den, out=np.full(num.shape, np.inf), where=den > 1e-12)
        far[far <= 1e-12] = np.inf
        if far.size and far.min() < step:
            step, event, who = float(far.min()), "in", int(outside[far.min(1).argmin()])
        for n, i in enumerate(active):
            if way[n] and 1e-12 < -x[i] / way[n] < step:
                step, event, who = -x[i] / way[n], "out", i
        if event == "in" and len(active) >= most_nonzero:
            x[active] += step * way
            break
        x[active] += step * way
        pull = q - g @ x
        if event == "end":
            break
        if event == "in":
            active.append(who)
        else:
            x[who] = 0.0
            active.remove(who)
    return x


def conjugate_ridge(product, q: np.ndarray, alpha: float, tol: float = 1e-10, most: int = 500) -> np.ndarray:
    """Ridge for all targets by conjugate gradients; `product` maps x (m x k) to g x, so g need not exist."""
    x, rest = np.zeros_like(q), q.copy()
    way, size = rest.copy(), (rest * rest).sum(0)
    stop = tol * np.maximum(size, 1e-300)
    for _ in range(most):
        if (size <= stop).all():
            break
        pushed = product(way) + alpha * way
        bend = (way * pushed).sum(0)
        step = np.divide(size, bend, out=np.zeros_like(size), where=bend > 0)
        x, rest = x + step * way, rest - step * pushed
        new = (rest * rest).sum(0)
        way, size = rest + np.divide(new, size, out=np.zeros_like(new), where=size > 0) * way, new
    return x


def regress(points: DataFrame, targets: DataFrame, m: int, alpha: float, p: int = 2, gram_features: int = 4_096) -> np.ndarray:
    """Coefficients (m x k) of any targets (point_id, v array<double>) on the points: ridge (p = 2, with
    alpha 0 unregularised) or lasso (p = 1). Two summed matrices leave the workers, Y A and, up to
    `gram_features` features, Y Y.T; beyond that ridge runs on products with the points."""
    from streamsel.operators.distributed import _summed, feature_gram

    if p not in (1, 2):
        raise ValueError("p is 1 or 2")
    first = targets.select(F.size("v").alias("k")).head()
    if first is None:
        return np.zeros((m, 0))
    k = first["k"]
    joined = points.join(targets.select("point_id", F.col("v").alias("_v")), "point_id")
    # a target is appended to its point as features m, m + 1, ..., so one pass sums Y A
    wide = joined.select("point_id", F.concat("idx", F.sequence(F.lit(m), F.lit(m + k - 1))).cast("array<int>").alias("idx"), F.concat("val", "_v").alias("val"))
    q = _summed(wide, lambda y: y[:m] @ y[m:].T, m + k, k)
    if p == 1:
        x = lasso_targets(points.sparkSession, feature_gram(points, m), q, alpha=alpha).toPandas()
        out = np.zeros((m, k))
        out[x["feature_id"], x["h"]] = x["x"]
        return out
    if m <= gram_features:
        return ridge_normal(feature_gram(points, m), q, alpha)
    spark = points.sparkSession

    def product(x: np.ndarray) -> np.ndarray:
        shared = spark.sparkContext.broadcast(x)
        out = _summed(points, lambda y: y @ (y.T @ shared.value), m, x.shape[1])
        shared.destroy()
        return out

    return conjugate_ridge(product, q, alpha, most=100)


def lasso_targets(spark: SparkSession, g: np.ndarray, q: np.ndarray, alpha: float | None = None, most_nonzero: int | None = None) -> DataFrame:
    """h, feature_id, x: all targets, one task each; the Gram matrix (m x m, checked by the caller) is broadcast."""
    shared = spark.sparkContext.broadcast((g, q))

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        gram, right = shared.value
        h = int(frame["h"].iloc[0])
        x = lasso_cd(gram, right[:, h], alpha) if most_nonzero is None else lars_path(gram, right[:, h], most_nonzero)
        return pd.DataFrame({"h": h, "feature_id": np.arange(len(x)), "x": x})

    heads = spark.range(q.shape[1]).select(F.col("id").cast("int").alias("h"))
    return heads.repartition(max(q.shape[1], 1), "h").groupBy("h").applyInPandas(one, "h int, feature_id int, x double")


def orthogonal_lasso(xhat: Column, alpha: float) -> Column:
    return F.sign(xhat) * F.greatest(F.abs(xhat) - alpha / 2, F.lit(0.0))


def orthogonal_ridge(xhat: Column, alpha: float) -> Column:
    return xhat / (1 + alpha)


def coefficients_frame(spark: SparkSession, x: np.ndarray) -> DataFrame:
    return spark.createDataFrame(pd.DataFrame({"feature_id": np.arange(len(x)), "x": [row.tolist() for row in x]}), "feature_id int, x array<double>")


def score_max_frame(coefficients: DataFrame) -> DataFrame:
    """feature_id, weight: the largest absolute coefficient over the targets."""
    return coefficients.select("feature_id", F.array_max(F.transform("x", lambda v: F.abs(v))).alias("weight"))
