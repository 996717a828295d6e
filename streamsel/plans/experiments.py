"""The experiments, on the given tables. Each returns rows (workload, method, params, metric, value).

Defaults are the published grids (the text sets of `accuracy_by_h` are an argument); QUICK holds the
smaller ones that the registered queries run. No method is left out of them."""

from __future__ import annotations

import warnings

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.functions import points as P
from streamsel.operators import baselines, measures, select
from streamsel.operators import distributed as D
from streamsel.operators.affinity import RandomFourier, fourier_dimension, knn_by_blocks
from streamsel.operators.local import eig_descending, thin
from streamsel.operators.sketch import FixedAlpha, RelativeAlpha, SketchSelector, SketchState, default_ell, ridge_from_svd, score_max
from streamsel.plans import selection
from streamsel.sources.tables import table, written

Rows = list[tuple[str, str, dict, str, float]]


#: k-means of the quick grids: 12 starts, 15 rounds.
BRIEF = {"restarts": 12, "rounds": 15}
#: Smaller grids, by experiment, on whole tables.
QUICK: dict[str, dict] = {
    "lasso_ridge": {"subsets": 6, "m": 200, "h": 60, **BRIEF},
    "alpha_sweep": {"exponents": (-4, 3, 10), "subsets": 1, "m": 300, "h": 100, **BRIEF},
    "accuracy_by_h": {"hs": (100, 400), "m": 600, "kinds": ("lang", "role"), **BRIEF},
    "images": {"raw_hs": (16, 64), "mapped_hs": (25, 200), **BRIEF},
    "scaling": {"most_points": 2_000},
    "set_timings": {"m": 600, "k": 4},
    "drifting": {"m": 300, "hs": (100,), "frozen_h": 100, "n_t": 250, "every": 20, **BRIEF},
    "batch_sizes": {"sizes": (50, 250, 1_000), "hs": (100, 200), "m": 300, **BRIEF},
    "retention": {"gs": (1, 2, 4), "hs": (50, 100), "m": 600, **BRIEF},
    "label_kinds": BRIEF,
    "labelled_part": BRIEF,
}


def spread(points: DataFrame) -> DataFrame:
    """In as many partitions as tasks run at once, at least: a table in one file would be one task's."""
    return points.repartition(max(points.sparkSession.sparkContext.defaultParallelism, points.rdd.getNumPartitions()))


def text_set(spark, sf_dir: str, m: int, name: str = "documents", id_col: str = "doc_id", n_t: int = 250) -> tuple[DataFrame, int]:
    """Unit points of a text table with timesteps, written once, and the number of features found."""
    docs = table(spark, sf_dir, name)
    if id_col not in docs.columns:
        docs = docs.withColumn(id_col, F.col("conv_id") * 1000 + F.col("turn"))
    docs = docs.select(id_col, "text")
    # words are found once; a row is a point, so pairs of point and word need no shuffle
    split = written(docs.select(F.col(id_col).cast("long").alias("point_id"), P.words(F.col("text")).alias("words")), "words")
    vocab = written(P.vocabulary(split.select(F.explode(F.array_distinct("words")).alias("word")), m), "vocabulary")
    size = vocab.count()
    points = written(spread(P.text_points(docs, vocab, id_col, "text", split=split)), "points")
    return points.withColumn("t", F.floor(F.col("point_id") / n_t)), size


def text_sets(spark, sf_dir: str, m: int):
    """`text_set` by the kind of label. Kinds of one table have one set, made once."""
    made: dict[tuple[str, str], tuple[DataFrame, int]] = {}

    def of(kind: str) -> tuple[DataFrame, int]:
        if SETS[kind] not in made:
            made[SETS[kind]] = text_set(spark, sf_dir, m, *SETS[kind])
        return made[SETS[kind]]

    return of


def label_set(spark, sf_dir: str, kind: str) -> tuple[DataFrame, int]:
    """point_id, label, and the number of classes."""
    if kind in ("lang", "source"):
        truth = table(spark, sf_dir, "documents", "doc_id", kind).select(F.col("doc_id").alias("point_id"), F.col(kind).alias("label"))
    elif kind in ("quality", "toxic"):
        truth = table(spark, sf_dir, "labels", "doc_id", kind).select(F.col("doc_id").alias("point_id"), F.col(kind).cast("string").alias("label"))
    else:
        truth = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("point_id"), F.col("role").alias("label"))
    return truth, truth.agg(F.countDistinct("label").alias("k")).head()["k"]


def clusterings(points: DataFrame, truth: DataFrame, m: int, k: int, of: list[baselines.Clustering], restarts: int = 100, rounds: int = 100, seed: int = 0) -> list[float]:
    """NMI of k-means in each setting; all settings share the passes over the points."""
    some = written(points.join(truth.select("point_id"), "point_id", "left_semi"), "labelled")
    centres = baselines.kmeans_many(some, m, k, of, restarts, rounds, seed)
    found = {r["t"]: r["nmi"] for r in measures.nmi_of_many(baselines.assign_many(some, m, of, centres), truth).collect()}
    return [float(found.get(n) or 0.0) for n in range(len(of))]


def on_best(weights: np.ndarray, h: int, upto: int | None = None) -> baselines.Clustering:
    """Points on the h features of largest weight; those without any of them are left out."""
    return baselines.Clustering(np.lexsort((np.arange(len(weights)), -weights))[:h], upto)


def sketched(points: DataFrame, m: int, k: int, ell: int | None = None) -> SketchState:
    """The sketch after all steps; it does not depend on alpha, so one serves a whole sweep."""
    state = SketchState(m, default_ell(m, k) if ell is None else ell)
    for _, idx, val in selection.step_points(points):
        state.absorb_points(idx, val)
    return state


def sketch_of(points: DataFrame, m: int, k: int, ell: int | None = None, alpha=RelativeAlpha(3)) -> np.ndarray:
    with warnings.catch_warnings():
        warnings.simplefilter("ignore")
        SketchSelector(m, k, ell, alpha)  # checks k against ell
    return sketched(points, m, k, ell).weights(k, alpha)


def shuffled(points: DataFrame, n_t: int) -> DataFrame:
    return points.withColumn("t", F.floor(F.pmod(F.col("point_id") * 7919 + 13, F.lit(10007)) / n_t))


#: Text sets: the table, its id and the kind of label.
SETS = {"lang": ("documents", "doc_id"), "source": ("documents", "doc_id"), "quality": ("documents", "doc_id"), "role": ("conversations", "conv_turn")}


def ratios(spark, workload: str, found: Rows, base: str) -> Rows:
    """NMI of every method as a share of that of `base` in the same setting."""
    rows = [(repr(sorted(p.items())), m, float(v)) for _, m, p, x, v in found if x == "nmi" and "kmeans" not in m]
    names = {repr(sorted(p.items())): p for _, _, p, x, _ in found if x == "nmi"}
    got = measures.nmi_ratio(spark.createDataFrame(rows, "setting string, method string, value double"), base).where("ratio IS NOT NULL")
    return [(workload, f"{r['method']}/{base}", names[r["setting"]], "nmi_ratio", r["ratio"]) for r in got.collect()]


def means(spark, workload: str, rows: list[tuple[str, str, float]], params: dict) -> Rows:
    """Mean and deviation of NMI over subsets (subset, method, value)."""
    got = measures.mean_nmi(spark.createDataFrame(rows, "subset string, method string, value double")).collect()
    return [(workload, r["method"], {**params, "subsets": r["subsets"]}, x, r[x]) for r in got for x in ("mean_nmi", "sd_nmi")]


def lasso_ridge(spark, sf_dir: str, subsets: int = 45, m: int = 2_000, h: int = 200, restarts: int = 100, rounds: int = 100) -> Rows:
    """Lasso against ridge in the prototype, on seeded halves of three text sets: NMI and seconds of
    each subset, their means, and which method is ahead how often."""
    out: Rows = []
    values: list[tuple[str, str, float]] = []
    sets = text_sets(spark, sf_dir, m)
    for kind in ("lang", "quality", "role"):
        points, size = sets(kind)
        truth, k = label_set(spark, sf_dir, kind)
        for s in range(subsets // 3):
            some = written(points.where(F.pmod(F.xxhash64("point_id", F.lit(s)), F.lit(2)) == 0), "subset")
            timed = {method: measures.timed(lambda p=p, some=some, size=size, k=k: selection.offline_weights(some, size, k, FixedAlpha(0.1 if p == 1 else 1.0), p)) for method, p in (("lasso", 1), ("ridge", 2))}
            nmis = clusterings(some, truth, size, k, [on_best(w, h) for w, _ in timed.values()], restarts, rounds)
            for (method, (_, seconds)), value in zip(timed.items(), nmis, strict=True):
                params = {"set": kind, "subset": s}
                out += [("lasso_ridge", method, params, "nmi", value), ("lasso_ridge", method, params, "seconds", seconds)]
                values.append((f"{kind}/{s}", method, value))
    out += means(spark, "lasso_ridge", values, {})
    wins = measures.win_counts(spark.createDataFrame(values, "subset string, method string, value double"), "lasso", "ridge").head().asDict()
    return out + [("lasso_ridge", "lasso against ridge", {}, name, n) for name, n in wins.items()]


def alpha_sweep(spark, sf_dir: str, exponents=tuple(range(-4, 11)), subsets: int = 30, kinds=tuple(SETS), m: int = 2_000, h: int = 1_000, restarts: int = 100, rounds: int = 100) -> Rows:
    """Mean NMI over seeded halves of each text set by the exponent of alpha."""
    out: Rows = []
    sets = text_sets(spark, sf_dir, m)
    halves: dict[tuple, DataFrame] = {}
    states: dict[tuple, SketchState] = {}  # a sketch depends on k by its size only
    for kind in kinds:
        points, size = sets(kind)
        truth, k = label_set(spark, sf_dir, kind)
        ell = default_ell(size, k)
        values: dict[int, list] = {i: [] for i in exponents}
        for s in range(subsets):
            half = (SETS[kind], s)
            if half not in halves:
                halves[half] = written(points.where(F.pmod(F.xxhash64("point_id", F.lit(s)), F.lit(2)) == 0), "subset")
            some = halves[half]
            if (half, ell) not in states:
                states[half, ell] = sketched(some, size, k, ell)
            state = states[half, ell]
            nmis = clusterings(some, truth, size, k, [on_best(state.weights(k, RelativeAlpha(i)), h) for i in exponents], restarts, rounds)
            for i, value in zip(exponents, nmis, strict=True):
                values[i].append((str(s), "sketch", value))
        for i in exponents:
            out += means(spark, "alpha_sweep", values[i], {"set": kind, "i": i})
    return out


def accuracy_by_h(spark, sf_dir: str, hs=tuple(range(200, 2_401, 200)), m: int = 30_000, kinds=("lang",), most_points: int | None = None, restarts: int = 100, rounds: int = 100) -> Rows:
    """All methods on text sets of any size, and clustering on all features. Only where `most_points` is given
    does a row of bytes, as in `scaling`, stand for the batch comparators on more points."""
    out: Rows = []
    for kind in kinds:
        points, size = text_set(spark, sf_dir, m, *SETS[kind])
        truth, k = label_set(spark, sf_dir, kind)
        own = {"set": kind} if len(kinds) > 1 else {}
        long = written(P.unpack(points), "cells").select("point_id", "feature_id", "value")
        weights = {"sketch": sketch_of(shuffled(points, 250), size, k), "offline_ridge": selection.offline_weights(points, size, k)}
        n = points.count()
        if most_points is None or n <= most_points:
            near = written(knn_by_blocks(points, size), "neighbours")
            weights["laplacian"] = scores(baselines.laplacian_score(long, directed=near), size)
            weights["multicluster_lasso"] = baselines.multicluster_lasso(points, long, size, k, min(max(hs), size), most_points=most_points, directed=near)
        else:
            out += [("accuracy_by_h", x, {**own, "n": n, "infeasible": True}, "bytes", 8.0 * n * n) for x in ("laplacian", "multicluster_lasso")]
        weights["laplacian_cosine"] = scores(baselines.laplacian_score_cosine(long, D.feature_gram(points, size) if size <= D.GRAM_FEATURES else None), size)
        found: Rows = []
        settings = [(method, h, on_best(w, h)) for h in sorted({min(h, size) for h in hs}) for method, w in weights.items()]
        settings.append(("kmeans_all", size, baselines.Clustering()))
        nmis = clusterings(points, truth, size, k, [x[2] for x in settings], restarts, rounds)
        found += [("accuracy_by_h", method, {**own, "h": h}, "nmi", value) for (method, h, _), value in zip(settings, nmis, strict=True)]
        centres = baselines.coreset_centres(points, size, k, 400)
        found.append(("accuracy_by_h", "kmeans_coreset", {**own, "h": size}, "nmi", float(measures.nmi(baselines.assign(points, centres), truth).head()["nmi"])))
        out += found + ratios(spark, "accuracy_by_h", found, "offline_ridge")
        if "multicluster_lasso" in weights:
            out += [x for x in ratios(spark, "accuracy_by_h", found, "multicluster_lasso") if x[1].startswith("sketch/")]
    return out


def scores(frame: DataFrame, m: int) -> np.ndarray:
    """Weights of a score table by feature; a feature without a score comes last."""
    out = np.full(m, -np.inf)
    for r in frame.toLocalIterator():
        out[r["feature_id"]] = -np.inf if r["score"] is None else r["weight"]
    return out


def images(spark, sf_dir: str, raw_hs=tuple(range(8, 65, 8)), mapped_hs=tuple(range(25, 201, 25)), most_points: int = baselines.MOST_POINTS, restarts: int = 100, rounds: int = 100) -> Rows:
    """Vectors, raw and through the random Gaussian map, with every method."""
    rows = table(spark, sf_dir, "embeddings")
    truth = rows.select(F.col("vec_id").alias("point_id"), F.col("label").cast("string").alias("label"))
    k = truth.agg(F.countDistinct("label").alias("k")).head()["k"]
    raw = written(spread(P.l2_normalize(P.dense_points(rows, "vec_id", "embedding"))).withColumn("t", F.floor(F.col("point_id") / 250)), "points")
    n = raw.count()
    d = fourier_dimension(n, k)
    mapped = written(P.l2_normalize(RandomFourier(64, d, seed=1).map(raw)), "points")
    out: Rows = []
    for name, points, m, hs in (("raw", raw, 64, raw_hs), ("fourier", mapped, d, mapped_hs)):
        weights = {"sketch": sketch_of(points, m, min(k, m - 1), min(m, 2 * default_ell(m, k))), "offline_ridge": selection.offline_weights(points, m, min(k, m))}
        if n <= most_points:
            long = written(P.unpack(points), "cells").select("point_id", "feature_id", "value")
            near = written(knn_by_blocks(points, m), "neighbours")
            weights["laplacian"] = scores(baselines.laplacian_score(long, directed=near), m)
            weights["multicluster_lasso"] = baselines.multicluster_lasso(points, long, m, k, min(max(hs), m), most_points=most_points, directed=near)
        else:
            out += [("images", x, {"space": name, "n": n, "infeasible": True}, "bytes", 8.0 * n * n) for x in ("laplacian", "multicluster_lasso")]
        found: Rows = []
        settings = [(method, h, on_best(w, h)) for h in sorted({min(h, m) for h in hs}) for method, w in weights.items()]
        settings.append(("kmeans_all", m, baselines.Clustering()))
        nmis = clusterings(points, truth, m, k, [x[2] for x in settings], restarts, rounds)
        found += [("images", method, {"space": name, "h": h}, "nmi", value) for (method, h, _), value in zip(settings, nmis, strict=True)]
        centres = baselines.coreset_centres(points, m, k, 400)
        found.append(("images", "kmeans_coreset", {"space": name, "h": m}, "nmi", float(measures.nmi(baselines.assign(points, centres), truth).head()["nmi"])))
        out += found + ratios(spark, "images", found, "offline_ridge")
    return out


def relational_points(spark, sf_dir: str) -> tuple[DataFrame, int]:
    """Order lines as one-hot unit points, for scaling."""
    from streamsel.queries.points_queries import RELATIONAL, relational_rows

    rows = relational_rows(spark, sf_dir).withColumn("point_id", F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"))
    long, feats = P.onehot_long(rows, "point_id", RELATIONAL)
    points = P.l2_normalize(P.pack(long.groupBy("point_id", "feature_id").agg(F.sum("value").alias("value"))))
    return written(points, "points"), feats.count()


def comparators(points: DataFrame, m: int, k: int, ell: int, most_points: int, offline: str = "auto") -> tuple[dict[str, float], int]:
    """Seconds to weights (clustering not counted) of every method that can hold so many points."""
    n = points.count()
    seconds = {"sketch": measures.timed(lambda: selection.final_weights(points, m, k, ell))[1], "offline_ridge": measures.timed(lambda: selection.offline_weights(points, m, k, method=offline))[1]}
    if n <= most_points:
        long = written(P.unpack(points), "cells").select("point_id", "feature_id", "value")

        def near():
            return written(knn_by_blocks(points, m), "neighbours")

        seconds["laplacian"] = measures.timed(lambda: scores(baselines.laplacian_score(long, directed=near()), m))[1]
        seconds["multicluster_lasso"] = measures.timed(lambda: baselines.multicluster_lasso(points, long, m, k, min(200, m), most_points=most_points, directed=near()))[1]
    return seconds, n


def timed_rows(spark, workload: str, seconds: dict[str, float], n: int, params: dict) -> Rows:
    """Seconds of each method, and how many times as long as the sketch it takes; bytes of the
    affinities where the methods that need them were not run."""
    out: Rows = [(workload, method, {**params, "n": n}, "seconds", value) for method, value in seconds.items()]
    frame = spark.createDataFrame([(n, method, float(value)) for method, value in seconds.items()], "n long, method string, seconds double")
    out += [(workload, f"{r['method']}/sketch", {**params, "n": n}, "times", r["times"]) for r in measures.speedup(frame, "sketch").collect()]
    if "multicluster_lasso" not in seconds:
        out.append((workload, "affinity methods", {**params, "n": n, "infeasible": True}, "bytes", 8.0 * n * n))
    return out


def scaling(spark, sf_dir: str, shares=(16, 4, 1), k: int = 10, most_points: int = baselines.MOST_POINTS) -> Rows:
    """Seconds for weights by n; methods that hold affinities run up to `most_points`."""
    points, m = relational_points(spark, sf_dir)
    out: Rows = []
    for share in shares:
        some = written(points.where(F.pmod("point_id", F.lit(share)) == 0), "points")
        seconds, n = comparators(some, m, k, default_ell(m, k), most_points, "subspace")
        out += timed_rows(spark, "scaling", seconds, n, {"m": m})
    return out


def set_timings(spark, sf_dir: str, m: int = 20_000, k: int = 20, most_points: int = baselines.MOST_POINTS) -> Rows:
    """Seconds to weights on one text set and one set of vectors, with the comparators."""
    points, size = text_set(spark, sf_dir, m, n_t=1_000)
    seconds, n = comparators(points, size, k, default_ell(size, k), most_points, "subspace")
    out = timed_rows(spark, "set_timings", seconds, n, {"set": "documents", "m": size})
    rows = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    vectors = written(spread(P.l2_normalize(P.dense_points(rows, "vec_id", "embedding"))), "points")
    seconds, n = comparators(vectors, 64, 10, 32, most_points)
    return out + timed_rows(spark, "set_timings", seconds, n, {"set": "embeddings", "m": 64})


def stream_of(spark, sf_dir: str, order: str, m: int, n_t: int) -> tuple[DataFrame, int, DataFrame, int]:
    """A stream in one of four orders (points with t, number of features, truth, classes): documents by
    language or with the larger class first, events by ts, orders by o_orderdate."""
    if order in ("lang", "class_size"):
        points, size = text_set(spark, sf_dir, m)
        truth, k = label_set(spark, sf_dir, "lang")
        sizes = truth.groupBy("label").agg(F.count(F.lit(1)).alias("n"))  # one row a class
        first = F.col("label") if order == "lang" else -F.col("n")
        placed = points.drop("t").join(truth, "point_id").join(F.broadcast(sizes), "label").select("point_id", "idx", "val", F.struct(first.alias("c"), "label", "point_id").alias("place"))
    else:
        if order == "ts":
            rows = table(spark, sf_dir, "events")
            rows = rows.select(F.col("event_id").alias("point_id"), "ts", F.get_json_object("props", "$.k").alias("k"), F.hour("ts").alias("hour"), F.floor(F.log1p(F.abs("value"))).alias("size"), F.col("event_type").alias("label"))
            columns = ["k", "hour", "size"]
        else:
            who = table(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
            rows = table(spark, sf_dir, "orders").join(who, F.col("o_custkey") == F.col("c_custkey"), "left")
            rows = rows.select(F.col("o_orderkey").alias("point_id"), F.col("o_orderdate").alias("ts"), "o_orderpriority", "c_nationkey", "c_mktsegment", F.floor(F.log1p(F.abs("o_totalprice"))).alias("size"), F.col("o_orderstatus").alias("label"))
            columns = ["o_orderpriority", "c_nationkey", "c_mktsegment", "size"]
        long, feats = P.onehot_long(rows, "point_id", columns)
        size = feats.count()
        truth = rows.select("point_id", "label")
        k = truth.agg(F.countDistinct("label").alias("k")).head()["k"]
        points = P.l2_normalize(P.pack(long))
        placed = points.join(rows.select("point_id", "ts"), "point_id").select("point_id", "idx", "val", F.struct("ts", "point_id").alias("place"))
    return written(P.timesteps(placed, "place", n_t).drop("place"), "stream"), size, truth, k


def drifting(spark, sf_dir: str, orders=("lang", "class_size", "ts", "o_orderdate"), m: int = 2_000, hs=(200, 400, 800), frozen_h: int = 200, first_points: int = 2_000, n_t: int = 1_000, every: int = 1, restarts: int = 100, rounds: int = 100) -> Rows:
    """Streams in order of time or class: NMI at every step (or each `every`-th) on the points up to it,
    for selection that adapts and for a subset frozen after the first points."""
    out: Rows = []
    for order in orders:
        stream, size, truth, k = stream_of(spark, sf_dir, order, m, n_t)
        k = min(k, size)
        weights: dict[int, np.ndarray] = {}
        state = SketchState(size, default_ell(size, k))
        steps = []
        for t, idx, val in selection.step_points(stream):
            state.absorb_points(idx, val)
            steps.append(t)
            if t % every == every - 1:
                weights[t] = state.weights(k, RelativeAlpha(3))
        weights[steps[-1]] = state.weights(k, RelativeAlpha(3))
        early = sketch_of(stream.orderBy("t", "point_id").limit(first_points), size, k)
        schemes = {("adaptive", h): weights for h in sorted({min(h, size) for h in hs})}
        schemes["frozen", min(frozen_h, size)] = dict.fromkeys(weights, early)
        settings = [(scheme, h, t, on_best(w, h, t)) for (scheme, h), by_step in schemes.items() for t, w in by_step.items()]
        nmis = clusterings(stream, truth, size, k, [x[3] for x in settings], restarts, rounds)
        out += [("drifting", scheme, {"order": order, "h": h, "t": t}, "nmi", value) for (scheme, h, t, _), value in zip(settings, nmis, strict=True)]
        h = min(frozen_h, size)
        last = weights[steps[-1]]
        top = [set(np.lexsort((np.arange(size), -w))[:h].tolist()) for w in (last, early)]
        out.append(("drifting", "adaptive/frozen", {"order": order, "h": h}, "overlap", len(top[0] & top[1])))
    return out


def batch_sizes(spark, sf_dir: str, sizes=(1, 100, 250, 500, 1_000, 2_000, 5_000), hs=tuple(range(200, 1_001, 200)), m: int = 2_000, restarts: int = 100, rounds: int = 100) -> Rows:
    points, size = text_set(spark, sf_dir, m)
    truth, k = label_set(spark, sf_dir, "lang")
    settings = []
    for n_t in sizes:
        w = sketch_of(points.withColumn("t", F.floor(F.col("point_id") / n_t)), size, k)
        settings += [(n_t, h, on_best(w, h)) for h in sorted({min(h, size) for h in hs})]
    nmis = clusterings(points, truth, size, k, [x[2] for x in settings], restarts, rounds)
    return [("batch_sizes", "sketch", {"n_t": n_t, "h": h}, "nmi", value) for (n_t, h, _), value in zip(settings, nmis, strict=True)]


def retention(spark, sf_dir: str, gs=(1, 2, 3, 4), hs=tuple(range(200, 1_001, 200)), m: int = 4_000, restarts: int = 100, rounds: int = 100) -> Rows:
    """Keeping only g * h features a step, against keeping all."""
    points, size = text_set(spark, sf_dir, m)
    points = written(shuffled(points, 250), "points")
    truth, k = label_set(spark, sf_dir, "lang")
    weights = written(selection.stream_weights(points, size, k), "weights")
    last = weights.agg(F.max("t").alias("t")).head()["t"]
    final = np.zeros(size)
    for r in weights.where(F.col("t") == last).toLocalIterator():
        final[r["feature_id"]] = r["weight"]
    cells = P.unpack(points).select("t", "point_id", "feature_id", "value")
    out: Rows = []
    settings: dict[tuple[int, int], baselines.Clustering] = {}
    for h in sorted({min(h, size) for h in hs}):
        settings[h, 0] = on_best(final, h)
        for g in gs:
            kept = np.array(sorted(r["feature_id"] for r in select.retained_features(weights, g, h).collect()), int)  # g * h at most
            settings[h, g] = baselines.Clustering(kept)
    some = [x for x, one in settings.items() if len(one.features)]
    nmis = dict(zip(some, clusterings(points, truth, size, k, [settings[x] for x in some], restarts, rounds), strict=True))
    for h in sorted({min(h, size) for h in hs}):
        full = nmis[h, 0]
        out.append(("retention", "full", {"h": h}, "nmi", full))
        for g in gs:
            value, n = nmis.get((h, g), 0.0), len(settings[h, g].features)
            out += [("retention", "retained", {"h": h, "g": g}, "nmi", value), ("retention", "retained", {"h": h, "g": g}, "features", n), ("retention", "retained/full", {"h": h, "g": g}, "nmi_ratio", value / max(full, 1e-9))]
        for r in select.storage_cost(cells, weights, list(gs), h).collect():
            out.append(("retention", "storage", {"h": h, "g": r["g"]}, "cells_share", r["cells_kept"] / r["cells_full"]))
    return out


def theory(spark, sf_dir: str, m: int = 300, k: int = 4) -> Rows:
    """The error of sketch weights, the chain of bounds, and the quantities in them."""
    points, size = text_set(spark, sf_dir, m)
    gram = D.feature_gram(points, size)
    u, values = eig_descending(gram)
    s_all = np.sqrt(np.maximum(values, 0))
    u_k, s_k = thin(u, s_all, k)
    alpha = 8 * float(s_k[-1])
    exact = score_max(ridge_from_svd(u_k, s_k, alpha))
    out: Rows = []
    for ell in (k + 1, default_ell(size, k), 2 * default_ell(size, k), size):
        state = SketchState(size, ell)
        for _, y in selection.step_matrices(points, size):
            state.absorb(y)
        w = state.weights(k, alpha)
        params = {"ell": ell, "alpha": round(alpha, 4)}
        out.append(("theory", "sketch", params, "weight_error", float(np.linalg.norm(exact - w) / np.linalg.norm(exact))))
        for name, value in {**measures.error_chain(u_k, s_k, state.u[:, :k], state.sigma[:k], alpha), **measures.sketch_error(gram, state, k), **measures.spectrum_terms(s_all, state.sigma, k, ell, alpha, size)}.items():
            out.append(("theory", "sketch", params, name, float(value)))
        d, bound = measures.d_error(s_k, state.sigma[:k], alpha)
        out += [("theory", "sketch", params, "d_error", d), ("theory", "sketch", params, "d_error_bound", bound)]
    return out


def statistics(spark, sf_dir: str) -> Rows:
    out: Rows = []
    for name, kind, id_col in (("documents", "lang", "doc_id"), ("documents", "source", "doc_id"), ("conversations", "role", "conv_turn")):
        points, m = text_set(spark, sf_dir, 100_000, name, id_col)
        _, k = label_set(spark, sf_dir, kind)
        out += [("statistics", f"{name}/{kind}", {}, "instances", points.count()), ("statistics", f"{name}/{kind}", {}, "features", m), ("statistics", f"{name}/{kind}", {}, "clusters", k)]
    return out


def label_kinds(spark, sf_dir: str, m: int = 400, h: int = 100, restarts: int = 100, rounds: int = 100) -> Rows:
    """Balanced against unbalanced classes."""
    points, size = text_set(spark, sf_dir, m)
    out: Rows = []
    states: dict[int, SketchState] = {}  # a sketch depends on k by its size only
    for kind in ("source", "lang", "quality"):
        truth, k = label_set(spark, sf_dir, kind)
        ell = default_ell(size, k)
        if ell not in states:
            states[ell] = sketched(points, size, k, ell)
        best = on_best(states[ell].weights(k, RelativeAlpha(3)), h)
        out.append(("label_kinds", "sketch", {"label": kind, "k": k}, "nmi", clusterings(points, truth, size, k, [best], restarts, rounds)[0]))
    return out


def labelled_part(spark, sf_dir: str, m: int = 400, h: int = 100, restarts: int = 100, rounds: int = 100) -> Rows:
    """All points are streamed; those with labels are evaluated."""
    points, size = text_set(spark, sf_dir, m)
    truth, k = label_set(spark, sf_dir, "toxic")
    w = sketch_of(points, size, k)
    return [("labelled_part", "sketch", {"points": points.count(), "labelled": truth.count()}, "nmi", clusterings(points, truth, size, k, [on_best(w, h)], restarts, rounds)[0])]

