"""What the selector is compared with: Laplacian score, multi-cluster lasso, k-means on all
features, and k-means on a coreset tree."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.operators.affinity import knn_graph
from streamsel.operators.distributed import CELLS, _points, feature_gram, tree_sum
from streamsel.operators.local import dense_columns
from streamsel.operators.regression import lars_path


def laplacian_score(long: DataFrame, neighbors: int = 5, weight: str = "binary", directed: DataFrame | None = None) -> DataFrame:
    """feature_id, score (smaller is better) on the symmetric neighbour graph; edge weights are
    binary, heat (exp of minus the squared distance, unit points) or dot. weight = -score. `directed` is
    the graph of `knn_graph` where there is one already."""
    directed = knn_graph(long, neighbors) if directed is None else directed
    value = {"binary": F.lit(1.0), "heat": F.exp(2 * F.col("s") - 2), "dot": F.col("s")}[weight]
    both = directed.select("i", "j", value.alias("w")).unionByName(directed.select(F.col("j").alias("i"), F.col("i").alias("j"), value.alias("w")))
    edges = both.groupBy("i", "j").agg(F.max("w").alias("w"))
    return _score(long, edges)


def _score(long: DataFrame, edges: DataFrame) -> DataFrame:
    degree = edges.groupBy("i").agg(F.sum("w").alias("d"))
    total = degree.agg(F.sum("d").alias("all_d"))
    x = long.select(F.col("point_id").alias("i"), "feature_id", F.col("value").alias("x"))
    own = x.join(degree, "i").groupBy("feature_id").agg(F.sum(F.col("x") * F.col("d")).alias("xd"), F.sum(F.col("x") * F.col("x") * F.col("d")).alias("xxd"))
    y = x.select(F.col("i").alias("j"), "feature_id", F.col("x").alias("y"))
    cross = edges.join(x, "i").join(y, ["j", "feature_id"]).groupBy("feature_id").agg(F.sum(F.col("w") * F.col("x") * F.col("y")).alias("xwx"))
    joined = own.join(cross, "feature_id", "left").crossJoin(F.broadcast(total))  # one row
    spread = F.col("xxd") - F.col("xd") * F.col("xd") / F.col("all_d")
    score = (F.col("xxd") - F.coalesce("xwx", F.lit(0.0))) / F.when(spread > 1e-12, spread)
    return joined.select("feature_id", score.alias("score"), (-score).alias("weight"))


def laplacian_score_cosine(long: DataFrame, gram: np.ndarray | None = None) -> DataFrame:
    """The same with the full cosine affinity, without its n x n cells: f.T S f is a diagonal cell of
    the squared feature Gram matrix, and the degrees follow from the summed point. `gram` is that matrix
    where there is one already; else pairs of each point's cells are summed."""
    from streamsel.operators.affinity import feature_gram_long, row_sums

    if gram is None:
        cells = feature_gram_long(long)
        sym = cells.unionByName(cells.where("f < g").select(F.col("g").alias("f"), F.col("f").alias("g"), "gram"))
        cross = sym.groupBy(F.col("f").alias("feature_id")).agg(F.sum(F.col("gram") * F.col("gram")).alias("xwx"))
    else:
        cross = long.sparkSession.createDataFrame(pd.DataFrame({"feature_id": np.arange(len(gram), dtype=np.int32), "xwx": (gram * gram).sum(1)}))
    degree = row_sums(long).withColumnRenamed("total", "d")
    total = degree.agg(F.sum("d").alias("all_d"))
    own = long.join(degree, "point_id").groupBy("feature_id").agg(F.sum(F.col("value") * F.col("d")).alias("xd"), F.sum(F.col("value") * F.col("value") * F.col("d")).alias("xxd"))
    joined = own.join(cross, "feature_id", "left").crossJoin(F.broadcast(total))  # one row
    spread = F.col("xxd") - F.col("xd") * F.col("xd") / F.col("all_d")
    score = (F.col("xxd") - F.coalesce("xwx", F.lit(0.0))) / F.when(spread > 1e-12, spread)
    return joined.select("feature_id", score.alias("score"), (-score).alias("weight"))


def spectral_targets(edges: pd.DataFrame, n: int, k: int, rounds: int = 200, seed: int = 0) -> np.ndarray:
    """The leading eigenvectors of the degree-normalised graph after the trivial one (n x k), by
    subspace iteration on its edges."""
    i, j, w = edges["i"].to_numpy(), edges["j"].to_numpy(), edges["w"].to_numpy(float)
    degree = np.bincount(i, weights=w, minlength=n)
    scale = np.divide(1.0, np.sqrt(degree), out=np.zeros(n), where=degree > 0)
    w = w * scale[i] * scale[j]

    def times(q: np.ndarray) -> np.ndarray:
        """The graph times q, a column at a time: what is made for it has a cell an edge."""
        return np.column_stack([np.bincount(i, weights=w * np.ascontiguousarray(c)[j], minlength=n) for c in q.T])

    q = np.linalg.qr(np.column_stack([np.sqrt(degree), np.random.default_rng(seed).standard_normal((n, k))]))[0]
    for _ in range(rounds):
        q = np.linalg.qr(q + times(q))[0]  # half the identity keeps all eigenvalues positive
    z = times(q)
    values, rot = np.linalg.eigh(q.T @ z)
    vectors = q @ rot[:, ::-1]
    return vectors[:, 1 : k + 1] * scale[:, None]


def symmetric(i: np.ndarray, j: np.ndarray, w: np.ndarray, n: int) -> pd.DataFrame:
    """Edges (i, j, w) between n points in both directions, each once with its largest weight, sorted."""
    cell = np.concatenate([i * n + j, j * n + i])
    order = np.argsort(cell, kind="stable")
    cell = cell[order]
    first = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]])) if len(cell) else np.zeros(0, int)
    w = np.maximum.reduceat(np.concatenate([w, w])[order], first) if len(cell) else w
    return pd.DataFrame({"i": cell[first] // n, "j": cell[first] % n, "w": w})


#: The experiments leave the affinity methods out above so many points.
MOST_POINTS = 20_000


def multicluster_lasso(points: DataFrame, long: DataFrame, m: int, k: int, most_nonzero: int, neighbors: int = 5, weight: str = "binary", most_points: int | None = MOST_POINTS, directed: DataFrame | None = None) -> np.ndarray:
    """Batch baseline: graph, spectral targets, one capped lasso path for each, largest absolute
    coefficient. The graph (`neighbors` edges a point) and its eigenvectors meet on the driver, the points
    do not; more than `most_points` are refused (None: none are)."""
    ids = np.sort(points.select("point_id").toArrow().column(0).to_numpy())
    if most_points is not None and len(ids) > most_points:
        raise MemoryError("the batch baseline holds a graph of all points; use the sketch")
    directed = knn_graph(long, neighbors) if directed is None else directed
    value = {"binary": F.lit(1.0), "heat": F.exp(2 * F.col("s") - 2), "dot": F.col("s")}[weight]
    edges = directed.select("i", "j", value.alias("w")).toArrow()
    both = symmetric(*(np.searchsorted(ids, edges.column(c).to_numpy()) for c in range(2)), edges.column(2).to_numpy(), len(ids))
    targets = spectral_targets(both, len(ids), k)
    gram = feature_gram(points, m)
    shared = points.sparkSession.sparkContext.broadcast((ids, targets))

    def project(batches):
        known, target = shared.value
        total = np.zeros((m, k))
        for batch in batches:
            for lo, y in _points(batch, m):
                total += y @ target[np.searchsorted(known, batch.column(2).slice(lo, y.shape[1]).to_numpy())]
        yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([total.tobytes()], pa.binary())], ["part", "data"])

    q = tree_sum(points.select("idx", "val", "point_id").mapInArrow(project, "part int, data binary")).reshape(m, k)
    x = np.column_stack([lars_path(gram, q[:, h], most_nonzero) for h in range(k)])
    return np.abs(x).max(1)


# ---------------------------------------------------------------- k-means


def plus_plus(y: np.ndarray, weight: np.ndarray, k: int, rng: np.random.Generator) -> np.ndarray:
    """Weighted seeding by squared distance; y is n x m."""
    centres = [y[rng.choice(len(y), p=weight / weight.sum())]]
    far = ((y - centres[0]) ** 2).sum(1)
    for _ in range(1, k):
        chance = weight * far
        pick = rng.choice(len(y), p=chance / chance.sum()) if chance.sum() > 0 else rng.integers(len(y))
        centres.append(y[pick])
        far = np.minimum(far, ((y - y[pick]) ** 2).sum(1))
    return np.array(centres)


def local_kmeans(y: np.ndarray, k: int, weight: np.ndarray | None = None, restarts: int = 10, rounds: int = 100, seed: int = 0) -> tuple[np.ndarray, np.ndarray, float]:
    """Centres, labels and cost of the best of several runs; y is n x m."""
    weight = np.ones(len(y)) if weight is None else weight
    size = (y * y).sum(1)
    best = (np.zeros((k, y.shape[1])), np.zeros(len(y), int), np.inf)
    for run in range(restarts):
        c = plus_plus(y, weight, k, np.random.default_rng(seed + run))
        label = None
        for _ in range(rounds):
            d = size[:, None] - 2 * y @ c.T + (c * c).sum(1)
            new = d.argmin(1)
            if label is not None and (new == label).all():
                break
            label = new
            mass = np.bincount(label, weights=weight, minlength=k)
            sums = np.zeros_like(c)
            np.add.at(sums, label, y * weight[:, None])
            c[mass > 0] = sums[mass > 0] / mass[mass > 0, None]
        d = size[:, None] - 2 * y @ c.T + (c * c).sum(1)
        label, cost = d.argmin(1), float((weight * np.maximum(d.min(1), 0)).sum())
        if cost < best[2]:
            best = (c.copy(), label, cost)
    return best


def kmeans(points: DataFrame, m: int, k: int, restarts: int = 10, rounds: int = 30, seed: int = 0, starts: np.ndarray | None = None, sample: int = 2_000) -> tuple[np.ndarray, float]:
    """Centres (k x m) of distributed Lloyd steps. All restarts share each pass: their centres are
    broadcast together, and sums come back as one small matrix a partition. Seeds come from a
    bounded sample, as seeding on all points needs k passes. Up to `CELLS` dense cells (32 MB) the
    rounds run on the driver."""
    spark = points.sparkSession
    cells = points.select("idx", "val")
    if starts is None:
        rows = points.orderBy(F.xxhash64("point_id", F.lit(seed)), "point_id").limit(sample).select("idx", "val").toPandas()
        if rows.empty:
            return np.zeros((k, m)), 0.0
        y = np.zeros((len(rows), m))
        for n, (i, v) in enumerate(zip(rows["idx"], rows["val"], strict=True)):
            y[n, np.asarray(i)] = v
        starts = np.stack([plus_plus(y, np.ones(len(y)), k, np.random.default_rng(seed + r)) for r in range(restarts)])
    centres = starts.astype(float).copy()
    runs = len(centres)

    def partial(y: np.ndarray, c: np.ndarray, sums: np.ndarray, mass: np.ndarray, cost: np.ndarray) -> None:
        size = (y * y).sum(0)
        for r in range(runs):
            d = (c[r] * c[r]).sum(1)[:, None] - 2 * c[r] @ y
            label = d.argmin(0)
            cost[r] += float((size + d.min(0)).sum())
            hot = np.zeros((k, len(label)))
            hot[label, np.arange(len(label))] = 1
            sums[r] += hot @ y.T
            mass[r] += hot.sum(1)

    def zeros() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return np.zeros((runs, k, m)), np.zeros((runs, k)), np.zeros(runs)

    def step(c: np.ndarray):
        shared = spark.sparkContext.broadcast(c)

        def run(batches):
            total, seen = zeros(), False
            for batch in batches:
                for _, y in _points(batch, m):
                    seen = True
                    partial(y, shared.value, *total)
            if seen:
                yield pa.RecordBatch.from_arrays([pa.array([np.concatenate([x.ravel() for x in total]).tobytes()], pa.binary())], ["data"])

        total = np.zeros(runs * k * m + runs * k + runs)
        for row in cells.mapInArrow(run, "data binary").toLocalIterator():
            total += np.frombuffer(row["data"])
        return total[: runs * k * m].reshape(runs, k, m), total[runs * k * m : -runs].reshape(runs, k), total[-runs:]

    if points.count() * m <= CELLS:  # few cells: the same rounds without a job for each
        rows = cells.toArrow()
        whole = dense_columns(m, rows.column(0).to_pylist(), rows.column(1).to_pylist())

        def step(c: np.ndarray):  # noqa: F811
            total = zeros()
            partial(whole, c, *total)
            return total

    for _ in range(rounds):
        sums, mass, _ = step(centres)
        new = np.where(mass[:, :, None] > 0, sums / np.maximum(mass, 1)[:, :, None], centres)
        moved = float(np.abs(new - centres).max())
        centres = new
        if moved < 1e-9:
            break
    _, _, cost = step(centres)
    best = int(cost.argmin())
    return centres[best], float(cost[best])


@dataclass(frozen=True)
class Clustering:
    """One of several k-means over one table: on these features (all, if None; points without any of them
    take no part), on the points up to step `upto` (all, if None)."""

    features: np.ndarray | None = None
    upto: int | None = None

    def columns(self, y: np.ndarray, t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The columns of m x n `y` that take part, on the features that do, and their places."""
        some = np.ones(y.shape[1], bool) if self.upto is None else t <= self.upto
        if self.features is not None:
            y = y[self.features]
            some &= y.any(0)
        return (y, np.arange(y.shape[1])) if some.all() else (y[:, some], np.flatnonzero(some))


def _sampled(points: DataFrame, m: int, of: list[Clustering], seed: int, sample: int) -> Iterator[tuple[int, np.ndarray]]:
    """Number and first `sample` points by hash (n x features) of each clustering, one at a time. One read serves all
    that end at the same step, or that find enough points in the read of all; only these two are held."""
    reads: dict = {}

    def first(upto: int | None, limit: int) -> tuple[pa.Table, np.ndarray]:
        if (upto, limit) not in reads:
            for old in [x for x in reads if x[0] is not None and x[0] != upto]:
                del reads[old]
            some = points if upto is None else points.where(F.col("t") <= upto)
            got = some.orderBy(F.xxhash64("point_id", F.lit(seed)), "point_id").limit(limit).select("idx", "val", "t").toArrow()
            reads[upto, limit] = got.select(["idx", "val"]), got.column("t").to_numpy()
        return reads[upto, limit]

    def enough(one: Clustering, upto: int | None, limit: int) -> tuple[np.ndarray, bool]:
        cells, t = first(upto, limit)
        found, n, lo = [], 0, 0
        for batch in cells.combine_chunks().to_batches():
            for at, y in _points(batch, max(m, CELLS // 500), m):
                here = lo + at
                found.append(one.columns(y, t[here : here + y.shape[1]])[0].T[: sample - n].copy())
                n += len(found[-1])
                if n >= sample:
                    break
            lo += batch.num_rows
            if n >= sample:
                break
        rows = len(one.features) if one.features is not None else m
        return np.vstack([*found, np.zeros((0, rows))]), n >= sample or cells.num_rows < limit

    for number in sorted(range(len(of)), key=lambda n: -1 if of[n].upto is None else of[n].upto):
        one = of[number]
        y, done = enough(one, None, 4 * sample)
        limit = sample
        while not done:  # a short prefix, or few points with these features
            limit *= 4
            y, done = enough(one, one.upto, limit)
        yield number, y


def kmeans_many(points: DataFrame, m: int, k: int, of: list[Clustering], restarts: int = 10, rounds: int = 30, seed: int = 0, sample: int = 2_000) -> list[np.ndarray]:
    """The centres that `kmeans` finds for each clustering (k x its features), with one pass a round for
    all of them. What a pass broadcasts and sums is `CELLS` doubles at most, or one clustering's."""
    if "t" not in points.columns:
        points = points.withColumn("t", F.lit(0).cast("long"))
    points = points.select("point_id", "idx", "val", F.col("t").cast("long").alias("t"))
    widths = [m if one.features is None else len(one.features) for one in of]
    parts, room = [[]], 0
    for n, width in enumerate(widths):
        room += restarts * k * width
        if parts[-1] and room > CELLS:
            parts.append([])
            room = restarts * k * width
        parts[-1].append(n)
    out: list[np.ndarray] = [np.zeros((k, width)) for width in widths]
    for part in parts:
        for n, centres in zip(part, _lloyd(points, m, k, [of[n] for n in part], restarts, rounds, seed, sample), strict=True):
            out[n] = centres
    return out


def _lloyd(points: DataFrame, m: int, k: int, of: list[Clustering], restarts: int, rounds: int, seed: int, sample: int) -> list[np.ndarray]:
    spark = points.sparkSession
    centres = {}
    for n, y in _sampled(points, m, of, seed, sample):
        if len(y):
            centres[n] = np.stack([plus_plus(y, np.ones(len(y)), k, np.random.default_rng(seed + r)) for r in range(restarts)])
    live = set(centres)

    def add(total: dict, whole: np.ndarray, t: np.ndarray, now: dict[int, np.ndarray]) -> None:
        for n, c in now.items():
            y = of[n].columns(whole, t)[0]
            runs, wide = len(c), y.shape[1]
            flat = c.reshape(runs * k, -1)
            d = ((flat * flat).sum(1)[:, None] - 2 * flat @ y).reshape(runs, k, wide)
            label = d.argmin(1)
            hot = np.zeros((runs, k, wide))
            np.put_along_axis(hot, label[:, None], 1.0, 1)
            sums, mass, cost = total[n]
            sums += hot.reshape(runs * k, wide) @ y.T
            mass += hot.sum(2)
            cost += (y * y).sum() + d.min(1).sum(1)

    def zeros(shapes: dict) -> dict:
        return {n: (np.zeros((r * k, h)), np.zeros((r, k)), np.zeros(r)) for n, (r, _, h) in shapes.items()}

    def flattened(total: dict, shapes: dict) -> np.ndarray:
        return np.concatenate([x.ravel() for n in shapes for x in total[n]])

    wide = max(m, restarts * k)
    held = []
    if points.count() * wide <= CELLS:  # few cells: the same rounds without a job for each
        for batch in points.select("idx", "val", "t").toArrow().to_batches():
            held += [(y, batch.column(2).to_numpy()[lo : lo + y.shape[1]]) for lo, y in _points(batch, wide, m)]

    def summed(now: dict[int, np.ndarray], shapes: dict) -> np.ndarray:
        if held:
            total = zeros(shapes)
            for y, t in held:
                add(total, y, t, now)
            return flattened(total, shapes)
        shared = spark.sparkContext.broadcast(now)

        def run(batches):
            total, seen = zeros(shapes), False
            for batch in batches:
                t = batch.column(2).to_numpy()
                for lo, y in _points(batch, wide, m):
                    seen = True
                    add(total, y, t[lo : lo + y.shape[1]], shared.value)
            if seen:
                yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([flattened(total, shapes).tobytes()], pa.binary())], ["part", "data"])

        data = tree_sum(points.select("idx", "val", "t").mapInArrow(run, "part int, data binary"), length=sum(r * k * (h + 1) + r for r, _, h in shapes.values()))
        shared.destroy()
        return data

    def step(now: dict[int, np.ndarray]) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
        shapes = {n: c.shape for n, c in now.items()}
        data = summed(now, shapes)
        out, at = {}, 0
        for n, (runs, _, width) in shapes.items():
            cuts = np.cumsum([at, runs * k * width, runs * k, runs])
            sums, mass, cost = (data[a:b] for a, b in zip(cuts[:-1], cuts[1:], strict=True))
            out[n], at = (sums.reshape(runs, k, width), mass.reshape(runs, k), cost), int(cuts[-1])
        return out

    for _ in range(rounds):
        if not live:
            break
        for n, (sums, mass, _) in step({n: centres[n] for n in sorted(live)}).items():
            new = np.where(mass[:, :, None] > 0, sums / np.maximum(mass, 1)[:, :, None], centres[n])
            if float(np.abs(new - centres[n]).max()) < 1e-9:
                live.discard(n)
            centres[n] = new
    costs = {n: x[2] for n, x in step(centres).items()} if centres else {}
    return [centres[n][int(costs[n].argmin())] if n in centres else np.zeros((k, m if one.features is None else len(one.features))) for n, one in enumerate(of)]


def assign_many(points: DataFrame, m: int, of: list[Clustering], centres: list[np.ndarray]) -> DataFrame:
    """point_id, clusters: a point's cluster in each clustering (-1: it takes no part)."""
    shared = points.sparkSession.sparkContext.broadcast(centres)
    if "t" not in points.columns:
        points = points.withColumn("t", F.lit(0).cast("long"))

    def run(batches):
        for batch in batches:
            t = batch.column(2).to_numpy()
            for lo, whole in _points(batch, m):
                out = np.full((whole.shape[1], len(of)), -1, np.int32)
                for n, (one, c) in enumerate(zip(of, shared.value, strict=True)):
                    y, at = one.columns(whole, t[lo : lo + whole.shape[1]])
                    out[at, n] = ((c * c).sum(1)[:, None] - 2 * c @ y).argmin(0)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(out) + 1, dtype=np.int32) * len(of)), pa.array(out.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(3).slice(lo, len(out)), lists], ["point_id", "clusters"])

    return points.select("idx", "val", F.col("t").cast("long").alias("t"), F.col("point_id").cast("long").alias("point_id")).mapInArrow(run, "point_id long, clusters array<int>")


def assign(points: DataFrame, centres: np.ndarray) -> DataFrame:
    """point_id, cluster, d2."""
    shared = points.sparkSession.sparkContext.broadcast(centres)
    m = centres.shape[1]

    def run(batches):
        for batch in batches:
            for lo, y in _points(batch, m):
                c = shared.value
                d = (c * c).sum(1)[:, None] - 2 * c @ y
                yield pa.RecordBatch.from_arrays([batch.column(2).slice(lo, y.shape[1]), pa.array(d.argmin(0).astype(np.int32)), pa.array(np.maximum((y * y).sum(0) + d.min(0), 0))], ["point_id", "cluster", "d2"])

    return points.select("idx", "val", "point_id").mapInArrow(run, "point_id long, cluster int, d2 double")


class CoresetKMeans:
    """Merge-and-reduce: full buckets of weighted points are reduced to a coreset by sampling with
    the chance of squared distance to a rough seeding, and equal levels merge like binary digits."""

    def __init__(self, k: int, coreset_size: int = 500, seed: int = 0):
        self.k, self.size, self.rng = k, coreset_size, np.random.default_rng(seed)
        self.levels: list[tuple[np.ndarray, np.ndarray] | None] = []

    def reduce(self, y: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if len(y) <= self.size:
            return y, weight
        centres = plus_plus(y, weight, min(2 * self.k, len(y)), self.rng)
        d = np.maximum((y * y).sum(1)[:, None] - 2 * y @ centres.T + (centres * centres).sum(1), 0)
        near, label = d.min(1), d.argmin(1)
        mass = np.bincount(label, weights=weight, minlength=len(centres))
        cost = float((weight * near).sum())
        chance = weight * (near / cost if cost > 0 else 0) + weight / np.maximum(mass[label], 1e-300)
        chance /= chance.sum()
        pick = self.rng.choice(len(y), self.size, p=chance)
        out = weight[pick] / (chance[pick] * self.size)
        return y[pick], out * (weight.sum() / out.sum())

    def update(self, y: np.ndarray) -> CoresetKMeans:
        """y is n_t x m."""
        for lo in range(0, len(y), self.size):
            part = (y[lo : lo + self.size], np.ones(len(y[lo : lo + self.size])))
            level = 0
            while level < len(self.levels) and self.levels[level] is not None:
                other = self.levels[level]
                self.levels[level] = None
                part = self.reduce(np.vstack([other[0], part[0]]), np.concatenate([other[1], part[1]]))
                level += 1
            if level == len(self.levels):
                self.levels.append(None)
            self.levels[level] = part
        return self

    def coreset(self) -> tuple[np.ndarray, np.ndarray]:
        kept = [x for x in self.levels if x is not None]
        return np.vstack([x[0] for x in kept]), np.concatenate([x[1] for x in kept])

    def finalize(self, restarts: int = 10) -> np.ndarray:
        y, weight = self.coreset()
        return local_kmeans(y, self.k, weight, restarts)[0]


def coreset_centres(points: DataFrame, m: int, k: int, coreset_size: int = 500, seed: int = 0, restarts: int = 10, fan_in: int = 8) -> np.ndarray:
    """The coreset tree on the executors: one tree for each partition, then merges and reductions of
    `fan_in` coresets at a time, and k-means on the last. A message is coreset_size x m doubles."""

    def sent(tree: CoresetKMeans, y: np.ndarray, weight: np.ndarray) -> pa.RecordBatch:
        y, weight = tree.reduce(y, weight)
        return pa.RecordBatch.from_arrays([pa.array([np.ascontiguousarray(y, "<f8").tobytes()], pa.binary()), pa.array([weight.astype("<f8").tobytes()], pa.binary())], ["y", "weight"])

    def own_seed() -> int:
        return seed + 1 + TaskContext.get().partitionId()

    def make(batches):
        tree = CoresetKMeans(k, coreset_size, own_seed())
        for batch in batches:
            for _, y in _points(batch, m):
                tree.update(y.T)
        if tree.levels:
            yield sent(tree, *tree.coreset())

    def arrays(y: bytes, weight: bytes) -> tuple[np.ndarray, np.ndarray]:
        return np.frombuffer(y, "<f8").reshape(-1, m), np.frombuffer(weight, "<f8")

    def merged(tree: CoresetKMeans, parts) -> tuple[np.ndarray, np.ndarray] | None:
        total = None
        for y, weight in parts:
            part = arrays(y, weight)
            total = part if total is None else tree.reduce(np.vstack([total[0], part[0]]), np.concatenate([total[1], part[1]]))
        return total

    def join(batches):
        tree = CoresetKMeans(k, coreset_size, own_seed())
        total = merged(tree, (pair for batch in batches for pair in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)))
        if total is not None:
            yield sent(tree, *total)

    parts = points.select("idx", "val").mapInArrow(make, "y binary, weight binary")
    n = parts.rdd.getNumPartitions()
    while n > 1:
        n = -(-n // fan_in)
        parts = parts.repartition(n).mapInArrow(join, "y binary, weight binary")
    total = merged(CoresetKMeans(k, coreset_size, seed), ((r["y"], r["weight"]) for r in parts.toLocalIterator()))
    return np.zeros((k, m)) if total is None else local_kmeans(total[0], k, total[1], restarts, seed=seed)[0]
