"""Cosine affinities, neighbour graphs, kernels, and normalised spectral targets."""

from __future__ import annotations

from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from streamsel.operators.distributed import CELLS, GRAM_FEATURES, _points, _summed, feature_gram, squared_norm, truncated_svd
from streamsel.operators.local import dense_columns, dense_lists, eig_descending, thin


def cosine_affinity(long: DataFrame, least: float | None = None) -> DataFrame:
    """i, j, s for i <= j, from a self-join on features: quadratic in the points of a feature, for
    comparisons only."""
    a = long.select(F.col("point_id").alias("i"), "feature_id", F.col("value").alias("x"))
    b = long.select(F.col("point_id").alias("j"), "feature_id", F.col("value").alias("y"))
    s = a.join(b, "feature_id").where(F.col("i") <= F.col("j")).groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("s"))
    return s if least is None else s.where(F.col("s") >= least)


def affinity_by_blocks(points: DataFrame, m: int, block: int = 2_000, least: float | None = None) -> DataFrame:
    """The same from packed points, for dense ones: points are dealt to blocks of about `block`, and a
    pair of blocks is one matrix product in one task. Quadratic in the points, as the measure is."""
    blocks = max(1, ceil(points.count() / block))
    own = F.pmod(F.xxhash64("point_id"), F.lit(blocks)).cast("int")
    dealt = points.select("point_id", "idx", "val", own.alias("block"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("other"))
    low, high = F.least("block", "other"), F.greatest("block", "other")
    dealt = dealt.select("point_id", "idx", "val", "block", low.alias("low"), high.alias("high"))

    def product(table: pa.Table) -> pa.Table:
        of, ids = table.column("block").to_numpy(), table.column("point_id").to_numpy()
        low, high = table.column("low")[0].as_py(), table.column("high")[0].as_py()
        y = dense_columns(m, table.column("idx").to_pylist(), table.column("val").to_pylist())
        a, b = np.flatnonzero(of == low), np.flatnonzero(of == high)
        s = y[:, a].T @ y[:, b]
        keep = ids[a][:, None] <= ids[b] if low == high else np.ones(s.shape, bool)
        if least is not None:
            keep &= s >= least
        i, j = np.nonzero(keep)
        one, two = ids[a][i], ids[b][j]
        return pa.table([pa.array(np.minimum(one, two)), pa.array(np.maximum(one, two)), pa.array(s[i, j])], ["i", "j", "s"])

    return dealt.groupBy("low", "high").applyInArrow(product, "i long, j long, s double")


def against_all(points: DataFrame, m: int, use, schema: str, block: int = 20_000) -> DataFrame:
    """`use(ids, y, other_ids, other)` for parts of the packed points and every block of about `block` of
    them (ids ascending), as rows of `schema`. Blocks are broadcast and points stay where they are, so
    nothing that grows with the square of the points is shuffled. `points` should be a written table."""
    blocks = max(1, ceil(points.count() / block))
    names = [x.split()[0] for x in schema.split(", ")]
    out = None
    for b in range(blocks):
        shared = broadcast_block(points, b, blocks)

        def run(batches, shared=shared):
            other_ids, idx, val = shared.value
            if not len(other_ids):
                return
            other = dense_lists(m, idx.column(0), val.column(0))
            for batch in batches:
                for lo, y in _points(batch, max(m, len(other_ids)), m):
                    ids = batch.column(2).slice(lo, y.shape[1]).to_numpy()
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in use(ids, y, other_ids, other)], names)

        part = points.select("idx", "val", "point_id").mapInArrow(run, schema)
        out = part if out is None else out.unionByName(part)
    return out


def meets(y: np.ndarray, other: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Where two points have a feature in common."""
    if y.min(initial=0) >= 0 and other.min(initial=0) >= 0:
        return s > 0
    return (y != 0).T.astype(np.float32) @ (other != 0).astype(np.float32) > 0


def cosine_pairs(points: DataFrame, m: int, block: int = 20_000) -> DataFrame:
    """`cosine_affinity` of packed points without a shuffle of their pairs."""

    def use(ids, y, other_ids, other):
        s = y.T @ other
        i, j = np.nonzero(meets(y, other, s) & (ids[:, None] <= other_ids))
        return ids[i], other_ids[j], s[i, j]

    return against_all(points, m, use, "i long, j long, s double", block)


def knn_by_blocks(points: DataFrame, m: int, neighbors: int = 5, block: int = 20_000) -> DataFrame:
    """`knn_graph` of packed points without a shuffle of candidates: a task takes its points past every block and
    keeps the nearest so far of each. `points` should be a written table."""
    spark = points.sparkSession
    block = min(block, max(1, 4 * CELLS // max(m, 1)))
    blocks = [broadcast_block(points, b, n) for n in [max(1, ceil(points.count() / block))] for b in range(n)]
    tasks = 2 * spark.sparkContext.defaultParallelism
    if points.rdd.getNumPartitions() < tasks:  # each point is compared with all
        points = points.repartition(tasks)

    def run(batches):
        for batch in batches:
            for lo, y in _points(batch, m):
                near = Nearest(batch.column(2).slice(lo, y.shape[1]).to_numpy(), y, neighbors)
                for shared in blocks:
                    other_ids, idx, val = shared.value
                    del shared._value  # else a worker would keep all blocks
                    if len(other_ids):
                        near.meet(other_ids, idx.column(0), val.column(0))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in near.found()], ["i", "j", "s"])

    return points.select("idx", "val", "point_id").mapInArrow(run, "i long, j long, s double")


def broadcast_block(points: DataFrame, b: int, blocks: int):
    """ids (ascending), idx and val of one of `blocks` parts of the points."""
    own = points.where(F.pmod(F.xxhash64("point_id"), F.lit(blocks)) == b).select("point_id", "idx", "val").toArrow().combine_chunks()
    own = own.take(np.argsort(own.column(0).to_numpy(), kind="stable"))
    cells = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in (own.column(1), own.column(2))]
    return points.sparkSession.sparkContext.broadcast((own.column(0).to_numpy(), *(pa.RecordBatch.from_arrays([c], ["x"]) for c in cells)))


def few_places(hit: np.ndarray) -> np.ndarray:
    """Where `hit` is true, eight places at a time: for few hits."""
    whole = len(hit) // 8 * 8
    eights = np.flatnonzero(hit[:whole].view(np.uint64))
    row, place = np.nonzero(hit[:whole].reshape(-1, 8)[eights])
    return np.concatenate([eights[row] * 8 + place, whole + np.flatnonzero(hit[whole:])])


class Nearest:
    """The nearest so far of each of some points (columns of m x n `y`) that have a feature in common with them: by
    cosine to nine digits, then the smaller id. Single precision tells which pairs cannot be among them; the others
    are computed in double precision."""

    def __init__(self, ids: np.ndarray, y: np.ndarray, neighbors: int):
        self.ids, self.neighbors = ids, neighbors
        self.rows = np.ascontiguousarray(y.T)
        self.size = np.sqrt((self.rows * self.rows).sum(1))
        self.s = np.full((len(ids), neighbors), -np.inf)
        self.j = np.zeros((len(ids), neighbors), np.int64)

    def meet(self, other_ids: np.ndarray, idx: pa.Array, val: pa.Array, tile: int = 4_096, first: int = 512) -> None:
        """Compares all of them with other points, ids ascending."""
        m = self.rows.shape[1]
        other = np.ascontiguousarray(dense_lists(m, idx, val).T)
        sizes = [np.abs(x[x != 0]) for x in (self.rows, other)]
        least, most = min(x.min(initial=1.0) for x in sizes), max(x.max(initial=1.0) for x in sizes)
        kind = np.float32 if least > 1e-12 and most < 1e12 else np.float64  # so that no product is lost
        # what the sums of m products may be off by, and what nine digits hide
        slack = (m + 16) * float(np.finfo(kind).eps) * self.size * float(np.sqrt((other * other).sum(1).max())) + 2e-9
        positive = self.rows.min(initial=0) >= 0 and other.min(initial=0) >= 0
        a, b = self.rows.astype(kind), other.astype(kind)
        step = max(1, CELLS // (2 * tile))
        room, kept = np.empty(step * tile, kind), np.empty(step * tile, bool)
        for at in range(0, len(self.ids), step):
            rows = slice(at, min(at + step, len(self.ids)))
            lo, n = 0, rows.stop - at
            while lo < len(other_ids):
                hi = min(lo + (first if not lo else tile), len(other_ids))
                s, keep = (x[: n * (hi - lo)].reshape(n, hi - lo) for x in (room, kept))
                floor = self.s[rows, -1] - slack[rows]
                if positive:  # without a feature in common the cosine is 0
                    floor = np.maximum(floor, np.finfo(kind).tiny)
                np.greater_equal(np.matmul(a[rows], b[lo:hi].T, out=s), floor.astype(kind)[:, None], out=keep)
                if np.count_nonzero(keep) > keep.size // 16:  # none are known yet, or very many are as near
                    r, c = self._best(rows, other[lo:hi], other_ids[lo:hi])
                else:
                    r, c = np.divmod(few_places(keep.ravel()), hi - lo)
                self._take(r + at, c + lo, other_ids, other)
                lo = hi

    def _best(self, rows: slice, other: np.ndarray, other_ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The nearest of these others for each row."""
        s, n = self.rows[rows] @ other.T, len(other)
        # nine digits and then the smaller id, in one number
        key = np.rint(s * 1e9).astype(np.int64) * n - np.arange(n)
        none = np.iinfo(np.int64).min
        key[~meets(self.rows[rows].T, other.T, s) | (self.ids[rows][:, None] == other_ids)] = none
        best = np.argpartition(key, n - self.neighbors, axis=1)[:, n - self.neighbors :] if n > self.neighbors else np.broadcast_to(np.arange(n), key.shape)
        r, c = np.nonzero(np.take_along_axis(key, best, 1) > none)
        return r, best[r, c]

    def _take(self, r: np.ndarray, c: np.ndarray, other_ids: np.ndarray, other: np.ndarray) -> None:
        """Those of the pairs that are among the nearest."""
        some = self.ids[r] != other_ids[c]
        r, c = r[some], c[some]
        exact, common = np.empty(len(r)), np.empty(len(r), bool)
        step = max(1, CELLS // (4 * max(self.rows.shape[1], 1)))
        for lo in range(0, len(r), step):
            x, y = self.rows[r[lo : lo + step]], other[c[lo : lo + step]]
            exact[lo : lo + step] = np.einsum("ij,ij->i", x, y)
            common[lo : lo + step] = ((x != 0) & (y != 0)).any(1)
        r, c, exact = r[common], c[common], exact[common]
        if not len(r):
            return
        own = np.unique(r)
        old, place = np.nonzero(np.isfinite(self.s[own]))
        row = np.concatenate([r, own[old]])
        s = np.concatenate([exact, self.s[own[old], place]])
        j = np.concatenate([other_ids[c], self.j[own[old], place]])
        order = np.lexsort((j, -np.rint(s * 1e9), row))
        row, s, j = row[order], s[order], j[order]
        rank = np.arange(len(row)) - np.searchsorted(row, row)
        best = rank < self.neighbors
        self.s[row[best], rank[best]], self.j[row[best], rank[best]] = s[best], j[best]

    def found(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        i, place = np.nonzero(np.isfinite(self.s))
        return self.ids[i], self.j[i, place], self.s[i, place]


def gaussian_pairs(points: DataFrame, m: int, bandwidth: float, block: int = 20_000) -> DataFrame:
    """`gaussian_kernel` of packed points without a shuffle of their pairs."""

    def use(ids, y, other_ids, other):
        i, j = np.nonzero(ids[:, None] < other_ids)
        far = (y * y).sum(0)[:, None] + (other * other).sum(0) - 2 * (y.T @ other)
        return ids[i], other_ids[j], np.exp(-far[i, j] / (2 * bandwidth))

    return against_all(points, m, use, "i long, j long, kernel double", block)


def feature_gram_long(long: DataFrame) -> DataFrame:
    a = long.select("point_id", F.col("feature_id").alias("f"), F.col("value").alias("x"))
    b = long.select("point_id", F.col("feature_id").alias("g"), F.col("value").alias("y"))
    return a.join(b, "point_id").where(F.col("f") <= F.col("g")).groupBy("f", "g").agg(F.sum(F.col("x") * F.col("y")).alias("gram"))


def knn_graph(long: DataFrame, neighbors: int = 5, affinity: DataFrame | None = None) -> DataFrame:
    """i, j, s: each point's nearest others by cosine (equal to nine digits: the smaller id). For dense
    points pass the affinity from `affinity_by_blocks`."""
    s = (cosine_affinity(long) if affinity is None else affinity).where(F.col("i") < F.col("j"))
    both = s.unionByName(s.select(F.col("j").alias("i"), F.col("i").alias("j"), "s"))
    order = Window.partitionBy("i").orderBy(F.desc(F.round("s", 9)), "j")
    return both.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= neighbors).drop("_r")


def row_sums(long: DataFrame) -> DataFrame:
    """point_id, total: row sums of the affinity through the sum of all points, without its n x n cells."""
    mean = long.groupBy("feature_id").agg(F.sum("value").alias("total_f"))
    return long.join(mean, "feature_id").groupBy("point_id").agg(F.sum(F.col("value") * F.col("total_f")).alias("total"))


def random_walk_target(points: DataFrame, m: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """u, s of the points scaled by the inverse square roots of their affinity row sums, and the
    summed point; rows sums must be positive."""
    total = _summed(points, lambda y: y.sum(1, keepdims=True), m, 1)[:, 0]
    shared = points.sparkSession.sparkContext.broadcast(total)

    def scale(batches):
        for batch in batches:
            out = []
            for idx, val in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                row = sum(v * shared.value[i] for i, v in zip(idx, val, strict=True))
                if row <= 0:
                    raise ValueError("a row sum of the affinity is not positive")
                out.append([v / row**0.5 for v in val])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(out, pa.list_(pa.float64()))], ["t", "point_id", "idx", "val"])

    if "t" not in points.columns:
        points = points.withColumn("t", F.lit(0).cast("long"))
    scaled = points.select("t", "point_id", "idx", "val").mapInArrow(scale, "t long, point_id long, idx array<int>, val array<double>")
    u, s = truncated_svd(scaled, m, k)
    return u, s, total


def standardized_svd(points: DataFrame, m: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Left singular vectors of the points with zero mean and unit variance features (principal
    components), from moments: nothing is made dense but the m x m matrix."""
    n = points.count()
    gram = _summed(points, lambda y: np.hstack([y @ y.T, y.sum(1, keepdims=True)]), m, m + 1)
    mean = gram[:, -1] / n
    cov = gram[:, :-1] - n * np.outer(mean, mean)
    sd = np.sqrt(np.maximum(np.diag(cov) / n, 0))
    scale = np.divide(1.0, sd, out=np.zeros_like(sd), where=sd > 1e-12)
    u, values = eig_descending(cov * np.outer(scale, scale))
    return thin(u, np.sqrt(np.maximum(values, 0)), k)


def fourier_dimension(n: int, k: int) -> int:
    return ceil(n / k)


class RandomFourier:
    """Random cosine features whose inner products approach a radial kernel. The basis is drawn
    once from the seed and is the same for every timestep."""

    def __init__(self, m: int, d: int, bandwidth: float = 5000.0, kernel: str = "gaussian", seed: int = 0):
        rng = np.random.default_rng(seed)
        draw = {"gaussian": lambda: rng.standard_normal((m, d)), "laplacian": lambda: rng.standard_cauchy((m, d)), "cauchy": lambda: rng.laplace(size=(m, d))}
        self.basis, self.shift, self.m, self.d = draw[kernel]() / bandwidth**0.5, rng.uniform(0, 2 * np.pi, d), m, d

    def local(self, y: np.ndarray) -> np.ndarray:
        """d x n for m x n."""
        return np.sqrt(2 / self.d) * np.cos(self.basis.T @ y + self.shift[:, None])

    def map(self, points: DataFrame) -> DataFrame:
        shared = points.sparkSession.sparkContext.broadcast((self.basis, self.shift))
        m, d = self.m, self.d
        keep = ["t", "point_id"] if "t" in points.columns else ["point_id"]

        def run(batches):
            basis, shift = shared.value
            for batch in batches:
                for lo, y in _points(batch, max(m, d, 1), m):
                    z = (np.sqrt(2 / d) * np.cos(basis.T @ y + shift[:, None])).T
                    own = [batch.column(2 + i).slice(lo, len(z)) for i in range(len(keep))]
                    ends = pa.array(np.arange(0, z.size + 1, d, dtype=np.int32))
                    cells = (np.tile(np.arange(d, dtype=np.int32), len(z)), np.ascontiguousarray(z).ravel())
                    yield pa.RecordBatch.from_arrays([*own, *(pa.ListArray.from_arrays(ends, pa.array(x)) for x in cells)], [*keep, "idx", "val"])

        return points.select("idx", "val", *keep).mapInArrow(run, "".join(f"{c} long, " for c in keep) + "idx array<int>, val array<double>")


def pullback_weights(points: DataFrame, mapped: RandomFourier, k: int, alpha: float) -> np.ndarray:
    """Weights of raw features for targets found in the mapped space: ridge of the raw points on the
    mapped space's right singular vectors, from two summed matrices (one pass). An addition of ours."""
    m, d = mapped.m, mapped.d
    shared = points.sparkSession.sparkContext.broadcast((mapped.basis, mapped.shift))

    def sums(y):
        basis, shift = shared.value
        z = np.sqrt(2 / d) * np.cos(basis.T @ y + shift[:, None])
        return np.vstack([np.hstack([y @ y.T, y @ z.T]), np.hstack([np.zeros((d, m)), z @ z.T])])

    total = _summed(points, sums, m, m + d)
    gram, cross, inner = total[:m, :m], total[:m, m:], total[m:, m:]
    u, values = eig_descending(inner)
    s = np.sqrt(np.maximum(values[:k], 1e-12))
    x = np.linalg.solve(gram + alpha * np.eye(m), cross @ (u[:, :k] / s))
    return np.abs(x).max(1)


def gaussian_kernel(long: DataFrame, bandwidth: float) -> DataFrame:
    """i, j, kernel for i < j: exact values on small data, to check the random map."""
    sizes = long.groupBy("point_id").agg(F.sum(F.col("value") * F.col("value")).alias("sq"))
    dots = cosine_affinity(long).where(F.col("i") < F.col("j"))
    a, b = sizes.select(F.col("point_id").alias("i"), F.col("sq").alias("qi")), sizes.select(F.col("point_id").alias("j"), F.col("sq").alias("qj"))
    pairs = a.join(b, F.col("i") < F.col("j")).join(dots, ["i", "j"], "left")
    return pairs.select("i", "j", F.exp(-(F.col("qi") + F.col("qj") - 2 * F.coalesce("s", F.lit(0.0))) / (2 * bandwidth)).alias("kernel"))


def tail_energy(points: DataFrame, m: int, k: int) -> float:
    return tail_energies(points, m, (k,))[0]


def tail_energies(points: DataFrame, m: int, ks: tuple[int, ...]) -> list[float]:
    """The energy outside the first k directions for each of `ks`: one pass over the points where the
    feature Gram matrix is the way, and one decomposition in any case."""
    if m <= GRAM_FEATURES:
        gram = feature_gram(points, m)
        squares, whole = np.maximum(eig_descending(gram)[1], 0), float(np.trace(gram))
    else:
        squares, whole = truncated_svd(points, m, max(ks))[1] ** 2, squared_norm(points)
    return [whole - float(squares[:k].sum()) for k in ks]
