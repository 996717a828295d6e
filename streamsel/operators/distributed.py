"""Gram matrices, truncated SVD, embeddings and sketches of packed points, by partial results
in Arrow workers. What leaves a worker is m x m, m x (k + p) or m x ell doubles, never points."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.operators.local import dense_lists, eig_descending, thin
from streamsel.operators.sketch import SketchState

#: Points are made dense this many values at a time.
CELLS = 4_000_000
#: Feature spaces up to here take the Gram way by default.
GRAM_FEATURES = 4_096


def _points(batch: pa.RecordBatch, m: int, rows: int | None = None):
    """(place, dense columns of `rows` features, or m) of parts of a batch, so few points at a time that m
    values for each are CELLS at most."""
    step, m = max(1, CELLS // max(m, 1)), m if rows is None else rows
    for lo in range(0, batch.num_rows, step):
        yield lo, dense_lists(m, batch.column(0).slice(lo, step), batch.column(1).slice(lo, step))


def _summed(points: DataFrame, partial, m: int, cols: int, fan_in: int = 16) -> np.ndarray:
    """Sum of the partial matrices of all partitions, merged in a tree on the executors."""

    def run(batches):
        total = None
        for batch in batches:
            for _, y in _points(batch, m):
                part = partial(y)
                total = part if total is None else total + part
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([total.astype("<f8").tobytes()], pa.binary())], ["part", "data"])

    total = tree_sum(points.select("idx", "val").mapInArrow(run, "part int, data binary"), fan_in, m * cols)
    return np.zeros((m, cols)) if total is None else total.reshape(-1, cols)


def tree_sum(sums: DataFrame, fan_in: int = 16, length: int | None = None) -> np.ndarray | None:
    """The sum of equally long arrays of doubles (column `data`), merged in a tree on the executors. Where the
    arrays of all partitions have CELLS doubles at most (`length` each), the driver adds them."""

    def add(batches):
        total = None
        for batch in batches:
            for cell in batch.column(1):
                part = np.frombuffer(cell.as_buffer(), "<f8")
                total = part.copy() if total is None else total + part
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([total.tobytes()], pa.binary())], ["part", "data"])

    sums = sums.mapInArrow(add, "part int, data binary")
    n = sums.rdd.getNumPartitions()
    if length is not None and n * length <= CELLS:
        parts = [np.frombuffer(row["data"], "<f8") for row in sums.collect()]
        return sum(parts[1:], parts[0].copy()) if parts else None
    while n > 1:  # down to one: partitions that are fetched from the driver one by one run one by one
        n = -(-n // fan_in)
        sums = sums.repartition(n).mapInArrow(add, "part int, data binary")
    row = sums.head()
    return None if row is None else np.frombuffer(row["data"], "<f8").copy()


def feature_gram(points: DataFrame, m: int) -> np.ndarray:
    return _summed(points, lambda y: y @ y.T, m, m)


def truncated_svd(points: DataFrame, m: int, k: int, method: str = "auto", rounds: int = 6, extra: int = 8, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Left singular vectors (m x k) and values of all points."""
    if method == "auto":
        method = "gram" if m <= GRAM_FEATURES else "subspace"
    if method == "gram":
        u, values = eig_descending(feature_gram(points, m))
        return thin(u, np.sqrt(np.maximum(values, 0)), k)
    if method == "rowmatrix":
        from pyspark.mllib.linalg import Vectors
        from pyspark.mllib.linalg.distributed import RowMatrix

        rows = points.select("idx", "val").rdd.map(lambda r: Vectors.sparse(m, r[0], r[1]))
        svd = RowMatrix(rows, numCols=m).computeSVD(k, computeU=False)
        return thin(svd.V.toArray(), svd.s.toArray(), k)
    width = min(k + extra, m)
    q = np.linalg.qr(np.random.default_rng(seed).standard_normal((m, width)))[0]
    for _ in range(rounds):
        shared = points.sparkSession.sparkContext.broadcast(q)
        q, r = np.linalg.qr(_summed(points, lambda y, s=shared: y @ (y.T @ s.value), m, width))
        shared.destroy()
    shared = points.sparkSession.sparkContext.broadcast(q)
    small = _summed(points, lambda y, s=shared: y @ (y.T @ s.value), m, width)
    u, values = eig_descending(q.T @ small)
    return thin(q @ u, np.sqrt(np.maximum(values, 0)), k)


def embedding(points: DataFrame, u: np.ndarray, s: np.ndarray) -> DataFrame:
    """point_id, v: the rows of the right singular vectors."""
    scale = points.sparkSession.sparkContext.broadcast(u * np.divide(1.0, s, out=np.zeros_like(s), where=s > 1e-12))
    m = u.shape[0]

    def run(batches):
        for batch in batches:
            for lo, y in _points(batch, m):
                v = y.T @ scale.value
                yield pa.RecordBatch.from_arrays([batch.column(2).slice(lo, len(v)), pa.array(list(v), pa.list_(pa.float64()))], ["point_id", "v"])

    return points.select("idx", "val", "point_id").mapInArrow(run, "point_id long, v array<double>")


def sketch_rows(state: SketchState) -> pa.RecordBatch:
    head = np.array([state.taken, state.energy])
    return pa.RecordBatch.from_arrays([pa.array([state.b.astype("<f8").tobytes()], pa.binary()), pa.array([head.astype("<f8").tobytes()], pa.binary())], ["b", "head"])


def sketch_from(b: bytes, head: bytes, m: int, ell: int, kernel: str) -> SketchState:
    state = SketchState(m, ell, kernel)
    columns = np.frombuffer(b, "<f8").reshape(m, ell)
    state.sigma = np.linalg.norm(columns, axis=0)
    state.u = np.divide(columns, state.sigma, out=np.zeros_like(columns), where=state.sigma > 0)
    state.taken, state.energy = np.frombuffer(head, "<f8").tolist()
    return state


def merged_sketch(points: DataFrame, m: int, ell: int, kernel: str = "auto", fan_in: int = 8) -> SketchState:
    """One sketch for each partition, then merges of `fan_in` at a time; depth is logarithmic and a
    message is m x ell doubles."""
    step = max(ell, min(1000, 64 * CELLS // max(m, 1)))

    def make(batches):
        state = SketchState(m, ell, kernel)
        for batch in batches:
            idx, val = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for lo in range(0, len(idx), step):
                state.absorb_points(idx[lo : lo + step], val[lo : lo + step])
        if state.steps:
            yield sketch_rows(state)

    def join(batches):
        state = None
        for batch in batches:
            for b, head in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                other = sketch_from(b, head, m, ell, kernel)
                state = other if state is None else state.merge(other)
        if state is not None:
            yield sketch_rows(state)

    schema = "b binary, head binary"
    parts = points.select("idx", "val").mapInArrow(make, schema)
    n = parts.rdd.getNumPartitions()
    while n > 1:
        n = -(-n // fan_in)
        parts = parts.repartition(n).mapInArrow(join, schema)
    row = parts.head()
    return SketchState(m, ell, kernel) if row is None else sketch_from(row["b"], row["head"], m, ell, kernel)


def weights_frame(spark, weights: dict[int, np.ndarray], schema: str = "t long, feature_id int, weight double") -> DataFrame:
    """Length-m vectors by timestep as a table."""
    t = np.concatenate([np.full(len(w), k) for k, w in weights.items()]) if weights else np.zeros(0, np.int64)
    f = np.concatenate([np.arange(len(w)) for w in weights.values()]) if weights else np.zeros(0, np.int64)
    w = np.concatenate(list(weights.values())) if weights else np.zeros(0)
    return spark.createDataFrame(pa.table([pa.array(t, pa.int64()), pa.array(f, pa.int32()), pa.array(w, pa.float64())], ["t", "feature_id", "weight"]), schema)


def squared_norm(points: DataFrame) -> float:
    return points.select(F.sum(F.aggregate("val", F.lit(0.0), lambda a, x: a + x * x)).alias("s")).head()["s"] or 0.0


def entry_norms(long: DataFrame) -> DataFrame:
    """One row: Frobenius norm, sum of absolute entries, largest absolute entry."""
    v = F.col("value")
    return long.agg(F.sqrt(F.sum(v * v)).alias("frobenius"), F.sum(F.abs(v)).alias("one"), F.max(F.abs(v)).alias("largest"))


def spectral_norm(points: DataFrame, m: int, method: str = "auto") -> float:
    """The largest singular value of all points."""
    return float(truncated_svd(points, m, 1, method)[1][0])
