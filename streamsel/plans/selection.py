"""Feature weights over a stream of timesteps, and their offline counterparts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.operators.blocked import blocked_weights
from streamsel.operators.distributed import feature_gram, merged_sketch, sketch_from, sketch_rows, truncated_svd, weights_frame
from streamsel.operators.local import dense_columns, eig_descending, thin
from streamsel.operators.regression import lasso_targets
from streamsel.operators.sketch import RelativeAlpha, SketchSelector, SketchState, as_alpha, ridge_from_svd, score_max
from streamsel.sources.tables import written


def step_matrices(points: DataFrame, m: int) -> Iterator[tuple[int, np.ndarray]]:
    """(t, m x n_t) in order of t."""
    for t, idx, val in step_points(points):
        yield t, dense_columns(m, idx, val)


def step_points(points: DataFrame) -> Iterator[tuple[int, list, list]]:
    """(t, idx, val) in order of t, one step on the driver at a time. For steps that one machine
    holds; `mergeable` keeps points on the executors."""
    ordered = points.select(F.col("t").cast("long").alias("t"), F.col("point_id").cast("long").alias("point_id"), "idx", "val").orderBy("t", "point_id")
    held: list = []
    now = None
    for row in ordered.mapInArrow(packed_steps, "t long, sizes binary, idx binary, val binary").toLocalIterator(prefetchPartitions=True):
        if now is not None and row["t"] != now:
            yield now, [x for idx, _ in held for x in idx], [x for _, val in held for x in val]
            held = []
        now = row["t"]
        cuts = np.cumsum(np.frombuffer(row["sizes"], "<i4"))[:-1]
        held.append((np.split(np.frombuffer(row["idx"], "<i4"), cuts), np.split(np.frombuffer(row["val"], "<f8"), cuts)))
    if held:
        yield now, [x for idx, _ in held for x in idx], [x for _, val in held for x in val]


def packed_steps(batches) -> Iterator[pa.RecordBatch]:
    """Sorted points as a row for each step of a batch, so that no cell is an object on its way to the driver."""
    for batch in batches:
        t = batch.column(0).to_numpy()
        cuts = np.concatenate([[0], np.flatnonzero(t[1:] != t[:-1]) + 1, [len(t)]]) if len(t) else [0]
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            idx, val = (batch.column(k).slice(lo, hi - lo) for k in (2, 3))
            cells = (pc.fill_null(pc.list_value_length(idx), 0).to_numpy(zero_copy_only=False), idx.flatten().to_numpy(zero_copy_only=False), val.flatten().to_numpy(zero_copy_only=False))
            yield pa.RecordBatch.from_arrays([pa.array([int(t[lo])], pa.int64()), *(pa.array([x.astype(kind).tobytes()], pa.binary()) for x, kind in zip(cells, ("<i4", "<i4", "<f8"), strict=True))], ["t", "sizes", "idx", "val"])


def step_ranges(points: DataFrame, ranges: int) -> DataFrame:
    """`points` with `part`: ranges of whole timesteps of about equal numbers of points, in order of t.
    Their bounds are quantiles of t, the same whenever they are asked for."""
    shares = [i / ranges for i in range(1, ranges)]
    bounds = points.agg(F.percentile_approx("t", F.array(*[F.lit(x) for x in shares]), F.lit(10_000)).alias("b")).head()["b"] if shares else []
    inside = F.size(F.filter(F.array(*[F.lit(int(x)) for x in sorted(set(bounds or []))]).cast("array<bigint>"), lambda x: F.col("t") > x))
    return points.select(inside.cast("int").alias("part"), F.col("t").cast("long").alias("t"), F.col("point_id").cast("long").alias("point_id"), "idx", "val")


def steps_in(batches) -> Iterator[tuple[int, int, list, list, bytes | None, bytes | None]]:
    """(part, t, idx, val, b, head) of each step of sorted batches (part, t, point_id, idx, val, b, head);
    only one step is held at a time."""
    now, idx, val, extra = None, [], [], (None, None)
    for batch in batches:
        part, t, i, v = (batch.column(k).to_pylist() for k in (0, 1, 3, 4))
        b, head = ((batch.column(k) for k in (5, 6)) if batch.num_columns > 5 else (None, None))
        for n, key in enumerate(zip(part, t, strict=True)):
            if key != now:
                if now is not None:
                    yield (*now, idx, val, *extra)
                now, idx, val = key, [], []
                extra = (b[n].as_py(), head[n].as_py()) if b is not None else (None, None)
            if i[n] is not None:
                idx.append(i[n])
                val.append(v[n])
    if now is not None:
        yield (*now, idx, val, *extra)


def range_weights(points: DataFrame, m: int, k: int, ell: int, alpha, kernel: str = "auto", ranges: int | None = None) -> DataFrame:
    """t, feature_id, weight at every step, made on the executors. Each range of steps is sketched by a
    task; the sketches of the ranges before it (at most `ranges` - 1 merges of m x ell doubles, however
    long the stream) become a range's start, from which a second pass takes its steps in order. The
    driver never holds points, nor more than one range's sketch beside the running one."""
    spark = points.sparkSession
    ranges = ranges or min(max(spark.sparkContext.defaultParallelism, 2), 64)
    placed = written(step_ranges(points, ranges), "ranges")

    def in_order(df: DataFrame) -> DataFrame:
        return df.repartitionByRange(ranges, "part").sortWithinPartitions("part", "t", "point_id")

    def sketch(batches):
        state, now = None, None
        for part, _, idx, val, _, _ in steps_in(batches):
            if part != now:
                if state is not None:
                    yield with_part(state, now)
                state, now = SketchState(m, ell, kernel), part
            state.absorb_points(idx, val)
        if state is not None:
            yield with_part(state, now)

    def with_part(state: SketchState, part: int) -> pa.RecordBatch:
        row = sketch_rows(state)
        return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), row.column(0), row.column(1)], ["part", "b", "head"])

    sketches = written(in_order(placed).mapInArrow(sketch, "part int, b binary, head binary"), "range-sketches")
    columns = "part int, t long, point_id long, idx array<int>, val array<double>, b binary, head binary"
    starts, state = None, None
    for row in sketches.orderBy("part").toLocalIterator():
        if state is not None:  # a start goes before all steps of its range
            head = sketch_rows(state)
            start = spark.createDataFrame([(row["part"], -(1 << 62), -1, None, None, head.column(0)[0].as_py(), head.column(1)[0].as_py())], columns)
            start = written(start, "start")
            starts = start if starts is None else starts.unionByName(start)
        own = sketch_from(row["b"], row["head"], m, ell, kernel)
        state = own if state is None else state.merge(own)
    whole = placed.select("*", F.lit(None).cast("binary").alias("b"), F.lit(None).cast("binary").alias("head"))
    whole = whole if starts is None else whole.unionByName(starts)

    def weigh(batches):
        state, now = None, None
        for part, t, idx, val, b, head in steps_in(batches):
            if part != now:
                now, state = part, SketchState(m, ell, kernel)
            if b is not None:
                state = sketch_from(b, head, m, ell, kernel)
                continue
            w = state.absorb_points(idx, val).weights(k, alpha)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(m, t)), pa.array(np.arange(m, dtype=np.int32)), pa.array(w)], ["t", "feature_id", "weight"])

    return in_order(whole).mapInArrow(weigh, "t long, feature_id int, weight double")


def stream_weights(points: DataFrame, m: int, k: int, ell: int | None = None, alpha=RelativeAlpha(3), mode: str = "sequential", kernel: str = "auto", **selector) -> DataFrame:
    """t, feature_id, weight at every step, from one pass over the points.

    `sequential` is the exact recursion; `mergeable` sketches ranges of steps in parallel and starts
    each range from the merged sketches before it, which obeys the same error bound without being
    equal bit by bit. The kernel `blocked` is the exact recursion with the features dealt to the
    executors in blocks, for feature spaces too large for one node; it takes `width` and `decay`."""
    if kernel == "blocked":
        return blocked_weights(points, m, k, ell, alpha, **selector)
    chooser = SketchSelector(m, k, ell, alpha, kernel, **selector)
    out: dict[int, np.ndarray] = {}
    if mode == "sequential":
        for t, idx, val in step_points(points):
            out[t] = chooser.update_points(idx, val)
    elif mode == "mergeable":
        return range_weights(points, m, k, chooser.state.ell, chooser.alpha, kernel)
    else:
        raise ValueError(f"unknown mode {mode!r}")
    return weights_frame(points.sparkSession, out)


def final_weights(points: DataFrame, m: int, k: int, ell: int, alpha=RelativeAlpha(3)) -> np.ndarray:
    """Weights after all points by tree merges only: the form for very large steps."""
    return merged_sketch(points, m, ell).weights(k, alpha)


def offline_weights(points: DataFrame, m: int, k: int, alpha=RelativeAlpha(3), p: int = 2, method: str = "auto") -> np.ndarray:
    """The prototype on all points: truncated SVD, regression on the right singular vectors, score.
    p is 2 (ridge) or 1 (lasso); alpha 0 with p = 2 is the unregularised form."""
    if p not in (1, 2):
        raise ValueError("p is 1 or 2")
    u, s = truncated_svd(points, m, k, method)
    value = as_alpha(alpha).at(float(s[-1]))
    if p == 2:
        return score_max(ridge_from_svd(u, s, value))
    gram = feature_gram(points, m)
    x = lasso_targets(points.sparkSession, gram, u * s, alpha=value)
    best = x.groupBy("feature_id").agg(F.max(F.abs("x")).alias("w")).toPandas().sort_values("feature_id")
    return best["w"].to_numpy()


def offline_by_step(points: DataFrame, m: int, k: int, alpha=RelativeAlpha(3)) -> DataFrame:
    """The prototype on every prefix, from sums of the steps' Gram matrices (m x m each)."""

    def gram(frame: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros((m, m))
        for lo in range(0, len(frame), 1000):
            y = dense_columns(m, list(frame["idx"][lo : lo + 1000]), list(frame["val"][lo : lo + 1000]))
            total += y @ y.T
        return pd.DataFrame({"t": [int(frame["t"].iloc[0])], "data": [total.tobytes()]})

    grams = points.select("t", "idx", "val").groupBy("t").applyInPandas(gram, "t long, data binary")
    total, out = np.zeros((m, m)), {}
    for row in grams.orderBy("t").toLocalIterator():
        total = total + np.frombuffer(row["data"]).reshape(m, m)
        u, values = eig_descending(total)
        u, s = thin(u, np.sqrt(np.maximum(values, 0)), k)
        out[row["t"]] = score_max(ridge_from_svd(u, s, as_alpha(alpha).at(float(s[-1]))))
    return weights_frame(points.sparkSession, out)


def frozen_subset(points: DataFrame, m: int, k: int, first_points: int = 2000, h: int = 200, **options) -> DataFrame:
    """feature_id, weight of the h best after the first points of the stream; never updated."""
    from streamsel.operators.select import top_h

    first = points.orderBy("t", "point_id").limit(first_points)
    weights = stream_weights(first, m, k, **options)
    last = weights.agg(F.max("t").alias("last"))
    return top_h(weights.join(F.broadcast(last), F.col("t") == F.col("last")).select("feature_id", "weight"), h)


def full_store(points: DataFrame, weights: DataFrame, h: int) -> DataFrame:
    """All points on the h features that are best at the last step."""
    from streamsel.operators.select import restrict, top_h

    last = weights.agg(F.max("t").alias("last"))
    return restrict(points, top_h(weights.join(F.broadcast(last), F.col("t") == F.col("last")).select("feature_id", "weight"), h))


def save_sketch(spark, state: SketchState, path: str, batch_id: int) -> None:
    """One version of the state: a row of m * ell doubles under its batch number."""
    row = sketch_rows(state).to_pandas()
    row["m"], row["ell"], row["steps"] = state.m, state.ell, state.steps
    spark.createDataFrame(row).coalesce(1).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")


def load_sketch(spark, path: str, batch_id: int, kernel: str = "auto") -> SketchState:
    row = spark.read.parquet(f"{path}/batch={batch_id}").head()
    state = sketch_from(bytes(row["b"]), bytes(row["head"]), row["m"], row["ell"], kernel)
    state.steps = row["steps"]
    return state


def merge_sketches(spark, paths: list[tuple[str, int]], kernel: str = "auto") -> SketchState:
    """One sketch from those that several jobs have saved (path, batch), merged in the order given."""
    state = None
    for path, batch_id in paths:
        other = load_sketch(spark, path, batch_id, kernel)
        if state is not None and (other.m, other.ell) != (state.m, state.ell):
            raise ValueError("sketches of different shapes do not merge")
        state = other if state is None else state.merge(other)
    if state is None:
        raise ValueError("no sketch to merge")
    return state
