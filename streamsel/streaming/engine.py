"""The selector as a streaming query: a micro-batch is a timestep, or a run of them."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.operators.distributed import CELLS, merged_sketch, sketch_from, sketch_rows, weights_frame
from streamsel.operators.select import retain_per_step, retained_features
from streamsel.operators.sketch import SketchSelector, SketchState
from streamsel.plans.selection import load_sketch, save_sketch, steps_in
from streamsel.sources.tables import forget, overwrite_steps


def _exists(spark, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(target)


def step_sketches(batch: DataFrame, m: int, ell: int) -> list[tuple[int, SketchState]]:
    """(t, sketch) of each timestep of points (t, point_id, idx, val), in order of t."""
    taken = min(1000, 64 * CELLS // max(m, 1))  # as many points at once as in `merged_sketch`

    def make(batches):
        for _, t, idx, val, _, _ in steps_in(batches):
            state = SketchState(m, ell)
            for lo in range(0, len(idx), max(ell, taken)):
                state.absorb_points(idx[lo : lo + max(ell, taken)], val[lo : lo + max(ell, taken)])
            row = sketch_rows(state)
            yield pa.RecordBatch.from_arrays([pa.array([t], pa.int64()), row.column(0), row.column(1)], ["t", "b", "head"])

    steps = batch.select(F.lit(0).alias("part"), F.col("t").cast("long").alias("t"), F.col("point_id").cast("long").alias("point_id"), "idx", "val")
    n = batch.sparkSession.sparkContext.defaultParallelism
    rows = steps.repartition(n, "t").sortWithinPartitions("t", "point_id").mapInArrow(make, "t long, b binary, head binary").collect()
    return [(r["t"], sketch_from(r["b"], r["head"], m, ell, "auto")) for r in sorted(rows, key=lambda r: r["t"])]


def in_steps(points: DataFrame, n_t: int, path: str, run: int = 64) -> DataFrame:
    """Points in order of their ids with timesteps of `n_t`, written to `path`, `run` whole steps a file, and read again."""
    placed = points.repartition(1).sortWithinPartitions("point_id").withColumn("t", F.floor(F.monotonically_increasing_id() / n_t).cast("long"))
    placed.write.option("maxRecordsPerFile", n_t * run).parquet(path)
    return points.sparkSession.read.schema(placed.schema).parquet(path)


def select_stream(points: DataFrame, m: int, k: int, ell: int, out: str, alpha=None, retain: tuple[int, int] | None = None, keep_versions: int = 2):
    """A started query: `points` (point_id, idx, val) is a stream. Each micro-batch is sketched on
    the executors and merged into the state, which is written as a version under the batch number,
    so a replayed batch starts from the version before it and writes the same again. Weights go to
    `out`/weights/t=..; with retain=(g, h) the cells of the g*h best go to `out`/cells/t=..
    Where `points` has a column t, a micro-batch is a run of whole timesteps, which come in order of t: they
    are sketched together and merged one by one, so the jobs of a micro-batch serve all of its steps; a
    sketch (m x ell doubles) of each of them reaches the driver."""
    options = {} if alpha is None else {"alpha": alpha}
    stepped = "t" in points.columns

    def step(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        chooser = SketchSelector(m, k, ell, **options)
        state = chooser.state
        if batch_id and _exists(spark, f"{out}/state/batch={batch_id - 1}/_SUCCESS"):
            state = load_sketch(spark, f"{out}/state", batch_id - 1)
        found = {}
        for t, sketch in step_sketches(batch, m, ell) if stepped else [(batch_id, merged_sketch(batch, m, ell))]:
            found[t] = state.merge(sketch).weights(k, chooser.alpha)
        weights = weights_frame(spark, found)
        overwrite_steps(weights.coalesce(1), f"{out}/weights")
        if retain:
            t = F.col("t") if stepped else F.lit(batch_id)
            long = batch.select(t.cast("long").alias("t"), "point_id", F.explode(F.arrays_zip("idx", "val")).alias("c")).select("t", "point_id", F.col("c.idx").alias("feature_id"), F.col("c.val").alias("value"))
            kept = retain_per_step(long, F.broadcast(weights), *retain)
            overwrite_steps(kept.repartition("t") if stepped else kept, f"{out}/cells")
            chosen = retained_features(weights, *retain)
            if batch_id and _exists(spark, f"{out}/chosen/batch={batch_id - 1}/_SUCCESS"):
                chosen = chosen.intersect(spark.read.parquet(f"{out}/chosen/batch={batch_id - 1}"))
            chosen.coalesce(1).write.mode("overwrite").parquet(f"{out}/chosen/batch={batch_id}")
        save_sketch(spark, state, f"{out}/state", batch_id)
        old = f"{out}/state/batch={batch_id - keep_versions}"
        if batch_id >= keep_versions and _exists(spark, old):
            forget(spark, old)

    return points.writeStream.foreachBatch(step).option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True).start()


def keyed_weights(points: DataFrame, key: str, m: int, k: int, ell: int, alpha=None, order: str = "t") -> DataFrame:
    """key, feature_id, weight, rank: a selector of its own for each key, in batch form. The
    points of a key are sketched in slices first, so that a key with a third of all rows does not
    meet in one task."""
    from streamsel.operators.distributed import sketch_from, sketch_rows
    from streamsel.operators.local import dense_columns
    from streamsel.operators.sketch import SketchState

    options = {} if alpha is None else {"alpha": alpha}

    def make(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("point_id")
        state = SketchState(m, ell)
        for lo in range(0, len(frame), 1000):
            state.absorb(dense_columns(m, list(frame["idx"][lo : lo + 1000]), list(frame["val"][lo : lo + 1000])))
        row = sketch_rows(state).to_pandas()
        row.insert(0, "key", frame["key"].iloc[0])
        row.insert(1, "slice", int(frame["slice"].iloc[0]))
        return row

    def join(frame: pd.DataFrame) -> pd.DataFrame:
        chooser = SketchSelector(m, k, ell, **options)
        for b, head in frame.sort_values("slice")[["b", "head"]].itertuples(index=False):
            chooser.state.merge(sketch_from(b, head, m, ell, "auto"))
        w = chooser.state.weights(k, chooser.alpha)
        out = pd.DataFrame({"key": frame["key"].iloc[0], "feature_id": range(m), "weight": w})
        out = out.sort_values(["weight", "feature_id"], ascending=[False, True])
        out["rank"] = range(1, m + 1)
        return out

    keyed = points.select(F.col(key).cast("string").alias("key"), F.pmod(F.xxhash64("point_id"), F.lit(16)).cast("int").alias("slice"), "point_id", "idx", "val")
    parts = keyed.groupBy("key", "slice").applyInPandas(make, "key string, slice int, b binary, head binary")
    return parts.groupBy("key").applyInPandas(join, "key string, feature_id int, weight double, rank int")


def keyed_stream(points: DataFrame, key: str, m: int, k: int, ell: int, ttl_ms: int | None = None):
    """key, feature_id, weight after each micro-batch, with one sketch of state for each key
    (small feature spaces: the state of a key is m x ell doubles)."""
    from pyspark.sql.streaming import StatefulProcessor

    class Processor(StatefulProcessor):
        def init(self, handle):
            self.kept = handle.getValueState("sketch", "b binary, head binary", **({"ttlDurationMs": ttl_ms} if ttl_ms else {}))

        def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
            from streamsel.operators.distributed import sketch_from, sketch_rows
            from streamsel.operators.local import dense_columns

            chooser = SketchSelector(m, k, ell)
            if self.kept.exists():
                b, head = self.kept.get()
                chooser.state = sketch_from(bytes(b), bytes(head), m, ell, "auto")
            for frame in rows:
                chooser.state.absorb(dense_columns(m, list(frame["idx"]), list(frame["val"])))
            row = sketch_rows(chooser.state).to_pandas().iloc[0]
            self.kept.update((row["b"], row["head"]))
            yield pd.DataFrame({"key": [key[0]] * m, "feature_id": range(m), "weight": chooser.state.weights(k, chooser.alpha)})

        def close(self):
            pass

    named = points.withColumn("key", F.col(key).cast("string")).select("key", "point_id", "idx", "val")
    return named.groupBy("key").transformWithStateInPandas(statefulProcessor=Processor(), outputStructType="key string, feature_id int, weight double", outputMode="Append", timeMode="ProcessingTime" if ttl_ms else "None")
