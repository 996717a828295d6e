"""The sketch by blocks of features, for feature spaces that no single node holds.

A block of `width` features is one row of the state table: its part of the sketch, width x ell
doubles. Consecutive steps are taken together, as long as their points are few: every block is joined
with the cells of its features. The Gram matrix of sketch and points is the sum of the blocks' own,
added in a tree. It holds all that the recursion needs, step by step, on the driver; what it gives for
each step turns each block into its next part. Two passes take a run of steps. The driver holds (ell + n)
squared doubles for the n points of a run (a million, or one step's), an executor a block of width x (ell + n).
"""

from __future__ import annotations

import uuid
from math import ceil

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from streamsel.operators.distributed import CELLS, tree_sum
from streamsel.operators.local import eig_descending
from streamsel.operators.sketch import RelativeAlpha, as_alpha, default_ell, lowered, ridge_from_svd, score_max, with_ties
from streamsel.sources.tables import forget, shared_folder, written

WIDTH = 8_192
STATE = "block long, b binary"


class BlockedSketch:
    """The state of `SketchState`, one block of features a row, and its updates."""

    def __init__(self, spark, m: int, ell: int, width: int = WIDTH, decay: float = 1.0):
        if not 1 <= ell <= m:
            raise ValueError("ell must be between 1 and m")
        self.spark, self.m, self.ell, self.width, self.decay = spark, m, ell, width, decay
        self.sigma, self.taken, self.steps, self.path = np.zeros(ell), 0.0, 0, None
        self.folder, self.passes = f"{shared_folder(spark)}/blocked-{uuid.uuid4().hex}", 0

    def cells(self, placed: DataFrame) -> DataFrame:
        """part, block, row, col, value of points (part, col, idx, val), checked."""
        each = placed.select("part", "col", F.explode(F.arrays_zip("idx", "val")).alias("cell"))
        feature = F.col("cell.idx").cast("long")
        cells = written(each.select("part", F.floor(feature / self.width).cast("long").alias("block"), (feature % self.width).cast("int").alias("row"), "col", F.col("cell.val").cast("double").alias("value")), "cells", by="part")
        lowest, highest, finite = cells.agg(F.min(F.least("block", "row")), F.max(F.col("block") * self.width + F.col("row")), F.bool_and(F.abs("value") < float("inf"))).head()
        if lowest is not None and (lowest < 0 or highest >= self.m):
            raise ValueError("a feature number is outside the feature space")
        if finite is False:
            raise ValueError("values must be finite")
        return cells

    def absorb(self, step: DataFrame) -> BlockedSketch:
        """One timestep of packed points (point_id, idx, val)."""
        for cells, sizes in self.parts(step.withColumn("t", F.lit(0).cast("long"))):
            self.absorb_part(cells, list(sizes.values()))
        return self

    def parts(self, points: DataFrame) -> list[tuple[DataFrame, dict[int, int]]]:
        """Runs of steps of points (t, point_id, idx, val), as many as one pass may take: their cells, and
        the number of points of each step."""
        counts = {r["t"]: r["n"] for r in points.groupBy("t").agg(F.count(F.lit(1)).alias("n")).orderBy("t").toLocalIterator()}  # one row a step
        runs: list[dict[int, int]] = []
        for t, n in counts.items():
            if not runs or not self.fits([*runs[-1].values(), n]):
                runs.append({})
            runs[-1][t] = n
        if not runs:
            return []
        rows = []
        for part, run in enumerate(runs):
            at = 0
            for t, n in run.items():
                rows.append((t, part, at))
                at += n
        places = F.broadcast(self.spark.createDataFrame(rows, "t long, part int, first long"))
        number = F.row_number().over(Window.partitionBy("t").orderBy("point_id")) - 1
        placed = points.withColumn("number", number).join(places, "t").select("part", (F.col("first") + F.col("number")).cast("int").alias("col"), "idx", "val")
        cells = self.cells(placed)
        return [(cells.where(F.col("part") == part).drop("part"), run) for part, run in enumerate(runs)]

    def fits(self, sizes: list[int]) -> bool:
        """Whether one pass may take steps of so many points: their Gram matrix, a block, and what is
        broadcast stay small."""
        wide = self.ell + sum(sizes)
        return wide * wide <= CELLS // 4 and wide * self.width <= CELLS and ((len(sizes) - 1) * self.ell + wide) * self.ell <= CELLS

    def absorb_part(self, cells: DataFrame, sizes: list[int], k: int | None = None, alpha=None) -> None:
        """Consecutive timesteps of cells (block, row, col, value), by one Gram matrix and one update of
        the blocks. With k, the weights after each step (step, feature_id, weight) stay in the pass's folder."""
        self.steps += len(sizes)
        n = sum(sizes)
        m, ell, width, fade = self.m, self.ell, self.width, self.decay**0.5
        first = [int(x) for x in np.cumsum([0, *sizes])]

        def columns(left: pa.Table, right: pa.Table) -> tuple[int, np.ndarray]:
            c = np.zeros((width, ell + n))
            if right.num_rows:
                c[:, :ell] = np.frombuffer(right.column("b")[0].as_py(), "<f8").reshape(width, ell)
            block = (left if left.num_rows else right).column("block")[0].as_py()
            left = left.filter(pc.is_valid(left.column("row")))
            if left.num_rows:
                row, col, value = (left.column(x).to_numpy() for x in ("row", "col", "value"))
                np.add.at(c, (row, ell + col), value)
            return block, c

        def gram(left: pa.Table, right: pa.Table) -> pa.Table:
            c = columns(left, right)[1]
            return pa.table([pa.array([0], pa.int32()), pa.array([(c.T @ c).tobytes()], pa.binary())], ["part", "data"])

        # the sketch times points, and points times points: all that the steps need from the blocks
        grams = by_block_of(cells, self.path, self.spark).applyInArrow(gram, "part int, data binary")
        if ceil(m / width) * (ell + n) ** 2 <= CELLS:  # few blocks: the driver adds, without a job to merge them
            total = sum((np.frombuffer(row["data"], "<f8") for row in grams.collect()), np.zeros((ell + n) ** 2))
        else:
            total = tree_sum(grams)
        total = np.zeros((ell + n, ell + n)) if total is None else total.reshape(ell + n, ell + n)
        cross, points = total[:ell, ell:], total[ell:, ell:]
        turns, chosen = [], []
        for lo, hi in zip(first[:-1], first[1:], strict=True):
            own = cross[:, lo:hi] * fade
            whole = np.block([[np.diag(self.sigma**2 * self.decay), own], [own.T, points[lo:hi, lo:hi]]])
            vectors, values = eig_descending(whole)
            s = np.sqrt(np.maximum(values[:ell], 0))
            s = np.pad(s, (0, ell - len(s)))
            live = np.flatnonzero(s > 1e-8 * max(s[0], 1e-300))
            s[np.setdiff1d(np.arange(ell), live)] = 0
            sigma = lowered(s)
            turn = np.zeros((ell + hi - lo, ell))
            turn[:, live] = vectors[:, live] / s[live] * sigma[live]
            cross = turn[:ell].T @ (cross * fade) + turn[ell:].T @ points[lo:hi]
            self.sigma, self.taken = sigma, self.taken * self.decay + s[-1] ** 2
            turns.append(turn)
            if k is not None:
                chosen.append((sigma, with_ties(sigma, k), as_alpha(alpha).at(float(sigma[k - 1]))))
        shared = self.spark.sparkContext.broadcast((turns, chosen))  # (ell + n_t) x ell a step

        def update(left: pa.Table, right: pa.Table) -> pa.Table:
            block, c = columns(left, right)
            b, (turns, chosen) = c[:, :ell], shared.value
            low, high = block * width, min(m, (block + 1) * width)
            steps, weights = [], []
            for i, turn in enumerate(turns):
                b = b @ turn[:ell] * fade + c[:, ell + first[i] : ell + first[i + 1]] @ turn[ell:]
                if chosen:
                    sigma, most, value = chosen[i]
                    u = b[: high - low, :most] * np.divide(1.0, sigma[:most], out=np.zeros(most), where=sigma[:most] > 0)
                    weights.append(score_max(ridge_from_svd(u, sigma[:most], value)))
                    steps.append(np.full(high - low, i, np.int32))
            size = (high - low) * len(steps)
            return pa.table({
                "block": pa.array(np.full(size + 1, block), pa.int64()),
                "b": pa.array([*[None] * size, b.astype("<f8").tobytes()], pa.binary()),
                "step": pa.array([*(np.concatenate(steps).tolist() if steps else []), None], pa.int32()),
                "feature_id": pa.array([*list(range(low, high)) * len(steps), None], pa.int64()),
                "weight": pa.array([*(np.concatenate(weights).tolist() if weights else []), None], pa.float64()),
            })

        # weights are of all features, also of blocks that no step had
        if k is not None:
            none = self.spark.range(ceil(m / width)).select(F.col("id").alias("block"), *[F.lit(None).cast(kind).alias(x) for x, kind in (("row", "int"), ("col", "int"), ("value", "double"))])
            cells = cells.unionByName(none)
        before, self.path = self.path, f"{self.folder}/pass={self.passes}"
        self.passes += 1
        by_block_of(cells, before, self.spark).applyInArrow(update, f"{STATE}, step int, feature_id long, weight double").write.parquet(self.path)
        if before and k is None:
            forget(self.spark, before)
        shared.destroy()


def state_at(path: str | None, spark) -> DataFrame:
    return spark.read.schema(STATE).parquet(path).where("b IS NOT NULL") if path else spark.createDataFrame([], STATE)


def by_block_of(cells: DataFrame, path: str | None, spark):
    """Cells beside the state that is written at `path`, block by block."""
    return cells.groupBy("block").cogroup(state_at(path, spark).groupBy("block"))


def blocked_weights(points: DataFrame, m: int, k: int, ell: int | None = None, alpha=RelativeAlpha(3), width: int = WIDTH, decay: float = 1.0) -> DataFrame:
    """t, feature_id, weight at every step, the exact recursion with m spread over the executors."""
    spark, ell = points.sparkSession, default_ell(m, k) if ell is None else ell
    if k > ell:
        raise ValueError("k must not exceed ell")
    placed = written(points.select(F.col("t").cast("long").alias("t"), "point_id", "idx", "val"), "steps")
    sketch, names = BlockedSketch(spark, m, ell, width, decay), []
    for cells, sizes in sketch.parts(placed):
        names += [(sketch.passes, step, t) for step, t in enumerate(sizes)]
        sketch.absorb_part(cells, list(sizes.values()), k, alpha)
    if not names:
        return spark.createDataFrame([], "t long, feature_id int, weight double")
    found = spark.read.schema("step int, feature_id long, weight double, pass int").parquet(sketch.folder).where("weight IS NOT NULL")
    steps = F.broadcast(spark.createDataFrame(names, "pass int, step int, t long"))  # one row a step
    return found.join(steps, ["pass", "step"]).select("t", F.col("feature_id").cast("int").alias("feature_id"), "weight")
