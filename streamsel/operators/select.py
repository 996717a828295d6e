"""Ranking features by weight, choosing the best, restricting points, and keeping only some cells."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rank_features(weights: DataFrame) -> DataFrame:
    """rank by weight (largest first; equal weights by feature), in each timestep if there are any."""
    keys = ["t"] if "t" in weights.columns else []
    order = Window.partitionBy(*keys).orderBy(F.desc("weight"), "feature_id")
    return weights.withColumn("rank", F.row_number().over(order))


def top_h(weights: DataFrame, h: int) -> DataFrame:
    """The h best of each step; without steps a top-k, which needs no full sort."""
    if "t" in weights.columns:
        return rank_features(weights).where(F.col("rank") <= h)
    return weights.orderBy(F.desc("weight"), "feature_id").limit(h)


def restrict(points: DataFrame, features: DataFrame, most: int = 1_000_000) -> DataFrame:
    """Packed points on the chosen features only. The choice is broadcast if it has at most `most`
    features; the filter then runs inside each row."""
    ids = [r["feature_id"] for r in features.select("feature_id").limit(most + 1).toLocalIterator()]
    if len(ids) > most:
        from streamsel.functions.points import pack, unpack

        keys = [c for c in points.columns if c not in ("point_id", "idx", "val")]
        return pack(restrict_long(unpack(points), features), *keys)
    chosen = F.array(*[F.lit(i) for i in ids]) if len(ids) <= 5000 else None
    if chosen is None:
        table = F.broadcast(features.agg(F.collect_set("feature_id").alias("_chosen")))
        points, chosen = points.join(table), F.col("_chosen")
    marked = points.withColumn("_set", F.map_from_arrays(chosen, F.transform(chosen, lambda x: F.lit(True))))
    cells = F.filter(F.arrays_zip("idx", "val"), lambda c: F.element_at(F.col("_set"), c["idx"]).isNotNull())
    out = marked.withColumn("_cells", cells).withColumn("idx", F.col("_cells.idx")).withColumn("val", F.col("_cells.val"))
    return out.drop("_set", "_cells", "_chosen")


def restrict_long(points: DataFrame, features: DataFrame) -> DataFrame:
    return points.join(features.select("feature_id"), "feature_id", "left_semi")


def retain_per_step(points: DataFrame, weights: DataFrame, g: int, h: int) -> DataFrame:
    """Long points: of each step's cells, those of its g*h best features at that time."""
    best = top_h(weights, g * h).select("t", "feature_id")
    return points.join(best, ["t", "feature_id"], "left_semi")


def retained_features(weights: DataFrame, g: int, h: int, final: str = "intersection") -> DataFrame:
    """Features among the g*h best at every step; `top_h` keeps the h of these that weigh most at the end."""
    ranked = rank_features(weights)
    steps = weights.agg(F.countDistinct("t").alias("steps"), F.max("t").alias("last"))
    always = ranked.where(F.col("rank") <= g * h).groupBy("feature_id").agg(F.count(F.lit(1)).alias("seen"))
    always = always.join(F.broadcast(steps), F.col("seen") == F.col("steps")).select("feature_id")  # one row
    if final == "intersection":
        return always
    last = weights.join(F.broadcast(steps), F.col("t") == F.col("last")).select("feature_id", "weight")
    return top_h(last.join(always, "feature_id", "left_semi"), h).select("feature_id")


def storage_cost(points: DataFrame, weights: DataFrame, gs: list[int], h: int) -> DataFrame:
    """g, cells_kept, cells_full: one pass, from the smallest g that keeps a cell."""
    ranked = rank_features(weights).select("t", "feature_id", "rank")
    cells = points.join(ranked, ["t", "feature_id"], "left")
    counts = [F.count(F.when(F.col("rank") <= g * h, 1)).alias(f"g{g}") for g in gs]
    row = cells.agg(F.count(F.lit(1)).alias("cells_full"), *counts)
    pairs = F.explode(F.array(*[F.struct(F.lit(g).alias("g"), F.col(f"g{g}").alias("cells_kept")) for g in gs])).alias("p")
    return row.select(pairs, "cells_full").select("p.g", "p.cells_kept", "cells_full")


def drift(weights: DataFrame, h: int) -> DataFrame:
    """t, kept, gained, jaccard against the step before, of the h best."""
    best = top_h(weights, h).select("t", "feature_id")
    before = best.select((F.col("t") + 1).alias("t"), "feature_id", F.lit(1).alias("was"))
    both = best.join(before, ["t", "feature_id"], "left").groupBy("t").agg(F.count("was").alias("kept"), F.count(F.lit(1)).alias("n"))
    return both.where("t > 0").select("t", "kept", (F.col("n") - F.col("kept")).alias("gained"), (F.col("kept") / (2 * F.col("n") - F.col("kept"))).alias("jaccard"))
