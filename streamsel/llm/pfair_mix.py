"""Mixing sources to target weights by a Pfair schedule, in DataFrame operations only.

Documents of a source are cut into blocks of `block_docs`. Weights are rounded to
`m / period` (largest remainders first, at least 1 each). The i-th block of a source of
weight w may start at slot floor((i - 1) / w) and must be in a slot before ceil(i / w);
in each slot the released block with the earliest deadline goes (equal deadlines: the
heavier source, then its name). This keeps every source, while it lasts, less than one
block from its share at every slot, and it repeats after `period` slots, so one period is
simulated (inside one SQL `aggregate`) and all documents find their slots by arithmetic.
Slots of a source that has run out stay empty, which leaves the others at their ratios.

Every row is placed once. Defined results: a null source is a source of its own; repeated
rows are rows like any other; a source without a target weight gets the mean of the
weights given; without any targets the weights are the sources' sizes to the power
`temperature`. Empty table: no rows.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from streamsel.llm.common import let, stash
from streamsel.llm.rows import unused


def ranked_in_source(docs: DataFrame, id_col: str, source_col: str, bucket_rows: int = 20_000) -> tuple[DataFrame, DataFrame]:
    """The documents with their place in their source, and the size of each source. Places come
    from counts of (source, id bucket), so that a source with a third of all rows is dealt over
    many tasks."""
    keys = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"))
    buckets = max(64, -(-docs.count() // bucket_rows))
    keys = keys.withColumn("bucket", F.pmod(F.xxhash64("doc_id"), F.lit(buckets)).cast("int"))
    counts = stash(keys.groupBy("source", "bucket").agg(F.count(F.lit(1)).alias("n")), "sizes")
    before = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(F.col("source").alias("of"), F.col("bucket").alias("at"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("skip"))
    own = Window.partitionBy("source", "bucket").orderBy("doc_id")
    local = keys.withColumn("local", F.row_number().over(own) - 1)
    placed = local.join(offsets, F.col("source").eqNullSafe(F.col("of")) & (F.col("bucket") == F.col("at")))
    sizes = counts.groupBy("source").agg(F.sum("n").alias("n"))
    return placed.select("doc_id", "source", (F.col("skip") + F.col("local")).alias("place")), sizes


def slot_shares(sizes: DataFrame, weights: Mapping[str, float] | None, temperature: float, period: int) -> DataFrame:
    """(source, share): whole numbers of slots in a period, together `period`."""
    if weights:
        mean = sum(weights.values()) / len(weights)
        given = F.create_map(*[F.lit(x) for pair in weights.items() for x in (pair[0], float(pair[1]))])
        weight = F.coalesce(F.element_at(given, F.col("source")), F.lit(float(mean)))
    else:
        weight = F.pow(F.col("n").cast("double"), F.lit(temperature))
    # one row for each source: a table of the target mix, not of the corpus
    everything = sizes.select("source", weight.alias("weight")).agg(F.sort_array(F.collect_list(F.struct(F.col("source"), F.col("weight")))).alias("all"))
    total = F.aggregate("all", F.lit(0.0), lambda acc, x: acc + x["weight"])
    free = F.lit(period) - F.size("all")  # after one slot each
    quota = F.transform("all", lambda x: F.struct(x["source"].alias("source"), (x["weight"] / F.col("total") * F.col("free")).alias("ideal")))
    rows = everything.withColumn("total", total).withColumn("free", free).withColumn("quota", quota)
    rows = rows.withColumn("short", F.col("free") - F.aggregate("quota", F.lit(0).cast("long"), lambda acc, x: acc + F.floor(x["ideal"])))
    order = F.array_sort(F.transform("quota", lambda x: F.struct((F.floor(x["ideal"]) - x["ideal"]).alias("lack"), x["source"].alias("source"), F.floor(x["ideal"]).alias("base"))))
    rows = rows.withColumn("order", order)
    shares = F.transform("order", lambda x, i: F.struct(x["source"].alias("source"), (x["base"] + 1 + F.when(i < F.col("short"), 1).otherwise(0)).cast("int").alias("share")))
    return rows.select(F.explode(shares).alias("s")).select("s.source", "s.share")


def period_pattern(shares: DataFrame, period: int) -> DataFrame:
    """(source, share, turn, slot): where the blocks of each source go in one period."""
    one = shares.agg(F.sort_array(F.collect_list(F.struct("share", "source")), asc=False).alias("who"))
    start = F.struct(F.transform("who", lambda x: F.lit(0)).alias("done"), F.array().cast("array<struct<who:int,turn:int,slot:int>>").alias("out"))

    def step(state, slot):
        def urgency(x, i):
            done = F.element_at(state["done"], i + 1)
            released = F.floor(done * period / x["share"]) <= slot
            deadline = F.ceil((done + 1) * period / x["share"])
            return F.when(released & (done < x["share"]), F.struct(deadline.cast("int").alias("deadline"), i.alias("i")))

        def place(best):
            turn = F.element_at(state["done"], best["i"] + 1)
            moved = F.transform(state["done"], lambda n, i: F.when(i == best["i"], n + 1).otherwise(n))
            entry = F.struct(best["i"].alias("who"), turn.alias("turn"), slot.alias("slot"))
            return F.when(best.isNull(), state).otherwise(F.struct(moved.alias("done"), F.concat(state["out"], F.array(entry)).alias("out")))

        return let(F.array_min(F.transform(F.col("who"), urgency)), place)

    slots = F.aggregate(F.sequence(F.lit(0), F.lit(period - 1)), start, step)
    placed = one.withColumn("plan", F.explode(slots["out"]))
    who = F.element_at("who", F.col("plan.who") + 1)
    return placed.select(who["source"].alias("of"), who["share"].alias("share"), F.col("plan.turn").alias("turn"), F.col("plan.slot").alias("at_slot"))


def schedule(docs: DataFrame, weights: Mapping[str, float] | None = None, temperature: float = 0.5, block_docs: int = 8, period: int = 512, id_col: str = "doc_id", source_col: str = "source") -> DataFrame:
    """doc_id, source, block, release_slot, deadline_slot, slot, place_in_block, share, period."""
    placed, sizes = ranked_in_source(docs, id_col, source_col)
    sources = sizes.count()
    while period < 4 * sources:
        period *= 2
    pattern = stash(period_pattern(slot_shares(sizes, weights, temperature, period), period), "pattern")
    share = pattern.groupBy("of").agg(F.first("share").alias("share"))
    blocks = placed.join(share, F.col("source").eqNullSafe(F.col("of"))).drop("of")
    block = F.floor(F.col("place") / block_docs)
    blocks = blocks.select("doc_id", "source", "share", block.alias("block"), (F.col("place") % block_docs).cast("int").alias("place_in_block"))
    blocks = blocks.withColumn("own_turn", (F.col("block") % F.col("share")).cast("int"))
    joined = blocks.join(pattern.drop("share"), F.col("source").eqNullSafe(F.col("of")) & (F.col("own_turn") == F.col("turn")))
    round_start = F.floor(F.col("block") / F.col("share")) * period
    return joined.select(
        "doc_id", "source", "block",
        (round_start + F.floor(F.col("own_turn") * period / F.col("share"))).alias("release_slot"),
        (round_start + F.ceil((F.col("own_turn") + 1) * period / F.col("share"))).alias("deadline_slot"),
        (round_start + F.col("at_slot")).alias("slot"), "place_in_block", "share", F.lit(period).alias("period"),
    )


def mix(docs: DataFrame, **options) -> DataFrame:
    """All rows of `docs` with all their columns, in the order of the schedule."""
    id_, source, at = unused(docs.columns, "_id", "_source", "_at")
    plan = schedule(docs, **options).select(F.col("doc_id").alias(id_), F.col("source").alias(source), "slot", "place_in_block").distinct()
    # repeated (doc_id, source) rows share the first of their places
    plan = plan.groupBy(id_, source).agg(F.min(F.struct("slot", "place_in_block")).alias(at))
    same = F.col("doc_id").cast("long").eqNullSafe(F.col(id_)) & F.col("source").cast("string").eqNullSafe(F.col(source))
    joined = docs.join(plan.hint("merge"), same)
    return joined.repartitionByRange(F.col(f"{at}.slot"), F.col(f"{at}.place_in_block")).sortWithinPartitions(at).select(*[F.col(f"`{c}`") for c in docs.columns])
