"""Row numbers that stand for documents while an operator works."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.llm.common import stash


def numbered(docs: DataFrame) -> DataFrame:
    """row_id, doc_id, text. row_id is doc_id where ids are whole and unique; else rows are
    numbered by doc_id (nulls last), then text, so that repeated rows stay rows of their own."""
    flat = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    odd = flat.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where((F.col("n") > 1) | F.col("doc_id").isNull())
    if odd.isEmpty():
        return flat.select(F.col("doc_id").alias("row_id"), "doc_id", "text")
    ordered = flat.orderBy(F.col("doc_id").asc_nulls_last(), F.col("text").asc_nulls_last())
    return stash(ordered.select(F.monotonically_increasing_id().alias("row_id"), "doc_id", "text"), "numbered")


def unused(columns: list[str], *names: str) -> list[str]:
    """`names`, lengthened until none is a column, whatever the case of its letters."""
    taken, out = {c.lower() for c in columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def numbered_whole(docs: DataFrame, name: str = "_row") -> DataFrame:
    """`docs` with all its columns and, as column `name`, the number that `numbered` would give the row."""
    key = F.col("doc_id").cast("long")
    odd = docs.groupBy(key.alias("of")).agg(F.count(F.lit(1)).alias("n")).where((F.col("n") > 1) | F.col("of").isNull())
    if odd.isEmpty():
        return docs.withColumn(name, key)
    ordered = docs.orderBy(key.asc_nulls_last(), F.col("text").cast("string").asc_nulls_last())
    return stash(ordered.withColumn(name, F.monotonically_increasing_id()), "numbered")


def complete_groups(batches, key: int = 0):
    """Re-cut sorted record batches so that no value of column `key` is in two of them."""
    import pyarrow as pa

    held = []
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = batch.column(key).to_numpy(zero_copy_only=False)
        last = int(keys.searchsorted(keys[-1]))
        if last == 0 and (not held or held[-1].column(key)[-1].as_py() == keys[-1]):
            held.append(batch)
            continue
        done = [*held, batch.slice(0, last)]
        yield pa.Table.from_batches(done).combine_chunks()
        held = [batch.slice(last)]
    if held:
        yield pa.Table.from_batches(held).combine_chunks()
