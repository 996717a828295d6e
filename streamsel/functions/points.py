"""Points in two layouts, and their builders.

Packed: t, point_id, idx array<int> (ascending), val array<double>; one row a point.
Long: t, point_id, feature_id, value; for SQL operators.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from streamsel.sources.tables import written

WORD = r"(\p{L}+)"


def words(text: Column, pattern: str = WORD) -> Column:
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(pattern), F.lit(1))


def word_counts(docs: DataFrame, id_col: str, text_col: str, pattern: str = WORD) -> DataFrame:
    """point_id, word, n."""
    each = docs.select(F.col(id_col).alias("point_id"), F.explode(words(F.col(text_col), pattern)).alias("word"))
    return each.groupBy("point_id", "word").agg(F.count(F.lit(1)).alias("n"))


def vocabulary(counts: DataFrame, top: int | None = None, least_df: int = 1, stop: tuple[str, ...] = ()) -> DataFrame:
    """feature_id, feature, df: the `top` words by (df descending, word). A top-k, so no global window."""
    df = counts.groupBy(F.col("word").alias("feature")).agg(F.count(F.lit(1)).alias("df")).where(F.col("df") >= least_df)
    if stop:
        df = df.where(~F.col("feature").isin(*stop))
    ordered = df.orderBy(F.desc("df"), "feature")
    best = ordered.limit(top) if top else ordered
    rank = Window.orderBy(F.desc("df"), "feature")  # `top` rows at most
    return best.select((F.row_number().over(rank) - 1).alias("feature_id"), "feature", "df")


def text_vocabulary(docs: DataFrame, id_col: str, text_col: str, top: int | None = None) -> DataFrame:
    """`vocabulary` of the `word_counts`. Where no id is repeated a row is a point, and pairs of point and word
    need no shuffle."""
    if docs.groupBy(id_col).agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty():
        return vocabulary(docs.select(F.explode(F.array_distinct(words(F.col(text_col)))).alias("word")), top)
    return vocabulary(word_counts(docs, id_col, text_col), top)


def text_long(docs: DataFrame, vocab: DataFrame, id_col: str, text_col: str, weighting: str = "tf", n_points: int | None = None) -> DataFrame:
    """point_id, feature_id, value; weighting is tf, binary, log or tfidf (which needs n_points)."""
    counts = word_counts(docs, id_col, text_col).join(vocab, F.col("word") == F.col("feature"))
    n = F.col("n").cast("double")
    value = {"tf": n, "binary": F.lit(1.0), "log": F.log1p(n)}.get(weighting)
    if value is None:
        value = n * F.log(F.lit(float(n_points)) / F.col("df"))
    return counts.select("point_id", F.col("feature_id").cast("int").alias("feature_id"), value.alias("value"))


def pack(long: DataFrame, *keys: str) -> DataFrame:
    cells = F.sort_array(F.collect_list(F.struct("feature_id", "value")))
    grouped = long.groupBy(*keys, "point_id").agg(cells.alias("cells"))
    return grouped.select(*keys, "point_id", F.col("cells.feature_id").alias("idx"), F.col("cells.value").alias("val"))


def unpack(points: DataFrame) -> DataFrame:
    keep = [c for c in points.columns if c not in ("idx", "val")]
    cells = points.select(*keep, F.explode(F.arrays_zip("idx", "val")).alias("cell"))
    return cells.select(*keep, F.col("cell.idx").alias("feature_id"), F.col("cell.val").alias("value"))


def norm(val: Column) -> Column:
    return F.sqrt(F.aggregate(val, F.lit(0.0), lambda acc, x: acc + x * x))


def l2_normalize(points: DataFrame) -> DataFrame:
    """Unit points; those without length cannot be scaled and are left out (see `zero_points`)."""
    sized = points.withColumn("_norm", norm(F.col("val"))).where("_norm > 0")
    return sized.withColumn("val", F.transform("val", lambda x: x / F.col("_norm"))).drop("_norm")


def zero_points(points: DataFrame) -> DataFrame:
    return points.where(norm(F.col("val")) == 0)


def text_points(docs: DataFrame, vocab: DataFrame, id_col: str = "doc_id", text_col: str = "text", most_words: int = 1_000_000, split: DataFrame | None = None) -> DataFrame:
    """Unit tf points in one pass without a shuffle: the vocabulary (checked to have at most
    `most_words` words) is broadcast to Arrow workers. A larger one takes the shuffled long form. `split` holds the
    words of the same documents (point_id, words) where they have been found already."""
    rows = vocab.select("feature", "feature_id").limit(most_words + 1).toArrow()
    if rows.num_rows > most_words:
        return l2_normalize(pack(text_long(docs, vocab, id_col, text_col)))
    vocabulary_of = docs.sparkSession.sparkContext.broadcast((rows.column(0).to_pylist(), rows.column(1).to_pylist()))
    if split is None:
        split = docs.select(F.col(id_col).cast("long").alias("point_id"), words(F.col(text_col)).alias("words"))

    def run(batches):
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        names, numbers = vocabulary_of.value
        known, number = pa.array(names, pa.string()), np.array(numbers, np.int64)
        for batch in batches:
            if not len(known) or not batch.num_rows:
                continue
            lists = batch.column(1)
            place = pc.index_in(lists.flatten().cast(pa.string()), value_set=known)
            hit = pc.is_valid(place).to_numpy(zero_copy_only=False)
            row = np.repeat(np.arange(len(lists)), pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False))[hit]
            cells, n = np.unique(row * (number.max() + 1) + number[place.drop_null().to_numpy()], return_counts=True)
            row, idx = np.divmod(cells, number.max() + 1)
            own, first = np.unique(row, return_index=True)
            if not len(own):
                continue
            ends = np.append(first, len(row))
            n = n.astype(float)
            val = n / np.sqrt(np.repeat(np.add.reduceat(n * n, first), np.diff(ends)))
            cut = pa.array(ends.astype(np.int32))
            packed = (pa.ListArray.from_arrays(cut, pa.array(x)) for x in (idx.astype(np.int32), val))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(own)), *packed], ["point_id", "idx", "val"])

    return split.mapInArrow(run, "point_id long, idx array<int>, val array<double>")


def dense_points(df: DataFrame, id_col: str, array_col: str) -> DataFrame:
    """Array columns as points; values are doubles before they are scaled."""
    val = F.col(array_col).cast("array<double>")
    return df.select(F.col(id_col).cast("long").alias("point_id"), F.transform(val, lambda x, i: i.cast("int")).alias("idx"), val.alias("val"))


def onehot_long(df: DataFrame, id_col: str, columns: list[str]) -> tuple[DataFrame, DataFrame]:
    """Points and their features (feature_id, feature): one feature for each value of each column."""
    named = [F.concat(F.lit(c + "="), F.col(c).cast("string")) for c in columns]
    each = df.select(F.col(id_col).cast("long").alias("point_id"), F.explode(F.array_compact(F.array(*named))).alias("feature"))
    values = each.select("feature").distinct()
    feats = values.select((F.row_number().over(Window.orderBy("feature")) - 1).cast("int").alias("feature_id"), "feature")
    return each.join(feats, "feature").select("point_id", "feature_id", F.lit(1.0).alias("value")), feats


def hashed_long(df: DataFrame, id_col: str, text_col: str, m: int) -> DataFrame:
    """Words hashed to a fixed feature space, for open vocabularies."""
    counts = word_counts(df, id_col, text_col)
    return counts.groupBy("point_id", F.pmod(F.xxhash64("word"), F.lit(m)).cast("int").alias("feature_id")).agg(F.sum("n").cast("double").alias("value"))


def html_text(html: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_replace(html, r"<[^>]*>", " "), r"\s+", " "))


def json_long(df: DataFrame, id_col: str, json_col: str) -> tuple[DataFrame, DataFrame]:
    """One feature for each key and value of flat JSON objects."""
    pairs = F.map_entries(F.from_json(json_col, "map<string,string>"))
    each = df.select(F.col(id_col).cast("long").alias("point_id"), F.explode(pairs).alias("p"))
    each = each.select("point_id", F.concat_ws("=", "p.key", "p.value").alias("feature"))
    feats = each.select("feature").distinct().select((F.row_number().over(Window.orderBy("feature")) - 1).cast("int").alias("feature_id"), "feature")
    return each.join(feats, "feature").select("point_id", "feature_id", F.lit(1.0).alias("value")), feats


def timesteps(df: DataFrame, order_by: str, n_t: int = 1000, dense_ids: bool = False) -> DataFrame:
    """Column t: the row's place in the order, divided by n_t. Dense ids need no shuffle; else a
    range partition, counts of the partitions, and local ranks, never one global window."""
    if dense_ids:
        return df.withColumn("t", F.floor(F.col(order_by) / n_t).cast("long"))
    # written, because a range partition samples anew each time it is computed
    parts = written(df.repartitionByRange(F.col(order_by)).withColumn("_part", F.spark_partition_id()), "ordered")
    counts = {r["_part"]: r["n"] for r in parts.groupBy("_part").agg(F.count(F.lit(1)).alias("n")).collect()}
    skip, total = {}, 0
    for p in sorted(counts):
        skip[p], total = total, total + counts[p]
    offsets = F.create_map(*[F.lit(x) for p in skip.items() for x in p]) if skip else F.create_map()
    local = F.row_number().over(Window.partitionBy("_part").orderBy(order_by)) - 1
    return parts.withColumn("t", F.floor((F.element_at(offsets, F.col("_part")) + local) / n_t).cast("long")).drop("_part")


def time_windows(df: DataFrame, ts: str, width: str) -> DataFrame:
    return df.withColumn("t", F.unix_timestamp(F.window(ts, width)["start"]))


def prefix(points: DataFrame, last: int) -> DataFrame:
    return points.where(F.col("t") <= last)
