"""Builders of points, norms, Gram matrices and affinities."""

from __future__ import annotations

from pyspark.sql import functions as F

from streamsel.functions import points as P
from streamsel.operators import affinity
from streamsel.queries.base import longs, query, rounded, text_tf, text_unit, tf_sql, unit_long
from streamsel.sources.tables import events, table, written


@query("text_points_tf", f"WITH {tf_sql(200)} SELECT point_id, feature_id, value FROM tf")
def text_points_tf(spark, sf_dir):
    return longs(text_tf(spark, sf_dir, 200), "feature_id")


@query("text_points_tfidf", f"WITH {tf_sql(200)} SELECT point_id, feature_id, round(value * ln(CAST((SELECT count(*) FROM documents) AS DOUBLE) / df), 6) + 0.0 AS value FROM tf")
def text_points_tfidf(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    vocab = P.vocabulary(P.word_counts(docs, "doc_id", "text"), 200)
    return rounded(longs(P.text_long(docs, vocab, "doc_id", "text", "tfidf", docs.count()), "feature_id"), 6, "value")


@query("vocabulary_top_m", f"WITH {tf_sql(500)} SELECT feature_id, word AS feature, df FROM voc")
def vocabulary_top_m(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return longs(P.vocabulary(P.word_counts(docs, "doc_id", "text"), 500), "feature_id", "df")


@query("unit_norm_points", f"WITH {tf_sql(200)} SELECT point_id, feature_id, round(value, 6) AS value FROM unit")
def unit_norm_points(spark, sf_dir):
    packed = P.l2_normalize(P.pack(text_tf(spark, sf_dir, 200)))
    return rounded(longs(P.unpack(packed), "feature_id"), 6, "value")


@query("dropped_points_anti", f"WITH {tf_sql(20)} SELECT doc_id AS point_id FROM documents ANTI JOIN (SELECT DISTINCT point_id FROM tf) u ON doc_id = u.point_id")
def dropped_points_anti(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id")
    return docs.join(text_tf(spark, sf_dir, 20), F.col("doc_id") == F.col("point_id"), "left_anti").select(F.col("doc_id").alias("point_id"))


@query("onehot_points_events", """
WITH f AS (SELECT DISTINCT 'event_type=' || event_type AS feature FROM events), v AS (SELECT feature, row_number() OVER (ORDER BY feature) - 1 AS feature_id FROM f)
SELECT event_id AS point_id, CAST(feature_id AS BIGINT) AS feature_id, 1.0::DOUBLE AS value FROM events JOIN v ON v.feature = 'event_type=' || event_type""")
def onehot_points_events(spark, sf_dir):
    return longs(P.onehot_long(table(spark, sf_dir, "events", "event_id", "event_type"), "event_id", ["event_type"])[0], "feature_id")


@query("json_points_props", """
WITH e AS (SELECT event_id, 'k=' || CAST(json_extract(props, '$.k') AS VARCHAR) AS feature FROM events), v AS (SELECT feature, row_number() OVER (ORDER BY feature) - 1 AS feature_id FROM (SELECT DISTINCT feature FROM e))
SELECT event_id AS point_id, CAST(feature_id AS BIGINT) AS feature_id, 1.0::DOUBLE AS value FROM e JOIN v USING (feature)""")
def json_points_props(spark, sf_dir):
    return longs(P.json_long(table(spark, sf_dir, "events", "event_id", "props"), "event_id", "props")[0], "feature_id")


@query("dense_points_embeddings", """
WITH e AS (SELECT vec_id, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) - 1 AS f FROM embeddings)
SELECT vec_id AS point_id, CAST(f AS BIGINT) AS feature_id, round(x / sqrt(sum(x * x) OVER (PARTITION BY vec_id)), 6) + 0.0 AS value FROM e""")
def dense_points_embeddings(spark, sf_dir):
    packed = P.l2_normalize(P.dense_points(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), "vec_id", "embedding"))
    return rounded(longs(P.unpack(packed), "feature_id"), 6, "value")


RELATIONAL = ["p_brand", "l_returnflag", "l_linestatus", "n_name", "o_orderpriority"]


def relational_rows(spark, sf_dir):
    """Order lines with the attributes of their part, supplier's nation and order."""
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus")
    parts, orders = table(spark, sf_dir, "part", "p_partkey", "p_brand"), table(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority")
    where = table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey").join(table(spark, sf_dir, "nation", "n_nationkey", "n_name"), F.col("s_nationkey") == F.col("n_nationkey"))
    return lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(where, F.col("l_suppkey") == F.col("s_suppkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


@query("relational_points", """
WITH r AS (SELECT p_brand, l_returnflag, l_linestatus, n_name, o_orderpriority FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN orders ON l_orderkey = o_orderkey),
u AS (SELECT unnest(['p_brand=' || p_brand, 'l_returnflag=' || l_returnflag, 'l_linestatus=' || l_linestatus, 'n_name=' || n_name, 'o_orderpriority=' || o_orderpriority]) AS feature FROM r)
SELECT feature, count(*) AS cells FROM u GROUP BY feature""")
def relational_points(spark, sf_dir):
    named = F.array(*[F.concat(F.lit(c + "="), F.col(c)) for c in RELATIONAL])
    return relational_rows(spark, sf_dir).select(F.explode(named).alias("feature")).groupBy("feature").agg(F.count(F.lit(1)).alias("cells"))


@query("hashed_points")
def hashed_points(spark, sf_dir):
    return P.hashed_long(table(spark, sf_dir, "documents", "doc_id", "text"), "doc_id", "text", 1024)


@query("html_points", """
WITH t AS (SELECT page_id, unnest(regexp_extract_all(lower(trim(regexp_replace(regexp_replace(html, '<[^>]*>', ' ', 'g'), '\\s+', ' ', 'g'))), '\\p{L}+')) AS word FROM pages)
SELECT page_id AS point_id, count(*) AS words, count(DISTINCT word) AS features FROM t GROUP BY page_id""")
def html_points(spark, sf_dir):
    pages = table(spark, sf_dir, "pages", "page_id", "html").withColumn("text", P.html_text(F.col("html")))
    counts = P.word_counts(pages, "page_id", "text")
    return counts.groupBy("point_id").agg(F.sum("n").alias("words"), F.count(F.lit(1)).alias("features"))


@query("timestep_assign", "SELECT event_id, (row_number() OVER (ORDER BY event_id) - 1) // 250 AS t FROM events")
def timestep_assign(spark, sf_dir):
    return P.timesteps(table(spark, sf_dir, "events", "event_id"), "event_id", 250)


@query("timestep_windows", "SELECT CAST(epoch(time_bucket(INTERVAL 6 HOUR, ts)) AS BIGINT) AS t, count(*) AS n FROM events GROUP BY 1")
def timestep_windows(spark, sf_dir):
    return P.time_windows(events(spark, sf_dir).select("ts"), "ts", "6 hours").groupBy("t").agg(F.count(F.lit(1)).alias("n"))


@query("prefix_points", "SELECT count(*) AS n, sum(event_id)::BIGINT AS ids FROM events WHERE event_id // 250 <= 3")
def prefix_points(spark, sf_dir):
    steps = P.timesteps(table(spark, sf_dir, "events", "event_id"), "event_id", 250, dense_ids=True)
    return P.prefix(steps, 3).agg(F.count(F.lit(1)).alias("n"), F.sum("event_id").alias("ids"))


@query("matrix_norms", f"WITH {tf_sql(200)} SELECT round(sqrt(sum(value * value)), 6) AS frobenius, round(sum(abs(value)), 5) AS one, max(abs(value)) AS largest FROM tf")
def matrix_norms(spark, sf_dir):
    from streamsel.operators.distributed import entry_norms

    return rounded(rounded(entry_norms(text_tf(spark, sf_dir, 200)), 6, "frobenius"), 5, "one")


@query("feature_gram", f"WITH {tf_sql(40)} SELECT a.feature_id AS f, b.feature_id AS g, round(sum(a.value * b.value), 6) AS gram FROM unit a JOIN unit b USING (point_id) WHERE a.feature_id <= b.feature_id GROUP BY ALL")
def feature_gram(spark, sf_dir):
    """By partial Gram matrices in Arrow workers."""
    from streamsel.operators.distributed import feature_gram as gram

    g = gram(P.l2_normalize(P.pack(text_tf(spark, sf_dir, 40))), 40)
    rows = [(i, j, float(g[i, j])) for i in range(40) for j in range(i, 40) if g[i, j] != 0]
    return rounded(spark.createDataFrame(rows, "f long, g long, gram double"), 6, "gram")


@query("cosine_affinity", f"WITH {tf_sql(60)} SELECT a.point_id AS i, b.point_id AS j, round(sum(a.value * b.value), 6) AS s FROM unit a JOIN unit b USING (feature_id) WHERE a.point_id <= b.point_id GROUP BY ALL")
def cosine_affinity(spark, sf_dir):
    """The n x n matrix of the batch methods: its size is the square of the points'."""
    return rounded(affinity.cosine_pairs(written(text_unit(spark, sf_dir, 60), "points"), 60), 6, "s")


KNN_SQL = f"""WITH {tf_sql(60)}, s AS (SELECT a.point_id AS i, b.point_id AS j, sum(a.value * b.value) AS s FROM unit a JOIN unit b USING (feature_id) WHERE a.point_id <> b.point_id GROUP BY ALL),
knn AS (SELECT i, j, s FROM s QUALIFY row_number() OVER (PARTITION BY i ORDER BY round(s, 9) DESC, j) <= 5)"""


@query("knn_graph", KNN_SQL + " SELECT i, count(*) AS neighbors, round(sum(s), 5) AS total FROM knn GROUP BY i")
def knn_graph(spark, sf_dir):
    near = affinity.knn_by_blocks(written(text_unit(spark, sf_dir, 60), "points"), 60)
    return rounded(near.groupBy("i").agg(F.count(F.lit(1)).alias("neighbors"), F.sum("s").alias("total")), 5, "total")


@query("random_walk_row_sums", f"WITH {tf_sql(60)}, tot AS (SELECT feature_id, sum(value) AS s FROM unit GROUP BY feature_id) SELECT point_id, round(sum(value * s), 5) AS total FROM unit JOIN tot USING (feature_id) GROUP BY point_id")
def random_walk_row_sums(spark, sf_dir):
    return rounded(affinity.row_sums(unit_long(text_tf(spark, sf_dir, 60))), 5, "total")


@query("standardized_features", f"WITH {tf_sql(60)}, n AS (SELECT count(DISTINCT point_id) AS n FROM unit) SELECT feature_id, round(sum(value) / max(n), 6) AS mean, round(sqrt(sum(value * value) / max(n) - (sum(value) / max(n)) ** 2), 6) AS sd FROM unit, n GROUP BY feature_id")
def standardized_features(spark, sf_dir):
    unit = unit_long(text_tf(spark, sf_dir, 60))
    n = unit.agg(F.countDistinct("point_id").alias("n"))
    sums = unit.groupBy("feature_id").agg(F.sum("value").alias("a"), F.sum(F.col("value") * F.col("value")).alias("b")).crossJoin(F.broadcast(n))
    mean = F.col("a") / F.col("n")
    return rounded(longs(sums.select("feature_id", mean.alias("mean"), F.sqrt(F.col("b") / F.col("n") - mean * mean).alias("sd")), "feature_id"), 6, "mean", "sd")


@query("pearson_gram", f"WITH {tf_sql(12)}, d AS (SELECT point_id, v.feature_id, coalesce(u.value, 0.0) AS value FROM (SELECT DISTINCT point_id FROM unit) CROSS JOIN voc v LEFT JOIN unit u USING (point_id, feature_id)) SELECT CAST(a.feature_id AS BIGINT) AS f, CAST(b.feature_id AS BIGINT) AS g, round(corr(a.value, b.value), 5) + 0.0 AS r FROM d a JOIN d b USING (point_id) WHERE a.feature_id < b.feature_id GROUP BY ALL")
def pearson_gram(spark, sf_dir):
    """From sums alone: no zeros are filled in."""
    unit = unit_long(text_tf(spark, sf_dir, 12))
    n = unit.agg(F.countDistinct("point_id").alias("n"))
    one = unit.groupBy("feature_id").agg(F.sum("value").alias("s"), F.sum(F.col("value") * F.col("value")).alias("q"))
    gram = affinity.feature_gram_long(unit).where("f < g")
    pairs = one.select(F.col("feature_id").alias("f"), F.col("s").alias("sf"), F.col("q").alias("qf")).join(one.select(F.col("feature_id").alias("g"), F.col("s").alias("sg"), F.col("q").alias("qg")), F.col("f") < F.col("g"))
    all_ = pairs.join(gram, ["f", "g"], "left").crossJoin(F.broadcast(n))
    c = F.coalesce("gram", F.lit(0.0)) - F.col("sf") * F.col("sg") / F.col("n")
    r = c / F.sqrt((F.col("qf") - F.col("sf") * F.col("sf") / F.col("n")) * (F.col("qg") - F.col("sg") * F.col("sg") / F.col("n")))
    return rounded(longs(all_.select("f", "g", r.alias("r")), "f", "g"), 5, "r")


@query("gaussian_kernel_pairs", """
WITH e AS (SELECT vec_id, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) AS f FROM embeddings),
u AS (SELECT vec_id, f, x / sqrt(sum(x * x) OVER (PARTITION BY vec_id)) AS x FROM e)
SELECT a.vec_id AS i, b.vec_id AS j, round(exp(-(2 - 2 * sum(a.x * b.x)) / (2 * 0.5)), 6) AS kernel FROM u a JOIN u b USING (f) WHERE a.vec_id < b.vec_id GROUP BY ALL""")
def gaussian_kernel_pairs(spark, sf_dir):
    """Exact kernel values; their number is the square of the points'."""
    rows = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    points = written(P.l2_normalize(P.dense_points(rows, "vec_id", "embedding")), "points")
    return rounded(affinity.gaussian_pairs(points, 64, 0.5), 6, "kernel")


INLINE = [[((i * 37 + j * 11) % 23 - 11) / 10 for j in range(6)] for i in range(64)]
SHIFT = [0.1, 0.9, 1.7, 2.5, 3.3, 4.1]


@query("fourier_features_inlined", f"""
WITH e AS (SELECT vec_id, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) - 1 AS f FROM embeddings),
u AS (SELECT vec_id, f, x / sqrt(sum(x * x) OVER (PARTITION BY vec_id)) AS x FROM e),
b AS (SELECT j, [0.1, 0.9, 1.7, 2.5, 3.3, 4.1][j + 1]::DOUBLE AS shift FROM range(6) r(j))
SELECT vec_id AS point_id, j AS feature_id, round(sqrt(2 / 6.0) * cos(sum(x * ((((f * 37 + j * 11) % 23) - 11) / 10.0)) / sqrt(2.0) + max(shift)), 6) + 0.0 AS value FROM u CROSS JOIN b GROUP BY vec_id, j""")
def fourier_features_inlined(spark, sf_dir):
    import numpy as np

    fixed = affinity.RandomFourier(64, 6, bandwidth=2.0)
    fixed.basis, fixed.shift = np.array(INLINE) / 2.0**0.5, np.array(SHIFT)
    unit = P.l2_normalize(P.dense_points(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), "vec_id", "embedding"))
    return rounded(longs(P.unpack(fixed.map(unit)), "feature_id"), 6, "value")


@query("fourier_features_seeded")
def fourier_features_seeded(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    d = affinity.fourier_dimension(rows.count(), 10)
    return affinity.RandomFourier(64, d, seed=1).map(P.l2_normalize(P.dense_points(rows, "vec_id", "embedding")))
