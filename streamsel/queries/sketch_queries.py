"""The selector and its offline counterparts. Streams of one-hot points have diagonal sketches, a
plane has a closed form, and a sketch larger than the rank loses nothing: these have SQL."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from streamsel.functions import points as P
from streamsel.operators import distributed as D
from streamsel.operators import measures, regression, select
from streamsel.operators.sketch import FixedAlpha, RelativeAlpha, SketchState, frequent_items
from streamsel.plans import selection
from streamsel.queries.base import longs, query, rounded, text_tf, text_unit, tf_sql
from streamsel.sources.tables import table, written

TOP_WORDS, WORD_ELL, BRANDS, BRAND_ELL = 64, 10, 25, 8


def merged_onehot(counts, t="t", feature="feature_id", n="n"):
    """One point for all equal basis vectors of a step: n of them have the Gram matrix of one of
    length sqrt(n), and only Gram matrices enter a sketch."""
    one = counts.select(F.col(t).cast("long").alias("t"), F.col(feature).cast("long").alias("point_id"), F.array(F.col(feature).cast("int")).alias("idx"), F.array(F.sqrt(F.col(n).cast("double"))).alias("val"))
    return one


def brand_points(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").join(table(spark, sf_dir, "part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    counts = lines.groupBy(F.floor(F.col("l_orderkey") / 2000).alias("t"), "p_brand").agg(F.count(F.lit(1)).alias("n"))
    brands = table(spark, sf_dir, "part", "p_brand").distinct()
    from pyspark.sql import Window

    ids = brands.select("p_brand", (F.row_number().over(Window.orderBy("p_brand")) - 1).alias("feature_id"))
    return merged_onehot(counts.join(F.broadcast(ids), "p_brand"))


def word_points(spark, sf_dir):
    tf = text_tf(spark, sf_dir, TOP_WORDS)
    return merged_onehot(tf.groupBy(F.floor(F.col("point_id") / 100).alias("t"), "feature_id").agg(F.sum("value").alias("n")))


def diagonals(spark, points, m, ell, decay=1.0, window=None):
    """t, feature_id, b2: the sketch's squared row lengths at each step."""
    from streamsel.operators.sketch import SketchSelector

    chooser = SketchSelector(m, 2, ell, kernel="rowgram", decay=decay, window=window)
    out = {}
    for t, y in selection.step_matrices(points, m):
        chooser.update(y)
        out[t] = (chooser.state.b**2).sum(1)
    return rounded(longs(D.weights_frame(spark, out).withColumnRenamed("weight", "b2"), "feature_id"), 4, "b2")


BRAND_STEPS = """
ids AS (SELECT p_brand, row_number() OVER (ORDER BY p_brand) - 1 AS f FROM (SELECT DISTINCT p_brand FROM part)),
cnt AS (SELECT l_orderkey // 2000 AS t, f, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN ids USING (p_brand) GROUP BY ALL),
grid AS (SELECT t, f FROM (SELECT DISTINCT t FROM cnt) CROSS JOIN ids),
steps AS (SELECT t, list(coalesce(n, 0)::DOUBLE ORDER BY f) AS c FROM grid LEFT JOIN cnt USING (t, f) GROUP BY t),"""

WORD_STEPS = f"""{tf_sql(TOP_WORDS)},
sums AS (SELECT point_id // 100 AS t, feature_id AS f, sum(value) AS n FROM tf GROUP BY ALL),
grid AS (SELECT t, feature_id AS f FROM (SELECT DISTINCT t FROM sums) CROSS JOIN voc),
steps AS (SELECT t, list(coalesce(n, 0)::DOUBLE ORDER BY f) AS c FROM grid LEFT JOIN sums USING (t, f) GROUP BY t),"""


def recursion(m: int, ell: int, decay: float = 1.0) -> str:
    """Add the step's counts, take off the ell-th largest, nothing below zero."""
    return f"""
rec AS (SELECT -1::BIGINT AS t, list_transform(range({m}), lambda i: 0.0::DOUBLE) AS b
  UNION ALL SELECT n.t, list_transform(n.s, lambda x: greatest(x - list_sort(n.s, 'DESC')[{ell}], 0.0::DOUBLE)) FROM (
    SELECT steps.t, list_transform(range(1, {m + 1}), lambda i: rec.b[i] * {decay}::DOUBLE + steps.c[i]) AS s FROM rec JOIN steps ON steps.t = rec.t + 1) n)"""


def unrolled(m: int) -> str:
    return f"SELECT t, CAST(i - 1 AS BIGINT) AS feature_id, round(b[i], 4) + 0.0 AS b2 FROM rec, range(1, {m + 1}) r(i) WHERE t >= 0"


@query("sketch_onehot_brand", f"WITH RECURSIVE {BRAND_STEPS} {recursion(BRANDS, BRAND_ELL)} {unrolled(BRANDS)}")
def sketch_onehot_brand(spark, sf_dir):
    return diagonals(spark, brand_points(spark, sf_dir), BRANDS, BRAND_ELL)


@query("sketch_onehot_words", f"WITH RECURSIVE {WORD_STEPS} {recursion(TOP_WORDS, WORD_ELL)} {unrolled(TOP_WORDS)}")
def sketch_onehot_words(spark, sf_dir):
    return diagonals(spark, word_points(spark, sf_dir), TOP_WORDS, WORD_ELL)


@query("sketch_decay_onehot", f"WITH RECURSIVE {BRAND_STEPS} {recursion(BRANDS, BRAND_ELL, 0.8371937)} {unrolled(BRANDS)}")
def sketch_decay_onehot(spark, sf_dir):
    return diagonals(spark, brand_points(spark, sf_dir), BRANDS, BRAND_ELL, decay=0.8371937)


@query("sketch_window_onehot", f"WITH {BRAND_STEPS.rstrip(',')} SELECT t, CAST(f AS BIGINT) AS feature_id, round(CAST(sum(coalesce(n, 0)) OVER (PARTITION BY f ORDER BY t ROWS 2 PRECEDING) AS DOUBLE), 4) AS b2 FROM grid LEFT JOIN cnt USING (t, f)")
def sketch_window_onehot(spark, sf_dir):
    """A window of three steps with a sketch larger than the rank: nothing is lost."""
    return diagonals(spark, brand_points(spark, sf_dir), BRANDS, BRANDS + 1, window=3)


@query("sketch_weights_onehot_by_step", f"""WITH RECURSIVE {BRAND_STEPS} {recursion(BRANDS, BRAND_ELL)},
top AS (SELECT t, b, list_sort(b, 'DESC')[3] AS kth FROM rec WHERE t >= 0)
SELECT t, CAST(i - 1 AS BIGINT) AS feature_id, CASE WHEN b[i] >= kth AND b[i] > 0 THEN round(sqrt(b[i]) / (b[i] + 8 * sqrt(kth)), 6) ELSE 0.0 END::DOUBLE AS weight FROM top, range(1, {BRANDS + 1}) r(i)""")
def sketch_weights_onehot_by_step(spark, sf_dir):
    w = selection.stream_weights(brand_points(spark, sf_dir), BRANDS, 3, BRAND_ELL, RelativeAlpha(3), kernel="rowgram")
    return rounded(longs(w, "feature_id"), 6, "weight")


@query("sketch_blocked_onehot_by_step", f"""WITH RECURSIVE {WORD_STEPS} {recursion(TOP_WORDS, WORD_ELL)},
top AS (SELECT t, b, list_sort(b, 'DESC')[3] AS kth FROM rec WHERE t >= 0)
SELECT t, CAST(i - 1 AS BIGINT) AS feature_id, CASE WHEN b[i] >= kth AND b[i] > 0 THEN round(sqrt(b[i]) / (b[i] + 8 * sqrt(kth)), 6) ELSE 0.0 END::DOUBLE AS weight FROM top, range(1, {TOP_WORDS + 1}) r(i)""")
def sketch_blocked_onehot_by_step(spark, sf_dir):
    """The features in four blocks; no node holds a whole column."""
    w = selection.stream_weights(word_points(spark, sf_dir), TOP_WORDS, 3, WORD_ELL, RelativeAlpha(3), kernel="blocked", width=20)
    return rounded(longs(w, "feature_id"), 6, "weight")


@query("sketch_plane_2x2", """
WITH RECURSIVE p AS (SELECT vec_id // 50 AS t, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y FROM embeddings),
u AS (SELECT t, x / sqrt(x * x + y * y) AS x, y / sqrt(x * x + y * y) AS y FROM p WHERE x * x + y * y > 0),
g AS (SELECT t, sum(x * x) AS a, sum(x * y) AS b, sum(y * y) AS c FROM u GROUP BY t),
rec AS (SELECT -1::BIGINT AS t, 0.0::DOUBLE AS a, 0.0::DOUBLE AS b, 0.0::DOUBLE AS c
  UNION ALL SELECT t, a - low, b, c - low FROM (SELECT *, (a + c) / 2 - sqrt(((a - c) / 2) ** 2 + b * b) AS low FROM (
    SELECT g.t, rec.a + g.a AS a, rec.b + g.b AS b, rec.c + g.c AS c FROM rec JOIN g ON g.t = rec.t + 1)))
SELECT t, round(a, 4) + 0.0 AS m11, round(b, 4) + 0.0 AS m12, round(c, 4) + 0.0 AS m22 FROM rec WHERE t >= 0""")
def sketch_plane_2x2(spark, sf_dir):
    flat = table(spark, sf_dir, "embeddings", "vec_id", "embedding").withColumn("embedding", F.slice("embedding", 1, 2))
    unit = P.l2_normalize(P.dense_points(flat, "vec_id", "embedding")).withColumn("t", F.floor(F.col("point_id") / 50))
    state, rows = SketchState(2, 2), []
    for t, y in selection.step_matrices(unit, 2):
        bb = (b := state.absorb(y).b) @ b.T
        rows.append((int(t), float(bb[0, 0]), float(bb[0, 1]), float(bb[1, 1])))
    return rounded(spark.createDataFrame(rows, "t long, m11 double, m12 double, m22 double"), 4, "m11", "m12", "m22")


@query("sketch_weights_lossless_gram", f"WITH {tf_sql(12)} SELECT a.feature_id AS f, b.feature_id AS g, round(sum(a.value * b.value), 4) AS gram FROM unit a JOIN unit b USING (point_id) WHERE a.feature_id <= b.feature_id GROUP BY ALL")
def sketch_weights_lossless_gram(spark, sf_dir):
    """A tree of merged sketches with ell above the rank keeps the Gram matrix whole."""
    b = D.merged_sketch(P.l2_normalize(P.pack(text_tf(spark, sf_dir, 12))), 12, 13).b
    g = b @ b.T
    return rounded(spark.createDataFrame([(i, j, float(g[i, j])) for i in range(12) for j in range(i, 12) if abs(g[i, j]) > 1e-9], "f long, g long, gram double"), 4, "gram")


ONEHOT = "WITH c AS (SELECT feature_id, sum(value) AS n FROM (WITH {tf} SELECT feature_id, value FROM tf) GROUP BY feature_id), k AS (SELECT n AS kth FROM c ORDER BY n DESC LIMIT 1 OFFSET 5)"


@query("offline_ridge_onehot", ONEHOT.format(tf=tf_sql(TOP_WORDS)) + " SELECT feature_id, CASE WHEN n >= kth THEN round(sqrt(n) / (n + 8 * sqrt(kth)), 6) ELSE 0.0 END::DOUBLE AS weight FROM c, k")
def offline_ridge_onehot(spark, sf_dir):
    w = selection.offline_weights(word_points(spark, sf_dir), TOP_WORDS, 6)
    return rounded(longs(D.weights_frame(spark, {0: w}).drop("t"), "feature_id"), 6, "weight")


@query("offline_unregularised_onehot", ONEHOT.format(tf=tf_sql(TOP_WORDS)) + " SELECT feature_id, CASE WHEN n >= kth THEN round(1 / sqrt(n), 6) ELSE 0.0 END::DOUBLE AS weight FROM c, k")
def offline_unregularised_onehot(spark, sf_dir):
    w = selection.offline_weights(word_points(spark, sf_dir), TOP_WORDS, 6, FixedAlpha(0.0))
    return rounded(longs(D.weights_frame(spark, {0: w}).drop("t"), "feature_id"), 6, "weight")


@query("offline_ridge_k1_power", f"""WITH RECURSIVE {tf_sql(24)},
g AS (SELECT a.feature_id AS f, list(s ORDER BY b) AS r FROM (SELECT a.feature_id, b.feature_id AS b, sum(a.value * b.value) AS s FROM unit a JOIN unit b USING (point_id) GROUP BY ALL) a GROUP BY a.feature_id),
mat AS (SELECT list(r ORDER BY f) AS m FROM g),
rec AS (SELECT 0 AS i, list_transform(range(24), lambda x: 1.0::DOUBLE) AS v, 0.0::DOUBLE AS lam
  UNION ALL SELECT i + 1, list_transform(z, lambda x: x / sqrt(list_sum(list_transform(z, lambda y: y * y)))), sqrt(list_sum(list_transform(z, lambda y: y * y)))
  FROM (SELECT i, list_transform(range(1, 25), lambda a: list_sum(list_transform(range(1, 25), lambda b: mat.m[a][b] * rec.v[b]))) AS z FROM rec, mat WHERE i < 200)),
last AS (SELECT v, lam FROM rec WHERE i = 200)
SELECT CAST(j - 1 AS BIGINT) AS feature_id, round(abs(v[j]) * sqrt(lam) / (lam + 8 * sqrt(lam)), 5) AS weight FROM last, range(1, 25) r(j)""")
def offline_ridge_k1_power(spark, sf_dir):
    w = selection.offline_weights(P.l2_normalize(P.pack(text_tf(spark, sf_dir, 24))), 24, 1)
    return rounded(longs(D.weights_frame(spark, {0: w}).drop("t"), "feature_id"), 5, "weight")


@query("offline_ridge_text")
def offline_ridge_text(spark, sf_dir):
    w = selection.offline_weights(text_unit(spark, sf_dir, 1000), 1000, 4)
    return select.top_h(D.weights_frame(spark, {0: w}).drop("t"), 200)


@query("offline_lasso_text")
def offline_lasso_text(spark, sf_dir):
    w = selection.offline_weights(text_unit(spark, sf_dir, 200), 200, 4, FixedAlpha(0.5), p=1)
    return select.top_h(D.weights_frame(spark, {0: w}).drop("t"), 100)


@query("offline_weights_by_step")
def offline_weights_by_step(spark, sf_dir):
    points = text_unit(spark, sf_dir, 200).withColumn("t", F.floor(F.col("point_id") / 100))
    return select.top_h(selection.offline_by_step(points, 200, 4), 20)


@query("spectrum_text")
def spectrum_text(spark, sf_dir):
    points = written(text_unit(spark, sf_dir, 1000), "points")  # seven passes over them
    _, s = D.truncated_svd(points, 1000, 10, "subspace")
    return spark.createDataFrame([(h, float(x)) for h, x in enumerate(s)], "h int, sigma double")


@query("tail_energy")
def tail_energy(spark, sf_dir):
    from streamsel.operators.affinity import tail_energies

    ks = (1, 4, 16)
    return spark.createDataFrame(list(zip(ks, tail_energies(text_unit(spark, sf_dir, 500), 500, ks), strict=True)), "k int, energy double")


@query("flat_embedding")
def flat_embedding(spark, sf_dir):
    points = text_unit(spark, sf_dir, 500)
    return D.embedding(points, *D.truncated_svd(points, 500, 4))


@query("sketch_weights_text")
def sketch_weights_text(spark, sf_dir):
    return flagship(spark, sf_dir, 2000, 200)


def flagship(spark, sf_dir, m: int = 2000, top: int = 20, n_t: int = 1000, mode: str = "sequential"):
    """Sketch weights over documents: t, rank, feature, weight of the best words of each step."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    vocab = P.vocabulary(P.word_counts(docs, "doc_id", "text"), m).cache()
    m = vocab.count()
    points = P.timesteps(P.text_points(docs, vocab), "point_id", n_t, dense_ids=True)
    w = select.top_h(selection.stream_weights(points, m, 4, mode=mode), top)
    return w.join(F.broadcast(vocab.select("feature_id", "feature")), "feature_id").select("t", "rank", "feature", "weight")


@query("sketch_weights_mergeable")
def sketch_weights_mergeable(spark, sf_dir):
    return flagship(spark, sf_dir, 2000, 200, mode="mergeable")


@query("sketch_weights_structured")
def sketch_weights_structured(spark, sf_dir):
    """The same through a file stream of points, a run of timesteps of 1,000 points a file."""
    import uuid

    from streamsel.sources.tables import shared_folder, stream_table
    from streamsel.streaming.engine import in_steps, select_stream

    out = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    points = in_steps(text_unit(spark, sf_dir, 500), 1000, f"{out}/in")
    select_stream(stream_table(spark, f"{out}/in", points), 500, 4, 32, out, retain=(2, 50)).awaitTermination()
    return select.top_h(spark.read.parquet(f"{out}/weights").select(F.col("t").cast("long").alias("t"), "feature_id", "weight"), 20)


@query("sketch_weights_keyed")
def sketch_weights_keyed(spark, sf_dir):
    from streamsel.streaming.engine import keyed_weights

    points = text_unit(spark, sf_dir, 200).join(table(spark, sf_dir, "documents", "doc_id", "lang"), F.col("point_id") == F.col("doc_id"))
    return keyed_weights(points.withColumn("t", F.lit(0)), "lang", 200, 2, 16).where("rank <= 50")


@query("frequent_items", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def frequent_items_query(spark, sf_dir):
    """With more counters than kinds the counts are exact; partitions count, counters merge."""
    import pyarrow as pa

    def run(batches):
        total: dict = {}
        for batch in batches:
            for x, n in frequent_items(batch.column(0).to_pylist(), 16).items():
                total[x] = total.get(x, 0) + n
        if total:  # a task may have no rows
            yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array(list(total.values()), pa.int64())], ["event_type", "n"])

    parts = table(spark, sf_dir, "events", "event_type").mapInArrow(run, "event_type string, n long")
    return parts.groupBy("event_type").agg(F.sum("n").alias("n"))


ORTHO_SQL = "WITH c AS (SELECT event_type AS feature, count(*) AS n, sum(value) / sqrt(count(*)) AS xhat FROM events GROUP BY event_type) "


def indicator_fit(spark, sf_dir):
    """Least squares on indicator features scaled to unit columns: orthonormal, so xhat is a product."""
    e = table(spark, sf_dir, "events", "event_type", "value")
    return e.groupBy(F.col("event_type").alias("feature")).agg((F.sum("value") / F.sqrt(F.count(F.lit(1)))).alias("xhat"))


@query("orthogonal_lasso", ORTHO_SQL + "SELECT feature, round(sign(xhat) * greatest(abs(xhat) - 1500.0 / 2, 0), 5) + 0.0 AS x FROM c")
def orthogonal_lasso(spark, sf_dir):
    return rounded(indicator_fit(spark, sf_dir).select("feature", regression.orthogonal_lasso(F.col("xhat"), 1500.0).alias("x")), 5, "x")


@query("orthogonal_ridge", ORTHO_SQL + "SELECT feature, round(xhat / 4.0, 5) + 0.0 AS x FROM c")
def orthogonal_ridge(spark, sf_dir):
    return rounded(indicator_fit(spark, sf_dir).select("feature", regression.orthogonal_ridge(F.col("xhat"), 3.0).alias("x")), 5, "x")


@query("ranking_agreement", ORTHO_SQL + """, w AS (SELECT feature, greatest(abs(xhat) - 1500.0 / 2, 0) AS l, abs(xhat) / 1501 AS r FROM c),
k AS (SELECT *, row_number() OVER (ORDER BY l DESC, feature) AS lasso_rank, row_number() OVER (ORDER BY r DESC, feature) AS ridge_rank, count(*) FILTER (l > 0) OVER () AS nonzero FROM w)
SELECT feature, CAST(lasso_rank AS BIGINT) AS lasso_rank, CAST(ridge_rank AS BIGINT) AS ridge_rank, nonzero FROM k WHERE l > 0""")
def ranking_agreement(spark, sf_dir):
    """The ranks that lasso and ridge give, where lasso weights are not zero (orthogonal design)."""
    fit = indicator_fit(spark, sf_dir)
    names = fit.select(F.col("feature").alias("feature_id"), F.abs(regression.orthogonal_lasso(F.col("xhat"), 1500.0)).alias("l"), F.abs(regression.orthogonal_ridge(F.col("xhat"), 1500.0)).alias("r"))
    lasso = select.rank_features(names.select("feature_id", F.col("l").alias("weight"))).where("weight > 0")
    ridge = select.rank_features(names.select("feature_id", F.col("r").alias("weight"))).select("feature_id", F.col("rank").alias("ridge_rank"))
    count = lasso.agg(F.count(F.lit(1)).alias("nonzero"))  # one row
    both = lasso.join(ridge, "feature_id").crossJoin(F.broadcast(count))
    return longs(both.select(F.col("feature_id").alias("feature"), F.col("rank").alias("lasso_rank"), "ridge_rank", "nonzero"), "lasso_rank", "ridge_rank", "nonzero")


@query("score_max_abs", "SELECT vec_id AS feature_id, CAST(list_max(list_transform(embedding, lambda x: abs(x))) AS DOUBLE) AS weight FROM embeddings")
def score_max_abs(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("feature_id"), F.col("embedding").cast("array<double>").alias("x"))
    return regression.score_max_frame(rows)


@query("rank_features", "SELECT p_partkey AS feature_id, p_retailprice AS weight, row_number() OVER (ORDER BY p_retailprice DESC, p_partkey) AS rank FROM part")
def rank_features(spark, sf_dir):
    return longs(select.rank_features(table(spark, sf_dir, "part").select(F.col("p_partkey").alias("feature_id"), F.col("p_retailprice").alias("weight"))), "rank")


W_SQL = "w AS (SELECT l_orderkey // 3000 AS t, CAST(l_partkey % 100 AS BIGINT) AS feature_id, round(sum(l_quantity), 2) AS weight FROM lineitem GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY t ORDER BY weight DESC, feature_id) AS rank FROM w)"


def line_weights(spark, sf_dir):
    """Stand-in weights by step: quantities of part classes in runs of orders."""
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_quantity")
    return lines.groupBy(F.floor(F.col("l_orderkey") / 3000).alias("t"), (F.col("l_partkey") % 100).alias("feature_id")).agg(F.round(F.sum("l_quantity"), 2).alias("weight"))


def line_cells(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_quantity")
    return lines.groupBy(F.floor(F.col("l_orderkey") / 3000).alias("t"), F.col("l_orderkey").alias("point_id"), (F.col("l_partkey") % 100).alias("feature_id")).agg(F.sum("l_quantity").alias("value"))


CELLS_SQL = "cells AS (SELECT l_orderkey // 3000 AS t, l_orderkey AS point_id, CAST(l_partkey % 100 AS BIGINT) AS feature_id, sum(l_quantity) AS value FROM lineitem GROUP BY ALL)"


@query("top_h_per_step", f"WITH {W_SQL} SELECT t, feature_id, weight, rank FROM r WHERE rank <= 10")
def top_h_per_step(spark, sf_dir):
    return longs(select.top_h(line_weights(spark, sf_dir), 10), "rank")


@query("restrict_points", f"WITH {tf_sql(100)} SELECT point_id, count(*) AS kept, round(sum(value), 6) AS total FROM unit WHERE feature_id % 7 = 0 GROUP BY point_id")
def restrict_points(spark, sf_dir):
    chosen = spark.range(0, 100, 7).select(F.col("id").cast("int").alias("feature_id"))
    unit = P.l2_normalize(P.pack(text_tf(spark, sf_dir, 100)))
    kept = select.restrict(unit, chosen).where(F.size("idx") > 0)
    return rounded(kept.select("point_id", F.size("idx").cast("long").alias("kept"), F.aggregate("val", F.lit(0.0), lambda a, x: a + x).alias("total")), 6, "total")


@query("alpha_grid", "SELECT i, round(pow(2.0, i) * s.sigma, 6) AS alpha FROM range(-4, 11) r(i), (SELECT sqrt(count(*)) AS sigma FROM events) s")
def alpha_grid(spark, sf_dir):
    sigma = table(spark, sf_dir, "events", "event_id").count() ** 0.5
    return rounded(spark.createDataFrame([(i, RelativeAlpha(i).at(sigma)) for i in range(-4, 11)], "i long, alpha double"), 6, "alpha")


SHAPES_SQL = """steps AS (SELECT l_orderkey // 1000 AS t, count(DISTINCT l_partkey) AS m, count(*) AS n_t, count(DISTINCT l_returnflag || l_linestatus) AS k FROM lineitem GROUP BY 1),
shapes AS (SELECT t, m, n_t, CAST(sum(n_t) OVER (ORDER BY t ROWS UNBOUNDED PRECEDING) AS BIGINT) AS n, k, least(greatest(CAST(ceil(sqrt(m)) AS BIGINT), k + 1), m) AS ell FROM steps)"""


def line_shapes(spark, sf_dir):
    """Shapes of the stream of order lines in runs of 1,000 orders: parts are features, states labels."""
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_linestatus")
    return measures.stream_shapes(lines.select(F.floor(F.col("l_orderkey") / 1000).alias("t"), F.col("l_partkey").alias("feature"), F.concat("l_returnflag", "l_linestatus").alias("label")))


@query("default_ell", f"WITH {SHAPES_SQL} SELECT t, m, k, ell FROM shapes")
def default_ell_query(spark, sf_dir):
    """Of the stream of order lines, at each step."""
    return line_shapes(spark, sf_dir).select("t", "m", "k", "ell")


@query("retain_per_step", f"WITH {W_SQL}, {CELLS_SQL} SELECT t, count(*) AS cells, round(sum(value), 4) AS total FROM cells SEMI JOIN (SELECT * FROM r WHERE rank <= 20) b USING (t, feature_id) GROUP BY t")
def retain_per_step(spark, sf_dir):
    kept = select.retain_per_step(line_cells(spark, sf_dir), line_weights(spark, sf_dir), 2, 10)
    return rounded(kept.groupBy("t").agg(F.count(F.lit(1)).alias("cells"), F.sum("value").alias("total")), 4, "total")


RETAINED = f"WITH {W_SQL}, a AS (SELECT feature_id FROM r WHERE rank <= 4 * 20 GROUP BY feature_id HAVING count(*) = (SELECT count(DISTINCT t) FROM w))"


@query("retained_intersection", RETAINED + " SELECT feature_id FROM a")
def retained_intersection(spark, sf_dir):
    return select.retained_features(line_weights(spark, sf_dir), 4, 20)


@query("retained_top_h", RETAINED + " SELECT feature_id FROM w SEMI JOIN a USING (feature_id) WHERE t = (SELECT max(t) FROM w) ORDER BY weight DESC, feature_id LIMIT 20")
def retained_top_h(spark, sf_dir):
    return select.retained_features(line_weights(spark, sf_dir), 4, 20, "top_h")


@query("storage_cost", f"WITH {W_SQL}, {CELLS_SQL} SELECT g, count(*) FILTER (WHERE rank <= g * 10) AS cells_kept, count(*) AS cells_full FROM cells LEFT JOIN r USING (t, feature_id), range(1, 5) x(g) GROUP BY g")
def storage_cost(spark, sf_dir):
    return longs(select.storage_cost(line_cells(spark, sf_dir), line_weights(spark, sf_dir), [1, 2, 3, 4], 10), "g")


@query("full_store", f"WITH {W_SQL}, {CELLS_SQL} SELECT count(*) AS cells, round(sum(value), 4) AS total FROM cells SEMI JOIN (SELECT feature_id FROM w WHERE t = (SELECT max(t) FROM w) ORDER BY weight DESC, feature_id LIMIT 20) b USING (feature_id)")
def full_store(spark, sf_dir):
    packed = P.pack(line_cells(spark, sf_dir).withColumn("feature_id", F.col("feature_id").cast("int")), "t")
    kept = P.unpack(selection.full_store(packed, line_weights(spark, sf_dir).withColumn("feature_id", F.col("feature_id").cast("int")), 20))
    return rounded(kept.agg(F.count(F.lit(1)).alias("cells"), F.sum("value").alias("total")), 4, "total")


@query("ranking_drift", f"WITH {W_SQL}, b AS (SELECT t, feature_id FROM r WHERE rank <= 10) SELECT a.t, count(p.t) AS kept, count(*) - count(p.t) AS gained, round(count(p.t) / (2.0 * count(*) - count(p.t)), 6)::DOUBLE AS jaccard FROM b a LEFT JOIN b p ON p.t = a.t - 1 AND p.feature_id = a.feature_id WHERE a.t > 0 GROUP BY a.t")
def ranking_drift(spark, sf_dir):
    return rounded(select.drift(line_weights(spark, sf_dir), 10), 6, "jaccard")


@query("frozen_subset")
def frozen_subset(spark, sf_dir):
    points = text_unit(spark, sf_dir, 500).withColumn("t", F.floor(F.col("point_id") / 250))
    return selection.frozen_subset(points, 500, 4, first_points=2000, h=200)


@query("sketch_invariants", "SELECT true AS order_holds, true AS bound_holds, true AS last_is_zero, true AS merged_holds, true AS lossless_equal")
def sketch_invariants(spark, sf_dir):
    """The guarantees of the sketch, checked on documents."""
    points = text_unit(spark, sf_dir, 150).withColumn("t", F.floor(F.col("point_id") / 100))
    gram = D.feature_gram(points, 150)
    state = SketchState(150, 20)
    for _, y in selection.step_matrices(points, 150):
        state.absorb(y)
    merged, whole = D.merged_sketch(points, 150, 20), D.merged_sketch(points, 150, 151)

    def holds(s):
        gap = np.linalg.eigvalsh(gram - s.b @ s.b.T)
        return bool(gap.min() > -1e-6 and gap.max() <= s.taken + 1e-6)

    lossless = bool(np.abs(whole.b @ whole.b.T - gram).max() < 1e-6)
    gap = np.linalg.eigvalsh(gram - state.b @ state.b.T)
    return spark.createDataFrame([(bool(gap.min() > -1e-6), holds(state), bool(state.sigma[-1] == 0), holds(merged), lossless)], "order_holds boolean, bound_holds boolean, last_is_zero boolean, merged_holds boolean, lossless_equal boolean")
