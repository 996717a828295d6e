"""Baselines, measures and experiments."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from streamsel.functions import points as P
from streamsel.operators import baselines, measures, select
from streamsel.operators import distributed as D
from streamsel.operators.affinity import knn_by_blocks
from streamsel.plans import selection
from streamsel.queries.base import longs, query, rounded, text_tf, text_unit, tf_sql, unit_long
from streamsel.queries.points_queries import KNN_SQL
from streamsel.queries.sketch_queries import SHAPES_SQL, W_SQL, line_shapes, line_weights
from streamsel.sources.tables import table, written

GRAPH_SQL = KNN_SQL + """, e AS (SELECT DISTINCT i, j, 1.0::DOUBLE AS w FROM (SELECT i, j FROM knn UNION ALL SELECT j, i FROM knn)),
deg AS (SELECT i AS point_id, sum(w) AS d FROM e GROUP BY i), tot AS (SELECT sum(d) AS all_d FROM deg),
own AS (SELECT feature_id, sum(value * d) AS xd, sum(value * value * d) AS xxd FROM unit JOIN deg USING (point_id) GROUP BY feature_id),
cr AS (SELECT a.feature_id, sum(w * a.value * b.value) AS xwx FROM e JOIN unit a ON a.point_id = e.i JOIN unit b ON b.point_id = e.j AND b.feature_id = a.feature_id GROUP BY a.feature_id)"""
SCORE_SQL = " SELECT feature_id, round((xxd - coalesce(xwx, 0)) / (xxd - xd * xd / all_d), 5) AS score FROM own LEFT JOIN cr USING (feature_id), tot"


@query("laplacian_score_knn", GRAPH_SQL + SCORE_SQL)
def laplacian_score_knn(spark, sf_dir):
    points = written(text_unit(spark, sf_dir, 60), "points")
    near = written(knn_by_blocks(points, 60), "neighbours")
    s = baselines.laplacian_score(P.unpack(points), 5, "binary", near)
    return rounded(longs(s.select("feature_id", "score"), "feature_id"), 5, "score")


@query("laplacian_score_cosine", f"""WITH {tf_sql(60)}, g AS (SELECT a.feature_id AS f, b.feature_id AS g, sum(a.value * b.value) AS s FROM unit a JOIN unit b USING (point_id) GROUP BY ALL),
cr AS (SELECT f AS feature_id, sum(s * s) AS xwx FROM g GROUP BY f), ft AS (SELECT feature_id, sum(value) AS s FROM unit GROUP BY feature_id),
deg AS (SELECT point_id, sum(value * s) AS d FROM unit JOIN ft USING (feature_id) GROUP BY point_id), tot AS (SELECT sum(d) AS all_d FROM deg),
own AS (SELECT feature_id, sum(value * d) AS xd, sum(value * value * d) AS xxd FROM unit JOIN deg USING (point_id) GROUP BY feature_id)""" + SCORE_SQL)
def laplacian_score_cosine(spark, sf_dir):
    s = baselines.laplacian_score_cosine(unit_long(text_tf(spark, sf_dir, 60)))
    return rounded(longs(s.select("feature_id", "score"), "feature_id"), 5, "score")


@query("kmeans_fixed_seed", """
WITH RECURSIVE e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings),
it AS (SELECT 0 AS i, (SELECT list(v ORDER BY vec_id) FROM e WHERE vec_id < 3) AS c
  UNION ALL SELECT i + 1, (SELECT list(m ORDER BY k) FROM (
    SELECT k, list(x ORDER BY f) AS m FROM (
      SELECT k, f, avg(v[f]) AS x FROM (
        SELECT v, list_position(d, list_min(d)) AS k FROM (SELECT v, list_transform(it.c, lambda q: list_sum(list_transform(range(1, 65), lambda j: (v[j] - q[j]) ** 2))) AS d FROM e)), range(1, 65) r(f)
      GROUP BY k, f) GROUP BY k)) FROM it WHERE i < 5)
SELECT CAST(k - 1 AS BIGINT) AS cluster, count(*) AS n, round(sum(d2), 4) AS cost FROM (
  SELECT list_position(d, list_min(d)) AS k, list_min(d) AS d2 FROM (SELECT list_transform(it.c, lambda q: list_sum(list_transform(range(1, 65), lambda j: (v[j] - q[j]) ** 2))) AS d FROM e, it WHERE it.i = 5)) GROUP BY k""")
def kmeans_fixed_seed(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    points = P.dense_points(rows, "vec_id", "embedding")
    seeds = np.array([list(r["val"]) for r in points.orderBy("point_id").limit(3).collect()])
    centres, _ = baselines.kmeans(points, 64, 3, rounds=5, starts=seeds[None])
    out = baselines.assign(points, centres).groupBy("cluster").agg(F.count(F.lit(1)).alias("n"), F.sum("d2").alias("cost"))
    return rounded(longs(out, "cluster"), 4, "cost")


@query("multicluster_lasso_text")
def multicluster_lasso_text(spark, sf_dir):
    unit = written(text_unit(spark, sf_dir, 150), "points")
    near = written(knn_by_blocks(unit, 150), "neighbours")
    w = baselines.multicluster_lasso(unit, P.unpack(unit), 150, 3, 40, most_points=None, directed=near)
    return select.top_h(D.weights_frame(spark, {0: w}).drop("t"), 50)


@query("coreset_kmeans")
def coreset_kmeans(spark, sf_dir):
    points = text_unit(spark, sf_dir, 200).withColumn("t", F.floor(F.col("point_id") / 500))
    tree = baselines.CoresetKMeans(4, 300)
    for _, y in selection.step_matrices(points, 200):
        tree.update(y.T)
    _, weight = tree.coreset()
    out = baselines.assign(points, tree.finalize()).groupBy("cluster").agg(F.count(F.lit(1)).alias("n"), F.sum("d2").alias("cost"))
    return out.withColumn("coreset_weight", F.lit(float(weight.sum())))


def assigned(spark, sf_dir):
    """Stand-in clusters and labels: sources against languages."""
    docs = table(spark, sf_dir, "documents", "doc_id", "source", "lang")
    return docs.select(F.col("doc_id").alias("point_id"), F.concat("lang", F.when(F.col("source") == "src0", "0").otherwise("1")).alias("cluster")), docs.select(F.col("doc_id").alias("point_id"), F.col("lang").alias("label"))


NMI_SQL = """WITH c AS (SELECT lang || CASE WHEN source = 'src0' THEN '0' ELSE '1' END AS cluster, lang AS label, count(*) AS n FROM documents GROUP BY ALL), t AS (SELECT sum(n)::DOUBLE AS a FROM c),
hb AS (SELECT -sum(n / a * ln(n / a)) AS h FROM c, t), hc AS (SELECT -sum(p * ln(p)) AS h FROM (SELECT sum(n) / max(a) AS p FROM c, t GROUP BY cluster)), hl AS (SELECT -sum(p * ln(p)) AS h FROM (SELECT sum(n) / max(a) AS p FROM c, t GROUP BY label))
SELECT round((hc.h + hl.h - hb.h) / {}, 6) AS nmi FROM hb, hc, hl"""


def _nmi(norm):
    def run(spark, sf_dir):
        return rounded(measures.nmi(*assigned(spark, sf_dir), norm), 6, "nmi")

    return run


for _norm, _base in (("max", "greatest(hc.h, hl.h)"), ("min", "least(hc.h, hl.h)"), ("mean", "((hc.h + hl.h) / 2)"), ("sqrt", "sqrt(hc.h * hl.h)")):
    query(f"nmi_{_norm}", NMI_SQL.format(_base))(_nmi(_norm))


@query("contingency", "SELECT lang || CASE WHEN source = 'src0' THEN '0' ELSE '1' END AS cluster, lang AS label, count(*) AS n FROM documents GROUP BY ALL")
def contingency(spark, sf_dir):
    return measures.contingency(*assigned(spark, sf_dir))


@query("wcss", "SELECT round(sum(list_sum(list_transform(range(1, 65), lambda j: (e.embedding[j]::DOUBLE - z.embedding[j]::DOUBLE) ** 2))), 4) AS wcss FROM embeddings e, (SELECT embedding FROM embeddings ORDER BY vec_id LIMIT 1) z")
def wcss(spark, sf_dir):
    points = P.dense_points(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), "vec_id", "embedding")
    centre = np.array([list(points.orderBy("point_id").head()["val"])])
    return rounded(measures.wcss(baselines.assign(points, centre)), 4, "wcss")


@query("weight_error", f"WITH {W_SQL}, a AS (SELECT * FROM w WHERE t = 0), b AS (SELECT * FROM w WHERE t = 1), j AS (SELECT coalesce(a.weight, 0) AS x, coalesce(b.weight, 0) AS y FROM a FULL JOIN b USING (feature_id)) SELECT round(sqrt(sum((x - y) ** 2)), 4) AS error, round(sqrt(sum((x - y) ** 2)) / sqrt(sum(x * x)), 6) AS relative FROM j")
def weight_error(spark, sf_dir):
    w = line_weights(spark, sf_dir)
    return rounded(rounded(measures.weight_error(w.where("t = 0"), w.where("t = 1")), 4, "error"), 6, "relative")


@query("topset_overlap", f"WITH {W_SQL} SELECT count(*) AS shared, round(count(*) / (40.0 - count(*)), 6)::DOUBLE AS jaccard FROM (SELECT feature_id FROM r WHERE t = 0 AND rank <= 20 INTERSECT SELECT feature_id FROM r WHERE t = 1 AND rank <= 20)")
def topset_overlap(spark, sf_dir):
    w = line_weights(spark, sf_dir)
    return rounded(measures.topset_overlap(w.where("t = 0"), w.where("t = 1"), 20), 6, "jaccard")


@query("cost_model", f"WITH {SHAPES_SQL} SELECT m, n_t, n, k, ell, greatest(m * n_t * ell, m * ell * ell) AS step_ops, m * ell AS state, m * n_t AS working, m * n * k AS offline_ops, m * n AS offline_space FROM shapes")
def cost_model(spark, sf_dir):
    """Of the stream of order lines, at each step."""
    return measures.cost_model(spark, line_shapes(spark, sf_dir).drop("t"))


@query("feasibility_grid", f"WITH {SHAPES_SQL}, b AS (SELECT 't' || t AS name, n, m, ell FROM shapes), u AS (SELECT name, n, m, unnest([{{'method': 'affinity', 'bytes': 8 * n * n}}, {{'method': 'offline', 'bytes': 8 * n * m}}, {{'method': 'sketch', 'bytes': 8 * m * ell}}]) AS x FROM b) SELECT name, n, m, x.method AS method, x.bytes AS bytes, x.bytes <= 137438953472 AS fits FROM u")
def feasibility_grid(spark, sf_dir):
    """Of the stream of order lines, at each step."""
    shapes = line_shapes(spark, sf_dir).select(F.concat(F.lit("t"), F.col("t").cast("string")).alias("name"), "n", "m", "ell")
    return measures.feasibility(spark, shapes, 128 << 30)


@query("dataset_statistics", "SELECT 'documents' AS name, count(*) AS instances, count(DISTINCT lang) AS clusters FROM documents UNION ALL SELECT 'embeddings', count(*), count(DISTINCT label) FROM embeddings UNION ALL SELECT 'events', count(*), count(DISTINCT event_type) FROM events UNION ALL SELECT 'labels', count(*), count(DISTINCT quality) FROM labels")
def dataset_statistics(spark, sf_dir):
    sets = (("documents", "lang"), ("embeddings", "label"), ("events", "event_type"), ("labels", "quality"))
    parts = [table(spark, sf_dir, n, c).agg(F.count(F.lit(1)).alias("instances"), F.countDistinct(c).alias("clusters")).select(F.lit(n).alias("name"), "instances", "clusters") for n, c in sets]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query("win_counts", "WITH v AS (SELECT c_nationkey AS s, avg(c_acctbal) AS a FROM customer GROUP BY 1), u AS (SELECT s_nationkey AS s, avg(s_acctbal) AS b FROM supplier GROUP BY 1) SELECT count(*) FILTER (WHERE a > b) AS lasso_wins, count(*) FILTER (WHERE b > a) AS ridge_wins, count(*) FILTER (WHERE a = b) AS ties FROM v FULL JOIN u USING (s)")
def win_counts(spark, sf_dir):
    a = table(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").alias("subset")).agg(F.avg("c_acctbal").alias("value")).withColumn("method", F.lit("lasso"))
    b = table(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("subset")).agg(F.avg("s_acctbal").alias("value")).withColumn("method", F.lit("ridge"))
    return measures.win_counts(a.unionByName(b), "lasso", "ridge")


def _result(spark, rows):
    return spark.createDataFrame([(w, m, {k: str(v) for k, v in p.items()}, x, float(v)) for w, m, p, x, v in rows], "workload string, method string, params map<string,string>, metric string, value double")


def _experiment(name):
    def run(spark, sf_dir):
        from streamsel.plans import experiments

        return _result(spark, getattr(experiments, name)(spark, sf_dir, **experiments.QUICK.get(name, {})))

    return run


for _name in ("lasso_ridge", "alpha_sweep", "accuracy_by_h", "images", "scaling", "set_timings", "drifting", "batch_sizes", "retention", "theory", "statistics", "label_kinds", "labelled_part"):
    query(f"experiment_{_name}")(_experiment(_name))


@query("affinity_dense_blocks", "WITH e AS (SELECT vec_id, CAST(embedding AS DOUBLE[64]) AS v FROM embeddings) SELECT a.vec_id AS i, b.vec_id AS j, round(array_cosine_similarity(a.v, b.v), 5) + 0.0 AS s FROM e a JOIN e b ON a.vec_id < b.vec_id WHERE array_cosine_similarity(a.v, b.v) >= 0.3")
def affinity_dense_blocks(spark, sf_dir):
    """Pairs of vectors with a cosine of 0.3 or more, by products of blocks."""
    from streamsel.functions import points as P
    from streamsel.operators.affinity import affinity_by_blocks

    unit = P.l2_normalize(P.dense_points(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), "vec_id", "embedding"))
    return rounded(affinity_by_blocks(unit, 64, 500, 0.3).where("i < j"), 5, "s")
