"""Distributed, streaming and SQL forms against the local ones, and plans."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from streamsel.functions import points as P
from streamsel.operators import affinity, baselines, measures, select
from streamsel.operators import distributed as D
from streamsel.operators.local import eig_descending
from streamsel.operators.sketch import FixedAlpha, SketchSelector, ridge_from_svd, score_max
from streamsel.plans import selection

M = 12


@pytest.fixture(scope="module")
def dense():
    rng = np.random.default_rng(0)
    y = rng.standard_normal((M, 4)) @ rng.standard_normal((4, 90)) + 0.1 * rng.standard_normal((M, 90))
    return y / np.linalg.norm(y, axis=0)


@pytest.fixture(scope="module")
def points(spark, dense):
    rows = [(i // 30, i, list(range(M)), dense[:, i].tolist()) for i in range(dense.shape[1])]
    return spark.createDataFrame(rows, "t long, point_id long, idx array<int>, val array<double>").repartition(5).cache()


def test_gram_and_svd(points, dense):
    assert np.allclose(D.feature_gram(points, M), dense @ dense.T)
    want = np.linalg.svd(dense, compute_uv=False)[:3]
    for method in ("gram", "subspace", "rowmatrix"):
        u, s = D.truncated_svd(points, M, 3, method, rounds=12)
        assert np.allclose(s, want, rtol=1e-4) and np.allclose(u.T @ u, np.eye(3), atol=1e-6)
    v = {r["point_id"]: r["v"] for r in D.embedding(points, u, s).collect()}
    assert np.allclose(np.array([v[i] for i in range(90)]).T @ np.array([v[i] for i in range(90)]), np.eye(3), atol=1e-3)
    assert affinity.tail_energy(points, M, 3) == pytest.approx((np.linalg.svd(dense, compute_uv=False)[3:] ** 2).sum(), abs=1e-6)


def test_stream_modes(points, dense):
    chooser = SketchSelector(M, 3, 6, FixedAlpha(1.0))
    want = [chooser.update(dense[:, 30 * t : 30 * t + 30]) for t in range(3)]
    got = selection.stream_weights(points, M, 3, 6, FixedAlpha(1.0)).orderBy("t", "feature_id").toPandas()
    assert np.allclose(got["weight"].to_numpy().reshape(3, M), np.array(want))
    lossless = {mode: selection.stream_weights(points, M, 3, M + 1, FixedAlpha(1.0), mode=mode).orderBy("t", "feature_id").toPandas()["weight"].to_numpy() for mode in ("sequential", "mergeable")}
    assert np.allclose(lossless["sequential"], lossless["mergeable"], atol=1e-7)
    by_step = selection.offline_by_step(points, M, 3, FixedAlpha(1.0)).orderBy("t", "feature_id").toPandas()["weight"].to_numpy()
    assert np.allclose(by_step, lossless["sequential"], atol=1e-7)
    assert np.allclose(selection.offline_weights(points, M, 3, FixedAlpha(1.0)), by_step[-M:], atol=1e-7)
    assert np.allclose(selection.final_weights(points, M, 3, M + 1, FixedAlpha(1.0)), by_step[-M:], atol=1e-7)
    assert (selection.offline_weights(points, M, 3, FixedAlpha(0.05), p=1) > 0).any()


def test_ranges_keep_the_error_bound(points, dense):
    ell = 12
    got = selection.stream_weights(points, M, 3, ell, FixedAlpha(1.0), mode="mergeable").toPandas()
    steps = sorted({r["t"] for r in points.select("t").distinct().collect()})
    assert sorted(got["t"].unique()) == steps and (got.groupby("t").size() == M).all()
    for n in (1, 3):
        same = selection.range_weights(points, M, 3, M + 1, FixedAlpha(1.0), ranges=n).orderBy("t", "feature_id").toPandas()["weight"]
        exact = selection.stream_weights(points, M, 3, M + 1, FixedAlpha(1.0)).orderBy("t", "feature_id").toPandas()["weight"]
        assert np.allclose(same, exact, atol=1e-7)


def test_regress_takes_any_target(points, dense):
    rng = np.random.default_rng(21)
    ids = [r["point_id"] for r in points.select("point_id").orderBy("t", "point_id").collect()]
    a = rng.standard_normal((len(ids), 2))
    targets = points.sparkSession.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, a)], "point_id long, v array<double>")
    want = np.linalg.solve(dense @ dense.T + 0.5 * np.eye(M), dense @ a)
    from streamsel.operators.regression import lasso_cd, regress

    assert np.allclose(regress(points, targets, M, 0.5), want, atol=1e-8)
    assert np.allclose(regress(points, targets, M, 0.5, gram_features=1), want, atol=1e-4)
    x = regress(points, targets, M, 0.3, p=1)
    assert np.allclose(x, np.column_stack([lasso_cd(dense @ dense.T, dense @ a[:, h], 0.3) for h in range(2)]), atol=1e-6)
    assert abs(D.spectral_norm(points, M) - np.linalg.norm(dense, 2)) < 1e-8


def test_means_ratios_and_steps(spark):
    rows = spark.createDataFrame([(0, "a", 0.5), (1, "a", 0.7), (0, "b", 0.25)], "subset int, method string, value double")
    assert {r["method"]: (r["subsets"], round(r["mean_nmi"], 9)) for r in measures.mean_nmi(rows).collect()} == {"a": (2, 0.6), "b": (1, 0.25)}
    assert [(r["setting"], r["ratio"]) for r in measures.nmi_ratio(rows.withColumnRenamed("subset", "setting"), "a").collect()] == [(0, 0.5)]
    times = spark.createDataFrame([(10, "sketch", 2.0), (10, "batch", 70.0)], "n long, method string, seconds double")
    assert [(r["method"], r["times"]) for r in measures.speedup(times, "sketch").collect()] == [("batch", 35.0)]
    truth = spark.createDataFrame([(i, str(i % 2)) for i in range(8)], "point_id long, label string")
    assigned = spark.createDataFrame([(t, i, i % 2 if t else i // 4) for t in (0, 1) for i in range(8)], "t long, point_id long, cluster int")
    assert {r["t"]: round(r["nmi"], 9) for r in measures.nmi_by_step(assigned, truth).collect()} == {0: 0.0, 1: 1.0}


def test_saved_sketches_merge(spark, points, tmp_path):
    for n in (0, 1):
        chooser = SketchSelector(M, 3, M + 1, FixedAlpha(1.0))
        for t, y in selection.step_matrices(points.where(F.col("t") % 2 == n), M):
            chooser.update(y)
        selection.save_sketch(spark, chooser.state, f"{tmp_path}/s{n}", 5)
    both = selection.merge_sketches(spark, [(f"{tmp_path}/s0", 5), (f"{tmp_path}/s1", 5)])
    assert np.allclose(both.weights(3, FixedAlpha(1.0)), selection.final_weights(points, M, 3, M + 1, FixedAlpha(1.0)), atol=1e-7)


def test_targets(points, dense):
    total = (dense.T @ dense).sum(1)
    shifted = points.withColumn("val", F.transform("val", lambda x: F.abs(x)))
    y = np.abs(dense)
    u, s, _ = affinity.random_walk_target(shifted, M, 3)
    n = (y.T @ y).sum(1)
    assert np.allclose(s, np.linalg.svd(y / np.sqrt(n), compute_uv=False)[:3], rtol=1e-6)
    sums = {r["point_id"]: r["total"] for r in affinity.row_sums(P.unpack(points)).collect()}
    assert np.allclose([sums[i] for i in range(90)], total)
    u, s = affinity.standardized_svd(points, M, 3)
    z = (dense - dense.mean(1, keepdims=True)) / dense.std(1, keepdims=True)
    assert np.allclose(s, np.linalg.svd(z, compute_uv=False)[:3])
    mapped = affinity.RandomFourier(M, 30, 2.0, seed=2)
    assert affinity.pullback_weights(points, mapped, 3, 1.0).shape == (M,)
    back = mapped.map(points).orderBy("point_id").collect()
    assert np.allclose(np.array([r["val"] for r in back]).T, mapped.local(dense))


def test_kmeans_and_baselines(spark, points, dense):
    centres, cost = baselines.kmeans(points, M, 3, restarts=4, rounds=20)
    _, _, local = baselines.local_kmeans(dense.T, 3, restarts=10)
    assert cost <= 1.2 * local
    assert measures.wcss(baselines.assign(points, centres)).head()[0] == pytest.approx(cost)
    w = baselines.multicluster_lasso(points, P.unpack(points).select("point_id", "feature_id", "value"), M, 2, 4)
    assert (w > 0).sum() >= 2
    with pytest.raises(MemoryError):
        baselines.multicluster_lasso(points, P.unpack(points), M, 2, 4, most_points=10)


def test_full_cosine_laplacian(points, dense):
    y = np.abs(dense)
    long = P.unpack(points).select("point_id", "feature_id", F.abs("value").alias("value"))
    s = y.T @ y
    d = s.sum(1)
    f = y.T - (y @ d / d.sum())
    want = ((f * f * d[:, None]).sum(0) - np.einsum("if,ij,jf->f", f, s, f)) / (f * f * d[:, None]).sum(0)
    got = {r["feature_id"]: r["score"] for r in baselines.laplacian_score_cosine(long).collect()}
    assert np.allclose([got[i] for i in range(M)], want)


def test_select_and_retain(spark, points):
    w = spark.createDataFrame([(t, f, float((f * 7 + t) % 5)) for t in range(3) for f in range(M)], "t long, feature_id int, weight double")
    kept = select.restrict(points, select.top_h(w.where("t = 0").drop("t"), 4)).collect()
    assert all(len(r["idx"]) == 4 for r in kept)
    sizes = [select.retained_features(w, g, 3).count() for g in (1, 2, 4)]
    assert sizes == sorted(sizes) and sizes[-1] == M
    assert select.retained_features(w, 4, 3, "top_h").count() == 3
    cost = {r["g"]: r["cells_kept"] for r in select.storage_cost(P.unpack(points).select("t", "point_id", "feature_id", "value"), w, [1, 4], 3).collect()}
    assert cost == {1: 90 * 3, 4: 90 * M}


def test_structured_stream_equals_batch_and_survives_replay(spark, points, tmp_path):
    from streamsel.sources.tables import stream_table
    from streamsel.streaming.engine import select_stream

    source = str(tmp_path / "in")
    for t in range(3):
        points.where(F.col("t") == t).drop("t").coalesce(1).write.mode("append").parquet(source)
    out = str(tmp_path / "out")
    like = spark.read.parquet(source)
    select_stream(stream_table(spark, source, like), M, 3, M + 1, out, FixedAlpha(1.0), retain=(1, 3)).awaitTermination()
    got = spark.read.parquet(f"{out}/weights").where("t = 2").orderBy("feature_id").toPandas()["weight"].to_numpy()
    want = selection.offline_weights(points, M, 3, FixedAlpha(1.0))
    assert np.allclose(got, want, atol=1e-6)
    state = selection.load_sketch(spark, f"{out}/state", 2)
    assert np.allclose(score_max(ridge_from_svd(state.u[:, :3], state.sigma[:3], 1.0)), want, atol=1e-6)
    assert spark.read.parquet(f"{out}/cells").groupBy("t").count().count() == 3


def test_stream_of_runs_of_steps_equals_one_step_at_a_time(spark, points, tmp_path):
    from streamsel.sources.tables import stream_table
    from streamsel.streaming.engine import in_steps, select_stream

    found = []
    for run in (1, 7):
        folder = str(tmp_path / f"run-{run}")
        written = in_steps(points.drop("t"), 5, f"{folder}/in", run)
        select_stream(stream_table(spark, f"{folder}/in", written), M, 3, 6, folder, FixedAlpha(1.0), retain=(1, 3)).awaitTermination()
        weights = spark.read.parquet(f"{folder}/weights").orderBy("t", "feature_id").toPandas()
        cells = sorted(map(tuple, spark.read.parquet(f"{folder}/cells").select("t", "point_id", "feature_id").collect()))
        batches = spark.read.parquet(f"{folder}/chosen").select("batch").distinct().count()
        found.append((weights, cells, batches))
    (one, cells, _), (many, same, batches) = found
    steps = one["t"].nunique()
    assert steps > 7 and one["t"].tolist() == many["t"].tolist() and np.allclose(one["weight"], many["weight"], atol=1e-12)
    assert cells == same and batches <= -(-steps // 7)


def test_keyed(spark, points, dense):
    from streamsel.streaming.engine import keyed_weights

    keyed = points.withColumn("key", F.when(F.col("point_id") % 3 == 0, "a").otherwise("b"))
    got = keyed_weights(keyed, "key", M, 3, M + 1, FixedAlpha(1.0)).where("key = 'a'").orderBy("feature_id").toPandas()["weight"].to_numpy()
    u, values = eig_descending(dense[:, ::3] @ dense[:, ::3].T)
    assert np.allclose(got, score_max(ridge_from_svd(u[:, :3], np.sqrt(values[:3]), 1.0)), atol=1e-6)


def test_builders(spark, tmp_path):
    docs = spark.createDataFrame([(0, "a b a"), (1, "B c"), (2, None), (3, "")], "doc_id long, text string")
    vocab = P.vocabulary(P.word_counts(docs, "doc_id", "text"), 2)
    assert [(r["feature"], r["df"]) for r in vocab.orderBy("feature_id").collect()] == [("b", 2), ("a", 1)]
    packed = P.text_points(docs, vocab).orderBy("point_id").collect()
    slow = P.l2_normalize(P.pack(P.text_long(docs, vocab, "doc_id", "text"))).orderBy("point_id").collect()
    assert [r["point_id"] for r in packed] == [0, 1] == [r["point_id"] for r in slow]
    assert all(np.allclose(a["val"], b["val"]) and a["idx"] == b["idx"] for a, b in zip(packed, slow))
    zero = spark.createDataFrame([(0, [0], [0.0])], "point_id long, idx array<int>, val array<double>")
    assert P.l2_normalize(zero).count() == 0 and P.zero_points(zero).count() == 1
    rows = spark.range(97).select((F.col("id") * 31 % 97).alias("key"))
    placed = {r["key"]: r["t"] for r in P.timesteps(rows, "key", 10).collect()}
    assert placed == {k: k // 10 for k in range(97)}
    from streamsel.sources.triplets import TripletSource

    (tmp_path / "x.txt").write_text("1 2 0.5\n1 3 1.5\n# note\n")
    spark.dataSource.register(TripletSource)
    assert spark.read.format("triplets").load(str(tmp_path)).count() == 2


def test_pushdown(spark):
    from streamsel.sources.tables import table

    plan = table(spark, "/root/testdata/sf0.001", "documents", "doc_id", "lang").where("doc_id > 5")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(doc_id), GreaterThan(doc_id,5)]" in plan and "ReadSchema: struct<doc_id:bigint,lang:string>" in plan


def test_blocked_features_equal_the_whole(points, dense):
    want = selection.stream_weights(points, M, 3, 6, FixedAlpha(1.0)).orderBy("t", "feature_id").toPandas()["weight"].to_numpy()
    for width in (5, 12, 100):
        got = selection.stream_weights(points, M, 3, 6, FixedAlpha(1.0), kernel="blocked", width=width).orderBy("t", "feature_id").toPandas()
        assert got["feature_id"].tolist() == list(range(M)) * 3 and np.allclose(got["weight"].to_numpy(), want, atol=1e-8)


def test_blocked_features_take_many_steps_in_few_jobs(spark):
    rng = np.random.default_rng(4)
    rows = [(t, 10 * t + n, sorted(rng.choice(M, 3, replace=False).tolist()), rng.random(3).tolist()) for t in range(60) for n in range(1 + t % 3)]
    steps = spark.createDataFrame(rows, "t long, point_id long, idx array<int>, val array<double>")
    chooser = SketchSelector(M, 3, 6, FixedAlpha(1.0), decay=0.9)
    want = np.concatenate([chooser.update_points([r[2] for r in rows if r[0] == t], [r[3] for r in rows if r[0] == t]) for t in range(60)])
    spark.sparkContext.setJobGroup("blocked", "blocked")
    got = selection.stream_weights(steps, M, 3, 6, FixedAlpha(1.0), kernel="blocked", width=5, decay=0.9).orderBy("t", "feature_id").toPandas()
    jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup("blocked"))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert np.allclose(got["weight"].to_numpy(), want, atol=1e-8) and jobs < 60


def test_blocked_features_refuse_what_is_outside(spark):
    from streamsel.operators.blocked import BlockedSketch

    for idx, val in (([12], [1.0]), ([-1], [1.0]), ([0], [float("nan")])):
        bad = spark.createDataFrame([(0, idx, val)], "point_id long, idx array<int>, val array<double>")
        with pytest.raises(ValueError):
            BlockedSketch(spark, M, 4, 5).absorb(bad)


def test_affinity_by_blocks(points, dense):
    want = dense.T @ dense
    got = affinity.affinity_by_blocks(points, M, block=20).toPandas()
    assert len(got) == 90 * 91 // 2 and (got["i"] <= got["j"]).all()
    assert np.allclose(got["s"], want[got["i"], got["j"]])
    assert affinity.affinity_by_blocks(points, M, block=20, least=0.9).count() == int((np.triu(want) >= 0.9).sum())
    long = P.unpack(points)
    graph = [sorted((r["i"], r["j"]) for r in affinity.knn_graph(long, 4, a).collect()) for a in (None, affinity.affinity_by_blocks(points, M, 20))]
    assert graph[0] == graph[1]


def test_coresets_of_partitions_merge(spark):
    rng = np.random.default_rng(2)
    y = np.concatenate([rng.normal(c, 0.05, (400, 3)) for c in (0.0, 1.0, 2.0)])
    frame = spark.createDataFrame([(i, [0, 1, 2], y[i].tolist()) for i in range(len(y))], "point_id long, idx array<int>, val array<double>").repartition(11)
    centres = baselines.coreset_centres(frame, 3, 3, 60)
    assert np.allclose(np.sort(centres[:, 0]), [0, 1, 2], atol=0.05)
    cost = baselines.assign(frame, centres).agg(F.sum("d2")).head()[0]
    assert cost < 1.2 * baselines.local_kmeans(y, 3)[2]


def test_frequent_items_where_a_task_has_no_rows(spark, tmp_path):
    from streamsel.queries.sketch_queries import frequent_items_query

    spark.range(3000).select(F.concat(F.lit("kind"), F.col("id") % 3).alias("event_type"), F.uuid().alias("rest")).coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    before = spark.conf.get("spark.sql.files.maxPartitionBytes")
    spark.conf.set("spark.sql.files.maxPartitionBytes", "4kb")
    try:
        got = {r["event_type"]: r["n"] for r in frequent_items_query(spark, str(tmp_path)).collect()}
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", before)
    assert got == {"kind0": 1000, "kind1": 1000, "kind2": 1000}


def test_costs_are_of_the_given_order_lines(spark, tmp_path):
    from streamsel.contract import queries
    from streamsel.operators.sketch import default_ell

    rows = [(o, p, f, "O") for o, p, f in ((1, 7, "A"), (1, 8, "N"), (2, 7, "A"), (1001, 7, "R"), (1002, 9, "R"))]
    spark.createDataFrame(rows, "l_orderkey long, l_partkey long, l_returnflag string, l_linestatus string").write.parquet(f"{tmp_path}/lineitem.parquet")
    run = {name: queries()[name](spark, str(tmp_path)).collect() for name in ("default_ell", "cost_model", "feasibility_grid")}
    assert sorted((r["t"], r["m"], r["k"], r["ell"]) for r in run["default_ell"]) == [(0, 2, 2, 2), (1, 2, 1, 2)]
    assert sorted((r["n_t"], r["n"], r["offline_space"]) for r in run["cost_model"]) == [(2, 5, 10), (3, 3, 6)]
    assert {(r["name"], r["method"], r["bytes"]) for r in run["feasibility_grid"] if r["method"] == "affinity"} == {("t0", "affinity", 72), ("t1", "affinity", 200)}
    pairs = spark.createDataFrame([(64, 10), (2000, 4), (18933, 65), (3, 4)], "m long, k long")
    assert [r["ell"] for r in pairs.select(measures.default_ell_of(F.col("m"), F.col("k")).alias("ell")).collect()] == [default_ell(*x) for x in ((64, 10), (2000, 4), (18933, 65), (3, 4))]


def test_fourier_parts_are_bounded_by_the_mapped_features(points, dense, monkeypatch):
    from streamsel.operators import distributed

    monkeypatch.setattr(distributed, "CELLS", 400)
    batch = points.select("idx", "val").toArrow().combine_chunks().to_batches()[0]
    parts = list(distributed._points(batch, 100, M))
    assert all(y.shape[0] == M and y.shape[1] <= 4 for _, y in parts) and sum(y.shape[1] for _, y in parts) == batch.num_rows
    fixed = affinity.RandomFourier(M, 100, bandwidth=2.0, seed=3)
    got = {r["point_id"]: r["val"] for r in fixed.map(points).collect()}
    assert np.allclose(np.array([got[i] for i in range(90)]).T, fixed.local(dense))


def test_tail_energies_take_one_pass(points, dense, monkeypatch):
    calls = []
    real = affinity.feature_gram
    monkeypatch.setattr(affinity, "feature_gram", lambda *x: calls.append(1) or real(*x))
    squares = np.linalg.svd(dense, compute_uv=False) ** 2
    assert np.allclose(affinity.tail_energies(points, M, (1, 3)), [squares[1:].sum(), squares[3:].sum()]) and len(calls) == 1


def test_pairs_against_broadcast_blocks(spark, points, dense):
    for packed, y in ((points, dense), (None, None)):
        if packed is None:  # points without a common feature are no pair
            y = np.array([[1.0, 0, 0.6, 0], [0, 1.0, 0.8, 0], [0, 0, 0, 1.0]])
            packed = spark.createDataFrame([(i, np.flatnonzero(y[:, i]).tolist(), y[y[:, i] != 0, i].tolist()) for i in range(4)], "point_id long, idx array<int>, val array<double>")
        m, long = len(y), P.unpack(packed.select("point_id", "idx", "val"))
        for new, old, by in (
            (affinity.cosine_pairs(packed, m, 40), affinity.cosine_affinity(long), "s"),
            (affinity.knn_by_blocks(packed, m, 4, 40), affinity.knn_graph(long, 4), "s"),
            (affinity.gaussian_pairs(packed, m, 0.5, 40), affinity.gaussian_kernel(long, 0.5), "kernel"),
        ):
            a, b = ({(r["i"], r["j"]): r[by] for r in df.collect()} for df in (new, old))
            assert a.keys() == b.keys() and np.allclose([a[x] for x in a], [b[x] for x in a])


def test_multicluster_lasso_without_a_limit(points):
    long = P.unpack(points).select("point_id", "feature_id", "value")
    near = affinity.knn_by_blocks(points, M, 5, 40)
    whole = baselines.multicluster_lasso(points, long, M, 2, 4, most_points=None, directed=near)
    assert np.allclose(whole, baselines.multicluster_lasso(points, long, M, 2, 4)) and (whole > 0).any()


@pytest.mark.parametrize("cells", [4_000_000, 2_000])  # on the driver, and by passes on the executors
def test_kmeans_many_finds_what_kmeans_finds(spark, monkeypatch, cells):
    rng = np.random.default_rng(3)
    rows = [(i, i // 50, sorted(rng.choice(12, 4, replace=False).tolist()), rng.random(4).tolist()) for i in range(300)]
    points = spark.createDataFrame(rows, "point_id long, t long, idx array<int>, val array<double>").repartition(4)
    truth = spark.createDataFrame([(i, str(i % 3)) for i in range(300)], "point_id long, label string")
    chosen = np.array([7, 0, 3])
    of = [baselines.Clustering(), baselines.Clustering(chosen), baselines.Clustering(chosen, 1), baselines.Clustering(None, 3)]
    alone = [points, select.restrict(points, spark.createDataFrame([(int(i),) for i in chosen], "feature_id int")).where("size(idx) > 0")]
    alone += [alone[1].where("t <= 1"), points.where("t <= 3")]
    expected = [baselines.kmeans(x, 12, 3, 4, 10, sample=60)[0] for x in alone]
    monkeypatch.setattr(baselines, "CELLS", cells)
    got = baselines.kmeans_many(points, 12, 3, of, 4, 10, sample=60)
    for one, a, b in zip(of, expected, got, strict=True):
        assert np.allclose(a if one.features is None else a[:, one.features], b)
    nmis = {r["t"]: r["nmi"] for r in measures.nmi_of_many(baselines.assign_many(points, 12, of, got), truth).collect()}
    for n, (x, centres) in enumerate(zip(alone, expected, strict=True)):
        assert abs(nmis[n] - measures.nmi(baselines.assign(x, centres), truth).head()["nmi"]) < 1e-9


def test_partial_sums_are_merged_to_one(spark, monkeypatch):
    """Partitions that the driver fetches one by one would run one by one."""
    monkeypatch.setattr(D, "CELLS", 1)
    rows = [(0, np.full(3, float(i)).tobytes()) for i in range(40)]
    assert D.tree_sum(spark.createDataFrame(rows, "part int, data binary").repartition(7), 4, 3).tolist() == [780.0] * 3
    assert D.tree_sum(spark.createDataFrame([], "part int, data binary"), 4, 3) is None


def test_nearest_points_are_found_without_a_shuffle_of_candidates(spark, tmp_path):
    rng = np.random.default_rng(21)
    y = rng.integers(0, 3, (9, 400)) * (rng.random((9, 400)) < 0.3) * 1.0  # many are equally near
    signed = y * rng.choice([-1, 1], y.shape)
    for n, cells in enumerate((y, signed)):
        cells = cells[:, cells.any(0)] / np.sqrt((cells * cells).sum(0))[cells.any(0)]
        rows = [(7 * i, np.flatnonzero(c).tolist(), c[c != 0].tolist()) for i, c in enumerate(cells.T)]
        spark.createDataFrame(rows, "point_id long, idx array<int>, val array<double>").repartition(3).write.parquet(f"{tmp_path}/{n}")
        packed = spark.read.parquet(f"{tmp_path}/{n}")
        near = affinity.knn_by_blocks(packed, 9, 4, 90)
        plan = near._jdf.queryExecution().executedPlan().toString()
        assert "hashpartitioning" not in plan and "Window" not in plan
        want = {(r["i"], r["j"]): r["s"] for r in affinity.knn_graph(P.unpack(packed), 4).collect()}
        got = {(r["i"], r["j"]): r["s"] for r in near.collect()}
        assert got.keys() == want.keys() and np.allclose([got[x] for x in got], [want[x] for x in got])


def test_vocabulary_of_repeated_ids(spark):
    rows = [(1, "a b a"), (2, "b c"), (3, None)]
    for more in ([], [(1, "a c"), (None, "b"), (None, "b d")]):
        docs = spark.createDataFrame(rows + more, "doc_id long, text string")
        want = P.vocabulary(P.word_counts(docs, "doc_id", "text"), 3).collect()
        found = P.text_vocabulary(docs, "doc_id", "text", 3)
        assert sorted(found.collect()) == sorted(want)
        plan = found._jdf.queryExecution().optimizedPlan().toString()
        assert ("point_id" in plan) == bool(more)


def test_edges_in_both_directions_and_their_spectrum():
    i, j, w = np.array([0, 0, 1, 2, 3, 4]), np.array([1, 2, 0, 3, 4, 0]), np.array([1.0, 2.0, 3.0, 1.0, 1.0, 5.0])
    both = baselines.symmetric(i, j, w, 6)
    assert both.values.tolist() == [[0, 1, 3], [0, 2, 2], [0, 4, 5], [1, 0, 3], [2, 0, 2], [2, 3, 1], [3, 2, 1], [3, 4, 1], [4, 0, 5], [4, 3, 1]]
    a = np.zeros((6, 6))
    a[both["i"], both["j"]] = both["w"]
    scale = np.divide(1.0, np.sqrt(a.sum(1)), out=np.zeros(6), where=a.sum(1) > 0)
    u = np.linalg.eigh(a * scale[:, None] * scale + np.eye(6))[1][:, ::-1][:, 1:2] * scale[:, None]
    got = baselines.spectral_targets(both, 6, 1)
    assert np.allclose(np.abs(got), np.abs(u), atol=1e-6)


def test_seeds_of_many_clusterings_are_held_one_at_a_time(spark):
    import gc
    import weakref

    rng = np.random.default_rng(22)
    rows = [(i, i // 5, sorted(rng.choice(8, 3, replace=False).tolist()), rng.random(3).tolist()) for i in range(100)]
    points = spark.createDataFrame(rows, "point_id long, t long, idx array<int>, val array<double>").repartition(3)
    of = [baselines.Clustering(np.array(f), upto) for f in ([0, 1, 2], [3, 4]) for upto in (15, 2, None, 7)]
    seen = []
    for n, y in baselines._sampled(points, 8, of, 0, 12):
        gc.collect()
        assert not any(x() is not None for x in seen)
        chosen = [r for r in points.where("true" if of[n].upto is None else f"t <= {of[n].upto}").orderBy(F.xxhash64("point_id", F.lit(0)), "point_id").collect() if set(r["idx"]) & set(of[n].features.tolist())]
        want = np.array([[dict(zip(r["idx"], r["val"])).get(f, 0.0) for f in of[n].features] for r in chosen[:12]])
        assert np.allclose(y, want)
        seen.append(weakref.ref(y))
        del y
    assert len(seen) == len(of)
