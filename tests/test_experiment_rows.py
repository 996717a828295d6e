"""Experiments give the same methods at every size, or say which one was infeasible."""

import inspect
import random

from streamsel.plans import experiments


def test_accuracy_by_h_has_the_lasso_or_says_why_not(spark, tmp_path):
    rng = random.Random(15)
    rows = [(i, " ".join(f"{'ab'[i % 2]}{rng.randrange(20)}" for _ in range(6)), "ab"[i % 2]) for i in range(2_100)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    out = experiments.accuracy_by_h(spark, str(tmp_path), hs=(10,), m=40)
    assert [x[3] for x in out if x[1] == "multicluster_lasso"] == ["nmi"]
    out = experiments.accuracy_by_h(spark, str(tmp_path), hs=(10,), m=40, most_points=2_099)
    assert [x[2:] for x in out if x[1] == "multicluster_lasso"] == [({"n": 2_100, "infeasible": True}, "bytes", 8.0 * 2_100**2)]


def test_accuracy_by_h_has_every_method_above_the_limit_of_the_others(spark, tmp_path, monkeypatch):
    rng = random.Random(17)
    rows = [(i, " ".join(f"{'ab'[i % 2]}{rng.randrange(20)}" for _ in range(6)), "ab"[i % 2]) for i in range(300)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    signature = inspect.signature(experiments.accuracy_by_h).parameters
    assert signature["most_points"].default is None and "most_points" not in experiments.QUICK["accuracy_by_h"]
    monkeypatch.setattr(experiments.baselines, "MOST_POINTS", 100)
    out = experiments.accuracy_by_h(spark, str(tmp_path), hs=(10,), m=40, restarts=2, rounds=3)
    assert {x[3] for x in out} == {"nmi", "nmi_ratio"}
    assert {x[1] for x in out} >= {"laplacian", "multicluster_lasso", "sketch/multicluster_lasso"}


def test_images_write_cells_only_for_methods_that_read_them(spark, tmp_path, monkeypatch):
    rng = random.Random(18)
    rows = [(i, [rng.gauss(i % 3, 1) for _ in range(64)], i % 3) for i in range(40)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    made, plain = [], experiments.written
    monkeypatch.setattr(experiments, "written", lambda df, name, *a: made.append(name) or plain(df, name, *a))
    for most, cells in ((40, 2), (39, 0)):
        made.clear()
        out = experiments.images(spark, str(tmp_path), raw_hs=(16,), mapped_hs=(8,), most_points=most, restarts=2, rounds=2)
        assert made.count("cells") == cells
        assert [x[3] for x in out if x[1] == "laplacian"] == (["nmi"] * 2 if cells else ["bytes"] * 2)


def test_kinds_of_one_table_share_their_points_and_sketches(spark, tmp_path, monkeypatch):
    rng = random.Random(16)
    rows = [(i, " ".join(f"{'ab'[i % 2]}{rng.randrange(20)}" for _ in range(6)), "ab"[i % 2], "cd"[i % 2]) for i in range(60)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    made = []
    for name in ("text_set", "sketched"):
        plain = getattr(experiments, name)
        monkeypatch.setattr(experiments, name, lambda *a, plain=plain, name=name, **b: made.append(name) or plain(*a, **b))
    out = experiments.alpha_sweep(spark, str(tmp_path), exponents=(3,), subsets=1, kinds=("lang", "source"), m=40, h=10, restarts=2, rounds=3)
    assert made == ["text_set", "sketched"]
    values = {x[2]["set"]: x[4] for x in out if x[3] == "mean_nmi"}
    assert values["lang"] == values["source"] > 0.9


def test_lasso_ridge_makes_the_points_of_a_table_once(spark, monkeypatch):
    made = []
    monkeypatch.setattr(experiments, "text_set", lambda spark, sf_dir, m, *name: made.append(name) or (None, m))
    monkeypatch.setattr(experiments, "label_set", lambda *a: (None, 2))
    experiments.lasso_ridge(spark, "none", subsets=0)
    assert made == [experiments.SETS["lang"], experiments.SETS["role"]]
