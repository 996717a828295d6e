"""Packing, mixing, search, toxicity, fixity audit and the pipeline on small fixtures."""

import hashlib
import random
import zlib
from collections import defaultdict
from fractions import Fraction

import numpy as np
import pytest

pytest.importorskip("streamsel.llm")
pytest.importorskip("corpus_pipeline")

from pyspark.sql import functions as F  # noqa: E402

from streamsel.llm import anisotropic_search, best_fit_packing, entry, merkle_audit, pfair_mix, toxicity  # noqa: E402

SMALL = "/root/testdata/sf0.001"


def frame(spark, texts, sources=None, ids=None):
    rows = [((ids or range(len(texts)))[i], t, "en", (sources or ["s"] * len(texts))[i], 5) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")


# ---------------------------------------------------------------- packing


def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(entry.tokenizer_path())


def test_token_bytes_equal_the_tokenizer():
    kept, rng = best_fit_packing.encoder(entry.tokenizer_path()), random.Random(1)
    tricky = ["It's we'll 'S don't x_y __ 12ab ½ ª n² Ünïcode ǅ don’t <|endoftext|> end", "a\x85b\xa0c \x1c d", "ÀÖß İ", "é", "日本語", "", "  ", "'"]
    letters = "abcXYZ 's_'0²½éÉßſŉ\n\t.,#-İ"
    tricky += ["".join(rng.choice(letters) for _ in range(50)) for _ in range(500)]
    for text in tricky:
        assert np.frombuffer(best_fit_packing.token_bytes(kept, text), "<u4").tolist() == tokenizer_ids(kept, text)


def tokenizer_ids(kept, text):
    return kept.tokenizer.encode(text, add_special_tokens=False).ids


def test_packing_round_trip(spark):
    rng = random.Random(2)
    texts = [None, "", "one two", "one two", " ".join(rng.choice(["alpha", "beta!", "Gamma"]) for _ in range(9000))]
    texts += [" ".join("word" for _ in range(rng.randrange(1, 900))) for _ in range(60)]
    docs, tok = frame(spark, texts), tokenizer()
    capacity = 500
    got = best_fit_packing.pack(docs, entry.tokenizer_path(), capacity).collect()
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in got:
        by_doc[r["doc_id"]].append(r)
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    for i, text in enumerate(texts):
        ids = tok.encode(text or "", add_special_tokens=False).ids + [1]
        pieces = [ids[k : k + capacity] for k in range(0, len(ids), capacity)]
        rows = sorted(by_doc[i], key=lambda r: r["piece"])
        assert [(r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows] == [(n, n * capacity, len(p), zlib.crc32(np.array(p, "<u4").tobytes())) for n, p in enumerate(pieces)]
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    total = sum(r["length"] for r in got)
    assert len(by_sequence) <= -(-total // capacity) + 2
    assert best_fit_packing.pack(frame(spark, []), entry.tokenizer_path()).count() == 0


def test_sweep_is_best_fit_and_small():
    rng = random.Random(3)
    sizes = {n: rng.randrange(1, 10**7) for n in rng.sample(range(1, 4097), 3000)}
    plan = best_fit_packing.sweep(sizes, 4096)
    assert len(plan) < 40_000
    placed = defaultdict(int)
    for length, low, high, _, _ in plan:
        placed[length] += high - low
    assert placed == sizes
    sequences = max(first + high - low for _, low, high, first, _ in plan)
    assert sequences <= 1.01 * sum(n * c for n, c in sizes.items()) / 4096
    small = best_fit_packing.sweep({6: 1, 5: 1, 4: 1, 3: 2}, 10)
    assert max(first + high - low for _, low, high, first, _ in small) == 3


# ---------------------------------------------------------------- mixing


def test_pfair_windows_and_lag(spark):
    sources = ["a"] * 400 + ["b"] * 100 + ["c"] * 300 + [None] * 40
    docs = frame(spark, ["t"] * len(sources), sources)
    weights = {"a": 0.5, "b": 0.1, "c": 0.4}
    plan = pfair_mix.schedule(docs, weights, block_docs=4, period=64).collect()
    assert sorted(r["doc_id"] for r in plan) == list(range(len(sources)))
    blocks = {(r["source"], r["block"]): r for r in plan}
    slots = {k: r["slot"] for k, r in blocks.items()}
    assert len(set(slots.values())) == len(slots)
    assert all(r["release_slot"] <= r["slot"] < r["deadline_slot"] for r in plan)
    shares = {r["source"]: Fraction(r["share"], r["period"]) for r in plan}
    assert sum(shares.values()) == 1
    last = {s: max(v for (x, _), v in slots.items() if x == s) for s in shares}
    for t in range(1, min(last.values()) + 1):
        for s, w in shares.items():
            assert abs(w * t - sum(1 for (x, _), v in slots.items() if x == s and v < t)) < 1
    mixed = pfair_mix.mix(docs, weights=weights, block_docs=4, period=64)
    assert mixed.columns == docs.columns and mixed.count() == len(sources)
    assert pfair_mix.schedule(frame(spark, []), weights).count() == 0


def test_mix_keeps_repeated_rows(spark):
    docs = frame(spark, ["x", "x", "y", None], ["a", "a", "b", "b"], [1, 1, 2, 3])
    assert pfair_mix.mix(docs).count() == 4


# ---------------------------------------------------------------- search


def test_search_against_brute_force(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal((1500, 24))
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(2000 + i, x[7].tolist()) for i in range(8)]
    rows += [(3000, None), (3001, [0.0] * 24), (3002, [float("nan")] * 24), (3003, [1.0] * 3), (3004, [None] * 24), (7, x[7].tolist())]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(6)
    vectors = anisotropic_search.valid_vectors(df)
    got = defaultdict(list)
    for r in anisotropic_search.search(vectors, vectors.where("vec_id % 50 = 0 or vec_id = 7"), 5).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    ids = np.array([i for i in range(1500)] + [2000 + i for i in range(8)])
    unit = np.vstack([x, np.tile(x[7], (8, 1))])
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    hits = n = 0
    for q, found in got.items():
        s = unit @ unit[np.flatnonzero(ids == q)[0]]
        s[ids == q] = -9
        want = ids[np.lexsort((ids, -np.round(s, 12)))[:5]].tolist()
        hits, n = hits + len(set(want) & {i for i, _ in found}), n + 5
        assert [v for _, v in found] == sorted((v for _, v in found), reverse=True)
    assert hits / n >= 0.95 and [i for i, _ in got[7]] == [2000, 2001, 2002, 2003, 2004]
    assert anisotropic_search.search(vectors.where("vec_id < 0"), vectors).count() == 0


def test_many_copies_leave_room_for_other_candidates(spark):
    rng = np.random.default_rng(5)
    x = rng.standard_normal((400, 8))
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(1000 + i, x[3].tolist()) for i in range(300)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    vectors = anisotropic_search.valid_vectors(df)
    got = anisotropic_search.search(vectors, vectors.where("vec_id in (3, 5, 1100)"), 5, depth=40).orderBy("query_id", "rank").collect()
    lists = {q: [r["vec_id"] for r in got if r["query_id"] == q] for q in (3, 5, 1100)}
    assert lists[3] == [1000, 1001, 1002, 1003, 1004] and lists[1100] == [3, 1000, 1001, 1002, 1003]
    ids = np.array([i for i, _ in rows])
    unit = np.array([v for _, v in rows])
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    s = unit @ unit[5]
    s[ids == 5] = -9
    assert lists[5] == ids[np.lexsort((ids, -np.round(s, 12)))[:5]].tolist()


@pytest.mark.parametrize("spread", [0.02, 0.2])
def test_search_in_dense_clusters_misses_nothing(spark, spread):
    rng = np.random.default_rng(6)
    x = rng.standard_normal((2, 32))[np.arange(3000) % 2] + spread * rng.standard_normal((3000, 32))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>").repartition(5)
    vectors = anisotropic_search.valid_vectors(df)
    got = defaultdict(list)
    for r in anisotropic_search.search(vectors, vectors.where("vec_id % 100 = 0"), 5, depth=64).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append(r["vec_id"])
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    for q in range(0, 3000, 100):
        s = unit @ unit[q]
        s[q] = -9
        assert got[q] == np.argsort(-s)[:5].tolist()


# ---------------------------------------------------------------- toxicity


def test_toxicity_held_out_accuracy(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = toxicity.toxicity(docs, labels).join(labels, "doc_id").join(docs.select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert len(got) > 50 and got["score"].between(0, 1).all()
    english = got[got["lang"] == "en"]
    assert (english["predicted"] == english["toxic"]).mean() > 0.9
    odd = frame(spark, [None, "", "you worthless idiot, you pathetic clown", "a fine day"])
    scored = {r["doc_id"]: r["predicted"] for r in toxicity.toxicity(odd, labels.where("doc_id < 0")).collect()}
    assert scored == {0: 0, 1: 0, 2: 1, 3: 0}
    assert toxicity.drop_toxic(odd, labels.where("doc_id < 0")).columns == odd.columns


def test_held_out_labels_are_not_read(spark):
    docs, labels = (spark.read.parquet(f"{SMALL}/{t}.parquet") for t in ("documents", "labels"))
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0
    flipped = labels.withColumn("toxic", F.when(held, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    a, b = (toxicity.toxicity(docs, x).orderBy("doc_id").toPandas()["score"] for x in (labels, flipped))
    assert np.allclose(a, b)


def test_calibration_never_cycles():
    """Scores of rows without any vote stay below one half, whatever the margins' size."""
    rng = np.random.default_rng(15)
    for _ in range(400):
        n, share, top = int(rng.integers(50, 4000)), rng.uniform(0.02, 0.3), rng.uniform(0.5, 60)
        y = (rng.random(n) < share).astype(float)
        if not 0 < y.sum() < n / 2:
            continue
        margin = np.where(y > 0, rng.uniform(rng.uniform(0.2, 0.6), 1, n) * top, 0.0)
        wrong = rng.random(n) < rng.choice([0.0, 0.02])
        margin[wrong & (y == 0)] = top * rng.uniform(0, 1, int((wrong & (y == 0)).sum()))
        scale, bias = toxicity.calibrate(margin, y)
        assert scale > 0 and bias < 0, (n, share, top, scale, bias)
        z = scale * margin + bias
        p = 1 / (1 + np.exp(-np.clip(z, -500, 500)))
        assert ((p >= 0.5) == (y > 0)).mean() > 0.93
        # no small move of either number lowers the loss: it is the minimum
        size = np.abs(margin).max()
        loss = lambda a, b: float(np.logaddexp(0, a * margin + b).sum() - (y * (a * margin + b)).sum() + 0.005 * ((a * size) ** 2 + b * b))  # noqa: E731, B023
        here = loss(scale, bias)
        assert all(loss(scale + da, bias + db) >= here - 1e-4 * max(here, 1e-3) for da, db in ((0.01 / size, 0), (-0.01 / size, 0), (0, 0.01), (0, -0.01)))
    flat = toxicity.calibrate(np.zeros(100), np.array([1.0] * 10 + [0.0] * 90))
    assert abs(1 / (1 + np.exp(-flat[1])) - 0.1) < 0.01


def test_label_model_recovers_planted_voters():
    rng = np.random.default_rng(16)
    truth = rng.random(6000) < 0.2
    rates = [(0.8, 0.05), (0.7, 0.1), (0.9, 0.02), (0.6, 0.2), (0.75, 0.08)]
    votes = np.stack([np.where(truth, rng.random(6000) < a, rng.random(6000) < b) for a, b in rates], 1).astype(float)
    found = toxicity.label_model(np.hstack([votes, votes[:, :1], votes[:, :1]]), 0.3)
    assert np.abs(found.rate1[:5] - [a for a, _ in rates]).max() < 0.08 and np.abs(found.rate0[:5] - [b for _, b in rates]).max() < 0.05
    assert abs(found.share[0] - 1 / 3) < 0.05 and found.share[2] > 0.8 and abs(found.prior - 0.2) < 0.04
    assert ((found.posterior > 0.5) == truth).mean() > 0.95
    assert found.correlation[0, 5] > 0.99 and abs(found.correlation[1, 2]) < 0.3


# ---------------------------------------------------------------- fixity


def test_merkle_audit(spark):
    pages = spark.createDataFrame([(i, f"http://h/{i}", f"<p>{i}</p>" * (i % 5 + 1)) for i in range(300)] + [(300, None, None)], "page_id long, url string, html string")
    ours = merkle_audit.tree(pages, 128, 4)
    rows = ours.collect()
    one = next(r for r in rows if r["level"] == 0 and r["page_id"] == 3)
    data = b"WARC/1.1\r\nWARC-Type: response\r\nWARC-Target-URI: http://h/3\r\nContent-Type: text/html\r\nContent-Length: %d\r\n\r\n" % len("<p>3</p>" * 4) + b"<p>3</p>" * 4 + b"\r\n\r\n"
    assert one["digest"] == hashlib.sha256(data).hexdigest() and one["end"] - one["start"] == len(data)
    by = {(r["file"], r["level"], r["node"]): r for r in rows}
    for (f, level, n), r in by.items():
        if level:
            kids = [by[f, level - 1, k] for k in range(4 * n, 4 * n + 4) if (f, level - 1, k) in by]
            assert r["digest"] == hashlib.sha256("|".join(f"{k['start']}:{k['end']}:{k['digest']}" for k in kids).encode()).hexdigest()
    changed = pages.withColumn("html", F.when(F.col("page_id") == 130, "bad").otherwise(F.col("html"))).where("page_id <> 299")
    found = merkle_audit.audit(ours, merkle_audit.tree(changed, 128, 4), 4).where("level = 0").collect()
    assert {(r["page_id"], r["status"]) for r in found} >= {(130, "differs")}
    assert all(r["file"] > 0 for r in found)
    assert merkle_audit.audit(ours, ours, 4).count() == 0
    assert merkle_audit.tree(pages.where("page_id < 0")).count() == 0


# ---------------------------------------------------------------- pipeline


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    columns, now = docs.columns, docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, now, SMALL)
        assert after.columns == columns, name
        assert after.count() <= now.count()
        now = after
    packed = corpus_pipeline.STAGES[-1][1](spark, now, SMALL)
    assert {r["doc_id"] for r in packed.select("doc_id").distinct().collect()} == {r["doc_id"] for r in now.select("doc_id").collect()}


def test_packing_keeps_the_order_of_the_files(spark, tmp_path):
    """Places of pieces of equal length follow the rows' order in their files, whatever the ids."""
    from streamsel.llm import best_fit_packing
    from streamsel.llm.entry import tokenizer_path

    rows = [((i * 37) % 101, "one two three") for i in range(100)]  # ten full sequences
    spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/a")
    got = best_fit_packing.pack(spark.read.parquet(f"{tmp_path}/a"), tokenizer_path(), capacity=40, bucket_rows=7, in_order=True).collect()
    place = {r["doc_id"]: (r["offset"], r["sequence_id"]) for r in got}
    assert len(got) == 100 and [d for d, _ in rows] == sorted(place, key=place.get)
    # a table without files has no such order, and still packs every piece
    got = best_fit_packing.pack(spark.createDataFrame(rows, "doc_id long, text string").groupBy("doc_id").agg(F.max("text").alias("text")), tokenizer_path(), capacity=40, in_order=True)
    assert got.count() == 100
