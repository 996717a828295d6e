"""Cases in which a part of the job was once left out."""

import random

import pytest

pytest.importorskip("streamsel.llm")

from streamsel.llm import jaccard_join, line_dedup  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def sentence(rng, n):
    return " ".join(f"w{rng.randrange(10**6)}" for _ in range(n))


def frame(spark, texts, ids=None):
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in zip(ids, texts)], SCHEMA)


def test_clean_and_keep_one_tell_rows_apart(spark):
    rng = random.Random(11)
    a, b, c, d = (sentence(rng, 14) for _ in range(4))
    texts = [a, a, b, f"{a}\n{c}", d, None, "", d]
    ids = [1, 1, 2, 2, None, None, None, 3]
    out = [(r["doc_id"], r["text"], r["n_chars"]) for r in line_dedup.clean(frame(spark, texts, ids)).collect()]
    # the first of the repeated rows stays; the two texts of id 2 are cut apart; id 3 comes before no id
    want = [(1, a), (2, b), (2, c), (3, d), (None, None), (None, "")]
    assert sorted(map(str, out)) == sorted(str((i, t, len(t or ""))) for i, t in want)
    kept = [(r["doc_id"], r["text"]) for r in jaccard_join.keep_one(frame(spark, [a, a, b, c, d, None, ""], [1, 1, 2, 2, None, None, None]), 5, 80).collect()]
    assert sorted(map(str, kept)) == sorted(map(str, [(1, a), (2, b), (2, c), (None, d), (None, None), (None, "")]))


def test_a_block_of_many_documents_goes_beside_a_rarer_line(spark):
    rng = random.Random(12)
    block = [sentence(rng, 6) for _ in range(4)]
    rare = sentence(rng, 6)
    texts = [rare + "\n" + sentence(rng, 9)]
    texts += ["\n".join([sentence(rng, 9), *block]) for _ in range(80)]
    texts += ["\n".join([*block, sentence(rng, 9), rare])]
    got = {r["doc_id"]: r["n_removed"] for r in line_dedup.line_dedup(frame(spark, texts)).collect()}
    assert got == {0: 0, 1: 0} | dict.fromkeys(range(2, 82), 4)


def test_blocks_of_short_lines_and_of_lines_first_held_apart(spark):
    rng = random.Random(13)
    one, two = sentence(rng, 6), sentence(rng, 7)
    short = [sentence(rng, n) for n in (3, 2, 4, 1, 2)]
    own = lambda: sentence(rng, 9)
    texts = ["\n".join([own(), one]), "\n".join([two, own()])]
    texts += ["\n".join([own(), one, two, own()]) for _ in range(3)]
    texts += ["\n".join([own(), *short, own()]) for _ in range(3)]
    got = {r["doc_id"]: r["n_removed"] for r in line_dedup.line_dedup(frame(spark, texts)).collect()}
    assert got == {0: 0, 1: 0, 2: 0, 3: 2, 4: 2, 5: 0, 6: 5, 7: 5}


def test_every_line_of_a_block_is_in_an_anchor_inside_it():
    import numpy as np

    rng = np.random.default_rng(14)
    for _ in range(200):
        text = np.sort(rng.integers(0, 4, 30))
        words = rng.integers(0, 9, 30)
        spans = set(zip(*(x.tolist() for x in line_dedup.anchor_spans(text, words, 5, 10))))
        assert all(text[a] == text[b] and a <= b for a, b in spans)
        for i in range(30):
            for j in range(i, 30):
                if text[i] != text[j] or words[i : j + 1].sum() < 10:
                    continue
                inside = {x for a, b in spans if i <= a and b <= j and words[a : b + 1].sum() >= 10 for x in range(a, b + 1)}
                assert inside >= {x for x in range(i, j + 1) if words[x]}


def test_columns_with_clashing_names_survive_the_stages(spark):
    from streamsel.llm import pfair_mix

    rng = random.Random(20)
    a, b = sentence(rng, 14), sentence(rng, 30)
    names = ["emptied", "kept_text", "row_id", "_row", "_of", "_text", "_at", "_id", "_source", "_first", "slot", "class", "group", "n_removed", "a.b"]
    rows = [(i, t, "en", "s", len(t or ""), *[f"{n}{i}" for n in names]) for i, t in enumerate([a, f"{a}\n{b}", b, None])]
    docs = spark.createDataFrame(rows, SCHEMA + "".join(f", `{n}` string" for n in names))
    for stage in (line_dedup.clean, pfair_mix.mix, lambda d: jaccard_join.keep_one(d, 5, 80)):
        out = stage(docs)
        assert out.columns == docs.columns
        for r in out.collect():
            assert [r[n] for n in names] == [f"{n}{r['doc_id']}" for n in names]
    cleaned = {r["doc_id"]: r["text"] for r in line_dedup.clean(docs).collect()}
    assert cleaned == {0: a, 1: b, 3: None}  # the line of row 2 is first held by row 1
