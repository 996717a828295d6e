"""Corpus operators against brute force on small fixtures, with edge rows."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import pytest

pytest.importorskip("streamsel.llm")

from streamsel.llm import compact_windows, jaccard_join, line_dedup, robust_outliers, suffix_dedup  # noqa: E402

WORD = re.compile(r"[^\x20\x09-\x0D]+")
EDGES = [None, "", " \n\t ", "one", "a b c d", "a b c d", "x " * 30, "é" * 150, "é" * 150, "ab" * 300]


def words(rng, n, vocabulary=5000):
    return [f"w{rng.randrange(vocabulary)}" for _ in range(n)]


def fixture_texts(seed=1, n=60):
    rng = random.Random(seed)
    texts = list(EDGES)
    bases = [words(rng, rng.choice([20, 60, 150, 400])) for _ in range(12)]
    passage = " ".join(words(rng, 70))
    for i in range(n):
        base = list(rng.choice(bases))
        for _ in range(rng.choice([0, 0, 1, 2, 6, 20])):
            base[rng.randrange(len(base))] = f"new{rng.randrange(10**6)}"
        text = " ".join(base)
        if i % 7 == 0:
            at = rng.randrange(len(text))
            text = text[:at] + " " + passage + " " + text[at:]
        texts.append(re.sub(r"(w\d*7) ", "\\1\n", text))
    return texts


def frame(spark, texts, ids=None):
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", "s", 5, "clash") for i, t in zip(ids, texts)], "doc_id long, text string, lang string, source string, n_chars long, row_id string")


def removed_bytes(docs, length):
    """(doc order) the flags of bytes to remove, by the plain definition."""
    seen, out = set(), []
    for data in docs:
        flags = bytearray(len(data))
        for i in range(len(data) - length + 1):
            s = data[i : i + length]
            if s in seen:
                flags[i : i + length] = b"\x01" * length
            seen.add(s)
        out.append(flags)
    return out


@pytest.mark.parametrize("hot", [256, 1])
def test_suffix_dedup(spark, monkeypatch, hot):
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    texts = fixture_texts()
    got = {r["doc_id"]: r for r in suffix_dedup.dedup(frame(spark, texts)).collect()}
    data = [(t or "").encode() for t in texts]
    for i, flags in enumerate(removed_bytes(data, 100)):
        kept = bytes(b for b, f in zip(data[i], flags) if not f)
        spans = len(re.findall(b"\x01+", bytes(flags)))
        r = got[i]
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) == (len(data[i]), sum(flags), spans, hashlib.sha256(kept).hexdigest()), i


def test_suffix_dedup_repeated_and_null_ids(spark):
    texts = ["z" * 250, "q" + "z" * 250, "short", "z" * 250]
    got = suffix_dedup.dedup(frame(spark, texts, [1, 1, None, 2])).collect()
    assert len(got) == 4 and sorted(r["n_removed"] for r in got if r["doc_id"] == 2) == [250]


def test_deep_shallow_groups():
    import numpy as np

    rng = random.Random(5)
    text = bytes(rng.choice(b"ab") for _ in range(400)) + b"abcabc" * 40 + bytes(rng.choice(b"ab") for _ in range(100))
    strings = [text, text[100:300] + text[50:250]]
    length = 40
    owner = np.concatenate([np.full(len(s) - length + 1, i) for i, s in enumerate(strings)])
    starts = np.concatenate([np.arange(len(s) - length + 1) for s in strings])
    want = defaultdict(list)
    for n, (o, a) in enumerate(zip(owner.tolist(), starts.tolist())):
        want[strings[o][a : a + length]].append(n)
    got = [sorted(g.tolist()) for g in suffix_dedup.deep_shallow(strings, starts, owner, length)]
    assert got == [sorted(want[k]) for k in sorted(want) if len(want[k]) > 1]


def shingle_set(text, size):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else {tuple(w)} if w else set()


def components(sets, per_cent):
    root = list(range(len(sets)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= per_cent * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return [find(i) for i in range(len(sets))]


@pytest.mark.parametrize(("size", "per_cent", "block"), [(4, 85, 512), (5, 80, 6)])
def test_jaccard_join(spark, monkeypatch, size, per_cent, block):
    monkeypatch.setattr(jaccard_join, "BLOCK", block)
    texts = fixture_texts(2, 90)
    got = {r["doc_id"]: r for r in jaccard_join.join_documents(frame(spark, texts), size, per_cent).collect()}
    sets = [shingle_set(t, size) for t in texts]
    want = components(sets, per_cent)
    assert [got[i]["n_shingles"] for i in range(len(texts))] == [len(s) for s in sets]
    assert [got[i]["component_id"] for i in range(len(texts))] == want
    nulls = jaccard_join.join_documents(frame(spark, [texts[20], texts[20], texts[20], None], [None, 7, None, None]), size, per_cent).collect()
    assert [r["component_id"] for r in nulls if r["n_shingles"]] == [7, 7, 7]
    kept = {r["doc_id"] for r in jaccard_join.keep_one(frame(spark, texts), size, per_cent).collect()}
    assert kept == {i for i, c in enumerate(want) if i == c}


def test_keys_of_several_classes_span_batches():
    import numpy as np
    import pyarrow as pa

    rng = np.random.default_rng(19)
    for _ in range(200):
        rows = sorted(zip(rng.integers(0, 6, 14).tolist(), rng.integers(0, 4, 14).tolist()))
        cuts = sorted(rng.integers(0, 15, 4).tolist())
        parts = [rows[a:b] for a, b in zip([0, *cuts], [*cuts, 14])]
        batches = [pa.RecordBatch.from_arrays([pa.array([k for k, _ in p], pa.int64()), pa.array([c for _, c in p], pa.int64())], ["key", "class"]) for p in parts]
        got = [(k, c) for b in jaccard_join.meet(iter(batches)) for k, c in zip(*(x.to_pylist() for x in b.columns))]
        by = defaultdict(set)
        for k, c in rows:
            by[k].add(c)
        assert got == sorted((k, c) for k, cs in by.items() if len(cs) > 1 for c in cs)


def test_parts_filter_is_complete():
    import numpy as np

    rng = random.Random(3)
    for per_cent in (80, 85):
        ladder = jaccard_join.Ladder(per_cent)
        for _ in range(300):
            n = rng.choice([1, 2, 3, 5, 8, 13, 30, 90, 300])
            a = {rng.getrandbits(64) for _ in range(n)}
            b = set(a)
            while True:
                c = set(b)
                c.discard(rng.choice(sorted(c))) if rng.random() < 0.5 and len(c) > 1 else c.add(rng.getrandbits(64))
                if 100 * len(a & c) < per_cent * len(a | c):
                    break
                b = c
                if rng.random() < 0.02:
                    break
            keys = [set(jaccard_join.part_keys(ladder, np.array(sorted(s), np.uint64), None).tolist()) for s in (a, b)]
            assert keys[0] & keys[1]


def base_counts(text):
    t = text or ""
    w = WORD.findall(t)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    grams = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    twice = Counter(grams)
    covered = {i + k for i, g in enumerate(grams) if twice[g] > 1 for k in range(3)}
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered)


def test_robust_outliers(spark):
    rng = random.Random(4)
    texts = fixture_texts(4, 150) + ["### $$$ %%% && " * 60, " ".join(words(rng, 200)) + "\n" + "same line here now\n" * 30, "a\x0bb  c\td e \r\n" * 3]
    got = {r["doc_id"]: r for r in robust_outliers.judge(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        want = base_counts(t)
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want, (i, t)
        assert r["base_failed"] == (want[0] < 50 or 100 * want[4] > 50 * want[0])
        assert not (r["base_failed"] and r["kept"])
    plain = [i for i, t in enumerate(texts) if t and not got[i]["base_failed"] and i < len(texts) - 3]
    assert sum(got[i]["kept"] for i in plain) >= 0.95 * len(plain)
    assert not got[len(texts) - 3]["kept"]
    assert robust_outliers.judge(frame(spark, [])).count() == 0


def brute_mcd(x, share, starts=60, seed=0):
    """Least log determinant (with floors) over many random starts, and its location and scatter."""
    import numpy as np

    rng, floor = np.random.default_rng(seed), np.diag(np.square(robust_outliers.FLOOR_SD))
    h, best = round(share * len(x)), None
    for _ in range(starts):
        own = rng.choice(len(x), 6, replace=False)
        for _ in range(30):
            m, c = x[own].mean(0), np.cov(x[own].T, bias=True) + floor
            new = np.argsort(np.einsum("ij,jk,ik->i", x - m, np.linalg.inv(c), x - m), kind="stable")[:h]
            if len(own) == h and set(new) == set(own):
                break
            own = new
        m, c = x[own].mean(0), np.cov(x[own].T, bias=True) + floor
        if best is None or np.linalg.slogdet(c)[1] < best[0]:
            best = (np.linalg.slogdet(c)[1], m, c)
    return best


def test_least_determinant_against_many_random_starts(spark):
    """A fifth of a group is a tight cluster of junk, which pulls the plain mean and covariance to it."""
    import numpy as np

    rng, rows, data = np.random.default_rng(17), [], {}
    for g, junk in (("clean", 0), ("masked", 60), ("small", 4)):
        n = 30 if g == "small" else 300
        mix_in = rng.standard_normal((5, 5)) * 0.5 + np.eye(5)
        x = rng.standard_normal((n, 5)) @ mix_in
        x[:junk] = 12 + 0.1 * rng.standard_normal((junk, 5))
        data[g] = x
        rows += [(g, *r) for r in x.tolist()]
    fit = spark.createDataFrame(rows, "group string, " + ", ".join(f"{c} double" for c in robust_outliers.STATS))
    got = {r["group"]: r for r in robust_outliers.estimates(fit, 0.75).collect()}
    for g, x in data.items():
        logdet, m, c = brute_mcd(x, 0.75)
        r = got[g]
        assert abs(r["n"] - 0.75 * len(x)) < 1e-6
        assert r["logdet"] <= logdet + (0.6 if g == "small" else 0.15), g
        if g == "masked":
            mean = np.array([r[f"a{i}"] for i in range(5)])
            assert np.abs(mean - m).max() < 0.3 and np.abs(mean).max() < 2


def test_masked_junk_is_rejected_and_clean_rows_stay(spark):
    rng = random.Random(18)
    texts, lang, source = [], [], []
    for i in range(400):
        n = rng.randrange(60, 300)
        junk = i % 5 == 0 and i < 300
        texts.append("\n".join(" ".join(("### $$$" if junk and rng.random() < 0.5 else f"word{rng.randrange(10**6)}") for _ in range(10)) for _ in range(n // 10)))
        lang.append("en" if i < 300 else [None, "de"][i % 2])
        source.append(["a", None, "c" * (i % 7)][i % 3])
    docs = spark.createDataFrame([(i, t, a, b, "x", 1.0) for i, (t, a, b) in enumerate(zip(texts, lang, source))], "doc_id long, text string, lang string, source string, s_words string, group double")
    got = {r["doc_id"]: r for r in robust_outliers.judge(docs).collect()}
    assert len(got) == 400
    junk = [i for i in range(300) if i % 5 == 0 and not got[i]["base_failed"]]
    clean = [i for i in range(400) if i >= 300 or i % 5]
    assert sum(not got[i]["kept"] for i in junk) >= 0.95 * len(junk)
    assert sum(got[i]["kept"] for i in clean) >= 0.98 * len(clean)


def test_line_dedup(spark):
    rng = random.Random(6)
    line = lambda: " ".join(words(rng, 12))
    a = [line() for _ in range(8)]
    b = [line() for _ in range(3)] + a[2:5] + [line() for _ in range(3)]
    c = [a[5], line(), a[1]]  # common lines out of order: one of them is aligned
    texts = ["\n".join(a), "\n".join(b), "\n".join(c), "\n".join(a), "tiny line", "tiny line", None, ""]
    got = {r["doc_id"]: r for r in line_dedup.line_dedup(frame(spark, texts)).collect()}
    assert got[0]["n_removed"] == 0 and got[1]["kept_text"] == "\n".join(b[:3] + b[6:]) and got[1]["n_blocks"] == 1
    assert got[2]["n_removed"] == 1 and got[3]["emptied"] and got[3]["n_removed"] == 8
    assert got[5]["kept_text"] == "tiny line" and got[6]["kept_text"] is None and got[6]["n_lines"] == 0
    out = line_dedup.clean(frame(spark, texts))
    assert out.columns == ["doc_id", "text", "lang", "source", "n_chars", "row_id"]
    assert sorted(r["doc_id"] for r in out.collect()) == [0, 1, 2, 4, 5, 6, 7]


def test_patience_is_a_common_subsequence():
    rng = random.Random(7)
    for _ in range(200):
        a = [rng.randrange(12) for _ in range(rng.randrange(15))]
        b = [rng.randrange(12) for _ in range(rng.randrange(15))]
        pairs = line_dedup.patience(a, b)
        assert all(a[i] == b[j] for i, j in pairs)
        assert all(x[0] < y[0] and x[1] < y[1] for x, y in zip(pairs, pairs[1:]))
    assert line_dedup.patience([1, 2, 3], [1, 2, 3]) == [(0, 0), (1, 1), (2, 2)]


def test_compact_windows_cover_every_stretch():
    import numpy as np

    rng = np.random.default_rng(8)
    text = np.sort(rng.integers(0, 4, 120))
    tokens = rng.integers(0, 60, 120).astype(np.uint64)
    c, left, right, value = compact_windows.compact_windows(tokens, text, 2, 7)
    hashed = {int(t): v for t, v in zip(tokens[c], value)}
    got = {(int(a), int(l), int(r)) for a, l, r in zip(c, left, right)}
    full = np.maximum(compact_windows.mix(tokens ^ compact_windows.mix(np.array([3], np.uint64) * np.uint64(compact_windows.MIX_A))), np.uint64(1))
    for i in range(120):
        for j in range(i + 6, 120):
            if text[i] != text[j]:
                break
            at = i + int(np.argmin(full[i : j + 1]))
            assert sum(l <= i <= a <= j <= r for a, l, r in got) == 1 and hashed[int(tokens[at])] == full[at]
    assert all(r - l + 1 >= 7 and text[l] == text[r] for _, l, r in got)


def test_passages(spark):
    rng = random.Random(9)
    passage = words(rng, 80, 10**6)
    near = [w if i % 40 else "changed" for i, w in enumerate(passage)]
    texts = [" ".join(words(rng, 150, 10**6)) for _ in range(6)]
    texts += [" ".join(words(rng, 60, 10**6) + p + words(rng, 90, 10**6)) for p in (passage, passage, near)]
    texts += [texts[0], None, "", "few words"]
    got = compact_windows.passages(frame(spark, texts)).collect()
    pairs = {(r["doc_id"], r["other_doc_id"]): r for r in got}
    assert (9, 0) in pairs and pairs[9, 0]["kind"] == "copy"
    assert (7, 6) in pairs and pairs[7, 6]["end_word"] - pairs[7, 6]["start_word"] >= 70
    assert (8, 6) in pairs or (8, 7) in pairs
    assert {k for k in pairs} <= {(9, 0), (7, 6), (8, 6), (8, 7)}
    assert compact_windows.passages(frame(spark, [])).count() == 0


@pytest.mark.parametrize("flush", [compact_windows.FLUSH, 200])
def test_passages_of_interleaved_variants_against_all_pairs(spark, monkeypatch, flush):
    import numpy as np
    import pyarrow as pa

    monkeypatch.setattr(compact_windows, "FLUSH", flush)
    rng = random.Random(31)
    passage = words(rng, 120, 10**6)
    # three variants, of which two share half of the passage, one holder after the other
    kinds = [passage, passage[:60] + words(rng, 60, 10**6), words(rng, 60, 10**6) + passage[60:]]
    texts = [" ".join(words(rng, 20 + i, 10**6) + kinds[i % 3] + words(rng, 30, 10**6)) for i in range(45)]
    texts += [" ".join(words(rng, 200, 10**6)) for _ in range(5)]
    got = compact_windows.passages(frame(spark, texts).repartition(4)).collect()
    hashes, owner = compact_windows.word_hashes(*compact_windows.flatten(pa.array(texts)))
    tokens, text, _ = compact_windows.shingles(hashes, owner, 5)
    each = np.split(tokens, np.searchsorted(text, np.arange(1, len(texts))))
    want = {(a, b) for a in range(len(texts)) for b in range(a) if next(compact_windows.best_stretches(each[a], each[b], 46, 0.8), None)}
    root = list(range(len(texts)))
    for r in got:
        a, b = root[r["doc_id"]], root[r["other_doc_id"]]
        assert tuple(sorted((r["doc_id"], r["other_doc_id"]), reverse=True)) in want
        root = [b if x == a else x for x in root]
    assert {x for p in want for x in p} == set(range(45)) == {x for r in got for x in (r["doc_id"], r["other_doc_id"])}
    assert all(root[a] == root[b] for a, b in want)


@pytest.mark.parametrize("few", [16, 2])
def test_passages_that_match_each_other_but_not_the_first_of_their_hash(spark, monkeypatch, few):
    import itertools

    import numpy as np
    import pyarrow as pa

    monkeypatch.setattr(compact_windows, "SMALL", few)
    rng = random.Random(5)
    passage = words(rng, 60, 10**6)
    texts = []
    for n in range(24):
        # versions of one passage, each with a twin; versions differ too much to match, but share smallest hashes
        version = [w if rng.random() > 0.04 else f"v{n}" for w in passage]
        for _ in range(2):
            at = rng.randrange(60)
            twin = version[:at] + words(rng, 1, 10**6) + version[at + 1 :]
            texts.append(" ".join(words(rng, 30, 10**6) + twin + words(rng, 30, 10**6)))
    rng.shuffle(texts)
    got = {(r["doc_id"], r["other_doc_id"]) for r in compact_windows.passages(frame(spark, texts).repartition(3)).collect()}
    hashes, owner = compact_windows.word_hashes(*compact_windows.flatten(pa.array(texts)))
    tokens, text, _ = compact_windows.shingles(hashes, owner, 5)
    each = np.split(tokens, np.searchsorted(text, np.arange(1, len(texts))))

    def keys(t):
        least = [[(f, h[i : i + 46].min()) for i in range(len(t) - 45)] for f in range(4) for h in [compact_windows.min_hashes(t, f)]]
        return {two for at in zip(*least) for two in itertools.combinations(at, 2)}

    held = [keys(t) for t in each]
    every = {(a, b) for a in range(len(texts)) for b in range(a) if next(compact_windows.best_stretches(each[a], each[b], 46, 0.8), None)}
    want = {(a, b) for a, b in every if held[a] & held[b]}
    assert len(want) > 20 and got <= every
    root = list(range(len(texts)))
    for a, b in got:
        root = [root[b] if x == root[a] else x for x in root]
    assert all(root[a] == root[b] for a, b in want)
    assert few == 2 or want <= got or max(sum(k in h for h in held) for k in set().union(*held)) > few


def linked_places(*windows):
    """Links ((row, place), (row, place)) of windows (whole, row, place) of one key."""
    import numpy as np

    whole, row, place = (np.array(x) for x in zip(*windows))
    cols = [np.zeros(len(row), np.uint32), whole.astype(np.uint64), row, place, np.full(len(row), 46)]
    out = set()
    for batch in compact_windows.link_bucket(0, cols):
        for r, o, a, oa in zip(*(batch.column(i).to_pylist() for i in (0, 1, 2, 4)), strict=True):
            out |= {((r, a), None)} if o is None else {frozenset([(r, a), (o, oa)])}
    return out


def test_links_of_texts_that_hold_a_class_twice_or_two_classes_of_a_key(monkeypatch):
    pair = lambda *x: frozenset(x)
    # a text is the first of its class at two places
    assert linked_places((1, 0, 10), (1, 0, 90), (1, 5, 3)) == {pair((5, 3), (0, 10)), pair((0, 90), (5, 3))}
    # a text is the first of two classes, and alone in one
    assert pair((0, 10), (5, 3)) in linked_places((1, 0, 10), (2, 0, 90), (2, 5, 3))
    # a text is alone in its class, at two places
    assert linked_places((1, 0, 10), (1, 0, 90), (2, 5, 3)) == {pair((0, 10), (5, 3)), pair((0, 90), (5, 3))}
    monkeypatch.setattr(compact_windows, "SMALL", 1)  # all of these go on to be compared
    crowd = linked_places((1, 0, 10), (1, 0, 60), (2, 0, 90), (2, 5, 3))
    assert {x for x in crowd if isinstance(x, tuple)} == {((r, a), None) for r, a in ((0, 10), (0, 60), (0, 90), (5, 3))}


def test_a_passage_is_found_at_every_place_of_a_text(spark):
    rng = random.Random(41)
    passage = words(rng, 400, 10**6)
    first = words(rng, 30, 10**6) + passage + words(rng, 80, 10**6) + passage + words(rng, 30, 10**6)
    texts = [" ".join(first), " ".join(words(rng, 40, 10**6) + passage + words(rng, 40, 10**6))]
    got = compact_windows.passages(frame(spark, texts)).where("kind = 'passage'").collect()
    held = {w for r in got for lo, hi in [(r["other_start"], r["other_end"]) if r["other_doc_id"] == 0 else (r["start_word"], r["end_word"])] for w in range(lo, hi)}
    assert held >= set(range(30, 430)) | set(range(510, 910))
