"""Line dedup by pairwise alignment.

Documents that share line hashes are paired, each later one with the first document that
holds the line (so a line of a million documents makes a million pairs at most, never their
square), however many hold it. Runs of lines that together make a block of `block_words`
words, and whole texts that do, have hashes and first holders as lines have, so blocks of
short lines, or of lines first held in different documents, are met too. The two line
sequences are aligned with patience diff, and aligned common blocks of at least `block_words`
words go from the later document.

Single lines count as anchors from `anchor_words` words. Blank lines go only inside a common block.
Defined results: null text has no lines and stays null; repeated rows are documents of their
own, in row order; an empty table gives no rows; texts of any length are whole. A document
all of whose worded lines are deleted has no worded text left: `line_dedup` returns it with
what remains, `clean` drops it.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.llm.common import Roller, find_words, flatten, signed, slices, small_batches, stash
from streamsel.llm.rows import numbered, numbered_whole, unused


def anchor_spans(text: np.ndarray, words: np.ndarray, anchor_words: int, block_words: int) -> tuple[np.ndarray, np.ndarray]:
    """First and last line of each anchor: lines of enough words, and from each worded line, both
    ways, the shortest run of lines that makes a block; also each text that makes one, whole.
    Every line of a common block is then in a run that lies in the block."""
    n = len(text)
    line = np.arange(n)
    upto = np.concatenate([[0], np.cumsum(words)])
    first, last = np.searchsorted(text, text), np.searchsorted(text, text, side="right") - 1
    on = np.searchsorted(upto, upto[:-1] + block_words) - 1  # the first line up to which a block is reached
    back = np.searchsorted(upto, upto[1:] - block_words, side="right") - 1
    worded = words > 0
    ahead, behind, single = worded & (on <= last), worded & (upto[1:] >= block_words) & (back >= first), words >= anchor_words
    whole = (line == first) & (upto[last + 1] - upto[first] >= block_words)
    return np.concatenate([line[single], line[ahead], back[behind], line[whole]]), np.concatenate([line[single], on[ahead], line[behind], last[whole]])


def hash_lines(anchor_words: int, block_words: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """row_id, hashes and word counts of its lines, blank ones included, and hashes of its anchors."""
    for batch in batches:
        for part in slices(batch, "text"):
            data, off = flatten(part.column(1))
            n = part.num_rows
            breaks = np.flatnonzero(data == 10)
            owner = np.searchsorted(off[1:], breaks, side="right")
            starts = np.concatenate([off[:-1], breaks + 1])
            text = np.concatenate([np.arange(n), owner])
            order = np.lexsort((starts, text))
            starts, text = starts[order], text[order]
            last = np.ones(len(text), bool)
            last[:-1] = text[1:] != text[:-1]
            ends = np.empty_like(starts)
            ends[:-1] = starts[1:] - 1
            ends[last] = off[1:][text[last]]
            roller = Roller(data)
            hashes = roller.spans(starts, ends)
            begin, _, _ = find_words(data, off)
            words = np.searchsorted(begin, ends) - np.searchsorted(begin, starts)
            a, b = anchor_spans(text, words, anchor_words, block_words)
            # equal anchors of a text are kept once: sorted by text, then hash
            anchors, of = roller.spans(starts[a], ends[b]), text[a]
            order = np.lexsort((anchors, of))
            anchors, of = anchors[order], of[order]
            new = np.ones(len(of), bool)
            new[1:] = (of[1:] != of[:-1]) | (anchors[1:] != anchors[:-1])
            anchors, of = anchors[new], of[new]
            cut = lambda owners: pa.array(np.concatenate([[0], np.cumsum(np.bincount(owners, minlength=n))]), pa.int32())  # noqa: E731, B023
            lists = [pa.ListArray.from_arrays(cut(text), pa.array(signed(hashes))), pa.ListArray.from_arrays(cut(text), pa.array(words.astype(np.int32))), pa.ListArray.from_arrays(cut(of), pa.array(signed(anchors)))]
            yield pa.RecordBatch.from_arrays([part.column(0), *lists], ["row_id", "hashes", "words", "anchors"])


def patience(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Aligned places of two sequences: common ends, then the longest increasing run of
    elements that each side has once, and the same between them."""
    out: list[tuple[int, int]] = []
    work = [(0, len(a), 0, len(b))]
    while work:
        a0, a1, b0, b1 = work.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out.append((a1, b1))
        if a0 == a1 or b0 == b1:
            continue
        count_a, count_b = Counter(a[a0:a1]), Counter(b[b0:b1])
        place = {x: j for j, x in enumerate(b[b0:b1], b0) if count_b[x] == 1}
        pairs = [(i, place[x]) for i, x in enumerate(a[a0:a1], a0) if count_a[x] == 1 and x in place]
        if not pairs:
            continue
        tops: list[int] = []
        piles: list[int] = []
        back: list[int] = []
        for n, (_, j) in enumerate(pairs):
            at = bisect_left(tops, j)
            tops[at : at + 1] = [j]
            piles[at : at + 1] = [n]
            back.append(piles[at - 1] if at else -1)
        chain, n = [], piles[-1]
        while n >= 0:
            chain.append(pairs[n])
            n = back[n]
        chain.reverse()
        # each gap keeps the chain's element at its start, which the common-ends step then takes
        ends = [*chain[1:], (a1, b1)]
        work.append((a0, chain[0][0], b0, chain[0][1]))
        work += [(i, i2, j, j2) for (i, j), (i2, j2) in zip(chain, ends, strict=True)]
    return sorted(out)


def common_blocks(a: np.ndarray, b: np.ndarray, words: np.ndarray, block_words: int) -> np.ndarray:
    """Lines of `a` in aligned blocks of enough words."""
    # equal ends, the whole of most copies, are found without leaving arrays
    n = min(len(a), len(b))
    differ = np.flatnonzero(a[:n] != b[:n])
    head = int(differ[0]) if len(differ) else n
    rest = n - head
    differ = np.flatnonzero(a[len(a) - rest :][::-1] != b[len(b) - rest :][::-1])
    tail = int(differ[0]) if len(differ) else rest
    inner = patience(a[head : len(a) - tail].tolist(), b[head : len(b) - tail].tolist())
    i = np.concatenate([np.arange(head), np.array([x for x, _ in inner], np.int64) + head, np.arange(len(a) - tail, len(a))])
    j = np.concatenate([np.arange(head), np.array([y for _, y in inner], np.int64) + head, np.arange(len(b) - tail, len(b))])
    if not len(i):
        return i
    start = np.concatenate([[True], (i[1:] != i[:-1] + 1) | (j[1:] != j[:-1] + 1)])
    block = np.cumsum(start) - 1
    return i[np.bincount(block, weights=words[i])[block] >= block_words]


def align(block_words: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """row_id and lines to delete of each pair; lists are read from the batch as arrays, one pair at a time."""
    for batch in batches:
        rows, lines, sizes = batch.column(0).to_numpy(), [], []
        cells = [(x.offsets.to_numpy(), x.values.to_numpy()) for x in (batch.column(k) for k in (1, 2, 3))]
        hit = []
        for n in range(len(rows)):
            a, words, b = (values[off[n] : off[n + 1]] for off, values in cells)
            gone = common_blocks(a, b, words, block_words)
            if len(gone):
                hit.append(n)
                lines.append(gone)
                sizes.append(len(gone))
        if hit:
            offsets = pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(rows[hit], pa.int64()), pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(lines), pa.int32()))], ["row_id", "gone"])


def deletions(rows: DataFrame, anchor_words: int = 5, block_words: int = 10) -> DataFrame:
    """row_id, gone array<int>: line numbers (from 0) to delete from a document."""
    lines = stash(rows.select("row_id", "text").mapInArrow(lambda b: hash_lines(anchor_words, block_words, b), "row_id long, hashes array<long>, words array<int>, anchors array<long>"), "lines")
    each = lines.select("row_id", F.explode("anchors").alias("line"))
    shared = each.groupBy(F.col("line").alias("l")).agg(F.count(F.lit(1)).alias("df"), F.min("row_id").alias("first")).where("df > 1").drop("df")
    shared = stash(shared, "shared")
    met = each.join(shared, F.col("line") == F.col("l")).where(F.col("first") < F.col("row_id"))
    pairs = stash(met.select(F.col("row_id").alias("later"), F.col("first").alias("earlier")).distinct(), "pairs")
    ours = pairs.join(lines, F.col("later") == F.col("row_id")).select("later", "earlier", "hashes", "words")
    theirs = lines.select("row_id", F.col("hashes").alias("other"))
    both = ours.join(theirs, F.col("earlier") == F.col("row_id")).select("later", "hashes", "words", "other")
    gone = both.mapInArrow(lambda b: align(block_words, b), "row_id long, gone array<int>")
    return gone.groupBy("row_id").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("gone")))).alias("gone"))


def line_dedup(docs: DataFrame, **options) -> DataFrame:
    """row_id, doc_id, n_lines, n_removed, n_blocks, kept_text, emptied."""
    small_batches(docs.sparkSession)
    return dedup_rows(numbered(docs), **options)


def dedup_rows(rows: DataFrame, **options) -> DataFrame:
    """`line_dedup` of numbered rows."""
    gone = stash(deletions(rows, **options), "gone").select(F.col("row_id").alias("of"), "gone")
    # a merge join at every size: neither side is known to be small
    joined = rows.join(gone.hint("merge"), F.col("row_id") == F.col("of"), "left")
    lines = F.split(F.col("text"), "\n")
    # a map lookup for each line, so that long texts stay linear
    dead = F.map_from_arrays("gone", F.transform("gone", lambda x: F.lit(True)))
    kept = F.array_join(F.filter(lines, lambda x, i: F.element_at(F.col("dead"), i).isNull()), "\n")
    blocks = F.size(F.filter("gone", lambda x, i: F.coalesce(F.get("gone", i - 1), F.lit(-9)) != x - 1))
    out = joined.withColumn("dead", dead)
    out = out.select("row_id", "doc_id", F.coalesce(F.size(lines), F.lit(0)).alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).alias("n_removed"), F.when(F.col("gone").isNull(), 0).otherwise(blocks).alias("n_blocks"), F.when(F.col("gone").isNull(), F.col("text")).otherwise(kept).alias("kept_text"))
    return out.withColumn("n_lines", F.when(F.col("kept_text").isNull(), 0).otherwise(F.col("n_lines"))).withColumn("emptied", (F.col("n_removed") > 0) & ~F.coalesce(F.col("kept_text"), F.lit("")).rlike(r"[^\x20\x09-\x0D]"))


def clean(docs: DataFrame, **options) -> DataFrame:
    """`docs` with the lines deleted; rows of which nothing is left are dropped. Rows are told apart
    by number, so one that repeats an id, or has none, is changed or dropped alone."""
    small_batches(docs.sparkSession)
    columns = docs.columns
    row, of, text, emptied, chars = unused(columns, "_row", "_of", "_text", "_emptied", "_chars")
    whole = numbered_whole(docs, row)
    done = dedup_rows(whole.select(F.col(row).alias("row_id"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), **options)
    changed = done.where("n_removed > 0").select(F.col("row_id").alias(of), F.col("kept_text").alias(text), F.col("emptied").alias(emptied), F.char_length("kept_text").cast("long").alias(chars))
    changed = stash(changed, "changed")
    joined = whole.join(changed.hint("merge"), F.col(row) == F.col(of), "left").where(F.col(of).isNull() | ~F.col(emptied))
    new = {"text": F.when(F.col(of).isNull(), F.col("text")).otherwise(F.col(text))}
    if "n_chars" in columns:
        new["n_chars"] = F.when(F.col(of).isNull(), F.col("n_chars")).otherwise(F.col(chars))
    return joined.select(*[new[c].cast(docs.schema[c].dataType).alias(c) if c in new else F.col(f"`{c}`") for c in columns])
