"""Exact substring dedup: every byte under a `length`-byte string that also starts earlier
(smaller document, or same document and earlier start) is removed.

1. Anchors. Each window of `length` bytes picks the smallest of its `GRAM`-byte hashes, so
   equal windows pick equal anchors wherever they stand. Neighbouring windows with one anchor
   form a block. Blocks equal as a whole are settled by one hash; their first occurrence
   speaks for all, and later ones are removed. Each task settles its own repeats first, so a
   passage that every document has is sent once by a task.
2. Only first occurrences whose anchor also stands in a different block go on. Their bytes are
   grouped by anchor, and their suffixes are ordered by deep-shallow sorting: a multikey sort
   on eight-byte symbols down to a shallow depth, then blind tries for the groups that still
   share their prefix. Suffixes that agree on `length` bytes are repeats.
   An anchor with more than `HOT` different blocks (a passage in a great many contexts) is broken
   up first: its blocks are cut where the anchor's offset in the window passes a multiple of a
   width, and the bytes that all windows of such a stretch share become the new anchor. Equal
   windows have equal offsets, so they stay together. Step 1 settles the new blocks again, and
   widths shrink to one, where a stretch is one window; what is left at any width is sorted.
3. Spans are joined to their documents and merged.

Block equality in step 1 is by 128 bits of hash. Defined
results: null text is empty; repeated (doc_id, text) rows count as rows of their own, in
row order; an empty table gives no rows; texts of any length are whole.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.llm.common import MIX_B, Roller, flatten, mix, signed, slices, small_batches, stash, tasks_for
from streamsel.llm.rows import complete_groups, numbered

GRAM = 32
HOT = 256
SHALLOW = 24
FLUSH = 1_000_000
BLOCKS = "key long, block long, row_id long, start int, windows int, at int, settled boolean"
FOUND = "row_id long, start int, windows int, at int, key long, kind int"
STRINGS = "key long, row_id long, start int, windows int, bytes binary"
SPANS = "row_id long, low int, high int"


def leftmost_minima(values: np.ndarray, width: int) -> np.ndarray:
    """Place of the leftmost smallest value in each run of `width` values."""
    n = len(values)
    rows = -(-n // width)
    grid = np.full(rows * width, np.iinfo(np.uint64).max, np.uint64)
    grid[:n] = values
    grid = grid.reshape(rows, width)
    place = np.arange(rows * width).reshape(rows, width)
    low = np.minimum.accumulate(grid, 1)
    new = np.ones_like(grid, bool)
    new[:, 1:] = grid[:, 1:] < low[:, :-1]
    low_at = np.maximum.accumulate(np.where(new, place, 0), 1).ravel()
    back = np.minimum.accumulate(grid[:, ::-1], 1)[:, ::-1]
    new[:, -1] = True
    new[:, :-1] = grid[:, :-1] <= back[:, 1:]
    back_at = np.minimum.accumulate(np.where(new, place, rows * width)[:, ::-1], 1)[:, ::-1].ravel()
    left, right = np.arange(n - width + 1), np.arange(width - 1, n)
    return np.where(back.ravel()[left] <= low.ravel()[right], back_at[left], low_at[right])


def blocks_of(data: np.ndarray, off: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """text number, start in the text, windows, the anchor's place in the text, anchor hash and block hash of all blocks."""
    n = len(data)
    if n < length:
        return (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 2
    roll = Roller(data)
    grams = np.arange(n - GRAM + 1)
    hashes = roll.spans(grams, grams + GRAM)
    at = leftmost_minima(hashes, length - GRAM + 1)
    text = np.searchsorted(off[1:], np.arange(len(at)), side="right")
    whole = np.arange(len(at)) + length <= off[1:][text]
    first = whole.copy()
    first[1:] &= ~whole[:-1] | (at[1:] != at[:-1]) | (text[1:] != text[:-1])
    starts = np.flatnonzero(first)
    run = np.cumsum(first) - 1
    windows = np.bincount(run[whole], minlength=len(starts))
    block = roll.spans(starts, starts + windows + length - 1)
    base = off[text[starts]]
    return text[starts], starts - base, windows, at[starts] - base, hashes[at[starts]], block


def settled_here(found: Iterator[tuple[np.ndarray, ...]]) -> Iterator[pa.RecordBatch]:
    """Blocks (key, block, row, start, windows, at) of a task; those that repeat within FLUSH blocks are settled here."""
    held: list[tuple[np.ndarray, ...]] = []

    def flush() -> pa.RecordBatch:
        key, block, row, start, windows, at = (np.concatenate(x) for x in zip(*held, strict=True))
        held.clear()
        order = np.lexsort((start, row, block, key))
        key, block, row, start, windows, at = (x[order] for x in (key, block, row, start, windows, at))
        again = np.zeros(len(key), bool)
        again[1:] = (key[1:] == key[:-1]) & (block[1:] == block[:-1])
        # settled rows are sent by their place, so that a hot block's rows spread over tasks
        sent = np.where(again, mix(row.view(np.uint64) * np.uint64(MIX_B) + start.astype(np.uint64)), key)
        small = [pa.array(x.astype(np.int32)) for x in (start, windows, at)]
        return pa.RecordBatch.from_arrays([pa.array(signed(sent)), pa.array(signed(block)), pa.array(row), *small, pa.array(again)], ["key", "block", "row_id", "start", "windows", "at", "settled"])

    for blocks in found:
        held.append(blocks)
        if sum(len(x[0]) for x in held) >= FLUSH:
            yield flush()
    if held:
        yield flush()


def emit_blocks(length: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def found() -> Iterator[tuple[np.ndarray, ...]]:
        for batch in batches:
            for part in slices(batch, "text"):
                rows = part.column(0).to_numpy()
                text, start, windows, at, key, block = blocks_of(*flatten(part.column(1)), length)
                yield key, block, rows[text], start, windows, at

    return settled_here(found())


def widths(length: int) -> list[int]:
    """Widths of stretches of anchor offsets, ever finer, down to one."""
    out, width = [], length - GRAM + 1
    while width > 1:
        width = -(-width // 4)
        out.append(width)
    return out


def split_blocks(length: int, width: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The `wanted` blocks cut into stretches of `width` anchor offsets. The key is the bytes that
    every window of the stretch has in common, a block again all bytes of its windows."""

    def found() -> Iterator[tuple[np.ndarray, ...]]:
        for batch in batches:
            for part in slices(batch, "text"):
                data, off = flatten(part.column(1))
                wanted = part.column(2)
                owner = np.repeat(np.arange(part.num_rows), pc.list_value_length(wanted).to_numpy(zero_copy_only=False))
                start, windows, at = (x.to_numpy().astype(np.int64) for x in wanted.flatten().flatten())
                low, high = at - start - windows + 1, at - start  # offsets of the anchor in the block's windows
                first = low // width
                times = high // width - first + 1
                of = np.repeat(np.arange(len(owner)), times)
                cell = first[of] + np.arange(len(of)) - np.repeat(np.cumsum(times) - times, times)
                least, most = cell * width, np.minimum(cell * width + width, length - GRAM + 1) - 1
                a, b = np.maximum(low[of], least), np.minimum(high[of], most)
                base, at = off[owner[of]], at[of]
                roll = Roller(data)
                key = mix(roll.spans(base + at - least, base + at + length - most) ^ mix(cell.astype(np.uint64) + np.uint64(width << 32)))
                block = roll.spans(base + at - b, base + at - a + length)
                yield key, block, part.column(0).to_numpy()[owner[of]], at - b, b - a + 1, at

    return settled_here(found())


def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """kind 0: a block to remove; 1: a first occurrence to compare; 2: the same, under a hot anchor."""
    for group in complete_groups(batches):
        key, block, row, start, windows, at, settled = (group.column(i).to_numpy() for i in range(7))
        own = ~settled
        head = np.ones(len(key), bool)
        head[1:] = (key[1:] != key[:-1]) | (block[1:] != block[:-1]) | settled[:-1]
        head &= own
        number = np.cumsum(np.concatenate([[True], key[1:] != key[:-1]])) - 1
        kinds = np.bincount(number, weights=head)[number]
        kind = np.where(~head, 0, np.where(kinds > HOT, 2, 1))
        keep = ~head | (kinds > 1)
        yield pa.RecordBatch.from_arrays([pa.array(x[keep]) for x in (row, start, windows, at, key, kind.astype(np.int32))], ["row_id", "start", "windows", "at", "key", "kind"])


def cut_strings(length: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The bytes of blocks to compare."""
    for batch in batches:
        for part in slices(batch, "text"):
            data, off = flatten(part.column(1))
            wanted = part.column(2)
            owner = np.repeat(np.arange(part.num_rows), pc.list_value_length(wanted).to_numpy(zero_copy_only=False))
            start, windows, key = wanted.flatten().flatten()
            low = off[owner] + start.to_numpy()
            cut = [data[a:b].tobytes() for a, b in zip(low.tolist(), (low + windows.to_numpy() + (length - 1)).tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([key, pa.array(part.column(0).to_numpy()[owner]), start, windows, pa.array(cut, pa.binary())], ["key", "row_id", "start", "windows", "bytes"])


class BlindTrie:
    """A compacted trie over strings of one length that stores branch depths and one character
    per edge; inserting finds a leaf blindly, then the true depth from one comparison."""

    __slots__ = ("root",)

    def __init__(self):
        self.root = None  # [depth, {byte: child}] or a leaf: [string, members]

    def insert(self, string: bytes, member) -> None:
        if self.root is None:
            self.root = [string, [member]]
            return
        path, node = [], self.root
        while isinstance(node[0], int):
            path.append(node)
            depth, edges = node
            node = edges.get(string[depth]) or next(iter(edges.values()))
        other = node[0]
        if other == string:
            node[1].append(member)
            return
        lcp = next(i for i, (x, y) in enumerate(zip(string, other)) if x != y)  # noqa: B905
        above, below = None, self.root
        for at in path:
            if at[0] >= lcp:
                break
            above, below = at, at[1].get(string[at[0]])
            if below is None:
                break
        leaf = [string, [member]]
        if below is None:
            above[1][string[above[0]]] = leaf
        elif isinstance(below[0], int) and below[0] == lcp:
            below[1][string[lcp]] = leaf
        else:
            fork = [lcp, {other[lcp]: below, string[lcp]: leaf}]
            if above is None:
                self.root = fork
            else:
                above[1][string[above[0]]] = fork

    def groups(self):
        """Members of each string, in the strings' order."""
        stack = [self.root] if self.root else []
        while stack:
            node = stack.pop()
            if isinstance(node[0], int):
                stack += [node[1][c] for c in sorted(node[1], reverse=True)]
            else:
                yield node[1]


def deep_shallow(strings: list[bytes], starts: np.ndarray, owner: np.ndarray, length: int) -> Iterator[np.ndarray]:
    """Order the suffixes strings[owner][starts : starts + length] and yield, in order, the
    groups (arrays of suffix numbers) that agree on all `length` bytes; single ones are left out."""
    joined = b"".join(strings)
    base = np.concatenate([[0], np.cumsum([len(s) for s in strings])])[owner] + starts
    data = np.frombuffer(joined, np.uint8)
    order, group = np.arange(len(base)), np.zeros(len(base), np.int64)
    weights = np.uint64(256) ** np.arange(7, -1, -1, dtype=np.uint64)
    for depth in range(0, min(SHALLOW, length - 7), 8):  # multikey steps on symbols of eight bytes
        symbol = (data[base[order][:, None] + depth + np.arange(8)].astype(np.uint64) * weights).sum(1, dtype=np.uint64)
        rank = np.lexsort((symbol, group))
        order, group, symbol = order[rank], group[rank], symbol[rank]
        new = np.ones(len(order), bool)
        new[1:] = (group[1:] != group[:-1]) | (symbol[1:] != symbol[:-1])
        group = np.cumsum(new) - 1
        several = np.bincount(group)[group] > 1
        order, group = order[several], group[several]
        if not len(order):
            return
    bounds = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1], [True]]))
    for lo, hi in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        trie = BlindTrie()
        for i in order[lo:hi].tolist():
            at = int(base[i])
            trie.insert(joined[at : at + length], i)
        for members in trie.groups():
            if len(members) > 1:
                yield np.array(members)


def compare_strings(length: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for group in complete_groups(batches):
        key, row, start, windows = (group.column(i).to_numpy() for i in range(4))
        strings = group.column(4).to_pylist()
        bounds = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]]))
        lo = 0
        while lo < len(bounds) - 1:  # some anchors at a time
            hi = min(len(bounds) - 1, lo + 256)
            a, b = bounds[lo], bounds[hi]
            owner = np.repeat(np.arange(a, b), windows[a:b])
            local = np.arange(len(owner)) - np.repeat(np.cumsum(windows[a:b]) - windows[a:b], windows[a:b])
            rows, places = row[owner], start[owner] + local
            later: list[np.ndarray] = []
            for members in deep_shallow(strings[a:b], local, owner - a, length):
                first = members[np.lexsort((places[members], rows[members]))]
                later.append(first[1:])
            if later:
                hit = np.concatenate(later)
                low = places[hit].astype(np.int32)
                order = np.lexsort((low, rows[hit]))
                r, low = rows[hit][order], low[order]
                new = np.ones(len(r), bool)  # runs of neighbouring windows become one span
                new[1:] = (r[1:] != r[:-1]) | (low[1:] > low[:-1] + 1)
                ends = np.concatenate([np.flatnonzero(new)[1:] - 1, [len(r) - 1]])
                yield pa.RecordBatch.from_arrays([pa.array(r[new]), pa.array(low[new]), pa.array(low[ends] + np.int32(length))], ["row_id", "low", "high"])
            lo = hi


def repeated_spans(rows: DataFrame, length: int = 100) -> DataFrame:
    """row_id, spans: byte spans (low, high) of `rows` (row_id, text) to remove; they may overlap."""
    n = tasks_for(rows.sparkSession)
    texts = rows.select("row_id", "text")

    def looked_up(found: DataFrame, *columns: str) -> DataFrame:
        """The texts of the documents that `found` names, each with its blocks."""
        wanted = found.groupBy("row_id").agg(F.collect_list(F.struct(*columns)).alias("wanted"))
        return texts.join(wanted.hint("merge"), "row_id").select("row_id", "text", "wanted")

    def settled(blocks: DataFrame) -> DataFrame:
        return stash(blocks.repartition(n, "key").sortWithinPartitions("key", "block", "settled", "row_id", "start").mapInArrow(settle, FOUND), "blocks")

    found = settled(texts.mapInArrow(lambda b: emit_blocks(length, b), BLOCKS))
    closed, compared = found.where("kind = 0"), found.where("kind = 1")
    for width in widths(length):  # four widths at most for 100 bytes; cold tables need none
        hot = found.where("kind = 2")
        if hot.isEmpty():
            break
        asked = looked_up(hot, "start", "windows", "at")
        found = settled(asked.mapInArrow(lambda b, width=width: split_blocks(length, width, b), BLOCKS))
        closed, compared = closed.unionByName(found.where("kind = 0")), compared.unionByName(found.where("kind = 1"))
    strings = looked_up(compared, "start", "windows", "key").mapInArrow(lambda b: cut_strings(length, b), STRINGS)
    plain = strings.repartition(n, "key").sortWithinPartitions("key").mapInArrow(lambda b: compare_strings(length, b), SPANS)
    whole = closed.select("row_id", F.col("start").alias("low"), (F.col("start") + F.col("windows") + (length - 1)).alias("high"))
    return whole.unionByName(plain).groupBy("row_id").agg(F.collect_list(F.struct("low", "high")).alias("spans"))


CLEANED = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept_text string"


def remove_spans(with_text: bool, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows: list[tuple] = []
        for doc, text, spans in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2).to_pylist(), strict=True):
            data = (text.as_py() or "").encode() if text.is_valid else b""
            kept, at, removed, n = [], 0, 0, 0
            low, high = -1, -1
            for s in [*sorted((s["low"], s["high"]) for s in spans or ()), (len(data) + 1, len(data) + 1)]:
                if s[0] <= high:
                    high = max(high, s[1])
                    continue
                if low >= 0:
                    kept.append(data[at:low])
                    at, removed, n = high, removed + high - low, n + 1
                low, high = s
            left = b"".join([*kept, data[at:]])
            rows.append((doc, len(data), removed, n, hashlib.sha256(left).hexdigest(), left.decode("utf-8", "replace") if with_text else None))
        if rows:
            types_ = [pa.int64()] * 4 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types_, strict=True)], CLEANED.replace(" long", "").replace(" string", "").split(", "))


def dedup(docs: DataFrame, length: int = 100, with_text: bool = False) -> DataFrame:
    """One row a document: doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, if asked for, kept_text."""
    small_batches(docs.sparkSession)
    rows = numbered(docs)
    spans = stash(repeated_spans(rows, length), "spans")
    by_row = spans.select(F.col("row_id").alias("of"), "spans")
    joined = rows.join(by_row.hint("merge"), F.col("row_id") == F.col("of"), "left").select("doc_id", "text", "spans")
    out = joined.mapInArrow(lambda b: remove_spans(with_text, b), CLEANED)
    return out if with_text else out.drop("kept_text")
