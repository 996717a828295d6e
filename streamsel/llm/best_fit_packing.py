"""Packing documents into sequences of fixed length: bulk-synchronous best fit.

Documents are tokenised and cut into pieces of at most `capacity` tokens. Then, round by
round from the longest pieces down, all pieces of one length look for the tightest open
gap that holds them (their successor in the sorted gaps); ranks decide which piece gets
which gap, gaps shrink, and what found none opens new sequences.

Lengths and gaps are whole numbers up to `capacity`, so the two sorted lists are kept as
runs (length, count): a sweep is then a merge of at most `capacity` runs, whatever the
corpus holds, and one round places all pieces of a length at once. The driver holds these
runs only. Pieces get their ranks in parallel (counts of (bucket, length), then offsets)
and their places by an equi-join on length with a table of rank ranges.

Defined results: a null text is an empty one and gives the single end token; repeated rows
are packed each; an empty table gives no rows. Texts of any length are whole. Pieces of equal
length take their places by hash and doc_id or, with `in_order`, in the order that the rows of
`docs` have in their files, so a schedule that an earlier stage has written carries over to the
sequences (a table that is not read from files has no such order and goes by hash).
"""

from __future__ import annotations

import re
import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from streamsel.llm.common import small_batches, stash, worker_cache

PIECES = "doc_id long, piece int, start long, length int, ids_crc32 long"
CACHE_WORDS = 400_000


#: What the tokenizer's own splitting makes of lower-cased Latin text; texts with anything else
#: (see ODD) go to the tokenizer as they are.
LETTERS = "a-z\xaa\xb5\xba\xdf-\xf6\xf8-\u024f"
PARTS = re.compile(rf"[{LETTERS}]+|'s|'t|'re|'ve|'m|'ll|'d|\d|[^\s\d{LETTERS}]+")
ODD = re.compile("[^\x00-\u024f]|[\x1c-\x1f\xb2\xb3\xb9\xbc-\xbe\u0130]|<\\|")
ODD_ASCII = ("<|", "\x1c", "\x1d", "\x1e", "\x1f")


def encoder(path: str):
    """The tokenizer and ids of known parts (little-endian bytes), kept by the worker."""
    kept = worker_cache("tokens")
    if getattr(kept, "path", None) != path:
        from tokenizers import Tokenizer

        kept.path, kept.tokenizer, kept.known = path, Tokenizer.from_file(path), {}
        vocab = kept.tokenizer.get_vocab()
        kept.closing = np.zeros(max(vocab.values()) + 1, bool)
        kept.closing[[i for token, i in vocab.items() if token.endswith("</w>")]] = True
    return kept


def learn(kept, fresh: list[str]) -> None:
    """Encode new parts in one call; each part ends with the only closing token in it."""
    ids = np.array(kept.tokenizer.encode_batch_fast([" ".join(fresh)], add_special_tokens=False)[0].ids, "<u4")
    ends = (4 * (np.flatnonzero(kept.closing[ids]) + 1)).tolist()
    if len(ends) == len(fresh) and (not ends or ends[-1] == 4 * len(ids)):
        data, lo = ids.tobytes(), 0
        for part, hi in zip(fresh, ends, strict=True):
            kept.known[part] = data[lo:hi]
            lo = hi
    else:
        for part, e in zip(fresh, kept.tokenizer.encode_batch_fast(fresh, add_special_tokens=False), strict=True):
            kept.known[part] = np.array(e.ids, "<u4").tobytes()


def token_bytes(kept, text: str) -> bytes:
    if any(x in text for x in ODD_ASCII) if text.isascii() else ODD.search(text):
        return np.array(kept.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4").tobytes()
    parts = PARTS.findall(text.lower())
    known = kept.known
    fresh = list(set(parts).difference(known))
    if fresh:
        if len(known) + len(fresh) > CACHE_WORDS:
            known.clear()
            fresh = list(set(parts))
        learn(kept, fresh)
    return b"".join(map(known.__getitem__, parts))


def cut_pieces(path: str, capacity: int, end_id: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kept = encoder(path)
    end, step = np.array([end_id], "<u4").tobytes(), 4 * capacity
    for batch in batches:
        rows: list[tuple] = []
        owner: list[int] = []
        for i, (doc, text) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1), strict=True)):
            ids = token_bytes(kept, text.as_py() or "") + end
            cut = [(doc, n, at // 4, len(part) // 4, zlib.crc32(part)) for n, at in enumerate(range(0, len(ids), step)) for part in [ids[at : at + step]]]
            rows += cut
            owner += [i] * len(cut)
        if rows:
            types_ = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64()]
            columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types_, strict=True)]
            whose = [batch.column(c).take(pa.array(owner)) for c in range(2, batch.num_columns)]
            yield pa.RecordBatch.from_arrays([*columns, *whose], ["doc_id", "piece", "start", "length", "ids_crc32", *batch.schema.names[2:]])


class Run:
    """Sequences of equal filling: `count` of them, numbered from `first`, filled up to `used`."""

    __slots__ = ("count", "first", "used")

    def __init__(self, first: int, count: int, used: int):
        self.first, self.count, self.used = first, count, used


def sweep(sizes: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """The rounds on runs: (length, first rank, last rank + 1, first sequence, offset)."""
    gaps: dict[int, list[Run]] = {}
    open_gaps: list[int] = []
    placed, sequences = [], 0

    def file(run: Run) -> None:
        gap = capacity - run.used
        if gap and run.count:
            if gap not in gaps:
                gaps[gap] = []
                insort(open_gaps, gap)
            gaps[gap].append(run)

    for length in sorted(sizes, reverse=True):
        left, rank = sizes[length], 0
        while left:
            at = bisect_left(open_gaps, length)
            if at == len(open_gaps):  # no gap holds it: open as many sequences as can be filled evenly
                fresh = max(1, left // (capacity // length))
                file_first = Run(sequences, fresh, 0)
                sequences += fresh
                run = file_first
            else:
                gap = open_gaps[at]
                run = gaps[gap].pop()
                if not gaps[gap]:
                    del gaps[gap], open_gaps[at]
            taken = min(run.count, left)
            if taken < run.count:
                file(Run(run.first + taken, run.count - taken, run.used))
            placed.append((length, rank, rank + taken, run.first, run.used))
            rank, left = rank + taken, left - taken
            file(Run(run.first, taken, run.used + length))
    return placed


def from_files(docs: DataFrame) -> bool:
    """Whether the rows of `docs` know their file and their place in it."""
    try:
        docs.select("_metadata.file_name", "_metadata.row_index")
    except AnalysisException:
        return False
    return True


def pieces_of(docs: DataFrame, tokenizer_path: str, capacity: int = 4096, end_id: int = 1, in_order: bool = False) -> DataFrame:
    """One row for each piece; the only pass over the texts. `in_order` adds the row's file and place."""
    place = [F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("at")] if in_order else []
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *place)
    schema = PIECES + (", file string, at long" if in_order else "")
    return texts.mapInArrow(lambda batches: cut_pieces(tokenizer_path, capacity, end_id, batches), schema)


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = 4096, end_id: int = 1, bucket_rows: int = 20_000, in_order: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece."""
    spark = docs.sparkSession
    small_batches(spark)
    in_order = in_order and from_files(docs)
    pieces = stash(pieces_of(docs, tokenizer_path, capacity, end_id, in_order), "pieces")
    if in_order:  # a bucket is a run of rows of a file, so buckets in order are rows in order
        pieces = pieces.withColumn("bucket", F.struct("file", F.floor(F.col("at") / bucket_rows).alias("run")))
    else:
        buckets = max(64, -(-pieces.count() // bucket_rows))
        pieces = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)).cast("int"))
    counts = stash(pieces.groupBy("length", "bucket").agg(F.count(F.lit(1)).alias("n")), "lengths")
    # at most `capacity` rows, whatever the corpus holds
    sizes = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    if not sizes:
        return spark.createDataFrame([], PIECES + ", sequence_id long, offset long")
    plan = spark.createDataFrame(sweep(sizes, capacity), "of_length int, low long, high long, first long, offset long")
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(F.col("length").alias("l"), F.col("bucket").alias("b"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("skip"))
    own = Window.partitionBy("length", "bucket").orderBy(*(["at"] if in_order else []), "doc_id", "piece", "start", "ids_crc32")
    local = pieces.withColumn("local", F.row_number().over(own) - 1)
    ranked = local.join(offsets, (F.col("length") == F.col("l")) & (F.col("bucket") == F.col("b"))).withColumn("rank", F.col("skip") + F.col("local"))
    # the plan's rows are bounded by the capacity (a few runs for each length), so it may be broadcast
    hit = (F.col("length") == F.col("of_length")) & (F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high"))
    spread = ranked.join(F.broadcast(plan), hit)
    return spread.select("doc_id", "piece", "start", F.col("length").cast("long").alias("length"), "ids_crc32", (F.col("first") + F.col("rank") - F.col("low")).alias("sequence_id"), "offset")
