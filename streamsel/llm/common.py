"""Helpers shared by the corpus operators: tables, shared storage, hashing of spans."""

from __future__ import annotations

import atexit
import sys
import tempfile
import types
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Texts are hashed in slices of about so many bytes, which bounds a worker's memory.
SLICE_BYTES = 1 << 20

# An odd multiplier for rolling hashes modulo 2**64 and the finaliser's constants.
ROLL = 0x9E3779B97F4A7C15 | 1
MIX_A = 0xBF58476D1CE4E5B9
MIX_B = 0x94D049BB133111EB


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors see; a temporary one only where none is configured (tests)."""
    folder = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not folder:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        folder = known.get() if known.isDefined() else None
    if not folder:
        folder = tempfile.mkdtemp(prefix="streamsel-shared-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write `df` to the shared folder and return the written table: lineage ends here, and a
    lost executor costs no recomputation of what came before."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(_forget, spark, path)
    return spark.read.schema(df.schema).parquet(path)


def _forget(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # noqa: BLE001 - the session may have ended already
        return


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluate `value` once and use it many times inside `body`."""
    return F.element_at(F.transform(F.array(value), body), 1)


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Texts are long rows: hand them to Python workers a thousand at a time at most, which bounds
    the Arrow buffers of an executor. This is a setting of the running session, not a start option."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= rows:
        spark.conf.set(name, str(rows))


def tasks_for(spark: SparkSession) -> int:
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)


# ---------------------------------------------------------------- bytes, words and hashes


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(MIX_A)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(MIX_B)
    return x ^ (x >> np.uint64(31))


def flatten(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts one after another, and len + 1 offsets; a null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    flat = pc.fill_null(texts.cast(pa.large_binary()), b"")
    n = len(flat)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = flat.buffers()
    off = np.frombuffer(offsets, np.int64)[flat.offset : flat.offset + n + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return whole[off[0] : off[-1]], off - off[0]


def slices(batch: pa.RecordBatch, column: str, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Runs of whole rows whose texts have about `most` bytes together (one long text may have more)."""
    n = batch.num_rows
    if not n:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(sizes, dtype=np.int64)
    lo = 0
    while lo < n:
        base = ends[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, base + most, side="right")))
        yield batch.slice(lo, hi - lo)
        lo = hi


def worker_cache(name: str):
    """What a Python worker keeps from task to task; never shipped with a function."""
    return sys.modules.setdefault(f"_kept_{name}", types.ModuleType(f"_kept_{name}"))


def power_table(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64, at least n of each."""
    kept = worker_cache("powers").__dict__
    up, down = kept.get(str(base), (np.zeros(0, np.uint64),) * 2)
    if len(up) < n:
        size = max(n, 1 << 21)
        up, down = np.full(size, base, np.uint64), np.full(size, pow(base, -1, 1 << 64), np.uint64)
        up[0] = down[0] = 1
        np.cumprod(up, out=up)
        np.cumprod(down, out=down)
        if size <= 1 << 22:
            kept[str(base)] = up, down
    return up, down


class Roller:
    """Hashes of any byte spans of one buffer, from one prefix sum."""

    def __init__(self, data: np.ndarray, base: int = ROLL):
        n = len(data)
        up, self.down = power_table(base, n + 1)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[:n], out=self.sums[1:])

    def spans(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        raw = (self.sums[ends] - self.sums[starts]) * self.down[starts]
        return mix(raw + (ends - starts).astype(np.uint64) * np.uint64(MIX_B))


def find_words(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and text numbers of the words `[^\\x20\\x09-\\x0D]+`, which never cross texts."""
    if not len(data):
        return (np.zeros(0, np.int64),) * 3
    space = (data == 32) | ((data >= 9) & (data <= 13))
    before = np.empty(len(data), bool)
    before[0], before[1:] = True, space[:-1]
    inner = off[(off > 0) & (off < len(data))]
    before[inner] = True
    after = np.empty(len(data), bool)
    after[-1], after[:-1] = True, space[1:]
    after[inner - 1] = True
    starts = np.flatnonzero(~space & before)
    ends = np.flatnonzero(~space & after) + 1
    return starts, ends, np.searchsorted(off[1:], starts, side="right")


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return np.where((data >= 65) & (data <= 90), data + np.uint8(32), data)


def word_hashes(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A 64-bit hash of each lower-cased word, and the text it is in."""
    starts, ends, text = find_words(data, off)
    return Roller(lower_ascii(data)).spans(starts, ends), text


def shingles(words: np.ndarray, text: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of runs of `size` words inside one text, their texts, and the first word's place."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    total = np.zeros(n, np.uint64)
    for k in range(size):
        total = mix(total * np.uint64(ROLL) + words[k : k + n])
    whole = np.flatnonzero(text[:n] == text[size - 1 :])
    return total[whole], text[whole], whole


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
