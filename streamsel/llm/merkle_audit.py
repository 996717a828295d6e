"""Merkle fixity audit of web archives.

Pages become WARC response records in files of `records_per_file` (by page_id). Each record
has a leaf: the SHA-256 of its bytes, with its offset range in the file. Runs of `fan_out`
nodes form the next level: a node covers an ordered offset range, and its digest is the
SHA-256 of its children's digests and ranges; one root for each file. An audit compares the
roots of two replicas and goes down only from nodes whose digests differ, so a file that is
sound costs one comparison.

Defined results: a null page is a record with an empty block, a null url one without a
target; a page_id that is repeated is a record each time (ordered by digest); null ids go to
file -1; files or records in one replica only are reported as missing. Empty table: no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from streamsel.llm.common import stash

RECORDS_PER_FILE, FAN_OUT = 4096, 16


def record_bytes(url: Column, html: Column) -> Column:
    """One WARC/1.1 response record, without fields that differ from run to run."""
    body = F.coalesce(html.cast("string"), F.lit("")).cast("binary")
    target = F.coalesce(url.cast("string"), F.lit(""))
    head = F.concat(F.lit("WARC/1.1\r\nWARC-Type: response\r\nWARC-Target-URI: "), target, F.lit("\r\nContent-Type: text/html\r\nContent-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n"))
    return F.concat(head.cast("binary"), body, F.lit("\r\n\r\n").cast("binary"))


def leaves(pages: DataFrame, records_per_file: int = RECORDS_PER_FILE) -> DataFrame:
    """file, node (from 0), page_id, start, end, digest of every record."""
    page_id = F.col("page_id").cast("long")
    data = record_bytes(F.col("url"), F.col("html"))
    flat = pages.select(page_id.alias("page_id"), data.alias("data")).select("page_id", F.octet_length("data").cast("long").alias("size"), F.sha2("data", 256).alias("digest"))
    flat = flat.withColumn("file", F.coalesce(F.floor(F.col("page_id") / records_per_file), F.lit(-1)))
    order = Window.partitionBy("file").orderBy(F.col("page_id").asc_nulls_first(), "digest", "size")
    end = F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0))
    return flat.select("file", (F.row_number().over(order) - 1).cast("long").alias("node"), "page_id", (end - F.col("size")).alias("start"), end.alias("end"), "digest")


def tree(pages: DataFrame, records_per_file: int = RECORDS_PER_FILE, fan_out: int = FAN_OUT) -> DataFrame:
    """file, level (0: records), node, page_id (records only), start, end, n_records, digest."""
    level = stash(leaves(pages, records_per_file), "leaves").select("file", F.lit(0).alias("level"), "node", "page_id", "start", "end", F.lit(1).cast("long").alias("n_records"), "digest")
    whole, most = level, level.agg(F.max("node")).head()[0]
    n, depth = (most or 0) + 1, 0
    while n > 1 or depth == 0:  # a file of one record has a root above it all the same
        depth += 1
        child = F.sort_array(F.collect_list(F.struct("node", "start", "end", "digest")))  # at most fan_out of them
        text = F.concat_ws("|", F.transform("kids", lambda x: F.concat_ws(":", x["start"].cast("string"), x["end"].cast("string"), x["digest"])))
        up = level.groupBy("file", F.floor(F.col("node") / fan_out).alias("node")).agg(F.min("start").alias("start"), F.max("end").alias("end"), F.sum("n_records").alias("n_records"), child.alias("kids"))
        level = up.select("file", F.lit(depth).alias("level"), "node", F.lit(None).cast("long").alias("page_id"), "start", "end", "n_records", F.sha2(text, 256).alias("digest"))
        level = stash(level, "level")
        whole = whole.unionByName(level)
        n = -(-n // fan_out)
    return whole


def audit(ours: DataFrame, theirs: DataFrame, fan_out: int = FAN_OUT) -> DataFrame:
    """Compare two trees from the roots down: file, level, node, page_id, start, end, status
    ('differs', 'missing here', 'missing there') for every visited node that is not equal."""
    found = None
    deepest = ours.select("level").unionByName(theirs.select("level")).agg(F.max("level")).head()[0] or 0
    suspects = None
    for level in range(deepest, -1, -1):
        a = ours.where(F.col("level") == level).select("file", "node", "page_id", "start", "end", "digest")
        b = theirs.where(F.col("level") == level).select(F.col("file").alias("f"), F.col("node").alias("n"), F.col("page_id").alias("p"), F.col("start").alias("s"), F.col("end").alias("e"), F.col("digest").alias("d"))
        if suspects is not None:  # only children of what differs one level up
            parents = suspects.select(F.col("file").alias("pf"), F.col("node").alias("pn")).distinct()
            a = a.join(parents, (F.col("file") == F.col("pf")) & (F.floor(F.col("node") / fan_out) == F.col("pn")), "left_semi")
            b = b.join(parents, (F.col("f") == F.col("pf")) & (F.floor(F.col("n") / fan_out) == F.col("pn")), "left_semi")
        both = a.join(b, (F.col("file") == F.col("f")) & (F.col("node") == F.col("n")), "full")
        status = F.when(F.col("digest").isNull(), "missing here").when(F.col("d").isNull(), "missing there").when((F.col("digest") != F.col("d")) | (F.col("start") != F.col("s")) | (F.col("end") != F.col("e")), "differs")
        both = both.select(F.coalesce("file", "f").alias("file"), F.lit(level).alias("level"), F.coalesce("node", "n").alias("node"), F.coalesce("page_id", "p").alias("page_id"), F.coalesce("start", "s").alias("start"), F.coalesce("end", "e").alias("end"), status.alias("status"))
        suspects = stash(both.where(F.col("status").isNotNull()), "suspects")
        found = suspects if found is None else found.unionByName(suspects)
    return found


def aged_replica(pages: DataFrame, every: int = 997) -> DataFrame:
    """A replica with known faults, for audits without a second store: in each run of `every`
    ids one record has a changed byte and the next one is cut short."""
    at = F.pmod(F.col("page_id"), F.lit(every))
    html = F.col("html").cast("string")
    broken = F.when(at == 1, F.concat(F.lit("!"), F.substring(html, 2, 1 << 30))).when(at == 2, F.substring(html, 1, 64)).otherwise(html)
    return pages.select("page_id", "url", broken.alias("html"))
