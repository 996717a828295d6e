"""Similarity join of documents by the Jaccard measure of their word shingles, exact.

Documents with equal shingle sets form a class; classes are compared, copies never.

1. Filter without loss. If two sets reach the threshold, they differ in at most d elements,
   d following from their sizes. Shingles are dealt by hash into more than d parts, so some
   part is equal in both sets; its hash is the key under which they meet. The number of parts
   goes by a ladder of sizes, and a set near a step emits the keys of the next step as well.
   A set with so many empty parts that the argument fails meets its like by prefix filtering.
   Keys hold several shingles each, so a line or passage that many documents share does not
   bring them together.
2. Classes that share a key are a group. Chance meetings are many, so groups are first refined:
   signature trees over the classes' bitmaps alone (512 bytes a class, not the whole set) keep
   the pairs whose bitmaps and sizes allow enough overlap. Groups of equal members count once;
   each class's largest group goes first, and of the other groups only those go that are not
   yet within one refined component, so copies of copies are not compared under every key.
3. In each component of the refined links a signature tree is built: leaves hold classes, nodes the OR of their
   shingle bitmaps and the range of their sizes. A dual traversal drops node pairs whose
   greatest possible overlap is below the need, and pairs already known to be connected;
   what is left is compared shingle by shingle. Large groups are cut into blocks by hash and
   compared block pair by block pair, each a task of bounded size.
4. Components of the verified links.

Defined results: a text without words, or null, has an empty set and is linked with nothing;
one of fewer words than a shingle has its whole sequence as its only shingle; repeated rows
are copies; an empty table gives no rows. A null doc_id is linked like any other, but lends its
component no number: `component_id` is the smallest id that is not null. Sets are compared by
64-bit hashes of shingles. `keep_one` numbers rows itself, so null and repeated ids lose nothing.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator
from math import ceil, floor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.llm.common import MIX_A, MIX_B, flatten, mix, shingles, signed, slices, small_batches, stash, tasks_for, word_hashes
from streamsel.llm.graph import connected_components
from streamsel.llm.rows import complete_groups, numbered_whole, unused

BITS = 4096
#: A task compares at most two blocks of about so many classes, or so many shingles (8 bytes each).
BLOCK, BLOCK_SHINGLES = 8192, 4_000_000
LEAF, CHILDREN = 16, 8


class Ladder:
    """Steps of set sizes, the parts of each step, and which steps a set of a size emits."""

    def __init__(self, per_cent: int):
        self.per_cent = per_cent
        self.ratio = 100 / per_cent
        self.known = [(1, self.upper(1))]

    def upper(self, low: int) -> int:
        return max(low, floor(low * self.ratio**2))

    def bounds(self, step: int) -> tuple[int, int]:
        while len(self.known) <= step:
            low = self.known[-1][1] + 1
            self.known.append((low, self.upper(low)))
        return self.known[step]

    def step_of(self, n: int) -> int:
        while self.known[-1][1] < n:
            self.bounds(len(self.known))
        return bisect_left(self.known, n, key=lambda x: x[1])

    def most_apart(self, step: int) -> int:
        """Largest symmetric difference of two similar sets whose larger one is in `step`."""
        high = self.bounds(step)[1]
        return floor((100 - self.per_cent) / (100 + self.per_cent) * 2 * high + 1e-9)

    def parts(self, step: int) -> int:
        d = self.most_apart(step)
        return d + 1 + (d // 16 + 3 if d else 0)  # some to spare for parts that are empty

    def steps(self, n: int) -> list[int]:
        own = self.step_of(n)
        high = self.bounds(own)[1]
        return [own, own + 1] if floor(n * self.ratio + 1e-9) > high else [own]


def text_sets(part: pa.RecordBatch, column: str, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all texts, one text after another, and offsets."""
    data, off = flatten(part.column(column))
    n = part.num_rows
    words, text = word_hashes(data, off)
    grams, at, _ = shingles(words, text, size)
    counts = np.bincount(text, minlength=n)
    short = np.flatnonzero((counts > 0) & (counts < size))
    if len(short):  # the whole sequence is the only shingle
        begin = np.concatenate([[0], np.cumsum(counts)])
        whole = []
        for t in short:
            h = np.full(1, counts[t] + 7, np.uint64)
            for k in range(begin[t], begin[t + 1]):
                h = mix(h * np.uint64(MIX_B) + words[k : k + 1])
            whole.append(h[0])
        grams, at = np.concatenate([grams, np.array(whole, np.uint64)]), np.concatenate([at, short])
    order = np.lexsort((grams, at))
    grams, at = grams[order], at[order]
    new = np.ones(len(grams), bool)
    new[1:] = (grams[1:] != grams[:-1]) | (at[1:] != at[:-1])
    grams, at = grams[new], at[new]
    return grams, np.concatenate([[0], np.cumsum(np.bincount(at, minlength=n))])


def fold(values: np.ndarray, owner: np.ndarray, n: int, salt: int) -> np.ndarray:
    """One hash for each owner's set of values, whatever their order."""
    total = np.zeros(n, np.uint64)
    np.add.at(total, owner, mix(values ^ np.uint64(salt)))
    return mix(total + np.uint64(salt))


def class_hashes(grams: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    counts = np.diff(bounds)
    owner = np.repeat(np.arange(len(counts)), counts)
    return fold(grams, owner, len(counts), MIX_A) ^ (counts.astype(np.uint64) * np.uint64(MIX_B))


def bitmaps(grams: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """A row of BITS / 64 words for each set: the bits of its shingles."""
    n = len(bounds) - 1
    bits = np.zeros((n, BITS), bool)
    bits[np.repeat(np.arange(n), np.diff(bounds)), (mix(grams ^ np.uint64(MIX_A)) % np.uint64(BITS)).astype(np.int64)] = True
    return np.packbits(bits, axis=1).view(np.uint64)


def describe(size: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch, "text"):
            grams, bounds = text_sets(part, "text", size)
            counts = np.diff(bounds)
            lists = [row.tobytes() if n else None for row, n in zip(bitmaps(grams, bounds), counts, strict=True)]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(counts), pa.array(signed(class_hashes(grams, bounds))), pa.array(lists, pa.binary())], ["doc_id", "n_shingles", "class", "bits"])


def part_keys(ladder: Ladder, grams: np.ndarray, own_class: np.uint64) -> np.ndarray:
    """The keys of one set: parts of its steps, and its prefix where too many parts are empty."""
    n, out = len(grams), []
    for step in ladder.steps(n):
        parts = ladder.parts(step)
        part = (mix(grams ^ np.uint64(MIX_B)) % np.uint64(parts)).astype(np.int64)
        total = np.zeros(parts, np.uint64)
        np.add.at(total, part, mix(grams))
        used = np.bincount(part, minlength=parts) > 0
        label = np.arange(parts, dtype=np.uint64) + np.uint64(parts) * np.uint64(1 << 32)
        out.append(mix(mix(total + np.uint64(MIX_A)) ^ mix(label))[used])
        if parts - int(used.sum()) >= parts - ladder.most_apart(step):
            prefix = n - ceil(n * ladder.per_cent / 100 - 1e-9) + 1
            out.append(mix(grams[:prefix] ^ np.uint64(MIX_A)))
    return np.unique(np.concatenate(out))


def emit_keys(size: int, per_cent: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    ladder, seen = Ladder(per_cent), set()
    for batch in batches:
        for part in slices(batch, "text"):
            grams, bounds = text_sets(part, "text", size)
            classes = class_hashes(grams, bounds)
            keys, owners = [], []
            for i in np.flatnonzero(np.diff(bounds)):
                c = int(classes[i])
                if c in seen:  # a copy in this task has said all
                    continue
                if len(seen) < 1_000_000:
                    seen.add(c)
                k = part_keys(ladder, grams[bounds[i] : bounds[i + 1]], classes[i])
                keys.append(k)
                owners.append(np.full(len(k), classes[i]))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(signed(np.concatenate(keys))), pa.array(signed(np.concatenate(owners)))], ["key", "class"])


def joined_locally(pairs: list[np.ndarray]) -> pa.RecordBatch:
    """Links of one task as a forest: each class with the smallest one it reaches here."""
    links = np.unique(np.concatenate(pairs), axis=0)
    nodes, at = np.unique(links, return_inverse=True)
    at = at.reshape(links.shape)
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[at[:, 0]], root[at[:, 1]])
        new = root.copy()
        np.minimum.at(new, at[:, 0], low)
        np.minimum.at(new, at[:, 1], low)
        np.minimum.at(new, root[at[:, 0]], low)
        np.minimum.at(new, root[at[:, 1]], low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    own = root != np.arange(len(nodes))
    return pa.RecordBatch.from_arrays([pa.array(nodes[root[own]]), pa.array(nodes[own])], ["src", "dst"])


def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The (key, class) rows, once each, of keys that several classes have; rows come sorted. One row is
    held back, so a key may span any number of batches."""
    last: tuple[np.ndarray, np.ndarray] | None = None
    sent = False  # whether the row held back has been handed on

    for batch in batches:
        key, cls = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        if not len(key):
            continue
        if last is not None:
            key, cls = np.concatenate([last[0], key]), np.concatenate([last[1], cls])
        new = np.concatenate([[True], (key[1:] != key[:-1]) | (cls[1:] != cls[:-1])])
        key, cls = key[new], cls[new]
        same = key[1:] == key[:-1]
        hit = np.concatenate([[False], same]) | np.concatenate([same, [False]])
        last, was_sent = (key[-1:], cls[-1:]), sent
        sent = bool(hit[-1]) or (len(key) == 1 and was_sent)
        if was_sent:
            hit[0] = False
        if hit.any():
            yield pa.RecordBatch.from_arrays([pa.array(key[hit]), pa.array(cls[hit])], ["key", "class"])


class Node:
    __slots__ = ("bits", "items", "kids", "least_bits", "sizes")

    def __init__(self, bits, sizes, least_bits, items=None, kids=None):
        self.bits, self.sizes, self.least_bits, self.items, self.kids = bits, sizes, least_bits, items, kids


def signature_tree(bits: np.ndarray, sizes: np.ndarray) -> Node:
    """Leaves of classes of neighbouring sizes; each node ORs its children's bitmaps."""
    order = np.argsort(sizes, kind="stable")
    counts = np.bitwise_count(bits).sum(1).astype(np.int64)
    level = []
    for lo in range(0, len(order), LEAF):
        own = order[lo : lo + LEAF]
        level.append(Node(np.bitwise_or.reduce(bits[own], 0), (int(sizes[own].min()), int(sizes[own].max())), int(counts[own].min()), items=own))
    while len(level) > 1:
        up = []
        for lo in range(0, len(level), CHILDREN):
            kids = level[lo : lo + CHILDREN]
            up.append(Node(np.bitwise_or.reduce([k.bits for k in kids], 0), (min(k.sizes[0] for k in kids), max(k.sizes[1] for k in kids)), min(k.least_bits for k in kids), kids=kids))
        level = up
    return level[0]


def similar_links(bits: np.ndarray, sizes: np.ndarray, per_cent: int, sets: list[np.ndarray] | None = None, known: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Enough similar pairs to connect all that similarity connects, found by dual traversal.
    Without `sets`, pairs that bitmaps and sizes allow to be similar. Rows of equal `known` are
    connected already."""
    root = np.arange(len(sizes)) if known is None else known.copy()

    def could(overlap: int, a: int, b: int) -> bool:
        return 100 * overlap >= per_cent * (a + b - overlap)

    def node_may(x: Node, y: Node) -> bool:
        shared = int(np.bitwise_count(x.bits & y.bits).sum())
        top_x = min(x.sizes[1], x.sizes[1] - max(0, x.least_bits - shared))
        top_y = min(y.sizes[1], y.sizes[1] - max(0, y.least_bits - shared))
        most = min(top_x, top_y)
        # the smallest sizes that could hold such an overlap
        return most > 0 and could(most, max(x.sizes[0], most), max(y.sizes[0], most))

    links: list[tuple[int, int]] = []
    tree = signature_tree(bits, sizes)
    stack = [(tree, tree)]
    while stack:
        x, y = stack.pop()
        if not node_may(x, y):
            continue
        if x.items is None or y.items is None:
            if x is y:
                stack += [(x.kids[i], x.kids[j]) for i in range(len(x.kids)) for j in range(i, len(x.kids))]
            elif x.items is None and (y.items is not None or x.sizes[1] >= y.sizes[1]):
                stack += [(k, y) for k in x.kids]
            else:
                stack += [(x, k) for k in y.kids]
            continue
        a, b = np.meshgrid(x.items, y.items, indexing="ij")
        a, b = a.ravel(), b.ravel()
        if x is y:
            a, b = a[a < b], b[a < b]
        apart = root[a] != root[b]
        a, b = a[apart], b[apart]
        if not len(a):
            continue
        only_a = np.bitwise_count(bits[a] & ~bits[b]).sum(1).astype(np.int64)
        only_b = np.bitwise_count(bits[b] & ~bits[a]).sum(1).astype(np.int64)
        most = np.minimum(sizes[a] - only_a, sizes[b] - only_b)
        may = 100 * most >= per_cent * (sizes[a] + sizes[b] - most)
        for i, j in zip(a[may].tolist(), b[may].tolist(), strict=True):
            if root[i] == root[j]:
                continue
            if sets is None:
                links.append((i, j))
                root[root == root[j]] = root[i]
                continue
            small, large = (sets[i], sets[j]) if len(sets[i]) <= len(sets[j]) else (sets[j], sets[i])
            at = np.minimum(np.searchsorted(large, small), len(large) - 1)
            if could(int((large[at] == small).sum()), len(small), len(large)):
                links.append((i, j))
                root[root == root[j]] = root[i]
    return links


def gather_sets(size: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch, "text"):
            grams, bounds = text_sets(part, "text", size)
            own = class_hashes(grams, bounds) == part.column(0).to_numpy().view(np.uint64)
            data = [grams[a:b].tobytes() if o else None for a, b, o in zip(bounds[:-1], bounds[1:], own, strict=True)]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(data, pa.binary())], ["class", "tasks", "shingles"]).filter(pa.array(own))


def each_task(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, pa.Table]]:
    """The classes of each task, once each, with their rows (task, class, ...)."""
    for group in complete_groups(batches):
        task, cls = group.column(0).to_numpy(), group.column(1).to_numpy()
        bounds = np.flatnonzero(np.concatenate([[True], task[1:] != task[:-1], [True]]))
        for lo, hi in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
            own, first = np.unique(cls[lo:hi], return_index=True)
            if len(own) > 1:
                yield own, group.slice(lo, hi - lo).take(pa.array(first))


def refine(per_cent: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links between classes whose bitmaps allow them to be similar, joined within the task; classes of
    one component (`comp`) are not compared again."""
    for cls, rows in each_task(batches):
        bits = np.frombuffer(b"".join(rows.column(4).to_pylist()), np.uint64).reshape(len(cls), -1)
        known = np.unique(rows.column(3).to_numpy(), return_inverse=True)[1]
        links = similar_links(bits, rows.column(2).to_numpy().astype(np.int64), per_cent, known=known)
        if links:
            yield joined_locally([cls[np.array(links)]])


def verify(per_cent: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for cls, rows in each_task(batches):
        sets = [np.frombuffer(s, np.uint64) for s in rows.column(2).to_pylist()]
        sizes = np.array([len(s) for s in sets])
        bits = np.concatenate([bitmaps(s, np.array([0, len(s)])) for s in sets])
        links = similar_links(bits, sizes, per_cent, sets)
        if links:
            a, b = cls[np.array(links)].T
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["src", "dst"])


def deal(light: DataFrame, per_cent: int) -> DataFrame:
    """class, speaker, n, tasks: which tasks compare a class. A group of bounded size is one task. A
    larger one is first cut into size levels (a class near a level's top is in the next one too, as
    sizes of similar sets differ by a bounded ratio), and a level into blocks by hash, one task for
    each pair of blocks."""

    def bounded(keys: list[str], df: DataFrame, name: str) -> DataFrame:
        blocks = F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK), F.ceil(F.sum("n") / BLOCK_SHINGLES)).cast("int")
        return stash(df.groupBy(*[F.col(k).alias("_" + k) for k in keys]).agg(blocks.alias("blocks")), name)

    counts = bounded(["group"], light, "counts")
    sized = light.join(counts, F.col("group") == F.col("_group")).drop("_group")
    span, ratio = (100 / per_cent) ** 4, 100 / per_cent
    own = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(span))).cast("int")
    near = F.col("n") * ratio * (1 + 1e-9) >= F.pow(F.lit(span), own + 1)
    levels = F.when(F.col("blocks") == 1, F.array(F.lit(-1))).when(near, F.array(own, own + 1)).otherwise(F.array(own))
    placed = sized.select("class", "speaker", "n", "group", F.explode(levels).alias("level"))
    parts = bounded(["group", "level"], placed, "counts")
    dealt = placed.join(parts, (F.col("group") == F.col("_group")) & (F.col("level") == F.col("_level")))
    dealt = dealt.withColumn("block", F.pmod(F.xxhash64("class"), F.col("blocks")).cast("int"))
    others = F.when(F.col("blocks") == 1, F.array(F.lit(0))).otherwise(F.array_remove(F.sequence(F.lit(0), F.col("blocks") - 1), F.col("block")))
    task = F.transform(others, lambda o: F.xxhash64("group", "level", F.least("block", o), F.greatest("block", o)))
    return dealt.select("class", "speaker", "n", task.alias("tasks"))


def join_documents(docs: DataFrame, words: int = 4, per_cent: int = 85) -> DataFrame:
    """doc_id, n_shingles, component_id (the smallest doc_id that links reach)."""
    spark = docs.sparkSession
    small_batches(spark)
    n = tasks_for(spark)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    described = stash(texts.mapInArrow(lambda b: describe(words, b), "doc_id long, n_shingles long, class long, bits binary"), "sets")
    keys = texts.mapInArrow(lambda b: emit_keys(words, per_cent, b), "key long, class long")
    met = stash(keys.repartition(n, "key").sortWithinPartitions("key", "class").mapInArrow(meet, "key long, class long"), "met")
    speakers = described.where("n_shingles > 0").groupBy("class").agg(F.min("doc_id").alias("speaker"), F.min("n_shingles").alias("n"))
    sizes = speakers.select(F.col("class").alias("of"), "speaker", "n")

    def dealt(groups: DataFrame) -> DataFrame:
        light = groups.join(sizes, F.col("class") == F.col("of")).select("class", "speaker", "n", "group")
        return deal(stash(light, "groups"), per_cent)

    def by_task(rows: DataFrame, *columns: str) -> DataFrame:
        each = rows.select(F.explode("tasks").alias("task"), *columns)
        return each.repartition(n, "task").sortWithinPartitions("task", "class")

    def refined(groups: DataFrame, known: DataFrame | None) -> DataFrame:
        asked = dealt(groups).select("tasks", "speaker", F.col("class").alias("of"))
        if known is not None:
            asked = asked.join(known.hint("merge"), F.col("of") == F.col("node"), "left")
        comp = F.col("of") if known is None else F.coalesce("component", "of")
        asked = asked.select("tasks", "speaker", "of", comp.alias("comp"))
        # what stands for a class is read at its speaker's row, so nothing is gathered by class
        same = F.col("doc_id").eqNullSafe(F.col("speaker")) & (F.col("class") == F.col("of"))
        maps = described.where("n_shingles > 0").join(asked.hint("merge"), same)
        rows = by_task(maps, "class", F.col("n_shingles").alias("n"), "comp", "bits")
        return stash(rows.mapInArrow(lambda b: refine(per_cent, b), "src long, dst long"), "refined")

    # of keys with equal members the least stands for all
    members = met.groupBy("key").agg(F.count(F.lit(1)).alias("size"), F.sum(F.xxhash64("class").cast("decimal(20)")).alias("mark"))
    once = members.groupBy("size", "mark").agg(F.min("key").alias("group")).select("size", "group")
    each = stash(met.join(once.hint("merge"), F.col("key") == F.col("group")).select("class", "group", "size"), "met")
    most = each.groupBy("class").agg(F.max(F.struct("size", "group")).alias("top")).select(F.col("top.group").alias("g")).distinct()
    first = refined(each.join(most.hint("merge"), F.col("group") == F.col("g")).select("class", "group"), None)
    known = stash(connected_components(first), "known")
    marked = each.join(known.hint("merge"), F.col("class") == F.col("node"), "left").select("class", "group", F.coalesce("component", "class").alias("comp"))
    apart = marked.groupBy("group").agg(F.min("comp").alias("low"), F.max("comp").alias("high")).where("low <> high").select(F.col("group").alias("g"))
    rest = each.join(apart.hint("merge"), F.col("group") == F.col("g")).join(most.withColumnRenamed("g", "done").hint("merge"), F.col("group") == F.col("done"), "left_anti")
    second = refined(rest.select("class", "group"), known)
    groups = connected_components(first.unionByName(second)).select(F.col("node").alias("class"), F.col("component").alias("group"))
    asked = stash(dealt(groups), "dealt").select("class", "speaker", "tasks")
    # a set is recomputed from its speaker's text; rows that repeat the id with another text are dropped
    whole = texts.join(asked.hint("merge"), F.col("doc_id").eqNullSafe(F.col("speaker"))).select("class", "tasks", "text")
    sets = whole.mapInArrow(lambda b: gather_sets(words, b), "class long, tasks array<long>, shingles binary")
    links = stash(by_task(sets, "class", "shingles").mapInArrow(lambda b: verify(per_cent, b), "src long, dst long"), "links")
    components = connected_components(links)
    best = components.join(speakers, F.col("node") == F.col("class")).groupBy("component").agg(F.min("speaker").alias("least"))
    least = components.join(best.withColumnRenamed("component", "c"), F.col("component") == F.col("c")).select(F.col("node").alias("member"), "least")
    heads = stash(speakers.join(least, F.col("class") == F.col("member"), "left").select(F.col("class").alias("k"), F.coalesce("least", "speaker").alias("head")), "heads")
    joined = described.join(heads, (F.col("class") == F.col("k")) & (F.col("n_shingles") > 0), "left")
    return joined.select("doc_id", "n_shingles", F.coalesce("head", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, words: int = 4, per_cent: int = 85) -> DataFrame:
    """The rows of `docs` that are the first of their component; documents without words stay. Rows
    are told apart by number: of those that repeat a text the first stays, whatever their ids."""
    row, first = unused(docs.columns, "_row", "_first")
    whole = numbered_whole(docs, row)
    found = join_documents(whole.select(F.col(row).alias("doc_id"), "text"), words, per_cent)
    firsts = found.where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias(first))
    return whole.join(firsts.hint("merge"), F.col(row) == F.col(first), "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])
