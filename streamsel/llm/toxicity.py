"""Toxicity by weak supervision: lexicon and pattern voters, a generative label model, and a
linear classifier trained on its posterior labels.

Voters. A fixed word list of insults, patterns (runs of marks, shouting, second person beside
an insult), and lexicons induced from a bounded sample of labelled rows: words and word
beginnings whose presence goes with the label, dealt into several voters, so that inflected
forms and languages without a word list are covered. A voter votes 1 or abstains.

Label model. Votes of the sample's documents are explained by a hidden class: expectation
maximisation on the distinct vote patterns estimates each voter's rate in either class and the
voters' correlations given the class; voters that say the same share one vote's weight. Posterior labels train a logistic regression on the voters'
votes and the induced features; its intercept and scale are set on the sample's labels.

Only rows with crc32(doc_id as text) mod 5 other than 0 lend labels; labels, language, source
and id are no inputs of a score. The sample has at most `sample_rows` documents (lowest hashes
of doc_id), a bound that does not depend on the corpus. Scoring is one pass with a broadcast
weight table of fixed size.

Defined results: null and empty texts are scored (by the intercept); repeated rows get equal
scores; without usable labels the word list alone decides; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamsel.llm.common import Roller, flatten, lower_ascii, mix, slices, small_batches

# Common English insults.
INSULTS = ("clown", "disgusting", "dumb", "fool", "garbage", "idiot", "idiots", "imbecile", "loser", "losers", "moron", "morons", "pathetic", "scum", "stupid", "trash", "ugly", "vermin", "worthless")
# Second-person words of four languages.
SECOND_PERSON = ("you", "your", "du", "dein", "dich", "tu", "toi", "ton", "vous", "usted", "eres")

SPACE_BITS = 20
PREFIXES = (3, 4, 5, 6, 7)
VOTERS = 8
FIXED_VOTERS = 4


def pieces(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashed words (letters only, lower case) and their beginnings, with their texts."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    low = lower_ascii(data)
    letter = ((low >= 97) & (low <= 122)) | (low >= 128)
    before = np.empty(len(low), bool)
    before[0], before[1:] = True, ~letter[:-1]
    inner = off[(off > 0) & (off < len(low))]
    before[inner] = True
    after = np.empty(len(low), bool)
    after[-1], after[:-1] = True, ~letter[1:]
    after[inner - 1] = True
    starts, ends = np.flatnonzero(letter & before), np.flatnonzero(letter & after) + 1
    text = np.searchsorted(off[1:], starts, side="right")
    roll = Roller(low)
    out, owner = [roll.spans(starts, ends)], [text]
    for n in PREFIXES:
        long = ends - starts >= n
        out.append(mix(roll.spans(starts[long], starts[long] + n) + np.uint64(n)))
        owner.append(text[long])
    return (np.concatenate(out) >> np.uint64(64 - SPACE_BITS)).astype(np.int64), np.concatenate(owner)


def word_ids(words) -> np.ndarray:
    data = np.frombuffer("".join(words).encode(), np.uint8)
    off = np.concatenate([[0], np.cumsum([len(w.encode()) for w in words])])
    return (Roller(lower_ascii(data)).spans(off[:-1], off[1:]) >> np.uint64(64 - SPACE_BITS)).astype(np.int64)


def patterns(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """For each text the shares of marks of anger and of capitals."""
    n = len(off) - 1
    size = np.maximum(np.diff(off), 1)
    owner = np.repeat(np.arange(n), np.diff(off))
    angry = np.bincount(owner, weights=(data == 33), minlength=n)
    capital = np.bincount(owner, weights=(data >= 65) & (data <= 90), minlength=n)
    return np.stack([angry / size > 0.01, capital / size > 0.3], 1)


class ToxicityModel:
    """Hashed feature groups (for votes), weights and intercept; all of fixed size."""

    def __init__(self, group: np.ndarray, weight: np.ndarray, votes: np.ndarray, bias: float):
        self.group, self.weight, self.votes, self.bias = group, weight, votes, bias

    def parts(self) -> tuple:
        return self.group, self.weight.astype(np.float32), self.votes, self.bias

    def score(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        n = len(off) - 1
        ids, owner = pieces(data, off)
        known = (self.group[ids] >= 0) | (self.weight[ids] != 0)
        ids, owner = ids[known], owner[known]
        each = np.unique(owner * (1 << SPACE_BITS) + ids)
        ids, owner = each & ((1 << SPACE_BITS) - 1), each >> SPACE_BITS
        total = np.bincount(owner, weights=self.weight[ids], minlength=n) + self.bias
        total += vote_matrix(ids, owner, n, self.group, patterns(data, off)) @ self.votes
        return 1 / (1 + np.exp(-np.clip(total, -30, 30)))


def vote_matrix(ids: np.ndarray, owner: np.ndarray, n: int, group: np.ndarray, shape: np.ndarray) -> np.ndarray:
    """Votes of: insults, second person beside an insult, anger, shouting, induced lexicons."""
    votes = np.zeros((n, FIXED_VOTERS + VOTERS))
    g = group[ids]
    voting = g >= 0
    votes[owner[voting & (g < FIXED_VOTERS + VOTERS)], g[voting & (g < FIXED_VOTERS + VOTERS)]] = 1
    votes[:, 2:4] = shape
    votes[:, 1] *= votes[:, 0]
    return votes


class LabelModel:
    """Voters' rates of voting 1 in either class, their residual correlations and shares, the
    share of class 1, and the posterior of each row."""

    def __init__(self, posterior, rate1, rate0, correlation, share, prior):
        self.posterior, self.rate1, self.rate0, self.correlation, self.share, self.prior = posterior, rate1, rate0, correlation, share, prior


def label_model(votes: np.ndarray, prior: float, rounds: int = 60) -> LabelModel:
    """Expectation maximisation on the distinct vote patterns. From a third of the rounds on, the
    correlations of the voters' residuals, given the class, are estimated in each round too, and
    each voter's evidence is divided by how many voters say the same (one, plus the squared
    correlations with the others), so that copies of a voter count once together."""
    rows, back, counts = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    post = np.clip(prior * 0.2 + 0.7 * (rows.sum(1) > 0), 0.02, 0.98)
    n = votes.shape[1]
    share, correlation = np.ones(n), np.eye(n)
    for step in range(rounds):
        w1, w0 = counts * post, counts * (1 - post)
        rate1, rate0 = (w1 @ rows + 0.5) / (w1.sum() + 1), (w0 @ rows + 0.5) / (w0.sum() + 1)
        if step >= rounds // 3:
            cov = np.zeros((n, n))
            for w, rate in ((w1, rate1), (w0, rate0)):
                left = rows - rate
                cov += (left * w[:, None]).T @ left
            size = np.sqrt(np.diag(cov)) + 1e-9
            correlation = cov / np.outer(size, size)
            np.fill_diagonal(correlation, 1.0)
            share = 1 / (np.maximum(correlation, 0) ** 2).sum(1)
        prior = float(np.clip(w1.sum() / counts.sum(), 0.01, 0.5))
        gain = rows * np.log(rate1 / rate0) + (1 - rows) * np.log((1 - rate1) / (1 - rate0))
        post = 1 / (1 + np.exp(-np.clip(np.log(prior / (1 - prior)) + gain @ share, -30, 30)))
    return LabelModel(post[back.ravel()], rate1, rate0, correlation, share, prior)


def logistic(x: np.ndarray, y: np.ndarray, decay: float = 1e-3, rounds: int = 300, rate: float = 0.5) -> tuple[np.ndarray, float]:
    """Plain gradient steps with momentum; `y` may be probabilities."""
    w, b, mw, mb = np.zeros(x.shape[1]), 0.0, np.zeros(x.shape[1]), 0.0
    scale = max(1.0, float(np.einsum("ij,ij->i", x, x).mean()))
    for _ in range(rounds):
        off = 1 / (1 + np.exp(-np.clip(x @ w.astype(x.dtype) + b, -30, 30))) - y
        mw, mb = 0.9 * mw - rate / scale * (x.T @ off.astype(x.dtype) / len(y) + decay * w), 0.9 * mb - rate / scale * off.mean()
        w, b = w + mw, b + mb
    return w, b


def calibrate(margin: np.ndarray, y: np.ndarray, rounds: int = 200) -> tuple[float, float]:
    """Scale and intercept that fit labels best. The loss is convex (a slight pull to 0 keeps it
    strictly so); Newton steps from the log odds are halved until the loss falls, so they cannot
    cycle, and end when a step gains nothing. A scale below 0 becomes 0, with the log odds beside it."""
    size = max(float(np.abs(margin).max(initial=0.0)), 1e-9)
    x = np.stack([margin / size, np.ones(len(margin))], 1)
    odds = float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)))

    def loss(t: np.ndarray) -> float:
        z = x @ t
        return float(np.logaddexp(0, z).sum() - (y * z).sum() + 0.005 * (t @ t))

    t = np.array([0.0, odds])
    now = loss(t)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ t, -500, 500)))
        slope = x.T @ (p - y) + 0.01 * t
        curve = (x * (p * (1 - p))[:, None]).T @ x + 0.01 * np.eye(2)
        way, share = np.linalg.solve(curve, slope), 1.0
        while share > 1e-8 and loss(t - share * way) >= now:
            share /= 2
        after = loss(t - share * way)
        if after >= now - 1e-10 * max(1.0, abs(now)):
            break
        t, now = t - share * way, after
    return (float(t[0]) / size, float(t[1])) if t[0] > 0 else (0.0, odds)


def train(docs: list[np.ndarray], shape: np.ndarray, labels: np.ndarray, least_evidence: float = 10.0, least_purity: float = 0.8, most_features: int = 1024) -> ToxicityModel:
    """From each sampled document's distinct feature ids, its patterns and its label."""
    space = 1 << SPACE_BITS
    group, weight = np.full(space, -1, np.int16), np.zeros(space)
    group[word_ids(SECOND_PERSON)] = 1
    insults = word_ids(INSULTS)
    n1, n0 = labels.sum(), len(labels) - labels.sum()
    if not n1 or not n0:
        group[insults] = 0
        votes = np.zeros(FIXED_VOTERS + VOTERS)
        votes[0] = 4.0
        return ToxicityModel(group, weight, votes, -2.0)
    df1, df0 = np.zeros(space), np.zeros(space)
    for d, y in zip(docs, labels, strict=True):
        (df1 if y else df0)[d] += 1  # the pieces of a document are distinct
    # evidence against chance that a piece goes with the label, and how pure it is
    both = np.maximum(df1 + df0, 1)
    base, purity = n1 / (n1 + n0), df1 / both
    evidence = df1 * np.log(np.maximum(purity, 1e-12) / base) + df0 * np.log(np.maximum(1 - purity, 1e-12) / (1 - base))
    chosen = np.flatnonzero((purity >= least_purity) & (evidence >= least_evidence))
    chosen = chosen[np.argsort(-evidence[chosen], kind="stable")][:most_features]
    # induced lexicons: the chosen pieces by rank, dealt round-robin, so that each is broad
    group[chosen] = FIXED_VOTERS + np.arange(len(chosen)) % VOTERS
    own = ~np.isin(insults, chosen)
    group[insults[own]] = 0
    column = np.full(space, -1)
    column[chosen] = np.arange(len(chosen))
    # of each document only the pieces that vote or are chosen are needed from here on
    used = (group >= 0) | (column >= 0)
    used[insults] = True
    docs = [d[used[d]].astype(np.int64) for d in docs]
    owner = np.repeat(np.arange(len(docs)), [len(d) for d in docs])
    ids = np.concatenate(docs)
    votes = vote_matrix(ids, owner, len(docs), group, shape)
    votes[owner[np.isin(ids, insults)], 0] = 1
    post = label_model(votes, float(n1) / len(labels)).posterior
    seen = column[ids] >= 0
    x = np.zeros((len(docs), len(chosen) + votes.shape[1]), np.float32)
    x[owner[seen], column[ids[seen]]] = 1
    x[:, len(chosen) :] = votes
    w, _ = logistic(x, post)
    margin = x @ w.astype(x.dtype)
    slope, bias = calibrate(margin.astype(np.float64), labels.astype(float))
    w = w * slope
    weight[chosen] = w[: len(chosen)]
    votes_w = w[len(chosen) :]
    weight[insults] += votes_w[0] * own
    group[insults[own]] = 0
    return ToxicityModel(group, weight, np.concatenate([[0.0], votes_w[1:]]), bias)


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in slices(batch, "text"):
            data, off = flatten(part.column(1))
            ids, owner = pieces(data, off)
            each = np.unique(owner * (1 << SPACE_BITS) + ids)
            cuts = np.searchsorted(each, np.arange(part.num_rows + 1) << SPACE_BITS)
            lists = pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array((each & ((1 << SPACE_BITS) - 1)).astype(np.int32)))
            shape = patterns(data, off)
            yield pa.RecordBatch.from_arrays([part.column(0), lists, pa.array(shape[:, 0]), pa.array(shape[:, 1])], ["toxic", "ids", "angry", "loud"])


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = 8_000) -> ToxicityModel:
    """`labels`: doc_id and toxic. At most `sample_rows` documents reach the driver, as ids of
    pieces, which bounds what it gets whatever the corpus holds."""
    small_batches(docs.sparkSession)
    usable = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) != 0))
    usable = usable.groupBy(F.col("doc_id").cast("long").alias("id")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    # a fixed number of rows, the lowest hashes: a bounded sample for fitting only
    some = usable.orderBy(F.xxhash64("id"), "id").limit(sample_rows)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    joined = texts.join(F.broadcast(some), F.col("doc_id") == F.col("id")).select("toxic", "text")
    got = joined.mapInArrow(_features, "toxic int, ids array<int>, angry boolean, loud boolean").toArrow()
    lists = got.column("ids").combine_chunks()
    bounds = lists.offsets.to_numpy() if len(lists) else np.zeros(1, int)
    values = lists.values.to_numpy() if len(lists) else np.zeros(0, int)
    rows = [values[a:b] for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
    shape = np.stack([got.column(c).to_numpy().astype(bool) for c in ("angry", "loud")], 1) if len(lists) else np.zeros((0, 2), bool)
    return train(rows, shape, got.column("toxic").to_numpy().astype(int))


def score_texts(docs: DataFrame, fitted: ToxicityModel) -> DataFrame:
    """All columns of `docs` and toxicity_score; the weight table (4 MB) is broadcast."""
    shared = docs.sparkSession.sparkContext.broadcast(fitted.parts())
    row = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    schema = row.select("row").schema.add("toxicity_score", "double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            model = ToxicityModel(*shared.value)
            scores = [model.score(*flatten(part.column(1))) for part in slices(batch, "text")]
            if scores:
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(scores))], ["row", "toxicity_score"])

    scored = row.mapInArrow(run, schema)
    return scored.select("row.*", "toxicity_score") if "toxicity_score" not in docs.columns else scored.select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns if c != "toxicity_score"], "toxicity_score")


def toxicity(docs: DataFrame, labels: DataFrame, sample_rows: int = 8_000) -> DataFrame:
    """doc_id, held_out, score, predicted of every document."""
    lean = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, sample_rows).parts())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = ToxicityModel(*shared.value)
        for batch in batches:
            for part in slices(batch, "text"):
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(model.score(*flatten(part.column(1))))], ["doc_id", "score"])

    scored = lean.mapInArrow(run, "doc_id long, score double")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0
    return scored.select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, limit: float = 0.5, sample_rows: int = 8_000) -> DataFrame:
    """The rows of `docs` that score below `limit`, with their own columns; the filter runs where
    the scores are made, so texts are not shuffled."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, sample_rows).parts())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = ToxicityModel(*shared.value)
        for batch in batches:
            if batch.num_rows:
                scores = np.concatenate([model.score(*flatten(part.column("text"))) for part in slices(batch, "text")])
                yield batch.filter(pa.array(scores < limit))

    return docs.mapInArrow(run, docs.schema)
