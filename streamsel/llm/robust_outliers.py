"""Quality rules: robust multivariate outliers by minimum covariance determinant, natively.

For every text five counts are taken (words, characters in words, symbols, repeated lines,
words in repeated three-word windows) and turned into five transformed statistics. For each
language and source the location and scatter of the `core` share of documents whose scatter
has the smallest determinant are searched: from three starts (median and quartiles, mean and
covariance, spatial signs), each concentrated twice, the start with the least determinant is
concentrated until no group's determinant falls. One concentration takes distances under the
current estimate, the share of smallest distances, and their mean and covariance.

The estimate of a group is drawn towards that of its language, and a language's towards that
of all, by the weight of `prior_docs` documents, at every size alike. Distances are scaled so
that their median is that of the chi-square law; a document is rejected above `cutoff` (the
0.999 quantile with five degrees of freedom) or if it breaks the base rules.

Texts are read once; the steps run on a table of statistics. Each step is one aggregate of
moments by (group, start, bin of distance), combined before the shuffle, so a source with a
third of all rows is no burden; the last bin of the core enters by the share that is missing.
Scatter has a floor in each direction (`FLOOR_SD`), so that a statistic that is constant in
the core does not make every other value an outlier; it is what keeps one symbol in fifty
words, or eight repeated lines, inside the cutoff where nobody else has any.

Defined results: a null text has no words and fails the base rules; a null language or
source is a group value of its own; repeated rows are judged each; ties share their bin's
weight; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from streamsel.llm.common import let, stash

WORD_GAP = r"[\x20\x09-\x0D]+"
# The symbols counted by the base rules.
SYMBOLS = "#*$%&|<>"
STATS = ("s_words", "s_mean_word", "s_symbols", "s_dup_lines", "s_repeats")
#: Smallest standard deviation of each transformed statistic.
FLOOR_SD = (0.3, 0.06, 0.25, 0.5, 0.7)
BINS_PER_UNIT = 24
# The median and the 0.999 quantile of the chi-square law with five degrees of freedom.
CHI_MEDIAN, CHI_999 = 4.351, 20.515
P = len(STATS)
PAIRS = [(i, j) for i in range(P) for j in range(i + 1)]
MEANS, SQUARES = [f"a{i}" for i in range(P)], [f"q{i}{j}" for i, j in PAIRS]


def _covered(starts: Column, window: int) -> Column:
    """Words under windows of `window` words that begin at the sorted `starts`."""

    def total(at: Column) -> Column:
        nexts = F.concat(F.slice(at, F.lit(2), F.size(at)), F.array(F.lit(1 << 30)))
        steps = F.zip_with(at, nexts, lambda a, b: F.least(b - a, F.lit(window)))
        return F.aggregate(steps, F.lit(0), lambda acc, x: acc + x)

    return F.when(F.size(starts) == 0, 0).otherwise(let(starts, total))


def _repeat_words(words: Column, window: int = 3) -> Column:
    """How many words lie in a window of three words that the text holds twice or more."""

    def of(w: Column) -> Column:
        n = F.size(w)
        second, third = F.slice(w, F.lit(2), n), F.slice(w, F.lit(3), n)
        # array lengths differ at the end only: pad with null, cut the last two
        pairs = F.zip_with(w, second, lambda a, b: F.struct(a.alias("a"), b.alias("b")))
        grams = F.slice(F.zip_with(pairs, third, lambda p, c: F.xxhash64(p["a"], p["b"], c)), F.lit(1), n - (window - 1))

        def starts(g: Column) -> Column:
            ordered = F.sort_array(F.transform(g, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

            def twins(s: Column) -> Column:
                m = F.size(s)
                after = F.zip_with(s, F.slice(s, F.lit(2), m), lambda x, y: F.when(x["h"] == y["h"], F.array(x["i"], y["i"])))
                return F.sort_array(F.array_distinct(F.flatten(F.filter(after, lambda x: x.isNotNull()))))

            return _covered(let(ordered, twins), window)

        return let(grams, lambda g: F.when(F.size(F.array_distinct(g)) == F.size(g), 0).otherwise(starts(g)))

    return let(words, lambda w: F.when(F.size(w) < window + 1, 0).otherwise(of(w)))


def _dup_lines(text: Column) -> Column:
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    return let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x)))


def base_counts(docs: DataFrame) -> DataFrame:
    """The counts of every text, beside its language and source."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    words = F.array_remove(F.split(text, WORD_GAP), "")
    facts = let(words, lambda w: F.struct(F.size(w).cast("long").alias("n_words"), _repeat_words(w).cast("long").alias("n_repeat_words")))
    length = F.char_length(F.translate(text, " \t\n\x0b\f\r", "")).cast("long")
    symbols = (F.char_length(text) - F.char_length(F.translate(text, SYMBOLS, ""))).cast("long")
    row = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), facts.alias("facts"), length.alias("word_chars"), symbols.alias("n_symbols"), _dup_lines(text).cast("long").alias("n_dup_lines"))
    return row.select("doc_id", "lang", "source", F.col("facts.n_words").alias("n_words"), "word_chars", "n_symbols", "n_dup_lines", F.col("facts.n_repeat_words").alias("n_repeat_words"))


def transformed() -> dict[str, Column]:
    n = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    return {
        "s_words": F.log1p(F.col("n_words").cast("double")),
        "s_mean_word": F.log(1.0 + F.col("word_chars") / n),
        "s_symbols": F.log1p(100.0 * F.col("n_symbols") / n),
        "s_dup_lines": F.log1p(F.col("n_dup_lines").cast("double")),
        "s_repeats": F.log1p(100.0 * F.col("n_repeat_words") / n),
    }


def _added(frame: DataFrame, columns: dict[str, str]) -> DataFrame:
    """`frame` with columns given as SQL text, which costs one call however many there are."""
    return frame.selectExpr("*", *[f"{text} AS {name}" for name, text in columns.items()])


def _factored(frame: DataFrame) -> DataFrame:
    """With columns a0.. and c00.. (location and scatter): the Cholesky factor l00.. and logdet."""
    for j in range(P):
        less = lambda i: "".join(f" - l{i}{k} * l{j}{k}" for k in range(j))  # noqa: E731, B023
        frame = _added(frame, {f"l{j}{j}": f"sqrt(greatest(c{j}{j}{less(j)}, 1e-9D))"})
        if j + 1 < P:
            frame = _added(frame, {f"l{i}{j}": f"(c{i}{j}{less(i)}) / l{j}{j}" for i in range(j + 1, P)})
    logdet = " + ".join(f"2 * ln(l{i}{i})" for i in range(P))
    return _added(frame, {"logdet": logdet}).drop(*[f"c{i}{j}" for i, j in PAIRS])


def _from_moments(frame: DataFrame) -> DataFrame:
    """The factor of the scatter, with its floor, that means a0.. and squares q00.. make."""
    return _factored(_added(frame, {f"c{i}{j}": f"q{i}{j} - a{i} * a{j}" + (f" + {FLOOR_SD[i] ** 2}D" if i == j else "") for i, j in PAIRS}))


def _with_distance(joined: DataFrame) -> DataFrame:
    """d2, the squared Mahalanobis distance, by forward substitution column by column."""
    for i, stat in enumerate(STATS):
        joined = _added(joined, {f"z{i}": f"({stat} - a{i}" + "".join(f" - l{i}{k} * z{k}" for k in range(i)) + f") / l{i}{i}"})
    return _added(joined, {"d2": " + ".join(f"z{i} * z{i}" for i in range(P))})


BIN = f"CAST(floor(ln(d2 + 1e-6D) * {BINS_PER_UNIT}) AS INT) AS bin"


def _aggregates(function: str) -> list[Column]:
    """`function` of the statistics (a0..) and of their products (q00..)."""
    return [*[F.expr(f"{function}({s})").alias(f"a{i}") for i, s in enumerate(STATS)], *[F.expr(f"{function}({STATS[i]} * {STATS[j]})").alias(f"q{i}{j}") for i, j in PAIRS]]


def _starts(fit: DataFrame) -> DataFrame:
    """group, start, location and factor of the three starts."""
    spread = [F.expr(f"percentile_approx({s}, array(0.25D, 0.5D, 0.75D), 1000)").alias(f"p{i}") for i, s in enumerate(STATS)]
    plain = stash(fit.groupBy("group").agg(*spread, *_aggregates("avg")), "plain")
    classic = _from_moments(plain.selectExpr("group", "0 AS start", *MEANS, *SQUARES)).drop(*SQUARES)
    scale = [f"greatest((p{i}[2] - p{i}[0]) / 1.349D, {FLOOR_SD[i]}D) AS d{i}" for i in range(P)]
    diagonal = plain.selectExpr("group", "1 AS start", *[f"p{i}[1] AS a{i}" for i in range(P)], *scale)
    quartile = _factored(_added(diagonal, {f"c{i}{j}": f"d{i} * d{i}" if i == j else "0D" for i, j in PAIRS})).drop(*[f"d{i}" for i in range(P)])
    # directions from the median, each of length one, so that far documents weigh no more than near ones
    signs = _added(fit.join(diagonal, "group"), {f"z{i}": f"({s} - a{i}) / d{i}" for i, s in enumerate(STATS)})
    signs = _added(signs, {"r": "greatest(" + " + ".join(f"z{i} * z{i}" for i in range(P)) + ", 1e-12D)"})
    once = [F.first(c).alias(c) for c in [*MEANS, *[f"d{i}" for i in range(P)]]]
    signs = signs.groupBy("group").agg(*once, *[F.expr(f"avg(z{i} * z{j} / r)").alias(f"u{i}{j}") for i, j in PAIRS])
    turned = {f"c{i}{j}": f"{P} * u{i}{j} * d{i} * d{j}" + (f" + {FLOOR_SD[i] ** 2}D" if i == j else "") for i, j in PAIRS}
    sign = _added(_factored(_added(signs, turned)).drop(*[f"u{i}{j}" for i, j in PAIRS], *[f"d{i}" for i in range(P)]), {"start": "2"})
    return classic.unionByName(quartile).unionByName(sign)


def _concentrated(fit: DataFrame, factors: DataFrame, core: float) -> DataFrame:
    """One step: the estimates of the `core` share that is nearest under `factors`, with n, a0..,
    q00.. of that share, the new factor and logdet, and `was`, the logdet before."""
    near = _with_distance(fit.join(factors.withColumnRenamed("logdet", "was"), "group"))
    bins = near.selectExpr("group", "start", "was", *STATS, BIN).groupBy("group", "start", "bin").agg(F.expr("count(1)").alias("k"), F.first("was").alias("was"), *_aggregates("sum"))
    bins = bins.selectExpr("*", f"{core}D * sum(k) OVER (PARTITION BY group, start) - (sum(k) OVER (PARTITION BY group, start ORDER BY bin ROWS UNBOUNDED PRECEDING) - k) AS need")
    bins = _added(bins, {"w": "least(greatest(need / k, 0D), 1D)"})
    moments = bins.groupBy("group", "start").agg(F.expr("sum(w * k)").alias("n"), F.first("was").alias("was"), *[F.expr(f"sum(w * {c}) / sum(w * k)").alias(c) for c in [*MEANS, *SQUARES]])
    return _from_moments(moments)


def estimates(fit: DataFrame, core: float = 0.75, steps: int = 12) -> DataFrame:
    """group, n, a0.., q00.., factor and logdet of the core of each group of `fit` (group and STATS)."""
    factor = ["group", "start", *MEANS, *[f"l{i}{j}" for i, j in PAIRS], "logdet"]
    now = stash(_starts(fit).select(*factor), "factors")
    now = stash(_concentrated(fit, now, core), "factors")
    several = _concentrated(fit, now.select(*factor), core)
    best = Window.partitionBy("group").orderBy("logdet", "start")
    now = stash(several.withColumn("place", F.row_number().over(best)).where("place = 1").drop("place"), "factors")
    for _ in range(steps):
        now = stash(_concentrated(fit, now.select(*factor), core), "factors")
        if now.where("was - logdet > 1e-3").isEmpty():
            break
    return now.drop("start", "was")


def _drawn(child: DataFrame, parent: DataFrame, prior_docs: float) -> DataFrame:
    """The moments of `child`, drawn to its parent's by the weight of so many documents."""
    columns = [*MEANS, *SQUARES]
    joined = child.join(parent.selectExpr("up AS _up", *[f"{c} AS _{c}" for c in columns]), F.col("up") == F.col("_up"))
    return joined.selectExpr(*[f"`{c}`" for c in child.columns if c not in columns], *[f"(n * {c} + {prior_docs}D * _{c}) / (n + {prior_docs}D) AS {c}" for c in columns])


def _pooled(cores: DataFrame, key: str, up: str) -> DataFrame:
    """The core moments of all groups of a key; `up` (SQL) is the key of the level above."""
    total = cores.groupBy(F.col(key)).agg(F.sum("n").alias("n"), *[F.expr(f"sum(n * {c}) / sum(n)").alias(c) for c in [*MEANS, *SQUARES]])
    return _added(total, {"up": up})


def _medians(bins: DataFrame, key: str) -> DataFrame:
    """The scale that sets the median squared distance to the chi-square median, at least 1."""
    marked = bins.selectExpr("*", f"sum(k) OVER (PARTITION BY {key} ORDER BY bin ROWS UNBOUNDED PRECEDING) AS upto", f"sum(k) OVER (PARTITION BY {key}) AS docs")
    edge = marked.where("2 * upto >= docs").groupBy(key).agg(F.min("bin").alias("edge"), F.first("docs").alias("docs"))
    return edge.selectExpr(key, "docs", f"greatest(exp((edge + 0.5D) / {BINS_PER_UNIT}) / {CHI_MEDIAN}D, 1D) AS scale")


def judge(docs: DataFrame, core: float = 0.75, cutoff: float = CHI_999, steps: int = 12, prior_docs: float = 20.0) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept,
    distance. `cutoff` is on the squared distance with five degrees of freedom."""
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    group = F.to_json(F.struct("lang", "source"), {"ignoreNullFields": "false"})
    counted = stash(base_counts(docs).withColumn("group", group).withColumn("base_failed", failed).drop("lang", "source"), "counts")
    rows = counted.withColumns(transformed())
    fit = rows.where(~F.col("base_failed")).select("group", *STATS)
    language = "coalesce(get_json_object(group, '$.lang'), '\\\\0')"
    cores = _added(estimates(fit, core, steps).select("group", "n", *MEANS, *SQUARES), {"language": language})
    everything = _pooled(_added(cores, {"top": "''"}), "top", "''").drop("top")
    languages = _drawn(_pooled(cores, "language", "''"), everything, prior_docs).withColumn("up", F.col("language"))
    drawn = _drawn(_added(cores, {"up": "language"}).drop("language"), languages, prior_docs)
    final = stash(_from_moments(drawn).drop(*SQUARES, "n", "logdet"), "factors")
    bins = stash(_with_distance(fit.join(final, "group")).selectExpr("group", "up", BIN).groupBy("group", "up", "bin").agg(F.count(F.lit(1)).alias("k")), "bins")
    own = _medians(bins, "group").selectExpr("group AS _g", "docs", "scale AS _own")
    wide = _medians(bins.groupBy("up", "bin").agg(F.sum("k").alias("k")), "up").selectExpr("up AS _up", "scale AS _wide")
    scaled = final.join(own, F.col("group") == F.col("_g")).join(wide, F.col("up") == F.col("_up"))
    final = stash(_added(scaled, {"scale": f"exp((docs * ln(_own) + {prior_docs}D * ln(_wide)) / (docs + {prior_docs}D))"}).drop("_g", "_up", "_own", "_wide", "docs", "up"), "factors")
    judged = _with_distance(rows.join(final.withColumnRenamed("group", "of"), F.col("group") == F.col("of"), "left"))
    d2 = F.col("d2") / F.col("scale")
    kept = ~F.col("base_failed") & (F.coalesce(d2, F.lit(0.0)) <= cutoff)
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), F.sqrt(d2).alias("distance"))
