"""Relational operators around the selector: joins, aggregates, windows, sets, scalar functions
and streaming windows."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from streamsel.queries.base import longs, query, rounded
from streamsel.queries.sketch_queries import W_SQL, line_weights
from streamsel.sources.tables import events, shared_folder, stream_table, table

JOIN_SQL = "SELECT p_brand, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand"


def _join(hint):
    def run(spark, sf_dir):
        lines, parts = table(spark, sf_dir, "lineitem", "l_partkey", "l_quantity"), table(spark, sf_dir, "part", "p_partkey", "p_brand")
        joined = lines.join(parts.hint(hint), F.col("l_partkey") == F.col("p_partkey"))
        return rounded(joined.groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("quantity")), 2, "quantity")

    return run


for _name, _hint in (("join_broadcast", "broadcast"), ("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    query(_name, JOIN_SQL)(_join(_hint))


@query("join_left_semi", "SELECT count(*) AS n FROM documents SEMI JOIN labels USING (doc_id)")
def join_left_semi(spark, sf_dir):
    return table(spark, sf_dir, "documents", "doc_id").join(table(spark, sf_dir, "labels", "doc_id"), "doc_id", "left_semi").agg(F.count(F.lit(1)).alias("n"))


@query("join_left_anti", "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)")
def join_left_anti(spark, sf_dir):
    return table(spark, sf_dir, "documents", "doc_id").join(table(spark, sf_dir, "labels", "doc_id"), "doc_id", "left_anti")


@query("join_nested_loop", "SELECT a.r_name AS a, b.r_name AS b FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey")
def join_nested_loop(spark, sf_dir):
    r = table(spark, sf_dir, "region")
    return r.select(F.col("r_regionkey").alias("x"), F.col("r_name").alias("a")).join(r.select(F.col("r_regionkey").alias("y"), F.col("r_name").alias("b")), F.col("x") < F.col("y")).select("a", "b")


@query("join_range_timestep", "WITH s AS (SELECT t, TIMESTAMP '2024-01-01' + INTERVAL 5 DAY * t AS a, TIMESTAMP '2024-01-01' + INTERVAL 5 DAY * (t + 1) AS b FROM range(7) r(t)) SELECT t, count(*) AS n FROM events JOIN s ON ts >= a AND ts < b GROUP BY t")
def join_range_timestep(spark, sf_dir):
    """Events fall into timesteps [start, end): an equi-join on a common bucket, then the range test."""
    steps = spark.range(7).select(F.col("id").alias("t"), (F.to_timestamp(F.lit("2024-01-01")) + F.make_dt_interval(F.col("id") * 5)).alias("a"), (F.to_timestamp(F.lit("2024-01-01")) + F.make_dt_interval(F.col("id") * 5 + 5)).alias("b"))
    day = lambda c: F.floor(F.unix_timestamp(c) / 86400)
    cover = steps.withColumn("day", F.explode(F.sequence(day("a"), day("b"))))
    e = events(spark, sf_dir).select("ts", day("ts").alias("day"))
    return e.join(cover, "day").where((F.col("ts") >= F.col("a")) & (F.col("ts") < F.col("b"))).groupBy("t").agg(F.count(F.lit(1)).alias("n"))


@query("join_asof_weights", "SELECT e.event_id, w.event_id AS weight_id FROM (SELECT * FROM events WHERE event_type <> 'purchase') e ASOF JOIN (SELECT ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY ts) w ON e.ts >= w.ts")
def join_asof_weights(spark, sf_dir):
    """Each event with the latest purchase at or before it: a union, and the last value carried
    along inside days, with the value carried over from earlier days joined on."""
    e = events(spark, sf_dir).select("event_id", "ts", (F.col("event_type") == "purchase").alias("mark"), F.to_date("ts").alias("day"))
    inside = Window.partitionBy("day").orderBy(F.col("ts"), F.when(F.col("mark"), 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    last = e.withColumn("own", F.last(F.when(F.col("mark"), F.col("event_id")), ignorenulls=True).over(inside))
    days = e.groupBy("day").agg(F.max_by(F.when(F.col("mark"), F.col("event_id")), F.when(F.col("mark"), F.struct("ts", "event_id"))).alias("final"))
    over = Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)  # one row a day
    carried = days.select("day", F.last("final", ignorenulls=True).over(over).alias("carried"))
    out = last.where(~F.col("mark")).join(F.broadcast(carried), "day").select("event_id", F.coalesce("own", "carried").alias("weight_id"))
    return out.where(F.col("weight_id").isNotNull())


@query("join_interval", "SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'purchase' AND b.event_type = 'click' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def join_interval(spark, sf_dir):
    e = events(spark, sf_dir)
    a = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("a"))
    b = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("b"))
    return a.join(b, "user_id").where((F.col("b") >= F.col("a")) & (F.col("b") <= F.col("a") + F.expr("INTERVAL 1 HOUR"))).agg(F.count(F.lit(1)).alias("n"))


@query("join_full_outer_rankings", f"WITH {W_SQL} SELECT coalesce(a.feature_id, b.feature_id) AS feature_id, a.rank AS rank_a, b.rank AS rank_b FROM (SELECT * FROM r WHERE t = 0 AND rank <= 30) a FULL JOIN (SELECT * FROM r WHERE t = 1 AND rank <= 30) b ON a.feature_id = b.feature_id")
def join_full_outer_rankings(spark, sf_dir):
    from streamsel.operators.select import top_h

    best = longs(top_h(line_weights(spark, sf_dir), 30), "rank")
    a, b = (best.where(F.col("t") == t).select("feature_id", F.col("rank").alias(f"rank_{n}")) for t, n in ((0, "a"), (1, "b")))
    return a.join(b, "feature_id", "full")


@query("agg_partial_final", "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS quantity, round(avg(l_extendedprice), 4) AS price, count(*) AS n FROM lineitem GROUP BY ALL")
def agg_partial_final(spark, sf_dir):
    out = table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("quantity"), F.avg("l_extendedprice").alias("price"), F.count(F.lit(1)).alias("n"))
    return rounded(rounded(out, 2, "quantity"), 4, "price")


@query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY event_type")
def agg_distinct(spark, sf_dir):
    return events(spark, sf_dir).groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.countDistinct(F.to_date("ts")).alias("days"))


GROUPED = "SELECT lang, source, count(*) AS n, round(avg(n_chars), 4) AS chars FROM documents GROUP BY {}"


@query("agg_grouping_sets", GROUPED.format("GROUPING SETS ((lang), (source), ())"))
def agg_grouping_sets(spark, sf_dir):
    table(spark, sf_dir, "documents", "lang", "source", "n_chars").createOrReplaceTempView("sets_of_documents")
    return spark.sql("SELECT lang, source, count(*) AS n, round(avg(n_chars), 4) AS chars FROM sets_of_documents GROUP BY GROUPING SETS ((lang), (source), ())")


@query("agg_cube", GROUPED.format("CUBE (lang, source)"))
def agg_cube(spark, sf_dir):
    return rounded(table(spark, sf_dir, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.avg("n_chars").alias("chars")), 4, "chars")


@query("agg_rollup", GROUPED.format("ROLLUP (lang, source)"))
def agg_rollup(spark, sf_dir):
    return rounded(table(spark, sf_dir, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.avg("n_chars").alias("chars")), 4, "chars")


@query("agg_pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")
def agg_pivot(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS high FROM events GROUP BY event_type")
def agg_percentile(spark, sf_dir):
    return rounded(events(spark, sf_dir).groupBy("event_type").agg(F.percentile("value", 0.5).alias("median"), F.percentile("value", 0.9).alias("high")), 6, "median", "high")


@query("agg_approximate")
def agg_approximate(spark, sf_dir):
    return events(spark, sf_dir).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"))


RANKED = "PARTITION BY p_brand ORDER BY p_retailprice, p_partkey"


@query("win_rank_family", f"SELECT p_partkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS r, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS ({RANKED})")
def win_rank_family(spark, sf_dir):
    w, s = Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey"), Window.partitionBy("p_brand").orderBy("p_size")
    out = table(spark, sf_dir, "part").select("p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(s).alias("r"), F.dense_rank().over(s).alias("dr"), F.ntile(4).over(w).alias("nt"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))
    return rounded(longs(out, "rn", "r", "dr", "nt"), 6, "pr", "cd")


@query("win_lag_lead", f"WITH {W_SQL} SELECT t, feature_id, round(weight - lag(weight) OVER (PARTITION BY feature_id ORDER BY t), 2) + 0.0 AS gained, lead(weight) OVER (PARTITION BY feature_id ORDER BY t) AS following FROM w")
def win_lag_lead(spark, sf_dir):
    w = Window.partitionBy("feature_id").orderBy("t")
    return rounded(line_weights(spark, sf_dir).select("t", "feature_id", (F.col("weight") - F.lag("weight").over(w)).alias("gained"), F.lead("weight").over(w).alias("following")), 2, "gained")


def _frame(kind):
    def run(spark, sf_dir):
        w = Window.partitionBy("feature_id").orderBy("t")
        w = {"running": w.rowsBetween(Window.unboundedPreceding, 0), "rolling": w.rowsBetween(-2, 0), "range": w.rangeBetween(-1, 1)}[kind]
        return rounded(line_weights(spark, sf_dir).select("t", "feature_id", F.sum("weight").over(w).alias("total")), 2, "total")

    return run


for _kind, _sql in (("running", "ROWS UNBOUNDED PRECEDING"), ("rolling", "ROWS 2 PRECEDING"), ("range", "RANGE BETWEEN 1 PRECEDING AND 1 FOLLOWING")):
    query(f"win_{_kind}_frame", f"WITH {W_SQL} SELECT t, feature_id, round(sum(weight) OVER (PARTITION BY feature_id ORDER BY t {_sql}), 2) AS total FROM w")(_frame(_kind))


SETS = {"intersect": ("INTERSECT", "intersect"), "union": ("UNION", "union"), "except": ("EXCEPT", "subtract"), "except_all": ("EXCEPT ALL", "exceptAll"), "intersect_all": ("INTERSECT ALL", "intersectAll")}


def _set(method):
    def run(spark, sf_dir):
        c, s = table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), table(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k"))
        out = getattr(c, method)(s)
        return longs(out.distinct() if method == "union" else out, "k")

    return run


for _kind, (_word, _method) in SETS.items():
    query(f"set_{_kind}", f"SELECT c_nationkey::BIGINT AS k FROM customer {_word} SELECT s_nationkey::BIGINT FROM supplier")(_set(_method))


@query("fn_string", "SELECT doc_id, lower(substr(text, 1, 20)) AS head, length(trim(text)) AS size, replace(lang, 'e', 'E') AS l, concat_ws('-', lang, source) AS tag FROM documents")
def fn_string(spark, sf_dir):
    d = table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source")
    return longs(d.select("doc_id", F.lower(F.substring("text", 1, 20)).alias("head"), F.char_length(F.trim("text")).alias("size"), F.translate("lang", "e", "E").alias("l"), F.concat_ws("-", "lang", "source").alias("tag")), "size")


@query("fn_date", "SELECT o_orderkey, CAST(epoch(date_trunc('month', o_orderdate)) AS BIGINT) AS month, year(o_orderdate) AS y, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def fn_date(spark, sf_dir):
    o = table(spark, sf_dir, "orders", "o_orderkey", "o_orderdate").withColumn("d", F.col("o_orderdate").cast("timestamp"))
    return longs(o.select("o_orderkey", F.unix_timestamp(F.date_trunc("month", "d")).alias("month"), F.year("d").alias("y"), F.datediff("d", F.lit("1992-01-01")).alias("days")), "y", "days")


@query("fn_math", "SELECT event_id, round(sqrt(abs(value)), 6) AS a, round(ln(1 + abs(value)), 6) AS b, round(cos(value), 6) + 0.0 AS c, sign(value)::DOUBLE AS d, greatest(value, 50.0) AS e FROM events")
def fn_math(spark, sf_dir):
    v = F.col("value")
    return rounded(events(spark, sf_dir).select("event_id", F.sqrt(F.abs(v)).alias("a"), F.log1p(F.abs(v)).alias("b"), F.cos(v).alias("c"), F.signum(v).alias("d"), F.greatest(v, F.lit(50.0)).alias("e")), 6, "a", "b", "c")


@query("fn_array", "SELECT vec_id, round(list_max(embedding)::DOUBLE, 6) AS top, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding[1:8], lambda x: x::DOUBLE * x)), 6) AS energy FROM embeddings")
def fn_array(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings", "vec_id", "embedding").withColumn("v", F.col("embedding").cast("array<double>"))
    out = e.select("vec_id", F.array_max("v").alias("top"), F.size(F.filter("v", lambda x: x > 0)).alias("positive"), F.aggregate(F.slice("v", 1, 8), F.lit(0.0), lambda a, x: a + x * x).alias("energy"))
    return rounded(longs(out, "positive"), 6, "top", "energy")


@query("fn_map", "SELECT lang, list_sort(list(DISTINCT source))[1] AS first, count(DISTINCT source) AS n FROM documents GROUP BY lang")
def fn_map(spark, sf_dir):
    m = F.map_from_entries(F.collect_set(F.struct("source", F.lit(1)))).alias("m")
    out = table(spark, sf_dir, "documents", "lang", "source").groupBy("lang").agg(m)
    return longs(out.select("lang", F.array_min(F.map_keys("m")).alias("first"), F.size("m").alias("n")), "n")


@query("fn_json", "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def fn_json(spark, sf_dir):
    return events(spark, sf_dir).select(F.from_json("props", "k long")["k"].alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query("sample_hashed", "SELECT event_id FROM events WHERE (event_id * 7919 + 13) % 10007 < 2000")
def sample_hashed(spark, sf_dir):
    return events(spark, sf_dir).where((F.col("event_id") * 7919 + 13) % 10007 < 2000).select("event_id")


# ---------------------------------------------------------------- streaming


FILES = 8
#: Files of the event streams: by four days of January 2024, one event in ten three files late, or scattered.
IN_ORDER = "greatest(least({days} div 4, 7), 0)"
KINDS = {"ordered": IN_ORDER, "late": f"CASE WHEN event_id % 10 = 0 THEN least({IN_ORDER} + 3, 7) ELSE {IN_ORDER} END", "scattered": "event_id % 8"}
SPLIT: dict[tuple, str] = {}


def split_events(spark, sf_dir, kind):
    """A folder of eight files of `events`, written one after another, as a stream takes them by age."""
    key = (spark.sparkContext.applicationId, sf_dir, kind)
    if key not in SPLIT:
        out = f"{shared_folder(spark)}/events-{uuid.uuid4().hex}"
        rows = table(spark, sf_dir, "events").withColumn("file", F.expr(KINDS[kind].format(days="datediff(to_date(ts), DATE '2024-01-01')")))
        for i in range(FILES):
            rows.where(F.col("file") == i).drop("file").coalesce(1).write.mode("append").parquet(out)
        SPLIT[key] = out
    return SPLIT[key]


def run_stream(spark, sf_dir, build, mode="append", kind="scattered"):
    """Run a stream of `events`, a file a micro-batch, to its end and return what its sink holds."""
    out = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    source = stream_table(spark, split_events(spark, sf_dir, kind), table(spark, sf_dir, "events"), 1)
    built = build(source.withColumn("ts", F.col("ts").cast("timestamp")))

    def sink(batch, batch_id):
        batch.write.mode("overwrite").parquet(f"{out}/out/batch={batch_id}")

    built.writeStream.outputMode(mode).foreachBatch(sink).option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(built.schema.add("batch", "long")).parquet(f"{out}/out")


def whole(df, keys):
    """The last state of each group of an update or complete sink."""
    return df.groupBy(*keys).agg(F.max_by("n", "batch").alias("n"))


@query("stream_tumbling", "SELECT CAST(epoch(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01')) AS BIGINT) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    out = run_stream(spark, sf_dir, lambda s: s.withWatermark("ts", "1 hour").groupBy(F.unix_timestamp(F.window("ts", "1 day")["start"]).alias("start"), "event_type").agg(F.count(F.lit(1)).alias("n")), "update", "ordered")
    return whole(out, ["start", "event_type"])


@query("stream_sliding", "SELECT start, count(*) AS n FROM (SELECT CAST(epoch(time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01')) AS BIGINT) - 21600 * i AS start FROM events, range(4) r(i)) GROUP BY start")
def stream_sliding(spark, sf_dir):
    out = run_stream(spark, sf_dir, lambda s: s.groupBy(F.unix_timestamp(F.window("ts", "1 day", "6 hours")["start"]).alias("start")).agg(F.count(F.lit(1)).alias("n")), "update")
    return whole(out, ["start"])


@query("stream_session", """WITH m AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM m)
SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM s GROUP BY user_id, g""")
def stream_session(spark, sf_dir):
    out = run_stream(spark, sf_dir, lambda s: s.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.unix_timestamp("w.start").alias("start"), "n"), "complete")
    # a complete sink's last batch holds all sessions; earlier ones hold parts that have merged since
    last = out.agg(F.max("batch").alias("last"))
    return out.join(F.broadcast(last), F.col("batch") == F.col("last")).select("user_id", "start", "n")  # one row


@query("stream_dedup", "SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(spark, sf_dir):
    out = run_stream(spark, sf_dir, lambda s: s.unionByName(s).withWatermark("ts", "30 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))
    return out.agg(F.count(F.lit(1)).alias("n"))


@query("stream_static_join", "SELECT r_name, count(*) AS n FROM events JOIN nation ON user_id % 25 = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def stream_static_join(spark, sf_dir):
    where = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    out = run_stream(spark, sf_dir, lambda s: s.join(F.broadcast(where), F.col("user_id") % 25 == F.col("n_nationkey")).select("r_name"))
    return out.groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


DAYS_SQL = "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE))"


@query("stream_late_dropped", f"""WITH e AS (SELECT ts, {KINDS['late'].replace(' div ', ' // ').format(days=DAYS_SQL)} AS file FROM events),
m AS (SELECT file, max(ts) AS top FROM e GROUP BY file),
w AS (SELECT a.file, max(b.top) - INTERVAL 1 HOUR AS mark FROM m a LEFT JOIN m b ON b.file < a.file - 1 GROUP BY a.file)
SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start, count(*) AS n FROM e JOIN w USING (file)
WHERE mark IS NULL OR date_trunc('day', ts) + INTERVAL 1 DAY > mark GROUP BY 1""")
def stream_late_dropped(spark, sf_dir):
    """One event in ten comes three files late; those of days that the watermark has closed are lost.
    A batch judges lateness by the watermark of the batch before it, so by the files before that."""
    out = run_stream(spark, sf_dir, lambda s: s.withWatermark("ts", "1 hour").groupBy(F.unix_timestamp(F.window("ts", "1 day")["start"]).alias("start"), F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("start", "n"), "update", "late")
    return whole(out, ["start"])


@query("stream_stream_join", "SELECT a.user_id, CAST(epoch_us(a.ts) AS BIGINT) AS a, CAST(epoch_us(b.ts) AS BIGINT) AS b FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'purchase' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_stream_join(spark, sf_dir):
    def build(s):
        a = s.where("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("ts").alias("a")).withWatermark("a", "1 hour")
        b = s.where("event_type = 'click'").select("user_id", F.col("ts").alias("b")).withWatermark("b", "1 hour")
        return a.join(b, F.expr("u = user_id AND b >= a AND b <= a + INTERVAL 1 HOUR")).select("user_id", "a", "b")

    return run_stream(spark, sf_dir, build, kind="ordered").select("user_id", F.unix_micros("a").alias("a"), F.unix_micros("b").alias("b"))


@query("source_round_trips", "SELECT k AS kind, count(*) AS n, sum(n_nationkey) ::BIGINT AS keys, sum(length(n_name))::BIGINT AS letters FROM nation, (SELECT unnest(['csv', 'json', 'orc', 'parquet']) AS k) GROUP BY k")
def source_round_trips(spark, sf_dir):
    """A table written in four formats and read again under a stated schema."""
    from streamsel.sources.tables import read_any

    rows, parts = table(spark, sf_dir, "nation", "n_nationkey", "n_name"), None
    for kind in ("csv", "json", "orc", "parquet"):
        out = f"{shared_folder(spark)}/trip-{uuid.uuid4().hex}"
        rows.write.format(kind).save(out)
        back = read_any(spark, out, kind, "n_nationkey int, n_name string")
        one = back.agg(F.count(F.lit(1)).alias("n"), F.sum("n_nationkey").alias("keys"), F.sum(F.length("n_name")).cast("long").alias("letters")).select(F.lit(kind).alias("kind"), "*")
        parts = one if parts is None else parts.unionByName(one)
    return parts


@query("sink_replayed_step", "SELECT r_regionkey::BIGINT AS t, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def sink_replayed_step(spark, sf_dir):
    """Steps written once, one of them again: it is replaced, not doubled."""
    from streamsel.sources.tables import overwrite_steps

    out = f"{shared_folder(spark)}/steps-{uuid.uuid4().hex}"
    rows = table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey").withColumnRenamed("n_regionkey", "t")
    overwrite_steps(rows, out)
    overwrite_steps(rows.where("t = 1"), out)
    return spark.read.parquet(out).groupBy(F.col("t").cast("long").alias("t")).agg(F.count(F.lit(1)).alias("n"))


@query("stream_transform_with_state")
def stream_transform_with_state(spark, sf_dir):
    """A sketch for each language as keyed state, over a file stream of points."""
    from streamsel.queries.base import text_unit
    from streamsel.streaming.engine import keyed_stream

    out = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    points = text_unit(spark, sf_dir, 100).join(table(spark, sf_dir, "documents", "doc_id", "lang"), F.col("point_id") == F.col("doc_id"))
    points.select("point_id", "idx", "val", "lang").coalesce(2).write.parquet(f"{out}/in")
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider, None)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        built = keyed_stream(stream_table(spark, f"{out}/in", spark.read.parquet(f"{out}/in"), 10), "lang", 100, 2, 12)
        query_ = built.writeStream.outputMode("append").format("parquet").option("path", f"{out}/out").option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True).start()
        query_.awaitTermination()
    finally:
        spark.conf.unset(provider) if before is None else spark.conf.set(provider, before)
    return spark.read.parquet(f"{out}/out")


@query("stream_retention")
def stream_retention(spark, sf_dir):
    """Cells that a stream with retention has kept, by step."""
    from streamsel.queries.base import text_unit
    from streamsel.streaming.engine import in_steps, select_stream

    out = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    points = in_steps(text_unit(spark, sf_dir, 200), 500, f"{out}/in")
    select_stream(stream_table(spark, f"{out}/in", points), 200, 4, 24, out, retain=(2, 25)).awaitTermination()
    return spark.read.parquet(f"{out}/cells").groupBy("t").agg(F.count(F.lit(1)).alias("cells"), F.countDistinct("feature_id").alias("features"))


@query("udf_l2_normalize", "SELECT vec_id, round(embedding[1] / sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x))), 5)::DOUBLE + 0.0 AS first FROM embeddings")
def udf_l2_normalize(spark, sf_dir):
    from streamsel.functions.registered import register_functions

    register_functions(spark)
    table(spark, sf_dir, "embeddings", "vec_id", "embedding").createOrReplaceTempView("vectors_of_udf")
    return rounded(spark.sql("SELECT vec_id, l2_normalize_arr(CAST(embedding AS array<double>))[0] AS first FROM vectors_of_udf"), 5, "first")


@query("udaf_fd_sketch")
def udaf_fd_sketch(spark, sf_dir):
    from streamsel.functions.registered import fd_sketch_agg

    e = table(spark, sf_dir, "embeddings").select("label", F.col("embedding").cast("array<double>").alias("v"))
    return e.groupBy("label").agg(fd_sketch_agg("v", F.lit(8)).alias("sketch"))


@query("udtf_select_features")
def udtf_select_features(spark, sf_dir):
    from streamsel.functions.registered import register_functions

    register_functions(spark)
    table(spark, sf_dir, "embeddings").select("label", F.col("embedding").cast("array<double>").alias("val")).createOrReplaceTempView("vectors_of_udtf")
    return spark.sql("SELECT * FROM select_features(TABLE(vectors_of_udtf) PARTITION BY (label), 4, 16)")
