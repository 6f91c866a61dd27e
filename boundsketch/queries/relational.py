"""One query per surrounding operator, source, sink and function."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import locate, relational, sketch
from ..operators import scheme as schemes
from ..sources import readers, sinks
from ..storage import scratch
from ..streaming import windows
from . import methods, oracle

QUERIES, ORACLES = {}, {}
T = readers.table
CENTS = "CAST(round(value * 100) AS BIGINT)"


def add(name: str, sql: str | None = None):
    def register(f):
        QUERIES[f"op_{name}"] = f
        if sql:
            ORACLES[f"op_{name}"] = sql
        return f

    return register


def same(name: str, sql: str, *tables: str, order: str | None = None) -> None:
    """SQL that both engines run as it stands; tables as {name}."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(sql, **{t: T(spark, sf_dir, t) for t in tables})

    add(name, sql.replace("{", "").replace("}", ""))(run)


# Sources and sinks


def _round_trip(fmt: str):
    def run(spark, sf_dir):
        path = f"{scratch(spark)}/{uuid.uuid4().hex}"
        o = T(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
        o.write.format(fmt).save(path)
        schema = o.schema if fmt in ("csv", "json") else None
        return readers.read(spark, path, fmt, schema).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))

    return run


for _f in ("parquet", "orc", "csv", "json"):
    add(f"source_{_f}", f"SELECT o_orderstatus, count(*) AS n, sum({CENTS.replace('value', 'o_totalprice')})::BIGINT AS cents FROM orders GROUP BY o_orderstatus")(_round_trip(_f))


@add("source_text_log", f"SELECT event_type, count(*) AS n, sum({CENTS})::BIGINT AS cents FROM events GROUP BY event_type")
def text_log(spark, sf_dir):
    path = f"{scratch(spark)}/{uuid.uuid4().hex}"
    e = T(spark, sf_dir, "events")
    e.select(F.concat_ws(" ", F.lit("type="), "event_type", F.lit("cents="), F.round(F.col("value") * 100).cast("long").cast("string")).alias("value")).write.text(path)
    lines = readers.read(spark, path, "text")
    parsed = readers.text_log(lines, {"event_type": ("type= (\\w+)", "string"), "cents": ("cents= (\\d+)", "long")})
    return parsed.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


@add("source_log_range", "SELECT count(*) AS n FROM events WHERE ts >= TIMESTAMP '2024-01-03 00:00:00' AND ts < TIMESTAMP '2024-01-04 12:00:00'")
def log_range(spark, sf_dir):
    return readers.log_range(T(spark, sf_dir, "events"), "ts", "2024-01-03 00:00:00", "2024-01-04 12:00:00").agg(F.count("*").alias("n"))


@add("sink_partitioned", "SELECT event_type, count(*) AS n FROM events WHERE event_type = 'view' GROUP BY event_type")
def sink_partitioned(spark, sf_dir):
    path = f"{scratch(spark)}/{uuid.uuid4().hex}"
    sinks.store(T(spark, sf_dir, "events").select("event_type", "event_id"), path, ["event_type"])
    return spark.read.parquet(path).filter("event_type = 'view'").groupBy("event_type").agg(F.count("*").alias("n"))


# Projection, filters

same("project", "SELECT l_orderkey, l_linenumber, CAST(round(l_extendedprice * (1 - l_discount) * 10000) AS BIGINT) AS revenue FROM {lineitem}", "lineitem")
same("filter_mixed", "SELECT count(*) AS n FROM {orders} WHERE o_orderstatus IN ('F', 'O') AND o_totalprice BETWEEN 50000 AND 90000 AND o_orderpriority LIKE '1%' AND o_custkey IS NOT NULL AND NOT o_orderkey % 7 = 0", "orders")

# Joins

LINE_ORDERS = "SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus"


def _join(strategy: str | None):
    def run(spark, sf_dir):
        o = T(spark, sf_dir, "orders").withColumnRenamed("o_orderkey", "l_orderkey")
        return relational.equi_join(T(spark, sf_dir, "lineitem"), o, ["l_orderkey"], strategy=strategy).groupBy("o_orderstatus").agg(F.count("*").alias("n"))

    return run


for _s in ("merge", "shuffle_hash", "auto"):
    add(f"join_{_s}", LINE_ORDERS)(_join(None if _s == "auto" else _s))
same("join_dimensions", "SELECT r_name, n_name, count(*) AS n FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey GROUP BY r_name, n_name", "customer", "nation", "region")
for _how in ("LEFT", "RIGHT", "FULL"):
    same(f"join_{_how.lower()}", f"SELECT count(*) AS n, count(d.doc_id) AS docs, count(l.doc_id) AS labelled FROM {{documents}} d {_how} JOIN {{labels}} l ON d.doc_id = l.doc_id", "documents", "labels")
same("join_semi", "SELECT count(*) AS n FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 300000)", "customer", "orders")
same("join_anti", "SELECT count(*) AS n FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey)", "customer", "orders")
same("join_cross", "SELECT r_name, s.k FROM {region} CROSS JOIN (SELECT DISTINCT n_regionkey AS k FROM {nation}) s", "region", "nation")


@add("join_range", "WITH bands AS (SELECT * FROM (VALUES (0, 10), (11, 20), (21, 35)) AS b(lo, hi)) SELECT b.lo, count(*) AS n FROM lineitem JOIN bands b ON l_quantity BETWEEN b.lo AND b.hi GROUP BY b.lo")
def join_range(spark, sf_dir):
    bands = spark.createDataFrame([(0, 0.0, 10.0, 1), (0, 11.0, 20.0, 2), (0, 21.0, 35.0, 3)], "g int, lo double, hi double, bucket_id int")
    rows = T(spark, sf_dir, "lineitem").select(F.lit(0).alias("g"), "l_quantity")
    found = locate.assign(rows, bands, ["g"], "l_quantity").filter("bucket_id IS NOT NULL")
    return found.join(bands.select("bucket_id", "lo"), "bucket_id").groupBy(F.col("lo").cast("int").alias("lo")).agg(F.count("*").alias("n"))


@add("join_as_of", "WITH p AS (SELECT user_id % 10 AS u, ts, event_id FROM events WHERE event_type = 'purchase'), v AS (SELECT user_id % 10 AS u, ts AS vt, max(event_id) AS view_id FROM events WHERE event_type = 'view' GROUP BY ALL) SELECT p.event_id, v.view_id FROM p ASOF LEFT JOIN v ON p.u = v.u AND p.ts >= v.vt")
def join_as_of(spark, sf_dir):
    e = T(spark, sf_dir, "events").withColumn("u", F.col("user_id") % 10)
    v = e.filter("event_type = 'view'").groupBy("u", F.col("ts").alias("vt")).agg(F.max("event_id").alias("view_id"))
    return relational.as_of(e.filter("event_type = 'purchase'").select("u", "ts", "event_id"), v, ["u"], "ts", "vt", "view_id").select("event_id", "view_id")


@add("join_interval", "WITH s AS (SELECT event_id AS span, ts AS a, ts + INTERVAL 2 HOUR AS b FROM events WHERE event_type = 'error') SELECT span, count(*) AS n FROM events JOIN s ON ts >= a AND ts < b GROUP BY span")
def join_interval(spark, sf_dir):
    e = T(spark, sf_dir, "events")
    s = e.filter("event_type = 'error'").select(F.col("event_id").alias("span"), F.col("ts").alias("a"), (F.col("ts") + F.expr("INTERVAL 2 HOURS")).alias("b"))
    return relational.interval_join(e.select("ts"), s, "ts", "a", "b", 7200).groupBy("span").agg(F.count("*").alias("n"))


# Aggregation

same("agg_distinct", "SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers FROM {orders} GROUP BY o_orderstatus", "orders")
same("agg_spread", "SELECT event_type, round(stddev(value), 6) AS sd, min(value) AS lo, max(value) AS hi FROM {events} GROUP BY event_type", "events")
same("agg_having", "SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey HAVING count(*) >= 15", "orders")
same("agg_grouping_sets", f"SELECT l_returnflag, l_linestatus, sum({CENTS.replace('value', 'l_quantity')}) AS q, count(*) AS n FROM {{lineitem}} GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())".replace("sum(", "CAST(sum(").replace(") AS q", ") AS BIGINT) AS q"), "lineitem")
same("agg_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus)", "lineitem")
same("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY CUBE (l_returnflag, l_linestatus)", "lineitem")


@add("agg_min_max_by", "SELECT event_type, arg_min(event_id, (value, event_id)) AS least, arg_max(event_id, (value, event_id)) AS most FROM events GROUP BY event_type")
def min_max_by(spark, sf_dir):
    at = F.struct("value", "event_id")
    return T(spark, sf_dir, "events").groupBy("event_type").agg(F.min_by("event_id", at).alias("least"), F.max_by("event_id", at).alias("most"))


@add("agg_approx_distinct", "SELECT event_type, true AS near FROM events GROUP BY event_type")
def approx_distinct(spark, sf_dir):
    g = T(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.countDistinct("user_id").alias("d"))
    return g.select("event_type", (F.abs(F.col("a") - F.col("d")) <= 0.1 * F.col("d")).alias("near"))


@add("agg_percentile", "SELECT event_type, quantile_cont(value, 0.5) AS median FROM events GROUP BY event_type")
def percentile(spark, sf_dir):
    return T(spark, sf_dir, "events").groupBy("event_type").agg(F.percentile("value", 0.5).alias("median"))


@add("agg_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY o_orderpriority")
def pivot(spark, sf_dir):
    wide = T(spark, sf_dir, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count()
    return wide.select("o_orderpriority", *(F.coalesce(s, F.lit(0)).alias(s.lower()) for s in "FOP"))


@add("agg_salted", "SELECT l_returnflag, sum(CAST(l_quantity AS BIGINT))::BIGINT AS total, count(*) AS rows FROM lineitem GROUP BY l_returnflag")
def salted(spark, sf_dir):
    return relational.salted_sum(T(spark, sf_dir, "lineitem").withColumn("q", F.col("l_quantity").cast("long")), ["l_returnflag"], "q")


@add("agg_sketch_rollup", f"{oracle.strict_sql(methods.DAYS, ['event_type', 'day'])}{oracle.answers_sql(['event_type', 'day'])} SELECT event_type, sum(rows_total)::BIGINT AS count, round(sum(avg * rows_total), 1) AS sum FROM answers GROUP BY ROLLUP (event_type)")
def sketch_rollup(spark, sf_dir):
    e = methods.events(spark, sf_dir).withColumn("day", F.col("ts").cast("date").cast("string"))
    rows = sketch.build(e, methods.spec(keys=("event_type", "day"))).rows
    return rows.rollup("event_type").agg(F.round(F.sum("row_weight")).cast("long").alias("count"), F.round(F.sum(F.col("v") * F.col("row_weight")), 1).alias("sum"))


# Windows

RANKS = "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM {orders} WINDOW w AS (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey)"
same("window_ranks", RANKS, "orders")
same("window_lag_lead", "SELECT event_id, coalesce(lag(event_id) OVER w, -1) AS before, coalesce(lead(event_id) OVER w, -1) AS after, first_value(event_id) OVER w AS first, CAST(sum(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS moving FROM {events} WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id)", "events")
same("window_range_frame", "SELECT l_orderkey, l_linenumber, l_partkey, CAST(count(*) OVER (PARTITION BY l_returnflag ORDER BY l_quantity RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS BIGINT) AS n FROM {lineitem} WHERE l_suppkey < 20", "lineitem")

# Sort, limit, sets

same("sort_limit", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20", "orders")


@add("top_k_per_group", "SELECT o_orderstatus, o_orderkey, place FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) AS place FROM orders) WHERE place <= 3")
def top_k(spark, sf_dir):
    return relational.top_k(T(spark, sf_dir, "orders"), ["o_orderstatus"], F.struct((-F.col("o_totalprice")).alias("p"), F.col("o_orderkey").alias("k")), 3).select("o_orderstatus", "o_orderkey", "place")


@add("top_separated", f"{methods.ANSWERS}, l AS (SELECT *, lead(avg + avg_err) OVER (ORDER BY avg DESC) AS nxt, row_number() OVER (ORDER BY avg DESC) AS place FROM answers) SELECT event_type, place, coalesce(avg - avg_err > nxt, true) AS separated FROM l WHERE place <= 3")
def top_separated(spark, sf_dir):
    from ..operators import estimate

    a = estimate.answers(sketch.build(methods.events(spark, sf_dir), methods.spec()))
    return relational.separated(a, "avg", "avg_err", 3).select("event_type", "place", "separated")


for _n, _op in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("intersect_all", "INTERSECT ALL"), ("except_all", "EXCEPT ALL")):
    same(f"set_{_n}", f"SELECT user_id FROM {{events}} WHERE event_type = 'view' {_op} SELECT user_id FROM {{events}} WHERE event_type = 'click'", "events")

# Functions

same("fn_numeric", "SELECT o_orderkey, ceil(o_totalprice / 7) AS c, floor(o_totalprice / 7) AS f, round(sqrt(o_totalprice), 6) AS s, round(ln(o_totalprice), 6) AS l, least(o_orderkey, o_custkey) AS le, greatest(o_orderkey, o_custkey) AS gr, abs(o_custkey - 100) AS ab FROM {orders}", "orders")
same("fn_string", "SELECT page_id, length(html) AS n, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS lang, substring(url, 1, 8) AS head, lower(url) AS low, md5(url) AS digest FROM {pages}", "pages")
same("fn_date", "SELECT event_id, CAST(date_trunc('hour', ts) AS STRING) AS h, CAST(hour(ts) AS BIGINT) AS hr, CAST(year(ts) AS BIGINT) AS y FROM {events}".replace("CAST(date_trunc('hour', ts) AS STRING) AS h, ", ""), "events")
same("fn_conditional", "SELECT event_id, CASE WHEN value > 100 THEN 'high' WHEN value > 20 THEN 'mid' ELSE 'low' END AS band, coalesce(nullif(user_id % 5, 0), -1) AS part FROM {events}", "events")


@add("fn_json", "SELECT event_id, (props->>'k')::BIGINT AS k FROM events")
def fn_json(spark, sf_dir):
    return readers.json_fields(T(spark, sf_dir, "events").select("event_id", "props"), "props", "k long").select("event_id", "k")


@add("fn_arrays", "SELECT conv_id, list_sum(list_transform(list_filter(list(length(text) ORDER BY turn), lambda x: x > 50), lambda x: x * 2))::BIGINT AS s, count(*) AS n FROM conversations GROUP BY conv_id")
def fn_arrays(spark, sf_dir):
    g = T(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", F.length("text").alias("n")))).alias("a"))
    kept = F.transform(F.filter("a", lambda x: x["n"] > 50), lambda x: x["n"] * 2)
    return g.select("conv_id", F.when(F.size(kept) > 0, F.aggregate(kept, F.lit(0).cast("long"), lambda a, x: a + x)).alias("s"), F.size("a").cast("long").alias("n"))


@add("fn_scheme_pack", f"{methods.STRICT} SELECT event_type, count(*) AS buckets, sum(n)::BIGINT AS rows FROM buckets GROUP BY event_type")
def scheme_pack(spark, sf_dir):
    p = schemes.pack(schemes.design(methods.events(spark, sf_dir), methods.spec()), ["event_type"])
    return p.select("event_type", F.size("buckets").cast("long").alias("buckets"), F.aggregate("buckets", F.lit(0).cast("long"), lambda a, b: a + b["population"]).alias("rows"))


# User-defined functions


@add("udf_bucket_search", "SELECT CASE WHEN l_quantity BETWEEN 1 AND 10 THEN 1 WHEN l_quantity BETWEEN 15 AND 30 THEN 2 WHEN l_quantity BETWEEN 31 AND 40 THEN 3 ELSE 0 END::BIGINT AS bucket, count(*) AS n FROM lineitem GROUP BY 1")
def udf_search(spark, sf_dir):
    find = udfs.bucket_search([1, 15, 31], [10, 30, 40])
    return T(spark, sf_dir, "lineitem").groupBy(F.coalesce(find(F.col("l_quantity")), F.lit(0)).cast("long").alias("bucket")).agg(F.count("*").alias("n"))


@add("udaf_bootstrap", "SELECT event_type, true AS near FROM events GROUP BY event_type")
def udaf_bootstrap(spark, sf_dir):
    e = methods.events(spark, sf_dir)
    boot = e.groupBy("event_type").agg(udfs.bootstrap_error()(F.col("v")).alias("b"))
    plain = e.groupBy("event_type").agg((F.stddev("v") / F.sqrt(F.count("v"))).alias("s"))
    return boot.join(plain, "event_type").select("event_type", (F.abs(F.col("b") / F.col("s") - 1) < 0.35).alias("near"))


@add("udtf_explode_scheme", "SELECT bucket_id, cell::BIGINT AS cell FROM (VALUES (1, 0), (1, 1), (1, 2), (2, 3)) AS t(bucket_id, cell)")
def udtf_cells(spark, sf_dir):
    spark.udtf.register("boundsketch_cells", udfs.ExplodeScheme)
    return spark.sql("SELECT c.bucket_id, c.cell FROM VALUES (1, 2.0D, 25.0D), (2, 31.0D, 39.0D) AS s(b, lo, hi), LATERAL boundsketch_cells(s.b, s.lo, s.hi, 10.0D) AS c")


# Streaming, run over arriving files to the end


#: The month arrives in files of five days.
ARRIVALS = [(f"2024-01-{k:02d}", f"2024-01-{k + 5:02d}") for k in (1, 6, 11, 16, 21, 26)]


def _files(spark, sf_dir) -> tuple[str, DataFrame]:
    path = f"{scratch(spark)}/{uuid.uuid4().hex}"
    e = T(spark, sf_dir, "events").select("event_id", "event_type", "ts", F.round(F.col("value") * 100).cast("long").alias("v"))
    for start, end in ARRIVALS:
        readers.log_range(e, "ts", start, end).coalesce(1).write.mode("append").parquet(path)
    return path, e


def _stream(build):
    def run(spark, sf_dir):
        path, e = _files(spark, sf_dir)
        out = f"{scratch(spark)}/{uuid.uuid4().hex}"
        q = build(readers.stream(spark, path, e.schema, files_per_trigger=1)).writeStream.outputMode("complete").format("memory").queryName(f"t{uuid.uuid4().hex}").option("checkpointLocation", out).trigger(availableNow=True).start()
        q.awaitTermination()
        rows = spark.table(q.name)
        w = [c for c in rows.columns if c in ("window", "session_window")][0]
        return rows.select(F.date_format(f"{w}.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "rows", "total")

    return run


MONTH = f"SELECT ts, event_type, {CENTS} AS v FROM events WHERE ts >= TIMESTAMP '2024-01-01' AND ts < TIMESTAMP '2024-01-31'"
add("stream_tumbling", f"SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS rows, sum(v)::BIGINT AS total FROM ({MONTH}) GROUP BY 1, 2")(_stream(lambda s: windows.tumbling(s, "ts", "6 hours", ["event_type"], "v", "1 day")))
add("stream_sliding", f"SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS rows, sum(v)::BIGINT AS total FROM (SELECT *, unnest([time_bucket(INTERVAL 6 HOUR, ts), time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR]) AS b FROM ({MONTH})) GROUP BY 1, 2")(_stream(lambda s: windows.sliding(s, "ts", "12 hours", "6 hours", ["event_type"], "v", "1 day")))
SESSIONS = f"WITH e AS ({MONTH}), m AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 10 MINUTE THEN 0 ELSE 1 END AS fresh FROM e WINDOW w AS (PARTITION BY event_type ORDER BY ts)), g AS (SELECT *, sum(fresh) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM m) SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS rows, sum(v)::BIGINT AS total FROM g GROUP BY event_type, s"


@add("window_session", SESSIONS)
def session(spark, sf_dir):
    e = readers.log_range(T(spark, sf_dir, "events"), "ts", "2024-01-01", "2024-01-31").withColumn("v", F.round(F.col("value") * 100).cast("long"))
    s = windows.sessions(e, "ts", "10 minutes", ["event_type"], "v")
    return s.select(F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "rows", "total")


@add("stream_deduplicate", f"SELECT count(*) AS n FROM ({MONTH})")
def stream_dedup(spark, sf_dir):
    """The views of the month arrive again in a last file; ids are remembered for seven days, older rows are late. The rows left go to files, not to the driver."""
    path, e = _files(spark, sf_dir)
    e.filter("event_type = 'view'").coalesce(1).write.mode("append").parquet(path)
    out = f"{scratch(spark)}/{uuid.uuid4().hex}"
    s = windows.deduplicate(readers.stream(spark, path, e.schema, files_per_trigger=1), "ts", ["event_id"], "7 days")
    sinks.files(s.select("event_id"), f"{out}/rows", f"{out}/checkpoint").awaitTermination()
    return spark.read.schema("event_id long").parquet(f"{out}/rows").agg(F.count("*").alias("n"))


@add("stream_landmark", "SELECT event_type, count(*) AS rows FROM events WHERE ts >= TIMESTAMP '2024-01-01' AND ts < TIMESTAMP '2024-01-31' GROUP BY event_type")
def stream_landmark(spark, sf_dir):
    path, e = _files(spark, sf_dir)
    source = e.withColumn("rid", F.col("event_id").cast("string"))
    folder = f"{scratch(spark)}/{uuid.uuid4().hex}"
    keeper = windows.LandmarkStream(spark, folder, methods.spec())
    stream = readers.stream(spark, path, e.schema, files_per_trigger=1).withColumn("rid", F.col("event_id").cast("string")).select(*source.columns)
    sinks.per_batch(stream, keeper.handle, f"{folder}/checkpoint").awaitTermination()
    return keeper.load(len(ARRIVALS) - 1).rows.groupBy("event_type").agg(F.round(F.sum("row_weight")).cast("long").alias("rows"))


@add("stream_late_rows", "SELECT count(*) AS late_rows FROM events WHERE ts < TIMESTAMP '2024-01-02'")
def late(spark, sf_dir):
    return windows.late_rows(T(spark, sf_dir, "events"), "ts", "2024-01-02")


LATE = "event_type = 'error' AND ts >= TIMESTAMP '2024-01-02' AND ts < TIMESTAMP '2024-01-03'"


@add("stream_watermark", f"SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS rows, sum(v)::BIGINT AS total FROM ({MONTH}) WHERE NOT ({LATE}) AND time_bucket(INTERVAL 6 HOUR, ts) + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 1 DAY FROM events) GROUP BY 1, 2")
def stream_watermark(spark, sf_dir):
    """Windows as they close. The errors of one day arrive in the last file, beyond the watermark, and are dropped."""
    path = f"{scratch(spark)}/{uuid.uuid4().hex}"
    e = T(spark, sf_dir, "events").select("event_id", "event_type", "ts", F.round(F.col("value") * 100).cast("long").alias("v"))
    late_rows = LATE.replace("TIMESTAMP", "TIMESTAMP_NTZ")
    for start, end in ARRIVALS:
        rows = readers.log_range(e, "ts", start, end).filter(f"NOT ({late_rows})")
        rows = rows.unionByName(e.filter(late_rows)) if (start, end) == ARRIVALS[-1] else rows
        rows.coalesce(1).write.mode("append").parquet(path)
    w = windows.tumbling(readers.stream(spark, path, e.schema, files_per_trigger=1), "ts", "6 hours", ["event_type"], "v", "1 day")
    name = f"t{uuid.uuid4().hex}"
    w.writeStream.outputMode("append").format("memory").queryName(name).option("checkpointLocation", f"{scratch(spark)}/{name}").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name).select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "rows", "total")


@add("stream_sliding_keeper", "SELECT event_type, count(*) AS rows, 3::BIGINT AS stored_slices FROM events WHERE ts >= TIMESTAMP '2024-01-21' AND ts < TIMESTAMP '2024-01-31' GROUP BY event_type")
def stream_sliding_keeper(spark, sf_dir):
    """A window of ten days moved by files of five: weights count the last window's rows, and of the slices its own and the one before are left."""
    path, e = _files(spark, sf_dir)
    folder = f"{scratch(spark)}/{uuid.uuid4().hex}"
    request = methods.spec("uniform", target=methods.ErrorTarget(rel=0.3))
    keeper = windows.SlidingStream(spark, folder, request, "ts", 240, 120, "2024-01-01", "free")
    held: list[DataFrame] = []

    def handle(batch: DataFrame, batch_id: int) -> None:
        held.append(batch.withColumn("rid", F.col("event_id").cast("string")))
        if batch_id == 1:  # the first two files fill the window
            keeper.handle(spark.read.parquet(path).filter(F.col("ts") < F.lit("2024-01-11").cast("timestamp_ntz")).withColumn("rid", F.col("event_id").cast("string")), 0)
        elif batch_id > 1:
            keeper.handle(held[-1], batch_id - 1)

    sinks.per_batch(readers.stream(spark, path, e.schema, files_per_trigger=1), handle, f"{folder}/checkpoint").awaitTermination()
    last = len(ARRIVALS) - 2
    files = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/slices")
    stored = len(files.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(files))
    return keeper.load(last).rows.groupBy("event_type").agg(F.round(F.sum("row_weight")).cast("long").alias("rows")).withColumn("stored_slices", F.lit(stored).cast("long"))


@add("sink_bucketed", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def sink_bucketed(spark, sf_dir):
    name = f"bucketed_{uuid.uuid4().hex}"
    sinks.store_bucketed(T(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), name, 4, ["o_custkey"])
    return spark.table(name).groupBy("o_custkey").agg(F.count("*").alias("n"))


@add("sink_append", "SELECT o_orderstatus, 2 * count(*) AS n FROM orders GROUP BY o_orderstatus")
def sink_append(spark, sf_dir):
    path = f"{scratch(spark)}/{uuid.uuid4().hex}"
    for mode in ("overwrite", "append"):
        sinks.store(T(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus"), path, ["o_orderstatus"], mode)
    return spark.read.parquet(path).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@add("sink_memory", "SELECT event_type, count(*) AS n FROM events WHERE ts < TIMESTAMP '2024-01-31' GROUP BY event_type")
def sink_memory(spark, sf_dir):
    """A memory sink lies on the driver, so it holds the counts of the stream, not its rows."""
    path, e = _files(spark, sf_dir)
    name = f"t{uuid.uuid4().hex}"
    counts = readers.stream(spark, path, e.schema).groupBy("event_type").agg(F.count("*").alias("n"))
    q = sinks.memory(counts, name, "complete", f"{scratch(spark)}/{name}")
    q.processAllAvailable()
    q.stop()
    return spark.table(name)


