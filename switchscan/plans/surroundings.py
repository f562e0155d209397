"""Operators around the methods, each on the given tables with its DuckDB twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.functions import power
from switchscan.operators.joins import asof_join, band_join
from switchscan.sources import fixtures as fx
from switchscan.sources.fixtures import table
from switchscan.sources.scratch import folder

QUERIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}
_K = "CAST(regexp_extract(props, '([0-9]+)', 1) AS BIGINT)"


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = (f, sql)
        return f

    return keep


def ev(s, d):
    return table(s, d, "events").withColumn("k", F.regexp_extract("props", "([0-9]+)", 1).cast("long"))


EV = f"(SELECT *, {_K} AS k FROM events)"

# -- scans, filters, projections
add("scan_pruned", "SELECT event_id, value FROM events WHERE event_id BETWEEN 100 AND 399")(lambda s, d: table(s, d, "events").where(F.col("event_id").between(100, 399)).select("event_id", "value"))
add("filter_idrange", "SELECT event_id FROM events WHERE event_id >= 20 * 7 AND event_id < 20 * 9")(lambda s, d: table(s, d, "events").where("event_id >= 140 and event_id < 180").select("event_id"))
add("filter_complete", "SELECT event_id // 7 AS w, count(*) AS n FROM events GROUP BY 1 HAVING count(*) = 7")(lambda s, d: table(s, d, "events").groupBy(F.expr("event_id div 7").alias("w")).agg(F.count("*").alias("n")).where("n = 7"))
add("filter_nullsafe", "SELECT count(*) AS n FROM orders WHERE o_orderstatus IS NOT DISTINCT FROM 'F'")(lambda s, d: table(s, d, "orders").where(F.col("o_orderstatus").eqNullSafe("F")).agg(F.count("*").alias("n")))
add("filter_in_like", "SELECT event_id FROM events WHERE event_type IN ('click', 'error') AND event_type LIKE '%r%'")(lambda s, d: table(s, d, "events").where(F.col("event_type").isin("click", "error") & F.col("event_type").like("%r%")).select("event_id"))
add("project_case", "SELECT event_id, CASE WHEN value > 100 THEN 'high' WHEN value > 50 THEN 'mid' ELSE 'low' END AS level FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.when(F.col("value") > 100, "high").when(F.col("value") > 50, "mid").otherwise("low").alias("level"))
)
add("try_functions", f"SELECT event_id, TRY_CAST(event_type AS BIGINT) AS broken, CASE WHEN k <> 0 THEN value / k > 1.5 END AS steep FROM {EV}")(
    lambda s, d: ev(s, d).select("event_id", F.col("event_type").try_cast("long").alias("broken"), (F.try_divide("value", F.col("k").cast("double")) > 1.5).alias("steep"))
)


def _round_trip(fmt: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        path = folder(s, f"trip-{fmt}")
        rows = table(s, d, "events").select("event_id", "event_type", "value")
        rows.write.format(fmt).save(path)
        return s.read.schema(rows.schema).format(fmt).load(path)

    return run


for _f in ("csv", "json", "orc"):
    add(f"roundtrip_{_f}", "SELECT event_id, event_type, value FROM events")(_round_trip(_f))


def _text(s: SparkSession, d: str) -> DataFrame:
    """One line an event, as text, and its fields again."""
    path = folder(s, "trip-text")
    table(s, d, "events").select(F.concat_ws("\t", F.col("event_id").cast("string"), "event_type").alias("value")).write.text(path)
    part = lambda k: F.split_part("value", F.lit("\t"), F.lit(k))
    return s.read.text(path).select(part(1).cast("long").alias("event_id"), part(2).alias("event_type"))


add("roundtrip_text", "SELECT event_id, event_type FROM events")(_text)


def _layout(s: SparkSession, d: str) -> DataFrame:
    from switchscan.sources.meter import read_meter, write_layout

    path = folder(s, "layout")
    write_layout(fx.windows(s, d, meters=4), path, samples=fx.samples_of)
    return read_meter(s, path).where(F.col("i").between(10_000, 12_999)).groupBy("meter_id").agg(F.count("*").alias("n"), F.sum("c").alias("sum_c"))


add("layout_write", f"SELECT meter_id, count(*) AS n, sum(c) AS sum_c FROM ({fx.waveform_sql(meters=4)}) WHERE i BETWEEN 10000 AND 12999 GROUP BY 1")(_layout)


def _pulled(s: SparkSession, d: str) -> DataFrame:
    """Batches through the pull source into Parquet, then read. The file of requests is written by one task, where the source reads it."""
    from switchscan.sources.meter import BatchPullSource, to_json_batches

    s.dataSource.register(BatchPullSource)
    base = folder(s, "pulled")
    line = F.to_json(F.struct("meter_id", F.from_json("payload", "array<struct<i:bigint,v:double,c:double>>").alias("payload")))
    to_json_batches(fx.direct_events(s, d)).orderBy("batch").coalesce(1).select(line.alias("value")).write.text(f"{base}/batches")
    name = s._jvm.org.apache.hadoop.fs.Path(f"{base}/batches/part-*")
    path = name.getFileSystem(s._jsc.hadoopConfiguration()).globStatus(name)[0].getPath().toUri().getPath()
    stream = s.readStream.format("meter_batches").option("path", path).option("batchesPerTrigger", 64).option("prefetch", 64).load()
    query = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").start()
    query.processAllAvailable()
    query.stop()
    return s.read.parquet(f"{base}/out").agg(F.count("*").alias("n"), F.sum("v").alias("sum_v"))


add("stream_pull", f"SELECT count(*) AS n, sum(v) AS sum_v FROM ({fx.DIRECT_EVENTS})")(_pulled)


def _stream_files(s: SparkSession, d: str) -> DataFrame:
    base = folder(s, "files")
    rows = table(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type", "value")
    rows.repartition(3).write.parquet(f"{base}/in")
    stream = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 2).parquet(f"{base}/in")
    query = stream.where("value > 50").writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return s.read.parquet(f"{base}/out").groupBy("event_type").agg(F.count("*").alias("n"))


add("stream_files", "SELECT event_type, count(*) AS n FROM events WHERE value > 50 GROUP BY 1")(_stream_files)


def _stream_windows(s: SparkSession, d: str) -> DataFrame:
    """Tumbling counts of live samples, complete mode through foreachBatch."""
    base = folder(s, "windows")
    rows = table(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    rows.write.parquet(f"{base}/in")
    counts = s.readStream.schema(rows.schema).parquet(f"{base}/in").groupBy(F.window("ts", "1 hour").alias("win")).agg(F.count("*").alias("n"))
    query = counts.writeStream.outputMode("complete").foreachBatch(lambda df, k: df.write.mode("overwrite").parquet(f"{base}/out")).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return s.read.parquet(f"{base}/out").select(F.unix_seconds("win.start").alias("start_s"), "n")


add("stream_windows", "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start_s, count(*) AS n FROM events GROUP BY 1")(_stream_windows)

def _ended(s: SparkSession, rows: DataFrame, build: Callable[[DataFrame], DataFrame], name: str, pieces: int = 1) -> DataFrame:
    """What a stream of ``rows`` (with ``ts``), in one file after the other, has put out when all is read."""
    base = folder(s, name)
    rows.repartitionByRange(pieces, "ts").sortWithinPartitions("ts").write.parquet(f"{base}/in")
    stream = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", pieces).parquet(f"{base}/in")
    query = build(stream).writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return s.read.parquet(f"{base}/out")


def _timed(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events").select((F.col("user_id") % 4).cast("int").alias("meter_id"), F.col("event_id").alias("i"), F.col("value").alias("v"), F.lit(1.0).alias("c"), F.col("ts").cast("timestamp").alias("ts"))


_TIMED = "(SELECT CAST(user_id % 4 AS INTEGER) AS meter_id, event_id AS i, value AS v, epoch_us(ts) AS us FROM events)"
_HOUR = 3_600_000_000


def _watermarked(width: str, slide: str | None):
    from switchscan.streaming.live import windowed_power

    def run(s: SparkSession, d: str) -> DataFrame:
        out = _ended(s, _timed(s, d), lambda df: windowed_power(df, width, slide, "2 hours"), "watermark")
        return out.select("meter_id", F.unix_micros("win.start").alias("start_us"), "n", F.round("svc", 4).alias("svc"))

    return run


# windows that end by the watermark, two hours before the latest sample, are put out
_CLOSED = f"WHERE start_us + {_HOUR} <= (SELECT max(epoch_us(ts)) FROM events) - 2 * {_HOUR}"
add("stream_watermark", f"SELECT * FROM (SELECT meter_id, us // {_HOUR} * {_HOUR} AS start_us, count(*) AS n, round(sum(v), 4) AS svc FROM {_TIMED} GROUP BY ALL) {_CLOSED}")(_watermarked("1 hour", None))
add(
    "stream_sliding",
    f"SELECT * FROM (SELECT meter_id, (us // ({_HOUR} // 2) - k) * ({_HOUR} // 2) AS start_us, count(*) AS n, round(sum(v), 4) AS svc FROM {_TIMED}, (SELECT unnest([0, 1]) AS k) GROUP BY ALL) {_CLOSED}",
)(_watermarked("1 hour", "30 minutes"))


def _sessions(s: SparkSession, d: str) -> DataFrame:
    from switchscan.streaming.live import bursts

    out = _ended(s, _timed(s, d), lambda df: bursts(df, "10 minutes", "2 hours"), "sessions")
    return out.select("meter_id", F.unix_micros("win.start").alias("start_us"), F.unix_micros("win.end").alias("end_us"), "n")


add(
    "stream_sessions",
    f"""SELECT meter_id, min(us) AS start_us, max(us) + {_HOUR // 6} AS end_us, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY meter_id ORDER BY us, i) AS g FROM
 (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY meter_id ORDER BY us, i) < {_HOUR // 6} THEN 0 ELSE 1 END AS fresh FROM {_TIMED})) GROUP BY meter_id, g
 HAVING max(us) + {_HOUR // 6} <= (SELECT max(epoch_us(ts)) FROM events) - 2 * {_HOUR}""",
)(_sessions)


def _delivered_twice(s: SparkSession, d: str) -> DataFrame:
    """Every third sample comes a second time."""
    from switchscan.streaming.live import distinct_samples

    rows = _timed(s, d)
    twice = rows.unionByName(rows.where("i % 3 = 0"))
    return _ended(s, twice, distinct_samples, "distinct", 3).groupBy("meter_id").agg(F.count("*").alias("n"), F.count_distinct("i").alias("n_distinct"))


add("stream_dedup", f"SELECT meter_id, count(*) AS n, count(*) AS n_distinct FROM {_TIMED} GROUP BY 1")(_delivered_twice)


def _memory_sink(s: SparkSession, d: str) -> DataFrame:
    """Update mode into a table in the driver's memory, of one row a key and change; the last row of a key counts."""
    import uuid

    base, name = folder(s, "memory"), f"sink_{uuid.uuid4().hex}"
    _timed(s, d).repartitionByRange(3, "ts").write.parquet(f"{base}/in")
    counts = s.readStream.schema(_timed(s, d).schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in").groupBy("meter_id").agg(F.count("*").alias("n"))
    query = counts.writeStream.format("memory").queryName(name).outputMode("update").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return s.table(name).groupBy("meter_id").agg(F.max("n").alias("n"))


add("sink_memory", f"SELECT meter_id, count(*) AS n FROM {_TIMED} GROUP BY 1")(_memory_sink)


def _rate(s: SparkSession, d: str) -> DataFrame:
    """The events as a stream of an even rate: as many to each micro-batch, in the order of their ids."""
    base = folder(s, "rate")
    rows = _timed(s, d).select("meter_id", "i", "v")
    rows.repartitionByRange(8, "i").write.parquet(f"{base}/in")
    stream = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    query = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return s.read.parquet(f"{base}/out").groupBy("meter_id").agg(F.count("*").alias("n"), F.sum("i").alias("sum_i"), F.max("v").alias("max_v"))


add("stream_rate", f"SELECT meter_id, count(*) AS n, CAST(sum(i) AS BIGINT) AS sum_i, max(v) AS max_v FROM {_TIMED} GROUP BY 1")(_rate)


def _with_static(s: SparkSession, d: str) -> DataFrame:
    """Live samples with a fixed table."""
    nations = table(s, d, "nation").select(F.col("n_nationkey").alias("k"), "n_name")
    join = lambda df: df.withColumn("k", (F.col("i") % 30).cast("int")).join(F.broadcast(nations), "k").select("n_name", "i")
    return _ended(s, _timed(s, d), join, "static").groupBy("n_name").agg(F.count("*").alias("n"))


add("stream_static_join", "SELECT n_name, count(*) AS n FROM events JOIN nation ON event_id % 30 = n_nationkey GROUP BY 1")(_with_static)


def _answers(s: SparkSession, d: str) -> DataFrame:
    """Two streams: each view of a user with the purchases of the hour after it, as requests with their answers."""

    def build(df: DataFrame) -> DataFrame:
        return df.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("event_id").alias("request"), F.col("ts").alias("sent")).withWatermark("sent", "2 hours")

    rows = table(s, d, "events").select("user_id", "event_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    base = folder(s, "answers")
    rows.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("answer"), F.col("ts").alias("received")).coalesce(1).write.parquet(f"{base}/answers")
    schema = "user_id long, answer long, received timestamp"
    answers = s.readStream.schema(schema).parquet(f"{base}/answers").withWatermark("received", "2 hours")
    within = F.expr("user_id = u AND received >= sent AND received <= sent + INTERVAL 1 HOUR")
    return _ended(s, rows, lambda df: build(df).join(answers, within).select("request", "answer"), "requests")


add("stream_stream_join", "SELECT v.event_id AS request, p.event_id AS answer FROM events v JOIN events p ON v.event_type = 'view' AND p.event_type = 'purchase' AND v.user_id = p.user_id AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR")(_answers)

# -- joins
_LO = "lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey"


def _lo(s, d, hint=None):
    o = table(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderstatus")
    return table(s, d, "lineitem").select("l_orderkey", "l_quantity").join(o.hint(hint) if hint else o, "l_orderkey").groupBy("o_orderstatus").agg(F.sum("l_quantity").alias("qty"))


for _n, _h in {"join_inner": None, "join_merge": "merge", "join_shuffle_hash": "shuffle_hash"}.items():
    add(_n, f"SELECT o_orderstatus, sum(l_quantity) AS qty FROM {_LO} GROUP BY 1")(lambda s, d, h=_h: _lo(s, d, h))
add("join_broadcast", "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")(
    lambda s, d: table(s, d, "supplier").join(F.broadcast(table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))
)
add("join_left_spine", "SELECT w, coalesce(n, 0) AS n FROM (SELECT unnest(generate_series(0, 99)) AS w) LEFT JOIN (SELECT user_id AS w, count(*) AS n FROM events GROUP BY 1) USING (w)")(
    lambda s, d: s.range(100).withColumnRenamed("id", "w").join(table(s, d, "events").groupBy(F.col("user_id").alias("w")).agg(F.count("*").alias("n")), "w", "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))
)
add("join_full", "SELECT k, a.n AS n_a, b.n AS n_b FROM (SELECT user_id % 7 AS k, count(*) AS n FROM events WHERE user_id % 7 < 5 GROUP BY 1) a FULL JOIN (SELECT user_id % 7 AS k, count(*) AS n FROM events WHERE user_id % 7 > 2 GROUP BY 1) b USING (k)")(
    lambda s, d: (lambda e: e.where("k < 5").groupBy("k").agg(F.count("*").alias("n_a")).join(e.where("k > 2").groupBy("k").agg(F.count("*").alias("n_b")), "k", "full"))(table(s, d, "events").select((F.col("user_id") % 7).alias("k")))
)
add("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")(lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
add("join_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL)")(lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"))
add("join_band", "SELECT l.event_id, r.event_id AS other FROM events l JOIN events r ON l.user_id = r.user_id AND l.event_id <> r.event_id AND abs(l.event_id - r.event_id) <= 20")(
    lambda s, d: (lambda e: band_join(e, e.withColumnRenamed("event_id", "other"), "event_id", "other", 20, "user_id").where("event_id <> other").select("event_id", "other"))(table(s, d, "events").select("event_id", "user_id"))
)
def _windows(s: SparkSession, d: str) -> DataFrame:
    n = fx.schedule(s, d).groupBy("meter_id").agg((F.count("*") * fx.GAP + fx.GAP).alias("n"))
    return n.select("meter_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("w"))


add(
    "join_asof",
    f"SELECT l.w, max_by(t.appliance, t.w0 * 1000 + t.toggle) AS appliance FROM (SELECT unnest(generate_series(0, (SELECT count(*) FROM supplier) * {fx.GAP} + {fx.GAP - 1})) AS w) l JOIN ({fx.schedule_sql()}) t ON t.w0 <= l.w GROUP BY 1",
)(
    lambda s, d: asof_join(
        _windows(s, d), fx.schedule(s, d).groupBy("meter_id", F.col("w0").alias("w")).agg(F.max_by("appliance", "toggle").alias("appliance")), "w", "meter_id"
    ).where("appliance is not null").select("w", "appliance")
)
add("join_theta", f"SELECT t.toggle, count(*) AS later FROM ({fx.schedule_sql()}) t JOIN ({fx.schedule_sql()}) u ON t.w0 < u.w0 GROUP BY 1")(
    lambda s, d: (lambda t: t.select("toggle", "w0").join(F.broadcast(t.select(F.col("w0").alias("u0"))), F.col("w0") < F.col("u0")).groupBy("toggle").agg(F.count("*").alias("later")))(fx.schedule(s, d))
)
add("join_cross", "SELECT r_name, n_name FROM region, nation")(lambda s, d: table(s, d, "region").select("r_name").crossJoin(F.broadcast(table(s, d, "nation").select("n_name"))))
add("join_self", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")(
    lambda s, d: (lambda n: n.select("n_regionkey", F.col("n_nationkey").alias("a")).join(n.select("n_regionkey", F.col("n_nationkey").alias("b")), "n_regionkey").where("a < b").select("a", "b"))(table(s, d, "nation"))
)

# -- aggregation
add("agg_basic", "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total, round(avg(value), 6) AS mean, min(value) AS least, max(value) AS most, round(stddev_samp(value), 6) AS sd, round(var_samp(value), 4) AS var FROM events GROUP BY 1")(
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("least"), F.max("value").alias("most"), F.round(F.stddev_samp("value"), 6).alias("sd"), F.round(F.var_samp("value"), 4).alias("var"))
)
add("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users")))
add("agg_approx_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, true AS within FROM events GROUP BY 1")(
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.02).alias("about"))
    .select("event_type", "users", (F.abs(F.col("about") - F.col("users")) <= 0.06 * F.col("users")).alias("within"))
)
add("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.99), 6) AS p99 FROM events GROUP BY 1")(
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("p50"), F.round(F.percentile("value", 0.99), 6).alias("p99"))
)
add("agg_maxby", "SELECT event_type, max_by(event_id, value * 1000000 + event_id) AS top FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.max_by("event_id", F.col("value") * 1000000 + F.col("event_id")).alias("top")))
add("agg_bool", f"SELECT user_id, bool_and(k < 99) AS every, bool_or(k > 95) AS some FROM {EV} GROUP BY 1")(lambda s, d: ev(s, d).groupBy("user_id").agg(F.bool_and(F.col("k") < 99).alias("every"), F.bool_or(F.col("k") > 95).alias("some")))
add("agg_filter", f"SELECT event_type, count(*) FILTER (k > 50) AS high FROM {EV} GROUP BY 1")(lambda s, d: ev(s, d).groupBy("event_type").agg(F.count_if(F.col("k") > 50).alias("high")))
add("agg_corr", f"SELECT event_type, round(corr(value, k), 6) AS r, round(covar_samp(value, k), 5) AS cov FROM {EV} GROUP BY 1")(lambda s, d: ev(s, d).groupBy("event_type").agg(F.round(F.corr("value", "k"), 6).alias("r"), F.round(F.covar_samp("value", "k"), 5).alias("cov")))
add("agg_rollup", "SELECT event_type, user_id % 3 AS m, count(*) AS n FROM events GROUP BY ROLLUP (event_type, user_id % 3)")(lambda s, d: table(s, d, "events").select("event_type", (F.col("user_id") % 3).alias("m")).rollup("event_type", "m").agg(F.count("*").alias("n")))
add("agg_cube", "SELECT event_type, user_id % 3 AS m, count(*) AS n FROM events GROUP BY CUBE (event_type, user_id % 3)")(lambda s, d: table(s, d, "events").select("event_type", (F.col("user_id") % 3).alias("m")).cube("event_type", "m").agg(F.count("*").alias("n")))
add("agg_grouping_sets", "SELECT event_type, user_id % 3 AS m, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type), (user_id % 3))")(
    lambda s, d: table(s, d, "events").select("event_type", (F.col("user_id") % 3).alias("m")).groupingSets([[F.col("event_type")], [F.col("m")]], F.col("event_type"), F.col("m")).agg(F.count("*").alias("n"))
)
add("agg_pivot", "SELECT user_id % 5 AS m, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")(
    lambda s, d: table(s, d, "events").groupBy((F.col("user_id") % 5).alias("m")).pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)
)
add("agg_sorted_list", "SELECT user_id, list(event_id ORDER BY event_id)[1:3] AS firsts FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy("user_id").agg(F.slice(F.sort_array(F.collect_list("event_id")), 1, 3).alias("firsts")))

# -- windows
def _by():
    return W.partitionBy("user_id").orderBy("event_id")


def _val():
    return W.partitionBy("event_type").orderBy(F.round("value"))


_SQLBY = "(PARTITION BY user_id ORDER BY event_id"
add("win_row_number", f"SELECT event_id, row_number() OVER {_SQLBY}) AS r FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.row_number().over(_by()).cast("long").alias("r")))
add("win_rank", "SELECT event_id, rank() OVER o AS r, dense_rank() OVER o AS dr, round(percent_rank() OVER o, 6) AS pr FROM events WINDOW o AS (PARTITION BY event_type ORDER BY round(value))")(
    lambda s, d: table(s, d, "events").select("event_id", F.rank().over(_val()).cast("long").alias("r"), F.dense_rank().over(_val()).cast("long").alias("dr"), F.round(F.percent_rank().over(_val()), 6).alias("pr"))
)
add("win_lag_delta", f"SELECT event_id, round(value - lag(value) OVER {_SQLBY}), 4) AS moved FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.round(F.col("value") - F.lag("value").over(_by()), 4).alias("moved")))
add("win_running_max", f"SELECT event_id, max(value) OVER {_SQLBY}) AS top FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.max("value").over(_by()).alias("top")))
add("win_rows_frame", f"SELECT event_id, round(avg(value) OVER {_SQLBY} ROWS BETWEEN 9 PRECEDING AND CURRENT ROW), 6) AS mean FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.round(F.avg("value").over(_by().rowsBetween(-9, 0)), 6).alias("mean")))
add("win_range_frame", f"SELECT event_id, count(*) OVER {_SQLBY} RANGE BETWEEN 200 PRECEDING AND 200 FOLLOWING) AS near FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(_by().rangeBetween(-200, 200)).alias("near")))
add("win_ntile", f"SELECT event_id, ntile(4) OVER {_SQLBY}) AS quarter FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.ntile(4).over(_by()).cast("long").alias("quarter")))
add("win_islands", f"SELECT user_id, event_type, count(*) AS n FROM (SELECT *, row_number() OVER {_SQLBY}) - row_number() OVER (PARTITION BY user_id, event_type ORDER BY event_id) AS isle FROM events) GROUP BY user_id, event_type, isle")(
    lambda s, d: table(s, d, "events").withColumn("isle", F.row_number().over(_by()) - F.row_number().over(W.partitionBy("user_id", "event_type").orderBy("event_id"))).groupBy("user_id", "event_type", "isle").agg(F.count("*").alias("n")).drop("isle")
)

# -- sort, limit, sets
add("sort_global", "SELECT event_id, value FROM events ORDER BY value DESC, event_id")(lambda s, d: table(s, d, "events").select("event_id", "value").orderBy(F.desc("value"), "event_id"))
add("topk_steps", "SELECT event_id, value FROM events ORDER BY value DESC, event_id LIMIT 10")(lambda s, d: table(s, d, "events").select("event_id", "value").orderBy(F.desc("value"), "event_id").limit(10))
add("topk_per_meter", "SELECT user_id, event_id FROM events QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) <= 3")(
    lambda s, d: table(s, d, "events").withColumn("r", F.row_number().over(W.partitionBy("user_id").orderBy(F.desc("value"), "event_id"))).where("r <= 3").select("user_id", "event_id")
)
add("limit_offset", "SELECT event_id FROM events ORDER BY event_id LIMIT 5 OFFSET 100")(lambda s, d: table(s, d, "events").select("event_id").orderBy("event_id").offset(100).limit(5))
_A, _B = "SELECT user_id, event_type FROM events WHERE event_id % 2 = 0", "SELECT user_id, event_type FROM events WHERE event_id % 3 = 0"


def _sets(s, d):
    e = table(s, d, "events")
    return e.where("event_id % 2 = 0").select("user_id", "event_type"), e.where("event_id % 3 = 0").select("user_id", "event_type")


add("set_union", f"{_A} UNION {_B}")(lambda s, d: (lambda a, b: a.unionByName(b).distinct())(*_sets(s, d)))
add("set_intersect", f"{_A} INTERSECT {_B}")(lambda s, d: (lambda a, b: a.intersect(b))(*_sets(s, d)))
add("set_except", f"{_A} EXCEPT {_B}")(lambda s, d: (lambda a, b: a.subtract(b))(*_sets(s, d)))
add("set_except_all", f"{_A} EXCEPT ALL {_B}")(lambda s, d: (lambda a, b: a.exceptAll(b))(*_sets(s, d)))

# -- functions
add("fn_math", "SELECT event_id, round(sqrt(value), 6) AS a, round(pow(value, 1.5), 4) AS b, round(atan2(value, event_id + 1), 6) AS c, round(ln(value + 1), 6) AS e, event_id // 7 AS f, event_id % 7 AS g FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.round(F.sqrt("value"), 6).alias("a"), F.round(F.pow("value", F.lit(1.5)), 4).alias("b"), F.round(F.atan2("value", F.col("event_id") + 1), 6).alias("c"), F.round(F.log(F.col("value") + 1), 6).alias("e"), F.expr("event_id div 7").alias("f"), (F.col("event_id") % 7).alias("g"))
)
add("fn_string", "SELECT event_id, lpad(CAST(event_id AS VARCHAR), 8, '0') AS a, upper(substring(event_type, 1, 3)) AS b, sha256(event_type) AS c, regexp_extract(props, '([0-9]+)', 1) AS e FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.lpad(F.col("event_id").cast("string"), 8, "0").alias("a"), F.upper(F.substring("event_type", 1, 3)).alias("b"), F.sha2("event_type", 256).alias("c"), F.regexp_extract("props", "([0-9]+)", 1).alias("e"))
)
add("fn_date", "SELECT event_id, CAST(extract(hour FROM ts) AS INTEGER) AS h, CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS day_s, CAST(epoch_us(ts + INTERVAL 20 MILLISECOND) AS BIGINT) AS next_us FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.hour("ts").alias("h"), F.unix_seconds(F.date_trunc("day", F.col("ts").cast("timestamp"))).alias("day_s"), F.unix_micros(F.col("ts").cast("timestamp") + F.expr("INTERVAL 20 MILLISECOND")).alias("next_us"))
)
add("fn_array", "SELECT event_id, i FROM events, LATERAL (SELECT unnest(generate_series(0, event_id % 3)) AS i)")(lambda s, d: table(s, d, "events").select("event_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("event_id") % 3)).alias("i")))
add("fn_hof", "SELECT event_id, CAST((event_id % 5) * (event_id % 5 + 1) AS BIGINT) AS total FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.aggregate(F.transform(F.sequence(F.lit(0).cast("long"), F.col("event_id") % 5), lambda x: x * 2), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))
)
add("fn_map", f"SELECT event_id, k FROM {EV}")(lambda s, d: ev(s, d).select("event_id", F.element_at(F.map_from_entries(F.array(F.struct(F.lit("k").alias("key"), F.col("k").alias("value")))), "k").alias("k")))
add("fn_json", f"SELECT event_id, k FROM {EV}")(lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))


def _sql_functions(s: SparkSession, d: str) -> DataFrame:
    from switchscan.operators.features import extract_features

    power.register_all(s)
    extract_features(fx.waveform(s, d)).createOrReplaceTempView("_sums")
    return s.sql("SELECT w, round(active_power(svc, n), 6) AS p, round(reactive_power(active_power(svc, n), apparent_power(svv, scc, n)), 6) AS q, round(phase_angle_udf(p, q), 6) AS angle FROM _sums")


def _feature_sql() -> str:
    from switchscan.plans import oracles

    return f"SELECT w, round(p, 6) AS p, round(q, 6) AS q, round(atan2(q, p), 6) AS angle FROM ({oracles.features(fx.waveform_sql())})"


add("sql_functions", _feature_sql())(_sql_functions)
add("udaf_rms", "SELECT event_type, round(sqrt(sum(value * value) / count(*)), 6) AS rms FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.round(power.rms_udaf("value"), 6).alias("rms")))


def _udtf(s: SparkSession, d: str) -> DataFrame:
    power.register_all(s)
    table(s, d, "part").groupBy("p_brand").agg(F.transform(F.sort_array(F.collect_list(F.struct("p_partkey", "p_size", "p_retailprice"))), lambda x: F.array(x["p_size"].cast("double"), x["p_retailprice"])).alias("points")).createOrReplaceTempView("_brands")
    return s.sql("SELECT p_brand, count_if(label < 0) AS noise, count(*) AS n FROM _brands, LATERAL dbscan_udtf(points, 6D, 3) GROUP BY p_brand")


def _udtf_sql() -> str:
    from switchscan.plans import oracles

    points = "SELECT p_brand AS grp, p_partkey AS ord, CAST(p_size AS DOUBLE) AS x0, p_retailprice AS x1 FROM part"
    return f"SELECT grp AS p_brand, count(*) FILTER (label < 0) AS noise, count(*) AS n FROM ({oracles.dbscan(points, 2, 6.0, 3)}) GROUP BY grp"


add("udtf_dbscan", _udtf_sql())(_udtf)
