"""The experiment workloads on the given tables: queries with their DuckDB twins.

``WORKLOADS`` maps a name to (function of spark and sf_dir, SQL or None).
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.config import DetectorConfig, FeatureConfig, ScoreConfig, WaitFraction, WaitK, WaitQuantile
from switchscan.operators import batch, contest, dbscan, disorder, ranking, relational, scoring
from switchscan.operators.features import extract_features, rms
from switchscan.plans import oracles
from switchscan.sources import fixtures as fx
from switchscan.sources import meter
from switchscan.sources.scratch import folder, materialize

WORKLOADS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}
CFG = DetectorConfig()
BY_ID = FeatureConfig(by="id")
#: Where samples come too late for their window, W2 grows to its bound, and SQL over all its segments takes too long. Queries
#: named ..._w30 bound W2 by 30 instead and have SQL; those they are twins of are tested against the kernel alone.
SHORT = DetectorConfig(max_w2=30)
#: Windows of a chunk of a meter's history.
CHUNK = 2_000
#: Samples of a file of a live stream, and so of a micro-batch, at most.
BATCH = 4_000_000
#: Seconds between two clearings of what the micro-batches of a live stream left.
SETTLE = 30


def add(name: str, sql: str | None = None):
    def keep(f):
        WORKLOADS[name] = (f, sql)
        return f

    return keep


def shown(features: DataFrame, *cols: str) -> DataFrame:
    return features.select("meter_id", "w", "n", *[F.round(c, 6).alias(c) for c in cols or ("p", "s", "q")])


def whole_features(samples: DataFrame, cfg: FeatureConfig = FeatureConfig()) -> DataFrame:
    return materialize(extract_features(samples, cfg), "features")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = batch.detect_chunked(whole_features(fx.waveform(spark, sf_dir)), CFG, CHUNK).where("d")
    truth = fx.schedule(spark, sf_dir).select("meter_id", F.col("w0").alias("event_s"), "appliance", "toggle")
    return out.join(truth, ["meter_id", "event_s"], "left").orderBy("s")


# -- features ---------------------------------------------------------------------------------

F4 = fx.waveform_sql()
F4_FEATURES = oracles.features(F4)
add("feat_waveform", oracles.published(F4_FEATURES))(lambda s, d: shown(extract_features(fx.waveform(s, d))))
add("feat_repeats", oracles.published(F4_FEATURES))(
    lambda s, d: shown(extract_features((lambda df: df.unionByName(df.where("i % 1013 = 0")))(fx.waveform(s, d)), FeatureConfig(repeats="drop")))
)
add("feat_events", oracles.published(oracles.features(fx.DIRECT_EVENTS, 100)))(lambda s, d: shown(extract_features(fx.direct_events(s, d), replace(BY_ID, size=100))))
add("feat_lineitem", oracles.published(oracles.features(fx.DIRECT_LINEITEM)))(lambda s, d: shown(extract_features(fx.direct_lineitem(s, d), BY_ID)))
F5_GAPS = fx.disordered_sql(late=False)
_NUMBERED = f"SELECT meter_id, row_number() OVER (PARTITION BY meter_id ORDER BY i) - 1 AS i, v, c FROM ({F5_GAPS})"
add("feat_by_count", oracles.published(oracles.features(_NUMBERED, where="WHERE n = 1000")))(lambda s, d: shown(extract_features(fx.gappy(s, d), FeatureConfig(by="numbered"))))
add("feat_by_time", f"SELECT meter_id, w * 20000 AS start_us, n, round(p, 6) AS p FROM ({F4_FEATURES})")(
    lambda s, d: extract_features(fx.waveform(s, d), FeatureConfig(by="time")).select("meter_id", (F.col("w") * 20_000).alias("start_us"), "n", F.round("p", 6).alias("p"))
)
add("rms_voltage", f"SELECT i // 1000 AS w, round(sqrt(sum(v * v) / count(*)), 6) AS rms FROM ({F4}) GROUP BY 1")(
    lambda s, d: extract_features(fx.waveform(s, d)).select("w", F.round(rms(F.col("svv"), F.col("n")), 6).alias("rms"))
)
add("rms_current", f"SELECT i // 1000 AS w, round(sqrt(sum(c * c) / count(*)), 6) AS rms FROM ({F4}) GROUP BY 1")(
    lambda s, d: extract_features(fx.waveform(s, d)).select("w", F.round(rms(F.col("scc"), F.col("n")), 6).alias("rms"))
)
add("power_factor", f"SELECT w, round(p / s, 6) AS pf FROM ({F4_FEATURES})")(lambda s, d: extract_features(fx.waveform(s, d)).select("w", F.round(F.col("p") / F.col("s"), 6).alias("pf")))
add("feat_nominal", oracles.published(oracles.features(F5_GAPS, divisor="1000.0")))(lambda s, d: shown(extract_features(fx.gappy(s, d), replace(BY_ID, divisor="nominal"))))
add("feat_min_completeness", oracles.published(oracles.features(F5_GAPS, where="WHERE n >= 990")))(lambda s, d: shown(extract_features(fx.gappy(s, d), replace(BY_ID, least=990))))
_SPINE = f"""WITH f AS ({oracles.features(F5_GAPS)}), sp AS (SELECT unnest(generate_series((SELECT min(w) FROM f), (SELECT max(w) FROM f))) AS w)
SELECT 0 AS meter_id, sp.w, coalesce(n, 0) AS n, round(last_value(p IGNORE NULLS) OVER o, 6) AS p, round(last_value(s IGNORE NULLS) OVER o, 6) AS s, round(last_value(q IGNORE NULLS) OVER o, 6) AS q
FROM sp LEFT JOIN f ON f.w = sp.w WINDOW o AS (ORDER BY sp.w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"""
add("feat_empty_carry", _SPINE)(lambda s, d: shown(extract_features(fx.gappy(s, d), replace(BY_ID, empty="carry"), with_empty=True)))
_IMPUTED = f"""SELECT meter_id, w * 1000 + ph AS i, v, c FROM (SELECT 0 AS meter_id, sp.w, sp.ph, last_value(r.v IGNORE NULLS) OVER o AS v, last_value(r.c IGNORE NULLS) OVER o AS c
FROM (SELECT w, ph FROM (SELECT unnest(generate_series(0, (SELECT max(i) // 1000 FROM raw))) AS w), (SELECT unnest(generate_series(0, 999)) AS ph)) sp
LEFT JOIN raw r ON r.i = sp.w * 1000 + sp.ph WINDOW o AS (PARTITION BY sp.ph ORDER BY sp.w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)) WHERE v IS NOT NULL"""
add("q2_impute_phase", f"WITH raw AS MATERIALIZED ({F5_GAPS}) " + oracles.published(oracles.features(_IMPUTED)))(
    lambda s, d: shown(extract_features(fx.gappy(s, d), replace(BY_ID, impute="phase")))
)

# -- query 1 ----------------------------------------------------------------------------------


def q1(cfg: DetectorConfig = CFG, meters: int = 1):
    return lambda s, d: batch.detect_chunked(whole_features(fx.waveform(s, d, meters=meters)), cfg, CHUNK)


Q1_SQL = oracles.outputs(F4_FEATURES, CFG)
add("q1_detect", Q1_SQL)(q1())
add("q1_multi_meter", oracles.outputs(oracles.features(fx.waveform_sql(meters=4)), CFG))(q1(meters=4))
VARIANTS = {
    "q1_clear": replace(CFG, after_event="clear"), "q1_midpoint": replace(CFG, event_pos="midpoint"), "q1_post_start": replace(CFG, event_pos="post_start"),
    "q1_any_event": replace(CFG, same_event="any"), "q1_active_only": replace(CFG, features=("p",)), "q1_apparent_too": replace(CFG, features=("p", "s", "q")),
    "q1_minpts1": replace(CFG, min_pts=1), "q1_cityblock": replace(CFG, metric="cityblock"),
}
for _name, _cfg in VARIANTS.items():
    add(_name, oracles.outputs(F4_FEATURES, _cfg))(q1(_cfg))
_FORWARD = replace(CFG, backward=False)
_SECTIONS = """SELECT y.meter_id, y.w AS s, ev IS NOT NULL AS d, e.w AS event_s, z.w AS section_s FROM walk JOIN pt y ON y.meter_id = walk.meter_id AND y.o = walk.b
 LEFT JOIN pt e ON e.meter_id = walk.meter_id AND e.o = walk.ev LEFT JOIN pt z ON z.meter_id = walk.meter_id AND z.o = walk.sec WHERE walk.b >= 0"""
for _name, _cfg in {"q1_no_backward": _FORWARD, "q1_sections": CFG}.items():
    add(_name, oracles.detector(F4_FEATURES, _cfg, _SECTIONS))(
        lambda s, d, cfg=_cfg: batch.detect(extract_features(fx.waveform(s, d)), cfg, detail=True).select("meter_id", "s", "d", "event_s", "section_s")
    )
_NOISE = replace(CFG, scale=30_000.0)
add("q1_events_noise", oracles.outputs(oracles.features(fx.DIRECT_EVENTS, 20), _NOISE, 100))(lambda s, d: batch.detect_chunked(whole_features(fx.direct_events(s, d), FeatureConfig(size=20)), _NOISE, CHUNK))
#: On a steady load all windows are near each other, so there is no event and W2 is emptied whenever it has held one more than its
#: bound. The events table is noise; at this scale nothing in it stands out.
_STEADY = replace(CFG, scale=1e9)
_CAPPED = f"""SELECT meter_id, w AS s, (SELECT max(p) - min(p) + max(q) - min(q) FROM f) / {_STEADY.scale} > {CFG.eps} AS d,
 CASE WHEN (w + 1) % {CFG.max_w2 + 1} <> 0 THEN w // {CFG.max_w2 + 1} * {CFG.max_w2 + 1} WHEN w < (SELECT max(w) FROM f) THEN w + 1 END AS w2_s FROM f"""
add("q1_cap", f"WITH f AS MATERIALIZED ({oracles.features(fx.DIRECT_EVENTS, 20)}) {_CAPPED}")(
    lambda s, d: batch.detect(extract_features(fx.direct_events(s, d), FeatureConfig(size=20)), _STEADY, detail=True).select("meter_id", "s", "d", "w2_s")
)
add("q1_chunked", Q1_SQL)(lambda s, d: batch.detect_chunked(whole_features(fx.waveform(s, d)), CFG, 60))
add("q1_one_task", Q1_SQL)(lambda s, d: batch.detect(extract_features(fx.waveform(s, d)), CFG))
add("q1_tuple_ids", f"SELECT meter_id, s * 1000 + 999 AS s, d, event_s * 1000 + 999 AS event_s FROM ({Q1_SQL})")(lambda s, d: batch.by_tuple(q1()(s, d)))
# the relational form looks at all segments that are not quiet, so W2 is short here
_SHORT = replace(CFG, max_w2=12)
add("q1_relational", oracles.outputs(F4_FEATURES, _SHORT))(lambda s, d: relational.detect_relational(whole_features(fx.waveform(s, d)), _SHORT))
_WORK = f"""SELECT meter_id, CAST(sum(loud + tries) AS BIGINT) AS dbscan_calls, CAST(sum(tries) AS BIGINT) AS backward_steps, CAST(sum(CASE WHEN ev IS NULL AND nxt = b + 1 AND a <> b + 1 THEN 1 ELSE 0 END) AS BIGINT) AS resets FROM
 (SELECT k.meter_id, k.b, k.a, k.ev, k.nxt, CASE WHEN k.ev IS NULL THEN 0 ELSE k.sec - k.a + CASE WHEN k.sec < k.b THEN 1 ELSE 0 END END AS tries,
  CASE WHEN pow(max(pt.x0) - min(pt.x0), 2) + pow(max(pt.x1) - min(pt.x1), 2) > {CFG.eps**2 * (1 - 1e-12)} THEN 1 ELSE 0 END AS loud
  FROM walk k JOIN pt ON pt.meter_id = k.meter_id AND pt.o BETWEEN k.a AND k.b WHERE k.b >= 0 GROUP BY ALL) GROUP BY meter_id"""
add("q1_stats", oracles.detector(F4_FEATURES, CFG, _WORK))(
    lambda s, d: batch.detect(extract_features(fx.waveform(s, d)), CFG, detail=True).groupBy("meter_id").agg(*[F.sum(c).alias(c) for c in ("dbscan_calls", "backward_steps", "resets")])
)
add("delta_baseline", f"SELECT meter_id, w AS s, coalesce(abs(p - lag(p) OVER (PARTITION BY meter_id ORDER BY w)) > 1040000, false) AS d FROM ({F4_FEATURES})")(
    lambda s, d: batch.delta_detector(extract_features(fx.waveform(s, d)), 1_040_000)
)
F5 = fx.disordered_sql()
_BY_POS = f"SELECT meter_id, pos AS i, v, c FROM ({F5})"
for _name, _cfg in {"unsorted_baseline": CFG, "unsorted_baseline_w30": SHORT}.items():
    add(_name, oracles.outputs(oracles.features(_BY_POS, where="WHERE n = 1000"), _cfg) if _cfg is SHORT else None)(
        lambda s, d, cfg=_cfg: batch.detect_chunked(whole_features(fx.disordered(s, d).select("meter_id", F.col("pos").alias("i"), "v", "c")), cfg, CHUNK)
    )


def streamed(spark: SparkSession, rows: DataFrame, policy, cfg: DetectorConfig, pieces: int = 3, late: str = "drop", features: FeatureConfig = BY_ID, samples: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Outputs of the live detector: ``rows`` (with pos) written as files in arrival order, then the end of the stream.

    With ``samples``, rows are windows (meter_id, w) that arrive in order, of
    which it makes samples whose position is their id: then windows alone are
    moved, and samples are made where they are written.
    """
    from switchscan.streaming.live import detect_disordered_stream

    base = folder(spark, "live")
    at, size = ("pos", 1) if samples is None else ("w", features.size)
    typed = lambda r: r.select("meter_id", F.col("i").cast("long").alias("i"), "v", "c", F.col("pos").cast("long").alias("pos"), "piece")
    last = rows.agg(F.max(at)).first()[0] or 0
    pieces = max(pieces, ((last + 1) * size - 1) // BATCH + 1)
    # a file a piece, all written at once; then copied one after the other, as the source takes files by their age
    piece = F.expr(f"(({at} + 1) * {pieces} - 1) div {last + 1}")
    placed = rows.withColumn("piece", piece).repartition(pieces, "piece")
    keep = spark.conf.get(meter.WRITERS)
    if samples is not None:
        spark.conf.set(meter.WRITERS, str(max(int(keep), 16)))  # a file for each piece of a task: Spark would sort the samples by piece again
    try:
        written = typed(placed if samples is None else samples(placed.sortWithinPartitions("piece", "w")))
        written.write.partitionBy("piece").option("compression", "zstd").option("parquet.writer.version", "v2").parquet(f"{base}/rows")
    finally:
        spark.conf.set(meter.WRITERS, keep)
    path, conf = spark.sparkContext._jvm.org.apache.hadoop.fs.Path, spark.sparkContext._jsc.hadoopConfiguration()
    fs = path(base).getFileSystem(conf)
    fs.mkdirs(path(f"{base}/in"))
    for k in range(pieces):
        for file in fs.globStatus(path(f"{base}/rows/piece={k}/*.parquet")) or []:
            spark.sparkContext._jvm.org.apache.hadoop.fs.FileUtil.copy(fs, file.getPath(), fs, path(f"{base}/in/part{k}.parquet"), True, conf)
            time.sleep(0.01)  # no two of the same age
    end = rows.select("meter_id").distinct().select("meter_id", *[F.lit(None).cast(t).alias(c) for c, t in (("i", "long"), ("v", "double"), ("c", "double"), ("pos", "long"))])
    end.coalesce(1).write.parquet(f"{base}/end")
    file = fs.globStatus(path(f"{base}/end/*.parquet"))[0].getPath()
    spark.sparkContext._jvm.org.apache.hadoop.fs.FileUtil.copy(fs, file, fs, path(f"{base}/in/part{pieces}.parquet"), True, conf)
    samples = meter.read_meter_stream(spark, f"{base}/in", files_per_trigger=1)
    out = detect_disordered_stream(samples, policy, cfg, features, late)
    query = out.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    while not query.awaitTermination(SETTLE):
        spark.sparkContext._jvm.System.gc()  # Spark deletes the shuffle files of past micro-batches once the driver's JVM collects what stood for them
    return spark.read.parquet(f"{base}/out").select("meter_id", "s", "d", "event_s")


add("q1_stream", Q1_SQL)(lambda s, d: streamed(s, fx.windows(s, d), WaitK(0), CFG, samples=lambda w: fx.samples_of(w, "piece").withColumn("pos", F.col("i"))))

# -- query 2 ----------------------------------------------------------------------------------


def emit_sql(arrivals: str, k: int = 20, need: int = 1000, quantile: tuple[float, int] | None = None) -> str:
    """(meter_id, w, emit_pos, frontier) after a CTE list: tables arr (the arrivals), em. ``quantile``: share, and steps of 1,000 arrivals to look back."""
    wait, waits = str(k), ""
    if quantile:
        wait = "coalesce((SELECT wait FROM waits WHERE waits.meter_id = arr.meter_id AND waits.step = arr.pos // 1000), 0)"
        waits = f"""late AS MATERIALIZED (SELECT meter_id, pos // 1000 AS step, least((frontier - i + 999) // 1000, {k}) AS late, count(*) AS n FROM arr GROUP BY ALL),
steps AS MATERIALIZED (SELECT meter_id, step, row_number() OVER (PARTITION BY meter_id ORDER BY step) AS r FROM (SELECT DISTINCT meter_id, step FROM late)),
told AS MATERIALIZED (SELECT s.meter_id, s.step, l.late, sum(l.n) AS n FROM steps s JOIN steps p ON p.meter_id = s.meter_id AND p.r BETWEEN s.r - {quantile[1]} AND s.r - 1
 JOIN late l ON l.meter_id = p.meter_id AND l.step = p.step GROUP BY ALL),
waits AS MATERIALIZED (SELECT meter_id, step, sum(CASE WHEN upto < {quantile[0]} * total THEN 1 ELSE 0 END) AS wait FROM
 (SELECT t.meter_id, t.step, b.b, sum(CASE WHEN t.late <= b.b THEN t.n ELSE 0 END) AS upto, sum(t.n) AS total FROM told t, (SELECT unnest(generate_series(0, {k})) AS b) b GROUP BY ALL) GROUP BY ALL),
"""
    return f"""arr AS MATERIALIZED (SELECT *, i // 1000 AS aw, max(i) OVER (PARTITION BY meter_id ORDER BY pos) AS frontier FROM ({arrivals})),
{waits}fb AS MATERIALIZED (SELECT meter_id, frontier // 1000 - {wait} AS f, min(pos) AS pos FROM arr GROUP BY ALL),
due AS (SELECT meter_id, lastpos, unnest(generate_series(lo, hi)) AS w FROM (SELECT meter_id, min(aw) AS lo, max(aw) AS hi, max(pos) AS lastpos FROM arr GROUP BY meter_id)),
fill AS (SELECT meter_id, aw AS w, pos FROM (SELECT meter_id, aw, pos, row_number() OVER (PARTITION BY meter_id, aw ORDER BY pos) AS r FROM arr) WHERE r = {need}),
onward AS (SELECT meter_id, f, pos, min(pos) OVER (PARTITION BY meter_id ORDER BY f DESC) AS least FROM fb),
bound AS (SELECT due.meter_id, due.w, onward.least FROM due ASOF JOIN onward ON due.meter_id = onward.meter_id AND due.w + 1 <= onward.f),
ready AS (SELECT d.meter_id, d.w, least(d.lastpos, coalesce(fill.pos, d.lastpos), coalesce(bound.least, d.lastpos)) AS pos
 FROM due d LEFT JOIN fill ON fill.meter_id = d.meter_id AND fill.w = d.w LEFT JOIN bound ON bound.meter_id = d.meter_id AND bound.w = d.w),
em AS MATERIALIZED (SELECT e.meter_id, e.w, e.emit_pos, arr.frontier FROM (SELECT meter_id, w, max(pos) OVER (PARTITION BY meter_id ORDER BY w) AS emit_pos FROM ready) e JOIN arr ON arr.meter_id = e.meter_id AND arr.pos = e.emit_pos)"""


def at_sql(arrivals: str, k: int, need: int = 1000, quantile: tuple[float, int] | None = None) -> str:
    """Features at the answers, null where a window had no samples."""
    seen = "SELECT arr.meter_id, arr.i, v, c FROM arr JOIN em ON em.meter_id = arr.meter_id AND em.w = arr.aw AND arr.pos <= em.emit_pos"
    return f"WITH {emit_sql(arrivals, k, need, quantile)} SELECT em.meter_id, em.w, coalesce(n, 0) AS n, p, s, q FROM em LEFT JOIN ({oracles.features(seen)}) f USING (meter_id, w)"


def q2_sql(arrivals: str, k: int, need: int = 1000, quantile: tuple[float, int] | None = None, cfg: DetectorConfig = CFG) -> str:
    tail = """SELECT f.meter_id, f.w AS s, o.ev IS NOT NULL AS d, o.event_s FROM (SELECT DISTINCT meter_id, w FROM src) f
 LEFT JOIN (SELECT y.meter_id, y.w, ev, e.w AS event_s FROM walk JOIN pt y ON y.meter_id = walk.meter_id AND y.o = walk.b LEFT JOIN pt e ON e.meter_id = walk.meter_id AND e.o = walk.ev WHERE walk.b >= 0) o ON o.meter_id = f.meter_id AND o.w = f.w"""
    return oracles.detector("SELECT * FROM src", cfg, tail).replace("WITH RECURSIVE ", f"WITH RECURSIVE src AS MATERIALIZED ({at_sql(arrivals, k, need, quantile)}), ", 1)


def q2(policy, cfg: DetectorConfig = CFG, **how):
    return lambda s, d: disorder.detect_disordered(fx.disordered(s, d, **how), policy, cfg, chunk_windows=CHUNK)


def add_q2(name: str, run: Callable, *sql) -> None:
    """``run`` of a detector configuration, under ``name``, and with a short W2 and SQL beside it."""
    add(name)(run(CFG))
    add(f"{name}_w30", q2_sql(F5, *sql, cfg=SHORT))(run(SHORT))


for _k in (0, 1, 5):
    add_q2(f"q2_wait{_k}", lambda cfg, k=_k: q2(WaitK(k), cfg), _k)
add("q2_wait20", q2_sql(F5, 20))(q2(WaitK(20)))
add_q2("q2_fraction", lambda cfg: q2(WaitFraction(0.9, 20), cfg), 20, 900)
add("q2_missing_only", q2_sql(F5_GAPS, 20))(q2(WaitK(20), late=False))
add("q2_late_only", q2_sql(fx.disordered_sql(missing=False), 20))(q2(WaitK(20), missing=False))
add_q2("q2_quantile", lambda cfg: q2(WaitQuantile(0.99, 5000), cfg), 20, 1000, (0.99, 5))
add("q2_emit_positions", f"WITH {emit_sql(F5, 5)} SELECT meter_id, w, emit_pos, frontier FROM em")(lambda s, d: disorder.emit_positions(fx.disordered(s, d), WaitK(5)))
_CLASS = f"""WITH arr AS (SELECT *, max(i) OVER (PARTITION BY meter_id ORDER BY pos) AS frontier FROM ({F5})), ids AS (SELECT unnest(generate_series(0, (SELECT max(i) FROM arr))) AS i)
SELECT 0 AS meter_id, CASE WHEN arr.i IS NULL THEN CASE WHEN (SELECT max(i) FROM arr) > ids.i + 20000 THEN 'missing' ELSE 'undecided' END WHEN frontier > arr.i THEN 'late' ELSE 'on_time' END AS class, count(*) AS n
FROM ids LEFT JOIN arr ON arr.i = ids.i GROUP BY ALL"""
add("q2_classify_absent", _CLASS)(lambda s, d: disorder.classify_absent(fx.disordered(s, d)).groupBy("meter_id", "class").agg(F.count("*").alias("n")))
add_q2("q2_stream", lambda cfg: lambda s, d: streamed(s, fx.disordered(s, d), WaitK(5), cfg), 5)
add_q2("q2_stream_quantile", lambda cfg: lambda s, d: streamed(s, fx.disordered(s, d), WaitQuantile(0.99, 5000), cfg), 20, 1000, (0.99, 5))
#: A stream whose first id is not 0.
_FAR = 7_000_000
add("q2_stream_first_id", f"SELECT meter_id, s + {_FAR // 1000} AS s, d, event_s + {_FAR // 1000} AS event_s FROM ({q2_sql(F5, 20)})")(
    lambda s, d: streamed(s, fx.disordered(s, d).withColumn("i", F.col("i") + _FAR), WaitK(20), CFG)
)
add("q2_origin", q2_sql(F5, 20))(lambda s, d: disorder.detect_disordered(fx.disordered(s, d).withColumn("i", F.col("i") + _FAR), WaitK(20), CFG, replace(BY_ID, origin=_FAR), CHUNK))
# late samples change windows that are still in W2: no SQL, see tests/test_whole.py
add("q2_repair")(lambda s, d: streamed(s, fx.disordered(s, d), WaitK(0), CFG, late="repair"))
add("audit_outputs", f"SELECT meter_id, count(*) AS n, count(DISTINCT w) AS n_distinct, min(w) AS first_s, max(w) AS last_s, true AS complete FROM (WITH {emit_sql(F5, 5)} SELECT * FROM em) GROUP BY meter_id")(
    lambda s, d: scoring.audit_outputs(q2(WaitK(5))(s, d))
)

# -- the whole events table: 100 times the stream above, too long for SQL, see tests/test_whole.py ----

add("feat_waveform_events")(lambda s, d: shown(extract_features(fx.waveform(s, d, of="events"))))
add("q1_detect_events")(lambda s, d: batch.detect_chunked(whole_features(fx.waveform(s, d, of="events")), CFG, CHUNK))
add("q1_multi_meter_events")(lambda s, d: batch.detect_chunked(whole_features(fx.waveform(s, d, meters=4, of="events")), CFG, CHUNK))

# -- scoring ----------------------------------------------------------------------------------


def placed(out: DataFrame) -> DataFrame:
    return out.withColumn("pos", F.row_number().over(W.partitionBy("meter_id").orderBy("s")))


add("score_valid", "SELECT true AS valid, CAST(0 AS BIGINT) AS n_diff")(lambda s, d: scoring.is_valid(placed(q1()(s, d)), placed(batch.detect(extract_features(fx.waveform(s, d)), CFG))))


def _spoiled(out: DataFrame) -> DataFrame:
    """One answer changed, two answers swapped."""
    swap = F.when(F.col("pos") == 10, 11).when(F.col("pos") == 11, 10).otherwise(F.col("pos"))
    return out.withColumn("d", F.when(F.col("pos") == 5, ~F.col("d")).otherwise(F.col("d"))).withColumn("pos", swap)


add("score_invalid_example", "SELECT false AS valid, CAST(3 AS BIGINT) AS n_diff")(lambda s, d: scoring.is_valid(_spoiled(placed(q1()(s, d))), placed(q1()(s, d))))


def _log(s: SparkSession, d: str) -> DataFrame:
    """Sent: position of a window's first sample; received: where it was answered."""
    arrivals = fx.disordered(s, d)
    sent = arrivals.groupBy("meter_id", F.expr("i div 1000").alias("w")).agg(F.min("pos").alias("t_sent"))
    return sent.join(disorder.emit_positions(arrivals, WaitK(5)), ["meter_id", "w"]).select("w", "t_sent", F.col("emit_pos").alias("t_recv"))


_LOG = f"WITH {emit_sql(F5, 5)}, log AS (SELECT em.w, min(arr.pos) AS t_sent, any_value(em.emit_pos) AS t_recv FROM em JOIN arr ON arr.aw = em.w GROUP BY em.w)"
add("score_runtime", f"{_LOG} SELECT max(t_recv) - min(t_sent) AS runtime FROM log")(lambda s, d: scoring.total_runtime(_log(s, d)))
add("score_latency", f"{_LOG} SELECT round(avg(t_recv - t_sent), 6) AS latency, quantile_cont(t_recv - t_sent, 0.5) AS quantile FROM log")(
    lambda s, d: scoring.mean_latency(_log(s, d), 0.5).select(F.round("latency", 6).alias("latency"), "quantile")
)
KS = (0, 1, 5, 20)


def _time_sql(k: int, kind: str, unit: str, scale: float) -> str:
    x = "greatest(frontier - ((w + 1) * 1000 - 1), 0)" if unit == "tuple" else "greatest(frontier // 1000 - w, 0)"
    score = f"0.1 - {x} / {scale}" if kind == "literal" else f"greatest(0, 1 - {x} / {scale})"
    return f"SELECT {k} AS k, count(*) AS n, round(avg({score}), 6) AS score FROM (WITH {emit_sql(F5, k)} SELECT * FROM em)"


def _time(kind: str = "clamped", unit: str = "tuple", scale: float = 1000.0, ks=KS):
    def run(s: SparkSession, d: str) -> DataFrame:
        arrivals, out = materialize(fx.disordered(s, d), "arrivals"), None
        for k in ks:
            one = scoring.timeliness(disorder.emit_positions(arrivals, WaitK(k)), ScoreConfig(timeliness=kind, unit=unit, scale=scale))
            one = one.agg(F.lit(k).alias("k"), F.count("*").alias("n"), F.round(F.avg("score"), 6).alias("score"))
            out = one if out is None else out.unionByName(one)
        return out

    return run


for _name, _args in {"score_timeliness": ("clamped", "tuple", 1000.0), "score_timeliness_literal": ("literal", "tuple", 1000.0), "score_timeliness_windows": ("clamped", "window", 20.0)}.items():
    add(_name, " UNION ALL ".join(_time_sql(k, *_args) for k in KS))(_time(*_args))


def _accuracy(kind: str, k: int, reference: str = "complete", cfg: DetectorConfig = CFG):
    """``reference``: all samples (complete), or those that ever arrive (arrived)."""

    def run(s: SparkSession, d: str) -> DataFrame:
        arrivals = materialize(fx.disordered(s, d), "arrivals")
        emit = materialize(disorder.emit_positions(arrivals, WaitK(k)), "emit")
        ref = q1(cfg)(s, d) if reference == "complete" else disorder.detect_arrived(arrivals, cfg, chunk_windows=CHUNK)
        out = batch.detect_chunked(materialize(disorder.features_at(arrivals, emit), "features-at").where("p is not null"), cfg, CHUNK)
        scored = scoring.accuracy(out, ref, emit, ScoreConfig(accuracy=kind))
        return scored.agg(F.lit(k).alias("k"), F.count("*").alias("n"), F.round(F.avg("score"), 6).alias("score"))

    return run


def _accuracy_sql(k: int, cfg: DetectorConfig, ref: str) -> str:
    return f"""WITH ref AS MATERIALIZED (SELECT * FROM ({ref}) WHERE d), o AS MATERIALIZED (SELECT * FROM ({q2_sql(F5, k, cfg=cfg)}) WHERE d)
SELECT {k} AS k, count(*) AS n, round(avg(CASE WHEN o.d THEN greatest(0, 1 - abs(o.event_s - ref.event_s) * 1000 / 1000.0) ELSE 0 END), 6) AS score FROM ref LEFT JOIN o USING (meter_id, s)"""


for _k in (0, 1, 5):
    add(f"score_accuracy_k{_k}")(_accuracy("event_offset", _k))
    add(f"score_accuracy_k{_k}_w30", _accuracy_sql(_k, SHORT, oracles.outputs(F4_FEATURES, SHORT)))(_accuracy("event_offset", _k, cfg=SHORT))
add("score_accuracy_k20", _accuracy_sql(20, CFG, Q1_SQL))(_accuracy("event_offset", 20))
add(
    "score_accuracy_printed",
    f"""WITH ref AS MATERIALIZED (SELECT * FROM ({Q1_SQL}) WHERE d), e AS MATERIALIZED (WITH {emit_sql(F5, 5)} SELECT * FROM em)
SELECT 5 AS k, count(*) AS n, round(avg(greatest(0, 1 - greatest(frontier - ((w + 1) * 1000 - 1), 0) / 1000.0)), 6) AS score FROM ref JOIN e ON e.w = ref.s""",
)(_accuracy("printed", 5))
add("score_accuracy_arrived", _accuracy_sql(20, CFG, oracles.outputs(oracles.features(F5), CFG)))(_accuracy("event_offset", 20, "arrived"))


def _curve(s: SparkSession, d: str) -> DataFrame:
    """Timeliness and accuracy of every wait: each k is a meter of its own, so all are answered at once."""
    arrivals = materialize(fx.disordered(s, d), "arrivals")
    ref = materialize(q1()(s, d), "reference")
    emits = None
    for k in range(21):
        one = disorder.emit_positions(arrivals, WaitK(k)).withColumn("meter_id", F.lit(k))
        emits = one if emits is None else emits.unionByName(one)
    emits = materialize(emits, "emits")
    ks = F.explode(F.sequence(F.lit(0), F.lit(20))).alias("meter_id")
    seen = disorder.features_at(arrivals.select(ks, "i", "v", "c", "pos"), emits)
    out = batch.detect_chunked(materialize(seen, "features-at").where("p is not null"), CFG, CHUNK)
    want = ref.select(ks, "s", "d", "event_s")
    timely = scoring.timeliness(emits, ScoreConfig(unit="window", scale=20.0)).groupBy("meter_id").agg(F.count("*").alias("n"), F.round(F.avg("score"), 6).alias("timeliness"))
    right = scoring.accuracy(out, want, emits).groupBy("meter_id").agg(F.round(F.avg("score"), 6).alias("accuracy"))
    return timely.join(right, "meter_id").select(F.lit("wait").alias("policy"), F.col("meter_id").alias("k"), "n", "timeliness", "accuracy")


add("tradeoff_curve")(_curve)
add("tradeoff_timeliness", " UNION ALL ".join(_time_sql(k, "clamped", "window", 20.0) for k in range(21)))(_time("clamped", "window", 20.0, range(21)))
add(
    "match_events",
    f"""WITH o AS MATERIALIZED (SELECT DISTINCT event_s FROM ({Q1_SQL}) WHERE d), t AS ({fx.schedule_sql()}),
p AS (SELECT event_s, w0, abs(event_s - w0) AS off, row_number() OVER (PARTITION BY event_s ORDER BY abs(event_s - w0), w0) AS a, row_number() OVER (PARTITION BY w0 ORDER BY abs(event_s - w0), event_s) AS b FROM o JOIN t ON abs(event_s - w0) <= 2),
m AS (SELECT count(*) AS n, avg(off) AS mean_offset FROM p WHERE a = 1 AND b = 1)
SELECT round(n / (SELECT count(*) FROM o), 6) AS "precision", round(n / (SELECT count(*) FROM t), 6) AS recall, round(2.0 * n / ((SELECT count(*) FROM o) + (SELECT count(*) FROM t)), 6) AS f1, round(mean_offset, 6) AS mean_offset FROM m""",
)(lambda s, d: scoring.match_events(q1()(s, d), fx.schedule(s, d)).select(*[F.round(c, 6).alias(c) for c in ("precision", "recall", "f1", "mean_offset")]))

# -- ranking, registry, protocol ---------------------------------------------------------------

for _m, _less in ranking.MEASURES.items():
    add(f"rank_{_m}", f"SELECT solution, rank() OVER (ORDER BY {_m} {'ASC' if _less else 'DESC'}) AS r FROM ({fx.CONTEST}) WHERE valid")(
        lambda s, d, m=_m: ranking.rank_measures(fx.contest(s, d)).select("solution", F.col(f"r_{m}").alias("r"))
    )


def _overall_sql(rank: str = "rank") -> str:
    r = ", ".join(f"{rank}() OVER (ORDER BY {m} {'ASC' if less else 'DESC'}) AS r_{m}" for m, less in ranking.MEASURES.items())
    return f"""SELECT solution, r_k0, r_k1, r_k3, r_k4, total, rank() OVER (ORDER BY total, paper_score DESC) AS place FROM (SELECT *, r_k0 + r_k1 + r_k3 + r_k4 AS total FROM (SELECT *, {r} FROM ({fx.CONTEST}) WHERE valid))"""


_PLACES = ("solution", "r_k0", "r_k1", "r_k3", "r_k4", "total", "place")
add("rank_overall", _overall_sql())(lambda s, d: ranking.overall_rank(fx.contest(s, d)).select(*_PLACES))
add("rank_ties", _overall_sql("dense_rank"))(lambda s, d: ranking.overall_rank(fx.contest(s, d), ties="dense").select(*_PLACES))
add("leaderboard_latest", _overall_sql())(
    lambda s, d: contest.leaderboard(fx.contest(s, d).withColumn("run_id", F.lit(2)).unionByName(fx.contest(s, d).withColumn("k0", F.col("k0") * 2).withColumn("run_id", F.lit(1)))).select(*_PLACES)
)
add("images_changed", f"SELECT image FROM ({fx.POLL_2}) n JOIN ({fx.POLL_1}) o USING (image) WHERE n.digest <> o.digest")(lambda s, d: contest.changed(*fx.image_polls(s, d)).where("reason = 'changed'").select("image"))
add("images_new", f"SELECT image FROM ({fx.POLL_2}) WHERE image NOT IN (SELECT image FROM ({fx.POLL_1}))")(lambda s, d: contest.changed(*fx.image_polls(s, d)).where("reason = 'new'").select("image"))
add("runs_to_schedule", f"SELECT n.image, CASE WHEN o.digest IS NULL THEN 'new' ELSE 'changed' END AS reason FROM ({fx.POLL_2}) n LEFT JOIN ({fx.POLL_1}) o USING (image) WHERE o.digest IS NULL OR n.digest <> o.digest")(
    lambda s, d: contest.changed(*fx.image_polls(s, d))
)
_PER_BATCH = "SELECT meter_id, i // 1000 AS batch, count(*) AS n, sum(v) AS sum_v, sum(c) AS sum_c FROM ({}) GROUP BY ALL"


def _unpacked(s: SparkSession, d: str) -> DataFrame:
    rows = F.from_json("payload", meter.PAYLOAD)
    b = meter.to_json_batches(fx.waveform(s, d)).select("meter_id", "batch", rows.alias("r"))
    add_up = lambda c: F.aggregate("r", F.lit(0.0), lambda a, x: a + x[c])
    return b.select("meter_id", "batch", F.size("r").cast("long").alias("n"), add_up("v").alias("sum_v"), add_up("c").alias("sum_c"))


add("json_batches", _PER_BATCH.format(F4))(_unpacked)
add("json_roundtrip", _PER_BATCH.format(F4))(
    lambda s, d: meter.from_json_batches(meter.to_json_batches(fx.waveform(s, d))).groupBy("meter_id", F.expr("i div 1000").alias("batch")).agg(F.count("*").alias("n"), F.sum("v").alias("sum_v"), F.sum("c").alias("sum_c"))
)
add("exchange_latency", f"SELECT count(answer) AS n, round(avg(answer - turn), 6) AS latency FROM ({fx.EXCHANGES})")(lambda s, d: fx.exchanges(s, d).agg(F.count("answer").alias("n"), F.round(F.avg(F.col("answer") - F.col("turn")), 6).alias("latency")))
add("unanswered_requests", f"SELECT conv_id, turn FROM ({fx.EXCHANGES}) WHERE answer IS NULL")(lambda s, d: fx.exchanges(s, d).where("answer is null").select("conv_id", "turn"))

# -- clustering alone ---------------------------------------------------------------------------

_PART = "SELECT p_brand AS grp, p_partkey AS ord, CAST(p_size AS DOUBLE) AS x0, p_retailprice AS x1 FROM part"
_CUSTOMER = "SELECT c_nationkey AS grp, c_custkey AS ord, c_acctbal / 100 AS x0, 0.0 AS x1 FROM customer"


def _part(s, d):
    return fx.table(s, d, "part").select(F.col("p_brand").alias("grp"), F.col("p_partkey").alias("ord"), F.col("p_size").cast("double").alias("x0"), F.col("p_retailprice").alias("x1"))


def _customer(s, d):
    return fx.table(s, d, "customer").select(F.col("c_nationkey").alias("grp"), F.col("c_custkey").alias("ord"), (F.col("c_acctbal") / 100).alias("x0"), F.lit(0.0).alias("x1"))


add("dbscan_part", oracles.dbscan(_PART, 2, 6.0, 3))(lambda s, d: dbscan.cluster_groups(_part(s, d), "grp", "ord", ["x0", "x1"], 6.0, 3))
add("dbscan_cityblock", oracles.dbscan(_PART, 2, 7.0, 3, "cityblock"))(lambda s, d: dbscan.cluster_groups(_part(s, d), "grp", "ord", ["x0", "x1"], 7.0, 3, "cityblock"))
add("dbscan_customer", oracles.dbscan(_CUSTOMER, 2, 2.0, 3))(lambda s, d: dbscan.cluster_groups(_customer(s, d), "grp", "ord", ["x0", "x1"], 2.0, 3))
add("dbscan_noise_share", f"SELECT grp, round(avg(CASE WHEN label < 0 THEN 1.0 ELSE 0 END), 6) AS noise FROM ({oracles.dbscan(_PART, 2, 6.0, 3)}) GROUP BY grp")(
    lambda s, d: dbscan.cluster_groups(_part(s, d), "grp", "ord", ["x0", "x1"], 6.0, 3).groupBy("grp").agg(F.round(F.avg((F.col("label") < 0).cast("double")), 6).alias("noise"))
)
_EMB = f"SELECT label AS grp, vec_id AS ord, {', '.join(f'CAST(embedding[{k + 1}] AS DOUBLE) AS x{k}' for k in range(64))} FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL"
add("dbscan_embeddings", oracles.dbscan(_EMB, 64, 0.5, 3))(
    lambda s, d: dbscan.cluster_groups(fx.table(s, d, "embeddings").where("label is not null and embedding is not null").select(F.col("label").alias("grp"), F.col("vec_id").alias("ord"), "embedding"), "grp", "ord", ["embedding"], 0.5, 3)
)
