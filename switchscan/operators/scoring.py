"""Validity, run-time, latency, timeliness and accuracy of outputs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.config import ScoreConfig
from switchscan.operators.joins import band_join


def diff(out: DataFrame, ref: DataFrame) -> DataFrame:
    """Positions at which two ordered outputs differ; each has meter_id, pos (place in its order), s, d, event_s."""
    r = ref.select("meter_id", "pos", *[F.col(c).alias(f"ref_{c}") for c in ("s", "d", "event_s")])
    same = F.col("s").eqNullSafe(F.col("ref_s")) & F.col("d").eqNullSafe(F.col("ref_d")) & F.col("event_s").eqNullSafe(F.col("ref_event_s"))
    return out.select("meter_id", "pos", "s", "d", "event_s").join(r, ["meter_id", "pos"], "full").where(~same)


def is_valid(out: DataFrame, ref: DataFrame) -> DataFrame:
    """One row: valid (the same outputs in the same order) and how many places differ."""
    return diff(out, ref).agg((F.count("*") == 0).alias("valid"), F.count("*").alias("n_diff"))


def total_runtime(log: DataFrame) -> DataFrame:
    """From the first input sent to the last result received."""
    return log.agg((F.max("t_recv") - F.min("t_sent")).alias("runtime"))


def mean_latency(log: DataFrame, quantile: float | None = None) -> DataFrame:
    """Average time from an input's retrieval to its output, with a quantile if asked."""
    took = F.col("t_recv") - F.col("t_sent")
    more = [] if quantile is None else [F.percentile(took, F.lit(quantile)).alias("quantile")]
    return log.agg(F.avg(took).alias("latency"), *more)


def waited(emit: DataFrame, cfg: ScoreConfig) -> Column:
    """How far the newest id read lies beyond the window's own end, at least 0."""
    if cfg.unit == "window":
        return F.greatest(F.floor(F.col("frontier") / cfg.size) - F.col("w"), F.lit(0)).cast("double")
    return F.greatest(F.col("frontier") - ((F.col("w") + 1) * cfg.size - 1), F.lit(0)).cast("double")


def timeliness(emit: DataFrame, cfg: ScoreConfig = ScoreConfig()) -> DataFrame:
    """(meter_id, w, x, score) of each answer; ``emit`` has meter_id, w and the frontier at the answer."""
    x = waited(emit, cfg)
    score = 0.1 - x / cfg.scale if cfg.timeliness == "literal" else F.greatest(F.lit(0.0), 1 - x / cfg.scale)
    return emit.select("meter_id", "w", x.alias("x"), score.alias("score"))


def accuracy(out: DataFrame, ref: DataFrame, emit: DataFrame, cfg: ScoreConfig = ScoreConfig()) -> DataFrame:
    """(meter_id, s, score) over the outputs for which the reference has an event."""
    want = ref.where("d").select("meter_id", "s", F.col("event_s").alias("ref_event_s"))
    if cfg.accuracy == "printed":
        scored = timeliness(emit, ScoreConfig(timeliness=cfg.timeliness, unit=cfg.unit, scale=cfg.scale, size=cfg.size)).withColumnRenamed("w", "s")
        return want.join(scored, ["meter_id", "s"]).select("meter_id", "s", "score")
    off = F.abs(F.col("event_s") - F.col("ref_event_s")) * (1 if cfg.unit == "window" else cfg.size)
    score = F.when(F.col("d"), F.greatest(F.lit(0.0), 1 - off / cfg.scale)).otherwise(0.0)
    return want.join(out, ["meter_id", "s"], "left").select("meter_id", "s", F.coalesce(score, F.lit(0.0)).alias("score"))


def audit_outputs(out: DataFrame) -> DataFrame:
    """Whether every window of the run is answered exactly once."""
    counted = out.groupBy("meter_id").agg(F.count("*").alias("n"), F.count_distinct("s").alias("n_distinct"), F.min("s").alias("first_s"), F.max("s").alias("last_s"))
    return counted.withColumn("complete", (F.col("n") == F.col("n_distinct")) & (F.col("n") == F.col("last_s") - F.col("first_s") + 1))


def match_events(out: DataFrame, truth: DataFrame, tol: int = 2) -> DataFrame:
    """One row: precision, recall, F1 and mean offset of one-to-one nearest matches within ``tol`` windows."""
    events = out.where("d").select("meter_id", "event_s").distinct()
    pairs = band_join(events, truth.select("meter_id", "w0"), "event_s", "w0", tol, "meter_id").withColumn("off", F.abs(F.col("event_s") - F.col("w0")))
    mine = F.row_number().over(W.partitionBy("meter_id", "event_s").orderBy("off", "w0"))
    theirs = F.row_number().over(W.partitionBy("meter_id", "w0").orderBy("off", "event_s"))
    matched = pairs.withColumn("a", mine).withColumn("b", theirs).where("a = 1 and b = 1").agg(F.count("*").alias("n"), F.avg("off").alias("mean_offset"))
    n_out, n_truth = events.agg(F.count("*").alias("n_out")), truth.agg(F.count("*").alias("n_truth"))
    row = matched.join(F.broadcast(n_out)).join(F.broadcast(n_truth))  # three one-row tables
    p, r = F.try_divide("n", "n_out"), F.try_divide("n", "n_truth")
    return row.select(p.alias("precision"), r.alias("recall"), F.try_divide(2 * p * r, p + r).alias("f1"), "mean_offset")
