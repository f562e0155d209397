"""Late and missing samples: when to answer for a window, and from what.

Arrival order is the column ``pos``. The frontier at a position is the greatest
id seen so far. All policies are functions of ids and positions alone, so the
answers do not depend on how the stream is cut into batches.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.config import MAX_DELAY_WINDOWS, DetectorConfig, FeatureConfig, WaitFraction, WaitK, WaitQuantile
from switchscan.operators.batch import detect_chunked
from switchscan.operators.features import SUMS, extract_features, partial_sums, power_sums, with_powers
from switchscan.sources.scratch import materialize

#: Positions of one piece of the two-level running maximum.
PIECE = 1_000_000
#: Ids that are listed in one row.
IDS = 65_536


def frontier(arrivals: DataFrame) -> DataFrame:
    """Arrivals with the frontier at each position. A meter is cut into pieces, so no task sorts all of it."""
    pieced = arrivals.withColumn("_piece", F.expr(f"pos div {PIECE}"))
    tops = pieced.groupBy("meter_id", "_piece").agg(F.max("i").alias("_top"))
    before = W.partitionBy("meter_id").orderBy("_piece").rowsBetween(W.unboundedPreceding, -1)
    tops = tops.select("meter_id", "_piece", F.max("_top").over(before).alias("_before"))
    here = W.partitionBy("meter_id", "_piece").orderBy("pos").rowsBetween(W.unboundedPreceding, W.currentRow)
    return pieced.withColumn("_here", F.max("i").over(here)).join(tops, ["meter_id", "_piece"]).withColumn("frontier", F.greatest("_here", "_before")).drop("_here", "_before", "_piece")


def with_lateness(arrivals: DataFrame) -> DataFrame:
    """How many ids each sample is behind the frontier (0: on time)."""
    return frontier(arrivals).withColumn("lateness", F.col("frontier") - F.col("i"))


def stretches(arrivals: DataFrame, cut: int) -> DataFrame:
    """(meter_id, at, n, id): ``n`` arrivals from position ``at`` whose ids go up by one from ``id``.

    Rows that follow each other in position and id become one row where they
    lie, so only these rows are moved and sorted; rows in any other order become
    more of them, at most one a sample. None reaches over a position that
    ``cut`` divides.
    """
    rows = arrivals.select("meter_id", F.col("i").cast("long").alias("i"), F.col("pos").cast("long").alias("pos")).where("i is not null and pos is not null")

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows == 0:
                continue
            meter, i, pos = (c.to_numpy(zero_copy_only=False) for c in b.columns)
            new = np.ones(len(i), bool)
            new[1:] = (np.diff(i) != 1) | (np.diff(pos) != 1) | (meter[1:] != meter[:-1]) | (pos[1:] % cut == 0)
            at = np.flatnonzero(new)
            n = np.diff(np.append(at, len(i)))
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at)), pa.array(pos[at]), pa.array(n.astype(np.int64)), pa.array(i[at])], ["meter_id", "at", "n", "id"])

    meter = arrivals.schema["meter_id"].dataType.simpleString()
    return materialize(rows.mapInArrow(join, f"meter_id {meter}, at long, n long, id long"), "stretches")


def with_before(runs: DataFrame) -> DataFrame:
    """``stretches`` with the frontier before each, null before the first. A meter is cut into pieces as in ``frontier``."""
    pieced = runs.withColumn("_piece", F.expr(f"at div {PIECE}"))
    last = F.max(F.col("id") + F.col("n") - 1)
    tops = pieced.groupBy("meter_id", "_piece").agg(last.alias("_top"))
    earlier = W.partitionBy("meter_id").orderBy("_piece").rowsBetween(W.unboundedPreceding, -1)
    tops = tops.select("meter_id", "_piece", F.max("_top").over(earlier).alias("_before"))
    here = W.partitionBy("meter_id", "_piece").orderBy("at").rowsBetween(W.unboundedPreceding, -1)
    return pieced.withColumn("_here", last.over(here)).join(tops.hint("merge"), ["meter_id", "_piece"]).select("meter_id", "at", "n", "id", F.greatest("_here", "_before").alias("before"))


#: Rows that are sent to all tasks to pick samples by.
FEW = 500_000
#: Positions of one cell in which a window's samples are counted.
CELL = 50


def _windows(arrivals: DataFrame, size: int, origin: int, *sums) -> DataFrame:
    """One row a window: how many samples, the first and last position, the id that came first and the greatest (ids from ``origin`` on)."""
    own = arrivals.withColumn("i", F.col("i") - origin).withColumn("w", F.expr(f"i div {size}"))
    return own.groupBy("meter_id", "w").agg(F.count("*").alias("n"), *sums, F.min("pos").alias("first"), F.max("pos").alias("last"), F.min_by("i", "pos").alias("opened"), F.max("i").alias("top"))


def _pick(samples: DataFrame, asked: DataFrame, keys: list[str], name: str) -> DataFrame | None:
    """``samples`` joined with ``asked``; None if nothing is asked. Few rows go to the samples; else both move. Samples are never broadcast."""
    asked = materialize(asked, name)
    n = asked.count()
    if n == 0:
        return None
    return samples.join(F.broadcast(asked), keys) if n <= FEW else samples.hint("merge").join(asked, keys)


def _quantile_turns(arrivals: DataFrame, windows: DataFrame, policy: WaitQuantile, size: int) -> DataFrame:
    """(meter_id, w, at): positions from which the bound is at ``w`` or later: where a step begins or a window is first seen.

    The windows to wait are the quantile of lateness over the arrivals of the
    steps before, one step being ``size`` arrivals. Lateness is counted in
    windows, at most k, so a step is one row of k + 1 counts, each of all up to its class, and the horizon a
    few steps; nothing slides over samples, and no sample is sorted.
    """
    runs = with_before(stretches(arrivals, size)).withColumn("_step", F.expr(f"at div {size}")).withColumn("_late", F.greatest(F.coalesce(F.col("before") - F.col("id"), F.lit(0)), F.lit(0)))
    # lateness falls by one with each sample of a stretch, so it has two classes at most: its first one and the one below
    runs = runs.withColumn("_class", F.expr(f"(_late + {size - 1}) div {size}"))
    runs = runs.withColumn("_of_first", F.when(F.col("_class") == 0, F.col("n")).otherwise(F.least("n", F.col("_late") - (F.col("_class") - 1) * size)))
    own, below = F.least("_class", F.lit(policy.k)), F.least(F.col("_class") - 1, F.lit(policy.k))
    late = [F.sum(F.when(own <= b, F.col("_of_first")).otherwise(0) + F.when(below <= b, F.col("n") - F.col("_of_first")).otherwise(0)).alias(f"c{b}") for b in range(policy.k + 1)]
    counts = runs.groupBy("meter_id", "_step").agg(F.min("at").alias("at"), F.min(F.greatest("before", "id")).alias("frontier"), *late)
    before = W.partitionBy("meter_id").orderBy("_step").rowsBetween(-max(policy.horizon // size, 1), -1)
    summed = counts.select("meter_id", "_step", "at", "frontier", *[F.coalesce(F.sum(f"c{b}").over(before), F.lit(0)).alias(f"c{b}") for b in range(policy.k + 1)])
    enough = sum((F.when(F.col(f"c{b}") < policy.q * F.col(f"c{policy.k}"), 1).otherwise(0) for b in range(policy.k + 1)), F.lit(0))
    waits = materialize(summed.select("meter_id", "_step", "at", "frontier", enough.alias("wait")), "waits")
    begins = waits.select("meter_id", (F.expr(f"frontier div {size}") - F.col("wait")).alias("w"), "at")
    opens = windows.select("meter_id", F.col("w").alias("own"), F.col("first").alias("at"), F.expr(f"first div {size}").alias("_step"))
    opens = opens.join(waits.select("meter_id", "_step", "wait"), ["meter_id", "_step"]).select("meter_id", (F.col("own") - F.col("wait")).alias("w"), "at")
    return begins.unionByName(opens)


def _nth(samples: DataFrame, windows: DataFrame, need: int) -> DataFrame:
    """(meter_id, w, full): position of the ``need``-th arrival of ``windows``, all of which have more.

    Arrivals are counted in cells of few positions. Where the cell with the one
    asked for holds other windows' samples too, its own are ranked.
    """
    rows = _pick(samples, windows.select("meter_id", "w"), ["meter_id", "w"], "more")
    if rows is None:
        return windows.select("meter_id", "w", F.col("last").alias("full"))
    rows = rows.withColumn("cell", F.expr(f"pos div {CELL}"))
    counts = rows.groupBy("meter_id", "w", "cell").agg(F.count("*").alias("n"), F.min("pos").alias("from"), F.max("pos").alias("to"))
    upto = F.sum("n").over(W.partitionBy("meter_id", "w").orderBy("cell").rowsBetween(W.unboundedPreceding, W.currentRow))
    held = counts.withColumn("rank", F.lit(need) - (upto - F.col("n"))).where("rank between 1 and n")
    held = materialize(held, "nth-cells")
    dense = F.expr("to - from + 1 = n")
    out = held.where(dense).select("meter_id", "w", (F.col("from") + F.col("rank") - 1).alias("full"))
    mixed = _pick(rows, held.where(~dense).select("meter_id", "w", "cell", "rank"), ["meter_id", "w", "cell"], "mixed-cells")
    if mixed is None:
        return out
    place = F.row_number().over(W.partitionBy("meter_id", "w").orderBy("pos"))
    return out.unionByName(mixed.withColumn("place", place).where("place = rank").select("meter_id", "w", F.col("pos").alias("full")))


def _firsts(windows: DataFrame) -> DataFrame:
    """(meter_id, w, seen, until): the windows that were the least one seen, from when to when."""
    arrived = windows.select("meter_id", "w", F.col("first").alias("seen"))
    before = W.partitionBy("meter_id").orderBy("seen").rowsBetween(W.unboundedPreceding, -1)
    least = arrived.withColumn("lower", F.min("w").over(before)).where("lower is null or w < lower")
    return least.select("meter_id", "w", "seen", F.lead("seen").over(W.partitionBy("meter_id").orderBy("seen")).alias("until"))


def _answers(arrivals: DataFrame, windows: DataFrame, policy, size: int, origin: int) -> DataFrame:
    """(meter_id, w, emit_pos) from one row a window; samples are looked at again only for ranks and quantiles."""
    arrivals = arrivals.withColumn("i", F.col("i") - origin)
    span = windows.groupBy("meter_id").agg(F.min("w").alias("lo"), F.max("w").alias("hi"), F.max("last").alias("end"))
    due = span.select("meter_id", "end", F.explode(F.sequence("lo", "hi")).alias("w"))
    # the first position at which the bound passes w or any later window
    if isinstance(policy, WaitQuantile):
        turns = _quantile_turns(arrivals, windows, policy, size)
    else:
        turns = windows.select("meter_id", (F.col("w") - policy.k).alias("w"), F.col("first").alias("at"))
    crossed = turns.groupBy("meter_id", "w").agg(F.min("at").alias("at"))
    marks = due.select("meter_id", (F.col("w") + 1).alias("w"), F.lit(None).cast("long").alias("at"), F.lit(True).alias("asked"))
    marks = marks.unionByName(crossed.withColumn("asked", F.lit(False)))
    # taken backwards: Spark works a frame that ends with the partition out anew for every row
    onward = W.partitionBy("meter_id").orderBy(F.col("w").desc()).rangeBetween(W.unboundedPreceding, 0)
    bound = marks.withColumn("bound", F.min("at").over(onward)).where("asked").select("meter_id", (F.col("w") - 1).alias("w"), "bound")
    need = math.ceil(policy.theta * size) if isinstance(policy, WaitFraction) else size
    full = windows.where(F.col("n") == need).select("meter_id", "w", F.col("last").alias("full"))
    samples = arrivals.select("meter_id", F.expr(f"i div {size}").alias("w"), "pos")
    full = full.unionByName(_nth(samples, windows.where(F.col("n") > need), need))
    ready = due.join(bound, ["meter_id", "w"], "left").join(full, ["meter_id", "w"], "left")
    ready = materialize(ready.select("meter_id", "w", F.least("bound", "full", "end").alias("ready")), "ready")
    begun = _firsts(windows).join(ready, ["meter_id", "w"]).where(F.col("until").isNull() | (F.greatest("seen", "ready") < F.col("until")))
    begun = begun.groupBy("meter_id").agg(F.max("w").alias("begin"))
    order = W.partitionBy("meter_id").orderBy("w").rowsBetween(W.unboundedPreceding, W.currentRow)
    return ready.join(begun, "meter_id").where("w >= begin").select("meter_id", "w", F.max("ready").over(order).alias("emit_pos"))


def emit_positions(arrivals: DataFrame, policy=WaitK(), size: int = 1000, origin: int = 0) -> DataFrame:
    """(meter_id, w, emit_pos, frontier): where each window is answered, in window order and once.

    A window is ready when the policy's share of it is there, or when an id
    beyond its end by more than k windows was seen; at the end of the stream all
    are. The first window answered is the least one seen when it is ready, so a
    stream may begin at any id. Samples are added up once, by window, and never
    sorted: the frontier moves to a window when the first sample of it or of a
    later one comes, so it follows from these rows but for its place within its
    window, for which that window's samples are looked at once more.
    """
    windows = materialize(_windows(arrivals, size, origin), "windows")
    emitted = _answers(arrivals, windows, policy, size, origin)
    known = windows.select("meter_id", F.col("first").alias("emit_pos"), F.col("w").alias("ahead"), F.lit(None).cast("long").alias("w"))
    marks = known.unionByName(emitted.withColumn("ahead", F.lit(None).cast("long")))
    upto = W.partitionBy("meter_id").orderBy("emit_pos").rangeBetween(W.unboundedPreceding, 0)
    at = marks.withColumn("ahead", F.max("ahead").over(upto)).where("w is not null")
    there = windows.select("meter_id", F.col("w").alias("ahead"), "first", "last", "opened", "top")
    frontier = F.when(F.col("emit_pos") >= F.col("last"), F.col("top")).when(F.col("emit_pos") == F.col("first"), F.col("opened"))
    at = materialize(at.join(there, ["meter_id", "ahead"]).select("meter_id", "w", "emit_pos", "ahead", frontier.alias("frontier")), "answers")
    asked = at.where("frontier is null").select("meter_id", F.col("ahead"), "emit_pos").distinct()
    samples = arrivals.select("meter_id", F.expr(f"(i - {origin}) div {size}").alias("ahead"), (F.col("i") - origin).alias("i"), "pos")
    seen = _pick(samples, asked, ["meter_id", "ahead"], "asked")
    if seen is not None:
        tops = seen.where("pos <= emit_pos").groupBy("meter_id", "emit_pos").agg(F.max("i").alias("seen"))
        at = at.join(tops, ["meter_id", "emit_pos"], "left").withColumn("frontier", F.coalesce("frontier", "seen"))
    return at.select("meter_id", "w", "emit_pos", (F.col("frontier") + origin).alias("frontier"))


def features_at(arrivals: DataFrame, emit: DataFrame, cfg: FeatureConfig = FeatureConfig(by="id"), windows: DataFrame | None = None) -> DataFrame:
    """Features of every due window from the samples that had arrived when it was answered; n = 0 and null powers without any.

    With the sums of all samples of each window (``windows``), only those of windows that were answered before their last sample are read.
    """
    w = F.expr(f"(i - {cfg.origin}) div {cfg.size}")
    asked, sums = emit.select("meter_id", "w", "emit_pos"), None
    if windows is not None:
        both = asked.join(windows, ["meter_id", "w"])
        sums, asked = both.where("last <= emit_pos").select("meter_id", "w", *SUMS), both.where("last > emit_pos").select("meter_id", "w", "emit_pos")
    seen = _pick(arrivals.select("meter_id", w.alias("w"), "v", "c", "pos"), asked, ["meter_id", "w"], "cut")
    if seen is not None:
        part = partial_sums(seen.where("pos <= emit_pos"))
        sums = part if sums is None else sums.unionByName(part)
    elif sums is None:
        sums = partial_sums(arrivals.select("meter_id", w.alias("w"), "v", "c")).where("false")
    powers = with_powers(sums, F.lit(float(cfg.size)) if cfg.divisor == "nominal" else None)
    return emit.select("meter_id", "w").join(powers, ["meter_id", "w"], "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))


def detect_disordered(arrivals: DataFrame, policy=WaitK(), cfg: DetectorConfig = DetectorConfig(), features: FeatureConfig = FeatureConfig(by="id"), chunk_windows: int = 20_000) -> DataFrame:
    """One output a due window, from what had arrived when the policy answered.

    Detection runs in chunks; windows without samples are answered beside it.
    """
    windows = materialize(_windows(arrivals, features.size, features.origin, *power_sums()), "windows")
    emit = materialize(_answers(arrivals, windows, policy, features.size, features.origin), "emit")
    at = materialize(features_at(arrivals, emit, features, windows), "features-at")
    found = detect_chunked(at.where("p is not null"), cfg, chunk_windows).select("meter_id", F.col("s").alias("w"), "d", "event_s")
    return at.select("meter_id", "w").join(found, ["meter_id", "w"], "left").select("meter_id", F.col("w").alias("s"), F.coalesce("d", F.lit(False)).alias("d"), "event_s")


def detect_arrived(arrivals: DataFrame, cfg: DetectorConfig = DetectorConfig(), features: FeatureConfig = FeatureConfig(by="id"), chunk_windows: int = 20_000) -> DataFrame:
    """What the detector says with all samples that ever arrive, in order: the reference without the missing ones."""
    return detect_chunked(materialize(extract_features(arrivals, features), "arrived"), cfg, chunk_windows)


def classify_absent(arrivals: DataFrame, bound: int = MAX_DELAY_WINDOWS * 1000) -> DataFrame:
    """(meter_id, i, class) of every id up to the greatest: on_time, late, missing, or undecided while it may still come."""
    runs = stretches(arrivals, IDS)
    last = F.col("id") + F.col("n") - 1
    late = F.least("n", F.greatest(F.coalesce(F.col("before") - F.col("id"), F.lit(0)), F.lit(0)))  # of a stretch, the first so many are late
    parts = F.array(F.struct(F.lit("late").alias("class"), F.col("id").alias("a"), (F.col("id") + late - 1).alias("b")), F.struct(F.lit("on_time").alias("class"), (F.col("id") + late).alias("a"), last.alias("b")))
    seen = with_before(runs).select("meter_id", F.inline(parts)).where("a <= b").select("meter_id", F.explode(F.sequence("a", "b")).alias("i"), "class")
    # ids that no stretch holds: gaps between stretches in order of their ids, a range of ids at a time, which begins and ends with a mark
    low = lambda x: F.expr(f"({x} - pmod({x}, {IDS})) div {IDS}")
    span = runs.groupBy("meter_id").agg(F.min("id").alias("lo"), F.max(last).alias("hi"))
    ranges = span.select("meter_id", "lo", "hi", F.explode(F.sequence(low("lo"), low("hi"))).alias("range"))
    begin, end = F.greatest("lo", F.col("range") * IDS), F.least("hi", F.col("range") * IDS + (IDS - 1))
    mark = lambda a: F.struct(a.alias("a"), (a - 1).alias("b"))
    marks = ranges.select("meter_id", "range", "hi", F.inline(F.array(mark(begin), mark(end + 1))))
    held = runs.select("meter_id", F.col("id").alias("a"), last.alias("b"))
    held = held.select("meter_id", F.explode(F.sequence(low("a"), low("b"))).alias("range"), F.lit(None).cast("long").alias("hi"), "a", "b")
    held = held.withColumns({"a": F.greatest("a", F.col("range") * IDS), "b": F.least("b", F.col("range") * IDS + (IDS - 1))})
    order = W.partitionBy("meter_id", "range").orderBy("a", "b")
    gaps = marks.unionByName(held).select("meter_id", F.max("hi").over(order).alias("hi"), (F.max("b").over(order.rowsBetween(W.unboundedPreceding, -1)) + 1).alias("from"), (F.col("a") - 1).alias("upto"))
    absent = gaps.where("from <= upto").select("meter_id", "hi", F.explode(F.sequence("from", "upto")).alias("i"))
    return seen.unionByName(absent.select("meter_id", "i", F.when(F.col("hi") > F.col("i") + bound, "missing").otherwise("undecided").alias("class")))
