"""From samples to one feature row a window: active, apparent and reactive power of a mains period."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.config import SAMPLE_RATE_HZ, FeatureConfig
from switchscan.sources.scratch import materialize


def active_power(svc: Column, n: Column) -> Column:
    """Mean instantaneous power from the sum of products."""
    return svc / n


def rms(squares: Column, n: Column) -> Column:
    return F.sqrt(squares / n)


def apparent_power(svv: Column, scc: Column, n: Column) -> Column:
    return rms(svv, n) * rms(scc, n)


def reactive_power(p: Column, s: Column) -> Column:
    """The radicand is at least 0 up to rounding."""
    return F.sqrt(F.greatest(s * s - p * p, F.lit(0.0)))


def power_factor(p: Column, s: Column) -> Column:
    return F.when(s != 0, p / s)


def phase_angle(p: Column, q: Column) -> Column:
    return F.atan2(q, p)


def assign_w1(samples: DataFrame, cfg: FeatureConfig = FeatureConfig()) -> DataFrame:
    """Samples with their window ``w``.

    ``count`` and ``id``: by the sample's id, which for dense ids is its position,
    so nothing is sorted. ``numbered``: by position in id order, for ids with
    gaps. ``time``: by the 20 ms window of the id's time.
    """
    if cfg.by == "time":
        width = cfg.size * 1_000_000 // SAMPLE_RATE_HZ
        at = F.timestamp_micros((F.col("i") - cfg.origin) * (1_000_000 // SAMPLE_RATE_HZ))
        return samples.withColumn("w", (F.unix_micros(F.window(at, f"{width} microseconds").start) / width).cast("long"))
    if cfg.by == "numbered":
        return _numbered(samples, cfg.size)
    return samples.withColumn("w", F.expr(f"(i - {cfg.origin}) div {cfg.size}"))


#: Ids of a bucket at most, buckets of a piece, and ids of a word of bits.
SPAN, PIECE, WORD = 1000, 100, 63


def _numbered(samples: DataFrame, size: int) -> DataFrame:
    """Samples with the window ``w`` of their position in id order, without sorting or moving them; ``samples`` is read twice.

    Buckets of ids are counted, and which ids they hold is kept as bits. A
    bucket of distinct ids goes over from one window to the next once at most;
    the bits tell at which id. The buckets' windows and these ids are fetched by
    a join, which Spark broadcasts as long as they are few. A bucket that holds
    an id twice, or samples without an id (first in order), is sorted by itself.
    """
    span = min(size, SPAN)
    words = -(-span // WORD)
    low = lambda x, by: f"{x} div {by} - if({x} % {by} < 0, 1, 0)"
    at = samples.withColumns({"_bucket": F.expr(f"coalesce({low('i', span)}, {max(-(2**63) // span - 1, -(2**63))}L)"), "_place": F.expr(f"cast(coalesce(pmod(i, {span}), 0) as int)")})
    bits = [F.expr(f"bit_or(if(_place div {WORD} = {k}, shiftleft(1L, _place % {WORD}), 0L))").alias(f"b{k}") for k in range(words)]
    counts = at.groupBy("meter_id", "_bucket").agg(F.count("*").alias("n"), *bits)
    counts = materialize(counts.select("*", F.expr(low("_bucket", PIECE)).alias("_piece")).select("meter_id", "_piece", "_bucket", "n", F.array(*[f"b{k}" for k in range(words)]).alias("bits")), "buckets")

    sums = counts.groupBy("meter_id", "_piece").agg(F.sum("n").alias("of_piece"))
    upto = (W.unboundedPreceding, -1)
    first = sums.select("meter_id", "_piece", F.coalesce(F.sum("of_piece").over(W.partitionBy("meter_id").orderBy("_piece").rowsBetween(*upto)), F.lit(0)).alias("first"))
    inner = F.coalesce(F.sum("n").over(W.partitionBy("meter_id", "_piece").orderBy("_bucket").rowsBetween(*upto)), F.lit(0))
    placed = _same(counts.withColumn("inner", inner), first, "meter_id", "_piece").withColumn("start", F.col("first") + F.col("inner"))
    held = F.expr("aggregate(bits, 0L, (a, x) -> a + bit_count(x))")
    placed = placed.withColumn("left", F.expr(f"cast({size} - start % {size} as int)"))  # the place of the next window's first sample among the bucket's
    cut = F.expr(f"""aggregate(transform(bits, (x, k) -> named_struct('k', k, 'x', x)), named_struct('left', left, 'k', -1, 'x', 0L),
 (a, b) -> CASE WHEN a.k >= 0 THEN a WHEN a.left < bit_count(b.x) THEN named_struct('left', a.left, 'k', b.k, 'x', b.x) ELSE named_struct('left', a.left - bit_count(b.x), 'k', -1, 'x', 0L) END,
 a -> a.k * {WORD} + get(filter(sequence(0, {WORD - 1}), p -> (shiftright(a.x, p) & 1) = 1), a.left))""")
    mark = F.when(F.col("n") > held, -1).otherwise(F.expr(f"start div {size}") * (SPAN + 1) + F.when(F.col("n") > F.col("left"), cut).otherwise(span))
    marked = materialize(placed.select("meter_id", "_piece", "_bucket", "start", mark.alias("mark")), "bucket-marks")
    within = F.expr(f"cast(pmod(_bucket, {PIECE}) as int)")
    pieces = marked.groupBy("meter_id", "_piece").agg(F.map_from_entries(F.collect_list(F.struct(within, "mark"))).alias("marks"))
    pieces = materialize(pieces.select("meter_id", "_piece", F.expr(f"transform(sequence(0, {PIECE - 1}), k -> marks[k])").alias("marks")), "piece-marks")

    found = _same(at.withColumn("_piece", F.expr(low("_bucket", PIECE))), pieces, "meter_id", "_piece").withColumn("_mark", F.get("marks", within))
    out = found.where("_mark >= 0").withColumn("w", F.expr(f"_mark div {SPAN + 1} + if(_place >= _mark % {SPAN + 1}, 1, 0)")).select(*samples.columns, "w")
    crowded = marked.where("mark < 0").select("meter_id", "_bucket", "start")
    if crowded.isEmpty():
        return out
    rank = F.row_number().over(W.partitionBy("meter_id", "_bucket").orderBy("i")) - 1
    sorted_ = _same(found.where("_mark < 0"), crowded, "meter_id", "_bucket").withColumn("w", (F.col("start") + rank).cast("long")).withColumn("w", F.expr(f"w div {size}"))
    return out.unionByName(sorted_.select(*samples.columns, "w"))


def _same(left: DataFrame, right: DataFrame, *keys: str) -> DataFrame:
    """An inner join in which null keys meet."""
    other = right.withColumnsRenamed({k: f"_{k}_right" for k in keys})
    met = F.lit(True)
    for k in keys:
        met = met & F.col(k).eqNullSafe(F.col(f"_{k}_right"))
    return left.join(other, met).drop(*[f"_{k}_right" for k in keys])


SUMS = ("n", "svc", "svv", "scc")


def power_sums() -> list[Column]:
    return [F.sum(F.col(a) * F.col(b)).alias(f"s{a}{b}") for a, b in ("vc", "vv", "cc")]


def partial_sums(samples: DataFrame) -> DataFrame:
    """Additive sums of each (meter_id, w): halves of a window merge by adding."""
    return samples.groupBy("meter_id", "w").agg(F.count("*").alias("n"), *power_sums())


def merge_partials(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("meter_id", "w").agg(*[F.sum(c).alias(c) for c in SUMS])


def with_powers(sums: DataFrame, divisor: Column | None = None) -> DataFrame:
    n = F.col("n") if divisor is None else divisor
    out = sums.withColumn("p", active_power(F.col("svc"), n)).withColumn("s", apparent_power(F.col("svv"), F.col("scc"), n))
    return out.withColumn("q", reactive_power(F.col("p"), F.col("s")))


#: Phases of a cell, of which those that a window has are kept as bits.
CELL = 50
#: Rows that are sent to all tasks to pick samples by.
FEW = 500_000


def impute_phase(samples: DataFrame, size: int) -> DataFrame:
    """Samples with absent ones taken from the same phase of the last window that has it (itself filled).

    Which phases a window has is kept as bits. A phase that is absent for some
    windows on end is taken from the one before these, so only such samples are
    looked up and moved; the others stay where they are. Where a sample comes
    twice or lacks a value, all are sorted instead.
    """
    at = samples.select("meter_id", F.expr(f"i div {size}").alias("w"), F.expr(f"i % {size}").alias("phase"), "v", "c")
    cell, bit = F.expr(f"phase div {CELL}"), F.expr(f"shiftleft(1L, cast(phase % {CELL} as int))")
    held = at.groupBy("meter_id", "w", cell.alias("cell")).agg(F.bit_or(bit).alias("has"), F.count("*").alias("n"), F.count_if(F.expr("v is null or c is null or phase < 0 or phase is null")).alias("odd"))
    held = materialize(held, "phases")
    if not held.where("odd > 0 or n <> bit_count(has)").isEmpty():
        return _imputed_in_order(at, size)
    cells = -(-size // CELL)
    span = held.groupBy("meter_id").agg(F.min("w").alias("lo"), F.max("w").alias("hi"))
    every = span.select("meter_id", F.explode(F.sequence("lo", "hi")).alias("w")).select("meter_id", "w", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(cells - 1).cast("long"))).alias("cell"))
    own = every.select("meter_id", "w", "cell", F.lit(0).cast("long").alias("has")).unionByName(held.select("meter_id", "w", "cell", "has"))
    full = F.expr(f"shiftleft(1L, cast(least({CELL}, {size} - cell * {CELL}) as int)) - 1")
    lacks = own.groupBy("meter_id", "w", "cell").agg(F.bit_or("has").alias("has")).withColumn("lacks", full.bitwiseXOR(F.col("has"))).where("lacks <> 0")
    phase = F.explode(F.filter(F.sequence(F.lit(0), F.lit(CELL - 1)), lambda k: F.call_function("shiftright", F.col("lacks"), k).bitwiseAND(F.lit(1)) == 1))
    absent = lacks.select("meter_id", "w", "cell", phase.alias("k")).select("meter_id", "w", (F.col("cell") * CELL + F.col("k")).alias("phase"))
    # windows on end that lack a phase have one donor
    place = F.row_number().over(W.partitionBy("meter_id", "phase").orderBy("w"))
    runs = absent.withColumn("_isle", F.col("w") - place).groupBy("meter_id", "phase", "_isle").agg((F.min("w") - 1).alias("w"), F.max("w").alias("upto"))
    runs = materialize(runs.select("meter_id", "phase", "w", "upto"), "donors")
    asked = runs.groupBy("meter_id", "w", F.expr(f"phase div {CELL}").alias("cell")).agg(F.bit_or(bit).alias("asked"))
    words = materialize(asked.groupBy("meter_id", "w").agg(F.map_from_entries(F.collect_list(F.struct("cell", "asked"))).alias("asked")), "asked-phases")
    few = words.count() <= FEW
    found = at.join(F.broadcast(words), ["meter_id", "w"]) if few else at.hint("merge").join(words, ["meter_id", "w"])
    found = found.withColumn("_word", F.element_at("asked", cell)).where(F.col("_word").bitwiseAND(bit) != 0)
    found = found.select("meter_id", "w", "phase", "v", "c").hint("merge").join(runs, ["meter_id", "w", "phase"])
    taken = found.select("meter_id", F.explode(F.sequence(F.col("w") + 1, F.col("upto"))).alias("w"), "phase", "v", "c")
    made = (F.col("w") * size + F.col("phase")).alias("i")
    return samples.select("meter_id", "i", "v", "c").unionByName(taken.select("meter_id", made, "v", "c"))


def _imputed_in_order(at: DataFrame, size: int) -> DataFrame:
    """``impute_phase`` for samples that come twice or lack a value: phase by phase in order of windows."""
    span = at.groupBy("meter_id").agg(F.min("w").alias("lo"), F.max("w").alias("hi"))
    spine = span.select("meter_id", F.explode(F.sequence("lo", "hi")).alias("w")).select("meter_id", "w", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(size - 1).cast("long"))).alias("phase"))
    order = W.partitionBy("meter_id", "phase").orderBy("w").rowsBetween(W.unboundedPreceding, W.currentRow)
    # the size of generated samples is not known, and all of them would be broadcast if it was taken for small
    full = spine.join(at.hint("merge"), ["meter_id", "w", "phase"], "left")
    full = full.select("meter_id", "w", "phase", F.last("v", ignorenulls=True).over(order).alias("v"), F.last("c", ignorenulls=True).over(order).alias("c"))
    return full.where("v is not null").select("meter_id", (F.col("w") * size + F.col("phase")).alias("i"), "v", "c")


def spine(features: DataFrame) -> DataFrame:
    """Every (meter_id, w) between a meter's first and last window."""
    span = features.groupBy("meter_id").agg(F.min("w").alias("lo"), F.max("w").alias("hi"))
    return span.select("meter_id", F.explode(F.sequence("lo", "hi")).alias("w"))


def extract_features(samples: DataFrame, cfg: FeatureConfig = FeatureConfig(), with_empty: bool = False) -> DataFrame:
    """(meter_id, w, n, svc, svv, scc, p, s, q); ``with_empty`` adds windows without samples (n = 0), as ``cfg.empty`` says."""
    if cfg.repeats == "drop":
        samples = samples.dropDuplicates(["meter_id", "i"])
    if cfg.impute == "phase":
        samples, cfg = impute_phase(samples, cfg.size), replace(cfg, by="id")
    sums = partial_sums(assign_w1(samples, cfg))
    if cfg.tail == "drop" and cfg.by in ("count", "time", "numbered"):
        sums = sums.where(F.col("n") == cfg.size)
    if cfg.least > 1:
        sums = sums.where(F.col("n") >= cfg.least)
    out = with_powers(sums, F.lit(float(cfg.size)) if cfg.divisor == "nominal" else None)
    if not with_empty:
        return out
    out = spine(out).join(out, ["meter_id", "w"], "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))
    if cfg.empty == "carry":
        order = W.partitionBy("meter_id").orderBy("w").rowsBetween(W.unboundedPreceding, W.currentRow)
        out = out.select("meter_id", "w", "n", "svc", "svv", "scc", *[F.last(c, ignorenulls=True).over(order).alias(c) for c in ("p", "s", "q")])
    return out


def restrict(samples: DataFrame, w0: int, w1: int, halo: int = 0, cfg: FeatureConfig = FeatureConfig()) -> DataFrame:
    """Samples of windows w0 - halo to w1, as a range of ids that a scan can skip by."""
    return samples.where(F.col("i").between(cfg.origin + (w0 - halo) * cfg.size, cfg.origin + (w1 + 1) * cfg.size - 1))
