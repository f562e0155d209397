"""Sample streams with known switching times, made from the star-schema tables by whole-number arithmetic.

Each has a Spark form and DuckDB text with the same rows. Fixed values below are
the fixture's own definition (see FIXTURES.md).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.sources.scratch import materialize

#: Appliance of an event type, its amplitude, its shift in samples.
APPLIANCES = (("click", 20, 0), ("view", 35, 60), ("error", 60, 120), ("purchase", 90, 30), ("signup", 140, 90))
GAP = 24
#: Windows that are made from one row, of 32 toggles.
BLOCK = 32 * GAP


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _k(col: str = "props") -> Column:
    return F.regexp_extract(F.col(col), "([0-9]+)", 1).cast("long")


def direct_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """noise without switches."""
    return table(spark, sf_dir, "events").select(F.lit(0).alias("meter_id"), F.col("event_id").alias("i"), F.round(F.col("value") * 100).alias("v"), _k().cast("double").alias("c"))


DIRECT_EVENTS = "SELECT 0 AS meter_id, event_id AS i, round(value * 100) AS v, CAST(regexp_extract(props, '([0-9]+)', 1) AS DOUBLE) AS c FROM events"


def direct_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """four meters by volume."""
    order = W.partitionBy("meter_id").orderBy("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice")
    rows = table(spark, sf_dir, "lineitem").withColumn("meter_id", (F.col("l_suppkey") % 4).cast("int"))
    return rows.select("meter_id", (F.row_number().over(order) - 1).cast("long").alias("i"), F.col("l_quantity").alias("v"), F.round(F.col("l_discount") * 100).alias("c"))


DIRECT_LINEITEM = """SELECT CAST(l_suppkey % 4 AS INTEGER) AS meter_id, row_number() OVER (PARTITION BY l_suppkey % 4
 ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice) - 1 AS i, l_quantity AS v, round(l_discount * 100) AS c FROM lineitem"""


def schedule(spark: SparkSession, sf_dir: str, toggles: int | None = None, meters: int = 1, of: str = "supplier") -> DataFrame:
    """F3, and with several meters F7's: the true switching times, one for each row of a whole table. Tests take the first ``toggles``."""
    kinds = [a for a, _, _ in APPLIANCES]
    if of == "events":
        row = table(spark, sf_dir, "events").select(F.col("event_id").alias("n"), F.col("user_id").alias("u"), F.col("event_type").alias("appliance"), (_k() % 5).alias("late"))
    else:
        which = F.element_at(F.array(*map(F.lit, kinds)), (F.col("s_nationkey") % 5 + 1).cast("int"))
        row = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("n"), F.col("s_suppkey").alias("u"), which.alias("appliance"), F.expr("s_nationkey div 5 % 5").alias("late"))
    row = row if toggles is None else row.where(F.col("n") < toggles)
    meter = (F.col("u") % meters).cast("int")
    toggle = F.col("n") if meters == 1 else (F.row_number().over(W.partitionBy(meter).orderBy("n")) - 1).cast("long")
    row = row.select(toggle.alias("toggle"), meter.alias("meter_id"), "appliance", "late")
    known = spark.createDataFrame(list(APPLIANCES), "appliance string, amp int, shift int")
    return row.withColumn("w0", F.col("toggle") * GAP + 12 + F.col("late")).join(F.broadcast(known), "appliance").select("toggle", "meter_id", "appliance", "w0", "amp", "shift")


def schedule_sql(toggles: int | None = None, meters: int = 1, of: str = "supplier") -> str:
    kinds = ", ".join(f"('{a}', {amp}, {shift})" for a, amp, shift in APPLIANCES)
    names = ", ".join(f"'{a}'" for a, _, _ in APPLIANCES)
    if of == "events":
        row = "SELECT event_id AS n, user_id AS u, event_type AS appliance, CAST(regexp_extract(props, '([0-9]+)', 1) AS BIGINT) % 5 AS late FROM events"
    else:
        row = f"SELECT s_suppkey AS n, s_suppkey AS u, [{names}][s_nationkey % 5 + 1] AS appliance, s_nationkey // 5 % 5 AS late FROM supplier"
    toggle = "n" if meters == 1 else f"row_number() OVER (PARTITION BY u % {meters} ORDER BY n) - 1"
    few = "" if toggles is None else f" WHERE n < {toggles}"
    return f"""SELECT toggle, meter_id, appliance, toggle * {GAP} + 12 + late AS w0, amp, shift FROM (SELECT {toggle} AS toggle,
 CAST(u % {meters} AS INTEGER) AS meter_id, appliance, late FROM ({row}){few})
 JOIN (VALUES {kinds}) t(appliance, amp, shift) USING (appliance)"""


def _wave(s: str, floor: str) -> str:
    """Parabola up in the first half period, down in the second, as SQL text."""
    return f"(CASE WHEN {s} < 500 THEN ({s}) * (500 - ({s})) {floor} 100 ELSE -((({s}) - 500) * (1000 - ({s})) {floor} 100) END)"


def _current(floor: str, levels: dict[str, str]) -> str:
    base = f"(50 + (37 * w) % 3) * {_wave('s', floor)}"
    return " + ".join([base, *[f"{levels[a]} * {_wave(f'((s + {1000 - shift}) % 1000)', floor)}" for a, _, shift in APPLIANCES]])


def _levels(spark: SparkSession, sched: DataFrame) -> DataFrame:
    """(meter_id, w, levels of the appliances) of every window, none of which is moved: blocks of windows are dealt, each with its flips and the levels it begins with."""
    names = [a for a, _, _ in APPLIANCES]
    span = sched.groupBy("meter_id").agg((F.count("*") * GAP + GAP).alias("n"))
    blocks = span.select("meter_id", "n", F.explode(F.expr(f"sequence(0L, (n - 1) div {BLOCK})")).alias("block"))
    flips = sched.select("meter_id", F.expr(f"w0 div {BLOCK}").alias("block"), F.col("w0").alias("w"), *[F.when(F.col("appliance") == a, 1).otherwise(0).cast("long").alias(a) for a in names])
    none = [F.lit(0).cast("long").alias(a) for a in names]
    counts = flips.groupBy("meter_id", "block").agg(*[F.sum(a).alias(a) for a in names], F.lit(None).cast("long").alias("n"))
    counts = counts.unionByName(blocks.select("meter_id", "block", *none, "n")).groupBy("meter_id", "block").agg(*[F.sum(a).alias(a) for a in names], F.max("n").alias("n")).where("n is not null")
    before = W.partitionBy("meter_id").orderBy("block").rowsBetween(W.unboundedPreceding, -1)  # a row a block
    begins = counts.select("meter_id", "block", (F.col("block") * BLOCK).alias("w"), *[F.coalesce(F.sum(a).over(before), F.lit(0)).alias(a) for a in names], F.least("n", (F.col("block") + 1) * BLOCK).alias("end"))
    marks = begins.unionByName(flips.withColumn("end", F.lit(None).cast("long")))
    marks = marks.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "meter_id", "block")
    marks = marks.groupBy("meter_id", "block", "w").agg(*[F.sum(a).alias(a) for a in names], F.max("end").alias("end"))
    own = W.partitionBy("meter_id", "block").orderBy("w")
    whole = own.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    held = marks.select("meter_id", "w", *[(F.sum(a).over(own) % 2 * amp).alias(a) for a, amp, _ in APPLIANCES], F.max("end").over(whole).alias("end"), F.lead("w").over(own).alias("next"))
    held = held.withColumn("upto", F.coalesce("next", "end")).where("end is not null and upto > w")
    return held.select("meter_id", F.explode(F.expr("sequence(w, upto - 1)")).alias("w"), *names)


def waveform(spark: SparkSession, sf_dir: str, toggles: int | None = None, meters: int = 1, of: str = "supplier") -> DataFrame:
    """F4 (one meter) or F7: complete, in order. Built window by window; the samples of a window never leave their task."""
    return samples_of(windows(spark, sf_dir, toggles, meters, of))


def windows(spark: SparkSession, sf_dir: str, toggles: int | None = None, meters: int = 1, of: str = "supplier") -> DataFrame:
    """The windows of ``waveform``: meter_id, w and the appliances' levels."""
    return _levels(spark, schedule(spark, sf_dir, toggles, meters, of))


def samples_of(level: DataFrame, *keep: str) -> DataFrame:
    """The samples of ``windows``, in their order, with the columns ``keep`` of their window."""
    rows = level.withColumn("s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(999).cast("long"))))
    c = _current("div", {a: a for a, _, _ in APPLIANCES})
    return rows.select("meter_id", (F.col("w") * 1000 + F.col("s")).alias("i"), F.expr(_wave("s", "div")).cast("double").alias("v"), F.expr(c).cast("double").alias("c"), *keep)


def waveform_sql(toggles: int | None = None, meters: int = 1, of: str = "supplier") -> str:
    levels = {a: f"coalesce((SELECT count(*) % 2 * {amp} FROM sched t WHERE t.meter_id = ws.meter_id AND t.appliance = '{a}' AND t.w0 <= ws.w), 0) AS {a}" for a, amp, _ in APPLIANCES}
    return f"""WITH sched AS MATERIALIZED ({schedule_sql(toggles, meters, of)}),
 ws AS (SELECT meter_id, unnest(generate_series(0, n - 1)) AS w FROM (SELECT meter_id, count(*) * {GAP} + {GAP} AS n FROM sched GROUP BY meter_id)),
 lv AS MATERIALIZED (SELECT meter_id, w, {", ".join(levels.values())} FROM ws)
 SELECT meter_id, w * 1000 + s AS i, CAST({_wave("s", "//")} AS DOUBLE) AS v, CAST({_current("//", {a: a for a, _, _ in APPLIANCES})} AS DOUBLE) AS c
 FROM lv, (SELECT unnest(generate_series(0, 999)) AS s)"""


_MISSING = "(((i {d} 1000) % 97 = 50) OR ((i {d} 1000) % 5 = 2 AND (7919 * i + 13) % 101 = 0))"
#: Ids by which a sample comes late at most.
LATEST = 20_000
_DELAY = "CASE WHEN (31 * (i {d} 100)) % {every} = 0 THEN (7919 * (i {d} 100)) % 20001 ELSE 0 END"


def gappy(spark: SparkSession, sf_dir: str, toggles: int | None = None, of: str = "supplier") -> DataFrame:
    """F5 without late samples, and without positions: the samples that are not lost."""
    return waveform(spark, sf_dir, toggles, of=of).where(f"NOT {_MISSING.format(d='div')}")


def _arriving(windows: pa.Table, every: int, missing: bool, late: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, delays and places among ``windows`` of the samples that arrive in a block, in order of arrival; as in ``_MISSING`` and ``_DELAY``."""
    w, lo = windows["w"].to_numpy(), windows["block"][0].as_py() * BLOCK * 1000
    ids = w[:, None] * 1000 + np.arange(1000)
    delay = np.zeros_like(ids)
    if late:
        hundred = ids[:, ::100] // 100
        delay = np.repeat(np.where(31 * hundred % every == 0, 7919 * hundred % (LATEST + 1), 0), 100, axis=1)
    due = ids + delay
    keep = (due >= lo) & (due < lo + BLOCK * 1000)
    if missing:
        some = w % 5 == 2
        keep[some] &= (7919 * ids[some] + 13) % 101 != 0
        keep[w % 97 == 50] = False
    place = np.repeat(np.arange(len(w)), keep.sum(axis=1))
    order = np.argsort(due[keep], kind="stable")  # ids ascend, so equal times stay in their order
    return ids[keep][order], delay[keep][order], place[order]


def disordered(spark: SparkSession, sf_dir: str, toggles: int | None = None, every: int = 37, missing: bool = True, late: bool = True, of: str = "supplier") -> DataFrame:
    """samples lost and late, with their arrival position ``pos``.

    Windows are dealt to the blocks of time in which samples of theirs arrive, at
    most two, and each block is put in order by its task: samples never move.
    """
    bits = sum((F.when(F.col(a) > 0, 1 << k).otherwise(0) for k, (a, _, _) in enumerate(APPLIANCES)), F.lit(0)).cast("int")
    last = (LATEST + 999) // 1000 if late else 0  # windows until a window's last sample may come
    into = F.array_distinct(F.array(F.expr(f"w div {BLOCK}"), F.expr(f"(w + {last}) div {BLOCK}")))
    dealt = materialize(_levels(spark, schedule(spark, sf_dir, toggles, of=of)).select("meter_id", "w", bits.alias("on"), F.explode(into).alias("block")), "dealt")
    by = ["meter_id", "block"]
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def count(windows: pa.Table) -> pa.Table:
        n = len(_arriving(windows, every, missing, late)[0])
        return pa.table({"meter_id": windows["meter_id"][:1], "block": windows["block"][:1], "_n": pa.array([n], pa.int64())})

    def arrive(windows: pa.Table) -> pa.Table:
        i, delay, place = _arriving(windows, every, missing, late)
        pos = np.arange(len(i)) + windows["first"][0].as_py()
        meter = np.full(len(i), windows["meter_id"][0].as_py(), np.int32)
        return pa.table({"meter_id": meter, "i": i, "delay": delay, "pos": pos, "on": windows["on"].to_numpy()[place]})

    counts = dealt.repartition(parts, *by).groupBy(*by).applyInArrow(count, "meter_id int, block long, _n long")
    before = W.partitionBy("meter_id").orderBy("block").rowsBetween(W.unboundedPreceding, -1)
    first = materialize(counts.select(*by, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("first")), "firsts")
    placed = dealt.join(F.broadcast(first), by).repartition(parts, *by)
    rows = placed.groupBy(*by).applyInArrow(arrive, "meter_id int, i long, delay long, pos long, on int")
    level = {a: F.expr(f"(shiftright(on, {k}) & 1) * {amp}L") for k, (a, amp, _) in enumerate(APPLIANCES)}
    rows = rows.withColumns({"w": F.expr("i div 1000"), "s": F.expr("i % 1000"), **level})
    c = _current("div", {a: a for a, _, _ in APPLIANCES})
    return rows.select("meter_id", "i", F.expr(_wave("s", "div")).cast("double").alias("v"), F.expr(c).cast("double").alias("c"), "delay", "pos")


def disordered_sql(toggles: int | None = None, every: int = 37, missing: bool = True, late: bool = True) -> str:
    keep = f"WHERE NOT {_MISSING.format(d='//')}" if missing else ""
    delay = _DELAY.format(d="//", every=every) if late else "0"
    return f"""SELECT *, row_number() OVER (PARTITION BY meter_id ORDER BY i + delay, i) - 1 AS pos FROM (SELECT *, {delay} AS delay FROM ({waveform_sql(toggles)}) {keep})"""


def _sixths(x: Column) -> Column:
    """``x`` to six places, rounded in binary as SQL does: Spark rounds the decimal text of a double, which differs where it ends in 5."""
    return F.round(x * 1e6) / 1e6


def contest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F8: one row of measures a solution."""
    line = table(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("solution")).agg(
        (F.count("*") % 7 != 0).alias("valid"), F.sum("l_quantity").alias("k0"), _sixths(F.avg(F.round(F.col("l_tax") * 100)) / 100).alias("k1"),
        _sixths(F.avg(F.round(F.col("l_discount") * 100)) / 100).alias("k3"), _sixths(F.count_if(F.col("l_returnflag") == "R") / F.count("*")).alias("k4"),
    )
    return line.join(table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("solution"), F.col("s_acctbal").alias("paper_score")), "solution")


CONTEST = """SELECT l.*, s_acctbal AS paper_score FROM (SELECT l_suppkey AS solution, count(*) % 7 <> 0 AS valid, sum(l_quantity) AS k0,
 round(avg(round(l_tax * 100)) / 100, 6) AS k1, round(avg(round(l_discount * 100)) / 100, 6) AS k3,
 round(count(*) FILTER (l_returnflag = 'R') / count(*), 6) AS k4 FROM lineitem GROUP BY l_suppkey) l JOIN supplier ON s_suppkey = solution"""


def image_polls(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """two polls of (image, digest)."""
    d = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("image"), "text")
    first = d.where("image % 50 <> 9").select("image", F.sha2("text", 256).alias("digest"))
    second = d.where("image % 50 <> 7").select("image", F.sha2(F.when(F.col("image") % 10 == 3, F.concat("text", F.lit("x"))).otherwise(F.col("text")), 256).alias("digest"))
    return first, second


POLL_1 = "SELECT doc_id AS image, sha256(text) AS digest FROM documents WHERE doc_id % 50 <> 9"
POLL_2 = "SELECT doc_id AS image, sha256(CASE WHEN doc_id % 10 = 3 THEN text || 'x' ELSE text END) AS digest FROM documents WHERE doc_id % 50 <> 7"


def exchanges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """requests (user turns) with the turn that answers them, if the next one does."""
    order = W.partitionBy("conv_id").orderBy("turn")
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.lead("turn").over(order).alias("next_turn"), F.lead("role").over(order).alias("next_role"))
    return c.where("role = 'user'").select("conv_id", "turn", F.when(F.col("next_role") == "assistant", F.col("next_turn")).alias("answer"))


EXCHANGES = """SELECT conv_id, turn, CASE WHEN next_role = 'assistant' THEN next_turn END AS answer FROM (SELECT conv_id, turn, role,
 lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS next_turn, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next_role FROM conversations) WHERE role = 'user'"""
