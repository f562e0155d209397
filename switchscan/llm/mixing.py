"""Mixing sources to target weights by Pareto order sampling.

Every document gets an expected number of copies: its source's target shared
over the source's length classes, longer ones somewhat more, none above the
repeat limit. The whole part is certain. The fraction is the inclusion
probability of one more copy: documents are ranked by (odds of a uniform
number) / (odds of inclusion), lowest first, and a source takes the prefix
whose words come nearest to what is left of its target.

No source is gathered into one task. The rank is a number in (0, 1) cut into
65,536 equal cells; words are summed by (source, cell) with map-side sums, one
cell in each source holds the cut, and only that cell's rows are sorted.

Defined results: null text has size 0 and no copies to gain; a null source is
a source of its own, last in order; rows that repeat an id share one random
number, so they are taken or left together, as are documents of equal rank;
an empty table gives no rows; with ``keep_text`` columns of the input that are
named like one made here (``doc_id`` among them) are given back as ``doc_id_``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.llm.storage import materialize, unpacked, whole_row

WORD = "[^\\x20\\x09-\\x0D]+"
CELLS = 65536
TINY = 1e-9


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def length_class(size: Column) -> Column:
    """0 for no words, then one class for each doubling."""
    return F.when(size > 0, F.floor(F.log2(size)) + 1).otherwise(0).cast("int")


def class_weight(cls: Column) -> Column:
    """Expected copies rise slowly with the length class."""
    return 1.0 + cls / 32.0


def source_targets(sizes: DataFrame, weights: tuple[float, ...], share: float, max_repeat: float) -> DataFrame:
    """(source, source_size) to (source, source_size, target): the budget by weight, none above its cap.

    A source is at its cap when filling every source up to its own ratio of
    cap to weight costs no more than the budget; what the others share follows
    at once, so no rounds are needed. One row a source.
    """
    table = F.array(*[F.lit(float(w)) for w in weights])
    everything = W.partitionBy()
    ranked = sizes.withColumn("_rank", F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1).select(
        "source", "source_size", "_rank",
        F.get(table, (F.col("_rank") % len(weights)).cast("int")).alias("_w"),
        (F.col("source_size") * float(max_repeat)).alias("_cap"),
        (F.sum("source_size").over(everything) * float(share)).alias("_budget"),
    )
    order = W.orderBy(F.col("_cap") / F.col("_w"), "_rank").rowsBetween(W.unboundedPreceding, -1)
    filled = (
        ranked.withColumn("_caps_before", F.coalesce(F.sum("_cap").over(order), F.lit(0.0)))
        .withColumn("_w_from", F.sum("_w").over(everything) - F.coalesce(F.sum("_w").over(order), F.lit(0.0)))
        .withColumn("_full", F.col("_caps_before") + F.col("_cap") / F.col("_w") * F.col("_w_from") <= F.col("_budget") * (1 + TINY))
    )
    level = F.sum(F.when(F.col("_full"), F.col("_cap"))).over(everything)
    open_w = F.sum(F.when(~F.col("_full"), F.col("_w"))).over(everything)
    return filled.withColumn("_level", (F.col("_budget") - F.coalesce(level, F.lit(0.0))) / open_w).select(
        "source", "source_size", F.when(F.col("_full"), F.col("_cap")).otherwise(F.col("_w") * F.col("_level")).alias("target")
    )


def copy_plan(classes: DataFrame, targets: DataFrame, max_repeat: float) -> DataFrame:
    """(source, cls, words) and targets to whole copies and inclusion probability of each (source, cls). At most 64 classes a source."""
    by = W.partitionBy("source")
    order = by.orderBy(F.col("cls").desc()).rowsBetween(W.unboundedPreceding, -1)
    most = float(max_repeat)
    t = targets.withColumnRenamed("source", "_s")
    joined = classes.join(t, F.col("source").eqNullSafe(F.col("_s"))).drop("_s").withColumn("_w", class_weight(F.col("cls")))
    mass = F.col("_w") * F.col("words")
    joined = (
        joined.withColumn("_before", F.coalesce(F.sum("words").over(order), F.lit(0)) * most)
        .withColumn("_mass_from", F.sum(mass).over(by) - F.coalesce(F.sum(mass).over(order), F.lit(0.0)))
        .withColumn("_full", F.col("_before") + most / F.col("_w") * F.col("_mass_from") <= F.col("target") * (1 + TINY) + TINY)
    )
    used = F.coalesce(F.sum(F.when(F.col("_full"), F.col("words"))).over(by), F.lit(0)) * most
    open_mass = F.sum(F.when(~F.col("_full"), mass)).over(by)
    level = F.when(open_mass > 0, (F.col("target") - used) / open_mass).otherwise(0.0)
    copies = F.when(F.col("_full"), most).otherwise(F.greatest(F.lit(0.0), F.col("_w") * level))
    whole = F.floor(F.col("copies") + TINY)
    return joined.withColumn("copies", copies).select(
        "source", "cls", "words", "source_size", "target",
        whole.cast("int").alias("whole"),
        F.greatest(F.lit(0.0), F.col("copies") - whole).alias("odds_of"),
    )


def pareto_rank(key: Column, probability: Column, seed: int) -> Column:
    """Odds of a uniform number over odds of inclusion, brought into (0, 1) without changing the order."""
    digits = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(key.cast("string"), F.lit(""))).cast("binary"))
    u = (F.conv(F.substring(digits, 1, 13), 16, 10).cast("long") + 0.5) / float(2**52)
    q = (u / (1 - u)) / (probability / (1 - probability))
    return q / (1 + q)


def mix_sources(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source",
    weights: tuple[float, ...] = (1.0, 2.0, 3.0), share: float = 1.0, max_repeat: float = 3.0, seed: int = 20, keep_text: bool = False,
) -> DataFrame:
    """One row a document: doc_id, size, source_size, target, taken, copies (and with ``keep_text`` the input's columns, clashing ones with an underscore)."""
    sized = materialize(
        docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size")).withColumn("cls", length_class(F.col("size"))),
        "mix-sizes",
    )
    classes = materialize(sized.groupBy("source", "cls").agg(F.sum("size").alias("words")), "mix-classes")
    targets = source_targets(classes.groupBy("source").agg(F.sum("words").alias("source_size")), weights, share, max_repeat)
    plan = materialize(copy_plan(classes, targets, max_repeat), "mix-plan")

    def planned(df: DataFrame) -> DataFrame:
        p = plan.select(F.col("source").alias("_s"), F.col("cls").alias("_c"), "whole", "odds_of", "source_size", "target")
        return df.join(p, F.col("source").eqNullSafe(F.col("_s")) & (F.col("cls") == F.col("_c")), "left").drop("_s", "_c")

    rank = pareto_rank(F.col("doc_id"), F.col("odds_of"), seed)
    drawn = planned(sized).where(F.col("odds_of") > TINY).select("source", "size", rank.alias("q")).withColumn("cell", F.floor(F.col("q") * CELLS).cast("int"))
    left = plan.groupBy("source").agg(F.sum(F.col("odds_of") * F.col("words")).alias("left"))
    cells = drawn.groupBy("source", "cell").agg(F.sum("size").alias("words"))
    run = W.partitionBy("source").orderBy("cell").rowsBetween(W.unboundedPreceding, W.currentRow)
    left_s = left.withColumnRenamed("source", "_s")
    summed = cells.withColumn("upto", F.sum("words").over(run)).join(left_s, F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    cut_cell = summed.where((F.col("upto") >= F.col("left")) & (F.col("upto") - F.col("words") < F.col("left")))
    cut_cell = cut_cell.groupBy("source").agg(F.min(F.struct("cell", (F.col("upto") - F.col("words")).alias("base"), "left")).alias("c")).select("source", "c.*")
    cut_cell = materialize(cut_cell, "mix-cells")
    cc = cut_cell.select(F.col("source").alias("_s"), F.col("cell").alias("_cell"), "base", "left")
    inside = drawn.join(cc, F.col("source").eqNullSafe(F.col("_s")) & (F.col("cell") == F.col("_cell")))
    upto = F.col("base") + F.sum("size").over(W.partitionBy("source").orderBy("q"))
    near = inside.withColumn("off", F.abs(upto - F.col("left"))).groupBy("source").agg(F.min(F.struct("off", "q", "base", "left")).alias("m"))
    # nothing of the cell is taken where the cells below already come nearer
    cut = near.select("source", F.when(F.abs(F.col("m.base") - F.col("m.left")) <= F.col("m.off"), -1.0).otherwise(F.col("m.q")).alias("cut_q"))
    cut = materialize(
        cut_cell.join(cut.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s"))).select("source", (F.col("cell") / float(CELLS)).alias("below"), "cut_q"),
        "mix-cut",
    ).withColumnRenamed("source", "_s")

    made = ("doc_id", "size", "source_size", "target", "taken", "copies")
    base = sized
    if keep_text:
        own = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"), whole_row(docs).alias("row"))
        base = own.withColumn("cls", length_class(F.col("size")))
    rows = planned(base).join(cut, F.col("source").eqNullSafe(F.col("_s")), "left").drop("_s")
    more = (F.col("odds_of") > TINY) & F.when(F.col("below").isNull(), F.lit(True)).otherwise((rank < F.col("below")) | (rank <= F.col("cut_q")))
    out = rows.withColumn("copies", (F.col("whole") + F.when(more, 1).otherwise(0)).cast("int")).withColumn("taken", F.col("size") * F.col("copies"))
    return out.select(*made, *(unpacked(out.drop("doc_id"), "row", made) if keep_text else []))


def oracle(weights: tuple[float, ...] = (1.0, 2.0, 3.0), share: float = 1.0, most: float = 3.0, seed: int = 20) -> str:
    """The mix in DuckDB: the budget poured over sources and then over length classes, each by sorting what fills first; a plain running sum for the draw."""
    word = "'[^\\x20\\x09-\\x0D]+'"
    return f"""WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), {word})) AS size FROM documents),
c AS (SELECT *, CASE WHEN size > 0 THEN floor(log2(size)) + 1 ELSE 0 END AS cls FROM d),
s AS (SELECT source, sum(size) AS source_size, [{", ".join(map(str, weights))}][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % {len(weights)} + 1] AS w FROM c GROUP BY source),
cap AS (SELECT *, {most} * source_size AS cap, {share} * sum(source_size) OVER () AS budget, row_number() OVER (ORDER BY {most} * source_size / w, source NULLS LAST) AS r FROM s),
fill AS (SELECT *, coalesce(sum(cap) OVER (ORDER BY r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + cap / w * sum(w) OVER (ORDER BY r ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) <= budget * (1 + {TINY}) AS is_full FROM cap),
t AS (SELECT source, source_size, CASE WHEN is_full THEN cap ELSE w * (budget - coalesce(sum(cap) FILTER (is_full) OVER (), 0)) / sum(w) FILTER (NOT is_full) OVER () END AS target FROM fill),
k AS (SELECT c.source, cls, sum(size) AS words, 1 + cls / 32.0 AS kw FROM c GROUP BY ALL),
kf AS (SELECT k.*, t.source_size, t.target, {most} * coalesce(sum(words) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)
 + {most} / kw * sum(kw * words) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) <= t.target * (1 + {TINY}) + {TINY} AS is_full
 FROM k JOIN t ON t.source IS NOT DISTINCT FROM k.source WINDOW o AS (PARTITION BY k.source ORDER BY cls DESC)),
kl AS (SELECT *, CASE WHEN is_full THEN {most} ELSE greatest(0, coalesce(kw * (target - {most} * coalesce(sum(words) FILTER (is_full) OVER p, 0)) / nullif(sum(kw * words) FILTER (NOT is_full) OVER p, 0), 0)) END AS copies FROM kf WINDOW p AS (PARTITION BY source)),
plan AS (SELECT *, floor(copies + {TINY}) AS whole, greatest(0, copies - floor(copies + {TINY})) AS share FROM kl),
u AS (SELECT c.*, p.whole, p.share, p.source_size, p.target, (('0x' || substr(md5('{seed}:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 13))::BIGINT + 0.5) / {2**52} AS u FROM c JOIN plan p ON p.source IS NOT DISTINCT FROM c.source AND p.cls = c.cls),
q AS (SELECT *, (u / (1 - u)) / (share / (1 - share)) AS odds FROM u),
drawn AS (SELECT source, odds, sum(size) OVER (PARTITION BY source ORDER BY odds) AS upto FROM q WHERE share > {TINY}),
rest AS (SELECT source, sum(share * words) AS rest FROM plan GROUP BY source),
near AS (SELECT d.source, min_by(d.odds, abs(d.upto - r.rest)) AS odds, min(abs(d.upto - r.rest)) AS off, any_value(r.rest) AS rest FROM drawn d JOIN rest r ON r.source IS NOT DISTINCT FROM d.source GROUP BY d.source)
SELECT doc_id, CAST(size AS BIGINT) AS size, CAST(q.source_size AS BIGINT) AS source_size, round(q.target, 4) AS target,
 CAST(size * (whole + CASE WHEN share > {TINY} AND n.off < n.rest AND q.odds <= n.odds THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM q LEFT JOIN near n ON n.source IS NOT DISTINCT FROM q.source"""


ORACLE = oracle()
