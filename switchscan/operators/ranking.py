"""Ranks of solutions per measure, and the overall rank."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: Measures and whether less is better.
MEASURES = {"k0": True, "k1": True, "k3": False, "k4": False}


def rank_measures(solutions: DataFrame, measures: dict[str, bool] = MEASURES, ties: str = "rank") -> DataFrame:
    """Valid solutions with r_<measure>; equal values share a rank (1, 1, 3), or (1, 1, 2) with ``ties="dense"``. One row a solution: the sorts are small."""
    rank = F.dense_rank if ties == "dense" else F.rank
    out = solutions.where("valid")
    for m, less in measures.items():
        out = out.withColumn(f"r_{m}", rank().over(W.orderBy(F.col(m).asc() if less else F.col(m).desc())).cast("long"))
    return out


def overall_rank(solutions: DataFrame, measures: dict[str, bool] = MEASURES, ties: str = "rank") -> DataFrame:
    """Adds total (sum of ranks, lowest wins) and place, ties broken by the paper score."""
    ranked = rank_measures(solutions, measures, ties)
    total = sum((F.col(f"r_{m}") for m in measures), F.lit(0))
    place = F.rank().over(W.orderBy("total", F.col("paper_score").desc())).cast("long")
    return ranked.withColumn("total", total.cast("long")).withColumn("place", place)
