"""Joins that plain SQL engines run as nested loops."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def band_join(left: DataFrame, right: DataFrame, left_key: str, right_key: str, tol: int, by: str) -> DataFrame:
    """Pairs with equal ``by`` and keys at most ``tol`` apart: an equi-join on buckets of tol + 1, the right side in three of them."""
    bucket = lambda c: F.floor(F.col(c) / (tol + 1))
    near = right.withColumn("_b", F.explode(F.array(bucket(right_key) - 1, bucket(right_key), bucket(right_key) + 1)))
    return left.withColumn("_b", bucket(left_key)).join(near, [by, "_b"]).where(F.abs(F.col(left_key) - F.col(right_key)) <= tol).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: str) -> DataFrame:
    """Each left row with the columns of the last right row of its ``by`` at or before it: one sort, no pairs."""
    values = [c for c in right.columns if c not in (on, by)]
    kinds = dict(right.dtypes)
    l_rows = left.select("*", *[F.lit(None).cast(kinds[c]).alias(c) for c in values], F.lit(1).alias("_side"))
    r_rows = right.select(*[F.col(c) if c in right.columns else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in left.columns], *[c for c in values if c not in left.columns], F.lit(0).alias("_side"))
    order = W.partitionBy(by).orderBy(on, "_side").rowsBetween(W.unboundedPreceding, W.currentRow)
    both = l_rows.unionByName(r_rows)
    return both.select(*left.columns, *[F.last(c, ignorenulls=True).over(order).alias(c) for c in values], "_side").where("_side = 1").drop("_side")
