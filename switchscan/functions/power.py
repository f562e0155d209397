"""Functions for SQL users: built-in text where possible, so that they stay in generated code."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from switchscan.config import DetectorConfig, FeatureConfig
from switchscan.operators.batch import detect
from switchscan.operators.dbscan import labels
from switchscan.operators.features import extract_features


@F.pandas_udf(T.DoubleType())
def phase_angle_udf(p: pd.Series, q: pd.Series) -> pd.Series:
    return np.arctan2(q, p)


@F.pandas_udf(T.DoubleType())
def rms_udaf(x: pd.Series) -> float:
    return float(np.sqrt((x * x).mean()))


@F.udtf(returnType=T.StructType([T.StructField("ord", T.IntegerType()), T.StructField("label", T.IntegerType())]))
class DbscanUdtf:
    """Labels of an array of points."""

    def eval(self, points: list, eps: float, min_pts: int):
        x = np.array([np.atleast_1d(np.asarray(p, float)) for p in points])
        for k, label in enumerate(labels(x, eps, min_pts)):
            yield k, int(label)


def register_all(spark: SparkSession) -> None:
    """SQL functions active_power, apparent_power, reactive_power, power_factor; phase_angle_udf, rms_udaf; table function dbscan_udtf."""
    for text in (
        "active_power(svc DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN svc / n",
        "apparent_power(svv DOUBLE, scc DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN sqrt(svv / n) * sqrt(scc / n)",
        "reactive_power(p DOUBLE, s DOUBLE) RETURNS DOUBLE RETURN sqrt(greatest(s * s - p * p, 0D))",
        "power_factor(p DOUBLE, s DOUBLE) RETURNS DOUBLE RETURN try_divide(p, s)",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udf.register("phase_angle_udf", phase_angle_udf)
    spark.udf.register("rms_udaf", rms_udaf)
    spark.udtf.register("dbscan_udtf", DbscanUdtf)


def create_views(spark: SparkSession, samples: DataFrame, features: FeatureConfig = FeatureConfig(), cfg: DetectorConfig = DetectorConfig()) -> None:
    """Views meter_raw, meter_features and switch_events over one plan."""
    samples.createOrReplaceTempView("meter_raw")
    rows = extract_features(samples, features)
    rows.createOrReplaceTempView("meter_features")
    detect(rows, cfg).createOrReplaceTempView("switch_events")
