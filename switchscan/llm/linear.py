"""Linear hinge-loss models by dual coordinate descent, and scores between 0 and 1 from their margins."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fit_svm(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, size: int, *, c: float = 1.0, rounds: int = 30, seed: int = 5, tolerance: float = 1e-3) -> np.ndarray:
    """Weights (the last one the intercept) of an L2-regularised hinge-loss model.

    ``rows`` are (indices, values) of sparse vectors, ``y`` is -1 or 1. The dual
    is solved one coordinate at a time in random order, each bounded by 0 and
    ``c``; a round in which no projected gradient exceeds ``tolerance`` is the last.
    """
    w, alpha = np.zeros(size + 1), np.zeros(len(rows))
    square = np.array([float(v @ v.astype(np.float64)) + 1.0 for _, v in rows])
    rng = np.random.default_rng(seed)
    for _ in range(rounds):
        worst = 0.0
        for i in rng.permutation(len(rows)):
            at, v = rows[i]
            v = v.astype(np.float64, copy=False)
            slope = y[i] * (float(w[at] @ v) + w[-1]) - 1.0
            projected = min(slope, 0.0) if alpha[i] == 0 else max(slope, 0.0) if alpha[i] == c else slope
            if projected == 0:
                continue
            worst = max(worst, abs(projected))
            old = alpha[i]
            alpha[i] = min(max(old - slope / square[i], 0.0), c)
            step = (alpha[i] - old) * y[i]
            w[at] += step * v
            w[-1] += step
        if worst < tolerance:
            break
    return w


def fit_sigmoid(margins: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """(a, b) of 1 / (1 + exp(-(a m + b))) by Newton steps on smoothed targets."""
    up, down = float((y > 0).sum()), float((y <= 0).sum())
    if not up or not down:
        return 1.0, 0.0
    want = np.where(y > 0, (up + 1) / (up + 2), 1 / (down + 2))
    theta, x = np.array([1.0, 0.0]), np.stack([margins, np.ones_like(margins)], 1)
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ theta, -30, 30)))
        curve = (x * (p * (1 - p) + 1e-9)[:, None]).T @ x + 1e-6 * np.eye(2)
        step = np.linalg.solve(curve, x.T @ (p - want))
        theta -= np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return max(float(theta[0]), 1e-3), float(theta[1])


def squash(margin: np.ndarray | float, sigmoid: tuple[float, float]) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(sigmoid[0] * np.asarray(margin) + sigmoid[1], -30, 30)))


def fold(id_col: Column) -> Column:
    """crc32 of the id as text, modulo 3; a null id is in fold 0."""
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % 3, F.lit(0))


def bounded_sample(df: DataFrame, by: str, key: str, most: int, seed: int = 11) -> DataFrame:
    """At most ``most`` rows for each value of ``by``, those whose hashed key is lowest; values of ``by`` are few.

    Rows of one value with equal keys count as one, however many they are. Rows
    well above the share expected from the number of different keys are left out
    before any shuffle, so no task gathers a class and no class is lost.
    """
    from pyspark.sql import Window as W

    hashed = df.withColumn("_h", F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col(key)), 11))
    counts = hashed.groupBy(by).agg(F.approx_count_distinct("_h", 0.02).alias("_n"))
    near = hashed.join(F.broadcast(counts), by).where(F.col("_h") / float(2**53) * F.col("_n") < 2.0 * most + 50)
    rank = F.row_number().over(W.partitionBy(by).orderBy("_h"))
    return near.drop("_n").dropDuplicates([by, "_h"]).withColumn("_rank", rank).where(F.col("_rank") <= most).drop("_h", "_rank")
