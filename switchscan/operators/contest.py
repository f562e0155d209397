"""Running solutions, keeping their results, and deciding what to run again."""

from __future__ import annotations

import time
from collections.abc import Callable
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.operators.ranking import overall_rank
from switchscan.operators.scoring import audit_outputs, is_valid


def changed(old: DataFrame, new: DataFrame) -> DataFrame:
    """(image, reason) to run again: a digest that differs, or an image not seen before."""
    before = old.select("image", F.col("digest").alias("old_digest"))
    both = new.join(before, "image", "left")
    reason = F.when(F.col("old_digest").isNull(), "new").when(F.col("digest") != F.col("old_digest"), "changed")
    return both.select("image", reason.alias("reason")).where("reason is not null")


def run_solution(solution: Callable[[DataFrame], DataFrame], samples: DataFrame, reference: DataFrame) -> dict:
    """Run a solution over a source and check its answers, the same way for local and official runs."""
    began = time.time()
    out = solution(samples).cache()
    n = out.count()
    took = time.time() - began
    placed = lambda df: df.withColumn("pos", F.row_number().over(W.partitionBy("meter_id").orderBy("s")))
    verdict = is_valid(placed(out), placed(reference)).first()
    complete = audit_outputs(out).agg(F.bool_and("complete")).first()[0]
    out.unpersist()
    return {"valid": bool(verdict.valid and complete), "n_outputs": n, "k0": took, "k1": took / max(n, 1)}


class Store:
    """The controller's tables under one path, only ever appended to: states of runs, their results, digests of images."""

    RUNS = "solution int, run_id long, state string, detail string, at double"
    RESULTS = "solution int, run_id long, valid boolean, k0 double, k1 double, k3 double, k4 double, paper_score double"
    DIGESTS = "image long, digest string, poll long"

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        for name, schema in (("runs", self.RUNS), ("results", self.RESULTS), ("digests", self.DIGESTS)):
            self.add(name, spark.createDataFrame([], schema))

    def add(self, name: str, rows: DataFrame) -> None:
        rows.write.mode("append").parquet(f"{self.path}/{name}")

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/{name}")

    def note(self, solution: int, run_id: int, state: str, detail: str = "") -> None:
        self.add("runs", self.spark.createDataFrame([(solution, run_id, state, detail, time.time())], self.RUNS))

    def states(self) -> DataFrame:
        """The latest state of each run."""
        return self.table("runs").groupBy("solution", "run_id").agg(F.max_by("state", "at").alias("state"), F.max_by("detail", "at").alias("detail"))

    def digests(self) -> DataFrame:
        """The images of the last poll."""
        every = self.table("digests")
        return every.join(every.agg(F.max("poll").alias("poll")), "poll").select("image", "digest")


def run_once(store: Store, solution: int, run_id: int, launch: Callable[[], Any], samples: DataFrame, reference: DataFrame, k3: float = 0.0, k4: float = 0.0, paper_score: float = 0.0) -> dict | None:
    """Start a solution, wait for its answers, stop it whatever happens, and keep state and measures; None if it failed.

    ``launch`` returns an object with ``answer`` (samples to outputs) and ``stop``.
    """
    store.note(solution, run_id, "running")
    running = launch()
    try:
        got = run_solution(running.answer, samples, reference)
        store.add("results", store.spark.createDataFrame([(solution, run_id, got["valid"], got["k0"], got["k1"], k3, k4, paper_score)], Store.RESULTS))
        store.note(solution, run_id, "done", f"{got['n_outputs']} outputs")
        return got
    except Exception as e:
        store.note(solution, run_id, "failed", f"{type(e).__name__}: {e}"[:500])
        return None
    finally:
        running.stop()


def leaderboard(results: DataFrame) -> DataFrame:
    """The latest run of each solution, ranked."""
    last = F.row_number().over(W.partitionBy("solution").orderBy(F.col("run_id").desc()))
    return overall_rank(results.withColumn("_r", last).where("_r = 1").drop("_r"))


def poll(list_images: Callable[[], DataFrame], store: Store, run: Callable[[DataFrame], None]) -> int:
    """One poll of the registry: runs what is new or changed since the last one, and remembers the digests; returns how many ran."""
    images = list_images().select("image", "digest")
    todo = changed(store.digests(), images).cache()
    n = todo.count()
    if n:
        run(todo)
    todo.unpersist()
    last = store.table("digests").agg(F.max("poll")).first()[0] or 0
    store.add("digests", images.withColumn("poll", F.lit(last + 1).cast("long")))
    return n
