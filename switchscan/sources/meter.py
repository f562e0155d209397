"""Reading samples: files, file streams, a pull source of JSON batches."""

from __future__ import annotations

import json
from collections import deque
from collections.abc import Callable, Iterator
from threading import Thread

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, SimpleDataSourceStreamReader

from switchscan.config import BATCH_ROWS, SAMPLE_RATE_HZ, W1_SIZE
from switchscan.sources.server import BatchLines

SCHEMA = "meter_id int, i long, v double, c double"
STREAM_SCHEMA = f"{SCHEMA}, pos long"
WRITERS = "spark.sql.maxConcurrentOutputFileWriters"
PAYLOAD = "array<struct<i:bigint,v:double,c:double>>"


def read_meter(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Samples of files in any format Spark reads; filters on ``i`` reach the scan."""
    return spark.read.schema(SCHEMA).format(fmt).load(path)


def read_meter_stream(spark: SparkSession, path: str, fmt: str = "parquet", files_per_trigger: int = 1) -> DataFrame:
    """A file stream in arrival order, with event time ``ts`` from the ids."""
    rows = spark.readStream.schema(STREAM_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).option("recursiveFileLookup", "true").format(fmt).load(path)
    return with_time(rows)


def with_time(samples: DataFrame) -> DataFrame:
    return samples.withColumn("ts", F.timestamp_micros(F.col("i") * (1_000_000 // SAMPLE_RATE_HZ)))


def write_layout(rows: DataFrame, path: str, ids_per_file: int = 50_000_000, samples: Callable[[DataFrame], DataFrame] | None = None, size: int = W1_SIZE) -> None:
    """Partitioned by meter, range-sorted by id, so that id ranges skip files and row groups and window sums combine before the shuffle.

    ``rows`` are samples, or windows (meter_id, w) of ``size`` ids of which
    ``samples`` makes samples in their order. Then windows are moved and sorted
    alone, and samples are made by the tasks that write them. Ids are stored as
    differences.
    """
    spark = rows.sparkSession
    at = "i" if samples is None else "w"
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    per_file = ids_per_file if samples is None else max(ids_per_file // size, 1)
    placed = rows.withColumn("part", F.expr(f"{at} div {per_file}")).repartition(parts, "meter_id", "part").sortWithinPartitions("meter_id", at).drop("part")
    keep = spark.conf.get(WRITERS)
    spark.conf.set(WRITERS, str(max(int(keep), 16)))  # a file for each meter of a task: Spark would sort the samples by meter again
    try:
        written = placed if samples is None else samples(placed)
        written.write.partitionBy("meter_id").option("compression", "zstd").option("parquet.writer.version", "v2").parquet(path)
    finally:
        spark.conf.set(WRITERS, keep)


def to_json_batches(samples: DataFrame, rows: int = BATCH_ROWS) -> DataFrame:
    """(meter_id, batch, payload): arrays of samples in id order as JSON."""
    batch = F.expr(f"i div {rows}").alias("batch")
    return samples.groupBy("meter_id", batch).agg(F.to_json(F.sort_array(F.collect_list(F.struct("i", "v", "c")))).alias("payload"))


def from_json_batches(batches: DataFrame) -> DataFrame:
    return batches.select("meter_id", F.inline(F.from_json("payload", PAYLOAD)))


class _Puller(SimpleDataSourceStreamReader):
    """Reads batches by number from a JSON-lines file, a few ahead of what was asked for."""

    def __init__(self, options: dict):
        self.lines, self.rows, self.ahead = BatchLines(options["path"]), int(options.get("rows", BATCH_ROWS)), int(options.get("prefetch", 4))
        self.most = int(options.get("batchespertrigger", 1))
        self.queue: deque = deque()
        self.thread: Thread | None = None

    def initialOffset(self) -> dict:  # noqa: N802
        return {"line": 0}

    def _lines(self, first: int, count: int) -> list[list[tuple]]:
        out = []
        for k, line in enumerate(self.lines.read(first, count), first):
            b = json.loads(line)
            out.append([(b["meter_id"], r["i"], r["v"], r["c"], k * self.rows + j) for j, r in enumerate(b["payload"])])
        return out

    def _fill(self, first: int) -> None:
        self.queue.extend(enumerate(self._lines(first, self.ahead), first))

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        at = start["line"]
        if self.thread is not None:
            self.thread.join()
        while self.queue and self.queue[0][0] < at:
            self.queue.popleft()
        if not self.queue:
            self._fill(at)
        if not self.queue:
            return iter(()), start
        rows, end = [], at
        while end < at + self.most:
            if not self.queue:
                self._fill(end)
            if not self.queue:
                break
            rows += self.queue.popleft()[1]
            end += 1
        if not self.queue:
            self.thread = Thread(target=self._fill, args=(end,))
            self.thread.start()
        return iter(rows), {"line": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:  # noqa: N802
        return iter([r for rows in self._lines(start["line"], end["line"] - start["line"]) for r in rows])


class BatchPullSource(DataSource):
    """Format ``meter_batches``: one batch of samples a micro-batch, as a client would pull them, or up to ``batchesPerTrigger`` pulled one after the other."""

    @classmethod
    def name(cls) -> str:
        return "meter_batches"

    def schema(self) -> str:
        return STREAM_SCHEMA

    def simpleStreamReader(self, schema) -> _Puller:  # noqa: N802
        return _Puller(self.options)
