"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only for a local master that has none."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    own = getattr(spark, "_switchscan_scratch", None)
    if own is None:
        own = spark._switchscan_scratch = "file://" + tempfile.mkdtemp(prefix="switchscan-")
    return own


def new_folder(spark: SparkSession, name: str) -> str:
    """A path that is not used yet; it goes when the driver's JVM ends."""
    path = f"{shared_root(spark)}/switchscan/{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    return path


def drop(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet and read it back: a short lineage that survives lost executors, and a known size for the optimizer."""
    spark = df.sparkSession
    path = new_folder(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._switchscan_path = path
    return out


def absent(df: DataFrame, name: str) -> str:
    """``name``, with underscores until no column of ``df`` is called so."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def whole_row(df: DataFrame) -> Column:
    """All columns as one, out of the way of any name that is made beside them."""
    return F.struct(*[F.col(f"`{c}`") for c in df.columns])


def unpacked(df: DataFrame, row: str, made: tuple[str, ...]) -> list[Column]:
    """The columns of struct ``row``; those named like one of ``made`` get underscores until no other column is called so."""
    names = df.schema[row].dataType.names
    clash, out = {c.lower() for c in made}, []
    taken = clash | {c.lower() for c in names}
    for c in names:
        name = c
        if c.lower() in clash:
            while name.lower() in taken:
                name += "_"
            taken.add(name.lower())
        out.append(F.col(row)[c].alias(name))
    return out


def release(df: DataFrame) -> None:
    """Delete what ``materialize`` wrote, once nothing reads it any more."""
    drop(df.sparkSession, df._switchscan_path)


def settle(spark: SparkSession) -> None:
    """Let the shuffle files of finished jobs go now. Spark deletes them once the driver's JVM collects what stood for them, which may be long after."""
    spark.sparkContext._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
