"""Shared storage and dense numbers without a global sort in one task."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which executors and driver share; a local one only where that is unset."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or sc._jsc.sc().getCheckpointDir().getOrElse(None)
    if not found:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = "file:///tmp/checkpoints"
        sc.setCheckpointDir(found)
    return found.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read again: the lineage ends, and lost executors cost nothing."""
    path, schema = fresh_path(df.sparkSession, name), df.schema
    df.write.option("compression", "zstd").parquet(path)
    swept(df.sparkSession)
    return df.sparkSession.read.schema(schema).parquet(path)


def swept(spark: SparkSession) -> None:
    """Spark deletes shuffle files when the driver's collector finds that no plan holds them, which may be never; the last
    plan is held until the next one runs. What a live plan holds stays."""
    spark.range(1).collect()
    spark._jvm.System.gc()


def discarded(df: DataFrame) -> None:
    """Takes a table of `stored` from the shared folder; nothing reads it any more."""
    jvm = df.sparkSession._jvm
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def numbered(df: DataFrame, order: list[str | Column], name: str, start: int = 0, column: str = "id") -> DataFrame:
    """df with dense numbers from `start` in the order given: ranges are sorted apart, counts of the ranges before them
    are added. Only one row for each range meets in one task."""
    return counted(stored(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()), name), start, column)


def counted(rows: DataFrame, start: int = 0, column: str = "id") -> DataFrame:
    """Stored rows with dense numbers in place of the increasing ones of `_at`."""
    names = [c for c in rows.columns if c != "_at"]
    rows = rows.withColumn("_part", F.shiftright("_at", 33))
    sizes = rows.groupBy("_part").agg(F.count("*").alias("_n"))
    before = F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")
    sizes = sizes.select("_part", before.alias("_before"))
    in_part = F.col("_at") - F.shiftleft(F.col("_part"), 33)
    return rows.join(F.broadcast(sizes), "_part").select(*names, (in_part + F.col("_before") + start).cast("long").alias(column))
