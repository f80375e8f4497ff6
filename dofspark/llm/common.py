"""Plumbing shared by the operators: reading tables, shared storage, ranks without a global window."""

from __future__ import annotations

import ctypes
import functools
import gc
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: ASCII white space of the contracts: space and 09-0D.
BLANKS = " \t\n\x0b\f\r"
WORD = "[^\\x20\\x09-\\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


#: What workers keep of words between batches; emptied at a task's end.
CACHES: list[dict] = []

#: Rows in a batch that Python gets at most: texts may be long, and what a worker once held it keeps.
BATCH_ROWS = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_batches(spark: SparkSession) -> None:
    """A setting that holds for the session from now on; a smaller one that is there stays."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key, "10000")) <= BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from spark.checkpoint.dir; a local one only where that is unset."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or sc._jsc.sc().getCheckpointDir().getOrElse(None)
    if not found:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = "file:///tmp/checkpoints"
        sc.setCheckpointDir(found)
    return found.rstrip("/")


def stored(df: DataFrame, name: str) -> DataFrame:
    """Writes df to a fresh table in the shared folder and reads it again: lineage ends and lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(schema).parquet(path)
    out.stored_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes tables that stored() wrote, once all that is read from them is itself stored."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.stored_at)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def released(run):
    """run, a function for mapInArrow, that gives memory back at its end: workers stay, and other stages need the room."""

    @functools.wraps(run)
    def outer(batches):
        try:
            yield from run(batches)
        finally:
            release_memory()

    return outer


def release_memory() -> None:
    for cache in CACHES:
        cache.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc has it
    if trim:
        trim(0)


def split_words(parts: list[bytes], lower: bool = True) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """(different words, which of them each word is, words of each part), lower-cased (A-Z) if asked. Arrow splits at the six
    blanks of ASCII, so that no Python object is made for each word."""
    texts = pa.array(parts, pa.large_binary()).cast(pa.large_string())
    lists = pc.ascii_split_whitespace(pc.ascii_lower(texts) if lower else texts)
    flat = lists.flatten()
    some = pc.greater(pc.binary_length(flat), 0)
    every = flat.filter(some).dictionary_encode()
    upto = np.concatenate([[0], np.cumsum(some.to_numpy(zero_copy_only=False))])
    sizes = np.diff(upto[np.concatenate([[0], np.cumsum(pc.list_value_length(lists).to_numpy())])])
    return every.dictionary.cast(pa.large_binary()).to_pylist(), every.indices.to_numpy(), sizes


def ascii_lower(c: Column) -> Column:
    """Lower-cases A-Z only; the plain lower() is exact, and faster, where all is ASCII."""
    return F.when(F.octet_length(c) == F.length(c), F.lower(c)).otherwise(F.translate(c, UPPER, LOWER))


def crc_of_id(c: Column) -> Column:
    return F.crc32(c.cast("string").cast("binary"))


def crc_mod(doc_id, n: int) -> int:
    return zlib.crc32(str(doc_id).encode()) % n


def ranked(df: DataFrame, group: list[str], order: list[Column], name: str) -> DataFrame:
    """df with `rank` (0, 1, ... in each group by order) and `group_rows`.

    A range partitioning by group and order spreads a hot group over many tasks; a small table of counts for each
    partition and group gives the offsets. df should be cheap to read twice (range bounds are sampled first)."""
    rows = df.repartitionByRange(*[F.col(g) for g in group], *order).sortWithinPartitions(*[F.col(g) for g in group], *order)
    rows = stored(rows.withColumn("_at", F.monotonically_increasing_id()), name).withColumn("_part", F.shiftright("_at", 33))
    runs = rows.groupBy(*group, "_part").agg(F.count("*").alias("_n"), F.min("_at").alias("_first"))
    by_group = Window.partitionBy(*group)
    runs = runs.select(
        *[F.col(g).alias(f"_g_{g}") for g in group], F.col("_part").alias("_p"), "_first",
        F.sum("_n").over(by_group).alias("group_rows"),
        (F.sum("_n").over(by_group.orderBy("_part").rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")).alias("_before"),
    )
    on = rows["_part"] == runs["_p"]
    for g in group:
        on &= rows[g].eqNullSafe(runs[f"_g_{g}"])
    out = rows.join(runs, on).withColumn("rank", F.col("_before") + F.col("_at") - F.col("_first"))
    return out.select(*df.columns, "rank", "group_rows")
