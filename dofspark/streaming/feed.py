"""A change feed of triples, and queries that stand while it flows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..util import fresh_path, shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
FEED = "op string, s string, p string, o string, ts timestamp"


def event_feed(spark: SparkSession, sf_dir: str, streaming: bool = True) -> DataFrame:
    """op, s, p, o, ts: the triples of the events table as insertions. Watermarks need a timestamp with a zone."""
    reader = spark.readStream if streaming else spark.read
    path = f"{sf_dir}/events.parquet"
    rows = reader.schema(EVENTS).parquet(f"{sf_dir}/events*.parquet" if streaming else path)
    s = F.concat(F.lit("event/"), F.col("event_id").cast("string"))
    pairs = F.array(F.struct(F.lit("byUser").alias("p"), F.concat(F.lit("customer/"), F.col("user_id").cast("string")).alias("o")), F.struct(F.lit("eventType").alias("p"), F.col("event_type").alias("o")))
    return rows.select(F.lit("insert").alias("op"), s.alias("s"), F.explode(pairs).alias("t"), "ts").select("op", "s", "t.p", "t.o", F.col("ts").cast("timestamp").alias("ts"))


def inserted_once(feed: DataFrame, late: str = "1 hour") -> DataFrame:
    """Insertions, each triple once within the watermark: state is bounded by what can still arrive."""
    return feed.where("op = 'insert'").withWatermark("ts", late).dropDuplicatesWithinWatermark(["s", "p", "o"])


def standing(feed: DataFrame, predicate: str, static: DataFrame, on: str) -> DataFrame:
    """Rows of one streaming pattern (?s predicate ?o) joined with solutions of the static part on a variable column."""
    return feed.where(F.col("p") == predicate).select("s", F.col("o").alias(on), "ts").join(static, on)


def conjoined_streams(a: DataFrame, b: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Two streaming patterns on one subject: rows whose times are at most `within` apart."""
    x = a.withWatermark("ts", late).select(F.col("s").alias("s"), F.col("o").alias("o1"), F.col("ts").alias("t1"))
    y = b.withWatermark("ts", late).select(F.col("s").alias("s2"), F.col("o").alias("o2"), F.col("ts").alias("t2"))
    near = F.expr(f"s = s2 AND t2 BETWEEN t1 - INTERVAL {within} AND t1 + INTERVAL {within}")
    return x.join(y, near).select("s", "o1", "o2")


def window_counts(feed: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Matches in tumbling (or sliding) windows by predicate and object."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return feed.withWatermark("ts", late).groupBy(w.alias("w"), "p", "o").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "p", "o", "n")


def session_counts(feed: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Triples of each object in sessions that end with a gap."""
    return feed.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "o").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "o", "n")


#: Batches whose changes are kept beside the base before both are written as a new base.
MOST_BATCHES = 16


def applied(feed: DataFrame, base: DataFrame | None = None) -> tuple[StreamingQuery, Callable[[], DataFrame]]:
    """Keeps a set of triples under insertions and deletions. Each batch is settled to its last change of a triple and
    written under its number beside the base, so a batch that runs again writes the same; the newest change of a triple
    counts. Every MOST_BATCHES batches a new base is written. (query, current set)"""
    spark = feed.sparkSession
    path = fresh_path(spark, "feed-state")
    kind = "s string, p string, o string, op string, n long"
    empty = spark.createDataFrame([], "s string, p string, o string")
    (base if base is not None else empty).select("s", "p", "o").distinct().write.parquet(f"{path}/base-0")
    state = {"base": 0, "batches": []}

    def now() -> DataFrame:
        rows = spark.read.parquet(f"{path}/base-{state['base']}").select("s", "p", "o", F.lit("insert").alias("op"), F.lit(-1).cast("long").alias("n"))
        if state["batches"]:
            rows = rows.unionByName(spark.read.schema(kind).parquet(*[f"{path}/batch-{k}" for k in state["batches"]]))
        last = rows.groupBy("s", "p", "o").agg(F.max_by("op", "n").alias("op"))
        return last.where("op = 'insert'").select("s", "p", "o")

    def settle(batch: DataFrame, number: int) -> None:
        last = batch.groupBy("s", "p", "o").agg(F.max_by("op", F.struct("ts", F.col("op") == "delete")).alias("op"))
        last.withColumn("n", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{path}/batch-{number}")
        state["batches"] = [*(k for k in state["batches"] if k != number), number]
        if len(state["batches"]) >= MOST_BATCHES:
            now().write.mode("overwrite").parquet(f"{path}/base-{number + 1}")
            state.update(base=number + 1, batches=[])

    query = feed.writeStream.foreachBatch(settle).option("checkpointLocation", fresh_path(spark, "feed-log")).trigger(availableNow=True).start()
    return query, now


def drained(df: DataFrame, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """All rows of a stream over what is there now, through files in the shared folder. complete: the last batch's rows;
    update: the newest row for each of the keys."""
    spark = df.sparkSession
    log, path, schema = fresh_path(spark, "stream-log"), fresh_path(spark, "stream-out"), df.schema
    if mode == "append":
        df.writeStream.format("parquet").option("path", path).option("checkpointLocation", log).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(schema).parquet(path)
    put = lambda batch, number: batch.withColumn("_n", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{path}/{number}")
    query = df.writeStream.foreachBatch(put).option("checkpointLocation", log).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    batches = [p["batchId"] for p in query.recentProgress if p["numInputRows"]] or [0]
    if mode == "complete":
        return spark.read.schema(schema).parquet(f"{path}/{max(batches)}")
    rows = spark.read.parquet(*[f"{path}/{k}" for k in batches])
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*[c for c in schema.names if c not in keys]), "_n").alias("_v")).select(*keys, "_v.*").select(*schema.names)


def dropped_late(query: StreamingQuery) -> int:
    """Rows that came behind the watermark and were left out, over the batches that the query still remembers."""
    return sum(int(o["numRowsDroppedByWatermark"]) for p in query.recentProgress for o in p["stateOperators"])


__all__ = ["FEED", "applied", "conjoined_streams", "drained", "dropped_late", "event_feed", "inserted_once", "session_counts", "shared_dir", "standing", "window_counts"]
