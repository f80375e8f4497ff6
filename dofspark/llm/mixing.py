"""Mixing sources to target weights by systematic sampling."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import WORD, ranked, stored

WEIGHTS = (3, 1, 2)
SEED = "mix"


def targets(sizes: DataFrame, percent: int = 150, most: int = 2, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """sizes(source, source_size, docs) with `target` and `rate` for each source.

    Sources by code point order (null last) weigh `weights`, repeating, and share `percent` of all sizes. A target stops
    at `most` times its source's size and what is over goes to the others by weight. That is water filling: with
    sources in the order of cap over weight, the first ones whose cap lies under the common level are capped, and the
    level follows from prefix sums. The windows run over one row for each source, not over documents."""
    w = F.element_at(F.array(*[F.lit(x) for x in weights]), (F.col("_i") % len(weights) + 1).cast("int")).cast("long")
    named = sizes.withColumn("_i", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1).withColumn("_w", w)
    upto = Window.orderBy((F.col("source_size") * most / F.col("_w")), "_i").rowsBetween(Window.unboundedPreceding, 0)
    every = Window.partitionBy()
    caps = named.select("*", F.sum(F.col("source_size") * most).over(upto).alias("_caps"), F.sum("_w").over(upto).alias("_ws"), F.sum("source_size").over(every).alias("_all"), F.sum("_w").over(every).alias("_wall"))
    # capped if the level that results from capping all before it is at least its own cap over its weight
    before_caps, before_w = F.col("_caps") - F.col("source_size") * most, F.col("_ws") - F.col("_w")
    room = F.col("_all") * percent - before_caps * 100
    capped = room * F.col("_w") >= F.col("source_size") * most * 100 * (F.col("_wall") - before_w)
    level = caps.withColumn("_capped", capped).select(
        "*",
        F.sum(F.when(F.col("_capped"), F.col("source_size") * most).otherwise(F.lit(0))).over(every).alias("_spent"),
        F.sum(F.when(F.col("_capped"), F.lit(0)).otherwise(F.col("_w"))).over(every).alias("_free"),
    )
    target = F.when(F.col("_capped"), (F.col("source_size") * most).cast("double")).otherwise(
        (F.col("_w") * (F.col("_all") * percent - F.col("_spent") * 100)).cast("double") / (F.col("_free") * 100).cast("double")
    )
    return level.select("source", "source_size", target.alias("target")).withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))


def offset(source):
    """The one random offset of a source, in [0, 1): fixed by its name, so reruns agree."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(SEED + ":"), F.coalesce(source, F.lit("")))), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def mix_copies(docs: DataFrame, percent: int = 150, most: int = 2) -> DataFrame:
    """For each row of docs(doc_id, text, source): doc_id, source, size, source_size, target, copies, taken, _key.

    Within a source, documents in the order of size and doc_id have running sums of the copies expected of each; with
    the source's offset added, a document is emitted once for each whole number that its stretch of the sum crosses.
    Null and empty texts have size 0; null is a source of its own; repeated rows each count. A source of only empty
    documents takes nothing. _key tells apart rows that share a doc_id."""
    sized = docs.select("doc_id", "source", F.regexp_count("text", F.lit(WORD)).cast("long").alias("size"), F.xxhash64("text").alias("_key"))
    sized = stored(sized.withColumn("size", F.coalesce("size", F.lit(0).cast("long"))), "mix-sizes")
    by_source = targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")))
    rows = ranked(sized, ["source"], [F.col("size"), F.col("doc_id"), F.col("_key")], "mix-order").drop("group_rows")
    by_source = by_source.withColumnRenamed("source", "_source")
    out = rows.join(by_source, rows["source"].eqNullSafe(by_source["_source"])).drop("_source")
    u = offset(F.col("source"))
    crossed = F.floor((F.col("rank") + 1) * F.col("rate") + u) - F.floor(F.col("rank") * F.col("rate") + u)
    return out.withColumn("copies", crossed.cast("long")).withColumn("taken", F.col("copies") * F.col("size"))


def mixed(docs: DataFrame, percent: int = 150, most: int = 2) -> DataFrame:
    """The mix itself: docs' rows, each as often as mix_copies says; other columns stay, but for names that begin with _
    and are used here."""
    docs = docs.drop("_key", "_copies", "_rows", "_one", "_k", "_own", "_copy")
    copies = mix_copies(docs, percent, most).groupBy("doc_id", "_key", "source").agg(F.sum("copies").alias("_copies"), F.count("*").alias("_rows"))
    keyed = docs.withColumn("_key", F.xxhash64("text")).alias("d")
    c = copies.alias("c")
    on = F.col("d.doc_id").eqNullSafe(F.col("c.doc_id")) & (F.col("d._key") == F.col("c._key")) & F.col("d.source").eqNullSafe(F.col("c.source"))
    # rows that are alike in id, text and source share their copies evenly, the first ones the remainder
    alike = Window.partitionBy("doc_id", "_key", "source").orderBy("_one")
    joined = keyed.join(c, on).select("d.*", "_copies", "_rows")
    single = joined.where("_rows = 1").withColumn("_own", F.col("_copies"))
    several = joined.where("_rows > 1").withColumn("_one", F.lit(1)).withColumn("_k", F.row_number().over(alike) - 1).withColumn("_own", F.floor((F.col("_copies") + F.col("_rows") - 1 - F.col("_k")) / F.col("_rows"))).drop("_one", "_k")
    out = single.unionByName(several).where("_own > 0")
    return out.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_own").cast("int")))).select(*docs.columns)
