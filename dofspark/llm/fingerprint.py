"""Bottom-k fingerprints of documents with DataFrame functions only."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

K, WORDS = 128, 5
#: Intervals that doc_ids are cut into by quantiles; each is cut further into equal widths.
CUTS = 128


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body with value computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def sketch(text: Column, k: int = K, words: int = WORDS) -> Column:
    """The k least hashes of the text's shingles of `words` words, sorted. Fewer words are one shingle, none are none."""
    split = F.filter(F.split(F.coalesce(text, F.lit("")), "[ \\x09-\\x0D]+", -1), lambda w: w != "")

    def hashes(codes: Column) -> Column:
        many = F.transform(F.sequence(F.lit(1), F.size(codes) - (words - 1)), lambda i: F.xxhash64(F.slice(codes, i, words)))
        return F.when(F.size(codes) == 0, F.array().cast("array<bigint>")).when(F.size(codes) < words, F.array(F.xxhash64(codes))).otherwise(many)

    return let(F.transform(split, lambda w: F.xxhash64(w)), lambda codes: F.slice(F.sort_array(F.array_distinct(hashes(codes))), 1, k))


def merge(a: Column, b: Column, k: int = K) -> Column:
    """The sketch of the union of what two sketches stand for: sketches of parts merge into that of the whole."""
    return F.slice(F.sort_array(F.array_union(a, b)), 1, k)


def resemblance(a: Column, b: Column, k: int = K) -> Column:
    """Share of the union's sketch that both have: estimates the Jaccard likeness; exact while the union has at most k
    shingles. 1 for two empty sketches."""
    return let(merge(a, b, k), lambda u: F.when(F.size(u) == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(u, F.array_intersect(a, b))) / F.size(u)))


def distinct_shingles(a: Column, k: int = K) -> Column:
    """Estimated number of distinct shingles; exact below k."""
    width = (F.element_at(a, -1).cast("double") + F.lit(float(1 << 63))) / F.lit(float(1 << 64))
    return F.when(F.size(a) < k, F.size(a).cast("double")).otherwise((k - 1) / width)


def containment(a: Column, b: Column, k: int = K) -> Column:
    """Estimated share of a's shingles that b has too."""
    both = resemblance(a, b, k) * distinct_shingles(merge(a, b, k), k)
    return F.when(F.size(a) == 0, F.lit(1.0)).otherwise(F.least(F.lit(1.0), both / distinct_shingles(a, k)))


def as_text(a: Column) -> Column:
    return F.array_join(F.transform(a, lambda h: F.lower(F.lpad(F.hex(h), 16, "0"))), "")


def blocks(docs: DataFrame) -> Column:
    """A number for each row that falls as doc_id falls: quantiles cut the ids, equal widths cut each part further, so
    that blocks are many and of like size whatever the ids are. Null ids have the block below all."""
    cuts = docs.agg(F.percentile_approx("doc_id", [i / CUTS for i in range(CUTS)], 10_000), F.max("doc_id")).first()
    edges = sorted({*(cuts[0] or [0]), (cuts[1] or 0) + 1})
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    fine = max(1, -(-8 * parts // CUTS))
    at = F.size(F.filter(F.array(*[F.lit(e) for e in edges]), lambda e: e <= F.col("doc_id")))
    table = F.array(*[F.lit(e) for e in [edges[0], *edges]])
    low, high = F.element_at(table, at + 1).cast("double"), F.element_at(table, F.least(at + 2, F.size(table))).cast("double")
    inside = F.least(F.lit(fine - 1), F.floor((F.col("doc_id") - low) * fine / F.greatest(high - low, F.lit(1.0))).cast("int"))
    return F.when(F.col("doc_id").isNull(), F.lit(-1)).otherwise(at * fine + F.greatest(inside, F.lit(0)))


def with_next(docs: DataFrame, columns: list[str]) -> DataFrame:
    """docs(doc_id, _tie, ...) with next_<column>: from the row that follows in falling doc_id, after the last the first.

    The texts are dealt out once. Within a block the next row is a lead(); a block's last row takes the first row of the
    next block. Which row that is, a small table without texts says, with one row for each block; the few texts it names
    are fetched by a join."""
    keyed = docs.withColumn("_block", blocks(docs))
    firsts = keyed.groupBy("_block").agg(F.max(F.struct("doc_id", "_tie")).alias("_first"))
    fall = Window.orderBy(F.col("_block").desc())
    named = firsts.withColumn("_next", F.coalesce(F.lead("_first").over(fall), F.first("_first").over(fall))).select(F.col("_block").alias("_for"), "_next")
    on = keyed["doc_id"].eqNullSafe(named["_next.doc_id"]) & (keyed["_tie"] == named["_next._tie"])
    heads = keyed.join(F.broadcast(named), on).groupBy("_for").agg(F.any_value(F.struct(*columns)).alias("_head"))  # a row for each block
    order = Window.partitionBy("_block").orderBy(F.col("doc_id").desc_nulls_last(), F.col("_tie").desc())
    led = keyed.repartition("_block").withColumn("_lead", F.lead(F.struct(*columns)).over(order))
    out = led.join(heads, led["_block"] == heads["_for"], "left")
    return out.select(*docs.columns, *[F.when(F.col("_lead").isNotNull(), F.col(f"_lead.{c}")).otherwise(F.col(f"_head.{c}")).alias(f"next_{c}") for c in columns])


def fingerprints(docs: DataFrame, k: int = K, words: int = WORDS) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, shingles, edited_shingles,
    kept_in_edited for each row of docs(doc_id, text).

    A row's edited text has its last floor(n_chars / 2) code points replaced by as many from the start of the next
    row's text, or all if that has fewer. Null texts are empty. Rows with one doc_id follow each other by the hash of
    their text; null doc_ids come last; a row alone is its own next."""
    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text")).withColumn("_tie", F.xxhash64("text"))
    rows = with_next(rows, ["text"]).withColumn("n_chars", F.length("text").cast("long"))
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), (F.col("n_chars") - half).cast("int")), F.substring("next_text", F.lit(1), half))
    made = let(edited, lambda e: F.struct(F.sha2(e, 256).alias("sha"), sketch(e, k, words).alias("edited")))
    rows = rows.select("doc_id", "n_chars", let(F.struct(sketch(F.col("text"), k, words).alias("own"), sketch(F.col("next_text"), k, words).alias("next"), made.alias("made")), lambda s: F.struct(
        s["made"]["sha"].alias("edited_sha256"), as_text(s["own"]).alias("fingerprint"), as_text(s["made"]["edited"]).alias("edited_fingerprint"),
        resemblance(s["own"], s["made"]["edited"], k).alias("near_edited"), resemblance(s["own"], s["next"], k).alias("near_next"),
        distinct_shingles(s["own"], k).alias("shingles"), distinct_shingles(s["made"]["edited"], k).alias("edited_shingles"), containment(s["own"], s["made"]["edited"], k).alias("kept_in_edited"),
    )).alias("_all"))
    return rows.select("doc_id", "n_chars", "_all.*")
