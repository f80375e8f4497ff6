"""Line dedup with DataFrame functions only: which lines of a document repeat elsewhere, as bitmaps."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import BLANKS, ascii_lower, stored

LEAST_LENGTH, LEAST_DOCS = 20, 3
#: A key with more than one in HOT of all rows is hot, so there are fewer than HOT of them.
HOT, TRACKED = 500, 20_000


def split_lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_hashes(docs: DataFrame, least_length: int = LEAST_LENGTH) -> DataFrame:
    """h1, h2 (128 bits of a line's key), doc_id, _text (a hash that tells rows with one doc_id apart), pos."""
    lines = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("_text"), F.posexplode(split_lines(F.col("text"))).alias("pos", "line"))
    keyed = lines.select("doc_id", "_text", "pos", F.btrim("line", F.lit(BLANKS)).alias("key")).where(F.length("key") >= least_length)
    keyed = keyed.withColumn("key", ascii_lower(F.col("key")))
    return keyed.select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), "key").alias("h2"), "doc_id", "_text", "pos")


def repeated_lines(hashes: DataFrame, least_docs: int = LEAST_DOCS) -> DataFrame:
    """doc_id, _text, pos of the lines to drop.

    Ordinary keys: hashes are dealt out by range and sorted by document (largest first) and position, so that a pass
    over the sorted rows sees a key's first document first. Hot keys, found with a sketch of bounded size, would fill
    one range; they stay where they are, and only one row for each key and document travels to be counted."""
    top = hashes.agg(F.expr(f"approx_top_k(h1, {HOT}, {TRACKED})").alias("top"), F.count("*").alias("rows"))
    hot = top.select("rows", F.inline("top")).where(F.col("count") * HOT > F.greatest("rows", F.lit(64 * HOT))).select(F.col("item").alias("h1"))
    cold = hashes.join(F.broadcast(hot), "h1", "left_anti")
    order = [F.col("h1"), F.col("h2"), F.col("doc_id").desc_nulls_last(), F.col("pos")]
    cold = cold.repartitionByRange("h1", "h2").sortWithinPartitions(*order)
    key = Window.partitionBy("h1", "h2")
    cold = cold.withColumn("_nth", F.dense_rank().over(key.orderBy(F.col("doc_id").desc_nulls_last()))).withColumn("_docs", F.max("_nth").over(key))
    cold = cold.where((F.col("_docs") >= least_docs) & (F.col("_nth") > 1)).select("doc_id", "_text", "pos")
    warm = hashes.join(F.broadcast(hot), "h1", "left_semi")
    holders = warm.select("h1", "h2", "doc_id").distinct().groupBy("h1", "h2").agg(F.count("*").alias("_docs"), F.max("doc_id").alias("_keep"))
    # at most a few keys share each of the fewer than HOT values of h1
    warm = warm.join(F.broadcast(holders.where(F.col("_docs") >= least_docs)), ["h1", "h2"]).where("_keep IS NOT NULL AND (doc_id IS NULL OR doc_id < _keep)")
    return cold.unionByName(warm.select("doc_id", "_text", "pos"))


def drop_bitmaps(drops: DataFrame) -> DataFrame:
    """One row for each text that loses lines: doc_id, _text, dropped: its set bits as (word, bits) of 64 lines each, words
    without a set bit left out."""
    words = drops.groupBy("doc_id", "_text", F.shiftright("pos", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, pos & 63)")).alias("bits"))
    return words.groupBy("doc_id", "_text").agg(F.array_sort(F.collect_list(F.struct("word", "bits"))).alias("dropped"))


def set_positions(dropped: Column) -> Column:
    one = lambda w: F.transform(
        F.filter(F.sequence(F.lit(0), F.lit(63)), lambda b: w["bits"].bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), b)) != 0), lambda b: w["word"] * 64 + b
    )
    return F.flatten(F.transform(dropped, one))


def dedup_lines(docs: DataFrame, least_length: int = LEAST_LENGTH, least_docs: int = LEAST_DOCS) -> DataFrame:
    """docs with `text` less its repeated lines, and n_lines, n_dropped and `keep`: the set bits of the lines that stay, as
    (word, bits) of 64 lines each; words of which all lines stay are left out, and null is a text that loses none.

    A line's key is the line stripped of ASCII blanks with A-Z lower-cased. Keys of at least least_length code points in
    at least least_docs documents lose their lines everywhere but in the document with the largest doc_id. Rows that
    share a doc_id are one document for counting, and each keeps or loses its own lines; a null doc_id ranks lowest.
    Null and empty texts are one empty line and stay as they are. Columns named like those added here are replaced."""
    docs = docs.drop("n_lines", "n_dropped", "dropped", "keep", "_text", "_lines", "_doc", "_hash")
    bitmaps = drop_bitmaps(repeated_lines(stored(line_hashes(docs, least_length), "line-hashes"), least_docs))
    bitmaps = bitmaps.select(F.col("doc_id").alias("_doc"), F.col("_text").alias("_hash"), "dropped")
    keyed = docs.withColumn("_text", F.xxhash64(F.coalesce("text", F.lit(""))))
    out = keyed.join(bitmaps, keyed["doc_id"].eqNullSafe(F.col("_doc")) & (keyed["_text"] == F.col("_hash")), "left")
    lines = split_lines(F.col("text"))
    kept = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), set_positions(F.col("dropped")))
    rest = F.array_join(F.transform(kept, lambda p: F.get(F.col("_lines"), p)), "\n")
    dropped = F.aggregate("dropped", F.lit(0).cast("long"), lambda n, w: n + F.bit_count(w["bits"]))
    out = out.withColumn("n_lines", F.size(lines).cast("long")).withColumn("n_dropped", F.coalesce(dropped, F.lit(0).cast("long")))
    out = out.withColumn("_lines", F.when(F.col("dropped").isNotNull(), lines)).withColumn("text", F.when(F.col("dropped").isNull(), F.col("text")).otherwise(rest))
    n = F.col("n_lines").cast("int")
    last, rest_of_last = F.shiftright(n - 1, 6), F.call_function("shiftleft", F.lit(1).cast("long"), n % 64) - 1
    whole = lambda w: F.when((w["word"] < last) | (n % 64 == 0), F.lit(-1).cast("long")).otherwise(rest_of_last)
    keep = F.transform("dropped", lambda w: F.struct(w["word"].alias("word"), w["bits"].bitwiseXOR(whole(w)).alias("bits")))
    return out.withColumn("keep", keep).select(*docs.columns, "n_lines", "n_dropped", "keep")
