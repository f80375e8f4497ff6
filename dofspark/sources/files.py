"""N-Triples, CSV and JSON in and out."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..terms import TERM

NUMBERS = ("integer", "double", "decimal")
_S, _P = r"(<[^<>]*>|_:\S+)", r"<([^<>]*)>"
_O = r'(<[^<>]*>|_:\S+|"(?:[^"\\]|\\.)*"(?:@[A-Za-z-]+|\^\^<[^<>]*>)?)'
NO_TRIPLE = r"^\s*(?:#.*)?$"
LINE = rf"^\s*{_S}\s+{_P}\s+{_O}\s*\.\s*(?:#.*)?$"


def _unescaped(c: Column) -> Column:
    """The text that a literal's escapes stand for. Long code points (backslash, U, eight digits) come first; the others
    are those of JSON, which reads them."""
    long = F.regexp_extract_all(c, F.lit(r"(?<!\\)((?:\\\\)*)\\U([0-9A-Fa-f]{8})"), F.lit(2))
    put = F.aggregate(long, c, lambda text, code: F.replace(text, F.concat(F.lit("\\U"), code), F.decode(F.unhex(code), "UTF-32")))
    body = F.when(F.contains(c, F.lit("\\U")), put).otherwise(c)
    read = F.from_json(F.concat(F.lit('{"v":"'), body, F.lit('"}')), "v string", {"allowUnescapedControlChars": "true", "allowBackslashEscapingAnyCharacter": "true"})["v"]
    return F.when(F.contains(c, F.lit("\\")), read).otherwise(c)


def scope_of(path: str) -> str:
    return hashlib.md5(path.encode()).hexdigest()[:8]


def parsed(c: Column, scope: str = "") -> Column:
    """A term as N-Triples writes it. scope: of the source; blank nodes of different sources are different nodes."""
    body = F.regexp_extract(c, r'^"((?:[^"\\]|\\.)*)"', 1)
    lang, kind = F.regexp_extract(c, r'"@([A-Za-z-]+)$', 1), F.regexp_extract(c, r'"\^\^<(?:[^<>]*[#/])?([^<>#/]*)>$', 1)
    datatype = F.when(lang != "", F.lit("langString")).when(kind != "", kind).otherwise(F.lit("string"))
    lex = F.when(c.startswith("<"), F.substring(c, F.lit(2), F.length(c) - 2)).when(c.startswith("_:"), F.concat(F.lit(f"_:{scope}" + ("_" if scope else "")), F.substring(c, F.lit(3), F.length(c)))).otherwise(_unescaped(body))
    literal = c.startswith('"')
    return F.struct(
        F.when(c.startswith("<"), F.lit(0)).when(c.startswith("_:"), F.lit(1)).otherwise(F.lit(2)).cast("tinyint").alias("kind"),
        lex.alias("lex"), F.when(literal, datatype).otherwise(F.lit("")).alias("datatype"), F.when(literal, lang).otherwise(F.lit("")).alias("lang"),
        F.when(literal & datatype.isin(*NUMBERS), lex.try_cast("double")).alias("num"), F.when(literal & (datatype == "dateTime"), lex.try_cast("timestamp_ntz")).alias("ts"),
    ).cast(TERM)


def read_ntriples(spark: SparkSession, path: str, strict: bool = False, scope: str | None = None) -> DataFrame:
    """Triples of the lines that can be read. strict: a line that is neither a triple, a comment nor empty is an error;
    else rejected_ntriples tells which lines are left out."""
    scope = scope_of(path) if scope is None else scope
    lines = spark.read.text(path)
    if strict:
        odd = ~F.col("value").rlike(LINE) & ~F.col("value").rlike(NO_TRIPLE)
        lines = lines.withColumn("value", F.when(odd, F.raise_error(F.concat(F.lit("not a triple: "), F.col("value"))).cast("string")).otherwise(F.col("value")))
    lines = lines.where(F.col("value").rlike(LINE))
    return lines.select(parsed(F.regexp_extract("value", LINE, 1), scope).alias("s"), F.regexp_extract("value", LINE, 2).alias("p"), parsed(F.regexp_extract("value", LINE, 3), scope).alias("o"))


def rejected_ntriples(spark: SparkSession, path: str) -> DataFrame:
    """value: the lines that read_ntriples leaves out though they are neither comments nor empty."""
    return spark.read.text(path).where(~F.col("value").rlike(LINE) & ~F.col("value").rlike(NO_TRIPLE))


def written(term: Column) -> Column:
    escaped = term["lex"]
    for a, b in (("\\", "\\\\"), ('"', '\\"'), ("\n", "\\n"), ("\t", "\\t"), ("\r", "\\r")):
        escaped = F.replace(escaped, F.lit(a), F.lit(b))
    tail = F.when(term["lang"] != "", F.concat(F.lit("@"), term["lang"])).when(term["datatype"] == "string", F.lit("")).otherwise(F.concat(F.lit("^^<"), term["datatype"], F.lit(">")))
    return F.when(term["kind"] == 0, F.concat(F.lit("<"), term["lex"], F.lit(">"))).when(term["kind"] == 1, term["lex"]).otherwise(F.concat(F.lit('"'), escaped, F.lit('"'), tail))


def write_ntriples(triples: DataFrame, path: str) -> None:
    triples.select(F.concat(written(F.col("s")), F.lit(" <"), F.col("p"), F.lit("> "), written(F.col("o")), F.lit(" ."))).write.mode("overwrite").text(path)


def read_csv(spark: SparkSession, path: str) -> DataFrame:
    """Rows s, p, o whose terms are written as in N-Triples; p is bare."""
    rows = spark.read.csv(path, header=True, schema="s string, p string, o string", escape='"')
    return rows.select(parsed(F.col("s"), scope_of(path)).alias("s"), "p", parsed(F.col("o"), scope_of(path)).alias("o"))


def read_json(spark: SparkSession, path: str) -> DataFrame:
    rows = spark.read.schema("s string, p string, o string").json(path)
    return rows.select(parsed(F.col("s"), scope_of(path)).alias("s"), "p", parsed(F.col("o"), scope_of(path)).alias("o"))


def write_csv(triples: DataFrame, path: str) -> None:
    triples.select(written(F.col("s")).alias("s"), "p", written(F.col("o")).alias("o")).write.mode("overwrite").csv(path, header=True, escape='"')


def write_json(triples: DataFrame, path: str) -> None:
    triples.select(written(F.col("s")).alias("s"), "p", written(F.col("o")).alias("o")).write.mode("overwrite").json(path)
