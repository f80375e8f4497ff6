"""Terms as columns: a key that holds identity, and typed shadows for filters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TERM = "struct<kind:tinyint,lex:string,datatype:string,lang:string,num:double,ts:timestamp_ntz>"
NAMES = ("kind", "lex", "datatype", "lang", "num", "ts")


def _term(kind: int, lex: Column, datatype: str = "", lang: Column | str = "", num: Column | None = None, ts: Column | None = None) -> Column:
    lang = F.lit(lang) if isinstance(lang, str) else lang
    return F.struct(
        F.lit(kind).cast("tinyint").alias("kind"), lex.alias("lex"), F.lit(datatype).alias("datatype"), lang.alias("lang"),
        (F.lit(None) if num is None else num).cast("double").alias("num"), (F.lit(None) if ts is None else ts).cast("timestamp_ntz").alias("ts"),
    )


def iri(prefix: str, *parts: str | Column) -> Column:
    cols = [F.col(p) if isinstance(p, str) else p for p in parts]
    return _term(0, F.concat(F.lit(prefix), *[x for k, c in enumerate(cols) for x in ([F.lit("_")] if k else []) + [c.cast("string")]]))


def blank(label: Column) -> Column:
    return _term(1, label)


def text(name: str | Column, lang: Column | str = "") -> Column:
    c = F.col(name) if isinstance(name, str) else name
    return _term(2, c, "langString" if not isinstance(lang, str) or lang else "string", lang)


def number(name: str | Column, kind: str = "integer") -> Column:
    c = F.col(name) if isinstance(name, str) else name
    return _term(2, c.cast("string"), kind, num=c)


def moment(name: str) -> Column:
    return _term(2, F.col(name).cast("string"), "dateTime", ts=F.col(name))


def key(term: Column) -> Column:
    """Identity of a term: kind, datatype, language and lexical form."""
    return F.concat_ws("\x01", term["kind"].cast("string"), term["datatype"], term["lang"], term["lex"])


def validate_triples(triples: DataFrame) -> DataFrame:
    """Triples that keep the position rules: subjects are not literals, predicates are named, no part is missing."""
    return triples.where("s IS NOT NULL AND o IS NOT NULL AND p IS NOT NULL AND p <> '' AND s.kind < 2 AND s.lex IS NOT NULL AND o.lex IS NOT NULL")
