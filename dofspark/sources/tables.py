"""Triples of the given tables by a direct mapping: a row is a subject, its columns are properties."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import IS_A
from ..terms import TERM, blank, iri, moment, number, text

PROFILES = {
    "tiny": ("region", "nation"),
    "core": ("region", "nation", "customer", "supplier", "part", "orders"),
    "sales": ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"),
    "stream": ("events", "customer", "orders"),
    "content": ("documents", "labels", "conversations", "pages", "benchmark"),
    "full": ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations", "pages", "benchmark", "embeddings"),
}


def cls(name: str) -> tuple[str, Column]:
    return IS_A, iri(name)


def line_label() -> Column:
    """The same for equal rows alone: 128 bits of a hash, as text that is short in a shuffle."""
    columns = "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate".split()
    return F.concat(F.lit("_:l"), F.substring(F.base64(F.unhex(F.md5(F.to_json(F.struct(*columns))))), 1, 22))


def turn(n: Column) -> Column:
    return blank(F.concat(F.lit("_:t"), F.col("conv_id").cast("string"), F.lit("_"), n.cast("string")))


def mappings() -> dict[str, Callable[[], tuple[Column, list[tuple[str, Column]]]]]:
    """Table -> what makes (subject, [(predicate, object)]); a column takes the driver a while to make."""
    return {
        "region": lambda: (iri("region/", "r_regionkey"), [cls("Region"), ("regionName", text("r_name"))]),
        "nation": lambda: (iri("nation/", "n_nationkey"), [cls("Nation"), ("nationName", text("n_name")), ("inRegion", iri("region/", "n_regionkey"))]),
        "customer": lambda: (iri("customer/", "c_custkey"), [cls("Customer"), ("custName", text("c_name")), ("inNation", iri("nation/", "c_nationkey")), ("custBalance", number("c_acctbal", "double")), ("segment", text("c_mktsegment"))]),
        "supplier": lambda: (iri("supplier/", "s_suppkey"), [cls("Supplier"), ("suppName", text("s_name")), ("inNation", iri("nation/", "s_nationkey")), ("suppBalance", number("s_acctbal", "double"))]),
        "part": lambda: (iri("part/", "p_partkey"), [cls("Part"), ("partName", text("p_name")), ("brand", text("p_brand")), ("partType", text("p_type")), ("size", number("p_size")), ("retailPrice", number("p_retailprice", "double"))]),
        "orders": lambda: (iri("order/", "o_orderkey"), [cls("Order"), ("placedBy", iri("customer/", "o_custkey")), ("status", text("o_orderstatus")), ("totalPrice", number("o_totalprice", "double")), ("orderDate", moment("o_orderdate")), ("priority", text("o_orderpriority"))]),
        "lineitem": lambda: (blank(line_label()), [cls("Line"), ("ofOrder", iri("order/", "l_orderkey")), ("ofPart", iri("part/", "l_partkey")), ("suppliedBy", iri("supplier/", "l_suppkey")), ("lineNumber", number("l_linenumber")), ("quantity", number("l_quantity", "double")), ("extendedPrice", number("l_extendedprice", "double")), ("discount", number("l_discount", "double")), ("tax", number("l_tax", "double")), ("returnFlag", text("l_returnflag")), ("lineStatus", text("l_linestatus")), ("shipDate", moment("l_shipdate"))]),
        "events": lambda: (iri("event/", "event_id"), [cls("Event"), ("byUser", iri("customer/", "user_id")), ("eventType", text("event_type")), ("eventValue", number("value", "double")), ("eventTime", moment("ts")), ("propK", number(F.get_json_object("props", "$.k").cast("int")))]),
        "documents": lambda: (iri("doc/", "doc_id"), [cls("Document"), ("text", text("text", F.col("lang"))), ("docLang", text("lang")), ("source", text("source")), ("chars", number("n_chars"))]),
        "labels": lambda: (iri("doc/", "doc_id"), [("quality", number("quality")), ("toxic", number("toxic"))]),
        "conversations": lambda: (turn(F.col("turn")), [cls("Turn"), ("inConversation", iri("conv/", "conv_id")), ("turnNo", number("turn")), ("role", text("role")), ("says", text("text"))]),
        "pages": lambda: (iri("page/", "page_id"), [cls("Page"), ("url", text("url")), ("host", text(F.regexp_extract("url", r"://([^/?#]*)", 1)))]),
        "benchmark": lambda: (iri("item/", "item_id"), [cls("Item"), ("itemText", text("text"))]),
        "embeddings": lambda: (iri("vec/", "vec_id"), [cls("Vector"), ("vecLabel", number("label"))]),
    }


def resolved(url: Column, href: Column) -> Column:
    """A link's IRI on the page's url: absolute, host-relative or path-relative."""
    site = F.regexp_extract(url, r"^([a-z]+://[^/?#]*)", 1)
    folder = F.regexp_extract(url, r"^([a-z]+://[^/?#]*(?:/[^?#]*/|/)?)", 1)
    return F.when(href.rlike("^[a-z]+:"), href).when(href.startswith("//"), F.concat(F.lit("http:"), href)).when(href.startswith("/"), F.concat(site, href)).otherwise(F.concat(folder, href))


def links(spark: SparkSession, df: DataFrame) -> DataFrame:
    """s, p, o rows that no single column gives: turns that follow each other, conversations, and page links."""
    if "conv_id" in df.columns:
        both = df.select("conv_id", "turn")
        following = both.join(both.select("conv_id", (F.col("turn") - 1).alias("turn")), ["conv_id", "turn"], "left_semi")
        following = following.select(turn(F.col("turn")).alias("s"), F.lit("nextTurn").alias("p"), turn(F.col("turn") + 1).alias("o"))
        return following.unionByName(df.select("conv_id").distinct().select(iri("conv/", "conv_id").alias("s"), F.lit(IS_A).alias("p"), iri("Conversation").alias("o")))
    hrefs = df.select("page_id", "url", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1))).alias("href"))
    return hrefs.select(iri("page/", "page_id").alias("s"), F.lit("linksTo").alias("p"), iri("", resolved(F.col("url"), F.col("href"))).alias("o"))


def rows_of_table(df: DataFrame, name: str, subject: Callable[[Column], Column], pair: Callable[[str | Column, Column], Column]) -> DataFrame:
    """A row for each subject: s, and po, an array of what `pair` makes of p and o; o's text is null where a value is
    missing. Terms are not cast: a field of a cast struct would have the whole struct made for it."""
    s, pairs = mappings()[name]()
    out = df.select(subject(s).alias("s"), F.array(*[pair(p, o) for p, o in pairs]).alias("po"))
    if name not in ("conversations", "pages"):
        return out
    more = links(df.sparkSession, df)
    return out.union(more.select(subject(F.col("s")).alias("s"), F.array(pair(F.col("p"), F.col("o"))).alias("po")))


def rows_of_tables(spark: SparkSession, sf_dir: str, profile: str = "full") -> Callable[..., DataFrame]:
    """What `Graph.from_rows` takes."""
    return lambda subject, pair: reduce(DataFrame.union, [rows_of_table(spark.read.parquet(f"{sf_dir}/{t}.parquet"), t, subject, pair) for t in PROFILES[profile]])


def from_table(df: DataFrame, name: str) -> DataFrame:
    """s, p, o of one table; a missing value is a missing triple."""
    rows = rows_of_table(df, name, lambda s: s, lambda p, o: F.struct((F.lit(p) if isinstance(p, str) else p).alias("p"), o.alias("o")))
    return rows.select("s", F.explode_outer("po").alias("po")).select(F.col("s").cast(TERM).alias("s"), "po.p", F.col("po.o").cast(TERM).alias("o")).where("o.lex IS NOT NULL")


def from_tables(spark: SparkSession, sf_dir: str, profile: str = "full") -> DataFrame:
    parts = [from_table(spark.read.parquet(f"{sf_dir}/{t}.parquet"), t) for t in PROFILES[profile]]
    return reduce(DataFrame.union, parts)
