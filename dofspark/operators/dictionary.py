"""Index functions: terms to dense numbers and back."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from itertools import chain

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Node, Term
from ..terms import NAMES, key
from ..util import counted, discarded, numbered, stored

#: Predicates that are sent to every task at most; there is one for each property of the data.
MOST_SENT = 100_000
#: Objects that are sent to every task when triples are encoded, at most and with so many triples each at least; and
#: predicates whose numbers stand in the plan.
MOST_HOT, LEAST_HOT, MOST_NAMED = 1 << 16, 100, 500
#: What a term is, in the order of its key.
IDENTITY = ("kind", "datatype", "lang", "lex")
#: Makes s and the array po, of what a function makes of subjects and another of pairs of a predicate (its name, or a
#: column) and an object.
Rows = Callable[[Callable[[Column], Column], Callable[[str | Column, Column], Column]], DataFrame]


@dataclass
class Dictionary:
    """nodes(id, key, hash, kind, lex, datatype, lang, num, ts) for subjects and objects; preds(id, lex, as_node_id).
    unique: no two keys have one hash, so that known terms are found by their hash alone."""

    nodes: DataFrame
    preds: DataFrame
    few_preds: bool = True
    unique: bool = False
    hot: DataFrame | None = None  # id, hash: objects of many triples, when the graph was built

    def small_preds(self) -> DataFrame:
        return F.broadcast(self.preds) if self.few_preds else self.preds

    def encode(self, triples: DataFrame, known: bool = False) -> DataFrame:
        """s, p, o as numbers; triples with a term that is not here are left out. known: all terms are here, so that 8 bytes
        of a term travel in place of its text."""
        short = known and self.unique
        by, of = ("hash", lambda c: F.xxhash64(key(F.col(c)))) if short else ("key", lambda c: key(F.col(c)))
        s, o = self.nodes.select(F.col("id").alias("s_id"), F.col(by).alias("_s")), self.nodes.select(F.col("id").alias("o_id"), F.col(by).alias("_o"))
        rows = triples.select(of("s").alias("_s"), "p", of("o").alias("_o"))
        preds = self.small_preds().select(F.col("id").alias("p_id"), F.col("lex").alias("p"))
        out = rows.join(preds, "p").join(s, "_s").join(o, "_o")
        return out.select(F.col("s_id").alias("s"), F.col("p_id").alias("p"), F.col("o_id").alias("o"))

    def encode_rows(self, rows: Rows) -> DataFrame:
        """s, p, o as numbers of rows whose terms are all here: a subject is looked up once for its row, objects of many
        triples in a table that all tasks have, and only the others travel."""
        if not self.unique or self.hot is None or self.preds.count() > MOST_NAMED:
            whole = rows(lambda s: s, lambda p, o: F.struct(named(p).alias("p"), o.alias("o"))).select("s", F.explode_outer("po").alias("po"))
            return self.encode(whole.select("s", "po.p", "po.o").where("o.lex IS NOT NULL"), known=True)
        numbers = {r["lex"]: r["id"] for r in self.preds.select("lex", "id").collect()}
        number = lambda p: F.lit(numbers.get(p)).cast("int") if isinstance(p, str) else F.create_map(*[F.lit(x) for x in chain(*numbers.items())]).cast("map<string,int>")[p]
        of = lambda t: F.xxhash64(key(t))
        short = rows(of, lambda p, o: F.struct(number(p).alias("p"), F.when(o["lex"].isNotNull(), of(o)).alias("hash")))
        ids = self.nodes.select("hash", "id")
        triples = short.withColumnRenamed("s", "hash").join(ids, "hash").select(F.col("id").alias("s"), F.explode_outer("po").alias("po"))
        triples = triples.select("s", "po.p", "po.hash").where("hash IS NOT NULL AND p IS NOT NULL")
        hot = F.broadcast(self.hot)
        few = triples.join(hot, "hash", "left_anti").join(ids, "hash")
        return triples.join(hot, "hash").select("s", "p", F.col("id").alias("o")).unionAll(few.select("s", "p", F.col("id").alias("o")))

    def constants(self, terms: set[Term], predicates: set[str]) -> tuple[dict[Term, int], dict[str, int]]:
        """Numbers of a query's constants, in one small job; a term that is not here has none."""
        by_key = {t.key: t for t in terms}
        nodes = {by_key[r["key"]]: r["id"] for r in self.nodes.where(F.col("lex").isin([t.lex for t in terms]) & F.col("key").isin(list(by_key))).select("key", "id").collect()} if terms else {}
        preds = {r["lex"]: r["id"] for r in self.preds.where(F.col("lex").isin(list(predicates))).select("lex", "id").collect()} if predicates else {}
        return nodes, preds

    def decode(self, df: DataFrame, columns: dict[str, str], predicate: bool = False) -> DataFrame:
        """df with each column in `columns` replaced by the named part of its term: lex, num, ts, lang or term."""
        out = df
        for name, part in columns.items():
            table = self.small_preds() if predicate else self.nodes
            value = F.struct(*NAMES) if part == "term" else F.col(part)
            terms = table.select(F.col("id").alias(f"_{name}"), value.alias(f"_v_{name}"))
            out = out.join(terms, F.col(name) == F.col(f"_{name}"), "left").withColumn(name, F.col(f"_v_{name}")).drop(f"_{name}", f"_v_{name}")
        return out

    def grown(self, triples: DataFrame) -> Dictionary:
        """With the terms and predicates of more triples; old numbers stay."""
        new = _terms(triples).join(self.nodes.select("key"), "key", "left_anti")
        start = (self.nodes.agg(F.max("id")).first()[0] or 0) + 1 if not self.nodes.isEmpty() else 0
        more = stored(numbered(new.select(*NAMES), list(IDENTITY), "nodes-new", start), "nodes-more")  # beside what is there
        nodes = self.nodes.unionByName(keyed(more))
        fresh = triples.select(F.col("p").alias("lex")).distinct().join(self.preds.select("lex"), "lex", "left_anti")
        p_start = (self.preds.agg(F.max("id")).first()[0] or 0) + 1 if not self.preds.isEmpty() else 0
        preds = self.preds.select("id", "lex").unionByName(numbered(fresh, ["lex"], "preds-new", p_start).select(F.col("id").cast("int").alias("id"), "lex"))
        preds = stored(bridged(preds, nodes), "preds")
        return Dictionary(nodes, preds, preds.count() <= MOST_SENT, hashes_differ(nodes))


def named(p: str | Column) -> Column:
    return F.lit(p) if isinstance(p, str) else p


def hashes_differ(nodes: DataFrame) -> bool:
    return nodes.groupBy("hash").agg(F.count("*").alias("n")).where("n > 1").isEmpty()


def _terms(triples: DataFrame) -> DataFrame:
    return keyed(_distinct(triples.select(F.explode(F.array("s", "o")).alias("t")).select("t.*", F.lit(0).alias("n"))).drop("n"))


def keyed(nodes: DataFrame) -> DataFrame:
    """With key and hash, which are made when they are read."""
    return nodes.withColumn("key", key(F.struct(*NAMES))).withColumn("hash", F.xxhash64("key"))


def _distinct(terms: DataFrame) -> DataFrame:
    """A row for each term. All that is aggregated has a fixed width, so that rows are hashed, not sorted."""
    found = terms.groupBy(*IDENTITY).agg(F.max("num").alias("num"), F.max("ts").alias("ts"), F.sum("n").alias("n"))
    return found.select(*NAMES, "n")


def bridged(preds: DataFrame, nodes: DataFrame) -> DataFrame:
    """preds with the number that the same IRI has as a node, for predicates that are spoken about."""
    same = nodes.where("kind = 0").select(F.col("id").alias("as_node_id"), F.col("lex").alias("_lex"))
    return preds.join(same, F.col("lex") == F.col("_lex"), "left").select("id", "lex", "as_node_id")


def build_dictionary(rows: Rows, once: bool = False) -> Dictionary:
    """once: a subject has few rows, so that subjects are dealt out by range at once; copies meet there."""
    is_there = lambda _, o: o["lex"].isNotNull()
    subjects = rows(lambda s: s, is_there).where(F.array_contains("po", True)).select("s.*", F.lit(0).cast("long").alias("n"))
    objects = rows(lambda s: F.lit(0), lambda _, o: o).select(F.explode_outer("po").alias("o")).select("o.*", F.lit(1).cast("long").alias("n")).where("lex IS NOT NULL")
    names = rows(lambda s: F.lit(0), lambda p, o: F.when(is_there(p, o), named(p))).select(F.explode_outer("po").alias("lex")).where("lex IS NOT NULL").distinct()
    terms = (subjects if once else _distinct(subjects)).unionByName(_distinct(objects))
    ordered = _distinct(terms.repartitionByRange(*IDENTITY)).sortWithinPartitions(*IDENTITY)  # one shuffle for both
    ordered = stored(ordered.withColumn("_at", F.monotonically_increasing_id()), "nodes-order")
    numbers = counted(ordered)
    nodes = keyed(stored(numbers.drop("n"), "nodes"))
    hot = keyed(numbers.where(F.col("n") >= LEAST_HOT).orderBy(F.col("n").desc(), "id").limit(MOST_HOT)).select("id", "hash")
    hot = stored(hot, "nodes-hot")
    discarded(ordered)
    preds = numbered(names, ["lex"], "preds-order")
    preds = stored(bridged(preds.select(F.col("id").cast("int").alias("id"), "lex"), nodes), "preds")
    return Dictionary(nodes, preds, preds.count() <= MOST_SENT, hashes_differ(nodes), hot)


def constants_of(nodes: list[Node]) -> set[Term]:
    return {n for n in nodes if isinstance(n, Term)}
