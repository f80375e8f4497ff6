"""The sparse boolean tensor: a row for each 1, and its algebra as DataFrame operations."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..util import discarded, fresh_path, stored
from .dictionary import MOST_SENT, Dictionary, Rows, build_dictionary
from .packed import pack

ROLES = ("s", "p", "o")
#: Numbers in a page of a list, about; changes that a tensor holds beside its base before all is written anew.
PAGE, MOST_CHANGES = 4096, 16
LAYOUTS = {"spo": ["s", "p", "o"], "pos": ["p", "o", "s"], "osp": ["o", "s", "p"], "pso": ["p", "s", "o"], "sop": ["s", "o", "p"], "ops": ["o", "p", "s"]}


@dataclass
class TripleTensor:
    df: DataFrame  # s long, p int, o long

    def rules(self) -> DataFrame:
        """The coordinates of the ones."""
        return self.df.select(*ROLES)

    def nnz(self) -> int:
        return self.df.count()

    def contract(self, s: int | None = None, p: int | None = None, o: int | None = None) -> DataFrame:
        """Contraction with one-hot vectors: the roles that stay free, where the others equal the given numbers."""
        given = {r: v for r, v in zip(ROLES, (s, p, o), strict=True) if v is not None}
        where = reduce(Column.__and__, [F.col(r) == v for r, v in given.items()], F.lit(True))
        free = [r for r in ROLES if r not in given]
        rows = self.df.where(where)
        return rows.select(*free).distinct() if free else rows.limit(1).agg((F.count("*") > 0).alias("found"))

    def contract_domains(self, domains: dict[str, DataFrame]) -> DataFrame:
        """The sub-tensor whose roles lie in sets of numbers (one column each)."""
        out = self.df
        for role, d in domains.items():
            out = out.join(d.select(F.col(d.columns[0]).alias(role)), role, "left_semi")
        return out.select(*ROLES)

    def project(self, role: str) -> DataFrame:
        """Contraction of the other two modes with all-ones vectors: the values of a role."""
        return self.df.select(role).distinct()

    def layout(self, by: str | None = "pos", distinct: bool = False) -> TripleTensor:
        """Written anew, sorted by an order of the roles within ranges (row-group statistics prune), or as it comes.
        distinct: copies, which meet in a range, are left out by the same shuffle."""
        if not by:
            return TripleTensor(stored(self.df, "tensor-plain"))
        order = LAYOUTS[by]
        ranges = self.df.repartitionByRange(*order)
        ranges = ranges.distinct() if distinct else ranges
        return TripleTensor(stored(ranges.sortWithinPartitions(*order), f"tensor-{by}"))

    def sliced(self) -> TripleTensor:
        """One folder for each predicate. Rows stay in the tasks that read them, so none holds a predicate by itself."""
        path = fresh_path(self.df.sparkSession, "tensor-sliced")
        self.df.write.option("compression", "zstd").partitionBy("p").parquet(path)
        return TripleTensor(self.df.sparkSession.read.schema("s long, o long, p int").parquet(path).select(*ROLES))

    def map_filter(self, role: str, nodes: DataFrame, test: Column) -> DataFrame:
        """The rows whose term in `role` passes a test over the columns of nodes(id, ...)."""
        picked = nodes.where(test).select(F.col("id").alias(role))
        return self.df.join(picked, role, "left_semi").select(*ROLES)

    def of(self, p: int) -> TripleTensor:
        """The part with one predicate."""
        return TripleTensor(self.df.where(F.col("p") == p))

    def compressed(self, major: str = "s") -> CompressedTensor:
        """Row-compressed (major s) or column-compressed (major o): a predicate's sorted minor numbers for each major one.
        A long list is cut into pages by a hash, so that a hub is not gathered in one row."""
        minor = "o" if major == "s" else "s"
        rows, hubs = paged(self.df, ["p", major], minor, PAGE)
        lists = rows.groupBy("p", major, "page").agg(F.sort_array(F.collect_list(minor)).alias("list"))
        out = stored(lists.repartitionByRange("p", major).sortWithinPartitions("p", major, "page"), f"tensor-{major}-lists")
        discarded(hubs)
        return CompressedTensor(out, major)

    def chunks(self, n: int) -> list[TripleTensor]:
        """n disjoint parts whose sum is the tensor."""
        part = F.pmod(F.xxhash64(*ROLES), F.lit(n))
        return [TripleTensor(self.df.where(part == k)) for k in range(n)]


@dataclass
class CompressedTensor:
    lists: DataFrame  # p, major, page, list
    major: str

    def rules(self, p: int | None = None, at: int | None = None) -> DataFrame:
        """s, p, o of all lists, or of one predicate's, or of one major number's."""
        rows = self.lists if p is None else self.lists.where(F.col("p") == p)
        rows = rows if at is None else rows.where(F.col(self.major) == at)
        return rows.select("p", self.major, F.explode("list").alias("o" if self.major == "s" else "s")).select(*ROLES)


def paged(rows: DataFrame, keys: list[str], member: str, size: int) -> tuple[DataFrame, DataFrame]:
    """rows with the page that each belongs to in the list of its keys, and a table to delete once they are read: of the
    hubs, which alone fill more than one page. Rows are counted by buckets of a hash first, as many as make a bucket a quarter of
    a page; only where a bucket is fuller are rows counted by keys. So most rows travel once, when lists are made."""
    bucket = F.pmod(F.xxhash64(*keys), F.lit(max(1, 4 * rows.count() // size)))
    full = stored(rows.groupBy(bucket.alias("_bucket")).agg(F.count("*").alias("_n")).where(F.col("_n") > size).select("_bucket"), "hubs-near")
    hubs = rows.withColumn("_bucket", bucket).join(sent(full), "_bucket", "left_semi")
    hubs = stored(hubs.groupBy(*keys).agg(F.ceil(F.count("*") / size).alias("_pages")).where("_pages > 1"), "hubs")
    discarded(full)
    page = F.when(F.col("_pages").isNotNull(), F.pmod(F.xxhash64(member), F.col("_pages"))).otherwise(0).cast("int")
    return rows.join(sent(hubs), keys, "left").withColumn("page", page).drop("_pages"), hubs


def sent(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= MOST_SENT else df


def hadamard(a: DataFrame, b: DataFrame) -> DataFrame:
    """Numbers in both of two one-column vectors."""
    name = a.columns[0]
    return a.distinct().join(b.select(F.col(b.columns[0]).alias(name)), name, "left_semi")


def sum_reduce(parts: list[DataFrame]) -> DataFrame:
    """Sum in the boolean ring: the union as a set."""
    return reduce(lambda a, b: a.union(b), parts).distinct()


def any_nonempty(parts: list[DataFrame]) -> bool:
    return any(not p.isEmpty() for p in parts)


@dataclass
class Graph:
    """A tensor with its dictionary. `copies` holds what other strategies have built from it, as long as it lives."""

    tensor: TripleTensor
    dictionary: Dictionary
    changes: int = 0
    copies: dict = field(default_factory=dict, repr=False, compare=False)

    @property
    def spark(self) -> SparkSession:
        return self.tensor.df.sparkSession

    @staticmethod
    def from_triples(triples: DataFrame, layout: str | None = "pos") -> Graph:
        """Triples may come from anywhere, so they are kept while the graph is built."""
        triples = stored(triples, "triples")
        rows = lambda subject, pair: triples.select(subject(F.col("s")).alias("s"), F.array(pair(F.col("p"), F.col("o"))).alias("po"))
        out = Graph.built(build_dictionary(rows), rows, layout)
        discarded(triples)
        return out

    @staticmethod
    def from_rows(rows: Rows, layout: str | None = "pos") -> Graph:
        """Of rows that can be read again: a subject s, and po, an array of its pairs of p and o."""
        return Graph.built(build_dictionary(rows, once=True), rows, layout)

    @staticmethod
    def built(d: Dictionary, rows: Rows, layout: str | None) -> Graph:
        ones = d.encode_rows(rows)
        if not layout:
            return Graph(TripleTensor(ones.distinct()).layout(layout), d)
        return Graph(TripleTensor(ones).layout(layout, distinct=True), d)

    def triples(self, df: DataFrame | None = None) -> DataFrame:
        """s, p, o with terms as text."""
        rows = self.tensor.df if df is None else df
        return self.dictionary.decode(self.dictionary.decode(rows, {"p": "lex"}, predicate=True), {"s": "lex", "o": "lex"}).select(*ROLES)

    def terms(self) -> DataFrame:
        """s, p, o with whole terms."""
        return self.dictionary.decode(self.dictionary.decode(self.tensor.df, {"p": "lex"}, predicate=True), {"s": "term", "o": "term"}).select(*ROLES)

    def _changed(self, df: DataFrame, dictionary: Dictionary) -> Graph:
        out = Graph(TripleTensor(df), dictionary, self.changes + 1)
        return out.compacted() if out.changes >= MOST_CHANGES else out

    def insert(self, triples: DataFrame) -> Graph:
        """With triples that it lacks; new terms and properties extend the dimensions. What is new is written beside the
        base, sorted like it, and what is there stays as it is."""
        triples = stored(triples, "delta")
        d = self.dictionary.grown(triples)
        new = d.encode(triples, known=True).distinct().join(self.tensor.df, list(ROLES), "left_anti").select(*ROLES)
        order = LAYOUTS["pos"]
        new = stored(new.repartitionByRange(*order).sortWithinPartitions(*order), "tensor-more")
        return self._changed(self.tensor.df.select(*ROLES).unionByName(new), d)

    def delete(self, triples: DataFrame) -> Graph:
        """Without these triples: their numbers are written as tombstones, which an anti-join takes away at each read."""
        gone = stored(self.dictionary.encode(triples).distinct(), "tensor-gone")
        return self._changed(self.tensor.df.join(gone, list(ROLES), "left_anti").select(*ROLES), self.dictionary)

    def compacted(self, layout: str = "pos") -> Graph:
        """Written anew: one sorted base without changes beside it."""
        return Graph(self.tensor.layout(layout), self.dictionary)

    def cached(self) -> Graph:
        """With the tensor in the executors' memory (and on their disks beyond it)."""
        df = self.tensor.df.persist(StorageLevel.MEMORY_AND_DISK)
        df.count()
        return replace(self, tensor=TripleTensor(df), copies={})

    def packed(self) -> DataFrame:
        if "packed" not in self.copies:
            self.copies["packed"] = stored(pack(self.tensor.df), "tensor-packed")
        return self.copies["packed"]

    def predicate_counts(self, predicates: set[int]) -> dict[int, int]:
        """Triples of each of the predicates; one job for those that are not known yet."""
        known = self.copies.setdefault("counts", {})
        if todo := sorted(predicates - known.keys()):
            known |= dict.fromkeys(todo, 0) | {r["p"]: r["n"] for r in self.tensor.df.where(F.col("p").isin(todo)).groupBy("p").agg(F.count("*").alias("n")).collect()}
        return known

    def predicate_sizes(self, predicates: set[int]) -> dict[int, tuple[int, int, int]]:
        """Triples of each of the predicates, and about how many subjects and objects they have."""
        known = self.copies.setdefault("sizes", {})
        if todo := sorted(predicates - known.keys()):
            sizes = self.tensor.df.where(F.col("p").isin(todo)).groupBy("p").agg(F.count("*").alias("n"), F.approx_count_distinct("s").alias("s"), F.approx_count_distinct("o").alias("o"))
            known |= dict.fromkeys(todo, (0, 0, 0)) | {r["p"]: (r["n"], r["s"], r["o"]) for r in sizes.collect()}
        return known

    def update(self, old: DataFrame, new: DataFrame) -> Graph:
        return self.delete(old).insert(new)

    def save(self, path: str) -> None:
        """tensor/, nodes/ and preds/ under path."""
        self.tensor.df.write.mode("overwrite").parquet(f"{path}/tensor")
        self.dictionary.nodes.write.mode("overwrite").parquet(f"{path}/nodes")
        self.dictionary.preds.write.mode("overwrite").parquet(f"{path}/preds")

    @staticmethod
    def open(spark: SparkSession, path: str) -> Graph:
        preds = spark.read.parquet(f"{path}/preds")
        d = Dictionary(spark.read.parquet(f"{path}/nodes"), preds, preds.count() <= MOST_SENT)
        return Graph(TripleTensor(spark.read.parquet(f"{path}/tensor")), d)


def union(a: Graph, b: Graph) -> Graph:
    return a.insert(b.terms())


def intersection(a: Graph, b: Graph) -> Graph:
    both = a.dictionary.encode(b.terms()).distinct()
    return Graph(TripleTensor(stored(a.tensor.df.join(both, list(ROLES), "left_semi"), "tensor")), a.dictionary)


def difference(a: Graph, b: Graph) -> Graph:
    return a.delete(b.terms())
