"""The façade: load, query, change, save."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines import BASELINES
from .model import Query
from .operators import algebra
from .operators.bindings import Context, Options, patterns_of
from .operators.domains import domains_long, solve_group
from .operators.tensor import Graph
from .parser import parse
from .plans import dof
from .sources import tables

_loaded: dict[tuple[str, str, str], Graph] = {}


def loaded(spark: SparkSession, sf_dir: str, profile: str = "full") -> Graph:
    """The graph of a profile of the tables, built once for a session and kept in the shared folder."""
    key = (spark.sparkContext.applicationId, sf_dir, profile)
    if key not in _loaded:
        _loaded[key] = Graph.from_rows(tables.rows_of_tables(spark, sf_dir, profile))
    return _loaded[key]


@dataclass
class Engine:
    graph: Graph
    options: Options = field(default_factory=Options)
    named: dict[str, Graph] = field(default_factory=dict)

    @staticmethod
    def load(spark: SparkSession, sf_dir: str, profile: str = "full", **options) -> Engine:
        return Engine(loaded(spark, sf_dir, profile), Options(**options))

    def _of(self, q: Query) -> Graph:
        """The graph that a FROM clause names: one of `named`, or the union of several."""
        if not q.graphs:
            return self.graph
        out = self.named[q.graphs[0]]
        for name in q.graphs[1:]:
            out = out.insert(self.named[name].terms())
        return out

    def sparql(self, text: str, types: dict[str, str] | None = None) -> DataFrame:
        q = parse(text)
        return algebra.run(self._of(q), q, types, self.options)

    def ask(self, text: str) -> bool:
        return self.sparql(text).first()["ok"]

    def domains(self, text: str, mode: str = "fixpoint") -> DataFrame:
        """(var, value) rows of the result clause's variables."""
        q = parse(text)
        ctx = Context.of(self._of(q), patterns_of(q.where), self.options)
        return domains_long(ctx, solve_group(ctx, q.where, mode), q.select or q.where.variables())

    def baseline(self, name: str, text: str, types: dict[str, str] | None = None) -> DataFrame:
        q = parse(text)
        return algebra.select(self._of(q), q, types, self.options, BASELINES[name])

    def construct(self, text: str) -> Engine:
        """An engine on the graph that a CONSTRUCT query makes, with whole terms."""
        q = parse(text)
        return Engine(Graph.from_triples(algebra.constructed(self._of(q), q, self.options)), self.options)

    def explain(self, text: str) -> DataFrame:
        q = parse(text)
        return dof.explain(self.graph.spark, dof.schedule(patterns_of(q.where), self.options.tie, "dof" if self.options.policy == "size" else self.options.policy))

    def cached(self) -> Engine:
        return replace(self, graph=self.graph.cached())

    def compacted(self) -> Engine:
        return replace(self, graph=self.graph.compacted())

    def insert(self, triples: DataFrame) -> Engine:
        return replace(self, graph=self.graph.insert(triples))

    def delete(self, triples: DataFrame) -> Engine:
        return replace(self, graph=self.graph.delete(triples))

    def update(self, old: DataFrame, new: DataFrame) -> Engine:
        return replace(self, graph=self.graph.update(old, new))

    def save(self, path: str) -> None:
        self.graph.save(path)

    @staticmethod
    def open(spark: SparkSession, path: str) -> Engine:
        return Engine(Graph.open(spark, path))

    def register_views(self) -> None:
        """Views triples, nodes, preds, and pairs_<predicate> with decoded terms, for SQL."""
        d = self.graph.dictionary
        self.graph.triples().createOrReplaceTempView("triples")
        d.nodes.createOrReplaceTempView("nodes")
        d.preds.createOrReplaceTempView("preds")
        for row in d.preds.select("id", "lex").toLocalIterator():  # a view is a name, not data
            name = "pairs_" + "".join(c if c.isalnum() else "_" for c in row["lex"])
            pairs = self.graph.tensor.df.where(F.col("p") == row["id"]).select("s", "o")
            d.decode(pairs, {"s": "lex", "o": "lex"}).createOrReplaceTempView(name)


def sparql(engine: Engine, text: str, types: dict[str, str] | None = None) -> DataFrame:
    return engine.sparql(text, types)


__all__ = ["Engine", "loaded", "sparql"]
