"""Cost measures: load time, footprint, response time, query memory, scaling, tightness of sets."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .engine import Engine
from .model import Query
from .operators.bindings import Context, Options, evaluate, patterns_of
from .operators.domains import solve_patterns
from .operators.packed import packed_scan
from .operators.tensor import Graph, TripleTensor, hadamard
from .parser import parse
from .sources import tables
from .util import fresh_path


def timed(action: Callable[[], object]) -> float:
    began = time.perf_counter()
    action()
    return time.perf_counter() - began


def drained(df: DataFrame) -> None:
    """Runs a query to its end without keeping rows."""
    df.write.format("noop").mode("overwrite").save()


def written_bytes(df: DataFrame) -> int:
    spark = df.sparkSession
    path = fresh_path(spark, "measured")
    df.write.parquet(path)
    return folder_bytes(spark, path)


def folder_bytes(spark: SparkSession, path: str) -> int:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def measure_load(spark: SparkSession, sf_dir: str, profile: str) -> tuple[float, Graph]:
    """Seconds from tables to an encoded, stored tensor."""
    began = time.perf_counter()
    graph = Graph.from_triples(tables.from_tables(spark, sf_dir, profile))
    graph.tensor.nnz()
    return time.perf_counter() - began, graph


def memory_bytes(df: DataFrame) -> int:
    """Bytes that a cached DataFrame takes on the executors, in memory and on their disks."""
    spark = df.sparkSession
    before = {r.id() for r in spark._jsc.sc().getRDDStorageInfo()}
    kept = df.select("*").persist(StorageLevel.MEMORY_AND_DISK)
    kept.count()
    size = sum(r.memSize() + r.diskSize() for r in spark._jsc.sc().getRDDStorageInfo() if r.id() not in before)
    kept.unpersist(blocking=True)
    return size


def measure_footprint(graph: Graph) -> dict[str, int]:
    """Bytes of the cached tensor, of tensor and dictionary on disk, and the overhead: what the cached tensor takes over
    the 20 bytes of a triple's numbers (8, 4 and 8), below 0 where columns compress."""
    n, cached = graph.tensor.nnz(), memory_bytes(graph.tensor.df)
    return {"nnz": n, "memory": cached, "overhead": cached - 20 * n, "tensor": written_bytes(graph.tensor.df), "nodes": written_bytes(graph.dictionary.nodes), "preds": written_bytes(graph.dictionary.preds)}


def measure_query(engine: Engine, text: str, runs: int = 10, mode: str = "warm", baseline: str | None = None) -> float:
    """Mean seconds over the runs, input and output included. cold: the tensor is read from its files at each run (the
    operating system's own cache can't be emptied from here). warm: the tensor is in the executors' memory, and one run
    goes before."""
    own = engine.cached() if mode == "warm" and not baseline else engine
    ask = lambda: drained(own.baseline(baseline, text) if baseline else own.sparql(text))
    if mode == "warm":
        ask()
    spent = sum(timed(ask) for _ in range(runs))
    if own is not engine:
        own.graph.tensor.df.unpersist()
    return spent / runs


def speedups(engine: Engine, texts: dict[str, str], baseline: str, runs: int = 3) -> dict[str, float]:
    """Baseline time over ours: mean and greatest. Both read files, and the baseline's own storage is there already."""
    ours = {k: measure_query(engine, t, runs, "cold") for k, t in texts.items()}
    ratio = []
    for k, t in texts.items():
        drained(engine.baseline(baseline, t))
        ratio.append(measure_query(engine, t, runs, "cold", baseline) / ours[k])
    return {"mean": sum(ratio) / len(ratio), "max": max(ratio)}


def replicated(graph: Graph, times: int) -> Graph:
    """The graph so many times over: each copy has node numbers of its own, and the first one those of the dictionary."""
    width = (graph.dictionary.nodes.agg(F.max("id")).first()[0] or 0) + 1
    copies = graph.tensor.df.withColumn("_k", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    rows = copies.select((F.col("s") + F.col("_k") * width).alias("s"), "p", (F.col("o") + F.col("_k") * width).alias("o"))
    return Graph(TripleTensor(rows).layout("pos"), graph.dictionary)


def _context(graph: Graph, q: Query, options: Options | None = None) -> Context:
    return Context.of(graph, patterns_of(q.where), options)


def measure_query_memory(engine: Engine, text: str) -> int:
    """Bytes of the sets that a forward pass holds: 8 for each value."""
    q = parse(text)
    return 8 * sum(d.count() for d in solve_patterns(_context(engine.graph, q), q.where.patterns, q.where.filters).values())


def tightness(engine: Engine, text: str) -> DataFrame:
    """var, forward, fixpoint, exact: sizes of a conjunctive query's sets."""
    q = parse(text)
    ctx = _context(engine.graph, q)
    forward = solve_patterns(ctx, q.where.patterns, q.where.filters, "forward")
    fixpoint = solve_patterns(ctx, q.where.patterns, q.where.filters, "fixpoint")
    exact = evaluate(ctx, q.where).df
    names = list(forward)
    counts = exact.agg(*[F.count_distinct(v).alias(v) for v in names]).first() if names else {}
    return engine.graph.spark.createDataFrame([(v, forward[v].count(), fixpoint[v].count(), counts[v]) for v in names], "var string, forward long, fixpoint long, exact long")


def scalability(spark: SparkSession, texts: dict[str, str], sizes: dict[str, str], profile: str = "full", runs: int = 3, copies: tuple[int, ...] = (1,)) -> DataFrame:
    """size, copies, triples, query, rows, seconds: each size, and so many copies of its graph."""
    out = []
    for size, sf_dir in sizes.items():
        engine = Engine.load(spark, sf_dir, profile)
        for k in copies:
            own = engine if k == 1 else Engine(replicated(engine.graph, k), engine.options)
            n = own.graph.tensor.nnz()
            out += [(size, k, n, name, own.sparql(text).count(), measure_query(own, text, runs, "cold")) for name, text in texts.items()]
    return spark.createDataFrame(out, "size string, copies int, triples long, query string, rows long, seconds double")


def operation_profile(graph: Graph) -> DataFrame:
    """operation, rows that it gives, seconds: the basic operations over the whole tensor."""
    t, d = graph.tensor, graph.dictionary
    p = d.preds.agg(F.min("id")).first()[0]
    node = t.df.agg(F.min("s").alias("n")).first()["n"]
    made = {
        "nnz": lambda: t.nnz(), "contract_p": lambda: t.contract(p=p).count(), "contract_s": lambda: t.contract(s=node).count(), "contract_o": lambda: t.contract(o=node).count(), "project_s": lambda: t.project("s").count(),
        "map_filter": lambda: t.map_filter("o", d.nodes, F.col("num") >= 0).count(), "hadamard": lambda: hadamard(t.contract(p=p).select("s"), t.project("s")).count(), "packed_scan": lambda: packed_scan(graph.packed(), p=p).count(),
    }
    rows = []
    for name, action in made.items():
        began = time.perf_counter()
        n = action()
        rows.append((name, n, time.perf_counter() - began))
    return graph.spark.createDataFrame(rows, "operation string, rows long, seconds double")


def compare(df: DataFrame, oracle: DataFrame) -> bool:
    """Whether two bags are equal."""
    return df.exceptAll(oracle.select(*df.columns)).isEmpty() and oracle.select(*df.columns).exceptAll(df).isEmpty()


__all__ = ["compare", "drained", "measure_footprint", "measure_load", "measure_query", "measure_query_memory", "memory_bytes", "operation_profile", "replicated", "scalability", "speedups", "tightness", "timed", "written_bytes"]
