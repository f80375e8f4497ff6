"""Result clauses, modifiers, aggregates, and the kinds of queries."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.filters import compile_filter
from ..model import Query, Term, Var
from ..terms import NAMES, TERM, validate_triples
from .bindings import Bindings, Context, Options, evaluate, patterns_of, solve_bgp, with_terms
from .tensor import Graph

PARTS = {"string": lambda t: t["lex"], "double": lambda t: t["num"], "long": lambda t: t["num"].cast("long"), "timestamp": lambda t: t["ts"], "term": lambda t: t}


def context(graph: Graph, q: Query, options: Options | None = None) -> Context:
    extra = [t for t in q.template if isinstance(t.p, Term)]
    return Context.of(graph, [*patterns_of(q.where), *extra], options)


def solve(graph: Graph, q: Query, options: Options | None = None, solver=solve_bgp) -> tuple[Context, Bindings]:
    ctx = context(graph, q, options)
    return ctx, evaluate(ctx, q.where, solver)


def order_keys(ctx: Context, df: DataFrame, q: Query) -> tuple[DataFrame, list]:
    """df with columns for what its rows are sorted by (numbers, then moments, then text, of each key), and the sort."""
    named_terms = with_terms(ctx, df, list(dict.fromkeys(v for v, _ in q.order)))
    columns, sort = {}, []
    for k, (v, down) in enumerate(q.order):
        for part in ("num", "ts", "lex"):
            columns[f"_k{k}_{part}"] = F.col(f"_t_{v}.{part}")
            c = F.col(f"_k{k}_{part}")
            sort.append(c.desc_nulls_last() if down else c.asc_nulls_first())
    return named_terms.select(*df.columns, *[c.alias(n) for n, c in columns.items()]), sort


def aggregated(ctx: Context, b: Bindings, q: Query, types: dict[str, str]) -> DataFrame:
    """Group keys as text (or by types) and aggregates: counts as long, the others over numbers as double."""
    numbers = sorted({a.var for a in q.aggregates if a.var and not a.fn.startswith("count")})
    df = with_terms(ctx, b.df, numbers)
    made = []
    for a in q.aggregates:
        value = F.col(a.var) if a.var and a.fn.startswith("count") else F.col(f"_t_{a.var}.num") if a.var else F.lit(1)
        fn = {"count": F.count, "count_distinct": F.count_distinct, "sum": F.sum, "min": F.min, "max": F.max, "avg": F.avg}[a.fn]
        made.append(fn(value).alias(a.alias))
    out = df.groupBy(*q.group_by).agg(*made)
    if q.having is not None:
        aliases = {a.alias for a in q.aggregates}
        nothing = [F.lit(None).cast(t).alias(n) for n, t in (("kind", "tinyint"), ("lex", "string"), ("datatype", "string"), ("lang", "string"))]
        of = lambda v: F.struct(*nothing, F.col(v).cast("double").alias("num"), F.lit(None).cast("timestamp_ntz").alias("ts"))
        out = out.where(compile_filter(q.having, lambda v: of(v) if v in aliases else F.col(f"_t_{v}"), lambda v: F.col(v).isNotNull()))
    out = named(ctx, out, {v: types.get(v, "string") for v in q.group_by})
    if q.order:
        out = out.orderBy(*[F.col(v).desc() if down else F.col(v) for v, down in q.order])
    out = out.offset(q.offset) if q.offset else out
    out = out.limit(q.limit) if q.limit is not None else out
    return out.select(*(q.select or [*q.group_by, *[a.alias for a in q.aggregates]]))


def named(ctx: Context, df: DataFrame, types: dict[str, str]) -> DataFrame:
    """Numbers of the named variables turned into values, last of all."""
    keep = [c for c in df.columns if c not in types]
    out = with_terms(ctx, df, list(types))
    return out.select(*[PARTS[types[c]](F.col(f"_t_{c}")).alias(c) if c in types else F.col(c) for c in df.columns if c in types or c in keep])


def select(graph: Graph, q: Query, types: dict[str, str] | None = None, options: Options | None = None, solver=solve_bgp) -> DataFrame:
    """Solutions as a bag, unless distinct. types: string (default), double, long, timestamp or term for a variable."""
    types = types or {}
    ctx, b = solve(graph, q, options, solver)
    if q.aggregates:
        return aggregated(ctx, b, q, types)
    names = q.select if q.select is not None else b.names
    df = b.df
    for v in names:
        if v not in b.names:
            df = df.withColumn(v, F.lit(None).cast("long"))
    if q.distinct:
        df = df.select(*dict.fromkeys([*names, *[v for v, _ in q.order]])).distinct()
    sort = []
    if q.order:
        df, sort = order_keys(ctx, df, q)
    if q.limit is not None or q.offset:  # cut first: terms of the other columns are read for what is left
        df = df.orderBy(*sort) if sort else df
        df = df.offset(q.offset) if q.offset else df
        df = df.limit(q.limit) if q.limit is not None else df
    out = named(ctx, df.select(*names, *[c for c in df.columns if c.startswith("_k")]), {v: types.get(v, "string") for v in names})
    return out.orderBy(*sort).select(*names) if sort else out.select(*names)  # joins that read terms keep no order, so sort last


def ask(graph: Graph, q: Query, options: Options | None = None) -> DataFrame:
    _, b = solve(graph, q, options)
    return b.df.limit(1).agg((F.count("*") > 0).alias("ok"))


def constructed(graph: Graph, q: Query, options: Options | None = None) -> DataFrame:
    """The template's triples for each solution, as a set of whole terms, which Graph.from_triples takes; rows with an
    unbound part are left out, and so are those that break the rules of a triple."""
    ctx, b = solve(graph, q, options)
    df = with_terms(ctx, b.df, b.names)

    def of(x) -> Column:
        if isinstance(x, Var):
            return F.col(f"_t_{x.name}") if x.name in b.names else F.lit(None).cast(TERM)
        num = F.lit(x.lex).try_cast("double") if x.datatype in ("integer", "double", "decimal") else F.lit(None).cast("double")
        parts = (F.lit(x.kind).cast("tinyint"), F.lit(x.lex), F.lit(x.datatype), F.lit(x.lang), num, F.lit(None).cast("timestamp_ntz"))
        return F.struct(*[p.alias(n) for p, n in zip(parts, NAMES, strict=True)]).cast(TERM)

    made = F.array(*[F.struct(of(t.s).alias("s"), of(t.p)["lex"].alias("p"), of(t.o).alias("o")) for t in q.template])
    return validate_triples(df.select(F.explode(made).alias("t")).select("t.*")).distinct()


def construct(graph: Graph, q: Query, options: Options | None = None) -> DataFrame:
    """The constructed triples as text, as a set."""
    return constructed(graph, q, options).select(F.col("s.lex").alias("s"), "p", F.col("o.lex").alias("o")).distinct()


def describe(graph: Graph, q: Query, options: Options | None = None) -> DataFrame:
    """All triples with a described node as subject or object."""
    terms = {n for n in q.describe if isinstance(n, Term)}
    numbers = list(graph.dictionary.constants(terms, set())[0].values())
    parts = [graph.spark.createDataFrame([(n,) for n in numbers], "id long")]
    names = [n.name for n in q.describe if isinstance(n, Var)]
    if names:
        _, b = solve(graph, q, options)
        parts += [b.df.select(F.col(v).alias("id")) for v in names if v in b.names]
    ids = reduce(DataFrame.unionByName, parts).distinct()
    rows = graph.tensor.df
    hit = rows.join(ids.withColumnRenamed("id", "s"), "s", "left_semi").select("s", "p", "o").unionByName(rows.join(ids.withColumnRenamed("id", "o"), "o", "left_semi").select("s", "p", "o")).distinct()
    return graph.triples(hit)


def run(graph: Graph, q: Query, types: dict[str, str] | None = None, options: Options | None = None) -> DataFrame:
    return {"select": lambda: select(graph, q, types, options), "ask": lambda: ask(graph, q, options), "construct": lambda: construct(graph, q, options), "describe": lambda: describe(graph, q, options)}[q.kind]()


__all__ = ["ask", "construct", "constructed", "context", "describe", "run", "select", "solve"]
