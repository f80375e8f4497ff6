"""The competing strategies, as solvers of pattern groups: same answers, other storage and join order."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import Expr, Pattern, Term, Var
from .operators.bindings import UNIT, Bindings, Context, filtered, join, relation, solve_bgp
from .operators.tensor import LAYOUTS, PAGE, TripleTensor, paged
from .util import discarded, stored


def _cached(ctx: Context, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    """A baseline's own storage is built once for a graph, and goes with it."""
    if name not in ctx.graph.copies:
        ctx.graph.copies[name] = make()
    return ctx.graph.copies[name]


def _settled(ctx: Context, b: Bindings, filters: list[Expr]) -> Bindings:
    for e in filters:
        b = filtered(ctx, b, e)
    return b


def _early(ctx: Context, parts: list[Bindings], filters: list[Expr]) -> tuple[list[Bindings], list[Expr]]:
    """Parts with the filters that one of them can be put through by itself, and the filters that wait for joins."""
    left = [e for e in filters if not any(e.variables() and e.variables() <= set(b.names) for b in parts)]
    return [_settled(ctx, b, [e for e in filters if e.variables() and e.variables() <= set(b.names)]) for b in parts], left


def triple_table(ctx: Context, patterns: list[Pattern], filters: list[Expr]) -> Bindings:
    """One table of triples and a self-join in SQL, in the order written; the optimizer has no say in the patterns."""
    if not patterns:
        return solve_bgp(ctx, patterns, filters)
    ctx.graph.tensor.df.createOrReplaceTempView("triple_table")
    if any(isinstance(t.p, Var) and t.p.name not in ctx.pred_vars for t in patterns):
        return solve_bgp(ctx, patterns, filters)
    first: dict[str, str] = {}
    tests = []
    for k, t in enumerate(patterns):
        for role, x in t.roles().items():
            if isinstance(x, Term):
                n = ctx.number(role, x)
                tests.append(f"t{k}.{role} = {n}" if n is not None else "false")
            elif x.name in first:
                tests.append(f"t{k}.{role} = {first[x.name]}")
            else:
                first[x.name] = f"t{k}.{role}"
    names = list(first)
    columns = ", ".join(f"CAST({c} AS BIGINT) AS `{v}`" for v, c in first.items()) or f"1 AS {UNIT}"
    sql = f"SELECT {columns} FROM {', '.join(f'triple_table t{k}' for k in range(len(patterns)))}" + (f" WHERE {' AND '.join(tests)}" if tests else "")
    return _settled(ctx, Bindings(ctx.graph.spark.sql(sql), names), filters)


def permutation(ctx: Context, patterns: list[Pattern], filters: list[Expr], first: Callable[[Pattern], Bindings | None] = lambda t: None) -> Bindings:
    """Six sorted copies; each pattern reads the one whose order starts with its constants. A copy is made by predicate, when
    a query first reads it, or of all triples for a free predicate. Merge joins, small ones first, of what passes the filters."""

    def source(t: Pattern) -> DataFrame:
        fixed = {r for r, x in t.roles().items() if isinstance(x, Term)}
        order = next(name for name, o in LAYOUTS.items() if set(o[: len(fixed)]) == fixed)
        if not isinstance(t.p, Term) or f"copy-{order}" in ctx.graph.copies:
            return _cached(ctx, f"copy-{order}", lambda: ctx.graph.tensor.layout(order).df)
        p = ctx.preds.get(t.p.lex, -1)
        return _cached(ctx, f"copy-{order}-{p}", lambda: ctx.graph.tensor.of(p).layout(order).df)

    if not patterns:
        return solve_bgp(ctx, patterns, filters)
    order = sorted(range(len(patterns)), key=lambda k: (-sum(isinstance(x, Term) for x in patterns[k].roles().values()), k))
    parts, filters = _early(ctx, [first(patterns[k]) or relation(ctx, patterns[k], source(patterns[k])) for k in order], filters)
    return _settled(ctx, _connected(parts, "merge"), filters)


def _connected(parts: list[Bindings], hint: str | None, after: Callable[[Bindings], Bindings] = lambda b: b) -> Bindings:
    """Joins parts in order, those first that share a variable with what is there."""
    out, left = parts[0], parts[1:]
    while left:
        k = next((i for i, b in enumerate(left) if set(b.names) & set(out.names)), 0)
        out = after(join(out, left.pop(k), hint=hint))
    return out


def vertical(ctx: Context, patterns: list[Pattern], filters: list[Expr]) -> Bindings:
    """A table of pairs for each predicate; patterns with a free predicate read them all."""
    tables = _cached(ctx, "sliced", lambda: ctx.graph.tensor.sliced().df)
    parts = [relation(ctx, t, tables) for t in patterns]
    return _settled(ctx, _connected(parts, None), filters) if parts else solve_bgp(ctx, patterns, filters)


def mapreduce(ctx: Context, patterns: list[Pattern], filters: list[Expr]) -> Bindings:
    """A job for each join: both sides are shuffled and merged, and the result is written before the next job."""
    parts = [relation(ctx, t) for t in patterns]
    if not parts:
        return solve_bgp(ctx, patterns, filters)
    read: list[DataFrame] = []

    def write(b: Bindings) -> Bindings:
        out = stored(b.df, "mapreduce")
        while read:  # the job before is of no more use
            discarded(read.pop())
        read.append(out)
        return replace(b, df=out)

    return _settled(ctx, _connected([write(b) for b in parts[:1]] + parts[1:], "merge", write), filters)


def exploration(ctx: Context, patterns: list[Pattern], filters: list[Expr]) -> Bindings:
    """Adjacency lists of nodes, outgoing and incoming, in pages; a frontier starts at the most fixed pattern, or at what
    passes a filter, and moves along edges, which shrinks the candidates; each step is taken once and written. A final join
    forms the rows."""
    if not patterns or any(isinstance(t.p, Var) for t in patterns):
        return solve_bgp(ctx, patterns, filters)

    def adjacency(at: str, to: str, p: int) -> DataFrame:
        """A predicate's lists in one direction, made when a query first moves along it."""

        def make() -> DataFrame:
            edges = ctx.graph.tensor.df.where(F.col("p") == p).select(F.col(at).alias("node"), F.col(to).alias("to"))
            rows, hubs = paged(edges, ["node"], "to", PAGE)
            out = stored(rows.groupBy("node", "page").agg(F.collect_list("to").alias("edges")).drop("page"), "adjacency")
            discarded(hubs)
            return out

        return _cached(ctx, f"adjacent-{at}-{p}", make)

    frontier: dict[str, DataFrame] = {}
    ends_of = {x.name for t in patterns for x in (t.s, t.o) if isinstance(x, Var)}
    first = [e for e in filters if len(e.variables()) == 1 and e.variables() <= ends_of]
    for v in sorted({v for e in first for v in e.variables()}):
        passing = Bindings(ctx.table(v).select(F.col("id").alias(v)), [v])
        frontier[v] = stored(_settled(ctx, passing, [e for e in first if e.variables() == {v}]).df.withColumnRenamed(v, "node"), "frontier")
    relations: list[Bindings] = []
    left = list(patterns)
    while left:
        # a pattern with a known end first, then the one with most constants
        t = max(left, key=lambda t: (any(isinstance(x, Term) or x.name in frontier for x in (t.s, t.o)), sum(isinstance(x, Term) for x in (t.s, t.o)), -patterns.index(t)))
        left.remove(t)
        p = ctx.preds.get(t.p.lex, -1)

        def ends(x) -> DataFrame | None:
            if isinstance(x, Term):
                return ctx.graph.spark.createDataFrame([(ctx.nodes[x],)] if x in ctx.nodes else [], "node long")
            return frontier.get(x.name)

        from_o = ends(t.s) is None and ends(t.o) is not None
        table, start = (adjacency("o", "s", p), ends(t.o)) if from_o else (adjacency("s", "o", p), ends(t.s))
        rows = table.join(start, "node", "left_semi") if start is not None else table
        rows = rows.select(F.col("node").alias("o" if from_o else "s"), F.explode("edges").alias("s" if from_o else "o"))
        other = ends(t.s if from_o else t.o)
        if other is not None:
            rows = rows.join(other.withColumnRenamed("node", "s" if from_o else "o"), "s" if from_o else "o", "left_semi")
        rows = rows.withColumn("p", F.lit(p))
        if t.s == t.o:
            rows = rows.where("s = o")
        own = relation(replace(ctx, pred_vars=ctx.pred_vars | {"_p"}), Pattern(t.s if isinstance(t.s, Var) else Var("_s"), Var("_p"), t.o if isinstance(t.o, Var) else Var("_o")), rows)
        names = [v for v in own.names if not v.startswith("_")]
        df = own.df.select(*names) if names else own.df.limit(1).select(F.lit(1).alias(UNIT))
        own = Bindings(stored(df, "explored") if left else df, names)
        relations.append(own)
        for v in names:
            frontier[v] = own.df.select(F.col(v).alias("node")).distinct()
    return _settled(ctx, _connected(relations, None), [e for e in filters if not any(e is x for x in first)])


def summary_graph(ctx: Context, patterns: list[Pattern], filters: list[Expr], k: int = 64) -> Bindings:
    """Nodes in k super-nodes of neighbouring numbers, which terms with a common start share. The patterns are solved on
    the distinct super-edges until no set of super-nodes shrinks; triples outside the sets stay out of the join."""
    if not patterns or any(isinstance(t.p, Var) for t in patterns):
        return solve_bgp(ctx, patterns, filters)
    if "width" not in ctx.graph.copies:
        ctx.graph.copies["width"] = max(1, -(-((ctx.graph.dictionary.nodes.agg(F.max("id")).first()[0] or 0) + 1) // k))
    width = ctx.graph.copies["width"]
    near = lambda c: F.floor(F.col(c) / width)
    summary = _cached(ctx, f"summary-{k}", lambda: stored(ctx.graph.tensor.df.select(near("s").alias("s"), "p", near("o").alias("o")).distinct(), "summary"))
    preds = sorted({ctx.preds.get(t.p.lex, -1) for t in patterns})
    edges: dict[int, set[tuple[int, int]]] = {p: set() for p in preds}
    for r in summary.where(F.col("p").isin(preds)).collect():  # k * k for each predicate of the query at most
        edges[r["p"]].add((r["s"], r["o"]))
    sets: dict[str, set[int]] = {}
    shrunk = True
    while shrunk:
        shrunk = False
        for t in patterns:
            allowed = [{ctx.nodes.get(x, -1) // width} if isinstance(x, Term) else sets.get(x.name) for x in (t.s, t.o)]
            hit = [(s, o) for s, o in edges[ctx.preds.get(t.p.lex, -1)] if (allowed[0] is None or s in allowed[0]) and (allowed[1] is None or o in allowed[1]) and (t.s != t.o or s == o)]
            for x, found in zip((t.s, t.o), (set(z) for z in zip(*hit, strict=True)) if hit else (set(), set()), strict=True):
                if isinstance(x, Var) and found != sets.get(x.name):
                    sets[x.name], shrunk = found, True
    pruned = []
    for t in patterns:
        own = relation(ctx, t)
        for v in own.names:
            own = Bindings(own.df.where(near(v).isin(sorted(sets[v])) if sets[v] else F.lit(False)), own.names)  # k values at most
        pruned.append(own)
    return _settled(ctx, _connected(pruned, None), filters)


def eight_indexes(ctx: Context, patterns: list[Pattern], filters: list[Expr]) -> Bindings:
    """Beside the six sorted copies, two that keep sorted lists in a cell, as a key-value store does: the objects of a
    subject and the subjects of an object, by predicate. A pattern with a known predicate and one known end reads a cell.
    Cells are made by predicate, when a query first reads one of them."""

    def own(t: Pattern) -> Bindings | None:
        end = {r for r in ("s", "o") if isinstance(getattr(t, r), Term)}
        if len(end) != 1 or not isinstance(t.p, Term):
            return None
        major = end.pop()
        p = ctx.preds.get(t.p.lex, -1)
        cells = _cached(ctx, f"lists-{major}-{p}", lambda: ctx.graph.tensor.of(p).compressed(major))
        return relation(ctx, t, cells.rules(p, ctx.nodes.get(getattr(t, major), -1)))

    return permutation(ctx, patterns, filters, own)


BASELINES: dict[str, Callable[[Context, list[Pattern], list[Expr]], Bindings]] = {
    "triple_table": triple_table, "permutation": permutation, "vertical": vertical, "mapreduce": mapreduce, "exploration": exploration, "summary_graph": summary_graph, "eight_indexes": eight_indexes,
}


def storage_bytes(ctx: Context) -> dict[str, int]:
    """Parquet bytes of each strategy's own storage."""
    from .metrics import written_bytes

    t = TripleTensor(ctx.graph.tensor.df)
    own = written_bytes(t.df)
    six = sum(written_bytes(t.layout(o).df) for o in LAYOUTS)
    lists = written_bytes(t.compressed("s").lists) + written_bytes(t.compressed("o").lists)
    k = max(1, -(-((ctx.graph.dictionary.nodes.agg(F.max("id")).first()[0] or 0) + 1) // 64))
    summary = written_bytes(t.df.select(F.floor(F.col("s") / k).alias("s"), "p", F.floor(F.col("o") / k).alias("o")).distinct())
    return {"tensor": own, "triple_table": own, "permutation": six, "vertical": written_bytes(t.sliced().df), "mapreduce": own, "exploration": lists, "summary_graph": six + summary, "eight_indexes": six + lists}


__all__ = ["BASELINES", "storage_bytes"]
