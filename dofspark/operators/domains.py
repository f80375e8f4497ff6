"""Sets of values for each variable: one pass in schedule order, or propagated until nothing shrinks."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.filters import compile_filter
from ..model import Expr, Group, Pattern, Term, Var
from ..plans.dof import schedule
from ..terms import NAMES
from ..util import stored
from .bindings import Context, _ops, evaluate, matches, solve_bgp

#: Tensor scans in the plan of a set of the lazy pass, beyond which the set is written.
MOST_SCANS = 12

Domains = dict[str, DataFrame]  # a variable without an entry is not bound yet; an empty set is a set


def _within(ctx: Context, t: Pattern, domains: Domains) -> DataFrame:
    """The pattern's tensor rows whose bound roles lie in their variables' sets: one semi-join for each, so a value stays
    if some combination with the others' sets is in the tensor."""
    rows = matches(ctx, t)
    for role, x in t.roles().items():
        if isinstance(x, Var) and x.name in domains:
            rows = rows.join(domains[x.name].select(F.col("id").alias(role)), role, "left_semi")
    return rows


def _role_of(t: Pattern, name: str) -> str:
    return next(r for r in ("s", "o", "p") if isinstance(getattr(t, r), Var) and getattr(t, r).name == name)


def apply_pattern(ctx: Context, t: Pattern, domains: Domains, prune: bool = False) -> Domains:
    """The sets that the pattern gives: those of its free variables; where nothing is free, those of all its variables,
    pruned to values that are supported. prune: all of them in any case."""
    names = t.variables()
    free = [v for v in names if v not in domains]
    rows = _within(ctx, t, domains)
    return {v: rows.select(F.col(_role_of(t, v)).cast("long").alias("id")).distinct() for v in (free if free and not prune else names)}


def apply_filters(ctx: Context, domains: Domains, filters: list[Expr]) -> Domains:
    """Single-variable conditions pick values; conditions on more variables have no meaning on sets and are left out."""
    out = dict(domains)
    for e in filters:
        names = e.variables()
        if len(names) == 1 and (v := next(iter(names))) in out and "bound" not in _ops(e):
            picked = ctx.table(v).where(compile_filter(e, lambda _: F.struct(*NAMES), lambda _: F.lit(True))).select("id")
            out[v] = out[v].join(picked, "id", "left_semi")
    return out


def closed_holds(ctx: Context, t: Pattern) -> bool:
    """Whether a pattern of constants alone is in the tensor."""
    return not matches(ctx, t).limit(1).isEmpty()


def solve_patterns(ctx: Context, patterns: list[Pattern], filters: list[Expr], mode: str = "forward") -> Domains:
    """variable -> set of numbers (`id`). If a step finds nothing, all sets are empty.

    forward: one pass in schedule order. It stays one plan, which a single job tests for empty sets at the end, unless
    options.eager has each step written and tested. fixpoint: after that, patterns prune the sets of their variables, and
    a pattern has its turn again when another one has shrunk one of its sets; as sets only shrink, that ends."""
    steps = schedule(patterns, ctx.options.tie, ctx.options.policy, seed=ctx.options.seed)
    domains: Domains = {}
    scans: dict[str, int] = {}
    names = list(dict.fromkeys(v for t in patterns for v in t.variables()))
    nothing = ctx.graph.spark.range(0).select("id")
    eager = ctx.options.eager

    def keep(new: Domains, cost: int) -> bool:
        """Takes new sets over; false if one is known to be empty."""
        fresh = apply_filters(ctx, new, filters)
        if eager or cost > MOST_SCANS:
            fresh, cost = {v: stored(d, "domain") for v, d in fresh.items()}, 1
        domains.update(fresh)
        scans.update(dict.fromkeys(fresh, cost))
        return not (eager and ctx.options.early_exit) or not any(d.isEmpty() for d in fresh.values())

    for step in steps:
        own = step.pattern.variables()
        if not own:
            if not closed_holds(ctx, step.pattern):
                return dict.fromkeys(names, nothing)
        elif not keep(apply_pattern(ctx, step.pattern, domains), 1 + sum(scans.get(v, 0) for v in own)):
            return dict.fromkeys(names, nothing)
    if mode == "fixpoint":
        domains = {v: stored(d, "domain") for v, d in domains.items()}
        sizes = {v: domains[v].count() for v in names}
        todo = [s.pattern for s in steps if s.pattern.variables()]
        while todo and all(sizes.values()):
            t = todo.pop(0)
            for v, d in apply_pattern(ctx, t, dict(domains), prune=True).items():
                d = stored(d, "domain")
                if (n := d.count()) < sizes[v]:
                    domains[v], sizes[v] = d, n
                    todo += [x for x in patterns if x != t and v in x.variables() and x not in todo]
        return domains if all(sizes.values()) else dict.fromkeys(names, nothing)
    if names:
        full = reduce(DataFrame.unionByName, [domains[v].limit(1).select(F.lit(v).alias("var")) for v in names])
        if full.count() < len(names):
            return dict.fromkeys(names, nothing)
    return domains


def solve_per_value(ctx: Context, patterns: list[Pattern], filters: list[Expr], var: str) -> Domains:
    """The sets as they are when a shared variable takes its values one after the other: each value is put into the
    patterns as a constant, what it leads to is kept if nothing is empty, and the sets of all values are united. One job
    for each value: the joins of solve_bgp do the same for all values at once; this is for small sets."""
    first = next(t for t in patterns if var in t.variables())
    values = matches(ctx, first).select(F.col(_role_of(first, var)).cast("long").alias("id")).distinct()
    parts: list[Domains] = []
    for row in values.toLocalIterator():
        one = Term(f"_value_{row['id']}")
        put = lambda x, one=one: one if x == Var(var) else x
        own = Context(ctx.graph, ctx.nodes | {one: row["id"]}, ctx.preds, ctx.pred_vars, ctx.options)
        found = solve_bgp(own, [Pattern(put(t.s), t.p, put(t.o)) for t in patterns], [e for e in filters if var not in e.variables()])
        picked = ctx.graph.spark.range(row["id"], row["id"] + 1)
        picked = apply_filters(ctx, {var: picked}, filters)[var]
        if not picked.isEmpty() and not found.df.isEmpty():
            parts.append({var: picked} | {v: found.df.select(F.col(v).alias("id")).distinct() for v in found.names})
    names = list(dict.fromkeys(v for t in patterns for v in t.variables()))
    nothing = ctx.graph.spark.range(0).select("id")
    return {v: reduce(DataFrame.unionByName, [p[v] for p in parts], nothing).distinct() for v in names}


def alternatives(g: Group) -> list[Group]:
    """The conjunctive groups that a group stands for: one branch of every union, without or with each optional part."""
    out = [Group(g.patterns, g.filters)]
    both = lambda a, b: Group(a.patterns + b.patterns, a.filters + b.filters)
    for branches in g.unions:
        out = [both(c, x) for c in out for b in branches for x in alternatives(b)]
    return out + [both(c, x) for c in out for part in g.optionals for x in alternatives(part)]


def subtracts(g: Group) -> bool:
    return bool(g.minuses) or any(subtracts(x) for x in [*(b for u in g.unions for b in u), *g.optionals])


def solve_group(ctx: Context, g: Group, mode: str = "forward") -> Domains:
    """Sets of a group: each of its alternatives is solved, and then the union for each variable is taken. Sets cannot
    tell which rows a MINUS takes away, so a group with one is solved exactly and its columns are the sets."""
    if subtracts(g):
        found = evaluate(ctx, g)
        return {v: found.df.where(F.col(v).isNotNull()).select(F.col(v).alias("id")).distinct() for v in found.names}
    parts = [solve_patterns(ctx, a.patterns, a.filters, mode) for a in alternatives(g) if a.patterns]
    names = list(dict.fromkeys(v for p in parts for v in p))
    return {v: reduce(DataFrame.unionByName, [p[v] for p in parts if v in p]).distinct() for v in names}


def domains_long(ctx: Context, domains: Domains, names: list[str]) -> DataFrame:
    """(var, value) rows with terms as text."""
    parts = [d.join(ctx.table(v).select("id", "lex"), "id").select(F.lit(v).alias("var"), F.col("lex").alias("value")) for v, d in domains.items() if v in names]
    if not parts:
        return ctx.graph.spark.createDataFrame([], "var string, value string")
    return reduce(DataFrame.unionByName, parts)


__all__ = ["Domains", "apply_filters", "apply_pattern", "closed_holds", "domains_long", "solve_group", "solve_patterns", "solve_per_value"]
