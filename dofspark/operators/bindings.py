"""Exact solutions of patterns as joins of numbers, in the order of the degrees of freedom."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.filters import compile_filter
from ..model import Expr, Group, Pattern, Term, Var
from ..plans.dof import schedule
from ..terms import NAMES
from ..util import stored
from .packed import packed_scan, unpack
from .tensor import Graph

UNIT = "_unit"
#: Rows of a pattern that a broadcast hint sends to every task at most.
MOST_BROADCAST = 1 << 20


@dataclass
class Options:
    """policy, tie: the scheduler's. prereduce: none, forward or fixpoint. shared_scan: one pass over the tensor keeps the
    rows that any pattern matches. hint: a join hint for all joins (broadcast: of sides of MOST_BROADCAST rows at most). eager: sets are written and tested step by step.
    packed: patterns are masked searches of the packed tensor. chunks: a pattern is matched in so many parts, whose
    results are added up. most_product: rows that parts without a common variable may make at most."""

    policy: str = "dof"
    tie: str = "promotion"
    prereduce: str = "none"
    shared_scan: bool = False
    early_exit: bool = True
    hint: str | None = None
    eager: bool = False
    packed: bool = False
    chunks: int = 1
    most_product: int = 10**10
    seed: int = 0


@dataclass
class Context:
    """What one query needs beside its text: constants' numbers, and variables that stand for predicates."""

    graph: Graph
    nodes: dict[Term, int]
    preds: dict[str, int]
    pred_vars: set[str]  # predicates only: numbers of preds
    options: Options = field(default_factory=Options)

    @staticmethod
    def of(graph: Graph, patterns: list[Pattern], options: Options | None = None) -> Context:
        terms = {x for t in patterns for x in (t.s, t.o) if isinstance(x, Term)}
        names = {t.p.lex for t in patterns if isinstance(t.p, Term)}
        nodes, preds = graph.dictionary.constants(terms, names)
        as_node = {x.name for t in patterns for x in (t.s, t.o) if isinstance(x, Var)}
        pred_vars = {t.p.name for t in patterns if isinstance(t.p, Var)} - as_node
        return Context(graph, nodes, preds, pred_vars, options or Options())

    def number(self, role: str, x: Term) -> int | None:
        return self.preds.get(x.lex) if role == "p" else self.nodes.get(x)

    def table(self, var: str) -> DataFrame:
        """id and term columns of what the variable ranges over."""
        d = self.graph.dictionary
        if var in self.pred_vars:
            return d.small_preds().select("id", F.lit(0).cast("tinyint").alias("kind"), "lex", F.lit("").alias("datatype"), F.lit("").alias("lang"), F.lit(None).cast("double").alias("num"), F.lit(None).cast("timestamp_ntz").alias("ts"))
        return d.nodes.select("id", *NAMES)


@dataclass
class Bindings:
    """Solutions: a column of numbers for each variable. maybe: variables that may be unbound (null)."""

    df: DataFrame
    names: list[str]
    maybe: set[str] = field(default_factory=set)


def patterns_of(g: Group) -> list[Pattern]:
    more = [*(b for u in g.unions for b in u), *g.optionals, *g.minuses]
    return [*g.patterns, *(t for x in more for t in patterns_of(x))]


def matches(ctx: Context, t: Pattern, source: DataFrame | None = None) -> DataFrame:
    """Tensor rows s, p, o that agree with the pattern's constants and repeated variables; `none` if one is unknown."""
    given = {role: ctx.number(role, x) for role, x in t.roles().items() if isinstance(x, Term)}
    if source is None and ctx.options.packed:
        source = unpack(packed_scan(ctx.graph.packed(), **{r: n for r, n in given.items() if n is not None}))
    if source is None and ctx.options.chunks > 1:
        parts = [matches(replace(ctx, options=replace(ctx.options, chunks=1)), t, c.df) for c in ctx.graph.tensor.chunks(ctx.options.chunks)]
        return reduce(DataFrame.unionByName, parts)
    rows = ctx.graph.tensor.df if source is None else source
    for role, n in given.items():
        rows = rows.where(F.col(role) == n) if n is not None else rows.where(F.lit(False))
    if isinstance(t.s, Var) and t.s == t.o:
        rows = rows.where("s = o")
    if isinstance(t.p, Var) and t.p.name not in ctx.pred_vars:  # the predicate as a node
        bridge = ctx.graph.dictionary.small_preds().where("as_node_id IS NOT NULL").select(F.col("id").alias("p"), "as_node_id")
        rows = rows.join(bridge, "p").select("s", F.col("as_node_id").alias("p"), "o")
        for role in ("s", "o"):
            if getattr(t, role) == t.p:
                rows = rows.where(F.col(role) == F.col("p"))
    return rows


def relation(ctx: Context, t: Pattern, source: DataFrame | None = None) -> Bindings:
    """The pattern's own solutions."""
    rows, names = matches(ctx, t, source), list(t.variables())
    if not names:
        return Bindings(rows.limit(1).select(F.lit(1).alias(UNIT)), [])
    role = {}
    for r in ("s", "o", "p"):
        x = getattr(t, r)
        if isinstance(x, Var):
            role.setdefault(x.name, r)
    return Bindings(rows.select(*[F.col(role[v]).cast("long").alias(v) for v in names]), names)


def join(a: Bindings, b: Bindings, how: str = "inner", hint: str | None = None, on: Column | None = None) -> Bindings:
    """Natural join; an unbound variable agrees with any value. Rows are joined apart by which of the shared variables
    they bind, so that each join has keys, unless a side binds none of them."""
    shared = [v for v in b.names if v in a.names]
    loose_a, loose_b = [v for v in shared if v in a.maybe], [v for v in shared if v in b.maybe]
    if not loose_a and not loose_b or (how != "inner" and loose_b):
        out = _joined(a, b, how, hint, on, {})
    else:
        cases = [(x, y) for x in _cases(loose_a) for y in _cases(loose_b)]
        parts = [_joined(_bound(a, x), _bound(b, y), how, hint, on, {v: (x.get(v, True), y.get(v, True)) for v in shared}) for x, y in cases]
        out = replace(parts[0], df=reduce(DataFrame.unionByName, [p.df for p in parts]))
    names = out.names
    maybe = (a.maybe | b.maybe) if how == "inner" else a.maybe | b.maybe | (set(b.names) - set(shared))
    if how == "inner":
        maybe -= {v for v in shared if v not in a.maybe or v not in b.maybe}
    return Bindings(out.df, names, maybe - ({v for v in a.names if v not in a.maybe} if how != "inner" else set()))


def _cases(names: list[str]) -> list[dict[str, bool]]:
    """Each way in which the variables can be bound or not."""
    out: list[dict[str, bool]] = [{}]
    for v in names:
        out = [c | {v: on} for c in out for on in (True, False)]
    return out


def _bound(b: Bindings, case: dict[str, bool]) -> Bindings:
    rows = b.df
    for v, on in case.items():
        rows = rows.where(F.col(v).isNotNull() if on else F.col(v).isNull())
    return replace(b, df=rows)


def _joined(a: Bindings, b: Bindings, how: str, hint: str | None, on: Column | None, bound: dict[str, tuple[bool, bool]]) -> Bindings:
    """bound: whether the sides' rows bind a shared variable; without an entry, what may be unbound is tested row by row."""
    shared = [v for v in b.names if v in a.names]
    right = b.df.select(*[F.col(v).alias(f"_r_{v}") if v in shared else F.col(v) for v in b.df.columns])
    right = right.drop(UNIT) if b.names else right.withColumnRenamed(UNIT, "_unit_r")
    right = right.hint(hint) if hint else right
    tests = []
    for v in shared:
        same = F.col(v) == F.col(f"_r_{v}")
        if v in bound:
            tests += [same] if all(bound[v]) else []
        else:
            tests.append(same if v not in a.maybe | b.maybe else same | F.col(v).isNull() | F.col(f"_r_{v}").isNull())
    tests += [on] if on is not None else []
    joined = a.df.join(right, reduce(Column.__and__, tests), how) if tests else a.df.crossJoin(right) if how == "inner" else a.df.join(right, F.lit(True), how)
    for v in shared:
        joined = joined.withColumn(v, F.coalesce(v, f"_r_{v}")) if v in a.maybe | b.maybe else joined
    names = a.names + [v for v in b.names if v not in shared]
    return Bindings(joined.select(*names) if names else joined.select(F.lit(1).alias(UNIT)), names)


def filtered(ctx: Context, b: Bindings, e: Expr) -> Bindings:
    """Rows that pass. One variable: the filter picks numbers in the dictionary, and these are joined; so terms are read
    once, by a scan that the filter is pushed to. More variables: their terms are joined in."""
    names = sorted(e.variables())
    absent = {n for n in names if n not in b.names}
    known = [n for n in names if n in b.names]
    if len(known) == 1 and not absent and known[0] not in b.maybe and "bound" not in _ops(e):
        v = known[0]
        ids = ctx.table(v)
        picked = ids.where(compile_filter(e, lambda _: F.struct(*NAMES), lambda _: F.lit(True))).select(F.col("id").alias(v))
        return replace(b, df=b.df.join(picked, v, "left_semi").select(*b.df.columns))
    return replace(b, df=with_terms(ctx, b.df, known).where(condition(e, known)).select(*b.df.columns))


def _ops(e) -> set[str]:
    return {e.op} | {o for a in e.args for o in _ops(a)} if isinstance(e, Expr) else set()


def with_terms(ctx: Context, df: DataFrame, names: list[str]) -> DataFrame:
    for v in names:
        terms = ctx.table(v).select(F.col("id").alias(f"_i_{v}"), F.struct(*NAMES).alias(f"_t_{v}"))
        df = df.join(terms, F.col(v) == F.col(f"_i_{v}"), "left")
    return df


def condition(e: Expr, known: list[str]) -> Column:
    nothing = F.lit(None).cast("struct<kind:tinyint,lex:string,datatype:string,lang:string,num:double,ts:timestamp_ntz>")
    return compile_filter(e, lambda v: F.col(f"_t_{v}") if v in known else nothing, lambda v: F.col(v).isNotNull() if v in known else F.lit(False))


def crossed(parts: list[Bindings], hint: str | None = None, most: int | None = None) -> Bindings:
    """The product of parts without a common variable; more than `most` rows are refused before any is made."""
    if most is not None and len(parts) > 1:
        rows = 1
        for b in parts:
            rows *= b.df.count()
        if rows > most:
            raise ValueError(f"parts without a common variable would make {rows} rows; options.most_product is {most}")
    return reduce(lambda a, b: join(a, b, hint=hint_of(b, hint)), parts)


def shared_rows(ctx: Context, patterns: list[Pattern]) -> DataFrame:
    """One pass over the tensor for all patterns: rows that any of them could match, kept."""
    masks = []
    for t in patterns:
        tests = [F.col(r) == n for r, x in t.roles().items() if isinstance(x, Term) and (n := ctx.number(r, x)) is not None]
        masks.append(reduce(Column.__and__, tests, F.lit(True)))
    return stored(ctx.graph.tensor.df.where(reduce(Column.__or__, masks)), "shared-scan")


def hint_of(b: Bindings, hint: str | None) -> str | None:
    """A side that is too large to be sent is joined as Spark sees fit."""
    return None if hint == "broadcast" and b.df.count() > MOST_BROADCAST else hint


def expected(ctx: Context, patterns: list[Pattern]) -> float:
    """Rows that patterns make together, by the means of their predicates."""
    known = ctx.graph.predicate_sizes(set(ctx.preds.values()))
    rows, values = 1.0, {}
    for t in patterns:
        n, *different = known.get(ctx.preds.get(t.p.lex), (0, 0, 0))
        own = {}
        for x, d in zip((t.s, t.o), different, strict=True):
            if isinstance(x, Var):
                own[x.name] = max(d, 1)
            else:
                n /= max(d, 1)
        for v in own.keys() & values.keys():
            n /= max(own[v], values[v])
        rows *= n
        values = {v: max(1, min(rows, own.get(v, rows), values.get(v, rows))) for v in own.keys() | values.keys()}
    return rows


def waits(ctx: Context, a: list[Pattern], b: list[Pattern], pending: list[Pattern]) -> bool:
    """Whether two parts with a common variable stay apart for now: patterns to come link them by other variables too, and
    joined before that they would make more rows than either has."""
    of = lambda ts: {v for t in ts for v in t.variables()}
    shared = of(a) & of(b)
    reached, ends = of(a) - shared, of(b) - shared
    grown = True
    while grown:
        more = {v for t in pending if set(t.variables()) & reached for v in t.variables()} - shared
        grown, reached = bool(more - reached), reached | more
    if not reached & ends or any(isinstance(t.p, Var) for t in [*a, *b]):
        return False
    return expected(ctx, [*a, *b]) > 2 * max(expected(ctx, a), expected(ctx, b))


def solve_bgp(ctx: Context, patterns: list[Pattern], filters: list[Expr] = (), bound: set[str] = frozenset()) -> Bindings:
    """Joins the patterns in schedule order. Parts without a common variable stay apart until one connects them; only
    parts that never meet are crossed, at the end. In a ring of patterns, so do parts that would multiply (see `waits`).
    Filters run as soon as their variables are there."""
    opt = ctx.options
    counts = ctx.graph.predicate_counts(set(ctx.preds.values())) if opt.policy == "size" else {}
    steps = schedule(patterns, opt.tie, opt.policy, bound, size=lambda t: float(counts.get(ctx.preds.get(t.p.lex), 0)) if isinstance(t.p, Term) else float("inf"), seed=opt.seed)
    source = shared_rows(ctx, patterns) if opt.shared_scan and patterns else None
    domains = {}
    if opt.prereduce != "none" and patterns:
        from .domains import solve_patterns

        domains = solve_patterns(ctx, patterns, list(filters), mode=opt.prereduce)
    todo, parts, made_of = list(filters), [], []  # made_of: the patterns of each part

    def settle(b: Bindings) -> Bindings:
        for e in [e for e in todo if e.variables() <= set(b.names)]:
            todo.remove(e)
            b = filtered(ctx, b, e)
        return b

    for k, step in enumerate(steps):
        own, patterns_in = relation(ctx, step.pattern, source), [step.pattern]
        pending = [x.pattern for x in steps[k + 1 :]]
        for v in own.names:
            if v in domains:
                own = replace(own, df=own.df.join(domains[v].select(F.col("id").alias(v)), v, "left_semi").select(*own.df.columns))
        own = settle(own)
        hint = hint_of(own, opt.hint)
        while near := [i for i, b in enumerate(parts) if set(b.names) & set(own.names) and not waits(ctx, made_of[i], patterns_in, pending)]:
            own = join(parts.pop(near[0]), own, hint=hint)
            hint = None if hint == "broadcast" else hint  # it grows from here
            patterns_in = made_of.pop(near[0]) + patterns_in
        parts.append(settle(own))
        made_of.append(patterns_in)
    out = crossed(parts, opt.hint, opt.most_product) if parts else Bindings(ctx.graph.spark.range(1).select(F.lit(1).alias(UNIT)), [])
    out = settle(out)
    for e in todo:
        out = filtered(ctx, out, e)
    return out


Solver = Callable[[Context, list[Pattern], list[Expr]], Bindings]


def evaluate(ctx: Context, g: Group, solver: Solver = solve_bgp) -> Bindings:
    """A group's solutions: its patterns, joined with each union, then optional parts, minus parts, and late filters."""
    certain = {v for t in g.patterns for v in t.variables()}
    early = [e for e in g.filters if e.variables() <= certain and "bound" not in _ops(e)]
    late = [e for e in g.filters if not any(e is x for x in early)]
    out = solver(ctx, g.patterns, early) if g.patterns or not (g.unions or g.optionals) else None
    for branches in g.unions:
        solved = [evaluate(ctx, b, solver) for b in branches]
        both = union(solved)
        out = join(out, both) if out is not None else both
    out = out if out is not None else Bindings(ctx.graph.spark.range(1).select(F.lit(1).alias(UNIT)), [])
    for part in g.optionals:
        out = optional(ctx, out, part, solver)
    for part in g.minuses:
        out = minus(out, evaluate(ctx, part, solver))
    for e in late:
        out = filtered(ctx, out, e)
    return out


def union(parts: list[Bindings]) -> Bindings:
    """A bag; variables that a branch lacks are unbound there."""
    names = list(dict.fromkeys(v for b in parts for v in b.names))
    maybe = {v for v in names if any(v not in b.names or v in b.maybe for b in parts)}
    rows = [b.df.select(*[F.col(v) if v in b.names else F.lit(None).cast("long").alias(v) for v in names]) for b in parts] if names else [b.df for b in parts]
    return Bindings(reduce(DataFrame.unionByName, rows), names, maybe)


def optional(ctx: Context, left: Bindings, part: Group, solver: Solver = solve_bgp) -> Bindings:
    """Left outer join. Filters of the optional part that speak of outer variables belong to the join's condition."""
    inner = set(part.variables())
    outside = [e for e in part.filters if not e.variables() <= inner]
    right = evaluate(ctx, Group(part.patterns, [e for e in part.filters if not any(e is x for x in outside)], part.unions, part.optionals, part.minuses), solver)
    if not outside:
        return join(left, right, "left")
    need = sorted({v for e in outside for v in e.variables()})
    l_names, r_names = [v for v in need if v in left.names], [v for v in need if v in right.names and v not in left.names]
    known = l_names + r_names
    on = reduce(Column.__and__, [condition(e, known) for e in outside])
    a = replace(left, df=with_terms(ctx, left.df, l_names))
    b = replace(right, df=with_terms(ctx, right.df, r_names))
    return join(a, b, "left", on=on)


def minus(left: Bindings, right: Bindings) -> Bindings:
    """Rows that agree with no row of the right side on at least one variable that both bind."""
    shared = [v for v in right.names if v in left.names]
    if not shared:
        return left
    away = right.df.select(*[F.col(v).alias(f"_r_{v}") for v in shared]).distinct()
    out = left.df
    for case in _cases([v for v in shared if v in right.maybe]):  # right rows by what they bind: each anti-join has keys
        own, keys = away, [v for v in shared if case.get(v, True)]
        for v, on in case.items():
            own = own.where(F.col(f"_r_{v}").isNotNull() if on else F.col(f"_r_{v}").isNull())
        kept = []
        for mine in _cases([v for v in keys if v in left.maybe]):
            rows, on = _bound(replace(left, df=out), mine).df, [v for v in keys if mine.get(v, True)]
            kept.append(rows.join(own, reduce(Column.__and__, [F.col(v) == F.col(f"_r_{v}") for v in on]), "left_anti") if on else rows)
        out = reduce(DataFrame.unionByName, kept)
    return replace(left, df=out)


__all__ = ["Bindings", "Context", "Options", "crossed", "evaluate", "filtered", "join", "matches", "minus", "optional", "patterns_of", "relation", "solve_bgp", "union"]
