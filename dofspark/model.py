"""Queries as the driver holds them: terms, patterns, groups. No data lives here."""

from __future__ import annotations

from dataclasses import dataclass, field

IS_A = "is_a"


@dataclass(frozen=True)
class Var:
    name: str

    def __str__(self) -> str:
        return f"?{self.name}"


@dataclass(frozen=True)
class Term:
    """A constant: an IRI, a blank node or a literal."""

    lex: str
    kind: int = 0  # 0 IRI, 1 blank node, 2 literal
    datatype: str = ""
    lang: str = ""

    def __str__(self) -> str:
        return f"<{self.lex}>" if self.kind == 0 else self.lex if self.kind == 1 else f'"{self.lex}"' + (f"@{self.lang}" if self.lang else "")

    @property
    def key(self) -> str:
        return "\x01".join((str(self.kind), self.datatype, self.lang, self.lex))


def literal(value: str | int | float, lang: str = "") -> Term:
    if isinstance(value, str):
        return Term(value, 2, "langString" if lang else "string", lang)
    return Term(str(value), 2, "double" if isinstance(value, float) else "integer")


Node = Var | Term
ROLES = ("s", "p", "o")


@dataclass(frozen=True)
class Pattern:
    s: Node
    p: Node
    o: Node

    def roles(self) -> dict[str, Node]:
        return {"s": self.s, "p": self.p, "o": self.o}

    def variables(self) -> tuple[str, ...]:
        """Names in role order, each once."""
        return tuple(dict.fromkeys(x.name for x in (self.s, self.p, self.o) if isinstance(x, Var)))

    def __str__(self) -> str:
        return f"{self.s} {self.p} {self.o}"


@dataclass(frozen=True)
class Expr:
    """A filter expression: op with arguments that are Expr, Var or plain values."""

    op: str
    args: tuple = ()

    def variables(self) -> set[str]:
        found: set[str] = set()
        for a in self.args:
            if isinstance(a, Var):
                found.add(a.name)
            elif isinstance(a, Expr):
                found |= a.variables()
        return found


@dataclass
class Group:
    """Patterns and filters that hold together, then unions (each a list of branches), then optional and minus groups."""

    patterns: list[Pattern] = field(default_factory=list)
    filters: list[Expr] = field(default_factory=list)
    unions: list[list[Group]] = field(default_factory=list)
    optionals: list[Group] = field(default_factory=list)
    minuses: list[Group] = field(default_factory=list)

    def variables(self) -> list[str]:
        names = [v for p in self.patterns for v in p.variables()]
        for part in [*(b for u in self.unions for b in u), *self.optionals]:
            names += part.variables()
        return list(dict.fromkeys(names))


@dataclass(frozen=True)
class Aggregate:
    fn: str  # count, sum, min, max, avg, count_distinct
    var: str | None
    alias: str


@dataclass
class Query:
    kind: str = "select"  # select, ask, construct, describe
    select: list[str] | None = None  # None: all
    where: Group = field(default_factory=Group)
    distinct: bool = False
    order: list[tuple[str, bool]] = field(default_factory=list)  # (variable, descending)
    limit: int | None = None
    offset: int = 0
    template: list[Pattern] = field(default_factory=list)
    describe: list[Node] = field(default_factory=list)
    graphs: list[str] = field(default_factory=list)
    aggregates: list[Aggregate] = field(default_factory=list)
    group_by: list[str] = field(default_factory=list)
    having: Expr | None = None
