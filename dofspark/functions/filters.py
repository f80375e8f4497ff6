"""Filter expressions over decoded terms. An error in an expression is null, and null drops the row."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import Term, Var


@dataclass
class Value:
    """The faces of a value that are known: number, moment, text, truth, and whole term."""

    num: Column | None = None
    ts: Column | None = None
    text: Column | None = None
    truth: Column | None = None
    term: Column | None = None


def of_term(t: Column) -> Value:
    return Value(t["num"], t["ts"], t["lex"], None, t)


def of_constant(t: Term) -> Value:
    numeric = t.kind == 2 and t.datatype in ("integer", "double")
    term = F.struct(F.lit(t.kind).alias("kind"), F.lit(t.lex).alias("lex"), F.lit(t.datatype).alias("datatype"), F.lit(t.lang).alias("lang"))
    return Value(F.lit(float(t.lex)) if numeric else None, None, F.lit(t.lex), None, term)


def _compare(op: str, a: Value, b: Value) -> Column:
    test: Callable[[Column, Column], Column] = {
        "=": lambda x, y: x == y, "!=": lambda x, y: x != y, "<": lambda x, y: x < y, "<=": lambda x, y: x <= y, ">": lambda x, y: x > y, ">=": lambda x, y: x >= y,
    }[op]
    if a.truth is not None and b.truth is not None:
        return test(a.truth, b.truth)
    both = []
    if a.num is not None and b.num is not None:
        if a.text is None or b.text is None or a.term is None or b.term is None:
            return test(a.num, b.num)
        both.append(F.when(a.num.isNotNull() & b.num.isNotNull(), test(a.num, b.num)))
        numbers = a.num.isNotNull() | b.num.isNotNull()
    else:
        numbers = F.coalesce(*[x.num for x in (a, b) if x.num is not None]).isNotNull() if a.num is not None or b.num is not None else F.lit(False)
        if (a.num is None) != (b.num is None) and (a.text is None or b.text is None):
            other, known = (a, b) if a.num is None else (b, a)
            num = other.text.try_cast("double")
            return test(num, known.num) if other is a else test(known.num, num)
    if a.ts is not None and b.ts is not None:
        both.append(F.when(a.ts.isNotNull() & b.ts.isNotNull(), test(a.ts, b.ts)))
    elif a.ts is not None or b.ts is not None:
        x, y = (a.ts, b.text.try_cast("timestamp_ntz")) if a.ts is not None else (a.text.try_cast("timestamp_ntz"), b.ts)
        both.append(F.when(x.isNotNull() & y.isNotNull(), test(x, y)))
    same_kind = (a.term["kind"] == b.term["kind"]) if a.term is not None and b.term is not None else F.lit(True)
    if a.term is not None and b.term is not None and op in ("=", "!="):
        plain = (a.text == b.text) & same_kind & (a.term["lang"] == b.term["lang"])
        both.append(F.when(~numbers, plain if op == "=" else ~plain))
    else:
        both.append(F.when(~numbers & same_kind, test(a.text, b.text)))
    return F.coalesce(*both)


def _truth(v: Value) -> Column:
    """Effective boolean value."""
    if v.truth is not None:
        return v.truth
    if v.num is not None and v.term is None:
        return v.num != 0
    return F.coalesce(F.when(v.num.isNotNull(), v.num != 0) if v.num is not None else F.lit(None).cast("boolean"), F.length(v.text) > 0)


def _text(v: Value) -> Column:
    return v.text if v.text is not None else v.num.cast("string") if v.num is not None else v.truth.cast("string")


def _num(v: Value) -> Column:
    return v.num if v.num is not None and v.term is None else F.coalesce(v.num, _text(v).try_cast("double")) if v.num is not None else _text(v).try_cast("double")


TEXT = {"ucase": F.upper, "lcase": F.lower, "str": lambda c: c}
MATH = {"abs": F.abs, "ceil": F.ceil, "floor": F.floor, "round": F.round}
DATES = {"year": F.year, "month": F.month, "day": F.day, "hours": F.hour}
TESTS = {"contains": F.contains, "strstarts": F.startswith, "strends": F.endswith}
ARITHMETIC = {"+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "/": F.try_divide}


def evaluate(e, terms: Callable[[str], Column], bound: Callable[[str], Column]) -> Value:
    """terms(name): the variable's term struct; bound(name): whether it has a value."""
    again = lambda x: evaluate(x, terms, bound)
    if isinstance(e, Var):
        return of_term(terms(e.name))
    op, args = e.op, e.args
    if op == "term":
        return of_constant(args[0])
    if op == "value":
        return Value(truth=F.lit(args[0]))
    if op == "bound":
        return Value(truth=bound(args[0].name))
    if op in ("and", "or"):
        a, b = (_truth(again(x)) for x in args)
        return Value(truth=a & b if op == "and" else a | b)
    if op == "!":
        return Value(truth=~_truth(again(args[0])))
    if op in ("=", "!=", "<", "<=", ">", ">="):
        return Value(truth=_compare(op, again(args[0]), again(args[1])))
    if op == "in":
        first = again(args[0])
        tests = [_compare("=", first, again(x)) for x in args[1:]]
        out = tests[0]
        for t in tests[1:]:
            out = out | t
        return Value(truth=out)
    if op in ARITHMETIC:
        return Value(num=ARITHMETIC[op](_num(again(args[0])), _num(again(args[1]))))
    values = [again(a) for a in args]
    v = values[0] if values else Value()
    if op in ("isiri", "isuri", "isblank", "isliteral"):
        return Value(truth=v.term["kind"] == {"isiri": 0, "isuri": 0, "isblank": 1, "isliteral": 2}[op])
    if op == "isnumeric":
        return Value(truth=v.num.isNotNull() if v.num is not None else F.lit(False))
    if op == "lang":
        return Value(text=v.term["lang"])
    if op == "datatype":
        return Value(text=v.term["datatype"])
    if op == "langmatches":
        tag, wanted = F.lower(_text(v)), F.lower(_text(values[1]))
        return Value(truth=F.when(wanted == "*", tag != "").otherwise((tag == wanted) | F.startswith(tag, F.concat(wanted, F.lit("-")))))
    if op == "sameterm":
        a, b = v.term, values[1].term
        return Value(truth=(a["kind"] == b["kind"]) & (a["lex"] == b["lex"]) & (a["datatype"] == b["datatype"]) & (a["lang"] == b["lang"]))
    if op == "regex":
        flags = args[2].args[0].lex if len(args) > 2 else ""
        return Value(truth=F.regexp_like(_text(v), F.concat(F.lit("(?i)" if "i" in flags else ""), _text(values[1]))))
    if op in TESTS:
        return Value(truth=TESTS[op](_text(v), _text(values[1])))
    if op in TEXT:
        return Value(text=TEXT[op](_text(v)))
    if op == "strlen":
        return Value(num=F.length(_text(v)).cast("double"))
    if op == "substr":
        start = _num(values[1]).cast("int")
        return Value(text=F.substring(_text(v), start, _num(values[2]).cast("int") if len(values) > 2 else F.lit(1 << 30)))
    if op == "concat":
        return Value(text=F.concat(*[_text(x) for x in values]))
    if op in MATH:
        return Value(num=MATH[op](_num(v)).cast("double"))
    if op in DATES:
        return Value(num=DATES[op](v.ts if v.ts is not None else _text(v).try_cast("timestamp_ntz")).cast("double"))
    if op in ("integer", "int", "double", "decimal", "float"):
        num = _num(v)
        return Value(num=num if op in ("double", "float", "decimal") else F.floor(num).cast("double"))
    if op == "if":
        test = _truth(v)
        return Value(num=F.when(test, _num(values[1])).otherwise(_num(values[2])), text=F.when(test, _text(values[1])).otherwise(_text(values[2])))
    if op == "coalesce":
        return Value(num=F.coalesce(*[_num(x) for x in values]), text=F.coalesce(*[_text(x) for x in values]))
    raise ValueError(f"unknown function {op}")


def compile_filter(e, terms: Callable[[str], Column], bound: Callable[[str], Column]) -> Column:
    return _truth(evaluate(e, terms, bound))
