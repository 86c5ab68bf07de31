"""Expressions over bindings: one table of functions, each as a Spark column and as Python on one binding.

Evaluation never fails a task: an error, or an argument that is unbound, gives an unbound result.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tupleforge.functions import terms


class Expr:
    """Base of Const, Var, Ref, Call and Native."""


@dataclass(frozen=True)
class Const(Expr):
    """A fixed string: a term where one is asked for, else a text."""

    value: str


@dataclass(frozen=True)
class Var(Expr):
    name: str


@dataclass(frozen=True)
class Ref(Expr):
    """A reference into the record that a source bound to a variable."""

    record: str
    name: str


@dataclass(frozen=True)
class Call(Expr):
    name: str
    args: tuple[Expr, ...]


@dataclass(frozen=True)
class Native(Expr):
    """A Spark SQL expression over references of one record, whose names it uses plainly."""

    record: str
    sql: str
    refs: tuple[str, ...]


def column_name(record: str, ref: str) -> str:
    return f"{record}__{ref}"


def variables(e: Expr) -> frozenset[str]:
    """Columns that an expression reads."""
    if isinstance(e, Var):
        return frozenset({e.name})
    if isinstance(e, Ref):
        return frozenset({column_name(e.record, e.name)})
    if isinstance(e, Native):
        return frozenset(column_name(e.record, r) for r in e.refs)
    return frozenset().union(*map(variables, e.args)) if isinstance(e, Call) else frozenset()


def references(e: Expr) -> frozenset[tuple[str, str]]:
    if isinstance(e, Ref):
        return frozenset({(e.record, e.name)})
    if isinstance(e, Native):
        return frozenset((e.record, r) for r in e.refs)
    return frozenset().union(*map(references, e.args)) if isinstance(e, Call) else frozenset()


def rename(e: Expr, names: dict[str, str]) -> Expr:
    """The expression with variables and records renamed."""
    if isinstance(e, Var):
        return Var(names.get(e.name, e.name))
    if isinstance(e, Ref):
        return Ref(names.get(e.record, e.record), e.name)
    if isinstance(e, Native):
        return Native(names.get(e.record, e.record), e.sql, e.refs)
    return Call(e.name, tuple(rename(a, names) for a in e.args)) if isinstance(e, Call) else e


def substitute(e: Expr, values: dict[str, Expr]) -> Expr:
    if isinstance(e, Var):
        return values.get(e.name, e)
    return Call(e.name, tuple(substitute(a, values) for a in e.args)) if isinstance(e, Call) else e


def concat(*parts: Expr) -> Expr:
    """A concatenation with neighbouring constants folded."""
    out: list[Expr] = []
    for p in parts:
        if isinstance(p, Const) and out and isinstance(out[-1], Const):
            out[-1] = Const(out[-1].value + p.value)
        elif not (isinstance(p, Const) and not p.value):
            out.append(p)
    return out[0] if len(out) == 1 else Call("concat", tuple(out))


def _number(c: Column) -> Column:
    return c.try_cast("double") if hasattr(c, "try_cast") else F.expr("null")


def _py_number(x) -> float | None:
    try:
        return float(x)
    except (TypeError, ValueError):
        return None


def _arith(op):
    def run(a, b):
        a, b = _py_number(a), _py_number(b)
        return None if a is None or b is None else op(a, b)

    return run


def _digits(x: Column, at: int, n: int) -> Column:
    """A part of a date's text as a number's text."""
    return F.substring(x, at, n).try_cast("int").cast("string")


def _py_digits(x: str, lo: int, hi: int) -> str | None:
    return str(int(x[lo:hi])) if x[lo:hi].isdigit() else None


#: Functions by name: as columns, and on Python values that are all bound.
FUNCTIONS = {
    "iri": (lambda x: terms.iri(x), terms.py_iri),
    "iri_encoded": (lambda x: terms.iri(x, checked=False), lambda x: f"<{x}>"),
    "literal": (lambda x: terms.literal(x), lambda x: f'"{terms.py_escape(x)}"'),
    "strdt": (lambda x, d: F.concat(F.lit('"'), terms.escape(x), F.lit('"^^<'), d, F.lit(">")), lambda x, d: f'"{terms.py_escape(x)}"^^<{d}>'),
    "strlang": (lambda x, lang: terms.tagged(x, lang), lambda x, lang: f'"{terms.py_escape(x)}"@{lang}'),
    "bnode": (lambda x: terms.bnode(x), lambda x: f"_:{terms.py_label(x)}"),
    "concat": (lambda *x: F.concat(*x), lambda *x: "".join(x)),
    "encode": (lambda x: terms.percent_encode(x), terms.py_encode),
    "str": (lambda x: F.when(x.rlike('^(<|"|_:)'), terms.lexical(x)).otherwise(x), lambda x: py_lexical(x)),
    "lang": (lambda x: terms.language_of(x), lambda x: (m := re.fullmatch(r'".*"@([A-Za-z0-9\-]+)', x, re.S)) and m[1] or ""),
    "datatype": (lambda x: terms.datatype_of(x), None),
    "isiri": (lambda x: terms.is_iri(x), lambda x: x.startswith("<")),
    "isliteral": (lambda x: terms.is_literal(x), lambda x: x.startswith('"')),
    "isblank": (lambda x: terms.is_blank(x), lambda x: x.startswith("_:")),
    "ucase": (lambda x: F.upper(x), str.upper),
    "lcase": (lambda x: F.lower(x), str.lower),
    "strlen": (lambda x: F.length(x).cast("string"), lambda x: str(len(x))),
    "substr": (lambda x, i, n: F.substring(x, i.try_cast("int"), n.try_cast("int")), lambda x, i, n: x[int(i) - 1 : int(i) - 1 + int(n)]),
    "replace": (lambda x, a, b: F.replace(x, a, b), lambda x, a, b: x.replace(a, b)),
    "regex": (lambda x, p: F.rlike(x, p), lambda x, p: re.search(p, x) is not None),
    "strstarts": (lambda x, p: F.startswith(x, p), lambda x, p: x.startswith(p)),
    "contains": (lambda x, p: F.contains(x, p), lambda x, p: p in x),
    "=": (lambda a, b: a == b, lambda a, b: a == b),
    "!=": (lambda a, b: a != b, lambda a, b: a != b),
    "<": (lambda a, b: _number(a) < _number(b), _arith(lambda a, b: a < b)),
    ">": (lambda a, b: _number(a) > _number(b), _arith(lambda a, b: a > b)),
    "!": (lambda a: ~a, lambda a: not a),
    "+": (lambda a, b: _number(a) + _number(b), _arith(lambda a, b: a + b)),
    "-": (lambda a, b: _number(a) - _number(b), _arith(lambda a, b: a - b)),
    "*": (lambda a, b: _number(a) * _number(b), _arith(lambda a, b: a * b)),
    "/": (lambda a, b: F.try_divide(_number(a), _number(b)), _arith(lambda a, b: a / b if b else None)),
    "year": (lambda x: _digits(x, 1, 4), lambda x: _py_digits(x, 0, 4)),
    "month": (lambda x: _digits(x, 6, 2), lambda x: _py_digits(x, 5, 7)),
    "day": (lambda x: _digits(x, 9, 2), lambda x: _py_digits(x, 8, 10)),
    "sha256": (lambda x: F.sha2(x, 256), lambda x: hashlib.sha256(x.encode()).hexdigest()),
    "integer": (lambda a: a.try_cast("bigint").cast("string"), lambda a: str(int(a)) if re.fullmatch(r"\s*[+-]?\d+\s*", str(a)) else None),
}


def py_lexical(x: str) -> str:
    if m := re.fullmatch(r'"(.*)"(?:\^\^<[^>]*>|@[A-Za-z0-9\-]+)?', x, re.S):
        return re.sub(r"\\(.)", lambda m: {"n": "\n", "r": "\r", "t": "\t"}.get(m[1], m[1]), m[1], flags=re.S)
    return x[1:-1] if x.startswith("<") and x.endswith(">") else x[2:] if x.startswith("_:") else x


def to_column(e: Expr, df: DataFrame, raw: bool = False, plain: frozenset[str] = frozenset()) -> Column:
    """The expression over a frame of bindings; values that aren't strings come in lexical form unless raw.

    `plain` names string columns that are known to hold numbers or times only, which need neither encoding nor escaping.
    """
    if isinstance(e, Const):
        return F.lit(e.value)
    if isinstance(e, Var | Ref):
        name = e.name if isinstance(e, Var) else column_name(e.record, e.name)
        if name not in df.columns:
            return F.lit(None).cast("string")
        c = F.col(f"`{name}`")
        kind = df.schema[name].dataType
        return c if raw or isinstance(kind, T.BooleanType) else terms.text(c, kind)
    if isinstance(e, Native):
        sql = e.sql
        for r in sorted(e.refs, key=len, reverse=True):
            sql = re.sub(rf"\b{re.escape(r)}\b", f"`{column_name(e.record, r)}`", sql)
        return F.expr(sql)
    args = [to_column(a, df, plain=plain) for a in e.args]
    if e.name == "bound":
        return args[0].isNotNull()
    if e.name == "coalesce":
        return F.coalesce(*args)
    if e.name == "if":
        return F.when(args[0], args[1]).when(~args[0], args[2])
    if e.name in ("&&", "||"):
        return args[0] & args[1] if e.name == "&&" else args[0] | args[1]
    if e.name == "in":
        return args[0].isin(*[a.value for a in e.args[1:]])
    if e.name in ("strdt", "literal") and digits_only(e.args[0], df, plain=plain):  # nothing to escape in numbers and times
        return terms.typed(args[0], e.args[1].value, escaped=False) if e.name == "strdt" and isinstance(e.args[1], Const) else terms.literal(args[0], escaped=False) if e.name == "literal" else FUNCTIONS["strdt"][0](*args)
    if e.name == "encode" and digits_only(e.args[0], df, times=False, plain=plain):
        return args[0]
    return FUNCTIONS[e.name][0](*args)


def digits_only(e: Expr, df: DataFrame, times: bool = True, plain: frozenset[str] = frozenset()) -> bool:
    """Whether a value's text consists of digits, signs and points (and, if times may be among them, of T and colons)."""
    name = column_name(e.record, e.name) if isinstance(e, Ref) else e.name if isinstance(e, Var) else None
    if name in plain:
        return True
    if name not in df.columns:
        return False
    kind = df.schema[name].dataType
    return isinstance(kind, T.NumericType) or times and isinstance(kind, T.TimestampType | T.TimestampNTZType)


def evaluate(e: Expr, binding: dict):
    """The expression over one binding in Python; None is unbound."""
    return evaluator(e)(binding)


def evaluator(e: Expr) -> Callable[[dict], object]:
    """The same as a function of bindings: for many of them, as the expression is walked once."""
    if isinstance(e, Const):
        return lambda _: e.value
    if isinstance(e, Var | Ref):
        name = e.name if isinstance(e, Var) else column_name(e.record, e.name)

        def read(b):
            x = b.get(name)
            return x if x is None or isinstance(x, (str, bool)) else terms.py_text(x)

        return read
    if isinstance(e, Native):
        return _without_python
    args = list(map(evaluator, e.args))
    if e.name == "bound":
        return lambda b: args[0](b) is not None
    if e.name == "coalesce":
        return lambda b: next((x for a in args if (x := a(b)) is not None), None)
    if e.name == "if":
        return lambda b: None if (x := args[0](b)) is None else args[1](b) if x else args[2](b)
    if e.name == "&&":
        return lambda b: False if False in (xs := [a(b) for a in args]) else None if None in xs else True
    if e.name == "||":
        return lambda b: True if True in (xs := [a(b) for a in args]) else None if None in xs else False
    if e.name == "in":
        return lambda b: None if (x := args[0](b)) is None else x in [a(b) for a in args[1:]]
    made = FUNCTIONS[e.name][1]
    if len(args) == 1:
        only = args[0]
        return lambda b: None if (x := only(b)) is None else made(x)
    return lambda b: None if None in (xs := [a(b) for a in args]) else made(*xs)


def _without_python(_):
    raise NotImplementedError("a Spark expression has no Python form")
