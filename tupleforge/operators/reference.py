"""Two engines to hold the DataFrame engine against: one over RDDs of bindings, and one in plain Python for small inputs."""

from __future__ import annotations

from pyspark import RDD
from pyspark.sql import DataFrame

from tupleforge.functions.exprs import column_name, evaluator
from tupleforge.operators.dataframe import Context
from tupleforge.plans.algebra import Distinct, Extend, Filter, Join, Lateral, LateralQuery, Op, OrderBy, Project, Slice, Source, Union, used_columns
from tupleforge.sources.logical import load

Binding = dict


def _frozen(b: Binding) -> tuple:
    return tuple(sorted((k, v) for k, v in b.items() if v is not None))


def compile_rdd(op: Op, ctx: Context, needed: frozenset[str] | None = None) -> RDD:
    """The plan over an RDD of bindings, node by node, as a differential baseline."""
    needed = used_columns(op) if needed is None else needed
    match op:
        case Source(source, var):
            df = load(ctx.spark, source, ctx.sf_dir)
            columns = [c for c in df.columns if column_name(var, c) in needed]
            return df.select(*columns).rdd.map(lambda row: {column_name(var, c): row[c] for c in columns if row[c] is not None})
        case Extend(child, var, expr):
            return compile_rdd(child, ctx, needed).mapPartitions(lambda own: _extended(own, var, evaluator(expr)))
        case Filter(child, condition):
            return compile_rdd(child, ctx, needed).mapPartitions(lambda own: _kept(own, evaluator(condition)))
        case Project(child, names):
            return compile_rdd(child, ctx, needed).map(lambda b: {n: b[n] for n in names if n in b})
        case Join(left, right, "key", "inner"):
            shared = tuple(sorted(_vars(left) & _vars(right)))
            key = lambda b: tuple(b.get(v) for v in shared)
            one, two = (compile_rdd(x, ctx, needed).map(lambda b: (key(b), b)) for x in (left, right))
            return one.join(two).map(lambda kv: kv[1][0] | kv[1][1])
        case Union(branches):
            return ctx.spark.sparkContext.union([compile_rdd(b, ctx, needed) for b in branches])
        case Distinct(child):
            return compile_rdd(child, ctx, needed).map(_frozen).distinct().map(dict)
        case OrderBy(child, names):
            return compile_rdd(child, ctx, needed).sortBy(lambda b: tuple(b.get(n) or "" for n in names))
        case Lateral(child, rows):
            return compile_rdd(child, ctx, needed).mapPartitions(lambda own: _assigned(own, [[(v, evaluator(e)) for v, e in row] for row in rows]))
    raise TypeError(f"no way to evaluate {op!r}")


def _extended(bindings, var: str, made):
    return (b | {var: x} if (x := made(b)) is not None else b for b in bindings)


def _kept(bindings, test):
    return (b for b in bindings if test(b) is True)


def _assigned(bindings, rows):
    return (b | {v: x for v, made in row if (x := made(b)) is not None} for b in bindings for row in rows)


def _vars(op: Op) -> frozenset[str]:
    match op:
        case Project(_, names):
            return frozenset(names)
        case Extend(child, var, _):
            return _vars(child) | {var}
    return frozenset().union(*map(_vars, op.children()))


def rdd_tuples(op: Op, ctx: Context, names: tuple[str, ...]) -> DataFrame:
    rows = compile_rdd(op, ctx).map(lambda b: tuple(b.get(n) for n in names))
    return ctx.spark.createDataFrame(rows, ", ".join(f"{n} string" for n in names))


def evaluate_python(op: Op, records, around: Binding | None = None) -> list[Binding]:
    """The plan in plain Python; `records(source)` gives the records of a logical source as dicts; `around` is what lateral joins substitute."""
    around = around or {}
    go = lambda x: evaluate_python(x, records, around)

    def seen(e):
        made = evaluator(e)
        return (lambda b: made(around | b)) if around else made

    match op:
        case Source(source, var):
            return [{column_name(var, k): v for k, v in r.items() if v is not None} for r in records(source)]
        case Extend(child, var, expr):
            return list(_extended(go(child), var, seen(expr)))
        case Filter(child, condition):
            return list(_kept(go(child), seen(condition)))
        case Project(child, names):
            return [{n: b[n] for n in names if n in b} for b in go(child)]
        case LateralQuery(left, right, on, kind):
            out = []
            for a in go(left):
                found = [a | b for b in evaluate_python(right, records, around | a) if all(v in a and b.get(v) == a[v] for v in on)]
                out += found or ([a] if kind == "left" else [])
            return out
        case Join(left, right, semantics, kind):
            shared = sorted(_vars(left) & _vars(right))
            if semantics == "compatible" or kind == "left":
                agree = lambda a, b: all(v not in a or v not in b or a[v] == b[v] for v in shared) if semantics == "compatible" else all(v in a and a[v] == b.get(v) for v in shared)
                theirs, out = go(right), []
                for a in go(left):
                    found = [a | b for b in theirs if agree(a, b)]
                    out += found or ([a] if kind == "left" else [])
                return out
            index: dict[tuple, list[Binding]] = {}
            for b in go(right):
                index.setdefault(tuple(b.get(v) for v in shared), []).append(b)
            return [a | b for a in go(left) if all(v in a for v in shared) for b in index.get(tuple(a[v] for v in shared), [])]
        case Union(branches):
            return [b for x in branches for b in go(x)]
        case Distinct(child):
            return [dict(t) for t in dict.fromkeys(map(_frozen, go(child)))]
        case OrderBy(child, names):
            return sorted(go(child), key=lambda b: tuple((b.get(n) or "").encode() for n in names))
        case Slice(child, offset, limit):
            return go(child)[offset : None if limit is None else offset + limit]
        case Lateral(child, rows):
            return list(_assigned(go(child), [[(v, seen(e)) for v, e in row] for row in rows]))
    raise TypeError(f"no way to evaluate {op!r}")
