"""Stand-ins for the tools that the engine is compared with; each is a way to make a document's tuples unique."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce
from math import ceil

import pyarrow
from pandas import DataFrame as pandas_frame
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tupleforge.functions import terms
from tupleforge.functions.exprs import Call, Const, Ref, Var, column_name
from tupleforge.functions.terms import py_text
from tupleforge.operators.dataframe import Context, compile_op
from tupleforge.operators.reference import evaluate_python
from tupleforge.plans.algebra import Distinct, Extend, Filter, Join, Lateral, LateralQuery, Op, OrderBy, Project, Slice, Source, Union, sources, surely_bound, used_columns, visible
from tupleforge.plans.construct import components, merge, split_patterns
from tupleforge.plans.mapping import MappingDoc
from tupleforge.plans.optimize import OptimizerConfig, optimize
from tupleforge.plans.translate import workload_without_self_joins
from tupleforge.sources.logical import LogicalSource

#: Tuples of a set in memory, about: what is dealt by hash to buckets of so many.
SET_TUPLES = 200_000


def _bag(doc: MappingDoc, ctx: Context) -> DataFrame:
    queries, _ = workload_without_self_joins(doc)
    return compile_op(merge(queries, distinct=False), ctx)


def naive(doc: MappingDoc, ctx: Context) -> DataFrame:
    """Joins kept, a scan for each pattern, one DISTINCT at the end."""
    from tupleforge.operators.run import run_plan

    return run_plan(optimize(doc, OptimizerConfig.naive()), ctx)


def sort_unique(doc: MappingDoc, ctx: Context) -> DataFrame:
    """Sort everything, then drop what equals its predecessor."""
    bag = _bag(doc, ctx)
    ordered = bag.withColumn("_h", F.xxhash64("s")).repartitionByRange("_h")
    before = Window.partitionBy("_h").orderBy("s", "p", "o")
    same = F.lit(True)
    for c in components(3):
        same = same & F.col(c).eqNullSafe(F.lag(c).over(before))
    return ordered.withColumn("_same", same).filter(~F.col("_same")).select(*components(3))


def per_predicate(doc: MappingDoc, ctx: Context) -> DataFrame:
    """DISTINCT apart for each predicate that patterns name, under a plain union."""
    queries, _ = workload_without_self_joins(doc)
    by: dict = {}
    for q in split_patterns(queries):
        by.setdefault(q.template[0].p if isinstance(q.template[0].p, Const) else None, []).append(q)
    if None in by:  # a computed predicate may be any of them
        by = {None: [q for own in by.values() for q in own]}
    out = None
    for own in by.values():
        df = compile_op(merge(own, distinct=True), ctx)
        out = df if out is None else out.unionByName(df)
    return out


def unique(df: DataFrame, rows: int) -> DataFrame:
    """DISTINCT by sets in memory, one for each bucket of rows, and as many buckets as keep every set small; `rows` is their number, or
    more. Tasks drop their own repeats first, so a row that stands very often doesn't reach its bucket as often."""
    names = df.columns
    buckets = max(1, ceil(rows / SET_TUPLES))

    def once(batches, whole: bool):
        seen: set[tuple] = set()
        for frame in batches:
            new = [t for t in dict.fromkeys(frame.itertuples(index=False, name=None)) if t not in seen]
            if not whole and len(seen) + len(new) > SET_TUPLES:  # what is forgotten here is dropped in its bucket
                seen.clear()
            seen.update(new)
            yield pandas_frame(new, columns=names)

    own = df.mapInPandas(lambda batches: once(batches, False), df.schema)
    return own.repartition(buckets, *[F.col(f"`{c}`") for c in names]).mapInPandas(lambda batches: once(batches, True), df.schema)


def hashset(doc: MappingDoc, ctx: Context) -> DataFrame:
    """Sets in memory over the whole bag."""
    bag = _bag(doc, ctx)
    return unique(bag, bag.count())


def pandas(doc: MappingDoc, ctx: Context) -> DataFrame:
    """Each map in plain Python, chunk by chunk of its records, in as many tasks as read them; sets in memory for each group."""
    plan = optimize(doc, OptimizerConfig(pullup=False))
    out = None
    for g in plan.groups:
        df = mapped(g.op, ctx, used_columns(g.op)).select(*components(3))
        out = df if out is None else out.unionByName(df)
    return out


def mapped(op: Op, ctx: Context, needed: frozenset[str]) -> DataFrame:
    """The plan's bindings, as texts. What looks at one binding at a time is Python, DISTINCT is sets in memory; what brings bindings
    together (joins, unions, orders) is the DataFrame engine's, over what Python made."""
    chain: list[Op] = []
    base = op
    while isinstance(base, Extend | Filter | Project | Lateral):
        chain.append(base)
        base = base.child
    if isinstance(base, Source):
        return _in_python(op, base, needed, ctx)
    given = lambda x: _given(mapped(x, ctx, needed), x, ctx)
    match base:
        case Distinct(child):
            df = unique(mapped(child, ctx, needed), compile_op(child, ctx).count())
        case Union(branches):
            df = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), [mapped(b, ctx, needed) for b in branches])
        case Join(left, right):
            df = compile_op(replace(base, left=given(left), right=given(right)), ctx)
        case LateralQuery(left):
            df = compile_op(replace(base, left=given(left)), ctx)
        case OrderBy(child) | Slice(child):
            df = compile_op(replace(base, child=given(child)), ctx)
        case _:
            raise TypeError(f"no way to evaluate {base!r}")
    if not chain:
        return df
    above = _given(df, base, ctx)
    for node in reversed(chain):
        above = replace(node, child=above)
    return _in_python(above, sources(above)[0], needed | used_columns(above), ctx)


def _given(df: DataFrame, made_by: Op, ctx: Context) -> Op:
    """A frame of bindings as a plan: records whose references are the variables."""
    source = LogicalSource(f"given{len(ctx.loaded)}", "view")
    ctx.loaded[source] = df
    op: Op = Source(source, "given")
    for c in df.columns:
        op = Extend(op, c, Ref("given", c))
    for c in sorted(surely_bound(made_by) & set(df.columns)):
        op = Filter(op, Call("bound", (Var(c),)))
    return Project(op, tuple(df.columns))


def _in_python(op: Op, source: Source, needed: frozenset[str], ctx: Context) -> DataFrame:
    """Nodes that look at one binding at a time, over chunks of the records at their bottom."""
    frame = ctx.records(source.source)
    read = [f for f in frame.schema.fields if column_name(source.var, f.name) in needed]
    # Of some types Python's values don't show what stands there: a zone, or the shortest digits of a single.
    foreign = lambda f: isinstance(f.dataType, T.FloatType | T.TimestampType)
    columns = [(terms.text(F.col(f"`{f.name}`"), f.dataType) if foreign(f) else F.col(f"`{f.name}`")).alias(f.name) for f in read]
    names = visible(op)
    if names is None:
        names = {column_name(source.var, f.name) for f in read} | _defined(op)
    schema = pyarrow.schema([(n, pyarrow.string()) for n in sorted(names)])

    def run(batches):
        for batch in batches:
            records = batch.to_pylist()
            made = [{n: _as_text(b[n]) for n in names if n in b} for b in evaluate_python(op, lambda _: records)]
            yield pyarrow.RecordBatch.from_pylist(made, schema)

    return frame.select(*columns or [F.lit(1).alias("one")]).mapInArrow(run, T.StructType([T.StructField(n, T.StringType()) for n in sorted(names)]))


def _defined(op: Op) -> set[str]:
    own = {op.var} if isinstance(op, Extend) else {v for r in op.rows for v, _ in r} if isinstance(op, Lateral) else set()
    return own.union(*map(_defined, op.children()))


def _as_text(x) -> str:
    if isinstance(x, bool):  # as a text it would be no condition any more
        raise TypeError("truth values don't pass from task to task")
    return x if isinstance(x, str) else py_text(x)
