"""Running plans: each group by its way to be distinct, groups under a plain union, on any of the engines."""

from __future__ import annotations

from dataclasses import replace
from math import ceil

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tupleforge.functions.exprs import Call, Expr, digits_only, to_column, variables
from tupleforge.operators.dataframe import Context, compile_op, lateral_local, validated
from tupleforge.operators.reference import rdd_tuples
from tupleforge.functions import terms
from tupleforge.plans.algebra import definitions, expose, sources, used_columns
from tupleforge.plans.construct import components, merge
from tupleforge.plans.mapping import MappingDoc
from tupleforge.plans.optimize import Group, OptimizerConfig, Plan, optimize
from tupleforge.plans.pullup import KeyedPattern, Shape, keyed, unique_once_deduplicated

#: Bytes of the sources for each task of the local engine.
LOCAL_BYTES = 16 << 20


def keyed_distinct(group: Group, ctx: Context, arity: int) -> DataFrame:
    """DISTINCT on what fills the slots of shapes; terms are rendered after the shuffle."""
    patterns = keyed(list(group.queries), arity)
    # Columns of a columnar source cost only what is read of them, so each shape reads its own and keeps its types;
    # other sources are read once, and a tag tells shapes apart.
    if all(s.source.kind in ("table", "view") for q in group.queries for s in sources(q.op)):
        return _by_shape(group, patterns, ctx, arity)
    return _by_tag(group, patterns, ctx, arity)


def _by_shape(group: Group, patterns: list[KeyedPattern], ctx: Context, arity: int) -> DataFrame:
    wanted = lambda i: frozenset().union(*(variables(e) for k in patterns if k.query == i for e in k.shape.slots))
    frames = [compile_op(expose(q.op, wanted(i)), ctx) for i, q in enumerate(group.queries)]
    out = None
    for tag in sorted({k.tag for k in patterns}):
        own = [k for k in patterns if k.tag == tag]
        slots = [[terms.canonical(to_column(e, frames[k.query], raw=True), _kind(e, frames[k.query])) for e in k.shape.slots] for k in own]
        made = [frames[k.query].select(*[c.alias(f"k{n}") for n, c in enumerate(s)]) if s else frames[k.query].select(F.lit(1).alias("one")).limit(1) for k, s in zip(own, slots, strict=True)]
        if len({tuple(t for _, t in m.dtypes) for m in made}) > 1:  # other types, but maybe the same texts
            made = [m.select(*[terms.text(F.col(c), m.schema[c].dataType).alias(c) for c in m.columns]) for m in made]
        rows = made[0]
        for m in made[1:]:
            rows = rows.unionByName(m)
        for c in rows.columns:
            rows = rows.filter(F.col(c).isNotNull())
        rows = rows.distinct()
        shape = own[0].shape
        rendered = _tested(rows.select(*[to_column(shape.rendering[at], rows).alias(c) for at, c in enumerate(components(arity))]), [shape], arity)
        out = rendered if out is None else out.unionByName(rendered)
    return out


def _kind(e: Expr, df: DataFrame):
    name = next(iter(variables(e)))
    return df.schema[name].dataType if name in df.columns else None


def _by_tag(group: Group, patterns: list[KeyedPattern], ctx: Context, arity: int) -> DataFrame:
    width = max((len(k.shape.slots) for k in patterns), default=0)
    parts, plain = [], {}
    for i, q in enumerate(group.queries):
        df = compile_op(expose(q.op, frozenset().union(*(variables(e) for k in patterns if k.query == i for e in k.shape.slots))), ctx)
        rows = []
        for k in (k for k in patterns if k.query == i):
            slots = [to_column(e, df).cast("string") for e in k.shape.slots]
            own = {f"k{n}" for n, e in enumerate(k.shape.slots) if digits_only(e, df, times=False)}
            plain[k.tag] = plain.get(k.tag, own) & own
            row = F.struct(F.lit(k.tag).alias("tag"), *[(slots[n] if n < len(slots) else F.lit(None).cast("string")).alias(f"k{n}") for n in range(width)])
            bound = None
            for s in slots:
                bound = s.isNotNull() if bound is None else bound & s.isNotNull()
            rows.append(row if bound is None else F.when(bound, row))
        made = df.select(F.explode(F.array(*rows)).alias("t")) if len(rows) > 1 else df.select(rows[0].alias("t"))
        parts.append(made.filter("t is not null").select("t.*"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    out = out.distinct()
    shapes = {k.tag: k.shape for k in patterns}
    columns = []
    for at, c in enumerate(components(arity)):
        value = None
        for tag, shape in sorted(shapes.items()):
            made = to_column(shape.rendering[at], out, plain=frozenset(plain[tag]))
            value = F.when(F.col("tag") == tag, made) if value is None else value.when(F.col("tag") == tag, made)
        columns.append(value.alias(c))
    return _tested(out.select(*columns), list(shapes.values()), arity)


def _tested(df: DataFrame, shapes: list[Shape], arity: int) -> DataFrame:
    """Slots are bound, so only an IRI that holds bad characters can be unbound. A filter on other terms would be pushed
    below DISTINCT, and terms would be rendered twice."""
    for at, c in enumerate(components(arity)):
        if any("iri" in _calls(s.rendering[at]) for s in shapes):
            df = df.filter(F.col(c).isNotNull())
    return df


def _calls(e: Expr) -> set[str]:
    return {e.name}.union(*map(_calls, e.args)) if isinstance(e, Call) else set()


def _complete(df: DataFrame, arity: int) -> DataFrame:
    for c in components(arity):
        df = df.filter(F.col(c).isNotNull())
    return df


def source_distinct(group: Group, ctx: Context, arity: int, declared_keys: bool = False) -> DataFrame:
    """DISTINCT on the records' used columns before patterns expand them, and again on tuples unless trusted keys prove that needless."""
    final = not (declared_keys and unique_once_deduplicated(list(group.queries), arity))
    parts = []
    for q in group.queries:
        df = compile_op(expose(q.op, used_columns(q.op)), ctx)
        defined = definitions(q.op)
        plain = [c for c in df.columns if c not in defined and c in used_columns(q.op)] or [c for c in df.columns if c not in defined]
        small = df.select(*[F.col(f"`{c}`") for c in plain]).distinct()
        for v in (v for v in df.columns if v in defined):
            small = small.withColumn(v, to_column(defined[v], small))
        rows = tuple(tuple((c, t.component(c)) for c in components(arity)) for t in q.template)
        parts.append(_complete(lateral_local(small, rows).select(*components(arity)), arity))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.distinct() if final else out


def clustered_distinct(df: DataFrame, order: bool, arity: int) -> DataFrame:
    """One exchange for both DISTINCT and order (or placement), by subject and object: a subject with very many tuples is spread over
    tasks, and equal tuples still meet."""
    if order:
        return df.repartitionByRange("s", "o").distinct().sortWithinPartitions(*components(arity))
    return df.repartition("s", "o").distinct()


def run_group(group: Group, ctx: Context, config: OptimizerConfig) -> DataFrame:
    arity = config.arity
    match group.strategy:
        case "key":
            df = keyed_distinct(group, ctx, arity)
        case "source":
            df = source_distinct(group, ctx, arity, config.declared_keys)
        case "clustered":
            return clustered_distinct(compile_op(group.op, ctx), config.order, arity)
        case _:
            df = compile_op(group.op, ctx)
    df = df.select(*components(arity))
    return df.repartitionByRange("s").sortWithinPartitions(*components(arity)) if config.order else df


def _local_tasks(plan: Plan, ctx: Context) -> int:
    """One task makes the whole result of a small input; of larger ones, each makes what so many bytes of the sources give."""
    read = {s.source for g in plan.groups for s in sources(g.op)}
    size = sum(int(str(ctx.records(s)._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) for s in read)
    return min(max(1, ceil(size / LOCAL_BYTES)), 2**31 - 1)


def run_plan(plan: Plan, ctx: Context, engine: str = "df") -> DataFrame:
    """All groups under a plain union: tuples of different groups can't coincide."""
    config = plan.config
    whole_order = config.order and not plan.subjects_apart()
    if whole_order:
        config = replace(config, order=False)
    if engine == "rdd":
        whole = [rdd_tuples(merge(list(g.queries), config.arity, distinct=config.distinct), ctx, components(config.arity)) for g in plan.groups]
    else:
        whole = [run_group(g, ctx, config) for g in plan.groups]
    out = whole[0]
    for df in whole[1:]:
        out = out.unionByName(df)
    if whole_order:
        out = out.orderBy(*components(config.arity))
    if engine == "local":
        tasks = _local_tasks(plan, ctx)
        if tasks == 1 or not plan.config.order:  # several tasks could take sorted partitions out of their order
            out = out.coalesce(tasks)
    return validated(out, config.validate) if config.validate != "off" else out


def run(doc: MappingDoc | list, spark: SparkSession, sf_dir: str, config: OptimizerConfig | None = None, engine: str = "df", **context) -> DataFrame:
    """A mapping document's tuples: s, p, o (and g). Engines: df, rdd, local, pandas, hashset, sort_unique, per_predicate, naive."""
    from tupleforge.operators import baselines

    ctx = Context(spark, sf_dir, **context)
    if engine in ("df", "rdd", "local"):
        return run_plan(optimize(doc, config), ctx, engine)
    return getattr(baselines, engine)(doc, ctx)
