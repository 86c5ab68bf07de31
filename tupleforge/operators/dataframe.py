"""The engine on DataFrames: a plan becomes one unresolved logical plan, and Catalyst and adaptive execution do the rest."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tupleforge.functions.exprs import Call, Const, Expr, Native, Ref, Var, column_name, to_column, variables
from tupleforge.functions.terms import XSD
from tupleforge.plans.algebra import Distinct, Extend, Filter, Join, Lateral, LateralQuery, Op, OrderBy, Project, Slice, Source, Union, definitions, expand, free_variables, surely_bound
from tupleforge.sources.logical import LogicalSource, load


@dataclass
class Context:
    """allow_cross: let joins without shared variables be products. lateral: "explode" or "arrow"."""

    spark: SparkSession
    sf_dir: str
    allow_cross: bool = False
    lateral: str = "explode"
    loaded: dict = field(default_factory=dict, repr=False)

    def records(self, source: LogicalSource) -> DataFrame:
        """A source's frame, opened once for all queries of a run."""
        if source not in self.loaded:
            self.loaded[source] = load(self.spark, source, self.sf_dir)
        return self.loaded[source]


def compile_op(op: Op, ctx: Context) -> DataFrame:
    match op:
        case Source(source, var):
            df = ctx.records(source)
            return df.select(*[F.col(f"`{c}`").alias(column_name(var, c)) for c in df.columns])
        case Extend():
            return _extended(op, ctx)
        case Filter():
            return _filtered(op, ctx)
        case Project(child, names):
            df = compile_op(child, ctx)
            return df.select(*[F.col(f"`{n}`") if n in df.columns else F.lit(None).cast("string").alias(n) for n in names])
        case Join():
            return _join(op, ctx)
        case Union(branches):
            out = compile_op(branches[0], ctx)
            for b in branches[1:]:
                out = out.unionByName(compile_op(b, ctx), allowMissingColumns=True)
            return out
        case Distinct(child):
            return compile_op(child, ctx).distinct()
        case OrderBy(child, names):
            return compile_op(child, ctx).orderBy(*[F.col(f"`{n}`") for n in names])
        case Slice(child, offset, limit):
            df = compile_op(child, ctx)
            df = df.offset(offset) if offset else df
            return df if limit is None else df.limit(limit)
        case Lateral(child, rows):
            return lateral_local(compile_op(child, ctx), rows, ctx)
        case LateralQuery(left, right, on, kind):
            return lateral_general(compile_op(left, ctx), right, on, kind, ctx)
    raise TypeError(f"no way to evaluate {op!r}")


def _extended(op: Extend, ctx: Context) -> DataFrame:
    """A chain of definitions, as many at once as don't read each other: every step of a frame is analysed on its own, which adds up."""
    chain: list[Extend] = []
    below: Op = op
    while isinstance(below, Extend):
        chain.append(below)
        below = below.child
    df = compile_op(below, ctx)
    batch: dict[str, Expr] = {}
    for step in [*reversed(chain), None]:
        if step is None or step.var in batch or variables(step.expr) & batch.keys():
            df = df.withColumns({v: to_column(e, df, raw=isinstance(e, Ref | Var)) for v, e in batch.items()})
            batch = {}
        if step is not None:
            batch[step.var] = step.expr
    return df


#: Functions that are unbound exactly when an argument is.
_STRICT = frozenset({"iri_encoded", "literal", "strdt", "strlang", "bnode", "concat", "encode"})


def _strict(e: Expr) -> bool:
    return not isinstance(e, Call | Native) or isinstance(e, Call) and e.name in _STRICT and all(map(_strict, e.args))


def _filtered(op: Filter, ctx: Context) -> DataFrame:
    """A chain of conditions as one."""
    conditions: list[Expr] = []
    below: Op = op
    while isinstance(below, Filter):
        conditions.append(below.condition)
        below = below.child
    df = compile_op(below, ctx)
    tests: list[Column] = []
    leaves: set[str] = set()
    for condition in reversed(conditions):
        match condition:
            case Call("bound", (Var() | Ref() as v,)):
                own = _leaves(df, v, below)
                leaves |= own or set()
                tests += [to_column(v, df, raw=True).isNotNull()] if own is None else []
            case _:
                tests.append(F.coalesce(to_column(condition, df), F.lit(False)))
    tests = [F.col(f"`{c}`").isNotNull() for c in sorted(leaves)] + tests
    return df.filter(reduce(lambda a, b: a & b, tests)) if tests else df


def _leaves(df: DataFrame, v: Var | Ref, child: Op) -> set[str] | None:
    """The columns whose being bound is the same as v's: where v is rendered from references, scans can test those, and nothing is
    rendered for it. None if only v itself tells."""
    e = expand(v, definitions(child)) if isinstance(v, Var) and not isinstance(child, Union) else v
    if isinstance(e, Const):
        return set()
    leaves = variables(e)
    return set(leaves) if _strict(e) and leaves <= set(df.columns) else None


def _join(op: Join, ctx: Context) -> DataFrame:
    left, right = compile_op(op.left, ctx), compile_op(op.right, ctx)
    shared = [c for c in left.columns if c in right.columns]
    if not shared:
        if not ctx.allow_cross:
            raise ValueError("a join without shared variables is a product; allow_cross permits it")
        return left.crossJoin(right)
    if op.semantics == "key":
        return left.join(right, shared, op.kind)
    if op.kind not in ("inner", "left"):
        raise ValueError(f"no {op.kind} join of compatible bindings")
    return _compatible(left, right, shared, [surely_bound(x) for x in (op.left, op.right)], op.kind, ctx)


def _compatible(left: DataFrame, right: DataFrame, shared: list[str], sure: list[frozenset[str]], kind: str, ctx: Context) -> DataFrame:
    """Compatible bindings: what is unbound on one side agrees with anything. Split by which variables are bound, so that every part is
    an equi-join on those that both sides bind; parts that the plan rules out aren't made, and one without any such variable is a product."""
    states = [list(product(*[(True,) if v in own else (True, False) for v in shared])) for own in sure]
    if not ctx.allow_cross and any(not any(a and b for a, b in zip(one, two, strict=True)) for one in states[0] for two in states[1]):
        raise ValueError("bindings without a variable that both sides surely bind make a product; allow_cross permits it")

    def rows(df: DataFrame, state: tuple[bool, ...], own: frozenset[str]) -> DataFrame:
        for v, bound in zip(shared, state, strict=True):
            if v not in own:
                df = df.filter(F.col(f"`{v}`").isNotNull() if bound else F.col(f"`{v}`").isNull())
        return df

    more = [c for c in right.columns if c not in shared]
    out: list[DataFrame] = []
    for one in states[0]:
        mine, alone = rows(left, one, sure[0]), rows(left, one, sure[0])
        for two in states[1]:
            theirs = rows(right, two, sure[1]).select(*[F.col(f"`{c}`").alias(f"__{c}") if c in shared else F.col(f"`{c}`") for c in right.columns])
            on = [F.col(f"`{v}`") == F.col(f"`__{v}`") for v, a, b in zip(shared, one, two, strict=True) if a and b]
            joined = mine.join(theirs, on, "inner") if on else mine.crossJoin(theirs)
            out.append(joined.select(*[F.coalesce(F.col(f"`{c}`"), F.col(f"`__{c}`")).alias(c) if c in shared else F.col(f"`{c}`") for c in left.columns], *[F.col(f"`{c}`") for c in more]))
            if kind == "left":
                alone = alone.join(theirs, on, "left_anti") if on else alone.join(theirs.limit(1), F.lit(True), "left_anti")
        if kind == "left":
            out.append(alone.select(*[F.col(f"`{c}`") for c in left.columns], *[F.lit(None).cast(right.schema[c].dataType).alias(c) for c in more]))
    whole = out[0]
    for df in out[1:]:
        whole = whole.unionByName(df)
    return whole


def lateral_local(df: DataFrame, rows, ctx: Context | None = None) -> DataFrame:
    """For each binding the union of rows of assignments: one narrow Generate over an array of structs."""
    if ctx is not None and ctx.lateral == "arrow":
        return _lateral_arrow(df, rows)
    names = [v for v, _ in rows[0]]
    made = F.array(*[F.struct(*[to_column(e, df).cast("string").alias(v) for v, e in row]) for row in rows])
    kept = [F.col(f"`{c}`") for c in df.columns if c not in names]
    return df.select(*kept, F.explode(made).alias("__row")).select(*kept, "__row.*")


def _lateral_arrow(df: DataFrame, rows) -> DataFrame:
    """The same in Python, binding by binding: kept to show what the boundary costs."""
    import pandas as pd

    from tupleforge.functions.exprs import evaluator, variables

    names = [v for v, _ in rows[0]]
    used = sorted({v for row in rows for _, e in row for v in variables(e)} & set(df.columns))
    texts = df.select(*[to_column(Var(c), df).alias(c) for c in used]) if used else df.select(F.lit(1).alias("__one"))

    def expand(batches):
        made = [[evaluator(e) for _, e in row] for row in rows]
        for frame in batches:
            out = []
            for record in frame.to_dict("records"):
                binding = {k: None if v is None or v != v else v for k, v in record.items()}
                out += [tuple(f(binding) for f in row) for row in made]
            yield pd.DataFrame(out, columns=names)

    return texts.mapInPandas(expand, T.StructType([T.StructField(n, T.StringType()) for n in names]))


def lateral_general(left: DataFrame, right: Op, on: tuple[str, ...], kind: str, ctx: Context) -> DataFrame:
    """A right side that reads data, decorrelated: what reads variables of the left is taken off the right and becomes the condition of
    a join, or a definition above it; a union is one join for each branch. Substituted variables are joined on.

    What can't be taken off (modifiers of solutions that read the left below them) is refused.
    """
    if isinstance(right, Union) and kind == "inner":
        out = None
        for branch in right.branches:
            df = lateral_general(left, branch, on, kind, ctx)
            out = df if out is None else out.unionByName(df, allowMissingColumns=True)
        return out
    scope = frozenset(left.columns)
    core, conditions, defined, names = _taken_off(right, scope)
    data = compile_op(core, ctx)
    shared = [c for c in data.columns if c in scope]
    data = data.select(*[F.col(f"`{c}`").alias(f"__{c}") if c in shared else F.col(f"`{c}`") for c in data.columns])
    whole = left.crossJoin(data)  # for the types of columns only
    conditions = [expand(c, defined) for c in conditions]
    if not shared and not ctx.allow_cross and not any(_equates(c, scope, frozenset(data.columns)) for c in conditions):
        raise ValueError("nothing equates the sides of a lateral join, so it is a product; allow_cross permits it")
    tests = [F.col(f"`{c}`") == F.col(f"`__{c}`") for c in shared] + [F.coalesce(to_column(c, whole), F.lit(False)) for c in conditions]
    joined = left.join(data, reduce(lambda a, b: a & b, tests, F.lit(True)), kind)
    for v, e in defined.items():
        made = to_column(e, joined)
        joined = joined.withColumn(v, made if kind == "inner" else F.when(F.coalesce(*[F.col(f"`{c}`").isNotNull() for c in data.columns]), made))
    shown = [c for c in (names if names is not None else [*data.columns, *defined]) if c not in scope and not c.startswith("__")]
    return joined.select(*[F.col(f"`{c}`") for c in (*left.columns, *shown)])


def _taken_off(op: Op, scope: frozenset[str]) -> tuple[Op, list[Expr], dict[str, Expr], tuple[str, ...] | None]:
    """A plan as one that doesn't read `scope`, and what was above it: conditions, definitions, and the variables that are shown."""
    if not free_variables(op) & scope:
        return op, [], {}, None
    match op:
        case Filter(child, condition):
            core, conditions, defined, names = _taken_off(child, scope)
            return core, [*conditions, condition], defined, names
        case Extend(child, var, e):
            core, conditions, defined, names = _taken_off(child, scope)
            return core, conditions, {**defined, var: expand(e, defined)}, None if names is None else (*names, var)
        case Project(child, names):
            core, conditions, defined, _ = _taken_off(child, scope)
            return core, conditions, defined, names
        case Join(a, b, "key", "inner"):
            # The side that doesn't read the left stays; the other's conditions move up.
            for one, two in ((a, b), (b, a)):
                if not free_variables(two) & scope:
                    core, conditions, defined, names = _taken_off(one, scope)
                    if names is None and not defined:
                        return Join(core, two), conditions, defined, None
    raise ValueError(f"a right side of a lateral join can't read the left within {type(op).__name__}")


def _equates(e: Expr, left: frozenset[str], right: frozenset[str]) -> bool:
    """Whether a condition equates something of one side with something of the other."""
    match e:
        case Call("&&", args):
            return any(_equates(a, left, right) for a in args)
        case Call("=", (a, b)):
            one, two = variables(a), variables(b)
            return bool(one and two) and (one <= left and two <= right or one <= right and two <= left)
    return False


def validated(tuples: DataFrame, mode: str = "flag") -> DataFrame:
    """Typed literals against their datatypes: "off", "flag" (a column `valid`) or "drop"."""
    if mode == "off":
        return tuples
    body = F.regexp_extract("o", r'(?s)^"(.*)"\^\^<([^>]*)>$', 1)
    kind = F.regexp_extract("o", r'(?s)^"(.*)"\^\^<([^>]*)>$', 2)
    ok = (
        F.when(kind == XSD + "integer", body.rlike(r"^[+-]?[0-9]+$"))
        .when(kind == XSD + "decimal", body.rlike(r"^[+-]?([0-9]+(\.[0-9]*)?|\.[0-9]+)$"))
        .when(kind == XSD + "double", body.try_cast("double").isNotNull())
        .when(kind == XSD + "boolean", body.isin("true", "false", "0", "1"))
        .when(kind == XSD + "dateTime", body.rlike(r"^-?[0-9]{4,}-[0-9]{2}-[0-9]{2}T[0-9]{2}:[0-9]{2}:[0-9]{2}(\.[0-9]+)?(Z|[+-][0-9]{2}:[0-9]{2})?$"))
        .otherwise(True)
    )
    flagged = tuples.withColumn("valid", ok)
    return flagged if mode == "flag" else flagged.filter("valid").drop("valid")


def watched(tuples: DataFrame):
    """Tuples unchanged, and an observation that holds the numbers of checked and invalid literals once they have run."""
    from pyspark.sql import Observation

    seen = Observation()
    flagged = validated(tuples, "flag")
    return flagged.observe(seen, F.count(F.lit(1)).alias("checked"), F.count(F.when(~F.col("valid"), 1)).alias("invalid")).drop("valid"), seen
