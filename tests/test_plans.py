"""Translation, rewrites, intervals and groups: structure, properties against a plain evaluator, and negative cases."""

import random
from dataclasses import replace

import pytest

from tests.conftest import SMALL
from tupleforge import workloads as W
from tupleforge.functions.exprs import Call, Const, Ref, Var
from tupleforge.functions.terms import EX, V
from tupleforge.operators.dataframe import Context, compile_op
from tupleforge.operators.reference import evaluate_python
from tupleforge.operators.run import run
from tupleforge.plans import intervals as I
from tupleforge.plans.algebra import Distinct, Extend, Filter, Join, Project, Source, Union, sources
from tupleforge.plans.construct import binding_level_distinct, lateral_form, merge, split_patterns
from tupleforge.plans.mapping import PredicateObject, RefObject, TermMap, TriplesMap, from_dict, from_turtle
from tupleforge.plans.optimize import OptimizerConfig, optimize
from tupleforge.plans.pullup import keyed, provably_unique, rewrite, split_prefix
from tupleforge.plans.sparqltext import parse_workload, render_workload
from tupleforge.plans.translate import eliminate_self_joins, to_workload, workload_without_self_joins
from tupleforge.sources.logical import LogicalSource

T = LogicalSource("t")


def tuples(op, rows):
    return [(b.get("s"), b.get("p"), b.get("o")) for b in evaluate_python(op, lambda s: rows)]


def random_rows(rng, n=25):
    pick = lambda values: rng.choice(values)
    return [{"a": pick([1, 2, 3, None]), "b": pick(["x", "y/z", "ü", None]), "c": pick([1, 2, 3]), "d": pick(["p", "q"])} for _ in range(n)]


def self_join(child, parent, on, predicate=None):
    join = PredicateObject(predicate or TermMap.constant(V + "to"), RefObject("parent", on))
    return W.doc(TriplesMap("child", T, W.iri(child), (join,)), TriplesMap("parent", T, W.iri(parent)))


# --- translation

def test_worked_example_is_two_queries_with_a_natural_join():
    doc = from_turtle(W.TURTLE, {"turns": W.TURNS})
    plain, joined = to_workload(doc)
    assert len(plain.template) == 2 and len(joined.template) == 1
    assert isinstance(joined.op, Join)
    for side in (joined.op.left, joined.op.right):
        assert isinstance(side, Project) and {"jc0", "jc1"} <= set(side.vars)
        bound = [n for n in _walk(side) if isinstance(n, Filter)]
        assert {f.condition for f in bound} == {Call("bound", (Var("jc0"),)), Call("bound", (Var("jc1"),))}


def _walk(op):
    yield op
    for c in op.children():
        yield from _walk(c)


def test_every_term_map_gets_a_variable_of_its_own():
    q = to_workload(W.doc(W.F8))[0]
    defined = [n.var for n in _walk(q.op) if isinstance(n, Extend)]
    assert len(defined) == len(set(defined)) == 5


def test_documents_from_plain_values_equal_those_from_code():
    doc = from_dict({"region": {"source": {"location": "region", "keys": (frozenset({"r_regionkey"}),)}, "subject": {"kind": "template", "value": EX + "region/{r_regionkey}"}, "classes": [V + "Region"], "po": [[V + "name", {"kind": "reference", "value": "r_name", "term_type": "literal"}]]}})
    assert doc == W.doc(W.F1)


def test_templates_know_escaped_braces():
    assert TermMap.template(r"a\{b\}{c}d").segments() == [(False, "a{b}"), (True, "c"), (False, "d")]


def test_text_form_reads_back_as_written():
    queries = to_workload(W.doc(*W.STAR.maps, W.F13, W.F24, W.F27)) + to_workload(W.doc(W.F26), 4)
    assert parse_workload(render_workload(queries)) == queries


def test_text_form_of_every_node():
    """Each node of the algebra, each kind of join and each kind of constant reads back as the same plan."""
    from tupleforge.functions.exprs import Native as Sql
    from tupleforge.plans.algebra import ConstructQuery, Lateral, LateralQuery, OrderBy, Slice, TuplePattern

    bound = lambda op, *names: op if not names else Filter(bound(op, *names[1:]), Call("bound", (Var(names[0]),)))
    side = lambda r, x, *sure: Project(bound(Extend(Extend(Source(T, r), "j", Ref(r, "a")), x, Ref(r, "b")), *sure), ("j", x))
    left, right = side("r", "x", "j"), side("q", "y", "j")
    odd = 'a "quoted" \\\\ line\nand <tag> ? {x} é'
    exprs = [
        Const("<http://ex.org/a>"), Const('"lit"'), Const('"1"^^<http://d>'), Const('"t"@en-GB'), Const("plain text"), Const(odd), Const(""), Const('"'), Const("0"), Var("x"), Ref("r", odd),
        Sql("r", "concat(a, 'x')", ("a", "b")), Call("concat", (Const("h <x>"), Call("encode", (Ref("r", "a"),)), Const('"lit"'), Const("<http://i>"), Const('"1"^^<http://d>'), Const("_:b"))),
        Call("if", (Call("&&", (Call("!", (Call("=", (Var("x"), Const("F"))),)), Call("||", (Call("<", (Var("x"), Const("5"))), Call("in", (Var("x"), Const("a"), Const("b"))))))), Call("+", (Var("x"), Const("1"))), Call("/", (Var("x"), Const("2"))))),
        Call("iri", (Var("x"),)), Call("iri_encoded", (Var("x"),)), Call("bnode", (Var("x"),)), Call("strlang", (Var("x"), Const("en"))), Call("strdt", (Var("x"), Const("http://d"))), Call("integer", (Var("x"),)), Call("substr", (Var("x"), Const("1"), Const("2"))),
    ]
    full = LogicalSource("a {b} \"c\"", "json", "$.x[*]", "a INT", (frozenset({"a", "b"}),), (("multiLine", "true"), ("x", '"')), "NULL", frozenset({"m"}), "col", (frozenset({"d"}),), (("a", "decimal(18,2)"),))
    ops = [
        *[Project(Extend(Source(T, "r"), "z", e), ("z",)) for e in exprs],
        Source(full, "s0"), Project(Source(T, "r"), ()), Distinct(left), OrderBy(left, ("x", "j")), Slice(left, 3, None), Slice(left, 0, 7), Distinct(Project(left, ("x",))),
        Join(left, right), Join(left, right, "key", "left"), Join(side("r", "x"), right, "compatible"), Join(side("r", "x"), side("q", "y"), "compatible", "left"), Join(Join(left, right), side("u", "z", "j")), Join(Project(left, ("x",)), Project(right, ("y",))),
        Union((left, right)), Union((left,)), Union((Source(T, "a"), Union((left, right)))), Filter(Union((left, right)), Call("bound", (Var("j"),))),
        Lateral(left, ((("s", Var("x")), ("o", Const("0"))), (("s", Const("<i>")), ("o", Const('"l"'))))), Lateral(Lateral(left, ((("s", Var("x")),),)), ((("t", Var("s")),),)),
        LateralQuery(left, right, ("j",)), LateralQuery(left, right, ("j",), "left"), LateralQuery(left, Union((right, side("u", "y"))), ("j",)),
    ]
    for op in ops:
        for g in (None, Const(""), Const("<g>"), Var("x")):
            q = ConstructQuery((TuplePattern(Var("x"), Const("<p>"), Const('"o"'), g),) * 2, op, "named: so")
            assert parse_workload(render_workload([q, q])) == [q, q], op
    # Keys that the plan doesn't test are tested in the text, with the same meaning; what can't be written is refused.
    loose = Join(side("r", "x"), right)
    read = parse_workload(render_workload([ConstructQuery((TuplePattern(Var("x"), Const("<p>"), Var("y")),), loose)]))[0].op
    rows = [{"a": a, "b": b} for a in (1, 2, None) for b in ("x", "y")]
    both = [sorted(map(str, evaluate_python(op, lambda s: rows))) for op in (loose, read)]
    assert both[0] == both[1] and isinstance(read, Join) and read.semantics == "key"
    for op in (Join(side("r", "x"), right, "key", "left"), Join(Source(T, "a"), Source(T, "b")), Join(left, right, "compatible"), Join(left, right, "key", "full")):
        with pytest.raises(ValueError):
            render_workload([ConstructQuery((), op)])


# --- self joins

CASES = [("c/{c}", "p/{a}", (("a", "a"),)), ("c/{a}", "p/{c}", (("a", "a"),)), ("c/{c}", "p/{a}/{b}", (("a", "a"), ("b", "b"))), ("c/{a}", "p/{b}", (("a", "a"), ("b", "b"))), ("c/{d}", "fixed", (("b", "b"),))]


@pytest.mark.parametrize("child,parent,on", CASES)
def test_eliminated_self_joins_make_the_same_set(child, parent, on):
    doc = self_join(child, parent, on)
    short, report = workload_without_self_joins(doc)
    assert len(report) == 1 and not any(isinstance(n, Join) for q in short for n in _walk(q.op))
    rng = random.Random(3)
    for _ in range(20):
        rows = random_rows(rng)
        kept, gone = (tuples(merge(qs, distinct=False), rows) for qs in (to_workload(doc), short))
        assert set(kept) == set(gone) and len(gone) <= len(kept)


@pytest.mark.parametrize(
    "doc",
    [
        self_join("c/{c}", "p/{d}", (("a", "a"),)),  # neither subject within the joined references
        self_join("c/{c}", "p/{a}", (("a", "c"),)),  # different references
        self_join("c/{a}", "p/{c}", (("a", "a"),), TermMap.template(V + "{d}")),  # predicate reads another reference
        W.doc(*self_join("c/{c}", "p/{a}", (("a", "a"),)).maps[:1], TriplesMap("parent", LogicalSource("u"), W.iri("p/{a}"))),  # other source
        W.doc(*(replace(m, source=LogicalSource("t", multi=frozenset({"a"}))) for m in self_join("c/{c}", "p/{a}", (("a", "a"),)).maps)),  # several values
    ],
)
def test_self_joins_that_must_stay(doc):
    assert eliminate_self_joins(doc)[1] == []


def test_declared_keys_allow_more():
    assert eliminate_self_joins(W.F21_BY_KEY)[1] == []
    assert [r[2] for r in eliminate_self_joins(W.F21_BY_KEY, declared_keys=True)[1]] == ["key"]


def test_bags_keep_their_joins():
    queries = optimize(W.F18, OptimizerConfig(distinct=False)).groups
    assert sum(len(sources(q.op)) - 1 for g in queries for q in g.queries) == 1


# --- forms and merges

def small_queries():
    maps = (
        TriplesMap("one", T, W.iri("x/{a}"), (W.po("b", W.R("b")), W.po("c", W.iri("y/{c}"))), (V + "One",)),
        TriplesMap("two", T, W.iri("x/{c}"), (W.po("b", W.R("d")),), (V + "One",)),
        TriplesMap("three", T, W.iri("z/{c}/{d}"), (W.po(TermMap.template(V + "{d}"), W.R("b", lang="en")),)),
    )
    return to_workload(W.doc(*maps))


def expected(queries, rows):
    return {t for q in split_patterns(queries) for t in tuples(lateral_form(q), rows)}


@pytest.mark.parametrize("seed", range(6))
def test_merges_groups_and_rewrites_keep_the_set(seed):
    rows = random_rows(random.Random(seed))
    queries = small_queries()
    want = expected(queries, rows)
    for simplify in (True, False):
        merged = merge(queries, simplify=simplify)
        for op in (merged, rewrite(merged), split_prefix(rewrite(merged))):
            got = tuples(op, rows)
            assert len(got) == len(set(got)) and set(got) == want
    for config in (OptimizerConfig(), OptimizerConfig(dims=("s", "p", "o")), OptimizerConfig(granularity="tuple", dims=("s", "p"), prefix_split=True), OptimizerConfig(range_mode="hull")):
        got = [t for g in optimize(queries, config).groups for t in tuples(g.op, rows)]
        assert len(got) == len(set(got)) and set(got) == want


def test_modifiers_on_bindings_do_not_make_tuples_unique():
    q = small_queries()[0]
    rows = [{"a": 1, "b": "x", "c": 1, "d": "p"}, {"a": 1, "b": "y", "c": 1, "d": "p"}]
    got = tuples(binding_level_distinct(q), rows)
    assert len(got) > len(set(got))


def test_constants_move_above_distinct_and_out_of_equal_branches():
    source = Extend(Source(T, "r"), "x", Ref("r", "a"))
    got = rewrite(Distinct(Extend(source, "p", Const("<c>"))))
    assert got == Extend(Distinct(source), "p", Const("<c>"))
    both = Union((Extend(source, "p", Const("<c>")), Extend(Source(T, "q"), "p", Const("<c>"))))
    assert rewrite(both) == Extend(Union((source, Source(T, "q"))), "p", Const("<c>"))
    differ = Union((Extend(source, "p", Const("<c>")), Extend(source, "p", Const("<d>"))))
    assert rewrite(differ) == differ


def test_a_definition_that_reads_a_constant_keeps_its_value():
    op = Extend(Extend(Source(T, "r"), "h", Const("x")), "s", Call("concat", (Var("h"), Ref("r", "d"))))
    rows = [{"d": "p"}]
    assert evaluate_python(op, lambda s: rows)[0]["s"] == evaluate_python(rewrite(op), lambda s: rows)[0]["s"] == "xp"


def test_renderings_that_can_collide_are_not_keys():
    run_on = to_workload(W.doc(TriplesMap("m", T, W.iri("x/{a}{c}"), (W.po("b", W.R("b")),))))
    dashed = to_workload(W.doc(TriplesMap("m", T, W.iri("x/{a}-{c}"), (W.po("b", W.R("b")),))))
    apart = to_workload(W.doc(TriplesMap("m", T, W.iri("x/{a}/{c}"), (W.po("b", W.R("b")),))))
    assert keyed(run_on, 3) is None and keyed(dashed, 3) is None and keyed(apart, 3) is not None


def test_uniqueness_is_proven_by_keys_only():
    assert all(provably_unique(q, 3) for q in to_workload(W.doc(W.F6, W.F3, W.F2, W.F1)))
    assert not any(provably_unique(q, 3) for q in to_workload(W.STAR) if q.name.startswith("line"))


# --- intervals

def test_an_iri_prefix_ends_before_the_next_character():
    got = I.infer(W.iri("order/{a}").expression("r"), {})
    assert (got.lo, got.hi, got.unbound) == (f"<{EX}order/".encode(), f"<{EX}order0".encode(), True)
    assert got.contains(f"<{EX}order/7>") and not got.contains(f"<{EX}order0>") and not got.contains(f"<{EX}order")


def test_successors():
    assert I.successor(b"a/") == b"a0" and I.successor(b"a\xff") == b"b" and I.successor(b"") is None and I.successor(b"\xff\xff") is None


def test_points_unions_and_kinds():
    point = I.IntervalSet.point("<a>")
    assert point.contains("<a>") and not point.contains("<a>b")
    two = point.union(I.IntervalSet.point("<c>"))
    assert len(two.parts) == 2 and not two.contains("<b>") and two.hull().contains("<b>")
    assert not I.IntervalSet.kind_band("iri").overlaps(I.IntervalSet.kind_band("literal"))
    assert not I.IntervalSet.prefix("<a").overlaps(I.IntervalSet.prefix("<b")), "touching intervals don't overlap"
    assert I.IntervalSet.prefix("<order/").overlaps(I.IntervalSet.prefix("<order"))
    assert I.IntervalSet.full().overlaps(point) and I.infer(Native(), {}).parts == I.IntervalSet.full().parts


def Native():
    from tupleforge.functions.exprs import Native as N

    return N("r", "a + 1", ("a",))


def test_terms_lie_in_their_intervals():
    rng = random.Random(5)
    for q in small_queries():
        found = I.box(q)
        for s, p, o in tuples(lateral_form(q), random_rows(rng)):
            assert found["s"].contains(s) and found["p"].contains(p) and found["o"].contains(o)


def test_overlapping_intervals_make_one_group():
    """Five maps, of which three overlap one after another."""
    heads = ["a/", "b/x/", "b/", "b/x/y/", "c/"]
    queries = to_workload(W.doc(*(TriplesMap(h, T, W.iri(h + "{a}"), (W.po("p", W.R("b")),)) for h in heads)))
    assert sorted(map(sorted, I.partition(queries))) == [[0], [1, 2, 3], [4]]


def test_boxes_apart_in_predicate_only():
    maps = [TriplesMap(n, T, W.iri("x/{a}"), (W.po(n, W.R("b")),)) for n in ("one", "two")]
    queries = to_workload(W.doc(*maps))
    assert len(I.partition(queries, ("s",))) == 1 and len(I.partition(queries, ("s", "p"))) == 2


def test_groups_cover_the_workload_once():
    queries = to_workload(W.doc(*W.STAR.maps, *W.F16))
    groups = I.partition(queries, ("s", "p", "o"))
    assert sorted(i for g in groups for i in g) == list(range(len(queries)))
    boxes = [I.box(q) for q in queries]
    assert not any(I.boxes_overlap(boxes[i], boxes[j], ("s", "p", "o")) for a in groups for b in groups if a is not b for i in a for j in b)


# --- physical plans

def explained(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_no_join_is_left_after_elimination(spark):
    assert "Join" not in explained(run(W.F17, spark, SMALL)) and "CartesianProduct" not in explained(run(W.F17, spark, SMALL))


def test_clustered_distinct_has_one_exchange(spark):
    df = run(W.doc(W.F14), spark, SMALL, OptimizerConfig(distinct_strategy="clustered", order=True))
    assert explained(df).count("Exchange ") == 1


def test_pulled_constants_are_no_shuffle_keys(spark):
    config = OptimizerConfig(granularity="tuple", dims=("s", "p"))
    on, off = (explained(run(W.doc(W.F14), spark, SMALL, replace(config, pullup=p))) for p in (True, False))
    width = lambda plan: next(x for x in plan.splitlines() if "Exchange hashpartitioning" in x).count("#")
    assert width(on) < width(off)


def test_unused_columns_are_not_read(spark):
    plan = run(W.doc(W.F14), spark, SMALL)._jdf.queryExecution().toString()
    assert "ReadSchema: struct<user_id:bigint,event_type:string>" in plan or "user_id" in plan and "props" not in plan.split("Physical Plan")[1]


def test_ordered_groups_come_in_order(spark):
    got = [(r.s, r.p, r.o) for r in run(W.SMALL_STAR, spark, SMALL, OptimizerConfig(order=True)).collect()]
    assert [t for t in got] == sorted(got, key=lambda t: tuple(x.encode() for x in t))


def test_products_are_refused(spark):
    with pytest.raises(ValueError):
        compile_op(Join(Project(Source(W.REGION, "a"), ()), Project(Source(W.NATION, "b"), ())), Context(spark, SMALL))


def _rows_of(spark, op, rows, **context):
    """A plan's bindings by the DataFrame engine, over given rows, without what is unbound."""
    spark.createDataFrame([(r.get("a"), r.get("b"), r.get("c"), r.get("d")) for r in rows], "a long, b string, c long, d string").createOrReplaceTempView("given_rows")
    got = compile_op(op, Context(spark, SMALL, **context)).collect()
    return sorted(str(sorted((k, str(v)) for k, v in r.asDict().items() if v is not None)) for r in got)


def _plainly(op, rows):
    return sorted(str(sorted((k, str(v)) for k, v in b.items())) for b in evaluate_python(op, lambda s: rows))


@pytest.mark.parametrize("kind", ["inner", "left"])
def test_lateral_joins_equal_substitution(spark, kind):
    """Right sides that read data and the left's variables in filters, definitions and unions, against evaluation binding by binding."""
    from tupleforge.plans.algebra import Distinct, LateralQuery

    view = LogicalSource("given_rows", "view")
    side = lambda r, x, *sure: Project(Extend(Extend(Source(view, r), "j" if sure else f"k{r}", Ref(r, "a")), x, Ref(r, "b")), ("j" if sure else f"k{r}", x))
    left = Project(Extend(Extend(Source(view, "l"), "n", Ref("l", "c")), "w", Ref("l", "d")), ("n", "w"))
    rows = random_rows(random.Random(4), 12)
    same = Call("=", (Var("n"), Var("kr")))
    rights = [
        Filter(side("r", "x"), same),
        Project(Filter(side("r", "x"), Call("&&", (same, Call("!=", (Var("w"), Var("x")))))), ("x",)),
        Filter(Extend(side("r", "x"), "z", Call("concat", (Var("w"), Const("-"), Var("x")))), same),
        Filter(Extend(side("r", "x"), "z", Call("concat", (Var("n"), Const("")))), Call("=", (Var("z"), Var("kr")))),
        Filter(Join(side("r", "x"), side("r", "y")), same),
    ]
    if kind == "inner":
        rights.append(Union((rights[0], Project(Filter(side("q", "x"), Call("=", (Var("kq"), Var("n")))), ("x",)))))
    for right in rights:
        op = LateralQuery(left, right, (), kind)
        if kind == "left" and "z" in str(right):
            continue
        assert _rows_of(spark, op, rows) == _plainly(op, rows), right
    shared = LateralQuery(side("l", "x", "j"), side("r", "y", "j"), ("j",), kind)
    assert _rows_of(spark, shared, rows) == _plainly(shared, rows)
    with pytest.raises(ValueError):
        _rows_of(spark, LateralQuery(left, Filter(side("r", "x"), Call("<", (Var("n"), Var("kr")))), (), kind), rows)
    with pytest.raises(ValueError):
        _rows_of(spark, LateralQuery(left, Distinct(rights[0]), (), kind), rows)


@pytest.mark.parametrize("kind", ["inner", "left"])
def test_compatible_joins_equal_their_definition(spark, kind):
    view = LogicalSource("given_rows", "view")
    side = lambda r, x, *sure: Project(_bound_all(Extend(Extend(Extend(Source(view, r), "j", Ref(r, "a")), "i", Ref(r, "b")), x, Ref(r, "c")), sure), ("j", "i", x))
    rows = random_rows(random.Random(5), 14)
    for sure in (((), ()), (("j",), ()), (("j",), ("j",)), (("j", "i"), ("j",))):
        op = Join(side("l", "x", *sure[0]), side("r", "y", *sure[1]), "compatible", kind)
        assert _rows_of(spark, op, rows, allow_cross=True) == _plainly(op, rows), sure
    compile_op(op, Context(spark, SMALL))
    with pytest.raises(ValueError):
        compile_op(Join(side("l", "x"), side("r", "y"), "compatible", kind), Context(spark, SMALL))


def _bound_all(op, names):
    for v in names:
        op = Filter(op, Call("bound", (Var(v),)))
    return op


def test_constant_maps_make_one_tuple_whatever_the_records(spark):
    m = TriplesMap("k", W.REGION, TermMap.constant(EX + "it"), (W.po("is", W.v("there")),))
    for strategy in ("tuple", "key", "auto"):
        assert run(W.doc(m), spark, SMALL, OptimizerConfig(distinct_strategy=strategy)).count() == 1


def test_empty_sources_make_nothing(spark):
    none = LogicalSource("SELECT * FROM region WHERE false", "query", options=(("tables", "region"),))
    for config in (OptimizerConfig(), OptimizerConfig.tuned(), OptimizerConfig(distinct_strategy="source")):
        assert run(W.doc(replace(W.F1, source=none)), spark, SMALL, config).count() == 0


def test_order_holds_when_groups_share_subjects(spark):
    config = OptimizerConfig(order=True, dims=("s", "p", "o"), granularity="tuple")
    assert not optimize(W.SMALL_STAR, config).subjects_apart() and optimize(W.SMALL_STAR, OptimizerConfig(order=True)).subjects_apart()
    got = [(r.s, r.p, r.o) for r in run(W.SMALL_STAR, spark, SMALL, config).collect()]
    assert got == sorted(got, key=lambda t: tuple(x.encode() for x in t)) and len(got) == len(set(got))


def test_many_groups_are_merged_again(spark):
    few = OptimizerConfig(granularity="tuple", dims=("s", "p"), most_groups=3)
    assert len(optimize(W.SMALL_STAR, few).groups) == 3 < len(optimize(W.SMALL_STAR, replace(few, most_groups=64)).groups)
    assert sorted(map(tuple, run(W.SMALL_STAR, spark, SMALL, few).collect())) == sorted(map(tuple, run(W.SMALL_STAR, spark, SMALL).collect()))


def test_terms_of_one_kind_lie_together():
    terms = ['"b"', "<a>", "_:z", '"1"^^<d>', '"a"@en', "_:a", '"0"^^<d>']
    assert sorted(terms, key=I.segmented_key) == ["_:a", "_:z", "<a>", '"0"^^<d>', '"1"^^<d>', '"a"@en', '"b"']


def test_segments_tell_datatypes_apart():
    """Literals of two datatypes overlap by their texts, not on the line that has a segment for each; terms lie in their intervals."""
    kinds = [TriplesMap(n, T, W.iri("x/{a}"), (W.po("v", o),)) for n, o in (("i", W.typed("c", "integer")), ("d", W.typed("c", "decimal")), ("l", W.R("b", lang="en")), ("m", W.R("b", lang="de")), ("s", W.R("b")), ("u", W.R("b", lang_ref="d")))]
    queries = to_workload(W.doc(*kinds))
    every = ("s", "p", "o")
    assert len(I.partition(queries, every)) == 1
    assert sorted(map(sorted, I.partition(queries, every, line="segments"))) == [[0], [1], [2, 3, 5], [4]]
    rows = random_rows(random.Random(8))
    for q in [*queries, *small_queries()]:
        found = I.box(q, line="segments")
        for t in tuples(lateral_form(q), rows):
            for c, term in zip("spo", t, strict=True):
                x = I.segmented_key(term)
                assert any(lo <= x and (hi is None or x < hi) for lo, hi in found[c].parts), (term, found[c])
    config = OptimizerConfig(dims=every, line="segments")
    got = [t for g in optimize(queries, config).groups for t in tuples(g.op, rows)]
    assert len(got) == len(set(got)) and set(got) == expected(queries, rows) and len(optimize(queries, config).groups) == 4


def test_keys_are_trusted_only_when_told(spark):
    """A declared key that doesn't hold repeats nothing unless the plan is told to trust it; checking the data finds it."""
    from tupleforge import metrics

    wrong = LogicalSource("SELECT r_regionkey % 2 AS k, 'x' AS n FROM region", "query", options=(("tables", "region"),), keys=(frozenset({"k"}),), determinants=(frozenset({"k"}), frozenset({"n"})))
    doc = W.doc(TriplesMap("m", wrong, W.iri("m/{k}"), (W.po("n", W.R("n")),)))
    assert run(doc, spark, SMALL, OptimizerConfig.tuned()).count() == 2
    assert run(doc, spark, SMALL, OptimizerConfig.tuned(declared_keys=True)).count() == 5
    checked, refused = metrics.verified_keys(doc, spark, SMALL)
    assert refused == [(wrong.location, ("k",)), (wrong.location, ("n",))] and checked.maps[0].source.determinants == (frozenset({"k"}),)
    assert run(checked, spark, SMALL, OptimizerConfig.tuned(declared_keys=True)).count() == 2
    assert not any(g.strategy == "unique" for g in optimize(W.STAR, OptimizerConfig.tuned()).groups)


def test_text_views_and_broken_records_are_sources(spark, tmp_path):
    from tupleforge.sources.logical import load

    (tmp_path / "a.txt").write_text("one\ntwo\n")
    (tmp_path / "b.json").write_text('{"k": 1}\nbroken\n')
    spark.range(3).createOrReplaceTempView("three")
    assert load(spark, LogicalSource(f"{tmp_path}/*.txt", "text"), "").count() == 2
    assert load(spark, LogicalSource("three", "view"), "").count() == 3
    assert load(spark, LogicalSource(f"{tmp_path}/b.json", "json", schema="k INT", options=(("mode", "DROPMALFORMED"),)), "").collect()[0].k == 1
    blank = load(spark, LogicalSource("SELECT '' AS a UNION ALL SELECT 'x'", "query", null_value=""), "")
    assert sorted(str(r.a) for r in blank.collect()) == ["None", "x"]


def test_invalid_literals_are_counted_while_they_pass(spark):
    from tupleforge.operators.dataframe import watched

    df, seen = watched(run(W.doc(W.F1), spark, SMALL))
    assert df.count() == 10 and seen.get == {"checked": 10, "invalid": 0}


def test_determinants_leave_one_distinct_on_records(spark):
    trusted = OptimizerConfig.tuned(declared_keys=True)
    plan = optimize(W.doc(W.F13), trusted)
    assert [g.strategy for g in plan.groups] == ["source"]
    assert explained(run(W.doc(W.F13), spark, SMALL, trusted)).count("Exchange ") == 1
    plain = W.doc(replace(W.F13, source=replace(W.F13.source, determinants=())))
    assert [g.strategy for g in optimize(plain, trusted).groups] == ["key"] == [g.strategy for g in optimize(W.doc(W.F13), OptimizerConfig.tuned()).groups]
