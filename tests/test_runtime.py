"""Terms, sinks, streams, metrics and the command line."""

import random
import string

from pyspark.sql import functions as F

from tests.conftest import SMALL
from tupleforge import metrics
from tupleforge import workloads as W
from tupleforge.__main__ import main
from tupleforge.functions import terms
from tupleforge.functions.exprs import Call, Const, Ref, Var
from tupleforge.operators import baselines
from tupleforge.operators.dataframe import validated
from tupleforge.operators.run import run
from tupleforge.plans import algebra as A
from tupleforge.plans.mapping import from_turtle
from tupleforge.plans.optimize import OptimizerConfig
from tupleforge.plans.sparqltext import render_workload
from tupleforge.plans.translate import to_workload
from tupleforge.sources import sinks
from tupleforge.streaming import generate as G


def test_rendering_equals_its_python_form(spark):
    rng = random.Random(1)
    alphabet = string.printable + "äß€𝄞~*+%"
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 12))) for _ in range(200)] + [None, ""]
    df = spark.createDataFrame([(t,) for t in texts], "x string")
    x = F.col("x")
    rows = df.select("x", terms.percent_encode(x).alias("e"), terms.escape(x).alias("q"), terms.iri(x).alias("i"), terms.bnode(x).alias("b"), terms.lexical(terms.literal(x)).alias("back")).collect()
    for r in rows:
        if r.x is None:
            assert (r.e, r.q, r.i, r.b, r.back) == (None,) * 5
        else:
            assert r.e == terms.py_encode(r.x) and r.q == terms.py_escape(r.x) and r.i == terms.py_iri(r.x) and r.b == f"_:{terms.py_label(r.x)}" and r.back == r.x


def test_labels_tell_texts_apart():
    texts = ["a b", "a_20b", "a%20b", "a~b", "a_7Eb", "a.b"]
    assert len(set(map(terms.py_label, texts))) == len(texts)


def test_nquads_survive_writing(spark, tmp_path):
    odd = spark.createDataFrame([("<a>", "<b>", '"x y \\" . <z>"', ""), ("_:b1", "<b>", '"t"@en', "<g>"), ("<a>", "<b>", '"1"^^<d>', "<g>"), ("<a>", "<b>", "_:o", ""), ("<a>", "<b>", '"' + "long\\n" * 5000 + '"', "")], "s string, p string, o string, g string")
    sinks.write_ntriples(odd, f"file://{tmp_path}/q")
    assert sorted(map(tuple, sinks.read_nquads(spark, f"file://{tmp_path}/q").collect())) == sorted(map(tuple, odd.collect()))


def test_invalid_literals_are_flagged_or_dropped(spark):
    x = "http://www.w3.org/2001/XMLSchema#"
    df = spark.createDataFrame([("<a>", "<b>", o) for o in (f'"1"^^<{x}integer>', f'"one"^^<{x}integer>', f'"1.5"^^<{x}decimal>', f'"x"^^<{x}double>', '"plain"', "<i>")], "s string, p string, o string")
    assert [r.valid for r in validated(df).collect()] == [True, False, True, False, True, True]
    assert validated(df, "drop").count() == 4 and validated(df, "off").count() == 6


def test_output_does_not_depend_on_partitions(spark):
    before = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        found = []
        for n in ("1", "7"):
            spark.conf.set("spark.sql.shuffle.partitions", n)
            found.append(sorted(map(tuple, run(W.SMALL_STAR, spark, SMALL, OptimizerConfig.tuned()).collect())))
        assert found[0] == found[1]
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_measures(spark):
    df = spark.createDataFrame([("a",), ("a",), ("b",)], "x string")
    assert tuple(metrics.tuple_counts(df).first()) == (3, 2, 0.333333)
    assert metrics.result_difference(df, df.distinct()) == 0 and metrics.result_difference(df, df.filter("x = 'a'")) == 1
    assert metrics.compute_keys(df, [("x",)]) == {("x",): False}
    assert abs(metrics.log_log_slope([1, 10, 100], [2, 20, 200]) - 1) < 1e-9
    assert metrics.resources(lambda: df.count())["peak_mb"] > 0


def test_fewer_bytes_are_shuffled_by_keys(spark):
    doc = W.doc(W.F15)
    used = [metrics.shuffle_bytes(spark, lambda c=c: sinks.run_without_output(run(doc, spark, SMALL, OptimizerConfig(distinct_strategy=c, pullup=False)))) for c in ("tuple", "key")]
    assert 0 < used[1] < used[0]


def test_bytes_are_counted_after_any_number_of_stages(spark):
    """More stages than the status store keeps have run before; an action with more than it keeps is refused."""
    import pytest

    for _ in range(1500):
        spark.sparkContext._jsc.parallelize(spark.sparkContext._jvm.java.util.ArrayList(), 1).count()
    run_it = lambda: sinks.run_without_output(run(W.doc(W.F15), spark, SMALL))
    first, again = (metrics.stage_totals(spark, run_it) for _ in range(2))
    assert first["shuffle_bytes"] > 0 and abs(first["shuffle_bytes"] - again["shuffle_bytes"]) < 0.01 * first["shuffle_bytes"]
    assert first["stages"] > 0 and first["input_bytes"] > 0 and first["disk_spilled"] == 0
    with pytest.raises(RuntimeError):
        metrics.stage_totals(spark, lambda: [spark.sparkContext._jsc.parallelize(spark.sparkContext._jvm.java.util.ArrayList(), 1).count() for _ in range(1200)])


def test_rows_into_distinct_are_counted(spark):
    df = spark.createDataFrame([(i % 7, str(i % 3)) for i in range(100)], "a long, b string").repartition(3)
    assert metrics.distinct_input_rows(df.distinct()) == 100 and metrics.distinct_input_rows(df.filter("a < 3").distinct()) == 44
    assert metrics.distinct_input_rows(df.filter("a < 3")) == 0 and metrics.distinct_input_rows(df.distinct().union(df.filter("a >= 0").distinct())) == 200 and metrics.distinct_input_rows(df.distinct().union(df.distinct())) == 100, "an exchange that is used again is fed once"


def test_late_rows_are_dropped_and_upserts_add_once(spark, tmp_path):
    folder = f"{tmp_path}/in"
    row = lambda t, u: (u, t)
    rows = [[row("2024-01-01 00:00:00", 1), row("2024-01-01 00:10:00", 2)], [row("2024-01-01 12:00:00", 3)], [row("2024-01-01 12:00:05", 3)], [row("2024-01-01 00:00:30", 4), row("2024-01-01 12:00:10", 3)]]
    for i, own in enumerate(rows):
        df = spark.createDataFrame(own, "user_id long, at string").select("user_id", F.to_timestamp("at").alias("ts"), F.lit("x").alias("event_type"))
        df.coalesce(1).write.mode("append").parquet(f"{folder}/p{i}")
    schema = spark.read.parquet(f"{folder}/p0").schema
    import glob
    import os
    import shutil

    flat = f"{tmp_path}/flat"
    os.makedirs(flat)
    for i in range(4):
        shutil.copy(glob.glob(f"{folder}/p{i}/*.parquet")[0], f"{flat}/{i}.parquet")
        os.utime(f"{flat}/{i}.parquet", (1_700_000_000 + i, 1_700_000_000 + i))
    stream = G.generate(G.read_stream(spark, f"file://{flat}", schema, files_per_trigger=1), W.F14, ("ts",))
    unique = G.unique_within(stream, "ts", "1 hour").select("s", "p", "o")
    got = [r.s for r in G.run_to_table(unique, f"file://{tmp_path}/out").collect()]
    assert sorted(got) == [f"<http://ex.org/customer/{i}>" for i in (1, 2, 3)], "user 4 came too late, user 3 came twice"
    start = G.upsert(f"file://{tmp_path}/graph", f"file://{tmp_path}/state")
    start(stream.select("s", "p", "o")).awaitTermination()
    assert spark.read.parquet(f"file://{tmp_path}/graph").count() == 4


def test_changes_are_told_across_batches(spark, tmp_path):
    """The state of a key outlives a batch: only what differs from the last object of all batches before comes out."""
    rows = [[(1, "a", 0), (1, "a", 1), (2, "x", 2)], [(1, "a", 3), (1, "b", 4)], [(1, "b", 5), (2, "x", 6), (1, "a", 7)]]
    for i, own in enumerate(rows):
        df = spark.createDataFrame(own, "user_id long, event_type string, at long").select("user_id", "event_type", F.timestamp_seconds("at").alias("ts"))
        df.coalesce(1).write.parquet(f"file://{tmp_path}/in/{i}")
    schema = spark.read.parquet(f"file://{tmp_path}/in/0").schema
    found = []
    for i in range(3):
        stream = G.generate(G.read_stream(spark, f"file://{tmp_path}/in/[0-{i}]", schema), W.F14, ("ts",))
        found = [(r.s[-2], r.o, r.before) for r in G.run_to_table(G.changes(stream, "ts").select("s", "o", "before"), f"file://{tmp_path}/run{i}").orderBy("s").collect()]
    assert sorted(found, key=str) == sorted([("1", '"a"', None), ("1", '"b"', '"a"'), ("1", '"a"', '"b"'), ("2", '"x"', None)], key=str)


def test_streams_join_tables_only(spark, tmp_path):
    import pytest

    from tupleforge.plans.mapping import RefObject, TriplesMap
    from tupleforge.sources.logical import LogicalSource

    events = LogicalSource("events")
    path = f"file://{tmp_path}/events"
    spark.read.parquet(f"{SMALL}/events.parquet").write.parquet(path)
    stream = G.read_stream(spark, path, spark.read.parquet(path).schema)
    other = TriplesMap("other", LogicalSource("events", iterator=None, multi=frozenset({"x"})), W.iri("other/{value}"))
    twice = W.doc(TriplesMap("event", events, W.iri("event/{event_id}"), (W.po("like", RefObject("other", (("user_id", "event_id"),))),)), other)
    with pytest.raises(ValueError):
        G.generate_document(twice, {events: stream, other.source: stream}, spark, SMALL)


def test_places_and_last_values_do_not_depend_on_skew(spark):
    from tupleforge.operators import ranking

    rng = random.Random(6)
    rows = [("hot" if rng.random() < 0.5 else f"k{rng.randrange(5)}", rng.randrange(40), i) for i in range(400)]
    df = spark.createDataFrame(rows, "k string, x int, i int").repartition(5)
    placed = sorted((r.k, r.x, r.i, r.place) for r in ranking.global_rank(df, ["k", "x", "i"]).collect())
    assert [p[3] for p in placed] == list(range(1, 401))
    ids = {(r.k, r.x): r.id for r in ranking.dense_ids(df, "k", "x").collect()}
    for k in {r[0] for r in rows}:
        order = sorted({x for key, x, _ in rows if key == k})
        assert [ids[k, x] for x in order] == list(range(1, len(order) + 1))
    at = lambda name: F.timestamp_seconds(F.col("x").cast("long") * 1_000_000).alias(name)
    left = df.filter("i % 3 = 0").select("k", at("t"), "i")
    right = df.filter("i % 3 = 1").select("k", at("t"), F.col("i").cast("long").alias("v"))
    got = {r.i: r.v for r in ranking.asof_join(left, right, "k", "t", "v").collect()}
    for k, x, i in rows:
        if i % 3 == 0:
            before = [(xx, v) for kk, xx, v in rows if v % 3 == 1 and kk == k and xx <= x]
            assert got.get(i) == (max(before)[1] if before else None)


def test_iterators_are_read_step_by_step():
    from tupleforge.sources.logical import steps_of

    assert steps_of("$") == [] and steps_of("$[*]") == ["*"] and steps_of("$.a.b[*].c") == ["a", "b", "*", "c"] and steps_of("$['a b'][*]") == ["a b", "*"]
    assert steps_of("$.items[*]") == ["items", "*"] and steps_of("embedding") == ["embedding"] and steps_of("/rs/r") == ["rs", "r"] and steps_of("//r") == ["r"]


def test_records_inside_of_records(spark, tmp_path):
    from tupleforge.sources.logical import LogicalSource, load

    (tmp_path / "d.json").write_text('{"a": {"n": 7, "b": [{"c": {"v": 1.50, "w": [1, 2]}}, {"c": {"v": 2, "w": []}}, {"c": null}]}, "k": "x"}')
    many = (("multiLine", "true"),)
    rows = lambda iterator, *names: [tuple(r[n] for n in names) for r in load(spark, LogicalSource(f"{tmp_path}/d.json", "json", iterator, options=many), "").collect()]
    assert rows(None, "k", "a.n") == [("x", "7")]
    assert rows("$.a.b[*].c", "k", "v", "pos") == [("x", "1.50", 0), ("x", "2", 1), ("x", None, 2)]
    assert rows("$.a.b[*].c.w[*]", "item") == [("1",), ("2",)]
    (tmp_path / "d.xml").write_text('<l><r id="1"><n lang="en">one</n></r><r id="2"><n lang="de">zwei</n><m><x>3</x></m></r></l>')
    found = load(spark, LogicalSource(f"{tmp_path}/d.xml", "xml", "/l/r"), "").collect()
    assert [(r["@id"], r["n"], r["n/@lang"], r["m/x"]) for r in found] == [("1", "one", "en", None), ("2", "zwei", "de", "3")]


def test_tables_in_a_ram_drive(spark, tmp_path):
    import shutil

    copy = metrics.in_memory_copy(SMALL, str(tmp_path))
    assert metrics.result_difference(run(W.SMALL_STAR, spark, SMALL), run(W.SMALL_STAR, spark, copy)) == 0
    shutil.rmtree(copy)


def test_command_line(spark, tmp_path, capsys):
    (tmp_path / "m.ttl").write_text(W.TURTLE)
    (tmp_path / "turns.csv").write_text("conv_id,turn,prev_turn\n1,0,\n1,1,0\n1,2,1\n")
    text = (tmp_path / "m.ttl").read_text().replace('"turns"', f'"{tmp_path}/turns.csv"')
    (tmp_path / "m.ttl").write_text(text)
    assert main(["translate", str(tmp_path / "m.ttl")]) == 0
    (tmp_path / "raw.rq").write_text(capsys.readouterr().out)
    assert main(["optimize", str(tmp_path / "raw.rq"), "--no-order"]) == 0
    (tmp_path / "w.rq").write_text(capsys.readouterr().out)
    for engine in ("df", "rdd", "local"):
        assert main(["run", str(tmp_path / "w.rq"), "--out", f"file://{tmp_path}/{engine}", "--engine", engine]) == 0
    found = [sorted(map(tuple, sinks.read_nquads(spark, f"file://{tmp_path}/{e}").collect())) for e in ("df", "rdd", "local")]
    assert found[0] == found[1] == found[2] and len(found[0]) == 8
    assert render_workload(to_workload(from_turtle(text))).count("CONSTRUCT") == 2


def test_sets_in_memory_hold_any_number_of_tuples(spark, monkeypatch):
    for bound in ("SET_TUPLES", "IN_MEMORY_ROWS"):
        monkeypatch.setattr(baselines, bound, 500, raising=False)
    found = run(W.MIXED, spark, SMALL, engine="hashset")
    assert found.count() == found.distinct().count() > 5000
    assert metrics.result_difference(run(W.MIXED, spark, SMALL), found) == 0


def test_maps_in_python_run_in_tasks(spark, monkeypatch):
    from pyspark.sql.classic.dataframe import DataFrame

    def refused(self):
        raise AssertionError("rows came to the driver")

    doc = W.doc(W.F1, W.F2, W.F3, W.F6, W.F27, *W.F23.maps)
    with monkeypatch.context() as m:
        for bound in ("SET_TUPLES", "IN_MEMORY_ROWS"):
            m.setattr(baselines, bound, 2000, raising=False)
        m.setattr(DataFrame, "collect", refused)
        found = run(doc, spark, SMALL, engine="pandas")
    assert found.count() == found.distinct().count() > 10000
    assert metrics.result_difference(run(doc, spark, SMALL), found) == 0


def test_maps_in_python_read_joins_orders_and_slices(spark):
    nation, region = (A.Extend(A.Extend(A.Source(x, x.location), "k", Ref(x.location, f"{x.location[0]}_regionkey")), v, Ref(x.location, f"{x.location[0]}_name")) for x, v in ((W.NATION, "n"), (W.REGION, "r")))
    africa = A.Project(A.Filter(region, Call("=", (Var("r"), Const("AFRICA")))), ("k", "r"))
    term = lambda v: Call("literal", (Call("coalesce", (Var(v), Const("none"))),))
    queries = [
        A.ConstructQuery((A.TuplePattern(Const("<left>"), term("n"), term("r")),), A.Join(A.Project(nation, ("k", "n")), africa, "key", "left")),
        A.ConstructQuery((A.TuplePattern(Const("<lateral>"), term("n"), term("r")),), A.LateralQuery(A.Project(nation, ("k", "n")), africa, ("k",), "inner")),
        A.ConstructQuery((A.TuplePattern(Const("<first>"), term("k"), term("n")),), A.Slice(A.OrderBy(A.Project(nation, ("k", "n")), ("n",)), 2, 7)),
    ]
    own = run(queries, spark, SMALL)
    assert own.count() > 30
    assert metrics.result_difference(own, run(queries, spark, SMALL, engine="pandas")) == 0


def test_engines_are_compared_in_one_aggregation(spark, monkeypatch):
    from pyspark.sql.classic.dataframe import DataFrame

    from tupleforge import queries

    def refused(self):
        raise AssertionError("rows came to the driver")

    with monkeypatch.context() as m:
        m.setattr(DataFrame, "collect", refused)
        assert queries.queries()["engine_equivalence"](spark, SMALL).dtypes == [("engine", "string"), ("different", "bigint")]
    made = lambda *xs: spark.createDataFrame([(x, "p", "o") for x in xs], "s string, p string, o string")
    found = metrics.result_differences(made("a", "b"), {"same": made("b", "a", "a"), "less": made("a"), "other": made("a", "c", "d"), "none": made("a").limit(0)})
    assert sorted(map(tuple, found.collect())) == [("less", 1), ("none", 2), ("other", 3), ("same", 0)]


def test_the_local_engine_takes_more_tasks_for_more_input(spark, monkeypatch):
    assert run(W.SMALL_STAR, spark, SMALL, engine="local").rdd.getNumPartitions() == 1
    monkeypatch.setattr("tupleforge.operators.run.LOCAL_BYTES", 1000, raising=False)
    found = run(W.SMALL_STAR, spark, SMALL, engine="local")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        assert found.rdd.getNumPartitions() > 1
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert metrics.result_difference(run(W.SMALL_STAR, spark, SMALL), found) == 0
    rows = [tuple(r) for r in run(W.SMALL_STAR, spark, SMALL, OptimizerConfig(order=True), "local").collect()]
    assert rows == sorted(rows, key=lambda t: [x.encode() for x in t])
