"""Registered queries of the mapping engine: one for each method, variant, baseline, measure, workload and operator.

Each is registered with the SQL that gives the same rows, where SQL can.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tupleforge import metrics
from tupleforge import oracles as O
from tupleforge import workloads as W
from tupleforge.functions import registry, terms
from tupleforge.functions.exprs import Call, Const, Ref, Var
from tupleforge.functions.terms import EX, XSD, V
from tupleforge.operators import ranking
from tupleforge.operators.dataframe import Context, compile_op, validated
from tupleforge.operators.run import run
from tupleforge.plans import algebra as A
from tupleforge.plans import construct, intervals, sparqltext
from tupleforge.plans.mapping import RefObject, TermMap, TriplesMap, from_turtle
from tupleforge.plans.optimize import OptimizerConfig, optimize
from tupleforge.plans.translate import to_workload, triples_map
from tupleforge.sources import sinks
from tupleforge.sources.logical import LogicalSource, access, load
from tupleforge.sources.scratch import scratch

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}

PLAIN, PUBLISHED, TUNED = OptimizerConfig(), OptimizerConfig.published(), OptimizerConfig.tuned()
TRUSTED = OptimizerConfig.tuned(declared_keys=True)


def query(sql: str | None = None, name: str | None = None):
    """Register a query under its name, with its SQL."""

    def add(f: Query) -> Query:
        key = name or f.__name__
        _QUERIES[key] = f
        if sql is not None:
            _SQL[key] = sql
        return f

    return add


def mapped(name: str, doc, sql: str, config: OptimizerConfig = PLAIN, engine: str = "df", **more) -> None:
    """Register a mapping document's tuples."""
    query(sql, name)(lambda spark, sf_dir: run(doc, spark, sf_dir, config, engine, **more))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def only(m: TriplesMap, *at: int, classes: bool = False) -> TriplesMap:
    """A triples map with some of its predicate-object maps."""
    return replace(m, predicate_objects=tuple(m.predicate_objects[i] for i in at), classes=m.classes if classes else ())


# --- translation

mapped("flagship_star", W.STAR, O.STAR, PUBLISHED)
mapped("flagship_tuned", W.STAR, O.STAR, TUNED)


@query(O.STAR)
def flagship_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The star with declared keys that are checked against the data first; where they prove that nothing repeats, DISTINCT goes."""
    checked, _ = metrics.verified_keys(W.STAR, spark, sf_dir)
    return run(checked, spark, sf_dir, TRUSTED)


mapped("src_parquet", W.doc(W.F1), O.tuples("F1"))
mapped("tm_constant", W.doc(only(W.F1, classes=True)), O.rows(O.F["F1"][:1]))
mapped("tm_class", W.doc(only(W.F2, classes=True)), O.rows(O.F["F2"][:1]))
mapped("tm_reference", W.doc(only(W.F1, 0)), O.rows(O.F["F1"][1:]))
mapped("tm_template_iri", W.doc(TriplesMap("brand", W.PART, W.iri("brand/{p_brand}/of/{p_name}"), (W.po("size", W.typed("p_size", "integer")),))), O.rows([("part", O.iri("brand/", O.enc("p_brand"), "'/of/'", O.enc("p_name")), O.v("size"), O.typed(O.num("p_size"), "integer"))]))
mapped("tm_datatype", W.doc(only(W.F4, 1)), O.rows(O.F["F4"][2:3]))
mapped("fig1_literal", W.doc(only(W.F4, 1, classes=True)), O.rows([O.F["F4"][0], O.F["F4"][2]]))
mapped("tm_template_multi", W.doc(only(W.F7, 0, 1, 2, classes=True)), O.rows(O.F["F7"][:4]))
mapped("tm_template_literal", W.doc(W.F27), O.tuples("F27"))
_NODE = f"'_:' || {O.label(chr(39) + 'of ' + chr(39) + ' || c_name')}"
mapped("tm_bnode", W.doc(TriplesMap("node", W.CUSTOMER, W.T("of {c_name}", "bnode"), (W.po("same", W.T("of {c_name}", "bnode")),))), O.rows([("customer", _NODE, O.v("same"), _NODE)]))
mapped("tm_language", W.doc(W.F24), O.tuples("F24"))
mapped("tm_ref_iri", W.doc(W.F25), O.tuples("F25"))
mapped(
    "tm_expr",
    W.doc(TriplesMap("loud", W.NATION, W.iri("nation/{n_nationkey}"), (W.po("loud", TermMap.expr("concat(upper(n_name), '!')", ("n_name",))),))),
    O.rows([("nation", O.iri("nation/", O.num("n_nationkey")), O.v("loud"), O.lit("upper(n_name) || '!'"))]),
)
_GRAPH = f"'<{EX}graph/' || {O.enc('o_orderpriority')} || '>'"
_QUAD = f"SELECT DISTINCT {O.iri('order/', O.num('o_orderkey'))} AS s, {O.v('status')} AS p, {O.lit('o_orderstatus')} AS o, {{g}} AS g FROM orders"
QUADS = replace(PLAIN, arity=4)
mapped("quads_graphmap", W.doc(W.F26), _QUAD.format(g=_GRAPH), QUADS)
mapped("quads_default", W.doc(W.F26_DEFAULT), _QUAD.format(g="''"), QUADS)
mapped("lateral_form_quads", W.doc(W.F26), _QUAD.format(g=_GRAPH), replace(QUADS, simplify=False))
mapped("merge_quads", W.doc(W.F26, W.F26_DEFAULT), f"{_QUAD.format(g=_GRAPH)} UNION {_QUAD.format(g=chr(39) * 2)}", replace(QUADS, partition=False))
mapped("join_fk_orders_customer", W.doc(only(W.F6, 4), only(W.F3, 0)), O.rows([O.F["F6"][5], O.F["F3"][1]]))
mapped("join_multi_cond", W.F22, O.tuples("F22"))
_STATUS, _SAME = O.F["F23"]
mapped("join_null_keys", W.F23, O.rows([_STATUS, _SAME]), replace(PLAIN, self_join_elim=False, pre_distinct=True))
mapped("selfjoin_elim_supp", W.F17, O.tuples("F17"))
mapped("selfjoin_elim_nulls", W.F23, O.rows([_STATUS, _SAME]))
mapped("selfjoin_elim_child_side", W.F19, O.tuples("F19"))
mapped("selfjoin_guard_predicate", W.F20, O.tuples("F20"))
mapped("selfjoin_kept", W.F18, O.tuples("F18"), replace(PLAIN, self_join_elim=False))
mapped("selfjoin_by_key", W.F21_BY_KEY, O.rows([("orders", O.iri("customer/", O.num("o_custkey")), O.v("spent"), O.iri("total/", O.enc(O.money("o_totalprice"))))]), replace(PLAIN, declared_keys=True))


@query(O.tuples("F22"))
def join_parent_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    doc = from_turtle(W.TURTLE, {"turns": W.TURNS})
    turns = doc.maps[0]
    return run(W.doc(replace(turns, classes=(), predicate_objects=turns.predicate_objects[1:])), spark, sf_dir)


#: An object map that refers to another table's map without a condition: every record with every other, if products are allowed.
_BESIDE = W.doc(TriplesMap("beside", W.NATION, W.iri("nation/{n_nationkey}"), (W.po("beside", RefObject("region")),)), replace(W.F1, classes=(), predicate_objects=()))
mapped("join_no_cond", _BESIDE, O.rows([("nation, region", O.iri("nation/", O.num("n_nationkey")), O.v("beside"), O.iri("region/", O.num("r_regionkey")))]), allow_cross=True)


@query("SELECT r_regionkey AS left_key, n_nationkey AS right_key FROM region, nation")
def op_join_cross(spark: SparkSession, sf_dir: str) -> DataFrame:
    sides = [A.Project(A.Extend(A.Source(s, r), v, Ref(r, k)), (v,)) for s, r, v, k in ((W.REGION, "a", "left_key", "r_regionkey"), (W.NATION, "b", "right_key", "n_nationkey"))]
    return compile_op(A.Join(*sides), Context(spark, sf_dir, allow_cross=True))


@query("SELECT (SELECT sum(n * n) FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey)) AS bag_before, (SELECT count(*) FROM orders) AS bag_after, CAST(0 AS BIGINT) AS only_before, CAST(0 AS BIGINT) AS only_after")
def selfjoin_cardinality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many bindings the elimination drops, and that the sets are equal."""
    bags = [run(W.F18, spark, sf_dir, replace(PLAIN, distinct=False, self_join_elim=False))]
    from tupleforge.plans.translate import workload_without_self_joins

    bags.append(compile_op(construct.merge(workload_without_self_joins(W.F18)[0], distinct=False), Context(spark, sf_dir)))
    return metrics.cardinality_delta(*bags)


_KEY_SQL = " UNION ALL ".join(
    f"SELECT '{t}' AS table_name, '{c}' AS cols, count(*) = count(DISTINCT ({c})) AS is_key FROM {t}" for t, c in (("orders", "o_orderkey"), ("orders", "o_custkey"), ("lineitem", "l_orderkey, l_linenumber"), ("conversations", "conv_id, turn"))
)


@query(_KEY_SQL)
def key_discovery(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = []
    for t, candidates in (("orders", [("o_orderkey",), ("o_custkey",)]), ("lineitem", [("l_orderkey", "l_linenumber")]), ("conversations", [("conv_id", "turn")])):
        found += [(t, ", ".join(c), ok) for c, ok in metrics.compute_keys(table(spark, sf_dir, t), candidates).items()]
    return spark.createDataFrame(found, "table_name string, cols string, is_key boolean")


@query(O.SMALL)
def sparql_text_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The workload written as text, read back, and run."""
    return run(sparqltext.parse_workload(sparqltext.render_workload(to_workload(W.SMALL_STAR))), spark, sf_dir)


_TEXT = """
PREFIX x: <http://ex.org/x#>
CONSTRUCT { ?s <http://ex.org/v#placed> ?o . ?s <http://ex.org/v#note> ?n }
WHERE {
  { SELECT ?j ?s {
      SERVICE x:source { [ x:location "customer" ; x:kind "table" ; x:output ?c ] }
      BIND(x:get(?c, "c_custkey") AS ?j) FILTER(BOUND(?j))
      BIND(IRI(CONCAT("http://ex.org/customer/", ENCODE_FOR_URI(x:get(?c, "c_custkey")))) AS ?s) } }
  OPTIONAL
  { SELECT ?j ?p {
      SERVICE x:source { [ x:location "orders" ; x:kind "table" ; x:output ?r ] }
      FILTER((x:get(?r, "o_orderstatus") = "P"))
      BIND(x:get(?r, "o_custkey") AS ?j) FILTER(BOUND(?j))
      BIND(IRI(CONCAT("http://ex.org/order/", ENCODE_FOR_URI(x:get(?r, "o_orderkey")))) AS ?p) } }
  BIND(COALESCE(?p, <http://ex.org/none>) AS ?o)
  BIND(IF(BOUND(?p), "some"@en, "none"@en) AS ?n)
}
"""
_BUYER = "customer LEFT JOIN (SELECT * FROM orders WHERE o_orderstatus = 'P') ON c_custkey = o_custkey"


@query(O.rows([(_BUYER, O.iri("customer/", O.num("c_custkey")), O.v("placed"), f"coalesce({O.iri('order/', O.num('o_orderkey'))}, '<{EX}none>')"), (_BUYER, O.iri("customer/", O.num("c_custkey")), O.v("note"), "CASE WHEN o_orderkey IS NULL THEN '\"none\"@en' ELSE '\"some\"@en' END")]))
def sparql_text_joins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A query written as text, with an optional part, read, written again, read again, and run."""
    once = sparqltext.parse_workload(_TEXT)
    again = sparqltext.parse_workload(sparqltext.render_workload(once))
    if again != once:
        raise ValueError("the text form changes the plan")
    return run(again, spark, sf_dir)


# --- sources

@query(O.tuples("F1"))
def src_csv(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark)
    table(spark, sf_dir, "region").write.option("header", True).csv(path)
    return run(W.doc(replace(W.F1, source=LogicalSource(path, "csv"))), spark, sf_dir)


@query(O.rows(O.F["F8"][1:4]))
def src_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as JSON lines with a nested object, its number reached through an iterator over one-element arrays."""
    path = scratch(spark)
    events = table(spark, sf_dir, "events")
    item = F.struct(F.get_json_object("props", "$.k").cast("int").alias("k"))
    events.select("event_id", "event_type", F.date_format("ts", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS").alias("ts"), F.array(item).alias("items")).write.json(path)
    source = LogicalSource(path, "json", iterator="$.items[*]", schema="event_id BIGINT, event_type STRING, ts STRING, items ARRAY<STRUCT<k: INT>>")
    return run(W.doc(replace(only(W.F8, 0, 1, 2), source=source)), spark, sf_dir)


@query(O.rows(O.F["F2"][1:2]))
def src_xml(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark)
    table(spark, sf_dir, "nation").write.format("xml").option("rowTag", "nation").option("rootTag", "nations").save(path)
    source = LogicalSource(path, "xml", schema="n_nationkey INT, n_name STRING, n_regionkey INT", options=(("rowTag", "nation"),))
    return run(W.doc(replace(only(W.F2, 0), source=source)), spark, sf_dir)


_PLACES = "collect_list(named_struct('key', n_nationkey, 'name', n_name, 'at', named_struct('region', n_regionkey, 'lon', (n_nationkey + 1) / -8D)))"
_AREAS = "collect_list(named_struct('key', r_regionkey, 'name', r_name))"
_LON = ("nation", O.iri("nation/", O.num("n_nationkey")), O.v("lon"), O.typed("CAST((n_nationkey + 1) / -8 AS VARCHAR)", "double"))


def _one_document(rows: DataFrame, spark: SparkSession) -> str:
    """Rows with one text, written as one document of a small table."""
    path = scratch(spark)
    rows.coalesce(1).write.text(path)
    return path


@query(O.rows([*O.F["F2"], _LON, O.F["F1"][1]]))
def turtle_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A Turtle document over one JSON document: iterators into it, references by path, and a join between its parts."""
    places = table(spark, sf_dir, "nation").agg(F.expr(_PLACES).alias("places"))
    areas = table(spark, sf_dir, "region").agg(F.expr(_AREAS).alias("regions"))
    path = _one_document(places.crossJoin(areas).select(F.to_json(F.struct(F.struct("places", "regions").alias("all")))), spark)
    return run(from_turtle(W.TURTLE_JSON.replace("{path}", path)), spark, sf_dir)


@query(O.rows([O.F["F2"][1], ("nation", O.iri("nation/", O.num("n_nationkey")), O.v("region"), O.lit(O.num("n_regionkey")))]))
def turtle_xml(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A Turtle document over XML: an XPath iterator, attributes, nested elements."""
    path = scratch(spark)
    rows = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("@id"), F.col("n_name").alias("name"), F.struct(F.col("n_regionkey").alias("region")).alias("at"))
    rows.write.format("xml").option("rowTag", "nation").option("rootTag", "nations").option("attributePrefix", "@").save(path)
    return run(from_turtle(W.TURTLE_XML.replace("{path}", path)), spark, sf_dir)


@query(O.tuples("F1"))
def src_json_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A JSON document that is an array, by the iterator over its elements."""
    path = _one_document(table(spark, sf_dir, "region").agg(F.to_json(F.collect_list(F.struct("r_regionkey", "r_name")))), spark)
    return run(W.doc(replace(W.F1, source=LogicalSource(path, "json", iterator="$[*]", options=(("multiLine", "true"),)))), spark, sf_dir)


@query(O.rows(O.F["F2"][1:2]))
def src_xml_xpath(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark)
    table(spark, sf_dir, "nation").write.format("xml").option("rowTag", "nation").option("rootTag", "nations").save(path)
    return run(W.doc(replace(only(W.F2, 0), source=LogicalSource(path, "xml", iterator="//nation"))), spark, sf_dir)


#: Values whose text in this notation is known, whatever engine reads them.
_DIGITS = {-3.70379: "-3.70379", -3.70412: "-3.70412", 0.001: "0.001", 0.0: "0.0", 1234567.125: "1234567.125", 1e17: "1.0E17", 1e-7: "1.0E-7", 6.02214076e23: "6.02214076E23"}
_MANY_DIGITS = [
    ("(VALUES " + ", ".join(f"('{t}')" for t in (*_DIGITS.values(), "NaN", "INF")) + ") AS t(x)", f"'<{EX}number/' || x || '>'", O.v("value"), O.typed("x", "double")),
    ("orders", O.iri("share/", O.num("o_orderkey")), O.v("value"), O.typed("CAST(o_totalprice / 8 AS VARCHAR)", "double")),
]


@query(O.rows(_MANY_DIGITS))
def tm_datatype_double(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Doubles keep all their digits, very large and small ones and what is no number included."""
    values = " UNION ALL ".join([*(f"SELECT {x!r}D AS x" for x in _DIGITS), "SELECT double('NaN')", "SELECT double('Infinity')"])
    numbers = TriplesMap("number", LogicalSource(values, "query"), W.iri("number/{x}"), (W.po("value", W.typed("x", "double")),))
    shares = LogicalSource("SELECT o_orderkey, o_totalprice / 8 AS x FROM orders", "query", options=(("tables", "orders"),))
    return run(W.doc(numbers, TriplesMap("share", shares, W.iri("share/{o_orderkey}"), (W.po("value", W.typed("x", "double")),))), spark, sf_dir)


@query(O.rows([*O.F["F1"], *O.F["F2"][1:2], *O.F["F8"][1:4], *O.F["F25"], *O.F["F28"], *O.F["F29"]]))
def hetero_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """CSV, XML, JSON, IRIs by reference, arrays and small tables in one graph."""
    out = src_csv(spark, sf_dir)
    for q in (src_xml, src_json):
        out = out.unionByName(q(spark, sf_dir))
    return out.unionByName(run(W.doc(W.F25, W.F28, *W.F29.maps), spark, sf_dir)).distinct()


@query("SELECT event_id, json_extract_string(props, '$.k') AS k, json_extract_string(props, '$.none') AS absent FROM events")
def access_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", access("json", F.col("props"), "k").alias("k"), access("variant", F.col("props"), "none").alias("absent"))


@query("SELECT n_nationkey, n_name AS name, CAST(NULL AS VARCHAR) AS absent FROM nation")
def access_xml(spark: SparkSession, sf_dir: str) -> DataFrame:
    record = F.to_xml(F.struct("n_nationkey", "n_name"), {"rowTag": "row"})
    rows = table(spark, sf_dir, "nation").select("n_nationkey", record.alias("x"))
    return rows.select("n_nationkey", access("xml", F.col("x"), "row/n_name").alias("name"), access("xml", F.col("x"), "row/none").alias("absent"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS once, json_extract_string(props, '$.k') AS again, json_extract_string(props, '$.k') AS variant FROM events")
def json_parse_once(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A record's object parsed once for all references, against one parse for each, and against a variant."""
    once = load(spark, W.EVENTS, sf_dir)
    return once.select("event_id", F.col("k").cast("string").alias("once"), access("json", F.col("props"), "k").alias("again"), access("variant", F.col("props"), "k").alias("variant"))


# --- workload optimisation

@query(O.bag("F14"))
def lateral_generic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lateral form without its one-pattern shortcut, as a bag."""
    return compile_op(construct.lateral_form(triples_map(W.F14), simplify=False), Context(spark, sf_dir))


@query(O.rows(O.F["F7"][:4], distinct=False))
def lateral_form_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compile_op(construct.lateral_form(triples_map(W.F7)), Context(spark, sf_dir))


@query(O.rows(O.F["F7"][:4]))
def intra_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compile_op(construct.lateral_form(triples_map(W.F7), distinct=True), Context(spark, sf_dir))


@query(O.tuples("F14"))
def intra_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compile_op(construct.lateral_form(triples_map(W.F14), distinct=True, order=True), Context(spark, sf_dir))


_TWO_KINDS = TriplesMap("kinds", LogicalSource("events"), W.iri("customer/{user_id}"), (W.po("did", W.R("event_type")), W.po("user", W.R("user_id"))))
_TWO_SQL = [("events", O.iri("customer/", O.num("user_id")), O.v("did"), O.lit("event_type")), ("events", O.iri("customer/", O.num("user_id")), O.v("user"), O.lit(O.num("user_id")))]


@query(f"SELECT (SELECT 2 * count(*) FROM (SELECT DISTINCT user_id, event_type FROM events)) AS by_bindings, (SELECT count(*) FROM ({O.rows(_TWO_SQL)})) AS by_tuples")
def binding_distinct_dups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """DISTINCT over bindings leaves repeated tuples where a template has several patterns."""
    q, ctx = triples_map(_TWO_KINDS), Context(spark, sf_dir)
    a = compile_op(construct.binding_level_distinct(q), ctx).agg(F.count(F.lit(1)).alias("by_bindings"))
    b = compile_op(construct.lateral_form(q, distinct=True), ctx).agg(F.count(F.lit(1)).alias("by_tuples"))
    return a.crossJoin(b)


mapped("merge_two", W.doc(W.F1, only(W.F2, 0, classes=True)), O.rows([*O.F["F1"], *O.F["F2"][:2]]), replace(PLAIN, partition=False))
mapped("merge_all", W.STAR, O.STAR, replace(PLAIN, partition=False))
mapped("global_distinct", W.STAR, O.STAR, replace(PLAIN, partition=False, pullup=False))
mapped("partitioned_distinct", W.STAR, O.STAR, PLAIN)
mapped("part_subject", W.doc(*W.STAR.maps, *W.F16), f"{O.STAR} UNION {O.tuples('F16')}", replace(PLAIN, dims=("s",), range_mode="hull"))
mapped("part_segments", W.doc(*W.STAR.maps, W.F27), f"{O.STAR} UNION {O.tuples('F27')}", replace(PLAIN, dims=("s", "p", "o"), line="segments"))
mapped("part_all_dims", W.STAR, O.STAR, replace(PLAIN, dims=("s", "p", "o")))
mapped("part_per_tuple", W.STAR, O.STAR, replace(PLAIN, dims=("s", "p"), granularity="tuple"))
mapped("part_ordered", W.STAR, O.STAR, replace(PLAIN, order=True))
mapped("pullup_distinct", W.doc(W.F14, W.F15, *W.F16), O.tuples("F14", "F15", "F16"), replace(PLAIN, dims=("s", "p"), granularity="tuple"))
mapped("pullup_prefix", W.STAR, O.STAR, replace(PLAIN, dims=("s", "p"), granularity="tuple", prefix_split=True))
mapped("pullup_off", W.STAR, O.STAR, replace(PLAIN, dims=("s", "p"), granularity="tuple", pullup=False))
mapped("distinct_key", W.STAR, O.STAR, replace(PLAIN, distinct_strategy="key"))
mapped("distinct_source", W.STAR, O.STAR, replace(PLAIN, distinct_strategy="source"))
mapped("distinct_unique", W.doc(only(W.F6, 0, 1, 2, 3, classes=True)), O.rows(O.F["F6"][:5]), TRUSTED)
mapped("distinct_clustered", W.STAR, O.STAR, replace(PLAIN, distinct_strategy="clustered"))
mapped("fused_scan", W.doc(only(W.F3, 0, classes=True), replace(only(W.F3, 1, 2), name="more")), O.rows(O.F["F3"][:4]), replace(PLAIN, fuse_scans=True))

OVERLAPPING = W.doc(*W.STAR.maps, *W.F16)


@query(f"SELECT * FROM (VALUES {', '.join(f'({chr(39)}{n}{chr(39)}, {chr(39)}<{EX}{h}/{chr(39)}, {chr(39)}<{EX}{h}0{chr(39)})' for n, h in (('region', 'region'), ('nation', 'nation'), ('nation>region', 'nation'), ('customer', 'customer'), ('customer>nation', 'customer'), ('supplier', 'supplier'), ('supplier>nation', 'supplier'), ('part', 'part'), ('order', 'order'), ('order>customer', 'order'), ('line', 'line'), ('line>order', 'line'), ('line>part', 'line'), ('line>supplier', 'line'), ('event', 'event'), ('known_customer', 'customer'), ('known_orders', 'customer'), ('known_events', 'customer')))}) AS t(query, lo, hi)")
def interval_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The interval of each query's subjects."""
    found = [(q.name, b["s"].lo.decode(), b["s"].hi.decode()) for q in to_workload(OVERLAPPING) for b in [intervals.box(q)]]
    return spark.createDataFrame(found, "query string, lo string, hi string")


@query(f"SELECT count(*) AS tuples, CAST(0 AS BIGINT) AS outside FROM ({O.bag('F1', 'F2', 'F3', 'F4', 'F14', 'F16')})")
def interval_prefix_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every tuple lies in the intervals inferred for its query."""
    out = None
    for q in to_workload(W.doc(*W.SMALL_STAR.maps, W.F14, *W.F16)):
        inside = F.lit(True)
        for c, found in intervals.box(q).items():
            any_part = F.lit(False)
            for lo, hi in found.parts:
                binary = F.encode(F.col(c), "UTF-8")
                part = binary >= F.lit(bytearray(lo))
                any_part = any_part | (part if hi is None else part & (binary < F.lit(bytearray(hi))))
            inside = inside & any_part
        df = compile_op(construct.lateral_form(q), Context(spark, sf_dir)).select(inside.alias("inside"))
        out = df if out is None else out.union(df)
    return out.agg(F.count(F.lit(1)).alias("tuples"), F.count(F.when(~F.col("inside"), 1)).alias("outside"))


@query("SELECT CAST(patterns AS BIGINT) AS patterns, CAST(n AS BIGINT) AS n, CAST(m AS BIGINT) AS m FROM (VALUES (8, 5, 1), (5, 1, 0), (7, 4, 3), (3, 2, 1), (6, 2, 1), (5, 1, 0), (2, 1, 0), (4, 2, 1)) AS t(patterns, n, m)")
def measure_group_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups of the star with the overlapping maps over customers: tuple patterns, queries and joins of each."""
    plan = optimize(OVERLAPPING, PLAIN)
    found = [(patterns, len(names.split()), joins) for _, names, patterns, joins, _ in plan.report()]
    return spark.createDataFrame(found, "patterns bigint, n bigint, m bigint")


@query(f"SELECT s, CAST(row_number() OVER (ORDER BY CASE WHEN starts_with(s, '_:') THEN 0 ELSE 1 END, s) AS BIGINT) AS place FROM (SELECT DISTINCT s FROM ({O.bag('F1', 'F25', 'F27')}))")
def order_sparql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Subjects in an order that keeps kinds of terms apart: blank nodes, then IRIs, then literals by datatype."""
    subjects = run(W.doc(W.F1, W.F25, W.F27), spark, sf_dir).select("s").distinct()
    kind = F.when(terms.is_blank(F.col("s")), 0).when(terms.is_iri(F.col("s")), 1).otherwise(2)
    ranked = subjects.select("s", kind.alias("kind"), F.coalesce(terms.datatype_of(F.col("s")), F.lit("")).alias("dt"))
    return ranking.global_rank(ranked, ["kind", "dt", "s"]).select("s", "place")


# --- execution

_ORDERS = A.Source(W.ORDERS, "r")


@query(f"SELECT o_orderkey, {O.money('o_totalprice')} AS total FROM orders WHERE o_orderstatus = 'F' AND o_totalprice > 150000")
def op_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    condition = Call("&&", (Call("=", (Ref("r", "o_orderstatus"), Const("F"))), Call(">", (Ref("r", "o_totalprice"), Const("150000")))))
    df = compile_op(A.Filter(_ORDERS, condition), Context(spark, sf_dir))
    return df.select(F.col("r__o_orderkey").alias("o_orderkey"), F.col("r__o_totalprice").cast("string").alias("total"))


@query("SELECT n_nationkey AS k, n_name AS name FROM nation")
def op_project(spark: SparkSession, sf_dir: str) -> DataFrame:
    op = A.Extend(A.Extend(A.Source(W.NATION, "r"), "k", Ref("r", "n_nationkey")), "name", Ref("r", "n_name"))
    return compile_op(A.Project(op, ("k", "name")), Context(spark, sf_dir))


@query("SELECT DISTINCT user_id AS u, event_type AS t FROM events")
def op_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    op = A.Extend(A.Extend(A.Source(LogicalSource("events"), "r"), "u", Ref("r", "user_id")), "t", Ref("r", "event_type"))
    return compile_op(A.Distinct(A.Project(op, ("u", "t"))), Context(spark, sf_dir))


@query(f"SELECT o_orderkey AS k, {O.iri('order/', O.num('o_orderkey'))} AS s, CAST(NULL AS VARCHAR) AS failed FROM orders")
def op_extend(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A definition that can't be evaluated leaves its variable unbound and fails nothing."""
    op = A.Extend(_ORDERS, "k", Ref("r", "o_orderkey"))
    op = A.Extend(op, "s", W.iri("order/{o_orderkey}").expression("r"))
    op = A.Extend(op, "failed", Call("integer", (Ref("r", "o_orderpriority"),)))
    return compile_op(A.Project(op, ("k", "s", "failed")), Context(spark, sf_dir))


@query("SELECT CAST(r_regionkey AS BIGINT) AS k, r_name AS a, CAST(NULL AS VARCHAR) AS b FROM region UNION ALL SELECT n_nationkey, NULL, n_name FROM nation")
def op_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    one = A.Project(A.Extend(A.Extend(A.Source(W.REGION, "x"), "k", Ref("x", "r_regionkey")), "a", Ref("x", "r_name")), ("k", "a"))
    two = A.Project(A.Extend(A.Extend(A.Source(W.NATION, "y"), "k", Ref("y", "n_nationkey")), "b", Ref("y", "n_name")), ("k", "b"))
    return compile_op(A.Union((one, two)), Context(spark, sf_dir)).select(F.col("k").cast("long").alias("k"), "a", "b")


@query(O.rows([O.F["F3"][1]]))
def op_orderby(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compile_op(construct.lateral_form(triples_map(only(W.F3, 0)), order=True), Context(spark, sf_dir))


@query("SELECT o_orderkey AS a, c_name AS b FROM orders JOIN customer ON o_custkey = c_custkey")
def op_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    left = A.Project(A.Extend(A.Extend(_ORDERS, "j", Ref("r", "o_custkey")), "a", Ref("r", "o_orderkey")), ("j", "a"))
    right = A.Project(A.Extend(A.Extend(A.Source(W.CUSTOMER, "q"), "j", Ref("q", "c_custkey")), "b", Ref("q", "c_name")), ("j", "b"))
    return compile_op(A.Join(left, right), Context(spark, sf_dir)).select("a", "b")


_HOLES = "(SELECT n_nationkey AS a, CASE WHEN n_nationkey % 4 > 0 THEN n_regionkey END AS j FROM nation)"
_ROOFS = "(SELECT r_name AS b, CASE WHEN r_regionkey % 2 > 0 THEN r_regionkey END AS j FROM region)"


@query(f"SELECT a, b, coalesce(x.j, y.j) AS j FROM {_HOLES} x, {_ROOFS} y WHERE x.j = y.j OR x.j IS NULL OR y.j IS NULL")
def op_join_compatible(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bindings are compatible where a shared variable is unbound on either side; a key join would lose them."""
    holes = LogicalSource(_HOLES[1:-1], "query", options=(("tables", "nation"),))
    roofs = LogicalSource(_ROOFS[1:-1], "query", options=(("tables", "region"),))
    side = lambda s, r, x: A.Project(A.Extend(A.Extend(A.Source(s, r), x, Ref(r, x)), "j", Ref(r, "j")), (x, "j"))
    return compile_op(A.Join(side(holes, "x", "a"), side(roofs, "y", "b"), "compatible"), Context(spark, sf_dir, allow_cross=True))


_LATERAL = A.Lateral(A.Project(A.Extend(A.Source(W.NATION, "r"), "n", Ref("r", "n_name")), ("n",)), tuple((("x", Call("ucase", (Var("n"),)) if i else Var("n")), ("i", Const(str(i)))) for i in range(2)))
_LATERAL_SQL = "SELECT n_name AS n, n_name AS x, '0' AS i FROM nation UNION ALL SELECT n_name, upper(n_name), '1' FROM nation"


@query(_LATERAL_SQL)
def op_lateral_local(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compile_op(_LATERAL, Context(spark, sf_dir))


@query("SELECT x, i FROM (" + _LATERAL_SQL + ")")
def op_lateral_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compile_op(_LATERAL, Context(spark, sf_dir, lateral="arrow"))


@query("SELECT r_regionkey AS k, r_name AS a, n_name AS b FROM region JOIN nation ON n_regionkey = r_regionkey")
def op_lateral_general(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A right side that reads data becomes a join on the substituted variables."""
    left = A.Project(A.Extend(A.Extend(A.Source(W.REGION, "x"), "k", Ref("x", "r_regionkey")), "a", Ref("x", "r_name")), ("k", "a"))
    right = A.Project(A.Extend(A.Extend(A.Source(W.NATION, "y"), "k", Ref("y", "n_regionkey")), "b", Ref("y", "n_name")), ("k", "b"))
    return compile_op(A.LateralQuery(left, right, ("k",)), Context(spark, sf_dir))


_NATIONS = A.Project(A.Extend(A.Extend(A.Source(W.NATION, "x"), "k", Ref("x", "n_nationkey")), "a", Ref("x", "n_name")), ("k", "a"))


def _people(source: LogicalSource, r: str, key: str, name: str, more: str) -> A.Op:
    """A side that reads data and the left's ?k and ?a: who is of nation ?k and has more than so much, with a text that names the nation."""
    op = A.Extend(A.Extend(A.Extend(A.Source(source, r), "of", Ref(r, key)), "b", Ref(r, name)), "m", Ref(r, f"{name[0]}_acctbal"))
    rich = A.Filter(op, Call("&&", (Call("=", (Var("k"), Var("of"))), Call(">", (Var("m"), Const(more))))))
    return A.Project(A.Extend(rich, "t", Call("concat", (Var("b"), Const(" of "), Var("a")))), ("b", "t"))


_RICH = "SELECT n_name AS a, {n} AS b, {n} || ' of ' || n_name AS t FROM nation {how} JOIN {table} ON {k} = n_nationkey AND {p}_acctbal > {m}"


@query(_RICH.format(n="c_name", how="", table="customer", k="c_nationkey", p="c", m=5000))
def op_lateral_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conditions and definitions on the right that read the left: they become the condition of a join, and definitions above it."""
    return compile_op(A.LateralQuery(_NATIONS, _people(W.CUSTOMER, "c", "c_nationkey", "c_name", "5000")), Context(spark, sf_dir)).select("a", "b", "t")


@query(_RICH.format(n="s_name", how="LEFT", table="supplier", k="s_nationkey", p="s", m=8000))
def op_lateral_optional(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compile_op(A.LateralQuery(_NATIONS, _people(W.SUPPLIER, "s", "s_nationkey", "s_name", "8000"), (), "left"), Context(spark, sf_dir)).select("a", "b", "t")


@query(" UNION ALL ".join(_RICH.format(n=f"{p}_name", how="", table=t, k=f"{p}_nationkey", p=p, m=7000) for t, p in (("customer", "c"), ("supplier", "s"))))
def op_lateral_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    sides = A.Union((_people(W.CUSTOMER, "c", "c_nationkey", "c_name", "7000"), _people(W.SUPPLIER, "s", "s_nationkey", "s_name", "7000")))
    return compile_op(A.LateralQuery(_NATIONS, sides), Context(spark, sf_dir)).select("a", "b", "t")


mapped("op_instantiate", W.doc(only(W.F23.maps[0], 0)), O.rows([_STATUS]))


@query("SELECT count(*) AS checked, count(*) FILTER (NOT regexp_full_match(p_name, '[+-]?[0-9]+')) AS invalid FROM (SELECT DISTINCT p_partkey, p_name FROM part)")
def validate_literals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Names declared as integers are flagged."""
    m = TriplesMap("wrong", W.PART, W.iri("part/{p_partkey}"), (W.po("name", W.typed("p_name", "integer")),))
    flagged = validated(run(W.doc(m), spark, sf_dir), "flag")
    return flagged.agg(F.count(F.lit(1)).alias("checked"), F.count(F.when(~F.col("valid"), 1)).alias("invalid"))


@query("SELECT * FROM (VALUES ('rdd', CAST(0 AS BIGINT)), ('local', 0), ('pandas', 0), ('naive', 0)) AS t(engine, different)")
def engine_equivalence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size of the symmetric difference of each engine's result with that of the DataFrame engine."""
    others = {e: run(W.MIXED, spark, sf_dir, engine=e) for e in ("rdd", "local", "pandas", "naive")}
    return metrics.result_differences(run(W.MIXED, spark, sf_dir), others)


_MIXED = f"{O.SMALL} UNION {O.rows([*O.F['F8'][:2], *O.F['F8'][3:]])} UNION {O.tuples('F15')}"
mapped("engine_local", W.STAR, O.STAR, engine="local")
mapped("engine_rdd", W.MIXED, _MIXED, engine="rdd")
mapped("base_pandas", W.MIXED, _MIXED, engine="pandas")
mapped("base_hashset", W.MIXED, _MIXED, engine="hashset")
mapped("base_sort_unique", W.STAR, O.STAR, engine="sort_unique")
mapped("base_per_predicate", W.STAR, O.STAR, engine="per_predicate")
mapped("base_naive", W.STAR, O.STAR, engine="naive")

# --- measures and the workload of duplicates

mapped("dup20_distinct", W.doc(W.F13), O.tuples("F13"), replace(PLAIN, distinct_strategy="key"))
mapped("dup20_source", W.doc(W.F13), O.tuples("F13"), TRUSTED)
mapped("dup_events", W.doc(W.F14), O.tuples("F14"), replace(PLAIN, distinct_strategy="key"))
mapped("dup_lineitem", W.doc(W.F15), O.tuples("F15"), replace(PLAIN, distinct_strategy="key"))
_TEXTS = TriplesMap("texts", LogicalSource("documents"), W.iri("lang/{lang}"), (W.po("text", W.R("text")),))
mapped("dup_documents", W.doc(_TEXTS), O.rows([("documents", O.iri("lang/", O.enc("lang")), O.v("text"), O.lit("text"))]))


def _counts_sql(*names: str) -> str:
    return f"SELECT t, u, round(1 - u / t, 6) AS dup_ratio FROM (SELECT (SELECT count(*) FROM ({O.bag(*names)})) AS t, (SELECT count(*) FROM ({O.tuples(*names)})) AS u)"


BAG = replace(PLAIN, distinct=False)


@query(_counts_sql("F13"))
def dup20_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.tuple_counts(run(W.doc(W.F13), spark, sf_dir, BAG))


@query(_counts_sql(*(f"F{i}" for i in range(1, 9))))
def measure_tuple_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.tuple_counts(run(W.STAR, spark, sf_dir, BAG))


@query(f"SELECT dup_ratio FROM ({_counts_sql('F14')})")
def measure_dup_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.tuple_counts(run(W.doc(W.F14), spark, sf_dir, BAG)).select("dup_ratio")


@query(f"SELECT 'tuple' AS strategy, (SELECT count(*) FROM ({O.bag('F13')})) AS rows_in UNION ALL SELECT 'source', (SELECT count(*) FROM {O._REC}) UNION ALL SELECT 'unique', CAST(0 AS BIGINT)")
def measure_distinct_input(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that enter DISTINCT, as the running plans count them: all tuples, the records once, or nothing where uniqueness is proven."""
    whole = W.doc(W.F13)
    plans = [("tuple", whole, PLAIN), ("source", whole, TRUSTED), ("unique", W.doc(only(W.F6, 0)), TRUSTED)]
    return spark.createDataFrame([(name, metrics.distinct_input_rows(run(doc, spark, sf_dir, config))) for name, doc, config in plans], "strategy string, rows_in long")


# --- around the methods: sinks, joins, aggregates, windows, set operations

@query(f"SELECT s, p, o, '' AS g FROM ({O.tuples('F2', 'F24')})")
def sink_ntriples_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark)
    sinks.write_ntriples(run(W.doc(W.F1, W.F2, W.F24), spark, sf_dir).filter(~F.startswith("s", F.lit(f"<{EX}region/"))), path)
    return sinks.read_nquads(spark, path)


@query(f"SELECT p, count(*) AS n FROM ({O.SMALL}) GROUP BY p")
def sink_by_predicate(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark)
    sinks.write_by_predicate(run(W.SMALL_STAR, spark, sf_dir), path)
    return spark.read.schema("s string, o string, p string").parquet(path).groupBy("p").agg(F.count(F.lit(1)).alias("n"))


def _star(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run(W.SMALL_STAR, spark, sf_dir, TUNED)


@query(f"SELECT s, p, o FROM ({O.SMALL}) WHERE o LIKE '\"%' AND regexp_matches(o, '1') AND s LIKE '<%'")
def filter_kind(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _star(spark, sf_dir).filter(terms.is_literal(F.col("o")) & F.rlike("o", F.lit("1")) & terms.is_iri(F.col("s")))


_C_IRI, _O_BY = O.iri("customer/", O.num("c_custkey")), O.iri("customer/", O.num("o_custkey"))


@query(f"SELECT {_C_IRI} AS s, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey")
def join_left_optional(spark: SparkSession, sf_dir: str) -> DataFrame:
    left = A.Project(A.Extend(A.Extend(A.Source(W.CUSTOMER, "q"), "j", Ref("q", "c_custkey")), "s", W.iri("customer/{c_custkey}").expression("q")), ("j", "s"))
    right = A.Project(A.Extend(A.Extend(_ORDERS, "j", Ref("r", "o_custkey")), "o_orderkey", Ref("r", "o_orderkey")), ("j", "o_orderkey"))
    return compile_op(A.Join(left, right, kind="left"), Context(spark, sf_dir)).select("s", "o_orderkey")


@query(f"SELECT {_C_IRI} AS s FROM customer WHERE c_custkey IN (SELECT user_id FROM events)")
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    subjects = run(W.doc(only(W.F3, 0)), spark, sf_dir).select("s")
    return subjects.join(run(W.doc(W.F14), spark, sf_dir), "s", "left_semi")


@query(f"SELECT {O.iri('region/', O.num('r_regionkey'))} AS o FROM region WHERE r_regionkey % 2 = 0")
def join_anti_dangling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Objects that no subject of a (cut) graph describes."""
    links = run(W.doc(only(W.F2, 1), only(W.F1, 0)), spark, sf_dir).filter(F.col("p") == f"<{V}inRegion>").select("o").distinct()
    known = run(W.doc(only(W.F1, 0)), spark, sf_dir).filter(F.regexp_extract("s", "([0-9]+)>$", 1).cast("int") % 2 == 1)
    return links.join(known.select(F.col("s").alias("o")), "o", "left_anti")


@query(f"SELECT g AS query, count(*) AS n FROM (SELECT CASE WHEN s LIKE '<{EX}region/%' THEN 'region' WHEN s LIKE '<{EX}nation/%' THEN 'nation' WHEN s LIKE '<{EX}customer/%' THEN 'customer' ELSE 'supplier' END AS g FROM ({O.SMALL})) GROUP BY g")
def join_range_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which group each tuple belongs to, by the interval that holds its subject: few intervals, a bounded broadcast."""
    found = {}
    for q in to_workload(W.SMALL_STAR):
        b = intervals.box(q)["s"]
        found[b.lo.decode(), b.hi.decode()] = q.name.split(">")[0]
    ranges = spark.createDataFrame([(lo, hi, n) for (lo, hi), n in found.items()], "lo string, hi string, query string")
    tuples = _star(spark, sf_dir)
    return tuples.join(F.broadcast(ranges), (F.col("s") >= F.col("lo")) & (F.col("s") < F.col("hi"))).groupBy("query").agg(F.count(F.lit(1)).alias("n"))


_SHIFT = "INTERVAL 9000 DAY"


@query(
    f"SELECT o_orderkey, max_by(event_id, (ts, event_id)) AS event_id FROM (SELECT o_orderkey, o_custkey, o_orderdate + {_SHIFT} AS t FROM orders) JOIN events ON user_id = o_custkey AND ts <= t GROUP BY o_orderkey"
)
def join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The latest event of the buyer before each (shifted) order: ordered passes over slots of time of each buyer, no pairs."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("u"), (F.col("o_orderdate") + F.expr(_SHIFT)).alias("t"), "o_orderkey")
    events = table(spark, sf_dir, "events").select(F.col("user_id").alias("u"), F.col("ts").alias("t"), "event_id")
    return ranking.asof_join(orders, events, "u", "t", "event_id")


@query(f"SELECT p, count(*) AS n, count(DISTINCT o) AS objects FROM ({O.SMALL}) GROUP BY p")
def agg_predicate_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _star(spark, sf_dir).groupBy("p").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("o").alias("objects"))


_KINDS = "SELECT regexp_extract(s, 'org/([a-z]+)/', 1) AS kind, p FROM"


def _kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _star(spark, sf_dir).select(F.regexp_extract("s", "org/([a-z]+)/", 1).alias("kind"), "p")


@query(f"SELECT kind, p, count(*) AS n FROM ({_KINDS} ({O.SMALL})) GROUP BY ROLLUP (kind, p)")
def agg_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _kinds(spark, sf_dir).rollup("kind", "p").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT kind, p, count(*) AS n FROM ({_KINDS} ({O.SMALL})) GROUP BY CUBE (kind, p)")
def agg_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _kinds(spark, sf_dir).cube("kind", "p").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT kind, p, count(*) AS n FROM ({_KINDS} ({O.SMALL})) GROUP BY GROUPING SETS ((kind), (p))")
def agg_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _kinds(spark, sf_dir).groupingSets([["kind"], ["p"]], "kind", "p").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT p, count(DISTINCT s) AS subjects, true AS near FROM ({O.SMALL}) GROUP BY p")
def agg_approx(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Approximate counts of subjects, held against exact ones: within four times the error that was asked for."""
    found = _star(spark, sf_dir).groupBy("p").agg(F.approx_count_distinct("s", 0.02).alias("about"), F.count_distinct("s").alias("subjects"))
    return found.select("p", "subjects", (F.abs(F.col("about") - F.col("subjects")) <= F.greatest(F.lit(1.0), 0.08 * F.col("subjects"))).alias("near"))


@query(f"SELECT s, min(source) AS source FROM (SELECT {O.F['F16'][0][1]} AS s, 0 AS source FROM customer UNION ALL SELECT {O.F['F16'][1][1]}, 1 FROM orders UNION ALL SELECT {O.F['F16'][2][1]}, 2 FROM events) GROUP BY s")
def win_first_provenance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of equal tuples the one from the first map, with where it came from."""
    out = None
    for i, m in enumerate(W.F16):
        df = compile_op(construct.lateral_form(triples_map(m), distinct=True), Context(spark, sf_dir)).withColumn("source", F.lit(i))
        out = df if out is None else out.unionByName(df)
    first = F.row_number().over(Window.partitionBy("s", "p", "o").orderBy("source"))
    return out.withColumn("rank", first).filter("rank = 1").select("s", "source")


@query(f"SELECT s, p, CAST(dense_rank() OVER (PARTITION BY p ORDER BY s) AS BIGINT) AS id FROM ({O.SMALL})")
def win_dense_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dictionary ids of subjects within each predicate."""
    return ranking.dense_ids(_star(spark, sf_dir).select("s", "p"), "p", "s").select("s", "p", "id")


@query(f"SELECT p, kind, sum(n) OVER (PARTITION BY p ORDER BY kind) AS running FROM (SELECT p, kind, count(*) AS n FROM ({_KINDS} ({O.SMALL})) GROUP BY p, kind)")
def win_running(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = _kinds(spark, sf_dir).groupBy("p", "kind").agg(F.count(F.lit(1)).alias("n"))
    up_to = Window.partitionBy("p").orderBy("kind").rowsBetween(Window.unboundedPreceding, 0)
    return counts.select("p", "kind", F.sum("n").over(up_to).alias("running"))


@query(f"SELECT o, count(*) AS degree FROM ({O.rows([O.F['F6'][5]])}) GROUP BY o ORDER BY degree DESC, o LIMIT 10")
def topk_degree(spark: SparkSession, sf_dir: str) -> DataFrame:
    links = run(W.doc(only(W.F6, 4), only(W.F3, 0)), spark, sf_dir, TUNED).filter(F.col("p") == f"<{V}placedBy>")
    return links.groupBy("o").agg(F.count(F.lit(1)).alias("degree")).orderBy(F.desc("degree"), "o").limit(10)


@query(f"SELECT {O.F['F16'][0][1]} AS s FROM customer INTERSECT SELECT {O.F['F16'][1][1]} FROM orders")
def set_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = (run(W.doc(m), spark, sf_dir).select("s") for m in W.F16[:2])
    return a.intersect(b)


@query(f"SELECT {O.F['F16'][0][1]} AS s FROM customer EXCEPT SELECT {O.F['F16'][1][1]} FROM orders")
def set_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = (run(W.doc(m), spark, sf_dir).select("s") for m in W.F16[:2])
    return a.exceptAll(b).distinct()


# --- functions

def _computed(spark: SparkSession, sf_dir: str, source: LogicalSource, **columns) -> DataFrame:
    op: A.Op = A.Source(source, "r")
    for name, e in columns.items():
        op = A.Extend(op, name, e)
    return compile_op(A.Project(op, tuple(columns)), Context(spark, sf_dir))


_r = lambda name: Ref("r", name)
_c = lambda name, *args: Call(name, tuple(Const(a) if isinstance(a, str) else a for a in args))


@query("SELECT p_partkey AS k, upper(p_name) AS u, lower(p_name) AS l, CAST(length(p_name) AS VARCHAR) AS n, substring(p_name, 2, 3) AS sub, replace(p_name, 'a', 'o') AS r, regexp_matches(p_name, '[0-9]') AS m, starts_with(p_name, 'p') AS st, contains(p_name, 'e') AS ct FROM part")
def expr_string(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _r("p_name")
    return _computed(spark, sf_dir, W.PART, k=_r("p_partkey"), u=_c("ucase", n), l=_c("lcase", n), n=_c("strlen", n), sub=_c("substr", n, "2", "3"), r=_c("replace", n, "a", "o"), m=_c("regex", n, "[0-9]"), st=_c("strstarts", n, "p"), ct=_c("contains", n, "e"))


@query("SELECT p_partkey AS k, url_encode(p_brand) AS brand, url_encode(p_name) AS name FROM part")
def expr_encode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _computed(spark, sf_dir, W.PART, k=_r("p_partkey"), brand=_c("encode", _r("p_brand")), name=_c("encode", _r("p_name")))


@query(f"SELECT doc_id AS k, {O.lit('text')} AS t FROM documents")
def expr_escape(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _computed(spark, sf_dir, LogicalSource("documents"), k=_r("doc_id"), t=_c("literal", _r("text")))


@query("SELECT p_partkey AS k, p_size + 1.0::DOUBLE AS a, p_size - 1.0::DOUBLE AS s, p_size * 2.0::DOUBLE AS m, CASE WHEN p_size <> 7 THEN 1.0::DOUBLE / (p_size - 7) END AS d, CAST(NULL AS DOUBLE) AS e FROM part")
def expr_math(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Division by zero and text that is no number leave a variable unbound."""
    n = _r("p_size")
    return _computed(spark, sf_dir, W.PART, k=_r("p_partkey"), a=_c("+", n, "1"), s=_c("-", n, "1"), m=_c("*", n, "2"), d=_c("/", "1", _c("-", n, "7")), e=_c("+", _r("p_brand"), "1"))


@query(f"SELECT o_orderkey AS k, {O.when('o_orderdate')} AS t, CAST(year(o_orderdate) AS VARCHAR) AS y, CAST(month(o_orderdate) AS VARCHAR) AS m, CAST(day(o_orderdate) AS VARCHAR) AS d FROM orders")
def expr_date(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _r("o_orderdate")
    return _computed(spark, sf_dir, W.ORDERS, k=_r("o_orderkey"), t=_c("str", t), y=_c("year", t), m=_c("month", t), d=_c("day", t))


@query("SELECT o_orderkey AS k, CASE WHEN o_orderstatus = 'F' THEN 'done' ELSE 'open' END AS i, coalesce(nullif(o_orderstatus, 'F'), 'none') AS c, o_orderstatus IS NOT NULL AS b, o_orderstatus IN ('F', 'P') AS n FROM orders")
def expr_cond(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _r("o_orderstatus")
    hidden = _c("if", _c("=", s, "F"), Var("nothing"), s)
    return _computed(spark, sf_dir, W.ORDERS, k=_r("o_orderkey"), i=_c("if", _c("=", s, "F"), "done", "open"), c=_c("coalesce", hidden, "none"), b=_c("bound", s), n=_c("in", s, "F", "P"))


@query("SELECT vec_id, CAST(count(*) AS BIGINT) AS n, CAST(min(pos) AS BIGINT) AS first, CAST(max(pos) AS BIGINT) AS last FROM (SELECT vec_id, unnest(range(len(embedding))) AS pos FROM embeddings) GROUP BY vec_id")
def expr_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = load(spark, W.F28.source, sf_dir)
    return items.groupBy("vec_id").agg(F.count(F.lit(1)).alias("n"), F.min("pos").cast("long").alias("first"), F.max("pos").cast("long").alias("last"))


@query("SELECT event_id, 'k' AS key, json_extract_string(props, '$.k') AS value FROM events")
def expr_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of an object whose names aren't known beforehand, as records of key and value."""
    entries = LogicalSource("events", "json_column", column="props", schema="MAP<STRING, STRING>", iterator="_record")
    return _computed(spark, sf_dir, entries, event_id=_r("event_id"), key=_r("key"), value=_r("value"))


@query(f"SELECT s, {O.when('ts')} AS lex, '{XSD}dateTime' AS dt, '' AS lang FROM (SELECT {O.iri('event/', O.num('event_id'))} AS s, ts FROM events) UNION ALL SELECT {O.iri('doc/', O.num('doc_id'))}, text, 'http://www.w3.org/1999/02/22-rdf-syntax-ns#langString', lang FROM documents")
def expr_term_accessors(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = run(W.doc(only(W.F8, 1), only(W.F24, 0)), spark, sf_dir)
    o = F.col("o")
    return made.select("s", terms.lexical(o).alias("lex"), terms.datatype_of(o).alias("dt"), terms.language_of(o).alias("lang"))


@query("SELECT doc_id, sha256(text) AS digest, substring(sha256(text), 1, 16) AS label FROM documents")
def expr_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests as they make labels of blank nodes of a fixed length."""
    digest = _c("sha256", _r("text"))
    return _computed(spark, sf_dir, LogicalSource("documents"), doc_id=_r("doc_id"), digest=digest, label=_c("substr", digest, "1", "16"))


@query("SELECT p_partkey, url_encode(p_brand) AS own, url_encode(p_brand) AS python FROM part")
def udf_encode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select("p_partkey", terms.percent_encode(F.col("p_brand")).alias("own"), registry.percent_encode_py("p_brand").alias("python"))


@query(f"SELECT s, count(DISTINCT o) AS degree FROM ({O.tuples('F14')}) GROUP BY s")
def udaf_degree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ranking.counted_in_parts(run(W.doc(W.F14), spark, sf_dir), "s", "o", registry.distinct_terms)


@query(O.rows([("nation", O.iri("nation/", O.num("n_nationkey")), O.v("name"), O.lit("n_name")), ("nation", O.iri("nation/", O.num("n_nationkey")), O.v("key"), O.lit(O.num("n_nationkey")))]))
def udtf_expand(spark: SparkSession, sf_dir: str) -> DataFrame:
    subject = terms.iri(F.concat(F.lit(EX + "nation/"), F.col("n_nationkey").cast("string")))
    made = table(spark, sf_dir, "nation").select(subject.alias("a"), F.array(F.lit(f"<{V}name>"), F.lit(f"<{V}key>")).alias("b"), F.array(terms.literal(F.col("n_name")), terms.literal(F.col("n_nationkey").cast("string"))).alias("c"))
    made.createOrReplaceTempView("tf_rows")
    spark.udtf.register("tf_expand", registry.ExpandRow)
    return spark.sql("SELECT t.s, t.p, t.o FROM tf_rows, LATERAL tf_expand(a, b, c) AS t")


@query(f"SELECT p, count(*) AS n, min({O.lit(chr(39) + 'a\"b' + chr(39))}) AS q FROM ({O.tuples('F1')}) GROUP BY p")
def sql_surface(spark: SparkSession, sf_dir: str) -> DataFrame:
    registry.register(spark)
    registry.register_view(run(W.doc(W.F1), spark, sf_dir))
    return spark.sql("SELECT p, count(*) AS n, min(tf_literal('a\"b')) AS q FROM tuples WHERE s LIKE concat('%', tf_encode('region'), '%') GROUP BY p")


# --- streams

def _events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.streaming.generate import read_stream

    path = scratch(spark)
    table(spark, sf_dir, "events").write.parquet(path)
    return read_stream(spark, path, spark.read.parquet(path).schema)


_DID = only(W.F14, 0)


@query(O.bag("F14"))
def stream_generate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.streaming.generate import generate, run_to_table

    return run_to_table(generate(_events_stream(spark, sf_dir), _DID), scratch(spark))


@query(O.tuples("F14"))
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tuples once within a watermark that is wider than the data, so the static equivalent is DISTINCT."""
    from tupleforge.streaming.generate import generate, run_to_table, unique_within

    return run_to_table(unique_within(generate(_events_stream(spark, sf_dir), _DID, ("ts",)), "ts", "3650 days").select("s", "p", "o"), scratch(spark))


@query(O.rows([("events JOIN customer ON user_id = c_custkey", O.iri("event/", O.num("event_id")), O.v("by"), O.iri("customer/", O.num("c_custkey"))), ("events", O.iri("event/", O.num("event_id")), O.v("kind"), O.lit("event_type"))], distinct=False))
def stream_joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A document over a stream, with a referencing object map to a table."""
    from tupleforge.streaming.generate import generate_document, run_to_table

    events = LogicalSource("events")
    m = TriplesMap("event", events, W.iri("event/{event_id}"), (W.po("kind", W.R("event_type")), W.po("by", RefObject("buyer", (("user_id", "c_custkey"),)))))
    doc = W.doc(m, TriplesMap("buyer", W.CUSTOMER, W.iri("customer/{c_custkey}")))
    return run_to_table(generate_document(doc, {events: _events_stream(spark, sf_dir)}, spark, sf_dir), scratch(spark))


@query(f"SELECT s, o, before FROM (SELECT {O.iri('customer/', O.num('user_id'))} AS s, {O.lit('event_type')} AS o, lag({O.lit('event_type')}) OVER (PARTITION BY user_id ORDER BY ts, event_type) AS before FROM events) WHERE before IS NULL OR before <> o")
def stream_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A state of our own for each subject: its last object; tuples that change it come out."""
    from tupleforge.streaming.generate import changes, generate, run_to_table

    return run_to_table(changes(generate(_events_stream(spark, sf_dir), _DID, ("ts",)), "ts").select("s", "o", "before"), scratch(spark))


def _windows(spark: SparkSession, sf_dir: str, kind: str, length: str, slide: str | None = None) -> DataFrame:
    """Windows over a stream, all that have begun: the complete result after the last batch."""
    from tupleforge.streaming.generate import generate, run_to_table, windowed_counts

    stream = generate(_events_stream(spark, sf_dir), _DID, ("ts",))
    return run_to_table(windowed_counts(stream, "ts", kind, length, slide, "3650 days"), scratch(spark), "complete")


_STAMP = "strftime({}, '%Y-%m-%dT%H:%M:%S.%f')"


@query(f"SELECT {_STAMP.format('w')} AS w_start, {_STAMP.format('w + INTERVAL 1 HOUR')} AS w_end, {O.v('did')} AS p, count(*) AS n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS w FROM events) GROUP BY w")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windows(spark, sf_dir, "tumbling", "1 hour")


@query(f"SELECT {_STAMP.format('w')} AS w_start, {_STAMP.format('w + INTERVAL 1 HOUR')} AS w_end, {O.v('did')} AS p, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) - x * INTERVAL 30 MINUTE AS w FROM events, range(2) AS r(x)) GROUP BY w")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windows(spark, sf_dir, "sliding", "1 hour", "30 minutes")


@query(
    f"SELECT {_STAMP.format('min(ts)')} AS w_start, {_STAMP.format('max(ts) + INTERVAL 5 MINUTE')} AS w_end, {O.v('did')} AS p, count(*) AS n FROM (SELECT ts, sum(new) OVER (ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM (SELECT ts, CASE WHEN ts - lag(ts) OVER (ORDER BY ts) < INTERVAL 5 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY session"
)
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windows(spark, sf_dir, "session", "5 minutes")


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
