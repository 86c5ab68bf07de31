"""SQL for DuckDB that gives the same rows as the registered queries, written by hand from the patterns of the fixtures.

Nothing here looks at the engine's plans, so a fault in translation can't cancel itself out.
"""

from __future__ import annotations

from tupleforge.functions.terms import EX, RDF_TYPE, XSD, V

TYPE = f"'<{RDF_TYPE}>'"


def v(name: str) -> str:
    return f"'<{V}{name}>'"


def num(c: str) -> str:
    return f"CAST({c} AS VARCHAR)"


def money(c: str) -> str:
    return f"CAST(CAST({c} AS DECIMAL(18,2)) AS VARCHAR)"


def when(c: str) -> str:
    return f"strftime({c}, '%Y-%m-%dT%H:%M:%S.%f')"


def enc(c: str) -> str:
    return f"url_encode({c})"


def iri(head: str, *tail: str) -> str:
    return f"'<{EX}{head}' || {' || '.join(tail)} || '>'"


def esc(c: str) -> str:
    return f"replace(replace(replace(replace(replace({c}, chr(92), chr(92) || chr(92)), '\"', chr(92) || '\"'), chr(10), chr(92) || 'n'), chr(13), chr(92) || 'r'), chr(9), chr(92) || 't')"


def lit(c: str) -> str:
    return f"'\"' || {esc(c)} || '\"'"


def typed(text: str, kind: str) -> str:
    return f"'\"' || {text} || '\"^^<{XSD}{kind}>'"


def label(c: str) -> str:
    return f"replace(replace(replace({enc(c)}, '_', '_5F'), '~', '_7E'), '%', '_')"


#: A pattern: FROM clause, subject, predicate, object.
Pattern = tuple[str, str, str, str]

_R, _N = iri("region/", num("r_regionkey")), iri("nation/", num("n_nationkey"))
_C, _S, _P = iri("customer/", num("c_custkey")), iri("supplier/", num("s_suppkey")), iri("part/", num("p_partkey"))
_O, _L, _E = iri("order/", num("o_orderkey")), iri("line/", num("l_orderkey"), "'/'", num("l_linenumber")), iri("event/", num("event_id"))

F: dict[str, list[Pattern]] = {
    "F1": [("region", _R, TYPE, v("Region")), ("region", _R, v("name"), lit("r_name"))],
    "F2": [("nation", _N, TYPE, v("Nation")), ("nation", _N, v("name"), lit("n_name")), ("nation JOIN region ON n_regionkey = r_regionkey", _N, v("inRegion"), _R)],
    "F3": [
        ("customer", _C, TYPE, v("Customer")), ("customer", _C, v("name"), lit("c_name")), ("customer", _C, v("acctbal"), typed(money("c_acctbal"), "decimal")),
        ("customer", _C, v("segment"), lit("c_mktsegment")), ("customer JOIN nation ON c_nationkey = n_nationkey", _C, v("inNation"), _N),
    ],
    "F4": [("supplier", _S, TYPE, v("Supplier")), ("supplier", _S, v("name"), lit("s_name")), ("supplier", _S, v("acctbal"), typed(money("s_acctbal"), "decimal")), ("supplier JOIN nation ON s_nationkey = n_nationkey", _S, v("inNation"), _N)],
    "F5": [("part", _P, TYPE, v("Part")), ("part", _P, v("name"), lit("p_name")), ("part", _P, v("brand"), lit("p_brand")), ("part", _P, v("size"), typed(num("p_size"), "integer")), ("part", _P, v("retailprice"), typed(money("p_retailprice"), "decimal"))],
    "F6": [
        ("orders", _O, TYPE, v("Order")), ("orders", _O, v("status"), lit("o_orderstatus")), ("orders", _O, v("total"), typed(money("o_totalprice"), "decimal")),
        ("orders", _O, v("date"), typed(when("o_orderdate"), "dateTime")), ("orders", _O, v("priority"), lit("o_orderpriority")), ("orders JOIN customer ON o_custkey = c_custkey", _O, v("placedBy"), _C),
    ],
    "F7": [
        ("lineitem", _L, TYPE, v("Line")), ("lineitem", _L, v("qty"), typed(money("l_quantity"), "decimal")), ("lineitem", _L, v("flag"), lit("l_returnflag")), ("lineitem", _L, v("shipped"), typed(when("l_shipdate"), "dateTime")),
        ("lineitem JOIN orders ON l_orderkey = o_orderkey", _L, v("ofOrder"), _O), ("lineitem JOIN part ON l_partkey = p_partkey", _L, v("ofPart"), _P), ("lineitem JOIN supplier ON l_suppkey = s_suppkey", _L, v("bySupplier"), _S),
    ],
    "F8": [
        ("events", _E, TYPE, v("Event")), ("events", _E, v("kind"), lit("event_type")), ("events", _E, v("at"), typed(when("ts"), "dateTime")),
        ("events", _E, v("k"), typed("json_extract_string(props, '$.k')", "integer")), ("events", _E, v("user"), iri("customer/", num("user_id"))),
    ],
    "F14": [("events", iri("customer/", num("user_id")), v("did"), lit("event_type"))],
    "F15": [("lineitem", iri("part/", num("l_partkey")), v("suppliedBy"), iri("supplier/", num("l_suppkey")))],
    "F16": [(t, iri("customer/", num(c)), v("known"), v("yes")) for t, c in (("customer", "c_custkey"), ("orders", "o_custkey"), ("events", "user_id"))],
    "F17": [("lineitem", _L, v("from"), iri("supplier/", num("l_suppkey")))],
    "F18": [("orders", _O, v("by"), iri("customer/", num("o_custkey")))],
    "F19": [("orders", iri("customer/", num("o_custkey")), v("bought"), _O)],
    "F20": [("orders a JOIN orders b ON a.o_custkey = b.o_custkey", iri("customer/", num("a.o_custkey")), f"'<{V}p-' || {enc('a.o_orderstatus')} || '>'", iri("order/", num("b.o_orderkey")))],
    "F22": [("conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn - 1 = b.turn", iri("turn/", num("a.conv_id"), "'/'", num("a.turn")), v("replyTo"), iri("turn/", num("b.conv_id"), "'/'", num("b.turn")))],
    "F23": [("orders", _O, v("status"), lit("nullif(o_orderstatus, 'P')")), ("orders", _O, v("sameStatus"), iri("state/", enc("nullif(o_orderstatus, 'P')")))],
    "F24": [("documents", iri("doc/", num("doc_id")), v("text"), f"'\"' || {esc('text')} || '\"@' || lang"), ("documents", iri("doc/", num("doc_id")), v("source"), lit("source"))],
    "F25": [("pages", iri("page/", num("page_id")), v("url"), f"""CASE WHEN NOT regexp_matches(url, '[\\x00-\\x20<>"{{}}|^`\\\\]') THEN '<' || url || '>' END""")],
    "F27": [("part", f"'_:' || {label(chr(39) + 'b' + chr(39) + ' || ' + num('p_partkey'))}", v("label"), lit("p_brand || ' / ' || p_type"))],
    "F28": [("(SELECT vec_id, label, unnest(range(len(embedding))) AS pos FROM embeddings)", iri("vec/", num("vec_id"), "'/'", num("pos")), v("label"), typed(num("label"), "integer"))],
    "F29": [("labels", iri("doc/", num("doc_id")), v("quality"), typed(num("quality"), "integer")), ("labels", iri("doc/", num("doc_id")), v("toxic"), typed(num("toxic"), "integer")), ("benchmark", iri("item/", num("item_id")), v("text"), lit("text"))],
}
_REC = "(SELECT * FROM orders, range(CASE WHEN o_orderkey % 23 < 3 THEN 20 ELSE 1 END))"
F["F13"] = [(_REC, iri("rec/", num("o_orderkey")), v(p), o) for p, o in (("a", lit(num("o_custkey"))), ("b", lit("o_orderstatus")), ("c", lit(money("o_totalprice"))), ("d", lit("o_orderpriority")))]


def patterns(*names: str) -> list[Pattern]:
    return [p for n in names for p in F[n]]


def rows(found: list[Pattern], distinct: bool = True) -> str:
    """Tuples of patterns as a set or a bag; a tuple with an unbound component isn't made."""
    parts = [f"SELECT * FROM (SELECT {s} AS s, {p} AS p, {o} AS o FROM {source}) WHERE s IS NOT NULL AND p IS NOT NULL AND o IS NOT NULL" for source, s, p, o in found]
    return (" UNION " if distinct else " UNION ALL ").join(parts) if len(parts) > 1 or not distinct else parts[0].replace("SELECT *", "SELECT DISTINCT *", 1)


def tuples(*names: str) -> str:
    return rows(patterns(*names))


def bag(*names: str) -> str:
    return rows(patterns(*names), distinct=False)


STAR = tuples(*(f"F{i}" for i in range(1, 9)))
SMALL = tuples("F1", "F2", "F3", "F4")
