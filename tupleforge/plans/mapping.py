"""Mapping documents: triples maps with term maps and referencing object maps; and a reader for their Turtle form."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from tupleforge.functions.exprs import Call, Const, Expr, Native, Ref, concat
from tupleforge.functions.terms import RDF_TYPE
from tupleforge.sources.logical import LogicalSource


@dataclass(frozen=True)
class TermMap:
    """kind: constant (value is an N-Quads term), reference, template or expr (Spark SQL over `refs`)."""

    kind: str
    value: str
    term_type: str = "iri"
    datatype: str | None = None
    lang: str | None = None
    lang_ref: str | None = None
    refs: tuple[str, ...] = ()

    @staticmethod
    def constant(term: str) -> TermMap:
        return TermMap("constant", term if term[:1] in '<"_' else f"<{term}>")

    @staticmethod
    def reference(ref: str, term_type: str = "literal", **more) -> TermMap:
        return TermMap("reference", ref, term_type, **more)

    @staticmethod
    def template(pattern: str, term_type: str = "iri", **more) -> TermMap:
        return TermMap("template", pattern, term_type, **more)

    @staticmethod
    def expr(sql: str, refs: tuple[str, ...], term_type: str = "literal", **more) -> TermMap:
        return TermMap("expr", sql, term_type, refs=refs, **more)

    def segments(self) -> list[tuple[bool, str]]:
        """(is a slot, text) of a template; doubled or escaped braces stand for themselves."""
        out: list[tuple[bool, str]] = []
        for part in re.findall(r"\\[{}]|\{[^{}]+\}|[^{}\\]+|\\", self.value):
            if part[0] == "{" and part[-1] == "}":
                out.append((True, part[1:-1]))
            else:
                plain = part[1] if len(part) == 2 and part[0] == "\\" else part
                if out and not out[-1][0]:
                    plain = out.pop()[1] + plain
                out.append((False, plain))
        return out

    def references(self) -> frozenset[str]:
        own = {self.value} if self.kind == "reference" else {s for slot, s in self.segments() if slot} if self.kind == "template" else set(self.refs)
        return frozenset(own | ({self.lang_ref} if self.lang_ref else set()))

    def expression(self, record: str) -> Expr:
        if self.kind == "constant":
            return Const(self.value)
        if self.kind == "expr":
            value: Expr = Native(record, self.value, self.refs)
        elif self.kind == "reference":
            value = Ref(record, self.value)
        else:
            encode = self.term_type == "iri"
            value = concat(*[(Call("encode", (Ref(record, s),)) if encode else Ref(record, s)) if slot else Const(s) for slot, s in self.segments()])
        if self.term_type == "iri":
            return Call("iri_encoded" if self.kind == "template" and not re.search(r'[\x00-\x20<>"|^`]', "".join(s for slot, s in self.segments() if not slot)) else "iri", (value,))
        if self.term_type == "bnode":
            return Call("bnode", (value,))
        if self.lang or self.lang_ref:
            return Call("strlang", (value, Ref(record, self.lang_ref) if self.lang_ref else Const(self.lang)))
        return Call("strdt", (value, Const(self.datatype))) if self.datatype else Call("literal", (value,))


@dataclass(frozen=True)
class RefObject:
    """Objects are subjects of another map's records that agree on pairs of references (child, parent)."""

    parent: str
    conditions: tuple[tuple[str, str], ...] = ()


@dataclass(frozen=True)
class PredicateObject:
    predicate: TermMap
    object: TermMap | RefObject


@dataclass(frozen=True)
class TriplesMap:
    name: str
    source: LogicalSource
    subject: TermMap
    predicate_objects: tuple[PredicateObject, ...] = ()
    classes: tuple[str, ...] = ()
    graphs: tuple[TermMap, ...] = ()

    def ordinary(self) -> list[PredicateObject]:
        """Predicate-object maps without joins; classes are type tuples."""
        types = [PredicateObject(TermMap.constant(RDF_TYPE), TermMap.constant(c)) for c in self.classes]
        return types + [po for po in self.predicate_objects if isinstance(po.object, TermMap)]


@dataclass(frozen=True)
class MappingDoc:
    maps: tuple[TriplesMap, ...]

    def map(self, name: str) -> TriplesMap:
        return next(m for m in self.maps if m.name == name)

    def with_map(self, changed: TriplesMap) -> MappingDoc:
        return replace(self, maps=tuple(changed if m.name == changed.name else m for m in self.maps))


# --- Turtle: the subset that mapping documents use, matched on local names of properties

_LEX = re.compile(r'\s+|#[^\n]*|(?P<iri><[^>]*>)|(?P<str>"""(?:[^"\\]|\\.|"(?!""))*"""|"(?:[^"\\]|\\.)*")(?:\^\^(?P<dt>\S+)|@(?P<lang>[\w\-]+))?|(?P<punct>[\[\];,.()])|(?P<word>@?[^\s\[\];,()<>"]+)')


def parse_turtle(text: str) -> list[tuple[str, str, object]]:
    """(subject, predicate, object) with prefixed names expanded and nested nodes named _:n."""
    prefixes: dict[str, str] = {}
    tokens: list[tuple[str, str]] = []
    for m in _LEX.finditer(text):
        if m.lastgroup:
            kind = next(k for k in ("iri", "str", "punct", "word") if m[k] is not None)
            value = m[kind]
            if kind == "word" and value.endswith(".") and len(value) > 1:
                tokens += [(kind, value[:-1]), ("punct", ".")]
            else:
                tokens.append((kind, value))
    out: list[tuple[str, str, object]] = []
    at = fresh = 0

    def node():
        nonlocal at, fresh
        kind, value = tokens[at]
        at += 1
        if kind == "iri":
            return value[1:-1]
        if kind == "str":
            inner = value[3:-3] if value.startswith('"""') else value[1:-1]
            return '"' + re.sub(r"\\(.)", lambda m: {"n": "\n", "t": "\t"}.get(m[1], m[1]), inner)
        if value == "[":
            fresh += 1
            name = f"_:{fresh}"
            pairs(name, "]")
            at += 1
            return name
        if value == "a":
            return "http://www.w3.org/1999/02/22-rdf-syntax-ns#type"
        prefix, colon, local = value.partition(":")
        return prefixes[prefix] + local if colon and prefix in prefixes else value

    def pairs(subject: str, end: str) -> None:
        nonlocal at
        while tokens[at][1] != end:
            if tokens[at][1] == ";":
                at += 1
                continue
            predicate = node()
            while True:
                out.append((subject, predicate, node()))
                if tokens[at][1] != ",":
                    break
                at += 1

    while at < len(tokens):
        if tokens[at][1].lower() in ("@prefix", "prefix"):
            prefixes[tokens[at + 1][1].removesuffix(":")] = tokens[at + 2][1][1:-1]
            at += 3
            if at < len(tokens) and tokens[at][1] == ".":
                at += 1
        else:
            pairs(node(), ".")
            at += 1
    return out


def from_turtle(text: str, sources: dict[str, LogicalSource] | None = None) -> MappingDoc:
    """A mapping document from Turtle; `sources` may replace logical sources by location."""
    found: dict[str, dict[str, list]] = {}
    local = lambda iri: re.split(r"[#/:]", str(iri))[-1]
    for s, p, o in parse_turtle(text):
        found.setdefault(s, {}).setdefault(local(p), []).append(o)
    plain = lambda x: x[1:] if isinstance(x, str) and x.startswith('"') else x
    one = lambda n, key: next((plain(x) for x in found.get(n, {}).get(key, [])), None)

    def source(n: str) -> LogicalSource:
        where = one(n, "source")
        if sources and where in sources:
            return sources[where]
        formulation = {"csv": "csv", "jsonpath": "json", "xpath": "xml", "json": "json", "xml": "xml"}[local(one(n, "referenceFormulation") or "CSV").lower()]
        iterator = one(n, "iterator")
        # One JSON document, unless the file's name says that each line is one.
        whole = formulation == "json" and not str(where).endswith((".jsonl", ".ndjson"))
        return LogicalSource(where, formulation, iterator=None if iterator == "$" else iterator, options=(("multiLine", "true"),) if whole else ())

    def reference(text: str | None) -> str | None:
        """A reference as the name of a column: paths count from the record."""
        return text if text is None else re.sub(r"^(\$\.|\./)", "", text)

    def term_map(n: str, default: str) -> TermMap:
        kind = local(one(n, "termType") or "").lower()
        more = {"datatype": one(n, "datatype"), "lang": one(n, "language")}
        if (c := found.get(n, {}).get("constant")) is not None:
            return TermMap.constant(f'"{c[0][1:]}"' if str(c[0]).startswith('"') else f"<{c[0]}>")
        term_type = {"iri": "iri", "literal": "literal", "blanknode": "bnode"}.get(kind)
        if (t := one(n, "template")) is not None:
            t = re.sub(r"\{(?:\$\.|\./)", "{", t)
            return TermMap.template(t, term_type or ("literal" if more["datatype"] or more["lang"] else "iri"), **more)
        return TermMap.reference(reference(one(n, "reference") or one(n, "column")), term_type or default, **more)

    def constants(values: list) -> list[TermMap]:
        return [TermMap.constant(f'"{x[1:]}"' if x.startswith('"') else f"<{x}>") for x in values]

    def either(n: str, full: str, short: str, default: str) -> list[TermMap]:
        return [term_map(x, default) for x in found[n].get(full, [])] + constants(found[n].get(short, []))

    maps = []
    for name, properties in found.items():
        if "logicalSource" not in properties:
            continue
        subject = properties["subjectMap"][0] if "subjectMap" in properties else None
        pos = []
        for po in properties.get("predicateObjectMap", []):
            objects: list[TermMap | RefObject] = []
            for n in found[po].get("objectMap", []):
                if parent := one(n, "parentTriplesMap"):
                    objects.append(RefObject(parent, tuple((reference(one(c, "child")), reference(one(c, "parent"))) for c in found[n].get("joinCondition", []))))
                else:
                    objects.append(term_map(n, "literal"))
            objects += constants(found[po].get("object", []))
            pos += [PredicateObject(p, o) for p in either(po, "predicateMap", "predicate", "iri") for o in objects]
        s = term_map(subject, "iri") if subject else TermMap.constant(properties["subject"][0])
        graphs = tuple(either(subject, "graphMap", "graph", "iri")) if subject else ()
        maps.append(TriplesMap(name, source(properties["logicalSource"][0]), s, tuple(pos), tuple(found.get(subject, {}).get("class", [])), graphs))
    return MappingDoc(tuple(maps))


def from_dict(doc: dict) -> MappingDoc:
    """A mapping document from plain values: {name: {source, subject, classes, graphs, po: [[predicate, object], ...]}}.

    An object is a dict of TermMap fields, or {"parent": name, "on": [[child, parent], ...]}.
    """
    term = lambda x: TermMap.constant(x) if isinstance(x, str) else TermMap(**x)
    maps = []
    for name, m in doc.items():
        source = LogicalSource(**m["source"]) if isinstance(m["source"], dict) else LogicalSource(m["source"])
        pos = tuple(PredicateObject(term(p), RefObject(o["parent"], tuple(map(tuple, o.get("on", [])))) if isinstance(o, dict) and "parent" in o else term(o)) for p, o in m.get("po", []))
        maps.append(TriplesMap(name, source, term(m["subject"]), pos, tuple(m.get("classes", ())), tuple(map(term, m.get("graphs", ())))))
    return MappingDoc(tuple(maps))
