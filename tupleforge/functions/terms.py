"""N-Quads terms as strings, rendered inside Spark's code generation, with the same functions in plain Python for the reference engines.

A term is one string: <iri>, _:label, "text", "text"^^<datatype> or "text"@language. An unbound term is NULL.
"""

from __future__ import annotations

import datetime
import decimal
from urllib.parse import quote

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

EX = "http://ex.org/"
V = "http://ex.org/v#"
#: Names of the W3C vocabularies.
RDF_TYPE = "http://www.w3.org/1999/02/22-rdf-syntax-ns#type"
XSD = "http://www.w3.org/2001/XMLSchema#"
#: The graph of tuples that name none.
DEFAULT_GRAPH = ""
#: Characters that an IRI can't hold.
BAD_IRI = "[\\x00-\\x20<>\"{}|^`\\\\]"


def text(c: Column, kind: T.DataType | None) -> Column:
    """The lexical form of a value of a given type: digits that read back as the same number, microseconds for times.

    Money and the like get their number of decimals from the source, which declares a type for them.
    """
    if isinstance(kind, T.StringType) or kind is None:
        return c
    if isinstance(kind, T.DoubleType | T.FloatType):
        written = canonical(c, kind).cast("string")
        return F.when(written == "Infinity", "INF").when(written == "-Infinity", "-INF").otherwise(written)
    if isinstance(kind, T.TimestampType | T.TimestampNTZType):
        return F.date_format(c, "yyyy-MM-dd'T'HH:mm:ss.SSSSSS")
    return c.cast("string")


def canonical(c: Column, kind: T.DataType | None) -> Column:
    """A value such that equal texts come from equal values only, and the other way round: there is one zero."""
    return c + F.lit(0.0).cast(kind) if isinstance(kind, T.DoubleType | T.FloatType) else c


def percent_encode(c: Column) -> Column:
    return F.replace(F.replace(F.replace(F.url_encode(c), F.lit("+"), F.lit("%20")), F.lit("*"), F.lit("%2A")), F.lit("%7E"), F.lit("~"))


def escape(c: Column) -> Column:
    for seen, written in (("\\", "\\\\"), ('"', '\\"'), ("\n", "\\n"), ("\r", "\\r"), ("\t", "\\t")):
        c = F.replace(c, F.lit(seen), F.lit(written))
    return c


def unescape(c: Column) -> Column:
    c = F.replace(c, F.lit("\\\\"), F.lit("\x00"))
    for written, seen in (('\\"', '"'), ("\\n", "\n"), ("\\r", "\r"), ("\\t", "\t"), ("\x00", "\\")):
        c = F.replace(c, F.lit(written), F.lit(seen))
    return c


def label(c: Column) -> Column:
    """A blank node label that tells different texts apart."""
    return F.replace(F.replace(F.replace(percent_encode(c), F.lit("_"), F.lit("_5F")), F.lit("~"), F.lit("_7E")), F.lit("%"), F.lit("_"))


def iri(c: Column, checked: bool = True) -> Column:
    made = F.concat(F.lit("<"), c, F.lit(">"))
    return F.when(~c.rlike(BAD_IRI), made) if checked else made


def literal(c: Column, escaped: bool = True) -> Column:
    return F.concat(F.lit('"'), escape(c) if escaped else c, F.lit('"'))


def typed(c: Column, datatype: str, escaped: bool = True) -> Column:
    return F.concat(F.lit('"'), escape(c) if escaped else c, F.lit(f'"^^<{datatype}>'))


def tagged(c: Column, language: Column) -> Column:
    return F.concat(F.lit('"'), escape(c), F.lit('"@'), language)


def bnode(c: Column) -> Column:
    return F.concat(F.lit("_:"), label(c))


def lexical(term: Column) -> Column:
    """What is between the delimiters of a term."""
    inner = F.regexp_extract(term, r'(?s)^"(.*)"(?:\^\^<[^>]*>|@[A-Za-z0-9\-]+)?$', 1)
    return F.when(is_literal(term), unescape(inner)).when(is_iri(term), F.substring(term, F.lit(2), F.length(term) - 2)).when(is_blank(term), F.substring(term, F.lit(3), F.length(term)))


def language_of(term: Column) -> Column:
    return F.regexp_extract(term, r'(?s)^".*"@([A-Za-z0-9\-]+)$', 1)


def datatype_of(term: Column) -> Column:
    found = F.regexp_extract(term, r'(?s)^".*"\^\^<([^>]*)>$', 1)
    return F.when(is_literal(term), F.when(found != "", found).when(language_of(term) != "", F.lit("http://www.w3.org/1999/02/22-rdf-syntax-ns#langString")).otherwise(XSD + "string"))


def is_iri(term: Column) -> Column:
    return F.startswith(term, F.lit("<"))


def is_blank(term: Column) -> Column:
    return F.startswith(term, F.lit("_:"))


def is_literal(term: Column) -> Column:
    return F.startswith(term, F.lit('"'))


# --- the same in Python

def py_encode(x: str) -> str:
    return x if x.isascii() and x.isalnum() else quote(x, safe="-_.~")


def py_escape(x: str) -> str:
    return x.replace("\\", "\\\\").replace('"', '\\"').replace("\n", "\\n").replace("\r", "\\r").replace("\t", "\\t")


def py_label(x: str) -> str:
    return py_encode(x).replace("_", "_5F").replace("~", "_7E").replace("%", "_")


def py_iri(x: str) -> str | None:
    return None if any(c <= " " or c in '<>"{}|^`\\' for c in x) else f"<{x}>"


def py_text(x) -> str:
    """Lexical form of a Python value, as `text` has it."""
    if type(x) in (str, int):
        return str(x)
    if isinstance(x, bool):
        return str(x).lower()
    if isinstance(x, decimal.Decimal):
        return format(x, "f")
    if isinstance(x, float):
        if x != x or x in (float("inf"), float("-inf")):
            return "NaN" if x != x else "INF" if x > 0 else "-INF"
        sign, digits, exponent = decimal.Decimal(repr(x + 0.0)).normalize().as_tuple()
        shown, power = "".join(map(str, digits)), len(digits) + exponent - 1
        if not x:
            return "0.0"
        if -3 <= power < 7:
            whole = format(abs(decimal.Decimal(repr(x))), "f")
            return "-" * sign + (whole if "." in whole else whole + ".0")
        return "-" * sign + f"{shown[0]}.{shown[1:] or 0}E{power}"
    if isinstance(x, datetime.datetime):
        return x.strftime("%Y-%m-%dT%H:%M:%S.%f")
    return str(x)
