"""Logical sources: where records come from, in which formulation, and how they are reached.

Parquet tables, views, queries, CSV, JSON, XML and text files, JSON or XML held in a column of a table, and arrays to iterate
over all become one frame with a column for each reference.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class LogicalSource:
    """location: a table name under the data folder, a path, a view or SQL text; kind: table, view, query, csv, json, xml, text,
    json_column or xml_column.

    iterator: where the records are: a JSONPath ("$", "$[*]", "$.stops[*]", "$.a.b[*].c"), an XPath ("/list/row", "//row") or the name of
    a column with an array or map. schema: types of the references, needed for json_column and xml_column; without it, values of files
    keep the text that stands there. lexical: types that say how references are written, such as ("price", "decimal(18,2)"); what doesn't
    fit is unbound. keys: sets of references declared unique. null_value: the text that means unbound. multi: references that may have
    several values.
    """

    location: str
    kind: str = "table"
    iterator: str | None = None
    schema: str | None = None
    keys: tuple[frozenset[str], ...] = ()
    options: tuple[tuple[str, str], ...] = field(default=())
    null_value: str | None = None
    multi: frozenset[str] = frozenset()
    column: str | None = None
    determinants: tuple[frozenset[str], ...] = ()
    lexical: tuple[tuple[str, str], ...] = ()

    def same_records(self, other: LogicalSource) -> bool:
        """Whether both emit the same bag of records: location, formulation and iterator agree."""
        own = lambda x: (x.location, x.kind, x.iterator, x.column, x.options, x.null_value, x.lexical)
        return own(self) == own(other)


def steps_of(iterator: str) -> list[str]:
    """The steps of an iterator, each a field's name or "*" for every element: of a JSONPath, an XPath, or a plain column name."""
    if iterator.startswith("/"):
        return [s for s in iterator.split("/") if s]
    found = re.findall(r"\[\*\]|\.\*|\['([^']*)'\]|\[\"([^\"]*)\"\]|\.?([^.\[\]$]+)", iterator.removeprefix("$"))
    return ["".join(names) or "*" for names in found]


def load(spark: SparkSession, source: LogicalSource, sf_dir: str) -> DataFrame:
    options = dict(source.options)
    path = source.location.format(sf_dir=sf_dir)
    table = lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet")
    steps = steps_of(source.iterator) if source.iterator else []
    match source.kind:
        case "table":
            df = table(path)
        case "view":
            df = spark.table(path)
        case "query":
            for name in options.pop("tables", "").split():
                table(name).createOrReplaceTempView(name)
            df = spark.sql(path)
        case "csv":
            reader = spark.read.options(header=True, **options)
            df = (reader.schema(source.schema) if source.schema else reader).csv(path)
        case "json":
            # A file of lines is split among tasks; a document ("multiLine") is one record, or one for each element of its array.
            reader = spark.read.options(**({"primitivesAsString": "true"} | options))
            df = (reader.schema(source.schema) if source.schema else reader).json(path)
            if steps[:1] == ["*"]:
                steps = steps[1:]
        case "xml":
            # The reader takes elements of one name, wherever they stand; that keeps large files splittable.
            if source.iterator and source.iterator.startswith("/"):
                options, steps = {"rowTag": steps[-1]} | options, []
            reader = spark.read.format("xml").options(**({"inferSchema": "false", "attributePrefix": "@"} | options))
            df = (reader.schema(source.schema) if source.schema else reader).load(path)
        case "text":
            df = spark.read.text(path)
        case "json_column":
            # Each record is parsed once, whatever number of references reads it.
            rows = table(path)
            df = rows.withColumn("_record", F.from_json(source.column, source.schema, {"mode": "PERMISSIVE"}))
            df = df.select(*rows.columns, "_record.*") if isinstance(df.schema["_record"].dataType, T.StructType) else df
        case "xml_column":
            rows = table(path)
            df = rows.withColumn("_record", F.from_xml(source.column, source.schema, {"mode": "PERMISSIVE"})).select(*rows.columns, "_record.*")
        case _:
            raise ValueError(f"no such kind of source: {source.kind}")
    if steps:
        df = iterated(df, steps)
    if source.kind in ("json", "xml", "json_column", "xml_column") or steps:
        df = with_paths(df, "/" if "xml" in source.kind else ".")
    for name, kind in source.lexical:
        df = df.withColumn(name, F.col(f"`{name}`").try_cast(kind))
    if source.null_value is not None:
        df = df.select(*[F.when(F.col(f"`{c}`") != source.null_value, F.col(f"`{c}`")).alias(c) if t == "string" else F.col(f"`{c}`") for c, t in df.dtypes])
    return df


def iterated(df: DataFrame, steps: list[str]) -> DataFrame:
    """A record for each thing that the steps lead to: its fields beside the columns above it (where names clash, its own), and its place.

    A step into an array stands for all its elements, whether or not it says so; a map's entries are records of key and value.
    """
    above, at = [c for c in df.columns if c != steps[0]], F.col(f"`{steps[0]}`")
    frame = df.select(*[F.col(f"`{c}`") for c in above], at.alias("item"))
    placed = False
    for step in [*steps[1:], None]:
        kind = frame.schema["item"].dataType
        kept = [F.col(f"`{c}`") for c in frame.columns if c not in ("item", "pos")]
        if isinstance(kind, T.ArrayType):
            frame, placed = frame.select(*kept, F.posexplode("item").alias("pos", "item")), True
        elif isinstance(kind, T.MapType):
            frame, placed = frame.select(*kept, F.posexplode(F.map_entries("item")).alias("pos", "item")), True
        if step not in (None, "*"):
            here = [F.col("pos")] if placed else []
            frame = frame.select(*[F.col(f"`{c}`") for c in frame.columns if c not in ("item", "pos")], *here, F.col("item")[step].alias("item"))
    if isinstance(frame.schema["item"].dataType, T.StructType):
        own = frame.schema["item"].dataType.names
        frame = frame.select(*[F.col(f"`{c}`") for c in frame.columns if c != "item" and c not in own], *[F.col("item")[c].alias(c) for c in own])
    return frame


def with_paths(df: DataFrame, separator: str) -> DataFrame:
    """The frame with a column for each field inside of structs, named by its path; fields that nothing reads cost nothing.

    An element's own text is text(), or its path if it has attributes beside it.
    """
    out: dict[str, Column] = {}

    def visit(c: Column, kind: T.DataType, path: str) -> None:
        out.setdefault(path, c)
        if isinstance(kind, T.StructType):
            for f in kind.fields:
                visit(c[f.name], f.dataType, path if f.name == "_VALUE" else f"{path}{separator}{f.name}")
                if f.name == "_VALUE":
                    out[path] = c[f.name]

    for f in df.schema.fields:
        visit(F.col(f"`{f.name}`"), f.dataType, "text()" if f.name == "_VALUE" else f.name)
    return df.select(*[c.alias(path) for path, c in out.items()])


def access(kind: str, record, reference: str):
    """A value of a record that is kept as one text: JSON by path, XML by XPath (an absent node is unbound, not empty)."""
    if kind == "json":
        return F.get_json_object(record, reference if reference.startswith("$") else f"$.{reference}")
    if kind == "variant":
        return F.try_variant_get(F.try_parse_json(record), reference if reference.startswith("$") else f"$.{reference}", "string")
    if kind == "xml":
        return F.nullif(F.xpath_string(record, F.lit(reference)), F.lit(""))
    return F.col(reference)
