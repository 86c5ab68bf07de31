"""Functions for SQL users, and Python variants that exist to check the built-in ones against."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tupleforge.functions import terms


def register(spark: SparkSession) -> None:
    """tf_iri, tf_literal and tf_encode as SQL functions whose bodies are plain expressions: no Python runs for them."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tf_encode(x STRING) RETURNS STRING RETURN replace(replace(replace(url_encode(x), '+', '%20'), '*', '%2A'), '%7E', '~')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tf_iri(x STRING) RETURNS STRING RETURN concat('<', x, '>')")
    escaped = "x"
    for seen, written in (("\\\\", "\\\\\\\\"), ('"', '\\\\"'), ("\\n", "\\\\n"), ("\\r", "\\\\r"), ("\\t", "\\\\t")):
        escaped = f"replace({escaped}, '{seen}', '{written}')"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION tf_literal(x STRING) RETURNS STRING RETURN concat('\"', {escaped}, '\"')")


def register_view(tuples: DataFrame, name: str = "tuples") -> None:
    """The graph as a view with columns s, p, o (and g)."""
    tuples.createOrReplaceTempView(name)


@F.pandas_udf(T.StringType())
def percent_encode_py(x: pd.Series) -> pd.Series:
    """Percent-encoding by Python's library, in Arrow batches; a cross-check of the built-in form."""
    return x.map(lambda v: None if v is None else terms.py_encode(v))


@F.pandas_udf(T.LongType())
def distinct_terms(x: pd.Series) -> int:
    """Number of distinct terms of a group, as an aggregate in pandas."""
    return int(x.nunique())


@F.udtf(returnType=T.StructType([T.StructField(c, T.StringType()) for c in "spo"]))
class ExpandRow:
    """A record's subject with (predicate, object) pairs as tuples, one by one."""

    def eval(self, subject: str, predicates: list, objects: list) -> Iterator[tuple]:
        for p, o in zip(predicates, objects, strict=True):
            if subject is not None and o is not None:
                yield subject, p, o
