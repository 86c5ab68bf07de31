"""Sinks for tuples, and a reader of N-Quads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

def lines(tuples: DataFrame) -> DataFrame:
    """One N-Triples or N-Quads line for each tuple; the default graph is left out."""
    graph = F.when(F.col("g") != "", F.concat(F.lit(" "), F.col("g"))).otherwise("") if "g" in tuples.columns else F.lit("")
    return tuples.select(F.concat(F.concat_ws(" ", "s", "p", "o"), graph, F.lit(" .")).alias("value"))


def write_ntriples(tuples: DataFrame, path: str, single_file: bool = False, compression: str | None = None) -> None:
    out = lines(tuples)
    writer = (out.coalesce(1) if single_file else out).write.mode("overwrite")
    (writer.option("compression", compression) if compression else writer).text(path)


def read_nquads(spark: SparkSession, path: str) -> DataFrame:
    """Terms of each line by position, not by one pattern over it, so literals may have any length.

    Subjects and predicates hold no spaces; a literal ends at the last quote of a line, for a graph's IRI can't hold one.
    """
    value = F.regexp_replace(F.rtrim(F.col("value")), r"\s*\.$", "")
    rows = spark.read.text(path).filter(F.trim("value") != "").select(value.alias("v"))
    after = lambda c: F.expr(f"substring({c}, locate(' ', {c}) + 1)")
    rows = rows.select(F.substring_index("v", " ", 1).alias("s"), after("v").alias("v"))
    rows = rows.select("s", F.substring_index("v", " ", 1).alias("p"), after("v").alias("v"))
    rows = rows.withColumn("end", F.expr("if(startswith(v, '\"'), length(v) - locate('\"', reverse(v)) + 1, 0)"))
    rows = rows.withColumn("gap", F.expr("locate(' ', v, `end` + 1)"))
    return rows.select("s", "p", F.expr("if(gap > 0, substring(v, 1, gap - 1), v)").alias("o"), F.expr("if(gap > 0, substring(v, gap + 1), '')").alias("g"))


def write_by_predicate(tuples: DataFrame, path: str) -> None:
    """The vertical layout: a folder for each predicate, so a reader of one opens only its files.

    Rows are dealt by predicate and a part of the subject, so no predicate lands in one task.
    """
    tuples.repartition("p", F.pmod(F.xxhash64("s"), F.lit(32))).write.mode("overwrite").partitionBy("p").parquet(path)


def run_without_output(tuples: DataFrame) -> None:
    tuples.write.format("noop").mode("overwrite").save()
