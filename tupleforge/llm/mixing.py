"""Mixing sources to target weights by systematic sampling, with DataFrame functions only.

Each document's expected number of copies is laid end to end on a line, source by source; a copy is emitted
for every integer boundary that a document's stretch crosses, after one random offset for each source. The line of a
source is cut into buckets of documents of like size, so no task holds a whole source: counts of buckets are summed
first, and each document then needs its place within its bucket only. Documents of like size lie together, so the words taken
from a source differ from its target by little more than the words of its longest document. Texts are read and counted once.

Defined results: a null text has size 0; a null source is a source of its own, last in order; rows that repeat a
doc_id are documents of their own; a null doc_id sorts first in its bucket; an empty table gives no rows; columns of
the input named like those used here are carried through untouched by `mix_sources`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tupleforge.llm.common import WORD_PATTERN, keep_table

#: The weights that the sources get in turn, and how often a source may be used up.
WEIGHTS = (5, 2, 1)
MOST_TIMES = 3
#: A copy is a boundary at a multiple of this; expected copies are whole multiples of 1 / COPY.
COPY = 1 << 32
#: Buckets of each size class of a source, by a hash of doc_id and text: rows that share a doc_id, or have none, are spread too.
SALTS = 1_024
_KEYS = ["_src", "_src_null", "_class", "_salt"]


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most_times: int = MOST_TIMES) -> DataFrame:
    """Targets of sources from (_src, _src_null, source_size): capped shares, with the excess shared out by weight.

    Sources sorted by size over weight reach their cap in that order, so the fixed point of resharing is a prefix.
    """
    by_name = Window.orderBy("_src_null", "_src")
    by_room = Window.orderBy(F.col("source_size") / F.col("_w"), "_src_null", "_src")
    everything = Window.partitionBy()
    before = by_room.rowsBetween(Window.unboundedPreceding, -1)
    cap = F.lit(most_times) * F.col("source_size")
    ranked = (
        sizes.withColumn("_w", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int")).cast("long"))
        .withColumn("_total", F.sum("source_size").over(everything))
        .withColumn("_cap", cap)
        .withColumn("_used", F.coalesce(F.sum("_cap").over(before), F.lit(0)))
        .withColumn("_weight_left", F.sum("_w").over(everything) - F.coalesce(F.sum("_w").over(before), F.lit(0)))
        .withColumn("_capped", F.col("_w") * (F.col("_total") - F.col("_used")) > F.col("_cap") * F.col("_weight_left"))
    )
    capped_sum = F.sum(F.when(F.col("_capped"), F.col("_cap")).otherwise(0)).over(everything)
    free_weight = F.sum(F.when(F.col("_capped"), 0).otherwise(F.col("_w"))).over(everything)
    target = F.when(F.col("_capped"), F.col("_cap").cast("double")).otherwise((F.col("_w") * (F.col("_total") - capped_sum)).cast("double") / free_weight)
    return ranked.select("_src", "_src_null", "source_size", target.alias("target"))


def _random(key: Column, place: int = 0) -> Column:
    """32 bits from a text, the same in any engine: eight hexadecimal digits of its digest, from one place of it."""
    return F.conv(F.substring(F.md5(key), 1 + 8 * place, 8), 16, 10).cast("long")


def _size_class(size: Column) -> Column:
    """Four classes for each power of two, in whole numbers."""
    power = F.length(F.bin(size + 1)) - 1
    return (power * 4 + F.expr("shiftright((size + 1) * 4, length(bin(size + 1)) - 1)") - 4).cast("int")


def copies_of(docs: DataFrame, carry: list[str], seed: int = 17) -> DataFrame:
    """(carried columns, size, source_size, target, copies) of every row of docs with doc_id, text and source."""
    chance = F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(f"|{seed}|"), F.coalesce("text", F.lit("")))
    sized = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in carry]).alias("_row"),
        F.col("doc_id").alias("_id"),
        F.coalesce(F.col("source"), F.lit("")).alias("_src"),
        F.col("source").isNull().alias("_src_null"),
        word_count(F.col("text")).alias("size"),
        F.pmod(_random(chance), F.lit(SALTS)).cast("int").alias("_salt"),
        _random(chance, 1).alias("_shuffled"),
    )
    rows = keep_table(sized).withColumn("_class", _size_class(F.col("size")))
    buckets = rows.groupBy(*_KEYS).agg(F.count(F.lit(1)).alias("_n"), F.sum("size").alias("_words"))
    targets = source_targets(buckets.groupBy("_src", "_src_null").agg(F.sum("_words").alias("source_size")))
    in_order = Window.partitionBy("_src", "_src_null").orderBy("_class", "_salt")
    each = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size") * COPY)).otherwise(0).cast("long")
    modulus = F.lit(COPY).cast("decimal(20,0)")
    offset = _random(F.concat("_src", F.when(F.col("_src_null"), "|").otherwise(""), F.lit(f"|{seed}")))
    laid = (
        buckets.join(targets, ["_src", "_src_null"])
        .withColumn("_each", each)
        .withColumn("_step", F.pmod(F.pmod(F.col("_n"), F.lit(COPY)).cast("decimal(20,0)") * F.col("_each"), modulus).cast("long"))
        .withColumn("_start", F.pmod(F.sum("_step").over(in_order) - F.col("_step") + offset, F.lit(COPY)))
        .select(*_KEYS, "source_size", "target", "_each", "_start")
    )
    place = F.row_number().over(Window.partitionBy(*_KEYS).orderBy("size", "_shuffled", "_id"))
    end = F.col("_start") + F.col("_place") * F.col("_each")
    return (
        rows.withColumn("_place", place.cast("long"))
        .join(laid, _KEYS)
        .withColumn("copies", F.shiftright(end, 32) - F.shiftright(end - F.col("_each"), 32))
        .select("_row", "size", "source_size", "target", "copies")
    )


def mix_sources(docs: DataFrame, seed: int = 17) -> DataFrame:
    """The mixed corpus: each document as often as the mix takes it, all columns of docs unchanged."""
    chosen = copies_of(docs, docs.columns, seed).filter("copies > 0")
    return chosen.select("_row", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).select("_row.*")


def mix_report(docs: DataFrame, seed: int = 17) -> DataFrame:
    """Per document: its size, its source's size and target, and the words taken from it."""
    return copies_of(docs, ["doc_id"], seed).select("_row.doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))
