"""Places in an order of all rows, and as-of joins, without a task that holds a whole order or a whole key."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tupleforge.sources.scratch import scratch


def _in_ranges(df: DataFrame, keys: list[str]) -> DataFrame:
    """The rows dealt into ranges of the keys, with the number of their range; written, so that every reader sees the same ranges."""
    path = scratch(df.sparkSession)
    df.repartitionByRange(*[F.col(k).asc_nulls_first() for k in keys]).withColumn("_part", F.spark_partition_id()).write.parquet(path)
    return df.sparkSession.read.parquet(path)


def global_rank(df: DataFrame, keys: list[str], name: str = "place") -> DataFrame:
    """Each row's place, from 1, in the order of keys that tell all rows apart: its place within its range after all earlier ranges."""
    placed = _in_ranges(df, keys)
    # One row for each range, so this window and this broadcast are as small as the number of partitions.
    before = F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = placed.groupBy("_part").agg(F.count(F.lit(1)).alias("_n")).select("_part", F.coalesce(before, F.lit(0)).alias("_before"))
    within = F.row_number().over(Window.partitionBy("_part").orderBy(*keys))
    return placed.withColumn(name, within).join(F.broadcast(offsets), "_part").withColumn(name, (F.col(name) + F.col("_before")).cast("long")).drop("_part", "_before")


def dense_ids(df: DataFrame, by: str, key: str, name: str = "id") -> DataFrame:
    """The dense rank of `key` among the rows that share `by`, which may be a third of all: counted range by range."""
    placed = _in_ranges(df, [by, key])
    counts = placed.groupBy(by, "_part").agg(F.count_distinct(key).alias("_n"))
    before = F.sum("_n").over(Window.partitionBy(by).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = counts.select(by, "_part", F.coalesce(before, F.lit(0)).alias("_before"))
    within = F.dense_rank().over(Window.partitionBy("_part", by).orderBy(key))
    return placed.withColumn(name, within).join(offsets, [by, "_part"]).withColumn(name, (F.col(name) + F.col("_before")).cast("long")).drop("_part", "_before")


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, slot: str = "30 days") -> DataFrame:
    """Each row of left with the last `value` of right that has its key and a time not after its own; rows without one go.

    Both sides are cut into slots of time, so a key that a third of all rows have is spread; a slot without an earlier row of its own gets
    what the slots before it end with, from one row for each slot.
    """
    in_slot = F.window(time, slot)["start"].alias("_slot")
    names = [c for c in left.columns if c not in (key, time)]
    marked = left.select(key, time, in_slot, F.struct(*names).alias("_left"), F.lit(None).cast(right.schema[value].dataType).alias("_value"), F.lit(1).alias("_asks"))
    given = right.select(key, time, in_slot, F.lit(None).cast(marked.schema["_left"].dataType).alias("_left"), F.col(value).alias("_value"), F.lit(0).alias("_asks"))
    ordered = Window.partitionBy(key, "_slot").orderBy(time, "_asks", "_value").rowsBetween(Window.unboundedPreceding, 0)
    both = given.unionByName(marked).withColumn("_last", F.last("_value", ignorenulls=True).over(ordered))
    # The last value of each slot, and what comes before a slot.
    ends = given.groupBy(key, "_slot").agg(F.max(F.struct(time, "_value"))["_value"].alias("_end"))
    asked = marked.select(key, "_slot", F.lit(None).cast(right.schema[value].dataType).alias("_end")).distinct()
    slots = ends.unionByName(asked).groupBy(key, "_slot").agg(F.max("_end").alias("_end"))
    earlier = F.last("_end", ignorenulls=True).over(Window.partitionBy(key).orderBy("_slot").rowsBetween(Window.unboundedPreceding, -1))
    carried = slots.select(key, "_slot", earlier.alias("_carried"))
    joined = both.filter("_asks = 1").join(carried, [key, "_slot"]).withColumn(value, F.coalesce("_last", "_carried")).filter(F.col(value).isNotNull())
    return joined.select(*[F.col(f"_left.`{c}`").alias(c) for c in names], value)


def counted_in_parts(df: DataFrame, by: str, value: str, aggregate, parts: int = 16) -> DataFrame:
    """A count of distinct values by an aggregate in pandas: equal values meet in one of `parts` parts of a group, so sums of parts are
    exact, and a group's part holds each value once."""
    each = df.select(by, value, F.pmod(F.xxhash64(value), F.lit(parts)).alias("_part")).distinct()
    return each.groupBy(by, "_part").agg(aggregate(value).alias("_n")).groupBy(by).agg(F.sum("_n").alias("degree"))

