"""Tuples from streams: stateless generation, joins with tables, uniqueness within a watermark, windowed counts, changes, and upserts into a graph."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from tupleforge.functions.exprs import Ref, Var, column_name, to_column
from tupleforge.operators.dataframe import Context, compile_op, lateral_local
from tupleforge.plans.algebra import Join, Source, definitions, sources
from tupleforge.plans.construct import components, merge
from tupleforge.plans.mapping import MappingDoc, TriplesMap
from tupleforge.plans.translate import triples_map, workload_without_self_joins
from tupleforge.sources.logical import LogicalSource


def read_stream(spark: SparkSession, folder: str, schema, pattern: str | None = None, files_per_trigger: int | None = None) -> DataFrame:
    """Parquet files of a folder as a stream."""
    reader = spark.readStream.schema(schema)
    if pattern:
        reader = reader.option("pathGlobFilter", pattern)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(folder)


def generate(records: DataFrame, m: TriplesMap, keep: tuple[str, ...] = ()) -> DataFrame:
    """A triples map's tuples from a frame of records, streaming or not; `keep` names columns to carry, such as event time."""
    q = triples_map(m)
    source: Source = sources(q.op)[0]
    df = records.select(*[F.col(c).alias(column_name(source.var, c)) for c in records.columns])
    for var, e in definitions(q.op).items():
        df = df.withColumn(var, to_column(e, df, raw=isinstance(e, Ref | Var)))
    rows = tuple(tuple((c, t.component(c)) for c in components(3)) for t in q.template)
    made = lateral_local(df, rows)
    kinds = dict(records.dtypes)
    kept = [F.col(column_name(source.var, c)).cast("timestamp" if kinds[c].startswith("timestamp") else kinds[c]).alias(c) for c in keep]
    return made.filter("s is not null and p is not null and o is not null").select("s", "p", "o", *kept)


def generate_document(doc: MappingDoc, streams: dict[LogicalSource, DataFrame], spark: SparkSession, sf_dir: str) -> DataFrame:
    """All tuples of a mapping document, some of whose sources are streams: triples maps, and referencing object maps whose parents are
    tables, which each batch of the stream is joined with. Self joins of a stream go where set semantics allows it; others are refused."""
    queries, _ = workload_without_self_joins(doc)
    for q in queries:
        if isinstance(q.op, Join) and sum(s.source in streams for s in sources(q.op)) > 1:
            raise ValueError(f"{q.name} joins two streams")
    return compile_op(merge(queries, distinct=False), Context(spark, sf_dir, loaded=dict(streams)))


def changes(tuples: DataFrame, time: str) -> DataFrame:
    """Of each subject and predicate the tuples that differ from the one before in time, with its object: (s, p, o, before, time).

    A stateful operator of our own: the state of a key is its last object, whatever has streamed by. Batches are to come in the order of
    time; within a batch rows are put in that order.
    """
    kind = T.StructType([T.StructField(c, T.StringType()) for c in ("s", "p", "o", "before")] + [T.StructField(time, T.TimestampType())])

    def step(key, frames, state):
        rows = pd.concat(list(frames)).sort_values([time, "o"], kind="stable")
        before = state.get[0] if state.exists else None
        out = []
        for o, at in zip(rows["o"], rows[time], strict=True):
            if o != before:
                out.append((*key, o, before, at))
                before = o
        state.update((before,))
        yield pd.DataFrame(out, columns=kind.names)

    return tuples.groupBy("s", "p").applyInPandasWithState(step, kind, "before string", "append", "NoTimeout")


def unique_within(tuples: DataFrame, time: str, delay: str = "1 hour") -> DataFrame:
    """Tuples once within a watermark: state is bounded by the delay, not by the stream."""
    return tuples.withWatermark(time, delay).dropDuplicatesWithinWatermark(["s", "p", "o"])


def windowed_counts(tuples: DataFrame, time: str, kind: str, length: str, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Counts of tuples by predicate over tumbling, sliding or session windows."""
    marked = tuples.withWatermark(time, delay) if tuples.isStreaming else tuples
    window = F.session_window(time, length) if kind == "session" else F.window(time, length, slide) if slide else F.window(time, length)
    counted = marked.groupBy(window.alias("w"), "p").agg(F.count(F.lit(1)).alias("n"))
    stamp = lambda c: F.date_format(c, "yyyy-MM-dd'T'HH:mm:ss.SSSSSS")
    return counted.select(stamp(F.col("w.start")).alias("w_start"), stamp(F.col("w.end")).alias("w_end"), "p", "n")


def upsert(graph_path: str, checkpoint: str):
    """A writer for foreachBatch that appends to a graph only the tuples it doesn't hold yet."""

    def write(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        new = batch.select("s", "p", "o").distinct()
        try:
            new = new.join(spark.read.parquet(graph_path), ["s", "p", "o"], "left_anti")
        except Exception as error:  # the graph doesn't exist before the first batch
            if "PATH_NOT_FOUND" not in str(error):
                raise
        new.write.mode("append").parquet(graph_path)

    def start(tuples: DataFrame) -> StreamingQuery:
        return tuples.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    return start


def run_to_table(stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """A stream run over what is there now, written as Parquet and read back; in complete mode the last batch's whole result."""
    if mode == "complete":
        write = lambda batch, _: batch.write.mode("overwrite").parquet(f"{folder}/out")
        stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
        return stream.sparkSession.read.schema(stream.schema).parquet(f"{folder}/out")
    query = stream.writeStream.format("parquet").outputMode(mode).option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{folder}/out")
