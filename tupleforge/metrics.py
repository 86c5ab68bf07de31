"""Measures of runs: tuples and distinct tuples, what enters DISTINCT, groups, time, CPU and memory, and scale behaviour."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def tuple_counts(bag: DataFrame) -> DataFrame:
    """(t, u, dup_ratio): tuples, distinct tuples, and the share of repeats, in one pass over counts of equal tuples."""
    each = bag.groupBy(*bag.columns).agg(F.count(F.lit(1)).alias("n"))
    totals = each.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("t"), F.count(F.lit(1)).alias("u"))
    return totals.select("t", "u", F.round(1 - F.col("u") / F.col("t"), 6).alias("dup_ratio"))


def cardinality_delta(before: DataFrame, after: DataFrame) -> DataFrame:
    """(bag_before, bag_after, only_before, only_after): how a rewrite changes the bag, and that it doesn't change the set."""
    names = before.columns
    both = before.select(*names, F.lit(1).alias("one"), F.lit(0).alias("two")).unionByName(after.select(*names, F.lit(0).alias("one"), F.lit(1).alias("two")))
    each = both.groupBy(*names).agg(F.sum("one").alias("one"), F.sum("two").alias("two"))
    return each.agg(
        F.sum("one").alias("bag_before"),
        F.sum("two").alias("bag_after"),
        F.sum(F.expr("if(two = 0, 1, 0)")).cast("long").alias("only_before"),
        F.sum(F.expr("if(one = 0, 1, 0)")).cast("long").alias("only_after"),
    )


def result_difference(a: DataFrame, b: DataFrame) -> int:
    """Size of the symmetric difference of two results as sets."""
    d = cardinality_delta(a, b).first()
    return int((d["only_before"] or 0) + (d["only_after"] or 0))


def result_differences(own: DataFrame, others: dict[str, DataFrame]) -> DataFrame:
    """(engine, different): the size of each result's symmetric difference with one's own, as sets. All meet in one aggregation, so
    each is made once."""
    tagged = own.withColumn("_in", F.lit(1))
    for i, df in enumerate(others.values(), 1):
        tagged = tagged.unionByName(df.withColumn("_in", F.lit(1 << i)))
    each = tagged.groupBy(*own.columns).agg(F.bit_or("_in").alias("_in"))
    mine = F.col("_in").bitwiseAND(1)
    found = each.agg(*[F.count(F.when(mine != F.shiftright("_in", i).bitwiseAND(1), 1)).alias(f"d{i}") for i in range(1, len(others) + 1)])
    rows = [F.struct(F.lit(name).alias("engine"), F.col(f"d{i}").alias("different")) for i, name in enumerate(others, 1)]
    return found.select(F.inline(F.array(*rows)))


def compute_keys(df: DataFrame, candidates: list[tuple[str, ...]]) -> dict[tuple[str, ...], bool]:
    """Which sets of columns are unique and free of nulls; one job for all candidates."""
    checks = []
    for i, c in enumerate(candidates):
        bound = F.lit(True)
        for x in c:
            bound = bound & F.col(f"`{x}`").isNotNull()
        checks.append((F.count_distinct(*[F.col(f"`{x}`") for x in c]) == F.count(F.lit(1))).alias(f"u{i}"))
        checks.append(F.coalesce(F.min(bound), F.lit(True)).alias(f"b{i}"))
    row = df.agg(*checks).first()
    return {c: bool(row[f"u{i}"] and row[f"b{i}"]) for i, c in enumerate(candidates)}


def verified_keys(doc, spark: SparkSession, sf_dir: str):
    """A mapping document whose sources keep only those declared keys and determinants that hold in the data, and a list of what doesn't.

    A determinant holds if records that agree on it agree on every column; each source is read once.
    """
    from dataclasses import replace

    from tupleforge.plans.mapping import MappingDoc
    from tupleforge.sources.logical import load

    checked, refused = {}, []
    for source in {m.source for m in doc.maps}:
        df = load(spark, source, sf_dir)
        name = lambda k: tuple(sorted(k))
        hold = compute_keys(df, list(map(name, source.keys))) if source.keys else {}
        determined = compute_keys(df.distinct(), list(map(name, source.determinants))) if source.determinants else {}
        refused += [(source.location, k) for k, ok in (*hold.items(), *determined.items()) if not ok]
        checked[source] = replace(source, keys=tuple(k for k in source.keys if hold[name(k)]), determinants=tuple(d for d in source.determinants if determined[name(d)]))
    return MappingDoc(tuple(replace(m, source=checked[m.source]) for m in doc.maps)), refused


def timed(action: Callable[[], object], runs: int = 3) -> float:
    """Median wall seconds."""
    seconds = []
    for _ in range(runs):
        began = time.perf_counter()
        action()
        seconds.append(time.perf_counter() - began)
    return median(seconds)


def resources(action: Callable[[], object]) -> dict[str, float]:
    """Wall seconds, CPU percent (100 is one core) and peak memory in MB of this process and all below it, JVM included."""
    import threading

    import psutil

    me = psutil.Process()
    family = lambda: [me, *me.children(recursive=True)]

    def cpu() -> float:
        total = 0.0
        for p in family():
            try:
                total += sum(p.cpu_times()[:2])
            except psutil.Error:
                pass
        return total

    peak, stop = 0.0, threading.Event()

    def watch() -> None:
        nonlocal peak
        while True:
            try:
                peak = max(peak, sum(p.memory_info().rss for p in family()) / 1e6)
            except psutil.Error:
                pass
            if stop.wait(0.2):
                return

    thread = threading.Thread(target=watch, daemon=True)
    thread.start()
    before, began = cpu(), time.perf_counter()
    action()
    seconds = time.perf_counter() - began
    stop.set()
    thread.join()
    return {"seconds": seconds, "cpu_percent": 100 * (cpu() - before) / seconds, "peak_mb": peak}


def log_log_slope(sizes: list[float], seconds: list[float]) -> float:
    """Slope of time against size on logarithmic scales: 1 is linear."""
    x, y = [math.log(s) for s in sizes], [math.log(s) for s in seconds]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y, strict=True)) / sum((a - mx) ** 2 for a in x)


def stage_totals(spark: SparkSession, action: Callable[[], object]) -> dict[str, int]:
    """What an action's own stages read, wrote, shuffled and spilled, in bytes, and how many stages and tasks ran.

    Stages are told by their numbers, between those of two empty jobs around the action, so it doesn't matter what ran before. The
    status store keeps a bounded number of stages; if it has dropped any of these, this raises rather than report too little.
    """
    store = spark.sparkContext._jsc.sc().statusStore()
    first = _next_stage(spark)
    action()
    last = _next_stage(spark)
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(60_000)
    own = {s.stageId(): s for s in _stages(spark, store) if first < s.stageId() < last}
    if len(own) < last - first - 1:
        raise RuntimeError(f"the status store keeps {len(own)} of {last - first - 1} stages; raise spark.ui.retainedStages")
    total = lambda name: sum(int(getattr(s, name)()) for s in own.values())
    return {
        "stages": sum(1 for s in own.values() if s.numCompleteTasks()),
        "tasks": total("numCompleteTasks"),
        "input_bytes": total("inputBytes"),
        "shuffle_bytes": total("shuffleWriteBytes"),
        "memory_spilled": total("memoryBytesSpilled"),
        "disk_spilled": total("diskBytesSpilled"),
    }


def shuffle_bytes(spark: SparkSession, action: Callable[[], object]) -> int:
    """Bytes that an action's stages write to shuffles."""
    return stage_totals(spark, action)["shuffle_bytes"]


def _next_stage(spark: SparkSession) -> int:
    """The number of the stage of an empty job that runs now."""
    context = spark.sparkContext
    context._jsc.sc().listenerBus().waitUntilEmpty(60_000)
    context.parallelize([0], 1).count()
    context._jsc.sc().listenerBus().waitUntilEmpty(60_000)
    return max(s.stageId() for s in _stages(spark, context._jsc.sc().statusStore()))


def _stages(spark: SparkSession, store):
    listed = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None)
    return [listed.apply(i) for i in range(listed.size())]


def distinct_input_rows(df: DataFrame) -> int:
    """Rows that enter the DISTINCTs of a frame's plan, as its operators count them while it runs; 0 where it has none."""
    plan = df._jdf.queryExecution().executedPlan()
    plan.execute().count()
    rows, todo = 0, [plan]
    while todo:
        node = todo.pop()
        # The lower half of a DISTINCT groups without functions and asks for no distribution of its input.
        if node.getClass().getSimpleName() == "HashAggregateExec" and not node.aggregateExpressions().size() and node.requiredChildDistributionExpressions().isEmpty():
            rows += sum(map(_rows_out, _below(node)))
        todo += _below(node)
    return rows


def _below(node) -> list:
    name = node.getClass().getSimpleName()
    if name == "AdaptiveSparkPlanExec":
        return [node.executedPlan()]
    if name.endswith("QueryStageExec"):
        return [node.plan()]
    return [node.children().apply(i) for i in range(node.children().size())]


def _rows_out(node) -> int:
    """Rows that a node hands on, by its own count or that of what feeds it."""
    metric = node.metrics().get("numOutputRows")
    return int(metric.get().value()) if metric.isDefined() else sum(map(_rows_out, _below(node)))


def in_memory_copy(sf_dir: str, folder: str = "/dev/shm") -> str:
    """The tables of a folder copied to a RAM drive of this machine, so that runs over them are free of disk I/O; the copy's path."""
    import os
    import shutil

    out = os.path.join(folder, f"tables-{os.getpid()}", os.path.basename(sf_dir.rstrip("/")))
    shutil.copytree(sf_dir, out, dirs_exist_ok=True)
    return out


def plan_report(spark: SparkSession, plan) -> DataFrame:
    rows = [(i, names, patterns, joins, strategy) for i, names, patterns, joins, strategy in plan.report()]
    return spark.createDataFrame(rows, "group_id int, queries string, patterns int, joins int, strategy string")
