"""Measures of exactness and cost."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathgraph.functions.iterate import cut
from pathgraph.model import EdgeTable
from pathgraph.plans.edges import OBSERVED, RunMeasures
from pathgraph.plans.rules import partitions
from pathgraph.query import Pattern


def exact(a: DataFrame, b: DataFrame) -> bool:
    """Whether two answers are equal as sets."""
    return a.subtract(b).isEmpty() and b.subtract(a).isEmpty()


def extra(program: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: n_answers, n_extra, precision."""
    n = program.distinct().agg(F.count("*").alias("n_answers")).crossJoin(program.subtract(truth).agg(F.count("*").alias("n_extra")))
    return n.withColumn("precision", F.when(F.col("n_answers") > 0, F.round((F.col("n_answers") - F.col("n_extra")) / F.col("n_answers"), 6)).otherwise(F.lit(1.0)))


def missing(answer: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: n_truth, n_missing, recall."""
    n = truth.distinct().agg(F.count("*").alias("n_truth")).crossJoin(truth.subtract(answer).agg(F.count("*").alias("n_missing")))
    return n.withColumn("recall", F.when(F.col("n_truth") > 0, F.round((F.col("n_truth") - F.col("n_missing")) / F.col("n_truth"), 6)).otherwise(F.lit(1.0)))


def contractions(n: int) -> tuple[int, int]:
    """(number of set partitions, 2 ** n)"""
    return sum(1 for _ in partitions(list(range(n)))), 2**n


def nonsimple(g: EdgeTable, depth: int) -> DataFrame:
    """One row: walks of up to ``depth`` hops, and those that repeat a node."""
    step = g.df.select("src", "dst")
    walks, n_all = step.select(F.array("src", "dst").alias("path")), None
    for k in range(1, depth + 1):
        if k > 1:
            walks = walks.join(step, F.element_at("path", -1) == F.col("src")).select(F.concat("path", F.array("dst")).alias("path"))
        part = walks.select((F.size(F.array_distinct("path")) < F.size("path")).cast("long").alias("again"))
        n_all = part if n_all is None else n_all.unionByName(part)
    return n_all.agg(F.count("*").alias("n_walks"), F.coalesce(F.sum("again"), F.lit(0)).alias("n_nonsimple"))


def redundant(before: Pattern, after: Pattern) -> tuple[int, int]:
    """Edges before and after a rewrite."""
    return len(before.edges), len(after.edges)


def graph_size(graph: DataFrame) -> DataFrame:
    """One row: nodes and edges of an answer graph, which is made once."""
    graph = cut(graph)
    return graph.select("src").union(graph.select("dst")).distinct().agg(F.count("*").alias("n_nodes")).crossJoin(graph.agg(F.count("*").alias("n_edges")))


def timing(ways: dict[str, Callable[[], DataFrame]]) -> dict[str, float]:
    """Seconds that each way takes for all its rows."""
    out = {}
    for name, f in ways.items():
        start = time.perf_counter()
        f().count()
        out[name] = time.perf_counter() - start
    return out


def measured(spark: SparkSession, way: Callable[[], DataFrame]) -> RunMeasures:
    """The measures of evaluating ``way`` for all its rows. Shuffle bytes are those of the session's stages since then, as far as its status store keeps them."""
    run, last = RunMeasures(), max((s.stageId() for s in stages(spark)), default=-1)
    token = OBSERVED.set(run)
    try:
        way().write.format("noop").mode("overwrite").save()
    finally:
        OBSERVED.reset(token)
    run.shuffle_bytes = sum(s.shuffleWriteBytes() for s in stages(spark) if s.stageId() > last)
    return run


def stages(spark: SparkSession) -> list:
    """The stages that the session's status store knows."""
    sc, jvm = spark.sparkContext, spark._jvm
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    none = jvm.java.util.ArrayList()
    known = sc._jsc.sc().statusStore().stageList(none, False, False, sc._gateway.new_array(jvm.double, 0), none)
    return [known.apply(i) for i in range(known.size())]
