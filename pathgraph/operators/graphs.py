"""Graph algorithms: acyclicity, strong components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.functions.iterate import cut
from pathgraph.model import EdgeTable


def core(edges: DataFrame, max_rounds: int = 1_000) -> DataFrame:
    """Edges (src, dst) left after peeling nodes without incoming or without outgoing edges until none is left to peel."""
    e = cut(edges.select("src", "dst").distinct())
    n = e.count()
    for _ in range(max_rounds):
        if n == 0:
            return e
        e = cut(e.join(e.select(F.col("dst").alias("src")).distinct(), "src", "left_semi").join(e.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst"))
        if (m := e.count()) == n:
            return e
        n = m
    raise RuntimeError(f"peeling goes on after {max_rounds} rounds")


def is_acyclic(g: EdgeTable, max_rounds: int = 1_000) -> bool:
    """Whether no cycle or loop exists; a declared table isn't looked at."""
    return g.acyclic or core(g.df, max_rounds).isEmpty()


def rises(g: EdgeTable, src_key, dst_key) -> bool:
    """One scan instead of peeling: whether a key grows along every edge, which makes the graph acyclic."""
    return g.df.where(~(src_key < dst_key)).isEmpty()


def components_strong(g: EdgeTable, max_rounds: int = 1_000) -> DataFrame:
    """(node, component): the smallest node of each strong component; nodes of their own are left out.

    Colouring: in the core, the smallest node that reaches a node colours it; within a colour, the nodes that reach the
    colour's node are its component. Settled nodes go, the rest is coloured again.
    """
    e, out = core(g.df.where("src <> dst"), max_rounds), None
    for _ in range(max_rounds):
        if e.isEmpty():
            break
        color = e.select(F.col("src").alias("node")).union(e.select("dst")).distinct().withColumn("color", F.col("node"))
        color = _spread(cut(color), e, "src", "dst", "color", max_rounds)
        inner = e.join(color.withColumnRenamed("node", "src").withColumnRenamed("color", "a"), "src").join(color.withColumnRenamed("node", "dst").withColumnRenamed("color", "b"), "dst").where("a = b")
        hit = color.select("node", "color", (F.col("node") == F.col("color")).cast("int").alias("far")).withColumn("far", -F.col("far"))
        hit = _spread(cut(hit.select("node", "far", "color")), inner.select("src", "dst"), "dst", "src", "far", max_rounds)
        settled = cut(hit.where("far = -1").select("node", F.col("color").alias("component")))
        out = settled if out is None else out.unionByName(settled)
        e = core(e.join(settled.select(F.col("node").alias("src")), "src", "left_anti").join(settled.select(F.col("node").alias("dst")), "dst", "left_anti"), max_rounds)
    if out is None:
        node = g.df.schema["src"].dataType.simpleString()
        return g.spark.createDataFrame([], f"node {node}, component {node}")
    sizes = out.groupBy("component").agg(F.count("*").alias("n")).where("n > 1")
    return out.join(sizes, "component").select("node", "component")


def _spread(marks: DataFrame, e: DataFrame, a: str, b: str, col: str, max_rounds: int) -> DataFrame:
    """The least mark that reaches each node along edges from ``a`` to ``b``."""
    rest = [c for c in marks.columns if c not in ("node", col)]
    for _ in range(max_rounds):
        come = e.join(marks.select(F.col("node").alias(a), F.col(col).alias("m")), a).groupBy(F.col(b).alias("node")).agg(F.min("m").alias("m"))
        new = cut(marks.join(come, "node", "left").select("node", F.least(col, F.coalesce("m", col)).alias(col), *rest))
        if new.join(marks.select("node", F.col(col).alias("old")), "node").where(F.col(col) != F.col("old")).isEmpty():
            return new
        marks = new
    raise RuntimeError("colours don't settle")
