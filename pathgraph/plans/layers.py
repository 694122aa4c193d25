"""The plain closure of a large graph without cycles and with few layers, and how it agrees with enumerated paths.

A head lies in the layer of its longest walk onwards. From the highest layer down, a node's ancestors are made once, when
those of all its parents are known: an edge is joined once, with the list of its tail's ancestors, and dealt once, by its head.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathgraph.functions.iterate import stored

#: Peeling reads so many times the graph's edges at most; ancestors in a row of a list.
PEELED, IN_A_ROW = 4, 4096


def peeled(edges: DataFrame) -> list[DataFrame] | None:
    """Distinct edges (src, dst) by layers of their heads, the highest first; None where peeling would read too much, or never end, or nothing is there."""
    left, out, most = edges.select("src", "dst"), [], None
    while most is None or not left.isEmpty():
        tails = left.select(F.col("src").alias("dst")).distinct().withColumn("on", F.lit(True)).hint("shuffle_hash")
        split = stored(left.join(tails, "dst", "left").select("src", "dst", F.col("on").isNotNull().alias("on")), "on")
        n = split.count()
        if n == 0 or (most := (PEELED * n if most is None else most) - n) < 0:
            return None
        left = split.where("on").select("src", "dst")
        out.append(split.where("NOT on").select("src", "dst"))
    return out[::-1]


def with_ancestors(edges: DataFrame, known: DataFrame | None) -> DataFrame:
    """(t, above): for each edge its tail, and the tail's ancestors, in lists."""
    if known is None:
        return edges.select(F.col("dst").alias("t"), F.array("src").alias("above"))
    found = edges.join(known.select(F.col("t").alias("src"), "above"), "src", "left")
    return found.select(F.col("dst").alias("t"), F.when(F.col("above").isNull(), F.array("src")).otherwise(F.array_append("above", F.col("src"))).alias("above"))


def in_lists(pairs: DataFrame) -> DataFrame:
    """(t, above) of pairs (s, t) that are dealt by t: lists of bounded length."""
    at = F.floor((F.row_number().over(Window.partitionBy("t").orderBy("s")) - 1) / IN_A_ROW).alias("at")
    return pairs.select("t", "s", at).groupBy("t", "at").agg(F.collect_list("s").alias("above")).select("t", "above")


def closure(edges: DataFrame) -> DataFrame | None:
    """Ends (s, t) of all walks over distinct edges (src, dst), or None where there are too many layers, or a cycle."""
    layers = peeled(edges)
    if not layers:
        return None
    known, out = None, []
    for i, layer in enumerate(layers):
        rows = with_ancestors(layer, known)
        if i == len(layers) - 1:
            rows = stored(rows)  # its own shuffles go before the next
        # all of a head's ancestors come to one place, so no pair is dealt again to be distinct
        pairs = rows.repartition("t").select(F.explode("above").alias("s"), "t").distinct()
        if i < len(layers) - 1:
            lists = stored(in_lists(pairs))
            known, pairs = lists if known is None else known.unionByName(lists), lists.select(F.explode("above").alias("s"), "t")
        out.append(pairs)
    return reduce(DataFrame.unionByName, out)


def with_paths(edges: DataFrame, known: DataFrame | None) -> DataFrame:
    """(t, above, paths): for each edge its tail and the tail's ancestors, and the simple paths that lead over it, from where they can't begin earlier."""
    if known is None:
        return edges.select(F.col("dst").alias("t"), F.array("src").alias("above"), F.array(F.array("src")).alias("paths"))
    found = edges.join(known.select(F.col("t").alias("src"), "above", "paths"), "src", "left")
    grown = F.filter(F.transform("paths", lambda p: F.array_append(p, F.col("src"))), lambda p: ~F.array_contains(p, F.col("dst")))
    new = F.col("above").isNull()
    return found.select(F.col("dst").alias("t"), F.when(new, F.array("src")).otherwise(F.array_append("above", F.col("src"))).alias("above"), F.when(new, F.array(F.array("src"))).otherwise(grown).alias("paths"))


def marked(rows: DataFrame) -> DataFrame:
    """(t, s, m): pairs that a walk links (bit 1), and those on a simple path (bit 2). What follows a node on a path to t is one, too."""
    on, sets = F.flatten("paths"), {"both": 3, "walk": 1, "path": 2}
    mark = lambda n: F.transform(n, lambda x: F.struct(x.alias("s"), F.lit(sets[n]).alias("m")))
    # what both lists hold is dealt once
    dealt = rows.select("t", F.array_intersect("above", on).alias("both"), F.array_except("above", on).alias("walk"), F.array_except(on, "above").alias("path")).repartition("t")
    return dealt.select("t", F.explode(F.concat(*map(mark, sets))).alias("x")).groupBy("t", "x.s").agg(F.bit_or("x.m").alias("m"))


def agreement(edges: DataFrame) -> DataFrame | None:
    """(n_walk, n_simple, n_differ): pairs linked by walks, pairs linked by enumerated simple paths, and those in one set only; None as ``closure``.

    Walks spread as sets of ancestors, paths as lists of nodes. Both kinds meet where their head is, so no pair is dealt twice.
    """
    layers = peeled(edges)
    if not layers:
        return None
    known, out = None, []
    for i, layer in enumerate(layers):
        rows = stored(with_paths(layer, known))
        pairs = marked(rows)
        if i < len(layers) - 1:
            pairs = stored(pairs)
            at = lambda c: F.floor((F.row_number().over(Window.partitionBy("t").orderBy(c)) - 1) / IN_A_ROW).alias("at")
            paths = rows.select("t", F.explode("paths").alias("p"))
            both = pairs.where("m & 1 = 1").select("t", "s", at("s")).unionByName(paths.select("t", "p", at("p")), allowMissingColumns=True)
            lists = stored(both.groupBy("t", "at").agg(F.collect_list("s").alias("above"), F.collect_list("p").alias("paths")).select("t", "above", "paths"))
            known = lists if known is None else known.unionByName(lists)
        out.append(pairs.select("m"))
    counts = (F.count_if(f).alias(n) for f, n in ((F.expr("m & 1 = 1"), "n_walk"), (F.expr("m & 2 = 2"), "n_simple"), (F.expr("m <> 3"), "n_differ")))
    return reduce(DataFrame.unionByName, out).agg(*counts)
