"""Column functions on node arrays of paths."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def is_simple(nodes: Column) -> Column:
    """Whether no node occurs twice."""
    return F.size(F.array_distinct(nodes)) == F.size(nodes)


def interior(nodes: Column) -> Column:
    """The nodes between the ends."""
    return F.slice(nodes, 2, F.greatest(F.size(nodes) - 2, F.lit(0)))


def disjoint(a: Column, b: Column) -> Column:
    """Whether two paths share no interior node."""
    return F.size(F.array_intersect(interior(a), interior(b))) == 0


def path_edges(nodes: Column) -> Column:
    """Array of (src, dst) of a path."""
    return F.transform(F.sequence(F.lit(1), F.size(nodes) - 1), lambda i: F.struct(F.element_at(nodes, i).alias("src"), F.element_at(nodes, i + 1).alias("dst")))
