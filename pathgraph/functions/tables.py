"""Table functions for SQL."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="at: int, src: string, dst: string")
class PathEdges:
    """Edges of a path given as an array of node texts."""

    def eval(self, nodes: list) -> Iterator[tuple]:
        for i in range(len(nodes or []) - 1):
            yield i, nodes[i], nodes[i + 1]


def register(spark: SparkSession) -> None:
    """Makes path_edges(array) known to SQL."""
    spark.udtf.register("path_edges", PathEdges)
