"""Edge tables from files and to files, tables and views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pathgraph.model import EdgeTable
from pathgraph.plans.match import answer
from pathgraph.text import parse


def read_edges(spark: SparkSession, path: str, src: str, dst: str, labels=(), format: str = "parquet", schema: str | None = None, **options) -> EdgeTable:
    """Parquet, ORC, CSV or JSON; text formats need a schema. Only the named columns are read."""
    if format in ("csv", "json") and schema is None:
        raise ValueError(f"{format} needs a schema")
    reader = spark.read.format(format).options(**options)
    df = (reader.schema(schema) if schema else reader).load(path)
    return EdgeTable.from_relation(df, src, dst, labels)


def write_edges(g: EdgeTable, table: str, buckets: int = 64, partition_by: str | None = None) -> None:
    """The edges twice, bucketed and sorted by tail (``table``_out) and by head (``table``_in): joins on either end need no shuffle."""
    for side, key in (("out", "src"), ("in", "dst")):
        w = g.df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key)
        (w.partitionBy(partition_by) if partition_by else w).saveAsTable(f"{table}_{side}")


def read_bucketed(spark: SparkSession, table: str, labels=(), side: str = "out") -> EdgeTable:
    return EdgeTable(spark.table(f"{table}_{side}").select("src", "dst", *labels), tuple(labels))


def write_answer(df: DataFrame, path: str, format: str = "parquet") -> None:
    df.write.mode("overwrite").format(format).save(path)


def answer_dot(graph: DataFrame, most: int = 500) -> str:
    """A drawing of an answer graph of at most ``most`` edges; more raise."""
    rows = graph.orderBy("src", "dst", "label").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} edges to draw")
    lines = [f'  "{r["src"]}" -> "{r["dst"]}" [label="{r["label"]}"{", style=dashed" if r["kind"] == "dashed" else ""}];' for r in rows]
    return "\n".join(["digraph {", *lines, "}"])


_GRAPHS: dict[str, EdgeTable] = {}


def register(name: str, g: EdgeTable) -> None:
    """A graph that match_view() and SQL know by name."""
    g.df.createOrReplaceTempView(name)
    _GRAPHS[name] = g


def match_view(graph: str, text: str, view: str, columns: list[str] | None = None) -> DataFrame:
    """The answer of a query in string form as a view for SQL."""
    df = answer(parse(text), _GRAPHS[graph], columns)
    df.createOrReplaceTempView(view)
    return df
