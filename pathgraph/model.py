"""The data model: a relation seen as a labeled directed multigraph, and back."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class Report:
    """What validate() found: repeated edges, rows with a null, loops."""

    duplicates: int
    nulls: int
    loops: int


@dataclass(frozen=True)
class EdgeTable:
    """Edges (src, dst, labels...) as a lazy DataFrame with columns ``src``, ``dst`` and ``names``.

    Node keys may be any orderable hashable type, structs included (nodes over several attributes). A table declared
    ``distinct`` skips the shuffle that removes repeated edges; ``acyclic`` declares that no cycle exists; ``held`` says
    that the edges are read from where they were written, so that reading them again derives nothing.
    """

    df: DataFrame
    names: tuple[str, ...] = ()
    distinct: bool = False
    acyclic: bool = False
    held: bool = False

    @staticmethod
    def from_relation(df: DataFrame, src, dst, labels=(), distinct: bool = False, acyclic: bool = False) -> EdgeTable:
        """Columns (or lists of columns, for nodes over several attributes) as ends, others as label components."""

        def end(c) -> Column:
            return F.struct(*c) if isinstance(c, (list, tuple)) else c if isinstance(c, Column) else F.col(c)

        table = EdgeTable(df.select(end(src).alias("src"), end(dst).alias("dst"), *labels), tuple(labels), distinct, acyclic)
        for f in (table.df.schema["src"], table.df.schema["dst"]):
            if isinstance(f.dataType, (T.FloatType, T.DoubleType, T.MapType)):
                raise TypeError(f"{f.dataType.simpleString()} can't be a node key")
        if table.df.schema["src"].dataType.simpleString() != table.df.schema["dst"].dataType.simpleString():
            raise TypeError("both ends must have one type")
        return table

    @staticmethod
    def from_tuples(spark: SparkSession, rows: list[tuple], schema: str) -> EdgeTable:
        """From rows whose first two columns are the ends."""
        df = spark.createDataFrame(rows, schema)
        return EdgeTable.from_relation(df, df.columns[0], df.columns[1], df.columns[2:])

    @staticmethod
    def from_sql(spark: SparkSession, sql: str, labels=(), **tables: DataFrame) -> EdgeTable:
        """From SQL text that returns src, dst and the labels."""
        return EdgeTable.from_relation(spark.sql(sql, **tables), "src", "dst", labels)

    @staticmethod
    def from_nodes_edges(nodes: DataFrame, edges: DataFrame, labels=()) -> EdgeTable:
        """From nodes (node, label) and edges (tail, head, labels...): ends become node labels."""
        a, b = nodes.select(F.col("node").alias("tail"), F.col("label").alias("src")), nodes.select(F.col("node").alias("head"), F.col("label").alias("dst"))
        return EdgeTable.from_relation(edges.join(a, "tail").join(b, "head"), "src", "dst", labels)

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def to_relation(self) -> DataFrame:
        """The relation: one row per edge, as a set."""
        return self.df if self.distinct else self.df.dropDuplicates()

    def normalize(self, on_null: str = "error") -> EdgeTable:
        """Distinct edges; rows with a null end or label are dropped or raise when they are met."""
        cols = ["src", "dst", *self.names]
        if on_null == "drop":
            return replace(self, df=self.df.dropna(subset=cols).dropDuplicates(), distinct=True)
        held = [F.when(F.col(c).isNull(), F.raise_error(F.lit(f"null in {c}")).cast(self.df.schema[c].dataType)).otherwise(F.col(c)).alias(c) for c in cols]
        return replace(self, df=self.df.select(*held).dropDuplicates(), distinct=True)

    def validate(self) -> Report:
        """Counts of what breaks the model, in one pass and one grouping."""
        cols = ["src", "dst", *self.names]
        null = reduce(lambda a, b: a | b, (F.col(c).isNull() for c in cols))
        own = self.df.groupBy(*cols).count().agg(
            F.coalesce(F.sum(F.col("count") - 1), F.lit(0)), F.coalesce(F.sum(F.when(null, F.col("count"))), F.lit(0)), F.coalesce(F.sum((F.col("src") == F.col("dst")).cast("long")), F.lit(0))
        )
        return Report(*map(int, own.first()))

    def nodes(self) -> DataFrame:
        """Distinct ends, column ``node``."""
        return self.df.select(F.col("src").alias("node")).union(self.df.select("dst")).distinct()

    def domain(self, i: int) -> DataFrame:
        """Distinct values of label component ``i``, column ``value``."""
        return self.df.select(F.col(self.names[i]).alias("value")).distinct()

    def where(self, condition) -> EdgeTable:
        return replace(self, df=self.df.where(condition))


def graph_union(*tables: EdgeTable) -> EdgeTable:
    """All edges of graphs with the same label columns, kept distinct."""
    return EdgeTable(reduce(DataFrame.unionByName, (t.df for t in tables)).dropDuplicates(), tables[0].names, True)
