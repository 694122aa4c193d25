"""Lineage cuts for iterative plans."""

from __future__ import annotations

import tempfile
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession

_DROP_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """The shared folder of the session (a temporary one only where a session on one machine sets none)."""
    context = spark.sparkContext._jsc.sc()
    if context.getCheckpointDir().isEmpty():
        known = spark.conf.get("spark.checkpoint.dir", None)
        if not known and not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(known or f"file://{tempfile.mkdtemp(prefix='pathgraph-')}")
    return context.getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """``df`` checkpointed in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, by: str | None = None) -> DataFrame:
    """``df`` written in columns to the shared folder, and read from there; ``by``: a column whose values have folders of their own.

    A tenth of a checkpoint's size on tables of strings. The shuffles that made the rows are dropped.
    """
    spark, names = df.sparkSession, df.columns
    path = f"{shared_folder(spark)}/table-{uuid4()}"
    plain = df.toDF(*(f"c{i}" for i in range(len(names))))
    before = spark.conf.get(_DROP_SHUFFLES, None)
    spark.conf.set(_DROP_SHUFFLES, "true")
    try:
        out = plain.write.option("compression", "zstd")
        (out.partitionBy(f"c{names.index(by)}") if by else out).parquet(path)
    finally:
        spark.conf.unset(_DROP_SHUFFLES) if before is None else spark.conf.set(_DROP_SHUFFLES, before)
    return spark.read.schema(plain.schema).parquet(path).select(*plain.columns).toDF(*names)
