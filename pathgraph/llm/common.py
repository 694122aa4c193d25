"""Helpers that the operators share: tables, the shared folder, Arrow maps and connected components."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows, and bytes of their texts, whose Python objects are held at once (one row, however long, is).
STEP_ROWS, STEP_BYTES = 1_024, 16 << 20

__all__ = ["arrow_map", "checkpoint", "connected_components", "shared_dir", "table"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The Parquet table ``name`` of a data folder."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``, which driver and executors share.

    Only where a session on one machine names none (tests) a temporary folder is used; on a cluster that raises.
    """
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    if not hasattr(shared_dir, "own"):
        shared_dir.own = tempfile.mkdtemp(prefix="pathgraph-")
    return f"file://{shared_dir.own}"


def fresh_path(spark: SparkSession, what: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


def checkpoint(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and cut from its lineage, so that lost executors cost no recomputation."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_dir(df.sparkSession))
    return df.checkpoint(eager=True)


def arrow_map(df: DataFrame, schema: str, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch | pa.Table]]) -> DataFrame:
    """``df.mapInArrow`` with a function that ``make`` builds once per task; it maps one batch to one, of STEP_ROWS rows and STEP_BYTES at most."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            for part in parts_of(batch):
                yield step(part)

    return df.mapInArrow(run, schema)


def parts_of(batch: pa.RecordBatch, rows: int = STEP_ROWS, size: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of a batch with at most ``rows`` rows and, where they have more than one row, ``size`` bytes of strings."""
    held = np.zeros(batch.num_rows, np.int64)
    for column in batch.columns:
        if pa.types.is_string(column.type) or pa.types.is_binary(column.type) or pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
            held += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
    ends, at = np.cumsum(held), 0
    while at < batch.num_rows:
        before = int(ends[at - 1]) if at else 0
        stop = min(at + rows, max(at + 1, int(np.searchsorted(ends, before + size, side="right"))))
        yield batch.slice(at, stop - at)
        at = stop


def free_name(taken: Iterable[str], base: str) -> str:
    """``base``, or with marks after it, so that no name in ``taken`` is the same in any case."""
    known = {t.lower() for t in taken}
    while base.lower() in known:
        base += "_"
    return base


def remove_path(spark: SparkSession, path: str) -> None:
    """Removes a work folder that nothing reads any more."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Components of the undirected graph with ``edges`` (a, b), both of one orderable type: rows (node, component).

    component is the smallest node of its component. Nodes without an edge to another node don't appear. Rounds of
    large and small stars, which halve the distances to the smallest node; hubs only meet their own minimum, found by an
    aggregation with a map-side part, in an equi join that adaptive execution may split. Nothing reaches the driver but
    a count and a checksum.
    """
    e = checkpoint(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    last = None
    for _ in range(max_rounds):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = checkpoint(small.unionByName(low.select("u", F.col("m").alias("v"))).distinct())
        now = tuple(e.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first())
        if now == last:
            leaf = e.select(F.col("u").alias("node"), F.col("v").alias("component"))
            return leaf.unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
        last = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def environment_tokenizer(name: str) -> str:
    """Place of a public tokenizer file, if the caller gives none."""
    from pathgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def read_bytes(path: str | os.PathLike) -> bytes:
    """A small local file of the driver (a vocabulary), to be broadcast."""
    with open(path, "rb") as f:
        return f.read()
