"""Nearest neighbours by an inverted multi-index.

Each vector's two halves are quantised separately, so that a cell is a pair of centroids. A query traverses cells by the
summed distances of its halves to the two centroids, with a heap over the two sorted lists, until the cells passed hold
enough entries, and reranks these by their exact cosine.

The number of centroids of a half grows with the root of the table, so that a cell holds about ``CELL_ROWS`` entries, up
to ``MOST_CENTROIDS``. Codebooks are fitted on a hash sample of about ``sample_rows`` vectors, at least ``SAMPLE_EACH``
for each centroid; every vector is indexed. How many entries a query's cells must hold is fitted on that sample, too: the
share of entries that passes all but 1 - ``RECALL`` of the sample's true neighbours. Entries are dealt to groups of
bounded size by runs of cells (a cell above it is split). A query goes to the groups that hold a cell of its own, with
the marks of that group's cells only. A group that more than ``BLOCK_ROWS`` queries ask for meets them in blocks of that
size, so its entries are copied once for each block and no more. Each meeting returns the best few per query, and these
are cut again in each task before they are shuffled by query; no pair of query and entry becomes a row.

Defined results: vectors null, zero, of another length than the commonest (the shortest of several) or with null or
non-finite components take no part; a null id takes no part; equal scores go to the smaller id; repeated ids are entries
of their own, but never neighbours of their own id, and a repeated query is one; an empty table gives no rows; other
columns are ignored, a clashing name included.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathgraph.llm.common import arrow_map, checkpoint

CELL_ROWS, MOST_CENTROIDS, SAMPLE_ROWS, SAMPLE_EACH, ROUNDS = 12, 1_024, 10_000, 32, 15
#: Share of a sample's true neighbours that cells must pass, the sample's queries, and the least number of entries of a query's cells.
RECALL, TRIALS, LEAST, GROUP_ROWS, BLOCK_ROWS = 0.97, 512, 2_000, 8_192, 4_096


def usable(vector: Column) -> Column:
    """Whether a vector may take part."""
    finite = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return vector.isNotNull() & F.coalesce(finite, F.lit(False)) & F.coalesce(F.exists(vector, lambda x: x != 0), F.lit(False))


def distances(x: np.ndarray, centroids: np.ndarray) -> np.ndarray:
    """Squared distances of rows to centroids."""
    return np.maximum((x**2).sum(axis=1)[:, None] - 2 * x @ centroids.T + (centroids**2).sum(axis=1), 0)


def nearest_centroids(x: np.ndarray, centroids: np.ndarray, rows: int = 4_096) -> np.ndarray:
    """The nearest centroid of each row, for some rows at a time."""
    return np.concatenate([distances(x[at : at + rows], centroids).argmin(axis=1) for at in range(0, max(1, len(x)), rows)])


def centroids_for(total: int) -> int:
    """Centroids of a half for a table of ``total`` vectors."""
    return int(min(MOST_CENTROIDS, max(4, np.ceil(np.sqrt(total / CELL_ROWS)))))


def codebook(x: np.ndarray, k: int, rounds: int = ROUNDS) -> np.ndarray:
    """At most ``k`` centroids of the rows, by k-means from a fixed seed."""
    c = x[np.random.default_rng(7).choice(len(x), min(k, len(x)), replace=False)]
    for _ in range(rounds):
        own = nearest_centroids(x, c)
        sums = np.zeros_like(c)
        np.add.at(sums, own, x)
        n = np.bincount(own, minlength=len(c))[:, None]
        c = np.where(n > 0, sums / np.maximum(n, 1), c)
    return c


def unit(x: np.ndarray) -> np.ndarray:
    return x / np.linalg.norm(x, axis=1, keepdims=True)


@dataclass
class MultiIndex:
    """Two codebooks and the number of entries of each cell (row-major pairs of centroids)."""

    left: np.ndarray
    right: np.ndarray
    entries: np.ndarray | None = None
    share: float = 1.0

    @property
    def cut(self) -> int:
        return self.left.shape[1]

    def cells(self, x: np.ndarray) -> np.ndarray:
        return nearest_centroids(x[:, : self.cut], self.left) * len(self.right) + nearest_centroids(x[:, self.cut :], self.right)

    def traverse(self, a: np.ndarray, b: np.ndarray, enough: int) -> np.ndarray:
        """Cells in order of summed distances a[i] + b[j] until they hold ``enough`` entries, as a mask over cells."""
        oa, ob, width = np.argsort(a, kind="stable").tolist(), np.argsort(b, kind="stable").tolist(), len(b)
        sa, sb, entries = np.sort(a, kind="stable").tolist(), np.sort(b, kind="stable").tolist(), self.entries
        mask, held, heap, reached = np.zeros(len(a) * width, bool), 0, [(sa[0] + sb[0], 0, 0)], [0] * len(a)
        while heap and held < enough:
            _, i, j = heapq.heappop(heap)
            cell = oa[i] * width + ob[j]
            mask[cell] = True
            held += int(entries[cell])
            reached[i] = j + 1
            if j + 1 < width and (i == 0 or reached[i - 1] > j + 1):
                heapq.heappush(heap, (sa[i] + sb[j + 1], i, j + 1))
            if i + 1 < len(sa) and reached[i + 1] == j:
                heapq.heappush(heap, (sa[i + 1] + sb[j], i + 1, j))
        return mask

    def visits(self, x: np.ndarray, enough: int) -> Iterator[np.ndarray]:
        """The cells of each row of ``x`` that have entries, as a mask."""
        a, b, some = distances(x[:, : self.cut], self.left), distances(x[:, self.cut :], self.right), self.entries > 0
        return (self.traverse(a[i], b[i], enough) & some for i in range(len(x)))

    def fit_share(self, x: np.ndarray, k: int, recall: float = RECALL, trials: int = TRIALS) -> None:
        """Sets ``share`` to the least share of the unit rows ``x`` in a query's cells that holds ``recall`` of its ``k`` nearest."""
        cells, needs = self.cells(x), []
        entries = np.bincount(cells, minlength=len(self.left) * len(self.right))
        for i in np.unique(np.linspace(0, len(x) - 1, min(trials, len(x))).astype(int)):
            q = x[i : i + 1]
            sums = distances(q[:, : self.cut], self.left)[0][:, None] + distances(q[:, self.cut :], self.right)[0][None, :]
            order = np.argsort(sums.ravel(), kind="stable")
            before = np.empty(len(order))
            before[order] = np.cumsum(entries[order]) - entries[order]
            near = x @ q[0]
            near[i] = -2
            needs.append(before[cells[np.argsort(-near, kind="stable")[: min(k, len(x) - 1)]]])
        held = np.concatenate(needs) if needs else np.zeros(0)
        self.share = min(1.0, (np.quantile(held, recall, method="higher") + 1) / len(x)) if len(held) else 1.0


def runs(counts: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """First part and number of parts of each cell, so that parts hold about ``most`` rows: neighbouring cells share one, a large cell has several."""
    first, parts, part, held = np.zeros(len(counts), np.int64), np.ones(len(counts), np.int64), 0, 0
    for cell, n in enumerate(counts.tolist()):
        if held and held + n > most:
            part, held = part + 1, 0
        first[cell], parts[cell] = part, max(1, -(-n // most))
        held += n
        if parts[cell] > 1:
            part, held = part + int(parts[cell]), 0
    return first, parts


def deal(df: DataFrame, counts: np.ndarray, most: int, name: str) -> tuple[DataFrame, np.ndarray, np.ndarray]:
    """``df`` with its part, a column ``name``, after its cell and, in large cells, a hash of the row; and the runs of cells."""
    first, parts = runs(counts, most)
    at = np.flatnonzero(counts)
    cells = df.sparkSession.createDataFrame(pa.table([pa.array(at, pa.int32()), pa.array(first[at]), pa.array(parts[at])], names=["cell", "first_part", "n_parts"]))
    found = df.join(F.broadcast(cells), "cell").withColumn(name, F.col("first_part") + F.pmod(F.xxhash64("vec_id", "vector"), F.col("n_parts")))
    return found.drop("first_part", "n_parts"), first, parts


def marks_by_group(mask: np.ndarray, first: np.ndarray, parts: np.ndarray, lows: dict[int, int], highs: dict[int, int]) -> list[dict]:
    """(grp, lo, cells) of each group with a marked cell: packed marks of the group's cells, from its first cell ``lo`` on."""
    out = []
    at = np.flatnonzero(mask)
    for group in np.unique(first[at]).tolist():
        lo, hi = lows[group], highs[group]
        bits = np.packbits(mask[lo:hi]).tobytes()
        out += [{"grp": group + i, "lo": lo, "cells": bits} for i in range(int(parts[lo]))]
    return out


def rows_of(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """A list column of equal lengths as a matrix of doubles."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(n, -1) if n else np.zeros((0, 1))


def in_order(x: np.ndarray) -> np.ndarray:
    """Sums over the last axis, component by component, as any engine adds that takes them in order."""
    return np.cumsum(x, axis=-1)[..., -1]


def best_of(queries: np.ndarray, query_ids: np.ndarray, vectors: np.ndarray, ids: np.ndarray, allowed: np.ndarray, k: int) -> list[tuple[int, int, float]]:
    """(query id, id, cosine) of the ``k`` best allowed entries of each query; the cosine is computed row by row."""
    rough, out = unit(queries) @ unit(vectors).T, []
    for i, q in enumerate(query_ids):
        ok = np.flatnonzero(allowed[i] & (ids != q))
        if not len(ok):
            continue
        score = rough[i, ok]
        if len(ok) > k:
            near = score >= np.partition(score, -k)[-k] - 1e-9  # ties and rounding stay in
            ok = ok[near]
        own, v = queries[i], vectors[ok]
        exact = in_order(v * own) / np.sqrt(in_order(v * v) * in_order(own * own))
        for j in np.lexsort((ids[ok], -exact))[:k]:
            out.append((int(q), int(ids[ok[j]]), float(exact[j])))
    return out


def build(vectors: DataFrame, k: int = 5, centroids: int | None = None, sample_rows: int = SAMPLE_ROWS) -> tuple[DataFrame, MultiIndex]:
    """Entries (vec_id, vector, asks, cell) and the index; vectors: (vec_id, vector, asks), all usable."""
    total = vectors.count()
    centroids = centroids or centroids_for(total)
    bits, sample_rows = 1 << 20, max(sample_rows, SAMPLE_EACH * centroids)
    sample = vectors.where(F.pmod(F.xxhash64("vec_id", F.lit(5)), F.lit(bits)) < max(1, min(bits, int(bits * sample_rows / max(1, total))))).select("vector").toArrow()
    x = rows_of(sample["vector"])
    if len(x) < 2:
        x = np.concatenate([x, rows_of(vectors.select("vector").limit(64).toArrow()["vector"])]) if len(x) else rows_of(vectors.select("vector").limit(64).toArrow()["vector"])
    x = unit(x)
    cut = max(1, x.shape[1] // 2)
    index = MultiIndex(codebook(x[:, :cut], centroids), codebook(x[:, cut:], centroids) if x.shape[1] > cut else np.zeros((1, 0)))
    index.fit_share(x, k)
    shared = vectors.sparkSession.sparkContext.broadcast(index)

    def make():
        own = shared.value

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = own.cells(unit(rows_of(batch.column(1)))) if batch.num_rows else []
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, pa.int32())], names=["vec_id", "vector", "asks", "cell"])

        return step

    kind = vectors.schema["vector"].dataType.simpleString()
    entries = checkpoint(arrow_map(vectors.select("vec_id", "vector", "asks"), f"vec_id bigint, vector {kind}, asks boolean, cell int", make))
    index.entries = cell_counts(entries, index)
    return entries, index


def cell_counts(rows: DataFrame, index: MultiIndex) -> np.ndarray:
    """Rows of each cell: one number per pair of centroids."""
    out = np.zeros(len(index.left) * len(index.right), np.int64)
    for r in rows.groupBy("cell").agg(F.count("*").alias("n")).collect():
        out[r["cell"]] = r["n"]
    return out


def search(table: DataFrame, queries: Column, k: int = 5, share: float | None = None, least: int = LEAST, vec_id: str = "vec_id", embedding: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score) of the ``k`` nearest found for each row of ``table`` that satisfies ``queries``.

    share: of all entries that a query's cells hold before it stops; fitted if None.
    """
    spark = table.sparkSession
    empty = spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    rows = table.select(F.col(vec_id).cast("bigint").alias("vec_id"), F.col(embedding).alias("vector"), F.coalesce(queries, F.lit(False)).alias("asks")).where(F.col("vec_id").isNotNull() & usable(F.col("vector")))
    first = rows.select(F.size("vector").alias("n")).groupBy("n").count().orderBy(F.desc("count"), "n").first()
    if first is None:
        return empty
    entries, index = build(rows.where(F.size("vector") == first["n"]), k)
    enough = max(least, int((index.share if share is None else share) * index.entries.sum()))
    asked = entries.where("asks").select("vec_id", "vector").distinct()
    dealt, first, parts = deal(entries.select("vec_id", "vector", "cell"), index.entries, GROUP_ROWS, "grp")
    lows, highs = {}, {}
    for cell in np.flatnonzero(index.entries).tolist():
        lows.setdefault(int(first[cell]), cell)
        highs[int(first[cell])] = cell + 1
    shared = spark.sparkContext.broadcast((index, first, parts, lows, highs))
    kind = entries.schema["vector"].dataType.simpleString()

    def make():
        own, *groups = shared.value
        visit = pa.list_(pa.struct([("grp", pa.int64()), ("lo", pa.int32()), ("cells", pa.binary())]))

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            made = [marks_by_group(m, *groups) for m in own.visits(unit(rows_of(batch.column(1))), enough)] if batch.num_rows else []
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(made, visit)], names=["vec_id", "vector", "visits"])

        return step

    # queries near each other ask for the same groups; dealt evenly, since a traversal costs far more than its row
    spread = asked.select("vec_id", "vector").repartition(spark.sparkContext.defaultParallelism, "vec_id", "vector")
    visits = checkpoint(arrow_map(spread, f"vec_id bigint, vector {kind}, visits array<struct<grp:bigint,lo:int,cells:binary>>", make))
    asks = visits.select("vec_id", "vector", F.explode("visits").alias("v")).select("v.grp", "vec_id", "vector", "v.lo", "v.cells")
    # at most a row for each group of GROUP_ROWS entries
    blocks = F.broadcast(asks.groupBy("grp").agg(F.ceil(F.count("*") / BLOCK_ROWS).alias("blocks")))
    right = asks.join(blocks, "grp").withColumn("block", F.pmod(F.xxhash64("vec_id", "vector"), F.col("blocks"))).drop("blocks")
    left = dealt.join(blocks, "grp").select("grp", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)).alias("block"), "vec_id", "vector", "cell")

    def meet(entry: pa.Table, query: pa.Table) -> pa.Table:
        found = []
        if entry.num_rows and query.num_rows:
            v, ids, cells = rows_of(entry["vector"]), entry["vec_id"].to_numpy(), entry["cell"].to_numpy() - query["lo"][0].as_py()
            q, qids, masks = rows_of(query["vector"]), query["vec_id"].to_numpy(), query["cells"].to_pylist()
            for at in range(0, len(q), 128):
                allowed = np.unpackbits(np.frombuffer(b"".join(masks[at : at + 128]), np.uint8).reshape(-1, len(masks[0])), axis=1)[:, cells].astype(bool)
                found += best_of(q[at : at + 128], qids[at : at + 128], v, ids, allowed, k)
        return pa.table([pa.array([f[0] for f in found], pa.int64()), pa.array([f[1] for f in found], pa.int64()), pa.array([f[2] for f in found], pa.float64())], names=["query_id", "vec_id", "score"])

    met = left.groupBy("grp", "block").cogroup(right.groupBy("grp", "block")).applyInArrow(meet, "query_id bigint, vec_id bigint, score double")
    # a rank with a bound is cut in each task before the shuffle, too
    best = met.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))).where(F.col("rank") <= k)
    return best.select("query_id", "rank", "vec_id", "score")


def brute_force(ids: np.ndarray, x: np.ndarray, query: np.ndarray, k: int = 5) -> list[tuple[int, int, float]]:
    """The exact answer, for tests and recall."""
    return best_of(x[query], ids[query], x, ids, np.ones((int(query.sum()), len(x)), bool), k)
