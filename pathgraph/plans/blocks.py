"""Reach without rounds, over steps without a cycle that are few enough to be broadcast as numbers.

Sources are dealt over tasks in blocks. A task holds one bit for each source of its block on every node and hands the bits
on along the steps, tails before heads, so a step is met once for a block, not for a source. Pairs leave as they are found:
none is written, compared or dealt again, however many there are.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from pathgraph.plans import local

#: Seeds and steps that are numbered at most; sources of a block at most, a power of two; bytes of a block's bits; bits that are read, and steps' words that are gathered, at once.
MAX_ROWS, SOURCES, BITS, AT_ONCE = 4_000_000, 512, 1 << 26, 1 << 18
#: Equal values of these types, and of structs of them, have equal hashes.
PLAIN = (T.IntegralType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType, T.DecimalType, T.BinaryType)


def _leaves(c: Column, kind: T.DataType) -> list[Column] | None:
    """Null marks and values that make up ``c``; None for types whose equal values may differ in bytes."""
    if not isinstance(kind, T.StructType):
        return [c.isNull(), c] if isinstance(kind, PLAIN) or kind == T.StringType() else None
    parts = [_leaves(c[f.name], f.dataType) for f in kind]
    return None if None in parts else [c.isNull(), *(x for p in parts for x in p)]


def _keyed(df: DataFrame, *columns: str) -> DataFrame | None:
    """The hashes of columns, and the columns."""
    leaves = [_leaves(F.col(c), df.schema[c].dataType) for c in columns]
    return None if None in leaves else df.select(*(F.xxhash64(*x).alias(f"h_{c}") for c, x in zip(columns, leaves, strict=True)), *columns)


def _values(*ends: DataFrame) -> tuple[np.ndarray, pa.Array] | None:
    """Sorted hashes and values of distinct rows (h, value); None where two values have one hash."""
    table = reduce(DataFrame.union, ends).distinct().toArrow()
    h = table.column(0).to_numpy()
    order = np.argsort(h)
    h = h[order]
    if (h[1:] == h[:-1]).any():
        return None
    return h, pa.concat_arrays(table.column(1).chunks).take(pa.array(order)) if len(h) else None


def _pairs(df: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    table = df.select("h_s", "h_t").toArrow()
    return table.column(0).to_numpy(), table.column(1).to_numpy()


def _distinct(a: np.ndarray, b: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs by ``a``, then ``b``; ``b`` is below ``n``."""
    both = np.unique(a.astype(np.int64) * n + b)
    return both // n, both % n


def levels(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray | None:
    """The longest walk to each of ``n`` nodes over distinct steps ``a`` to ``b`` in order of ``a``; None where there is a cycle."""
    first, waits, out = np.searchsorted(a, np.arange(n + 1)), np.bincount(b, minlength=n), np.zeros(n, np.int64)
    front, done, level = np.flatnonzero(waits == 0), 0, 0
    while len(front):
        out[front] = level
        done, level = done + len(front), level + 1
        many = first[front + 1] - first[front]
        heads, met = np.unique(b[np.repeat(first[front] - np.cumsum(many) + many, many) + np.arange(many.sum())], return_counts=True)
        waits[heads] -= met
        front = heads[waits[heads] == 0]
    return out if done == n else None


class Spread:
    """Numbered seeds and steps. Nodes are in order of their levels, sources of their first seed, seeds of their source, steps of their head."""

    def __init__(self, sources: pa.Array, nodes: pa.Array, seeds: tuple[np.ndarray, np.ndarray], steps: tuple[np.ndarray, np.ndarray], level: np.ndarray, size: int):
        order = np.argsort(level, kind="stable")
        at = np.empty(len(order), np.int64)
        at[order] = np.arange(len(order))
        self.nodes, self.size = nodes.take(pa.array(order)), size
        s, t = seeds[0], at[seeds[1]]
        least = np.full(len(sources), len(order))
        np.minimum.at(least, s, t)
        by = np.argsort(least, kind="stable")
        own = np.empty(len(by), np.int64)
        own[by] = np.arange(len(by))
        self.sources, s = sources.take(pa.array(by)), own[s]
        k = np.argsort(s, kind="stable")
        self.seeds = s[k].astype(np.int32), t[k].astype(np.int32)
        a, b = at[steps[0]], at[steps[1]]
        k = np.argsort(b, kind="stable")
        self.steps = a[k].astype(np.int32), b[k].astype(np.int32)
        # a run's heads are of one level, so that all bits of its tails are known
        self.ends = np.append(np.flatnonzero(np.diff(level[order][self.steps[1]])) + 1, len(k))

    def blocks(self) -> int:
        return -(-len(self.sources) // self.size)

    def bits(self, block: int) -> tuple[np.ndarray, int]:
        """For each node, the sources of a block that lead to it, in bits of bytes; the first node that has any."""
        low = block * self.size
        at, to = np.searchsorted(self.seeds[0], (low, low + self.size))
        s, t = self.seeds[0][at:to] - low, self.seeds[1][at:to]
        out = np.zeros((len(self.nodes), self.size // 8), np.uint8)
        np.bitwise_or.at(out, (t, s >> 3), np.left_shift(1, s & 7).astype(np.uint8))
        words, least, (tails, heads) = out.view(np.uint64), int(t.min()), self.steps
        some = max(1, AT_ONCE // words.shape[1])
        begin = int(np.searchsorted(heads, least, "right"))
        for end in self.ends[np.searchsorted(self.ends, begin, "right") :]:
            while begin < end:
                stop = min(end, begin + some)
                h = heads[begin:stop]
                runs = np.flatnonzero(np.append(True, h[1:] != h[:-1]))
                words[h[runs]] |= np.bitwise_or.reduceat(words[tails[begin:stop]], runs, axis=0)
                begin = stop
        return out, least

    def heads(self, block: int) -> Iterator[pa.RecordBatch]:
        """(s, t): the sources of a block that lead to a node, in a list, and the node."""
        bits, least = self.bits(block)
        own, some = self.sources.slice(block * self.size, self.size), max(1, AT_ONCE // self.size)
        for at in range(least, len(bits), some):
            part = bits[at : at + some]
            found = np.flatnonzero(np.unpackbits(part.ravel(), bitorder="little").view(bool))
            ends = np.append(0, np.cumsum(np.bincount(found // self.size, minlength=len(part)))).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), own.take(pa.array(found & (self.size - 1))))
            yield pa.RecordBatch.from_arrays([lists, self.nodes.slice(at, some)], names=["s", "t"])


def spread(seeds: DataFrame, steps: DataFrame | None = None) -> DataFrame | None:
    """Distinct (s, t): where seeds (s, t), and any number of steps (s, t) from there, lead; without ``steps`` the seeds are steps, too.

    Rows may repeat; both are read several times. None where they are too many, have a cycle, or can't be numbered.
    """
    if local.MAX_EDGES.get() < 0 or seeds.count() + (0 if steps is None else steps.count()) > MAX_ROWS:
        return None
    spark, kinds = seeds.sparkSession, [seeds.schema[c].dataType for c in ("s", "t")]
    start, move = _keyed(seeds, "s", "t"), _keyed(seeds if steps is None else steps, "s", "t")
    if start is None or move is None:
        return None
    sources, nodes = _values(start.select("h_s", "s")), _values(*(x.select("h_t", "t") for x in ((start,) if steps is None else (start, move))))
    if sources is None or nodes is None or not len(sources[0]):
        return None
    n, both = len(nodes[0]), _pairs(start)
    a, b = both if steps is None else _pairs(move)
    led = np.minimum(np.searchsorted(nodes[0], a), n - 1)
    known = nodes[0][led] == a  # nothing leads to the other tails
    a, b = _distinct(led[known], np.searchsorted(nodes[0], b[known]), n)
    if (level := levels(a, b, n)) is None:
        return None
    least = max(64, 1 << (-(-len(sources[0]) // spark.sparkContext.defaultParallelism) - 1).bit_length())
    size = max(64, min(SOURCES, least, 1 << (BITS * 8 // n).bit_length() - 1))
    values = [v.cast(to_arrow_type(k)) for (_, v), k in zip((sources, nodes), kinds, strict=True)]
    own = Spread(*values, (np.searchsorted(sources[0], both[0]), np.searchsorted(nodes[0], both[1])), (a, b), level, size)
    shared = spark.sparkContext.broadcast(own)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in batch.column(0).to_pylist():
                yield from shared.value.heads(block)

    found = spark.range(0, own.blocks(), 1, own.blocks()).mapInArrow(run, T.StructType([T.StructField("s", T.ArrayType(kinds[0])), T.StructField("t", kinds[1])]))
    return found.select(F.explode("s").alias("s"), "t")
