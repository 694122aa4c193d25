"""SimHash near-duplicate detection by multi-index hashing.

Fingerprints are cut into segments. Two fingerprints that differ in at most ``max_distance`` bits differ in few bits of
at least one segment, so each segment's table is probed with a small Hamming ball around the own segment value, and the
whole distance is verified for what a table holds. A bucket emits a spanning forest of its links, never all its pairs;
buckets above ``bucket_rows`` are dealt as cells of a grid, so that no task holds an unbounded bucket and no link is
lost.

Defined results: a null or wordless text has fingerprint zero; repeated rows each come out; a null doc_id never becomes
a component id while its component holds another id; an empty table gives no rows; texts of any length are read whole;
other columns are ignored, a clashing name included.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathgraph.llm.common import arrow_map, checkpoint, connected_components

SHINGLE_WORDS, SEED, MAX_DISTANCE, BUCKET_ROWS = 4, 42, 4, 4096
#: A component of more fingerprints than this (and than one in MOST_LARGE of all) meets its least id by broadcast, of at most MOST_LARGE rows.
LARGE_COMPONENT, MOST_LARGE = 1024, 100_000


def fingerprint(text: bytes | None, width: int = SHINGLE_WORDS, seed: int = SEED) -> int:
    """The 64-bit SimHash of one text over shingles of ``width`` words, A-Z lower-cased."""
    words = (text or b"").lower().split()  # bytes: splits at space and \x09-\x0d only
    if not words:
        return 0
    if len(words) <= width:
        return xxhash.xxh64_intdigest(b" ".join(words), seed)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    stops = ends[width - 1 :].tolist()
    starts = [0, *(ends[: len(words) - width] + 1).tolist()]
    counts, n, h = np.zeros(64, np.int64), len(stops), xxhash.xxh64_intdigest
    for at in range(0, n, 65536):  # bounded memory for very long texts
        part = np.fromiter((h(joined[a:b], seed) for a, b in zip(starts[at : at + 65536], stops[at : at + 65536], strict=True)), np.uint64)
        counts += np.unpackbits(part.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(counts * 2 > n).tobytes(), "big")


def fingerprints(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` without ``text`` but with ``fp`` (the fingerprint as a signed long) at the end."""
    rest = [c for c in docs.columns if c not in (text, "fp")]

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = np.fromiter(map(fingerprint, batch.column(len(rest)).to_pylist()), np.uint64, batch.num_rows)
            return pa.RecordBatch.from_arrays([*batch.columns[: len(rest)], pa.array(found.view(np.int64))], names=[*rest, "fp"])

        return step

    kept = docs.select(*(F.col(f"`{c}`") for c in rest), F.col(f"`{text}`").cast("binary").alias(text))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields[:-1]), "fp bigint"])
    return arrow_map(kept, schema, make)


def segment_plan(rows: int, max_distance: int = MAX_DISTANCE) -> list[tuple[int, int, int]]:
    """(shift, width, radius) of each segment for about ``rows`` fingerprints.

    With m segments and max_distance = q*m + r, a pair within the distance agrees up to q bits in one of the first r + 1
    segments or up to q - 1 bits in one of the rest; where q is 0, only the first r + 1 segments are needed. Wider
    segments keep buckets short on larger tables: any plan finds every pair.
    """
    m = 4 if rows <= 4_000_000 else 3 if rows <= 150_000_000 else 2
    q, r = divmod(max_distance, m)
    cuts = [64 * i // m for i in range(m + 1)]
    return [(lo, hi - lo, q if i <= r else q - 1) for i, (lo, hi) in enumerate(itertools.pairwise(cuts)) if (q if i <= r else q - 1) >= 0]


def _flips(width: int, radius: int) -> list[int]:
    return [sum(1 << b for b in bits) for k in range(1, radius + 1) for bits in itertools.combinations(range(width), k)]


def _keys(fp: Column, plan: list[tuple[int, int, int]]) -> tuple[Column, Column]:
    """Arrays of table keys: of the buckets a fingerprint is in, and of those it probes. A pair of values needs one probe only, from the smaller."""
    own, probes = [], []

    def add(i: int, shift: int, width: int, radius: int) -> None:
        value = F.shiftrightunsigned(fp, shift).bitwiseAND(F.lit((1 << width) - 1))
        key = lambda x: F.struct(F.lit(i).alias("segment"), x.alias("value"))
        own.append(F.array(key(value)))
        if flips := _flips(width, radius):
            near = F.transform(F.array(*(F.lit(x).cast("bigint") for x in flips)), lambda x: value.bitwiseXOR(x))
            probes.append(F.transform(F.filter(near, lambda x: x > value), key))

    for i, segment in enumerate(plan):
        add(i, *segment)
    return F.concat(*own), F.concat(*probes) if probes else F.array().cast("array<struct<segment:int,value:bigint>>")


def bucket_forest(left: np.ndarray, right: np.ndarray, max_distance: int = MAX_DISTANCE) -> list[tuple[int, int]]:
    """Links (positions in left and in right) that span the components of all pairs within ``max_distance``."""
    found, every = [], np.concatenate([left, right])
    values, at = np.unique(every, return_inverse=True)
    of = np.arange(len(values))
    step = max(1, 2_000_000 // max(1, len(right)))
    for lo in range(0, len(left), step):
        close = np.bitwise_count(left[lo : lo + step, None] ^ right[None, :]) <= max_distance
        for i in np.flatnonzero(close.any(axis=1)):
            own, others = at[lo + i], np.flatnonzero(close[i])
            marks, first = np.unique(of[at[len(left) + others]], return_index=True)
            for mark, k in zip(marks, first, strict=True):
                if mark != of[own]:
                    found.append((lo + int(i), int(others[k])))
                    of[of == mark] = of[own]
    return found


def links(fps: DataFrame, max_distance: int = MAX_DISTANCE, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """Edges (a, b) of fingerprints ``fp`` (distinct longs) that span all links within ``max_distance`` bits."""
    plan = segment_plan(fps.count(), max_distance)
    own, probes = _keys(F.col("fp"), plan)
    both = F.concat(F.transform(own, lambda k: F.struct(k.alias("k"), F.lit(True).alias("own"))), F.transform(probes, lambda k: F.struct(k.alias("k"), F.lit(False).alias("own"))))
    rows = fps.select("fp", F.explode(both).alias("x")).select("fp", "x.k.segment", "x.k.value", "x.own")
    counts = rows.groupBy("segment", "value").agg(F.sum(F.col("own").cast("long")).alias("n_own"), F.count("*").alias("n_all"))
    busy = counts.where((F.col("n_own") > 0) & (F.col("n_all") > 1)).select("segment", "value", F.ceil(F.col("n_own") / bucket_rows).alias("rows"), F.ceil(F.col("n_all") / bucket_rows).alias("cols"))
    # a cell (i, j) of a bucket's grid meets the bucket's own rows of part i with all rows of part j
    part = lambda n, salt: F.pmod(F.xxhash64("fp", F.lit(salt)), F.col(n))
    as_left = F.when(F.col("own"), F.transform(F.sequence(F.lit(0), F.col("cols") - 1), lambda j: F.struct(part("rows", 1).alias("i"), j.cast("long").alias("j"), F.lit(1).alias("side"))))
    as_right = F.transform(F.sequence(F.lit(0), F.col("rows") - 1), lambda i: F.struct(i.cast("long").alias("i"), part("cols", 2).alias("j"), F.lit(2).alias("side")))
    cells = (
        rows.join(busy, ["segment", "value"])
        .select("segment", "value", "fp", F.explode(F.concat(F.coalesce(as_left, F.array().cast("array<struct<i:bigint,j:bigint,side:int>>")), as_right)).alias("c"))
        .groupBy("segment", "value", "c.i", "c.j")
        .agg(F.collect_list(F.when(F.col("c.side") == 1, F.col("fp"))).alias("left"), F.collect_list(F.when(F.col("c.side") == 2, F.col("fp"))).alias("right"))
        .select("left", "right")
    )

    def step(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = [], []
            lefts, rights = batch.column(0), batch.column(1)
            lv, rv = lefts.flatten().to_numpy().view(np.uint64), rights.flatten().to_numpy().view(np.uint64)
            lo, ro = np.concatenate([[0], np.cumsum(lefts.value_lengths())]), np.concatenate([[0], np.cumsum(rights.value_lengths())])
            for k in range(batch.num_rows):
                left, right = lv[lo[k] : lo[k + 1]], rv[ro[k] : ro[k + 1]]
                for i, j in bucket_forest(left, right, max_distance):
                    a.append(left[i])
                    b.append(right[j])
            yield pa.RecordBatch.from_arrays([pa.array(np.array(x, np.uint64).view(np.int64)) for x in (a, b)], names=["a", "b"])

    return cells.mapInArrow(step, "a bigint, b bigint").distinct()


def first_of_components(heads: DataFrame, max_distance: int = MAX_DISTANCE) -> DataFrame:
    """(fp, first): the least ``head`` (nulls last) of the component of each fingerprint; heads: (fp, head), fp distinct."""
    parts = connected_components(links(heads.select("fp"), max_distance)).withColumnRenamed("node", "fp")
    every = checkpoint(heads.join(parts, "fp", "left"))
    linked, alone = every.where("component IS NOT NULL"), every.where("component IS NULL")
    least = checkpoint(linked.groupBy("component").agg(F.min("head").alias("first"), F.count("*").alias("n")))
    bound = max(LARGE_COMPONENT, (least.agg(F.sum("n")).first()[0] or 0) // MOST_LARGE)
    large = F.broadcast(least.where(F.col("n") > bound).select("component", "first"))
    many = linked.join(large, "component")
    few = linked.join(large, "component", "left_anti").join(least.where(F.col("n") <= bound), "component")
    return few.select("fp", "first").unionByName(many.select("fp", "first")).unionByName(alone.select("fp", F.col("head").alias("first")))


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", max_distance: int = MAX_DISTANCE) -> DataFrame:
    """(doc_id, fp, component_id) per row of ``docs``: component_id is the smallest id reachable by links."""
    marked = checkpoint(fingerprints(docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))))
    named = first_of_components(marked.groupBy("fp").agg(F.min("doc_id").alias("head")), max_distance)
    return marked.join(named, "fp").select("doc_id", "fp", F.col("first").alias("component_id"))


def one_of_each(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", max_distance: int = MAX_DISTANCE) -> DataFrame:
    """The rows of ``docs`` that stay if each group of near copies keeps one: that with the smallest id.

    Of rows with one id the one whose text has the least hash stays, of equal rows one; rows without an id come last, so
    they stay only in groups without any id.
    """
    own = F.struct(F.col(doc_id).isNull().alias("none"), F.col(doc_id).alias("id"), F.xxhash64(text).alias("hash"))
    marked = checkpoint(fingerprints(docs.select(own.alias("head"), F.col(text).alias("text"))))
    least = first_of_components(marked.groupBy("fp").agg(F.min("head").alias("head")), max_distance)
    zero = F.lit("0").cast(docs.schema[doc_id].dataType)
    keys = lambda head: (head["none"].alias("none"), F.coalesce(head["id"], zero).alias("id"), head["hash"].alias("hash"))
    stay = least.select(*keys(F.col("first"))).distinct()
    keyed = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), *keys(own))
    # one partitioning serves the join and the choice among equal rows
    return keyed.join(stay, ["none", "id", "hash"]).dropDuplicates(["none", "id", "hash"]).select("row.*")
