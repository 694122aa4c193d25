"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Patterns are windows of ten consecutive words of a benchmark item (a shorter item is one window). All patterns of one
length form one searcher: a table of shifts for hashed blocks of two words lets the search skip positions where no
pattern can end, a bucket by the hash of the last words selects the patterns to try, and the words themselves are
compared. The tables are flat arrays of a few bytes per word of the benchmark.

The patterns are broadcast in shares of bounded size, so that a task holds the tables of one share at a time, and no
pattern is left out. A larger benchmark takes further passes over the texts; what a pass finds is kept by the text's
digest, so that no text is ever written: only texts with hits leave a row. Defined results: null or wordless texts have
no words and no hit; items without words have no window; items with equal windows all count; all rows of a null item id
are one item, which counts but isn't in the digest of ids; texts of any length are searched whole; repeated rows each come
out; columns with the names of results give way, others stay; an empty benchmark hits nothing, an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from array import array
from bisect import bisect_right
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.llm.common import arrow_map, checkpoint

WINDOW, SUFFIX_WORDS, SHARE_BYTES = 10, 5, 8 << 20
#: Columns of the result; columns of the input with these names give way.
RESULTS = ("n_words", "n_hit", "n_items", "items_sha256", "contaminated")
#: A-Z to lower case; every other ASCII character but digits and letters separates words. Bytes above 127 belong to words.
WORDS = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(WORDS).split() if text else []


class WordSearch:
    """All occurrences of the windows of ``m`` consecutive words of ``items`` (item id, words) in a list of words."""

    def __init__(self, m: int, items: list[tuple[str, list[bytes]]]):
        self.m, self.block, self.tail = m, min(2, m), min(SUFFIX_WORDS, m)
        self.far = min(255, m - self.block + 1)
        self.items, self.offsets, self.words = [item for item, _ in items], [], []
        self.mask = mask = (1 << sum(len(words) for _, words in items).bit_length() + 1) - 1
        self.shift = bytearray([self.far]) * (mask + 1)
        known: dict[bytes, bytes] = {}
        starts, hashes = array("I"), array("I")
        for _, words in items:
            at = len(self.words)
            self.offsets.append(at)
            self.words += (known.setdefault(w, w) for w in words)
            # every position starts a window, so only the first window's blocks can end before a window's end
            for end in range(self.block, len(words) + 1):
                key = hash(tuple(words[end - self.block : end])) & mask
                self.shift[key] = min(self.shift[key], max(0, m - end))
            own = dict.fromkeys(tuple(words[i : i + m]) for i in range(len(words) - m + 1))
            for i in range(len(words) - m + 1):
                if (window := tuple(words[i : i + m])) in own:
                    del own[window]  # a window that comes again in the item needs no second entry
                    starts.append(at + i)
                    hashes.append(hash(window[m - self.tail :]) & mask)
        order = np.argsort(np.frombuffer(hashes, np.uint32), kind="stable") if len(hashes) else np.zeros(0, np.int64)
        self.starts = array("I", np.frombuffer(starts, np.uint32)[order].tobytes() if len(starts) else b"")
        ordered = np.frombuffer(hashes, np.uint32)[order] if len(hashes) else np.zeros(0, np.uint32)
        self.bounds = array("I", np.searchsorted(ordered, np.arange(mask + 2)).astype(np.uint32).tobytes())

    def find(self, words: list[bytes]) -> Iterator[tuple[int, str]]:
        """(start, item) of each occurrence, left to right."""
        m, block, tail, shift, mask, at, n = self.m, self.block, self.tail, self.shift, self.mask, self.m, len(words)
        while at <= n:
            step = shift[hash((words[at - 2], words[at - 1]) if block == 2 else (words[at - 1],)) & mask]
            if step:
                at += step
                continue
            key, window = hash(tuple(words[at - tail : at])) & mask, words[at - m : at]
            for start in self.starts[self.bounds[key] : self.bounds[key + 1]]:
                if self.words[start : start + m] == window:
                    yield at - m, self.items[bisect_right(self.offsets, start) - 1]
            at += 1


def searchers(items: list[tuple[str, bytes]], window: int = WINDOW) -> list[WordSearch]:
    """One searcher for each length of pattern among ``items`` (item id, text)."""
    by_length: dict[int, list[tuple[str, list[bytes]]]] = {}
    for item, text in items:
        if words := words_of(text):
            by_length.setdefault(min(window, len(words)), []).append((item, words))
    return [WordSearch(m, own) for m, own in sorted(by_length.items())]


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, share_bytes: int = SHARE_BYTES, keep_text: bool = False) -> DataFrame:
    """``docs`` (its text only with ``keep_text``) with n_words, n_hit, n_items, items_sha256 and contaminated.

    benchmark: item_id, text.
    """
    sc = docs.sparkSession.sparkContext
    texts = benchmark.where(F.col("text").isNotNull()).select(F.col("item_id").cast("string").alias("item"), F.col("text").cast("binary").alias("text")).distinct()
    held = texts.agg(F.coalesce(F.sum(F.length("text") + 64), F.lit(0))).first()[0]
    shares = max(1, -(-held // share_bytes))
    rest = [c for c in docs.columns if c not in ("text", *RESULTS)]
    names = dict(zip((f"c{i}" for i in range(len(rest))), rest, strict=True))  # own names meanwhile, so that none clashes
    own = docs.select(*(F.col(f"`{c}`").alias(n) for n, c in names.items()), F.col("text").cast("binary").alias("body"))

    def search(k: int):
        """A step factory: of each text its key, number of words, hit words and items under share ``k``."""
        share = texts.where(F.pmod(F.xxhash64("item", "text"), F.lit(shares)) == k) if shares > 1 else texts
        shared = sc.broadcast([(r["item"], bytes(r["text"])) for r in share.collect()])

        def make(keep: int, only_hits: bool):
            ways = searchers(shared.value, window)

            def step(batch: pa.RecordBatch) -> pa.RecordBatch:
                rows = []
                for text in batch.column(keep - 1).to_pylist():
                    words = words_of(text)
                    marks, items = set(), set()
                    for way in ways:
                        for start, item in way.find(words):
                            marks.update(range(start, start + way.m))
                            items.add(item)
                    if marks or not only_hits:
                        rows.append((hashlib.sha256(text or b"").digest() if shares > 1 else None, len(words), sorted(marks), sorted(items, key=lambda x: (x is None, x))))
                cols = [pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.binary(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.string())))]
                return pa.RecordBatch.from_arrays(cols if only_hits else [*batch.columns, *cols], names=[*([] if only_hits else batch.schema.names), "key", "n", "hit", "items"])

            return step

        return make

    found = "key binary, n bigint, hit array<int>, items array<string>"
    last = search(shares - 1)
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in own.schema.fields)
    own = arrow_map(own, f"{schema}, {found}", lambda: last(len(rest) + 1, False))
    if shares > 1:
        earlier = []
        for k in range(shares - 1):
            one = search(k)
            earlier.append(checkpoint(arrow_map(docs.select(F.col("text").cast("binary")), found, lambda one=one: one(1, True)).dropDuplicates(["key"])))
        more = reduce(DataFrame.unionByName, earlier).groupBy("key").agg(F.flatten(F.collect_list("hit")).alias("more_hit"), F.flatten(F.collect_list("items")).alias("more_items"))
        join = lambda a, b: F.array_distinct(F.concat(a, F.coalesce(b, F.array().cast(own.schema[a].dataType))))
        own = own.join(more, "key", "left").withColumn("hit", join("hit", F.col("more_hit"))).withColumn("items", F.array_sort(join("items", F.col("more_items"))))
    joined = F.array_join("items", ",")
    text = [F.col("body").cast("string").alias("text")] if keep_text else []
    return own.select(*(F.col(n).alias(c) for n, c in names.items()), *text, F.col("n").alias("n_words"), F.size("hit").cast("long").alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(joined, 256).alias("items_sha256"), (F.size("hit") > 0).alias("contaminated"))


def items_digest(items: list[str]) -> str:
    """Digest of item ids, sorted as strings."""
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
