"""Token counts by heap-and-linked-list byte-pair merging over a SentencePiece BPE vocabulary.

The lowest-rank adjacent pair is popped and merged until none is left; the count is the number of initial symbols minus
the number of merges, and no identifier is made. Where no vocabulary piece holds a space mark after another character,
no merge crosses the start of a run of space marks or a character of no piece, so texts are counted stretch by stretch
and short stretches are remembered, in a memory bounded in bytes.

Defined results: a null text counts as empty (0 bytes, 0 tokens); control pieces in texts are ordinary characters; a
character outside the vocabulary counts its UTF-8 bytes; repeated rows each come out; other columns are ignored.
"""

from __future__ import annotations

import heapq
import re
from sys import getsizeof

import pyarrow as pa
from pyspark.sql import DataFrame

from pathgraph.llm.common import arrow_map, environment_tokenizer, read_bytes

VOCABULARY, MEMORY_BYTES, SHORT = "piece_bpe_32k.model", 96 << 20, 64
MARK = "▁"
NORMAL, USER_DEFINED, UNUSED = 1, 4, 5  # fixed values of the model format


def _fields(raw: bytes, at: int, end: int):
    """(field number, value) of a protocol-buffer message: ints, or (start, stop) of bytes."""

    def varint(i: int) -> tuple[int, int]:
        value = shift = 0
        while True:
            b = raw[i]
            value |= (b & 127) << shift
            i, shift = i + 1, shift + 7
            if b < 128:
                return value, i

    while at < end:
        key, at = varint(at)
        kind = key & 7
        if kind == 0:
            value, at = varint(at)
        elif kind == 2:
            size, at = varint(at)
            value, at = (at, at + size), at + size
        else:
            size = 4 if kind == 5 else 8
            value, at = (at, at + size), at + size
        yield key >> 3, value


def read_pieces(raw: bytes) -> dict[str, int]:
    """Mergeable pieces of a SentencePiece model file with their ranks (0 is merged first)."""
    import struct

    pieces = []
    for field, span in _fields(raw, 0, len(raw)):
        if field == 1:
            text, score, kind = "", 0.0, NORMAL
            for k, v in _fields(raw, *span):
                if k == 1:
                    text = raw[v[0] : v[1]].decode()
                elif k == 2:
                    (score,) = struct.unpack("<f", raw[v[0] : v[1]])
                elif k == 3:
                    kind = v
            if kind in (NORMAL, USER_DEFINED, UNUSED):
                pieces.append((-score, text))
    order = {s: i for i, s in enumerate(sorted({s for s, _ in pieces}))}
    return {text: order[s] for s, text in pieces}


class MergeCounter(dict):
    """Counts of stretches, remembered up to a bound in bytes; the key is a stretch, the value its number of tokens."""

    def __init__(self, raw: bytes, most: int = MEMORY_BYTES):
        self.rank, self.most, self.held = read_pieces(raw), most, 0
        self.split_at_marks = not any(MARK in p.lstrip(MARK) for p in self.rank)
        # ASCII characters of no piece stand alone, too
        alone = re.escape("".join(c for c in map(chr, range(128)) if not any(c in p for p in self.rank)))
        self.stretches = re.compile(f"[{alone}]+|{MARK}*[^{MARK}{alone}]+|{MARK}+" if alone else f"{MARK}*[^{MARK}]+|{MARK}+")

    def merge_count(self, text: str) -> int:
        rank, symbols = self.rank, list(text)
        n = len(symbols)
        initial = sum(1 if c in rank else len(c.encode("utf-8", "surrogatepass")) for c in symbols)
        after, before, live, merges = [*range(1, n), -1], [*range(-1, n - 1)], bytearray(b"\1" * n), 0
        heap = [(r, i, a, b) for i, (a, b) in enumerate(zip(symbols, symbols[1:], strict=False)) if (r := rank.get(a + b)) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i]
            if not live[i] or j < 0 or symbols[i] != a or symbols[j] != b:
                continue
            whole = symbols[i] = a + b
            live[j], after[i], merges = 0, after[j], merges + 1
            if (k := after[j]) >= 0:
                before[k] = i
                if (r := rank.get(whole + symbols[k])) is not None:
                    heapq.heappush(heap, (r, i, whole, symbols[k]))
            if (h := before[i]) >= 0 and (r := rank.get(symbols[h] + whole)) is not None:
                heapq.heappush(heap, (r, h, symbols[h], whole))
        return initial - merges

    def __missing__(self, stretch: str) -> int:
        n = self.merge_count(stretch)
        if len(stretch) <= SHORT:
            self.held += getsizeof(stretch) + 100  # and the entry
            if self.held > self.most:
                self.clear()
                self.held = getsizeof(stretch) + 100
            self[stretch] = n
        return n

    def count(self, text: str) -> int:
        """Tokens of a whole text: a mark goes before it and stands for each space."""
        if not text:
            return 0
        marked = MARK + text.replace(" ", MARK)
        if not self.split_at_marks:
            return self.merge_count(marked)
        return sum(map(self.__getitem__, self.stretches.findall(marked)))


_LOADED: dict[int, MergeCounter] = {}


def token_counts(docs: DataFrame, path: str | None = None, limit: int = 4096) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) per row of ``docs`` (doc_id, text)."""
    shared = docs.sparkSession.sparkContext.broadcast(read_bytes(path or environment_tokenizer(VOCABULARY)))

    def make():
        raw = shared.value
        if (key := hash(raw)) not in _LOADED:
            _LOADED[key] = MergeCounter(raw)
        counter = _LOADED[key]

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            tokens = list(map(counter.count, texts))
            cols = [batch.column(0), pa.array([len(t.encode()) for t in texts], pa.int64()), pa.array(tokens, pa.int64()), pa.array([n > limit for n in tokens])]
            return pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

        return step

    kind = docs.schema["doc_id"].dataType.simpleString()
    return arrow_map(docs.select("doc_id", "text"), f"doc_id {kind}, n_bytes bigint, n_tokens bigint, over_limit boolean", make)
