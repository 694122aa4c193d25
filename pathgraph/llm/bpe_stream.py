"""BPE encoding and decoding as bounded-lookahead streaming transducers.

The encoder reads a text in chunks. Special strings, normalisation and the split into pieces work on what has come so
far and hold back only what a later character may still change. Every piece runs through a transducer: its characters
slide through a buffer, and a token goes out once the buffer reaches past its end by the sufficient lookahead that is
computed from the merge list. In front of it stands a memory of short pieces, bounded in bytes, as few pieces make most
of a text. The decoder turns ids into token bytes and these into text by an incremental UTF-8 state machine; the digest
of the decoded text is made of the ids that went out.

What is held besides the given text is bounded: a chunk, a lookahead and the memory (and a run of combining marks, which
canonical order can't cut). Defined results: a null text counts as empty (no tokens, empty text); the two special strings
become their own tokens; an empty table gives no rows; texts of any length are read whole; other columns are ignored, a
clashing name included; repeated rows each come out.
"""

from __future__ import annotations

import codecs
import hashlib
import heapq
import json
import unicodedata
from array import array
from collections.abc import Iterable, Iterator
from itertools import accumulate, islice
from sys import getsizeof

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.llm.common import arrow_map, environment_tokenizer, read_bytes

VOCABULARY, SHORT_PIECE, CHUNK = "word_bpe_49k.json", 128, 1 << 16
#: Bytes of pieces that a worker remembers.
MEMORY_BYTES = 96 << 20


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte value in byte-level vocabularies."""
    plain = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    out, extra = [""] * 256, 0
    for b in range(256):
        out[b] = chr(b) if b in plain else chr(256 + extra)
        extra += b not in plain
    return out


def sufficient_lookahead(merges: list[tuple[str, str]], lengths: dict[str, int]) -> int:
    """Symbols to the right of a token after which no merge can change it any more.

    A merge (a, b) only fails to come about if a symbol on the right edge of b's derivation is taken by an earlier merge
    with what follows, which in turn needs its own right part. So the reach of each rule follows from the reaches of
    earlier ranks, in one pass by rank.
    """
    edge: dict[str, tuple[str, ...]] = {}
    taken: dict[str, int] = {}
    most = 0
    for a, b in merges:
        spine = edge.get(b) or (b,)
        reach = max((taken.get(x, 0) for x in spine), default=0)
        edge.setdefault(a + b, (a + b, *spine))
        taken[a] = max(taken.get(a, 0), lengths[b] + reach)
        most = max(most, lengths[b] + reach)
    return most + 1  # and one symbol, as the last of a piece has a form of its own


class WordBpe:
    """The tokenizer of a ``word_bpe`` file: NFC, white space to one space, lower case, pieces, bytes, merges with word ends."""

    PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"  # fixed value of the vocabulary

    def __init__(self, raw: bytes):
        spec = json.loads(raw)
        model = spec["model"]
        self.suffix = model["end_of_word_suffix"] or ""
        self.vocab: dict[str, int] = model["vocab"]
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.ranks = {p: i for i, p in reversed(list(enumerate(pairs)))}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        self.alphabet = byte_alphabet()
        self.shown = dict(enumerate(self.alphabet))
        self.pieces = regex.compile(self.PIECES)
        self.space = regex.compile(r"\s+")
        self.runs = [regex.compile(r"[\p{L}]+"), regex.compile(r"[^\s\p{L}\p{N}]+")]
        self.special_at = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.lookahead = sufficient_lookahead(pairs, {t: self._width(t) for t in self.vocab})
        # a special string that may go on in the next chunk
        starts = sorted({t[:k] for t in self.special for k in range(1, len(t))}, key=len, reverse=True)
        self.special_open = regex.compile("(?:" + "|".join(map(regex.escape, starts)) + r")\Z") if starts else None
        self.numbers = [b"%d" % i for i in range(max(self.tokens) + 1)]
        self.strings = [self.tokens.get(i, "").encode() for i in range(max(self.tokens) + 1)]
        self.memory = PieceMemory(self)

    def _width(self, token: str) -> int:
        return len(token.removesuffix(self.suffix)) if self.suffix else len(token)

    def normal(self, text: str) -> str:
        """NFC, runs of white space as one space, each character in lower case (no rule of final letters)."""
        text = self.space.sub(" ", text if text.isascii() else unicodedata.normalize("NFC", text))
        return (text.replace("Σ", "σ") if "Σ" in text else text).lower()

    def merge(self, symbols: list[str]) -> list[str]:
        """All merges of one sequence of symbols, lowest rank first and leftmost among equals."""
        n, ranks = len(symbols), self.ranks
        if n < 2:
            return symbols
        if n <= 48:
            get, none = ranks.get, 1 << 60
            order = [get(p, none) for p in zip(symbols, symbols[1:], strict=False)]
            while order and (best := min(order)) < none:
                i = order.index(best)
                whole = symbols[i] = symbols[i] + symbols[i + 1]
                del symbols[i + 1], order[i]
                if i < len(order):
                    order[i] = get((whole, symbols[i + 1]), none)
                if i:
                    order[i - 1] = get((symbols[i - 1], whole), none)
            return symbols
        after, before, live = [*range(1, n), -1], [*range(-1, n - 1)], [1] * n
        heap = [(r, i, symbols[i], symbols[i + 1]) for i in range(n - 1) if (r := ranks.get((symbols[i], symbols[i + 1]))) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i] if live[i] else -1
            if j < 0 or symbols[i] != a or symbols[j] != b:
                continue
            symbols[i], live[j], after[i] = a + b, 0, after[j]
            if after[j] >= 0:
                before[after[j]] = i
                if (r := ranks.get((a + b, symbols[after[i]]))) is not None:
                    heapq.heappush(heap, (r, i, a + b, symbols[after[i]]))
            if before[i] >= 0 and (r := ranks.get((symbols[before[i]], a + b))) is not None:
                heapq.heappush(heap, (r, before[i], symbols[before[i]], a + b))
        return [s for s, ok in zip(symbols, live, strict=True) if ok]

    def stream_piece(self, chars: Iterable[str]) -> Iterator[str]:
        """Tokens of one piece whose byte characters come one by one; holds a few lookaheads of them at most."""
        hold, most = [], 4 * self.lookahead + 64
        for c in chars:
            hold.append(c)
            if len(hold) > most:
                end = len(hold) - self.lookahead
                at = 0
                for token in self.merge(hold[:]):
                    if at + len(token) > end:
                        break
                    at += len(token)
                    yield token
                del hold[:at]
        if hold:
            hold[-1] += self.suffix
            yield from self.merge(hold)

    def byte_chars(self, piece: str) -> str:
        """The characters that stand for the bytes of a piece."""
        return piece.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.shown)

    def piece_ids(self, parts: Iterable[str]) -> Iterator[int]:
        """Ids of one piece, which comes in parts, through the transducer."""
        vocab = self.vocab
        return (vocab[t] for t in self.stream_piece(c for part in parts for c in self.byte_chars(part)) if t in vocab)

    def stretches(self, chunks: Iterable[str]) -> Iterator[tuple[str | None, str]]:
        """(None, stretch) and (special string, '') in order, over chunks of a text; holds what may start a special string."""
        held = ""
        for chunk in chunks:
            held += chunk
            parts = self.special_at.split(held) if self.special_at else [held]
            held = parts.pop()
            for i, part in enumerate(parts):
                if i % 2:
                    yield part, ""
                elif part:
                    yield None, part
            keep = m.start() if self.special_open and (m := self.special_open.search(held, max(0, len(held) - 64))) else len(held)
            if keep:
                yield None, held[:keep]
            held = held[keep:]
        if held:
            yield None, held

    def normalised(self, chunks: Iterable[str]) -> Iterator[tuple[str | None, str]]:
        """As stretches(), normalised; a stretch is cut where no composition crosses. (None, '') ends the text between special strings."""
        held = ""
        for special, part in self.stretches(chunks):
            if special is None:
                held += part
                if (cut := safe_cut(held)) > 0:
                    yield None, self.normal(held[:cut])
                    held = held[cut:]
                continue
            if held:
                yield None, self.normal(held)
                held = ""
            yield None, ""
            yield special, ""
        if held:
            yield None, self.normal(held)
        yield None, ""

    def whole_pieces(self, chunks: Iterable[str]) -> Iterator[tuple[str | None, list[str] | Iterator[str]]]:
        """(special string, []), (None, pieces) and ('', parts of one long piece) in order. Parts must be read before the next item.

        A piece that a chunk may leave unfinished waits; one beyond CHUNK goes out in parts while its characters come.
        """
        source, held = self.normalised(chunks), ""
        for special, part in source:
            if special is not None:
                yield special, []
                continue
            if part:
                held += part
                # what follows the last space may go on, a contraction included
                cut = held.rfind(" ") + 1
                if cut:
                    yield None, self.pieces.findall(held, 0, cut)
                    held = held[cut:]
                elif len(held) > CHUNK:
                    spans = [m.span() for m in self.pieces.finditer(held)]
                    if len(spans) > 2:
                        yield None, [held[a:b] for a, b in spans[:-2]]
                        held = held[spans[-2][0] :]
                    elif (run := self.run_of(held)) is not None and run.match(held).end() > CHUNK // 2:
                        rest: list[str] = []
                        yield "", self._long_piece(held, run, source, rest)
                        held = rest[0] if rest else ""
                        if len(rest) > 1:  # the text between special strings ended within
                            yield None, self.pieces.findall(held)
                            held = ""
                continue
            if held:
                yield None, self.pieces.findall(held)
                held = ""

    def run_of(self, text: str):
        """The pattern of unbounded pieces that ``text`` starts with."""
        return next((r for r in self.runs if r.match(text)), None)

    def _long_piece(self, held: str, run, source: Iterator, rest: list[str]) -> Iterator[str]:
        """Parts of the piece at the start of ``held``; puts what follows it into ``rest``, and a mark after it at the text's end."""
        while True:
            end = run.match(held).end() if held else 0
            if end:
                yield held[:end]
            if end < len(held):
                rest.append(held[end:])
                return
            _, held = next(source)
            if not held:
                rest += ["", ""]
                return
            if not run.match(held):
                rest.append(held)
                return

    def ids_of(self, chunks: Iterable[str]) -> Iterator[array]:
        """Ids of a text that comes in chunks, in arrays of bounded size, as they become stable."""
        recall = self.memory.__getitem__
        for special, pieces in self.whole_pieces(chunks):
            if special is None:
                for at in range(0, len(pieces), 8192):
                    out = array("i")
                    out.frombytes(b"".join(map(recall, pieces[at : at + 8192])))
                    yield out
            elif special:
                yield array("i", [self.special[special]])
            else:
                ids = self.piece_ids(pieces)
                while part := array("i", islice(ids, 8192)):
                    yield part

    def encode(self, text: str) -> Iterator[int]:
        """Token ids of a text, one by one."""
        return (i for part in self.ids_of(chunks_of(text)) for i in part)

    def packed(self, text: str) -> bytes:
        """As encode(): ids as 32-bit integers, one after the other."""
        return b"".join(part.tobytes() for part in self.ids_of(chunks_of(text)))

    def digests(self, text: str) -> tuple[int, str, str]:
        """Number of tokens and SHA-256 of the ids and of the text decoded from them, both fed as ids become stable."""
        numbers, words, n, machine = hashlib.sha256(), hashlib.sha256(), 0, TextMachine()
        number, string = self.numbers.__getitem__, self.strings.__getitem__
        for ids in self.ids_of(chunks_of(text)):
            if ids:
                glue = b" " if n else b""
                n += len(ids)
                numbers.update(glue + b" ".join(map(number, ids)))
                words.update(machine.feed(glue + b" ".join(map(string, ids))).encode())
        words.update(machine.end().encode())
        return n, numbers.hexdigest(), words.hexdigest()

    def decode(self, ids: Iterable[int]) -> str:
        """Tokens' own strings with a space between them, as a decoder-less tokenizer gives them."""
        machine = TextMachine()
        return "".join(machine.feed((b" " if i else b"") + self.tokens[t].encode()) for i, t in enumerate(ids)) + machine.end()

    def decode_text(self, ids: Iterable[int]) -> str:
        """The readable text: byte characters back to bytes, word ends to spaces; malformed bytes are replaced."""
        of, machine, out = {c: b for b, c in enumerate(self.alphabet)}, TextMachine("replace"), []
        for t in ids:
            token = self.tokens[t]
            if t in self.special.values():
                out.append(machine.feed(token.encode()))
                continue
            out.append(machine.feed(bytes(of[c] for c in token.removesuffix(self.suffix)) + (b" " if self.suffix and token.endswith(self.suffix) else b"")))
        return "".join(out) + machine.end()


class PieceMemory(dict):
    """piece -> its ids as 32-bit integers, made by the transducer. Bounded in bytes: cleared when full; long pieces aren't kept."""

    def __init__(self, owner: WordBpe, most: int = MEMORY_BYTES):
        self.owner, self.most, self.held = owner, most, 0

    def __missing__(self, piece: str) -> bytes:
        made = array("i", self.owner.piece_ids((piece,))).tobytes()
        if len(piece) <= SHORT_PIECE:
            self.held += getsizeof(piece) + getsizeof(made) + 100  # and the entry
            if self.held > self.most:
                self.clear()
                self.held = 0
            self[piece] = made
        return made


def chunks_of(text: str, size: int = CHUNK) -> Iterator[str]:
    return (text[at : at + size] for at in range(0, len(text), size)) if len(text) > size else iter((text,))


def safe_cut(text: str) -> int:
    """Where ``text`` may be cut so that its parts have the normal forms that they have together: before its last such character, or 0."""
    if text.isascii():
        return len(text) - 1  # a combining mark may follow
    joining = _joining()
    for at in range(len(text) - 1, 0, -1):
        if (c := text[at]) < "\x80" or not unicodedata.combining(c) and c not in joining:
            return at
    return 0


_JOINING: set[str] = set()


def _joining() -> set[str]:
    """Characters that may compose with what is before them: last parts of canonical decompositions, and vowels and finals of Hangul."""
    if not _JOINING:
        for c in map(chr, range(0x80, 0x110000)):
            parts = unicodedata.decomposition(c).split(" ")
            if len(parts) == 2 and not parts[0].startswith("<"):
                _JOINING.add(chr(int(parts[1], 16)))
        _JOINING.update(map(chr, range(0x1160, 0x1200)))
    return _JOINING


class TextMachine:
    """Bytes in, text out as soon as characters are whole; at most three bytes are held."""

    def __init__(self, errors: str = "strict"):
        self.state = codecs.getincrementaldecoder("utf-8")(errors)

    def feed(self, data: bytes) -> str:
        return self.state.decode(data)

    def end(self) -> str:
        return self.state.decode(b"", True)


_LOADED: dict[int, WordBpe] = {}


def _tokenizer(raw: bytes) -> WordBpe:
    """Parsed once per Python worker."""
    if (key := hash(raw)) not in _LOADED:
        _LOADED[key] = WordBpe(raw)
    return _LOADED[key]


def _broadcast(df: DataFrame, path: str | None):
    return df.sparkSession.sparkContext.broadcast(read_bytes(path or environment_tokenizer(VOCABULARY)))


def encode_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) per row of ``docs`` (doc_id, text)."""
    shared = _broadcast(docs, path)

    def make():
        bpe = _tokenizer(shared.value)

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            rows = [bpe.digests(t or "") for t in batch.column(1).to_pylist()]
            cols = [pa.array([r[k] for r in rows], kind) for k, kind in enumerate((pa.int64(), pa.string(), pa.string()))]
            return pa.RecordBatch.from_arrays([batch.column(0), *cols], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

        return step

    kind = docs.schema["doc_id"].dataType.simpleString()
    return arrow_map(docs.select("doc_id", "text"), f"doc_id {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string", make)


def encode(docs: DataFrame, path: str | None = None, text: str = "text", ids: str = "ids") -> DataFrame:
    """``docs`` with ``text`` replaced by its token ids, an array of int, and their number ``n_tokens``."""
    shared = _broadcast(docs, path)
    rest = [c for c in docs.columns if c not in (text, ids, "n_tokens")]

    def make():
        bpe = _tokenizer(shared.value)

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            rows = [bpe.packed(t or "") for t in batch.column(len(rest)).to_pylist()]
            ends = pa.array([0, *accumulate(len(r) // 4 for r in rows)], pa.int32())
            flat = pa.Array.from_buffers(pa.int32(), ends[-1].as_py(), [None, pa.py_buffer(b"".join(rows))])
            lists = pa.ListArray.from_arrays(ends, flat)
            return pa.RecordBatch.from_arrays([*batch.columns[: len(rest)], lists, pa.array([len(r) // 4 for r in rows], pa.int64())], names=[*rest, ids, "n_tokens"])

        return step

    kept = docs.select(*(F.col(f"`{c}`") for c in (*rest, text)))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields[:-1]), f"`{ids}` array<int>", "n_tokens bigint"])
    return arrow_map(kept, schema, make)


def decode(tokens: DataFrame, path: str | None = None, ids: str = "ids", readable: bool = True) -> DataFrame:
    """``tokens`` with ``ids`` replaced by ``text``: readable, or the tokens' own strings."""
    shared = _broadcast(tokens, path)
    rest = [c for c in tokens.columns if c not in ("text", ids)]

    def make():
        bpe = _tokenizer(shared.value)
        back = bpe.decode_text if readable else bpe.decode

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([*batch.columns[: len(rest)], pa.array([back(x or []) for x in batch.column(len(rest)).to_pylist()], pa.string())], names=[*rest, "text"])

        return step

    kept = tokens.select(*(F.col(f"`{c}`") for c in (*rest, ids)))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields[:-1]), "text string"])
    return arrow_map(kept, schema, make)
