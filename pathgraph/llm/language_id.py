"""Language identification by nearest centroids of TF-IDF n-gram vectors.

A text's letters, in lower case, give character pairs and triples, hashed into a fixed number of buckets; weights are
log(1 + count) * idf, vectors have length one. Each language has a few centroids from spherical k-means. A text gets
the language of the centroid with the largest cosine, and is rejected if that cosine is below the radius of its length
class. Radii are fitted on a fifth of the training rows, held back from the centroids, and on openings of these of many
lengths. The classifier is fitted on at most about ``per_language`` rows of each language, chosen by a hash of
id and text, repeated rows once; prediction reads whole texts and nothing else.

Defined results: null texts and texts without a letter are ``und`` with score 0 and rejected; so is every text if there
is no training row; texts of any length are read whole, in spans that share their border's grams; equal cosines go to
the language that sorts first; repeated rows each come out; an empty table gives no rows; other columns are ignored, a
clashing name included.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathgraph.llm.common import arrow_map, free_name

BUCKETS, CENTROIDS, PER_LANGUAGE, ROUNDS, SPAN = 1 << 14, 3, 400, 12, 1 << 18
#: A text is rejected below this share of the quantile of the held-back cosines of its length class (the binary logarithm of its grams).
RADIUS, QUANTILE, CLASSES, LEAST_OF_CLASS = 0.5, 0.01, 24, 20
UNKNOWN = "und"
_LETTERS: list[np.ndarray] = []


def letters() -> np.ndarray:
    """For each code point, whether it is a letter."""
    if not _LETTERS:
        _LETTERS.append(np.fromiter(map(str.isalpha, map(chr, range(0x110000))), bool, 0x110000))
    return _LETTERS[0]


def gram_counts(text: str, buckets: int = BUCKETS) -> np.ndarray | None:
    """Bucket counts of letter pairs and triples (a gap between words is one symbol); None without a letter."""
    total, held = None, np.zeros(1, np.uint64)  # held: the last two symbols, which go on in the next span; a gap leads
    low = text.lower()
    for at in range(0, len(low), SPAN):  # bounded memory for very long texts
        c = np.frombuffer(low[at : at + SPAN].encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        last = at + SPAN >= len(low)
        c = np.concatenate([held, np.where(letters()[c], c, 0), [0] if last else []]).astype(np.uint64)
        c = c[np.concatenate([[True], (c[1:] != 0) | (c[:-1] != 0)])]
        two = c[:-1] * np.uint64(0x9E3779B1) ^ c[1:] * np.uint64(0x85EBCA77)
        three = two[:-1] * np.uint64(0xC2B2AE3D) ^ c[2:] * np.uint64(0x27D4EB2F)
        two = two[len(held) - 1 :]  # pairs of held symbols are counted already
        held = c[-2:]
        if not len(two) or not (c != 0).any():
            continue
        every = np.concatenate([two, three])
        found = np.bincount(((every ^ (every >> np.uint64(17))) % np.uint64(buckets)).astype(np.int64), minlength=buckets)
        total = found if total is None else total + found
    return total


@dataclass
class Model:
    """Centroids (rows of length one), their languages, idf, and the least cosine of each length class that isn't rejected."""

    languages: list[str] = field(default_factory=list)
    centroids: np.ndarray = field(default_factory=lambda: np.zeros((0, BUCKETS), np.float32))
    idf: np.ndarray = field(default_factory=lambda: np.ones(BUCKETS, np.float32))
    radii: np.ndarray = field(default_factory=lambda: np.zeros(CLASSES))

    def vectors(self, counts: np.ndarray) -> np.ndarray:
        x = np.log1p(counts).astype(np.float32)
        x *= self.idf
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
        return x

    def predict(self, texts: list[str | None]) -> list[tuple[str, float, bool]]:
        """(language, score, rejected) of each text."""
        out = [(UNKNOWN, 0.0, True)] * len(texts)
        counts = [gram_counts(t) if t else None for t in texts]
        seen = [i for i, c in enumerate(counts) if c is not None]
        if seen and self.languages:
            own = np.array([counts[i] for i in seen])
            cosines = self.vectors(own) @ self.centroids.T
            for i, k, score, least in zip(seen, cosines.argmax(axis=1), cosines.max(axis=1), self.radii[length_class(own)], strict=True):
                out[i] = self.languages[k], float(min(1.0, max(0.0, score))), bool(score < least)
        return out


def length_class(counts: np.ndarray) -> np.ndarray:
    return np.minimum(np.log2(np.maximum(counts.sum(axis=1), 1)).astype(np.int64), CLASSES - 1)


def fit_radii(cosines: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """The radius of each length class; one with few cosines takes that of the next shorter one with enough (or the shortest), above the longest ``RADIUS`` of that one's."""
    known = {c: RADIUS * float(np.quantile(cosines[classes == c], QUANTILE)) for c in range(CLASSES) if (classes == c).sum() >= LEAST_OF_CLASS}
    if not known:
        return np.zeros(CLASSES)
    first, last = min(known), max(known)
    return np.array([known.get(c, RADIUS * known[last] if c > last else known[max((k for k in known if k < c), default=first)]) for c in range(CLASSES)])


def spherical_means(x: np.ndarray, k: int, rounds: int = ROUNDS) -> np.ndarray:
    """At most ``k`` centroids of unit vectors; the first are spread by farthest choice."""
    picked = [0]
    while len(picked) < min(k, len(x)):
        picked.append(int((x @ x[picked].T).max(axis=1).argmin()))
    c = x[picked]
    for _ in range(rounds):
        own = (x @ c.T).argmax(axis=1)
        c = np.array([x[own == j].sum(axis=0) if (own == j).any() else c[j] for j in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c


def held_out(doc_id: str = "doc_id") -> Column:
    """Whether the row is kept from training: crc32 of the id as text, mod 5, is 0 (a null id counts as empty)."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % 5 == 0


def fit(docs: DataFrame, per_language: int = PER_LANGUAGE, centroids: int = CENTROIDS) -> Model:
    """The model of the labelled rows (doc_id, text, lang) that aren't held out."""
    rows = docs.where(~held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return Model()
    share = F.create_map(*(F.lit(x) for lang, n in counts.items() for x in (lang, min(1.0, per_language / n))))
    chosen = rows.where(F.pmod(F.xxhash64(F.col("doc_id").cast("string"), F.col("text"), F.lit(11)), F.lit(1 << 20)) < share[F.col("lang")] * (1 << 20))
    chosen = chosen.select("lang", "text", "doc_id").distinct().select("lang", "text")  # however often a row is repeated

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            langs, parts, at, n = [], [], [], []
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                back = zlib.crc32(text.encode("utf-8", "surrogatepass")) % 5 == 0
                openings = [text[: 1 << k] for k in range(1, 14) if 1 << k < len(text)] if back else []
                for part, some in [(int(back), text), *((2, t) for t in openings)]:
                    if (c := gram_counts(some)) is not None:
                        where = np.flatnonzero(c)
                        langs.append(lang)
                        parts.append(part)
                        at.append(where.astype(np.uint16).tobytes())
                        n.append(c[where].astype(np.uint32).tobytes())
            return pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(parts, pa.int32()), pa.array(at, pa.binary()), pa.array(n, pa.binary())], names=["lang", "part", "at", "n"])

        return step

    rows = sorted(tuple(r) for r in arrow_map(chosen, "lang string, part int, at binary, n binary", make).collect())
    taught = {lang for lang, part, *_ in rows if part == 0}
    # a language whose rows are all held back is taught from them
    found = [(lang, at, n) for lang, part, at, n in rows if part == 0 or part == 1 and lang not in taught]
    if not found:
        return Model()
    back = [(at, n) for lang, part, at, n in rows if part > 0 and lang in taught]

    def dense(some: list[tuple[bytes, bytes]]) -> np.ndarray:
        x = np.zeros((len(some), BUCKETS), np.float32)
        for i, (at, n) in enumerate(some):
            x[i, np.frombuffer(at, np.uint16)] = np.frombuffer(n, np.uint32)
        return x

    holders = np.zeros(BUCKETS, np.int64)
    for _, at, _ in found:
        holders[np.frombuffer(at, np.uint16)] += 1  # a row names each bucket once
    model = Model(idf=(np.log((1 + len(found)) / (1 + holders)) + 1).astype(np.float32))
    # the rows of one language are dense at a time: the driver's memory doesn't grow with the number of languages
    parts = [(lang, spherical_means(model.vectors(dense([f[1:] for f in found if f[0] == lang])), centroids)) for lang in sorted({f[0] for f in found})]
    model.languages = [lang for lang, c in parts for _ in c]
    model.centroids = np.concatenate([c for _, c in parts]).astype(np.float32)
    held = [(length_class(c), (model.vectors(c) @ model.centroids.T).max(axis=1)) for at in range(0, len(back), 256) for c in [dense(back[at : at + 256])]]
    if held:
        model.radii = fit_radii(np.concatenate([h[1] for h in held]), np.concatenate([h[0] for h in held]))
    return model


def predict(docs: DataFrame, model: Model, keep: list[str]) -> DataFrame:
    """Columns ``keep`` of ``docs`` with lang_pred, score and rejected, from ``text``."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    n = len(keep)

    def make():
        own = shared.value

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = batch.column(n).to_pylist()
            rows = [r for at in range(0, len(texts), 128) for r in own.predict(texts[at : at + 128])]
            cols = [pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.string(), pa.float64(), pa.bool_()))]
            return pa.RecordBatch.from_arrays([*batch.columns[:n], *cols], names=[*keep, "lang_pred", "score", "rejected"])

        return step

    kept = docs.select(*(F.col(f"`{c}`") for c in keep), F.col("text").alias(free_name(keep, "body")))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields[:-1]), "lang_pred string, score double, rejected boolean"])
    return arrow_map(kept, schema, make)


def identify(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, lang_pred, score, rejected) per row of ``docs`` (doc_id, text, lang)."""
    found = predict(docs.select("doc_id", held_out().alias("held_out"), "text"), fit(docs), ["doc_id", "held_out"])
    return found.select("doc_id", "held_out", "lang_pred", "score", "rejected")
