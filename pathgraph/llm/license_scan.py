"""License scans, all in DataFrame functions: MinHash bands over overlapping windows, then exact shingle containment.

A text's words (runs of ASCII letters and digits, in lower case) give hashed shingles of ``SHINGLE`` words. Windows of
``LONG`` shingles start every ``STRIDE`` positions, so that each overlaps the next by half, and get one MinHash per band.
Templates are cut into all their windows, so any window that lies within a verbatim stretch has the same MinHashes as one
of the template's and meets it in every band; at a Jaccard similarity J, a window meets it in one band at least with
probability 1 - (1 - J) ** BANDS, and a copy has several windows. A template too short to hold a whole window wherever
it lies (fewer than LONG + STRIDE - 1 shingles) is retrieved by windows of one shingle, which are their own MinHash:
any text that contains ``CONTAINMENT`` of it shares one of them, so none is missed. A first test asks whether a text
meets any template; only then is told which, and each template retrieved is verified shingle by shingle: it is reported,
with the word at which the first such stretch starts, where a stretch of its own length holds ``CONTAINMENT`` of its
distinct shingles or more; and with the word of its first shingle, where no such stretch but the text as a whole does,
so that clauses put in between lose no copy.

Verification is linear in the text: hits are found in one pass and bound once, and a stretch is only looked into where it
holds enough of them. Everything is computed within the row; nothing is shuffled. The templates are a fixed library, so
what is planned into the query doesn't grow with the data. Defined results: null, empty and short texts have no licence,
an empty table gives no rows; texts of any length are read whole; repeated rows each come out; of templates with the same
words each is reported; other columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathgraph.llm.license_texts import TEMPLATES

SHINGLE, LONG, STRIDE, BANDS, CONTAINMENT, SLACK = 5, 16, 8, 4, 0.8, 2
#: Seeds of the bands' permutations: a hash is xor-ed with one and the least result taken.
SEEDS = [(k * 0x9E3779B97F4A7C15 + 0x1234567) % (1 << 63) for k in range(1, BANDS + 1)]

def template_words(text: str) -> list[str]:
    return re.findall(r"[a-z0-9]+", text.lower())


def template_shingles(text: str) -> list[str]:
    """Distinct shingles of a template, space-joined; a template of fewer words is one."""
    words = template_words(text)
    k = min(SHINGLE, len(words))
    return list(dict.fromkeys(" ".join(words[i : i + k]) for i in range(len(words) - k + 1)))


def text_words(text: Column) -> Column:
    """Words of a text, an array."""
    return F.split(F.trim(F.regexp_replace(F.lower(text), "[^a-z0-9]+", " ")), " ", -1)


def shingle_hashes(words: Column, k: int) -> Column:
    """Hashes of all shingles of ``k`` words, by position, chained over the words."""
    n = F.size(words) - k + 1
    one = lambda i: F.xxhash64(*(F.get(words, i + j) for j in range(k)))
    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), one)).otherwise(F.array().cast("array<bigint>"))


def minhashes(hashes: Column, start: Column, width: int) -> list[Column]:
    """One MinHash per band of the window of ``width`` hashes at ``start``."""
    own = [F.get(hashes, start + j) for j in range(width)]
    return [F.least(*(h.bitwiseXOR(F.lit(seed)) for h in own)) for seed in SEEDS]


def _chain(words: Column) -> Column:
    """The chained hash of fewer than SHINGLE words."""
    out = F.xxhash64(F.get(words, 0))
    for k in range(2, SHINGLE):
        out = F.when(F.size(words) >= k, F.xxhash64(*(F.get(words, j) for j in range(k)))).otherwise(out)
    return out


@dataclass
class Library:
    """Of each template its distinct shingles, their width and hashes; of each long one its windows' MinHashes by band."""

    shingles: dict[str, list[str]]
    hashes: dict[str, list[int]]
    bands: dict[str, list[list[int]]] = field(default_factory=dict)

    def width(self, name: str) -> int:
        return len(self.shingles[name][0].split(" "))

    def widths(self, names) -> list[int]:
        return sorted({self.width(n) for n in names})


def build_library(spark, templates: dict[str, str]) -> Library:
    """Computed by the same expressions as those of the texts, so that hashes agree by construction."""
    held = {name: s for name, t in templates.items() if (s := template_shingles(t)) and s[0]}
    rows = spark.createDataFrame([(name, s, len(s[0].split(" "))) for name, s in held.items()], "name string, shingles array<string>, k int")
    split = lambda s: F.split(s, " ")
    chained = lambda s: F.when(F.col("k") == SHINGLE, F.xxhash64(*(F.get(split(s), j) for j in range(SHINGLE)))).otherwise(_chain(split(s)))
    hashed = rows.withColumn("h", F.transform("shingles", chained))
    library = Library(held, {r["name"]: r["h"] for r in hashed.select("name", "h").collect()})
    windows = hashed.where(F.size("h") >= LONG + STRIDE - 1).select("name", "h", F.explode(F.sequence(F.lit(0), F.size("h") - LONG)).alias("at"))
    for name, *mins in windows.select("name", *minhashes(F.col("h"), F.col("at"), LONG)).collect():
        for band, value in zip(library.bands.setdefault(name, [[] for _ in SEEDS]), mins, strict=True):
            band.append(value)
    return library


def license_matches(docs: DataFrame, templates: dict[str, str] | None = None, id_column: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, licenses, n_licenses, first_words) per row of ``docs``.

    licenses: names of the templates found, sorted and comma-joined; first_words: the number of the word (from 0) at
    which each one's first stretch starts, in the same order.
    """
    library = build_library(docs.sparkSession, templates if templates is not None else TEMPLATES)
    short, long = [n for n in library.hashes if n not in library.bands], sorted(library.bands)
    own = docs.select(F.col(id_column).alias("doc_id"), text_words(F.coalesce(F.col(text), F.lit(""))).alias("words"))
    own = own.select("*", *(shingle_hashes(F.col("words"), k).alias(f"h{k}") for k in sorted({*library.widths(library.hashes), SHINGLE})))
    n = F.size(f"h{SHINGLE}") - LONG
    own = own.withColumn("starts", F.when(n >= 0, F.sequence(F.lit(0), n, F.lit(STRIDE))).otherwise(F.array().cast("array<int>")))
    # whether any window meets any template in a band
    tests = [f"exists(h{k}, x -> {among('x', [h for m in short if library.width(m) == k for h in library.hashes[m]])})" for k in library.widths(short)]
    if long:
        mins = minhash_texts(f"h{SHINGLE}", "at", LONG)
        tests.append(f"exists(starts, at -> {' OR '.join(among(m, [h for bands in library.bands.values() for h in bands[i]]) for i, m in enumerate(mins))})")
    marked = own.withColumn("met", F.expr(" OR ".join(tests) or "false"))
    marked = marked.withColumn("mins", F.when(F.col("met"), F.transform("starts", lambda at: F.array(*minhashes(F.col(f"h{SHINGLE}"), at, LONG)))))
    kind = "array<struct<name:string,at:int>>"
    found = F.expr(f"filter(array({', '.join(found_text(library, name) for name in sorted(library.hashes))}), x -> x.at IS NOT NULL)") if library.hashes else F.array().cast(kind)
    names = marked.select("doc_id", F.when(F.col("met"), found).otherwise(F.array().cast(kind)).alias("n"))
    joined = lambda field: F.array_join(F.transform("n", lambda x: x[field].cast("string")), ",")
    return names.select("doc_id", joined("name").alias("licenses"), F.size("n").cast("long").alias("n_licenses"), joined("at").alias("first_words"))


def among(x: str, values: list) -> str:
    """SQL text of a test against fixed values: thousands of them are planned faster as text than as columns."""
    return f"{x} IN ({', '.join(f"'{v}'" if isinstance(v, str) else f'{v}L' for v in sorted(set(values)))})"


def minhash_texts(hashes: str, start: str, width: int) -> list[str]:
    """As minhashes(), in SQL text."""
    return [f"least({', '.join(f'get({hashes}, {start} + {j}) ^ {seed}L' for j in range(width))})" for seed in SEEDS]


def found_text(library: Library, name: str) -> str:
    """SQL text of (name, place) where a template is retrieved and verified, else of null or of a null place.

    The place is where the first stretch as long as the template (and SLACK shingles) starts that holds CONTAINMENT of
    its distinct shingles; without one, the first of its shingles if the whole text holds as many. Hash hits give the
    positions; their words are compared as strings before they count. The hits are an element of an array of one, since
    an expression named within a lambda would be computed anew for each element that it is applied to.
    """
    shingles, keys, k = library.shingles[name], library.hashes[name], library.width(name)
    need, reach = -(-int(CONTAINMENT * 1000) * len(shingles) // 1000), len(shingles) + SLACK
    if name in library.bands:
        retrieved = f"exists(mins, m -> {' OR '.join(among(f'get(m, {i})', band) for i, band in enumerate(library.bands[name]))})"
    else:
        retrieved = f"exists(h{k}, x -> {among('x', keys)})"
    words = ", ".join(f"get(words, i + {j})" for j in range(k))
    hashed = f"filter(sequence(0, size(h{k}) - 1), i -> {among(f'get(h{k}, i)', keys)})"
    exact = f"filter(transform({hashed}, i -> struct(i AS p, concat_ws(' ', {words}) AS s)), x -> {among('x.s', shingles)})"
    distinct = "size(array_distinct(transform({}, x -> x.s)))"
    end = f"get(hits, at).p + {reach}"
    holds = f"get(hits, at + {need - 1}).p < {end} AND {distinct.format(f'filter(slice(hits, at + 1, {reach}), x -> x.p < {end})')} >= {need}"
    first = f"aggregate(sequence(0, size(hits) - {need}), CAST(NULL AS INT), (found, at) -> CASE WHEN found IS NOT NULL THEN found WHEN {holds} THEN get(hits, at).p END)"
    place = f"CASE WHEN size(hits) < {need} THEN NULL WHEN {distinct.format('hits')} >= {need} THEN coalesce({first}, get(hits, 0).p) END"
    return f"CASE WHEN {retrieved} THEN struct('{name}' AS name, get(transform(array({exact}), hits -> {place}), 0) AS at) END"
