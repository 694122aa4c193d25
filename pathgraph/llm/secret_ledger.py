"""Secret scans with an incremental blob ledger.

Every text version is content-addressed by its SHA-256. The ledger, a Parquet folder, holds for each blob and rule
version the spans found, also where there are none. A scan takes the blobs of the given rows, scans only pairs of blob
and rule version that the ledger lacks, appends them, and joins the findings back to every row (path) with that text.

Defined results: a null text is the empty blob, without findings; rows with equal texts share one scan; an empty table
adds nothing; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

from pathgraph.llm.common import arrow_map, checkpoint, fresh_path

#: kind -> (rule version, pattern, group whose length counts, least length); fixed patterns of the contract.
RULES: dict[str, tuple[str, str, int, int]] = {
    "assign": ("1", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    "access": ("1", r"AKIA[A-Z0-9]+", 0, 18),
    "hex": ("1", r"[0-9a-f]+", 0, 16),
}
KINDS = list(RULES)
#: What must occur (in lower case for assign) before a pattern is tried at all.
NEEDLES = {"assign": ("passw", "secret", "token", "apikey", "api_key"), "access": ("AKIA",)}
SPAN = "array<struct<kind:string,start:int,stop:int>>"


def spans_of(kind: str) -> Callable[[str], list[tuple[int, int]]]:
    """A finder of one kind's spans: leftmost non-overlapping matches, of which too short ones are dropped."""
    _, pattern, group, least = RULES[kind]
    if kind == "hex":  # a maximal run, so the least length can stand in the pattern
        quick = re.compile(r"[0-9a-f]{16,}")
        return lambda text: [m.span() for m in quick.finditer(text)]
    found, needles = re.compile(pattern, re.ASCII), NEEDLES[kind]

    def find(text: str) -> list[tuple[int, int]]:
        seen = text.lower() if kind == "assign" else text
        if not any(n in seen for n in needles):
            return []
        return [m.span() for m in found.finditer(text) if len(m[group]) >= least]

    return find


def find_spans(text: str, kinds: list[str] | None = None) -> list[tuple[int, int, str]]:
    """(start, stop, kind) in order of start, then kind as listed."""
    chosen = kinds or KINDS
    found = [(a, KINDS.index(k), b) for k in chosen for a, b in spans_of(k)(text)]
    return [(a, b, KINDS[k]) for a, k, b in sorted(found)]


def _ledger(spark: SparkSession, path: str) -> DataFrame:
    schema = f"blob string, kind string, version string, spans {SPAN}"
    try:
        return spark.read.schema(schema).parquet(path)
    except AnalysisException as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return spark.createDataFrame([], schema)


def scan_blobs(blobs: DataFrame) -> DataFrame:
    """(blob, kind, version, spans) for rows (blob, text, kinds), kinds being pairs of the rules to run and their versions."""

    def make():
        finders = {k: spans_of(k) for k in KINDS}

        def step(batch: pa.RecordBatch) -> pa.Table:
            rows = []
            for blob, text, kinds in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                rows += [{"blob": blob, **rule, "spans": [{"kind": rule["kind"], "start": a, "stop": b} for a, b in finders[rule["kind"]](text)]} for rule in kinds]
            span = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("stop", pa.int32())]))
            return pa.RecordBatch.from_pylist(rows, pa.schema([("blob", pa.string()), ("kind", pa.string()), ("version", pa.string()), ("spans", span)]))

        return step

    return arrow_map(blobs.select("blob", "text", "kinds"), f"blob string, kind string, version string, spans {SPAN}", make)


def blob_id(text: str = "text"):
    """Content address of a text column (null: empty)."""
    return F.sha2(F.coalesce(F.col(text), F.lit("")).cast("binary"), 256)


def update_ledger(docs: DataFrame, path: str, text: str = "text", rules: dict[str, str] | None = None) -> DataFrame:
    """Scans what ``path`` lacks of the texts' blobs under ``rules`` (kind -> version), appends it, returns the ledger.

    The one shuffle is by blob: its rows are reduced before it to (blob, rules seen); a text travels once per task that
    holds it. Tasks are safe to repeat, as the append is committed as a whole.
    """
    spark = docs.sparkSession
    wanted = rules or {k: RULES[k][0] for k in KINDS}
    known = _ledger(spark, path)
    pairs = F.array(*(F.struct(F.lit(k).alias("kind"), F.lit(v).alias("version")) for k, v in wanted.items()))
    done = known.groupBy("blob").agg(F.collect_set(F.struct("kind", "version")).alias("done"))
    blobs = docs.select(blob_id(text).alias("blob"), F.coalesce(F.col(text), F.lit("")).alias("text")).groupBy("blob").agg(F.first("text").alias("text"))
    todo = blobs.join(done, "blob", "left").withColumn("kinds", F.array_except(pairs, F.coalesce("done", F.array().cast("array<struct<kind:string,version:string>>"))))
    scan_blobs(todo.where(F.size("kinds") > 0).select("blob", "text", "kinds")).write.mode("append").parquet(path)
    return _ledger(spark, path)


def findings(docs: DataFrame, ledger: DataFrame, text: str = "text", rules: dict[str, str] | None = None) -> DataFrame:
    """``docs`` with the spans of the wanted rules, by start and then kind as listed; the texts don't travel.

    Rows are joined on the blob id with the ledger's blobs that have findings only, so a hot clean text meets nothing.
    """
    wanted = rules or {k: RULES[k][0] for k in KINDS}
    keep = F.concat_ws(":", "kind", "version").isin(*(f"{k}:{v}" for k, v in wanted.items()))
    order = F.create_map(*(F.lit(x) for i, k in enumerate(KINDS) for x in (k, i)))
    hits = ledger.where(keep & (F.size("spans") > 0)).select("blob", F.explode("spans").alias("s"))
    per = hits.groupBy("blob").agg(F.sort_array(F.collect_set(F.struct(F.col("s.start"), order[F.col("s.kind")].alias("k"), F.col("s.stop"), F.col("s.kind")))).alias("spans"))
    per = checkpoint(per)  # its size is known then, and a hot blob of the rows can be split
    own = docs.withColumn("blob", blob_id(text)) if text in docs.columns else docs
    return own.join(per, "blob", "left").withColumn("spans", F.coalesce("spans", F.array().cast("array<struct<start:int,k:int,stop:int,kind:string>>")))


def secret_spans(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) per row of ``docs``; the ledger is at ``path`` or new."""
    ledger = update_ledger(docs, path or fresh_path(docs.sparkSession, "blob-ledger"))
    found = findings(docs.select("doc_id", blob_id().alias("blob")), ledger)
    text = F.array_join(F.transform("spans", lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return found.select("doc_id", *(count(k).alias(f"n_{k}") for k in KINDS), F.sha2(text, 256).alias("base_sha256"), text.alias("spans"))


def redact(docs: DataFrame, path: str | None = None, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every span (overlapping ones as one) replaced by ``mark``; n_chars follows where a text changes."""
    cols = docs.columns
    ledger = update_ledger(docs, path or fresh_path(docs.sparkSession, "blob-ledger"))
    found = findings(docs.select(F.struct(*(F.col(f"`{c}`") for c in cols)).alias("row"), "text"), ledger)
    # pieces of the text between spans: state is (text so far, end of the last span)
    cut = F.aggregate(
        "spans",
        F.struct(F.lit("").alias("out"), F.lit(0).alias("at")),
        lambda acc, s: F.when(s["stop"] <= acc["at"], acc).otherwise(
            F.struct(
                F.when(s["start"] < acc["at"], acc["out"]).otherwise(F.concat(acc["out"], F.substr(F.col("text"), acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))).alias("out"),
                s["stop"].alias("at"),
            )
        ),
        lambda acc: F.concat(acc["out"], F.substr(F.col("text"), acc["at"] + 1)),
    )
    hit = F.size("spans") > 0
    shown = found.select("row", hit.alias("hit"), F.when(hit, cut).otherwise(F.col("text")).alias("shown"))
    new = {"text": F.col("shown")}
    if "n_chars" in cols:
        new["n_chars"] = F.when(F.col("hit"), F.char_length("shown").cast("long")).otherwise(F.col("row.n_chars").cast("long"))
    return shown.select(*(new.get(c, F.col(f"row.`{c}`")).alias(c) for c in cols))
