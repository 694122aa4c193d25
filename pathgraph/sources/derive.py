"""Graphs derived from the base tables. SQL that Spark runs over the tables named in braces."""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathgraph.functions.iterate import cut
from pathgraph.model import EdgeTable

#: name -> (label columns, SQL); every window has a total order.
SQL: dict[str, tuple[tuple[str, ...], str]] = {
    "trade": (
        ("flag", "priority", "n"),
        """SELECT s.s_nationkey AS src, c.c_nationkey AS dst, l.l_returnflag AS flag, o.o_orderpriority AS priority, count(*) AS n
FROM {lineitem} l JOIN {orders} o ON l.l_orderkey = o.o_orderkey JOIN {customer} c ON o.o_custkey = c.c_custkey JOIN {supplier} s ON l.l_suppkey = s.s_suppkey
GROUP BY s.s_nationkey, c.c_nationkey, l.l_returnflag, o.o_orderpriority""",
    ),
    "trail": (
        ("usr",),
        """SELECT DISTINCT src, dst, usr FROM (SELECT event_type AS src, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst, user_id AS usr FROM {events}) x WHERE dst IS NOT NULL""",
    ),
    "sequence": (
        ("kind",),
        """SELECT src, dst, kind FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst, event_type AS kind FROM {events}) x WHERE dst IS NOT NULL""",
    ),
    "timed": (
        ("flag",),
        """SELECT DISTINCT s.s_nationkey AS a, o.o_orderdate AS dep, c.c_nationkey AS b, l.l_shipdate AS arr, l.l_returnflag AS flag
FROM {lineitem} l JOIN {orders} o ON l.l_orderkey = o.o_orderkey JOIN {customer} c ON o.o_custkey = c.c_custkey JOIN {supplier} s ON l.l_suppkey = s.s_suppkey
WHERE o.o_orderdate < l.l_shipdate AND l.l_shipdate <= o.o_orderdate + INTERVAL 30 DAY""",
    ),
    "basket": (
        ("flag",),
        """SELECT DISTINCT src, dst, flag FROM (SELECT l_partkey AS src, l_returnflag AS flag,
  lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_returnflag) AS dst FROM {lineitem}) x WHERE dst IS NOT NULL""",
    ),
    "contains": (
        ("kind",),
        """SELECT DISTINCT src, dst, kind FROM (
SELECT concat('region:', cast(n_regionkey AS VARCHAR(20))) AS src, concat('nation:', cast(n_nationkey AS VARCHAR(20))) AS dst, 'nation' AS kind FROM {nation}
UNION ALL SELECT concat('nation:', cast(c_nationkey AS VARCHAR(20))), concat('customer:', cast(c_custkey AS VARCHAR(20))), 'customer' FROM {customer}
UNION ALL SELECT concat('customer:', cast(o_custkey AS VARCHAR(20))), concat('order:', cast(o_orderkey AS VARCHAR(20))), 'order' FROM {orders}
UNION ALL SELECT concat('order:', cast(l_orderkey AS VARCHAR(20))), concat('part:', cast(l_partkey AS VARCHAR(20))), 'part' FROM {lineitem}) x""",
    ),
    "turns": (
        ("role",),
        """SELECT conv_id AS conv, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt, role AS own, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS role FROM {conversations}""",
    ),
    "shelf": (
        ("lang", "quality", "toxic"),
        """SELECT src, dst, lang, quality, toxic FROM (SELECT d.doc_id AS src, lead(d.doc_id) OVER (PARTITION BY d.source ORDER BY d.doc_id) AS dst, d.lang AS lang, l.quality AS quality, l.toxic AS toxic
FROM {documents} d JOIN {labels} l ON d.doc_id = l.doc_id) x WHERE dst IS NOT NULL""",
    ),
    "quotes": (
        ("lang",),
        # windows of ten words, or a shorter item whole, as ``quotes`` below finds them
        r"""WITH b AS (SELECT item_id, w, least(len(w), 10) AS n FROM (SELECT item_id, regexp_extract_all(lower(text), '[\pL\pN]+') AS w FROM {benchmark}) x WHERE len(w) > 0),
own AS (SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS words FROM (SELECT item_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM b) x),
d AS (SELECT doc_id, lang, regexp_extract_all(lower(text), '[\pL\pN]+') AS w FROM {documents}),
f AS (SELECT doc_id, lang, n, array_to_string(w[i:i + n - 1], ' ') AS words FROM (SELECT doc_id, lang, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM own) k) x)
SELECT DISTINCT 'doc:' || doc_id AS src, 'item:' || item_id AS dst, lang FROM f JOIN own USING (n, words)""",
    ),
}
SQL["trade_top"] = (
    ("flag",),
    f"""SELECT DISTINCT src, dst, flag FROM (SELECT src, dst, flag, row_number() OVER (PARTITION BY src ORDER BY n DESC, dst, flag, priority) AS rn FROM ({SQL["trade"][1]}) y) x WHERE rn <= 3""",
)
SQL["trade_full"] = (("flag",), f"SELECT DISTINCT src, dst, flag FROM ({SQL['trade'][1]}) x")
SQL["trade_plain"] = ((), f"SELECT DISTINCT src, dst FROM ({SQL['trade_top'][1]}) x")
SQL["trade_full_plain"] = ((), f"SELECT DISTINCT src, dst FROM ({SQL['trade_full'][1]}) x")


def query(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    """SQL over the Parquet tables that it names in braces."""
    names = set(re.findall(r"\{(\w+)\}", text))
    return spark.sql(text, **{n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names})


def duck(text: str) -> str:
    """The same text for an engine with the tables as views."""
    return re.sub(r"\{(\w+)\}", r"\1", text)


def graph(spark: SparkSession, sf_dir: str, name: str) -> EdgeTable:
    """A derived edge table by name."""
    if name == "nav":
        return nav(spark, sf_dir)
    if name == "knn":
        return knn(spark, sf_dir)
    if name == "quotes":
        return quotes(spark, sf_dir)
    labels, text = SQL[name]
    df = query(spark, sf_dir, text)
    if name == "timed":
        end = lambda place, at: F.struct(F.col(place).alias("nation"), F.col(at).alias("at"))
        return EdgeTable(df.select(end("a", "dep").alias("src"), end("b", "arr").alias("dst"), "flag"), labels, True, acyclic=True)
    if name == "turns":
        end = lambda at: F.struct("conv", F.col(at).alias("turn"))
        return EdgeTable(df.where("nxt IS NOT NULL").select(end("turn").alias("src"), end("nxt").alias("dst"), "role"), labels, True, acyclic=True)
    return EdgeTable(df, labels, name not in ("trade",), acyclic=name in ("sequence", "contains", "shelf"))


def nav(spark: SparkSession, sf_dir: str) -> EdgeTable:
    """Consecutive link targets of a page, labelled with the page's language."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    refs = F.filter(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1), lambda x: x != "")
    df = pages.select(F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"), refs.alias("r")).where(F.size("r") > 1)
    df = df.select("lang", F.explode(F.arrays_zip(F.slice("r", 1, F.size("r") - 1).alias("src"), F.slice("r", 2, F.size("r") - 1).alias("dst"))).alias("e"))
    return EdgeTable(df.select("e.src", "e.dst", "lang").distinct(), ("lang",), True)


def quotes(spark: SparkSession, sf_dir: str, window: int = 10) -> EdgeTable:
    """Documents with ``window`` consecutive words of a benchmark item, anywhere in both; a shorter item counts whole.

    Equality on the windows' hashes, then on the words. The hashes of the benchmark are broadcast.
    """
    docs, items = (spark.read.parquet(f"{sf_dir}/{n}.parquet").withColumn("w", F.regexp_extract_all(F.lower("text"), F.lit(r"[\p{L}\p{N}]+"), F.lit(0))) for n in ("documents", "benchmark"))
    items = items.where(F.size("w") > 0).withColumn("n", F.least(F.size("w"), F.lit(window)))
    sizes = sorted(r["n"] for r in items.select("n").distinct().collect())

    def windows(n) -> Column:
        at = F.when(F.size("w") >= n, F.sequence(F.lit(1), F.size("w") - n + 1)).otherwise(F.array().cast("array<int>"))
        return F.transform(at, lambda i: F.concat_ws(" ", F.slice("w", i, n)))

    own = items.select("item_id", "n", F.explode(windows(F.col("n"))).alias("words")).distinct().withColumn("h", F.xxhash64("words"))
    ends = F.concat(F.lit("doc:"), F.col("doc_id").cast("string")).alias("src"), F.concat(F.lit("item:"), F.col("item_id").cast("string")).alias("dst")
    found = [docs.select("doc_id", "lang", F.explode(windows(F.lit(n))).alias("found")).withColumn("h", F.xxhash64("found")).join(F.broadcast(own.where(F.col("n") == n)), "h").where("found = words").select(*ends, "lang") for n in sizes]
    none = docs.limit(0).crossJoin(items.limit(0).select("item_id")).select(*ends, "lang")
    return EdgeTable(reduce(DataFrame.unionByName, found, none).distinct(), ("lang",), True, acyclic=True)


def knn(spark: SparkSession, sf_dir: str, k: int = 2, share_rows: int = 65_536) -> EdgeTable:
    """The k nearest by cosine of each vector of the table, labelled with the head's class: exact, so quadratic in work."""
    return EdgeTable(nearest(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), k, share_rows), ("class",), True)


def nearest(vectors: DataFrame, k: int, share_rows: int) -> DataFrame:
    """(src, dst, class) of the ``k`` nearest by cosine, rounded to nine digits; equal ones go to the smaller id.

    Every vector meets shares of about ``share_rows`` vectors, broadcast one after the other, and keeps its best of
    each, so no pair becomes a row. Null, zero and non-finite vectors take no part; lengths meet their own only.
    """
    x = F.col("embedding").cast("array<double>")
    usable = F.forall(x, lambda z: F.coalesce(F.abs(z) < float("inf"), F.lit(False))) & F.exists(x, lambda z: z != 0)
    v = vectors.where(F.col("vec_id").isNotNull() & F.coalesce(usable, F.lit(False))).select(F.col("vec_id").alias("src"), x.alias("x"), F.col("label").alias("class"))
    shares, found = max(1, -(-v.count() // share_rows)), []
    kinds = {f.name: f.dataType.simpleString() for f in v.schema.fields}
    for i in range(shares):
        heads = v.where(F.pmod(F.xxhash64("src", "x"), F.lit(shares)) == i).toArrow()
        shared = v.sparkSession.sparkContext.broadcast(heads)
        best = v.select("src", "x").mapInArrow(lambda batches, own=shared: (r for b in batches for r in nearest_of(b, own.value, k)), f"src {kinds['src']}, dst {kinds['src']}, class {kinds['class']}, c double")
        found.append(cut(best))
        shared.unpersist()
    every = reduce(DataFrame.unionByName, found)
    best = every.groupBy("src").agg(F.slice(F.array_sort(F.collect_set(F.struct((-F.col("c")).alias("c"), "dst", "class"))), 1, k).alias("b"))
    return cut(best.select("src", F.explode("b").alias("b")).select("src", "b.dst", "b.class").distinct())


def nearest_of(batch: pa.RecordBatch, heads: pa.Table, k: int, rows: int = 128) -> Iterator[pa.RecordBatch]:
    """(src, dst, class, c) of the ``k`` best of ``heads`` for each row of ``batch``, ties by the smaller id."""
    size, mine = pc.list_value_length(heads["x"]), pc.list_value_length(batch.column(1))
    for n in pc.unique(mine).to_pylist():
        some, own = heads.filter(pc.equal(size, n)).combine_chunks(), batch.filter(pc.equal(mine, n))
        if not some.num_rows:
            continue
        ids, unit = some["src"].to_numpy(), _unit(some["x"].combine_chunks(), n)
        for at in range(0, own.num_rows, rows):
            part = own.slice(at, rows)
            scores, picked = _unit(part.column(1), n) @ unit.T, []
            for i, s in enumerate(part.column(0).to_pylist()):
                c = np.where(ids == s, -np.inf, scores[i])
                least = np.partition(c, -k)[-k] if len(c) > k else -np.inf
                near = np.flatnonzero((c >= least - 2e-9) & np.isfinite(c))  # what rounding may make equal stays in
                c = np.round(c[near], 9)
                picked += [(i, near[j], c[j]) for j in np.lexsort((ids[near], -c))[:k]]
            at_head = pa.array([p[1] for p in picked], pa.int64())
            cols = [part.column(0).take(pa.array([p[0] for p in picked], pa.int64())), *(some[c].combine_chunks().take(at_head) for c in ("src", "class")), pa.array([p[2] for p in picked], pa.float64())]
            yield pa.RecordBatch.from_arrays(cols, names=["src", "dst", "class", "c"])


def _unit(x: pa.Array, n: int) -> np.ndarray:
    """Lists of ``n`` numbers as rows of length one; scaled first, so that squares stay finite."""
    m = x.flatten().to_numpy(zero_copy_only=False).reshape(-1, n)
    m = m / np.abs(m).max(axis=1, keepdims=True)
    return m / np.linalg.norm(m, axis=1, keepdims=True)
