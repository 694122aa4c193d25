"""Sources, sinks, plans, streams and the registered queries."""

import pytest
from pyspark.sql import functions as F

from pathgraph.model import EdgeTable
from pathgraph.operators import graphs
from pathgraph.plans import edges as ways
from pathgraph.plans.match import answer, answer_graph
from pathgraph.sources import derive, io
from pathgraph.sources.derive import graph
from pathgraph.streaming import edges as stream
from pathgraph.text import parse

SF = "/root/testdata/sf0.001"


def test_files_round_trip(spark, tmp_path):
    g = graph(spark, SF, "trade_top")
    for form in ("parquet", "orc", "csv", "json"):
        path = f"file://{tmp_path}/{form}"
        io.write_answer(g.df, path, form)
        back = io.read_edges(spark, path, "src", "dst", ["flag"], form, schema="src int, dst int, flag string" if form in ("csv", "json") else None)
        assert back.df.exceptAll(g.df).isEmpty() and back.df.count() == 27
    with pytest.raises(ValueError):
        io.read_edges(spark, "x", "src", "dst", format="csv")


def test_bucketed_tables_join_without_exchange(spark):
    g = graph(spark, SF, "trade_top")
    io.write_edges(g, "pg_edges", buckets=4)
    out, into = io.read_bucketed(spark, "pg_edges", ["flag"]), io.read_bucketed(spark, "pg_edges", ["flag"], "in")
    joined = into.df.select("src", F.col("dst").alias("m")).hint("merge").join(out.df.select(F.col("src").alias("m"), "dst"), "m")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
    assert joined.count() == g.df.select("src", F.col("dst").alias("m")).join(g.df.select(F.col("src").alias("m"), "dst"), "m").count()


def test_filters_reach_the_scan(spark):
    g = io.read_edges(spark, f"{SF}/lineitem.parquet", "l_orderkey", "l_partkey", ["l_returnflag", "l_linestatus"])
    plan = ways.chain(g, [(parse("match a -[<'N', _>]-> b").patterns[0].edges[0][1],)], [])._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(l_returnflag,N)" in plan and "l_extendedprice" not in plan and "CartesianProduct" not in plan


def test_views_and_drawings(spark):
    io.register("pg_t", graph(spark, SF, "trade_top"))
    assert io.match_view("pg_t", "match a -[_+]-> b return a, b", "pg_v").count() == spark.table("pg_v").count() > 0
    assert io.answer_dot(answer_graph(parse("match a -['N']-> b return a"), graph(spark, SF, "trade_top"))).startswith("digraph")


@pytest.mark.parametrize("name,rows", [("trade_top", 27), ("trail", 354), ("sequence", 985), ("timed", 70), ("basket", 4436), ("nav", 230), ("contains", 7617), ("shelf", 67), ("turns", 67), ("quotes", 3), ("trade_full", 749), ("trade_plain", 22)])
def test_sizes_of_derived_graphs(spark, name, rows):
    assert graph(spark, SF, name).df.count() == rows


def test_nearest_are_those_of_the_whole_table(spark, tmp_path):
    """Ids above any bound take part, in one share or several, against brute force; so do the hops from 0."""
    import numpy as np

    rng = np.random.default_rng(3)
    x = {int(i): rng.normal(size=4) for i in [*range(0, 1400, 10)]}
    x[1390] = x[700] = x[20]  # equal scores
    rows = [(i, [float(z) for z in v], i % 3) for i, v in x.items()] + [(3, None, 0), (4, [0.0] * 4, 0), (5, [float("nan")] * 4, 0)]
    spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    cos = lambda a, b: round(float(a @ b / np.sqrt((a @ a) * (b @ b))), 9)
    want = {(i, j, j % 3) for i in x for _, j in sorted((-cos(x[i], x[j]), j) for j in x if j != i)[:2]}
    for share_rows in (1000, 40):
        assert {tuple(r) for r in derive.knn(spark, str(tmp_path), share_rows=share_rows).df.collect()} == want
    hops, front = {0: 0}, [0]
    while front:
        front = [j for i, j, _ in sorted(want) if i in front and j not in hops and not hops.update({j: hops[i] + 1})]
    import __spark_entry__ as entry

    got = {(r.s, r.t): r.hops for r in entry.queries()["w15_shortest_knn"](spark, str(tmp_path)).collect()}
    assert got == {(0, j): n for j, n in hops.items() if j} and any(t >= 500 for _, t in got)


def test_quotes_from_any_place(spark, tmp_path):
    """The middle or the end of an item counts, an opening of less than a window doesn't; short items count whole."""
    words = [f"word{i:02d}" for i in range(40)]
    item, short = " ".join(words), "Tiny item, four words"
    texts = {1: "x " + " ".join(words[15:25]) + " y", 2: " ".join(words[-10:]), 3: " ".join(words[:7]) + " else", 4: "so: tiny item four words!", 5: " ".join(words[15:24]), 6: item.upper(), 7: "tiny item four", 8: None}
    assert item[:40] in texts[3]
    spark.createDataFrame([(k, v, "en") for k, v in texts.items()], "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, item), (2, short), (3, ""), (4, None)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {tuple(r) for r in graph(spark, str(tmp_path), "quotes").df.collect()}
    assert got == {(f"doc:{d}", f"item:{i}", "en") for d, i in ((1, 1), (2, 1), (6, 1), (4, 2))}


def test_declared_acyclic_graphs_are(spark):
    for name in ("timed", "shelf", "quotes"):
        assert graphs.core(graph(spark, SF, name).df).isEmpty()


def test_table_function(spark):
    from pathgraph.functions import tables

    tables.register(spark)
    rows = spark.sql("SELECT * FROM path_edges(array('a', 'b', 'c'))").collect()
    assert [tuple(r) for r in rows] == [(0, "a", "b"), (1, "b", "c")]


def run_stream(spark, df, name, mode="append"):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).start()
    q.processAllAvailable()
    q.stop()
    return spark.table(name)


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    path = f"file://{tmp_path_factory.mktemp('events')}"
    spark.read.parquet(f"{SF}/events.parquet").orderBy("ts").coalesce(1).write.mode("overwrite").parquet(path)
    return spark.readStream.schema(spark.read.parquet(path).schema).parquet(path)


def test_trail_stream_is_the_batch(spark, events):
    got = run_stream(spark, stream.trail(events), "trail_out").distinct()
    want = graph(spark, SF, "trail").df
    assert got.exceptAll(want).isEmpty() and got.count() == want.count()


def test_trail_stream_ends_at_long_gaps(spark, events):
    from pyspark.sql.window import Window

    idle = 6 * 3_600_000
    got = run_stream(spark, stream.trail(events, idle_ms=idle), "trail_idle_out")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    ms = F.unix_millis(F.col("ts").cast("timestamp"))
    batch = spark.read.parquet(f"{SF}/events.parquet").select(F.lag("event_type").over(w).alias("src"), F.col("event_type").alias("dst"), F.col("user_id").alias("usr"), (ms - F.lag(ms).over(w)).alias("gap"))
    want = batch.where(F.col("gap") <= idle).drop("gap")
    assert 0 < want.count() < batch.where("gap is not null").count()
    assert got.exceptAll(want).isEmpty() and got.count() == want.count()


def test_windows_and_distinct_edges(spark, events):
    e = stream.edges(events.withColumn("dst", F.col("value").cast("int")), "event_type", "dst", ["user_id"])
    assert run_stream(spark, stream.distinct_edges(e.drop("user_id")), "distinct_out").count() <= 1000
    assert run_stream(spark, stream.windowed(e, ["user_id"], "1 hour"), "win_out", "complete").agg(F.sum("count")).first()[0] == 1000
    assert run_stream(spark, stream.windowed(e, size="2 hours", slide="1 hour"), "slide_out", "complete").agg(F.sum("count")).first()[0] == 2000
    assert run_stream(spark, stream.sessions(e, "user_id"), "session_out", "complete").agg(F.sum("count")).first()[0] == 1000


def test_patterns_over_streams(spark, events):
    e = stream.edges(events.select("event_id", "user_id", "ts", "event_type").withColumn("dst", F.lit("cart")), "event_type", "dst")
    g = EdgeTable.from_tuples(spark, [("cart", "end", "x")], "a string, b string, l string")
    assert run_stream(spark, stream.match_static(e, g), "static_out").count() > 0
    second = stream.edges(events.withColumn("src", F.lit("cart")).withColumn("dst", F.lit("end")), "src", "dst")
    run_stream(spark, stream.match_stream(e, second, "10 minutes"), "pairs_out")


def test_incremental_closure_is_the_batch(spark, tmp_path):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (4, 5), (5, 1), (6, 6)], "src int, dst int")
    inc = stream.IncrementalClosure(f"file://{tmp_path}/pairs")
    assert inc.pairs(spark) is None
    for i, part in enumerate((edges.where("src in (1, 4)"), edges.where("src in (2, 6)"), edges.where("src in (3, 5)"), edges.where("src = 5"))):
        inc.update(part, i)
        inc = stream.IncrementalClosure(inc.path)  # as after a restart
        inc.update(part, i)
    got = {tuple(r) for r in inc.pairs(spark).distinct().collect()}
    assert got == {tuple(r) for r in ways.evaluate(EdgeTable(edges), parse("match a -[<>+]-> b").patterns[0].edges[0][1]).collect()}


def test_trade_queries_run_on_the_whole_graph(spark):
    """Edges, closures and hops of all distinct edges, not of three a nation."""
    from collections import deque

    import __spark_entry__ as entry

    edges = {tuple(r) for r in graph(spark, SF, "trade_full").df.collect()}
    rows = lambda name: {tuple(r) for r in entry.queries()[name](spark, SF).collect()}
    assert rows("w01_edge_table_trade") == edges and len(edges) == 749
    assert rows("w03_alternation") == {(s, t) for s, t, f in edges if s != t and f in "NR"}
    hops = {}
    for s in {e[0] for e in edges}:
        queue = deque([(s, 0)])
        while queue:
            node, n = queue.popleft()
            for a, b, _ in edges:
                if a == node and b != s and (s, b) not in hops:
                    hops[s, b] = n + 1
                    queue.append((b, n + 1))
    assert rows("w15_shortest") == {(*k, n) for k, n in hops.items()}
    assert rows("m48_wildcard_closure") == set(hops)


def test_hierarchy_closures_are_whole(spark):
    """Parts below regions, and whole chains of users, against a closure by hand."""
    import __spark_entry__ as entry
    from pathgraph.catalogue import region_closure

    def below(name):
        out: dict = {}
        for s, t, *_ in graph(spark, SF, name).df.collect():
            out.setdefault(s, set()).add(t)

        def walk(s):
            found, stack = set(), [s]
            while stack:
                new = out.get(stack.pop(), set()) - found
                found |= new
                stack += new
            return {(s, t) for t in found}

        return set().union(*map(walk, out))

    rows = lambda df: {tuple(r) for r in df.collect()}
    want = below("contains")
    got = rows(region_closure(spark, SF))
    assert got == {(s, t) for s, t in want if s.startswith("region:")} and any(t.startswith("part:") for _, t in got)
    assert rows(entry.queries()["w13_ancestors"](spark, SF)) == {(s, t) for s, t in got if t.startswith("order:")}
    assert rows(entry.queries()["b4_acyclic_closure"](spark, SF)) == want
    assert rows(entry.queries()["b3_forest_closure"](spark, SF)) == below("sequence")


def test_listings_of_all_lengths(spark):
    """Simple paths of more than three hops are listed, and their ends reached."""
    import __spark_entry__ as entry

    sf = "/root/testdata/sf0.01"
    out: dict = {}
    for s, t in graph(spark, sf, "trade_plain").df.collect():
        out.setdefault(s, set()).add(t)
    want, stack = set(), [(s,) for s in out]
    while stack:
        path = stack.pop()
        for t in out.get(path[-1], set()) - set(path):
            want.add((*path, t))
            stack.append((*path, t))
    rows = lambda name: entry.queries()[name](spark, sf).collect()
    text = {">".join(map(str, p)) for p in want}
    assert max(map(len, want)) > 4 and {r.path for r in rows("m98_list_paths")} == text == {r.path for r in rows("o_path_arrays")}
    assert len(rows("o_path_edges")) == sum(len(p) - 1 for p in want)
    assert {r.t for r in rows("o_recursive_cte")} == {p[-1] for p in want if p[0] == 2}
    assert {(r.s, r.t) for r in rows("m99_path_aggregate")} == {(p[0], p[-1]) for p in want}


def test_entry_and_catalogue(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 138 - 3 + 3
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert answer(parse("match a -['N']-> b return a, b"), graph(spark, SF, "trade_top")).columns == ["c0", "c1"]


def test_engine_works_without_the_other_subpackage(tmp_path):
    """What remains without the training-data operators and the pipeline imports and lists its queries."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).parent.parent
    shutil.copytree(root / "pathgraph", tmp_path / "pathgraph", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), any(k.startswith('op') for k in e.queries()))"], cwd=tmp_path, capture_output=True, text=True)
    assert said.returncode == 0 and said.stdout.split()[1] == "False", said.stderr
