"""What larger tables ask of plans: keys in joins, searches by label value, graphs derived once."""

import random

import pytest
from pyspark.sql import functions as F

from pathgraph.automaton import compile_expr
from pathgraph.catalogue import QUERIES
from pathgraph.functions.iterate import cut
from pathgraph.llm import language_id
from pathgraph.model import EdgeTable
from pathgraph.operators import measures
from pathgraph.operators.baselines import acyclic_closure, forest_closure
from pathgraph.plans import edges as ways
from pathgraph.plans import blocks, layers, local, rules
from pathgraph.plans.match import answer_graph
from pathgraph.query import ANY, Var
from pathgraph.text import parse


def expr(text):
    return parse(f"match a -[{text}]-> b").patterns[0].edges[0][1]


def plan(df) -> str:
    return df._jdf.queryExecution().optimizedPlan().toString()


@pytest.fixture(scope="module")
def trails(spark):
    pick = random.Random(7)
    rows = sorted({(a, b, u) for u in range(12) for _ in range(7) for a, b in [pick.sample("pqrst", 2)]})
    return EdgeTable.from_tuples(spark, rows, "src string, dst string, usr long")


@pytest.mark.parametrize("text", ["?u+", "(?u / ?u)+", "(?u / _)+", "?u / _+", "(?u | _ / ?w)+"])
def test_rounds_search_and_label_search_agree(spark, trails, text):
    """w14, w22, w02: one relation, whether the graph is broadcast, dealt by label value, or joined in rounds."""
    found = []
    for most in (400_000, 20, -1):
        with local.at_most(most):
            found.append(sorted(map(tuple, ways.evaluate(trails, expr(text)).collect()), key=repr))
    assert found[0] and found[0] == found[1] == found[2]


def test_label_search_from_a_table_of_sources(spark, trails):
    starts = spark.createDataFrame([("p",), ("zz",)], "s string")
    own = sorted(map(tuple, ways.evaluate(trails, expr("?u+"), starts).collect()))
    with local.at_most(20):
        assert sorted(map(tuple, ways.evaluate(trails, expr("?u+"), starts).collect())) == own
        assert sorted(map(tuple, ways.evaluate(trails, expr("?u+"), "p").collect())) == own
    assert own and {r[0] for r in own} == {"p"}


def test_bound_variable_is_a_join_key(spark, trails):
    """Rounds: a round meets the edges of its own label value only, not all that leave a node."""
    a, names = compile_expr(expr("?u+")), ["u"]
    steps = ways.step_table(trails, a, names)
    joined = ways._advance(ways._start(steps, names, None), steps, names, a)
    keys = joined._jdf.queryExecution().executedPlan().toString()
    assert "e_u" in (line := next(x for x in keys.splitlines() if "Join [" in x)) and "x_u" in line and "isnull" not in line


def test_wildcard_hop_of_a_chain_is_distinct(spark):
    """w04: a hop that reads no label joins each pair of nodes once, whatever the number of labels."""
    rows = [("a", "b", u) for u in range(40)] + [("b", "c", u) for u in range(40)] + [("c", "d", u) for u in range(40)]
    g = EdgeTable.from_tuples(spark, rows, "src string, dst string, usr long")
    out = ways.evaluate(g, expr("?y / _ / ?y"))
    assert sorted(map(tuple, out.collect())) == [("a", "d", u) for u in range(40)]
    assert "Aggregate [n1" in plan(out)
    assert out.where(F.col("e_y").isNull()).isEmpty()


@pytest.fixture
def counted(spark):
    """A graph of three dates whose rows are counted whenever they are derived."""
    seen = spark.sparkContext.accumulator(0)

    def rows(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    df = spark.createDataFrame([("a", "b", "N"), ("b", "c", "N"), ("c", "d", "R")], "src string, dst string, flag string").coalesce(1)
    return EdgeTable(df.mapInArrow(rows, df.schema), ("flag",), True, True), seen


def test_closure_derives_its_graph_once(counted):
    """w11: the graph is counted and then broadcast, or joined in every round, but derived once."""
    g, seen = counted
    assert ways.evaluate(g, expr("_+")).count() == 6
    assert seen.value == 3


def test_recursive_program_derives_its_graph_once(counted):
    """m82: a recursive program reads the base relation in every round."""
    g, seen = counted
    v = {n: Var(n) for n in "xyz"}
    one, two = rules.Atom("R", (v["x"], v["y"], ANY)), rules.Atom("R", (v["y"], v["z"], ANY))
    p = rules.Program((rules.Rule(rules.Atom("T", (v["x"], v["y"])), (one,)), rules.Rule(rules.Atom("T", (v["x"], v["z"])), (rules.Atom("T", (v["x"], v["y"])), two))), "T", ("s", "t"))
    assert rules.evaluate(p, g).count() == 6
    assert seen.value == 3


def test_answer_graph_derives_its_graph_once(counted):
    """m62, c10: three pattern edges and the size of their graph."""
    g, seen = counted
    ps = parse("match x -['N']-> y, y -[_+]-> z return x, z")
    one = measures.graph_size(answer_graph(ps, g)).collect()
    assert one and seen.value == 3


def test_forest_closure_in_few_rounds(spark, monkeypatch):
    """b3: the rounds grow with the logarithm of the longest path."""
    cuts = []
    monkeypatch.setattr(ways, "cut", lambda df: cuts.append(1) or cut(df))
    g = EdgeTable.from_tuples(spark, [(i, i + 1) for i in range(40)], "src long, dst long")
    assert forest_closure(EdgeTable(g.df, (), True, True)).count() == 40 * 41 // 2
    assert len(cuts) <= 9
    with pytest.raises(ValueError, match="cycle"):
        forest_closure(EdgeTable.from_tuples(spark, [(1, 2), (2, 1)], "src long, dst long"))


def closed(edges) -> list:
    """Ends of all walks."""
    out = {tuple(e[:2]) for e in edges}
    while more := {(s, t) for s, m in out for n, t in out if m == n} - out:
        out |= more
    return sorted(out)


def test_acyclic_closure_by_layers(spark, monkeypatch):
    """b4: edges over several layers, repeated ones and long lists of ancestors, without a round of joins over all pairs."""
    pick = random.Random(3)
    rows = sorted({(a, b, k) for k in "xyz" for _ in range(60) for a, b in [sorted(pick.sample(range(30), 2))] if b - a < 12 and a // 5 < b // 5})
    g = EdgeTable.from_tuples(spark, rows, "src long, dst long, kind string")
    monkeypatch.setattr(ways, "reach", lambda *a, **k: pytest.fail("rounds over all pairs"))
    monkeypatch.setattr(layers, "IN_A_ROW", 3)
    with local.at_most(-1):
        got = [sorted(map(tuple, acyclic_closure(x).collect())) for x in (g, EdgeTable(g.df, g.names, True, True))]
    assert got[0] == got[1] == closed(rows) and len(got[0]) > len({r[:2] for r in rows})


def test_layers_leave_long_chains_and_cycles_to_rounds(spark):
    for rows in ([(i, i + 1) for i in range(40)], [(1, 2), (2, 3), (3, 1), (3, 4)]):
        g = EdgeTable.from_tuples(spark, rows, "src long, dst long")
        assert layers.closure(g.df) is None
        with local.at_most(-1):  # a wrong declaration, for the second
            assert sorted(map(tuple, ways.evaluate(EdgeTable(g.df, (), True, True), expr("<>+"), semantics="walk").collect())) == [r for r in closed(rows) if r[0] != r[1]]
    assert layers.closure(g.df.limit(0)) is None


def timed_rules(keep_last: bool = False, read: bool = False) -> rules.Program:
    """As m82: ends of two columns each. Recursion keeps the tail, or the head with ``keep_last``; ``read``: a rule that reads what it keeps."""
    v = {n: Var(n) for n in "xyzdef"}
    t = lambda a: rules.Atom("T", tuple(v[k] for k in a))
    r = lambda a: rules.Atom("R", (*(v[k] for k in a), ANY))
    step = (r("xyde"), t("yezf")) if keep_last else (t("xdye"), r("yzef"))
    differ = ((v["x"], v["z"]),) if read else ()
    return rules.Program((rules.Rule(t("xdye"), (r("xyde"),)), rules.Rule(t("xdzf"), step, differ)), "T", ("a", "dep", "b", "arr"))


def test_linear_recursion_makes_no_rounds(spark, monkeypatch):
    """m82: pairs of many more sources than a block has; no round writes any. Nulls join nothing, cycles and rules that read what they keep go by rounds."""
    pick = random.Random(5)
    rows = sorted({(pick.randrange(9), pick.randrange(9), d, d + 1 + pick.randrange(4), f) for d in range(12) for _ in range(9) for f in "NR"})
    more = [(1, None, 3, 5, "N"), (None, 2, 5, 9, "N"), (None, 2, 5, 9, "R"), (3, 1, 9, None, "N")]
    ends = [((a, d), (b, e)) for a, b, d, e, _ in rows + more]
    own = {(*s, *t) for s, t in closed([x for x in ends if None not in (*x[0], *x[1])])}
    late = {x for s, t in ends if None in t for x in {(*s, *t), *((a, d, *t) for a, d, b, e in own if (b, e) == s)}}
    own |= late | {x for s, t in ends if None in s for x in {(*s, *t), *((*s, b, e) for a, d, b, e in own if (a, d) == t)}}
    table = lambda x: EdgeTable(spark.createDataFrame(x, "src int, dst int, dep long, arr long, flag string"), ("dep", "arr", "flag"))
    g, cuts, got = table(rows + more), [], lambda p, g: sorted(map(tuple, rules.evaluate(p, g).collect()), key=repr)
    monkeypatch.setattr(rules, "cut", lambda df: cuts.append(1) or cut(df))
    monkeypatch.setattr(blocks, "SOURCES", 64)
    monkeypatch.setattr(blocks, "AT_ONCE", 640)
    assert len({s for s, _ in ends}) > 64
    for p in (timed_rules(), timed_rules(True)):
        cuts.clear()
        assert got(p, g) == sorted(own, key=repr) and len(cuts) == 1
    with local.at_most(-1):
        assert got(timed_rules(), table(rows)) == sorted({(*s, *t) for s, t in closed([x for x in ends if None not in (*x[0], *x[1])])}, key=repr) and len(cuts) > 3
    round_trip = table([(1, 2, 1, 2, "N"), (2, 1, 2, 1, "N"), (1, 3, 1, 4, "R")])
    assert got(timed_rules(), round_trip) == [(1, 1, 1, 1), (1, 1, 2, 2), (1, 1, 3, 4), (2, 2, 1, 1), (2, 2, 2, 2), (2, 2, 3, 4)]
    assert rules._kept(timed_rules(read=True).rules[1]) is None and rules._kept(timed_rules(True).rules[1]) == [2, 3]


def test_plain_closure_makes_no_rounds(spark, monkeypatch):
    """w11: nodes of two columns, also beyond the edges that a search is broadcast for; neither rounds nor a search for each source."""
    pick = random.Random(9)
    rows = sorted({((pick.randrange(9), d), (pick.randrange(9), d + 1 + pick.randrange(4)), f) for d in range(10) for _ in range(9) for f in "NR"})
    g = EdgeTable(spark.createDataFrame(rows, "src struct<nation:int,at:int>, dst struct<nation:int,at:int>, flag string"), ("flag",), True, True)
    for module, name in ((ways, "reach"), (layers, "closure"), (local, "pairs")):
        monkeypatch.setattr(module, name, lambda *a, name=name, **k: pytest.fail(name))
    for most in (400_000, 20):
        with local.at_most(most):
            got = [((*r.s,), (*r.t,)) for r in ways.evaluate(g, expr("_+")).collect()]
        assert sorted(got) == closed(rows)


def test_blocks_number_what_they_can(spark, monkeypatch):
    """m82, w11: pairs by blocks; types whose equal values may differ in bytes, equal hashes, cycles and too many rows are left to rounds."""
    edges = spark.createDataFrame([("a", "b"), ("a", "b"), ("b", "c"), ("x", "c")], "s string, t string")
    got = lambda *x: sorted(map(tuple, blocks.spread(*x).collect()))
    assert got(edges) == [("a", "b"), ("a", "c"), ("b", "c"), ("x", "c")]
    assert got(edges.where("s = 'a'").select(F.lit(1).alias("s"), "t"), edges) == [(1, "b"), (1, "c")]
    assert blocks.spread(edges.limit(0)) is None and blocks.spread(edges.unionByName(edges.selectExpr("t AS s", "s AS t"))) is None
    assert blocks.spread(edges.selectExpr("length(s) / 2 AS s", "length(t) / 3 AS t")) is None
    monkeypatch.setattr(blocks, "MAX_ROWS", 3)
    assert blocks.spread(edges) is None
    monkeypatch.undo()
    monkeypatch.setattr(blocks, "_leaves", lambda c, kind: [F.lit(1)])
    assert blocks.spread(edges) is None


def test_agreement_by_layers(spark, monkeypatch):
    """w18_acyclic_agree_contains: walks and enumerated paths agree, and what one of them misses is counted, without paths written in rounds."""
    rows = [("a", "b"), ("b", "c"), ("a", "c"), ("c", "d"), ("b", "d"), ("d", "e"), ("x", "e"), ("x", "c")]
    edges = EdgeTable.from_tuples(spark, rows, "src string, dst string").df
    n = len(closed(rows))
    monkeypatch.setattr(layers, "IN_A_ROW", 2)
    assert [tuple(r) for r in layers.agreement(edges).collect()] == [(n, n, 0)]
    lost = spark.createDataFrame([("c", ["a", "b"], [["b"], ["z"]])], "t string, above array<string>, paths array<array<string>>")
    assert sorted(map(tuple, layers.marked(lost).collect())) == [("c", "a", 1), ("c", "b", 3), ("c", "z", 2)]
    monkeypatch.setattr(ways, "simple_paths", lambda *a, **k: pytest.fail("paths in rounds"))
    (own,) = QUERIES["w18_acyclic_agree_contains"](spark, "/root/testdata/sf0.001").collect()
    assert own.n_walk == own.n_simple > 0 == own.n_differ
    assert layers.agreement(spark.createDataFrame([("a", "b"), ("b", "a")], "src string, dst string")) is None


def test_centroids_are_fitted_a_language_at_a_time(spark, monkeypatch):
    """The pipeline's driver holds the dense rows of one language, not of all."""
    most = []
    own = language_id.Model.vectors
    monkeypatch.setattr(language_id.Model, "vectors", lambda self, x: most.append(len(x)) or own(self, x))
    rows = [(i * 10 + k, f"wort {lang} nummer {i} und {k}", lang) for i in range(40) for k, lang in enumerate(("de", "en", "fr"))]
    model = language_id.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert sorted(set(model.languages)) == ["de", "en", "fr"] and max(most[:3]) <= 40  # those held back come after, 256 at a time


@pytest.mark.parametrize("name", ["c4_contractions", "c7_redundant", "m73_translation_exact"])
def test_measures_read_a_given_table(spark, name):
    """They made their rows up: without the tables they now fail."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist"):
        QUERIES[name](spark, "/root/testdata/none").collect()
    assert QUERIES[name](spark, "/root/testdata/sf0.001").count() > 0
