"""Registered queries: workloads, variants, baselines, measures and operators over the given tables, with SQL for each."""

from __future__ import annotations

from collections.abc import Callable
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from pathgraph.automaton import compile_expr
from pathgraph.functions.paths import interior, path_edges
from pathgraph.model import EdgeTable, graph_union
from pathgraph.operators import baselines, graphs, measures, paths
from pathgraph.plans import edges as ways
from pathgraph.plans import layers, local, rules
from pathgraph.plans.match import answer, answer_graph, answer_via_graph
from pathgraph.plans.rewrite import drop_redundant, split_alternation
from pathgraph.query import Expr, Pattern, PatternSet, Var, hop, identity_query, plus, var
from pathgraph.sources import derive, io
from pathgraph.sources.derive import SQL, duck, query
from pathgraph.text import parse

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
#: Graphs that stand for others while a query is built.
INSTEAD: ContextVar[dict[str, str]] = ContextVar("INSTEAD", default={})


def graph(spark: SparkSession, sf: str, name: str) -> EdgeTable:
    return derive.graph(spark, sf, INSTEAD.get().get(name, name))


def on(g: str, body: str) -> str:
    """SQL whose graph ``g`` is a common table."""
    return f"WITH RECURSIVE {g} AS ({duck(SQL[g][1])}) {body}"


def entry(name: str, sql: str | None = None):
    """Registers a function as a query."""

    def put(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return put


def text_query(name: str, g: str, text: str, columns: list[str], sql: str | None, **options) -> None:
    """Registers a query in string form."""
    entry(name, sql)(lambda spark, sf: answer(parse(text), graph(spark, sf, g), columns, **options))


def expr(text: str) -> Expr:
    return parse(f"match a -[{text}]-> b").patterns[0].edges[0][1]


def runs(g: str, moves: list[tuple[int, int, str]], final: list[int], bind: str | None = None, start: str = "true", simple: bool = True, name: str = "runs") -> str:
    """Common tables of all simple paths (or walk pairs) through hand-written moves (from, to, condition on the edge).

    Gives ``name``(s, t, v, path) for simple paths and (s, t, v) for walks; bind is the label column that stays equal.
    """
    v = f"{bind}" if bind else "NULL"
    moved = " UNION ALL ".join(f"SELECT src, dst, {v} AS v, {p} AS p, {q} AS q FROM {g} WHERE src <> dst AND {c}" for p, q, c in moves)
    same = " AND m.v = r.v" if bind else ""
    ends = ", ".join(map(str, final))
    if simple:
        return f"""moves_{name} AS ({moved}),
all_{name} AS (SELECT src AS s, dst AS t, v, q, [src, dst] AS path FROM moves_{name} WHERE p = 0 AND {start}
 UNION ALL SELECT r.s, m.dst, r.v, m.q, list_append(r.path, m.dst) FROM all_{name} r JOIN moves_{name} m ON m.src = r.t AND m.p = r.q{same} WHERE NOT list_contains(r.path, m.dst)),
{name} AS (SELECT s, t, v, path FROM all_{name} WHERE q IN ({ends}))"""
    return f"""moves_{name} AS ({moved}),
all_{name} AS (SELECT src AS s, dst AS t, v, q FROM moves_{name} WHERE p = 0 AND {start}
 UNION SELECT r.s, m.dst, r.v, m.q FROM all_{name} r JOIN moves_{name} m ON m.src = r.t AND m.p = r.q{same}),
{name} AS (SELECT DISTINCT s, t, v FROM all_{name} WHERE q IN ({ends}) AND s <> t)"""


ONE = [(0, 1, "true"), (1, 1, "true")]  # the closure of any hop
NR = [(0, 1, "flag = 'N'"), (1, 2, "flag = 'R'"), (2, 1, "flag = 'N'")]
RR = [(0, 1, "flag = 'R'"), (1, 2, "flag = 'R'"), (2, 1, "flag = 'R'")]
N = [(0, 1, "flag = 'N'"), (1, 1, "flag = 'N'")]

# ---- workloads
entry("w01_edge_table_trade", on("trade_top", "SELECT * FROM trade_top"))(lambda spark, sf: graph(spark, sf, "trade_top").to_relation())


def round_trip(spark: SparkSession, sf: str) -> DataFrame:
    """From and back to 'click': first and last leg of the smallest user, one user between."""
    g = graph(spark, sf, "trail")
    first = spark.read.parquet(f"{sf}/events.parquet").agg(F.min("user_id")).first()[0]
    return answer(round_trip_query(first), g, ["y", "z", "w"])


def round_trip_query(first) -> PatternSet:
    x, y, z, w, a = var("x"), var("y"), var("z"), var("w"), hop(first)
    return PatternSet.of(Pattern.of(("click", a, x), (x, a, "click"), returns=(x, x, first)), Pattern.of(("click", a, y), (y, plus(hop(w)), z), (z, a, "click"), returns=(y, z, w)))


ROUND_TRIP = on(
    "trail",
    f""", u AS (SELECT min(user_id) AS u FROM events), {runs("trail", ONE, [1], "usr")},
o AS (SELECT dst AS y FROM trail, u WHERE src = 'click' AND usr = u AND dst <> 'click'), b AS (SELECT src AS z FROM trail, u WHERE dst = 'click' AND usr = u AND src <> 'click')
SELECT y, z, v AS w FROM (SELECT DISTINCT s, t, v FROM runs) r JOIN o ON r.s = o.y JOIN b ON r.t = b.z
UNION SELECT y, z, u FROM o, b, u WHERE y = z""",
)
entry("w02_round_trip", ROUND_TRIP)(round_trip)
flagship = round_trip
text_query(
    "w02_round_trip_trade", "trade_top", "match 2 -['N']-> x, x -['N']-> 2 return x, x, 'N' union match 2 -['N']-> y, y -[?w+]-> z, z -['N']-> 2 return y, z, ?w", ["y", "z", "w"],
    on("trade_top", f""", {runs("trade_top", ONE, [1], "flag")}
SELECT a.dst AS y, a.dst AS z, 'N' AS w FROM trade_top a JOIN trade_top b ON a.dst = b.src WHERE a.src = 2 AND b.dst = 2 AND a.flag = 'N' AND b.flag = 'N' AND a.dst <> 2
UNION SELECT r.s, r.t, r.v FROM runs r JOIN trade_top a ON a.src = 2 AND a.dst = r.s AND a.flag = 'N' JOIN trade_top b ON b.src = r.t AND b.dst = 2 AND b.flag = 'N' WHERE r.s <> 2 AND r.t <> 2"""),
)
for _g in ("trade_top", "basket"):
    _sql = on(_g, f"SELECT src AS s, dst AS t FROM {_g} WHERE flag = 'N' AND src <> dst UNION SELECT src, dst FROM {_g} WHERE flag = 'R' AND src <> dst")
    _tail = "" if _g == "trade_top" else "_basket"
    text_query(f"w03_alternation{_tail}", _g, "match s -['N' | 'R']-> t return s, t", ["s", "t"], _sql)
    entry(f"w03_split{_tail}", _sql)(lambda spark, sf, g=_g: answer(split_alternation(parse("match s -['N' | 'R']-> t return s, t")), graph(spark, sf, g), ["s", "t"]))
_three = "FROM {g} a JOIN {g} b ON a.dst = b.src JOIN {g} c ON b.dst = c.src AND a.{l} = c.{l} WHERE a.src <> a.dst AND b.src <> b.dst AND c.src <> c.dst AND a.src <> b.dst AND a.src <> c.dst AND a.dst <> c.dst"
text_query("w04_same_first_last", "trail", "match 'click' -[?y / _ / ?y]-> x return x, ?y", ["x", "y"], on("trail", "SELECT DISTINCT c.dst AS x, a.usr AS y " + _three.format(g="trail", l="usr") + " AND a.src = 'click'"))
text_query("w04_same_first_last_trade", "trade_top", "match s -[?y / _ / ?y]-> t return s, t, ?y", ["s", "t", "y"], on("trade_top", "SELECT DISTINCT a.src AS s, c.dst AS t, a.flag AS y " + _three.format(g="trade_top", l="flag")))
text_query("w05_alt_closure", "trade_top", "match s -['N'+ | ('N' / 'R')+]-> t return s, t", ["s", "t"], on("trade_top", f", {runs('trade_top', N, [1])}, {runs('trade_top', NR, [2], name='mixed')} SELECT s, t FROM runs UNION SELECT s, t FROM mixed"))
_two_sql = on("trade_top", f", {runs('trade_top', N, [1], start='src = 2')}, {runs('trade_top', ONE, [1], 'flag', name='tail')} SELECT DISTINCT a.t AS m, b.t AS x, b.v AS y FROM runs a JOIN tail b ON a.t = b.s WHERE b.t <> 2")
TWO = "match 2 -['N'+]-> m, m -[?y+]-> x return m, x, ?y"
text_query("w06_two_closures", "trade_top", TWO, ["m", "x", "y"], _two_sql)
NAV = """WITH RECURSIVE hrefs AS (SELECT page_id, regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang, list_filter(regexp_extract_all(html, 'href="([^"]*)"', 1), lambda x: x <> '') AS r FROM pages),
nav AS (SELECT DISTINCT r[i] AS src, r[i + 1] AS dst, lang FROM (SELECT r, lang, unnest(range(1, len(r))) AS i FROM hrefs))"""
text_query("w06_nav_closure", "nav", "match s -[?l+]-> t return s, t, ?l", ["s", "t", "l"], NAV + ", " + runs("nav", ONE, [1], "lang", simple=False) + " SELECT s, t, v AS l FROM runs")
entry("w07_rules", _two_sql)(lambda spark, sf: rules.evaluate(rules.to_program(parse(TWO), ("m", "x", "y")), graph(spark, sf, "trade_top")).distinct())
entry("w08_identity", on("trade_top", "SELECT src, dst, flag FROM trade_top"))(lambda spark, sf: answer(identity_query(1), graph(spark, sf, "trade_top"), ["src", "dst", "flag"]))
text_query("w09_simple_pairs", "trade_top", "match s -[('N' / 'R')+]-> t return s, t", ["s", "t"], on("trade_top", f", {runs('trade_top', NR, [2])} SELECT DISTINCT s, t FROM runs"))
WALK_NR = on("trade_top", f", {runs('trade_top', NR, [2], simple=False)} SELECT s, t FROM runs")
entry("w09_walk_pairs", WALK_NR)(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("('N' / 'R')+"), semantics="walk"))
TRIANGLE = "match x -[_]-> y, y -[_]-> z, x -[_]-> z return x, y, z"
_tri = "SELECT DISTINCT a.src AS x, a.dst AS y, b.dst AS z FROM {g} a JOIN {g} b ON a.dst = b.src JOIN {g} c ON c.src = a.src AND c.dst = b.dst"
_all_different = " WHERE a.src <> a.dst AND b.src <> b.dst AND a.src <> b.dst"
for _g in ("trade_top", "basket"):
    _tail = "" if _g == "trade_top" else "_basket"
    text_query(f"w10_triangles{_tail}", _g, TRIANGLE, ["x", "y", "z"], on(_g, _tri.format(g=_g) + _all_different))
entry("w10_triangles_contracted", on("trade_top", _tri.format(g="trade_top")))(lambda spark, sf: answer(rules.contracted(parse(TRIANGLE)), graph(spark, sf, "trade_top"), ["x", "y", "z"]))


def flat_ends(df: DataFrame) -> DataFrame:
    return df.select(F.col("s.nation").alias("a"), F.col("s.at").alias("dep"), F.col("t.nation").alias("b"), F.col("t.at").alias("arr"))


TIMED = on("timed", ", c AS (SELECT a, dep, b, arr FROM timed UNION SELECT c.a, c.dep, t.b, t.arr FROM c JOIN timed t ON c.b = t.a AND c.arr = t.dep) SELECT a, dep, b, arr FROM c")
entry("w11_timed_closure", TIMED)(lambda spark, sf: flat_ends(ways.evaluate(graph(spark, sf, "timed"), expr("_+"))))
def _plain(spark: SparkSession, sf: str) -> EdgeTable:
    return graph(spark, sf, "trade_plain")


def disjoint_nodes(spark: SparkSession, sf: str) -> DataFrame:
    pairs = baselines.disjoint_pairs(_plain(spark, sf), expr("<>+"), 2, 11)
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


DISJOINT = on(
    "trade_plain",
    f""", {runs("trade_plain", ONE, [1], start="src = 2")}, p AS (SELECT path FROM runs WHERE t = 11),
d AS (SELECT a.path AS a, b.path AS b FROM p a JOIN p b ON a.path < b.path AND NOT list_has_any(a.path[2:len(a.path) - 1], b.path[2:len(b.path) - 1]))""",
)
entry("w12_disjoint_pairs", DISJOINT + " SELECT array_to_string(a, '>') AS a, array_to_string(b, '>') AS b FROM d")(
    lambda spark, sf: disjoint_nodes(spark, sf).select(F.array_join(F.col("a").cast("array<string>"), ">").alias("a"), F.array_join(F.col("b").cast("array<string>"), ">").alias("b"))
)
entry("b9_disjoint_each", ORACLES["w12_disjoint_pairs"])(QUERIES["w12_disjoint_pairs"])
entry("b9_disjoint_union", DISJOINT + " SELECT array_to_string(a, '>') AS path FROM d UNION SELECT array_to_string(b, '>') FROM d")(
    lambda spark, sf: baselines.disjoint_union(baselines.disjoint_pairs(_plain(spark, sf), expr("<>+"), 2, 11)).select(F.array_join(F.col("nodes").cast("array<string>"), ">").alias("path")).distinct()
)


def present_modes(spark: SparkSession, sf: str) -> DataFrame:
    pairs = baselines.disjoint_pairs(_plain(spark, sf), expr("<>+"), 2, 11).cache()
    return pairs.agg(F.count("*").alias("n_each")).crossJoin(baselines.disjoint_union(pairs).agg(F.count("*").alias("n_union")))


_modes = DISJOINT + " SELECT (SELECT count(*) FROM d) AS n_each, (SELECT count(*) FROM (SELECT a FROM d UNION SELECT b FROM d)) AS n_union"
entry("w20_present_modes", _modes)(present_modes)
entry("c5_solutions", _modes)(present_modes)
_anc = on("contains", ", c AS (SELECT src, dst FROM contains WHERE src LIKE 'region:%' UNION SELECT c.src, t.dst FROM c JOIN contains t ON c.dst = t.src)")


def region_closure(spark: SparkSession, sf: str) -> DataFrame:
    """Everything below each region, parts included."""
    edges = graph(spark, sf, "contains").df.select("src", "dst").distinct()
    regions = [r["src"] for r in edges.where(F.col("src").startswith("region:")).select("src").distinct().collect()]
    return ways.reach(EdgeTable(edges, (), True, True), compile_expr(expr("<>+")), [], regions).select("s", "t")


def region_orders(spark: SparkSession, sf: str) -> DataFrame:
    return region_closure(spark, sf).where(F.col("t").startswith("order:"))


entry("w13_ancestors", _anc + " SELECT src AS s, dst AS t FROM c WHERE dst LIKE 'order:%'")(region_orders)
SUCC = on("sequence", ", c AS (SELECT src, dst FROM sequence UNION SELECT c.src, t.dst FROM c JOIN sequence t ON c.dst = t.src) SELECT src AS s, dst AS t FROM c")
entry("w13_successors", SUCC)(lambda spark, sf: ways.doubling(graph(spark, sf, "sequence")))
entry("m46_doubling", SUCC)(lambda spark, sf: ways.doubling(graph(spark, sf, "sequence")))
entry("b3_forest_closure", SUCC)(lambda spark, sf: baselines.forest_closure(graph(spark, sf, "sequence")))
entry("b4_acyclic_closure", on("contains", ", h AS (SELECT DISTINCT src, dst FROM contains), c AS (SELECT src, dst FROM h UNION SELECT c.src, t.dst FROM c JOIN h t ON c.dst = t.src) SELECT src AS s, dst AS t FROM c"))(
    lambda spark, sf: baselines.acyclic_closure(graph(spark, sf, "contains"))
)
USER = on("trail", f", {runs('trail', ONE, [1], 'usr')} SELECT DISTINCT s, t, v AS usr FROM runs")
text_query("w14_same_user", "trail", "match s -[?u+]-> t return s, t, ?u", ["s", "t", "usr"], USER)
BLIND = on("trail", f", {runs('trail', ONE, [1], simple=False)} SELECT s, t FROM runs")
text_query("w14_label_blind", "trail", "match s -[_+]-> t return s, t", ["s", "t"], BLIND)
entry("b2_closure_label_blind", BLIND)(lambda spark, sf: baselines.closure_operator(graph(spark, sf, "trail")))
entry("b2_closure_fixed_label", on("trade_top", f", {runs('trade_top', N, [1], simple=False)} SELECT s, t FROM runs"))(lambda spark, sf: baselines.closure_operator(graph(spark, sf, "trade_top"), "N"))
PLAIN = on("trade_plain", f", {runs('trade_plain', ONE, [1])}")
SHORT = PLAIN + " SELECT s, t, min(len(path)) - 1 AS hops FROM runs GROUP BY s, t"
entry("w15_shortest", SHORT)(lambda spark, sf: paths.shortest(graph(spark, sf, "trade_plain"), expr("<>+")).select("s", "t", "hops"))
entry("m95_shortest", SHORT)(QUERIES["w15_shortest"])
entry("m95_shortest_rounds", SHORT)(lambda spark, sf: ways.reach(_plain(spark, sf), compile_expr(expr("<>+")), []).where("s <> t").select("s", "t", (F.size("path") - 1).alias("hops")))
entry("m96_shortest_path", PLAIN + " SELECT s, t, array_to_string(min(path), '>') AS path FROM (SELECT *, min(len(path)) OVER (PARTITION BY s, t) AS n FROM runs) x WHERE len(path) = n GROUP BY s, t")(
    lambda spark, sf: paths.shortest(_plain(spark, sf), expr("<>+")).select("s", "t", F.array_join(F.col("path").cast("array<string>"), ">").alias("path"))
)
#: Vectors of zeros only, or with a component that isn't finite, take no part.
_near = """WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings WHERE len(list_filter(embedding, lambda z: z IS NULL OR NOT isfinite(z))) = 0 AND len(list_filter(embedding, lambda z: z <> 0)) > 0),
c AS (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_cosine_similarity(a.x, b.x), 9) AS c FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.x) = len(b.x)),
e AS (SELECT src, dst FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY c DESC, dst) AS rn FROM c) WHERE rn <= 2),
h AS (SELECT dst AS t, 1 AS n FROM e WHERE src = 0 UNION SELECT e.dst, n + 1 FROM h JOIN e ON e.src = h.t WHERE n < (SELECT least(count(*), 100) FROM v))
SELECT 0::BIGINT AS s, t, min(n) AS hops FROM h WHERE t <> 0 GROUP BY t"""
entry("w15_shortest_knn", _near)(lambda spark, sf: paths.shortest(graph(spark, sf, "knn"), expr("_+"), 0).select("s", "t", "hops"))
entry("m97_count_paths", PLAIN + " SELECT s, t, count(*) AS n_paths FROM runs GROUP BY s, t")(lambda spark, sf: paths.count_paths(_plain(spark, sf), expr("<>+")))
entry("m98_list_paths_most3", PLAIN + " SELECT array_to_string(path, '>') AS path FROM runs WHERE len(path) <= 4")(
    lambda spark, sf: paths.list_paths(_plain(spark, sf), expr("<>+"), most=3).select(F.array_join(F.col("nodes").cast("array<string>"), ">").alias("path"))
)
entry("m99_path_aggregate_most3", on("trade_top", """, p AS (SELECT src AS s, dst AS t, [src, dst] AS path, (flag = 'N')::INT AS n FROM trade_top WHERE src <> dst
UNION ALL SELECT p.s, e.dst, list_append(path, e.dst), n + (flag = 'N')::INT FROM p JOIN trade_top e ON e.src = p.t WHERE NOT list_contains(path, e.dst) AND len(path) < 4) SELECT s, t, sum(n)::BIGINT AS n_of_n FROM p GROUP BY s, t"""))(
    lambda spark, sf: paths.path_aggregate(graph(spark, sf, "trade_top"), expr("_+"), F.size(F.filter("labels", lambda x: x["flag"] == "N")), F.sum, "n_of_n", most=3)
)
entry("m98_list_paths", PLAIN + " SELECT array_to_string(path, '>') AS path FROM runs")(
    lambda spark, sf: paths.list_paths(_plain(spark, sf), expr("<>+")).select(F.array_join(F.col("nodes").cast("array<string>"), ">").alias("path"))
)
entry("m99_path_aggregate", ORACLES["m99_path_aggregate_most3"].replace(" AND len(path) < 4", ""))(
    lambda spark, sf: paths.path_aggregate(graph(spark, sf, "trade_top"), expr("_+"), F.size(F.filter("labels", lambda x: x["flag"] == "N")), F.sum, "n_of_n")
)
text_query("w16_plain_closure", "trade_plain", "match s -[<>+]-> t return s, t", ["s", "t"], PLAIN + " SELECT DISTINCT s, t FROM runs")
text_query("w17_tuple_labels", "shelf", "match s -[<?l, 1, _>+]-> t return s, t, ?l", ["s", "t", "l"], on("shelf", f", {runs('shelf', [(0, 1, 'quality = 1'), (1, 1, 'quality = 1')], [1], 'lang')} SELECT DISTINCT s, t, v AS l FROM runs"))


def acyclic_agree(spark: SparkSession, sf: str) -> DataFrame:
    """Numbers of pairs by walks and by enumerated simple paths, and of pairs in which they differ."""
    g = ways.written(graph(spark, sf, "timed"))
    a, b = flat_ends(ways.evaluate(g, expr("_+"), semantics="walk")), flat_ends(ways.evaluate(g, expr("_+"), how="enumerate"))
    return a.agg(F.count("*").alias("n_walk")).crossJoin(b.agg(F.count("*").alias("n_simple"))).crossJoin(a.subtract(b).union(b.subtract(a)).agg(F.count("*").alias("n_differ")))


entry("w18_acyclic_agree", f"SELECT count(*) AS n_walk, count(*) AS n_simple, 0::BIGINT AS n_differ FROM ({TIMED})")(acyclic_agree)


def contains_agree(spark: SparkSession, sf: str) -> DataFrame:
    """The same over all of ``contains``, where nothing declares the graph acyclic: layer by layer, where peeling ends, else in rounds."""
    df = graph(spark, sf, "contains").df
    if (found := layers.agreement(ways.relevant(EdgeTable(df, ("kind",), True), expr("_+"))[0].df)) is not None:
        return found
    a, b = (ways.evaluate(EdgeTable(df, ("kind",), True), expr("_+"), semantics=m, how=how) for m, how in (("walk", "rounds"), ("simple", "enumerate")))
    return a.agg(F.count("*").alias("n_walk")).crossJoin(b.agg(F.count("*").alias("n_simple"))).crossJoin(a.subtract(b).union(b.subtract(a)).agg(F.count("*").alias("n_differ")))


entry("w18_acyclic_agree_contains", f"SELECT count(*) AS n_walk, count(*) AS n_simple, 0::BIGINT AS n_differ FROM ({ORACLES['b4_acyclic_closure']})")(contains_agree)
entry("w19_redundant", on("trade_top", f", {runs('trade_top', N, [1])} SELECT DISTINCT s, t FROM runs"))(
    lambda spark, sf: answer(PatternSet((drop_redundant(parse("match s -['N'+]-> t, s -[('N' | 'R')+]-> t, s -['N'+]-> t return s, t").patterns[0]),)), graph(spark, sf, "trade_top"), ["s", "t"])
)
text_query("w21_free_variable", "trade_top", "match s -[?y | 'N']-> t return s, t, ?y", ["s", "t", "y"],
    on("trade_top", "SELECT src AS s, dst AS t, flag AS y FROM trade_top WHERE src <> dst UNION SELECT a.src, a.dst, d.flag FROM trade_top a, (SELECT DISTINCT flag FROM trade_top) d WHERE a.flag = 'N' AND a.src <> a.dst"))
text_query("w22_even_closure", "trade_top", "match s -[('R' / 'R')+]-> t return s, t", ["s", "t"], on("trade_top", f", {runs('trade_top', RR, [2])} SELECT DISTINCT s, t FROM runs"))
entry("w22_even_walk", on("trade_top", f", {runs('trade_top', RR, [2], simple=False)} SELECT s, t FROM runs"))(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("('R' / 'R')+"), semantics="walk"))
EVEN = [(0, 1, "true"), (1, 2, "true"), (2, 1, "true")]
text_query("w22_even_trail", "trail", "match s -[(?u / ?u)+]-> t return s, t, ?u", ["s", "t", "usr"], on("trail", f", {runs('trail', EVEN, [2], 'usr')} SELECT DISTINCT s, t, v AS usr FROM runs"))
text_query("w23_seeded_basket", "basket", "match 0 -['N'+]-> t return t", ["t"], on("basket", f", {runs('basket', N, [1], start='src = 0', simple=False)} SELECT t FROM runs"))
text_query("w24_quotes", "quotes", "match d -[?l]-> i return d, i, ?l", ["d", "i", "l"], on("quotes", "SELECT src AS d, dst AS i, lang AS l FROM quotes"))
entry("w24_turns", on("turns", "SELECT a.conv, a.turn, c.nxt AS last FROM turns a JOIN turns c ON a.conv = c.conv AND a.nxt = c.turn WHERE a.nxt IS NOT NULL AND c.nxt IS NOT NULL AND a.role = 'user' AND c.role = 'assistant'"))(
    lambda spark, sf: answer(parse("match a -['user' / 'assistant']-> c return a, c"), graph(spark, sf, "turns"), ["a", "c"]).select("a.conv", "a.turn", F.col("c.turn").alias("last"))
)

# ---- variants and methods
entry("m05_graph_union", on("trade_top", "SELECT * FROM trade_top WHERE flag = 'N' UNION SELECT * FROM trade_top WHERE flag = 'R'"))(
    lambda spark, sf: graph_union(*(graph(spark, sf, "trade_top").where(F.col("flag") == f) for f in "NR")).df
)
SIMPLE_NR = ORACLES["w09_simple_pairs"]
for _how, _id in (("enumerate", "m44_simple_paths"), ("certify", "m45_certify"), ("local", "m45_local")):
    entry(_id, SIMPLE_NR)(lambda spark, sf, how=_how: ways.evaluate(graph(spark, sf, "trade_top"), expr("('N' / 'R')+"), how=how))
entry("m43_reach_rounds", WALK_NR)(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("('N' / 'R')+"), semantics="walk", how="rounds"))
entry("m27_reverse", on("trade_top", f", {runs('trade_top', NR, [2])} SELECT DISTINCT s FROM runs WHERE t = 19"))(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("('N' / 'R')+"), target=19).select("s"))
entry("m47_bound_label", on("trade_top", f", {runs('trade_top', ONE, [1], 'flag')} SELECT DISTINCT s, t, v AS flag FROM runs"))(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("?l+"), how="certify").withColumnRenamed("e_l", "flag"))
text_query("m48_wildcard_closure", "trade_top", "match s -[_+]-> t return s, t", ["s", "t"], PLAIN + " SELECT DISTINCT s, t FROM runs")
entry("m41_chain", on("trade_top", "SELECT DISTINCT a.src AS s, b.dst AS t FROM trade_top a JOIN trade_top b ON a.dst = b.src WHERE a.flag = 'N' AND b.flag = 'R' AND a.src <> a.dst AND b.src <> b.dst AND a.src <> b.dst"))(
    lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("'N' / 'R'"), how="chain")
)
entry("m42_bounded_automaton", ORACLES["m41_chain"])(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("'N' / 'R'"), how="certify"))
text_query("m14_repeat", "trade_plain", "match s -[<>{1,3}]-> t return s, t", ["s", "t"], PLAIN + " SELECT DISTINCT s, t FROM runs WHERE len(path) <= 4")
text_query("m50_loops_edge", "trade_top", "match x -['N' | 'R']-> x return x", ["x"], on("trade_top", "SELECT DISTINCT src AS x FROM trade_top WHERE src = dst AND flag IN ('N', 'R')"))
entry("m50_loops_cycle", PLAIN + ", e AS (SELECT * FROM trade_plain) SELECT DISTINCT s AS x FROM (SELECT r.s FROM runs r JOIN e ON e.src = r.t AND e.dst = r.s UNION SELECT src FROM e WHERE src = dst)")(
    lambda spark, sf: ways.loops(_plain(spark, sf), expr("<>+"), "cycle").select(F.col("s").alias("x"))
)


def trip_graph(spark: SparkSession, sf: str) -> DataFrame:
    first = spark.read.parquet(f"{sf}/events.parquet").agg(F.min("user_id")).first()[0]
    return answer_graph(round_trip_query(first), graph(spark, sf, "trail"))


GRAPH = ROUND_TRIP.replace("SELECT y, z, v AS w FROM", "SELECT * FROM (SELECT y, z, v AS w, 'dashed' AS kind FROM", 1).replace("UNION SELECT y, z, u FROM o, b, u WHERE y = z", "UNION ALL SELECT y, z, u, 'solid' FROM o, b, u WHERE y = z)")
TRIP_EDGES = f"""WITH bind AS ({GRAPH}), k AS (SELECT min(user_id)::VARCHAR AS u FROM events)
SELECT 'click' AS src, y AS dst, u AS label, 'solid' AS kind FROM bind, k UNION SELECT z, 'click', u, 'solid' FROM bind, k UNION SELECT y, z, w::VARCHAR || '+', 'dashed' FROM bind WHERE kind = 'dashed'"""
entry("m62_answer_graph", TRIP_EDGES)(trip_graph)
entry("c10_graph_size", f"SELECT (SELECT count(*) FROM (SELECT src FROM ({TRIP_EDGES}) UNION SELECT dst FROM ({TRIP_EDGES}))) AS n_nodes, (SELECT count(*) FROM ({TRIP_EDGES})) AS n_edges")(lambda spark, sf: measures.graph_size(trip_graph(spark, sf)))
entry("m64_two_stage", f"SELECT m::VARCHAR AS m, x::VARCHAR AS x, y FROM ({_two_sql})")(lambda spark, sf: answer_via_graph(parse(TWO), graph(spark, sf, "trade_top"), ["m", "x", "y"]))
text_query("m66_parallel_distinct", "trade_top", "match s -['N'+]-> t, s -['N'+]-> t return s, t", ["s", "t"], on("trade_top", f", {runs('trade_top', N, [1])} SELECT s, t FROM runs GROUP BY s, t HAVING count(*) >= 2"), parallel="distinct")
NR_PROGRAM = rules.Program(
    (
        rules.Rule(rules.Atom("S", (Var("x"), Var("y"))), (rules.Atom("R", (Var("x"), Var("z"), rules.Const("N"))), rules.Atom("R", (Var("z"), Var("y"), rules.Const("R"))))),
        rules.Rule(rules.Atom("S", (Var("x"), Var("y"))), (rules.Atom("S", (Var("x"), Var("z"))), rules.Atom("S", (Var("z"), Var("y"))))),
    ),
    "S",
    ("s", "t"),
)
_nr2 = "b AS (SELECT DISTINCT a.src AS s, c.dst AS t FROM trade_top a JOIN trade_top c ON a.dst = c.src WHERE a.flag = 'N' AND c.flag = 'R'{w}), r AS (SELECT * FROM b UNION SELECT r.s, b.t FROM r JOIN b ON r.t = b.s{v}) SELECT s, t FROM r"
entry("m71_rules", on("trade_top", ", " + _nr2.format(w="", v="")))(lambda spark, sf: rules.evaluate(NR_PROGRAM, graph(spark, sf, "trade_top")))
RULES_NR = on("trade_top", ", " + _nr2.format(w=" AND a.src <> a.dst AND c.src <> c.dst AND a.src <> c.dst", v=" WHERE r.s <> b.t"))
NR_TEXT = "match s -[('N' / 'R')+]-> t return s, t"
entry("m72_translated", RULES_NR)(lambda spark, sf: rules.evaluate(rules.to_program(parse(NR_TEXT), ("s", "t")), graph(spark, sf, "trade_top")).distinct())
CONJ = rules.conjunctive([("?x", "?y", "_"), ("?y", "?z", "_"), ("?x", "?z", "_")], ("?x", "?y", "?z"))
_contracted_sql = on("trade_top", _tri.format(g="trade_top"))
entry("m76_from_rules", _contracted_sql)(lambda spark, sf: answer(rules.contracted(rules.from_program(CONJ)), graph(spark, sf, "trade_top"), ["x", "y", "z"]))
entry("m78_single_join", _contracted_sql)(lambda spark, sf: answer(rules.from_program(CONJ), graph(spark, sf, "trade_top"), ["x", "y", "z"], injective=False))
entry("b7_conjunctive", _contracted_sql)(lambda spark, sf: rules.evaluate(CONJ, graph(spark, sf, "trade_top")).distinct().toDF("x", "y", "z"))
entry("m82_timed_program", TIMED)(lambda spark, sf: timed_program(spark, sf))


def timed_program(spark: SparkSession, sf: str) -> DataFrame:
    """Recursion over two pairs of columns as rules on the five-column relation."""
    flat = query(spark, sf, SQL["timed"][1])
    g = EdgeTable(flat.select(F.col("a").alias("src"), F.col("b").alias("dst"), "dep", "arr", "flag"), ("dep", "arr", "flag"), True)
    v = {n: Var(n) for n in ("x", "y", "z", "d", "e", "f")}
    t = lambda *a: rules.Atom("T", tuple(v[k] for k in a))
    r = lambda *a: rules.Atom("R", (*(v[k] for k in a), rules.Wild()))
    p = rules.Program((rules.Rule(t("x", "d", "y", "e"), (r("x", "y", "d", "e"),)), rules.Rule(t("x", "d", "z", "f"), (t("x", "d", "y", "e"), r("y", "z", "e", "f")))), "T", ("a", "dep", "b", "arr"))
    return rules.evaluate(p, g)


# ---- baselines
entry("b1_bounded_depth3", on("trade_top", f", {runs('trade_top', N, [1])} SELECT DISTINCT s, t FROM runs WHERE len(path) <= 4"))(lambda spark, sf: baselines.algebra_bounded(graph(spark, sf, "trade_top"), hop("N"), 3))
entry("b5_path_info", PLAIN + " SELECT s, t, count(*) AS n_paths, min(len(path)) - 1 AS shortest, max(len(path)) - 1 AS longest FROM runs GROUP BY s, t")(lambda spark, sf: baselines.path_info_closure(_plain(spark, sf)))
entry("b6_program_walks", RULES_NR)(QUERIES["m72_translated"])
entry("b8_visited_list", SIMPLE_NR)(lambda spark, sf: baselines.visited_list(graph(spark, sf, "trade_top"), expr("('N' / 'R')+")))


# ---- measures
def _both(spark: SparkSession, sf: str, translated=QUERIES["m72_translated"]) -> tuple[DataFrame, DataFrame]:
    g = graph(spark, sf, "trade_top")
    return translated(spark, sf), ways.evaluate(g, expr("('N' / 'R')+"))


_ab = f"a AS ({RULES_NR}), b AS ({SIMPLE_NR})"
entry("c1_exact", f"WITH {_ab} SELECT NOT EXISTS (FROM (FROM a EXCEPT FROM b)) AND NOT EXISTS (FROM (FROM b EXCEPT FROM a)) AS exact")(lambda spark, sf: spark.createDataFrame([(measures.exact(*_both(spark, sf)),)], "exact boolean"))
entry("c2_extra_pairs", f"WITH {_ab} SELECT s, t, 'extra' AS side FROM (FROM a EXCEPT FROM b) UNION ALL SELECT s, t, 'missing' FROM (FROM b EXCEPT FROM a)")(lambda spark, sf: rules.compare(parse(NR_TEXT), graph(spark, sf, "trade_top"), ["s", "t"]))
entry("c2_precision", f"WITH {_ab}, n AS (SELECT (SELECT count(*) FROM a) AS n_answers, (SELECT count(*) FROM (FROM a EXCEPT FROM b)) AS n_extra) SELECT *, CASE WHEN n_answers > 0 THEN round((n_answers - n_extra)::DOUBLE / n_answers, 6) ELSE 1.0 END AS precision FROM n")(lambda spark, sf: measures.extra(*_both(spark, sf)))
# two hops of one label: walks that no simple path matches give the translated rules extra rows
EVEN_TEXT = "match s -[('R' / 'R')+]-> t return s, t"
_rr = on("trade_top", ", " + _nr2.format(w=" AND c.flag = 'R' AND a.src <> a.dst AND c.src <> c.dst AND a.src <> c.dst", v=" WHERE r.s <> b.t").replace("a.flag = 'N'", "a.flag = 'R'"))
_eab = f"a AS ({_rr}), b AS ({ORACLES['w22_even_closure']})"
entry("m72_translated_even", _rr)(lambda spark, sf: rules.evaluate(rules.to_program(parse(EVEN_TEXT), ("s", "t")), graph(spark, sf, "trade_top")).distinct())
entry("c2_extra_pairs_even", f"WITH {_eab} SELECT s, t, 'extra' AS side FROM (FROM a EXCEPT FROM b) UNION ALL SELECT s, t, 'missing' FROM (FROM b EXCEPT FROM a)")(lambda spark, sf: rules.compare(parse(EVEN_TEXT), graph(spark, sf, "trade_top"), ["s", "t"]))
entry("c2_precision_even", ORACLES["c2_precision"].replace(_ab, _eab))(lambda spark, sf: measures.extra(QUERIES["m72_translated_even"](spark, sf), ways.evaluate(graph(spark, sf, "trade_top"), expr("('R' / 'R')+"))))
_ms = f"WITH t AS ({_contracted_sql}), a AS ({ORACLES['w10_triangles']}), n AS (SELECT (SELECT count(*) FROM t) AS n_truth, (SELECT count(*) FROM (FROM t EXCEPT FROM a)) AS n_missing) SELECT *, CASE WHEN n_truth > 0 THEN round((n_truth - n_missing)::DOUBLE / n_truth, 6) ELSE 1.0 END AS recall FROM n"
entry("c3_missing_rows", _ms)(lambda spark, sf, a=QUERIES["w10_triangles"], b=QUERIES["b7_conjunctive"]: measures.missing(a(spark, sf), b(spark, sf)))
def day_contractions(spark: SparkSession, sf: str) -> DataFrame:
    """Users' days by their number of different events, with the contractions of a pattern of so many nodes."""
    days = table(spark, sf, "events").where("event_type IS NOT NULL").groupBy("user_id", F.to_date("ts")).agg(F.countDistinct("event_type").alias("n"))
    found = F.udf(measures.contractions, "struct<partitions: long, power: long>")
    return days.groupBy("n").agg(F.count("*").alias("days")).withColumn("c", found("n")).select("n", "days", "c.partitions", "c.power")


# the last number of a row of the triangle counts the partitions
entry("c4_contractions", """WITH RECURSIVE triangle AS (SELECT 1::BIGINT AS n, [1::BIGINT] AS r UNION ALL SELECT n + 1, list_concat([r[len(r)]], list_transform(range(1, len(r) + 1), lambda i: (r[len(r)] + list_sum(r[1:i]))::BIGINT)) FROM triangle WHERE n < (SELECT count(DISTINCT event_type) FROM events)),
d AS (SELECT user_id, ts::DATE AS day, count(DISTINCT event_type) AS n FROM events WHERE event_type IS NOT NULL GROUP BY user_id, ts::DATE)
SELECT n, count(*) AS days, any_value(r[len(r)]) AS partitions, (2 ** n)::BIGINT AS power FROM d JOIN triangle USING (n) GROUP BY n""")(day_contractions)
entry("c6_nonsimple", on("trade_plain", ", w AS (SELECT [src, dst] AS p FROM trade_plain UNION ALL SELECT list_append(p, dst) FROM w JOIN trade_plain e ON e.src = p[len(p)] WHERE len(p) < 5) SELECT count(*) AS n_walks, count(*) FILTER (len(list_distinct(p)) < len(p)) AS n_nonsimple FROM w"))(
    lambda spark, sf: measures.nonsimple(_plain(spark, sf), 4)
)


def redundant_edges(spark: SparkSession, sf: str) -> DataFrame:
    """Edges of three patterns before and after the redundant ones go, for every two labels that the table holds."""
    flags = sorted(r[0] for r in table(spark, sf, "lineitem").where("l_returnflag IS NOT NULL").select("l_returnflag").distinct().collect())
    texts = ["match s -['{a}'+]-> t, s -['{a}'+]-> t return s, t", "match s -['{a}'+]-> t, s -[('{a}' | '{b}')+]-> t return s, t", "match s -['{a}']-> t, s -['{b}']-> t return s, t"]
    found = [(a, b, i, parse(x.format(a=a, b=b)).patterns[0]) for a in flags for b in flags for i, x in enumerate(texts)]
    return spark.createDataFrame([(a, b, i, *measures.redundant(p, drop_redundant(p))) for a, b, i, p in found], "a string, b string, query int, before int, after int")


entry("c7_redundant", "WITH f AS (SELECT DISTINCT l_returnflag AS flag FROM lineitem WHERE l_returnflag IS NOT NULL) SELECT x.flag AS a, y.flag AS b, query, before, CASE WHEN query = 2 AND x.flag <> y.flag THEN 2 ELSE 1 END AS after FROM f x, f y, (VALUES (0, 2), (1, 2), (2, 2)) AS v(query, before)")(redundant_edges)
entry("c8_timing")(
    lambda spark, sf: spark.createDataFrame(sorted(measures.timing({how: lambda how=how: ways.evaluate(graph(spark, sf, "trade_top"), expr("('N' / 'R')+"), how=how) for how in ("local", "certify", "enumerate")} | {"visited_list": lambda: QUERIES["b8_visited_list"](spark, sf)}).items()), "way string, seconds double")
)


def run_measures(spark: SparkSession, sf: str) -> DataFrame:
    """Rounds, frontier rows, pairs left to enumerate and bytes shuffled of one certified closure."""
    run = measures.measured(spark, lambda: ways.evaluate(graph(spark, sf, "trade_top"), expr("('R' / 'R')+"), how="certify"))
    return spark.createDataFrame([(run.rounds, run.frontier_rows, run.residual_pairs, run.shuffle_bytes)], "rounds long, frontier_rows long, residual_pairs long, shuffle_bytes long")


def walk_rounds(spark: SparkSession, sf: str) -> DataFrame:
    run = measures.measured(spark, lambda: ways.evaluate(graph(spark, sf, "trade_top"), expr("('N' / 'R')+"), semantics="walk", how="rounds"))
    return spark.createDataFrame([(run.rounds, run.frontier_rows)], "rounds long, frontier_rows long")


entry("c9_run_measures")(run_measures)
_moves = " UNION ALL ".join(f"SELECT src, dst, {p} AS p, {q} AS q FROM trade_top WHERE src <> dst AND {c}" for p, q, c in NR)
entry("c9_walk_rounds", on("trade_top", f""", m AS ({_moves}), h AS (SELECT src AS s, dst AS t, q, 1 AS n FROM m WHERE p = 0
 UNION SELECT h.s, m.dst, m.q, h.n + 1 FROM h JOIN m ON m.src = h.t AND m.p = h.q WHERE h.n < (SELECT 2 * count(*) FROM nation)),
l AS (SELECT s, t, q, min(n) AS n FROM h GROUP BY s, t, q) SELECT coalesce(max(n), 0)::BIGINT AS rounds, count(*) AS frontier_rows FROM l"""))(walk_rounds)
_mutual = ", c AS (SELECT src, dst FROM trade_plain UNION SELECT c.src, t.dst FROM c JOIN trade_plain t ON c.dst = t.src)"
entry("m90_acyclic", f"SELECT * FROM (VALUES ('timed', true)) AS v(g, acyclic) UNION ALL SELECT 'trade_plain', NOT EXISTS (FROM ({on('trade_plain', _mutual + ' SELECT src FROM c WHERE src = dst')}))")(
    lambda spark, sf: spark.createDataFrame([(n, graphs.core(graph(spark, sf, n).df).isEmpty()) for n in ("timed", "trade_plain")], "g string, acyclic boolean")
)


def translations(spark: SparkSession, sf: str) -> DataFrame:
    """Whether programs surely have the answers of their queries on all of the trade graph, whose cycles are looked for."""
    g = graph(spark, sf, "trade_full")
    acyclic = graphs.is_acyclic(g)
    kinds = (("closure of one hop", TWO), ("closure of a sequence", NR_TEXT), ("no closure", TRIANGLE))
    return spark.createDataFrame([(n, rules.translation_exact(parse(t), g, acyclic)[0]) for n, t in kinds], "query string, exact string")


entry("m73_translation_exact", on("trade_full", _mutual.replace("trade_plain", "trade_full") + " SELECT query, CASE WHEN query = 'closure of a sequence' AND EXISTS (FROM c WHERE src = dst) THEN 'unknown' ELSE 'yes' END AS exact FROM (VALUES ('closure of one hop'), ('closure of a sequence'), ('no closure')) AS v(query)"))(translations)
entry("m91_components", on("trade_plain", _mutual + " SELECT a.src AS node, min(a.dst) AS component FROM (SELECT x.src, x.dst FROM c x JOIN c y ON x.src = y.dst AND x.dst = y.src UNION SELECT src, src FROM c) a WHERE EXISTS (SELECT 1 FROM c x JOIN c y ON x.src = y.dst AND x.dst = y.src WHERE x.src = a.src AND x.dst <> a.src) GROUP BY a.src"))(
    lambda spark, sf: graphs.components_strong(_plain(spark, sf))
)


# ---- operators around the methods
def table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


entry("o_scan_edges", "SELECT n_nationkey AS src, n_regionkey AS dst FROM nation")(lambda spark, sf: io.read_edges(spark, f"{sf}/nation.parquet", "n_nationkey", "n_regionkey").df)
entry("o_sql_source", on("trade_top", "SELECT src, dst, flag FROM trade_top WHERE flag = 'A'"))(lambda spark, sf: EdgeTable.from_sql(spark, "SELECT src, dst, flag FROM {g} WHERE flag = 'A'", ("flag",), g=graph(spark, sf, "trade_top").df).df)
entry("o_project", on("trail", "SELECT DISTINCT src, dst FROM trail"))(lambda spark, sf: graph(spark, sf, "trail").df.select("src", "dst").distinct())
entry("o_label_filter", on("basket", "SELECT src, dst, flag FROM basket WHERE flag IN ('A', 'N') AND src <> dst"))(lambda spark, sf: graph(spark, sf, "basket").df.where(F.col("flag").isin("A", "N") & (F.col("src") != F.col("dst"))))
entry("o_timed_edges", duck(SQL["timed"][1]))(lambda spark, sf: query(spark, sf, SQL["timed"][1]))
_hop2 = "SELECT DISTINCT a.src AS s, b.dst AS t FROM trade_top a JOIN trade_top b ON a.dst = b.src"


def two_hop(spark: SparkSession, sf: str, hint: str | None = None) -> DataFrame:
    g = graph(spark, sf, "trade_top").df
    b = g.select(F.col("src").alias("m"), F.col("dst").alias("t"))
    return g.select(F.col("src").alias("s"), F.col("dst").alias("m")).join(b.hint(hint) if hint else b, "m").select("s", "t").distinct()


entry("o_two_hop", on("trade_top", _hop2))(two_hop)
for _hint in ("merge", "shuffle_hash"):
    entry(f"o_two_hop_{_hint}", on("trade_top", _hop2))(lambda spark, sf, h=_hint: two_hop(spark, sf, h))
entry("o_two_hop_distinct", on("trade_top", _hop2 + " WHERE a.src <> a.dst AND b.src <> b.dst AND a.src <> b.dst"))(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("_ / _"), how="chain"))
entry("o_has_out_edge", on("basket", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT src FROM basket)"))(lambda spark, sf: table(spark, sf, "part").join(graph(spark, sf, "basket").df.withColumnRenamed("src", "p_partkey"), "p_partkey", "left_semi").select("p_partkey"))
entry("o_sink_nodes", on("sequence", "SELECT DISTINCT dst AS node FROM sequence WHERE dst NOT IN (SELECT src FROM sequence)"))(lambda spark, sf: (lambda e: e.select(F.col("dst").alias("node")).join(e.select(F.col("src").alias("node")), "node", "left_anti").distinct())(graph(spark, sf, "sequence").df))
entry("o_docs_left_labels", "SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l USING (doc_id)")(lambda spark, sf: table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels"), "doc_id", "left").select("doc_id", "quality"))
entry("o_docs_full_labels", "SELECT d.doc_id, l.doc_id AS label_id FROM documents d FULL JOIN (SELECT doc_id FROM labels WHERE toxic = 1) l ON d.doc_id = l.doc_id")(
    lambda spark, sf: (lambda d, n: d.join(n, d.doc_id == n.label_id, "full").select("doc_id", "label_id"))(table(spark, sf, "documents").select("doc_id"), table(spark, sf, "labels").where("toxic = 1").select(F.col("doc_id").alias("label_id")))
)


def overlapping_legs(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs of legs from one nation that overlap in time: joined on months that both touch, kept in the first of them."""
    legs = query(spark, sf, SQL["timed"][1]).select("a", "dep", "b", "arr").distinct()
    months = F.explode(F.sequence(F.date_trunc("month", "dep"), F.date_trunc("month", "arr"), F.expr("INTERVAL 1 MONTH"))).alias("m")
    x, y = legs.select("*", months), legs.select("a", F.col("dep").alias("dep2"), F.col("b").alias("b2"), F.col("arr").alias("arr2")).withColumn("m", F.explode(F.sequence(F.date_trunc("month", "dep2"), F.date_trunc("month", "arr2"), F.expr("INTERVAL 1 MONTH"))))
    hit = x.join(y, ["a", "m"]).where("dep2 < arr AND dep < arr2 AND (dep < dep2 OR dep = dep2 AND (arr < arr2 OR arr = arr2 AND b < b2))")
    return hit.where(F.col("m") == F.date_trunc("month", F.greatest("dep", "dep2"))).select("a", "dep", "arr", "b", "dep2", "arr2", "b2")


entry("o_overlapping_legs", on("timed", ", l AS (SELECT DISTINCT a, dep, b, arr FROM timed) SELECT x.a, x.dep, x.arr, x.b, y.dep AS dep2, y.arr AS arr2, y.b AS b2 FROM l x JOIN l y ON x.a = y.a AND y.dep < x.arr AND x.dep < y.arr AND (x.dep < y.dep OR x.dep = y.dep AND (x.arr < y.arr OR x.arr = y.arr AND x.b < y.b))"))(overlapping_legs)


def next_departure(spark: SparkSession, sf: str) -> DataFrame:
    """As-of join: the first departure from a leg's head at or after its arrival. Ordered windows, no pairs."""
    legs = query(spark, sf, SQL["timed"][1]).select("a", "dep", "b", "arr").distinct()
    both = legs.select(F.col("b").alias("place"), F.col("arr").alias("at"), F.lit(None).cast("timestamp_ntz").alias("dep"), F.struct("a", "dep", "b", "arr").alias("leg")).unionByName(
        legs.select(F.col("a").alias("place"), F.col("dep").alias("at"), "dep", F.lit(None).cast(legs.select(F.struct("a", "dep", "b", "arr").alias("x")).schema["x"].dataType).alias("leg"))
    )
    # within a place's month first, so that a place with many legs has many tasks; else the first departure of a later month
    both = both.withColumn("month", F.date_trunc("month", "at"))
    w = Window.partitionBy("place", "month").orderBy("at").rangeBetween(Window.currentRow, Window.unboundedFollowing)
    later = Window.partitionBy("place").orderBy("month").rowsBetween(1, Window.unboundedFollowing)
    months = both.groupBy("place", "month").agg(F.min("dep").alias("least")).select("place", "month", F.min("least").over(later).alias("later"))
    found = both.withColumn("own", F.min("dep").over(w)).where("leg IS NOT NULL").join(months, ["place", "month"])
    return found.select("leg.a", "leg.dep", "leg.b", "leg.arr", F.coalesce("own", "later").alias("nxt"))


entry("o_next_departure", on("timed", ", l AS (SELECT DISTINCT a, dep, b, arr FROM timed) SELECT x.*, (SELECT min(dep) FROM l y WHERE y.a = x.b AND y.dep >= x.arr) AS nxt FROM l x"))(next_departure)
entry("o_out_degree", on("basket", "SELECT src, count(*) AS n FROM basket GROUP BY src"))(lambda spark, sf: graph(spark, sf, "basket").df.groupBy("src").agg(F.count("*").alias("n")))
entry("o_distinct_targets", on("basket", "SELECT flag, count(DISTINCT dst) AS n FROM basket GROUP BY flag"))(lambda spark, sf: graph(spark, sf, "basket").df.groupBy("flag").agg(F.countDistinct("dst").alias("n")))
_roll = "SELECT n_regionkey AS region, src, flag, count(*) AS n FROM trade_top JOIN nation ON src = n_nationkey GROUP BY {k}(n_regionkey, src, flag)"
for _kind in ("rollup", "cube"):
    entry(f"o_trade_{_kind}", on("trade_top", _roll.format(k=_kind)))(
        lambda spark, sf, k=_kind: getattr(graph(spark, sf, "trade_top").df.join(table(spark, sf, "nation").select(F.col("n_nationkey").alias("src"), F.col("n_regionkey").alias("region")), "src").select("region", "src", "flag"), k)("region", "src", "flag").agg(F.count("*").alias("n"))
    )
entry("o_grouping_sets", on("trade_top", "SELECT src, flag, count(*) AS n FROM trade_top GROUP BY GROUPING SETS ((src), (flag), ())"))(lambda spark, sf: spark.sql("SELECT src, flag, count(*) AS n FROM {g} GROUP BY GROUPING SETS ((src), (flag), ())", g=graph(spark, sf, "trade_top").df))
entry("o_reach_estimate")(lambda spark, sf: ways.evaluate(graph(spark, sf, "trade_top"), expr("_+")).groupBy("s").agg(F.approx_count_distinct("t").alias("n")))
entry("o_top_edges", "SELECT src, dst, flag, priority, n, rn FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY n DESC, dst, flag, priority) AS rn FROM (" + duck(SQL["trade"][1]) + ") y) x WHERE rn <= 3")(
    lambda spark, sf: graph(spark, sf, "trade").df.withColumn("rn", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("n"), "dst", "flag", "priority"))).where("rn <= 3")
)
entry("o_rank_edges", "SELECT src, dst, n, rank() OVER (PARTITION BY src ORDER BY n DESC) AS r, dense_rank() OVER (PARTITION BY src ORDER BY n DESC) AS d FROM (SELECT src, dst, sum(n)::BIGINT AS n FROM (" + duck(SQL["trade"][1]) + ") y GROUP BY src, dst) x")(
    lambda spark, sf: (lambda w: graph(spark, sf, "trade").df.groupBy("src", "dst").agg(F.sum("n").alias("n")).select("src", "dst", "n", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d")))(Window.partitionBy("src").orderBy(F.desc("n")))
)
entry("o_trail_edges", on("trail", "SELECT * FROM trail"))(
    lambda spark, sf: table(spark, sf, "events").select(F.col("event_type").alias("src"), F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("dst"), F.col("user_id").alias("usr")).dropna(subset=["dst"]).distinct()
)
entry("o_running_edges", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS n, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS day FROM events")(
    lambda spark, sf: table(spark, sf, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("n"), F.expr("count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW)").alias("day"))
)
entry("o_top_hubs", on("basket", "SELECT src, count(*) AS n FROM basket GROUP BY src ORDER BY n DESC, src LIMIT 10"))(lambda spark, sf: graph(spark, sf, "basket").df.groupBy("src").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "src").limit(10))
for _op, _f in (("intersect", "intersect"), ("except", "subtract")):
    entry(f"o_ends_{_op}", on("basket", f"SELECT src AS node FROM basket {_op} SELECT dst FROM basket WHERE flag = 'A'"))(lambda spark, sf, f=_f: (lambda e: getattr(e.select(F.col("src").alias("node")), f)(e.where("flag = 'A'").select("dst")))(graph(spark, sf, "basket").df))
entry("o_ends_except_all", on("trade_top", "SELECT src AS node FROM trade_top EXCEPT ALL SELECT dst FROM trade_top"))(lambda spark, sf: (lambda e: e.select(F.col("src").alias("node")).exceptAll(e.select("dst")))(graph(spark, sf, "trade_top").df))
entry("o_nav_edges", NAV + " SELECT src, dst, lang FROM nav")(lambda spark, sf: graph(spark, sf, "nav").df)
entry("o_leg_days", on("timed", "SELECT DISTINCT a, b, datediff('day', dep, arr) AS days, date_trunc('month', dep)::VARCHAR AS m FROM timed"))(lambda spark, sf: query(spark, sf, SQL["timed"][1]).select("a", "b", F.datediff("arr", "dep").alias("days"), F.date_format(F.date_trunc("month", "dep"), "yyyy-MM-dd").alias("m")).distinct())
ORACLES["o_leg_days"] = on("timed", "SELECT DISTINCT a, b, datediff('day', dep, arr) AS days, strftime(date_trunc('month', dep), '%Y-%m-%d') AS m FROM timed")


def path_rows(spark: SparkSession, sf: str, most: int | None = 3) -> DataFrame:
    return paths.list_paths(_plain(spark, sf), expr("<>+"), most=most)


def path_arrays(rows: DataFrame) -> DataFrame:
    return rows.select(F.array_join(F.col("nodes").cast("array<string>"), ">").alias("path"), F.size(interior(F.col("nodes"))).alias("n_inner"), F.element_at("nodes", 1).alias("first"), F.element_at("nodes", -1).alias("last"), (F.size(F.array_intersect(interior(F.col("nodes")), F.array(F.lit(1), F.lit(2), F.lit(3)))) > 0).alias("touches"))


def edges_of_paths(rows: DataFrame) -> DataFrame:
    return rows.select(F.array_join(F.col("nodes").cast("array<string>"), ">").alias("path"), F.posexplode(path_edges(F.col("nodes"))).alias("at", "e")).select("path", "at", "e.src", "e.dst")


entry("o_path_arrays_most3", PLAIN + " SELECT array_to_string(path, '>') AS path, len(path) - 2 AS n_inner, path[1] AS first, path[len(path)] AS last, list_has_any(path[2:len(path) - 1], [1, 2, 3]) AS touches FROM runs WHERE len(path) <= 4")(
    lambda spark, sf: path_arrays(path_rows(spark, sf))
)
entry("o_path_edges_most3", PLAIN + " SELECT array_to_string(path, '>') AS path, i - 1 AS at, path[i] AS src, path[i + 1] AS dst FROM (SELECT path, unnest(range(1, len(path))) AS i FROM runs WHERE len(path) <= 4)")(
    lambda spark, sf: edges_of_paths(path_rows(spark, sf))
)
for _name, _f in (("o_path_arrays", path_arrays), ("o_path_edges", edges_of_paths)):
    entry(_name, ORACLES[f"{_name}_most3"].replace(" WHERE len(path) <= 4", ""))(lambda spark, sf, f=_f: f(path_rows(spark, sf, None)))
entry("o_event_props", "SELECT event_id, props->>'$.k' AS k FROM events")(lambda spark, sf: table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")))
entry("o_event_prop_maps", "SELECT event_id, len(json_keys(props)) AS n FROM events")(lambda spark, sf: table(spark, sf, "events").select("event_id", F.size(F.map_keys(F.from_json("props", T.MapType(T.StringType(), T.StringType())))).alias("n")))


def match_view(spark: SparkSession, sf: str) -> DataFrame:
    io.register("pg_trade_top", graph(spark, sf, "trade_top"))
    io.match_view("pg_trade_top", "match 2 -[_+]-> t return t", "pg_reached", ["t"])
    return spark.sql("SELECT t, n_name FROM pg_reached JOIN {n} ON t = n_nationkey", n=table(spark, sf, "nation"))


entry("o_match_view", on("trade_plain", f", {runs('trade_plain', ONE, [1], start='src = 2')} SELECT DISTINCT t, n_name FROM runs JOIN nation ON t = n_nationkey"))(match_view)
entry("o_recursive_cte_most4", on("trade_plain", f", {runs('trade_plain', ONE, [1], start='src = 2')} SELECT DISTINCT t FROM runs WHERE len(path) <= 5"))(
    lambda spark, sf: spark.sql(
        "WITH RECURSIVE r(t, path, n) AS (SELECT dst, array(src, dst), 1 FROM {g} WHERE src = 2 AND src <> dst UNION ALL SELECT e.dst, array_append(r.path, e.dst), r.n + 1 FROM r JOIN {g} e ON e.src = r.t WHERE NOT array_contains(r.path, e.dst) AND r.n < 4) SELECT DISTINCT t FROM r",
        g=_plain(spark, sf).df,
    )
)
entry("o_recursive_cte", on("trade_plain", f", {runs('trade_plain', ONE, [1], start='src = 2')} SELECT DISTINCT t FROM runs"))(
    lambda spark, sf: spark.sql(
        "WITH RECURSIVE r(t, path) AS (SELECT dst, array(src, dst) FROM {g} WHERE src = 2 AND src <> dst UNION ALL SELECT e.dst, array_append(r.path, e.dst) FROM r JOIN {g} e ON e.src = r.t WHERE NOT array_contains(r.path, e.dst)) SELECT DISTINCT t FROM r",
        g=_plain(spark, sf).df,
    )
)

# ---- the same queries on all edges of the trade graph: those that need no enumeration of simple paths, or certify most pairs
WHOLE = {"trade_top": "trade_full", "trade_plain": "trade_full_plain"}


def whole(name: str, sql: str | None = None) -> None:
    """Registers ``name`` on the whole graph: instead of the capped one where there is SQL for it, else as ``name``_full beside it."""
    capped = QUERIES[name]

    def run(spark: SparkSession, sf: str) -> DataFrame:
        token = INSTEAD.set(WHOLE)
        try:
            return capped(spark, sf)
        finally:
            INSTEAD.reset(token)

    entry(name if sql else f"{name}_full", sql)(run)


for _name in (
    "w01_edge_table_trade w03_alternation w03_split w04_same_first_last_trade w08_identity w09_walk_pairs w10_triangles w10_triangles_contracted w21_free_variable w22_even_walk m05_graph_union m41_chain "
    "m42_bounded_automaton m43_reach_rounds m50_loops_edge m71_rules m72_translated m76_from_rules m78_single_join m91_components b2_closure_fixed_label b7_conjunctive c3_missing_rows c6_nonsimple o_sql_source o_two_hop "
    "o_two_hop_merge o_two_hop_shuffle_hash o_two_hop_distinct o_trade_rollup o_trade_cube o_grouping_sets o_ends_except_all"
).split():
    whole(_name, ORACLES[_name].replace(duck(SQL["trade_top"][1]), duck(SQL["trade_full"][1])))
_walks = on("trade_full", f", {runs('trade_full', ONE, [1], simple=False)}")
for _name in ("w16_plain_closure", "m48_wildcard_closure"):
    whole(_name, _walks + " SELECT s, t FROM runs")
_hops = on("trade_full", ", h AS (SELECT src AS s, dst AS t, 1 AS n FROM trade_full WHERE src <> dst UNION SELECT s, dst, n + 1 FROM h JOIN trade_full ON src = t WHERE n < (SELECT count(*) FROM nation)) SELECT s, t, min(n) AS hops FROM h WHERE s <> t GROUP BY s, t")
for _name in ("w15_shortest", "m95_shortest_rounds"):
    whole(_name, _hops)
whole("w19_redundant", on("trade_full", f", {runs('trade_full', N, [1], simple=False)} SELECT s, t FROM runs"))
whole("m47_bound_label", on("trade_full", f", {runs('trade_full', ONE, [1], 'flag', simple=False)} SELECT s, t, v AS flag FROM runs"))
for _name in ("w06_two_closures", "w07_rules"):
    whole(_name, on("trade_full", f", {runs('trade_full', N, [1], start='src = 2', simple=False)}, {runs('trade_full', ONE, [1], 'flag', simple=False, name='tail')} SELECT DISTINCT a.t AS m, b.t AS x, b.v AS y FROM runs a JOIN tail b ON a.t = b.s WHERE b.t <> 2"))
_short = "SELECT a.src AS s, a.dst AS t FROM {e} a UNION SELECT a.src, b.dst FROM {e} a JOIN {e} b ON b.src = a.dst WHERE a.src <> b.dst UNION SELECT a.src, c.dst FROM {e} a JOIN {e} b ON b.src = a.dst JOIN {e} c ON c.src = b.dst WHERE a.src <> b.dst AND a.src <> c.dst AND a.dst <> c.dst"
whole("m14_repeat", on("trade_full", ", e AS (SELECT DISTINCT src, dst FROM trade_full WHERE src <> dst) " + _short.format(e="e")))
whole("b1_bounded_depth3", on("trade_full", ", e AS (SELECT src, dst FROM trade_full WHERE src <> dst AND flag = 'N') " + _short.format(e="e")))
# no SQL: it would list every simple path
for _name in ("w05_alt_closure", "w09_simple_pairs", "w22_even_closure", "m27_reverse", "m45_certify", "m45_local", "m96_shortest_path", "o_reach_estimate"):
    whole(_name)

# ---- the same rows by the form for graphs of any size: nothing is broadcast, searched in a task or listed on the driver


def in_rounds(name: str) -> None:
    """Registers ``name`` with the search against a broadcast graph turned off."""
    searched = QUERIES[name]

    def run(spark: SparkSession, sf: str) -> DataFrame:
        with local.at_most(-1):
            return searched(spark, sf)

    entry(f"{name}_rounds", ORACLES[name])(run)


for _name in (
    "w02_round_trip w05_alt_closure w06_two_closures w06_nav_closure w09_simple_pairs w14_same_user w15_shortest w17_tuple_labels w19_redundant w22_even_closure w22_even_trail w23_seeded_basket "
    "m47_bound_label m50_loops_cycle m62_answer_graph m66_parallel_distinct m97_count_paths m98_list_paths m99_path_aggregate b5_path_info b8_visited_list b9_disjoint_union w16_plain_closure"
).split():
    in_rounds(_name)
