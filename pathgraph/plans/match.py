"""Patterns and pattern sets: bindings, answer relation, answer graph."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathgraph.functions.iterate import cut
from pathgraph.model import EdgeTable
from pathgraph.plans import local
from pathgraph.plans.edges import bound, compile_expr, distinct_steps, evaluate, fixed, listed, loops, mandatory, relevant
from pathgraph.plans.rewrite import drop_redundant
from pathgraph.query import Alt, Const, Expr, Hop, Opt, Pattern, PatternSet, Plus, QueryError, Term, Var, analyze, hops, is_dashed, variables


def _value(x: Term) -> Column:
    return F.lit(x.value) if isinstance(x, Const) else F.col(f"n_{x.name}")


def expand_free(df: DataFrame, g: EdgeTable, name: str, at: set[int]) -> DataFrame:
    """Rows whose variable isn't bound, once for each value of its domain (of all components it stands in)."""
    values = reduce(lambda a, b: a.intersect(b), (g.domain(i) for i in sorted(at)))
    col = f"e_{name}"
    free = df.where(F.col(col).isNull()).drop(col).crossJoin(values.withColumnRenamed("value", col))
    return df.where(F.col(col).isNotNull()).unionByName(free).distinct()


def edge_relation(g: EdgeTable, p: Pattern, i: int, injective: bool, self_loops: str, how: str, known: DataFrame | None = None) -> DataFrame:
    """Relation of one pattern edge with columns n_<node variable> and e_<label variable>.

    A closure starts from, and is kept to, the ends that the bindings ``known`` so far have for its nodes.
    """
    u, e, v = p.edges[i]
    if u == v:
        df = loops(g, e, self_loops)
        if isinstance(u, Const):
            df = df.where(F.col("s") == F.lit(u.value))
    elif not injective and isinstance(e, Hop):  # ends may be equal
        b = bound(e, g.names)
        df = g.df.where(fixed(e, g.names)).select(F.col("src").alias("s"), F.col("dst").alias("t"), *(F.col(c).alias(f"e_{x}") for x, c in b.items())).distinct()
        for c, n in (("s", u), ("t", v)):
            if isinstance(n, Const):
                df = df.where(F.col(c) == F.lit(n.value))
    else:
        ends = []
        for x, c in ((u, "s"), (v, "t")):
            seeds = isinstance(x, Var) and known is not None and is_dashed(e) and f"n_{x.name}" in known.columns
            ends.append(x.value if isinstance(x, Const) else known.select(F.col(f"n_{x.name}").alias(c)).distinct() if seeds else None)
        df = evaluate(g, e, *ends, how=how)
    free = set(variables(e)) - mandatory(e)
    others = {x.name for x in (*p.nodes(), *p.returns) if isinstance(x, Var)} | {x for j, (_, f, _) in enumerate(p.edges) if j != i for x in variables(f)}
    for x in sorted(free):
        df = expand_free(df, g, x, p.label_variables()[x]) if x in others else df.drop(f"e_{x}").distinct()
    ends = {}
    if isinstance(u, Var):
        ends[f"n_{u.name}"] = "s"
    if isinstance(v, Var):
        ends[f"n_{v.name}"] = "t"
    return df.select(*(F.col(c).alias(n) for n, c in ends.items()), *(c for c in df.columns if c.startswith("e_")))


def ordered(p: Pattern) -> list[int]:
    """Edges with constants first, then those that share a variable with what is there."""
    names = [{x.name for x in (u, v) if isinstance(x, Var)} | set(variables(e)) for u, e, v in p.edges]
    cost = lambda i: sum(isinstance(x, Var) for x in (p.edges[i][0], p.edges[i][2])) + is_dashed(p.edges[i][1])
    left, out, known = set(range(len(p.edges))), [], set()
    while left:
        i = min(left, key=lambda i: (bool(out) and not names[i] & known, cost(i), i))
        out.append(i)
        left.discard(i)
        known |= names[i]
    return out


def bindings(p: Pattern, g: EdgeTable, injective: bool = True, self_loops: str = "edge", parallel: str = "independent", how: str = "auto") -> DataFrame:
    """All bindings: a natural join of the edges' relations, node columns pairwise different (unless not ``injective``).

    parallel="distinct" asks the edges between the same two nodes to map to paths that all differ.
    """
    df = None
    for i in ordered(p):
        u, e, v = p.edges[i]
        if df is not None and is_dashed(e) and u != v and any(isinstance(x, Var) and f"n_{x.name}" in df.columns for x in (u, v)):
            df = cut(df)  # its ends seed the closure, and it is joined again
        rel = edge_relation(g, p, i, injective, self_loops, how, df)
        if df is None:
            df = rel
        else:
            shared = [c for c in rel.columns if c in df.columns]
            df = df.join(rel, shared) if shared else df.crossJoin(rel)
    if injective:
        nodes = p.nodes()
        for i, x in enumerate(nodes):
            for y in nodes[:i]:
                if not (isinstance(x, Const) and isinstance(y, Const)):
                    df = df.where(_value(x) != _value(y))
    for x in {f"{c[2:]}" for c in df.columns if c.startswith("n_")}:
        if f"e_{x}" in df.columns:  # a name used for a node and in a label is one value
            df = df.where(F.col(f"n_{x}") == F.col(f"e_{x}"))
    if parallel == "distinct":
        beside: dict[tuple[Term, Term], list[Expr]] = {}
        for u, e, v in p.edges:
            beside.setdefault((u, v), []).append(e)
        for (u, v), es in beside.items():
            if len(es) > 1 and u != v:
                df = _different_paths(df, g, u, v, es)
    return df


def _different_paths(df: DataFrame, g: EdgeTable, u: Term, v: Term, es: list[Expr]) -> DataFrame:
    """Rows under which the expressions ``es`` between ``u`` and ``v`` can be given paths that all differ.

    Of each expression's paths only as many as there are expressions are kept: one that has so many always finds one
    that the others leave.
    """
    m = len(es)
    keys = [c for c in df.columns if c in {f"n_{x.name}" for x in (u, v) if isinstance(x, Var)} | {f"e_{x}" for e in es for x in variables(e)}]
    own = df.select(*keys, F.lit(True).alias("__any")).distinct()
    keys.append("__any")
    offered = own
    for i, e in enumerate(dict.fromkeys(es)):
        names = sorted(variables(e))
        found = listed(distinct_steps(g), compile_expr(e), names, u.value if isinstance(u, Const) else None)
        found = found.select("s", "t", *(F.col(f"e_{x}").alias(f"x_{x}") for x in names), "edges")
        on = (_value(u) == F.col("s")) & (_value(v) == F.col("t"))
        for x in names:
            if f"e_{x}" in keys:  # a path that doesn't bind it suits every value
                on = on & (F.col(f"x_{x}").isNull() | (F.col(f"x_{x}") == F.col(f"e_{x}")))
        least = Window.partitionBy(*keys).orderBy("edges")
        few = own.join(found, on).select(*keys, "edges").distinct().withColumn("k", F.row_number().over(least)).where(F.col("k") <= m)
        offered = offered.join(few.groupBy(*keys).agg(F.collect_list("edges").alias(f"offer{i}")), keys)
    offers = [f"offer{list(dict.fromkeys(es)).index(e)}" for e in es]

    def choose(i: int, taken: list[Column]) -> Column:
        if i == m:
            return F.lit(True)
        return F.exists(offers[i], lambda path: reduce(lambda x, y: x & y, (path != t for t in taken), choose(i + 1, [*taken, path])))

    return df.withColumn("__any", F.lit(True)).join(offered.where(choose(0, [])), keys, "left_semi").drop("__any")


def output_rows(df: DataFrame, p: Pattern, columns: list[str]) -> DataFrame:
    """The summary row of each binding."""

    def value(x: Term) -> Column:
        if isinstance(x, Const):
            return F.lit(x.value)
        return F.col(f"n_{x.name}") if f"n_{x.name}" in df.columns else F.col(f"e_{x.name}")

    return df.select(*(value(x).alias(c) for x, c in zip(p.returns, columns, strict=True)))


def prepared(ps: PatternSet, g: EdgeTable) -> EdgeTable:
    """The edges that some hop may read, written once, where a closure and another edge would each derive the graph anew."""
    every = [e for p in ps.patterns for _, e, _ in p.edges]
    if len(every) < 2 or not any(map(is_dashed, every)) or any(set(variables(e)) - mandatory(e) for e in every):
        return g
    keep = reduce(lambda a, b: a | b, (fixed(h, g.names) for e in every for h in dict.fromkeys(hops(e))))
    return replace(g, df=cut(g.df.where(keep)))


def out_of_domain(ps: PatternSet, g: EdgeTable) -> list[str]:
    """The constants of a query that are no node, or no value of their label component; one scan for all."""
    tests = {}
    for p in ps.patterns:
        for n in p.nodes():
            if isinstance(n, Const):
                tests[f"node {n.value!r}"] = (F.col("src") == F.lit(n.value)) | (F.col("dst") == F.lit(n.value))
        for _, e, _ in p.edges:
            for h in hops(e):
                tests |= {f"{name} {x.value!r}": F.col(name) == F.lit(x.value) for name, x in zip(g.names, h.parts, strict=True) if isinstance(x, Const)}
    found = g.df.agg(*(F.max(t) for t in tests.values())).first() if tests else ()
    return [name for name, there in zip(tests, found, strict=True) if not there]


def answer(ps: PatternSet, g: EdgeTable, columns: list[str] | None = None, strict_domains: bool = False, **options) -> DataFrame:
    """The answer relation, a set. Edges that another edge makes redundant are dropped first.

    A constant outside its domain matches nothing, or raises with ``strict_domains``.
    """
    analyze(ps, len(g.names))
    if strict_domains and (strange := out_of_domain(ps, g)):
        raise QueryError(f"not in the graph: {', '.join(strange)}")
    columns = columns or [f"c{i}" for i in range(len(ps.patterns[0].returns))]
    if options.get("parallel", "independent") == "independent":
        ps = PatternSet(tuple(map(drop_redundant, ps.patterns)))
    g = prepared(ps, g)
    return reduce(DataFrame.union, (output_rows(bindings(p, g, **options), p, columns) for p in ps.patterns)).distinct()


def label_text(e: Expr, columns: list[str]) -> Column:
    """The instantiated expression as text."""

    def part(x: Term) -> Column:
        if isinstance(x, Var):
            return F.col(f"e_{x.name}").cast("string") if f"e_{x.name}" in columns else F.lit(f"?{x.name}")
        return F.lit(str(x.value) if isinstance(x, Const) else "_")

    if isinstance(e, Hop):
        return F.concat_ws(",", *map(part, e.parts)) if e.parts else F.lit("")
    if isinstance(e, (Plus, Opt)):
        inner = label_text(e.inner, columns)
        mark = F.lit("+" if isinstance(e, Plus) else "?")
        return F.concat(inner, mark) if isinstance(e.inner, Hop) else F.concat(F.lit("("), inner, F.lit(")"), mark)
    return F.concat_ws("|" if isinstance(e, Alt) else "/", *(label_text(x, columns) if isinstance(x, (Hop, Plus)) else F.concat(F.lit("("), label_text(x, columns), F.lit(")")) for x in e.parts))


def _instances(df: DataFrame, p: Pattern) -> DataFrame:
    """(src, dst, label, kind, template) of a pattern's edges under each of its bindings ``df``."""
    from pathgraph.text import render_expr

    one = lambda u, e, v: df.select(_value(u).cast("string").alias("src"), _value(v).cast("string").alias("dst"), label_text(e, df.columns).alias("label"), F.lit("dashed" if is_dashed(e) else "solid").alias("kind"), F.lit(render_expr(e)).alias("template"))
    return reduce(DataFrame.unionByName, (one(*edge) for edge in p.edges))


def instantiated(ps: PatternSet, g: EdgeTable, **options) -> DataFrame:
    """(src, dst, label, kind, template) of every pattern edge under every binding, distinct."""
    g = prepared(ps, g)
    return reduce(DataFrame.unionByName, (_instances(cut(bindings(p, g, **options)), p) for p in ps.patterns)).distinct()


def answer_graph(ps: PatternSet, g: EdgeTable, **options) -> DataFrame:
    """The union of all instantiated patterns as edges (src, dst, label, kind)."""
    return instantiated(ps, g, **options).drop("template").distinct()


def answer_via_graph(ps: PatternSet, g: EdgeTable, columns: list[str] | None = None) -> DataFrame:
    """The answer relation by its literal definition: all valuations whose instantiated pattern lies in the answer graph.

    Valuations come from the answer graph alone: each edge's expression is instantiated with every value of its label
    variables' domains and looked up by its text, and the edges found are joined on shared variables. Values are
    compared and returned as text, like the graph's. A check of the definition, for few variables in an edge.
    """
    analyze(ps, len(g.names))
    columns = columns or [f"c{i}" for i in range(len(ps.patterns[0].returns))]
    found = [(p, bindings(p, g)) for p in ps.patterns]
    graph = cut(reduce(DataFrame.unionByName, (_instances(df, p) for p, df in found)).select("src", "dst", "label").distinct())
    out = []
    for p, own in found:
        at, df = p.label_variables(), None
        for i in ordered(p):
            u, e, v = p.edges[i]
            values = g.spark.range(1).select()
            for x in sorted(variables(e)):
                if f"e_{x}" in own.columns:
                    values = values.crossJoin(reduce(lambda a, b: a.intersect(b), (g.domain(k) for k in sorted(at[x]))).select(F.col("value").alias(f"e_{x}")))
            rel = values.withColumn("label", label_text(e, values.columns)).join(graph, "label")
            for x, c in ((u, "src"), (v, "dst")):
                if isinstance(x, Const):
                    rel = rel.where(F.col(c) == F.lit(x.value).cast("string"))
            if u == v:
                rel = rel.where("src = dst")
            ends = {f"n_{x.name}": c for x, c in ((u, "src"), (v, "dst")) if isinstance(x, Var)}
            rel = rel.select(*(F.col(c).alias(n) for n, c in ends.items()), *values.columns).distinct()
            shared = [c for c in rel.columns if df is not None and c in df.columns]
            df = rel if df is None else df.join(rel, shared) if shared else df.crossJoin(rel)
        nodes = p.nodes()
        for i, x in enumerate(nodes):
            for y in nodes[:i]:
                df = df.where(_value(x).cast("string") != _value(y).cast("string"))
        for c in own.columns:
            if c.startswith("n_") and f"e_{c[2:]}" in own.columns:
                df = df.where(F.col(c) == F.col(f"e_{c[2:]}").cast("string"))
        out.append(output_rows(df, p, columns))
    return reduce(DataFrame.union, (df.select(*(F.col(c).cast("string").alias(c) for c in columns)) for df in out)).distinct()


def explain(ps: PatternSet, g: EdgeTable) -> str:
    """The evaluator of each pattern edge, in the order in which edges are joined."""
    from pathgraph.automaton import is_shortcut_closed, unfold
    from pathgraph.text import render_expr

    lines = []
    for p in ps.patterns:
        for i in ordered(p):
            u, e, v = p.edges[i]
            way = "loop filter" if u == v else "join chain" if unfold(e) else "search per source" if local.fits(relevant(g, e)[0]) else "search per label value" if (label := local.kept_label(g, compile_expr(e))) and local.parts_fit(g, label) else "walk rounds" if g.acyclic or is_shortcut_closed(compile_expr(e)) else "walk rounds, then enumeration of what isn't certified"
            lines.append(f"{render_expr(e)}: {way}")
    return "\n".join(lines)
