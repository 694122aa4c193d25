"""What the methods are compared with: languages of less power, and other semantics."""

from __future__ import annotations

from dataclasses import replace
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.automaton import compile_expr
from pathgraph.functions.paths import disjoint
from pathgraph.model import EdgeTable
from pathgraph.operators.graphs import is_acyclic
from pathgraph.operators.paths import list_paths
from pathgraph.plans.edges import chain, doubling, evaluate
from pathgraph.query import ANY, Alt, Expr, Hop, Opt, PatternSet, Plus, Seq, Var, hop, plus, variables


def algebra_bounded(g: EdgeTable, h: Hop, depth: int) -> DataFrame:
    """Joins up to a fixed depth: misses longer paths."""
    return chain(g, [(h,) * k for k in range(1, depth + 1)], sorted(variables(h)))


def closure_operator(g: EdgeTable, label=None) -> DataFrame:
    """The plain closure of all edges, or of those with one constant label; blind to labels otherwise."""
    wild = Hop((ANY,) * len(g.names))
    return evaluate(g, plus(wild if label is None else hop(label)), semantics="walk")


def forest_closure(g: EdgeTable) -> DataFrame:
    """Closure of trees and forests only; refuses others. A pair has one path, so rounds that double its length make no pair twice."""
    if not g.df.distinct().groupBy("dst").count().where("count > 1").isEmpty():
        raise ValueError("not a forest: a node has two parents")
    if not is_acyclic(g):
        raise ValueError("the data has a cycle")
    return doubling(replace(g, acyclic=True))


def acyclic_closure(g: EdgeTable, source=None) -> DataFrame:
    """A recursive view: acyclic data only."""
    if not is_acyclic(g):
        raise ValueError("the data has a cycle")
    return evaluate(replace(g, acyclic=True), plus(Hop((ANY,) * len(g.names))), source, semantics="walk")


def path_info_closure(g: EdgeTable) -> DataFrame:
    """Closure with what is known of the paths of each pair: their number, least and greatest length."""
    rows = list_paths(g, plus(Hop((ANY,) * len(g.names))))
    n = F.size("nodes") - 1
    return rows.groupBy("s", "t").agg(F.count("*").alias("n_paths"), F.min(n).alias("shortest"), F.max(n).alias("longest"))


def visited_list(g: EdgeTable, e: Expr, source=None) -> DataFrame:
    """Pairs by enumeration of every simple path, nothing certified, pruned or merged."""
    cols = [f"e_{v}" for v in sorted(variables(e))]
    return list_paths(g, e, source).select("s", "t", *cols).distinct()


def disjoint_pairs(g: EdgeTable, e: Expr, source, target) -> DataFrame:
    """Node-disjoint pairs of simple paths from source to target: (a, b) node arrays with edge numbers, a before b."""
    rows = list_paths(g, e, source).where(F.col("t") == F.lit(target)).select("nodes", "edges")
    a, b = rows.select(F.col("nodes").alias("a"), F.col("edges").alias("ea")), rows.select(F.col("nodes").alias("b"), F.col("edges").alias("eb"))
    return a.join(b, (F.col("ea") < F.col("eb")) & disjoint(F.col("a"), F.col("b"))).select("a", "ea", "b", "eb")


def disjoint_union(pairs: DataFrame) -> DataFrame:
    """All paths of some disjoint pair: which pairs were disjoint is lost."""
    return pairs.select(F.col("a").alias("nodes"), F.col("ea").alias("edges")).union(pairs.select("b", "eb")).distinct()


def words_up_to(e: Expr, most: int) -> set[tuple[Hop, ...]]:
    """All hop sequences of an expression up to a length; for the ground truth."""
    if isinstance(e, Hop):
        return {(e,)}
    if isinstance(e, Alt):
        return set().union(*(words_up_to(p, most) for p in e.parts))
    if isinstance(e, Opt):
        return {(), *words_up_to(e.inner, most)}
    if isinstance(e, Seq):
        out = {()}
        for p in e.parts:
            out = {a + b for a in out for b in words_up_to(p, most) if len(a + b) <= most}
        return out
    assert isinstance(e, Plus)
    base = words_up_to(e.inner, most)
    out = set(base)
    while more := {a + b for a in out for b in base if len(a + b) <= most} - out:
        out |= more
    return {w for w in out if w}


def brute_force(ps: PatternSet, edges: list[tuple]) -> set[tuple]:
    """Answers by the definition, for graphs of a few nodes: every valuation, every simple path. Ground truth of the tests."""
    nodes = sorted({x for e in edges for x in e[:2]}, key=repr)
    paths: dict[tuple, set[tuple]] = {}

    def grow(path: tuple, labels: tuple) -> None:
        if labels:
            paths.setdefault((path[0], path[-1]), set()).add(labels)
        for s, d, *lab in edges:
            if s == path[-1] and d not in path:
                grow((*path, d), (*labels, tuple(lab)))

    for n in nodes:
        grow((n,), ())
    for s, d, *lab in edges:
        if s == d:
            paths.setdefault((s, s), set()).add((tuple(lab),))
    out = set()
    for p in ps.patterns:
        at = p.label_variables()
        free = [n.name for n in p.nodes() if isinstance(n, Var)]
        domains = [sorted(set.intersection(*({e[2 + i] for e in edges} for i in at[v])), key=repr) for v in at]
        words = [words_up_to(e, len(nodes)) for _, e, _ in p.edges]
        for values in product(nodes, repeat=len(free)):
            node = dict(zip(free, values, strict=True))
            val = lambda x, node=node: node[x.name] if isinstance(x, Var) else x.value
            images = [val(n) for n in p.nodes()]
            if len(set(images)) < len(images):
                continue
            for labels in product(*domains):
                lv = dict(zip(at, labels, strict=True))
                if any(k in node and node[k] != v for k, v in lv.items()):
                    continue
                fits = lambda h, lab, lv=lv: all(type(x).__name__ == "Wild" or (lv[x.name] if isinstance(x, Var) else x.value) == y for x, y in zip(h.parts, lab, strict=True))
                if all(any(len(w) == len(q) and all(map(fits, w, q)) for q in paths.get((val(u), val(v)), ()) for w in ws) for (u, _, v), ws in zip(p.edges, words, strict=True)):
                    out.add(tuple(lv[x.name] if isinstance(x, Var) and x.name in lv and x.name not in node else val(x) for x in p.returns))
    return out


def check_compiles(e: Expr) -> int:
    """States of an expression's automaton."""
    return len(compile_expr(e).moves)
