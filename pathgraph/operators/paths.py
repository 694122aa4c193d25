"""Path operators: shortest, count, listing, aggregates along simple paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.automaton import compile_expr, is_shortcut_closed
from pathgraph.model import EdgeTable
from pathgraph.plans import local
from pathgraph.plans.edges import distinct_steps, listed, narrowed, reach, relevant
from pathgraph.query import Expr, variables


def list_paths(g: EdgeTable, e: Expr, source=None, most: int | None = None) -> DataFrame:
    """(s, t, e_..., nodes, edges): every simple path, parallel edges told apart."""
    return listed(distinct_steps(g), compile_expr(e), sorted(variables(e)), source, most)


def count_paths(g: EdgeTable, e: Expr, source=None) -> DataFrame:
    """(s, t, e_..., n_paths)"""
    names = sorted(variables(e))
    return list_paths(g, e, source).groupBy("s", "t", *(f"e_{v}" for v in names)).agg(F.count("*").alias("n_paths"))


def shortest(g: EdgeTable, e: Expr, source=None) -> DataFrame:
    """(s, t, e_..., hops, path): a shortest simple path, the least node array among equals.

    Where the language keeps its words under cuts, or the data has no cycle, a shortest walk between different ends is
    simple, so a search or rounds suffice; else simple paths are listed.
    """
    a, names = compile_expr(e), sorted(variables(e))
    cols = ["s", "t", *(f"e_{v}" for v in names)]
    if g.acyclic or is_shortcut_closed(a):
        small, needed = relevant(g, e)
        a = compile_expr(narrowed(e, needed))
        rows = local.shortest(small, a, names, source) if local.fits(small) else reach(small, a, names, source).where("s <> t")
        return rows.select(*cols, (F.size("path") - 1).alias("hops"), "path")
    best = list_paths(g, e, source).groupBy(*cols).agg(F.min(F.struct(F.size("nodes").alias("n"), "nodes")).alias("b"))
    return best.select(*cols, (F.col("b.n") - 1).alias("hops"), F.col("b.nodes").alias("path"))


def path_aggregate(g: EdgeTable, e: Expr, per_path, how, alias: str, source=None, most: int | None = None) -> DataFrame:
    """(s, t, e_..., alias): ``how`` over all simple paths of ``per_path``, a column over ``nodes`` and ``labels``."""
    names = sorted(variables(e))
    rows = listed(distinct_steps(g), compile_expr(e), names, source, most, labels=True)
    return rows.groupBy("s", "t", *(f"e_{v}" for v in names)).agg(how(per_path).alias(alias))
