"""Matching one path expression: the relation (s, t, e_<variable>...) of ends and bindings.

Ways to evaluate: a chain of joins (no closure), semi-naive rounds over DataFrames (any size), certification by walks
with enumeration only of what is left, doubling, and, as a physical choice like that of a broadcast join, a search per
source against a broadcast graph where the relevant edges are few (counted first). All give the same rows, and the same
budget of partial paths of a source holds on both sides; ``local.at_most(-1)`` turns the search off.
"""

from __future__ import annotations

from contextvars import ContextVar
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathgraph.automaton import Automaton, compile_expr, is_shortcut_closed, unfold
from pathgraph.functions.iterate import cut, stored
from pathgraph.functions.paths import is_simple
from pathgraph.model import EdgeTable
from pathgraph.plans import blocks, layers, local
from pathgraph.query import Alt, Const, Expr, Hop, Opt, Plus, Seq, Var, Wild, hops, variables

MAX_ROUNDS, MERGE = 1_000, 8


def fixed(hop: Hop, names: tuple[str, ...]) -> Column:
    """The predicate of a hop: constants, and equal components where a variable stands twice. Pushed down to the scan."""
    out, seen = F.lit(True), {}
    for name, p in zip(names, hop.parts, strict=True):
        if isinstance(p, Const):
            out = out & (F.col(name) == F.lit(p.value))
        elif isinstance(p, Var):
            if p.name in seen:
                out = out & (F.col(name) == F.col(seen[p.name]))
            seen[p.name] = name
    return out


def bound(hop: Hop, names: tuple[str, ...]) -> dict[str, str]:
    """Variable -> label column that binds it."""
    return {p.name: n for n, p in reversed(list(zip(names, hop.parts, strict=True))) if isinstance(p, Var)}


def relevant(g: EdgeTable, e: Expr, loops: bool = False) -> EdgeTable:
    """The edges that some hop of the expression may read, and the label components it needs."""
    hs = list(dict.fromkeys(hops(e)))
    keep = reduce(lambda a, b: a | b, (fixed(h, g.names) for h in hs))
    needed = [i for i in range(len(g.names)) if any(not type(h.parts[i]).__name__ == "Wild" for h in hs)]
    df = g.df.where(keep) if loops else g.df.where(keep & (F.col("src") != F.col("dst")))
    return EdgeTable(df.select("src", "dst", *(g.names[i] for i in needed)).distinct(), tuple(g.names[i] for i in needed), True, g.acyclic), needed


def distinct_steps(g: EdgeTable) -> EdgeTable:
    """All edges but loops, as a set with all label components: what tells parallel edges apart."""
    return EdgeTable(g.df.where("src <> dst").select("src", "dst", *g.names).distinct(), g.names, True, g.acyclic)


def narrowed(e: Expr, needed: list[int]) -> Expr:
    """The expression over the needed label components only."""
    if isinstance(e, Hop):
        return Hop(tuple(e.parts[i] for i in needed))
    if isinstance(e, (Alt, Seq)):
        return type(e)(tuple(narrowed(p, needed) for p in e.parts))
    return type(e)(narrowed(e.inner, needed))


def reverse_expr(e: Expr) -> Expr:
    """The expression of reversed paths."""
    if isinstance(e, Hop):
        return e
    if isinstance(e, (Alt, Seq)):
        parts = tuple(map(reverse_expr, e.parts))
        return type(e)(parts[::-1] if isinstance(e, Seq) else parts)
    return type(e)(reverse_expr(e.inner))


def mandatory(e: Expr) -> set[str]:
    """Variables bound on every path."""
    if isinstance(e, Hop):
        return {p.name for p in e.parts if isinstance(p, Var)}
    if isinstance(e, Alt):
        return set.intersection(*map(mandatory, e.parts))
    if isinstance(e, Seq):
        return set().union(*map(mandatory, e.parts))
    return set() if isinstance(e, Opt) else mandatory(e.inner)


def chain(g: EdgeTable, words: list[tuple[Hop, ...]], names: list[str], source=None, target=None) -> DataFrame:
    """Union of join chains, one for each hop sequence; all nodes of a path differ."""

    def one(word: tuple[Hop, ...]) -> DataFrame:
        df, known = None, []
        for i, h in enumerate(word):
            b = bound(h, g.names)
            step = g.df.where(fixed(h, g.names) & (F.col("src") != F.col("dst"))).select(F.col("src").alias(f"n{i}"), F.col("dst").alias(f"n{i + 1}"), *(F.col(c).alias(f"e_{v}") for v, c in b.items()))
            if any(isinstance(x, Wild) for x in h.parts):
                step = step.distinct()  # what the hop doesn't read makes no row of its own
            if i == 0 and source is not None:
                step = step.where(F.col("n0") == F.lit(source))
            if i == len(word) - 1 and target is not None:
                step = step.where(F.col(f"n{i + 1}") == F.lit(target))
            shared = [v for v in b if v in known]
            df = step if df is None else df.join(step, [f"n{i}", *(f"e_{v}" for v in shared)])
            known += [v for v in b if v not in known]
            for j in range(i):
                df = df.where(F.col(f"n{j}") != F.col(f"n{i + 1}"))
        kinds = {v: g.df.schema[c].dataType for h in word for v, c in bound(h, g.names).items()}
        kind = lambda v: kinds.get(v) or label_type(g, names, v, words)
        return df.select(F.col("n0").alias("s"), F.col(f"n{len(word)}").alias("t"), *((F.col(f"e_{v}") if v in known else F.lit(None).cast(kind(v))).alias(f"e_{v}") for v in names))

    return reduce(DataFrame.unionByName, map(one, words)).distinct()


def label_type(g: EdgeTable, names, v: str, words):
    for w in words:
        for h in w:
            if v in (b := bound(h, g.names)):
                return g.df.schema[b[v]].dataType
    raise KeyError(v)


# ---- rounds over DataFrames


def step_table(g: EdgeTable, a: Automaton, names: list[str], extra: dict[str, Column] | None = None) -> DataFrame:
    """Edges of the product with the automaton: (src, p, dst, q, x_<variable>..., extra...); one filtered scan for each hop."""
    entries, extra = a.entries(), extra or {}
    by_hop: dict[Hop, list[tuple[int, int]]] = {}
    for q, letter in enumerate(a.letters, 1):
        by_hop.setdefault(letter, []).extend((p, q) for p in entries[q])
    out = []
    for h, moves in by_hop.items():
        if not moves:
            continue
        b = bound(h, g.names)
        pairs = F.array(*(F.struct(F.lit(p).alias("p"), F.lit(q).alias("q")) for p, q in moves))
        cols = [(F.col(b[v]) if v in b else F.lit(None).cast(label_type(g, names, v, [a.letters]))).alias(f"x_{v}") for v in names]
        out.append(g.df.where(fixed(h, g.names) & (F.col("src") != F.col("dst"))).select("src", "dst", *cols, *(c.alias(n) for n, c in extra.items()), F.explode(pairs).alias("m")).select("src", "m.p", "dst", "m.q", *(f"x_{v}" for v in names), *extra))
    return reduce(DataFrame.unionByName, out)


def written(g: EdgeTable) -> EdgeTable:
    """The graph written once, for those that read it more than once."""
    return g if g.held else replace(g, df=stored(g.df), held=True)


def hop_variables(h: Hop) -> frozenset[str]:
    return frozenset(p.name for p in h.parts if isinstance(p, Var))


def agreements(a: Automaton) -> list[frozenset[str]]:
    """The sets of variables that a partial path and its next step may both bind."""
    seen, queue, out = {(0, frozenset())}, [(0, frozenset())], set()
    while queue:
        p, known = queue.pop()
        for q in a.moves[p]:
            own = hop_variables(a.letters[q - 1])
            if p:
                out.add(known & own)
            if (nxt := (q, known | own)) not in seen:
                seen.add(nxt)
                queue.append(nxt)
    return sorted(out, key=lambda x: (len(x), sorted(x))) or [frozenset()]


def on_every_hop(a: Automaton, names: list[str]) -> list[str]:
    """Variables that every hop binds: a path stays within the edges of one value."""
    return [v for v in names if all(v in hop_variables(h) for h in a.letters)]


def _advance(front: DataFrame, steps: DataFrame, names: list[str], a: Automaton) -> DataFrame:
    """front joined with its next steps; a variable that is bound on both sides must agree, and is a key of the join."""
    every, out = agreements(a), []
    for both in every:
        on = (F.col("node") == F.col("src")) & (F.col("state") == F.col("p"))
        for v in names:
            if v in both:
                on = on & (F.col(f"e_{v}") == F.col(f"x_{v}"))
            elif any(v in other for other in every):
                on = on & (F.col(f"e_{v}").isNull() | F.col(f"x_{v}").isNull())
        out.append(front.join(steps, on))
    return reduce(DataFrame.unionByName, out)


def _same(a: DataFrame, b: DataFrame, keys: list[str]) -> Column:
    return reduce(lambda x, y: x & y, (a[k].eqNullSafe(b[k]) for k in keys))


def _start(steps: DataFrame, names: list[str], source, *more: Column) -> DataFrame:
    first = steps.where("p = 0")
    if isinstance(source, DataFrame):
        first = first.join(source.select(F.col("s").alias("src")), "src", "left_semi")
    elif source is not None:
        first = first.where(F.col("src").isin(source if isinstance(source, list) else [F.lit(source)]))
    return first.select(F.col("src").alias("s"), F.col("dst").alias("node"), F.col("q").alias("state"), *(F.col(f"x_{v}").alias(f"e_{v}") for v in names), F.array("src", "dst").alias("path"), *more)


@dataclass
class RunMeasures:
    """What one evaluation does: rounds, rows of their frontiers, pairs left to enumerate, bytes written to shuffles."""

    rounds: int = 0
    frontier_rows: int = 0
    residual_pairs: int = 0
    shuffle_bytes: int = 0

    def round(self, front: DataFrame) -> None:
        n = front.count()
        self.rounds += n > 0
        self.frontier_rows += n


#: Where evaluations note what they do; None spares the counts.
OBSERVED: ContextVar[RunMeasures | None] = ContextVar("OBSERVED", default=None)


class Budget:
    """Counts partial paths of the busiest source, round by round; raises beyond the bound that a local search has."""

    def __init__(self):
        self.spent = 0

    def is_spent(self, front: DataFrame) -> bool:
        """Whether nothing is left to extend."""
        most = front.groupBy("s").count().agg(F.max("count")).first()[0]
        self.spent += most or 0
        if self.spent > local.MAX_STEPS:
            raise RuntimeError(f"more than {local.MAX_STEPS} partial paths from one source")
        return most is None


def reach(g: EdgeTable, a: Automaton, names: list[str], source=None, max_rounds: int = MAX_ROUNDS, witness: bool = True) -> DataFrame:
    """All ends of walks, with one shortest witness each unless not ``witness``: semi-naive rounds, newness by a null-safe anti join.

    Rows (s, t, e_..., path), from one source, a list or a table (s) of them, or all. Polynomial: at most states x nodes
    rows per source and binding. What is visited is merged every MERGE rounds, so that a round reads few tables.
    """
    steps = step_table(written(g), a, names)
    keys = ["s", "node", "state", *(f"e_{v}" for v in names)]
    least = lambda df: df.groupBy(*keys).agg(F.min("path").alias("path")) if witness else df.select(*keys).distinct()
    front = cut(least(_start(steps, names, source)))
    done = [front]
    for _ in range(max_rounds):
        if front.isEmpty():
            break
        if run := OBSERVED.get():
            run.round(front)
        new = least(_advance(front, steps, names, a).select("s", F.col("dst").alias("node"), F.col("q").alias("state"), *(F.coalesce(f"e_{v}", f"x_{v}").alias(f"e_{v}") for v in names), *([F.concat("path", F.array("dst")).alias("path")] if witness else [])))
        seen = reduce(DataFrame.unionByName, done).select(*keys)
        front = cut(new.join(seen, _same(new, seen, keys), "left_anti"))
        done.append(front)
        if len(done) > MERGE:
            done = [cut(reduce(DataFrame.unionByName, done))]
    else:
        raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
    every = reduce(DataFrame.unionByName, done).where(F.col("state").isin(*a.final))
    if not witness:
        found = every.select("s", F.col("node").alias("t"), *(f"e_{v}" for v in names))
        return found.distinct() if len(a.final) > 1 else found
    return every.groupBy("s", F.col("node").alias("t"), *(f"e_{v}" for v in names)).agg(F.min(F.struct(F.size("path"), "path"))["path"].alias("path"))


def simple_paths(g: EdgeTable, a: Automaton, names: list[str], source=None, pending: DataFrame | None = None, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """Ends of simple paths by enumeration with the visited nodes in each row: (s, t, e_..., path).

    Partial paths with the same ends, state, bindings and visited *set* are one. ``pending`` (s, t, e_...) limits the
    sources, and the edges to those that lead to a pending target; both to pending values of variables on every hop.
    """
    steps = step_table(g if pending is None else leading(g, pending.select("t")), a, names)
    held = on_every_hop(a, names)
    if pending is not None and held:
        steps = steps.join(pending.select(*(F.col(f"e_{v}").alias(f"x_{v}") for v in held)).distinct(), [f"x_{v}" for v in held], "left_semi")
    steps = cut(steps)
    keys = ["s", "node", "state", *(f"e_{v}" for v in names)]
    one = lambda df: df.groupBy(*keys, F.array_sort("path").alias("visited")).agg(F.min("path").alias("path"))
    front = _start(steps, names, source)
    if pending is not None:
        starts = ["s", *(f"e_{v}" for v in held)]
        front = front.join(pending.select(*starts).distinct(), starts, "left_semi")
    front, budget = cut(one(front)), Budget()
    done = [front]
    for _ in range(max_rounds):
        if budget.is_spent(front):
            break
        if run := OBSERVED.get():
            run.round(front)
        ahead = _advance(front, steps, names, a).where(~F.array_contains("path", F.col("dst")))
        front = cut(one(ahead.select("s", F.col("dst").alias("node"), F.col("q").alias("state"), *(F.coalesce(f"e_{v}", f"x_{v}").alias(f"e_{v}") for v in names), F.concat("path", F.array("dst")).alias("path"))))
        done.append(front)
    else:
        raise RuntimeError(f"paths longer than {max_rounds}")
    found = reduce(DataFrame.unionByName, done).where(F.col("state").isin(*a.final)).select("s", F.col("node").alias("t"), *(f"e_{v}" for v in names), "path")
    return found.join(pending, ["s", "t", *(f"e_{v}" for v in held)], "left_semi") if pending is not None else found


def leading(g: EdgeTable, ends: DataFrame, max_rounds: int = MAX_ROUNDS) -> EdgeTable:
    """The edges whose head leads to one of ``ends`` (t), or is one."""
    edges = written(g).df
    front = live = cut(ends.select(F.col("t").alias("dst")).distinct())
    for _ in range(max_rounds):
        front = cut(edges.join(front, "dst", "left_semi").select(F.col("src").alias("dst")).distinct().join(live, "dst", "left_anti"))
        if front.isEmpty():
            return replace(g, held=False, df=edges.join(live, "dst", "left_semi").select("src", "dst", *g.names))
        live = live.unionByName(front)
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def certified(g: EdgeTable, a: Automaton, names: list[str], source=None) -> DataFrame:
    """Simple-path pairs: walks first; a pair whose witness is simple is done, only the others are enumerated.

    On acyclic data, declared or not, every walk is simple, so nothing is left to enumerate.
    """
    cols = ["s", "t", *(f"e_{v}" for v in names)]
    if is_shortcut_closed(a) or g.acyclic:
        return reach(g, a, names, source, witness=False).where("s <> t")
    walks = cut(reach(g, a, names, source).where("s <> t"))
    sure = walks.where(is_simple(F.col("path"))).select(*cols)
    left = walks.where(~is_simple(F.col("path"))).select(*cols)
    if left.isEmpty():
        return walks.select(*cols)
    if run := OBSERVED.get():
        run.residual_pairs += left.count()
    rest = simple_paths(g, a, names, source, left.distinct()).select(*cols)
    return sure.unionByName(rest).distinct()


def path_rounds(g: EdgeTable, a: Automaton, names: list[str], source=None, most: int | None = None, closed: bool = False, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """Every simple path, or simple cycle with ``closed``, as a row (s, t, e_..., nodes, edges, labels), in rounds of joins.

    edges are hashes of an edge's ends and labels, which tell parallel edges apart.
    """
    label = F.struct(*(F.col(n) for n in g.names)) if g.names else F.struct(F.lit(None).cast("int").alias("none"))
    steps = cut(step_table(g, a, names, {"edge": F.xxhash64("src", "dst", *g.names), "label": label}))
    front, budget = cut(_start(steps, names, source, F.array("edge").alias("edges"), F.array("label").alias("labels"))), Budget()
    done = [front]
    for n in range(1, max_rounds + 1):
        if n == most or budget.is_spent(front):
            break
        new = F.col("dst") == F.col("s") if closed else F.lit(False)
        ahead = _advance(front.where("node <> s") if closed else front, steps, names, a).where(new | ~F.array_contains("path", F.col("dst")))
        grown = (F.concat(c, F.array(x)).alias(c) for c, x in (("path", "dst"), ("edges", "edge"), ("labels", "label")))
        front = cut(ahead.select("s", F.col("dst").alias("node"), F.col("q").alias("state"), *(F.coalesce(f"e_{v}", f"x_{v}").alias(f"e_{v}") for v in names), *grown))
        done.append(front)
    else:
        raise RuntimeError(f"paths longer than {max_rounds}")
    found = reduce(DataFrame.unionByName, done).where(F.col("state").isin(*a.final) & ((F.col("node") == F.col("s")) == F.lit(closed)))
    cols = ["s", "t", *(f"e_{v}" for v in names), "nodes", "edges"]
    # one path may be read in several ways
    return found.select("s", F.col("node").alias("t"), *(f"e_{v}" for v in names), F.col("path").alias("nodes"), "edges", "labels").dropDuplicates(cols)


def listed(g: EdgeTable, a: Automaton, names: list[str], source=None, most: int | None = None, labels: bool = False) -> DataFrame:
    """All simple paths (s, t, e_..., nodes, and edges or labels): by a search where the graph is small enough to be broadcast, else in rounds."""
    if local.fits(g):
        return (local.labelled_paths if labels else local.paths)(g, a, names, source, most)
    return path_rounds(g, a, names, source, most).drop("edges" if labels else "labels")


def doubling(g: EdgeTable, max_rounds: int = 64) -> DataFrame:
    """Closure of all edges: pairs within 2^k hops are those within 2^(k-1) and the ones a walk of exactly that length leads to.

    Rounds grow with the logarithm of the longest path. Each appends its new pairs; earlier ones are read, never written
    again. On chains and forests, where a pair has one path, no pair is made twice, so nothing is compared either, and
    those of the exact length are among the new ones: a round is one join, and the last one is known by their absence.
    """
    hop = cut(g.df.where("src <> dst").select(F.col("src").alias("s"), F.col("dst").alias("t")).distinct())
    single = lambda c: hop.groupBy(c).count().where("count > 1").isEmpty()
    pairs = [hop]
    if g.acyclic and (single("s") or single("t")):
        pairs = [hop.withColumn("n", F.lit(1).cast("bigint"))]
        for k in range(max_rounds):
            first, known = pairs[-1].where(F.col("n") == 1 << k).select("s", F.col("t").alias("m")), reduce(DataFrame.unionByName, pairs)
            if first.isEmpty():
                return known.select("s", "t")
            pairs.append(cut(first.join(known.select(F.col("s").alias("m"), "t", "n"), "m").select("s", "t", (F.col("n") + (1 << k)).alias("n"))))
    for _ in range(max_rounds):
        ahead = lambda df: df.select(F.col("s").alias("m"), F.col("t").alias("far"))
        first, known = hop.withColumnRenamed("t", "m"), reduce(DataFrame.unionByName, pairs)
        new = first.join(ahead(known), "m").select("s", F.col("far").alias("t"))
        new = cut(new.distinct().join(known, ["s", "t"], "left_anti"))
        if new.isEmpty():
            return known.where("s <> t")
        pairs.append(new)
        hop = cut(first.join(ahead(hop), "m").select("s", F.col("far").alias("t")).distinct())
    raise RuntimeError(f"no fixpoint after {max_rounds} doublings")


# ---- the choice


def evaluate(g: EdgeTable, e: Expr, source=None, target=None, semantics: str = "simple", how: str = "auto") -> DataFrame:
    """(s, t, e_<variable>...) of one pattern edge with different ends. source: a constant, or a table (s) of ends to start from; target: a constant or a table (t).

    semantics: simple or walk. how: chain, rounds, enumerate, certify, local, or auto, which takes a chain without
    closure, blocks of sources for the plain closure of a graph without cycles whose edges can be numbered, a search
    against a broadcast graph if few edges are relevant, layers for that closure where there are few of them, and rounds
    otherwise. With only the head constant, the reversed expression runs from it.
    """
    names = sorted(variables(e))
    cols = ["s", "t", *(f"e_{v}" for v in names)]
    if source is None and target is not None:
        flipped = EdgeTable(g.df.select(F.col("src").alias("dst"), F.col("dst").alias("src"), *g.names), g.names, g.distinct, g.acyclic)
        back = evaluate(flipped, reverse_expr(e), target.withColumnRenamed("t", "s") if isinstance(target, DataFrame) else target, None, semantics, how)
        return back.select(F.col("t").alias("s"), F.col("s").alias("t"), *cols[2:])
    small, needed = relevant(g, e)
    e = narrowed(e, needed)
    words = unfold(e)
    if how == "chain" or how == "auto" and words and semantics == "simple":
        out = chain(small, words, names, *(None if isinstance(x, DataFrame) else x for x in (source, target)))
        for x, c in ((source, "s"), (target, "t")):
            out = out.join(x, c, "left_semi") if isinstance(x, DataFrame) else out
        return out.select(*cols)
    a, small = compile_expr(e), written(small)  # counted, then broadcast or joined in every round
    plain = how == "auto" and source is None and g.acyclic and e == Plus(Hop(()))
    if plain and (found := blocks.spread(small.df.select(F.col("src").alias("s"), F.col("dst").alias("t")))) is not None:
        out = found
    elif how == "local" or how == "auto" and local.fits(small):
        exact = semantics == "walk" or g.acyclic or is_shortcut_closed(a)
        out = local.pairs(small, a, names, source, exact)
    elif how == "auto" and (label := local.kept_label(small, a)) and local.parts_fit(small, label):
        out = local.pairs_by_label(small, a, names, label, source, semantics == "walk" or g.acyclic or is_shortcut_closed(a)).select(*cols)
    elif plain and (found := layers.closure(small.df)) is not None:
        out = found
    elif how == "enumerate":
        out = simple_paths(small, a, names, source).select(*cols).distinct()
    elif semantics == "walk" or how == "rounds":
        out = reach(small, a, names, source, witness=False).select(*cols).where("s <> t")
    else:
        out = certified(small, a, names, source)
    if isinstance(target, DataFrame):
        return out.join(target, "t", "left_semi").select(*cols)
    return out if target is None else out.where(F.col("t") == F.lit(target))


def loops(g: EdgeTable, e: Expr, mode: str = "edge") -> DataFrame:
    """(s, t, e_...) with s = t: data loops whose one hop is in the language; or none, or closed simple cycles too."""
    names = sorted(variables(e))
    a = compile_expr(e)
    single = [a.letters[p - 1] for p in a.moves[0] & a.final]
    if mode == "none" or not single:
        return chain(g, [(a.letters[0],)], names).where(F.lit(False)) if set(names) <= {p.name for p in a.letters[0].parts if isinstance(p, Var)} else evaluate(g, e).where(F.lit(False))
    out = []
    for h in single:
        b = bound(h, g.names)
        out.append(g.df.where(fixed(h, g.names) & (F.col("src") == F.col("dst"))).select(F.col("src").alias("s"), F.col("dst").alias("t"), *((F.col(b[v]) if v in b else F.lit(None).cast(label_type(g, names, v, [a.letters]))).alias(f"e_{v}") for v in names)))
    found = reduce(DataFrame.unionByName, out).distinct()
    if mode == "cycle":
        small, needed = relevant(g, e)
        inner = compile_expr(narrowed(e, needed))
        cycles = local.pairs(small, inner, names, None, False, closed=True) if local.fits(small) else path_rounds(small, inner, names, closed=True)
        found = found.unionByName(cycles.select("s", "t", *(f"e_{v}" for v in names))).distinct()
    return found


def closure_of(*labels) -> Plus:
    """Shorthand: the closure of an alternation of one-component hops."""
    parts = tuple(Hop((Const(x),)) for x in labels)
    return Plus(parts[0] if len(parts) == 1 else Alt(parts))
