"""Rule programs over one base relation: model, semi-naive evaluation, translations from and to patterns."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgraph.automaton import compile_expr, is_shortcut_closed
from pathgraph.functions.iterate import cut
from pathgraph.model import EdgeTable
from pathgraph.plans import blocks
from pathgraph.query import Alt, Const, Expr, Hop, Opt, Pattern, PatternSet, Plus, QueryError, Seq, Term, Var, Wild, is_dashed, variables

BASE = "R"


@dataclass(frozen=True)
class Atom:
    pred: str
    args: tuple[Term, ...]


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple[Atom, ...]
    differ: tuple[tuple[Term, Term], ...] = ()


@dataclass(frozen=True)
class Program:
    """Rules and the predicate that carries the result; R is the base relation (src, dst, labels...)."""

    rules: tuple[Rule, ...]
    carrier: str = "S"
    names: tuple[str, ...] = field(default=())

    def derived(self) -> list[str]:
        return list(dict.fromkeys(r.head.pred for r in self.rules))

    def groups(self) -> list[list[str]]:
        """Predicates in groups that depend on each other, earlier groups first."""
        needs = {p: {a.pred for r in self.rules if r.head.pred == p for a in r.body if a.pred != BASE} for p in self.derived()}
        reach = {p: set(n) for p, n in needs.items()}
        for k in reach:
            for p in reach:
                if k in reach[p]:
                    reach[p] |= reach[k]
        left, out = list(reach), []
        while left:
            p = next(p for p in left if all(q not in left or p in reach[q] and q in reach[p] or q == p for q in reach[p]))
            group = [p, *(q for q in left if q != p and q in reach[p] and p in reach[q])]
            out.append(group)
            left = [q for q in left if q not in group]
        return out

    def is_recursive(self) -> bool:
        return any(len(g) > 1 or any(a.pred == g[0] for r in self.rules if r.head.pred == g[0] for a in r.body) for g in self.groups())


def _atom(df: DataFrame, a: Atom) -> DataFrame:
    """The rows of an atom, one column for each variable."""
    cols: dict[str, str] = {}
    for c, x in zip(df.columns, a.args, strict=True):
        if isinstance(x, Const):
            df = df.where(F.col(c) == F.lit(x.value))
        elif isinstance(x, Var):
            if x.name in cols:
                df = df.where(F.col(c) == F.col(cols[x.name]))
            cols.setdefault(x.name, c)
    return df.select(*(F.col(c).alias(f"v_{v}") for v, c in cols.items()))


def _fire(rule: Rule, tables: list[DataFrame], width: int) -> DataFrame:
    """Head rows of a rule for given tables of its body."""
    df, waiting = None, list(rule.differ)
    value = lambda x: F.lit(x.value) if isinstance(x, Const) else F.col(f"v_{x.name}")
    for a, t in zip(rule.body, tables, strict=True):
        rows = _atom(t, a)
        shared = [c for c in rows.columns if df is not None and c in df.columns]
        df = rows if df is None else df.join(rows, shared) if shared else df.crossJoin(rows)
        for pair in [p for p in waiting if all(isinstance(x, Const) or f"v_{x.name}" in df.columns for x in p)]:
            df = df.where(value(pair[0]) != value(pair[1]))
            waiting.remove(pair)
    return df.select(*(value(x).alias(f"c{i}") for i, x in enumerate(rule.head.args)))


def _kept(r: Rule) -> list[int] | None:
    """Positions that a linear recursive rule hands on unread, if it moves the others by the rest of its body alone."""
    own = [a for a in r.body if a.pred == r.head.pred]
    if len(own) != 1 or not all(isinstance(x, Var) for x in (*own[0].args, *r.head.args)) or len(set(own[0].args)) < len(own[0].args):
        return None
    read = {x for a in r.body if a is not own[0] for x in a.args if isinstance(x, Var)}
    kept = [i for i, (x, y) in enumerate(zip(own[0].args, r.head.args, strict=True)) if x == y and x not in read]
    moved = {x for a in (own[0], r.head) for i, x in enumerate(a.args) if i not in kept}
    return kept if kept and moved and moved <= read and all(isinstance(x, Const) or x in read for pair in r.differ for x in pair) else None


def _handed_on(loop: list[Rule], base: list[DataFrame], facts: dict[str, DataFrame]) -> DataFrame | None:
    """The facts of one predicate whose recursive rules all keep the same positions: its base facts, moved any number of times. None where that isn't so, or where ``blocks`` has its limits."""
    kept = _kept(loop[0])
    if not base or kept is None or any(_kept(r) != kept for r in loop):
        return None
    width = len(loop[0].head.args)
    moved = [i for i in range(width) if i not in kept]
    fact, steps = reduce(DataFrame.unionByName, base), []
    for r in loop:
        own = next(a for a in r.body if a.pred == r.head.pred)
        rest = [a for a in r.body if a is not own]
        ends = Atom("", tuple(a.args[i] for a in (own, r.head) for i in moved))
        rows = _fire(Rule(ends, tuple(rest), r.differ), [facts[a.pred] for a in rest], 0)
        cols = [rows.columns[: len(moved)], rows.columns[len(moved) :]]
        if any([rows.schema[c].dataType for c in part] != [fact.schema[f"c{i}"].dataType for i in moved] for part in cols):
            return None
        rows = rows.dropna(subset=cols[0])  # null equals nothing
        steps.append(rows.select(*(F.struct(*(F.col(c).alias(f"c{i}") for c, i in zip(part, moved, strict=True))).alias(n) for n, part in zip("st", cols, strict=True))))
    found = blocks.spread(fact.select(F.struct(*(f"c{i}" for i in kept)).alias("s"), F.struct(*(f"c{i}" for i in moved)).alias("t")), reduce(DataFrame.union, steps))
    return found if found is None else found.select(*(F.col("s" if i in kept else "t")[f"c{i}"].alias(f"c{i}") for i in range(width)))


def evaluate(p: Program, g: EdgeTable, max_rounds: int = 1_000) -> DataFrame:
    """All facts of the carrier: groups in order; within a recursive one, rounds in which one body atom reads the last round's news.

    A linear recursion that hands on some positions unread makes no rounds where its moves are few enough and without a cycle.
    """
    base = g.to_relation().select("src", "dst", *g.names)
    facts = {BASE: cut(base) if p.is_recursive() and not g.held else base}  # every round reads it
    for group in p.groups():
        rules = [r for r in p.rules if r.head.pred in group]
        base = {q: [_fire(r, [facts[a.pred] for a in r.body], 0) for r in rules if r.head.pred == q and not any(a.pred in group for a in r.body)] for q in group}
        loop = [r for r in rules if any(a.pred in group for a in r.body)]
        widths = {r.head.pred: len(r.head.args) for r in rules}
        if not loop:
            facts |= {q: reduce(DataFrame.unionByName, base[q]).distinct() for q in group}
            continue
        if len(group) == 1 and (found := _handed_on(loop, base[group[0]], facts)) is not None:
            facts[group[0]] = cut(found) if any(a.pred == group[0] for r in p.rules if r not in loop for a in r.body) else found
            continue
        kinds = next(b for bs in base.values() for b in bs)
        empty = lambda q: kinds.sparkSession.createDataFrame([], next((b for b in base[q]), kinds).schema)
        news = {q: cut(reduce(DataFrame.unionByName, base[q]).distinct()) if base[q] else empty(q) for q in group}
        whole = dict(news)
        for _ in range(max_rounds):
            made = {q: [] for q in group}
            for r in loop:
                for k, a in enumerate(r.body):
                    if a.pred in group:
                        tables = [news[b.pred] if i == k else whole[b.pred] if b.pred in group else facts[b.pred] for i, b in enumerate(r.body)]
                        made[r.head.pred].append(_fire(r, tables, widths[r.head.pred]))
            fresh = {q: cut(reduce(DataFrame.unionByName, made[q]).distinct().join(whole[q], whole[q].columns, "left_anti")) for q in group if made[q]}
            fresh = {q: df for q, df in fresh.items() if not df.isEmpty()}
            if not fresh:
                break
            news = {q: fresh.get(q, whole[q].limit(0)) for q in group}
            whole |= {q: whole[q].unionByName(df) for q, df in fresh.items()}
        else:
            raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
        facts |= whole
    out = facts[p.carrier]
    return out.toDF(*p.names) if p.names else out


def to_program(ps: PatternSet, names: tuple[str, ...] = ()) -> Program:
    """The program of a pattern set: a carrier rule for each pattern, predicates by the structure of its expressions.

    Heads hold variables only, constants stay in the carrier rule. All nodes in sight of a rule differ; that is all that
    rules can ask for, so on cyclic data recursion may follow walks that no simple path matches.
    """
    rules: list[Rule] = []
    seen: dict[Expr, str] = {}
    s, t = Var("_s"), Var("_t")

    def define(e: Expr) -> str:
        if e in seen:
            return seen[e]
        name = seen[e] = f"P{len(seen) + 1}"
        own = sorted(variables(e))
        labels = tuple(Var(v) for v in own)
        head = Atom(name, (s, t, *labels))

        def call(x: Expr, a: Term, b: Term) -> Atom:
            return Atom(define(x), (a, b, *(Var(v) for v in sorted(variables(x)))))

        if isinstance(e, Hop):
            rules.append(Rule(head, (Atom(BASE, (s, t, *e.parts)),), ((s, t),)))
        elif isinstance(e, Alt):
            for x in e.parts:
                if set(variables(x)) != set(own):
                    raise QueryError("a variable is free in one branch; rules can't express its domain")
                rules.append(Rule(head, (call(x, s, t),)))
        elif isinstance(e, Seq):
            mids = [s, *(Var(f"_m{i}") for i in range(1, len(e.parts))), t]
            rules.append(Rule(head, tuple(call(x, mids[i], mids[i + 1]) for i, x in enumerate(e.parts)), tuple(combinations(mids, 2))))
        elif isinstance(e, Plus):
            mid = Var("_m")
            rules.append(Rule(head, (call(e.inner, s, t),)))
            rules.append(Rule(head, (call(e.inner, s, mid), Atom(name, (mid, t, *labels))), ((s, mid), (mid, t), (s, t))))
        elif isinstance(e, Opt):
            raise QueryError("expand optional parts first")
        return name

    for p in ps.patterns:
        body = tuple(Atom(define(e), (u, v, *(Var(x) for x in sorted(variables(e))))) for u, e, v in p.edges)
        rules.append(Rule(Atom("S", p.returns), body, tuple(pair for pair in combinations(p.nodes(), 2) if not all(isinstance(x, Const) for x in pair))))
    return Program(tuple(rules), "S", names)


def translation_exact(ps: PatternSet, g: EdgeTable, acyclic: bool | None = None) -> tuple[str, str]:
    """(yes or unknown, reason): whether the program of ``ps`` surely has the answers of ``ps`` on ``g``."""
    dashed = [e for p in ps.patterns for _, e, _ in p.edges if is_dashed(e)]
    if not dashed:
        return "yes", "not recursive"
    if acyclic if acyclic is not None else g.acyclic:
        return "yes", "acyclic data"
    if all(is_shortcut_closed(compile_expr(e)) for e in dashed):
        return "yes", "every closure keeps its words under cuts"
    return "unknown", "cyclic data and a closure that loses words under cuts"


def compare(ps: PatternSet, g: EdgeTable, columns: list[str]) -> DataFrame:
    """Rows that only the program has (extra) or only the pattern set (missing)."""
    from pathgraph.plans.match import answer

    a, b = cut(answer(ps, g, columns)), cut(evaluate(to_program(ps, tuple(columns)), g).distinct())
    return b.subtract(a).withColumn("side", F.lit("extra")).unionByName(a.subtract(b).withColumn("side", F.lit("missing")))


def unfold_program(p: Program) -> Program:
    """A program without recursion as carrier rules over the base relation only."""
    if p.is_recursive():
        raise QueryError("a recursive program can't be unfolded")
    fresh = iter(range(1_000_000))

    def rename(x: Term, names: dict[str, Term], tag: int) -> Term:
        return names.setdefault(x.name, Var(f"u{tag}_{x.name}")) if isinstance(x, Var) else x

    def expand(r: Rule) -> Iterator[Rule]:
        at = next((i for i, a in enumerate(r.body) if a.pred != BASE), None)
        if at is None:
            yield r
            return
        call = r.body[at]
        for inner in (x for x in p.rules if x.head.pred == call.pred):
            names, tag, equal = {}, next(fresh), {}
            for h, given in zip(inner.head.args, call.args, strict=True):
                if isinstance(h, Var) and h.name not in names:
                    names[h.name] = given
                else:
                    a, b = (names[h.name] if isinstance(h, Var) else h), given
                    if isinstance(a, Const) and isinstance(b, Const):
                        if a != b:
                            break
                    elif a != b:
                        equal[b if isinstance(b, Var) else a] = a if isinstance(b, Var) else b
            else:
                sub = lambda x, names=names, tag=tag: rename(x, names, tag)
                merge = lambda x, equal=equal: equal.get(x, x)
                body = (*r.body[:at], *(Atom(a.pred, tuple(map(sub, a.args))) for a in inner.body), *r.body[at + 1 :])
                differ = (*r.differ, *((sub(a), sub(b)) for a, b in inner.differ))
                both = lambda xs, merge=merge: tuple(map(merge, xs))
                yield from expand(Rule(Atom(r.head.pred, both(r.head.args)), tuple(Atom(a.pred, both(a.args)) for a in body), tuple(both(d) for d in differ)))

    return Program(tuple(x for r in p.rules if r.head.pred == p.carrier for x in expand(r)), p.carrier, p.names)


def from_program(p: Program) -> PatternSet:
    """Patterns of a program without recursion: atoms become edges, heads output rows; nodes still differ there."""
    flat = unfold_program(p)
    return PatternSet(tuple(Pattern(tuple((a.args[0], Hop(tuple(a.args[2:])), a.args[1]) for a in r.body), r.head.args) for r in flat.rules))


def partitions(items: list) -> Iterator[list[list]]:
    """All set partitions."""
    if not items:
        yield []
        return
    head, *rest = items
    for part in partitions(rest):
        yield [[head], *part]
        for i in range(len(part)):
            yield [*part[:i], [head, *part[i]], *part[i + 1 :]]


def contract_nodes(p: Pattern) -> list[Pattern]:
    """All patterns from identifying nodes, the pattern itself first; two constants never meet."""
    out = []
    for part in sorted(partitions(p.nodes()), key=len, reverse=True):
        if any(sum(isinstance(x, Const) for x in block) > 1 for block in part):
            continue
        to = {x: next((y for y in block if isinstance(y, Const)), block[0]) for block in part for x in block}
        edges = tuple(dict.fromkeys((to[u], e, to[v]) for u, e, v in p.edges))
        out.append(Pattern(edges, tuple(to.get(x, x) for x in p.returns)))
    return out


def has_cycle(p: Pattern) -> bool:
    """Whether a pattern has a directed cycle or a loop."""
    left = [(u, v) for u, _, v in p.edges]
    while left:
        heads = {v for _, v in left}
        kept = [(u, v) for u, v in left if u in heads]
        if len(kept) == len(left):
            return True
        left = kept
    return False


def prune_contractions(patterns: list[Pattern], acyclic: bool) -> list[Pattern]:
    """On acyclic data, patterns with a cycle match nothing."""
    return [p for p in patterns if not has_cycle(p)] if acyclic else patterns


def contracted(ps: PatternSet, acyclic: bool = False) -> PatternSet:
    return PatternSet(tuple(q for p in ps.patterns for q in prune_contractions(contract_nodes(p), acyclic)))


def conjunctive(atoms: list[tuple], head: tuple) -> Program:
    """A conjunctive query: one rule over the base relation; names of variables start with ``?``."""
    t = lambda x: Var(x[1:]) if isinstance(x, str) and x.startswith("?") else Wild() if x == "_" else Const(x)
    return Program((Rule(Atom("S", tuple(map(t, head))), tuple(Atom(BASE, tuple(map(t, a))) for a in atoms)),))
