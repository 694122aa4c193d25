"""Search per source against a broadcast graph: for relevant edges below a counted bound only.

Sources are dealt over tasks. Each search walks the product of graph, automaton and bindings breadth first and keeps
one shortest walk per state; where that walk is simple, the pair is certified. What is left is enumerated depth first
with the visited nodes, through product states that still lead to a pair that is missing. Budgets raise, never cut.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator
from contextlib import contextmanager
from contextvars import ContextVar

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from pathgraph.automaton import Automaton
from pathgraph.model import EdgeTable
from pathgraph.query import Const, Hop, Var

MAX_STEPS = 50_000_000
#: Relevant edges up to which a graph may be broadcast; below 0: none ever is.
MAX_EDGES: ContextVar[int] = ContextVar("MAX_EDGES", default=400_000)


@contextmanager
def at_most(edges: int):
    """Plans that are made within broadcast graphs of up to ``edges`` only."""
    token = MAX_EDGES.set(edges)
    try:
        yield
    finally:
        MAX_EDGES.reset(token)


def fits(g: EdgeTable, most: int | None = None) -> bool:
    """Whether the graph has at most ``most`` edges (MAX_EDGES; below 0: never). Every broadcast asks this first."""
    most = MAX_EDGES.get() if most is None else most
    return most >= 0 and g.df.limit(most + 1).count() <= most


def _plain(x):
    return tuple(map(_plain, x.values())) if isinstance(x, dict) else x


def _arrow(values: list, kind: pa.DataType) -> pa.Array:
    if pa.types.is_struct(kind):
        return pa.array([None if v is None else dict(zip((f.name for f in kind), v, strict=True)) for v in values], kind)
    if pa.types.is_list(kind) and pa.types.is_struct(kind.value_type):
        fields = [f.name for f in kind.value_type]
        return pa.array([[dict(zip(fields, x, strict=True)) for x in v] for v in values], kind)
    return pa.array(values, kind)


class Graph:
    """Adjacency by hop. Edges are numbered; a hop's edges also bind variables."""

    def __init__(self, edges: list[tuple], a: Automaton, names: list[str], budget: int = MAX_STEPS):
        self.a, self.names, self.budget = a, names, budget
        self.labels = [tuple(e[2:]) for e in edges]
        self.out: dict[Hop, dict] = {}
        self.by_value: dict[Hop, dict] = {}
        self.slots: dict[Hop, list[int]] = {}
        for h in set(a.letters):
            self.slots[h] = [names.index(n) for n in sorted({p.name for p in h.parts if isinstance(p, Var)})]
            out, by = self.out.setdefault(h, {}), self.by_value.setdefault(h, {})
            for i, (src, dst, *labels) in enumerate(edges):
                got: dict[str, object] = {}
                for p, x in zip(h.parts, labels, strict=True):
                    if isinstance(p, Const) and p.value != x or isinstance(p, Var) and got.setdefault(p.name, x) != x:
                        break
                else:
                    values = tuple(got[names[k]] for k in self.slots[h])
                    out.setdefault(src, []).append((dst, values, i))
                    if values:
                        by.setdefault((src, values), []).append((dst, values, i))

    def steps(self, node, state: int, binding: tuple) -> Iterator[tuple]:
        """(next node, next state, next binding, edge)"""
        for q in self.a.moves[state]:
            h = self.a.letters[q - 1]
            slots = self.slots[h]
            known = tuple(binding[k] for k in slots)
            if slots and None not in known:
                for dst, _, i in self.by_value[h].get((node, known), ()):
                    yield dst, q, binding, i
                continue
            for dst, values, i in self.out[h].get(node, ()):
                if all(k is None or k == v for k, v in zip(known, values, strict=True)):
                    if slots:
                        new = list(binding)
                        for k, v in zip(slots, values, strict=True):
                            new[k] = v
                        yield dst, q, tuple(new), i
                    else:
                        yield dst, q, binding, i

    def walks(self, source) -> tuple[dict, dict]:
        """Reached product states with their parent, and by state its shortest node sequence's parent link."""
        start = (source, 0, (None,) * len(self.names))
        parent, queue = {start: None}, deque([start])
        while queue:
            now = queue.popleft()
            for dst, q, b, _ in self.steps(*now):
                nxt = (dst, q, b)
                if nxt not in parent:
                    parent[nxt] = now
                    queue.append(nxt)
        return parent, start

    def shortest(self, source) -> dict:
        """(target, binding) -> node sequence of a shortest walk to another end, the least among equals; level by level."""
        start = (source, 0, (None,) * len(self.names))
        best, seen, level = {}, {start}, {start: (source,)}
        while level:
            ahead: dict = {}
            for now, path in level.items():
                for dst, q, b, _ in self.steps(*now):
                    nxt = (dst, q, b)
                    if dst != now[0] and nxt not in seen and (nxt not in ahead or (*path, dst) < ahead[nxt]):
                        ahead[nxt] = (*path, dst)
            seen |= ahead.keys()
            found: dict = {}
            for (node, q, b), path in ahead.items():
                if q in self.a.final and node != source and (node, b) not in best:
                    found[node, b] = min(path, found.get((node, b), path))
            best |= found
            level = ahead
        return best

    def witness(self, parent: dict, state) -> list:
        out = []
        while state is not None:
            out.append(state[0])
            state = parent[state]
        return out[::-1]

    def pairs(self, source, walk: bool, closed: bool = False) -> set[tuple]:
        """(target, binding) of walks, or of simple paths, with another end; with ``closed``, of simple cycles instead."""
        parent, start = self.walks(source)
        found = {s for s in parent if s[1] in self.a.final and (s[0] == source) == closed and s != start}
        keys = {(s[0], s[2]) for s in found}
        if walk:
            return keys
        good = set()
        for s in found:
            nodes = self.witness(parent, s)
            if closed and len(set(nodes)) == len(nodes) - 1 or not closed and len(set(nodes)) == len(nodes):
                good.add((s[0], s[2]))
        left = keys - good
        if left:
            live = self._leading(parent, {s for s in found if (s[0], s[2]) in left})
            for path, binding, _, _ in self.paths(source, live, lambda: bool(left), closed):
                good.add((path[-1], binding))
                left.discard((path[-1], binding))
        return good

    def _leading(self, parent: dict, ends: set) -> set:
        """Product states from which one of ``ends`` can be reached."""
        back: dict = {}
        for s in parent:
            for dst, q, b, _ in self.steps(*s):
                back.setdefault((dst, q, b), []).append(s)
        live, queue = set(ends), deque(ends)
        while queue:
            for s in back.get(queue.popleft(), ()):
                if s not in live:
                    live.add(s)
                    queue.append(s)
        return live

    def paths(self, source, live: set | None = None, more=lambda: True, closed: bool = False, most: int | None = None) -> Iterator[tuple]:
        """(nodes, binding, edges, states) of each simple path from ``source`` that the automaton accepts, each path once per binding."""
        budget = self.budget
        stack = [((source,), (), frozenset({(0, (None,) * len(self.names))}))]
        while stack and more():
            nodes, edges, states = stack.pop()
            ahead: dict[tuple, set] = {}
            for q0, b0 in states:
                for dst, q, b, i in self.steps(nodes[-1], q0, b0):
                    if (dst not in nodes or closed and dst == source) and (live is None or (dst, q, b) in live):
                        ahead.setdefault((dst, i), set()).add((q, b))
            for (dst, i), nxt in ahead.items():
                budget -= 1
                if budget < 0:
                    raise RuntimeError(f"more than {self.budget} partial paths from {source!r}")
                path = (*nodes, dst)
                if (dst == source) == closed:
                    for b in {b for q, b in nxt if q in self.a.final}:
                        yield path, b, (*edges, i), nxt
                if dst != source and (most is None or len(edges) + 1 < most):
                    stack.append((path, (*edges, i), frozenset(nxt)))


def _broadcast(g: EdgeTable, a: Automaton, names: list[str]):
    table = g.df.select("src", "dst", *g.names).toArrow()
    rows = list(zip(*([_plain(x) for x in c.to_pylist()] for c in table.columns), strict=True)) if table.num_rows else []
    rows.sort(key=repr)
    return g.spark.sparkContext.broadcast((rows, a, names, MAX_STEPS)), sorted({r[0] for r in rows}, key=repr)


def _run(g: EdgeTable, a: Automaton, names: list[str], source, rows_of, extra: list[tuple[str, str, pa.DataType]]) -> DataFrame:
    """(s, *extra) for each source; rows_of(graph, source) gives tuples of the extra columns. source: one, a table of them (s), or None for all."""
    shared, sources = _broadcast(g, a, names)
    if isinstance(source, DataFrame):
        wanted = {_plain(x) for x in g.df.select(F.col("src").alias("s")).distinct().join(source, "s", "left_semi").toArrow()["s"].to_pylist()}
        sources = [s for s in sources if s in wanted]
    elif source is not None:
        sources = [source] if source in set(sources) else []
    node = g.df.schema["src"].dataType
    kinds = [to_arrow_type(node), *(k for _, _, k in extra)]
    cols = ["s", *(n for n, _, _ in extra)]
    picked = g.spark.sparkContext.broadcast(sources)

    def run(batches):
        graph = Graph(*shared.value)
        for batch in batches:
            out = [(s, *r) for i in batch.column(0).to_pylist() for s in [picked.value[i]] for r in rows_of(graph, s)]
            for at in range(0, max(1, len(out)), 20_000):
                part = out[at : at + 20_000]
                yield pa.RecordBatch.from_arrays([_arrow([r[k] for r in part], kind) for k, kind in enumerate(kinds)], names=cols)

    schema = ", ".join([f"s {node.simpleString()}", *(f"{n} {t}" for n, t, _ in extra)])
    tasks = max(1, min(len(sources), g.spark.sparkContext.defaultParallelism))
    return g.spark.range(0, len(sources), 1, tasks).mapInArrow(run, schema)


def kept_label(g: EdgeTable, a: Automaton) -> str | None:
    """The label column in which every hop binds one variable: a path stays within the edges of one of its values."""
    for i, n in enumerate(g.names):
        parts = {h.parts[i] for h in a.letters}
        if len(parts) == 1 and isinstance(next(iter(parts)), Var):
            return n
    return None


def parts_fit(g: EdgeTable, label: str, most: int | None = None) -> bool:
    """Whether no value of ``label`` has more than ``most`` edges (MAX_EDGES; below 0: never)."""
    most = MAX_EDGES.get() if most is None else most
    return most >= 0 and g.df.groupBy(label).count().where(F.col("count") > most).isEmpty()


def pairs_by_label(g: EdgeTable, a: Automaton, names: list[str], label: str, source=None, walk: bool = False) -> DataFrame:
    """As pairs(), where every path stays within one value of ``label``: the values are dealt over tasks, each is searched by itself and nothing is broadcast."""
    edges = g.df.select("src", "dst", *g.names)
    if isinstance(source, DataFrame):
        start = edges.join(source.select(F.col("s").alias("src")).distinct().withColumn("__start", F.lit(True)), "src", "left").select("src", "dst", *g.names, F.coalesce("__start", F.lit(False)).alias("__start"))
    else:
        start = edges.withColumn("__start", F.lit(True) if source is None else F.col("src") == F.lit(source))
    node = g.df.schema["src"].dataType
    extra = [("s", node.simpleString(), to_arrow_type(node)), ("t", node.simpleString(), to_arrow_type(node)), *_binding_columns(g, a, names)]
    at = 2 + g.names.index(label)

    def searched(rows: list[tuple]) -> Iterator[tuple]:
        graph = Graph([r[:-1] for r in rows], a, names)
        for s in sorted({r[0] for r in rows if r[-1]}, key=repr):
            yield from ((s, x, *b) for x, b in sorted(graph.pairs(s, walk), key=repr))

    def batch_of(out: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([_arrow([r[k] for r in out], kind) for k, (_, _, kind) in enumerate(extra)], names=[n for n, _, _ in extra])

    def values(batches) -> Iterator[list[tuple]]:
        rows = []
        for batch in batches:
            for r in zip(*([_plain(x) for x in c.to_pylist()] for c in batch.columns), strict=True):
                if rows and (rows[-1][at] != r[at] or r[at] is None):  # null equals nothing
                    yield rows
                    rows = []
                rows.append(r)
        if rows:
            yield rows

    def run(batches):
        out = []
        for found in (r for rows in values(batches) for r in searched(rows)):
            out.append(found)
            if len(out) == 20_000:
                yield batch_of(out)
                out = []
        yield batch_of(out)

    return start.repartition(label).sortWithinPartitions(label, "src", "dst").mapInArrow(run, ", ".join(f"{n} {t}" for n, t, _ in extra))


def _binding_columns(g: EdgeTable, a: Automaton, names: list[str]) -> list[tuple[str, str, pa.DataType]]:
    out = []
    for v in names:
        i = next(h.parts.index(Var(v)) for h in a.letters if Var(v) in h.parts)
        kind = g.df.schema[g.names[i]].dataType
        out.append((f"e_{v}", kind.simpleString(), to_arrow_type(kind)))
    return out


def pairs(g: EdgeTable, a: Automaton, names: list[str], source=None, walk: bool = False, closed: bool = False) -> DataFrame:
    """(s, t, e_...) by a search from each source."""
    node = g.df.schema["src"].dataType
    t = ("t", node.simpleString(), to_arrow_type(node))
    return _run(g, a, names, source, lambda graph, s: [(x, *b) for x, b in sorted(graph.pairs(s, walk, closed), key=repr)], [t, *_binding_columns(g, a, names)])


def shortest(g: EdgeTable, a: Automaton, names: list[str], source=None) -> DataFrame:
    """(s, t, e_..., path): a shortest walk to each end, by a search from each source."""
    node = g.df.schema["src"].dataType
    extra = [("t", node.simpleString(), to_arrow_type(node)), *_binding_columns(g, a, names), ("path", f"array<{node.simpleString()}>", pa.list_(to_arrow_type(node)))]
    return _run(g, a, names, source, lambda graph, s: ((t, *b, list(p)) for (t, b), p in graph.shortest(s).items()), extra)


def paths(g: EdgeTable, a: Automaton, names: list[str], source=None, most: int | None = None) -> DataFrame:
    """(s, t, e_..., nodes, edges) of all simple paths of at most ``most`` hops; edges are numbers that tell parallel edges apart."""
    node = g.df.schema["src"].dataType
    extra = [("t", node.simpleString(), to_arrow_type(node)), *_binding_columns(g, a, names), ("nodes", f"array<{node.simpleString()}>", pa.list_(to_arrow_type(node))), ("edges", "array<bigint>", pa.list_(pa.int64()))]
    return _run(g, a, names, source, lambda graph, s: ((p[-1], *b, list(p), list(e)) for p, b, e, _ in graph.paths(s, most=most)), extra)


def labelled_paths(g: EdgeTable, a: Automaton, names: list[str], source=None, most: int | None = None) -> DataFrame:
    """As paths(), with the labels of the edges: array of structs of the label columns."""
    node = g.df.schema["src"].dataType
    label = ", ".join(f"{n}:{g.df.schema[n].dataType.simpleString()}" for n in g.names)
    kind = pa.struct([(n, to_arrow_type(g.df.schema[n].dataType)) for n in g.names])
    extra = [("t", node.simpleString(), to_arrow_type(node)), *_binding_columns(g, a, names), ("nodes", f"array<{node.simpleString()}>", pa.list_(to_arrow_type(node))), ("labels", f"array<struct<{label}>>", pa.list_(kind))]
    def rows(graph: Graph, s):
        return ((p[-1], *b, list(p), [graph.labels[i] for i in e]) for p, b, e, _ in graph.paths(s, most=most))

    return _run(g, a, names, source, rows, extra)
