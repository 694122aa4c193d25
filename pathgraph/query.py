"""Query syntax: hops, path expressions, patterns and pattern sets, as immutable values."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass


@dataclass(frozen=True)
class Var:
    """A variable: of a node, or of a label component."""

    name: str


@dataclass(frozen=True)
class Const:
    value: object


@dataclass(frozen=True)
class Wild:
    """Any value, chosen anew at each step."""


ANY = Wild()
Term = Var | Const | Wild


def term(x) -> Term:
    return x if isinstance(x, (Var, Const, Wild)) else Const(x)


class Expr:
    """A path expression: ``a | b`` alternation, ``a / b`` sequence, ``+a`` positive closure."""

    def __or__(self, other: Expr) -> Expr:
        return alt(self, other)

    def __truediv__(self, other: Expr) -> Expr:
        return seq(self, other)

    def __pos__(self) -> Expr:
        return plus(self)


@dataclass(frozen=True)
class Hop(Expr):
    parts: tuple[Term, ...]


@dataclass(frozen=True)
class Alt(Expr):
    parts: tuple[Expr, ...]


@dataclass(frozen=True)
class Seq(Expr):
    parts: tuple[Expr, ...]


@dataclass(frozen=True)
class Plus(Expr):
    inner: Expr


@dataclass(frozen=True)
class Opt(Expr):
    inner: Expr


def hop(*parts) -> Hop:
    return Hop(tuple(map(term, parts)))


def var(name: str) -> Var:
    return Var(name)


def const(value) -> Const:
    return Const(value)


def _flat(kind: type, parts: tuple[Expr, ...]) -> tuple[Expr, ...]:
    return tuple(y for x in parts for y in (x.parts if isinstance(x, kind) else (x,)))


def alt(*parts: Expr) -> Expr:
    return parts[0] if len(parts) == 1 else Alt(_flat(Alt, parts))


def seq(*parts: Expr) -> Expr:
    return parts[0] if len(parts) == 1 else Seq(_flat(Seq, parts))


def plus(inner: Expr) -> Expr:
    return inner if isinstance(inner, Plus) else Plus(inner)


def opt(inner: Expr) -> Expr:
    """None or one: sugar inside longer expressions; an expression that may be empty as a whole is refused."""
    return Opt(inner)


def repeat(inner: Expr, least: int, most: int) -> Expr:
    return seq(*[inner] * least, *[opt(inner)] * (most - least))


def hops(e: Expr) -> Iterator[Hop]:
    """Hops of an expression, left to right."""
    if isinstance(e, Hop):
        yield e
    else:
        for x in getattr(e, "parts", None) or (e.inner,):
            yield from hops(x)


def is_dashed(e: Expr) -> bool:
    """Whether the expression holds a closure."""
    return isinstance(e, Plus) or any(map(is_dashed, getattr(e, "parts", ()) if not isinstance(e, Hop) else ())) or isinstance(e, Opt) and is_dashed(e.inner)


def variables(e: Expr) -> dict[str, set[int]]:
    """Variables of an expression and the label components they stand in."""
    out: dict[str, set[int]] = {}
    for h in hops(e):
        for i, p in enumerate(h.parts):
            if isinstance(p, Var):
                out.setdefault(p.name, set()).add(i)
    return out


@dataclass(frozen=True)
class Pattern:
    """Edges (tail, expression, head) between node terms, and the terms of the output row; equal terms are one node."""

    edges: tuple[tuple[Term, Expr, Term], ...]
    returns: tuple[Term, ...] = ()

    @staticmethod
    def of(*edges, returns=()) -> Pattern:
        return Pattern(tuple((term(u), e, term(v)) for u, e, v in edges), tuple(map(term, returns)))

    def nodes(self) -> list[Term]:
        return list(dict.fromkeys(n for u, _, v in self.edges for n in (u, v)))

    def label_variables(self) -> dict[str, set[int]]:
        out: dict[str, set[int]] = {}
        for _, e, _ in self.edges:
            for k, at in variables(e).items():
                out.setdefault(k, set()).update(at)
        return out


@dataclass(frozen=True)
class PatternSet:
    """A query: the union of its patterns."""

    patterns: tuple[Pattern, ...]

    @staticmethod
    def of(*patterns: Pattern) -> PatternSet:
        return PatternSet(tuple(patterns))


class QueryError(ValueError):
    """A query that doesn't fit its graph or itself."""


def analyze(ps: PatternSet, arity: int) -> PatternSet:
    """``ps`` if well formed for labels of ``arity`` components: arity, scope of output, no empty path, equal widths."""
    from pathgraph.automaton import compile_expr

    widths = {len(p.returns) for p in ps.patterns}
    if len(widths) > 1:
        raise QueryError(f"output rows of different widths: {sorted(widths)}")
    for p in ps.patterns:
        if not p.edges:
            raise QueryError("a pattern needs an edge")
        for u, e, v in p.edges:
            if isinstance(u, Wild) or isinstance(v, Wild):
                raise QueryError("a node is a constant or a variable")
            for h in hops(e):
                if len(h.parts) != arity:
                    raise QueryError(f"a hop of {len(h.parts)} components on labels of {arity}")
            compile_expr(e)
        known = {n.name for n in p.nodes() if isinstance(n, Var)} | set(p.label_variables())
        for t in p.returns:
            if isinstance(t, Wild) or isinstance(t, Var) and t.name not in known:
                raise QueryError(f"{t} in the output row isn't in the pattern")
    return ps


def identity_query(arity: int) -> PatternSet:
    """The query that gives back the relation; its contracted form keeps loops."""
    labels = [Var(f"l{i}") for i in range(arity)]
    x, y, e = Var("x"), Var("y"), Hop(tuple(labels))
    return PatternSet.of(Pattern(((x, e, y),), (x, y, *labels)), Pattern(((x, e, x),), (x, x, *labels)))
