"""Rewrites of patterns: edges that another edge makes redundant."""

from __future__ import annotations

from pathgraph.automaton import compile_expr, includes, is_shortcut_closed
from pathgraph.query import Alt, Const, Expr, Hop, Opt, Pattern, PatternSet, Plus, Seq, Wild, alt, hops, variables


def simplify(e: Expr) -> Expr:
    """Nested closures as one, repeated branches once."""
    if isinstance(e, Plus):
        inner = simplify(e.inner)
        return inner if isinstance(inner, Plus) else Plus(inner)
    if isinstance(e, Alt):
        parts = tuple(dict.fromkeys(map(simplify, e.parts)))
        return parts[0] if len(parts) == 1 else Alt(parts)
    return Seq(tuple(map(simplify, e.parts))) if isinstance(e, Seq) else e


def _plain(e: Expr) -> bool:
    """No variable and no wildcard, so that hops are opaque letters."""
    return not variables(e) and all(type(p).__name__ == "Const" for h in hops(e) for p in h.parts)


def drop_redundant(p: Pattern) -> Pattern:
    """The pattern without edges whose language includes that of another edge between the same nodes."""
    kept = list(dict.fromkeys((u, simplify(e), v) for u, e, v in p.edges))
    for edge in list(kept):
        u, e, v = edge
        for other in kept:
            if other is not edge and (other[0], other[2]) == (u, v) and _plain(e) and _plain(other[1]) and includes(compile_expr(e), compile_expr(other[1])):
                kept.remove(edge)
                break
    return Pattern(tuple(kept), p.returns)


def drop_implied(p: Pattern) -> Pattern:
    """The pattern without edges that two others imply: a shortcut-closed language that holds their sequence."""
    kept = list(p.edges)
    for edge in list(kept):
        u, e, v = edge
        if u == v or not _plain(e) or not is_shortcut_closed(compile_expr(e)):
            continue
        for a in kept:
            for b in kept:
                if edge not in (a, b) and edge in kept and a[0] == u and a[2] == b[0] and b[2] == v and _plain(a[1]) and _plain(b[1]) and includes(compile_expr(e), compile_expr(Seq((a[1], b[1])))):
                    kept.remove(edge)
    return Pattern(tuple(kept), p.returns)


def split_alternation(ps: PatternSet) -> PatternSet:
    """Top-level alternations of single-edge patterns as one pattern for each branch: the same answer relation."""
    out = []
    for p in ps.patterns:
        (u, e, v), *more = p.edges
        out += [Pattern(((u, x, v),), p.returns) for x in e.parts] if isinstance(e, Alt) and not more else [p]
    return PatternSet(tuple(out))


def expand_any(e: Expr, domains: list[list]) -> Expr:
    """Each wildcard as the alternation of its component's values. For reference: the engine tests nothing instead."""
    if isinstance(e, Hop):
        for i, p in enumerate(e.parts):
            if isinstance(p, Wild):
                return alt(*(expand_any(Hop((*e.parts[:i], Const(v), *e.parts[i + 1 :])), domains) for v in domains[i]))
        return e
    if isinstance(e, (Plus, Opt)):
        return type(e)(expand_any(e.inner, domains))
    return type(e)(tuple(expand_any(p, domains) for p in e.parts))
