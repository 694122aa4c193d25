"""Path expressions as position automata (no empty moves), and decisions on their languages."""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass
from itertools import product

from pathgraph.query import Alt, Expr, Hop, Opt, Plus, QueryError, Seq, is_dashed


@dataclass(frozen=True)
class Automaton:
    """State 0 starts; state p > 0 is entered by reading ``letters[p - 1]``. moves: state -> states that may follow."""

    letters: tuple[Hop, ...]
    moves: tuple[frozenset[int], ...]
    final: frozenset[int]

    def entries(self) -> dict[int, list[int]]:
        """state -> states it may be entered from."""
        out: dict[int, list[int]] = {p: [] for p in range(1, len(self.letters) + 1)}
        for a, bs in enumerate(self.moves):
            for b in bs:
                out[b].append(a)
        return out

    def step(self, states: frozenset[int], letter: Hop) -> frozenset[int]:
        return frozenset(b for a in states for b in self.moves[a] if self.letters[b - 1] == letter)


def compile_expr(e: Expr) -> Automaton:
    """The position automaton of ``e``; refuses expressions that match the empty path."""
    letters: list[Hop] = []
    follow: dict[int, set[int]] = {0: set()}

    def walk(x: Expr) -> tuple[bool, set[int], set[int]]:
        """(may be empty, first positions, last positions)"""
        if isinstance(x, Hop):
            letters.append(x)
            follow[len(letters)] = set()
            return False, {len(letters)}, {len(letters)}
        if isinstance(x, Opt):
            _, first, last = walk(x.inner)
            return True, first, last
        if isinstance(x, Plus):
            empty, first, last = walk(x.inner)
            for p in last:
                follow[p] |= first
            return empty, first, last
        parts = [walk(y) for y in x.parts]
        if isinstance(x, Alt):
            return any(p[0] for p in parts), set().union(*(p[1] for p in parts)), set().union(*(p[2] for p in parts))
        assert isinstance(x, Seq)
        empty, first, last = parts[0]
        for e2, f2, l2 in parts[1:]:
            for p in last:
                follow[p] |= f2
            first, last, empty = (first | f2 if empty else first), (last | l2 if e2 else l2), empty and e2
        return empty, first, last

    empty, first, last = walk(e)
    if empty:
        raise QueryError("the expression matches the empty path")
    follow[0] = first
    return Automaton(tuple(letters), tuple(frozenset(follow[p]) for p in range(len(letters) + 1)), frozenset(last))


def unfold(e: Expr, most: int = 64) -> list[tuple[Hop, ...]] | None:
    """All hop sequences of an expression without closure; None for one with closure or with more than ``most``."""
    if is_dashed(e):
        return None

    def words(x: Expr) -> list[tuple[Hop, ...]]:
        if isinstance(x, Hop):
            return [(x,)]
        if isinstance(x, Opt):
            return [(), *words(x.inner)]
        if isinstance(x, Alt):
            return [w for y in x.parts for w in words(y)]
        return [tuple(h for w in ws for h in w) for ws in product(*map(words, x.parts))]

    found = [w for w in dict.fromkeys(words(e)) if w]
    return found if len(found) <= most else None


def includes(big: Automaton, small: Automaton) -> bool:
    """Whether every word of ``small`` is one of ``big``; hops are opaque letters."""
    start = (frozenset({0}), frozenset({0}))
    seen, queue = {start}, deque([start])
    while queue:
        s, b = queue.popleft()
        for letter in {small.letters[q - 1] for p in s for q in small.moves[p]}:
            nxt = (small.step(s, letter), big.step(b, letter))
            if nxt[0] & small.final and not nxt[1] & big.final:
                return False
            if nxt not in seen:
                seen.add(nxt)
                queue.append(nxt)
    return True


def is_shortcut_closed(a: Automaton) -> bool:
    """Whether every word stays in the language when any factor is cut out and something is left.

    Then walks and simple paths have the same pairs of different ends.
    """
    after: list[set[int]] = []
    for p in range(len(a.moves)):
        reach, queue = set(), deque(a.moves[p])
        while queue:
            if (q := queue.popleft()) not in reach:
                reach.add(q)
                queue.extend(a.moves[q])
        after.append(reach)
    jump = lambda states: frozenset(q for p in states for q in after[p])
    zero = frozenset({0})
    start = (zero, jump(zero), zero)  # before the cut, after it, and the whole language beside
    seen, queue = {start}, deque([start])
    while queue:
        before, later, whole = queue.popleft()
        for letter in set(a.letters):
            b = a.step(before, letter)
            nxt = (b, a.step(later, letter) | jump(b), a.step(whole, letter))
            if not nxt[0] and not nxt[1]:
                continue
            if nxt[1] & a.final and not nxt[2] & a.final:
                return False
            if nxt not in seen:
                seen.add(nxt)
                queue.append(nxt)
    return True
