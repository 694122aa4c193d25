"""The string form of pattern sets.

    set = match {"union" match};  match = "match" edge {"," edge} ["return" term {"," term}]
    edge = node "-[" expr "]->" node;  expr = seq {"|" seq};  seq = post {"/" post}
    post = atom {"+" | "?" | "{" m "," n "}"};  atom = "(" expr ")" | hop;  hop = term | "<" [term {"," term}] ">"

A node or output term is a variable (a bare name or ?name) or a literal; a hop's term is a literal, ?name, or _.
"""

from __future__ import annotations

import re

from pathgraph.query import ANY, Alt, Const, Expr, Hop, Opt, Pattern, PatternSet, Plus, QueryError, Seq, Term, Var, Wild, alt, opt, plus, repeat, seq

TOKEN = re.compile(r"\s*(-\[|\]->|\"(?:[^\"\\]|\\.)*\"|'(?:[^'\\]|\\.)*'|-?\d+(?:\.\d+)?|\?[A-Za-z]\w*|[A-Za-z]\w*|[|/+?{}()<>,_])")


class _Reader:
    def __init__(self, text: str):
        self.tokens, at = [], 0
        while at < len(text.rstrip()):
            if not (m := TOKEN.match(text, at)):
                raise QueryError(f"unexpected {text[at : at + 12]!r} at {at}")
            self.tokens.append(m[1])
            at = m.end()
        self.at = 0

    def peek(self) -> str | None:
        return self.tokens[self.at] if self.at < len(self.tokens) else None

    def take(self, want: str | None = None) -> str:
        got = self.peek()
        if got is None or want is not None and got != want:
            raise QueryError(f"expected {want or 'more'}, got {got}")
        self.at += 1
        return got

    def term(self, bare: bool) -> Term:
        t = self.take()
        if t[0] in "'\"":
            return Const(re.sub(r"\\(.)", r"\1", t[1:-1]))
        if re.fullmatch(r"-?\d+", t):
            return Const(int(t))
        if re.fullmatch(r"-?\d+\.\d+", t):
            return Const(float(t))
        if t[0] == "?" and len(t) > 1:
            return Var(t[1:])
        if t == "_":
            return ANY
        if bare and re.fullmatch(r"[A-Za-z]\w*", t):
            return Var(t)
        raise QueryError(f"no term: {t}")

    def list_of(self, read) -> list:
        out = [read()]
        while self.peek() == ",":
            self.take()
            out.append(read())
        return out

    def expr(self) -> Expr:
        parts = [self.sequence()]
        while self.peek() == "|":
            self.take()
            parts.append(self.sequence())
        return alt(*parts)

    def sequence(self) -> Expr:
        parts = [self.post()]
        while self.peek() == "/":
            self.take()
            parts.append(self.post())
        return seq(*parts)

    def post(self) -> Expr:
        if self.peek() == "(":
            self.take()
            e = self.expr()
            self.take(")")
        elif self.peek() == "<":
            self.take()
            parts = [] if self.peek() == ">" else self.list_of(lambda: self.term(False))
            self.take(">")
            e = Hop(tuple(parts))
        else:
            e = Hop((self.term(False),))
        while self.peek() in ("+", "?", "{"):
            match self.take():
                case "+":
                    e = plus(e)
                case "?":
                    e = opt(e)
                case _:
                    m = int(self.take())
                    self.take(",")
                    n = int(self.take())
                    self.take("}")
                    e = repeat(e, m, n)
        return e

    def edge(self):
        u = self.term(True)
        self.take("-[")
        e = self.expr()
        self.take("]->")
        return u, e, self.term(True)

    def match(self) -> Pattern:
        self.take("match")
        edges = self.list_of(self.edge)
        returns: list[Term] = []
        if self.peek() == "return":
            self.take()
            returns = self.list_of(lambda: self.term(True))
        return Pattern(tuple(edges), tuple(returns))


def parse(text: str) -> PatternSet:
    r = _Reader(text)
    patterns = [r.match()]
    while r.peek() is not None:
        r.take("union")
        patterns.append(r.match())
    return PatternSet(tuple(patterns))


def _term(t: Term) -> str:
    if isinstance(t, Wild):
        return "_"
    if isinstance(t, Var):
        return f"?{t.name}"
    return "'" + re.sub(r"(['\\])", r"\\\1", t.value) + "'" if isinstance(t.value, str) else str(t.value)


def render_expr(e: Expr) -> str:
    if isinstance(e, Hop):
        return _term(e.parts[0]) if len(e.parts) == 1 else "<" + ", ".join(map(_term, e.parts)) + ">"
    if isinstance(e, Alt):
        return " | ".join(map(render_expr, e.parts))
    if isinstance(e, Seq):
        return " / ".join(f"({render_expr(p)})" if isinstance(p, Alt) else render_expr(p) for p in e.parts)
    inner = render_expr(e.inner)
    return (f"({inner})" if isinstance(e.inner, (Alt, Seq)) else inner) + ("+" if isinstance(e, Plus) else "?" if isinstance(e, Opt) else "")


def render(ps: PatternSet) -> str:
    """Text that parses to the same set."""

    def one(p: Pattern) -> str:
        edges = ", ".join(f"{_term(u)} -[{render_expr(e)}]-> {_term(v)}" for u, e, v in p.edges)
        return f"match {edges}" + (f" return {', '.join(map(_term, p.returns))}" if p.returns else "")

    return " union ".join(map(one, ps.patterns))


def to_dot(ps: PatternSet) -> str:
    """A drawing: closures are dashed edges."""
    from pathgraph.query import is_dashed

    out = ["digraph {"]
    for i, p in enumerate(ps.patterns):
        for u, e, v in p.edges:
            out.append(f'  "{i}:{_term(u)}" -> "{i}:{_term(v)}" [label="{render_expr(e)}"{", style=dashed" if is_dashed(e) else ""}];'.replace('\\"', "'"))
    return "\n".join([*out, "}"])
