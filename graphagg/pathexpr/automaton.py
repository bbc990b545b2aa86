"""Path expressions over direction-adorned edge types, compiled to minimal deterministic automata.

Syntax: `E>` along a directed edge, `<E` against it, `E` over an undirected one; `_>`, `<_`, `_` for any type and `ANY`
for all of these; `.` then, `|` or, `*` with optional bounds `*2`, `*1..3`, `*2..`, `*..3`, and parentheses. A deterministic
automaton gives each path one run, so paths are never counted twice.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

TOKEN = re.compile(r"\s*(?:(?P<sym><?[A-Za-z_]\w*>?)|(?P<star>\*(?:(?P<lo>\d+)?(?P<dots>\.\.)?(?P<hi>\d+)?)?)|(?P<op>[.|()]))")


@dataclass(frozen=True)
class Symbol:
    type: str
    direction: str  # "out", "in" or "both"


def symbols(schema: dict[str, bool]) -> list[Symbol]:
    """The alphabet of a schema of edge types (name to whether it is directed)."""
    return [Symbol(t, d) for t in sorted(schema) for d in (("out", "in") if schema[t] else ("both",))]


def parse(text: str):
    """("sym", name), ("cat" | "or", parts) or ("rep", part, low, high or None)."""
    tokens, at = [], 0
    text = text.strip()
    while at < len(text):
        m = TOKEN.match(text, at)
        if not m or m.end() == at:
            raise ValueError(f"unexpected {text[at:]!r} in path expression {text!r}")
        tokens.append(m)
        at = m.end()
    tokens.reverse()
    op = lambda: tokens[-1]["op"] if tokens else None

    def alternatives():
        parts = [sequence()]
        while op() == "|":
            tokens.pop()
            parts.append(sequence())
        return parts[0] if len(parts) == 1 else ("or", parts)

    def sequence():
        parts = [repeated()]
        while op() == ".":
            tokens.pop()
            parts.append(repeated())
        return parts[0] if len(parts) == 1 else ("cat", parts)

    def repeated():
        if not tokens:
            raise ValueError(f"path expression {text!r} ends early")
        m = tokens.pop()
        if m["op"] == "(":
            part = alternatives()
            if op() != ")":
                raise ValueError(f"missing ) in {text!r}")
            tokens.pop()
        elif m["sym"]:
            part = ("sym", m["sym"])
        else:
            raise ValueError(f"unexpected {m[0]!r} in {text!r}")
        while tokens and tokens[-1]["star"]:
            s = tokens.pop()
            low, high = (int(s[k]) if s[k] else None for k in ("lo", "hi"))
            if not s["dots"] and low is not None:
                high = low
            part = ("rep", part, low or 0, high)
        return part

    out = alternatives()
    if tokens:
        raise ValueError(f"unexpected {tokens[-1][0]!r} in {text!r}")
    return out


def fixed_length(ast) -> int | None:
    """The length that all matching paths share, if the expression says so."""
    kind = ast[0]
    if kind == "sym":
        return 1
    if kind == "rep":
        n = fixed_length(ast[1])
        return n * ast[2] if n is not None and ast[2] == ast[3] else None
    lengths = [fixed_length(x) for x in ast[1]]
    if None in lengths or kind == "or" and len(set(lengths)) > 1:
        return None
    return sum(lengths) if kind == "cat" else lengths[0]


@dataclass(frozen=True)
class Dfa:
    start: int
    accept: frozenset
    delta: dict  # (state, index of symbol) -> state
    alphabet: tuple

    @property
    def states(self) -> int:
        return 1 + max([self.start, *(q for q, _ in self.delta), *self.delta.values()])

    def accepts(self, word) -> bool:
        q = self.start
        for s in word:
            q = self.delta.get((q, self.alphabet.index(s)))
            if q is None:
                return False
        return q in self.accept


def _stands_for(name: str, alphabet) -> set[int]:
    if name == "ANY":
        return set(range(len(alphabet)))
    direction = "in" if name[0] == "<" else "out" if name[-1] == ">" else "both"
    own = name.strip("<>")
    return {i for i, s in enumerate(alphabet) if s.direction == direction and own in ("_", s.type)}


def compile_path(path, schema: dict[str, bool]) -> Dfa:
    """The minimal automaton of a path expression (text or tree) over a schema."""
    ast = parse(path) if isinstance(path, str) else path
    alphabet = tuple(symbols(schema))
    eps: dict[int, set] = {}
    step: dict[tuple[int, int], set] = {}
    count = [0]

    def new():
        count[0] += 1
        return count[0] - 1

    def build(node, a):
        """Adds the part from state a, returns its last state."""
        kind = node[0]
        if kind == "sym":
            b = new()
            for i in _stands_for(node[1], alphabet):
                step.setdefault((a, i), set()).add(b)
            return b
        if kind == "cat":
            for part in node[1]:
                a = build(part, a)
            return a
        end = new()
        if kind == "or":
            for part in node[1]:
                first = new()
                eps.setdefault(a, set()).add(first)
                eps.setdefault(build(part, first), set()).add(end)
            return end
        _, part, low, high = node
        for _ in range(low):
            a = build(part, a)
        if high is None:
            loop = new()
            eps.setdefault(a, set()).add(loop)
            eps.setdefault(build(part, loop), set()).add(loop)
            eps.setdefault(loop, set()).add(end)
        else:
            for _ in range(high - low):
                eps.setdefault(a, set()).add(end)
                a = build(part, a)
            eps.setdefault(a, set()).add(end)
        return end

    first = new()
    last = build(ast, first)

    def closed(states):
        todo, out = list(states), set(states)
        while todo:
            for x in eps.get(todo.pop(), ()):
                if x not in out:
                    out.add(x)
                    todo.append(x)
        return frozenset(out)

    start = closed({first})
    known, todo, delta = {start: 0}, [start], {}
    while todo:
        at = todo.pop()
        for i in range(len(alphabet)):
            to = closed(set().union(*(step.get((s, i), ()) for s in at)))
            if to:
                if to not in known:
                    known[to] = len(known)
                    todo.append(to)
                delta[known[at], i] = known[to]
    accept = {q for s, q in known.items() if last in s}
    # states that lead nowhere go, equivalent ones become one
    live = set(accept)
    while more := {q for (q, _), r in delta.items() if r in live} - live:
        live |= more
    live |= {0}
    delta = {k: r for k, r in delta.items() if k[0] in live and r in live}
    block = {q: int(q in accept) for q in live}
    while True:
        sign = {q: (block[q], tuple(block.get(delta.get((q, i)), -1) for i in range(len(alphabet)))) for q in live}
        ids = {s: k for k, s in enumerate(sorted(set(sign.values())))}
        if len(ids) == len(set(block.values())):
            break
        block = {q: ids[sign[q]] for q in live}
    return Dfa(block[0], frozenset(block[q] for q in accept), {(block[q], i): block[r] for (q, i), r in delta.items()}, alphabet)
