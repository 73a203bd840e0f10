"""Regular expressions over items, compiled into partial deterministic automata.

Grammar: an item; `[a b]` or `[a|b]` one of several; `.` any item; `/name` every item that is called name or carries the
property name, `/prp` every property item; `( )` groups with `|` between alternatives; after any of them `+`, `*`, `?`, a
count such as `3`, or `{n}`, `{n,m}`, `{n,}`. Between items `<n>`, `<n,m>` or `<n,*>` sets the gap there; see windows.py. An item name that ends in digits is read as the item if the alphabet has
it, else as a name and a count. Missing transitions stay missing: there is no sink, so "legal" means something.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Mapping
from dataclasses import dataclass, field

from gapseq.gaps import GapWindow

_GAP = re.compile(r"<\s*(\d+)\s*(?:,\s*(\d+|\*)\s*)?>")
_TOKEN = re.compile(r"\s*(<\s*\d+\s*(?:,\s*(?:\d+|\*)\s*)?>|\{\s*\d+\s*(?:,\s*\d*\s*)?\}|/[^\W\d]\w*?(?=\d|\W|$)|[\[\]()|+*?.]|[^\s\[\]()|+*?.{}/]+)")


@dataclass(frozen=True)
class Automaton:
    alphabet: tuple[str, ...]
    #: state -> item -> state
    delta: tuple[dict[str, int], ...]
    accept: frozenset[int]
    start: int = 0
    #: least number of items from a state to acceptance; states from which it cannot be reached are missing
    to_accept: dict[int, int] = field(default_factory=dict)

    #: a plain automaton leaves gaps to the caller; see windows.py for the other kind
    windowed = False

    def step(self, states: frozenset[int], item: str) -> frozenset[int]:
        return frozenset(n for s in states if (n := self.delta[s].get(item)) is not None)

    def walk(self, elements: Iterable[Iterable[str]], mode: str = "linear") -> frozenset[int]:
        """States after a pattern; empty if it is not legal. linear: the items of a set one after another; element: each set at once."""
        states = frozenset([self.start])
        for element in elements:
            if mode == "linear":
                for item in sorted(element):
                    states = self.step(states, item)
            else:
                states = frozenset().union(*(self.step(states, item) for item in element))
        return states

    def is_legal(self, elements: Iterable[Iterable[str]], mode: str = "linear") -> bool:
        return bool(self.walk(elements, mode))

    def is_valid(self, elements: Iterable[Iterable[str]], mode: str = "linear") -> bool:
        return bool(self.walk(elements, mode) & self.accept)

    @property
    def used(self) -> frozenset[str]:
        return frozenset(i for row in self.delta for i in row)


def _expand(text: str, alphabet: set[str]) -> list[str]:
    """Tokens, with counts split off from names that the alphabet lacks."""
    out, at = [], 0
    text = text.strip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"cannot read {text[at:]!r}")
        t, at = m[1], m.end()
        if t[0] not in "[]()|+*?.{/" and not _GAP.fullmatch(t) and t not in alphabet and (d := re.fullmatch(r"(.*?)(\d+)", t)):
            out += [d[1]] if d[1] else []
            out.append("{" + d[2] + "}")
        else:
            out.append(t)
    return out


class _Parser:
    def __init__(self, tokens: list[str], alphabet: set[str], properties: Mapping[str, Iterable[str]], property_items: Iterable[str]) -> None:
        self.t, self.k = tokens, 0
        self.alphabet, self.properties, self.property_items = alphabet, properties, set(property_items)

    def peek(self) -> str | None:
        return self.t[self.k] if self.k < len(self.t) else None

    def take(self) -> str:
        self.k += 1
        return self.t[self.k - 1]

    def alternatives(self):
        options = [self.row()]
        while self.peek() == "|":
            self.take()
            options.append(self.row())
        return ("or", options) if len(options) > 1 else options[0]

    def row(self):
        parts = []
        while self.peek() not in (None, ")", "|"):
            parts.append(self.repeated())
        return ("row", parts)

    def macro(self, name: str) -> frozenset[str]:
        if name == "prp":
            return frozenset(self.property_items)
        return frozenset(i for i in self.alphabet if i == name or name in self.properties.get(i, ()))

    def atom(self):
        t = self.take()
        if t == "(":
            inner = self.alternatives()
            if self.peek() != ")":
                raise ValueError("missing )")
            self.take()
            return inner
        if t == "[":
            items: set[str] = set()
            while self.peek() != "]":
                if self.peek() is None:
                    raise ValueError("missing ]")
                x = self.take()
                if x != "|":
                    items |= self.macro(x[1:]) if x[0] == "/" else {x}
            self.take()
            return ("one", frozenset(items))
        if t == ".":
            return ("one", frozenset(self.alphabet))
        if t[0] == "/":
            return ("one", self.macro(t[1:]))
        if t in "])+*?" or t[0] == "{":
            raise ValueError(f"nothing before {t}")
        if t not in self.alphabet and (gap := _GAP.fullmatch(t)):
            return ("gap", GapWindow(int(gap[1]), int(gap[1]) if gap[2] is None else None if gap[2] == "*" else int(gap[2])))
        return ("one", frozenset([t]))

    def repeated(self):
        node = self.atom()
        while (t := self.peek()) is not None and (t in ("+", "*", "?") or t[0] == "{"):
            self.take()
            if t[0] == "{":
                lo, comma, hi = t[1:-1].replace(" ", "").partition(",")
                node = ("times", node, int(lo), int(hi) if hi else None if comma else int(lo))
            else:
                node = ("times", node, *{"+": (1, None), "*": (0, None), "?": (0, 1)}[t])
        return node


def compile_regex(text: str, alphabet: Iterable[str], properties: Mapping[str, Iterable[str]] | None = None, property_items: Iterable[str] = (), windowed: bool = False) -> Automaton:
    """The automaton of an expression; a WindowedAutomaton if it sets gaps, or where windowed asks for one."""
    names = sorted(set(alphabet))
    parser = _Parser(_expand(text, set(names)), set(names), properties or {}, property_items)
    tree = parser.alternatives()
    if parser.peek() is not None:
        raise ValueError(f"unexpected {parser.peek()}")
    moves: list[list[tuple[frozenset[str] | GapWindow | None, int]]] = []

    def new() -> int:
        moves.append([])
        return len(moves) - 1

    def build(node, a: int) -> int:
        """Adds node after state a and returns the state it ends in."""
        kind = node[0]
        if kind in ("one", "gap"):
            b = new()
            moves[a].append((node[1], b))
            return b
        if kind == "row":
            for part in node[1]:
                a = build(part, a)
            return a
        if kind == "or":
            end = new()
            for option in node[1]:
                first = new()
                moves[a].append((None, first))
                moves[build(option, first)].append((None, end))
            return end
        _, inner, lo, hi = node
        for _ in range(lo):
            a = build(inner, a)
        if hi is None:
            loop = new()
            moves[a].append((None, loop))
            moves[build(inner, loop)].append((None, loop))
            return loop
        end = new()
        for _ in range(hi - lo):
            moves[a].append((None, end))
            a = build(inner, a)
        moves[a].append((None, end))
        return end

    first = new()
    last = build(tree, first)
    if windowed or any(isinstance(label, GapWindow) for row in moves for label, _ in row):
        from gapseq.windows import windowed_of

        return windowed_of(tuple(names), moves, first, last)

    def closed(states: Iterable[int]) -> frozenset[int]:
        seen, todo = set(states), list(states)
        while todo:
            for label, b in moves[todo.pop()]:
                if label is None and b not in seen:
                    seen.add(b)
                    todo.append(b)
        return frozenset(seen)

    start = closed([first])
    index, rows, todo = {start: 0}, [], [start]
    while todo:
        here = todo.pop(0)
        row = {}
        for item in names:
            if to := closed({b for s in here for label, b in moves[s] if label is not None and item in label}):
                if to not in index:
                    index[to] = len(index)
                    todo.append(to)
                row[item] = index[to]
        rows.append(row)
    return _smallest(tuple(names), rows, {k for s, k in index.items() if last in s})


def _smallest(names: tuple[str, ...], rows: list[dict[str, int]], accept: set[int]) -> Automaton:
    """States that behave alike are one; the start stays state 0."""
    part = [int(k in accept) for k in range(len(rows))]
    while True:
        keys = [(part[k], tuple(sorted((i, part[b]) for i, b in row.items()))) for k, row in enumerate(rows)]
        numbers: dict = {}
        new = [numbers.setdefault(key, len(numbers)) for key in keys]
        if len(set(new)) == len(set(part)):
            break
        part = new
    numbers = {}
    for p in part:
        numbers.setdefault(p, len(numbers))
    delta: list[dict[str, int]] = [{} for _ in numbers]
    for k, row in enumerate(rows):
        delta[numbers[part[k]]] = {i: numbers[part[b]] for i, b in row.items()}
    ends = frozenset(numbers[part[k]] for k in accept)
    far = dict.fromkeys(ends, 0)
    grown = True
    while grown:
        grown = False
        for s, row in enumerate(delta):
            best = min((far[b] + 1 for b in row.values() if b in far), default=None)
            if best is not None and best < far.get(s, best + 1):
                far[s], grown = best, True
    return Automaton(names, tuple(delta), ends, 0, far)
