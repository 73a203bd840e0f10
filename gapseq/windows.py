"""Regular expressions that set gap windows of their own, between the items where they stand.

`<0,3>` between two items asks for none to three skipped positions there, `<2,*>` for two at least, `<1>` for exactly one; where
no window stands, the caller's gaps hold. Windows that follow each other add up. Before the first item a window asks for so many positions
before the match, after the last for so many after it; only their lower bounds say anything, as more positions may lie further out.

One pattern may be read in several ways, and each reading has windows of its own: `h{1,2} <0,2> h{1,2}` reads three h with the window
before the second or the third. So the automaton is not made deterministic, and a search keeps the end positions state by state.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, replace

import numpy as np

from gapseq.gaps import GapPlan, GapWindow
from gapseq.kernel import Block, Found, Pattern, Prune, RegexCut, advance, after_first, first_bits

Edge = tuple[frozenset[str], GapWindow | None, int]


def added(a: GapWindow | None, b: GapWindow) -> GapWindow:
    if a is None:
        return b
    return GapWindow(a.min + b.min, None if a.max is None or b.max is None else a.max + b.max)


@dataclass(frozen=True)
class WindowedAutomaton:
    alphabet: tuple[str, ...]
    #: state -> (items, window before the item or None for the caller's, next state)
    edges: tuple[tuple[Edge, ...], ...]
    #: state -> positions that must follow a match that ends in it; states that do not accept are missing
    tails: dict[int, int]
    start: int
    to_accept: dict[int, int]
    windowed = True

    @property
    def accept(self) -> frozenset[int]:
        return frozenset(self.tails)

    @property
    def used(self) -> frozenset[str]:
        return frozenset(i for row in self.edges for items, _, _ in row for i in items)

    def step(self, states: frozenset[int], item: str) -> frozenset[int]:
        return frozenset(to for s in states for items, _, to in self.edges[s] if item in items)


def windowed_of(names: tuple[str, ...], moves: list[list[tuple]], first: int, last: int) -> WindowedAutomaton:
    """moves: state -> (label, state), a label being None, a window or a set of items."""

    def reached(state: int) -> set[tuple[int, GapWindow | None]]:
        seen: set[tuple[int, GapWindow | None]] = {(state, None)}
        todo = [(state, None)]
        while todo:
            here, window = todo.pop()
            for label, to in moves[here]:
                if label is not None and not isinstance(label, GapWindow):
                    continue
                after = (to, window if label is None else added(window, label))
                if after not in seen:
                    seen.add(after)
                    todo.append(after)
            if len(seen) > 1000 + 20 * len(moves):
                raise ValueError("a gap may not repeat without an item")
        return seen

    number: dict[int, int] = {}
    edges: list[tuple[Edge, ...]] = []
    tails: dict[int, int] = {}
    todo = [first]
    number[first] = 0
    while todo:
        here = todo.pop(0)
        own = reached(here)
        if ends := [w.min if w else 0 for s, w in own if s == last]:
            tails[number[here]] = min(ends)
        row: list[Edge] = []
        for s, window in sorted(own, key=lambda x: (x[0], x[1] is not None, str(x[1]))):
            for label, to in moves[s]:
                if label is None or isinstance(label, GapWindow):
                    continue
                if to not in number:
                    number[to] = len(number)
                    todo.append(to)
                row.append((label, window, number[to]))
        edges.append(tuple(row))
    far = dict.fromkeys(tails, 0)
    grown = True
    while grown:
        grown = False
        for s, row in enumerate(edges):
            best = min((far[to] + 1 for items, _, to in row if items and to in far), default=None)
            if best is not None and best < far.get(s, best + 1):
                far[s], grown = best, True
    return WindowedAutomaton(names, tuple(edges), tails, 0, far)


@dataclass
class _Node:
    pattern: Pattern
    rows: np.ndarray
    free: np.ndarray
    #: state -> where the pattern can end when read that way
    ends: dict[int, np.ndarray]
    s_items: np.ndarray
    i_items: np.ndarray


def search_windows(
    block: Block, threshold: int, gaps: GapPlan, automaton: WindowedAutomaton, items: list[str], *, prune: Prune = Prune(), itemset_mode: str = "linear", max_len: int | None = None, max_items: int | None = None,
    allow_istep: bool = True, trie: dict | None = None, roots: list[int] | None = None, first: int | None = None, on_cut=None, keep_rows: bool = False,
) -> Iterator[Found]:
    """Depth first, as kernel.search and with its options. An answer's count is that of the sequences in which some reading of it ends in an accepting state.

    A node is grown while enough sequences hold it in any state. With keep_rows a find carries the rows of the sequences counted.
    """
    if itemset_mode == "element" and allow_istep:
        raise ValueError("an expression with windows reads the items of a set one after another")
    weights, words = block.weights, block.bits.shape[-1]
    usable = np.arange(len(block.bits)) if roots is None else np.array(sorted(roots), np.int64)
    cut = RegexCut(automaton, prune.regex, "linear", items, max_len, max_items, allow_istep)
    if trie is None:
        usable = np.array([c for c in usable.tolist() if cut.usable(c)], np.int64)
    inside = {tail: first_bits(np.maximum(block.n_pos - tail, 0), words) for tail in set(automaton.tails.values())}

    def weight(hit: np.ndarray, rows: np.ndarray) -> int:
        return int(weights[rows] @ hit)

    def held(ends: dict[int, np.ndarray], rows: np.ndarray) -> np.ndarray:
        return np.logical_or.reduce([b.any(-1) for b in ends.values()]) if ends else np.zeros(len(rows), bool)

    def accepted(ends: dict[int, np.ndarray], rows: np.ndarray) -> np.ndarray:
        return held({s: b & inside[automaton.tails[s]][rows] for s, b in ends.items() if s in automaton.tails}, rows)

    def found_of(pattern: Pattern, rows: np.ndarray, free_n: int, ends: dict[int, np.ndarray], kind: str, lists: Iterable[int]) -> Found:
        """What is known of a node; its verdict is kept, gap, regex or support."""
        any_n, hit = weight(held(ends, rows), rows), accepted(ends, rows)
        n = weight(hit, rows)
        states = frozenset(ends)
        answer = n >= threshold and bool(states & automaton.accept)
        if not answer:
            states -= automaton.accept if prune.final_valid else frozenset()
        out = Found(pattern, n if trie is not None or answer and prune.final_valid else any_n, free_n, states, "kept", kind, rows[hit] if keep_rows else None)
        if trie is not None:
            return out
        why = cut(frozenset(ends), None, pattern, lists)
        if why is None and any_n < threshold:
            why = "gap" if free_n >= threshold else "support"
        return replace(out, verdict=why or "kept")

    def stepped(ends: dict[int, np.ndarray], own: np.ndarray, code: int, window_of, kind: str) -> dict[int, np.ndarray]:
        out: dict[int, np.ndarray] = {}
        for s, bits in ends.items():
            for names, window, to in automaton.edges[s]:
                if items[code] not in names or kind == "I" and window is not None:
                    continue
                got = (window_of(s, window) if kind == "S" else bits) & own
                if got.any():
                    out[to] = out[to] | got if to in out else got
        return out

    def children(node: _Node, kind: str, codes: np.ndarray) -> tuple[np.ndarray, list[tuple[Found, tuple]]]:
        depth = len(node.pattern)
        moved: dict[tuple, np.ndarray] = {}

        def window_of(state: int, window: GapWindow | None) -> np.ndarray:
            if (state, window) not in moved:
                moved[state, window] = advance(node.ends[state], window or gaps.at(depth))
            return moved[state, window]

        free_mask = after_first(node.free) if kind == "S" else node.free
        own = block.bits[codes][:, node.rows]
        free = own & free_mask
        free_n = (free.any(-1) @ weights[node.rows]).astype(np.int64)
        keep = free_n >= threshold if trie is None and prune.lists and prune.count == "double" else np.ones(len(codes), bool)
        passed, grown = codes[keep], []
        for k in np.flatnonzero(keep):
            code = int(codes[k])
            pattern = (*node.pattern, (code,)) if kind == "S" else (*node.pattern[:-1], (*node.pattern[-1], code))
            ends = stepped(node.ends, own[k], code, window_of, kind)
            found = found_of(pattern, node.rows, int(free_n[k]), ends, kind, passed)
            if found.verdict != "kept":
                if on_cut:
                    on_cut(found)
                if trie is None:
                    continue
            alive = free[k].any(-1)
            grown.append((found, (node.rows[alive], free[k][alive], {s: b[alive] for s, b in ends.items()})))
        return passed, grown

    def visit(node: _Node, sub: dict | None) -> Iterator[Found]:
        length, size, last = len(node.pattern), sum(map(len, node.pattern)), node.pattern[-1][-1]
        full = max_items is not None and size >= max_items
        s_codes = node.s_items if trie is None else np.array(sorted(c for k, c in sub if k == "S"), np.int64)
        i_codes = node.i_items[node.i_items > last] if trie is None else np.array(sorted(c for k, c in sub if k == "I"), np.int64)
        s_lists, i_lists, grown = node.s_items if length == max_len else np.empty(0, np.int64), np.empty(0, np.int64), []
        if not full and len(s_codes) and (max_len is None or length < max_len):
            s_lists, some = children(node, "S", s_codes)
            grown += some
        if not full and len(i_codes) and (allow_istep or trie is not None):
            i_lists, some = children(node, "I", i_codes)
            grown += some
        for found, (rows, free, ends) in grown:
            yield found
            kind, code = found.kind, found.pattern[-1][-1]
            lists = (s_lists, s_lists if kind == "S" else i_lists) if prune.lists else (usable, usable)
            yield from visit(_Node(found.pattern, rows, free, ends, *lists), sub[kind, code] if sub is not None else None)

    every = np.arange(len(weights))
    counts = {c: weight(block.bits[c].any(-1), every) for c in (usable.tolist() if trie is None else {c for _, c in trie})}
    frequent = np.array(sorted(c for c, n in counts.items() if n >= threshold), np.int64)
    for code in frequent.tolist() if trie is None else sorted(counts):
        if first is not None and code != first:
            continue
        own = block.bits[code]
        ends = {}
        for names, window, to in automaton.edges[automaton.start]:
            if items[code] in names:
                got = own & ~first_bits(np.full(len(weights), window.min if window else 0), words)
                if got.any():
                    ends[to] = ends[to] | got if to in ends else got
        found = found_of(((code,),), every, counts[code], ends, "S", frequent)
        if found.verdict != "kept":
            if on_cut:
                on_cut(found)
            if trie is None:
                continue
        yield found
        alive = own.any(-1)
        yield from visit(_Node(found.pattern, every[alive], own[alive], {s: b[alive] for s, b in ends.items()}, frequent, frequent), trie["S", code] if trie is not None else None)
