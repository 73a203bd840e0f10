"""Bit-parallel search over a block of sequences, in numpy, for use inside Arrow tasks.

A block holds, for each item, one row of 64-bit words per sequence. A node of the search keeps the sequences in which
its pattern still occurs and the positions where it can end, without and with the gap windows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa

from gapseq.automaton import Automaton
from gapseq.gaps import GapPlan, GapWindow

Pattern = tuple[tuple[int, ...], ...]
ONES = np.uint64(0xFFFFFFFFFFFFFFFF)


@dataclass(frozen=True)
class Prune:
    """Which cuts the search makes. regex: none, items, legal, live or live_bounded; count: double or single."""

    regex: str = "legal"
    lists: bool = True
    count: str = "double"
    pairs: bool = False
    final_valid: bool = True


@dataclass(frozen=True)
class Found:
    pattern: Pattern
    count: int
    free_count: int
    states: frozenset[int] | None
    verdict: str = "kept"
    kind: str = "S"
    #: the sequences counted, where a search was asked for them
    rows: np.ndarray | None = None


@dataclass
class Block:
    #: items x sequences x words
    bits: np.ndarray
    weights: np.ndarray
    n_pos: np.ndarray

    @property
    def weight(self) -> int:
        return int(self.weights.sum())


def block_of(sequences: pa.Array, weights: np.ndarray, items: list[str]) -> Block:
    """sequences: list<list<string>>; items not in the list leave their position blank."""
    n = len(sequences)
    lengths = sequences.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    elements = sequences.flatten()
    sizes = elements.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    row = np.repeat(np.arange(n), lengths)
    place = np.arange(len(row)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    flat = elements.flatten()
    row, place = np.repeat(row, sizes), np.repeat(place, sizes)
    words = max(1, int(-(-int(lengths.max(initial=1)) // 64)))
    bits = np.zeros((len(items), n, words), np.uint64)
    if len(flat):
        coded = flat.dictionary_encode() if not isinstance(flat, pa.ChunkedArray) else flat.combine_chunks().dictionary_encode()
        index = {x: k for k, x in enumerate(items)}
        codes = np.array([index.get(x, -1) for x in coded.dictionary.to_pylist()] or [-1], np.int64)
        at = coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)
        code = np.where(at >= 0, codes[at], -1)
        known = code >= 0
        np.bitwise_or.at(bits, (code[known], row[known], place[known] // 64), np.uint64(1) << (place[known] % 64).astype(np.uint64))
    return Block(bits, np.asarray(weights, np.int64), lengths)


def shift(b: np.ndarray, by: int) -> np.ndarray:
    """Bits moved to later positions, across words."""
    if by <= 0:
        return b
    whole, part = divmod(by, 64)
    out = np.zeros_like(b)
    w = b.shape[-1]
    if whole >= w:
        return out
    out[..., whole:] = b[..., : w - whole] << np.uint64(part)
    if part and whole + 1 < w:
        out[..., whole + 1 :] |= b[..., : w - whole - 1] >> np.uint64(64 - part)
    return out


def first_bits(n: np.ndarray, words: int) -> np.ndarray:
    """The first n positions of each row."""
    left = np.clip(n[:, None] - 64 * np.arange(words)[None, :], 0, 64).astype(np.uint64)
    return np.where(left == 64, ONES, (np.uint64(1) << (left % np.uint64(64))) - np.uint64(1))


def after_first(b: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        own = ~(b ^ (b - np.uint64(1)))
    if b.shape[-1] > 1:
        before = np.logical_or.accumulate(b != 0, axis=-1)
        own[..., 1:][before[..., :-1]] = ONES
    return own


def advance(b: np.ndarray, window: GapWindow) -> np.ndarray:
    if window.max is None:
        return shift(after_first(b), window.min)
    longest = 64 * b.shape[-1]
    reach = shift(b, window.min + 1)
    span, total = 1, min(window.max, longest) - window.min + 1
    while span < total:
        step = min(span, total - span)
        reach = reach | shift(reach, step)
        span += step
    return reach


class RegexCut:
    """What a node's states say about it: None to keep it, "regex" to cut it, "open" to grow its last element only.

    Read set by set, an item without a transition may still be joined by one that has it: such a node is no answer but stays open for
    items of its last element. A bound on items or elements counts only where each symbol still to be read needs one of them.
    """

    def __init__(self, automaton: Automaton | None, level: str, itemset_mode: str, names: Sequence[str], max_len: int | None, max_items: int | None, allow_istep: bool) -> None:
        self.automaton, self.level, self.names, self.max_len, self.max_items = automaton, level, names, max_len, max_items
        self.by_set = itemset_mode == "element"
        self.may_join = self.by_set and allow_istep
        self.symbol_is_element = self.by_set or not allow_istep
        self._helpful: dict[frozenset[int], dict[int, frozenset[int]]] = {}

    def usable(self, code: int) -> bool:
        """Whether the level "items" leaves an item in; an item that no transition names may stand in a set that is read as one symbol."""
        return self.automaton is None or self.level != "items" or self.may_join or self.names[code] in self.automaton.used

    def fits(self, states: frozenset[int], elements: int, items: int) -> bool:
        if not states or self.level == "legal":
            return bool(states)
        left = min((self.automaton.to_accept[s] for s in states if s in self.automaton.to_accept), default=None)
        if left is None or self.level == "live":
            return left is not None
        too_long = self.symbol_is_element and self.max_len is not None and elements + left > self.max_len
        return not (too_long or self.max_items is not None and items + left > self.max_items)

    def __call__(self, states: frozenset[int] | None, before: frozenset[int] | None, pattern: Pattern, joinable: Iterable[int]) -> str | None:
        """joinable: the codes that the last element may still take, those above its last one among them."""
        if self.automaton is None or self.level in ("none", "items"):
            return None
        elements, items = len(pattern), sum(map(len, pattern))
        if self.fits(states, elements, items):
            return None
        if not self.may_join or self.max_items is not None and items >= self.max_items:
            return "regex"
        if before not in self._helpful:
            self._helpful[before] = {k: to for k, name in enumerate(self.names) if (to := self.automaton.step(before, name))}
        helpful, last = self._helpful[before], pattern[-1][-1]
        wider = states.union(*(helpful[c] for c in map(int, joinable) if c > last and c in helpful))
        return "open" if wider != states and self.fits(wider, elements, items) else "regex"


@dataclass
class _Node:
    pattern: Pattern
    rows: np.ndarray
    free: np.ndarray
    gap: np.ndarray
    states: frozenset[int] | None
    before: frozenset[int] | None
    s_items: np.ndarray
    i_items: np.ndarray


def search(
    block: Block,
    threshold: int,
    gaps: GapPlan,
    automaton: Automaton | None = None,
    items: list[str] | None = None,
    *,
    prune: Prune = Prune(),
    itemset_mode: str = "linear",
    max_len: int | None = None,
    max_items: int | None = None,
    allow_istep: bool = True,
    trie: dict | None = None,
    roots: list[int] | None = None,
    first: int | None = None,
    on_cut: Callable[[Found], None] | None = None,
) -> Iterator[Found]:
    """Depth-first search. With a trie (code -> children, kinds 'S' and 'I') exactly its patterns are counted, whatever their support.

    roots: the only items used; first: the only item that patterns may start with. An expression with gap windows of its own has its own search.
    """
    if automaton is not None and automaton.windowed:
        from gapseq.windows import search_windows

        yield from search_windows(
            block, threshold, gaps, automaton, items, prune=prune, itemset_mode=itemset_mode, max_len=max_len, max_items=max_items, allow_istep=allow_istep, trie=trie, roots=roots, first=first, on_cut=on_cut
        )
        return
    two = not gaps.free
    n_items = len(block.bits)
    weights = block.weights
    names = items or []
    if roots is None:
        roots = list(range(n_items))

    def hits(found: np.ndarray, rows: np.ndarray) -> np.ndarray:
        return (found.any(-1) @ weights[rows]).astype(np.int64)

    regex_cut = RegexCut(automaton, prune.regex, itemset_mode, names, max_len, max_items, allow_istep)

    def moved(node: _Node, code: int, kind: str) -> tuple[frozenset[int] | None, frozenset[int] | None]:
        """States after adding an item, and those before its element."""
        if automaton is None:
            return None, None
        if kind == "S":
            return automaton.step(node.states, names[code]), node.states
        if itemset_mode == "linear":
            return automaton.step(node.states, names[code]), node.before
        return node.states | automaton.step(node.before, names[code]), node.before

    roots = [r for r in roots if regex_cut.usable(r)]
    usable = np.array(sorted(roots if trie is None else range(n_items)), np.int64)
    pairs = None
    if prune.pairs and two and trie is None and len(gaps.windows) == 1:
        reach = advance(block.bits, gaps.windows[0])
        pairs = np.stack([((reach[a] & block.bits).any(-1) @ weights) >= threshold for a in range(n_items)])

    def children(node: _Node, kind: str, codes: np.ndarray) -> tuple[np.ndarray, list[tuple[Found, tuple]]]:
        """The codes that pass the list's count, whether or not a child survives, and the children that do."""
        depth = len(node.pattern)
        if kind == "S":
            free_mask = after_first(node.free)
            gap_mask = advance(node.gap, gaps.at(depth)) if two else free_mask
        else:
            free_mask, gap_mask = node.free, node.gap
        own = block.bits[codes][:, node.rows]
        free = own & free_mask
        gap = own & gap_mask if two else free
        free_n = hits(free, node.rows)
        gap_n = hits(gap, node.rows) if two else free_n
        if trie is None and prune.lists and prune.count == "double":
            keep = free_n >= threshold
            if on_cut:
                for k in np.flatnonzero(~keep):
                    on_cut(Found(_grown(node.pattern, int(codes[k]), kind), int(gap_n[k]), int(free_n[k]), None, "support", kind))
        else:
            keep = np.ones(len(codes), bool)
        passed = codes[keep]
        lists = passed if prune.lists else usable
        grown = []
        for k in np.flatnonzero(keep):
            code = int(codes[k])
            pattern = _grown(node.pattern, code, kind)
            states, before = moved(node, code, kind)
            found = Found(pattern, int(gap_n[k]), int(free_n[k]), states, "kept", kind)
            if trie is None:
                why = regex_cut(states, before, pattern, lists)
                if why != "regex" and gap_n[k] < threshold:
                    why = "gap" if free_n[k] >= threshold else "support"
                if why in (None, "open") and pairs is not None and kind == "S" and not pairs[node.pattern[-1][-1], code]:
                    why = "gap"
                if why:
                    found = replace(found, verdict=why)
                    if on_cut:
                        on_cut(found)
                    if why != "open":
                        continue
            alive = free[k].any(-1)
            grown.append((found, (node.rows[alive], free[k][alive], gap[k][alive], states, before)))
        return passed, grown

    def visit(node: _Node, sub: dict | None) -> Iterator[Found]:
        length, size = len(node.pattern), sum(map(len, node.pattern))
        full = max_items is not None and size >= max_items
        grown: list[tuple[Found, tuple]] = []
        s_lists, i_lists = np.empty(0, np.int64), np.empty(0, np.int64)
        last = node.pattern[-1][-1]
        s_codes = node.s_items if trie is None else np.array(sorted(c for k, c in sub if k == "S"), np.int64)
        i_codes = node.i_items[node.i_items > last] if trie is None else np.array(sorted(c for k, c in sub if k == "I"), np.int64)
        if not full and len(s_codes) and (max_len is None or length < max_len):
            s_lists, some = children(node, "S", s_codes)
            grown += some
        if not full and len(i_codes) and (allow_istep or trie is not None):
            i_lists, some = children(node, "I", i_codes)
            grown += some
        # A child inherits what passed at its parent; at the length limit the parent's own list is all there is to know.
        if length == max_len:
            s_lists = node.s_items
        for found, (rows, free, gap, states, before) in grown:
            if found.verdict != "open":
                yield found
            code, kind = found.pattern[-1][-1], found.kind
            child = _Node(found.pattern, rows, free, gap, states, before, s_lists if prune.lists else usable, (s_lists if kind == "S" else i_lists) if prune.lists else usable)
            yield from visit(child, sub[kind, code] if sub is not None else None)

    at_root = block.bits[usable] if trie is None else block.bits
    counts = hits(at_root, np.arange(len(weights))) if len(at_root) and len(weights) else np.zeros(len(at_root), np.int64)
    if trie is None:
        frequent = usable[counts >= threshold]
        by_code = dict(zip(usable.tolist(), counts.tolist(), strict=True))
        todo = [c for c in frequent.tolist() if first is None or c == first]
        if on_cut:
            for c in usable[counts < threshold].tolist():
                on_cut(Found(((c,),), by_code[c], by_code[c], None, "support", "S"))
    else:
        frequent = usable
        by_code = dict(enumerate(counts.tolist()))
        todo = sorted(c for _, c in trie)
    for code in todo:
        states = automaton.step(frozenset([automaton.start]), names[code]) if automaton else None
        found = Found(((code,),), by_code[code], by_code[code], states)
        before = frozenset([automaton.start]) if automaton else None
        why = regex_cut(states, before, found.pattern, frequent) if trie is None else None
        if why:
            if on_cut:
                on_cut(replace(found, verdict=why))
            if why != "open":
                continue
        else:
            yield found
        rows = np.flatnonzero(block.bits[code].any(-1))
        own = block.bits[code][rows]
        yield from visit(_Node(found.pattern, rows, own, own, states, before, frequent, frequent), trie["S", code] if trie is not None else None)


def _grown(pattern: Pattern, code: int, kind: str) -> Pattern:
    return (*pattern, (code,)) if kind == "S" else (*pattern[:-1], (*pattern[-1], code))


def trie_of(patterns: list[Pattern]) -> dict:
    """Nested (kind, code) -> children of all patterns and their prefixes; elements hold ascending codes."""
    root: dict = {}
    for pattern in patterns:
        at = root
        for element in pattern:
            for k, code in enumerate(element):
                at = at.setdefault(("I" if k else "S", code), {})
    return root
