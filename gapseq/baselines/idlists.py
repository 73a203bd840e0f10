"""Id-lists in tasks: the sorted places at which a pattern can end, joined with the places of what may follow.

Each task joins the lists of its own sequences, so neither lists nor sequences travel: a level is one scan, after which only counts are summed.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseq.gaps import GapWindow

#: Places that a task works on at once; a longer sequence is one piece.
MOST_PLACES = 1_000_000
Codes = tuple[int, ...]


class Places:
    """The frequent items of some sequences, place after place. An end among places lo[q] to hi[q] - 1 may be followed by place q."""

    def __init__(self, sequences: pa.Array, weights: np.ndarray, index: dict[str, int], window: GapWindow) -> None:
        lengths = sequences.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        elements = sequences.flatten()
        sizes = elements.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        row = np.repeat(np.arange(len(sequences)), lengths)
        place = np.arange(len(row)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
        coded = elements.flatten().dictionary_encode()
        codes = np.array([index.get(x, -1) for x in coded.dictionary.to_pylist()] + [-1], np.int64)
        code = codes[coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)]
        known = code >= 0
        self.code, self.row, place = code[known], np.repeat(row, sizes)[known], np.repeat(place, sizes)[known]
        self.weights = weights
        start = self.row * (int(lengths.max(initial=0)) + 1)
        key = start + place
        self.lo = np.searchsorted(key, start if window.max is None else np.maximum(key - window.max - 1, start))
        self.hi = np.searchsorted(key, key - window.min)
        self.size = np.bincount(self.row, minlength=len(sequences))
        self.first = np.cumsum(self.size) - self.size

    def rows(self, places: np.ndarray) -> np.ndarray:
        row = self.row[places]
        return row[np.flatnonzero(np.diff(row, prepend=-1))]

    def by_code(self, places: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """The list of each item among places."""
        own = self.code[places]
        order = np.argsort(own, kind="stable")
        codes, at = np.unique(own[order], return_index=True)
        return zip(codes.tolist(), np.split(places[order], at[1:]), strict=bool(len(codes)))

    def followers(self, ends: np.ndarray) -> np.ndarray:
        """Places that the window lets follow some end; only the sequences that hold an end are looked at."""
        rows = self.rows(ends)
        n = self.size[rows]
        q = np.repeat(self.first[rows] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
        return q[np.searchsorted(ends, self.hi[q]) > np.searchsorted(ends, self.lo[q])]


def pieces(batch: pa.RecordBatch) -> Iterator[tuple[pa.Array, np.ndarray]]:
    """(sequences, weights) of about MOST_PLACES places each."""
    seqs, weights = batch.column("seq"), batch.column("weight").to_numpy(zero_copy_only=False)
    part = np.cumsum(seqs.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)) // MOST_PLACES
    cuts = [*np.flatnonzero(np.diff(part, prepend=-1)).tolist(), len(seqs)]
    for a, b in zip(cuts, cuts[1:], strict=False):
        yield seqs.slice(a, b - a), weights[a:b]


def grown(places: Places, tree: dict, depth: int, level: frozenset[Codes], counts: dict[Codes, int]) -> None:
    """Adds up the children of the patterns of depth elements in the tree whose last depth elements are in level, as under a window each run of a frequent
    pattern's elements is frequent."""

    def visit(path: Codes, ends: np.ndarray, sub: dict) -> None:
        for c, own in places.by_code(places.followers(ends)):
            child = (*path, c)
            if len(child) > depth:
                if child[1:] in level:
                    counts[child] += int(places.weights[places.rows(own)].sum())
            elif c in sub:
                visit(child, own, sub[c])

    for c, own in places.by_code(np.arange(len(places.code))):
        if c in tree:
            visit((c,), own, tree[c])


def next_level(seqs: DataFrame, items: tuple[str, ...], level: list[Codes], window: GapWindow, threshold: int) -> dict[Codes, int]:
    """The frequent patterns of one element more than those of level, with their counts."""
    tree: dict = {}
    for p in level:
        at = tree
        for c in p:
            at = at.setdefault(c, {})
    shared, depth = seqs.sparkSession.sparkContext.broadcast((items, tree, frozenset(level))), len(level[0])

    def counted(batches):
        items, tree, level = shared.value
        index = {x: k for k, x in enumerate(items)}
        counts: dict[Codes, int] = defaultdict(int)
        for batch in batches:
            for own, weights in pieces(batch):
                grown(Places(own, weights, index, window), tree, depth, level, counts)
        yield pa.RecordBatch.from_arrays([pa.array(list(map(list, counts)), pa.list_(pa.int32())), pa.array(list(counts.values()), pa.int64())], ["codes", "n"])

    found = seqs.select("seq", "weight").mapInArrow(counted, "codes array<int>, n bigint").groupBy("codes").agg(F.sum("n").alias("n")).where(F.col("n") >= threshold)
    kept = {tuple(r.codes): r.n for r in found.collect()}
    shared.unpersist()
    return kept
