"""Patterns as elements and as text. Elements are what the engine passes on; text is for reading and for typing patterns in.

In text the items of an element are joined by "," and elements by " > "; a backslash stands before a comma, a ">" or a backslash of an item.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from gapseq.kernel import Pattern

_MARKED = re.compile(r"([\\,>])")
_PARTS = re.compile(r"(\\.)|( > )|(,)", re.S)


def to_text(elements: Sequence[Sequence[str]]) -> str:
    return " > ".join(",".join(_MARKED.sub(r"\\\1", i) for i in e) for e in elements)


def to_elements(text: str) -> list[list[str]]:
    out, own, at = [[]], "", 0
    for m in _PARTS.finditer(text):
        own, at = own + text[at : m.start()], m.end()
        if m[1]:
            own += m[1][1]
            continue
        out[-1].append(own)
        own = ""
        if m[2]:
            out.append([])
    out[-1].append(own + text[at:])
    return out


def elements_of(pattern: str | Sequence[Sequence[str]]) -> tuple[tuple[str, ...], ...]:
    """A pattern given as text or as elements, with its elements sorted."""
    given = to_elements(pattern) if isinstance(pattern, str) else pattern
    return tuple(tuple(sorted(set(e))) for e in given)


def text_of(elements: Column) -> Column:
    marked = lambda i: F.regexp_replace(i, r"([\\,>])", r"\\$1")
    return F.array_join(F.transform(elements, lambda e: F.array_join(F.transform(e, marked), ",")), " > ")


def decoded(pattern: Pattern, items: Sequence[str]) -> list[list[str]]:
    return [[items[c] for c in element] for element in pattern]


def encoded(elements: Sequence[Iterable[str]], items: Sequence[str]) -> Pattern | None:
    """Codes of a pattern's elements, or None if an item is not among them."""
    index = {x: k for k, x in enumerate(items)}
    if any(i not in index for e in elements for i in e):
        return None
    return tuple(tuple(sorted(index[i] for i in e)) for e in elements)
