"""Words and five-word shingles as native columns.

Words are maximal runs of letters and digits in lower case. A text of fewer words than a shingle
has one shingle of all its words; a text without words has none. Null texts count as empty.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from gapseq.llm._frames import let

WORD_BREAK = r"[^\p{L}\p{N}]+"
SHINGLE = 5
SIMILARITY = 0.8


def words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), WORD_BREAK), "")


def shingles(text: Column, size: int = SHINGLE) -> Column:
    """The 64-bit hashes of a text's shingles in order of place, repeats included."""

    def hashed(w: Column) -> Column:
        last = F.greatest(F.size(w) - size, F.lit(0))
        each = F.transform(F.sequence(F.lit(1), last + 1), lambda i: F.xxhash64(F.slice(w, i, size)))
        return F.when(F.size(w) > 0, each).otherwise(F.array().cast("array<bigint>"))

    return let(words(text), hashed)
