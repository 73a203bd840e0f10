"""Byte-level BPE encoding and decoding with the tokenizers library over Arrow batches.

Each match of the split pattern is encoded on its own: its bytes are written in the byte alphabet (one printable character
per byte) and merged by rank. A worker keeps the pieces it has met, as words repeat, and asks the library only for new
ones. Offsets are code points of the text: a token that starts or ends inside a character covers that whole character.
Decoding spells ids in the byte alphabet and reverses it; bytes of a character that tokens split join up again, and what is left incomplete
at the end of an id list becomes U+FFFD in text and stays as it is in bytes.

Defined results: a null text counts as empty and has no ids; a null id list decodes to nothing; an unknown id is an error.
"""

from __future__ import annotations

import base64
import hashlib
import itertools
import os
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseq.llm._frames import bounded_batches, kept_by, table

#: Pieces a worker keeps before it starts anew, and matches of one text that are held at once.
KEPT_PIECES, HELD_MATCHES = 150_000, 50_000


@lru_cache(1)
def byte_alphabet() -> list[str]:
    """A printable character for each byte: itself where it prints, else the next one from U+0100."""
    prints = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = itertools.count(0x100)
    return [chr(b) if b in prints else chr(next(spare)) for b in range(256)]


@lru_cache(1)
def _byte_of() -> np.ndarray:
    """The byte of each character of the byte alphabet, by code point; characters outside it have none."""
    letters = byte_alphabet()
    out = np.full(max(map(ord, letters)) + 1, 0xFFFF, np.uint16)
    out[[ord(c) for c in letters]] = np.arange(256)
    return out


def bytes_of(spelled: str) -> bytes:
    """What a text of the byte alphabet stands for."""
    return _byte_of()[np.frombuffer(spelled.encode("utf-16-le"), np.uint16)].astype(np.uint8).tobytes()


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}


def tokenizer_of(ranks: dict[bytes, int]):
    """A tokenizers BPE model in which any two neighbours whose union has a rank merge, lowest rank first."""
    # A task has one core: the library's own threads would only get in its way.
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer, models, pre_tokenizers

    letters = byte_alphabet()
    spelled = {token: "".join(letters[b] for b in token) for token in ranks}
    pairs = sorted((rank, ranks[t[:i]], ranks[t[i:]], spelled[t[:i]], spelled[t[i:]]) for t, rank in ranks.items() for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks)
    built = Tokenizer(models.BPE({spelled[t]: r for t, r in ranks.items()}, [p[3:] for p in pairs], ignore_merges=True))
    built.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, trim_offsets=False, use_regex=False)
    return built


@dataclass
class Codec:
    """Encodes and decodes in one process. Equal ranks and pattern give equal results everywhere."""

    ranks: dict[bytes, int]
    pattern: str
    _ids: dict[str, list[int]] = field(default_factory=dict, repr=False)
    _spans: dict[str, list[tuple[int, int]]] = field(default_factory=dict, repr=False)
    _splits: dict[str, int] = field(default_factory=dict, repr=False)

    def __post_init__(self) -> None:
        import regex

        self._model = tokenizer_of(self.ranks)
        self._split = regex.compile(self.pattern)
        letters = byte_alphabet()
        self._spelled = {rank: "".join(letters[b] for b in token) for token, rank in self.ranks.items()}
        self._numerals = {rank: str(rank) for rank in self._spelled}

    def _pieces(self, text: str) -> Iterator[list[str]]:
        if len(text) <= HELD_MATCHES:
            yield self._split.findall(text)
            return
        found = (m.group() for m in self._split.finditer(text))
        while some := list(itertools.islice(found, HELD_MATCHES)):
            yield some

    def _learn(self, pieces: Iterable[str]) -> None:
        known = self._ids
        asked = set(pieces)
        new = [p for p in asked if p not in known]
        if len(known) + len(new) > KEPT_PIECES:
            for held in (self._ids, self._spans, self._splits):
                held.clear()
            new = list(asked)
        # A character of ASCII is one byte, so no token splits it and the ids tell the offsets.
        plain, other = [p for p in new if p.isascii()], [p for p in new if not p.isascii()]
        for piece, e in zip(plain, self._model.encode_batch_fast(plain, add_special_tokens=False) if plain else (), strict=True):
            self._ids[piece] = e.ids
        for piece, e in zip(other, self._model.encode_batch(other, add_special_tokens=False) if other else (), strict=True):
            self._ids[piece], self._spans[piece] = e.ids, e.offsets
            if n := sum(a < b for (_, b), (a, _) in zip(e.offsets, e.offsets[1:], strict=False)):
                self._splits[piece] = n

    def _offsets(self, piece: str) -> list[tuple[int, int]]:
        if not piece.isascii():
            return self._spans[piece]
        ends = list(itertools.accumulate(len(self._spelled[i]) for i in self._ids[piece]))
        return list(zip([0, *ends], ends, strict=False))

    def _count_splits(self, pieces: list[str]) -> int:
        return sum(n for p in pieces if (n := self._splits.get(p))) if self._splits else 0

    def encode(self, text: str | None) -> list[int]:
        ids: list[int] = []
        for pieces in self._pieces(text or ""):
            self._learn(pieces)
            for own in map(self._ids.__getitem__, pieces):
                ids += own
        return ids

    def splits(self, text: str | None) -> int:
        """How often a token ends inside a character, from the offsets: neighbours then cover the same character."""
        n = 0
        for pieces in self._pieces(text or ""):
            self._learn(pieces)
            n += self._count_splits(pieces)
        return n

    def encode_all(self, texts: Iterable[str | None]) -> Iterator[tuple[list[int], int]]:
        """encode() and splits() of each text in turn; new pieces of several short texts are asked for together."""
        held: list[list[str]] = []
        n = 0

        def flushed() -> Iterator[tuple[list[int], int]]:
            self._learn(itertools.chain.from_iterable(held))
            for pieces in held:
                yield list(itertools.chain.from_iterable(map(self._ids.__getitem__, pieces))), self._count_splits(pieces)
            held.clear()

        for text in texts:
            text = text or ""
            if len(text) > HELD_MATCHES:
                yield from flushed()
                yield self.encode(text), self.splits(text)
                n = 0
                continue
            held.append(self._split.findall(text))
            n += len(held[-1])
            if n > HELD_MATCHES:
                yield from flushed()
                n = 0
        yield from flushed()

    def encode_with_offsets(self, text: str | None) -> tuple[list[int], list[int], list[int]]:
        """ids, and the first and the next code point of each token."""
        ids: list[int] = []
        starts: list[int] = []
        ends: list[int] = []
        at = 0
        for pieces in self._pieces(text or ""):
            self._learn(pieces)
            for p in pieces:
                ids += self._ids[p]
                for a, b in self._offsets(p):
                    starts.append(at + a)
                    ends.append(at + b)
                at += len(p)
        return ids, starts, ends

    def decode_bytes(self, ids: list[int] | None) -> bytes:
        return bytes_of("".join(map(self._spelled.__getitem__, ids or ())))

    def decode(self, ids: list[int] | None) -> str:
        return self.decode_bytes(ids).decode("utf-8", "replace")

    def numerals(self, ids: list[int]) -> str:
        return ",".join(map(self._numerals.__getitem__, ids))


def _codec(shared, key: str) -> Codec:
    """The process's own codec, made once from the broadcast ranks."""
    held = kept_by("byte_bpe")
    if key not in held:
        held.clear()
        held[key] = Codec(*shared.value)
    return held[key]


def _shared(df: DataFrame, ranks_path: str, pattern: str):
    bounded_batches(df.sparkSession)
    ranks = read_ranks(ranks_path)
    key = hashlib.sha256(repr((pattern, len(ranks), sorted(ranks.items())[:9], ranks_path)).encode()).hexdigest()
    return df.sparkSession.sparkContext.broadcast((ranks, pattern)), key


def encoded(docs: DataFrame, ranks_path: str, pattern: str, text_col: str = "text") -> DataFrame:
    """docs with ids, starts and ends (array<int>); columns of these names are replaced."""
    docs = docs.drop("ids", "starts", "ends")
    shared, key = _shared(docs, ranks_path, pattern)
    kind = pa.list_(pa.int32())

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared, key)
        for part in parts:
            rows = [codec.encode_with_offsets(x.as_py()) for x in part.column(text_col)]
            arrays = [pa.array([r[k] for r in rows], kind) for k in range(3)]
            yield pa.RecordBatch.from_arrays([*part.columns, *arrays], [*part.schema.names, "ids", "starts", "ends"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(batches, f"{fields}, ids array<int>, starts array<int>, ends array<int>")


def decoded(df: DataFrame, ranks_path: str, pattern: str, ids_col: str = "ids") -> DataFrame:
    """df with decoded (string) and decoded_bytes (binary); columns of these names are replaced."""
    df = df.drop("decoded", "decoded_bytes")
    shared, key = _shared(df, ranks_path, pattern)

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared, key)
        for part in parts:
            raw = [codec.decode_bytes(x.as_py()) for x in part.column(ids_col)]
            arrays = [pa.array([r.decode("utf-8", "replace") for r in raw], pa.string()), pa.array(raw, pa.binary())]
            yield pa.RecordBatch.from_arrays([*part.columns, *arrays], [*part.schema.names, "decoded", "decoded_bytes"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    return df.mapInArrow(batches, f"{fields}, decoded string, decoded_bytes binary")


def round_trips(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """Per document the digests of its ids and of what they decode to, encoded and decoded by the same codec in one pass, and n_split:
    how often, by the offsets, a token ends inside a character."""
    shared, key = _shared(docs, ranks_path, pattern)
    digest = lambda raw: hashlib.sha256(raw).hexdigest()

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(shared, key)
        for part in parts:
            rows = []
            for ids, split in codec.encode_all(x.as_py() for x in part.column("text")):
                rows.append((len(ids), digest(codec.numerals(ids).encode()), digest(codec.decode_bytes(ids)), split))
            columns = zip(*rows, strict=True) if rows else ((), (), (), ())
            arrays = [pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.string(), pa.string(), pa.int64()), strict=True)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), *arrays], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "n_split"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(batches, "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string, n_split bigint")


def default_vocabulary() -> tuple[str, str]:
    from gapseq import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN


def op6_byte_bpe(spark, sf_dir: str) -> DataFrame:
    return round_trips(table(spark, sf_dir, "documents"), *default_vocabulary())
