"""N-gram Jaccard join: banded MinHash candidates, Bayesian pruning, exact verification, classes of linked documents.

1. Every text becomes the set of its hashed five-word shingles; equal word sequences are one member, whatever their number.
2. Members that agree on a band of MinHash values meet in that band's bucket, whose lowest member is its centre. Every
   member keeps the list of its centres, so each meeting is a row per member and never a pair.
3. The members of a centre are dealt into blocks; a task takes two blocks. It compares MinHash values a few at a time and drops
   a pair once the posterior probability that its similarity reaches the threshold is below TOLERANCE; what is
   left is compared exactly on the shingles. A pair that meets at several centres counts at the lowest only.
4. A task gives link counts per member and the edges of a spanning forest, never the pairs. Components of the edges are the
   classes.

A pair at the threshold shares no band with probability (1 - t ** ROWS) ** BANDS, 5e-6 at 0.8.

Defined results: null texts count as empty; texts without words have no shingles and are linked to nothing, not even to
each other, unless they are equal texts; a text of one to four words has one shingle. Repeated rows count once; an id with several
texts takes the lowest class and the largest number of links of them. Rows without an id are no documents and get no row. Extra columns do not matter.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseq.llm._frames import bounded_batches, broadcast_if_small, kept_by, table, written
from gapseq.llm._shingles import SHINGLE, SIMILARITY

ROWS, BANDS = 6, 40
#: A pair is dropped when its chance of reaching the threshold is below this; values compared per step.
TOLERANCE, STEP = 1e-6, 20
#: Members that a block may hold; a task compares two blocks.
BLOCK = 512
SEED = 77


@lru_cache(1)
def _word() -> object:
    import regex

    return regex.compile(r"[\p{L}\p{N}]+")


def text_words(text: str | None) -> list[str]:
    return _word().findall((text or "").lower())


def shingle_hashes(words: list[str], size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles: word hashes combined by place."""
    import xxhash

    if not words:
        return np.empty(0, np.uint64)
    own = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    n = max(1, len(own) - size + 1)
    mixed = np.zeros(n, np.uint64)
    for k in range(min(size, len(own))):
        mixed = (mixed ^ own[k : k + n]) * np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(29)
    return np.unique(mixed)


@lru_cache(4)
def _permutations(n: int) -> tuple[np.ndarray, np.ndarray]:
    drawn = np.random.Generator(np.random.PCG64(SEED)).integers(1, 1 << 63, (2, n, 1), dtype=np.int64).astype(np.uint64)
    return drawn[0] * np.uint64(2) + np.uint64(1), drawn[1]


def minhashes(hashes: np.ndarray, n: int = ROWS * BANDS) -> np.ndarray:
    """n MinHash values of 32 bits; a part of the shingles at a time."""
    a, b = _permutations(n)
    least = np.full(n, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(hashes), 1024):
        drawn = (hashes[None, at : at + 1024] * a + b) >> np.uint64(32)
        np.minimum(least, drawn.min(axis=1).astype(np.uint32), out=least)
    return least


@lru_cache(16)
def fewest_agreeing(threshold: float, n: int, step: int, tolerance: float) -> tuple[int, ...]:
    """For each number of compared values the fewest agreeing ones at which a pair may still reach the threshold.

    The prior over the similarity is uniform, so after m agreements of k the posterior is a Beta(m + 1, k - m + 1); its mass
    above the threshold is a binomial sum: P(Bin(k + 1, threshold) <= m).
    """

    def mass_above(m: int, k: int) -> float:
        return sum(math.comb(k + 1, j) * threshold**j * (1 - threshold) ** (k + 1 - j) for j in range(m + 1))

    return tuple(next(m for m in range(k + 1) if m == k or mass_above(m, k) >= tolerance) for k in range(step, n + 1, step))


def digest_of(words: list[str], text: str | None) -> bytes:
    """Equal for equal word sequences; a text without words is told by itself."""
    return hashlib.md5("\x1f".join(words).encode("utf-8", "replace") if words else b"\0" + (text or "").encode("utf-8", "replace")).digest()


def members(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, words, bands): the digest of its words and the band keys of every document; no bands where there is no word."""

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        kept_by("jaccard_join")
        for part in parts:
            digests, keys = [], []
            for text in part.column(1):
                raw = text.as_py()
                w = text_words(raw)
                digests.append(digest_of(w, raw))
                values = minhashes(shingle_hashes(w)).reshape(BANDS, ROWS) if w else ()
                keys.append([xxhash.xxh3_64_intdigest(v.tobytes(), k) >> 1 for k, v in enumerate(values)])
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(digests, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], ["doc_id", "words", "bands"])

    bounded_batches(docs.sparkSession)
    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).where("doc_id is not null").mapInArrow(batches, "doc_id bigint, words binary, bands array<bigint>")


def centres(reps: DataFrame) -> DataFrame:
    """(rep, centres): the sorted centres of the buckets in which a member is not alone."""
    met = reps.select("rep", F.explode("bands").alias("band"))
    shared = met.groupBy("band").agg(F.min("rep").alias("centre"), F.count("*").alias("n")).where("n > 1").drop("n")
    return met.join(shared, "band").groupBy("rep").agg(F.array_sort(F.collect_set("centre")).alias("centres"))


#: Pairs that are compared one by one; above it shared shingles are counted for a whole block at once, so many columns at a time.
FEW_PAIRS, COLUMNS = 64, 8192


def _shared_counts(sets: list[np.ndarray], pairs: int) -> np.ndarray | None:
    """How many shingles each two of the sets share, or None where comparing the few pairs one by one is cheaper."""
    if pairs <= FEW_PAIRS:
        return None
    owner = np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    _, place, n = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    twice = n[place] > 1
    owner, place = owner[twice], place[twice]
    order = np.argsort(place, kind="stable")
    owner, place = owner[order], np.unique(place[order], return_inverse=True)[1]
    total = np.zeros((len(sets), len(sets)), np.float32)
    for at in range(0, place[-1] + 1 if len(place) else 0, COLUMNS):
        lo, hi = np.searchsorted(place, [at, at + COLUMNS])
        held = np.zeros((len(sets), COLUMNS), np.float32)
        held[owner[lo:hi], place[lo:hi] - at] = 1
        total += held @ held.T
    return total.astype(np.int64)


def _alive(sigs: np.ndarray, sizes: np.ndarray, i: int, others: np.ndarray, threshold: float) -> np.ndarray:
    """The others that the sizes and the Bayesian test leave as possible partners of i."""
    others = others[np.minimum(sizes[others], sizes[i]) >= threshold * np.maximum(sizes[others], sizes[i]) - 1e-9]
    agreeing = np.zeros(len(others), np.int64)
    for k, least in enumerate(fewest_agreeing(threshold, ROWS * BANDS, STEP, TOLERANCE)):
        if not len(others):
            break
        part = slice(k * STEP, (k + 1) * STEP)
        agreeing += (sigs[others, part] == sigs[i, part]).sum(axis=1)
        still = agreeing >= least
        others, agreeing = others[still], agreeing[still]
    return others


def _compare(rows: list[dict], n_left: int, centre: int, threshold: float) -> list[tuple[int, int, int]]:
    """Link counts (0, member, number) and forest edges (1, member, member) of all pairs of rows, or of the first n_left with the rest."""
    sigs, sets = np.stack([r["values"] for r in rows]), [r["shingles"] for r in rows]
    sizes, copies = np.array([len(x) for x in sets]), np.array([r["copies"] for r in rows], np.int64)
    within = n_left == len(rows)
    last = np.arange(len(rows))
    partners = [_alive(sigs, sizes, i, last[i + 1 :] if within else last[n_left:], threshold) for i in range(n_left)]
    shared = _shared_counts(sets, sum(map(len, partners)))
    lists: dict[tuple, int] = {}
    code = np.array([lists.setdefault(r["centres"], len(lists)) for r in rows])
    owned: dict[tuple[int, int], bool] = {}
    by_code = list(lists)

    def counts_here(a: int, b: int) -> bool:
        if (a, b) not in owned:
            owned[a, b] = min(set(by_code[a]) & set(by_code[b])) == centre
        return owned[a, b]

    links, label, out = np.zeros(len(rows), np.int64), last.copy(), []
    for i, others in enumerate(partners):
        if not len(others):
            continue
        both = shared[i, others] if shared is not None else np.array([len(np.intersect1d(sets[i], sets[j], assume_unique=True)) for j in others])
        others = others[both >= threshold * (sizes[i] + sizes[others] - both) - 1e-9]
        fits = {c: counts_here(code[i], c) for c in np.unique(code[others]).tolist()}
        others = others[[fits[c] for c in code[others].tolist()]] if len(others) else others
        links[i] += copies[others].sum()
        links[others] += copies[i]
        for apart in np.unique(label[others]):
            if apart != label[i]:
                j = others[label[others] == apart][0]
                out.append((1, rows[i]["rep"], rows[j]["rep"]))
                label[label == apart] = label[i]
    return out + [(0, rows[k]["rep"], int(links[k])) for k in np.flatnonzero(links)]


def verified(docs: DataFrame, grouped: DataFrame, threshold: float, id_col: str, text_col: str) -> DataFrame:
    """(kind, a, b): link counts (kind 0: member, number) and forest edges (kind 1: two members).

    grouped: (rep, words, copies, centres) of the members that met others.
    """
    n = grouped.agg(F.coalesce(F.sum(F.size("centres") + 4), F.lit(0))).first()[0]
    texts = docs.select(F.col(id_col).cast("bigint").alias("rep"), F.col(text_col).alias("text"))
    joined = texts.join(broadcast_if_small(grouped, n), "rep").select("rep", "words", "copies", "centres", "text")
    names = ["rep", "copies", "centres", "shingles", "values"]

    def hashed(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            rows = []
            for rep, words, copies, centres, text in zip(*part.columns, strict=True):
                w = text_words(text.as_py())
                if digest_of(w, text.as_py()) == words.as_py():
                    own = shingle_hashes(w)
                    rows.append((rep.as_py(), copies.as_py(), centres.as_py(), own.tobytes(), minhashes(own).tobytes()))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.binary(), pa.binary()), strict=True)], names)

    shingled = joined.mapInArrow(hashed, "rep bigint, copies bigint, centres array<bigint>, shingles binary, values binary")
    blocks = grouped.select(F.explode("centres").alias("centre")).groupBy("centre").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    large = written(blocks.where("blocks > 1"), "blocks")
    placed = shingled.withColumn("centre", F.explode("centres")).join(broadcast_if_small(large, large.count()), "centre", "left")
    # Block b of B goes to a task with each block o, (b, o) or (o, b), the lower one first.
    count = F.coalesce("blocks", F.lit(1))
    placed = placed.withColumn("own", F.pmod(F.xxhash64("rep"), count).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), count - 1)))
    placed = placed.select("centre", F.least("own", "other").alias("first"), F.greatest("own", "other").alias("second"), "own", *names)
    task = ["centre", "first", "second"]

    def compared(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def done(key: tuple, given: dict) -> list[tuple[int, int, int]]:
            rows = sorted(given.values(), key=lambda r: (r["own"], r["rep"]))
            n_left = sum(r["own"] == key[1] for r in rows)
            if key[1] != key[2] and n_left in (0, len(rows)):
                return []
            return _compare(rows, n_left, key[0], threshold)

        at, given = None, {}
        for part in parts:
            out = []
            for c, f, g, own, rep, copies, centres, shingles, values in zip(*(x.to_pylist() for x in part.columns), strict=True):
                if (c, f, g) != at:
                    out += done(at, given) if given else []
                    at, given = (c, f, g), {}
                given[rep, shingles] = {"rep": rep, "own": own, "copies": copies, "centres": tuple(centres), "shingles": np.frombuffer(shingles, np.uint64), "values": np.frombuffer(values, np.uint32)}
            yield link_rows(out)
        yield link_rows(done(at, given) if given else [])

    return placed.repartition(*task).sortWithinPartitions(*task).mapInArrow(compared, "kind int, a bigint, b bigint")


def link_rows(rows: list[tuple[int, int, int]]) -> pa.RecordBatch:
    kinds, a, b = zip(*rows, strict=True) if rows else ((), (), ())
    return pa.RecordBatch.from_arrays([pa.array(kinds, pa.int32()), pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["kind", "a", "b"])


def components(edges: DataFrame) -> DataFrame:
    """(node, root): the lowest member each member is connected to. Edges: (a, b).

    Large and small stars by turns until no edge changes; each round's edges are written, so rounds do not pile up.
    """
    both = lambda e: e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    now = written(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    seen = None
    while True:
        # Large star: larger neighbours point to the lowest neighbour.
        near = both(now)
        low = near.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = near.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        # Small star: each node and its lower neighbours point to the lowest of them.
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array("a", "b")).alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        now = written(small, "edges")
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark == seen:
            return now.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root"))
        seen = mark


def linked_classes(docs: DataFrame, threshold: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, class_id, n_links): the lowest id of its class and the number of other documents within the threshold."""
    own = written(members(docs, id_col, text_col), "members")
    reps = own.groupBy("words").agg(F.min("doc_id").alias("rep"), F.first("bands").alias("bands"))
    copies = own.select("doc_id", "words").distinct().groupBy("words").agg(F.count("*").alias("copies"))
    reps = written(reps.join(copies, "words"), "reps")
    grouped = written(centres(reps).join(reps.select("rep", "words", "copies"), "rep"), "grouped")
    found = written(verified(docs, grouped, threshold, id_col, text_col), "links")
    roots = components(found.where("kind = 1").select("a", "b"))
    links = found.where("kind = 0").groupBy(F.col("a").alias("rep")).agg(F.sum("b").alias("links"))
    known = reps.select("words", "rep", "copies").join(links, "rep", "left").join(roots.withColumnRenamed("node", "rep"), "rep", "left")
    known = known.select("words", F.coalesce("root", "rep").alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).cast("bigint").alias("n_links"))
    each = own.select("doc_id", "words").join(known, "words")
    return each.groupBy("doc_id").agg(F.min("class_id").alias("class_id"), F.max("n_links").alias("n_links"))


def one_per_class(docs: DataFrame, threshold: float = SIMILARITY) -> DataFrame:
    """docs with one document of each class: the one of the lowest id; rows without an id stay."""
    classes = written(linked_classes(docs, threshold), "classes")
    extra = classes.where("doc_id <> class_id").select(F.col("doc_id").alias("_extra_id")).distinct()
    return docs.join(broadcast_if_small(extra, extra.count()), docs["doc_id"] == F.col("_extra_id"), "left_anti")


def op9_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return linked_classes(table(spark, sf_dir, "documents"))


_WORDS = "list_filter(string_split_regex(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')"
#: DuckDB: all pairs that share a shingle, exact Jaccard, classes by reachability.
OP9_SQL = f"""
    WITH RECURSIVE w AS (SELECT doc_id, coalesce(text, '') AS text, {_WORDS} AS w FROM documents),
    s AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, greatest(len(w) - 4, 1) + 1), lambda i: array_to_string(w[i:i + 4], ' '))) AS g FROM w WHERE len(w) > 0
        UNION ALL SELECT doc_id, '=' || text FROM w WHERE len(w) = 0),
    n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
    p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
    l AS (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 5 * k >= 4 * (a.n + b.n - k)),
    r AS (SELECT doc_id, doc_id AS c FROM w UNION SELECT y, c FROM r JOIN l ON x = doc_id)
    SELECT doc_id, min(c) AS class_id, (SELECT count(*) FROM l WHERE x = doc_id) AS n_links FROM r GROUP BY doc_id
"""
