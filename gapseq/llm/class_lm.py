"""Language-model scoring with Brown class-based bigrams.

Training counts every word, assigns every word to a class by exchange clustering and counts class transitions. A text's
probability is the product of class-transition and word-emission probabilities, both smoothed.

Exchange goes in two steps. First units are exchanged one by one in one place, on the matrix of unit pairs: the UNITS words of the
highest counts, and FORMS groups of all other words by a hash of their ending, so that the matrix has a fixed size. Then every
word of the vocabulary is exchanged on its own, spread over the cluster: its neighbours' classes are counted over the whole
training text and it takes the class that raises the class-bigram likelihood most while all other words stay. What this
gathers grows with text and vocabulary. Words that training text does not hold have the class of their form.

Workers hold at most HELD frequent words. Texts are coded once: a held word by its number, any other by its form and, aside, its
hash; later passes read the codes. Classes and counts of the words aside come by a join, so no table that grows is sent out.

Defined results: a null text counts as empty and is one end token; rows are scored one by one, so repeated rows, equal ids
and null ids need no rule (a null id is hashed as the empty string); with no training text every probability comes from smoothing.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.llm._frames import bounded_batches, least_of_most, table, written

#: Frequent words and form groups that are exchanged first, and classes.
UNITS, FORMS, CLASSES = 768, 256, 64
N_UNITS = 1 + UNITS + FORMS
#: Words that every worker holds.
HELD = 1 << 18
ADD = 0.5
#: Weight of a class's own frequency in its transitions, in tokens.
BACKOFF = 20.0
SWEEPS = 10
END = b"\n"
#: Distinct words a worker gathers before it hands counts on; neighbour counts likewise.
GATHERED, CONTEXTS = 1_000_000, 2_000_000
#: Neighbour counts whose gains come from a table, and neighbour counts valued at once.
TABLED, VALUED = 32, 16_384


def tokens(text: str | None) -> list[bytes]:
    """ASCII letters in lower case, cut at ASCII white space; the end is not among them."""
    return (text or "").encode("utf-8", "replace").lower().split()


def is_held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 5 == 1


def word_counts(texts: DataFrame) -> DataFrame:
    """(word, n) of all texts, ends included: workers count their own rows, shards by word add up."""

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own: Counter = Counter()

        def handed() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array(own.keys(), pa.binary()), pa.array(own.values(), pa.int64())], ["word", "n"])
            own.clear()
            return batch

        for part in parts:
            for text in part.column(0):
                own.update(tokens(text.as_py()))
                own[END] += 1
                if len(own) > GATHERED:
                    yield handed()
        yield handed()

    bounded_batches(texts.sparkSession)
    return texts.select("text").mapInArrow(batches, "word binary, n bigint").groupBy("word").agg(F.sum("n").alias("n"))


def most_frequent(counts: DataFrame, most: int) -> pa.Table:
    """(word, n) of all words at or above the lowest count at which they are no more than most."""
    least = least_of_most(counts, most)
    return counts.where(F.col("n") >= F.lit(least) if least is not None else F.lit(False)).select("word", "n").toArrow()


class Codes(dict):
    """word -> its number, or for words that are not held the negative of 1 + form; their hashes are kept aside in order of place."""

    def __init__(self, held: list[bytes]) -> None:
        import xxhash

        super().__init__(zip(held, range(len(held)), strict=True))
        self.aside: list[int] = []
        self.digest = xxhash.xxh64_intdigest

    def __missing__(self, word: bytes) -> int:
        self.aside.append(_signed(self.digest(word, 42)))
        return -1 - form_of(word)


def form_of(word: bytes) -> int:
    return zlib.crc32(word[-3:]) % FORMS


def _signed(h: int) -> int:
    return h - (1 << 64) if h >> 63 else h


def _lists(values: np.ndarray, starts: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pa.array(values, kind))


CODED = "doc_id bigint, held_out boolean, row bigint, codes array<int>, aside array<bigint>"


def coded(docs: DataFrame, held: list[bytes]) -> DataFrame:
    """Every row's tokens, its end among them, as codes; written, as several passes read them."""
    shared = docs.sparkSession.sparkContext.broadcast(held)
    plain = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), is_held_out(F.col("doc_id")).alias("held_out"), F.monotonically_increasing_id().alias("row"), "text")

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Codes(shared.value)
        for part in parts:
            codes, ends, aside, places = [], [0], [], [0]
            for text in part.column("text"):
                codes += map(known.__getitem__, tokens(text.as_py()))
                codes.append(0)
                ends.append(len(codes))
                aside += known.aside
                known.aside.clear()
                places.append(len(aside))
            own = [_lists(np.array(codes, np.int32), np.array(ends), pa.int32()), _lists(np.array(aside, np.int64), np.array(places), pa.int64())]
            yield pa.RecordBatch.from_arrays([*part.columns[:3], *own], ["doc_id", "held_out", "row", "codes", "aside"])

    bounded_batches(docs.sparkSession)
    return written(plain.mapInArrow(batches, CODED), "coded")


@dataclass
class Run:
    """The codes of a batch in one line: an end stands before each text, and each text ends with its own."""

    codes: np.ndarray
    #: where each text's codes start in the line, the end before it left out
    starts: np.ndarray
    aside: np.ndarray

    @cached_property
    def rare(self) -> np.ndarray:
        return np.flatnonzero(self.codes < 0)

    @cached_property
    def inner(self) -> np.ndarray:
        """Places that hold a token; the others hold the ends that stand before texts."""
        keep = np.ones(len(self.codes), bool)
        keep[self.starts - 1] = False
        return np.flatnonzero(keep)


def run_of(part: pa.RecordBatch) -> Run:
    codes, aside = part.column("codes"), part.column("aside")
    sizes = codes.value_lengths().to_numpy()
    starts = np.cumsum(sizes) - sizes
    return Run(np.insert(codes.flatten().to_numpy(), starts, 0), starts + 1 + np.arange(len(sizes)), aside.flatten().to_numpy())


def unit_of_held(held: list[bytes]) -> np.ndarray:
    return np.array([k if k <= UNITS else 1 + UNITS + form_of(w) for k, w in enumerate(held)], np.int64)


def by_code(codes: np.ndarray, of_held: np.ndarray, of_form: np.ndarray) -> np.ndarray:
    return np.where(codes >= 0, of_held[np.maximum(codes, 0)], of_form[np.maximum(-1 - codes, 0)])


def dense(counted: DataFrame, side: int) -> np.ndarray:
    """Sums of (pair, n) as a matrix of a fixed size."""
    summed = counted.groupBy("pair").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(side**2, np.int64)
    out[summed.column("pair").to_numpy()] = summed.column("n").to_numpy()
    return out.reshape(side, side)


def pair_counts(train: DataFrame, units: np.ndarray) -> np.ndarray:
    """How often each unit follows each other one, N_UNITS by N_UNITS. units: that of each held word."""
    shared = train.sparkSession.sparkContext.broadcast(units)

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, forms = np.zeros(N_UNITS**2, np.int64), np.arange(1 + UNITS, N_UNITS)
        for part in parts:
            run = run_of(part)
            u = by_code(run.codes, shared.value, forms)
            seen, n = np.unique(u[run.inner - 1] * N_UNITS + u[run.inner], return_counts=True)
            total[seen] += n
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(total[seen])], ["pair", "n"])

    return dense(train.select("codes", "aside").mapInArrow(batches, "pair bigint, n bigint"), N_UNITS)


def _xlogx(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def exchange_clusters(pairs: np.ndarray, n_classes: int = CLASSES, sweeps: int = SWEEPS) -> np.ndarray:
    """Class of each unit: units move one by one to the class that raises the class-bigram likelihood most, until none moves.

    Unit 0, the end, has class 0 to itself.
    """
    b = pairs.astype(np.float64)
    n_units = len(b)
    order = np.argsort(-(b.sum(0) + b.sum(1)), kind="stable")
    order = order[order != 0]
    cls = np.zeros(n_units, np.int64)
    cls[order] = 1 + np.arange(len(order)) % (n_classes - 1)
    member = np.zeros((n_units, n_classes))
    member[np.arange(n_units), cls] = 1
    n = member.T @ b @ member
    for _ in range(sweeps):
        moved = 0
        for w in order:
            own, stay = cls[w], b[w, w]
            after, before = b[w] @ member, b[:, w] @ member
            if not (after.any() or before.any()):
                continue
            # Take the unit out: its pairs with classes, its own pair counted among both once.
            n[own] -= after
            n[:, own] -= before
            n[own, own] += stay
            after[own] -= stay
            before[own] -= stay
            gain = (_xlogx(n + after) - _xlogx(n)).sum(1) + (_xlogx(n + before[:, None]) - _xlogx(n)).sum(0)
            d = np.diagonal(n)
            gain += _xlogx(d + after + before + stay) - _xlogx(d + after) - _xlogx(d + before) + _xlogx(d)
            # Pairs with the unit on the far side belong to the other classes' totals wherever it goes.
            left, right, out, into = n.sum(1) + before, n.sum(0) + after, after.sum() + stay, before.sum() + stay
            gain -= _xlogx(left + out) - _xlogx(left) + _xlogx(right + into) - _xlogx(right)
            gain[0] = -np.inf
            best = int(np.argmax(gain))
            if gain[best] <= gain[own] + 1e-9:
                best = int(own)
            n[best] += after
            n[:, best] += before
            n[best, best] += stay
            if best != own:
                member[w, own], member[w, best] = 0, 1
                cls[w] = best
                moved += 1
        if not moved:
            break
    return cls


def contexts(train: DataFrame, held_class: np.ndarray, form_class: np.ndarray, held_hash: np.ndarray) -> DataFrame:
    """(h, cls, seen): how often each class stands before (code: the class) and after (CLASSES + the class) a word, as n * 2 * CLASSES + code.

    One row per word and gathering worker; cls is the word's class so far. Ends are left out, as their class is their own.
    """
    shared, side = train.sparkSession.sparkContext.broadcast((held_class, form_class, held_hash)), 2 * CLASSES

    def summed(some: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
        h, code, cls, n = (np.concatenate(x) for x in zip(*some, strict=True))
        order = np.lexsort((code, h))
        h, code, cls, n = h[order], code[order], cls[order], n[order]
        first = np.flatnonzero(np.r_[True, (h[1:] != h[:-1]) | (code[1:] != code[:-1])])
        return h[first], code[first], cls[first], np.add.reduceat(n, first)

    def rows(some: list[tuple[np.ndarray, ...]]) -> Iterator[pa.RecordBatch]:
        h, code, cls, n = summed(some)
        first = np.flatnonzero(np.r_[True, h[1:] != h[:-1]])
        seen = _lists(n * side + code, np.r_[first, len(h)], pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(h[first]), pa.array(cls[first].astype(np.int32)), seen], ["h", "cls", "seen"])

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of_held, of_form, hashes = shared.value
        own: list[tuple[np.ndarray, ...]] = []
        for part in parts:
            run = run_of(part)
            c = by_code(run.codes, of_held, of_form)
            hashed = hashes[np.maximum(run.codes, 0)]
            hashed[run.rare] = run.aside
            at = run.inner[run.codes[run.inner] != 0]
            held = at[run.codes[at] >= 0]
            key = run.codes[held].astype(np.int64) * side
            seen, n = np.unique(np.concatenate([key + c[held - 1], key + CLASSES + c[held + 1]]), return_counts=True)
            if len(seen):
                own.append((hashes[seen // side], seen % side, of_held[seen // side], n))
            rare = run.rare
            if len(rare):
                own.append(summed([(hashed[rare], c[rare - 1], c[rare], np.ones(len(rare), np.int64)), (hashed[rare], CLASSES + c[rare + 1], c[rare], np.ones(len(rare), np.int64))]))
            if sum(len(x[0]) for x in own) > CONTEXTS:
                own = [summed(own)]
                if len(own[0][0]) > CONTEXTS // 2:
                    yield from rows(own)
                    own = []
        if own:
            yield from rows(own)

    return train.select("codes", "aside").mapInArrow(batches, "h bigint, cls int, seen array<bigint>")


def gains(n: np.ndarray, word: np.ndarray, code: np.ndarray, times: np.ndarray, cls: np.ndarray) -> np.ndarray:
    """What each word would add to the class-bigram likelihood in each class, while all others stay; the end's class is barred.

    n: class pairs of the whole text. (word, code, times): each word's neighbour counts, words from 0 on in order; cls: their classes.
    """
    sides = np.concatenate([n, n.T]).astype(np.float64)
    steps = np.arange(1, TABLED + 1)[:, None, None]
    table = (_xlogx(sides + steps) - _xlogx(sides)).astype(np.float32)
    out = np.zeros((len(cls), n.shape[0]))
    for at in range(0, len(word), VALUED):
        w, c, k = word[at : at + VALUED], code[at : at + VALUED], times[at : at + VALUED]
        g = table[np.minimum(k, TABLED) - 1, c].astype(np.float64)
        many = k > TABLED
        if many.any():
            g[many] = _xlogx(sides[c[many]] + k[many, None]) - _xlogx(sides[c[many]])
        own = sides[c, cls[w]]
        # In its own class the word is among the pairs already.
        g[np.arange(len(w)), cls[w]] = _xlogx(own) - _xlogx(np.maximum(own - k, 0))
        first = np.flatnonzero(np.r_[True, w[1:] != w[:-1]])
        out[w[first]] += np.add.reduceat(g, first)
    for total, part in ((n.sum(0), code < n.shape[0]), (n.sum(1), code >= n.shape[0])):
        own = np.bincount(word[part], times[part], len(cls))
        here = np.repeat(total[None, :].astype(np.float64), len(cls), 0)
        here[np.arange(len(cls)), cls] = np.maximum(here[np.arange(len(cls)), cls] - own, 0)
        out -= _xlogx(here + own[:, None]) - _xlogx(here)
    out[:, 0] = -np.inf
    return out


def exchanged(found: DataFrame, n: np.ndarray) -> DataFrame:
    """(h, cls, n): every word's class after its exchange, and its count. found: contexts(); n: the class pairs they were counted under."""
    shared, side = found.sparkSession.sparkContext.broadcast(n), 2 * CLASSES

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def moved(h: np.ndarray, cls: np.ndarray, sizes: np.ndarray, seen: np.ndarray) -> pa.RecordBatch:
            first = np.flatnonzero(np.r_[True, h[1:] != h[:-1]])
            word = np.repeat(np.cumsum(np.r_[False, h[1:] != h[:-1]]), sizes)
            key = word * side + seen % side
            order = np.argsort(key, kind="stable")
            key, times = key[order], (seen // side)[order]
            lead = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            key, times = key[lead], np.add.reduceat(times, lead)
            word, code = key // side, key % side
            best = gains(shared.value, word, code, times, cls[first]).argmax(1)
            before = code < CLASSES
            count = np.bincount(word[before], times[before], len(first)).astype(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(h[first]), pa.array(best.astype(np.int32)), pa.array(count)], ["h", "cls", "n"])

        kept: list[tuple[np.ndarray, ...]] = []
        for part in parts:
            lists = part.column("seen")
            kept.append((part.column("h").to_numpy(), part.column("cls").to_numpy(), lists.value_lengths().to_numpy(), lists.flatten().to_numpy()))
            if kept[-1][0][-1] == kept[0][0][0]:
                continue
            h, cls, sizes, seen = (np.concatenate(x) for x in zip(*kept, strict=True))
            # The last word may go on in the next batch.
            cut = int(np.searchsorted(h, h[-1]))
            values = int(sizes[:cut].sum())
            yield moved(h[:cut], cls[:cut], sizes[:cut], seen[:values])
            kept = [(h[cut:], cls[cut:], sizes[cut:], seen[values:])]
        if kept:
            yield moved(*(np.concatenate(x) for x in zip(*kept, strict=True)))

    return written(found.repartition("h").sortWithinPartitions("h").mapInArrow(batches, "h bigint, cls int, n bigint"), "classes")


@dataclass(frozen=True)
class ClassModel:
    held: list[bytes]
    #: of each held word: its class and the logarithm of its count; of each form: the class
    held_class: np.ndarray
    held_log: np.ndarray
    form_class: np.ndarray
    #: log10 of a class after a class, and of what each class's word counts are divided by
    transition: np.ndarray
    divisor: np.ndarray
    n_tokens: int
    n_words: int

    @property
    def base_divisor(self) -> float:
        return math.log10(self.n_tokens + ADD * (self.n_words + 1))


def words_aside(rows: DataFrame, classes: DataFrame, held_class: np.ndarray, form_class: np.ndarray) -> DataFrame:
    """(row, held_out, cls, n, before, after): the tokens that are not held, with their class and count and the class before them;
    after is null where the next token is one of them too. Written."""
    shared = rows.sparkSession.sparkContext.broadcast((held_class, form_class))

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of_held, of_form = shared.value
        for part in parts:
            run = run_of(part)
            rare = run.rare
            text = np.searchsorted(run.starts, rare, side="right") - 1
            near = [pa.array(of_held[np.maximum(c, 0)], pa.int32(), mask=c < 0) for c in (run.codes[rare - 1], run.codes[rare + 1])]
            own = [pa.array(rare - run.starts[text], pa.int64()), pa.array(run.aside), pa.array(of_form[-1 - run.codes[rare]], pa.int32()), *near]
            yield pa.RecordBatch.from_arrays([part.column("row").take(pa.array(text)), part.column("held_out").take(pa.array(text)), *own], ["row", "held_out", "pos", "h", "form", "left", "right"])

    found = rows.select("row", "held_out", "codes", "aside").mapInArrow(batches, "row bigint, held_out boolean, pos bigint, h bigint, form int, left int, right int")
    met = found.join(classes, "h", "left").withColumns({"cls": F.coalesce("cls", "form"), "n": F.coalesce("n", F.lit(0))})
    before = F.coalesce("left", F.lag("cls").over(Window.partitionBy("row").orderBy("pos")))
    return written(met.select("row", "held_out", "cls", "n", before.alias("before"), F.col("right").alias("after")), "aside")


def class_pairs(train: DataFrame, aside: DataFrame, held_class: np.ndarray) -> np.ndarray:
    """How often each class follows each other one in training text, under the classes after the exchange."""
    shared = train.sparkSession.sparkContext.broadcast(held_class)

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CLASSES**2, np.int64)
        for part in parts:
            run = run_of(part)
            a, b = run.codes[run.inner - 1], run.codes[run.inner]
            both = (a >= 0) & (b >= 0)
            total += np.bincount(shared.value[a[both]] * CLASSES + shared.value[b[both]], minlength=CLASSES**2)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(CLASSES**2)), pa.array(total)], ["pair", "n"])

    of_held = train.select("codes", "aside").mapInArrow(batches, "pair bigint, n bigint")
    own = aside.where("not held_out")
    each = [own.select((F.col("before") * CLASSES + F.col("cls")).cast("bigint").alias("pair")), own.where("after is not null").select((F.col("cls") * CLASSES + F.col("after")).cast("bigint").alias("pair"))]
    return dense(of_held.unionByName(each[0].unionByName(each[1]).groupBy("pair").agg(F.count("*").alias("n"))), CLASSES)


def class_model(rows: DataFrame, counts: DataFrame, top: pa.Table, held: list[bytes]) -> tuple[ClassModel, DataFrame]:
    """The model and the tokens aside of all rows. rows: coded(); counts: the written word counts of the training text; top: those of held words."""
    import xxhash

    size = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    train = rows.where("not held_out")
    units = unit_of_held(held)
    pairs = pair_counts(train, units)
    unit_class = exchange_clusters(pairs)
    member = np.zeros((N_UNITS, CLASSES), np.int64)
    member[np.arange(N_UNITS), unit_class] = 1
    held_class, form_class = unit_class[units], unit_class[1 + UNITS :]
    hashes = np.array([_signed(xxhash.xxh64_intdigest(w, 42)) for w in held], np.int64)
    classes = exchanged(contexts(train, held_class, form_class, hashes), member.T @ pairs @ member)
    known = dict(zip(top.column("word").to_pylist(), top.column("n").to_pylist(), strict=True))
    least = min((known[w] for w in held if w in known), default=1)
    number = {h: k for k, h in enumerate(hashes.tolist())}
    moved = classes.where(F.col("n") >= least).select("h", "cls").toArrow()
    for h, c in zip(moved.column("h").to_pylist(), moved.column("cls").to_pylist(), strict=True):
        if number.get(h):
            held_class[number[h]] = c
    aside = words_aside(rows, classes.select("h", "cls", "n"), held_class, form_class)
    n = class_pairs(train, aside, held_class)
    words = np.zeros(CLASSES)
    words[0] = 1
    for r in classes.groupBy("cls").agg(F.count("*").alias("words")).collect():
        words[r.cls] += r.words
    total = n.sum(0)
    share = (total + ADD) / (total.sum() + ADD * CLASSES)
    log = np.log10(np.array([known.get(w, 0) for w in held]) + ADD)
    return ClassModel(held, held_class, log, form_class, np.log10((n + BACKOFF * share) / (n.sum(1, keepdims=True) + BACKOFF)), np.log10(total + ADD * (words + 1)), int(size.n), int(size.v)), aside


def fit(docs: DataFrame, counts: DataFrame, most: int = HELD) -> tuple[ClassModel, DataFrame, DataFrame]:
    """(model, coded rows, tokens aside) of all docs; counts are those of the training text, and learning reads no other."""
    top = most_frequent(counts, most)
    ranked = sorted(zip(top.column("n").to_pylist(), top.column("word").to_pylist(), strict=True), key=lambda x: (-x[0], x[1]))
    held = [END, *(w for _, w in ranked if w != END)]
    rows = coded(docs, held)
    return (found := class_model(rows, counts, top, held))[0], rows, found[1]


def scored(model: ClassModel, rows: DataFrame, aside: DataFrame) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, base_score, score) for every row."""
    shared = rows.sparkSession.sparkContext.broadcast(model)

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        known = own.held_log > math.log10(ADD)
        for part in parts:
            run = run_of(part)
            code = np.maximum(run.codes, 0)
            c, held = own.held_class[code], run.codes >= 0
            step = np.zeros(len(code))
            both = run.inner[held[run.inner] & held[run.inner - 1]]
            step[both] = own.transition[c[both - 1], c[both]]
            before = run.starts - 1
            logs, spread = np.where(held, own.held_log[code], 0.0), np.where(held, own.divisor[c], 0.0)
            found = (held & known[code]).astype(np.int64)
            for x in (logs, spread, found):
                x[before] = 0
            sums = [np.add.reduceat(x, run.starts) if len(run.starts) else x for x in (logs, step - spread, found)]
            n = np.diff(np.r_[run.starts, len(code) + 1]) - 1
            arrays = [*(part.column(k) for k in ("doc_id", "held_out", "row")), pa.array(n, pa.int64()), pa.array(sums[2], pa.int64()), pa.array(sums[0]), pa.array(sums[1])]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "held_out", "row", "n_tokens", "known", "logs", "steps"])

    of_held = rows.mapInArrow(batches, "doc_id bigint, held_out boolean, row bigint, n_tokens bigint, known bigint, logs double, steps double")
    # Tables of CLASSES ** 2 and CLASSES rows, whatever the corpus.
    spark = rows.sparkSession
    steps = [(i, j, float(x)) for i, line in enumerate(model.transition) for j, x in enumerate(line)]
    into = F.broadcast(spark.createDataFrame(steps, "before int, cls int, into double"))
    onward = F.broadcast(spark.createDataFrame(steps, "cls int, after int, onward double"))
    spread = F.broadcast(spark.createDataFrame([(i, float(x)) for i, x in enumerate(model.divisor)], "cls int, spread double"))
    valued = aside.join(into, ["before", "cls"]).join(onward, ["cls", "after"], "left").join(spread, "cls")
    each = valued.select("row", "n", F.log10(F.col("n") + ADD).alias("log"), (F.col("into") + F.coalesce("onward", F.lit(0.0)) - F.col("spread")).alias("steps"))
    more = each.groupBy("row").agg(F.sum("log").alias("more"), F.sum("steps").alias("more_steps"), F.sum((F.col("n") > 0).cast("bigint")).alias("more_known"))
    joined = of_held.join(more, "row", "left").na.fill(0, ["more", "more_steps", "more_known"])
    logs = F.col("logs") + F.col("more")
    base = logs - F.col("n_tokens") * F.lit(model.base_divisor)
    return joined.select("doc_id", "held_out", "n_tokens", (F.col("known") + F.col("more_known")).alias("n_known"), base.alias("base_score"), (logs + F.col("steps") + F.col("more_steps")).alias("score"))


def perplexity(score: Column, n_tokens: Column) -> Column:
    return F.pow(F.lit(10.0), -score / n_tokens)


def op4_class_lm(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    counts = written(word_counts(docs.where(~is_held_out(F.col("doc_id"))).select("text")), "counts")
    model, rows, aside = fit(docs, counts)
    out = scored(model, rows, aside).withColumns({"train_tokens": F.lit(model.n_tokens).cast("bigint"), "perplexity": perplexity(F.col("score"), F.col("n_tokens"))})
    return out.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")
