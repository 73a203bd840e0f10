"""Features as columns of a model: occurrence matrices, log-linear probabilities, fitting and accuracy."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gapseq.gaps import plan_of
from gapseq.kernel import advance, block_of
from gapseq.pattern import elements_of, to_text


def feature_matrix(seqs: DataFrame, patterns: list, gaps=None, level: str = "sequence") -> DataFrame:
    """Sparse (cid, pos, feature, value): which features occur in a sequence, or cover a position of it.

    A position is covered when an occurrence places one of its elements there: reached from the left by the elements up to it, and
    from the right by those after it. At sequence level pos is null.
    """
    plan = plan_of(gaps)
    texts = {to_text(p): p for p in sorted(set(map(elements_of, patterns)))}
    items = sorted({i for p in texts.values() for e in p for i in e})

    def covered(parts):
        for part in parts:
            own = block_of(part.column("seq"), np.ones(part.num_rows), items)
            cids = part.column("cid").to_pylist()
            out: list[tuple] = []
            for text, elements in texts.items():
                each = [np.bitwise_and.reduce([own.bits[items.index(i)] for i in e]) for e in elements]
                forward = [each[0]]
                for d, bits in enumerate(each[1:], 1):
                    forward.append(advance(forward[-1], plan.at(d)) & bits)
                hit = forward[-1].any(-1)
                if level == "sequence":
                    out += [(cids[k], None, text) for k in np.flatnonzero(hit)]
                    continue
                back = forward[-1]
                union = back.copy()
                for d in range(len(each) - 1, 0, -1):
                    back = forward[d - 1] & _before(back, plan.at(d), own.n_pos)
                    union |= back
                for k in np.flatnonzero(hit):
                    bits = np.unpackbits(union[k].view(np.uint8), bitorder="little")
                    out += [(cids[k], int(p) + 1, text) for p in np.flatnonzero(bits)]
            cid, pos, feature = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(cid, pa.string()), pa.array(pos, pa.int32()), pa.array(feature, pa.string()), pa.array([1] * len(out), pa.int32())], ["cid", "pos", "feature", "value"])

    return seqs.select("cid", "seq").mapInArrow(covered, "cid string, pos int, feature string, value int")


def _before(bits: np.ndarray, window, n_pos: np.ndarray) -> np.ndarray:
    """Where the element before may stand: advance() on reversed positions."""
    words = bits.shape[-1]
    turned = np.packbits(np.unpackbits(bits.view(np.uint8), axis=-1, bitorder="little")[:, ::-1], axis=-1, bitorder="little").view(np.uint64).reshape(-1, words)
    moved = np.ascontiguousarray(advance(turned, window))
    return np.packbits(np.unpackbits(moved.view(np.uint8), axis=-1, bitorder="little")[:, ::-1], axis=-1, bitorder="little").view(np.uint64).reshape(-1, words)


def loglinear_proba(rows: DataFrame, features: list[str], weights: list[float], bias: float = 0.0) -> DataFrame:
    """rows with proba: exp of the weighted feature sum for y = 1, normalised over y in {0, 1}."""
    total = F.lit(float(bias))
    for name, w in zip(features, weights, strict=True):
        total = total + F.lit(float(w)) * F.coalesce(F.col(name).cast("double"), F.lit(0.0))
    return rows.withColumn("proba", 1 / (1 + F.exp(-total)))


def chain_proba(rows: DataFrame, seq_id: str, pos: str, emission: str, stay: float) -> DataFrame:
    """Linear-chain marginals P(y = 1 | x) per position for labels {0, 1}: emission is the weight of y = 1, stay that of y repeating.

    Forward and backward sums of one sequence at a time, in logarithms.
    """

    def marginals(pdf):
        pdf = pdf.sort_values(pos)
        e = np.stack([np.zeros(len(pdf)), pdf[emission].fillna(0).to_numpy(float)], 1)
        t = np.array([[stay, 0.0], [0.0, stay]])
        fwd, bwd = e.copy(), np.zeros_like(e)
        for k in range(1, len(e)):
            fwd[k] += np.logaddexp.reduce(fwd[k - 1][:, None] + t, axis=0)
        for k in range(len(e) - 2, -1, -1):
            bwd[k] = np.logaddexp.reduce(t + (e[k + 1] + bwd[k + 1])[None, :], axis=1)
        both = fwd + bwd
        pdf["proba"] = np.exp(both[:, 1] - np.logaddexp(both[:, 0], both[:, 1]))
        return pdf

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema) + ", proba double"
    return rows.groupBy(seq_id).applyInPandas(marginals, schema)


def fit_loglinear(rows: DataFrame, features: list[str], label: str, reg: float = 0.01):
    """(weights, bias) of a log-linear model."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    vectors = VectorAssembler(inputCols=features, outputCol="_features", handleInvalid="keep").transform(rows.na.fill(0, features))
    model = LogisticRegression(featuresCol="_features", labelCol=label, regParam=reg, maxIter=50).fit(vectors)
    return list(map(float, model.coefficients)), float(model.intercept)


def per_position_accuracy(rows: DataFrame, predicted: Column, truth: Column) -> DataFrame:
    """Share of rows labelled rightly, balanced accuracy and the share of the larger class."""
    hit = (predicted == truth).cast("double")
    held = rows.select(hit.alias("hit"), truth.cast("int").alias("truth")).where("truth is not null")
    ones, zeros = F.avg(F.when(F.col("truth") == 1, F.col("hit"))), F.avg(F.when(F.col("truth") == 0, F.col("hit")))
    share = F.avg(F.col("truth").cast("double"))
    return held.agg(F.count("*").alias("n"), F.avg("hit").alias("accuracy"), ((ones + zeros) / 2).alias("balanced"), F.greatest(share, 1 - share).alias("majority"))
