"""Evidence of toxic wording, for the quality classifier.

Half of a bounded sample of labelled documents gives, by grouped counts, the log odds of word beginnings of some
lengths (a word's letters up to a length, or the whole word): those that stand for toxic documents are kept. The other
half fits a logistic regression on a document's strongest word, the sum and the rate of its evidence, so that a
single chance word in a long text does not condemn it.

Defined cases: null and empty texts and texts without letters have probability 0; without the label column, or
without enough toxic labels to keep a beginning, nothing is toxic; an id with several labels is toxic if one says so.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

#: Bytes of a word's beginnings.
WIDTHS = (4, 6, 8, 12)
#: Labelled toxic documents that a beginning must occur in, its least log odds, and the most beginnings kept.
LEAST_DOCS, LEAST_ODDS, MOST = 3, 2.0, 1 << 16
REJECT_AT = 0.5
_LETTER = np.zeros(256, bool)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True


def beginnings(column: pa.Array) -> tuple[list[np.ndarray], np.ndarray]:
    """(hashes of all words' beginnings, one array for each width; document of each word)."""
    raw, off = common.buffer_of(column)
    inside = _LETTER[raw]
    heads = off[:-1][off[:-1] < len(raw)]
    start = inside.copy()
    start[1:] &= ~inside[:-1]
    start[heads] = inside[heads]
    begin = np.flatnonzero(start)
    doc = np.searchsorted(off, begin, side="right") - 1
    stop = ~inside
    stop[heads] = True
    stop = np.append(np.flatnonzero(stop), len(raw))
    size = stop[np.searchsorted(stop, begin, side="right")] - begin
    h, out = np.zeros(len(begin), np.uint64), []
    for k in range(WIDTHS[-1]):
        on = np.flatnonzero(size > k)
        h[on] = common.mix(h[on] * common._ODD + common.BYTE[common.LOWER[raw[begin[on] + k]]])
        if k + 1 in WIDTHS:
            out.append(common.mix(h + np.minimum(size, k + 2).astype(np.uint64)))
    return out, doc


class Lexicon:
    """Log odds of beginnings and the regression on a document's evidence."""

    def __init__(self, keys: np.ndarray, odds: np.ndarray):
        order = np.argsort(keys)
        self.keys, self.odds, self.weights = keys[order], odds[order], None

    def features(self, column: pa.Array) -> np.ndarray:
        """(strongest word, log of 1 + sum, mean over words) of each text."""
        hashes, doc = beginnings(column)
        n = len(column)
        best = np.zeros(len(doc))
        for h in hashes:
            at = np.minimum(np.searchsorted(self.keys, h), len(self.keys) - 1)
            best = np.maximum(best, np.where(self.keys[at] == h, self.odds[at], 0.0))
        top = np.zeros(n)
        np.maximum.at(top, doc[best > 0], best[best > 0])
        total, words = np.bincount(doc, best, n), np.bincount(doc, minlength=n)
        return np.stack([top, np.log1p(total), total / np.maximum(words, 1)], axis=1)

    def chance(self, column: pa.Array) -> np.ndarray:
        f = self.features(column)
        return np.where(f[:, 0] > 0, 1 / (1 + np.exp(-np.clip(f @ self.weights[:-1] + self.weights[-1], -30, 30))), 0.0)


def train(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, sample: int, label_col: str = "toxic") -> Lexicon | None:
    """Fits on at most `sample` labelled documents, the least by hash of the id; None if there is nothing to learn from."""
    from .quality import fit

    if label_col not in labels.columns:
        return None
    chosen = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg((F.max(label_col) > 0).alias("_bad"))
    chosen = chosen.orderBy(F.xxhash64("_id"), "_id").limit(sample).withColumn("_half", F.pmod(F.xxhash64("_id", F.lit(1)), F.lit(2)))
    found = docs.select(F.col(id_col).alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_text")).join(F.broadcast(chosen), "_id").select("_text", "_bad", "_half")
    found = common.stored(found, "toxic-sample")

    def count(batches):
        for batch in (x for b in batches for x in common.slices(b, "_text")):
            hashes, doc = beginnings(batch.column(0))
            bad = np.asarray(batch.column(1).to_numpy(zero_copy_only=False), bool)
            tables = []
            for h in hashes:
                # a beginning counts once in a document; a word no longer than the width has one hash for all further ones
                one, where = common.distinct_by_doc(h, doc, batch.num_rows)
                tables.append((one, np.repeat(np.arange(batch.num_rows), np.diff(np.append(where[:-1], len(one))))))
            key, of = common.distinct_by_doc(np.concatenate([k for k, _ in tables]), np.concatenate([d for _, d in tables]), batch.num_rows)
            owner = np.repeat(np.arange(batch.num_rows), np.diff(np.append(of[:-1], len(key))))
            names, back = np.unique(key, return_inverse=True)
            toxic = np.bincount(back, bad[owner], len(names)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(names.view(np.int64)), pa.array(toxic), pa.array(np.bincount(back, minlength=len(names)) - toxic)], names=["h", "bad", "good"])

    sums = found.where("_half = 0").mapInArrow(count, "h long, bad long, good long").groupBy("h").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"))
    n = chosen.where("_half = 0").agg(F.sum(F.col("_bad").cast("long")).alias("bad"), F.count("*").alias("all")).first()
    if not n["bad"] or n["bad"] == n["all"]:
        return None
    odds = F.log((F.col("bad") + 0.5) / (n["bad"] + 1)) - F.log((F.col("good") + 0.5) / (n["all"] - n["bad"] + 1))
    rows = sums.where(F.col("bad") >= LEAST_DOCS).withColumn("odds", odds).where(F.col("odds") >= LEAST_ODDS).orderBy(F.desc("odds"), "h").limit(MOST).select("h", "odds").collect()
    if not rows:
        return None
    lexicon = Lexicon(np.array([r["h"] for r in rows], np.int64).view(np.uint64), np.array([r["odds"] for r in rows]))

    def weigh(batches):
        for batch in (x for b in batches for x in common.slices(b, "_text")):
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(list(lexicon.features(batch.column(0))), pa.list_(pa.float64()))], names=["_bad", "f"])

    held = found.where("_half = 1").mapInArrow(weigh, T.StructType([found.schema["_bad"], T.StructField("f", T.ArrayType(T.DoubleType()))]))
    seen = sorted((r["_bad"], tuple(r["f"])) for r in held.orderBy(F.xxhash64("f"), "f", "_bad").limit(sample).collect())
    weights, _ = fit(np.array([f for _, f in seen]).reshape(len(seen), 3), np.array([float(b) for b, _ in seen]))
    if not weights.any():
        return None
    lexicon.weights = weights
    return lexicon


def judged(docs: DataFrame, lexicon: Lexicon | None, text_col: str, out_col: str = "p_toxic") -> DataFrame:
    """docs with the probability that a text is toxic."""
    if lexicon is None:
        return docs.withColumn(out_col, F.lit(0.0))
    at = docs.columns.index(text_col)

    def run(batches):
        for batch in (x for b in batches for x in common.slices(b, text_col)):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(lexicon.chance(batch.column(at)))], names=[*batch.schema.names, out_col])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(out_col, T.DoubleType())]))
