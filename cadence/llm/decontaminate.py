"""Benchmark decontamination with spaced seeds.

Each mask reads some of the words below it (1) and ignores the others (0), so a window still hits when the
words that differ fall on ignored places; the masks follow from the rule, so that no stretch that meets it
is without a hit. Hashes of the benchmark's windows are joined with those of
all windows of the texts, inside the scan; the aligned words of item and text on the diagonal of a hit
are compared from end to end, without gaps, and a stretch of enough words of which enough agree, found
by sums over prefixes, is an overlap. The best stretch of a text and item is reported.

The benchmark is read in blocks of bounded bytes, so what is broadcast has a proven size; a larger
benchmark is more blocks, each against all texts. Defined cases: A-Z are lower-cased; null or empty
texts and items match nothing; an item of fewer than min_words but at least SHORT words is searched whole,
by the same share of words that agree; shorter items are not searched; repeated items or rows give repeated results.
"""

from __future__ import annotations

import itertools
import math
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

#: Fixed values. Shorter items are not searched.
SHORT = 5
MIN_WORDS, MIN_AGREE = 13, 0.8
#: Bound on the bytes of benchmark text in one block.
BLOCK_BYTES = 32 << 20
#: Hits, and words on their diagonals, that are held at once.
MOST_HITS = 1 << 20


def masked(hashes: np.ndarray, mask: str, salt: int) -> np.ndarray:
    """Hash of the read words of every window."""
    n = len(hashes) - len(mask) + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.full(n, salt + 1, np.uint64)
    for k, bit in enumerate(mask):
        if bit == "1":
            out *= common._ODD
            out += hashes[k : k + n]
    return common.mix(out)


def seeds(min_words: int, min_agree: float) -> tuple[str, ...]:
    """Masks of which one fits between the words that differ in every stretch of at least min_words with min_agree equal.

    A stretch of twice min_words has a half that qualifies, so lengths below that suffice. There, d words that differ leave
    d + 1 runs of equal words, the longest of at least (n - d) / (d + 1). Where that is `run` only if all runs are alike, two
    such runs with one word between make the mask, and run + 1 words the one for all else."""
    share = Fraction(str(min_agree))
    sizes = [(n, n - math.ceil(share * n)) for n in range(max(1, min_words), 2 * max(1, min_words))]
    run = min(-(-(n - d) // (d + 1)) for n, d in sizes)
    if run == 0:
        raise ValueError(f"{min_words} words with {min_agree} equal may have no word in common")
    tight = [(n, d) for n, d in sizes if -(-(n - d) // (d + 1)) == run]
    if all(d and n - d == run * (d + 1) for n, d in tight):
        return "1" * (run + 1), "1" * run + "0" + "1" * run
    return ("1" * run,)


def whole_seeds(n: int, min_agree: float) -> tuple[str, ...]:
    """Masks of n words for items of that length: of d + 3 blocks, d are ignored, in every choice, where d words may differ."""
    d = n - math.ceil(Fraction(str(min_agree)) * n)
    cuts = [k * n // min(n, d + 3) for k in range(min(n, d + 3) + 1)]
    blocks = list(zip(cuts, cuts[1:], strict=False))
    return tuple("".join(("0" if k in gone else "1") * (y - x) for k, (x, y) in enumerate(blocks)) for gone in itertools.combinations(range(len(blocks)), d))


class Index:
    """Windows of one block of items."""

    def __init__(self, items: list[tuple], min_words: int = MIN_WORDS, min_agree: float = MIN_AGREE):
        raw = pa.array([t or "" for _, t in items], pa.large_string())
        self.ids = [i for i, _ in items]
        self.words, self.first = common.word_hashes(*common.buffer_of(raw))
        count = np.diff(self.first)
        item = np.repeat(np.arange(len(items)), count)
        room = count[item] - (np.arange(len(item)) - self.first[item])
        keys, where, self.masks = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], []

        def read(mask: str, allowed: np.ndarray) -> None:
            h = masked(self.words, mask, len(self.masks))
            at = np.flatnonzero(allowed[: len(h)] & (room[: len(h)] >= len(mask)))
            keys.append(h[at])
            where.append(at)
            self.masks.append(mask)

        long = count[item] >= min_words
        if long.any():
            for mask in seeds(min_words, min_agree):
                read(mask, long)
        for n in sorted({int(c) for c in count if SHORT <= c < min_words}):
            for mask in whole_seeds(n, min_agree):
                read(mask, (count[item] == n) & (room == n))
        keys, where = np.concatenate(keys), np.concatenate(where)
        order = np.argsort(keys, kind="stable")
        self.keys, self.where, self.item = keys[order], where[order], item
        self.bits = np.zeros(1 << 22, bool)
        self.bits[(self.keys >> np.uint64(42)).astype(np.int64)] = True

    def hits(self, hashes: np.ndarray, room: np.ndarray):
        """(text words, item words) of the hashes that agree, in bounded arrays."""
        for salt, mask in enumerate(self.masks):
            h = masked(hashes, mask, salt)
            at = np.flatnonzero(self.bits[(h >> np.uint64(42)).astype(np.int64)] & (room[: len(h)] >= len(mask)))
            lo, hi = np.searchsorted(self.keys, h[at], "left"), np.searchsorted(self.keys, h[at], "right")
            turn = np.cumsum(hi - lo) // MOST_HITS
            for k in np.unique(turn[hi > lo]).tolist():
                here = (turn == k) & (hi > lo)
                many = hi[here] - lo[here]
                yield np.repeat(at[here], many), self.where[np.repeat(lo[here], many) + _ranks(many)]


def _ranks(many: np.ndarray) -> np.ndarray:
    """0 to m - 1 for every m, one after the other."""
    return np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)


def stretch(agree: np.ndarray, need: int, share: Fraction) -> tuple[int, int, int, int] | None:
    """(score, words that agree, start, words) of the best stretch of at least `need` words of which `share` agree, or None.

    The score is that of the words that agree over those that the share asks for; ties go to the longer, then to the later stretch."""
    score = np.concatenate([[0], np.cumsum(np.where(agree, share.denominator - share.numerator, -share.numerator))])
    if need < 1 or len(score) <= need:
        return None
    least = np.minimum.accumulate(score)
    lowest = np.maximum.accumulate(np.where(np.diff(least, prepend=least[0] + 1) < 0, np.arange(len(score)), 0))  # first place of the least so far
    gain = score[need:] - least[: len(score) - need]
    if gain.max() < 0:
        return None
    x, y = max(((int(lowest[k]), int(k) + need) for k in np.flatnonzero(gain == gain.max())), key=lambda s: (s[1] - s[0], s[0]))
    return int(gain.max()), int(agree[x:y].sum()), x, y - x


def overlaps(batch: pa.RecordBatch, text: str, index: Index, min_words: int, min_agree: float):
    """(row, item position, first word, words, words that agree) for every verified overlap, best per row and item.

    Every diagonal with a hit is judged once and over its whole length."""
    hashes, first = common.word_hashes(*common.buffer_of(batch.column(text)))
    count = np.diff(first)
    doc = np.repeat(np.arange(len(count)), count)
    room = count[doc] - (np.arange(len(doc)) - first[doc])
    share = Fraction(str(min_agree))
    best: dict[tuple[int, int], tuple[int, int, int, int]] = {}
    for a, b in index.hits(hashes, room):
        row, item, shift = doc[a], index.item[b], a - b
        order = np.lexsort((shift, item, row))
        row, item, shift = row[order], item[order], shift[order]
        new = np.ones(len(row), bool)
        new[1:] = (np.diff(row) != 0) | (np.diff(item) != 0) | (np.diff(shift) != 0)
        row, item, shift = row[new], item[new], shift[new]
        start = np.maximum(first[row], index.first[item] + shift)
        n = np.minimum(first[row + 1], index.first[item + 1] + shift) - start
        need = np.minimum(min_words, index.first[item + 1] - index.first[item])
        turn = np.cumsum(n) // MOST_HITS
        edge = [0, *(np.flatnonzero(np.diff(turn)) + 1).tolist(), len(row)]
        for lo, hi in zip(edge, edge[1:], strict=False):
            many = n[lo:hi]
            at = np.repeat(start[lo:hi], many) + _ranks(many)
            agree = hashes[at] == index.words[at - np.repeat(shift[lo:hi], many)]
            begin = np.cumsum(many) - many
            # a stretch needs so many words that agree, wherever they are
            enough = (np.add.reduceat(agree, begin, dtype=np.int64) * share.denominator >= need[lo:hi] * share.numerator) & (many >= need[lo:hi])
            for k in np.flatnonzero(enough).tolist():
                found = stretch(agree[begin[k] : begin[k] + many[k]], int(need[lo + k]), share)
                if found:
                    r = int(row[lo + k])
                    found = (*found[:2], int(start[lo + k] - first[r]) + found[2], found[3])
                    best[r, int(item[lo + k])] = max(best.get((r, int(item[lo + k])), found), found)
    for (row, item), (_, same, start, n) in sorted(best.items()):
        yield row, item, start, n, same


def _blocks(benchmark: DataFrame, item_col: str, text_col: str, block_bytes: int):
    """The benchmark in blocks of at most about block_bytes, each small enough for the driver."""
    rows = benchmark.select(F.col(item_col).alias("i"), F.col(text_col).alias("t")).where(F.length("t") > 0)
    size = rows.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    n = 1 if size <= block_bytes else 2 * -(-size // block_bytes)
    for k in range(n):
        part = rows if n == 1 else rows.where(F.expr(f"pmod(xxhash64(i, t), {n}) = {k}"))
        yield sorted(((r["i"], r["t"]) for r in part.collect()), key=repr)


def hits(df: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", min_words: int = MIN_WORDS, min_agree: float = MIN_AGREE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row for each text and item that overlap: (id, item, first_word, n_words, n_agree)."""
    spark = df.sparkSession
    kinds = [df.schema[id_col].dataType, benchmark.schema[item_col].dataType]
    out = T.StructType([T.StructField(id_col, kinds[0]), T.StructField(item_col, kinds[1]), T.StructField("first_word", T.LongType()), T.StructField("n_words", T.LongType()), T.StructField("n_agree", T.LongType())])
    result = spark.createDataFrame([], out)
    from pyspark.sql.pandas.types import to_arrow_type

    item_type = to_arrow_type(kinds[1])
    for items in _blocks(benchmark, item_col, item_text, block_bytes):
        shared = spark.sparkContext.broadcast(items)

        def run(batches, shared=shared):
            index = Index(shared.value, min_words, min_agree)
            for batch in batches:
                for part in common.slices(batch, text_col):
                    found = list(overlaps(part, text_col, index, min_words, min_agree))
                    rows = pa.array([f[0] for f in found], pa.int64())
                    yield pa.RecordBatch.from_arrays([part.column(0).take(rows), pa.array([index.ids[f[1]] for f in found], item_type), *(pa.array([f[k] for f in found], pa.int64()) for k in (2, 3, 4))], names=out.names)

        result = result.unionByName(df.select(id_col, F.col(text_col)).mapInArrow(run, out))
    return result


def clean(df: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", min_words: int = MIN_WORDS, min_agree: float = MIN_AGREE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """df without the rows whose text overlaps an item; one narrow pass for each block."""
    for items in _blocks(benchmark, item_col, item_text, block_bytes):
        shared = df.sparkSession.sparkContext.broadcast(items)

        def run(batches, shared=shared):
            index = Index(shared.value, min_words, min_agree)
            for batch in batches:
                for part in common.slices(batch, text_col):
                    keep = np.ones(part.num_rows, bool)
                    keep[[f[0] for f in overlaps(part, text_col, index, min_words, min_agree)]] = False
                    yield part.filter(pa.array(keep))

        df = df.mapInArrow(run, df.schema)
    return df
