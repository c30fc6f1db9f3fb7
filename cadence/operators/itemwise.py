"""All regular patterns of one window, item by item, without conditional bases in a shuffle.

Bases of every item hold about half the square of a transaction's length. Here the coded transactions are written once, as
packed blocks, and every task reads them all: it keeps the rows that have one of its items, up to the last such item, and finds
the patterns that end in these. What is written grows with the input and the result only. Within a task, co-occurrences are
arrays: a stable sort by pair brings the positions of each pair together in their order, and distances give regularity. Where
co-occurrences are many for the items and rows, items are bitmaps of the rows instead. Their words are laid out by range of lam
positions, so a pair that some range lacks is found by a word of zeros and leaves before the ranges behind are looked at.
"""

from __future__ import annotations

import itertools
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PATTERNS, TooManyPatterns
from ..sources.shared import stored

PLACES = 32_000_000  # items on transactions of the window, which a task may hold (4 bytes each)
TASKS = 8  # for each core
PACKED = 1 << 18  # places of a block
MET = 1 << 20  # co-occurrences that are sorted at once
SHORT = 1 << 16  # keys below it sort by radix
WRITTEN = 50_000  # patterns of a batch
BITS = 1 << 30  # bits of the bitmaps that a task may hold at once
WORTH = 16  # words of bitmaps to a co-occurrence, up to which bitmaps are used
FIRST = 8  # ranges that are looked at first; then four times as many, and so on


def _rows(edge: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Places edge[k], edge[k] + 1, ... of so many for each k."""
    return np.repeat(edge - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))


def _pack(batches):
    for batch in batches:
        lists = batch.column(1)
        size = np.diff(lists.offsets.to_numpy())
        tids, flat = batch.column(0).to_numpy(), lists.flatten().to_numpy()
        edge = np.concatenate([[0], np.cumsum(size)])
        a = 0
        while a < len(tids):
            b = max(a + 1, int(np.searchsorted(edge, edge[a] + PACKED, side="right")) - 1)
            b = min(b, len(tids))
            yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in (tids[a:b].astype(np.int64), size[a:b].astype(np.int32), flat[edge[a] : edge[b]].astype(np.int32))], names=["tids", "sizes", "flat"])
            a = b


def _measured(key: np.ndarray, t: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(begin, regularity, count, sum of squares) of every run of equal keys; t: positions from the window's start, ascending in a run."""
    new = np.ones(len(key), bool)
    new[1:] = key[1:] != key[:-1]
    begin = np.flatnonzero(new)
    gap = t.astype(np.int64)
    gap[1:] -= t[:-1]
    gap[begin] = t[begin]
    stop = np.append(begin[1:], len(t))
    close = n - t[stop - 1].astype(np.int64)
    return begin, np.maximum(np.maximum.reduceat(gap, begin), close), stop - begin, np.add.reduceat(gap * gap, begin) + close * close


class _Out:
    """Patterns found so far, as columns."""

    def __init__(self, most: int):
        self.most, self.left, self.parts, self.n = most, most, [], 0

    def add(self, codes: list, reg, cnt, sq) -> None:
        """codes: an array for each place of the pattern, or one code for all."""
        self.left -= len(reg)
        if self.left < 0:
            raise TooManyPatterns("more patterns than max_patterns; raise it, the threshold or lower max_len")
        flat = np.empty((len(reg), len(codes)), np.int32)
        for k, c in enumerate(codes):
            flat[:, k] = c
        self.parts.append((flat.ravel(), np.full(len(reg), len(codes)), reg, cnt, sq))
        self.n += len(reg)

    def batch(self) -> pa.RecordBatch:
        flat, size, reg, cnt, sq = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        self.parts, self.n = [], 0
        edge = np.concatenate([[0], np.cumsum(size)]).astype(np.int32)
        return pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(edge), pa.array(flat)), pa.array(reg, pa.int64()), pa.array(cnt, pa.int64()), pa.array(sq, pa.int64()).cast(pa.decimal128(38, 0))], names=PATTERNS.names)


class _Tally:
    """Numbers of patterns by length, in the place of `_Out`."""

    n = 0  # there is never a batch to be given

    def __init__(self):
        self.counts: dict[int, int] = {}

    def add(self, codes: list, reg, cnt, sq) -> None:
        if len(reg):
            self.counts[len(codes)] = self.counts.get(len(codes), 0) + len(reg)

    def all_together(self, size: np.ndarray, tids: np.ndarray, d: int, length: int, lam: int, n: int) -> bool:
        """If all d items are regular together behind a suffix, so is every choice of them: the choices of two and more are counted."""
        t = tids[size == d]
        if not len(t) or int(_measured(np.zeros(len(t), np.int8), t, n)[1][0]) > lam:
            return False
        for j in range(2, d + 1):
            self.counts[length + j] = self.counts.get(length + j, 0) + comb(d, j)
        return True


def _pairs(items: np.ndarray, size: np.ndarray, tids: np.ndarray, names: np.ndarray, suffix: tuple, lam: int, n: int, max_len: int | None, out: _Out):
    """Patterns (z, y, *suffix) and longer ones. items: numbers below len(names), ascending in rows of `size`; each is regular with suffix.

    Yields whenever much has been found."""
    d = len(names)
    if isinstance(out, _Tally) and out.all_together(size, tids, d, len(suffix), lam, n):
        return
    least = -(-n // lam) - 1  # with fewer positions, some gap is over lam
    start = np.cumsum(size) - size
    words = len(size) // 64 + 2 * (n // lam + 1)
    if d * words * 64 <= BITS and d * d * words <= WORTH * int((size * (size - 1)).sum()):
        yield from _bit_pairs(items, size, start, tids, names, suffix, lam, n, max_len, out)
        return
    row = np.repeat(np.arange(len(size)), size)
    before = np.arange(len(items)) - start[row]
    by = np.argsort(items.astype(np.uint16) if d <= SHORT else items, kind="stable")
    edge = np.searchsorted(items[by], np.arange(d + 1))
    met = np.concatenate([[0], np.cumsum(before[by])])[edge]
    wide = max(1, SHORT // d)
    y = 0
    while y < d:
        stop = max(y + 1, min(y + wide, d, int(np.searchsorted(met, met[y] + MET, side="right")) - 1))
        at = by[edge[y] : edge[stop]]
        many = before[at]
        key = np.repeat((items[at] - y) * d, many) + items[_rows(start[row[at]], many)]
        t = np.repeat(tids[row[at]], many)
        often = np.bincount(key, minlength=1)[key] >= least
        key, t = key[often], t[often]
        if len(key):
            o = np.argsort(key.astype(np.uint16) if (stop - y) * d <= SHORT else key, kind="stable")
            key, t = key[o], t[o]
            begin, reg, cnt, sq = _measured(key, t, n)
            good = np.flatnonzero(reg <= lam)
            ys, zs = key[begin[good]] // d + y, key[begin[good]] % d
            out.add([names[zs], names[ys], *suffix], reg[good], cnt[good], sq[good])
            if out.n >= WRITTEN:
                yield out.batch()
            if max_len is None or len(suffix) + 2 < max_len:
                for one in np.flatnonzero(np.bincount(ys, minlength=1) > 1).tolist():
                    mine = by[edge[one] : edge[one + 1]]
                    less = before[mine]
                    yield from _within(items[_rows(start[row[mine]], less)], less, tids[row[mine]], zs[ys == one], names, (int(names[one]), *suffix), lam, n, max_len, out)
        y = stop


def _bitmaps(items: np.ndarray, row: np.ndarray, place: np.ndarray, d: int, words: int) -> np.ndarray:
    """A row of words for each item: the bits at the places of the rows that have it."""
    bits = np.empty((d, words), np.uint64)
    step = max(1, (1 << 24) // (64 * words))
    by = np.argsort(items.astype(np.uint16) if d <= SHORT else items, kind="stable")
    edge = np.searchsorted(items[by], np.arange(d + 1))
    for a in range(0, d, step):
        b = min(d, a + step)
        flags = np.zeros((b - a, 64 * words), bool)
        part = by[edge[a] : edge[b]]
        flags[items[part] - a, place[row[part]]] = True
        bits[a:b] = np.packbits(flags, axis=1, bitorder="little").view(np.uint64)
    return bits


def _set_bits(met: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, bit) of every set bit, in this order."""
    flat = met.ravel()
    word = np.flatnonzero(flat != 0)
    octets = flat[word].view(np.uint8)
    octet = np.flatnonzero(octets != 0)
    bit = np.flatnonzero(np.unpackbits(octets[octet], bitorder="little").view(bool))
    octet = octet[bit >> 3]
    at = (word[octet >> 3] << 6) + ((octet & 7) << 3) + (bit & 7)
    row = np.repeat(np.arange(len(met)), np.bitwise_count(met).sum(axis=1, dtype=np.int64))
    return row, at - row * (met.shape[1] << 6)


def _bit_pairs(items, size, start, tids, names, suffix, lam, n, max_len, out):
    """As `_pairs`, by bitmaps."""
    d, whole = len(names), (n - 1) // lam  # ranges that no regular pattern lacks
    row = np.repeat(np.arange(len(size)), size)
    before = np.arange(len(items)) - start[row]
    span = np.minimum((tids - 1) // lam, whole)
    rows_in = np.bincount(span, minlength=whole + 1)
    if not rows_in[:whole].all():
        return  # the suffix is regular, so this does not occur
    wide = -(-rows_in // 64)
    first = np.concatenate([[0], np.cumsum(wide)])
    words = int(first[-1])
    place = first[span] * 64 + np.arange(len(size)) - (np.cumsum(rows_in) - rows_in)[span]
    when = np.zeros(words * 64, np.int64)
    when[place] = tids
    bits = _bitmaps(items, row, place, d, words)
    steps, a, many = [], 0, FIRST
    while a < whole:
        b = min(whole, a + many)
        steps.append((first[a], first[b], first[a:b] - first[a]))
        a, many = b, many * 4
    deeper = max_len is None or len(suffix) + 2 < max_len
    if deeper:
        by = np.argsort(items.astype(np.uint16) if d <= SHORT else items, kind="stable")
        edge = np.searchsorted(items[by], np.arange(d + 1))
    room = max(1, (1 << 21) // max(1, words))
    for y in range(1, d):
        good = []
        for c in range(0, y, room):
            left = np.arange(c, min(y, c + room))
            for lo, hi, begin in steps:
                met = bits[left, lo:hi] if len(left) < y else bits[:y, lo:hi]
                left = left[np.bitwise_or.reduceat(met & bits[y, lo:hi], begin, axis=1).all(axis=1)]
                if not len(left):
                    break
            if not len(left):
                continue
            which, bit = _set_bits(bits[left] & bits[y])
            begin, reg, cnt, sq = _measured(which, when[bit], n)
            fine = reg <= lam
            zs = left[which[begin]][fine]
            if len(zs):
                out.add([names[zs], names[y], *suffix], reg[fine], cnt[fine], sq[fine])
                good.append(zs)
                if out.n >= WRITTEN:
                    yield out.batch()
        zs = np.concatenate(good) if good else ()
        if deeper and len(zs) > 1:
            mine = by[edge[y] : edge[y + 1]]
            less = before[mine]
            yield from _within(items[_rows(start[row[mine]], less)], less, tids[row[mine]], zs, names, (int(names[y]), *suffix), lam, n, max_len, out)


def _within(items, size, tids, kept, names, suffix, lam, n, max_len, out):
    """`_pairs` of the rows cut down to the items `kept`."""
    number = np.full(len(names), -1, np.int64)
    number[kept] = np.arange(len(kept))
    new = number[items]
    have = new >= 0
    size = np.bincount(np.repeat(np.arange(len(size)), size)[have], minlength=len(size))
    yield from _pairs(new[have], size, tids, names[kept], suffix, lam, n, max_len, out)


def _kept(blocks, group: int, groups: int, base: int):
    """(positions from the window's start, sizes, items) of the rows with an item of this group, up to the last such item, in order."""
    parts = []
    for tids, size, flat in blocks:
        start = np.cumsum(size) - size
        own = np.flatnonzero(flat % groups == group)
        row = np.repeat(np.arange(len(size)), size)[own]
        last = np.full(len(size), -1, np.int64)
        last[row] = own - start[row] + 1  # of several, the last stays
        some = np.flatnonzero(last > 0)
        parts.append((tids[some] - base, last[some], flat[_rows(start[some], last[some])]))
    if not parts:
        return (np.zeros(0, np.int64),) * 3
    tids, size, flat = (np.concatenate(x) for x in zip(*parts, strict=True))
    if (np.diff(tids) < 0).any():
        by = np.argsort(tids, kind="stable")
        flat = flat[_rows((np.cumsum(size) - size)[by], size[by])]
        tids, size = tids[by], size[by]
    return tids, size, flat


def mine_group(blocks, group: int, groups: int, lam: int, base: int, n: int, max_len: int | None, max_patterns: int, tally: _Tally | None = None):
    """Batches of the regular patterns whose last item is of this group (code % groups); none if they are only counted in `tally`."""
    tids, size, flat = _kept(blocks, group, groups, base)
    start = np.cumsum(size) - size
    own = np.flatnonzero(flat % groups == group)
    if not len(own):
        return
    own = own[np.argsort(flat[own], kind="stable")]
    first = np.flatnonzero(np.diff(flat[own], prepend=-1))
    out = tally or _Out(max_patterns)
    for a, b in zip(first.tolist(), [*first[1:].tolist(), len(own)], strict=True):
        at = own[a:b]
        x = int(flat[at[0]])
        row = np.searchsorted(start, at, side="right") - 1
        t = tids[row]
        _, reg, cnt, sq = _measured(np.zeros(len(t), np.int8), t, n)
        if reg[0] > lam:
            continue
        out.left = max_patterns
        out.add([x], reg, cnt, sq)
        before = at - start[row]
        if max_len == 1 or not before.any():
            continue
        items = flat[_rows(start[row], before)]
        when = np.repeat(t, before)
        o = np.argsort(items.astype(np.uint16) if x <= SHORT else items, kind="stable")
        begin, reg, cnt, sq = _measured(items[o], when[o], n)
        good = np.flatnonzero(reg <= lam)
        names = items[o][begin[good]].astype(np.int64)
        out.add([names, x], reg[good], cnt[good], sq[good])
        if len(names) > 1 and max_len != 2:
            number = np.full(x, -1, np.int64)
            number[names] = np.arange(len(names))
            new = number[items]
            less = np.bincount(np.repeat(np.arange(len(before)), before)[new >= 0], minlength=len(before))
            yield from _pairs(new[new >= 0], less, t, names, (x,), lam, n, max_len, out)
        if out.n >= WRITTEN:
            yield out.batch()
    if out.n:
        yield out.batch()


def _packed(tx: DataFrame) -> tuple[DataFrame, int]:
    """(blocks, written once; items on transactions)."""
    packed = stored(tx.where(F.size("items") > 0).select("tid", "items").mapInArrow(_pack, "tids binary, sizes binary, flat binary"), "packed-tx")
    return packed, (packed.agg(F.sum(F.octet_length("flat"))).first()[0] or 0) // 4


def _by_group(packed: DataFrame, find, schema) -> DataFrame:
    """What find(blocks, group, groups) yields for every group of items."""
    spark = packed.sparkSession
    groups = TASKS * spark.sparkContext.defaultParallelism

    def run(batches):
        seen: list[int] = []

        def blocks():
            for batch in batches:
                seen[:] = seen or [batch.column(3)[0].as_py()]
                for k in range(batch.num_rows):
                    yield tuple(np.frombuffer(batch.column(c)[k].as_buffer(), kind) for c, kind in enumerate((np.int64, np.int32, np.int32)))

        read = blocks()
        first = next(read, None)
        if first is not None:
            yield from find(itertools.chain([first], read), seen[0], groups)

    # a product of one partition with the groups: every task reads the blocks where they lie, nothing is dealt
    asked = packed.coalesce(1).hint("shuffle_replicate_nl").crossJoin(spark.range(0, groups, 1, groups).withColumnRenamed("id", "__group"))
    return asked.mapInArrow(run, schema)


def itemwise(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = 5_000_000, places: int = PLACES) -> DataFrame:
    """(pattern, reg, cnt, sum_sq). Windows of more than `places` items on transactions go to `projected`, which needs no task to hold them."""
    packed, held = _packed(tx)
    if held > places:
        from .mine import projected

        return projected(tx, lam, base, n, max_len, max_patterns)
    return _by_group(packed, lambda blocks, group, groups: mine_group(blocks, group, groups, lam, base, n, max_len, max_patterns), PATTERNS)


def count_itemwise(tx: DataFrame, lam: int, base: int, n: int, places: int = PLACES) -> DataFrame | None:
    """(k, patterns): the number of regular patterns by length; None for windows of more than `places` items on transactions."""
    packed, held = _packed(tx)
    if held > places:
        return None

    def find(blocks, group, groups):
        tally = _Tally()
        for _ in mine_group(blocks, group, groups, lam, base, n, None, 0, tally):
            pass
        yield pa.RecordBatch.from_arrays([pa.array(list(tally.counts), pa.int64()), pa.array(list(tally.counts.values()), pa.int64())], names=["k", "patterns"])

    return _by_group(packed, find, "k long, patterns long").groupBy("k").agg(F.sum("patterns").alias("patterns"))
