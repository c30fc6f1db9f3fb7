"""N-gram Jaccard join with PartEnum signatures.

Two documents link if their sets of five-word shingles have a Jaccard similarity of at least 3/4. For
sets whose sizes lie in one window, that bounds the number k of shingles in which they differ. The
shingle domain is cut by hash on two levels: n1 parts, each of INNER smaller ones. With
n1 = ceil((k + 1) / (WRONG + 1)) + spare, at least 1 + spare parts of two linked sets hold no more than
WRONG differences, so in each of these INNER - WRONG smaller parts agree: every subset of so many is
enumerated, and the hash of its content is a signature that the two sets share.

Signatures meet in shards. One that few sets have makes its pairs at once. One that more than FREQUENT_FROM
different sets have makes none there: it only counts against the spare parts of its sets, as do parts that are
empty. As long as a set has no more of these than `spare`, each of its links shows in a signature that few
have. What is left are weak sets, mostly made of passages that many documents share; pairs of two weak sets
come from the finest partition of all, of single shingles, enumerated from the rarest on as far as the sizes of
the two sets ask for: two sets with an overlap of o agree on one of the first n - o + 1 shingles of each, and o
follows from the sizes. Counts are exact and are taken over all weak sets.

Sets are verified on whole texts in turns: the pairs of shared signatures, and each weak set against some that lead
its shingles; once more so, if many are still apart; then each weak set against all members of the larger parts that
it meets in a shingle. So a group of near copies is not expanded into all its pairs. Equal
sets are one node. Before texts are moved, pairs go whose sizes, or whose numbers of shingles by cells of the hash
range, prove that they differ too much.

No task holds a hot signature: a slice of texts sends at most FREQUENT_IN_SLICE of its sets to the shard of a signature, names
the others as sets of a frequent signature at once, and a shard keeps no more than that in memory.

Defined cases: A-Z are lower-cased; fewer than five words: the sequence is the one shingle; null,
empty and blank texts have no shingles, no link and their own id as component; ids that are null or
repeat are told apart by a hash of id and text, a component of null ids only is null; repeated rows
give repeated results; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import functools
import itertools
import math
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .components import components
from .suffix_dedup import _planes, _unplane

_U = np.uint64
#: Windows of set sizes begin at powers of STEP; a window reaches STEP * 4/3 times its begin.
STEP = 1.3
#: Smaller parts of a part, and how many of them may differ; where that makes more signatures than ENUMERATED, parts are not cut again.
INNER, WRONG, ENUMERATED = 3, 1, 200
#: Spare parts, as a share of those that the differences ask for.
SPARE = 0.3
#: A signature of more sets than this is frequent; so many sets of a slice send one signature to its shard.
FREQUENT_FROM, FREQUENT_IN_SLICE = 12, 13
SHARD_BYTES = 12 << 20
HELD = 6 << 20  # signatures that a shard holds before it lets go of frequent ones
CELLS_LEAST, CELLS_MOST = 10, 18  # bits of the number of cells of a set
P = [f"p{k}" for k in range((1 << CELLS_LEAST) // 64)]  # the least number of cells as columns
EACH = 400  # members of one verification group
FEW = 0.25  # pairs for each row that the last turn may make for certain
TRIED = 4  # leaders that a weak set is held against in one turn
CLASS = 1.07  # sizes of weak sets are dealt with by class, each this much larger


class Scheme(NamedTuple):
    """The signatures of one window of sizes."""

    low: int
    high: int
    parts: int
    inner: int
    wrong: int
    spare: int


@functools.cache
def scheme_of(j: int) -> Scheme | None:
    """Window j: pairs whose smaller set begins in it; None if no size does."""
    lo = STEP**j
    low, high = math.ceil(lo), math.floor(lo * STEP * 4 / 3)
    smaller = math.ceil(lo * STEP) - 1
    if smaller < low:
        return None
    k = (smaller + high) // 7
    for inner, wrong in ((INNER, WRONG), (1, 0)):
        need = -(-(k + 1) // (wrong + 1))
        spare = math.ceil(SPARE * need) if k else 0
        if k > 2 * wrong and (need + spare) * math.comb(inner, wrong) <= ENUMERATED or inner == 1:
            return Scheme(low, high, need + spare, inner, wrong, spare)


def schemes(largest: int) -> list[tuple[int, Scheme]]:
    out, j = [], 0
    while STEP**j <= largest:
        if found := scheme_of(j):
            out.append((j, found))
        j += 1
    return out


def windows(largest: int) -> list[tuple[int, int, int, int]]:
    """(least size, largest size, differences that spoil all parts, spare parts) of every window."""
    return [(s.low, s.high, s.parts * (s.wrong + 1), s.spare) for _, s in schemes(largest)]


def signatures(h: np.ndarray, edge: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signature, document) and, for each document and turn of its windows, the spare parts less those without content (99: none such).

    A set is in no more than three windows, which follow each other; the turn, a window's number modulo 4, is in the lowest bits. h: sorted distinct shingles of document d in edge[d] : edge[d + 1]."""
    size = np.diff(edge)
    n_docs = len(size)
    doc = np.repeat(np.arange(n_docs), size)
    mixed, high = common.mix(h), h >> _U(32)
    all_of = schemes(int(size.max()) if n_docs else 0)
    slack = np.full((n_docs, 4), 99, np.int32)
    sigs, docs = [np.zeros(0, _U)], [np.zeros(0, np.int64)]
    for j, s in all_of:
        member = (size >= s.low) & (size <= s.high)
        if not member.any():
            continue
        mine = np.flatnonzero(member)
        base = np.cumsum(member) - 1
        take = np.flatnonzero(member[doc])
        cells = s.parts * s.inner
        slot = base[doc[take]] * cells + ((high[take] * _U(cells)) >> _U(32)).astype(np.int64)
        shape = (len(mine), s.parts, s.inner)
        content = np.zeros(len(mine) * cells, _U)
        np.add.at(content, slot, mixed[take])
        filled = np.bincount(slot, minlength=len(content)).reshape(shape) > 0
        content = content.reshape(shape)
        bare = np.zeros(shape[:2], bool)
        for name, subset in enumerate(itertools.combinations(range(s.inner), s.inner - s.wrong)):
            some = filled[:, :, subset].any(2)
            bare |= ~some
            row, part = np.nonzero(some)
            salt = common.mix(((part * 64 + name) | (j + 1) << 40).astype(_U))
            sigs.append(common.mix(content[:, :, subset].sum(2)[row, part] ^ salt) & ~_U(3) | _U(j % 4))
            docs.append(mine[row])
        slack[mine, j % 4] = s.spare - bare.sum(1)
    return np.concatenate(sigs), np.concatenate(docs), slack


def _sets(part: pa.RecordBatch, column: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingles of each text, and their boundaries; some texts at a time, as hashing takes many times their bytes."""
    found, edges, n = [np.zeros(0, _U)], [np.zeros(1, np.int64)], 0
    for piece in common.slices(part, part.schema.names[column], 1 << 20):
        h, edge = common.distinct_by_doc(*common.shingle_hashes(*common.word_hashes(*common.buffer_of(piece.column(column)))), piece.num_rows)
        found.append(h)
        edges.append(edge[1:] + n)
        n += len(h)
    return np.concatenate(found), np.concatenate(edges)


# ---- signatures to shards ----

_PAIR, _FREQUENT, _FACT = 1, 2, 0
_SENT = "shard int, blob binary, uid long, id long, n long, key long, cells binary, slack array<int>"
_MET = "kind int, a long, b long, uid long, id long, n long, cells binary, slack array<int>"


def _blob(kind: int, name: np.ndarray, key: np.ndarray) -> bytes:
    """Signatures of one shard, or (kind _FREQUENT) of any, by key: the names, and the keys with their counts."""
    begin = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    count = np.diff(np.append(begin, len(key)))
    head = bytes([kind]) + len(name).to_bytes(4, "little") + len(begin).to_bytes(4, "little")
    return head + name.astype(np.uint32 if kind == _PAIR else np.int64).tobytes() + key[begin].tobytes() + _planes(np.ascontiguousarray(count.astype(np.uint32)))


def _unblob(blob: memoryview) -> tuple[int, np.ndarray, np.ndarray]:
    kind, n, m = blob[0], int.from_bytes(blob[1:5], "little"), int.from_bytes(blob[5:9], "little")
    width = 4 if kind == _PAIR else 8
    name = np.frombuffer(blob[9 : 9 + width * n], np.uint32 if width == 4 else np.int64).astype(np.int64)
    at = 9 + width * n
    return kind, name, np.repeat(np.frombuffer(blob[at : at + 8 * m], np.int64), _unplane(blob[at + 8 * m :], m, np.uint32))


def _batch(names: str, rows: int, /, **columns) -> pa.RecordBatch:
    """A batch of the schema `names`, nulls in the columns that are not given."""
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary(), "array<int>": pa.list_(pa.int32())}
    fields = [f.rsplit(" ", 1) for f in names.split(", ")]
    return pa.RecordBatch.from_arrays([columns[c].cast(kinds[k]) if c in columns else pa.nulls(rows, kinds[k]) for c, k in fields], names=[c for c, _ in fields])


def _send(batches, shards: int, most: int):
    """Facts, and signatures packed by shard, of (uid, id, text)."""
    for batch in batches:
        for part in common.slices(batch, batch.schema.names[2], 4 << 20):
            h, edge = _sets(part, 2)
            size = np.diff(edge)
            total = np.concatenate([np.zeros(1, _U), np.cumsum(common.mix(h ^ _U(0x5EED)))])
            key = common.mix(total[edge[1:]] - total[edge[:-1]] + size.astype(_U)).view(np.int64)
            cells = _cells(h, size)
            # sets of the same content in this slice send once
            _, first = np.unique(key, return_index=True)
            first = np.sort(first[size[first] > 0])
            n = size[first]
            take = np.repeat(edge[first] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            sig, doc, slack = signatures(h[take], np.concatenate([[0], np.cumsum(n)]))
            left = np.full((part.num_rows, 4), 99, np.int32)
            left[first] = slack
            wide = np.arange(part.num_rows + 1, dtype=np.int32) * 4
            uid = part.column(0).to_numpy(zero_copy_only=False)
            yield _batch(_SENT, part.num_rows, shard=pa.array((common.mix(uid.astype(_U)) % _U(shards)).astype(np.int32)), uid=part.column(0), id=part.column(1), n=pa.array(size), key=pa.array(key),
                         cells=cells, slack=pa.ListArray.from_arrays(pa.array(wide), pa.array(left.ravel())))
            if not len(sig):
                continue
            shard = (((sig >> _U(32)) * _U(shards)) >> _U(32)).astype(np.int64)
            name = (shard << 32) | (sig & _U(0xFFFFFFFF)).astype(np.int64)
            owner = key[first][doc]
            by = np.argsort(name, kind="stable")
            begin = np.flatnonzero(np.append(True, name[by][1:] != name[by][:-1]))
            rank = np.arange(len(by)) - np.repeat(begin, np.diff(np.append(begin, len(by))))
            over = np.zeros(len(name), bool)
            over[by] = rank >= most
            if over.any():  # known to be frequent: these need not meet the others
                at = np.flatnonzero(over)
                at = at[np.argsort(owner[at], kind="stable")]
                yield _batch(_SENT, 1, shard=pa.array([int(owner[at[0]] % shards)]), blob=pa.array([_blob(_FREQUENT, name[at], owner[at])]))
            at = np.flatnonzero(~over)
            at = at[np.lexsort((owner[at], shard[at]))]
            begin = np.flatnonzero(np.diff(shard[at], prepend=-1))
            blobs = [_blob(_PAIR, sig[at[x:y]] & _U(0xFFFFFFFF), owner[at[x:y]]) for x, y in zip(begin.tolist(), [*begin[1:].tolist(), len(at)], strict=True)]
            yield _batch(_SENT, len(begin), shard=pa.array(shard[at[begin]].astype(np.int32)), blob=pa.array(blobs, pa.binary()))


def _distinct(name: np.ndarray, key: np.ndarray):
    """Sorted by name and key, each once, with the begin and size of every run of a name."""
    by = np.lexsort((key, name))
    name, key = name[by], key[by]
    keep = np.append(True, (name[1:] != name[:-1]) | (key[1:] != key[:-1]))
    name, key = name[keep], key[keep]
    begin = np.flatnonzero(np.append(True, name[1:] != name[:-1]))
    return name, key, begin, np.diff(np.append(begin, len(name)))


def _meet(batches, few: int):
    """Facts as they came; (a, b) of sets that share a signature which few have; (signature, set) where many have it."""
    held: dict[int, list] = {}
    many: dict[int, int] = {}

    def frequent(name, key):
        for x in range(0, len(name), 100_000):
            y = slice(x, x + 100_000)
            yield _batch(_MET, len(name[y]), kind=pa.array(np.full(len(name[y]), _FREQUENT)), a=pa.array(name[y]), b=pa.array(key[y]))

    def let_go(shard):
        """Of a frequent signature only so many sets stay as show that it is."""
        name, key, begin, n = _distinct(*(np.concatenate(x) for x in zip(*held[shard], strict=True)))
        stay = np.arange(len(name)) - np.repeat(begin, n) <= few
        held[shard] = [(name[stay], key[stay])]
        many[shard] = 0  # what stays is bounded by the shard's texts, so only what comes is counted
        yield from frequent((np.int64(shard) << np.int64(32)) | name[~stay], key[~stay])

    for batch in batches:
        is_fact = np.asarray(batch.column(2).is_valid())
        if is_fact.any():
            facts = batch.filter(pa.array(is_fact))
            yield _batch(_MET, facts.num_rows, kind=pa.array(np.full(facts.num_rows, _FACT)), a=facts.column(5), uid=facts.column(2), id=facts.column(3), n=facts.column(4), cells=facts.column(6), slack=facts.column(7))
        for shard, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if not blob.is_valid:
                continue
            kind, name, key = _unblob(memoryview(blob.as_buffer()))
            if kind == _FREQUENT:
                yield from frequent(name, key)
                continue
            held.setdefault(shard, []).append((name, key))
            many[shard] = many.get(shard, 0) + len(name)
            if many[shard] > HELD:
                yield from let_go(shard)
    for shard in list(held):
        name, key, begin, n = _distinct(*(np.concatenate(x) for x in zip(*held.pop(shard), strict=True)))
        pairs = [np.zeros((0, 2), np.int64)]
        for size in np.unique(n[(n > 1) & (n <= few)]).tolist():
            member = key[begin[n == size][:, None] + np.arange(size)]
            x, y = np.triu_indices(size, 1)
            pairs.append(np.unique(np.stack([member[:, x].ravel(), member[:, y].ravel()], 1), axis=0))
        pairs = np.unique(np.concatenate(pairs), axis=0)
        for x in range(0, len(pairs), 100_000):
            y = pairs[x : x + 100_000]
            yield _batch(_MET, len(y), kind=pa.array(np.full(len(y), _PAIR)), a=pa.array(np.ascontiguousarray(y[:, 0])), b=pa.array(np.ascontiguousarray(y[:, 1])))
        hot = np.repeat(n > few, n)
        yield from frequent((np.int64(shard) << np.int64(32)) | name[hot], key[hot])


# ---- weak sets: single shingles ----


def _features(batches):
    """(key, n, f) for every shingle of (key, text)."""
    for batch in batches:
        for part in common.slices(batch, "text"):
            h, edge = _sets(part, 1)
            size = np.diff(edge)
            key = part.column(0).to_numpy()
            for x in range(0, len(size), 500):
                y = min(x + 500, len(size))
                yield _batch("key long, n long, f long", int(edge[y] - edge[x]), key=pa.array(np.repeat(key[x:y], size[x:y])), n=pa.array(np.repeat(size[x:y], size[x:y])), f=pa.array(h[edge[x] : edge[y]].view(np.int64)))


def _class(n: int) -> int:
    return math.floor(math.log(n) / math.log(CLASS) + 1e-9)


def _least(i: int) -> int:
    """The least size of class i."""
    n = max(1, math.floor(CLASS**i) - 1)
    while _class(n) < i:
        n += 1
    return n


def prefixes(n: int) -> list[tuple[int, int, int]]:
    """(own class, other class, shingles of a set of n that are enumerated for sets of the other class)."""
    i, out = _class(n), []
    for j in range(_class(math.ceil(0.75 * n)), _class(4 * n // 3) + 1):
        smallest = max(_least(j), -(-3 * n // 4))
        overlap = -(-3 * (n + smallest) // 7)  # of sets of n and smallest that link
        if overlap <= n:
            out.append((i, j, n - overlap + 1))
    return out


def _tokens(batches):
    """(token, key, n) of (key, n, shared): shared are the shingles (count, f) of the set that other weak sets have too.

    The shingles that no other has come first in the order by count; they meet nothing, so they are only counted."""
    for batch in batches:
        names = batch.schema.names
        key, n = (batch.column(names.index(c)).to_numpy() for c in ("key", "n"))
        lists = batch.column(names.index("shared"))
        edge = np.asarray(lists.offsets)
        flat = lists.flatten()
        c, f = (flat.field(k).to_numpy() for k in (0, 1))
        edge = edge - edge[0]
        for row in range(batch.num_rows):
            x, y = edge[row], edge[row + 1]
            mine = f[x:y][np.lexsort((f[x:y], c[x:y]))].view(_U)
            alone, out = int(n[row]) - len(mine), []
            for i, j, take in prefixes(int(n[row])):
                some = mine[: max(0, take - alone)]
                out.append(common.mix(some ^ common.mix(np.array([min(i, j) << 32 | max(i, j)], _U))))
            out = np.concatenate(out).view(np.int64)
            yield _batch("token long, key long, n long", len(out), token=pa.array(out), key=pa.array(np.full(len(out), key[row])), n=pa.array(np.full(len(out), n[row])))


# ---- verification ----


def _compare(batches):
    """(a, b) of verified links; rows (group, a, b, text) in the order of the group, its hub (null b) first."""
    hub, base = None, None
    for batch in batches:
        for part in common.slices(batch, "text"):
            names = list(zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True))
            others = part.column(2).to_pylist()
            h, edge = _sets(part, 3)
            a_out, b_out = [], []
            for k, (name, other) in enumerate(zip(names, others, strict=True)):
                mine = h[edge[k] : edge[k + 1]]
                if other is None:
                    hub, base = name, mine
                elif name == hub:
                    common_n = len(np.intersect1d(base, mine, assume_unique=True))
                    if 100 * common_n >= 75 * (len(base) + len(mine) - common_n) and len(mine):
                        a_out.append(name[1])
                        b_out.append(other)
            yield pa.RecordBatch.from_arrays([pa.array(a_out, pa.int64()), pa.array(b_out, pa.int64())], names=["a", "b"])


def _cells(h: np.ndarray, size: np.ndarray) -> pa.Array:
    """Bits of each set: is the number of its shingles odd in a cell of the hash range? At least twice as many cells as shingles."""
    bits = np.clip(np.ceil(np.log2(np.maximum(2 * size, 1))), CELLS_LEAST, CELLS_MOST).astype(np.int64)
    edge = np.append(0, np.cumsum((1 << bits) // 8))
    slot = np.repeat(8 * edge[:-1], size) + (h >> np.repeat(64 - bits, size).astype(_U)).astype(np.int64)
    odd = np.zeros(edge[-1], np.uint8)
    np.bitwise_xor.at(odd, slot >> 3, (128 >> (slot & 7)).astype(np.uint8))
    return pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(edge.astype(np.int32).tobytes()), pa.py_buffer(odd.tobytes())])


def _narrow(batches):
    """(key, n) of (key, n, cells) with the cells put together until so many are left as P has bits."""
    for batch in batches:
        for x in range(0, batch.num_rows, 1000):
            part = batch.slice(x, 1000)
            few = np.zeros((part.num_rows, len(P) * 8), np.uint8)
            for row, c in enumerate(part.column(2).to_pylist()):
                bits = np.unpackbits(np.frombuffer(c, np.uint8)).reshape(64 * len(P), -1)
                few[row] = np.packbits(np.bitwise_xor.reduce(bits, axis=1))
            p = few.view(np.int64)
            yield pa.RecordBatch.from_arrays([*part.columns[:2], *(pa.array(np.ascontiguousarray(p[:, k])) for k in range(len(P)))], names=["key", "n", *P])


def _far(x: bytes, y: bytes) -> int:
    """The least number of shingles in which sets of these cells differ; neighbouring cells of the finer are put together."""
    a, b = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
    if len(a) != len(b):
        n = 8 * min(len(a), len(b))
        a, b = (np.packbits(np.bitwise_xor.reduce(np.unpackbits(c).reshape(n, -1), axis=1)) for c in (a, b))
    return int(np.bitwise_count(a ^ b).sum())


def _near(batches):
    """The pairs (a, b) that their cells do not rule out; rows (a, b, cells of a, cells of b, sizes).

    A shingle that one of two sets has turns one cell, so they differ in at least as many shingles as cells, and sets
    that link differ in at most a seventh of their sizes."""
    for batch in batches:
        n, m = (batch.column(k).to_numpy() for k in (4, 5))
        keep = 4 * np.minimum(n, m) >= 3 * np.maximum(n, m)
        cells = [batch.column(k).to_pylist() for k in (2, 3)]
        for row in np.flatnonzero(keep).tolist():
            keep[row] = 7 * _far(cells[0][row], cells[1][row]) <= n[row] + m[row]
        yield pa.RecordBatch.from_arrays([batch.column(k).filter(pa.array(keep)) for k in (0, 1)], names=["a", "b"])


def possible(nodes: DataFrame, pairs: DataFrame) -> DataFrame:
    """Pairs that may link, by the counts of their shingles in cells: narrow rows instead of texts. nodes: (key, n, cells)."""
    x, y = (nodes.select(F.col("key").alias(c), F.col("n").alias(f"n{c}"), F.col("cells").alias(f"c{c}")) for c in "ab")
    return pairs.join(x, "a").join(y, "b").select("a", "b", "ca", "cb", "na", "nb").mapInArrow(_near, "a long, b long")


def verified(texts: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs (a, b) whose texts link. texts: (key, text). A hub's text travels once for each EACH of its pairs."""
    spark = texts.sparkSession
    groups = pairs.groupBy("a").agg(F.count("*").alias("n")).withColumn("salts", F.expr(f"1 + n div {EACH}"))
    salted = pairs.join(groups, "a").withColumn("salt", F.expr("pmod(xxhash64(b), salts)"))
    hubs = groups.select(F.col("a"), F.lit(None).cast("long").alias("b"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts") - 1)).alias("salt"))
    wanted = salted.select("a", "b", "salt").unionByName(hubs).withColumn("of", F.coalesce("b", "a"))
    carried = texts.join(wanted, texts["key"] == wanted["of"]).select(F.xxhash64("a", "salt").alias("grp"), "a", "b", "text")
    n = common.partitions(spark, pairs.count(), 20_000)
    return carried.repartition(n, "grp").sortWithinPartitions("grp", "a", F.col("b").asc_nulls_first()).mapInArrow(_compare, "a long, b long")


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _against(members: DataFrame, turn: int = 0) -> DataFrame:
    """For each set some others that share its tokens: leaders of the largest part of a token, in which it is not.

    members: (token, key, part). Those that lead most of its tokens are taken, TRIED of them at first and 16 times as many later, so pairs grow with the sets alone."""
    parts = members.groupBy("token", "part").agg(F.count("*").alias("m"), F.min(F.struct(F.xxhash64("key", "token", F.lit(turn)).alias("h"), "key")).alias("head"))
    large = parts.groupBy("token").agg(F.max(F.struct("m", "part", "head")).alias("s"), F.count("*").alias("parts")).where("parts > 1").select("token", F.col("s.part").alias("of"), F.col("s.head.key").alias("hub"))
    led = members.join(large, "token").where("part <> of").groupBy("key", "hub").agg(F.count("*").alias("c"))
    best = led.groupBy("key").agg(F.slice(F.sort_array(F.collect_list(F.struct("c", "hub")), False), 1, TRIED * 16 ** min(turn, 1)).alias("s"))  # no more than a set has tokens
    return _ordered(best.select(F.col("key").alias("a"), F.explode("s.hub").alias("b")))


def _meets(rows: DataFrame) -> DataFrame:
    """(key, of, only) of the parts that a set meets at a token, of (token, key, part, m, n, cells as columns); `only` is the part's set there, if it is one."""
    cells = rows.columns[5:]
    same = [f(c).alias(f"{x}{c}") for c in cells for x, f in (("all_", F.bit_and), ("any_", F.bit_or))]
    parts = rows.groupBy("token", F.col("part").alias("of")).agg(F.count("*").alias("om"), F.min("key").alias("only"), F.min("n").alias("least"), F.max("n").alias("most"), *same)
    some = f"3 * least <= 4 * n AND 3 * n <= 4 * most AND 7 * ({' + '.join(f'bit_count((all_{c} ^ {c}) & ~(all_{c} ^ any_{c}))' for c in cells)}) <= n + most"
    meets = rows.alias("l").join(parts.alias("r"), F.expr(f"l.token = r.token AND part <> of AND (m < om OR (m = om AND part < of)) AND {some}"))
    return meets.select("key", "of", F.expr("if(om = 1, only, null)").alias("only"))


def _all_of_parts(open_: DataFrame, tokens: DataFrame, nodes: DataFrame, found: DataFrame) -> DataFrame:
    """Every pair of sets of different parts that share a token, if their cells do not rule it out.

    At a token, each set meets the parts with more sets there (of equal ones, the later), and a part is one row however many
    of its sets have the token. A part is met only if its sizes there, and the cells that are the same in all of its sets there, do
    not rule out every one of them; if it is one set, that is all its cells. Else all members of the part are asked, once each.
    open_: (token, key, part, m), m the sets of the part at the token."""
    weak = nodes.join(tokens.select("key").distinct(), "key").select("key", "n", "cells")
    sets = common.stored(weak.mapInArrow(_narrow, f"key long, n long, {', '.join(f'{c} long' for c in P)}"), "jaccard-narrow")
    meets = common.stored(_meets(open_.select("token", "key", "part", "m").join(sets, "key").select("token", "key", "part", "m", "n", *P)).distinct(), "jaccard-meets")
    able = f"4 * least(n, on) >= 3 * greatest(n, on) AND 7 * ({' + '.join(f'bit_count({c} ^ o{c})' for c in P)}) <= n + on"
    whole = sets.join(found, F.col("key") == F.col("id"), "left").select(F.col("key").alias("other"), F.col("n").alias("on"), *[F.col(c).alias(f"o{c}") for c in P], F.coalesce("component", "key").alias("opart"))
    asking = meets.where("only IS NULL").select("key", "of").distinct().join(sets, "key")
    told = asking.join(whole, F.expr(f"of = opart AND {able}")).select(F.col("key").alias("a"), F.col("other").alias("b"))
    return _ordered(meets.where("only IS NOT NULL").select(F.col("key").alias("a"), F.col("only").alias("b")).unionByName(told))


def _texts_of(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(key, weak, text) of wanted (uid, key, weak). A map of bits, of fixed size, keeps most other texts out of the shuffle."""
    some = common.told(docs.select("uid", "text"), "uid", wanted, "hit").where("hit").select(F.col("uid").alias("__uid"), "text")
    return some.join(wanted.hint("merge"), some["__uid"] == wanted["uid"]).select("key", "weak", "text")


def weak_tokens(texts: DataFrame) -> DataFrame:
    """(token, key, n) of the weak sets of (key, text); two that link share a token."""
    features = texts.mapInArrow(_features, "key long, n long, f long")
    features = common.stored(features, "jaccard-features")
    counts = features.groupBy("f").agg(F.count("*").alias("c")).where("c > 1")
    shared = features.join(counts, "f").groupBy("key").agg(F.first("n").alias("n"), F.collect_list(F.struct("c", "f")).alias("shared"))
    tokens = common.stored(shared.mapInArrow(_tokens, "token long, key long, n long"), "jaccard-enumerated")
    # of tokens that the same sets have, one is enough
    members = tokens.groupBy("token").agg(F.count("*").alias("m"), *(F.bit_xor(F.xxhash64("key", F.lit(k))).alias(f"x{k}") for k in (1, 2))).where("m > 1")
    once = members.groupBy("m", "x1", "x2").agg(F.min("token").alias("token")).select("token")
    return tokens.join(once, "token")


def classes(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, bool]:
    """(uid, id, n_shingles, component) of every row; component is the least uid. And whether ids tell all rows apart."""
    spark = df.sparkSession
    size, rows, ids = df.agg(F.sum(F.octet_length(F.col(text_col))), F.count("*"), F.count(id_col)).first()
    unique = rows == ids and df.groupBy(id_col).count().where("count > 1").isEmpty()
    uid = F.col(id_col).cast("long") if unique else F.xxhash64(id_col, text_col)
    docs = df.select(uid.alias("uid"), F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    shards = common.partitions(spark, size or 0, SHARD_BYTES)
    few, most = FREQUENT_FROM, max(FREQUENT_IN_SLICE, FREQUENT_FROM + 1)
    sent = docs.mapInArrow(lambda it: _send(it, shards, most), _SENT)
    met = common.stored(sent.repartitionById(shards, F.col("shard")).mapInArrow(lambda it: _meet(it, few), _MET), "jaccard-met")
    facts = met.where(f"kind = {_FACT}").select("uid", "id", "n", F.col("a").alias("key"), "cells", "slack")
    reps = facts.where("n > 0").groupBy("key").agg(F.min("uid").alias("rep"), F.count("*").alias("copies"))
    nodes = facts.join(reps.select("rep", "copies"), facts["uid"] == F.col("rep")).select("key", "uid", "n", "cells", "slack", "copies")
    nodes = common.stored(nodes if unique else nodes.dropDuplicates(["key"]), "jaccard-nodes")

    # weak sets: more parts are empty or of frequent signatures than are spare
    frequent = met.where(f"kind = {_FREQUENT}").select(F.col("b").alias("key"), F.expr("cast(a & 3 AS int)").alias("turn")).groupBy("key", "turn").agg(F.count("*").alias("bad"))
    spoiled = frequent.join(nodes.select("key", "slack"), "key").where(F.col("bad") > F.get("slack", "turn")).select("key")
    bare = nodes.where("array_min(slack) < 0").select("key")
    weak = common.stored(spoiled.unionByName(bare).distinct(), "jaccard-weak")
    pairs = met.where(f"kind = {_PAIR}").select("a", "b").distinct()
    pairs = common.stored(possible(nodes, pairs), "jaccard-pairs")

    needed = pairs.select(F.col("a").alias("key"), F.lit(0).alias("w")).unionByName(pairs.select(F.col("b").alias("key"), F.lit(0).alias("w"))).unionByName(weak.select("key", F.lit(1).alias("w")))
    wanted = needed.groupBy("key").agg((F.max("w") > 0).alias("weak")).join(nodes.select("key", "uid"), "key")
    texts = common.stored(_texts_of(docs if unique else docs.dropDuplicates(["uid"]), common.stored(wanted, "jaccard-wanted")), "jaccard-texts")
    tokens = common.stored(weak_tokens(texts.where("weak").select("key", "text")), "jaccard-tokens")
    held = links = found = None
    last, turns = False, 0
    turn = pairs.unionByName(possible(nodes, _against(tokens.select("token", "key", F.col("key").alias("part"))))).distinct()
    while True:
        turn = common.stored(turn if held is None else turn.join(held, ["a", "b"], "left_anti"), "jaccard-turn")
        good = common.stored(verified(texts.select("key", "text"), turn), "jaccard-links")
        held = turn if held is None else held.unionByName(turn)
        many, right = turn.count(), good.count()
        if links is None or right:
            links = good if links is None else links.unionByName(good)
            found = components(links)
        if last:
            break
        # weak sets that share a token and are still apart
        placed = tokens.join(found, tokens["key"] == found["id"], "left").select("token", "key", "n", F.coalesce("component", "key").alias("part"))
        parts = placed.groupBy("token", "part").agg(F.count("*").alias("m"))
        apart = parts.groupBy("token").agg(F.sum("m").alias("all"), F.sum(F.col("m") * F.col("m")).alias("same"), F.count("*").alias("parts")).where("parts > 1")
        open_ = placed.join(apart, "token").join(parts, ["token", "part"]).select("token", "key", "part", "m", F.expr("(all * all - same) / 2 / all").alias("share"))
        open_ = common.stored(open_, "jaccard-open")
        last = turns == 1 or 20 * right < many or (open_.agg(F.sum("share")).first()[0] or 0) <= FEW * rows
        if last:
            turn = _all_of_parts(open_, tokens, nodes, found)
        else:
            turns += 1
            turn = _against(open_, turns)
        turn = possible(nodes, turn)

    # the least uid of each class, for the sets that are linked or repeat; all others are alone
    known = nodes.where("n > 0").select("key", "uid", "copies")
    linked = known.join(found, known["key"] == found["id"], "left").withColumn("component", F.coalesce("component", "key")).where("copies > 1 OR id IS NOT NULL")
    least = linked.groupBy("component").agg(F.min("uid").alias("least"))
    salts = 16  # a set may be that of a third of all rows
    named = linked.join(least, "component").select(F.col("key").alias("__key"), "least", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("__salt"))
    each = facts.select("uid", "id", "n", "key", F.pmod(F.xxhash64("uid"), F.lit(salts)).cast("int").alias("salt"))
    whole = each.join(named, (each["key"] == named["__key"]) & (each["salt"] == named["__salt"]), "left")
    return whole.select("uid", "id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.coalesce("least", "uid")).otherwise(F.col("uid")).alias("component")), unique


def join(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id) of every row."""
    found, unique = classes(df, id_col, text_col)
    if unique:
        return found.select(F.col("id").alias(id_col), "n_shingles", F.col("component").alias("component_id"))
    least = found.groupBy("component").agg(F.min("id").alias("component_id"))
    return found.join(least, "component").select(F.col("id").alias(id_col), "n_shingles", "component_id")


def keep_one(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """df with one row of each class, that of the least id; texts without shingles all stay."""
    found, unique = classes(df, id_col, text_col)
    if unique:
        gone = found.where("uid <> component").select(F.col("id").alias("__gone"))
        return df.join(gone, df[id_col] == gone["__gone"], "left_anti")
    first = found.where("n_shingles > 0").groupBy("component").agg(F.min(F.struct(F.coalesce("id", F.lit((1 << 63) - 1)).alias("i"), "uid")).alias("s")).select(F.col("s.uid").alias("__keep"))
    alone = found.where("n_shingles = 0").select(F.col("uid").alias("__keep")).distinct()
    keyed = df.withColumn("__uid", F.xxhash64(id_col, text_col))
    kept = keyed.join(first.unionByName(alone), keyed["__uid"] == F.col("__keep"))
    return kept.dropDuplicates(["__uid"]).select(*df.columns)
