"""Suffix-array dedup: removes the later copies of long passages and keeps the first.

A byte goes if it lies in a string of `span` bytes that also starts in a document of smaller id, that is, where the
longest previous factor, taken over documents and cut off at `span`, is `span`. In suffix order, with equal strings
in the order of their documents, that factor is shared with the previous suffix of a smaller document, if with any:
the next one can share no more (`lpf` is the form for one text, with both).

No machine can hold the suffixes of all texts, so the suffix array is cut into shards that no match
crosses: every string of `span` bytes contains an anchor, the 16 bytes of least hash in it, so two
equal strings have the same anchor at the same place. Three steps:

1. Anchors (about one byte in 18) go to shards by their hash with a hash of all bytes that any string
   over the anchor can reach (80 bits of both together). Anchors found once are done. Where the reach equals that of
   a smaller document, all of it goes, without its bytes having moved; within a slice of texts this is seen before
   anything is sent, so what every document has is sent once for each slice.
2. What is left are edges of copies: anchors of several documents in unequal surroundings. Only for
   these are the bytes in reach sent; each shard sorts their suffixes and looks at the previous smaller document.
3. Both kinds of spans meet the text again by document. A map of bits, of fixed size, keeps texts without spans
   out of the shuffle.

Defined cases: null or short texts lose nothing; ids that are equal do not count as smaller, so
repeated rows keep their text; a null id is larger than all others; ids repeat or are null: rows are
told apart by a hash of id and text. Extra columns pass through, whatever their names. Empty tables give empty results.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

SPAN, GRAM = 50, 16
_U = np.uint64
LAST = (1 << 63) - 1
SHARD_BYTES = 8 << 20  # of text, for the anchors of one shard
SHARD_EDGES = 20_000
EDGES_AT_ONCE = 4_000  # that are sorted at once; a group is never cut


# ---- the classical form, for one text or a few ----


def suffix_array(data: bytes) -> np.ndarray:
    """By prefix doubling."""
    n = len(data)
    rank = np.frombuffer(data, np.uint8).astype(np.int64) + 1
    order, width = np.argsort(rank, kind="stable"), 1
    while n and width < 2 * n:
        key = rank * (n + 258) + np.concatenate([rank[width:], np.zeros(min(width, n), np.int64)])[:n]
        order = np.argsort(key, kind="stable")
        _, rank = np.unique(key, return_inverse=True)
        rank = rank + 1
        if rank.max() == n:
            break
        width *= 2
    return order


def lpf(data: bytes) -> np.ndarray:
    """Longest previous factor of every position: the longest match that starts earlier."""
    order, n = suffix_array(data).tolist(), len(data)
    out = np.zeros(n, np.int64)

    def common_prefix(a: int, b: int) -> int:
        k = 0
        while max(a, b) + k < n and data[a + k] == data[b + k]:
            k += 1
        return k

    for way in (order, order[::-1]):  # previous, then next smaller position in suffix order
        stack: list[int] = []
        for i in way:
            while stack and stack[-1] > i:
                stack.pop()
            if stack:
                out[i] = max(out[i], common_prefix(stack[-1], i))
            stack.append(i)
    return out


# ---- step 1: anchors ----


def _eights(raw: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on, big-endian, so that numbers sort as strings; zeros after the end."""
    x = np.zeros(len(raw) + 8, _U)
    x[: len(raw)] = raw
    x = (x[:-1] << _U(8)) | x[1:]
    x = (x[:-2] << _U(16)) | x[2:]
    x = (x[:-4] << _U(32)) | x[4:]
    return x[: len(raw)]


def _slide(x: np.ndarray, width: int, pick) -> np.ndarray:
    """pick over x[i : i + width], for every i that has so many."""
    have, out = 1, x
    while have * 2 <= width:
        out = pick(out[:-have], out[have:])
        have *= 2
    rest = width - have
    return pick(out[: len(out) - rest], out[rest:]) if rest else out


def anchors(raw: np.ndarray, off: np.ndarray, span: int = SPAN) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(position in raw, document, hash of its 16 bytes, hash of all bytes in reach) of every anchor."""
    n, w = len(raw), span - GRAM + 1
    none = np.zeros(0, np.int64)
    if n < span:
        return none, none, none.astype(_U), none.astype(_U)
    eight = _eights(raw)
    gram = common.mix(eight[: n - GRAM + 1] * common._ODD + common.mix(eight[8 : n - GRAM + 9])) | _U(1)
    least = _slide(gram, w, np.minimum)  # of the string that starts here; n - span + 1 of them
    size = np.diff(off)
    for d in np.flatnonzero(size > 0):  # strings over the end of a document are none
        least[max(off[d], off[d + 1] - span + 1) : off[d + 1]] = 0
    padded = np.concatenate([np.zeros(w - 1, _U), least, np.zeros(w - 1, _U)])
    at = np.flatnonzero(_slide(padded, w, np.maximum)[: len(gram)] == gram)
    doc = np.searchsorted(off, at, side="right") - 1
    back, ahead = span - GRAM, span
    left, right = np.minimum(at - off[doc], back), np.minimum(off[doc + 1] - at, ahead)
    reach = np.zeros(len(at), _U)
    full = np.flatnonzero((left == back) & (right == ahead))
    steps = [*range(-back, ahead - 8, 8), ahead - 8]
    for s in steps:
        reach[full] = common.mix(reach[full] * common._ODD + eight[at[full] + s])
    data = raw.tobytes()
    for k in np.flatnonzero((left < back) | (right < ahead)).tolist():  # at the ends of a document
        a, b = int(at[k] - left[k]), int(at[k] + right[k])
        reach[k] = int.from_bytes(hashlib.blake2b(data[a:b], digest_size=8, salt=int(left[k]).to_bytes(2, "little")).digest(), "little")
    return at, doc, gram[at], reach


def _planes(x: np.ndarray) -> bytes:
    return x.view(np.uint8).reshape(len(x), -1).T.tobytes()


def _unplane(data: memoryview, n: int, kind) -> np.ndarray:
    width = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8, n * width).reshape(width, n).T).view(kind).ravel()


#: Fields of a packed anchor: hash within the shard, reach (48 bits in two), differences of order, id and position.
_FIELDS = (("gram", np.uint32), ("reach_lo", np.uint32), ("reach_hi", np.uint16), ("order", np.int64), ("uid", np.int64), ("pos", np.uint32))


def _pack(gram, reach, order, uid, pos) -> bytes:
    delta = np.diff(order, prepend=np.int64(0))
    values = (gram.astype(np.uint32), reach.astype(np.uint32), (reach >> _U(32)).astype(np.uint16), delta, uid - order, pos.astype(np.uint32))
    return len(gram).to_bytes(4, "little") + b"".join(_planes(np.ascontiguousarray(v.astype(k))) for v, (_, k) in zip(values, _FIELDS, strict=True))


def _unpack(blob: bytes) -> list[np.ndarray]:
    n, at, out = int.from_bytes(blob[:4], "little"), 4, []
    view = memoryview(blob)
    for _, kind in _FIELDS:
        size = n * np.dtype(kind).itemsize
        out.append(_unplane(view[at : at + size], n, kind))
        at += size
    gram, lo, hi, delta, uid, pos = out
    order = np.cumsum(delta)
    return [gram, lo.astype(_U) | (hi.astype(_U) << _U(32)), order, uid + order, pos]


_SENT = "shard int, blob binary, uid long, pos int"


def _send(batches, shards: int, span: int):
    """Packed anchors by shard, of (uid, order, text); and (uid, pos) of those that a smaller document of the slice has with all in reach."""
    for batch in batches:
        for part in common.slices(batch, batch.schema.names[2], 4 << 20):
            uids, orders = (part.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (0, 1))
            kept: list[list[np.ndarray]] = []
            begin = 0
            for piece in common.slices(part, part.schema.names[2], 1 << 19):
                raw, off = common.buffer_of(piece.column(2))
                at, doc, gram, reach = anchors(raw, off, span)
                row = begin + doc
                kept.append([gram, reach, orders[row], uids[row], (at - off[doc]).astype(np.uint32)])
                begin += piece.num_rows
            gram, reach, order, uid, pos = (np.concatenate(x) for x in zip(*kept, strict=True))
            if not len(gram):
                continue
            gram = common.mix(gram)  # one to one; the least of many hashes are small numbers, which would all go to the first shards
            by = np.lexsort((order, reach, gram))
            gram, reach, order, uid, pos = (x[by] for x in (gram, reach, order, uid, pos))
            run = np.flatnonzero(_runs(gram, reach))
            gone = order > np.repeat(order[run], np.diff(np.append(run, len(gram))))
            where = np.flatnonzero(gone)
            if len(where):
                none = pa.nulls(len(where), pa.binary())
                to = (common.mix(uid[where].view(_U)) % _U(shards)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(to), none, pa.array(uid[where]), pa.array(pos[where].astype(np.int32))], names=["shard", "blob", "uid", "pos"])
            shard = (((gram >> _U(32)) * _U(shards)) >> _U(32)).astype(np.int32)
            by = np.flatnonzero(~gone)
            by = by[np.lexsort((pos[by], uid[by], order[by], shard[by]))]
            shard = shard[by]
            edges = np.flatnonzero(np.diff(shard, prepend=-1))
            ids, blobs = [], []
            for a, b in zip(edges.tolist(), [*edges[1:].tolist(), len(by)], strict=True):
                pick = by[a:b]
                ids.append(int(shard[a]))
                blobs.append(_pack(gram[pick], reach[pick], order[pick], uid[pick], pos[pick]))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(blobs, pa.binary()), pa.nulls(len(ids), pa.int64()), pa.nulls(len(ids), pa.int32())], names=["shard", "blob", "uid", "pos"])


def _runs(*keys: np.ndarray) -> np.ndarray:
    """True where any of the sorted keys begins a new run."""
    new = np.ones(len(keys[0]), bool)
    new[1:] = False
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return new


def _meet(batches):
    """(uid, pos, group): group is null where all in reach goes, else the anchor that several surroundings share."""
    held: dict[int, list] = {}
    for batch in batches:
        gone = batch.filter(batch.column(2).is_valid())
        if gone.num_rows:
            yield pa.RecordBatch.from_arrays([gone.column(2), gone.column(3), pa.nulls(gone.num_rows, pa.int64())], names=["uid", "pos", "grp"])
        for shard, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if blob.is_valid:
                held.setdefault(shard, []).append(_unpack(blob.as_buffer().to_pybytes()))
    for shard in list(held):
        common.give_back()
        gram, reach, order, uid, pos = (np.concatenate(x) for x in zip(*held.pop(shard), strict=True))
        # only hashes found twice need the full sort
        _, back, often = np.unique(gram, return_inverse=True, return_counts=True)
        some = np.flatnonzero(often[back] > 1)
        some = some[np.lexsort((order[some], reach[some], gram[some]))]
        gram, reach, order, uid, pos = gram[some], reach[some], order[some], uid[some], pos[some]
        if not len(gram):
            continue
        g, r = _runs(gram), _runs(gram, reach)
        of_g, of_r = np.cumsum(g) - 1, np.cumsum(r) - 1
        first_doc = order[np.flatnonzero(r)][of_r]
        kinds = np.bincount(of_g[np.flatnonzero(r)])[of_g]
        gone = order > first_doc
        low, high = np.minimum.reduceat(order, np.flatnonzero(g)), np.maximum.reduceat(order, np.flatnonzero(g))
        edge = ~gone & (kinds > 1) & (low < high)[of_g]
        out = np.flatnonzero(gone | edge)
        name = ((np.int64(shard) << np.int64(32)) | gram[out].astype(np.int64))
        for a in range(0, len(out), 100_000):
            k = out[a : a + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(uid[k]), pa.array(pos[k].astype(np.int32)), pa.array(name[a : a + 100_000], pa.int64(), mask=gone[k])], names=["uid", "pos", "grp"])


# ---- step 2: edges ----


def _rank(key: np.ndarray) -> np.ndarray:
    return np.unique(key, return_inverse=True)[1].reshape(key.shape).astype(_U)


def earlier_strings(group: np.ndarray, context: np.ndarray, left: np.ndarray, right: np.ndarray, order: np.ndarray, span: int = SPAN) -> np.ndarray:
    """For each record, and each start in its context (span - GRAM + 1 of them): does a smaller document have this string?

    context: bytes, the anchor at column span - GRAM. Suffixes are ranked by doubling (8, 16, 32, span bytes), and a
    suffix has an earlier match if the least document of the run that shares span bytes is smaller."""
    n, back = len(group), span - GRAM
    starts = back + 1
    flat = np.zeros((n, back + span + 8), _U)
    flat[:, : back + span] = context
    x = (flat[:, :-1] << _U(8)) | flat[:, 1:]
    x = (x[:, :-2] << _U(16)) | x[:, 2:]
    x = (x[:, :-4] << _U(32)) | x[:, 4:]
    width = 8
    rank = _rank(x[:, : back + span - 7])
    while width < span:
        step = min(width, span - width)
        m = rank.shape[1] - step
        rank = _rank(rank[:, :m] * _U(int(rank.max()) + 1) + rank[:, step : step + m])
        width += step
    rank = rank[:, :starts]
    valid = (np.arange(starts)[None, :] >= (back - left)[:, None]) & (np.arange(starts)[None, :] + span <= (back + right)[:, None])
    rec, start = np.nonzero(valid)
    out = np.zeros((n, starts), bool)
    if not len(rec):
        return out
    # suffix order; the previous smaller document of a suffix stands before all suffixes of its own string and document
    by = np.lexsort((order[rec], rank[rec, start], group[rec]))
    rec, start = rec[by], start[by]
    string = np.cumsum(_runs(group[rec], rank[rec, start]))
    own = np.flatnonzero(_runs(string, order[rec]))
    before = np.repeat(own, np.diff(np.append(own, len(rec)))) - 1
    out[rec, start] = (before >= 0) & (string[np.maximum(before, 0)] == string)  # the longest previous factor reaches span
    return out


def _edges(batches, span: int):
    """(uid, start, end) spans that go, of (group, uid, order, pos, left, context) rows sorted by group within a shard."""
    back = span - GRAM

    def settle(rows):
        group, uid, order, pos, left, context = (np.concatenate(x) for x in zip(*rows, strict=True))
        size = np.array([len(c) for c in context], np.int64)
        table = np.zeros((len(group), back + span), np.uint8)
        for k, (c, l) in enumerate(zip(context, left, strict=True)):
            table[k, back - l : back - l + len(c)] = np.frombuffer(c, np.uint8)
        go = earlier_strings(group, table, left, size - left, order, span)
        rec, start = np.nonzero(go)
        if not len(rec):
            return
        # neighbouring starts are one span
        new = np.ones(len(rec), bool)
        new[1:] = (rec[1:] != rec[:-1]) | (start[1:] != start[:-1] + 1)
        a = np.flatnonzero(new)
        b = np.append(a[1:], len(rec)) - 1
        base = pos[rec[a]] - back
        yield pa.RecordBatch.from_arrays([pa.array(uid[rec[a]]), pa.array((base + start[a]).astype(np.int32)), pa.array((base + start[b] + span).astype(np.int32))], names=["uid", "a", "b"])

    held, n = [], 0
    for batch in (b.slice(a, EDGES_AT_ONCE) for b in batches for a in range(0, b.num_rows, EDGES_AT_ONCE)):
        group = batch.column(0).to_numpy()
        rows = [group, *(batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in range(1, 5)), np.array(batch.column(5).to_pylist() + [None], object)[:-1]]
        if n >= EDGES_AT_ONCE:  # settle all whole groups so far; the last may go on
            cut = int(np.searchsorted(group, held[-1][0][-1], side="right"))
            held.append([x[:cut] for x in rows])
            rows = [x[cut:] for x in rows]
            if len(rows[0]):
                yield from settle(held)
                common.give_back()
                held, n = [], 0
        if len(rows[0]):
            held.append(rows)
            n += len(rows[0])
    if held:
        yield from settle(held)
        common.give_back()


# ---- step 3: texts ----


def _united(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [tuple(x) for x in out]


def spans_to_remove(df: DataFrame, id_col: str, text_col: str, span: int = SPAN) -> DataFrame:
    """df with a column `__spans`: the byte spans that go, as a flat list of starts and ends, null if none. df has no names with two lines in front."""
    spark, columns = df.sparkSession, df.columns
    size, rows, ids = df.agg(F.sum(F.octet_length(F.col(text_col))), F.count("*"), F.count(id_col)).first()
    unique = rows == ids and df.groupBy(id_col).count().where("count > 1").isEmpty()
    order = F.coalesce(F.col(id_col).cast("long"), F.lit(LAST))
    keyed = df.withColumn("__uid", order if unique else F.xxhash64(id_col, text_col))
    shards = common.partitions(spark, size or 0, SHARD_BYTES)
    sent = keyed.select("__uid", order.alias("__order"), text_col).mapInArrow(lambda it: _send(it, shards, span), _SENT)
    met = sent.repartitionById(shards, F.col("shard")).mapInArrow(_meet, "uid long, pos int, grp long")
    with common.small_batches(spark):
        marks = common.stored(met.select(F.col("uid").alias("__uid"), "pos", "grp"), "dedup-marks")
    back = span - GRAM

    # positions in one document are bounded by its length
    open_ = marks.where("grp IS NOT NULL")
    places = open_.groupBy("__uid").agg(F.collect_list(F.struct("pos", "grp")).alias("at"))
    asked = common.told(keyed.select("__uid", order.alias("__order"), text_col), "__uid", open_, "__hit").where("__hit").drop("__hit")
    asked = asked.join(places.withColumnRenamed("__uid", "__p").hint("merge"), F.expr("__uid = __p")).select("__uid", "__order", text_col, F.col("at.pos").alias("pos"), F.col("at.grp").alias("grp"))

    def contexts(batches):
        for batch in batches:
            for part in common.slices(batch, text_col):
                flat = [[], [], [], [], [], []]
                for uid, ord_, text, places, groups in zip(*(part.column(k).to_pylist() for k in range(5)), strict=True):
                    raw = text.encode()
                    for p, g in zip(places, groups, strict=True):
                        a = max(0, p - back)
                        for column, value in zip(flat, (g, uid, ord_, p, p - a, raw[a : p + span]), strict=True):
                            column.append(value)
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(flat, kinds, strict=True)], names=["grp", "uid", "ord", "pos", "lft", "ctx"])

    edges = asked.mapInArrow(contexts, "grp long, uid long, ord long, pos int, lft int, ctx binary")
    parts = common.partitions(spark, open_.count(), SHARD_EDGES)
    more = edges.repartition(parts, "grp").sortWithinPartitions("grp").mapInArrow(lambda it: _edges(it, span), "uid long, a int, b int")
    gone = marks.where("grp IS NULL").select(F.col("__uid").alias("uid"), F.expr(f"pos - {back}").alias("a"), F.expr(f"pos + {span}").alias("b"))
    with common.small_batches(spark):
        spans = common.stored(gone.unionByName(more).groupBy("uid").agg(F.flatten(F.collect_list(F.array("a", "b"))).alias("__spans")), "dedup-spans")
    asked = common.told(keyed, "__uid", spans.select(F.col("uid").alias("__uid")), "__hit")
    some = asked.where("__hit").join(spans.hint("merge"), F.expr("__uid = uid"), "left")
    return asked.where("NOT __hit").select(*columns, F.lit(None).cast("array<int>").alias("__spans")).unionByName(some.select(*columns, "__spans"))


def _cut(text: str | None, flat: list[int]) -> tuple[bytes, list[tuple[int, int]], bytes]:
    raw = (text or "").encode()
    spans = _united([(max(0, a), min(len(raw), b)) for a, b in zip(flat[::2], flat[1::2], strict=True)])
    kept, at = [], 0
    for a, b in spans:
        kept.append(raw[at:a])
        at = b
    return raw, spans, b"".join([*kept, raw[at:]])


def report(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", span: int = SPAN) -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept_sha256) of every row."""
    marked = spans_to_remove(df.select(id_col, text_col).toDF("c0", "c1"), "c0", "c1", span)
    out = T.StructType([T.StructField(id_col, df.schema[id_col].dataType), *(T.StructField(c, T.LongType()) for c in ("n_bytes", "n_removed", "n_spans")), T.StructField("kept_sha256", T.StringType())])

    def run(batches):
        for batch in (x for b in batches for x in common.slices(b, "c1")):
            rows = [_cut(t, s or []) for t, s in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(r) for r, _, _ in rows], pa.int64()), pa.array([len(r) - len(k) for r, _, k in rows], pa.int64()), pa.array([len(s) for _, s, _ in rows], pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for _, _, k in rows])], names=out.names)

    return marked.mapInArrow(run, out)


def deduplicated(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", span: int = SPAN) -> DataFrame:
    """df with the later copies cut out of its text; a character that is cut only in part stays whole."""
    at, n = df.columns.index(text_col), len(df.columns)
    plain = common.plain_names(df)
    marked = spans_to_remove(plain, f"c{df.columns.index(id_col)}", f"c{at}", span)

    def run(batches):
        for batch in (x for b in batches for x in common.slices(b, f"c{at}")):
            texts = []
            for text, flat in zip(batch.column(at).to_pylist(), batch.column(n).to_pylist(), strict=True):
                if flat:
                    raw, spans, _ = _cut(text, flat)
                    kept, begin = [], 0
                    for a, b in spans:
                        while a < b and raw[a] & 0xC0 == 0x80:
                            a += 1
                        while b > a and b < len(raw) and raw[b] & 0xC0 == 0x80:
                            b -= 1
                        kept.append(raw[begin:a])
                        begin = b
                    text = b"".join([*kept, raw[begin:]]).decode()
                texts.append(text)
            yield pa.RecordBatch.from_arrays([*batch.columns[:at], pa.array(texts, batch.schema.field(at).type), *batch.columns[at + 1 : n]], names=batch.schema.names[:n])

    return marked.mapInArrow(run, plain.schema).toDF(*df.columns)
