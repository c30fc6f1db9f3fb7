"""SentencePiece encoding by sampling, and decoding.

A text is a lattice whose edges are the pieces that spell part of it. Forward filtering sums, for each
place, the weight of all ways to reach it; backward sampling draws from the end one piece at a time in
proportion, so a whole segmentation is drawn with its exact probability. Draws are numbers of the row
key, the unit's place, the step and the seed, so a row gets the same segmentation in every run and on every executor.

Pieces have white space only in front, so the lattice falls apart before every run of spaces; units
(spaces and the letters after them) are filtered once for each distinct unit, and all occurrences are
sampled together, one step backward at a time, in numpy. Units that occur again are remembered, within a bound.

Weights: a unigram model's log probabilities; for a merge model, whose scores are ranks, Zipf's law,
-log(1 + rank); both times `theta` (0: all segmentations alike, large: the best one).

Defined cases: a null text gives a null list and decodes to null; an empty text gives an empty list;
characters without a piece (the space sign of the model itself included) are spelled in bytes, so
decoding is lossless for every text; a null key is a key of its own; equal keys with equal texts get
equal segmentations; a run of more than LONG_UNIT letters (or spaces) without a break is cut there, and no piece
crosses the cut; extra columns pass through, but one of the name of the result is replaced.
"""

from __future__ import annotations

import functools
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

SIGN = "▁"
#: A longer run of letters or of spaces is cut, so the lattice of one unit is bounded.
LONG_UNIT = 4096
_UNITS = re.compile(r" {0,%d}[^ ]{1,%d}| {1,%d}" % (LONG_UNIT, LONG_UNIT, LONG_UNIT))
_BASE = np.uint64(0x100000001B3)
#: Bytes of filtered lattices that a worker keeps.
REMEMBERED = 48 << 20
BYTE_WEIGHT = -30.0
BUCKET_BITS = 20


class Model:
    """The pieces of a model file, ready for the lattice."""

    def __init__(self, path: str, theta: float = 1.0):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        scores, texts, self.byte_ids, self.spelled = [], [], np.full(256, -1, np.int64), []
        unigram = min((sp.get_score(i) for i in range(sp.get_piece_size()) if sp.get_score(i) > -1e6), default=0) > -60
        ids = []
        for i in range(sp.get_piece_size()):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.byte_ids[int(piece[1:-1], 16)] = i
                self.spelled.append(bytes([int(piece[1:-1], 16)]))
            elif sp.is_unknown(i) or sp.is_control(i) or sp.is_unused(i):
                self.spelled.append(b"")
            else:
                text = piece.replace(SIGN, " ")
                self.spelled.append(text.encode())
                if " " in text.lstrip(" "):
                    raise ValueError("pieces with inner white space are not supported")
                texts.append(text)
                ids.append(i)
                score = sp.get_score(i)
                scores.append(theta * (score if unigram else -np.log1p(-score)))
        if (self.byte_ids < 0).any():
            raise ValueError("the model has no byte pieces, so not every text can be encoded")
        self.longest = max(map(len, texts))
        heads = [self.heads(t) for t in texts]
        keys = np.array([h[-1] for h in heads], np.uint64)
        if len(np.unique(keys)) < len(keys):
            raise ValueError("two pieces share a hash")
        # keys lie in the order of their buckets; a bucket's first key is looked up, the others follow it
        order = np.argsort(self.bucket(keys), kind="stable")
        self.keys, self.ids, self.scores = keys[order], np.array(ids)[order], np.array(scores)[order]
        place, first, size = np.unique(self.bucket(self.keys), return_index=True, return_counts=True)
        self.first, self.tries = np.zeros(1 << BUCKET_BITS, np.int32), int(size.max())
        self.first[place] = first
        #: of a bucket: 1 if the beginning of a piece falls into it, 3 if a whole piece does
        self.kind = np.zeros(1 << BUCKET_BITS, np.uint8)
        self.kind[self.bucket(np.array(list({x for h in heads for x in h}), np.uint64))] = 1
        self.kind[place] = 3
        self.byte_weight = theta * BYTE_WEIGHT
        self.letters = np.ones(len(self.spelled) + 1, np.int32)  # of every piece; the last one is for characters in bytes
        self.letters[ids] = [len(t) for t in texts]

    @staticmethod
    def heads(text: str) -> list[int]:
        """Hashes of all beginnings of a text, its own last."""
        h, out = 7, []
        for c in text:
            h = (h * int(_BASE) + ord(c) + 1) % (1 << 64)
            out.append(h)
        return out

    @staticmethod
    def bucket(hashes: np.ndarray) -> np.ndarray:
        return (hashes * common._ODD >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)


@functools.lru_cache(maxsize=2)
def model_of(path: str, theta: float) -> Model:
    """A model that a worker keeps from one task to the next."""
    return Model(path, theta)


class Lattice:
    """Filtered units of one worker, kept in a table of bounded size.

    A place of a unit points to its pieces, those that end there: a run of edges with the cumulated
    probability of each, in parts of 2 ** 31. Rows of one place of all units lie together, so filtering goes place by place."""

    def __init__(self, model: Model):
        self.model = model
        self.forget()

    def forget(self) -> None:
        self.known: dict[str, int] = {}
        self.start, self.size, self.place = (np.zeros(0, np.int32) for _ in range(3))
        self.cum, self.piece = np.zeros(0, np.uint32), np.zeros(0, np.int32)

    def held(self) -> int:
        return sum(x.nbytes for x in (self.start, self.size, self.place, self.cum, self.piece))

    def add(self, units: list[str]) -> None:
        m = self.model
        size = np.array([len(u) for u in units], np.int64)
        order = np.argsort(-size, kind="stable")
        chars = np.frombuffer("".join([units[k] for k in order.tolist()]).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        size_o = size[order]
        start = np.cumsum(size_o) - size_o
        n, longest = len(chars), int(size_o[0])
        unit = np.repeat(np.arange(len(units)), size_o)
        place = np.arange(n) - start[unit]
        # units are sorted by length, so those that reach a place come first
        reach = np.searchsorted(-size_o, -np.arange(1, longest + 1), side="right")
        above = np.concatenate([[0], np.cumsum(reach)])
        row = above[place] + unit
        # every place is a beginning, and stays one as long as some piece begins so
        found, live, h, room = [], np.arange(n), np.full(n, 7, np.uint64), size_o[unit] - place
        for length in range(1, min(m.longest, longest) + 1):
            h = h * _BASE + chars[live + (length - 1)] + np.uint64(1)
            bucket = m.bucket(h)
            kind = m.kind[bucket]
            at = np.flatnonzero(kind == 3)
            some, slot, end = h[at], m.first[bucket[at]], live[at] + (length - 1)
            hit = m.keys[slot] == some
            for _ in range(m.tries - 1):
                off = np.flatnonzero(~hit)
                slot[off] = np.minimum(slot[off] + 1, len(m.keys) - 1)
                hit[off] = m.keys[slot[off]] == some[off]
            end, slot = end[hit], slot[hit]
            on = np.flatnonzero((kind > 0) & (room[live] > length))
            live, h = live[on], h[on]
            if length == 1:  # characters without a piece are spelled in bytes
                none = np.ones(n, bool)
                none[end] = False
                none = np.flatnonzero(none)
                c = chars[none]
                width = np.where(c < 0x80, 1, np.where(c < 0x800, 2, np.where(c < 0x10000, 3, 4)))
                found.append((row[none], 1, m.byte_weight * width, (-1 - c.astype(np.int64)).astype(np.int32)))
            found.append((row[end], length, m.scores[slot], m.ids[slot].astype(np.int32)))
        count = np.zeros(n, np.int64)
        for r, *_ in found:
            count[r] += 1
        first = np.concatenate([[0], np.cumsum(count)])
        weight, piece, span = np.empty(first[-1]), np.empty(first[-1], np.int32), np.empty(first[-1], np.int8)
        fill = first[:-1].copy()
        for r, length, w, p in reversed(found):
            at = fill[r]
            weight[at], piece[at], span[at] = w, p, length
            fill[r] += 1
        # forward filtering
        alpha, chance = np.zeros(n), weight
        for s in range(longest):
            r0, r1 = above[s], above[s + 1]
            a, b = first[r0], first[r1]
            here, back = count[r0:r1], s - span[a:b].astype(np.int64)
            value = weight[a:b] + np.where(back >= 0, alpha[above[np.maximum(back, 0)] + np.repeat(np.arange(r1 - r0), here)], 0.0)
            runs = first[r0:r1] - a
            top = np.maximum.reduceat(value, runs)
            part = np.exp(value - np.repeat(top, here))
            total = np.add.reduceat(part, runs)
            alpha[r0:r1] = top + np.log(total)
            chance[a:b] = part / np.repeat(total, here)
        cum = np.cumsum(chance)
        cum -= np.repeat(cum[first[:-1]] - chance[first[:-1]], count)
        cum = (np.clip(cum, 0.0, 1.0) * (1 << 31)).astype(np.uint32)
        cum[first[1:] - 1] = 1 << 31
        where = np.empty(len(units), np.int64)
        where[order] = start
        for name, new in (("start", len(self.place) + where), ("place", len(self.cum) + first[row]), ("size", size), ("cum", cum), ("piece", piece)):
            old = getattr(self, name)
            setattr(self, name, np.concatenate([old, new.astype(old.dtype)]))
        known = self.known
        for u in units:
            known[u] = len(known)

    def sample(self, texts: list[str], keys: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in order, where each text's begin)."""
        if self.held() > REMEMBERED:
            self.forget()
        cut = [_UNITS.findall(" " + t) if t else [] for t in texts]  # the leading space is the model's own prefix
        known = self.known
        flat = [u for units in cut for u in units]
        ids = list(map(known.get, flat))
        if None in ids:
            self.add(list(dict.fromkeys([u for u, i in zip(flat, ids, strict=True) if i is None])))
            ids = list(map(known.__getitem__, flat))
        count, ids = np.array([len(units) for units in cut], np.int64), np.array(ids, np.int64)
        doc = np.repeat(np.arange(len(texts)), count)
        rank = np.arange(len(ids)) - (np.cumsum(count) - count)[doc]
        salt = common.mix(common.mix(keys + np.uint64(seed) * common._MUL)[doc] + rank.astype(np.uint64))
        base, left = self.start[ids] - 1, self.size[ids]
        letters, place, cum, piece = self.model.letters, self.place, self.cum, self.piece
        live = np.arange(len(ids))
        who, drawn = [], []
        while len(live):
            at = place[base + left]
            salt = salt * common._ODD + common._MUL  # a number for each unit and step
            u = (salt >> np.uint64(33)).astype(np.uint32)
            on = np.flatnonzero(cum[at] <= u)
            while len(on):
                at[on] += 1
                on = on[cum[at[on]] <= u[on]]
            who.append(live)
            found = piece[at]
            drawn.append(found)
            left = left - letters[np.maximum(found, -1)]
            on = np.flatnonzero(left > 0)
            live, base, left, salt = live[on], base[on], left[on], salt[on]
        per = np.zeros(len(ids), np.int64)
        for w in who:
            per[w] += 1
        stop = np.cumsum(per)
        out = np.empty(int(stop[-1]) if len(stop) else 0, np.int64)
        for step, (w, d) in enumerate(zip(who, drawn, strict=True)):
            out[stop[w] - 1 - step] = d
        edge = np.concatenate([[0], stop])[np.concatenate([[0], np.cumsum(count)])]
        odd = np.flatnonzero(out < 0)
        if len(odd):  # characters in bytes: each of these grows to its byte pieces
            raw = [self.model.byte_ids[list(chr(-1 - x).encode("utf-8", "surrogatepass"))] for x in out[odd].tolist()]
            wide = np.ones(len(out), np.int64)
            wide[odd] = [len(r) for r in raw]
            place = np.cumsum(wide) - wide
            grown = np.repeat(out, wide)
            for x, r in zip(place[odd].tolist(), raw, strict=True):
                grown[x : x + len(r)] = r
            edge = np.concatenate([place, [len(grown)]])[edge]
            out = grown
        return out, edge


def encode(df: DataFrame, model_path: str, key_col: str = "doc_id", text_col: str = "text", theta: float = 1.0, seed: int = 1, out_col: str = "pieces", decoded_col: str | None = None) -> DataFrame:
    """df with a list of piece ids, one sampled segmentation for each row; with decoded_col, also what the ids decode to, in the same pass."""
    df = df.drop(out_col, *([decoded_col] if decoded_col else []))
    keyed = df.withColumn("__key", F.xxhash64(F.col(key_col)))
    more = [T.StructField(out_col, T.ArrayType(T.IntegerType())), *([T.StructField(decoded_col, T.StringType())] if decoded_col else [])]

    def run(batches):
        lattice = Lattice(model_of(model_path, theta))
        text_of = Speller(lattice.model.spelled) if decoded_col else None
        for batch in batches:
            for part in common.slices(batch, text_col, 1 << 20):
                texts = part.column(part.schema.get_field_index(text_col)).to_pylist()
                keys = part.column(part.num_columns - 1).to_numpy(zero_copy_only=False).view(np.uint64)
                ids, edge = lattice.sample([t or "" for t in texts], keys, seed)
                gone = pa.array([t is None for t in texts])
                lists = pa.ListArray.from_arrays(pa.array(edge, pa.int32()), pa.array(ids, pa.int32()), mask=gone)
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], lists, *([text_of(lists)] if text_of else [])], names=[*part.schema.names[:-1], *(f.name for f in more)])

    return keyed.mapInArrow(run, T.StructType([*df.schema.fields, *more]))


def spelled_by(path: str) -> list[bytes]:
    """The bytes of every piece, by id, without what sampling needs."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    out = []
    for i in range(sp.get_piece_size()):
        if sp.is_byte(i):
            out.append(bytes([int(sp.id_to_piece(i)[1:-1], 16)]))
        elif sp.is_unknown(i) or sp.is_control(i) or sp.is_unused(i):
            out.append(b"")
        else:
            out.append(sp.id_to_piece(i).replace(SIGN, " ").encode())
    return out


class Speller:
    """The texts of lists of piece ids, without the model's leading space."""

    def __init__(self, spelled: list[bytes]):
        self.table = np.frombuffer(b"".join(spelled), np.uint8)
        self.size = np.array([len(x) for x in spelled], np.int64)
        self.start = np.cumsum(self.size) - self.size

    def __call__(self, lists: pa.ListArray) -> pa.Array:
        """All at once: the bytes of every piece are gathered from one table."""
        ids, count = lists.flatten().to_numpy(zero_copy_only=False), np.asarray(lists.value_lengths().fill_null(0)).astype(np.int64)
        edge = np.concatenate([[0], np.cumsum(count)])
        begin, wide = self.start[ids], self.size[ids]
        first = edge[:-1][count > 0]  # the model's leading space
        begin[first] += 1
        wide[first] -= 1
        stop = np.cumsum(wide)
        raw = self.table[np.repeat(begin - (stop - wide), wide) + np.arange(int(stop[-1]) if len(stop) else 0)]
        off = np.concatenate([[0], stop])[edge].astype(np.int32)
        whole = pa.Array.from_buffers(pa.binary(), len(lists), [None, pa.py_buffer(off.tobytes()), pa.py_buffer(raw.tobytes())]).cast(pa.string())
        return pa.compute.if_else(lists.is_null(), pa.scalar(None, pa.string()), whole)


def decode(df: DataFrame, model_path: str, pieces_col: str = "pieces", out_col: str = "decoded") -> DataFrame:
    """df with the text that the piece ids spell, without the model's leading space."""
    df = df.drop(out_col)

    def run(batches):
        text_of = Speller(spelled_by(model_path))
        for batch in batches:
            lists = batch.column(batch.schema.get_field_index(pieces_col))
            upto = np.cumsum(np.asarray(lists.value_lengths().fill_null(0)).astype(np.int64))
            at = 0
            while at < batch.num_rows:  # some pieces at a time
                stop = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + (1 << 18), side="right")))
                yield pa.RecordBatch.from_arrays([*(c.slice(at, stop - at) for c in batch.columns), text_of(lists.slice(at, stop - at))], names=[*batch.schema.names, out_col])
                at = stop

    return df.mapInArrow(run, T.StructType([*df.schema.fields, T.StructField(out_col, T.StringType())]))


def roundtrip(df: DataFrame, model_path: str, key_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(key, n_bytes, n_pieces, pieces, decoded_sha256, lossless) of every row, encoded and decoded again."""
    both = encode(df.select(key_col, text_col), model_path, key_col, text_col, decoded_col="decoded")
    return both.select(
        key_col, F.octet_length(text_col).cast("long").alias("n_bytes"), F.size("pieces").cast("long").alias("n_pieces"), "pieces",
        F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"), F.col("decoded").eqNullSafe(F.col(text_col)).alias("lossless"),
    )
