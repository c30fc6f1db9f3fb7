"""Token counts by the whole-token shortcut.

Offline, every string of the vocabulary is encoded alone with the library; those that come back as
one token are proven whole. A text is cut into pre-tokens, a pre-token that is a whole token counts
one, and only the rest goes through the merges (remembered per worker in a bounded table).

Defined cases: null or empty text: 0 bytes, 0 tokens. The special string inside a text is one token,
as the library has it by default. Texts with characters whose Unicode class differs between the two
regular-expression engines are encoded by the library itself. Repeated rows give repeated results;
other columns pass through untouched; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import json

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

#: Fixed values. Pre-token pattern of the byte-level vocabulary, in the order in which it is tried.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Fixed values. Code points whose class both engines agree on (tests go through all of them).
AGREED = ((0x0, 0x557), (0x559, 0x58A), (0x58D, 0x88E), (0x890, 0xC5B), (0xC5D, 0xCDB), (0xCDD, 0x208E), (0x2090, 0x209C), (0x20A0, 0xA7CD), (0xAB6E, 0xFFFF), (0x1F000, 0x1F9FF), (0x20000, 0x2B739))
REMEMBERED = 400_000


def byte_letters() -> list[str]:
    """The letter that stands for each byte: itself where printable, else the next free one from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


def prove_whole(path: str) -> frozenset[str]:
    """Vocabulary strings that the library encodes alone as exactly their own token."""
    import regex
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    byte = {c: b for b, c in enumerate(byte_letters())}
    spelled = {}
    for piece, i in tok.get_vocab(with_added_tokens=False).items():
        try:
            spelled[bytes(byte[c] for c in piece).decode()] = i
        except (KeyError, UnicodeDecodeError):
            continue  # a part of a character never is a pre-token
    texts, cut = list(spelled), regex.compile(PATTERN)
    found = tok.encode_batch(texts, add_special_tokens=False)
    return frozenset(t for t, e in zip(texts, found, strict=True) if e.ids == [spelled[t]] and cut.findall(t) == [t])


class Counter:
    """Counts the tokens of texts; one per worker."""

    def __init__(self, path: str, whole: frozenset[str]):
        import regex
        from tokenizers import Tokenizer

        self.tok, self.whole = Tokenizer.from_file(path), whole
        self.cut = regex.compile(PATTERN).findall
        self.odd = regex.compile("[^" + "".join(f"{chr(a)}-{chr(b)}" if a else rf"\x00-{chr(b)}" for a, b in AGREED) + "]").search
        self.specials = [t["content"] for t in json.loads(self.tok.to_str())["added_tokens"]]
        self.letters = byte_letters()
        self.cost: dict[str, int] = {}

    def merged(self, piece: str) -> int:
        letters = self.letters
        n = len(self.tok.model.tokenize("".join([letters[b] for b in piece.encode()])))
        if len(piece) <= 64:
            if len(self.cost) >= REMEMBERED:
                self.cost.clear()
            self.cost[piece] = n
        return n

    def plain(self, text: str) -> int:
        pieces, whole, cost = self.cut(text), self.whole, self.cost
        rest = [p for p in pieces if p not in whole]
        return len(pieces) - len(rest) + sum([cost.get(p) or self.merged(p) for p in rest])

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        if self.odd(text):
            return len(self.tok.encode(text, add_special_tokens=False))
        for special in self.specials:
            if special in text:
                parts = text.split(special)
                return len(parts) - 1 + sum(self.plain(p) for p in parts)
        return self.plain(text)


@functools.lru_cache(maxsize=2)
def _proven(path: str) -> frozenset[str]:
    return prove_whole(path)


def token_counts(df: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 1024) -> DataFrame:
    """One narrow pass: (id, n_bytes, n_tokens, over_limit). The proven set is of the vocabulary's size and travels once."""
    whole = df.sparkSession.sparkContext.broadcast(_proven(tokenizer))

    def run(batches):
        counter = Counter(tokenizer, whole.value)
        for batch in (x for b in batches for x in common.slices(b, "text", 4 << 20)):
            texts = batch.column(1).to_pylist()
            n = [counter.count(t) for t in texts]
            size = [len(t.encode()) if t else 0 for t in texts]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(size, pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())], names=[id_col, "n_bytes", "n_tokens", "over_limit"])

    kind = df.schema[id_col].dataType
    out = T.StructType([T.StructField(id_col, kind), T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("over_limit", T.BooleanType())])
    return df.select(id_col, F.col(text_col).alias("text")).mapInArrow(run, out)
