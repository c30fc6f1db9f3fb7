"""Token counts, pieces, quality, leaks, fingerprints, shards."""

import hashlib
import random

import numpy as np
import pytest

from cadence.llm import common, decontaminate, fingerprints, pieces, quality, sharding, token_counts
from cadence.llm.queries import tokenizer_path

from .brute import shingles, words

SF = "/root/testdata/sf0.001"
ODD = [None, "", " ", "  two", "a\n\n b", "it's we'll", "<|endoftext|>x<|endoftext|>", "\u1e9e\u0558\u0378", "日本語テキスト", "😀" * 5, "x" * 5000, "\x00\x01", "Ünï " * 50, "1234567 890", "\u2581a \u2581"]


def test_word_and_shingle_hashes():
    import pyarrow as pa

    texts = [t for t in ODD] + ["A b C d E f", "a B c D e F", "x y", " lead", "trail "]
    h, first = common.word_hashes(*common.buffer_of(pa.array(texts)))
    assert np.diff(first).tolist() == [len(words(t)) for t in texts]
    s, edge = common.distinct_by_doc(*common.shingle_hashes(h, first), len(texts))
    assert np.diff(edge).tolist() == [len(shingles(t)) for t in texts]
    by_word = {}
    for t, a in zip(texts, first):
        for k, w in enumerate(words(t)):
            assert by_word.setdefault(w, h[a + k]) == h[a + k]
    assert len(set(by_word.values())) == len(by_word)


@pytest.fixture(scope="module")
def tok():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))


def test_counts_are_the_library_s(spark, tok):
    docs = [(i, t) for i, t in enumerate(ODD)] + [(100 + r[0], r[1]) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    df = spark.createDataFrame([(i, t, 3) for i, t in docs], "doc_id long, text string, n_tokens int")
    got = {r[0]: tuple(r)[1:] for r in token_counts.token_counts(df, tokenizer_path("byte_bpe_50k.json")).collect()}
    for i, t in docs:
        n = len(tok.encode(t or "", add_special_tokens=False).ids)
        assert got[i] == (len((t or "").encode()), n, n > 1024)


def test_regular_expressions_agree(tok):
    """On every code point of the agreed ranges, in several surroundings."""
    import regex

    cut = regex.compile(token_counts.PATTERN)
    for a, b in token_counts.AGREED:
        for low in range(a, b + 1, 3000):
            text = "".join(f"a{c}1{c},{c}" for c in map(chr, range(low, min(low + 3000, b + 1))) if not 0xD800 <= ord(c) <= 0xDFFF)
            assert [x for _, x in tok.pre_tokenizer.pre_tokenize_str(text)] == [m.span() for m in cut.finditer(text)]


def test_pieces_are_lossless_and_reproducible(spark):
    path = tokenizer_path("piece_bpe_32k.model")
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(ODD * 2)], "doc_id long, text string, decoded int").drop("decoded")
    one, two = pieces.encode(df, path).collect(), pieces.encode(df.repartition(5), path).collect()
    assert {r[0]: r[2] for r in one} == {r[0]: r[2] for r in two}
    assert all(r["lossless"] for r in pieces.roundtrip(df, path).collect())
    other = pieces.encode(df, path, seed=2).collect()
    assert {r[0]: r[2] for r in one} != {r[0]: r[2] for r in other}
    assert pieces.encode(df.limit(0), path).count() == 0


def test_pieces_follow_the_lattice_s_distribution():
    """Frequencies of the segmentations of a word against their exact weights."""
    model = pieces.Model(tokenizer_path("piece_bpe_32k.model"), theta=0.3)
    table = {model.spelled[i]: (i, s) for i, s in zip(model.ids.tolist(), model.scores.tolist())}
    word = b" thing"
    ways = {}

    def walk(at, ids, weight):
        if at == len(word):
            ways[tuple(ids)] = np.exp(weight)
        for end in range(at + 1, len(word) + 1):
            if word[at:end] in table:
                i, s = table[word[at:end]]
                walk(end, [*ids, i], weight + s)

    walk(0, [], 0.0)
    total = sum(ways.values())
    n = 30_000
    ids, edge = pieces.Lattice(model).sample(["thing"] * n, np.arange(n, dtype=np.uint64), 1)
    seen = {}
    for a, b in zip(edge[:-1], edge[1:]):
        key = tuple(ids[a:b].tolist())
        seen[key] = seen.get(key, 0) + 1
    assert set(seen) <= set(ways) and len(ways) > 5
    for key, weight in ways.items():
        p = weight / total
        assert abs(seen.get(key, 0) / n - p) < 5 * (p / n) ** 0.5 + 1e-3


def test_quality_on_held_out_labels(spark):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality.train(docs, labels.where("doc_id % 2 = 0"))
    got = {r[0]: r[1]["p_quality"] >= 0.5 for r in quality.judged(docs, model, ["doc_id"]).collect()}
    held = labels.where("doc_id % 2 = 1").collect()
    right = sum(got[r["doc_id"]] == bool(r["quality"]) for r in held)
    assert right >= 0.97 * len(held)
    assert all(got[r["doc_id"]] for r in held if r["quality"]) or right >= 0.98 * len(held)


def test_quality_of_odd_rows(spark):
    rows = [(1, None, None, None, 5), (1, None, None, None, 5), (None, "", "s", "en", 1), (3, "Plain words of a text. " * 9, "s", None, 2)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string, p_host long")
    labels = spark.createDataFrame([], "doc_id long, quality int")
    assert quality.quality(df, labels).count() == 4
    assert quality.keep_good(df, labels).columns == df.columns
    assert quality.quality(df.limit(0), labels).count() == 0


def test_leaks(spark):
    rnd = random.Random(3)
    word = lambda: "".join(rnd.choice("abcdefgh") for _ in range(6))
    items = [" ".join(word() for _ in range(n)) for n in (40, 25, 9, 3)] + [None, ""]
    noise = lambda n: " ".join(word() for _ in range(n))
    near = items[0].split()
    for k in (4, 13, 22, 31):
        near[k] = "changed"
    docs = [(0, noise(80)), (1, f"{noise(20)} {items[0].upper()} {noise(5)}"), (2, f"{noise(9)}\n{' '.join(near)}"), (3, f"{noise(9)} {items[2]} {noise(9)}"), (4, f"{items[3]} {noise(9)}"), (5, None), (6, ""), (7, " ".join(items[1].split()[:8]) + noise(30)), (8, " ".join(items[1].split()[3:20]))]
    df = spark.createDataFrame([(*d, 1) for d in docs], "doc_id long, text string, item_id int")
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    wanted = {(1, 0), (2, 0), (3, 2), (8, 1)}
    assert {(r[0], r[1]) for r in decontaminate.hits(df.drop("item_id"), bench).collect()} == wanted
    assert {(r[0], r[1]) for r in decontaminate.hits(df.drop("item_id"), bench, block_bytes=150).collect()} == wanted
    assert {r[0] for r in decontaminate.clean(df, bench).collect()} == {0, 4, 5, 6, 7}
    assert decontaminate.clean(df, bench.limit(0)).count() == 9 and decontaminate.hits(df.drop("item_id").limit(0), bench).count() == 0


def test_fingerprints(spark):
    docs = [(1, None), (2, "a b c d e f g"), (3, "a b c d e f g"), (7, ""), (9, "Größe über alles " * 30), (12, "one two"), (40, " ".join(f"w{k}" for k in range(900)))]
    df = spark.createDataFrame([(i, t, "x") for i, t in docs], "doc_id long, text string, bucket string")
    got = {r["doc_id"]: r for r in fingerprints.edited_likeness(df, rows_each=2).collect()}
    down = sorted(docs, reverse=True)
    for k, (i, t) in enumerate(down):
        t, other = t or "", down[(k + 1) % len(down)][1] or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + other[:half]
        r = got[i]
        assert (r["n_chars"], r["edited_sha256"]) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert 0 <= r["near_next"] <= 1 and 0 <= r["near_edited"] <= 1
        assert r["fingerprint"] and (edited != t or r["near_edited"] == 1)
    assert got[2]["fingerprint"] == got[3]["fingerprint"] and got[3]["near_next"] == 1
    assert abs(got[40]["near_edited"] - 1 / 2) < 0.25 and got[40]["near_next"] == 0
    assert fingerprints.edited_likeness(df.limit(0)).count() == 0


def test_containment_of_unequal_texts(spark):
    from pyspark.sql import functions as F

    large = " ".join(f"w{k}" for k in range(8000))
    small = " ".join(f"w{k}" for k in range(400, 1400))
    a, b = F.lit(small), F.lit(large)
    r = spark.range(1).select(fingerprints.containment(fingerprints.sketch(a), fingerprints.sketch(b)).alias("c"), (fingerprints.merge(fingerprints.sketch(a), fingerprints.sketch(b)) == fingerprints.sketch(b)).alias("m")).first()
    assert r["c"] > 0.95 and r["m"]


def test_shards(spark):
    rows = [(i, "x" * (i % 90), 1) for i in range(400)] + [(7, "y" * 50, 1)] * 60 + [(500, "z" * 5000, 1), (None, None, 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, h int")
    got = sharding.shards(df, 1000).collect()
    assert len(got) == len(rows)
    loads, where = {}, {}
    for r in got:
        loads[r["shard"], r["page"]] = loads.get((r["shard"], r["page"]), 0) + r["n_bytes"]
        where.setdefault(r["doc_id"], set()).add(r["shard"])
    assert all(n <= 1000 for (s, p), n in loads.items() if not any(r["oversize"] and r["shard"] == s for r in got))
    assert all(len(s) == 1 for s in where.values())
    names = {s for s, _ in loads}
    assert not any(a != b and b.startswith(a) for a in names for b in names)
    assert sharding.shards(df.limit(0), 1000).count() == 0
