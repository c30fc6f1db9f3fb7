"""Jaccard join, components and suffix dedup against brute force."""

import random

import pytest

from cadence.llm import components, jaccard, suffix_dedup

from .brute import classes, removed

SCHEMA = "doc_id long, text string, bucket string, hub long"


def made(seed, n=60, words=120):
    """Copies of all kinds: exact, near, shared passages, short, empty and odd texts."""
    rnd = random.Random(seed)
    vocabulary = [f"w{k}" for k in range(400)]
    base = [[rnd.choice(vocabulary) for _ in range(rnd.randint(6, words))] for _ in range(8)]
    passage = " ".join(rnd.choice(vocabulary) for _ in range(30))
    out = []
    for i in range(n):
        w = list(rnd.choice(base))
        for _ in range(rnd.choice([0, 0, 1, 2, 5, 12])):
            w[rnd.randrange(len(w))] = rnd.choice(vocabulary)
        text = " ".join(w)
        if rnd.random() < 0.3:
            text = f"{text} {passage} " + " ".join(rnd.choice(vocabulary) for _ in range(9))
        out.append((i, text.upper() if rnd.random() < 0.1 else text))
    extra = [None, "", " \t\n", "one", "ONE", "two words", "two  words", "ünïcode " * 40, "ünïcode " * 40, "a" * 400, "a" * 300]
    return out + [(n + k, t) for k, t in enumerate(extra)]


@pytest.mark.parametrize("seed", [1, 2])
def test_join_is_exact(spark, seed):
    docs = made(seed)
    df = spark.createDataFrame([(i, t, "x", 7) for i, t in docs], SCHEMA)
    got = {r[0]: (r[1], r[2]) for r in jaccard.join(df).collect()}
    assert got == classes(docs)


def test_join_by_prefix_alone(spark, monkeypatch):
    """With every shingle frequent all documents are weak, and the prefixes find the same links."""
    monkeypatch.setattr(jaccard, "FREQUENT_FROM", 1)
    monkeypatch.setattr(jaccard, "FREQUENT_IN_SLICE", 1)
    docs = made(3)
    got = {r[0]: (r[1], r[2]) for r in jaccard.join(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == classes(docs)


def test_join_of_null_and_repeated_ids(spark):
    text = " ".join(f"t{k}" for k in range(30))
    rows = [(None, text), (None, None), (5, text), (5, text), (5, "other words than these here"), (3, text + " more")]
    got = sorted(((r[0], r[1], r[2]) for r in jaccard.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()), key=repr)
    assert got == sorted([(None, 26, 3), (None, 0, None), (5, 26, 3), (5, 26, 3), (5, 1, 5), (3, 27, 3)], key=repr)
    kept = jaccard.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r[0] or 0, len(r[1] or "")) for r in kept) == sorted([(3, len(text) + 5), (0, 0), (5, 27)])


def test_empty_tables(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert jaccard.join(none).count() == jaccard.keep_one(none).count() == suffix_dedup.report(none).count() == suffix_dedup.deduplicated(none).count() == 0


def test_windows_cover_all_sizes():
    from math import ceil

    found = jaccard.windows(3000)
    for a in range(1, 2200):
        for b in (a, ceil(a * 1.2), int(a / 0.75)):
            if 4 * a >= 3 * b:
                k = (a + b) // 7
                assert any(lo <= a and b <= hi and parts - k >= 1 + spare for lo, hi, parts, spare in found), (a, b)


def test_components(spark):
    rnd = random.Random(5)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(220)] + [(k, k + 1) for k in range(1000, 1040)]
    up = {x: x for e in edges for x in e}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = top(a), top(b)
        up[max(a, b)] = min(a, b)
    got = {r[0]: r[1] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: top(x) for e in edges if e[0] != e[1] for x in e}


@pytest.mark.parametrize("seed", [1, 2])
def test_dedup_is_exact(spark, seed):
    docs = made(seed, 40)
    df = spark.createDataFrame([(i, t, "x", 7) for i, t in docs], SCHEMA)
    got = {r[0]: tuple(r)[1:] for r in suffix_dedup.report(df).collect()}
    assert got == removed(docs)


def test_dedup_of_null_and_repeated_ids(spark):
    text = " ".join(f"t{k}" for k in range(30))
    rows = [(None, text), (2, text), (2, text), (1, "short")]
    got = sorted(((r[0], r[2]) for r in suffix_dedup.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()), key=repr)
    assert got == sorted([(None, len(text)), (2, 0), (2, 0), (1, 0)], key=repr)


def test_dedup_keeps_characters_whole(spark):
    shared = "é" * 60
    df = spark.createDataFrame([(1, "x" + shared), (2, shared + "ö tail", )], "doc_id long, text string")
    out = {r[0]: r[1] for r in suffix_dedup.deduplicated(df).collect()}
    assert out == {1: "x" + shared, 2: "ö tail"}


def test_lpf():
    rnd = random.Random(2)
    for _ in range(20):
        data = bytes(rnd.choice(b"ab") for _ in range(rnd.randint(0, 40)))
        n = len(data)
        want = [max((next((k for k in range(n) if i + k >= n or data[i + k] != data[j + k]), n) for j in range(i)), default=0) for i in range(n)]
        assert suffix_dedup.lpf(data).tolist() == want
