"""Toxic wording: held-out labels, planted words, odd rows."""

import random

import pyarrow as pa

from cadence.llm import quality, toxic_words


def test_held_out_labels(spark):
    """On the largest table; with the 400 labels of sf0.01 it learns less (README)."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    lexicon = toxic_words.train(docs, labels.where("doc_id % 3 <> 0"), "doc_id", "text", quality.SAMPLE)
    got = {r[0]: r[1] >= toxic_words.REJECT_AT for r in toxic_words.judged(docs.select("doc_id", "text"), lexicon, "text").select("doc_id", "p_toxic").collect()}
    held = labels.where("doc_id % 3 = 0").collect()
    bad = [got[r["doc_id"]] for r in held if r["toxic"]]
    clean = [got[r["doc_id"]] for r in held if not r["toxic"]]
    assert sum(bad) >= 0.8 * len(bad) and sum(clean) <= 0.01 * len(clean)


def test_planted_words(spark):
    rnd = random.Random(3)
    vocabulary = ["w" + "".join(rnd.choice("abcdefghij") for _ in range(5)) for _ in range(300)]
    rows, labels = [], []
    for k in range(600):
        bad = k % 5 == 0
        text = [rnd.choice(vocabulary) for _ in range(60)] + [rnd.choice(["zorkish", "Zorkly", "blagh", "BLAGH"]) for _ in range(3 * bad)]
        rnd.shuffle(text)
        rows.append((k, " ".join(text), "s", "en", 0.5))
        if k < 400:
            labels.append((k, 1, int(bad)))
    rows += [(1000, None, None, None, 0.0), (1001, "", "s", "en", 0.0), (1002, " 12 ! ", "s", "en", 0.0), (None, "zorkish blagh", "s", "en", 0.0), (0, rows[0][1], "s", "en", 0.5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string, p_toxic double")
    known = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = quality.quality(df, known)
    assert got.count() == len(rows)
    seen = [(r["doc_id"], r["toxic"]) for r in got.collect()]
    assert all(t == (k is None or (k < 600 and k % 5 == 0)) for k, t in seen)
    kept = quality.keep_good(df, known)
    assert kept.columns == df.columns and not [r for r in kept.collect() if r["doc_id"] is None or (r["doc_id"] < 600 and r["doc_id"] % 5 == 0)]
    assert quality.quality(df.limit(0), known).count() == 0
    # without toxic labels, or with nothing but these, no document is toxic
    for other in (known.drop("toxic"), known.where("toxic = 0"), known.where("toxic = 1"), known.limit(0)):
        assert toxic_words.train(df, other, "doc_id", "text", quality.SAMPLE) is None
    assert quality.quality(df, known.drop("toxic")).where("toxic").count() == 0


def test_beginnings_against_a_plain_version():
    import re

    texts = ["Idiot, idiots! x", "", None, "réeuxment ab12cd", "a" * 40 + "-" + "a" * 39]
    hashes, doc = toxic_words.beginnings(pa.array(texts))
    want = [(k, w.lower() if w.isascii() else w) for k, t in enumerate(texts) for w in re.findall("[A-Za-z\x80-\U0010ffff]+", t or "")]
    assert doc.tolist() == [k for k, _ in want]
    for h, width in zip(hashes, toxic_words.WIDTHS):
        names = {}
        for (_, w), x in zip(want, h.tolist()):
            raw = w.encode()
            assert names.setdefault((raw[:width], min(len(raw), width + 1)), x) == x
        assert len(set(names.values())) == len(names)
