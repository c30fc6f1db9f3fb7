"""Operators against plain versions, clashing names, ids far apart, very long texts."""

import hashlib
import math
import random
import re

import pytest

from cadence.llm import common, decontaminate, fingerprints, jaccard, pieces, quality, sharding, suffix_dedup, token_counts
from cadence.llm.queries import tokenizer_path

from .brute import classes, removed, words

SF = "/root/testdata/sf0.001"


# ---- op10 ----


def overlap(doc, item, min_words=13):
    """Is there a stretch, in place, of enough words of which 80 % agree?"""
    need = min(min_words, len(item))
    if len(item) < 5:
        return False
    for shift in range(-len(item) + 1, len(doc)):
        lo, hi = max(0, shift), min(len(doc), shift + len(item))
        total = [0]
        for k in range(lo, hi):
            total.append(total[-1] + (doc[k] == item[k - shift]))
        n = hi - lo
        if any(5 * (total[y] - total[x]) >= 4 * (y - x) for x in range(n) for y in range(x + need, n + 1)):
            return True
    return False


def test_leaks_against_every_alignment(spark):
    rnd = random.Random(11)
    vocabulary = [f"v{k}" for k in range(60)]
    items = [[rnd.choice(vocabulary) for _ in range(n)] for n in (5, 7, 9, 12, 13, 14, 16, 17, 21, 30)]
    docs = []
    for k in range(60):
        item, rate = rnd.choice(items), rnd.choice([0, 0.1, 0.2, 0.25, 0.3])
        part = item[rnd.randrange(3) :] if len(item) > 14 else item
        changed = ["other" if rnd.random() < rate else w for w in part]
        docs.append((k, [rnd.choice(vocabulary) for _ in range(rnd.randrange(9))] + changed + [rnd.choice(vocabulary) for _ in range(rnd.randrange(9))]))
    want = {(d, i) for d, x in docs for i, y in enumerate(items) if overlap(x, y)}
    df = spark.createDataFrame([(d, " ".join(x)) for d, x in docs], "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(y)) for i, y in enumerate(items)], "item_id long, text string")
    assert want and {(r[0], r[1]) for r in decontaminate.hits(df, bench).collect()} == want


# ---- op9 ----


def plain_sketch(text, fraction=fingerprints.FRACTION):
    import xxhash

    def chain(parts):
        h = 42
        for x in parts:
            h = xxhash.xxh64(x.encode(), seed=h).intdigest()
        return h - (1 << 64) if h >> 63 else h

    w = words(text)
    every = {chain(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {chain([" ".join(w) if w else text])}
    low = {h for h in every if h < int(-(2**63) + fraction * 2**64)}
    return low or {min(every)}


def test_fingerprints_against_a_plain_version(spark):
    df = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    texts = {r[0]: r[1] or "" for r in df.collect()}
    order = sorted(texts, reverse=True)
    follow = dict(zip(order, [*order[1:], order[0]], strict=True))
    like = lambda a, b: len(a & b) / len(a | b)
    shown = lambda s: "".join(format(h & (1 << 64) - 1, "x") for h in sorted(s))
    for r in fingerprints.edited_likeness(df).collect():
        text, after = texts[r["doc_id"]], texts[follow[r["doc_id"]]]
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        a, b, c = plain_sketch(text), plain_sketch(edited), plain_sketch(after)
        assert (r["n_chars"], r["edited_sha256"], r["fingerprint"], r["edited_fingerprint"]) == (len(text), hashlib.sha256(edited.encode()).hexdigest(), shown(a), shown(b))
        assert abs(r["near_edited"] - like(a, b)) < 1e-12 and abs(r["near_next"] - like(a, c)) < 1e-12


def test_ids_far_apart(spark):
    df = spark.createDataFrame([(-(2**63), "a b c"), (2**63 - 1, "d e f"), (0, "g h i"), (None, "j")], "doc_id long, text string")
    assert fingerprints.edited_likeness(df, rows_each=1).count() == 4


# ---- op4 ----


def test_posteriors_against_a_plain_version(spark):
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    got = quality.quality(docs, labels).join(docs.select("doc_id", "source", "lang"), "doc_id").collect()
    paths, hosts = {}, {}
    for r in got:
        for key, table in (((r["source"], r["lang"]), paths), (r["source"], hosts)):
            n, s, q = table.get(key, (0, 0.0, 0.0))
            table[key] = n + 1, s + r["p_doc"], q + r["p_doc"] ** 2
    within = {k: q - s * s / n for k, (n, s, q) in paths.items()}
    mean = sum(r["p_doc"] for r in got) / len(got)

    def strength(groups, up, spread):
        total = sum(n for n, _, _ in groups.values())
        if len(groups) < 2:
            return 1e6
        between = sum(n * (s / n - up(k)) ** 2 for k, (n, s, _) in groups.items()) / total
        tau2 = max(between - spread / total * len(groups) / total, 1e-9)
        return min(max(mean * (1 - mean) / tau2, 1.0), 1e6)

    k_host, k_path = strength(hosts, lambda k: mean, sum(within.values())), strength(paths, lambda k: hosts[k[0]][1] / hosts[k[0]][0], sum(within.values()))
    for r in got:
        p = r["p_doc"]
        n, s, _ = hosts[r["source"]]
        host = (k_host * mean + s - p) / (k_host + n - 1)
        n, s, _ = paths[r["source"], r["lang"]]
        path = (k_path * host + s - p) / (k_path + n - 1)
        held = min(max(path, 1e-6), 1 - 1e-6)
        best = 1 / (1 + math.exp(-(r["evidence"] + math.log(held / (1 - held)))))
        assert abs(r["p_host"] - host) < 1e-6 and abs(r["p_path"] - path) < 1e-6 and abs(r["p_quality"] - best) < 1e-6
        assert r["keep"] == (r["p_quality"] >= quality.KEEP_AT)


# ---- names ----


def test_names_that_clash(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(60)
    more = {"uid": 1, "pos": 2, "grp": 3, "_z": 4, "_q": 5, "n": 6, "s": 7, "key": 8, "a": 9, "pieces": 10, "decoded": 11, "c0": 12, "__uid": 13}
    from pyspark.sql import functions as F

    wide = docs.select("*", *[F.lit(v).alias(k) for k, v in more.items()])
    same = lambda got: all(r[k] == v for r in got for k, v in more.items() if k not in ("pieces", "decoded"))
    cut = suffix_dedup.deduplicated(wide)
    assert cut.columns == wide.columns and same(cut.collect())
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    good = quality.keep_good(wide, labels)
    assert good.columns == wide.columns and same(good.collect()) and good.count() == quality.keep_good(docs, labels).count()
    one = jaccard.keep_one(wide.drop("__uid"))
    assert one.columns == wide.drop("__uid").columns
    model = tokenizer_path("piece_bpe_32k.model")
    back = pieces.decode(pieces.encode(wide, model), model).collect()
    assert same(back) and all(r["decoded"] == r["text"] for r in back)


def test_written_shards_keep_their_pages(spark, tmp_path):
    df = spark.createDataFrame([(1, "x" * 50, k) for k in range(60)] + [(k, "y" * 30, k) for k in range(2, 40)], "doc_id long, text string, part int")
    path = f"{common.shared_dir(spark)}/shards-{tmp_path.name}"
    sharding.write_shards(df, 1000, path)
    back = spark.read.parquet(path)
    sizes = back.groupBy("shard", "page").agg({"text": "count"}).collect()
    assert back.count() == 98 and all(r[2] * 50 <= 1000 or r[2] * 30 <= 1000 for r in sizes)
    assert max(r["b"] for r in back.selectExpr("shard", "page", "length(text) n").groupBy("shard", "page").sum("n").withColumnRenamed("sum(n)", "b").collect()) <= 1000


# ---- long texts ----


@pytest.fixture(scope="module")
def long_docs():
    rnd = random.Random(4)
    text = " ".join(rnd.choice(("alpha", "beta", "gamma", "delta", "wörter")) + str(rnd.randrange(10**6)) for _ in range(400_000))
    return [(1, text), (2, "short one"), (3, "z" * 300_000), (4, text[: len(text) // 2] + " tail"), (5, None)]


def test_very_long_texts(spark, long_docs):
    from tokenizers import Tokenizer

    df = spark.createDataFrame(long_docs, "doc_id long, text string")
    tok = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    counted = {r["doc_id"]: r["n_tokens"] for r in token_counts.token_counts(df, tokenizer_path("byte_bpe_50k.json")).collect()}
    assert all(counted[i] == len(tok.encode(t or "", add_special_tokens=False).ids) for i, t in long_docs)
    joined = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.join(df).collect()}
    assert joined == classes(long_docs)
    assert {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.report(df.where("doc_id <> 3")).collect()} == removed([d for d in long_docs if d[0] != 3])
    assert all(r["lossless"] for r in pieces.roundtrip(df, tokenizer_path("piece_bpe_32k.model")).collect())
    bench = spark.createDataFrame([(7, " ".join(re.findall(r"\S+", long_docs[0][1])[900:920]))], "item_id long, text string")
    assert {r["doc_id"] for r in decontaminate.hits(df, bench).collect()} == {1, 4}
    assert fingerprints.fingerprints(df).count() == 5
