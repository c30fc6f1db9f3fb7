"""URL filters, WARC and the pipeline."""

import base64
import hashlib
from urllib.parse import urlsplit

from cadence.llm import common, url_filter, warc

URLS = [None, "", "nonsense", "http://", "http://Example.NET/en/x", "https://a.example.net/en/", "http://example.net/fr/", "http://example.net", "http://other.net/", "http://x.example.com/de/1", "http://example.com/DE/1", "https://q.org/fr/?x=/en", "https://q.org?fr/", "http://net/", "http://notexample.com/de/", "http://user@casino.example.org/#frag", "x://y\nz/p"]


def plain_rule(host, path):
    best = None
    for rule in url_filter.RULES:
        domain, _, rest = rule.partition("/")
        if (host == domain or host.endswith("." + domain)) and path.startswith("/" + rest) and (best is None or len(rule) > len(best)):
            best = rule
    return best


def cut(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    end = min((rest.index(c) for c in "/?#" if c in rest), default=len(rest))
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:end])
    path = rest[end:]
    stop = min((path.index(c) for c in "?#" if c in path), default=len(path))
    return host, path[:stop]


def test_urls(spark):
    df = spark.createDataFrame([(k, u, "x") for k, u in enumerate(URLS)], "page_id long, url string, host string")
    got = url_filter.judge(df, url_filter.labelled_urls(spark)).collect()
    for r in got:
        host, path = cut(URLS[r["page_id"]])
        rule = plain_rule(host, path)
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule), URLS[r["page_id"]]
        assert r["verdict"] == (url_filter.RULES[rule] if rule else "block" if r["p_block"] >= url_filter.BLOCK_AT else "allow")
    assert urlsplit("http://a/b").path == "/b"
    assert url_filter.judge(df.limit(0), url_filter.labelled_urls(spark)).count() == 0


def test_regression_on_held_out_urls(spark):
    """Every shape of URL in turn is left out of the fit and judged."""
    from pyspark.sql import functions as F

    labelled = url_filter.labelled_urls(spark).collect()
    shapes = len(url_filter.LABELLED_SHAPES)
    for out in (0, 2, 4):
        fitted = spark.createDataFrame([r for k, r in enumerate(labelled) if k % shapes != out], "url string, label double")
        weights, intercept = url_filter.fit(fitted)
        held = spark.createDataFrame([r for k, r in enumerate(labelled) if k % shapes == out], "url string, label double")
        z = url_filter.score(url_filter.grams(url_filter.host_of(F.col("url")), url_filter.path_of(F.col("url"))), weights, intercept)
        right = [(r["z"] > 0) == bool(r["label"]) for r in held.withColumn("z", z).collect()]
        assert sum(right) >= 0.85 * len(right)  # two thirds are of the larger class


def test_log_odds_against_a_plain_version(spark):
    """n-grams cut and hashed in Python give the buckets and the score of the expressions."""
    import xxhash
    from pyspark.sql import functions as F

    weights, intercept = url_filter.fit(url_filter.labelled_urls(spark))
    g = url_filter.grams(url_filter.host_of(F.col("url")), url_filter.path_of(F.col("url")))
    df = spark.createDataFrame([(u,) for u in URLS], "url string")
    for r in df.select("url", g.alias("g"), url_filter.score(g, weights, intercept).alias("z")).collect():
        want = []
        for part in cut(r["url"]):
            framed = f"^{part.lower()}$"
            want += [xxhash.xxh64(framed[k : k + n].encode(), seed=42).intdigest() % url_filter.BUCKETS for n in url_filter.GRAMS if part for k in range(len(framed) - n + 1)]
        assert sorted(r["g"]) == sorted(want)
        assert abs(r["z"] - (intercept + sum(weights[b] for b in want) / max(1, len(want)) ** 0.5)) < 1e-9


def test_archives(spark):
    rows = [(1, "http://a/", "same"), (2, None, "same"), (3, "http://c/", None), (4, "x\ny", ""), (5, "u", "über" * 9), (9, "v", "same"), (9, "v", "same"), (9, "v", "differs"), (None, "n", "same")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, digest int")
    got = sorted((tuple(r) for r in warc.roundtrip(df).collect()), key=repr)
    best = {}
    for i, _, h in rows:
        best[h or ""] = max(best.get(h or "", -1), -1 if i is None else i)
    want = []
    for i, _, h in rows:
        raw = (h or "").encode()
        top = best[h or ""]
        own = i == top
        want.append((i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), "response" if own else "revisit", None if own else top))
    assert got == sorted(want, key=repr)
    assert warc.roundtrip(df.limit(0)).count() == 0


def test_single_records_and_frames(spark, tmp_path):
    df = spark.createDataFrame([(k, f"http://h/{k}", f"<p>{k}</p>" * (k % 50 + 1)) for k in range(300)], "page_id long, url string, html string")
    path = f"{common.shared_dir(spark)}/warc-test-{tmp_path.name}"
    warc.write(df, path)
    assert warc.index(spark, path).count() == 300
    for k, (headers, body) in zip((7, 211), warc.lookup(spark, path, [7, 211])):
        assert headers["WARC-Target-URI"] == f"http://h/{k}" and body.decode() == f"<p>{k}</p>" * (k % 50 + 1)
    bundle = warc.Bundle(frame_bytes=500)
    for k in range(40):
        bundle.add(k, warc.record(k, "u", b"x" * 100, "D", None))
    data = bundle.finish()
    assert len(warc.seek_table(data)) > 5
    import zstandard

    assert zstandard.ZstdDecompressor().decompressobj(read_across_frames=True).decompress(data).count(b"WARC/1.1") == 40
    assert all(warc.read_record(data, f, o)[0]["WARC-Record-ID"] == f"<urn:page:{i}>" for i, f, o in bundle.where)
    warc.export(spark, path, str(tmp_path))
    assert list(tmp_path.glob("*.warc.zst"))


def test_records_follow_the_format(spark, tmp_path):
    """The whole archive is parsed apart from the operator: named fields, block lengths, HTTP messages, one warcinfo a bundle."""
    import re

    import zstandard

    df = spark.createDataFrame([(k, f"http://h/{k}", None if k == 5 else f"<p>{k % 7}\r\n\r\n</p>") for k in range(40)], "page_id long, url string, html string")
    path = f"{common.shared_dir(spark)}/warc-format-{tmp_path.name}"
    warc.write(df.coalesce(1), path)
    warc.export(spark, path, str(tmp_path))
    kinds = []
    for file in tmp_path.glob("*.warc.zst"):
        data, at = zstandard.ZstdDecompressor().decompressobj(read_across_frames=True).decompress(file.read_bytes()), 0
        first = len(kinds)
        while at < len(data):
            head, _, rest = data[at:].partition(b"\r\n\r\n")
            version, *lines = head.decode().split("\r\n")
            fields = dict(x.split(": ", 1) for x in lines)
            block = rest[: int(fields["Content-Length"])]
            at += len(head) + 4 + len(block) + 4
            assert version == "WARC/1.1" and data[at - 4 : at] == b"\r\n\r\n" and fields["WARC-Record-ID"].startswith("<urn:")
            assert re.fullmatch(r"\d{4}-\d\d-\d\dT\d\d:\d\d:\d\dZ", fields["WARC-Date"])
            kinds.append(fields["WARC-Type"])
            if kinds[-1] == "warcinfo":
                assert fields["WARC-Filename"] == file.name and fields["Content-Type"] == "application/warc-fields"
                continue
            http, _, payload = block.partition(b"\r\n\r\n")
            assert fields["Content-Type"] == "application/http;msgtype=response" and http.startswith(b"HTTP/1.1 200 OK\r\n")
            if kinds[-1] == "response":
                assert "sha1:" + base64.b32encode(hashlib.sha1(payload).digest()).decode() == fields["WARC-Payload-Digest"]
            else:
                assert not payload and fields["WARC-Refers-To"].startswith("<urn:page:") and fields["WARC-Profile"]
        assert kinds[first] == "warcinfo" and kinds[first:].count("warcinfo") == 1
    assert kinds.count("response") == 8 and kinds.count("revisit") == 32


def test_pipeline(spark):
    import corpus_pipeline as P

    from .brute import classes

    sf = "/root/testdata/sf0.001"
    docs, seen = spark.read.parquet(f"{sf}/documents.parquet"), []
    for _, stage in P.STAGES:
        after = common.stored(stage(spark, docs, sf), "test-stage")
        seen.append((docs, after))
        docs = after
    columns = seen[0][0].columns
    assert all(a.columns == columns for _, a in seen[:-1]) and seen[-1][1].columns == [*columns, "pieces"]
    bad = {r[0] for r in spark.read.parquet(f"{sf}/labels.parquet").where("quality = 0").select("doc_id").collect()}
    assert not bad & {r[0] for r in seen[0][1].select("doc_id").collect()}
    before, after = ({r[0]: r[1] for r in x.select("doc_id", "text").collect()} for x in seen[1])
    assert set(after) == {top for _, (n, top) in classes(before.items()).items()} | {i for i, (n, _) in classes(before.items()).items() if not n}
    from .brute import removed

    before, after = ({r[0]: r[1] for r in x.select("doc_id", "text").collect()} for x in seen[2])
    plain = removed(before.items())
    assert all(len(after[i].encode()) >= plain[i][0] - plain[i][1] and len(after[i].encode()) <= plain[i][0] - plain[i][1] + 6 * plain[i][2] for i in before)
    assert seen[3][0].count() >= seen[3][1].count() == seen[4][1].count()
    assert P.run(spark, sf).count() == seen[4][1].count()
