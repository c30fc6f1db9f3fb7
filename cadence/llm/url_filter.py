"""URL filters: rules first, else logistic regression on hashed character n-grams of host and path.

All in DataFrame functions: n-grams are cut, hashed and weighted by expressions, and the weights are one
constant array. A small labelled table of URLs is turned into n-grams by the same expressions, and the
regression is fitted on the driver.

Defined cases: a null URL, or one without ://, has an empty host and path and no n-grams, so the
intercept decides; A-Z of the host are lower-cased, the path is kept as it is (n-grams of it are taken
in lower case); a rule fits its host and all subdomains if the path starts with the rule's, and the
longest rule wins (of equal ones the last in string order); repeated rows give repeated results.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

BUCKETS, GRAMS, LABELLED_MOST = 4096, (3, 4), 10_000
#: Probability from which a URL without a rule is blocked.
BLOCK_AT = 0.6
#: Rule and verdict.
RULES = {"net/": "block", "example.net/en/": "allow", "example.com/de/": "block", "org/fr/": "allow"}
#: Words of hosts and paths that small labelled URLs are made of; 1 is to be blocked.
LABELLED_WORDS = {
    1: ("casino", "bet", "poker", "xxx", "adult", "porn", "warez", "crack", "torrent", "spam", "viagra", "pills", "clickads", "tracker", "popup", "malware", "phish", "lottery", "jackpot", "escort"),
    0: ("news", "blog", "wiki", "docs", "library", "university", "science", "history", "museum", "school", "forum", "recipes", "weather", "journal", "gallery", "music", "travel", "garden", "health", "sports", "shop", "store", "team", "project", "data", "maps", "photo", "video", "radio", "cinema", "theatre", "council", "market", "bank", "hotel", "clinic", "studio", "press", "archive", "there", "other", "then"),
}
LABELLED_SHAPES = ("http://{w}.example.com/", "https://www.{w}-{v}.org/en/12", "https://m.{w}.example.org/page/3.html", "http://best{w}.example.net/fr/7", "http://{v}.example.com/{w}/index")


def labelled_urls(spark: SparkSession) -> DataFrame:
    """(url, label): the built-in small table."""
    rows = [(shape.format(w=w, v=words[(k + 7) % len(words)]), float(label)) for label, words in LABELLED_WORDS.items() for k, w in enumerate(words) for shape in LABELLED_SHAPES]
    return spark.createDataFrame(rows, "url string, label double")


def host_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(F.coalesce(rest, F.lit("")), r"(?s)^([^/?#]*)", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url))).otherwise(F.lit(""))
    return F.regexp_extract(F.coalesce(rest, F.lit("")), r"(?s)^[^/?#]*(/[^?#]*)", 1)


def grams(host: Column, path: Column) -> Column:
    """Buckets of the n-grams of host and path, each with the marks ^ and $ at its ends; repeated as often as they occur.

    Host and path share their buckets, so a word that was seen in one is known in the other."""
    def gram(framed: Column, n: int):
        # of one parameter: a second one would be the index
        return lambda i: F.pmod(F.xxhash64(F.substring(framed, i, F.lit(n))), F.lit(BUCKETS)).cast("int")

    def of(text: Column) -> Column:
        framed = F.concat(F.lit("^"), F.lower(text), F.lit("$"))
        parts = []
        for n in GRAMS:
            last = F.length(framed) - F.lit(n - 1)
            cut = F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), gram(framed, n))
            parts.append(F.when((last >= 1) & (F.length(text) > 0), cut).otherwise(F.array().cast("array<int>")))
        return F.concat(*parts)

    return F.concat(of(host), of(path))


def fit(labelled: DataFrame, url_col: str = "url", label_col: str = "label", ridge: float = 0.05, rounds: int = 25) -> tuple[list[float], float]:
    """(weights, intercept), by Newton steps on the driver from a table of at most LABELLED_MOST rows.

    A feature is the number of times a bucket's n-grams occur, over the root of the number of n-grams."""
    g = grams(host_of(F.col(url_col)), path_of(F.col(url_col)))
    rows = labelled.where(F.col(label_col).isNotNull()).select(F.col(label_col).cast("double").alias("y"), g.alias("g")).limit(LABELLED_MOST + 1).collect()
    if len(rows) > LABELLED_MOST:
        raise ValueError(f"the labelled table is meant to be small: at most {LABELLED_MOST} rows")
    y = np.array([r["y"] for r in rows])
    if not len(y) or y.min() == y.max():
        return [0.0] * BUCKETS, (4.0 if len(y) and y[0] == 1 else -4.0)
    x = np.zeros((len(rows), BUCKETS))
    for k, r in enumerate(rows):
        np.add.at(x[k], r["g"], 1 / np.sqrt(max(1, len(r["g"]))))
    # with more columns than rows the weights are x' a / ridge, so the steps solve for a and the intercept
    kernel, n = x @ x.T / ridge, len(y)
    a, c = np.zeros(n), 0.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(kernel @ a + c, -30, 30)))
        v = np.maximum(p * (1 - p), 1e-9)
        target = kernel @ a + c + (y - p) / v
        whole = np.block([[kernel + np.diag(1 / v), np.ones((n, 1))], [np.ones((1, n)), np.zeros((1, 1))]])
        found = np.linalg.solve(whole, np.append(target, 0.0))
        done = np.abs(found[:-1] - a).max() < 1e-9
        a, c = found[:-1], float(found[-1])
        if done:
            break
    return [round(float(w), 12) for w in x.T @ a / ridge], round(c, 12)


def score(g: Column, weights: list[float], intercept: float) -> Column:
    """The log odds of block; the weights are one constant array."""
    table = F.split(F.lit(",".join(map(repr, weights))), ",").cast("array<double>")
    total = F.aggregate(g, F.lit(0.0), lambda s, b: s + F.element_at(table, b + 1))
    return F.lit(intercept) + total / F.sqrt(F.greatest(F.size(g), F.lit(1)))


def rule_of(host: Column, path: Column, rules: dict[str, str]) -> Column:
    """The longest rule that fits, else null."""
    out = F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: (len(r), r)):
        domain, slash, rest = rule.partition("/")
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith(slash + rest)
        out = F.when(fits, F.lit(rule)).otherwise(out)
    return out


def judge(pages: DataFrame, labelled: DataFrame, rules: dict[str, str] | None = None, id_col: str = "page_id", url_col: str = "url", block_at: float = BLOCK_AT) -> DataFrame:
    """(id, host, path, rule, verdict, p_block) of every row; p_block is the regression's own."""
    rules = RULES if rules is None else rules
    weights, intercept = fit(labelled)
    cut = pages.select(F.col(id_col), host_of(F.col(url_col)).alias("host"), path_of(F.col(url_col)).alias("path"))
    z = score(grams(F.col("host"), F.col("path")), weights, intercept)
    named = cut.withColumn("rule", rule_of(F.col("host"), F.col("path"), rules)).withColumn("p_block", 1 / (1 + F.exp(-z)))
    said = F.lit(None).cast("string")
    for rule, verdict in rules.items():
        said = F.when(F.col("rule") == rule, F.lit(verdict)).otherwise(said)
    return named.withColumn("verdict", F.coalesce(said, F.when(F.col("p_block") >= block_at, F.lit("block")).otherwise(F.lit("allow")))).select(id_col, "host", "path", "rule", "verdict", "p_block")
