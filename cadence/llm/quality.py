"""Quality classifier: document evidence and site posteriors, combined by hierarchical empirical Bayes.

A logistic regression on the shape of a text (capitals, symbols, repetition, lengths), fitted on a
bounded sample of labelled rows, gives each document its evidence. Grouped sums of the document
probabilities give every host, and every path below it, a posterior mean; the weight of the parent
level is estimated from the spread of the group means around it (moments), so a site with few documents falls
back on its host and that on the whole corpus; each document is left out of its own prior. The document's likelihood ratio times the prior odds of
its path is the verdict. Toxic wording, where the labels tell of it, is evidence of its own (toxic_words): it stands beside the
verdict, and `keep_good` drops toxic documents as well. `documents` has no URL, so there the host is `source` and the path `lang`.

Defined cases: a text that is null or has no words has no evidence (ratio 1), so its path decides;
null hosts and paths are groups of their own; rows repeated or tied get equal verdicts; without labels
of both classes the evidence is 0 everywhere; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common, toxic_words

#: Bound on labelled rows that the fit reads, the least by a hash of the id.
SAMPLE = 20_000
KEEP_AT = 0.5
_EDGE = 1e-6
_KIND = np.zeros(256, np.uint8)
for _k, _bytes in enumerate((b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"#$%&*|@~^<>{}\\_=+", b"0123456789", b"!?"), 1):
    _KIND[list(_bytes)] = _k
FEATURES = ("length", "capitals", "symbols", "digits", "marks", "word_length", "repeats", "lines")


def shape_of(column: pa.Array) -> np.ndarray:
    """A row of FEATURES for each text, in whole-buffer passes; NaN for a text without words."""
    raw, off = common.buffer_of(column)

    def per_text(mask: np.ndarray) -> np.ndarray:
        return np.diff(np.searchsorted(np.flatnonzero(mask), off)).astype(float)

    n = np.diff(off) - per_text((raw & 0xC0) == 0x80)
    latin = np.zeros(len(raw), bool)  # capitals of two bytes, A with grave up to Thorn
    latin[1:] = (raw[:-1] == 0xC3) & (raw[1:] >= 0x80) & (raw[1:] <= 0x9E) & (raw[1:] != 0x97)
    hashes, first = common.word_hashes(raw, off)
    k = np.diff(first).astype(float)
    doc = np.repeat(np.arange(len(k)), np.diff(first))
    _, edge = common.distinct_by_doc(hashes, doc, len(k))
    with np.errstate(divide="ignore", invalid="ignore"):
        out = np.stack([
            np.log1p(n), per_text(_KIND[raw] == 1) / n + per_text(latin) / n, per_text(_KIND[raw] == 2) / n, per_text(_KIND[raw] == 3) / n, per_text(_KIND[raw] == 4) / n,
            np.log1p(n / k), 1 - np.diff(edge) / k, per_text(raw == 10) / k,
        ], axis=1)
    out[k == 0] = np.nan
    return out


def fit(rows: np.ndarray, good: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> tuple[np.ndarray, float]:
    """Weights on raw features with the intercept last, and the labelled base rate. Newton steps on standardised columns."""
    width = rows.shape[1] if rows.size else len(FEATURES)
    if not len(good) or good.min() == good.max():
        return np.zeros(width + 1), float(good.mean()) if len(good) else 0.5
    mean, spread = rows.mean(0), rows.std(0) + 1e-9
    x = np.hstack([(rows - mean) / spread, np.ones((len(rows), 1))])
    w = np.zeros(width + 1)
    keep = np.full(width + 1, ridge)
    keep[-1] = 0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (p - good) + keep * w
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + np.diag(keep + 1e-9), grad)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    raw = w[:-1] / spread
    return np.append(raw, w[-1] - raw @ mean), float(good.mean())


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = SAMPLE) -> tuple[np.ndarray, float]:
    """Fits on at most `sample` labelled documents (a stated bound), the least by hash of the id."""
    chosen = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg(F.max(label_col).alias("_good"))
    chosen = chosen.orderBy(F.xxhash64("_id"), "_id").limit(sample)
    found = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(chosen), "_id").select("_id", F.col("_good").cast("double"), "_text")

    def run(batches):
        for batch in (x for b in batches for x in common.slices(b, "_text")):
            f = shape_of(batch.column(2))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(list(f), pa.list_(pa.float64()))], names=["_id", "_good", "f"])

    seen = found.mapInArrow(run, T.StructType([found.schema["_id"], found.schema["_good"], T.StructField("f", T.ArrayType(T.DoubleType()))]))
    # ids may repeat in docs, so what comes back is bounded as well, whichever rows those are told by their hash
    rows = seen.where("NOT isnan(f[0])").orderBy(F.xxhash64("_id"), "_id", "f").limit(sample).collect()
    rows = sorted((r["_id"], r["_good"], r["f"]) for r in rows)
    return fit(np.array([r[2] for r in rows], float).reshape(len(rows), len(FEATURES)), np.array([r[1] for r in rows], float))


def _logit(p: Column) -> Column:
    held = F.greatest(F.least(p, F.lit(1 - _EDGE)), F.lit(_EDGE))
    return F.log(held / (1 - held))


def _strength(groups: DataFrame, mean: float) -> float:
    """Prior weight in documents, from the spread of group means around that of the level above, `up`, beyond what chance gives (moments)."""
    r = groups.agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.pow(F.col("s") / F.col("n") - F.col("up"), 2)).alias("between"), F.sum(F.col("v")).alias("within"), F.count("*").alias("g")).first()
    if not r["n"] or r["g"] < 2:
        return 1e6
    within = r["within"] / r["n"]
    chance = within * r["g"] / r["n"]
    tau2 = max(r["between"] / r["n"] - chance, 1e-9)
    return min(max(mean * (1 - mean) / tau2, 1.0), 1e6)


def evidence(docs: DataFrame, model: tuple[np.ndarray, float], text_col: str, keep: list[str], toxic: tuple | None = None) -> DataFrame:
    """The columns of `keep` with `_z`, the classifier's log odds; toxic: (name, lexicon) of a further column, from the same reading of the texts."""
    weights, rate = model
    base = math.log(max(rate, _EDGE) / max(1 - rate, _EDGE))
    names = [*keep, *([] if text_col in keep else [text_col])]
    at = names.index(text_col)
    more, lexicon = ([toxic[0]], toxic[1]) if toxic else ([], None)
    out = T.StructType([*(docs.schema[c] for c in keep), *(T.StructField(c, T.DoubleType()) for c in ("_z", *more))])

    def run(batches):
        for batch in (x for b in batches for x in common.slices(b, text_col)):
            f = shape_of(batch.column(at))
            z = np.where(np.isnan(f[:, 0]), base, np.nan_to_num(f) @ weights[:-1] + weights[-1]) if weights.any() else np.full(len(f), base)
            chance = [pa.array(lexicon.chance(batch.column(at)) if lexicon else np.zeros(len(f)))] if more else []
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(z), *chance], names=[*keep, "_z", *more])

    return docs.select(*names).mapInArrow(run, out)


def judged(docs: DataFrame, model: tuple[np.ndarray, float], keep: list[str], host_col: str = "source", path_col: str = "lang", text_col: str = "text", toxic: tuple | None = None) -> DataFrame:
    """The columns of `keep` with one struct column `_q`: evidence, p_doc, p_host, p_path, p_quality; toxic: as for `evidence`."""
    rate = model[1]
    base = math.log(max(rate, _EDGE) / max(1 - rate, _EDGE))
    host, path = F.col(host_col), F.col(path_col)
    narrow = [c for c in dict.fromkeys([*keep, host_col, path_col]) if c != text_col]
    again = text_col in keep  # texts are judged again where they are, instead of being moved to meet their score
    scored = common.stored(evidence(docs, model, text_col, narrow, None if again else toxic), "quality-evidence")
    p = 1 / (1 + F.exp(-F.col("_z")))
    host, path = F.col(host_col), F.col(path_col)
    sums = scored.groupBy(host.alias("_h"), path.alias("_p")).agg(F.count("*").alias("n"), F.sum(p).alias("s"), F.sum(p * p).alias("s2"))
    paths = common.stored(sums, "quality-paths").withColumn("v", F.col("s2") - F.col("s") * F.col("s") / F.col("n"))
    hosts = paths.groupBy("_h").agg(F.sum("n").alias("n"), F.sum("s").alias("s"), F.sum("v").alias("v"))
    total = hosts.agg(F.sum("n").alias("n"), F.sum("s").alias("s")).first()
    mean = total["s"] / total["n"] if total["n"] else rate
    around = paths.alias("a").join(hosts.select(F.col("_h").alias("_o"), (F.col("s") / F.col("n")).alias("up")).alias("b"), F.expr("a._h <=> b._o")).select("n", "s", "v", "up")
    k_host, k_path = _strength(hosts.withColumn("up", F.lit(mean)), mean), _strength(around, mean)
    hosts = hosts.select(F.col("_h").alias("_o"), F.col("n").alias("hn"), F.col("s").alias("hs"))
    prior = paths.alias("a").join(hosts.alias("b"), F.expr("a._h <=> b._o")).select(F.col("a._h").alias("__h"), F.col("_p").alias("__p"), F.col("n").alias("__n"), F.col("s").alias("__s"), F.col("hn").alias("__hn"), F.col("hs").alias("__hs"))
    prior = common.stored(prior, "quality-prior")  # its size is known before the join: a small one is broadcast and no text is shuffled
    if again:
        scored = evidence(docs, model, text_col, list(dict.fromkeys([*keep, host_col, path_col])), toxic)
    joined = scored.join(prior, host.eqNullSafe(prior["__h"]) & path.eqNullSafe(prior["__p"]), "left")
    # a document's own probability is its evidence, so it is left out of what its host and path say
    of_host = (F.lit(k_host * mean) + F.col("__hs") - p) / (F.lit(k_host) + F.col("__hn") - 1)
    of_path = (F.lit(k_path) * of_host + F.col("__s") - p) / (F.lit(k_path) + F.col("__n") - 1)
    joined = joined.withColumn("__host", of_host).withColumn("__path", of_path)
    final = F.col("_z") - F.lit(base) + _logit(F.col("__path"))
    q = F.struct((F.col("_z") - base).alias("evidence"), p.alias("p_doc"), F.col("__host").alias("p_host"), F.col("__path").alias("p_path"), (1 / (1 + F.exp(-final))).alias("p_quality"))
    return joined.select(*keep, *([toxic[0]] if toxic else []), q.alias("_q"))


def quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", keep_at: float = KEEP_AT) -> DataFrame:
    """(id, evidence, p_doc, p_host, p_path, p_quality, keep, p_toxic, toxic) for every document; keep is of p_quality alone."""
    lexicon = toxic_words.train(docs, labels, id_col, "text", SAMPLE)
    found = judged(docs.select(id_col, "source", "lang", "text"), train(docs, labels, id_col), [id_col], toxic=("__toxic", lexicon))
    return found.select(id_col, "_q.*", (F.col("_q.p_quality") >= keep_at).alias("keep"), F.col("__toxic").alias("p_toxic"), (F.col("__toxic") >= toxic_words.REJECT_AT).alias("toxic"))


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", keep_at: float = KEEP_AT, host_col: str = "source", path_col: str = "lang", text_col: str = "text") -> DataFrame:
    """The documents that are neither rejected nor toxic, with their own columns, whatever their names."""
    plain = common.plain_names(docs)
    host, path, text = (f"c{docs.columns.index(c)}" for c in (host_col, path_col, text_col))
    lexicon = toxic_words.train(docs, labels, id_col, text_col, SAMPLE)
    found = judged(plain, train(docs, labels, id_col, text_col), plain.columns, host, path, text, ("__toxic", lexicon))
    return found.where((F.col("_q.p_quality") >= keep_at) & (F.col("__toxic") < toxic_words.REJECT_AT)).select(*plain.columns).toDF(*docs.columns)
