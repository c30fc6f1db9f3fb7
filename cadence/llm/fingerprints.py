"""Document fingerprints: threshold-scaled sketches, with DataFrame functions only.

A document's shingles of five words are hashed to 64 bits; the sketch keeps every hash below a fixed
fraction of the range. Sketches of one fraction merge by union, and since the fraction and not the
size is fixed, |A and B| / |A| of two sketches estimates containment even between very unequal texts.

Defined cases: null is the empty text; A-Z are lower-cased; with fewer than five words, the whole
sequence is one shingle; without words the shingle set is that of the text itself, so that texts of
other white space differ. If no hash is below the fraction, the least hash alone stands for the
document (a merge drops hashes above the fraction once another is below it). Equal texts have equal
fingerprints. Rows with a null id sort last and take part like others; repeated rows follow each
other in the order of id, then text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

FRACTION = 1 / 16
SHINGLE = 5
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def sketch(text: Column, fraction: float = FRACTION) -> Column:
    """Sorted distinct retained hashes, an array of long; never empty."""
    top = int(-(2**63) + fraction * 2**64)
    trimmed = F.regexp_replace(F.translate(text, _UPPER, _LOWER), r"^[ \t\n\x0B\f\r]+|[ \t\n\x0B\f\r]+$", "")
    words = F.split(trimmed, r"[ \t\n\x0B\f\r]+")
    # one pass over the words; lets keep the word array from being computed again for each use
    def of(w: Column) -> Column:
        n = F.size(w)
        rolled = F.transform(F.sequence(F.lit(1), n - F.lit(SHINGLE - 1)), lambda i: F.xxhash64(*[F.element_at(w, i + k) for k in range(SHINGLE)]))
        return F.when(n >= SHINGLE, rolled).otherwise(F.array(F.xxhash64(F.when((n == 1) & (F.element_at(w, 1) == ""), text).otherwise(F.array_join(w, " ")))))

    hashes = F.element_at(F.transform(F.array(words), of), 1)
    def kept(h: Column) -> Column:
        low = F.filter(h, lambda x: x < F.lit(top))
        return F.when(F.size(low) > 0, F.array_sort(F.array_distinct(low))).otherwise(F.array(F.array_min(h)))

    return F.element_at(F.transform(F.array(hashes), kept), 1)


def shown(sk: Column) -> Column:
    return F.array_join(F.transform(sk, lambda x: F.lower(F.hex(x))), "")


def likeness(a: Column, b: Column) -> Column:
    """Estimated Jaccard of the shingle sets."""
    common = F.size(F.array_intersect(a, b)).cast("double")
    return common / (F.size(a) + F.size(b) - common)


def containment(a: Column, b: Column) -> Column:
    """Estimated part of a's shingles that are in b."""
    return F.size(F.array_intersect(a, b)).cast("double") / F.size(a)


def merge(a: Column, b: Column, fraction: float = FRACTION) -> Column:
    """Sketch of the union of the shingle sets."""
    top = int(-(2**63) + fraction * 2**64)
    both = F.array_sort(F.array_union(a, b))
    low = F.filter(both, lambda x: x < F.lit(top))
    return F.when(F.size(low) > 0, low).otherwise(F.slice(both, 1, 1))


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", fraction: float = FRACTION) -> DataFrame:
    """(id, sketch, fingerprint) of every row."""
    sk = sketch(F.coalesce(F.col(text_col), F.lit("")), fraction)
    return df.select(id_col, sk.alias("sketch")).withColumn("fingerprint", shown(F.col("sketch")))


def _buckets(df: DataFrame, id_col: str, rows_each: int) -> Column:
    """Number of a range of ids, ranges of equal width: a function of the id alone, so every task agrees."""
    lo, hi, n = df.agg(F.min(id_col), F.max(id_col), F.count("*")).first()
    if lo is None:
        return F.lit(0).cast("long")
    most = max(1, -(-n // rows_each))
    width = max(1, -(-(hi - lo + 1) // most))
    # ids may lie further apart than a long can tell
    return F.coalesce(F.expr(f"(cast(`{id_col}` AS decimal(20,0)) - cast('{lo}' AS decimal(20,0))) div cast('{width}' AS decimal(20,0))"), F.lit(-1).cast("long"))


def edited_likeness(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", fraction: float = FRACTION, rows_each: int = 2000) -> DataFrame:
    """Each document against its edited text and against the next document in descending id.

    The next document comes from a window within its range of ids; only each range's last row looks to the
    next range that has rows, through a table of one row for each range."""
    base = df.select(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")).alias("t"), _buckets(df, id_col, rows_each).alias("bucket"))
    order = [F.col(id_col).desc_nulls_last(), F.col("t").desc()]
    within = Window.partitionBy("bucket").orderBy(*order)
    sketched = base.withColumn("sk", sketch(F.col("t"), fraction))
    seen = sketched.withColumn("nt", F.lead("t").over(within)).withColumn("nsk", F.lead("sk").over(within))
    # the largest row of each range, looked up by the last row of the range above
    heads = base.groupBy("bucket").agg(F.max(F.struct(F.col(id_col), F.col("t"))).alias("head"))
    heads = heads.select("bucket", F.col("head.t").alias("ht"))
    ranges = Window.partitionBy(F.lit(0)).orderBy(F.col("bucket").desc())
    chain = base.select("bucket").distinct().withColumn("to", F.coalesce(F.lead("bucket").over(ranges), F.max("bucket").over(Window.partitionBy(F.lit(0)))))
    follow = chain.join(heads.withColumnRenamed("bucket", "to"), "to").select("bucket", "ht", sketch(F.col("ht"), fraction).alias("hsk"))
    joined = seen.join(follow, "bucket").withColumn("nsk", F.coalesce("nsk", "hsk")).withColumn("nt", F.coalesce("nt", "ht"))
    n = F.char_length("t")
    half = F.floor(n / 2).cast("int")
    whole = joined.withColumn("n_chars", n.cast("long")).withColumn("edited", F.concat(F.substring(F.col("t"), F.lit(1), n - half), F.substring(F.col("nt"), F.lit(1), half)))
    done = whole.withColumn("esk", sketch(F.col("edited"), fraction))
    return done.select(
        id_col, "n_chars",
        F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        shown(F.col("sk")).alias("fingerprint"), shown(F.col("esk")).alias("edited_fingerprint"),
        likeness(F.col("sk"), F.col("esk")).alias("near_edited"), likeness(F.col("sk"), F.col("nsk")).alias("near_next"),
    )
