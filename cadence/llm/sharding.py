"""Sharding by extendible hashing, with DataFrame functions only.

Each row's key is hashed to 60 bits. A directory indexed by the leading bits of the hash says which
shard a row is in; a shard that is too large splits on one more bit, the others stay. The splits are
found from one aggregation, bytes by the leading bits at the directory's depth, rolled up to every
lesser depth: the shallowest cell that fits the limit is the shard. Only if a cell is still too large
is the directory doubled (and the narrow hash and size rows aggregated again).

Defined cases: a null key hashes as the empty string; a null or empty text has 0 bytes; a single row
larger than the limit has a shard of its own hash, marked `oversize`; rows of one key share their
hash, so if together they are too large they go to numbered overflow pages, filled within each input
partition (a hot key is never gathered) and each within the limit. An empty table gives no rows.
Other columns of the input are ignored, so their names cannot clash.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BITS = 60
GROW = 6


def key_hash(key: Column) -> Column:
    """The first 60 bits of the key's MD5."""
    text = F.coalesce(key.cast("string"), F.lit(""))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def directory(sized: DataFrame, limit_bytes: int) -> tuple[DataFrame, int]:
    """((cell, depth, shard, shard_bytes), depth of the directory) from rows (h, n_bytes)."""
    total = sized.agg(F.sum("n_bytes")).first()[0] or 0
    depth = min(BITS, GROW + max(0, math.ceil(math.log2(max(1, total / limit_bytes)))))
    while True:
        cells = sized.groupBy(F.expr(f"shiftright(h, {BITS - depth})").alias("cell")).agg(F.sum("n_bytes").alias("b"), F.min("h").alias("least"), F.max("h").alias("most"))
        if depth == BITS or cells.where((F.col("b") > limit_bytes) & (F.col("least") < F.col("most"))).isEmpty():
            break
        depth = min(BITS, depth + GROW)
    tall = cells.withColumn("depth", F.explode(F.sequence(F.lit(0), F.lit(depth)))).withColumn("prefix", F.expr(f"shiftright(cell, {depth} - depth)"))
    sums = tall.groupBy("depth", "prefix").agg(F.sum("b").alias("shard_bytes"), F.min("least").alias("least"), F.max("most").alias("most"))
    fits = sums.where((F.col("shard_bytes") <= limit_bytes) | (F.col("least") == F.col("most"))).select("depth", "prefix", "shard_bytes")
    chosen = tall.select("cell", "depth", "prefix").join(fits, ["depth", "prefix"]).groupBy("cell").agg(F.min(F.struct("depth", "prefix", "shard_bytes")).alias("s"))
    bits = F.when(F.col("s.depth") == 0, F.lit("")).otherwise(F.lpad(F.bin("s.prefix"), F.col("s.depth"), F.lit("0")))
    return chosen.select("cell", F.col("s.depth").alias("depth"), bits.alias("shard"), F.col("s.shard_bytes").alias("shard_bytes")), depth


def _dealt(df: DataFrame, limit_bytes: int) -> DataFrame:
    """Rows (key, n_bytes, and others) with h, shard, page, depth and shard_bytes; key and n_bytes are named so."""
    sized = df.withColumn("h", key_hash(F.col("key")))
    entries, depth = directory(sized.select("h", "n_bytes"), limit_bytes)
    dealt = sized.withColumn("part", F.spark_partition_id()).withColumn("cell", F.expr(f"shiftright(h, {BITS - depth})")).join(entries, "cell")
    fine = dealt.where(F.col("shard_bytes") <= limit_bytes).withColumn("page", F.lit(0).cast("long"))
    # what shares one hash and is too large together: pages within each input partition
    group = Window.partitionBy("h", "part")
    over = (
        dealt.where(F.col("shard_bytes") > limit_bytes)
        .withColumn("widest", F.max("n_bytes").over(group))
        .withColumn("nth", F.row_number().over(group.orderBy("n_bytes")))
        .withColumn("before", F.sum("n_bytes").over(group.orderBy("n_bytes").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n_bytes"))
        .withColumn("slot", F.when(2 * F.col("widest") > limit_bytes, F.col("nth")).otherwise(F.expr(f"before div greatest(1, {limit_bytes} - widest)")))
        .withColumn("page", (F.col("part").cast("long") * F.lit(1 << 32) + F.col("slot") + 1).cast("long"))
    )
    columns = [*df.columns, "shard", "page", "depth", "shard_bytes"]
    return fine.select(*columns).unionByName(over.select(*columns))


def _bytes_of(text_col: str) -> Column:
    return F.coalesce(F.octet_length(F.col(text_col)), F.lit(0)).cast("long").alias("n_bytes")


def shards(df: DataFrame, limit_bytes: int, key_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(key, n_bytes, shard, page, depth, shard_bytes, oversize) for every row; shard is the hash prefix in bits."""
    dealt = _dealt(df.select(F.col(key_col).alias("key"), _bytes_of(text_col)), limit_bytes)
    return dealt.select(F.col("key").alias(key_col), "n_bytes", "shard", "page", "depth", "shard_bytes", (F.col("n_bytes") > limit_bytes).alias("oversize"))


def write_shards(df: DataFrame, limit_bytes: int, path: str, key_col: str = "doc_id", text_col: str = "text") -> None:
    """The rows of df under path, a folder for each shard and page; columns of the names of these two are replaced by them.

    Rows keep the page that they are dealt to, so no page is above the limit (but for a single row that is)."""
    rows = df.select(F.col(key_col).alias("key"), _bytes_of(text_col), F.struct(*df.columns).alias("row"))
    dealt = _dealt(rows, limit_bytes).select(*[F.col("row")[c].alias(c) for c in df.columns if c not in ("shard", "page")], F.concat(F.lit("s"), F.col("shard")).alias("shard"), "page")
    dealt.repartition("shard", "page").write.partitionBy("shard", "page").parquet(path)
