"""Item regularity of a window: from the end rows' positions, or merged from summaries of ranges of positions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.gaps import regularity, sum_sq_gap

DEC = "decimal(38,0)"


def occ_rows(paths: DataFrame) -> DataFrame:
    return paths.select(F.explode("path").alias("item"), "tids").select("item", F.explode("tids").alias("tid"))


def refresh(paths: DataFrame, base: int, n: int) -> DataFrame:
    """(item, reg, cnt, first, last, sum_sq), following each end row once for all its positions."""
    lists = paths.select(F.explode("path").alias("item"), "tids").groupBy("item").agg(F.array_sort(F.flatten(F.collect_list("tids"))).alias("tids"))
    return lists.select("item", regularity("tids", base, n).alias("reg"), F.size("tids").cast("long").alias("cnt"), F.element_at("tids", 1).alias("first"), F.element_at("tids", -1).alias("last"), sum_sq_gap("tids", base, n).alias("sum_sq"))


def summaries(occ: DataFrame, keys: list[str], base: int, shard: int) -> DataFrame:
    """(keys, shard, first, last, max_gap, cnt, sum_sq): one small row for each key and range of positions."""
    rows = occ.withColumn("shard", F.expr(f"(tid - {base} - 1) div {shard}"))
    w = Window.partitionBy(*keys, "shard").orderBy("tid")
    gap = F.col("tid") - F.lag("tid").over(w)
    return rows.withColumn("gap", gap).groupBy(*keys, "shard").agg(F.min("tid").alias("first"), F.max("tid").alias("last"), F.coalesce(F.max("gap"), F.lit(0)).cast("long").alias("max_gap"), F.count("*").alias("cnt"), F.coalesce(F.sum((F.col("gap") * F.col("gap")).cast(DEC)), F.lit(0)).cast(DEC).alias("sum_sq"))


def stitch(sums: DataFrame, keys: list[str], base: int, n: int) -> DataFrame:
    """(keys, reg, cnt, first, last, sum_sq) from summaries: only ranges of one key meet, in their order."""
    w = Window.partitionBy(*keys).orderBy("shard")
    seam = F.col("first") - F.lag("last", 1, base).over(w)
    rows = sums.withColumn("seam", seam).groupBy(*keys).agg(F.max(F.greatest("max_gap", "seam")).alias("m"), F.sum("cnt").cast("long").alias("cnt"), F.min("first").alias("first"), F.max("last").alias("last"), F.sum((F.col("sum_sq") + (F.col("seam") * F.col("seam")).cast(DEC)).cast(DEC)).alias("q"))
    close = F.lit(base + n).cast("long") - F.col("last")
    return rows.select(*keys, F.greatest("m", close).alias("reg"), "cnt", "first", "last", (F.col("q") + (close * close).cast(DEC)).cast(DEC).alias("sum_sq"))


def refresh_merge(occ: DataFrame, base: int, n: int, shard: int, keys: tuple[str, ...] = ("item",)) -> DataFrame:
    """As refresh, for windows of any length: no list of positions is made. occ: (item, tid)."""
    return stitch(summaries(occ, list(keys), base, shard), list(keys), base, n)


def whole_items(tx: DataFrame, lam: int, base: int, n: int) -> DataFrame:
    """(item): those that no range of lam positions lacks, of the ranges with a position of the window behind them."""
    rows = tx.where((F.col("tid") > base) & (F.col("tid") <= base + n)).select("tid", F.explode("items").alias("item"))
    ranges = rows.select("item", F.expr(f"(tid - {base} - 1) div {lam}").alias("r")).distinct()
    whole = (n - 1) // lam  # a range that ends with the window may be empty: the distance to the end is lam then
    if not whole:
        return rows.select("item").distinct()
    return ranges.where(F.col("r") < whole).groupBy("item").agg(F.count("*").alias("c")).where(F.col("c") == whole).select("item")


def without_holes(tx: DataFrame, lam: int, base: int, n: int) -> DataFrame:
    """(tid, items) of the window's transactions with only the items that no range of lam positions lacks: the others have a gap of
    more than lam and are in no regular pattern. A transaction left without items goes; positions stay as they are.

    One count of (item, range), small where positions lie together, so that the long tail of items leaves before anything is coded."""
    rows = tx.where((F.col("tid") > base) & (F.col("tid") <= base + n)).select("tid", F.explode("items").alias("item"))
    return rows.join(whole_items(tx, lam, base, n), "item", "left_semi").groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))
