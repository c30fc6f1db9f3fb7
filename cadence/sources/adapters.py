"""Readers, writers and adapters that turn tables into numbered transactions (tid, items)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import stored


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: str | Column | None = None) -> DataFrame:
    """A table, pruned to columns and filtered at the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    df = df.where(where) if where is not None else df
    return df.select(*columns) if columns else df


def number_transactions(keys: DataFrame, order: list[str], out: str = "tid", base: int = 0) -> DataFrame:
    """keys with their position in the given order, from base + 1, without a window over all rows.

    Rows are dealt by range and written down with the number of their range, since a range found again
    would have other bounds; then each range is counted and numbered within. Only one count for each
    range meets in one place. Rows of a null in the order are not transactions and go."""
    spark = keys.sparkSession
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = keys.dropna(subset=order).repartitionByRange(n, *order).withColumn("__part", F.spark_partition_id())
    dealt = stored(dealt, "numbered")
    local = dealt.withColumn("__nth", F.row_number().over(Window.partitionBy("__part").orderBy(*order)))
    sizes = dealt.groupBy("__part").agg(F.count("*").alias("__rows"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("__part", F.coalesce(F.sum("__rows").over(before), F.lit(0)).alias("__before"))
    return local.join(F.broadcast(offsets), "__part").select(*keys.columns, (F.col("__before") + F.col("__nth") + base).cast("long").alias(out))


def from_pairs(df: DataFrame, tid_cols: list[str], item_col: str, keep_empty: bool = False) -> DataFrame:
    """Long rows to transactions: one for each value of tid_cols, in their order; repeated items count once.

    Null items are dropped; a transaction left without items is kept only if keep_empty."""
    items = F.array_sort(F.collect_set(item_col))
    grouped = df.groupBy(*tid_cols).agg(items.alias("items"))
    if not keep_empty:
        grouped = grouped.where(F.size("items") > 0)
    return number_transactions(grouped, tid_cols).select("tid", "items")


def occ_from_pairs(df: DataFrame, tid_cols: list[str], item_col: str) -> DataFrame:
    """Distinct (item, tid) rows without lists, for windows too long to gather an item's positions."""
    rows = df.where(F.col(item_col).isNotNull()).select(*tid_cols, F.col(item_col).alias("item")).distinct()
    numbered = number_transactions(rows.select(*tid_cols).distinct(), tid_cols)
    return rows.join(numbered, tid_cols).select("item", "tid")


def from_events(events: DataFrame, bucket: str = "hour", item: str = "user_id", ts: str = "ts") -> DataFrame:
    """One transaction for each time bucket that has events."""
    return from_pairs(events.select(F.date_trunc(bucket, ts).alias("__t"), F.col(item).alias("__i")), ["__t"], "__i")


def tokens(text: Column) -> Column:
    """Lower-cased runs of letters."""
    return F.regexp_extract_all(F.lower(text), F.lit(r"(\p{L}+)"), 1)


def from_text(df: DataFrame, ids: list[str], text: str = "text", stop: list[str] | None = None, max_items: int | None = None) -> DataFrame:
    """One transaction for each text: its distinct words."""
    words = F.array_sort(F.array_distinct(tokens(F.col(text))))
    if stop:
        words = F.array_except(words, F.array(*[F.lit(s) for s in stop]))
    rows = df.select(*ids, words.alias("items")).where(F.size("items") > 0)
    if max_items:
        rows = rows.where(F.size("items") <= max_items)
    return number_transactions(rows, ids).select("tid", "items")


def read_baskets(spark: SparkSession, path: str) -> DataFrame:
    """Lines of items separated by spaces, one transaction a line, in the order of file and line."""
    lines = spark.read.text(path).select("value", F.col("_metadata.file_path").alias("f"), F.monotonically_increasing_id().alias("i"))
    items = F.array_sort(F.array_distinct(F.filter(F.split(F.trim("value"), r"\s+"), lambda w: w != "")))
    return number_transactions(lines.select("f", "i", items.alias("items")), ["f", "i"]).select("tid", "items")


def write_baskets(tx: DataFrame, path: str) -> None:
    """Transactions as lines, in order of tid across the files."""
    tx.repartitionByRange("tid").sortWithinPartitions("tid").select(F.array_join(F.transform("items", lambda x: x.cast("string")), " ")).write.text(path)


def write_patterns(patterns: DataFrame, path: str) -> None:
    """A table with one partition for each window."""
    patterns.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("win_id").parquet(path)


def save_paths(paths: DataFrame, folder: str, version: int, base: int, n: int) -> None:
    """A versioned snapshot; the small state row is written last, so a version is whole or absent."""
    paths.write.mode("overwrite").parquet(f"{folder}/v={version}/paths")
    paths.sparkSession.createDataFrame([(version, base, n)], "version long, base long, n long").coalesce(1).write.mode("overwrite").parquet(f"{folder}/v={version}/state")


def load_paths(spark: SparkSession, folder: str, version: int) -> tuple[DataFrame, int, int]:
    state = spark.read.parquet(f"{folder}/v={version}/state").first()
    return spark.read.parquet(f"{folder}/v={version}/paths"), state["base"], state["n"]
