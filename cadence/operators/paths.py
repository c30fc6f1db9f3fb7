"""The window as end rows (path, tids): every distinct transaction with its positions. Inner nodes are the proper prefixes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def build_paths(tx: DataFrame) -> DataFrame:
    """One pass: equal transactions share a row. tx: (tid, items) in canonical order; empty ones only take a position."""
    return tx.where(F.size("items") > 0).groupBy(F.col("items").alias("path")).agg(F.array_sort(F.collect_list("tid")).alias("tids"))


def window_of(tx: DataFrame, base: int, n: int) -> DataFrame:
    """The window's transactions: a filter that reaches the scan."""
    return tx.where((F.col("tid") > base) & (F.col("tid") <= base + n))


def expire_paths(paths: DataFrame, base: int) -> DataFrame:
    """Positions up to base leave; rows left without any go, and with them their childless ancestors."""
    return paths.withColumn("tids", F.filter("tids", lambda t: t > base)).where(F.size("tids") > 0)


def append_paths(paths: DataFrame, new_tx: DataFrame) -> DataFrame:
    """New transactions join rows of equal paths."""
    both = paths.unionByName(build_paths(new_tx))
    return both.groupBy("path").agg(F.array_sort(F.flatten(F.collect_list("tids"))).alias("tids"))


def slide(paths: DataFrame, new_tx: DataFrame, new_base: int) -> DataFrame:
    return append_paths(expire_paths(paths, new_base), new_tx)


def restore(paths: DataFrame) -> DataFrame:
    """Every transaction again."""
    return paths.select(F.explode("tids").alias("tid"), F.col("path").alias("items"))


def node_table(paths: DataFrame) -> DataFrame:
    """(prefix, is_end, tids) of every node below the root."""
    prefixes = paths.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda k: F.slice("path", F.lit(1), k))).alias("prefix")).distinct()
    ends = paths.select(F.col("path").alias("prefix"), "tids")
    return prefixes.join(ends, "prefix", "left").select("prefix", F.col("tids").isNotNull().alias("is_end"), "tids")


def conditional_base(paths: DataFrame, regular_items: DataFrame) -> DataFrame:
    """(item, path, tids): for every regular item, its prefixes of regular items with their positions, all at once.

    regular_items: (item). Irregular items leave before anything is multiplied."""
    rows = paths.select("path", "tids", F.posexplode("path").alias("__pos", "item"))  # end rows have distinct paths
    kept = rows.join(regular_items.select("item"), "item", "left_semi")
    lists = kept.groupBy(F.col("path").alias("__whole")).agg(F.transform(F.array_sort(F.collect_list(F.struct("__pos", "item"))), lambda x: x["item"]).alias("path"), F.first("tids").alias("tids"))
    lists = lists.groupBy("path").agg(F.array_sort(F.flatten(F.collect_list("tids"))).alias("tids"))
    cut = lists.select(F.posexplode("path").alias("pos", "item"), "path", "tids").select("item", F.expr("slice(path, 1, pos)").alias("path"), "tids")
    return cut.groupBy("item", "path").agg(F.array_sort(F.flatten(F.collect_list("tids"))).alias("tids"))


def conditional_gauges(bases: DataFrame, base: int, n: int) -> DataFrame:
    """(item, other, reg, cnt): regularity of each other item together with the base's item."""
    from ..functions.gaps import regularity

    lists = bases.select("item", F.explode("path").alias("other"), "tids").groupBy("item", "other").agg(F.array_sort(F.flatten(F.collect_list("tids"))).alias("tids"))
    return lists.select("item", "other", regularity("tids", base, n).alias("reg"), F.size("tids").cast("long").alias("cnt"))


def prune(bases: DataFrame, gauges: DataFrame, lam: int) -> DataFrame:
    """Conditional trees: irregular items leave the paths, and positions move to what is left of them."""
    good = gauges.where(F.col("reg") <= lam).groupBy("item").agg(F.collect_set("other").alias("good"))
    kept = bases.join(good, "item").select("item", F.array_intersect("path", "good").alias("path"), "tids").where(F.size("path") > 0)
    return kept.groupBy("item", "path").agg(F.array_sort(F.flatten(F.collect_list("tids"))).alias("tids"))


def lift_level(paths: DataFrame, item) -> DataFrame:
    """Positions of end rows whose last item is `item` move one step up."""
    up = F.when(F.element_at("path", -1) == F.lit(item), F.expr("slice(path, 1, size(path) - 1)")).otherwise(F.col("path"))
    return paths.withColumn("path", up).where(F.size("path") > 0).groupBy("path").agg(F.array_sort(F.flatten(F.collect_list("tids"))).alias("tids"))


def tree_stats(paths: DataFrame) -> DataFrame:
    """One row: end rows, nodes, positions, items over all transactions (the bound on nodes), distinct items."""
    ends = paths.agg(F.count("*").alias("end_rows"), F.sum(F.size("tids")).alias("ids"), F.sum(F.size("path") * F.size("tids")).alias("bound"))
    nodes = node_table(paths).agg(F.count("*").alias("nodes"))
    items = paths.select(F.explode("path").alias("i")).agg(F.count_distinct("i").alias("items"))
    return ends.crossJoin(nodes).crossJoin(items).select(*[F.col(c).cast("long") for c in ("end_rows", "nodes", "ids", "bound", "items")])
