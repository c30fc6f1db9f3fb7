"""Measures: time by stage, size of the structure, shape of a data set, exactness."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.paths import tree_stats

NODE_BYTES, ID_BYTES = 40, 8


class StageTimer:
    """Seconds of scan, build, update, refresh and mine over windows; total, and mean for each window."""

    def __init__(self):
        self.seconds: dict[str, float] = {}
        self.windows = 0

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began

    @property
    def total(self) -> float:
        return sum(self.seconds.values())

    def per_window(self) -> float:
        return self.total / max(1, self.windows)


def run_noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def tree_memory(paths: DataFrame) -> DataFrame:
    """Modelled bytes of the window's tree, which no threshold changes: nodes and positions."""
    return tree_stats(paths).withColumn("bytes", F.col("nodes") * NODE_BYTES + F.col("ids") * ID_BYTES)


def dataset_profile(tx: DataFrame) -> DataFrame:
    """(n, n_items, max_len, total_len): the mean length is total_len / n."""
    sizes = tx.agg(F.count("*").alias("n"), F.max(F.size("items")).cast("long").alias("max_len"), F.sum(F.size("items")).cast("long").alias("total_len"))
    items = tx.select(F.explode("items").alias("i")).agg(F.count_distinct("i").alias("n_items"))
    return sizes.crossJoin(items).select("n", "n_items", "max_len", "total_len")


def mismatches(a: DataFrame, b: DataFrame) -> int:
    """Patterns on one side only or with another regularity: 0 for an exact engine."""
    x, y = a.select("pattern", "reg"), b.select("pattern", "reg")
    return x.exceptAll(y).count() + y.exceptAll(x).count()
