"""The experiment workloads on the given tables, and their sweeps."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import adapters as A


def _baskets(spark, sf, item):
    pairs = A.load(spark, sf, "lineitem", ["l_orderkey", "l_partkey"])
    if item != "l_partkey":
        part = A.load(spark, sf, "part", ["p_partkey", item])
        pairs = pairs.join(part, pairs["l_partkey"] == part["p_partkey"])  # Spark broadcasts it if its size allows
    return pairs.select("l_orderkey", F.col(item).alias("item")), ["l_orderkey"]


def _dates(spark, sf):
    pairs, _ = _baskets(spark, sf, "p_brand")
    orders = A.load(spark, sf, "orders", ["o_orderkey", "o_orderdate"])
    return pairs.join(orders, pairs["l_orderkey"] == orders["o_orderkey"]).select("o_orderdate", "item"), ["o_orderdate"]


def _events(spark, sf, bucket, item):
    e = A.load(spark, sf, "events", ["ts", item])
    return e.select(F.date_trunc(bucket, "ts").alias("t"), F.col(item).alias("item")), ["t"]


def _words(spark, sf, table, ids):
    d = A.load(spark, sf, table, [*ids, "text"])
    return d.select(*ids, F.explode(F.array_distinct(A.tokens(F.col("text")))).alias("item")), ids


@dataclass(frozen=True)
class Workload:
    """Long rows with the columns that order transactions; what it stands for."""

    name: str
    stands_for: str

    def pairs(self, spark: SparkSession, sf: str) -> tuple[DataFrame, list[str]]:
        return {
            "brand": lambda: _baskets(spark, sf, "p_brand"), "part": lambda: _baskets(spark, sf, "l_partkey"), "type": lambda: _baskets(spark, sf, "p_type"),
            "user": lambda: _events(spark, sf, "hour", "user_id"), "event": lambda: _events(spark, sf, "minute", "event_type"),
            "word": lambda: _words(spark, sf, "documents", ["doc_id"]), "turn": lambda: _words(spark, sf, "conversations", ["conv_id", "turn"]), "date": lambda: _dates(spark, sf),
        }[self.name]()

    def occ(self, spark: SparkSession, sf: str) -> DataFrame:
        return A.occ_from_pairs(*self.pairs(spark, sf), "item")

    def tx(self, spark: SparkSession, sf: str) -> DataFrame:
        return A.from_pairs(*self.pairs(spark, sf), "item")


WORKLOADS = {n: Workload(n, s) for n, s in (("brand", "point of sale"), ("part", "point of sale, many items"), ("type", "point of sale, dense"), ("user", "click stream"), ("event", "click stream, few items"), ("word", "click stream, long tail"), ("turn", "click stream, long tail"), ("date", "synthetic baskets"))}
#: Window sizes in percent of the stream, and thresholds in percent of the window, of the sweeps.
WINDOW_SWEEP = {"brand": (20, 40, 60, 80), "user": (10, 30, 50, 70, 90), "date": (30, 50, 70, 90)}
THRESHOLD_SWEEP = {"type": ("0.5", "1", "2", "5"), "brand": ("0.5", "1", "2", "5"), "user": ("5", "10", "20"), "event": ("0.5", "5", "20", "50"), "date": ("0.5",)}
FIXED_THRESHOLD = {"brand": "5", "user": "20", "date": "0.5"}
