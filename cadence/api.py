"""Fluent use, a table function for SQL, and SQL functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.gaps import register_sql
from .model import Threshold, WindowSpec
from .operators import mine
from .operators.encode import ItemDictionary
from .sources import adapters


class Cadence:
    """Cadence(spark).from_pairs(df, ["order"], "item").window(5000, 1).max_reg(pct=5).mine(win_id=1)"""

    def __init__(self, spark: SparkSession):
        self.spark, self.tx, self.ws, self.th, self.more = spark, None, None, None, {}

    def from_pairs(self, df: DataFrame, tid_cols: list[str], item_col: str) -> Cadence:
        self.tx = adapters.from_pairs(df, tid_cols, item_col)
        return self

    def from_transactions(self, tx: DataFrame) -> Cadence:
        self.tx = tx
        return self

    def window(self, size: int, slide: int = 1) -> Cadence:
        self.ws = WindowSpec(size, slide)
        return self

    def max_reg(self, value: int | None = None, pct: str | float | None = None) -> Cadence:
        self.th = Threshold(value, pct)
        return self

    def options(self, **more) -> Cadence:
        self.more = more
        return self

    def mine(self, win_id: int = 1, engine: str = "auto") -> DataFrame:
        """(pattern, k, reg, cnt) of one window; without window(), of the whole stream."""
        known = ItemDictionary.fit(self.tx)
        coded = known.encode(self.tx)
        ws = self.ws or WindowSpec(coded.agg(F.max("tid")).first()[0])
        found = mine.mine_window(coded, ws.base(win_id), ws.size, self.th.resolve(ws.size), engine, **self.more)
        return known.decode(found.withColumn("k", F.size("pattern").cast("long"))).select("pattern", "k", "reg", "cnt")


def register(spark: SparkSession) -> None:
    """regularity(tids, base, n), and the table function
    regular_patterns(TABLE(tx) PARTITION BY key ORDER BY (tid), size, slide, max_reg, max_len)."""
    from pyspark.sql.functions import udtf

    register_sql(spark)

    class RegularPatterns:
        def __init__(self):
            self.tree = self.args = None
            self.win = self.tid = 0

        def eval(self, row, size: int, slide: int, max_reg: int, max_len: int):
            from cadence.operators.trie import WindowPathTree

            self.tree = self.tree or WindowPathTree()
            self.tid += 1
            self.tree.insert(self.tid, sorted({str(x) for x in row["items"] if x is not None}))
            while self.tid >= self.win * slide + size:
                self.tree.expire(self.win * slide)
                self.win += 1
                for pattern, reg in sorted(self.tree.mine(size, max_reg, max_len or None).items()):
                    yield self.win, "|".join(pattern), reg

    spark.udtf.register("regular_patterns", udtf(RegularPatterns, returnType="win_id long, pattern string, reg long"))
