"""Column functions over sorted positions: gaps, regularity, mean and variance of gaps."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def _col(x) -> Column:
    return x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(x)


def gaps(tids, base, n) -> Column:
    """Distances between neighbours, from the window's virtual start and to its end: one more than positions."""
    t, start = _col(tids), _col(base).cast("long")
    return F.zip_with(F.concat(t, F.array(start + _col(n))), F.concat(F.array(start), t), lambda a, b: a - b)


def regularity(tids, base, n) -> Column:
    return F.array_max(gaps(tids, base, n))


def is_regular(reg, lam: int) -> Column:
    return _col(reg) <= lam


def sum_sq_gap(tids, base, n) -> Column:
    return F.aggregate(gaps(tids, base, n), F.lit(0).cast("decimal(38,0)"), lambda s, g: (s + (g * g).cast("decimal(38,0)")).cast("decimal(38,0)"))


def mean_gap(cnt, n) -> Column:
    """Gaps add up to n, so the mean needs the number of positions only."""
    return _col(n).cast("double") / (_col(cnt) + 1)


def var_gap(cnt, sum_sq, n) -> Column:
    """Population variance of the gaps, from whole sums."""
    m = _col(cnt) + 1
    return _col(sum_sq).cast("double") / m - F.pow(_col(n).cast("double") / m, F.lit(2))


def support_floor(lam: int, n: int) -> int:
    """A regular pattern has at least so many positions."""
    return -(-n // lam) - 1


def pattern_str(items) -> Column:
    return F.array_join(F.transform(_col(items), lambda x: x.cast("string")), "|")


def is_subpattern(small, large) -> Column:
    return F.size(F.array_except(_col(small), _col(large))) == 0


def occurrences(tx: DataFrame, pattern: list) -> DataFrame:
    """Transactions that hold all items of the pattern."""
    return tx.where(F.size(F.array_except(F.array(*[F.lit(x) for x in pattern]), "items")) == 0).select("tid")


def gap_rows(occ: DataFrame, keys: list[str], base: int, n: int) -> DataFrame:
    """(keys, tid, gap): one row for each gap; the closing gap has the window's end as its tid."""
    w = Window.partitionBy(*keys).orderBy("tid")
    inner = occ.select(*keys, "tid", (F.col("tid") - F.lag("tid", 1, base).over(w)).alias("gap"))
    last = occ.groupBy(*keys).agg(F.max("tid").alias("last"))
    return inner.unionByName(last.select(*keys, F.lit(base + n).cast("long").alias("tid"), (F.lit(base + n) - F.col("last")).alias("gap")))


def register_sql(spark: SparkSession) -> None:
    """regularity(tids, base, n) for SQL users, as an expression that the optimizer sees through."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION regularity(tids ARRAY<BIGINT>, base BIGINT, n BIGINT) RETURNS BIGINT "
        "RETURN array_max(zip_with(concat(tids, array(base + n)), concat(array(base), tids), (a, b) -> a - b))"
    )
