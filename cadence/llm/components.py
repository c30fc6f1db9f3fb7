"""Connected components of a distributed edge list: alternating large and small stars, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .common import stored


#: Edges that one task works on; each round is then one task without a shuffle.
AT_ONCE = 100_000


def _each(rows: DataFrame, *ways: tuple[str, str]) -> DataFrame:
    """(u, v) of every row, once for each pair of columns: one scan, and rows stay in their partition."""
    pairs = F.array(*[F.struct(F.col(a).alias("u"), F.col(b).alias("v")) for a, b in ways])
    return rows.select(F.explode(pairs).alias("e")).select("e.u", "e.v")


def _least(pairs: DataFrame) -> DataFrame:
    """(u, v, m) with m the least of u and its neighbours in pairs (u, v)."""
    least = pairs.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), F.least("u", "m").alias("m"))
    return pairs.join(least, pairs["u"] == least["w"]).select("u", "v", "m")


def _written(edges: DataFrame) -> tuple[DataFrame, tuple]:
    """The edges in the shared folder, with a sum that tells whether they have changed, taken while they are written."""
    seen = Observation()
    out = stored(edges.observe(seen, F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(20,0)")), F.lit(0)).alias("h")), "stars")
    found = seen.get
    return (out.coalesce(1) if (found.get("n") or 0) <= AT_ONCE else out), (found.get("n"), found.get("h"))


def components(edges: DataFrame) -> DataFrame:
    """(id, component) for every id in edges (a, b), both long; component is the least id that can be reached.

    Rounds grow with the logarithm of the longest path; a round is written to the shared folder, so a lost
    executor costs one round. A hub's edges are split by the join's own skew handling. A list of at most AT_ONCE edges, as
    all become that shrink so far, is worked on in one task; a longer one never is."""
    now, seen = _written(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    before = None
    while seen != before and seen[0]:
        before = seen
        large = _least(_each(now, ("u", "v"), ("v", "u"))).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        small = _least(large)
        now, seen = _written(_each(small, ("v", "m"), ("u", "m")).where("u <> v").distinct())
    return _each(now, ("u", "v"), ("v", "v")).groupBy(F.col("u").alias("id")).agg(F.min("v").alias("component"))
