"""Baselines: the static tree that scans every window twice, support-only mining, rebuilding each window."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import PATTERNS, Threshold, WindowSpec
from ..sources.shared import stored
from .mine import MAX_PATTERNS, _batch, _measures, _singletons, mine_paths, projected
from .paths import build_paths
from .paths import window_of
from .trie import WindowPathTree, grow, max_gap


def two_scan(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = MAX_PATTERNS) -> DataFrame:
    """Scan one finds the regular items, which must be known before the tree is built; scan two builds it of these only, and it is mined.

    So a tree serves one threshold and one window. The two scans are all that reads the transactions."""
    regular = stored(_singletons(tx, lam, base, n), "two-scan")
    codes = [r["item"] for r in regular.select("item").collect()]
    kept = tx.withColumn("items", F.array_intersect("items", F.array(*[F.lit(i) for i in sorted(codes)]).cast("array<int>")))
    return mine_paths(build_paths(kept), lam, base, n, max_len, max_patterns, single=regular)


IN_WORKER = 100_000  # positions of a window that one worker builds and mines


def all_windows(tx: DataFrame, ws: WindowSpec, th: Threshold, n_transactions: int, engine=two_scan, every: int = 1, max_len: int | None = None) -> DataFrame | None:
    """(pattern, reg, cnt, sum_sq, win_id) of every so-manyth window, each from nothing: what sliding saves.

    Windows of up to IN_WORKER positions are dealt to workers, in one pass however many there are; longer ones are mined one by one."""
    lam, out, many = th.resolve(ws.size), None, ws.windows(n_transactions)
    if many and ws.size <= IN_WORKER and engine in (two_scan, projected):
        return _dealt(tx, ws, lam, many, engine is two_scan, every, max_len)
    for w in range(1, many + 1, every):
        base = ws.base(w)
        found = engine(window_of(tx, base, ws.size), lam, base, ws.size, max_len=max_len).withColumn("win_id", F.lit(w).cast("long"))
        out = found if out is None else out.unionByName(found)
    return out


def _dealt(tx: DataFrame, ws: WindowSpec, lam: int, many: int, scan_first: bool, every: int, max_len: int | None) -> DataFrame:
    """Every window's transactions meet in a worker; with scan_first, the regular items are found first and the tree is built of these."""
    n, s = ws.size, ws.slide
    first, last = F.greatest(F.ceil((F.col("tid") - n) / F.lit(s)), F.lit(0)).cast("long"), F.least(F.floor((F.col("tid") - 1) / F.lit(s)), F.lit(many - 1)).cast("long")
    rows = tx.select("tid", "items", first.alias("lo"), last.alias("hi")).where("lo <= hi").select("tid", "items", F.explode(F.sequence("lo", "hi")).alias("j")).where(F.col("j") % every == 0)

    def run(table: pa.Table) -> pa.Table:
        win = table.column("win_id")[0].as_py()
        base = (win - 1) * s
        held = sorted(zip(table.column("tid").to_pylist(), table.column("items").to_pylist(), strict=True))
        if scan_first:
            seen: dict = {}
            for t, items in held:
                for i in items:
                    seen.setdefault(i, []).append(t)
            keep = {i for i, t in seen.items() if max_gap(t, base, base + n) <= lam}
            held = [(t, [i for i in items if i in keep]) for t, items in held]
        tree = WindowPathTree(base)
        for t, items in held:
            tree.insert(t, items)
        found = [(p, *_measures(sorted(t), base, base + n)) for p, t in grow(tree.rows(), (), lam, base, base + n, max_len, [MAX_PATTERNS])]
        return pa.Table.from_batches([_batch(found)]).append_column("win_id", pa.array([win] * len(found), pa.int64()))

    return rows.select((F.col("j") + 1).alias("win_id"), "tid", "items").groupBy("win_id").applyInArrow(run, T.StructType([*PATTERNS.fields, T.StructField("win_id", T.LongType())]))


def rebuild_all_windows(tx: DataFrame, ws: WindowSpec, th: Threshold, n_transactions: int, every: int = 1, max_len: int | None = None) -> DataFrame:
    """Our own structure without the slide."""
    return all_windows(tx, ws, th, n_transactions, projected, every, max_len)


def frequent_patterns(tx: DataFrame, min_support: int, max_len: int | None = None) -> DataFrame:
    """(pattern, cnt) by support alone. Equal transactions are one row with their number, and so are equal rests behind a pattern: no list of positions is made."""
    rows = tx.where(F.size("items") > 0).groupBy(F.col("items").alias("rest")).agg(F.count("*").alias("c"))
    level, out, k = rows.select(F.array().cast(dict(tx.dtypes)["items"]).alias("pattern"), "rest", "c"), None, 1
    while True:
        grown = level.select("pattern", "rest", "c", F.posexplode("rest").alias("__pos", "item"))
        grown = grown.select(F.concat("pattern", F.array("item")).alias("pattern"), F.expr("slice(rest, __pos + 2, size(rest))").alias("rest"), "c")
        grown = stored(grown.groupBy("pattern", "rest").agg(F.sum("c").alias("c")), "frequent-rests")
        good = stored(grown.groupBy("pattern").agg(F.sum("c").alias("cnt")).where(F.col("cnt") >= min_support), "frequent")
        out = good if out is None else out.unionByName(good)
        if k == max_len or good.isEmpty():
            return out
        level, k = grown.where(F.size("rest") > 0).join(good.select("pattern"), "pattern", "left_semi"), k + 1


def fp_growth(tx: DataFrame, min_support: float) -> DataFrame:
    """The same by Spark's own library."""
    from pyspark.ml.fpm import FPGrowth

    return FPGrowth(itemsCol="items", minSupport=min_support).fit(tx.where(F.size("items") > 0)).freqItemsets
