"""Between windows: differences, all windows at once as spans, and replays."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import Threshold, WindowSpec


def window_diff(a: DataFrame, b: DataFrame, key: str = "pattern") -> DataFrame:
    """(pattern, reg_a, reg_b, change): gained, lost, changed or same."""
    x, y = a.select(key, F.col("reg").alias("reg_a")), b.select(key, F.col("reg").alias("reg_b"))
    change = F.when(F.col("reg_a").isNull(), "gained").when(F.col("reg_b").isNull(), "lost").when(F.col("reg_a") != F.col("reg_b"), "changed").otherwise("same")
    return x.join(y, key, "full_outer").withColumn("change", change)


def regular_spans(occ: DataFrame, ws: WindowSpec, lam: int, n_transactions: int, key: str = "item") -> DataFrame:
    """(key, first_base, last_base): runs of window bases, from 0 by the slide, in which the key is regular.

    A gap longer than lam bars exactly the windows that hold more than lam of it, so one pass over each key's
    gaps answers every window; nothing is copied into windows. Needs size > lam."""
    n, s = ws.size, ws.slide
    if n <= lam:
        raise ValueError("spans need a window longer than the threshold")
    top = ws.windows(n_transactions) - 1
    if top < 0:
        return occ.select(key).where("false").select(key, F.lit(0).cast("long").alias("first_base"), F.lit(0).cast("long").alias("last_base"))
    w = Window.partitionBy(key).orderBy("tid")
    far = 4 * (n_transactions + n)
    pairs = occ.select(key, F.lag("tid").over(w).alias("p"), F.col("tid").alias("q"))
    ends = occ.groupBy(key).agg(F.max("tid").alias("p")).select(key, "p", F.lit(far).cast("long").alias("q"))
    wide = pairs.select(key, F.coalesce("p", F.lit(-far).cast("long")).alias("p"), "q").unionByName(ends).where(F.col("q") - F.col("p") > lam)
    # bases in [p - n + lam + 1, q - lam - 1] are barred; as numbers of windows:
    lo = F.greatest(F.ceil((F.col("p") - n + lam + 1) / F.lit(s)), F.lit(0)).cast("long")
    hi = F.least(F.floor((F.col("q") - lam - 1) / F.lit(s)), F.lit(top)).cast("long")
    barred = wide.select(key, lo.alias("lo"), hi.alias("hi")).where("lo <= hi")
    marks = barred.unionByName(occ.select(key).distinct().select(key, F.lit(top + 1).cast("long").alias("lo"), F.lit(top + 1).cast("long").alias("hi")))
    order = Window.partitionBy(key).orderBy("lo", "hi")
    before = F.coalesce(F.max("hi").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(-1))
    free = marks.select(key, (before + 1).alias("a"), (F.col("lo") - 1).alias("b")).where("a <= b")
    return free.select(key, (F.col("a") * s).alias("first_base"), (F.col("b") * s).alias("last_base"))


def replay(tx: DataFrame, ws: WindowSpec, th: Threshold, key: str | None = None, every: int = 1, max_len: int | None = None) -> DataFrame:
    """([key,] win_id, pattern, reg) of every so-manyth window, by one sliding tree for each stream key in one worker.

    A stream's transactions pass once; the tree expires, inserts and mines. tx: ([key,] tid, items) encoded."""
    import pyarrow as pa

    from .trie import WindowPathTree

    lam, n, s = th.resolve(ws.size), ws.size, ws.slide
    rows = tx.select((F.col(key).cast("string") if key else F.lit("all")).alias("stream"), "tid", "items")

    def run(table: pa.Table) -> pa.Table:
        stream = table.column("stream")[0].as_py()
        tree, out, win = WindowPathTree(), [], 0
        for tid, items in sorted(zip(table.column("tid").to_pylist(), table.column("items").to_pylist(), strict=True)):
            tree.insert(tid, items)
            while tid >= win * s + n:
                win += 1
                tree.expire((win - 1) * s)
                if (win - 1) % every == 0:
                    out += [(stream, win, list(p), r) for p, r in tree.mine(n, lam, max_len).items()]
        columns = list(zip(*out, strict=True)) if out else [[]] * 4
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.int64(), pa.list_(pa.int32()), pa.int64()), strict=True)], names=["stream", "win_id", "pattern", "reg"])

    return rows.groupBy("stream").applyInArrow(run, "stream string, win_id long, pattern array<int>, reg long")


def open_gap(occ: DataFrame, probes: DataFrame, key: str = "item") -> DataFrame:
    """(key, probe, last_seen, open_gap): as-of join by a union and one sort, never a product. probes: (key, probe)."""
    both = occ.select(key, F.col("tid").alias("at"), F.col("tid").alias("seen"), F.lit(0).alias("kind")).unionByName(probes.select(key, F.col("probe").alias("at"), F.lit(None).cast("long").alias("seen"), F.lit(1).alias("kind")))
    w = Window.partitionBy(key).orderBy("at", "kind")
    filled = both.withColumn("last_seen", F.last("seen", ignorenulls=True).over(w)).where("kind = 1")
    return filled.select(key, F.col("at").alias("probe"), "last_seen", (F.col("at") - F.coalesce("last_seen", F.lit(0))).alias("open_gap"))
