"""Engines for all regular patterns of one window. All return (pattern, reg, cnt, sum_sq) with patterns of codes.

projected   end rows built in one pass, then mined as `mine_paths` does
vertical    level by level in SQL operators, lists of positions in a block joined on a shared prefix
stitched    ranges of positions mined apart, patterns that every range reports, stitched at the seams
levelwise   ranges again, but each level's candidates come from the patterns that are regular in the whole window
itemwise    every task reads all transactions, written once, and finds the patterns that end in its items
local       one in-memory tree
enumerate   every subset, for tests
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PATTERNS, TooManyPatterns
from ..sources.shared import stored
from .gauges import occ_rows, refresh_merge, stitch
from .itemwise import PLACES, count_itemwise, itemwise
from .paths import build_paths, conditional_base, window_of
from .trie import count_grown, grow

MAX_PATTERNS = 5_000_000
TOLD_PLACES, LONG = 8_000_000, 32  # items on transactions that are told to all executors (64 MB), if transactions have so many on average
BLOCK = 1 << 16  # positions of the window that a row of `vertical` covers
HOT_POSITIONS = 4_000_000  # items on paths times positions of a base, beyond which it is split by a second item
CANDIDATES = 2_000_000  # of one level that are told to all executors; beyond it the level is refused, not cut
_ARROW = pa.schema([("pattern", pa.list_(pa.int32())), ("reg", pa.int64()), ("cnt", pa.int64()), ("sum_sq", pa.decimal128(38, 0))])


def _measures(tids: list[int], base: int, end: int) -> tuple[int, int, int]:
    best = q = 0
    before = base
    for t in [*tids, end]:
        g = t - before
        before, best, q = t, max(best, g), q + g * g
    return best, len(tids), q


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    from decimal import Decimal

    pattern, reg, cnt, q = zip(*rows, strict=True) if rows else ((), (), (), ())
    return pa.RecordBatch.from_arrays([pa.array(pattern, pa.list_(pa.int32())), pa.array(reg, pa.int64()), pa.array(cnt, pa.int64()), pa.array([Decimal(x) for x in q], pa.decimal128(38, 0))], schema=_ARROW)


def _singletons(tx: DataFrame, lam: int, base: int, n: int) -> DataFrame:
    occ = tx.select(F.explode("items").alias("item"), "tid")
    return refresh_merge(occ, base, n, max(1, n // 256)).where(F.col("reg") <= lam)


def projected(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = MAX_PATTERNS, hot: int = HOT_POSITIONS) -> DataFrame:
    """One pass over the transactions builds the end rows; all else is done on these."""
    return mine_paths(build_paths(tx), lam, base, n, max_len, max_patterns, hot)


def mine_paths(paths: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = MAX_PATTERNS, hot: int = HOT_POSITIONS, single: DataFrame | None = None) -> DataFrame:
    """All regular patterns from the maintained end rows: no transaction is restored or read again, and any threshold will do.

    Conditional bases of every item at once, each mined in a worker; a base of more than `hot` places is split by a second
    item, whose regularity is taken from summaries, so no worker gets the whole of it. single: regular items, if they are known."""
    if single is None:
        single = refresh_merge(occ_rows(paths), base, n, max(1, n // 256)).where(F.col("reg") <= lam)
    ones = single.select(F.array("item").alias("pattern"), "reg", "cnt", "sum_sq")
    if max_len == 1:
        return ones
    bases = conditional_base(paths, single).where(F.size("path") > 0)

    def miner(depth: int):
        def run(table: pa.Table) -> pa.Table:
            suffix = tuple(table.column(k)[0].as_py() for k in range(depth))[::-1]
            rows = [(tuple(p), t) for p, t in zip(table.column("path").to_pylist(), table.column("tids").to_pylist(), strict=True)]
            room, out = [max_patterns], []
            for pattern, tids in grow(rows, suffix, lam, base, base + n, max_len, room):
                out.append((pattern, *_measures(sorted(tids), base, base + n)))
            return pa.Table.from_batches([_batch(out)])

        return run

    load = bases.groupBy(F.col("item").alias("__item")).agg(F.sum(F.size("path").cast("long") * F.size("tids")).alias("__load"))
    sized = bases.join(load, F.col("item") == F.col("__item")).select("item", "path", "tids", "__load")
    cool = sized.where(F.col("__load") <= hot).select("item", "path", "tids").groupBy("item").applyInArrow(miner(1), PATTERNS)
    heated = sized.where(F.col("__load") > hot).select("item", "path", "tids")
    places = heated.select("item", F.explode("path").alias("other"), "tids").select("item", "other", F.explode("tids").alias("tid"))
    pairs = refresh_merge(places, base, n, max(1, n // 256), ("item", "other")).where(F.col("reg") <= lam)
    out = ones.unionByName(cool).unionByName(pairs.select(F.array("other", "item").alias("pattern"), "reg", "cnt", "sum_sq"))
    if max_len == 2:
        return out
    cut = heated.select("item", "tids", "path", F.posexplode("path").alias("__pos", "other")).select("item", "other", F.expr("slice(path, 1, __pos)").alias("path"), "tids")
    second = cut.where(F.size("path") > 0).join(pairs.select("item", "other"), ["item", "other"], "left_semi").select("item", "other", "path", "tids")
    return out.unionByName(second.groupBy("item", "other").applyInArrow(miner(2), PATTERNS))


def count_patterns(tx: DataFrame, lam: int, base: int, n: int, hot: int = HOT_POSITIONS, places: int = PLACES) -> DataFrame:
    """(k, patterns): the number of regular patterns by length; patterns are counted, not made.

    They are counted item by item, which writes the window once. If it has more than `places` items on transactions, they are
    counted of the end rows' conditional bases, which hold the square of a transaction's length; and if a base has more than `hot`
    places, `mine_paths` splits it, and what it finds is counted."""
    counted = count_itemwise(tx, lam, base, n, places)
    if counted is not None:
        return counted
    held = stored(build_paths(tx), "counted-paths")
    single = stored(refresh_merge(occ_rows(held), base, n, max(1, n // 256)).where(F.col("reg") <= lam), "counted-items")
    bases = stored(conditional_base(held, single.select("item")).where(F.size("path") > 0), "counted-bases")
    load = bases.groupBy("item").agg(F.sum(F.size("path").cast("long") * F.size("tids")).alias("l")).agg(F.max("l")).first()[0] or 0
    if load > hot:
        found = mine_paths(held, lam, base, n, single=single)
        return found.groupBy(F.size("pattern").cast("long").alias("k")).agg(F.count("*").alias("patterns"))

    def run(table: pa.Table) -> pa.Table:
        counts: dict[int, int] = {}
        count_grown([(tuple(p), t) for p, t in zip(table.column("path").to_pylist(), table.column("tids").to_pylist(), strict=True)], 1, lam, base, base + n, counts)
        return pa.table({"k": pa.array(list(counts), pa.int64()), "patterns": pa.array(list(counts.values()), pa.int64())})

    more = bases.groupBy("item").applyInArrow(run, "k long, patterns long")
    ones = single.select(F.lit(1).cast("long").alias("k"), F.lit(1).cast("long").alias("patterns"))
    return ones.unionByName(more).groupBy("k").agg(F.sum("patterns").alias("patterns"))


def count_pairs(tx: DataFrame, lam: int, base: int, n: int, places: int = TOLD_PLACES) -> DataFrame:
    """(k, patterns): the numbers of regular items and of regular pairs.

    Of long transactions, conditional bases hold the square of their length. So where the regular items of the window have at most
    `places` places, these are told to all executors once and each item is paired with those before it; else the bases are made."""
    import numpy as np

    spark = tx.sparkSession
    occ = tx.select(F.explode("items").alias("item"), "tid")
    single = stored(refresh_merge(occ, base, n, max(1, n // 256)).where(F.col("reg") <= lam), "paired-items")
    kept = stored(occ.join(single.select("item"), "item", "left_semi").groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items")), "paired-tx")
    rows, all_places = kept.agg(F.count("*"), F.coalesce(F.sum(F.size("items")), F.lit(0))).first()
    if all_places > places or all_places < LONG * rows or not rows:
        found = mine_paths(build_paths(kept), lam, base, n, 2, single=single)
        return found.groupBy(F.size("pattern").cast("long").alias("k")).agg(F.count("*").alias("patterns"))
    held = kept.toArrow().combine_chunks()
    by = np.argsort(held.column("tid").to_numpy())
    held = held.take(pa.array(by)).combine_chunks()
    tids, lists = held.column("tid").to_numpy(), held.column("items").combine_chunks()
    edge = np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy())])
    items, flat = np.unique(lists.flatten().to_numpy(), return_inverse=True)
    flat = flat.astype(np.int32)
    where = np.argsort(flat, kind="stable").astype(np.int32)
    begin = np.searchsorted(flat[where], np.arange(len(items) + 1))
    shared = spark.sparkContext.broadcast((tids, edge, flat, where, begin))

    def run(batches):
        tids, edge, flat, where, begin = shared.value
        for batch in batches:
            good = 0
            for x in (len(begin) - 2 - batch.column(0).to_numpy()).tolist():
                at = where[begin[x] : begin[x + 1]]
                last, best = np.full(x, base, np.int64), np.zeros(x, np.int64)
                for r, stop in zip((np.searchsorted(edge, at, "right") - 1).tolist(), at.tolist(), strict=True):
                    others = flat[edge[r] : stop]
                    best[others] = np.maximum(best[others], tids[r] - last[others])
                    last[others] = tids[r]
                good += int((np.maximum(best, base + n - last) <= lam).sum())
            yield pa.RecordBatch.from_arrays([pa.array([good])], names=["patterns"])

    tasks = max(1, min(len(items), 16 * spark.sparkContext.defaultParallelism))
    pairs = spark.range(0, len(items), 1, tasks).mapInArrow(run, "patterns long").select(F.lit(2).cast("long").alias("k"), "patterns")
    ones = single.select(F.lit(1).cast("long").alias("k"), F.lit(1).cast("long").alias("patterns"))
    return ones.unionByName(pairs).groupBy("k").agg(F.sum("patterns").alias("patterns")).where("patterns > 0")


def vertical(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = MAX_PATTERNS, block: int = BLOCK) -> DataFrame:
    """Patterns of a level that share all but their last item are joined block by block of positions, and their positions intersected.

    A row has a pattern's positions in one block, so no row grows with the window; the blocks' summaries decide."""
    occ = tx.select(F.explode("items").alias("item"), F.expr(f"(tid - {base} - 1) div {block}").alias("block"), F.expr(f"cast((tid - {base} - 1) % {block} AS int)").alias("at"))
    rows = occ.groupBy("item", "block").agg(F.array_sort(F.collect_list("at")).alias("at")).select(F.array("item").alias("pattern"), "block", "at")
    out, k = None, 1
    while True:
        rows = stored(rows, "vertical-rows")
        level = stored(stitch(_block_sums(rows, base, block), ["pattern"], base, n).where(F.col("reg") <= lam).select("pattern", "reg", "cnt", "sum_sq"), "vertical-found")
        count = level.count()
        if count > max_patterns:
            raise TooManyPatterns(f"{count} patterns of {k} items")
        out = level if out is None else out.unionByName(level)
        if not count or k == max_len:
            return out
        kept = rows.join(level.select("pattern"), "pattern", "left_semi")
        a = kept.select(F.expr("slice(pattern, 1, size(pattern) - 1)").alias("head"), "block", F.element_at("pattern", -1).alias("x"), F.col("at").alias("s"))
        b = a.select("head", "block", F.col("x").alias("y"), F.col("s").alias("t"))
        rows = a.join(b, ["head", "block"]).where("x < y").select(F.concat("head", F.array("x", "y")).alias("pattern"), "block", F.array_intersect("s", "t").alias("at")).where(F.size("at") > 0)
        k += 1


def _block_sums(rows: DataFrame, base: int, block: int) -> DataFrame:
    """Summaries for `stitch` of (pattern, block, at), positions `at` sorted and counted from the block's begin."""
    gaps = F.zip_with(F.expr("slice(at, 2, size(at) - 1)"), F.expr("slice(at, 1, size(at) - 1)"), lambda y, x: (y - x).cast("long"))
    start = F.col("block") * block + base + 1
    return rows.select("pattern", F.col("block").alias("shard"), (start + F.element_at("at", 1)).alias("first"), (start + F.element_at("at", -1)).alias("last"), F.size("at").cast("long").alias("cnt"), gaps.alias("gaps")).select(
        "pattern", "shard", "first", "last", F.coalesce(F.array_max("gaps"), F.lit(0).cast("long")).alias("max_gap"), "cnt", F.aggregate("gaps", F.lit(0).cast("long"), lambda s, g: s + g * g).cast("decimal(38,0)").alias("sum_sq"))


def local(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = MAX_PATTERNS) -> DataFrame:
    """The whole window in one tree on the driver: only for windows that are known to be small."""
    rows = [(tuple(r["path"]), list(r["tids"])) for r in build_paths(tx).collect()]
    found = [(list(p), *_measures(sorted(t), base, base + n)) for p, t in grow(rows, (), lam, base, base + n, max_len, [max_patterns])]
    from decimal import Decimal

    return tx.sparkSession.createDataFrame([(p, r, c, Decimal(q)) for p, r, c, q in found], PATTERNS)


def _ranges(tx: DataFrame, base: int, length: int) -> DataFrame:
    return tx.withColumn("shard", F.expr(f"(tid - {base} - 1) div {length}"))


_SUMMARY = "pattern array<int>, shard long, first long, last long, max_gap long, cnt long, sum_sq decimal(38,0)"
_SUMMARY_ARROW = pa.schema([("pattern", pa.list_(pa.int32())), ("shard", pa.int64()), ("first", pa.int64()), ("last", pa.int64()), ("max_gap", pa.int64()), ("cnt", pa.int64()), ("sum_sq", pa.decimal128(38, 0))])


def _summary(shard: int, found) -> pa.Table:
    from decimal import Decimal

    rows = []
    for pattern, tids in found:
        gaps = [b - a for a, b in zip(tids, tids[1:], strict=False)]
        rows.append((list(pattern), shard, tids[0], tids[-1], max(gaps, default=0), len(tids), Decimal(sum(g * g for g in gaps))))
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 7, _SUMMARY_ARROW.types, strict=True)], schema=_SUMMARY_ARROW)


def shard_length(n: int, lam: int, cores: int, shards: int | None = None) -> int:
    """Ranges are at least lam + 1 long for correct results, and 16 times that for cost, unless a number is asked for."""
    many = shards or max(1, min(cores * 4, n // (16 * (lam + 1))))
    length = -(-n // many)
    if many > 1 and length < lam + 1:
        raise ValueError(f"{many} ranges of {length} positions: shorter than the threshold {lam} + 1")
    return length


def stitched(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = MAX_PATTERNS, shards: int | None = None) -> DataFrame:
    """A pattern that is regular in the window is regular in every range of at least lam + 1 positions; the seams decide."""
    length = shard_length(n, lam, tx.sparkSession.sparkContext.defaultParallelism, shards)
    count = -(-n // length)
    if count > 1 and n - (count - 1) * length < lam + 1:
        count -= 1  # the last range would be too short: it joins the one before
    good = _singletons(tx, lam, base, n).select("item")
    kept = tx.select("tid", F.explode("items").alias("item")).join(good, "item", "left_semi").groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))
    ranged = _ranges(kept, base, length).withColumn("shard", F.least("shard", F.lit(count - 1).cast("long")))

    def run(table: pa.Table) -> pa.Table:
        shard = table.column("shard")[0].as_py()
        lo = base + shard * length
        hi = base + n if shard == count - 1 else lo + length
        merged: dict[tuple, list[int]] = {}
        for t, items in sorted(zip(table.column("tid").to_pylist(), table.column("items").to_pylist(), strict=True)):
            merged.setdefault(tuple(items), []).append(t)
        found = grow(list(merged.items()), (), lam, lo, hi, max_len, [max_patterns])
        return _summary(shard, ((p, sorted(t)) for p, t in found))

    sums = ranged.select("shard", "tid", "items").groupBy("shard").applyInArrow(run, _SUMMARY)
    whole = sums.groupBy("pattern").agg(F.count("*").alias("c")).where(F.col("c") == count).select("pattern")
    return stitch(sums.join(whole, "pattern", "left_semi"), ["pattern"], base, n).where(F.col("reg") <= lam).select("pattern", "reg", "cnt", "sum_sq")


def _counter(shared):
    """Summaries of the broadcast candidates in one range: a bitmap for each item, anded along a head."""

    def run(table: pa.Table) -> pa.Table:
        import numpy as np

        shard = table.column("shard")[0].as_py()
        tids = np.array(table.column("tid").to_pylist(), np.int64)
        order = np.argsort(tids)
        items = table.column("items").combine_chunks()
        flat = np.array(items.flatten())
        owner = np.repeat(np.arange(len(tids)), np.array([len(x) if x is not None else 0 for x in items.to_pylist()]))
        slot = np.empty(len(tids), np.int64)
        slot[order] = np.arange(len(tids))
        bits: dict[int, np.ndarray] = {}
        by = np.argsort(flat, kind="stable")
        values, begin = np.unique(flat[by], return_index=True)
        for v, a, b in zip(values.tolist(), begin.tolist(), [*begin[1:].tolist(), len(flat)], strict=True):
            row = np.zeros(len(tids), bool)
            row[slot[owner[by[a:b]]]] = True
            bits[v] = row
        ranked = tids[order]

        def found():
            for head, more in shared.value.items():
                if any(h not in bits for h in head):
                    continue
                have = np.logical_and.reduce([bits[h] for h in head])
                if not have.any():
                    continue
                for y in more:
                    if y in bits:
                        t = ranked[have & bits[y]]
                        if len(t):
                            yield (*head, y), t.tolist()

        return _summary(shard, found())

    return run


def levelwise(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = None, max_patterns: int = MAX_PATTERNS, shards: int | None = None) -> DataFrame:
    """Small summaries of each level's candidates, one shuffle a level; ranges may be of any length."""
    spark = tx.sparkSession
    length = -(-n // (shards or max(1, spark.sparkContext.defaultParallelism)))
    single = _singletons(tx, lam, base, n).persist()
    ranged = _ranges(tx, base, length).select("shard", "tid", "items")
    out = level = single.select(F.array("item").alias("pattern"), "reg", "cnt", "sum_sq")
    k = 1
    while k != max_len:
        known = {tuple(r["pattern"]) for r in level.select("pattern").limit(CANDIDATES + 1).collect()}
        if len(known) > CANDIDATES:
            raise TooManyPatterns(f"over {CANDIDATES} patterns of {k} items")
        by_head: dict[tuple, list[int]] = {}
        for p in known:
            by_head.setdefault(p[:-1], []).append(p[-1])
        heads = {}
        for head, lasts in by_head.items():
            for x in lasts:
                more = sorted(y for y in lasts if y > x and all((*head[:j], *head[j + 1 :], x, y) in known for j in range(len(head))))
                if more:
                    heads[(*head, x)] = more
        if not heads:
            break
        if sum(map(len, heads.values())) > CANDIDATES:
            raise TooManyPatterns(f"over {CANDIDATES} candidates of {k + 1} items")
        shared = spark.sparkContext.broadcast(heads)

        sums = ranged.groupBy("shard").applyInArrow(_counter(shared), _SUMMARY)
        level = stitch(sums, ["pattern"], base, n).where(F.col("reg") <= lam).select("pattern", "reg", "cnt", "sum_sq").persist()
        if level.isEmpty():
            break
        out, k = out.unionByName(level), k + 1
    return out


def enumerate_all(tx: DataFrame, lam: int, base: int, n: int, max_len: int | None = 3, max_patterns: int = MAX_PATTERNS) -> DataFrame:
    """Every subset of every transaction up to max_len items: for tests."""
    level = tx.select("tid", "items", F.explode("items").alias("last")).select("tid", "items", "last", F.array("last").alias("pattern"))
    rows, k = level.select("pattern", "tid"), 1
    while k != max_len:
        level = level.withColumn("next", F.explode(F.filter("items", lambda x: x > F.col("last")))).select("tid", "items", F.col("next").alias("last"), F.concat("pattern", F.array("next")).alias("pattern"))
        rows, k = rows.unionByName(level.select("pattern", "tid")), k + 1
    return refresh_merge(rows, base, n, n, ("pattern",)).where(F.col("reg") <= lam).select("pattern", "reg", "cnt", "sum_sq")


ENGINES = {"projected": projected, "vertical": vertical, "stitched": stitched, "levelwise": levelwise, "itemwise": itemwise, "local": local, "enumerate": enumerate_all}


def mine_window(tx: DataFrame, base: int, n: int, lam: int, engine: str = "auto", max_len: int | None = None, must_contain: list[int] | None = None, exclude_items: list[int] | None = None, **more) -> DataFrame:
    """All regular patterns of the window base < tid <= base + n of encoded transactions."""
    window = window_of(tx, base, n)
    if exclude_items:
        window = window.withColumn("items", F.array_except("items", F.array(*[F.lit(x) for x in exclude_items])))
    if engine == "auto":
        from ..plans.planner import choose

        engine = choose(n, lam)
    if engine == "two_scan":
        from .baseline import two_scan as run
    else:
        run = ENGINES[engine]
    found = run(window, lam, base, n, max_len=max_len, **more)
    if must_contain:
        found = found.where(F.size(F.array_except(F.array(*[F.lit(x) for x in must_contain]), "pattern")) == 0)
    return found
