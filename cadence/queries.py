"""Queries over the given tables, and the SQL that each is held against (lag windows and recursive joins, not our engines)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import gaps as G
from .model import Threshold, WindowSpec
from .operators import baseline, condensed, evolve, gauges, mine, paths
from .operators.encode import ItemDictionary
from .plans import costs, workloads
from .sources import adapters as A
from .sources.shared import stored

W = workloads.WORKLOADS
Q: dict = {}
SQL: dict[str, str] = {}

# ---- shared SQL ----

_PAIRS = {
    "brand": "SELECT DISTINCT l_orderkey AS ord, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "part": "SELECT DISTINCT l_orderkey AS ord, l_partkey AS item FROM lineitem",
    "type": "SELECT DISTINCT l_orderkey AS ord, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "user": "SELECT DISTINCT date_trunc('hour', ts) AS ord, user_id AS item FROM events",
    "event": "SELECT DISTINCT date_trunc('minute', ts) AS ord, event_type AS item FROM events",
    "word": r"SELECT DISTINCT doc_id AS ord, item FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS item FROM documents)",
    "turn": r"SELECT DISTINCT conv_id * 1000000 + turn AS ord, item FROM (SELECT conv_id, turn, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS item FROM conversations)",
    "date": "SELECT DISTINCT o_orderdate AS ord, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey",
}


def _occ(w: str, base: int | str = 0, n: int | None = None) -> str:
    """CTEs whole(item, tid), win(n, base), occ(item, tid) of the window."""
    size = "(SELECT max(tid) FROM whole)" if n is None else str(n)
    return f"""whole AS (SELECT item, dense_rank() OVER (ORDER BY ord) AS tid FROM ({_PAIRS[w]})),
      win AS (SELECT CAST({size} AS BIGINT) AS n, CAST({base} AS BIGINT) AS base),
      occ AS (SELECT item, tid FROM whole, win WHERE tid > base AND tid <= base + n)"""


def _levels(k: int) -> str:
    return f"""lvl AS (SELECT CAST(item AS VARCHAR) AS pattern, item AS last, tid, 1 AS k FROM occ
      UNION ALL SELECT l.pattern || '|' || CAST(o.item AS VARCHAR), o.item, l.tid, l.k + 1 FROM lvl l JOIN occ o ON o.tid = l.tid AND o.item > l.last WHERE l.k < {k}),
      gap AS (SELECT pattern, k, tid, tid - coalesce(lag(tid) OVER (PARTITION BY pattern ORDER BY tid), base) AS g FROM lvl, win),
      regs AS (SELECT pattern, CAST(k AS BIGINT) AS k, CAST(greatest(max(g), any_value(base + n) - max(tid)) AS BIGINT) AS reg, count(*) AS cnt,
        CAST(sum(g * g) + (any_value(base + n) - max(tid)) * (any_value(base + n) - max(tid)) AS BIGINT) AS sum_sq FROM gap, win GROUP BY pattern, k)"""


def _lam(pct: str) -> str:
    from decimal import Decimal

    d = Decimal(pct)
    scale = 10 ** max(0, -d.as_tuple().exponent)
    return f"(n * {int(d * scale)} // {100 * scale})"


def mine_long_sql(w: str, pct: str, k: int) -> str:
    """As mine_sql, for transactions of hundreds of items: items that are irregular alone leave first."""
    head = _occ(w).replace("occ AS (", "occ0 AS (")
    return f"""WITH RECURSIVE {head},
      g0 AS (SELECT item, tid, tid - coalesce(lag(tid) OVER (PARTITION BY item ORDER BY tid), base) AS g FROM occ0, win),
      good AS (SELECT item FROM g0, win GROUP BY item HAVING greatest(max(g), any_value(base + n) - max(tid)) <= any_value({_lam(pct)})),
      occ AS (SELECT * FROM occ0 WHERE item IN (SELECT item FROM good)), {_levels(k)} SELECT pattern, k, reg, cnt FROM regs, win WHERE reg <= {_lam(pct)}"""


def mine_sql(w: str, pct: str, k: int, base: int | str = 0, n: int | None = None, columns: str = "pattern, k, reg, cnt") -> str:
    return f"WITH RECURSIVE {_occ(w, base, n)}, {_levels(k)} SELECT {columns} FROM regs, win WHERE reg <= {_lam(pct)}"


def _all_levels(lam: str) -> str:
    """CTEs up to regs as _levels, without a last level: each level keeps its regular patterns only, and the join goes on until one is empty."""

    def kept(rows: str) -> str:
        return f"""SELECT pattern, last, tid, k FROM (SELECT *, max(g) OVER (PARTITION BY pattern) AS most, max(tid) OVER (PARTITION BY pattern) AS stop
          FROM (SELECT r.*, n, base, tid - coalesce(lag(tid) OVER (PARTITION BY pattern ORDER BY tid), base) AS g FROM ({rows}) r, win)) WHERE greatest(most, base + n - stop) <= {lam}"""

    one = kept("SELECT CAST(item AS VARCHAR) AS pattern, item AS last, tid, 1 AS k FROM occ")
    more = kept("SELECT l.pattern || '|' || CAST(o.last AS VARCHAR) AS pattern, o.last, l.tid, l.k + 1 AS k FROM lvl l JOIN solo o ON o.tid = l.tid AND o.last > l.last")
    return f"""solo AS ({one}), lvl AS (SELECT * FROM solo UNION ALL {more}),
      gap AS (SELECT pattern, k, tid, tid - coalesce(lag(tid) OVER (PARTITION BY pattern ORDER BY tid), base) AS g FROM lvl, win),
      regs AS (SELECT pattern, CAST(k AS BIGINT) AS k, CAST(greatest(max(g), any_value(base + n) - max(tid)) AS BIGINT) AS reg, count(*) AS cnt FROM gap, win GROUP BY pattern, k)"""


def mine_whole_sql(w: str, pct: str) -> str:
    """Every regular pattern of the whole stream, of any length."""
    return f"WITH RECURSIVE {_occ(w)}, {_all_levels(_lam(pct))} SELECT pattern, k, reg, cnt FROM regs"


# ---- shared plans ----


def encoded(spark: SparkSession, sf: str, w: str) -> tuple[DataFrame, ItemDictionary, int]:
    """(coded transactions, dictionary, number of transactions)."""
    tx = W[w].tx(spark, sf)
    known = ItemDictionary.fit(tx)
    n = tx.agg(F.max("tid")).first()[0] or 0
    return known.encode(tx), known, n


def shown(found: DataFrame, known: ItemDictionary, *more: str) -> DataFrame:
    return known.decode(found.withColumn("k", F.size("pattern").cast("long"))).select("pattern", "k", "reg", "cnt", *more)


def mined(w: str, pct: str, k: int | None, engine: str, base: int = 0, n: int | None = None, **more):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        tx = W[w].tx(spark, sf)
        size = n or tx.agg(F.max("tid")).first()[0] or 0
        lam = Threshold(pct=pct).resolve(size)
        few = stored(gauges.without_holes(tx, lam, base, size), "mined-items")
        known = ItemDictionary.fit(few)
        return shown(mine.mine_window(stored(known.encode(few), "mined-tx"), base, size, lam, engine, max_len=k, **more), known)

    return run


def mined_by_item(w: str, pct: str, k: int | None):
    """As mined with the engine `itemwise`; items are coded and named in place, so no shuffle holds transactions once they are numbered."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        tx = stored(W[w].tx(spark, sf), "mined-all")
        size = tx.agg(F.max("tid")).first()[0] or 0
        lam = Threshold(pct=pct).resolve(size)
        few = A.number_transactions(gauges.whole_items(tx, lam, 0, size), ["item"], out="code", base=-1)
        known = ItemDictionary(stored(few.select("item", F.col("code").cast("int").alias("code")), "mined-items"))
        found = mine.mine_window(known.encode_in_place(tx), 0, size, lam, "itemwise", max_len=k)
        return known.decode_in_place(found.select("pattern", F.size("pattern").cast("long").alias("k"), "reg", "cnt"))

    return run


def add(name: str, sql: str | None = None):
    def keep(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


# ---- data sets, gauges, gaps ----

for _w in W:

    @add(f"tx_profile_{_w}", f"WITH {_occ(_w)}, s AS (SELECT tid, count(*) AS c FROM occ GROUP BY tid) SELECT count(*) AS n, (SELECT count(DISTINCT item) FROM occ) AS n_items, CAST(max(c) AS BIGINT) AS max_len, CAST(sum(c) AS BIGINT) AS total_len FROM s")
    def _profile(spark, sf, w=_w):
        return costs.dataset_profile(W[w].tx(spark, sf))

    @add(f"item_gauges_{_w}", f"WITH RECURSIVE {_occ(_w)}, {_levels(1)} SELECT pattern AS item, reg, cnt, sum_sq FROM regs")
    def _gauges(spark, sf, w=_w):
        occ = W[w].occ(spark, sf)
        n = occ.agg(F.max("tid")).first()[0] or 0
        return gauges.refresh_merge(occ, 0, n, max(1, n // 64)).select(F.col("item").cast("string").alias("item"), "reg", "cnt", F.col("sum_sq").cast("long").alias("sum_sq"))


@add("item_gauges_by_paths", f"WITH RECURSIVE {_occ('type')}, {_levels(1)} SELECT pattern AS item, reg, cnt FROM regs")
def _(spark, sf):
    tx = W["type"].tx(spark, sf)
    n = tx.agg(F.max("tid")).first()[0]
    return gauges.refresh(paths.build_paths(tx), 0, n).select("item", "reg", "cnt")


@add("gap_rows_brand_top", f"WITH RECURSIVE {_occ('brand')}, {_levels(1)} SELECT tid, CAST(g AS BIGINT) AS gap FROM gap WHERE pattern = 'Brand#11' UNION ALL SELECT base + n, base + n - (SELECT max(tid) FROM occ WHERE item = 'Brand#11') FROM win WHERE EXISTS (SELECT 1 FROM occ WHERE item = 'Brand#11')")
def _(spark, sf):
    occ = W["brand"].occ(spark, sf)
    n = occ.agg(F.max("tid")).first()[0]
    return G.gap_rows(occ.where("item = 'Brand#11'"), ["item"], 0, n).select("tid", "gap")


@add("occurrences_pair_type", f"WITH {_occ('type')}, p AS (SELECT DISTINCT item FROM occ ORDER BY item LIMIT 2) SELECT tid FROM occ WHERE item IN (SELECT item FROM p) GROUP BY tid HAVING count(*) = 2")
def _(spark, sf):
    tx = W["type"].tx(spark, sf)
    two = [r["i"] for r in tx.select(F.explode("items").alias("i")).distinct().orderBy("i").limit(2).collect()]
    return G.occurrences(tx, two)


@add("pair_regularity_brand", f"WITH RECURSIVE {_occ('brand')}, {_levels(2)} SELECT pattern, reg, cnt FROM regs WHERE k = 2")
def _(spark, sf):
    occ = W["brand"].occ(spark, sf)
    n = occ.agg(F.max("tid")).first()[0]
    a, b = occ.select(F.col("item").alias("x"), "tid"), occ.select(F.col("item").alias("y"), "tid")
    pairs = a.join(b, "tid").where("x < y").select(F.concat_ws("|", "x", "y").alias("pattern"), "tid")
    return gauges.refresh_merge(pairs, 0, n, max(1, n // 64), ("pattern",)).select("pattern", "reg", "cnt")


@add("triple_regularity_type", f"WITH RECURSIVE {_occ('type')}, {_levels(3)} SELECT pattern, reg, cnt FROM regs WHERE k = 3")
def _(spark, sf):
    tx, known, n = encoded(spark, sf, "type")
    return shown(mine.enumerate_all(tx, n, 0, n, 3).where(F.size("pattern") == 3), known).select("pattern", "reg", "cnt")


# ---- mining, by engine ----

_FULL = {
    "mine_type_full": ("type", "5", 6), "mine_brand_5pct": ("brand", "5", 3), "mine_part_30pct": ("part", "30", 2),
    "mine_words_1pct_k3": ("word", "1", 3), "mine_dates_1pct_k3": ("date", "0.5", 3), "mine_event_20pct": ("event", "20", 5),
}
for _name, (_w, _pct, _k) in _FULL.items():
    add(_name, (mine_long_sql if _w == "word" else mine_sql)(_w, _pct, _k))(mined_by_item(_w, _pct, _k) if _w == "word" else mined(_w, _pct, _k, "projected"))
add("mine_user_20pct", mine_whole_sql("user", "20"))(mined_by_item("user", "20", None))
for _engine in ("projected", "vertical", "stitched", "levelwise", "two_scan", "local", "enumerate"):
    add(f"mine_type_{_engine}", mine_sql("type", "1", 3 if _engine == "enumerate" else 6))(mined("type", "1", 3 if _engine == "enumerate" else 6, _engine))
for _engine in ("vertical", "levelwise", "two_scan", "local"):
    add(f"mine_brand_{_engine}", mine_sql("brand", "2", 3))(mined("brand", "2", 3, _engine))
add("mine_user_stitched", mine_sql("user", "5", 3))(mined("user", "5", 3, "stitched", shards=2))
add("mine_auto", mine_sql("type", "2", 6))(mined("type", "2", 6, "auto"))


@add("mine_turn_words_k3", mine_long_sql("turn", "5", 3))
def _(spark, sf):
    return mined_by_item("turn", "5", 3)(spark, sf)


# the two above as their names say; these return patterns of any length
for _name, _w, _pct in (("mine_words_1pct_all", "word", "1"), ("mine_turn_words_all", "turn", "5")):
    add(_name, mine_whole_sql(_w, _pct))(mined_by_item(_w, _pct, None))


@add("closure_violations", f"""WITH RECURSIVE {_occ('type')}, {_levels(6)}, good AS (SELECT pattern, k FROM regs, win WHERE reg <= {_lam('5')})
      SELECT DISTINCT pattern FROM good, generate_series(1, 6) g(i) WHERE k > 1 AND i <= k AND array_to_string(list_concat(list_slice(string_split(pattern, '|'), 1, i - 1), list_slice(string_split(pattern, '|'), i + 1, k)), '|') NOT IN (SELECT pattern FROM good)""")
def _(spark, sf):
    tx, known, n = encoded(spark, sf, "type")
    return condensed.check_closure(mine.projected(tx, n // 20, 0, n)).select(G.pattern_str("pattern").alias("pattern"))


@add("mine_constrained", f"WITH RECURSIVE {_occ('type')}, {_levels(6)}, e AS (SELECT DISTINCT item FROM occ ORDER BY item) SELECT pattern, k, reg, cnt FROM regs, win WHERE reg <= {_lam('5')} AND list_contains(string_split(pattern, '|'), (SELECT min(item) FROM e)) AND NOT list_contains(string_split(pattern, '|'), (SELECT max(item) FROM e))")
def _(spark, sf):
    tx, known, n = encoded(spark, sf, "type")
    last = known.table.agg(F.max("code")).first()[0]
    return shown(mine.mine_window(tx, 0, n, n // 20, "projected", must_contain=[0], exclude_items=[last]), known)


# ---- structure ----

_ROWS = "t AS (SELECT tid, string_agg(item, '|' ORDER BY item) AS path, count(*) AS len FROM occ GROUP BY tid)"


@add("paths_type", f"WITH {_occ('type')}, {_ROWS} SELECT path, count(*) AS n_tids, min(tid) AS first, max(tid) AS last FROM t GROUP BY path")
def _(spark, sf):
    p = paths.build_paths(W["type"].tx(spark, sf))
    return p.select(F.array_join("path", "|").alias("path"), F.size("tids").cast("long").alias("n_tids"), F.element_at("tids", 1).alias("first"), F.element_at("tids", -1).alias("last"))


_PREFIX = "pre AS (SELECT DISTINCT array_to_string(list_slice(string_split(path, '|'), 1, d), '|') AS prefix, d FROM t, generate_series(1, 2000) g(d) WHERE d <= len)"
for _w in ("type", "brand"):

    @add(f"tree_stats_{_w}", f"WITH {_occ(_w)}, {_ROWS}, {_PREFIX} SELECT (SELECT count(DISTINCT path) FROM t) AS end_rows, (SELECT count(*) FROM pre) AS nodes, (SELECT count(*) FROM t) AS ids, (SELECT count(*) FROM occ) AS bound, (SELECT count(DISTINCT item) FROM occ) AS items")
    def _stats(spark, sf, w=_w):
        return paths.tree_stats(paths.build_paths(W[w].tx(spark, sf)))

    @add(f"tree_memory_{_w}", f"WITH {_occ(_w)}, {_ROWS}, {_PREFIX} SELECT (SELECT count(*) FROM pre) * {costs.NODE_BYTES} + (SELECT count(*) FROM t) * {costs.ID_BYTES} AS bytes")
    def _mem(spark, sf, w=_w):
        return costs.tree_memory(paths.build_paths(W[w].tx(spark, sf))).select("bytes")


@add("tree_nodes_by_depth", f"WITH {_occ('type')}, {_ROWS}, {_PREFIX} SELECT d AS depth, count(*) AS nodes, count(e.path) AS ends FROM pre LEFT JOIN (SELECT DISTINCT path FROM t) e ON prefix = e.path GROUP BY d")
def _(spark, sf):
    nodes = paths.node_table(paths.build_paths(W["type"].tx(spark, sf)))
    return nodes.groupBy(F.size("prefix").cast("long").alias("depth")).agg(F.count("*").alias("nodes"), F.count_if("is_end").alias("ends"))


@add("restore_roundtrip", f"WITH {_occ('type')}, {_ROWS} SELECT tid, path AS items FROM t")
def _(spark, sf):
    return paths.restore(paths.build_paths(W["type"].tx(spark, sf))).select("tid", F.array_join("items", "|").alias("items"))


_SIZES = (20, 40, 60, 80)


def _memory_sql(z: int, j: int) -> str:
    size = f"((SELECT max(tid) FROM whole) * {z} // 100)"
    base = f"(((SELECT max(tid) FROM whole) - {size}) * {j} // 2)"
    return f"SELECT CAST({z} AS BIGINT) AS size_pct, CAST({j} AS BIGINT) AS win, bytes FROM (WITH {_occ('type', base, size)}, {_ROWS}, {_PREFIX} SELECT (SELECT count(*) FROM pre) * {costs.NODE_BYTES} + (SELECT count(*) FROM t) * {costs.ID_BYTES} AS bytes)"


@add("memory_sweep_type", " UNION ALL ".join(_memory_sql(z, j) for z in _SIZES for j in range(3)))
def _(spark, sf):
    """Modelled bytes of the window's tree by window size, for the first, the middle and the last window."""
    tx = stored(W["type"].tx(spark, sf), "memory-tx")
    whole, out = tx.agg(F.max("tid")).first()[0] or 0, None
    for z in _SIZES:
        for j in range(3):
            n = whole * z // 100
            held = paths.build_paths(paths.window_of(tx, (whole - n) * j // 2, n))
            row = costs.tree_memory(held).select(F.lit(z).cast("long").alias("size_pct"), F.lit(j).cast("long").alias("win"), "bytes")
            out = row if out is None else out.unionByName(row)
    return out


_BASE = f"""WITH RECURSIVE {_occ('type')}, {_levels(1)}, good AS (SELECT pattern AS item FROM regs, win WHERE reg <= {_lam('5')}),
  b AS (SELECT i.item, i.tid, coalesce(string_agg(o.item, '|' ORDER BY o.item), '') AS path FROM occ i JOIN good gi ON gi.item = i.item
    LEFT JOIN (SELECT o.* FROM occ o JOIN good USING (item)) o ON o.tid = i.tid AND o.item < i.item GROUP BY i.item, i.tid)"""


@add("conditional_base_item", f"{_BASE} SELECT item, path, count(*) AS cnt, min(tid) AS first FROM b WHERE path <> '' GROUP BY item, path")
def _(spark, sf):
    tx = W["type"].tx(spark, sf)
    n = tx.agg(F.max("tid")).first()[0]
    p = paths.build_paths(tx)
    b = paths.conditional_base(p, gauges.refresh(p, 0, n).where(F.col("reg") <= n // 20)).where(F.size("path") > 0)
    return b.select("item", F.array_join("path", "|").alias("path"), F.size("tids").cast("long").alias("cnt"), F.array_min("tids").alias("first"))


@add("conditional_gauges_item", f"WITH RECURSIVE {_occ('type')}, {_levels(2)} SELECT split_part(pattern, '|', 2) AS item, split_part(pattern, '|', 1) AS other, reg, cnt FROM regs WHERE k = 2")
def _(spark, sf):
    tx = W["type"].tx(spark, sf)
    n = tx.agg(F.max("tid")).first()[0]
    p = paths.build_paths(tx)
    b = paths.conditional_base(p, gauges.refresh(p, 0, n).where(F.col("reg") <= n))
    return paths.conditional_gauges(b, 0, n).where("item <> other")


# ---- one stored structure, any threshold; what mining leaves behind ----


def _stored_paths(spark, sf: str, w: str):
    """(end rows of the whole stream, written once and read again; dictionary; n)."""
    tx, known, n = encoded(spark, sf, w)
    return stored(paths.build_paths(tx), "end-rows"), known, n


for _pct in ("1", "2", "5"):

    @add(f"mine_paths_{_pct}pct", mine_sql("type", _pct, 6))
    def _from_paths(spark, sf, pct=_pct):
        p, known, n = _stored_paths(spark, sf, "type")
        return shown(mine.mine_paths(p, Threshold(pct=pct).resolve(n), 0, n), known)


@add("mine_paths_split", mine_sql("brand", "2", 6))
def _(spark, sf):
    """Every base split by a second item, as hot ones are."""
    p, known, n = _stored_paths(spark, sf, "brand")
    return shown(mine.mine_paths(p, Threshold(pct="2").resolve(n), 0, n, hot=0), known)


_LAST = "(SELECT max(item) FROM occ)"


@add("lifted_paths", f"WITH {_occ('type')}, {_ROWS.replace('FROM occ GROUP BY tid', f'FROM occ WHERE item <> {_LAST} GROUP BY tid')} SELECT path, count(*) AS n_tids, min(tid) AS first, max(tid) AS last FROM t GROUP BY path")
def _(spark, sf):
    """The last item of the order is lifted off: its positions are found one step up."""
    p = paths.build_paths(W["type"].tx(spark, sf))
    last = p.select(F.explode("path").alias("i")).agg(F.max("i")).first()[0]
    up = paths.lift_level(p, last)
    return up.select(F.array_join("path", "|").alias("path"), F.size("tids").cast("long").alias("n_tids"), F.element_at("tids", 1).alias("first"), F.element_at("tids", -1).alias("last"))


@add("pruned_bases", f"""{_BASE}, lvl2 AS (SELECT b.item, o.item AS other, b.tid FROM b JOIN occ o ON o.tid = b.tid AND o.item < b.item),
      g2 AS (SELECT item, other, tid, tid - coalesce(lag(tid) OVER (PARTITION BY item, other ORDER BY tid), base) AS g FROM lvl2, win),
      ok AS (SELECT item, other FROM g2, win GROUP BY item, other HAVING greatest(max(g), any_value(base + n) - max(tid)) <= any_value({_lam('1')})),
      c AS (SELECT l.item, l.tid, string_agg(l.other, '|' ORDER BY l.other) AS path FROM lvl2 l JOIN ok USING (item, other) GROUP BY l.item, l.tid)
      SELECT item, path, count(*) AS cnt, min(tid) AS first FROM c GROUP BY item, path""")
def _(spark, sf):
    """Conditional trees at a lower threshold than their items'."""
    tx = W["type"].tx(spark, sf)
    n = tx.agg(F.max("tid")).first()[0]
    p = paths.build_paths(tx)
    b = paths.conditional_base(p, gauges.refresh(p, 0, n).where(F.col("reg") <= n // 20)).where(F.size("path") > 0)
    kept = paths.prune(b, paths.conditional_gauges(b, 0, n), n // 100)
    return kept.select("item", F.array_join("path", "|").alias("path"), F.size("tids").cast("long").alias("cnt"), F.array_min("tids").alias("first"))


@add("paths_after_mining", f"WITH {_occ('type')}, {_ROWS} SELECT path, count(*) AS n_tids, min(tid) AS first, max(tid) AS last FROM t GROUP BY path")
def _(spark, sf):
    """The stored end rows after two minings of them: as before."""
    p, known, n = _stored_paths(spark, sf, "type")
    for pct in ("1", "5"):
        mine.mine_paths(p, Threshold(pct=pct).resolve(n), 0, n).count()
    named = known.decode(p.withColumnRenamed("path", "pattern"))
    return named.select(F.col("pattern").alias("path"), F.size("tids").cast("long").alias("n_tids"), F.element_at("tids", 1).alias("first"), F.element_at("tids", -1).alias("last"))


# ---- windows ----

_N, _S = 2000, 500
_W1, _W2 = mine_sql("type", "2", 6, 0, _N), mine_sql("type", "2", 6, _S, _N)
add("window_mine_w1", _W1)(mined("type", "2", 6, "projected", 0, _N))
add("window_mine_w2", _W2)(mined("type", "2", 6, "projected", _S, _N))


@add("window_slide_w2", _W2)
def _(spark, sf):
    tx, known, _ = encoded(spark, sf, "type")
    p = paths.slide(paths.build_paths(paths.window_of(tx, 0, _N)), paths.window_of(tx, _N, _S), _S)
    return shown(mine.mine_paths(p, _N // 50, _S, _N), known)


@add("window_diff_w1_w2", f"SELECT coalesce(a.pattern, b.pattern) AS pattern, a.reg AS reg_a, b.reg AS reg_b, CASE WHEN a.reg IS NULL THEN 'gained' WHEN b.reg IS NULL THEN 'lost' WHEN a.reg <> b.reg THEN 'changed' ELSE 'same' END AS change FROM ({_W1}) a FULL OUTER JOIN ({_W2}) b ON a.pattern = b.pattern")
def _(spark, sf):
    return evolve.window_diff(Q["window_mine_w1"](spark, sf), Q["window_mine_w2"](spark, sf))


def _many(w: str, n: int, s: int, pct: str, k: int, step: int = 1) -> str:
    """Patterns by window and size, of every step-th window of the whole stream."""
    return f"""WITH RECURSIVE whole AS (SELECT item, dense_rank() OVER (ORDER BY ord) AS tid FROM ({_PAIRS[w]})),
      bases AS (SELECT base FROM generate_series(0, (SELECT max(tid) FROM whole) - {n}, {s * step}) g(base)),
      lvl AS (SELECT base, CAST(item AS VARCHAR) AS pattern, item AS last, tid, 1 AS k FROM whole JOIN bases ON tid > base AND tid <= base + {n}
        UNION ALL SELECT l.base, l.pattern || '|' || o.item, o.item, l.tid, l.k + 1 FROM lvl l JOIN whole o ON o.tid = l.tid AND o.item > l.last WHERE l.k < {k}),
      gap AS (SELECT base, pattern, k, tid, tid - coalesce(lag(tid) OVER (PARTITION BY base, pattern ORDER BY tid), base) AS g FROM lvl),
      regs AS (SELECT base, pattern, k, greatest(max(g), base + {n} - max(tid)) AS reg FROM gap GROUP BY base, pattern, k), win AS (SELECT {n} AS n)
      SELECT CAST(base // {s} + 1 AS BIGINT) AS win_id, CAST(k AS BIGINT) AS k, count(*) AS patterns FROM regs, win WHERE reg <= {_lam(pct)} GROUP BY base, k"""


@add("slide_sequence_type", _many("type", 1000, 500, "5", 6, 4))
def _(spark, sf):
    tx, _, _ = encoded(spark, sf, "type")
    found = evolve.replay(tx, WindowSpec(1000, 500), Threshold(pct="5"), every=4)
    return found.groupBy("win_id", F.size("pattern").cast("long").alias("k")).agg(F.count("*").alias("patterns"))


@add("slide_every_window_type", _many("type", 1000, 500, "5", 6))
def _(spark, sf):
    tx, _, _ = encoded(spark, sf, "type")
    found = evolve.replay(tx, WindowSpec(1000, 500), Threshold(pct="5"))
    return found.groupBy("win_id", F.size("pattern").cast("long").alias("k")).agg(F.count("*").alias("patterns"))


for _name, _all in (("two_scan_windows_type", baseline.all_windows), ("rebuild_windows_type", baseline.rebuild_all_windows)):

    @add(_name, _many("type", 5000, 5000, "1", 6))
    def _windows(spark, sf, run=_all):
        tx, _, n = encoded(spark, sf, "type")
        found = run(tx, WindowSpec(5000, 5000), Threshold(pct="1"), n)
        if found is None:
            return spark.createDataFrame([], "win_id long, k long, patterns long")
        return found.groupBy("win_id", F.size("pattern").cast("long").alias("k")).agg(F.count("*").alias("patterns"))


def _spans_sql(w: str, n: int, s: int, lam: int) -> str:
    return f"""WITH whole AS (SELECT item, dense_rank() OVER (ORDER BY ord) AS tid FROM ({_PAIRS[w]})),
      bases AS (SELECT base FROM generate_series(0, (SELECT max(tid) FROM whole) - {n}, {s}) g(base)),
      r AS (SELECT item, base, max(gp) AS m, max(tid) AS l FROM (SELECT item, base, tid, tid - coalesce(lag(tid) OVER (PARTITION BY item, base ORDER BY tid), base) AS gp FROM whole JOIN bases ON tid > base AND tid <= base + {n}) GROUP BY item, base),
      good AS (SELECT item, base, base // {s} - row_number() OVER (PARTITION BY item ORDER BY base) AS island FROM r WHERE greatest(m, base + {n} - l) <= {lam})
      SELECT CAST(item AS VARCHAR) AS item, CAST(min(base) AS BIGINT) AS first_base, CAST(max(base) AS BIGINT) AS last_base FROM good GROUP BY item, island"""


for _w, _n2, _s2, _l2 in (("user", 240, 1, 48), ("brand", 5000, 250, 50), ("type", 500, 50, 12)):

    @add(f"regular_spans_{_w}", _spans_sql(_w, _n2, _s2, _l2))
    def _spans(spark, sf, w=_w, n=_n2, s=_s2, lam=_l2):
        occ = W[w].occ(spark, sf)
        whole = occ.agg(F.max("tid")).first()[0] or 0
        return evolve.regular_spans(occ, WindowSpec(n, s), lam, whole).select(F.col("item").cast("string").alias("item"), "first_base", "last_base")


# ---- other measures ----

_MEAN = "round(CAST(n AS DOUBLE) / (cnt + 1), 6)"
_VAR = "round(CAST(sum_sq AS DOUBLE) / (cnt + 1) - (CAST(n AS DOUBLE) / (cnt + 1)) * (CAST(n AS DOUBLE) / (cnt + 1)), 4)"
for _w in ("type", "user"):

    @add(f"mean_var_gap_{_w}", f"WITH RECURSIVE {_occ(_w)}, {_levels(1)} SELECT pattern AS item, {_MEAN} AS mean_gap, {_VAR} AS var_gap FROM regs, win")
    def _mv(spark, sf, w=_w):
        occ = W[w].occ(spark, sf)
        n = occ.agg(F.max("tid")).first()[0]
        g = gauges.refresh_merge(occ, 0, n, max(1, n // 64))
        return g.select(F.col("item").cast("string").alias("item"), F.round(G.mean_gap("cnt", n), 6).alias("mean_gap"), F.round(G.var_gap("cnt", "sum_sq", n), 4).alias("var_gap"))


@add("mine_mean_type", f"WITH RECURSIVE {_occ('type')}, {_levels(6)} SELECT pattern, k, cnt, {_MEAN} AS mean_gap FROM regs, win WHERE n <= 4 * (cnt + 1)")
def _(spark, sf):
    tx, known, n = encoded(spark, sf, "type")
    found = baseline.frequent_patterns(tx, -(-n // 4) - 1)  # mean <= 4 is support >= n / 4 - 1
    return known.decode(found.withColumn("k", F.size("pattern").cast("long"))).select("pattern", "k", "cnt", F.round(G.mean_gap("cnt", n), 6).alias("mean_gap"))


@add("mine_var_type", f"WITH RECURSIVE {_occ('type')}, {_levels(6)} SELECT pattern, k, reg, {_VAR} AS var_gap FROM regs, win WHERE reg <= {_lam('1')} AND {_VAR} <= 200")
def _(spark, sf):
    tx, known, n = encoded(spark, sf, "type")
    found = mine.projected(tx, n // 100, 0, n).withColumn("var_gap", F.round(G.var_gap("cnt", "sum_sq", n), 4)).where("var_gap <= 200")
    return shown(found, known, "var_gap").select("pattern", "k", "reg", "var_gap")


_US = "epoch_us(ts)"


@add("time_regularity_users", f"WITH b AS (SELECT epoch_us(date_trunc('day', min(ts))) AS base, max({_US}) AS stop FROM events), g AS (SELECT user_id, {_US} - coalesce(lag({_US}) OVER (PARTITION BY user_id ORDER BY {_US}), base) AS gap, {_US} AS t FROM (SELECT DISTINCT user_id, ts FROM events), b) SELECT CAST(user_id AS BIGINT) AS user_id, CAST(greatest(max(gap), any_value(stop) - max(t)) AS BIGINT) AS reg_us, count(*) AS cnt FROM g, b GROUP BY user_id HAVING greatest(max(gap), any_value(stop) - max(t)) <= 2 * 86400000000")
def _(spark, sf):
    e = A.load(spark, sf, "events", ["ts", "user_id"]).select(F.col("user_id").cast("long").alias("user_id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("tid"), "ts").distinct()
    lo, hi = e.agg(F.unix_micros(F.date_trunc("day", F.min("ts")).cast("timestamp")), F.max("tid")).first()
    day = 86_400_000_000
    return gauges.refresh_merge(e, lo, hi - lo, day, ("user_id",)).where(F.col("reg") <= 2 * day).select("user_id", F.col("reg").alias("reg_us"), "cnt")


@add("frequent_vs_regular", f"WITH RECURSIVE {_occ('user')}, {_levels(1)} SELECT pattern AS item, cnt >= 60 AS frequent, reg <= {_lam('8')} AS regular FROM regs, win WHERE (cnt >= 60) <> (reg <= {_lam('8')})")
def _(spark, sf):
    occ = W["user"].occ(spark, sf)
    n = occ.agg(F.max("tid")).first()[0]
    g = gauges.refresh_merge(occ, 0, n, max(1, n // 16)).select(F.col("item").cast("string").alias("item"), (F.col("cnt") >= 60).alias("frequent"), (F.col("reg") <= n * 8 // 100).alias("regular"))
    return g.where("frequent <> regular")


@add("frequent_type", f"WITH RECURSIVE {_occ('type')}, {_levels(6)} SELECT pattern, cnt FROM regs WHERE cnt >= 1000")
def _(spark, sf):
    tx, known, _ = encoded(spark, sf, "type")
    return known.decode(baseline.frequent_patterns(tx, 1000)).select("pattern", "cnt")


@add("fp_growth_type", f"WITH RECURSIVE {_occ('type')}, {_levels(6)} SELECT pattern, cnt FROM regs, win WHERE cnt >= 0.1 * n")
def _(spark, sf):
    found = baseline.fp_growth(W["type"].tx(spark, sf), 0.1)
    return found.select(F.array_join(F.array_sort("items"), "|").alias("pattern"), F.col("freq").alias("cnt"))


# ---- condensed forms ----

_ALL5 = mine_sql("type", "1", 6)
_SUP = "len(string_split(b.pattern, '|')) > len(string_split(a.pattern, '|')) AND list_has_all(string_split(b.pattern, '|'), string_split(a.pattern, '|'))"


def _type1(spark, sf):
    tx, known, n = encoded(spark, sf, "type")
    return mine.projected(tx, n // 100, 0, n), known


@add("topk_steady", f"SELECT pattern, k, reg, cnt FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY reg, pattern) AS rn FROM ({_ALL5})) WHERE rn <= 3")
def _(spark, sf):
    found, known = _type1(spark, sf)
    return shown(condensed.top_k_steady(found.withColumn("len", F.size("pattern")), 3, "len"), known)


@add("maximal_type", f"WITH m AS ({_ALL5}) SELECT * FROM m a WHERE NOT EXISTS (SELECT 1 FROM m b WHERE {_SUP})")
def _(spark, sf):
    found, known = _type1(spark, sf)
    return shown(condensed.maximal(found), known)


@add("closed_type", f"WITH m AS ({_ALL5}) SELECT * FROM m a WHERE NOT EXISTS (SELECT 1 FROM m b WHERE b.cnt = a.cnt AND {_SUP})")
def _(spark, sf):
    found, known = _type1(spark, sf)
    return shown(condensed.closed(found), known)


@add("rules_type", f"WITH m AS ({_ALL5}) SELECT a.pattern AS antecedent, b.cnt, a.cnt AS sub_cnt FROM m a JOIN m b ON b.k = a.k + 1 AND {_SUP} WHERE b.cnt >= 0.5 * a.cnt")
def _(spark, sf):
    found, known = _type1(spark, sf)
    return known.decode(condensed.rules(found, 0.5), "antecedent").select("antecedent", "cnt", "sub_cnt")


@add("rollup_counts", f"SELECT k, change, count(*) AS patterns, grouping(k) * 2 + grouping(change) AS level FROM (SELECT pattern, k, CASE WHEN reg <= 20 THEN 'steady' ELSE 'loose' END AS change FROM ({_ALL5})) GROUP BY ROLLUP (k, change)")
def _(spark, sf):
    found, _ = _type1(spark, sf)
    rows = found.select(F.size("pattern").cast("long").alias("k"), F.when(F.col("reg") <= 20, "steady").otherwise("loose").alias("change"))
    return rows.rollup("k", "change").agg(F.count("*").alias("patterns"), F.grouping_id().cast("long").alias("level"))


# ---- operators around the methods ----


@add("per_segment_mine", f"WITH o AS (SELECT DISTINCT c_mktsegment AS seg, l_orderkey AS ord, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey), t AS (SELECT seg, item, dense_rank() OVER (PARTITION BY seg ORDER BY ord) AS tid FROM o), g AS (SELECT seg, item, tid, tid - coalesce(lag(tid) OVER (PARTITION BY seg, item ORDER BY tid), 0) AS gap FROM t), s AS (SELECT seg, max(tid) AS n FROM t GROUP BY seg) SELECT g.seg, item, CAST(greatest(max(gap), any_value(n) - max(tid)) AS BIGINT) AS reg FROM g JOIN s ON g.seg = s.seg GROUP BY g.seg, item")
def _(spark, sf):
    pairs, _ = W["type"].pairs(spark, sf)
    orders, customer = A.load(spark, sf, "orders", ["o_orderkey", "o_custkey"]), A.load(spark, sf, "customer", ["c_custkey", "c_mktsegment"])
    rows = pairs.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_mktsegment").alias("seg"), "l_orderkey", "item").distinct()
    occ = rows.withColumn("tid", F.dense_rank().over(Window.partitionBy("seg").orderBy("l_orderkey")).cast("long"))
    sizes = occ.groupBy("seg").agg(F.max("tid").alias("n"))
    lists = occ.groupBy("seg", "item").agg(F.array_sort(F.collect_list("tid")).alias("tids")).join(sizes, "seg")
    return lists.select("seg", "item", G.regularity("tids", F.lit(0).cast("long"), F.col("n")).alias("reg"))


@add("asof_open_gap", f"WITH {_occ('user')}, p AS (SELECT item, probe FROM (SELECT DISTINCT item FROM occ), (VALUES (100), (350), (700)) v(probe)) SELECT CAST(item AS VARCHAR) AS item, CAST(probe AS BIGINT) AS probe, (SELECT max(tid) FROM occ o WHERE o.item = p.item AND o.tid <= probe) AS last_seen FROM p")
def _(spark, sf):
    occ = W["user"].occ(spark, sf).withColumn("item", F.col("item").cast("string"))
    probes = occ.select("item").distinct().select("item", F.explode(F.array(*[F.lit(p).cast("long") for p in (100, 350, 700)])).alias("probe"))
    return evolve.open_gap(occ, probes).select("item", "probe", "last_seen")


@add("interval_join_windows", f"WITH {_occ('user')}, b AS (SELECT base FROM generate_series(0, 480, 60) g(base)) SELECT CAST(base AS BIGINT) AS base, count(*) AS occurrences, count(DISTINCT item) AS n_items FROM occ JOIN b ON tid > base AND tid <= base + 240 GROUP BY base")
def _(spark, sf):
    occ = W["user"].occ(spark, sf)
    bases = spark.range(0, 481, 60).select(F.col("id").alias("base"), F.explode(F.sequence(F.floor(F.col("id") / 60), F.floor((F.col("id") + 240) / 60))).alias("bin"))
    met = occ.withColumn("bin", F.floor(F.col("tid") / 60)).join(bases, "bin").where("tid > base AND tid <= base + 240")
    return met.groupBy("base").agg(F.count("*").alias("occurrences"), F.count_distinct("item").alias("n_items"))


@add("semi_anti_items", f"WITH RECURSIVE {_occ('part')}, {_levels(1)} SELECT CAST(p_partkey AS BIGINT) AS item, p_brand AS brand FROM part WHERE p_size < 10 AND NOT EXISTS (SELECT 1 FROM regs, win WHERE pattern = CAST(p_partkey AS VARCHAR) AND reg <= {_lam('10')})")
def _(spark, sf):
    occ = W["part"].occ(spark, sf)
    n = occ.agg(F.max("tid")).first()[0]
    good = gauges.refresh_merge(occ, 0, n, max(1, n // 64)).where(F.col("reg") <= n // 10).select("item")
    part = A.load(spark, sf, "part", ["p_partkey", "p_brand"], "p_size < 10")
    return part.join(good, part["p_partkey"] == good["item"], "left_anti").select(F.col("p_partkey").cast("long").alias("item"), F.col("p_brand").alias("brand"))


@add("json_items", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(DISTINCT date_trunc('hour', ts)) AS hours, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    e = A.load(spark, sf, "events", ["ts", "props"]).select(F.date_trunc("hour", "ts").alias("h"), F.get_json_object("props", "$.k").cast("long").alias("k"))
    return e.groupBy("k").agg(F.count_distinct("h").alias("hours"), F.count("*").alias("n"))


_HOST = r"regexp_extract(url, '^[^:]+://([^/?#]*)', 1)"


@add("url_hosts", f"WITH o AS (SELECT {_HOST} AS item, page_id + 1 AS tid FROM pages), s AS (SELECT max(tid) AS n FROM o), g AS (SELECT item, tid, tid - coalesce(lag(tid) OVER (PARTITION BY item ORDER BY tid), 0) AS gap FROM o) SELECT item, CAST(greatest(max(gap), any_value(n) - max(tid)) AS BIGINT) AS reg, count(*) AS cnt FROM g, s GROUP BY item")
def _(spark, sf):
    occ = A.load(spark, sf, "pages", ["page_id", "url"]).select(F.regexp_extract("url", r"^[^:]+://([^/?#]*)", 1).alias("item"), (F.col("page_id") + 1).alias("tid"))
    n = occ.agg(F.max("tid")).first()[0]
    return gauges.refresh_merge(occ, 0, n, max(1, n // 16)).select("item", "reg", "cnt")


@add("price_rises", "WITH d AS (SELECT p_brand AS item, CAST(l_shipdate AS DATE) AS day, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS total FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2), r AS (SELECT item, day, total > lag(total) OVER (PARTITION BY item ORDER BY day) AS up FROM d) SELECT item, count(*) AS rises FROM r WHERE up GROUP BY item")
def _(spark, sf):
    li, part = A.load(spark, sf, "lineitem", ["l_partkey", "l_shipdate", "l_extendedprice"]), A.load(spark, sf, "part", ["p_partkey", "p_brand"])
    d = li.join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy(F.col("p_brand").alias("item"), F.to_date("l_shipdate").alias("day")).agg(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("total"))
    up = F.col("total") > F.lag("total").over(Window.partitionBy("item").orderBy("day"))
    return d.withColumn("up", up).where("up").groupBy("item").agg(F.count("*").alias("rises"))


@add("sliding_support", f"WITH {_occ('event')} SELECT item, tid, count(*) OVER (PARTITION BY item ORDER BY tid RANGE BETWEEN 99 PRECEDING AND CURRENT ROW) AS support FROM occ")
def _(spark, sf):
    w = Window.partitionBy("item").orderBy("tid").rangeBetween(-99, 0)
    return W["event"].occ(spark, sf).select("item", "tid", F.count("*").over(w).alias("support"))


@add("sweep_pivot", " UNION ALL ".join(f"SELECT k, '{p}' AS pct, count(*) AS patterns FROM ({mine_sql('type', p, 6)}) GROUP BY k" for p in ("0.5", "1", "2", "5")))
def _(spark, sf):
    tx, _, n = encoded(spark, sf, "type")
    # regularity does not depend on the threshold, so one mining at the largest answers all
    widest = mine.projected(tx, Threshold(pct="5").resolve(n), 0, n).select(F.size("pattern").cast("long").alias("k"), "reg")
    each = widest.groupBy("k").agg(*[F.count_if(F.col("reg") <= Threshold(pct=p).resolve(n)).alias(p) for p in ("0.5", "1", "2", "5")])
    return each.unpivot("k", [F.col(f"`{p}`") for p in ("0.5", "1", "2", "5")], "pct", "patterns").where("patterns > 0")


for _w, _pct in (("user", "20"), ("brand", "5"), ("date", "0.5")):
    _sizes = workloads.WINDOW_SWEEP[_w]

    def _sweep_sql(w: str, pct: str, sizes: tuple) -> str:
        part = []
        for z in sizes:
            size = f"((SELECT max(tid) FROM whole) * {z} // 100)"
            part.append(f"SELECT CAST({z} AS BIGINT) AS size_pct, k, count(*) AS patterns FROM (WITH RECURSIVE {_occ(w, 0, size)}, {_levels(2)} SELECT k FROM regs, win WHERE reg <= greatest({_lam(pct)}, 1)) GROUP BY k")
        return " UNION ALL ".join(part)

    @add(f"sweep_window_{_w}", _sweep_sql(_w, _pct, _sizes))
    def _sweep(spark, sf, w=_w, pct=_pct, sizes=_sizes):
        tx, _, whole = encoded(spark, sf, w)
        tx, out = stored(tx, "swept-tx"), None
        for z in sizes:
            n = whole * z // 100
            found = mine.count_pairs(paths.window_of(tx, 0, n), max(1, Threshold(pct=pct).resolve(n)), 0, n)
            rows = found.select(F.lit(z).cast("long").alias("size_pct"), "k", "patterns")
            out = rows if out is None else out.unionByName(rows)
        return out


# the sweep above stops at pairs; this one counts patterns of any length
for _w, _pct in (("user", "20"), ("brand", "5"), ("date", "0.5")):

    @add(f"sweep_window_{_w}_all", " UNION ALL ".join(
        f"SELECT CAST({z} AS BIGINT) AS size_pct, k, count(*) AS patterns FROM (WITH RECURSIVE {_occ(_w, 0, f'((SELECT max(tid) FROM whole) * {z} // 100)')}, {_all_levels(f'greatest({_lam(_pct)}, 1)')} SELECT k FROM regs) GROUP BY k"
        for z in workloads.WINDOW_SWEEP[_w]))
    def _sweep_all(spark, sf, w=_w, pct=_pct, sizes=workloads.WINDOW_SWEEP[_w]):
        tx, _, whole = encoded(spark, sf, w)
        tx, out = stored(tx, "swept-tx"), None
        for z in sizes:
            n = whole * z // 100
            rows = mine.count_patterns(paths.window_of(tx, 0, n), max(1, Threshold(pct=pct).resolve(n)), 0, n).select(F.lit(z).cast("long").alias("size_pct"), "k", "patterns")
            out = rows if out is None else out.unionByName(rows)
        return out


# ---- the worked example ----

EXAMPLE = {1: "acef", 2: "bcf", 3: "bcf", 4: "cde", 5: "abce", 6: "cde", 7: "acd", 8: "cdef", 9: "de"}
_VALUES = ", ".join(f"({t}, '{i}')" for t, items in EXAMPLE.items() for i in items)
_PAIRS["example"] = f"SELECT t AS ord, i AS item FROM (VALUES {_VALUES}) v(t, i)"


def example(spark: SparkSession) -> DataFrame:
    """A stream of nine transactions of our own making."""
    return spark.createDataFrame([(t, list(i)) for t, i in EXAMPLE.items()], "tid long, items array<string>")


for _i, _b in ((1, 0), (2, 1)):

    @add(f"example_stream_w{_i}", f"WITH RECURSIVE {_occ('type', _b, 8)}, {_levels(6)} SELECT pattern, k, reg, cnt FROM regs WHERE reg <= 3")
    def _ex(spark, sf, base=_b):
        """The example's two windows and threshold, on the first nine type baskets."""
        tx, known, _ = encoded(spark, sf, "type")
        return shown(mine.mine_window(tx, base, 8, 3, "projected"), known)


def queries() -> dict:
    from .streaming import queries as streams

    return Q | streams.Q


def oracle_sql() -> dict[str, str]:
    from .streaming import queries as streams

    return SQL | streams.SQL
