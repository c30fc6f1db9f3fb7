"""The engine: worked facts, invariants, engines against each other, slides, spans, streams."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from cadence import queries as Q
from cadence.functions import gaps as G
from cadence.model import Threshold, TooManyPatterns, WindowSpec
from cadence.operators import baseline, condensed, evolve, gauges, mine, paths
from cadence.operators.encode import ItemDictionary
from cadence.operators.trie import WindowPathTree, max_gap
from cadence.plans import costs, planner
from cadence.sources import adapters

W1 = {"b": 3, "c": 1, "e": 3, "bc": 3, "ce": 3}
W2 = {"c": 1, "d": 3, "e": 3, "cd": 3, "ce": 3, "de": 3, "cde": 3}
W1_4 = {"a": 4, "b": 3, "c": 1, "d": 4, "e": 3, "ac": 4, "ae": 4, "bc": 3, "cd": 4, "ce": 3, "de": 4, "ace": 4, "cde": 4}


def brute(tx, base, n, lam, k=None):
    """pattern -> regularity, by every subset of every transaction."""
    seen = {}
    for tid, items in sorted(tx.items()):
        if base < tid <= base + n:
            items = sorted(set(items))
            for size in range(1, min(k or len(items), len(items)) + 1):
                for p in itertools.combinations(items, size):
                    seen.setdefault(p, []).append(tid)
    return {p: r for p, t in seen.items() if (r := max_gap(t, base, base + n)) <= lam}


def tree_of(tx, base=0):
    tree = WindowPathTree(base)
    for tid, items in sorted(tx.items()):
        tree.insert(tid, sorted(set(items)))
    return tree


def random_stream(rnd, n, items=6):
    return {t: [i for i in range(items) if rnd.random() < 0.45] for t in range(1, n + 1)}


def frame(spark, tx):
    return spark.createDataFrame([(t, sorted(set(i))) for t, i in tx.items()], "tid long, items array<int>")


def as_dict(df):
    return {tuple(r["pattern"]): r["reg"] for r in df.collect()}


def test_worked_example():
    tree = tree_of({t: i for t, i in Q.EXAMPLE.items() if t <= 8})
    text = lambda found: {"".join(p): r for p, r in found.items()}
    assert text(tree.mine(8, 3)) == W1 and text(tree.mine(8, 4)) == W1_4
    assert tree.refresh(8)["a"] == (4, 3) and tree.refresh(8)["f"][0] == 5
    assert sorted(t for p, ts in tree.rows() if p == ("b", "c", "f") for t in ts) == [2, 3]
    assert len(tree.mine(8, 8)) == 35
    before = (sorted(tree.rows()), tree.nodes())
    tree.mine(8, 3)
    assert (sorted(tree.rows()), tree.nodes()) == before
    nodes = tree.nodes()
    assert tree.expire(1) == 1 and nodes - tree.nodes() == 2
    tree.insert(9, "de")
    assert text(tree.mine(8, 3)) == W2 and len(tree.mine(8, 8)) == 31


def test_gap_expressions(spark):
    df = spark.createDataFrame([([2, 3, 5],), ([8],), ([1, 2, 3, 4, 5, 6, 7, 8],)], "t array<bigint>")
    got = df.select(G.gaps("t", 0, 8).alias("g"), G.regularity("t", 0, 8).alias("r"), G.sum_sq_gap("t", 0, 8).alias("q")).collect()
    assert [list(r["g"]) for r in got] == [[2, 1, 2, 3], [8, 0], [1] * 8 + [0]]
    assert [r["r"] for r in got] == [3, 8, 1] and [int(r["q"]) for r in got] == [18, 64, 8]
    G.register_sql(spark)
    assert spark.sql("SELECT regularity(array(2L, 3L, 5L), 0L, 8L) AS r").first()["r"] == 3


def test_thresholds():
    assert Threshold(pct="0.16").resolve(100_000) == 160 and Threshold(max_reg=3).resolve(8) == 3
    for bad in (lambda: Threshold(pct="0.5").resolve(100), lambda: Threshold(), lambda: Threshold(1, 2), lambda: WindowSpec(5, 6), lambda: WindowSpec(5, 0), lambda: Threshold(max_reg=9).resolve(8)):
        with pytest.raises(ValueError):
            bad()
    ws = WindowSpec(8, 8)
    assert [WindowSpec(8, 1).windows(n) for n in (0, 7, 8, 9)] == [0, 0, 1, 2] and ws.windows(15) == 1 and ws.windows(3, partial=True) == 1


def test_sliding_tree_equals_rebuilt_one():
    rnd = random.Random(1)
    for _ in range(25):
        tx, n, s = random_stream(rnd, 40, 5), rnd.randint(3, 15), rnd.randint(1, 3)
        tree = WindowPathTree()
        for t, items in tx.items():
            tree.insert(t, items)
            if t >= n and (t - n) % s == 0:
                base = t - n
                tree.expire(base)
                fresh = tree_of({k: v for k, v in tx.items() if base < k <= t}, base)
                assert sorted(tree.rows()) == sorted(fresh.rows()) and tree.nodes() == fresh.nodes()
                lam = rnd.randint(1, n)
                assert tree.mine(n, lam) == brute(tx, base, n, lam)
                assert tree.nodes() <= sum(len(v) for k, v in tx.items() if base < k <= t)
                assert tree.restore() == {k: tuple(v) for k, v in tx.items() if base < k <= t and v}


def test_engines_agree(spark):
    rnd = random.Random(7)
    for base, n, lam in ((0, 60, 9), (10, 48, 7)):
        tx = random_stream(rnd, 70, 6)
        want = brute(tx, base, n, lam)
        df = frame(spark, tx)
        for name in ("projected", "vertical", "levelwise", "two_scan", "local"):
            assert as_dict(mine.mine_window(df, base, n, lam, name)) == want, name
        assert as_dict(mine.mine_window(df, base, n, lam, "stitched", shards=n // (lam + 1))) == want
        assert as_dict(mine.mine_window(df, base, n, lam, "enumerate", max_len=3)) == brute(tx, base, n, lam, 3)
        assert condensed.check_closure(mine.mine_window(df, base, n, lam, "projected")).count() == 0


def test_edges_of_windows(spark):
    for tx in ({1: [0]}, {1: [], 2: [1], 3: []}, {t: [0] for t in range(1, 6)}):
        n = max(tx)
        for lam in (1, n):
            assert as_dict(mine.mine_window(frame(spark, tx), 0, n, lam, "projected")) == brute(tx, 0, n, lam)
    empty = spark.createDataFrame([], "tid long, items array<int>")
    assert mine.mine_window(empty, 0, 5, 2, "projected").count() == mine.mine_window(empty, 0, 5, 2, "levelwise").count() == 0
    with pytest.raises(ValueError):
        mine.shard_length(100, 40, 4, shards=3)
    with pytest.raises(TooManyPatterns):
        mine.mine_window(frame(spark, {t: list(range(6)) for t in range(1, 9)}), 0, 8, 4, "vertical", max_patterns=5)


def test_identities():
    rnd = random.Random(3)
    for _ in range(200):
        n = rnd.randint(2, 40)
        t = sorted(rnd.sample(range(1, n + 1), rnd.randint(1, n)))
        reg = max_gap(t, 0, n)
        assert reg >= -(-n // (len(t) + 1)) and len(t) >= G.support_floor(reg, n)
        if len(t) > 1 and t[-1] == n:
            assert max_gap(t[:-1], 0, n) == reg
        lam = rnd.randint(1, n - 1)
        assert (reg <= lam) == all(any(a <= x < a + lam for x in t) for a in range(1, n - lam + 1))


def test_summaries_equal_lists(spark):
    tx = random_stream(random.Random(5), 90, 5)
    df = frame(spark, tx)
    occ = df.select(F.explode("items").alias("item"), "tid")
    want = sorted(tuple(r) for r in gauges.refresh(paths.build_paths(df), 0, 90).select("item", "reg", "cnt", "first", "last", "sum_sq").collect())
    for shard in (1, 7, 90):
        assert sorted(tuple(r) for r in gauges.refresh_merge(occ, 0, 90, shard).select("item", "reg", "cnt", "first", "last", "sum_sq").collect()) == want


def test_spans_equal_every_window(spark):
    rnd = random.Random(11)
    tx = random_stream(rnd, 80, 4)
    occ = frame(spark, tx).select(F.explode("items").alias("item"), "tid")
    for n, s, lam in ((20, 1, 5), (15, 4, 3), (30, 30, 6)):
        got = {(r["item"], b) for r in evolve.regular_spans(occ, WindowSpec(n, s), lam, 80).collect() for b in range(r["first_base"], r["last_base"] + 1, s)}
        assert got == {(p[0], b) for b in range(0, 80 - n + 1, s) for p in brute(tx, b, n, lam, 1)}


def test_replay_by_key_and_slide_of_paths(spark):
    rnd = random.Random(13)
    streams = {k: random_stream(rnd, 30, 4) for k in "xy"}
    rows = [(k, t, i) for k, tx in streams.items() for t, i in tx.items()]
    df = spark.createDataFrame(rows, "key string, tid long, items array<int>")
    got = {}
    for r in evolve.replay(df, WindowSpec(10, 3), Threshold(max_reg=4), "key").collect():
        got.setdefault((r["stream"], r["win_id"]), {})[tuple(r["pattern"])] = r["reg"]
    assert got == {(k, w): found for k, tx in streams.items() for w in range(1, 8) if (found := brute(tx, (w - 1) * 3, 10, 4))}
    tx = streams["x"]
    p = paths.slide(paths.build_paths(frame(spark, {t: i for t, i in tx.items() if t <= 10})), frame(spark, {t: i for t, i in tx.items() if 10 < t <= 13}), 3)
    assert {r["tid"]: tuple(r["items"]) for r in paths.restore(p).collect()} == {t: tuple(i) for t, i in tx.items() if 3 < t <= 13 and i}


def test_lift_and_prune(spark):
    tx = {1: [0, 1], 2: [0, 1, 2], 3: [2]}
    up = paths.lift_level(paths.build_paths(frame(spark, tx)), 2)
    assert {(tuple(r["path"]), tuple(r["tids"])) for r in up.collect()} == {((0, 1), (1, 2))}
    p = paths.build_paths(frame(spark, tx))
    bases = paths.conditional_base(p, spark.createDataFrame([(0,), (1,), (2,)], "item int")).where(F.size("path") > 0)
    kept = paths.prune(bases, paths.conditional_gauges(bases, 0, 3), 2)
    assert {(r["item"], tuple(r["path"]), tuple(r["tids"])) for r in kept.collect()} == {(1, (0,), (1, 2)), (2, (0, 1), (2,))}


def test_dictionary(spark):
    tx = spark.createDataFrame([(1, ["b", "a"]), (2, ["b", None]), (3, [])], "tid long, items array<string>")
    for order, first in (("lex", "a"), ("freq_desc", "b"), ("freq_asc", None)):
        known = ItemDictionary.fit(tx.withColumn("items", F.array_compact("items")), order)
        codes = {r["item"]: r["code"] for r in known.table.collect()}
        assert sorted(codes.values()) == [0, 1] and (first is None or codes[first] == 0)
    more = known.extend(spark.createDataFrame([(4, ["c", "a"])], "tid long, items array<string>"))
    assert {r["item"]: r["code"] for r in more.table.collect()} == codes | {"c": 2}
    given = ItemDictionary.fit(tx, "given", ["b", "a"])
    assert {r["tid"]: list(r["items"]) for r in given.encode(tx).collect()} == {1: [0, 1], 2: [0], 3: []}


def test_adapters(spark, tmp_path):
    df = spark.createDataFrame([(5, "x"), (5, "x"), (5, None), (9, "y"), (9, "x"), (12, None)], "k int, v string")
    assert {r["tid"]: list(r["items"]) for r in adapters.from_pairs(df, ["k"], "v").collect()} == {1: ["x"], 2: ["x", "y"]}
    assert adapters.from_pairs(df, ["k"], "v", keep_empty=True).count() == 3
    assert {(r["item"], r["tid"]) for r in adapters.occ_from_pairs(df, ["k"], "v").collect()} == {("x", 1), ("x", 2), ("y", 2)}
    (tmp_path / "in.txt").write_text("3 1 1\n2\n\n7 8\n")
    tx = adapters.read_baskets(spark, str(tmp_path / "in.txt"))
    assert {r["tid"]: list(r["items"]) for r in tx.collect()} == {1: ["1", "3"], 2: ["2"], 3: [], 4: ["7", "8"]}
    adapters.write_baskets(tx, str(tmp_path / "out"))
    assert sorted(r[0] for r in spark.read.text(str(tmp_path / "out")).collect()) == ["", "1 3", "2", "7 8"]
    p = paths.build_paths(frame(spark, {1: [0], 2: [0, 1]}))
    adapters.save_paths(p, str(tmp_path / "s"), 3, 0, 2)
    back, base, n = adapters.load_paths(spark, str(tmp_path / "s"), 3)
    assert back.count() == 2 and (base, n) == (0, 2)


def test_miner_is_idempotent(spark, tmp_path):
    from cadence.streaming.miner import SlidingMiner

    rnd = random.Random(17)
    tx = {t: [f"i{k}" for k in range(4) if rnd.random() < 0.5] for t in range(1, 31)}
    own = SlidingMiner(spark, str(tmp_path / "m"), WindowSpec(12, 3), ["tid"])
    assert own.patterns(Threshold(max_reg=4)) is None
    for batch, (a, b) in enumerate(((1, 8), (9, 20), (21, 30))):
        df = spark.createDataFrame([(t, i) for t, i in tx.items() if a <= t <= b], "tid long, items array<string>")
        own.process_batch(df, batch)
        own.process_batch(df, batch)
    got = {tuple(r["pattern"].split("|")): r["reg"] for r in own.patterns(Threshold(max_reg=4)).collect()}
    assert got == brute(tx, 18, 12, 4)


def test_api_and_table_function(spark):
    from cadence.api import Cadence, register

    got = Cadence(spark).from_transactions(Q.example(spark)).window(8, 1).max_reg(3).mine(2)
    assert {r["pattern"].replace("|", ""): r["reg"] for r in got.collect()} == W2
    register(spark)
    Q.example(spark).createOrReplaceTempView("tx")
    rows = spark.sql("SELECT * FROM regular_patterns(TABLE(tx) PARTITION BY (1) ORDER BY (tid), 8, 1, 3, 0)").collect()
    found = {(r["win_id"], r["pattern"].replace("|", "")): r["reg"] for r in rows}
    assert found == {(1, p): r for p, r in W1.items()} | {(2, p): r for p, r in W2.items()}


def test_measures(spark):
    tx = frame(spark, {1: [0, 1], 2: [0, 1], 3: [0]})
    assert costs.dataset_profile(tx).first().asDict() == {"n": 3, "n_items": 2, "max_len": 2, "total_len": 5}
    r = paths.tree_stats(paths.build_paths(tx)).first()
    assert (r["end_rows"], r["nodes"], r["ids"], r["bound"]) == (2, 2, 3, 5)
    timer = costs.StageTimer()
    with timer.stage("build"):
        costs.run_noop(tx)
    timer.windows = 2
    assert timer.per_window() == timer.total / 2 > 0
    a = mine.mine_window(tx, 0, 3, 2, "local")
    assert costs.mismatches(a, baseline.two_scan(tx, 2, 0, 3)) == 0
    assert [planner.choose(*x) for x in ((100, 5), (10_000, 5), (10**9, 100), (10**9, 10**8))] == ["local", "projected", "stitched", "levelwise"]


def test_queries_and_sql_have_the_same_keys():
    assert set(Q.oracle_sql()) == set(Q.queries())
