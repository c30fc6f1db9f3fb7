"""What the second round of findings asked of the mining queries."""

import itertools
import random

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from cadence.model import Threshold, WindowSpec
from cadence.operators import baseline, mine


def stream(spark, n=60, items=5, seed=1, chance=0.7):
    rng = random.Random(seed)
    rows = [(t, [i for i in range(items) if rng.random() < chance]) for t in range(1, n + 1)]
    return rows, spark.createDataFrame(rows, "tid long, items array<int>")


def plain(rows, lam, base, n):
    """pattern -> (reg, cnt) by trying all."""
    out, most = {}, max(i for _, r in rows for i in r)
    for k in range(1, most + 2):
        for p in itertools.combinations(range(most + 1), k):
            t = [t for t, r in rows if base < t <= base + n and set(p) <= set(r)]
            reg = max(b - a for a, b in zip([base, *t], [*t, base + n]))
            if reg <= lam:
                out[p] = (reg, len(t))
    return out


def test_frequent_makes_no_positions(spark):
    rows, tx = stream(spark)
    found = baseline.frequent_patterns(tx, 20)
    assert found.columns == ["pattern", "cnt"]
    want = {p: c for p, (_, c) in plain(rows, 60, 0, 60).items() if c >= 20}
    assert {tuple(r["pattern"]): r["cnt"] for r in found.collect()} == want


@pytest.mark.parametrize("run", [baseline.all_windows, baseline.rebuild_all_windows])
def test_all_windows_are_one_plan(spark, run):
    rows, tx = stream(spark)
    ws, lam = WindowSpec(20, 10), 5
    found = run(tx, ws, Threshold(lam), 60)
    assert found._jdf.queryExecution().sparkPlan().toString().count("FlatMapGroupsInArrow") == 1
    got = {(r["win_id"], tuple(r["pattern"])): (r["reg"], r["cnt"]) for r in found.collect()}
    assert got == {(w + 1, p): m for w in range(5) for p, m in plain(rows, lam, w * 10, 20).items()}


def test_counts_without_patterns(spark):
    for chance, hot in ((0.7, mine.HOT_POSITIONS), (0.95, mine.HOT_POSITIONS), (0.7, 0)):
        rows, tx = stream(spark, chance=chance)
        want: dict = {}
        for p in plain(rows, 6, 0, 60):
            want[len(p)] = want.get(len(p), 0) + 1
        assert {r["k"]: r["patterns"] for r in mine.count_patterns(tx, 6, 0, 60, hot).collect()} == want
    dense = spark.createDataFrame([(t, list(range(30))) for t in range(1, 21)], "tid long, items array<int>")  # 2 ** 30 - 1 patterns
    assert mine.count_patterns(dense, 2, 0, 20).agg(F.sum("patterns")).first()[0] == 2**30 - 1


def test_items_with_a_hole_leave_first(spark):
    from cadence.operators import gauges

    rows = [(t, [w for w, keep in (("all", True), ("odd", t % 2), ("early", t < 10), ("once", t == 7)) if keep]) for t in range(1, 21)]
    few = gauges.without_holes(spark.createDataFrame(rows, "tid long, items array<string>"), 4, 0, 20)
    assert {i for r in few.collect() for i in r["items"]} == {"all", "odd"} and few.count() == 20


@pytest.mark.parametrize("name", ["example_stream_w1", "example_stream_w2"])
def test_example_windows_read_a_table(spark, name):
    sf = "/root/testdata/sf0.001"
    found = entry.queries()[name](spark, sf)
    con = duckdb.connect()
    for t in ("lineitem", "part"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert sorted(map(tuple, found.collect())) == sorted(con.execute(entry.oracle_sql()[name]).fetchall())


@pytest.mark.parametrize("query", ["stream_session", "stream_keyed"])
def test_streams_do_not_gather_on_the_driver(spark, query):
    found = entry.queries()[query](spark, "/root/testdata/sf0.001")
    plan = found._jdf.queryExecution().sparkPlan().toString()
    assert "FileScan parquet" in plan and "LocalTableScan" not in plan
    con = duckdb.connect()
    con.sql("CREATE VIEW events AS SELECT * FROM '/root/testdata/sf0.001/events.parquet'")
    want = con.sql(entry.oracle_sql()[query]).fetchall()
    assert sorted(tuple(r) for r in found.collect()) == sorted(want) and want


def test_vertical_keeps_positions_by_block(spark):
    for chance, base, lam in ((0.7, 0, 6), (0.4, 20, 15)):
        rows, tx = stream(spark, chance=chance)
        part = tx.where(F.col("tid").between(base + 1, base + 40))
        got = {tuple(r["pattern"]): (r["reg"], r["cnt"], r["sum_sq"]) for r in mine.vertical(part, lam, base, 40, block=7).collect()}
        assert {p: m[:2] for p, m in got.items()} == plain(rows, lam, base, 40) and got
        assert got == {tuple(r["pattern"]): (r["reg"], r["cnt"], r["sum_sq"]) for r in mine.projected(part, lam, base, 40).collect()}


def test_pairs_are_counted_without_bases(spark, monkeypatch):
    monkeypatch.setattr(mine, "LONG", 0)
    for chance, lam, base in ((0.7, 4, 0), (0.4, 12, 10)):
        rows, tx = stream(spark, items=8, chance=chance)
        part = tx.where(F.col("tid").between(base + 1, base + 50))
        want: dict = {}
        for p in plain(rows, lam, base, 50):
            want[len(p)] = want.get(len(p), 0) + 1
        want = {k: c for k, c in want.items() if k <= 2}
        for places in (0, mine.TOLD_PLACES):
            assert {r["k"]: r["patterns"] for r in mine.count_pairs(part, lam, base, 50, places).collect()} == want
    plan = mine.count_pairs(part, lam, base, 50)._jdf.queryExecution().sparkPlan().toString()
    assert "FlatMapGroupsInArrow" not in plan  # no conditional base is made


def test_itemwise_finds_all_and_deals_no_transactions(spark, monkeypatch):
    from cadence.operators import itemwise

    monkeypatch.setattr(itemwise, "TASKS", 1)
    for seed, chance, max_len in ((2, 0.9, None), (3, 0.8, 3), (4, 0.8, 2), (5, 0.8, 1)):
        rows, tx = stream(spark, items=6, seed=seed, chance=chance)
        want = {p: m for p, m in plain(rows, 6, 5, 50).items() if max_len is None or len(p) <= max_len}
        window = tx.where("tid > 5 AND tid <= 55").repartition(3)
        found = {tuple(r["pattern"]): (r["reg"], r["cnt"], r["sum_sq"]) for r in itemwise.itemwise(window, 6, 5, 50, max_len).collect()}
        assert {p: m[:2] for p, m in found.items()} == want
    large = itemwise.itemwise(window, 6, 5, 50, 1, places=0).collect()
    assert {tuple(r["pattern"]): (r["reg"], r["cnt"], r["sum_sq"]) for r in large} == found
    plan = itemwise.itemwise(window, 6, 5, 50)._jdf.queryExecution().sparkPlan().toString()
    assert "CartesianProduct" in plan and "Exchange" not in plan and "Aggregate" not in plan


def test_codes_and_names_in_place(spark):
    from cadence.operators.encode import ItemDictionary

    tx = spark.createDataFrame([(1, ["b", "a", "x"]), (2, ["x"]), (3, None), (4, ["c", "b"])], "tid long, items array<string>")
    known = ItemDictionary(spark.createDataFrame([("c", 2), ("a", 0), ("b", 1)], "item string, code int"))
    assert [tuple(r) for r in known.encode_in_place(tx).orderBy("tid").collect()] == [(1, [0, 1]), (4, [1, 2])]
    found = spark.createDataFrame([([0, 2], 7), ([1], 8)], "pattern array<int>, reg long")
    assert {tuple(r) for r in known.decode_in_place(found).collect()} == {("a|c", 7), ("b", 8)}
    numbers = ItemDictionary(spark.createDataFrame([(40, 0), (70, 1)], "item long, code int"))
    assert numbers.decode_in_place(found.where("size(pattern) = 1").drop("reg")).first()[0] == "70"


def test_long_transactions_of_users_make_no_bases(spark, tmp_path, monkeypatch):
    from cadence import queries
    from cadence.operators import itemwise, mine, paths

    def never(*_):
        raise AssertionError("conditional bases hold the square of a transaction's length")

    monkeypatch.setattr(itemwise, "TASKS", 1)
    for module in (mine, paths):
        monkeypatch.setattr(module, "conditional_base", never)
    rng = random.Random(9)
    rows = [(h, u) for h in range(20) for u in range(6) if rng.random() < 0.7]
    spark.createDataFrame(rows, "h int, user_id long").selectExpr("timestamp'2024-01-01 00:30:00' + make_interval(0, 0, 0, 0, h) AS ts", "user_id").write.parquet(str(tmp_path / "events.parquet"))
    got = {r["pattern"]: (r["k"], r["reg"], r["cnt"]) for r in queries.Q["mine_user_20pct"](spark, str(tmp_path)).collect()}
    tx = [(t + 1, [u for h, u in rows if h == hour]) for t, hour in enumerate(sorted({h for h, _ in rows}))]
    n = len(tx)
    want = {"|".join(map(str, p)): (len(p), *m) for p, m in plain(tx, n // 5, 0, n).items() if len(p) <= 3}
    assert got == want and len(want) > 6
