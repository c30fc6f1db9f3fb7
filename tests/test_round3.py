"""What the third round of findings asked of the mining queries."""

import random

import duckdb
import numpy as np
import pytest

from cadence import queries as Q
from cadence.operators import itemwise, mine, paths

from .test_round2 import plain


def by_sql(folder, name, columns):
    con = duckdb.connect()
    for f in folder.glob("*.parquet"):
        con.sql(f"CREATE VIEW {f.stem} AS SELECT * FROM read_parquet('{f}/*.parquet')")
    return sorted(con.sql(Q.oracle_sql()[name]).select(*columns).fetchall())


def hours(spark, folder, rows):
    """events whose (hour, user) are rows; the transactions that they make."""
    spark.createDataFrame(rows, "h int, user_id long").selectExpr("timestamp'2024-01-01 00:30:00' + make_interval(0, 0, 0, 0, h) AS ts", "user_id").write.parquet(str(folder / "events.parquet"))
    return [(t + 1, [u for h, u in rows if h == hour]) for t, hour in enumerate(sorted({h for h, _ in rows}))]


def test_users_of_any_number(spark, tmp_path):
    rng = random.Random(9)
    tx = hours(spark, tmp_path, [(h, u) for h in range(20) for u in range(6) if rng.random() < 0.8])
    df = Q.queries()["mine_user_20pct"](spark, str(tmp_path))
    got = sorted(tuple(r) for r in df.collect())
    want = {"|".join(map(str, p)): (len(p), *m) for p, m in plain(tx, len(tx) // 5, 0, len(tx)).items()}
    assert max(k for k, *_ in want.values()) > 3
    assert {r[0]: r[1:] for r in got} == want and len(got) == len(want)
    assert by_sql(tmp_path, "mine_user_20pct", df.columns) == got


def test_last_range_may_be_empty(spark, tmp_path):
    tx = hours(spark, tmp_path, [(h, 1) for h in range(20)] + [(h, 2) for h in (3, 7, 11, 15)])
    df = Q.queries()["mine_user_20pct"](spark, str(tmp_path))
    got = sorted(tuple(r) for r in df.collect())
    assert len(tx) == 20 and got == [("1", 1, 1, 20), ("1|2", 2, 4, 4), ("2", 1, 4, 4)] == by_sql(tmp_path, "mine_user_20pct", df.columns)


@pytest.mark.parametrize("worth, first", [(0, 8), (1 << 30, 1), (1 << 30, 8)])
def test_bitmaps_find_the_same(monkeypatch, worth, first):
    monkeypatch.setattr(itemwise, "WORTH", worth)
    monkeypatch.setattr(itemwise, "FIRST", first)
    for seed in range(12):
        rng = random.Random(seed)
        n, base, lam, chance = rng.choice([40, 97, 150]), rng.choice([0, 5]), rng.choice([3, 6, 10, 20]), rng.choice([0.6, 0.9])
        rows = [(t, [i for i in range(7) if rng.random() < chance]) for t in range(base + 1, base + n + 1)]
        block = (np.array([t for t, _ in rows]), np.array([len(r) for _, r in rows], np.int32), np.array([i for _, r in rows for i in r], np.int32))
        found = [r for g in range(3) for b in itemwise.mine_group(iter([block]), g, 3, lam, base, n, None, 1000) for r in b.to_pylist()]
        want = plain(rows, lam, base, n)
        assert {tuple(r["pattern"]): (r["reg"], r["cnt"]) for r in found} == want and len(found) == len(want)
        for r in found:
            t = [base, *(t for t, items in rows if set(r["pattern"]) <= set(items)), base + n]
            assert r["sum_sq"] == sum((b - a) ** 2 for a, b in zip(t, t[1:]))


@pytest.mark.parametrize("name, table, ids, n", [("mine_words_1pct_k3", "documents", "doc_id long", 200), ("mine_words_1pct_all", "documents", "doc_id long", 200), ("mine_turn_words_all", "conversations", "conv_id long, turn long", 60)])
def test_words_make_no_bases(spark, tmp_path, monkeypatch, name, table, ids, n):
    def never(*_):
        raise AssertionError("conditional bases hold the square of a transaction's length")

    for module in (mine, paths):
        monkeypatch.setattr(module, "conditional_base", never)
    rng = random.Random(5)
    rows = [(*(t,) * ids.count("long"), " ".join(["a", *(w for w in "bcdef" if rng.random() < 0.95)])) for t in range(1, n + 1)]
    spark.createDataFrame(rows, f"{ids}, text string").write.parquet(str(tmp_path / f"{table}.parquet"))
    df = Q.queries()[name](spark, str(tmp_path))
    got = sorted(tuple(r) for r in df.collect())
    assert by_sql(tmp_path, name, df.columns) == got and max(r[1] for r in got) >= 3


def test_sweep_of_users_makes_no_bases(spark, tmp_path, monkeypatch):
    def never(*_):
        raise AssertionError("conditional bases hold the square of a transaction's length")

    for module in (mine, paths):
        monkeypatch.setattr(module, "conditional_base", never)
    rng = random.Random(4)
    tx = hours(spark, tmp_path, [(h, u) for h in range(60) for u in range(7) if rng.random() < 0.7])
    df = Q.queries()["sweep_window_user_all"](spark, str(tmp_path))
    got, want = sorted(tuple(r) for r in df.collect()), {}
    for size in (10, 30, 50, 70, 90):
        n = len(tx) * size // 100
        for p, (_, cnt) in plain(tx, max(1, n // 5), 0, n).items():
            want[size, len(p)] = want.get((size, len(p)), 0) + (cnt > 0)
    assert got == sorted((*key, c) for key, c in want.items() if c) == by_sql(tmp_path, "sweep_window_user_all", df.columns)
    assert max(k for _, k, _ in got) > 3


def test_counts_of_large_windows(spark):
    rng = random.Random(6)
    rows = [(t, [i for i in range(6) if rng.random() < 0.8]) for t in range(1, 61)]
    tx, want = spark.createDataFrame(rows, "tid long, items array<int>"), {}
    for p in plain(rows, 6, 0, 60):
        want[len(p)] = want.get(len(p), 0) + 1
    for hot, places in ((mine.HOT_POSITIONS, 0), (0, 0), (0, mine.PLACES)):
        assert {r["k"]: r["patterns"] for r in mine.count_patterns(tx, 6, 0, 60, hot, places).collect()} == want
