"""Registered queries return the whole answer: held against brute force and their SQL on tables whose patterns are long."""

import random

import pytest

from cadence import queries as Q

from .test_engine import brute


def rows_of(spark, folder, name):
    df = Q.queries()[name](spark, str(folder))
    return df.columns, sorted(tuple(r) for r in df.collect())


def by_sql(folder, name, columns):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for f in folder.glob("*.parquet"):
        con.sql(f"CREATE VIEW {f.stem} AS SELECT * FROM read_parquet('{f}/*.parquet')")
    return sorted(con.sql(Q.oracle_sql()[name]).select(*columns).fetchall())


@pytest.mark.parametrize("name, table, ids, n, lam", [("mine_words_1pct_all", "documents", "doc_id long", 200, 2), ("mine_turn_words_all", "conversations", "conv_id long, turn long", 100, 5)])
def test_words_of_any_number(spark, tmp_path, name, table, ids, n, lam):
    rnd = random.Random(19)
    tx = {t: sorted({"a", *(w for w in "bcdefg" if rnd.random() < 0.99)}) for t in range(1, n + 1)}
    keys = ids.count("long")
    spark.createDataFrame([(*(t,) * keys, " ".join(w)) for t, w in tx.items()], f"{ids}, text string").write.parquet(str(tmp_path / f"{table}.parquet"))
    columns, got = rows_of(spark, tmp_path, name)
    want = brute(tx, 0, n, lam)
    assert max(map(len, want)) > 3
    assert {tuple(r[0].split("|")): r[2] for r in got} == want and len(got) == len(want)
    assert by_sql(tmp_path, name, columns) == got


def baskets(spark, folder, tx, item):
    """lineitem and part whose baskets are tx."""
    items = sorted({i for basket in tx.values() for i in basket})
    spark.createDataFrame([(t, items.index(i)) for t, basket in tx.items() for i in basket], "l_orderkey long, l_partkey long").write.parquet(str(folder / "lineitem.parquet"))
    spark.createDataFrame(list(enumerate(items)), f"p_partkey long, {item} string").write.parquet(str(folder / "part.parquet"))


def test_slide_mines_every_window(spark, tmp_path):
    rnd = random.Random(23)
    tx = {t: ["a", *(i for i in "bcd" if rnd.random() < 0.4)] for t in range(1, 3101)}
    baskets(spark, tmp_path, tx, "p_type")
    columns, got = rows_of(spark, tmp_path, "slide_every_window_type")
    want = {}
    for win in range(1, 6):
        for pattern in brute(tx, (win - 1) * 500, 1000, 50):
            want[win, len(pattern)] = want.get((win, len(pattern)), 0) + 1
    assert {w for w, _ in want} == {1, 2, 3, 4, 5}
    assert got == sorted((*key, n) for key, n in want.items())
    assert by_sql(tmp_path, "slide_every_window_type", columns) == got


def test_sweep_counts_patterns_of_any_length(spark, tmp_path):
    rnd = random.Random(31)
    tx = {t: ["a", *(i for i in "bcde" if rnd.random() < 0.9)] for t in range(1, 201)}
    baskets(spark, tmp_path, tx, "p_brand")
    columns, got = rows_of(spark, tmp_path, "sweep_window_brand_all")
    want = {}
    for size in (20, 40, 60, 80):
        n = 200 * size // 100
        for pattern in brute(tx, 0, n, n * 5 // 100):
            want[size, len(pattern)] = want.get((size, len(pattern)), 0) + 1
    assert max(k for _, k in want) > 2
    assert got == sorted((*key, n) for key, n in want.items())
    assert by_sql(tmp_path, "sweep_window_brand_all", columns) == got
