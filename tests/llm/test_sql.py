"""The registered SQL of operators against their queries, on small tables and on planted rows."""

import duckdb
import pytest

from cadence.llm import queries

SF = "/root/testdata/sf0.001"
PAGES = [(1, "http://a/", "same"), (2, None, "same"), (3, "http://c/", None), (4, "x", ""), (5, "u", "über" * 9)]
PASSAGE = "".join(chr(97 + k % 26) + str(k) for k in range(30))
TEXTS = [None, "", " \t", "one two", "ONE  two", PASSAGE, "ä" + PASSAGE + "ü" * 40, PASSAGE * 2, "ü" * 60, "a b c d e f g h", "A b c d e f g H", "x" * 49, "x" * 50, "x" * 51]


def equal(spark, sf_dir, name, tables):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    found = con.execute(queries.oracle_sql()[name])
    columns = [c[0] for c in found.description]
    df = queries.queries()[name](spark, sf_dir)
    assert sorted(df.columns) == sorted(columns)
    assert sorted((tuple(r) for r in df.select(*columns).collect()), key=repr) == sorted(found.fetchall(), key=repr)


@pytest.mark.parametrize("name", ["op2_jaccard_join", "op5_suffix_dedup", "op7_warc"])
def test_sql_of_small_tables(spark, name):
    equal(spark, SF, name, ["documents", "pages"])


@pytest.mark.parametrize("name", ["op2_jaccard_join", "op5_suffix_dedup", "op7_warc"])
def test_sql_of_planted_rows(spark, name, tmp_path):
    con = duckdb.connect()
    con.execute("CREATE TABLE d (doc_id BIGINT, text VARCHAR)")
    con.executemany("INSERT INTO d VALUES (?, ?)", list(enumerate(TEXTS)))
    con.execute("CREATE TABLE p (page_id BIGINT, url VARCHAR, html VARCHAR)")
    con.executemany("INSERT INTO p VALUES (?, ?, ?)", PAGES)
    con.execute(f"COPY d TO '{tmp_path}/documents.parquet'")
    con.execute(f"COPY p TO '{tmp_path}/pages.parquet'")
    equal(spark, str(tmp_path), name, ["documents", "pages"])
