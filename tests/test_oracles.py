"""Every registered query that has SQL against it in another engine, and the registry's own rules."""

from __future__ import annotations

import duckdb
import pytest
from conftest import SF

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def asked(sql: str) -> tuple[list[str], list[tuple]]:
    """Columns and rows of the SQL, on a database of its own; a second one where the first breaks down."""
    for again in (True, False):
        with duckdb.connect() as con:
            con.execute("SET TimeZone = 'UTC'")
            con.execute("SET threads = 1")
            for t in TABLES:
                if t in sql:
                    con.execute(f"CREATE TABLE {t} AS SELECT * FROM '{SF}/{t}.parquet'")
            try:
                rel = con.execute(sql)
                return [x[0] for x in rel.description], rel.fetchall()
            except duckdb.InternalException:
                if not again:
                    raise
    raise AssertionError


@pytest.mark.parametrize("name", sorted(entry.oracle_sql()))
def test_query(spark, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())
    names, rows = asked(entry.oracle_sql()[name])
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    assert got == sorted(repr(tuple(r[i] for i in at)) for r in rows)


@pytest.mark.parametrize("name", ["f_terms", "f_inequality_violations", "op_interval_loci", "op_sql_functions", "op_udtf_submasks"])
def test_reads_a_table(spark, name):
    files = entry.queries()[name](spark, SF).inputFiles()
    assert len(files) == 1 and ("lineitem.parquet" in files[0] or "codes-" in files[0])  # merged codes are a table of their own


def test_registry():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 80


def test_entry(spark):
    assert {r["mask"] for r in entry.entry(spark).collect()} == {1033, 2210, 4932}
