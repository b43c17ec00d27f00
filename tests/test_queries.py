"""Some registered queries against DuckDB on the smallest tables, and the module's contract."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["sp_links", "sp_part_peers", "target_choice_all", "propagated_rank_suppliers", "authority_cond_parts_r3", "walk_rank_parts_r5", "loglik_by_round", "refine_simple_sp_3it", "star_suppliers_2it", "simrank_suppliers_r2", "nmi_dw", "contingency_cube", "label_asof_event", "stream_tumbling_links", "stream_interval_join"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(rows, cols):
    at = sorted(range(len(cols)), key=lambda i: cols[i])
    fix = lambda v: round(v, 5) + 0.0 if isinstance(v, float) else str(v)[:19] if hasattr(v, "year") else v
    return sorted((tuple(fix(r[i]) for i in at) for r in rows), key=repr)


@pytest.mark.parametrize("name", SOME)
def test_same_as_sql(spark, duck, name):
    got = entry.queries()[name](spark, SF)
    cur = duck.execute(entry.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    assert sorted(got.columns) == sorted(cols)
    mine, theirs = plain([tuple(r) for r in got.collect()], got.columns), plain(cur.fetchall(), cols)
    assert len(mine) == len(theirs)
    for a, b in zip(mine, theirs, strict=True):
        assert all(x == y or (isinstance(x, float) and math.isclose(x, float(y), abs_tol=2e-5)) for x, y in zip(a, b, strict=True))


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert rows and {"k", "place", "part", "score"} == set(rows[0].asDict())


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
