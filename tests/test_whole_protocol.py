"""Searches and evaluation over the published number of rows, against their SQL."""

import duckdb
import pytest

from dyadfactor import workloads as wl

MEDIUM = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def con():
    con = duckdb.connect()
    for name in ("documents", "events", "orders", "lineitem"):
        con.execute(f"create view {name} as select * from '{MEDIUM}/{name}.parquet'")
    return con


def rows(frame):
    return sorted(tuple(r) for r in frame)


@pytest.mark.parametrize("name", ["top_users", "negatives", "mean_rank_popularity", "recommend_top"])
def test_queries_match_sql(spark, con, name):
    got = rows(wl.QUERIES[name](spark, MEDIUM).collect())
    want = rows(con.sql(wl.ORACLE[name]).fetchall())
    assert len(got) == len(want) and all(g == pytest.approx(w, abs=1e-6) for g, w in zip(got, want, strict=True))
    if name == "top_users":
        assert len(got) > 900
    if name == "negatives":
        assert len(got) == 99 * 1000
    if name == "recommend_top":
        assert len({r[0] for r in got}) == con.sql(f"{wl.ONE_SQL} select count(distinct i) from a where i % 100 = 0").fetchall()[0][0]


def test_sweep_over_blocks_is_the_joined_sweep(spark, monkeypatch):
    """Same methods, iterations and mean ranks; the sweep needs no table of cells."""
    small = "/root/testdata/sf0.001"

    def sweep():
        return {(r.method, r.k, r.iteration): r.mean_rank for r in wl.effectiveness(spark, small, ranks=(2, 4), iterations=4, at=(1, 4)).collect()}

    with monkeypatch.context() as blocks:
        blocks.setattr(wl, "_train", None)
        got = sweep()
    monkeypatch.setattr(wl, "packed_evaluation", lambda s, d: None)
    assert got == pytest.approx(sweep(), abs=1e-9) and len(got) == 8
    cases = sorted(wl.evaluation(spark, small)[4].collect())
    monkeypatch.undo()
    assert sorted(wl.packed_evaluation(spark, small)[1].collect()) == cases
