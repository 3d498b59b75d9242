"""Every registered query against its SQL on the smallest tables."""

import pytest

from conftest import answer, ordered
from repseq import workloads
from repseq.plans import relational

D = "/root/testdata/sf0.001"
QUERIES, SQL = workloads.queries(), workloads.oracle_sql()


def test_every_sql_has_a_query():
    assert set(SQL) <= set(QUERIES)


@pytest.mark.parametrize("name", sorted(SQL))
def test_against_sql(spark, name):
    df = QUERIES[name](spark, D)
    names, want = answer(SQL[name], D)
    assert sorted(df.columns) == names
    got = ordered(df.select(*names).collect())
    assert len(got) == len(want)
    for a, b in zip(got, want):
        assert all(x == y or (isinstance(x, float) and abs(x - y) < 1e-9 * max(1, abs(x))) for x, y in zip(a, b)), (a, b)


@pytest.mark.parametrize("name", ["nodes_ablation", "case_pipeline", "sup_set_landmarks", "pattern_blocks", "w1c_traces", "st_late_data", "gen_sequences"])
def test_without_sql(spark, name):
    assert QUERIES[name](spark, D).count() > 0


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0


@pytest.mark.parametrize("rows, form", [(1_500_000, "BroadcastHashJoin"), (300, "both"), (10, "SortMergeJoin")])
def test_large_sides_are_not_broadcast(spark, monkeypatch, rows, form):
    monkeypatch.setattr(relational, "BROADCAST_ROWS", rows)
    df = QUERIES["join_broadcast_lineage"](spark, D)
    plan = df._jdf.queryExecution().sparkPlan().toString()
    assert ("BroadcastHashJoin" in plan, "SortMergeJoin" in plan) == (form != "SortMergeJoin", form != "BroadcastHashJoin")
    names, want = answer(SQL["join_broadcast_lineage"], D)
    assert ordered(df.select(*names).collect()) == want


def test_generated_sequences_follow_the_table(spark):
    got = QUERIES["gen_sequences"](spark, D)
    assert "orders.parquet" in "".join(got.inputFiles())
    [(n, mean)] = answer("SELECT count(*)::BIGINT, avg(n) FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey)", D)[1]
    [row] = got.collect()
    assert row["n_seqs"] == n and abs(row["mean_len"] - mean) < 1 and row["max_len"] > mean
    db = workloads.generated(spark, 0, 0, 1, 20, like=workloads.S.seq_order5(spark, D))
    seen = {r[0] for r in db.selectExpr("explode(symbols)").distinct().collect()}
    assert set(p for pattern in workloads.PRIORITIES for p in pattern.split(">")) <= seen and any(x.startswith("e") for x in seen)
