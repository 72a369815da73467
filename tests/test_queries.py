"""Every query of the library against its SQL, pinned answers, the driver's entry points, and independence of the subpackage."""

import pytest

from bagflow import comparison_queries, operator_queries, workloads
from tests.oracle import assert_same

ALL = {**workloads.QUERIES, **operator_queries.QUERIES, **comparison_queries.QUERIES}
SQL = {**workloads.ORACLES, **operator_queries.ORACLES, **comparison_queries.ORACLES}


@pytest.mark.parametrize("name", sorted(set(ALL) & set(SQL)))
def test_query_equals_sql(spark, sf, duck, name):
    assert_same(ALL[name](spark, sf), duck, SQL[name])


def test_measures_of_plans_run_them(spark, sf, tmp_path):
    """On twice the events and orders other numbers come out, still those of SQL."""
    import os

    import duckdb

    con = duckdb.connect()
    con.execute("set timezone='UTC'")
    shifted = {"events": "event_id + 1e9::BIGINT AS event_id, user_id + 1e6::BIGINT AS user_id", "orders": "o_orderkey + 1e9::BIGINT AS o_orderkey, o_custkey + 1e6::BIGINT AS o_custkey"}
    for f in os.listdir(sf):
        t = f.removesuffix(".parquet")
        if t in shifted:
            con.execute(f"copy (from '{sf}/{f}' union all by name select * replace ({shifted[t]}) from '{sf}/{f}') to '{tmp_path}/{f}'")
        else:
            os.symlink(f"{sf}/{f}", tmp_path / f)
        con.execute(f"create view {t} as from '{tmp_path}/{f}'")
    for name in ("measure_boundaries", "measure_stages", "measure_exchanges", "program_diagram"):
        once, twice = (sorted(map(tuple, ALL[name](spark, d).collect())) for d in (sf, str(tmp_path)))
        assert once != twice, name
        assert_same(ALL[name](spark, str(tmp_path)), con, SQL[name])


def test_every_query_has_sql():
    assert set(ALL) == set(SQL)


def test_pinned_answers(spark, sf):
    if not sf.endswith("sf0.001"):
        pytest.skip("pinned at the smallest scale")
    counts = {"category_top10": 196, "topk_param": 449, "join_results_revenue": 8931, "distinct_pairs": 644, "cross_small": 625, "high_rank_surfers": 4, "term_freq_geo_cube": 214, "order_rollup_geo": 1046, "temporal_cogroup": 440}
    assert {k: ALL[k](spark, sf).count() for k in counts} == counts
    assert ALL["big_category_avg"](spark, sf, 5).count() == ALL["big_category_avg_positional"](spark, sf, 5).count() == 13
    cents = ALL["distribute_revenue"](spark, sf).selectExpr("sum(cents)").first()[0]
    assert cents == 3_142_374_707


def test_entry_points(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 13
    assert set(e.oracle_sql()) <= set(e.queries()) and set(ALL) <= set(e.queries())


def test_nothing_else_imports_the_subpackage():
    from pathlib import Path

    root = Path(__file__).parent.parent
    for p in (root / "bagflow").rglob("*.py"):
        if "llm" not in p.relative_to(root).parts:
            assert "llm" not in p.read_text(), p
