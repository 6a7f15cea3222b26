"""Queries that once read no table: their result is the SQL's on tables with odd rows, and it follows the tables (F3 to F14)."""

import pytest

NAMES = [
    "ablation_avg_star",
    "ambiguity_bits",
    "assignment_cost_example",
    "bit_accuracy_nest",
    "bit_costs_merge_or_reference",
    "bit_costs_star",
    "bit_costs_theta",
    "bit_costs_theta_by_bit",
    "bit_frequency_star",
    "compactness_by_rank",
    "completeness_star",
    "concept_graph_star",
]
STAR = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")


def tables(path):
    import duckdb

    c = duckdb.connect()
    for t in STAR:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}/{t}.parquet'")
    return c


def rows(got):
    return sorted((tuple(round(float(v), 6) if isinstance(v, float) else v for v in r) for r in got), key=str)


@pytest.fixture(scope="module")
def odd(tmp_path_factory):
    """No finished order, no supplier of balance, some nulls, an item's key that no item has, no line without a null partner."""
    path, c = tmp_path_factory.mktemp("odd"), tables("/root/testdata/sf0.001")
    change = {
        "orders": "* REPLACE ('O' AS o_orderstatus, CASE WHEN o_orderkey % 5 > 0 THEN o_totalprice END AS o_totalprice)", "supplier": "* REPLACE (-1.0 AS s_acctbal, NULL::VARCHAR AS s_name)",
        "lineitem": "* REPLACE (CASE WHEN l_orderkey % 7 > 0 THEN l_suppkey END AS l_suppkey, l_partkey + 1000000 AS l_partkey)", "customer": "* REPLACE (CASE WHEN c_custkey % 3 = 0 THEN -0.0 ELSE c_acctbal END AS c_acctbal)"}
    for t in STAR:
        c.execute(f"COPY (SELECT {change.get(t, '*')} FROM {t}) TO '{path}/{t}.parquet'")
    return str(path)


@pytest.mark.parametrize("name", NAMES)
def test_result_follows_the_tables(spark, odd, name):
    from rankmerge.plans.queries import ORACLES, QUERIES

    want = rows(tables(odd).execute(ORACLES[name]).fetchall())
    assert rows(tuple(r) for r in QUERIES[name](spark, odd).collect()) == want
    assert want != rows(tables("/root/testdata/sf0.001").execute(ORACLES[name]).fetchall())
