"""A part of the catalogue against its SQL; tests/oracle.py runs all of it."""

import pytest

import __spark_entry__ as entry
from tests.oracle import compare, connect

NAMES = ["best_input_orders", "majority_bound_customer", "incident_weight_documents", "disagreement_matrix_events", "assign_frozen_model_orders", "pair_distance_customer_sparse", "stream_window_events", "federated_customer_orders"]


@pytest.mark.parametrize("name", NAMES)
def test_oracle(spark, name):
    d = "/root/testdata/sf0.001"
    ok, a, b = compare(spark, connect(d), entry.queries()[name], entry.oracle_sql()[name], d)
    assert ok, (a[1][:3], b[1][:3])


def test_every_order_gets_its_costs(spark):
    d, name = "/root/testdata/sf0.001", "node_cluster_cost_all_orders"
    ok, a, b = compare(spark, connect(d), entry.queries()[name], entry.oracle_sql()[name], d)
    assert ok, (a[1][:3], b[1][:3])
    at = a[0].index("id")
    assert len({r[at] for r in a[1]}) == spark.read.parquet(f"{d}/orders.parquet").count()


def test_entry(spark):
    df = entry.entry(spark)
    assert df.count() > 0 and {"cluster", "k", "d_total"} <= set(df.columns)


EXAMPLES = ["average_merge", "ball_carving_025", "ball_carving_040", "best_input", "center_splitting", "costs", "distances", "local_moves", "optimum"]


@pytest.mark.parametrize("name", [*(f"fig_example_{n}" for n in EXAMPLES), "majority_blocks", "tight_instance_ratio"])
def test_examples_are_made_of_given_tables(spark, name):
    d = "/root/testdata/sf0.001"
    ok, a, b = compare(spark, connect(d), entry.queries()[name], entry.oracle_sql()[name], d)
    assert ok, (a[1][:3], b[1][:3])
    n = {t: spark.read.parquet(f"{d}/{t}.parquet").count() for t in ("customer", "lineitem")}
    rows = [dict(zip(a[0], r, strict=True)) for r in a[1]]
    if "cnt" in a[0]:
        assert sum(int(r["cnt"]) for r in rows) == n["lineitem"]
    if name == "fig_example_distances":
        assert sum(int(r["w"]) for r in rows) > n["lineitem"]
    if name == "tight_instance_ratio":
        assert max(int(r["n"]) for r in rows) == n["customer"]
    if name in ("fig_example_costs", "fig_example_optimum"):
        assert all(int(r["d2"]) > 36 * 100 for r in rows if r.get("method") != "zero_distance_groups")
