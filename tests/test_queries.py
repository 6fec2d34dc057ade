"""Every registered query of the methods against its SQL twin, at the smallest scale."""

from __future__ import annotations

import glob
import os

import duckdb
import pytest

from perturblearn.plans import extended, relational, workloads  # noqa: F401


@pytest.fixture(scope="module")
def con(small):
    con = duckdb.connect()
    for f in glob.glob(f"{small}/*.parquet"):
        con.execute(f"create view {os.path.basename(f)[:-8]} as select * from read_parquet('{f}')")
    return con


@pytest.mark.parametrize("name", sorted(workloads.ORACLES))
def test_equals_sql(spark, small, con, name):
    got = workloads.QUERIES[name](spark, small)
    columns = sorted(got.columns)
    want = con.execute(workloads.ORACLES[name])
    order = [[d[0] for d in want.description].index(c) for c in columns]
    assert sorted(str(tuple(r[c] for c in columns)) for r in got.collect()) == sorted(str(tuple(r[i] for i in order)) for r in want.fetchall())


def test_policy_curves(spark, small):
    rows = workloads.QUERIES["q41_policy_curve"](spark, small).collect()
    last = lambda m, loss: max((r for r in rows if r.method == m and r.loss == loss), key=lambda r: r["at"])
    n = 5451
    for loss in ("hinge", "logistic"):
        assert last("gradient_once", loss)["at"] <= n < 2 * last("gradient_once", loss)["at"]  # worn out after one visit
        assert last("gradient_equal5", loss)["at"] <= 5 * n < 2 * last("gradient_equal5", loss)["at"]
        assert last("gradient_halving", loss)["at"] > 16 * n  # goes on for as long as shares last
        assert last("noiseless", loss).mean_accuracy > 0.95 > last("gradient_halving", loss).mean_accuracy
    assert all(r.runs == 10 and r.sd >= 0 for r in rows)


def test_gossip_curve(spark, small):
    rows = workloads.QUERIES["w5_gossip_curve"](spark, small).collect()
    at = {(r.method, r.loss, r.time): r.mean_accuracy for r in rows}
    assert {r.method for r in rows} == {"gossip", "gossip_noiseless", "data", "noiseless", "gradient_once"}
    for loss in ("hinge", "logistic"):
        assert at["gossip", loss, 256] > 0.9 and at["gossip_noiseless", loss, 256] > 0.95
        assert at["gossip", loss, 256] > at["gossip", loss, 8]
        assert at["gossip", loss, 256] > at["data", loss, 256]  # a cycle against an update


@pytest.mark.parametrize("name", ["w3_heatmap_doc_quality", "w4_heatmap_doc_quality"])
def test_heat_maps_are_whole(spark, small, name):
    rows = workloads.QUERIES[name](spark, small).collect()
    assert len(rows) == 2 * (25 + 5 + 6) and all(r.runs == 10 and 0 <= r.mean_accuracy <= 1 for r in rows)


def test_nodes_by_groups(spark, small):
    rows = {(r.grouping, r.loss): r for r in workloads.QUERIES["w8_records_per_node"](spark, small).collect()}
    for loss in ("hinge", "logistic"):
        assert rows["line", loss].mean_size == 1.0 < rows["order", loss].mean_size < rows["customer", loss].mean_size < rows["supplier", loss].mean_size
        assert all(rows[g, loss].updates == rows[g, loss].nodes for g in ("line", "order", "customer", "supplier"))


def test_solvers_agree(spark, small):
    assert all(r.radians < 0.05 for r in workloads.QUERIES["w2b_solvers_agree"](spark, small).collect())


def test_unlimited_samples(spark, small):
    row = workloads.QUERIES["q54_stream_unlimited"](spark, small).first()
    assert row.updates >= 500 and row.separates


@pytest.mark.parametrize("name, table", [("q26_budget_schedule", "customer"), ("q38_privacy_loss_hist", "orders"), ("q43_gaussians", "orders"), ("q81_udtf_schedule", "customer"), ("q91_unit_noise_mechanisms", "lineitem")])
def test_schedules_and_laws_read_a_given_table(spark, small, name, table):
    assert any(f.endswith(f"{table}.parquet") for f in workloads.QUERIES[name](spark, small).inputFiles())


def test_unlimited_samples_are_all_events(spark, small):
    row = workloads.QUERIES["q54_stream_unlimited"](spark, small).first()
    assert row.updates == spark.read.parquet(f"{small}/events.parquet").count() and row.separates


def test_learners_read_published_files_only(spark, small):
    for name in ("q15_walk_noisy_hinge", "q31_gossip_cycles3"):
        files = workloads.QUERIES[name](spark, small).inputFiles()
        assert files and not any(small in f for f in files)


def test_budget_stream_grants_what_the_budget_holds(spark, small):
    rows = workloads.QUERIES["q53_stream_budget"](spark, small).collect()
    assert all(r.granted == min(20, r.asked) for r in rows)


def test_entry_points(spark):
    import __spark_entry__ as entry

    rows = entry.entry(spark).collect()
    assert {r.method for r in rows} == {"data_perturbation", "noiseless"} and all(r.accuracy > 0.9 for r in rows)
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert all(isinstance(v, str) for v in entry.oracle_sql().values())
