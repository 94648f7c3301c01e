"""Queries over whole tables against their SQL and dense arithmetic; the small table has 1,000 events, ten qubits."""

import json

import duckdb
import numpy as np
import pandas as pd
import pytest

import __spark_entry__

QUERIES, SQL = __spark_entry__.queries(), __spark_entry__.oracle_sql()
#: Those that once read a part of a table, and some of each other kind; the others' SQL is compared outside the tests.
CHECKED = ("gate_", "block_gate", "control_pruned", "footprint", "search_part", "fidelity_bounds", "fidelity_trunc", "measure_prob", "collapse", "top_outcomes", "purity", "expect_z", "sample_outcomes", "changed_", "zero_blocks", "outcome_", "asof_level", "dedup_blocks", "random_circuit", "qaoa_grid", "path_sum", "tensor", "cogroup", "rank_pruned", "bitplane_", "interval_", "worst_", "noise_state")
WITH_SQL = [n for n in QUERIES if n in SQL and n.startswith(CHECKED)]


def dense(sf, with_k=False):
    events = pd.read_parquet(f"{sf}/events.parquet").sort_values("event_id")
    a = np.zeros(1024, complex)
    a[: len(events)] = events.value.to_numpy()
    if with_k:
        a[: len(events)] += 1j * events.props.map(lambda s: json.loads(s)["k"]).to_numpy()
    return a / np.linalg.norm(a)


def state(rows):
    a = np.zeros(1024, complex)
    for r in rows:
        a[r["idx"]] = (r["re_n"] + 1j * r["im_n"]) / 1e9
    return a


@pytest.mark.parametrize("name", WITH_SQL)
def test_whole_tables_by_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got = QUERIES[name](spark, sf)
    ours, theirs = sorted(map(tuple, got.collect())), sorted(con.execute(SQL[name]).fetchall())
    assert len(ours) == len(theirs)
    slack = [c.endswith(("_n", "_m")) for c in got.columns]  # the last digit of rounded values
    assert not [(a, b) for a, b in zip(ours, theirs, strict=True) if any(abs(x - y) > 1 if s else x != y for x, y, s in zip(a, b, slack, strict=True))]


def test_the_last_rows_are_read(spark, sf):
    assert {r["idx"] for r in QUERIES["gate_z_events"](spark, sf).collect()} >= {512, 999}


@pytest.mark.parametrize("name,target,controls", [("offset", 2, ()), ("block", 6, ()), ("rank", 9, ()), ("controls", 6, (1, 7, 9))])
def test_block_gates_on_all_events(spark, sf, name, target, controls):
    a = dense(sf, with_k=True)
    m = np.array([[1, 1], [1, -1]]) / np.sqrt(2) if name != "controls" else np.array([[1 + 1j, 1 - 1j], [1 - 1j, 1 + 1j]]) / 2
    b = a.copy()
    for i in range(1024):
        if not i >> target & 1 and all(i >> c & 1 for c in controls):
            j = i | 1 << target
            b[i], b[j] = m @ a[[i, j]]
    assert np.abs(state(QUERIES[f"block_gate_{name}"](spark, sf).collect()) - b).max() < 2e-9


def test_fourier_transform_of_all_events(spark, sf):
    want = np.fft.ifft(dense(sf)) * 32
    got = np.zeros(1024, complex)
    for r in QUERIES["qft_events"](spark, sf).collect():
        got[r["idx"]] = (r["re_m"] + 1j * r["im_m"]) / 1e6
    assert np.abs(got - want).max() < 2e-6


def test_codec_blocks_hold_the_whole_of_lineitem(spark, sf):
    from ampstate import workloads

    line = pd.read_parquet(f"{sf}/lineitem.parquet")
    got = workloads.snapshots(spark, sf).where("dataset = 'discounts'").orderBy("block_id").collect()
    assert [len(r["values"]) for r in got] == [min(4096, len(line) - k) for k in range(0, len(line), 4096)]
    assert sorted(x for r in got for x in r["values"]) == sorted(line.l_discount)
