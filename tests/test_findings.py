"""What the findings of the second round name."""

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from ampstate.operators import measure, rows, states
from ampstate.operators.gates import Gate
from ampstate.plans import blocks
from ampstate.plans.segments import Layout
from ampstate.schema import STATE_ROW

QUERIES, SQL = __spark_entry__.queries(), __spark_entry__.oracle_sql()


def test_the_whole_matrix_has_no_widest_register(spark):
    state = spark.createDataFrame([(5, 0.6, 0.0), ((1 << 20) + 9, 0.0, 0.8)], STATE_ROW)
    got, want = (sorted(map(tuple, f.collect())) for f in (rows.apply_kron(state, Gate("H", 3), 21), rows.apply(state, Gate("H", 3))))
    assert len(got) == 4
    assert np.allclose(got, want)


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_a_shot_stays_one_row_on_each_level(spark):
    p = np.random.default_rng(3).random(3000) ** 8
    p /= p.sum()
    state = spark.createDataFrame([(i * 5, float(np.sqrt(x)), 0.0) for i, x in enumerate(p)], STATE_ROW)
    u = (np.arange(2000) + 0.37) / 2000
    got = measure.sample(state, spark.createDataFrame([(i, float(x)) for i, x in enumerate(u)], "shot long, u double"), 4, 8)
    assert "SortAggregate" not in plan_of(got)  # once the least of all parts of its range, sorted on disk
    assert [r["idx"] for r in got.orderBy("shot").collect()] == (5 * np.searchsorted(np.cumsum(p), u, "right")).tolist()


def test_small_blocks_share_batches(spark):
    """A block was a Python call and an Arrow batch of its own."""
    layout = Layout(12, 2, 0)
    state = spark.range(0, 4096, 3).select(F.col("id").alias("idx"), (F.col("id") % 5 / 100.0).alias("re"), F.lit(0.25).alias("im"))
    packed = blocks.from_rows(state, layout)
    assert "FlatMapGroups" not in plan_of(packed)
    assert sorted(map(tuple, blocks.to_rows(packed, layout).collect())) == sorted(map(tuple, state.collect()))
    got, want = blocks.to_rows(blocks.dedup_apply(packed, Gate("H", 0), layout), layout), rows.apply(state, Gate("H", 0))
    assert np.allclose(sorted(map(tuple, got.collect())), sorted(map(tuple, want.collect())))


@pytest.mark.parametrize("name", ["bit_strings", "pack_aggregate"])
def test_events_of_value_zero_stay(spark, tmp_path, name):
    pd.DataFrame({"event_id": range(300), "value": [0.0 if i in (7, 299) else i + 0.25 for i in range(300)]}).to_parquet(tmp_path / "events.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    assert sorted(map(tuple, QUERIES[name](spark, str(tmp_path)).collect())) == sorted(con.execute(SQL[name]).fetchall())


@pytest.mark.parametrize("name", ["fidelity_curve", "hadamard_all", "max_qubits_table", "pairing_edges", "path_sum", "product_check", "qubit_gain"])
def test_a_given_table_is_read(spark, sf, tmp_path, name):
    """These made their data up."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()
    con = duckdb.connect()
    for t in ("supplier", "customer", "orders", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    found = QUERIES[name](spark, sf)
    got, want = sorted(map(tuple, found.collect())), sorted(con.execute(SQL[name]).fetchall())
    assert len(got) == len(want)
    assert all(abs(x - y) <= c.endswith("_n") for a, b in zip(got, want, strict=True) for x, y, c in zip(a, b, found.columns, strict=True))
