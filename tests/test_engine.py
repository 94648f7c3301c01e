"""Row and block engines against the dense reference, for every segment of target and control."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from ampstate.operators import alternatives, fidelity, measure, rows, states
from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate, ccx, cp, cx
from ampstate.plans import blocks, builders, checkpoint, planner
from ampstate.plans.adaptive import BudgetExceeded, Policy
from ampstate.plans.segments import Layout, classify
from tests import ref

MIXED = Circuit(5, (Gate("H", 0), Gate("H", 4), cx(0, 3), cx(4, 1), Gate("T", 2), Gate("SX", 3), Gate("SY", 2), cp(4, 0, 0.7), ccx(0, 4, 2), Gate("RX", 1, (3,), (0.4,)), Gate("U3", 4, (1, 2), (0.3, 0.2, 0.9)), Gate("Y", 0), Gate("X", 4, (3,)), Gate("H", 4)))


def test_rows_match_dense(spark):
    assert np.allclose(ref.dense(rows.run(spark, MIXED), 5), ref.run(MIXED))


@pytest.mark.parametrize(("log2_b", "log2_r", "mode"), [(2, 1, "stages"), (0, 2, "per_gate"), (5, 0, "stages"), (1, 2, "stages")])
def test_blocks_match_dense(spark, log2_b, log2_r, mode):
    got = blocks.run(spark, MIXED, Layout(5, log2_b, log2_r), mode=mode)
    assert np.allclose(ref.dense(got.rows(), 5), ref.run(MIXED))


def test_other_forms_of_a_gate(spark):
    state = rows.run(spark, Circuit(4, (Gate("H", 0), Gate("T", 0), cx(0, 2), Gate("RY", 3, (), (0.3,)))))
    dense = ref.dense(state, 4)
    for g in (Gate("H", 2), Gate("SX", 0)):
        want = ref.apply(dense, g)
        assert np.allclose(ref.dense(rows.apply_join(state, g), 4), want)
        assert np.allclose(ref.dense(rows.apply_kron(state, g, 4), 4), want)
    g = Gate("H", 1, (0, 2))
    assert np.allclose(ref.dense(rows.apply_kron(state, g, 4), 4), ref.apply(dense, g))


def test_no_exchange_for_diagonal_and_flip(spark):
    state = states.uniform(spark, 4)
    for g in (Gate("T", 1), cx(0, 2), cp(1, 3, 0.2)):
        assert "Exchange" not in rows.apply(state, g)._jdf.queryExecution().executedPlan().toString()


def test_qft_of_basis(spark):
    c = builders.qft(4, 0b0110)
    got = ref.dense(blocks.run(spark, c, Layout(4, 2, 1)).rows(), 4)
    assert np.allclose(got, np.exp(2j * np.pi * np.arange(16) * 6 / 16) / 4)
    assert np.allclose(ref.run(builders.qft(4, 6, "basic")), ref.run(c))
    assert len(builders.qft(36, int("01" * 18, 2), "basic").gates) == 3258


def test_search_and_square_root():
    state = np.abs(ref.run(builders.search(4, 11, 3))) ** 2
    assert state[11] == pytest.approx(np.sin(7 * np.arcsin(0.25)) ** 2)
    state = np.abs(ref.run(builders.search_sqrt(3, 25, 2))) ** 2
    assert state.argmax() & 7 == 5
    assert state[5] > 0.9


def test_qaoa_gate_counts():
    for n, gates in ((42, 336), (43, 344)):
        edges = [(i, (i + d) % n, 1.0) for i in range(n) for d in (1, 2)]
        assert len(builders.qaoa(n, edges, [0.1], [0.2]).gates) == gates
    graph = builders.pairing_graph(8)
    assert all(sum(v in e[:2] for e in graph) == 4 for v in range(8))


def test_stages_need_fewer_exchanges():
    c = builders.qft(10)
    layout = Layout(10, 4, 3)
    assert planner.exchanges(planner.plan(c, layout)) < planner.exchanges(planner.plan(c, layout, "per_gate"))
    assert [classify(q, layout) for q in (3, 4, 6, 7)] == ["offset", "block", "block", "rank"]


def test_fusion_keeps_the_state():
    c = Circuit(3, (Gate("H", 0), Gate("T", 0), cx(0, 1), Gate("SX", 0), Gate("H", 1), Gate("H", 1), Gate("T", 2), Gate("H", 2)))
    fused = planner.fused(c.gates)
    assert len(fused) < len(c.gates)
    assert np.allclose(ref.run(Circuit(3, fused)), ref.run(c))


def test_cache_changes_nothing_and_hits(spark):
    c = builders.hadamard_all(6)
    some = [blocks.run(spark, c, Layout(6, 1, 1), cache_lines=k) for k in (0, 64)]
    a, b = ([bytes(r["payload"]) for r in x.blocks.orderBy("block_id").collect()] for x in some)
    assert a == b
    assert sum(m["cache_hits"] for m in some[1].metrics) > 0


@pytest.mark.parametrize("scope", ["rank", "global"])
def test_budget_loosens_the_bound(spark, scope):
    c = builders.random_grid(3, 3, 6)
    need = sum(r["cb_bytes"] for r in blocks.run(spark, c, Layout(9, 6, 1)).blocks.collect())
    policy = Policy(need * 6 // 10 + 2 * 2 * 16 * 64, scope=scope, on_exhausted="flag")
    got = blocks.run(spark, c, Layout(9, 6, 1), policy=policy)
    deltas = got.deltas(policy)
    assert max(deltas) > 0
    assert deltas == sorted(deltas)
    ideal = rows.run(spark, c)
    f = fidelity.exact(ideal, got.rows()).first()[0]
    assert f >= fidelity.lower_bound(deltas * 200, "linear") - 1e-9
    assert f <= 1 + 1e-9


def test_next_step_loosens_after_the_fact(spark):
    """A stage over its budget stands, and only what follows uses the looser level."""
    c, layout = builders.random_grid(3, 3, 6), Layout(9, 6, 1)
    need = sum(r["cb_bytes"] for r in blocks.run(spark, c, layout).blocks.collect())
    policy = Policy(need * 6 // 10 + 2 * 2 * 16 * 64, timing="next_step", on_exhausted="flag")
    got = blocks.run(spark, c, layout, policy=policy)
    over = [max(m["over"] for m in got.metrics if m["step"] == s) for s in sorted({m["step"] for m in got.metrics})]
    deltas = got.deltas(policy)
    first = over.index(True)
    assert not any(deltas[: first + 1])
    assert deltas[first + 1] > 0


def test_constant_blocks_are_one_amplitude(spark):
    got = blocks.run(spark, builders.hadamard_all(6), Layout(6, 4, 1))
    assert {(r["codec"], r["cb_bytes"] < 64) for r in got.blocks.collect()} == {("constant", True)}
    assert np.allclose(ref.dense(got.rows(), 6), 1 / 8)


def test_fused_circuits_give_the_same_state(spark):
    assert np.allclose(ref.dense(blocks.run(spark, MIXED, Layout(5, 2, 1), fuse=True).rows(), 5), ref.run(MIXED))


def test_budget_that_cannot_be_met(spark):
    with pytest.raises(Exception, match=BudgetExceeded.__name__):
        blocks.run(spark, builders.random_grid(2, 2, 4), Layout(4, 2, 1), policy=Policy(1))


def test_resumed_run_is_the_whole_run(spark, tmp_path):
    c = builders.qft(5, 9)
    layout = Layout(5, 2, 2)
    whole = blocks.run(spark, c, layout)
    half = blocks.run(spark, c, layout, stop_after=2)
    checkpoint.save(spark, half, c, f"file://{tmp_path}/c")
    rest = checkpoint.resume(spark, c, f"file://{tmp_path}/c")
    assert np.array_equal(ref.dense(rest.rows(), 5), ref.dense(whole.rows(), 5))
    with pytest.raises(ValueError, match="another circuit"):
        checkpoint.load(spark, builders.qft(5, 8), f"file://{tmp_path}/c")


def test_measurement(spark):
    state = rows.run(spark, Circuit(3, (Gate("H", 0), cx(0, 1))))
    p = measure.prob(state, 0).first()
    assert p["p0"] == pytest.approx(0.5)
    assert np.allclose(ref.dense(measure.collapse(state, 1, 1), 3)[3], 1)
    assert measure.purity(state, 0).first()[0] == pytest.approx(0.5)
    assert measure.is_product(state, 2)
    assert measure.is_uniform(state, [0])
    assert measure.is_classical(states.basis(spark, 3, 5), 5)
    shots = spark.createDataFrame([(i, (i + 0.5) / 10) for i in range(10)], "shot long, u double")
    assert [r["idx"] for r in measure.sample(state, shots, 1).orderBy("shot").collect()] == [0] * 5 + [3] * 5
    deep = measure.sample(states.uniform(spark, 6), spark.range(64).select(F.col("id").alias("shot"), ((F.col("id") + 0.5) / 64).alias("u")), 2, 4)
    assert [(r["shot"], r["idx"]) for r in deep.orderBy("shot").collect()] == [(i, i) for i in range(64)]
    z = {r["mask"]: r["value"] for r in measure.expect_z(state, [1, 3]).collect()}
    assert z[1] == pytest.approx(0)
    assert z[3] == pytest.approx(1)


@pytest.mark.parametrize("how", [alternatives.path_amplitudes, alternatives.contracted_amplitudes])
def test_amplitudes_without_a_state(spark, how):
    for c in (MIXED, builders.qft(3, 5), builders.random_grid(2, 2, 5)):
        want = ref.run(c)
        outputs = list(range(0, 1 << c.n, 3))
        got = {r["idx"]: complex(r["re"], r["im"]) for r in how(spark, c, outputs).collect()}
        assert np.allclose([got.get(o, 0) for o in outputs], want[outputs])


def test_untouched_blocks_keep_their_bytes(spark):
    state = blocks.from_rows(rows.run(spark, Circuit(5, tuple(Gate("H", q) for q in range(5)))), Layout(5, 2, 1))
    c = Circuit(5, (Gate("H", 0, (4,)), Gate("T", 1, (4, 3))))
    assert blocks.takes_part(planner.plan(c, Layout(5, 2, 1))[0]) is not None
    after = blocks.run(spark, c, Layout(5, 2, 1), state=state)
    was, now = ({r["block_id"]: bytes(r["digest"]) for r in x.collect()} for x in (state, after.blocks))
    assert [b for b in was if was[b] != now[b]] == [4, 5, 6, 7]
    assert blocks.metrics_df(spark, after, Policy.fixed(0.0)).count() == 2  # the idle rank's sizes too
    assert np.allclose(ref.dense(after.rows(), 5), ref.run(Circuit(5, (*(Gate("H", q) for q in range(5)), *c.gates))))


def test_batches_of_gates_code_less(spark):
    c, layout = builders.random_grid(2, 3, 8), Layout(6, 4, 1)
    together, apart = (blocks.run(spark, c, layout, policy=Policy.fixed(1e-3), batch=b) for b in (True, False))
    assert sum(m["lossy_events"] for m in together.metrics) < sum(m["lossy_events"] for m in apart.metrics)
    ideal = rows.run(spark, c)
    assert fidelity.exact(ideal, together.rows()).first()[0] > 0.98


def test_bad_input():
    for make in (lambda: Gate("H", 1, (1,)), lambda: Gate("NOPE", 0), lambda: Gate("MATRIX", 0, (), (), (1, 1, 0, 1)), lambda: Circuit(63), lambda: Circuit(2, (Gate("H", 2),)), lambda: Layout(4, 3, 2)):
        with pytest.raises(ValueError):
            make()
