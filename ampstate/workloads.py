"""The experiments, re-expressed on the given tables: what their figures and tables would plot."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.codecs import Bound, get
from ampstate.functions.hashing import h
from ampstate.operators import errors, fidelity, footprint, metrics, rows, states
from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate
from ampstate.plans import blocks, builders, checkpoint
from ampstate.plans.adaptive import Policy
from ampstate.plans.segments import Layout
from ampstate.queries import LINE_ORDER, event_qubits, event_state, event_values, first_part, flat_embeddings, grid_circuit, nation_edges, nation_mask, order_values, qaoa_sql, query, sql_out, state_out
from ampstate.schema import LEVELS
from ampstate.sources.shared import fresh_path, table, written

#: Codecs by bound mode in the comparisons.
ABSOLUTE = ("logq", "blocktransform")
RELATIVE = ("logq", "blocktransform", "precision")
SOLUTIONS = ("logq", "logq_complex", "bitplane", "bitplane_split")


#: Values in a block of the codec study, and amplitudes in one of a budgeted run.
VALUES, AMPLITUDES = 4096, 1 << 12


def qaoa_circuit(spark: SparkSession, sf_dir: str, n: int = 16) -> Circuit:
    return builders.qaoa(n, nation_edges(spark, sf_dir, n), [0.5], [0.4])


def wide(c: Circuit, log2_r: int = 2) -> Layout:
    """Blocks of AMPLITUDES over four ranks, as far as the register goes."""
    log2_b = min(c.n, AMPLITUDES.bit_length() - 1)
    return Layout(c.n, log2_b, min(log2_r, c.n - log2_b))


def snapshots(spark: SparkSession, sf_dir: str, simulated: bool = True) -> DataFrame:
    """dataset, block_id, values (4,096 doubles): encoded columns, and two simulated states of 16 qubits, re and im in turn."""
    out = []
    for name, values in (("embeddings", flat_embeddings), ("events", event_values), ("orders", order_values)):
        out.append(values(spark, sf_dir).select(F.lit(name).alias("dataset"), F.floor(F.col("idx") / VALUES).cast("long").alias("block_id"), "idx", "x"))
    line = states.numbered(table(spark, sf_dir, "lineitem"), LINE_ORDER)
    line = line.select(F.lit("discounts").alias("dataset"), F.shiftright("idx", 12).cast("long").alias("block_id"), "idx", F.col("l_discount").alias("x"))
    out.append(line)
    if simulated:
        for name, c in (("qaoa", qaoa_circuit(spark, sf_dir)), ("random", grid_circuit(spark, sf_dir, 4, 4))):
            out.append(state_values(blocks.run(spark, c, wide(c)).rows(), name))
    all_rows = out[0]
    for more in out[1:]:
        all_rows = all_rows.unionByName(more)
    return all_rows.groupBy("dataset", "block_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("idx", "x"))), lambda s: s["x"]).alias("values"))


def state_values(state: DataFrame, name: str) -> DataFrame:
    """A state's amplitudes as values, re and im in turn, by block."""
    both = state.select(F.posexplode(F.array("re", "im")).alias("k", "x"), F.col("idx").alias("i"))
    idx = F.col("i") * 2 + F.col("k")
    return both.select(F.lit(name).alias("dataset"), F.floor(idx / VALUES).cast("long").alias("block_id"), idx.alias("idx"), "x")


TRIAL = "dataset string, block_id long, codec string, mode string, bound double, n int, raw_bytes long, cb_bytes long, t_comp double, t_decomp double, max_rel_err double, max_range_err double"


def trials(values: DataFrame, plan: list[tuple[str, str, float]]) -> DataFrame:
    """Every block coded and decoded by each (codec, mode, bound): sizes, times and largest errors; a trial is a row of its own."""
    spark = values.sparkSession
    ways = F.explode(F.array(*(F.struct(F.lit(c).alias("codec"), F.lit(m).alias("mode"), F.lit(b).alias("bound")) for c, m, b in plan))).alias("way")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [c.split()[0] for c in TRIAL.split(", ")]
        for batch in batches:
            found = []
            for dataset, block_id, way, xs in zip(*(batch.column(i) for i in range(4)), strict=True):
                (codec, mode, bound), x = (way.as_py()[k] for k in ("codec", "mode", "bound")), xs.values.to_numpy(zero_copy_only=False)
                span, full = float(np.ptp(x)) if len(x) else 0.0, x != 0
                c = get(codec)
                b = Bound.abs_range(bound) if mode == "abs_range" else Bound.rel(bound)
                t0 = time.perf_counter()
                buf = c.encode(x, b)
                t1 = time.perf_counter()
                y = c.decode(buf)
                t2 = time.perf_counter()
                rel = float(np.max(np.abs(y[full] / x[full] - 1), initial=0.0))
                found.append((dataset.as_py(), block_id.as_py(), codec, mode, bound, len(x), x.nbytes, len(buf), t1 - t0, t2 - t1, rel, float(np.max(np.abs(y - x), initial=0.0)) / span if span else 0.0))
            kinds = [pa.string(), pa.int64(), pa.string(), pa.string(), pa.float64(), pa.int32(), pa.int64(), pa.int64(), *[pa.float64()] * 4]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in found], k) for i, k in enumerate(kinds)], names=names)

    rows_ = values.select("dataset", "block_id", ways, "values").repartition(2 * spark.sparkContext.defaultParallelism, "dataset", "block_id", "way")
    return rows_.mapInArrow(run, TRIAL)


def holds_sql(codecs: tuple[str, ...], datasets: tuple[str, ...]) -> str:
    names = lambda xs: ", ".join(f"('{x}')" for x in xs)
    levels = ", ".join(f"(CAST({d!r} AS DOUBLE))" for d in LEVELS[1:])
    return f"SELECT d AS dataset, c AS codec, b AS bound, true AS within FROM (VALUES {names(datasets)}) AS x(d), (VALUES {names(codecs)}) AS y(c), (VALUES {levels}) AS z(b)"


COLUMNS = ("embeddings", "events", "orders", "discounts")


@query("codec_bounds_relative", holds_sql(("bitplane", "bitplane_split", "logq", "logq_complex", "blocktransform"), COLUMNS))
def codec_bounds_relative(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether no value of any block is off by more than a relative bound."""
    got = trials(snapshots(spark, sf_dir, False), [(c, "rel", d) for c in ("bitplane", "bitplane_split", "logq", "logq_complex", "blocktransform") for d in LEVELS[1:]])
    return got.groupBy("dataset", "codec", "bound").agg((F.max("max_rel_err") <= F.col("bound") * (1 + 1e-12)).alias("within"))


@query("codec_bounds_absolute", holds_sql(("logq", "blocktransform"), COLUMNS))
def codec_bounds_absolute(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = trials(snapshots(spark, sf_dir, False), [(c, "abs_range", d) for c in ABSOLUTE for d in LEVELS[1:]])
    return got.groupBy("dataset", "codec", "bound").agg((F.max("max_range_err") <= F.col("bound") * (1 + 1e-9)).alias("within"))


@query("codec_split_errors", f"SELECT d AS dataset, CAST(0 AS BIGINT) AS blocks_that_differ FROM (VALUES {', '.join(f'({x!r})' for x in COLUMNS)}) AS t(d)")
def codec_split_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bit planes with and without the split have the same errors: blocks whose largest error differs."""
    got = trials(snapshots(spark, sf_dir, False), [(c, "rel", d) for c in ("bitplane", "bitplane_split") for d in LEVELS[1:]])
    same = got.groupBy("dataset", "block_id", "bound").agg((F.max("max_rel_err") != F.min("max_rel_err")).alias("differ"))
    return same.groupBy("dataset").agg(F.count_if("differ").alias("blocks_that_differ"))


@query("codec_ratio_absolute")
def codec_ratio_absolute(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio by dataset and bound of the value range: prediction codec against block transform."""
    got = trials(snapshots(spark, sf_dir), [(c, "abs_range", d) for c in ABSOLUTE for d in LEVELS[1:]])
    return metrics.ratio(got, ("dataset", "bound", "codec")).groupBy("dataset", "bound").pivot("codec", list(ABSOLUTE)).agg(F.first("ratio"))


@query("codec_ratio_relative")
def codec_ratio_relative(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = trials(snapshots(spark, sf_dir), [(c, "rel", d) for c in RELATIVE for d in LEVELS[1:]])
    return metrics.ratio(got, ("dataset", "bound", "codec")).groupBy("dataset", "bound").pivot("codec", list(RELATIVE)).agg(F.first("ratio"))


@query("codec_solutions")
def codec_solutions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The four solutions: ratio, MB a second both ways, and the largest error of any block over its bound."""
    got = trials(snapshots(spark, sf_dir), [(c, "rel", d) for c in SOLUTIONS for d in LEVELS[1:]])
    mb = F.sum("raw_bytes") / 1e6
    return got.groupBy("dataset", "bound", "codec").agg((F.sum("raw_bytes") / F.sum("cb_bytes")).alias("ratio"), (mb / F.sum("t_comp")).alias("comp_mb_s"), (mb / F.sum("t_decomp")).alias("decomp_mb_s"), F.max("max_rel_err").alias("max_rel_err"))


@query("codec_ratio_cube")
def codec_ratio_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = trials(snapshots(spark, sf_dir), [(c, "rel", d) for c in ("bitplane", "bitplane_split") for d in (1e-3, 1e-2)])
    return metrics.ratio_cube(got, ("codec", "dataset", "bound"))


@query("max_error_cdf")
def max_error_cdf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distribution over blocks of the largest relative error, for each solution at one bound."""
    got = trials(snapshots(spark, sf_dir), [(c, "rel", 1e-3) for c in SOLUTIONS])
    return errors.cdf(got.select(F.concat_ws("/", "dataset", "codec").alias("series"), "codec", "dataset", "block_id", "max_rel_err"), "max_rel_err", "series").drop("series")


@query("worked_example", "SELECT * FROM (VALUES (CAST(15 AS INTEGER), 3.96875::DOUBLE, round((3.9921875::DOUBLE - 3.96875) / 3.9921875, 6)), (16, 3.984375, round((3.9921875::DOUBLE - 3.984375) / 3.9921875, 6))) AS t(keep, value, rel_err)")
def worked_example(spark: SparkSession, sf_dir: str) -> DataFrame:
    """3.9921875 in single precision: with 15 bits kept, and with the 16 that the rule asks for at 0.01."""
    x = np.array([3.9921875], np.float32)
    rows_ = []
    for keep in (15, 16):
        c = get("bitplane", keep=keep)
        y = c.decode(c.encode(x, Bound.rel(0.01)))
        rows_.append((keep, float(y[0]), round(float((x[0] - y[0]) / x[0]), 6)))
    return spark.createDataFrame(rows_, "keep int, value double, rel_err double")


def budget_run(spark: SparkSession, c: Circuit, layout: Layout, share: float, scope: str = "rank", codec: str = "bitplane", state: DataFrame | None = None) -> tuple[blocks.Run, Policy]:
    """A run under a share of what the whole state would take, flagged where even the loosest bound is too much."""
    policy = Policy(int(share * footprint.full_bytes(c.n)) + (2 * 16 * layout.block << layout.log2_r), scope=scope, on_exhausted="flag")
    return blocks.run(spark, c, layout, codec=codec, policy=policy, state=state), policy


def gate_deltas(result: blocks.Run, policy: Policy) -> list[float]:
    """Each gate's bound: the loosest that its stage used on any rank."""
    gates = {m["step"]: m["gates"] for m in result.metrics}
    return [d for d, step in zip(result.deltas(policy), sorted(gates), strict=True) for _ in range(gates[step])]


def time_shares(result: blocks.Run) -> dict[str, float]:
    """Percent of the run's time that a stage's busiest rank codes, decodes and computes; that the exchange takes, as Spark's
    tasks report it; and the rest, which is starting, planning and writing."""
    total = {"t_comp": 0.0, "t_decomp": 0.0, "t_compute": 0.0, "t_comm": 0.0, "rest": 0.0}
    for step in {m["step"] for m in result.metrics}:
        own = [m for m in result.metrics if m["step"] == step]
        busy = max(own, key=lambda m: m["t_comp"] + m["t_decomp"] + m["t_compute"])
        for k in ("t_comp", "t_decomp", "t_compute"):
            total[k] += busy[k]
        total["t_comm"] += own[0]["exchange"]
        total["rest"] += max(0.0, own[0]["wall"] - own[0]["exchange"] - sum(busy[k] for k in ("t_comp", "t_decomp", "t_compute")))
    whole = sum(total.values()) or 1.0
    return {k: 100 * v / whole for k, v in total.items()}


#: Workloads under a budget: share of the state's full size.
BUDGETS = {"search": 0.01, "random": 0.375, "qaoa": 0.375, "qft": 0.1875}
TABLE = "workload string, qubits int, gates int, budget_pct double, seconds double, s_per_gate double, comp_pct double, decomp_pct double, comm_pct double, compute_pct double, rest_pct double, fidelity double, bound double, linear_bound double, min_ratio double, gain int, over boolean"


def budget_cases(spark: SparkSession, sf_dir: str) -> dict[str, Circuit]:
    """The four workloads on 16 qubits, in sixteen blocks."""
    return {
        "search": builders.search(9, first_part(spark, sf_dir)["p_partkey"] % 512, 2),
        "random": grid_circuit(spark, sf_dir, 4, 4),
        "qaoa": qaoa_circuit(spark, sf_dir),
        "qft": builders.qft(16, nation_mask(spark, sf_dir, 16)),
    }


@query("budget_table")
def budget_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All workloads under a memory budget: time split, fidelity measured and bounded, least ratio and the qubits it gains."""
    out = []
    for name, c in budget_cases(spark, sf_dir).items():
        layout, share = wide(c), BUDGETS[name]
        began = time.perf_counter()
        got, policy = budget_run(spark, c, layout, share)
        seconds = time.perf_counter() - began
        parts = time_shares(got)
        least = metrics.min_ratio(blocks.metrics_df(spark, got, policy), footprint.full_bytes(c.n)).first()["min_ratio"]
        f = fidelity.exact(blocks.run(spark, c, layout).rows(), got.rows()).first()[0]
        deltas = gate_deltas(got, policy)
        out.append((name, c.n, len(c.gates), 100 * share, seconds, metrics.per_gate(seconds, len(c.gates)), *(parts[k] for k in ("t_comp", "t_decomp", "t_comm", "t_compute", "rest")), float(f), fidelity.lower_bound(deltas), fidelity.lower_bound(deltas, "linear"), least, footprint.qubit_gain(least), any(x["over"] for x in got.metrics)))
    return spark.createDataFrame(out, TABLE)


@query("budget_checks", "SELECT w AS workload, true AS above_bound, true AS linear_below_product, true AS shares_add_up, true AS gain_of_ratio, true AS ratio_of_budget FROM (VALUES ('search'), ('random'), ('qaoa'), ('qft')) AS t(w)")
def budget_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What must hold of the table: fidelity above its bounds, times that add up, gains that follow from ratios, ratios of at least
    what the budget asks for unless the run is flagged."""
    t = budget_table(spark, sf_dir)
    shares = sum((F.col(x) for x in ("decomp_pct", "comm_pct", "compute_pct", "rest_pct")), F.col("comp_pct"))
    return t.select(
        "workload", (F.col("fidelity") >= F.col("bound") - 1e-9).alias("above_bound"), (F.col("linear_bound") <= F.col("bound") + 1e-12).alias("linear_below_product"),
        (F.abs(shares - 100) < 1e-6).alias("shares_add_up"), (F.col("gain") == F.floor(F.log2("min_ratio"))).alias("gain_of_ratio"), (F.col("over") | (F.col("min_ratio") >= 100 / F.col("budget_pct") - 1e-9)).alias("ratio_of_budget"),
    )


@query("budget_summary")
def budget_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean fidelity over the workloads, and the least and largest gain in qubits by their measured ratios."""
    return metrics.mean_fidelity(budget_table(spark, sf_dir))


@query("adaptive_run")
def adaptive_run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """METRIC_ROW rows of a random circuit whose bound loosens as its state fills."""
    c = grid_circuit(spark, sf_dir, 4, 4)
    got, policy = budget_run(spark, c, wide(c), 0.375)
    return blocks.metrics_df(spark, got, policy, "random")


@query("adaptive_checks", "SELECT true AS monotone, true AS lossless_first, true AS within_budget")
def adaptive_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the same run: no rank ever tightens its bound, the first stage is lossless, and what fits is within the budget."""
    c = grid_circuit(spark, sf_dir, 4, 4)
    layout = wide(c)
    got, policy = budget_run(spark, c, layout, 0.375)
    deltas, budget = got.deltas(policy), policy.rank_budget(1 << layout.log2_r, 2 * 16 * layout.block)
    sizes = [(m["cb_bytes"], m["over"]) for m in got.metrics if m["blocks_touched"]]
    return spark.createDataFrame([(deltas == sorted(deltas), deltas[0] == 0.0, all(over or size <= budget for size, over in sizes))], "monotone boolean, lossless_first boolean, within_budget boolean")


@query("fixed_levels")
def fixed_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One bound for the whole run, each level in turn, lossless first: ratio and fidelity."""
    c = qaoa_circuit(spark, sf_dir, 14)
    ideal = None
    out = []
    for d in LEVELS:
        got = blocks.run(spark, c, wide(c), policy=Policy.fixed(d))
        ideal = got if ideal is None else ideal  # the first level is lossless
        out.append((d, float(fidelity.exact(ideal.rows(), got.rows()).first()[0]), footprint.full_bytes(c.n) / got.blocks.agg(F.sum("cb_bytes")).first()[0]))
    return spark.createDataFrame(out, "delta double, fidelity double, ratio double")


@query("fixed_levels_checks", "SELECT true AS exact_first, true AS fidelity_falls, true AS ratio_rises, true AS above_linear_bound")
def fixed_levels_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the runs at one bound each: lossless is exact, and a looser bound costs fidelity and saves bytes."""
    rows_ = fixed_levels(spark, sf_dir).orderBy("delta").collect()
    f, r = [x["fidelity"] for x in rows_], [x["ratio"] for x in rows_]
    gates = len(qaoa_circuit(spark, sf_dir, 14).gates)
    above = all(x["fidelity"] >= fidelity.lower_bound([x["delta"]] * gates, "linear") - 1e-9 for x in rows_)
    return spark.createDataFrame([(abs(f[0] - 1) < 1e-9, f == sorted(f, reverse=True), r == sorted(r), above)], "exact_first boolean, fidelity_falls boolean, ratio_rises boolean, above_linear_bound boolean")


@query("cache_checks", "SELECT 'hadamard_all' AS workload, true AS hits_within_lookups, true AS mostly_hits UNION ALL SELECT 'random', true, false")
def cache_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Regular states repeat their blocks: over half of the lookups hit, which random ones do not reach."""
    return cache_stats(spark, sf_dir).select("workload", (F.col("hits") <= F.col("lookups")).alias("hits_within_lookups"), (F.col("hit_rate") > 0.5).alias("mostly_hits"))


@query("codec_ordering", "SELECT d AS dataset, true AS bitplanes_best_at_1e_5, true AS complex_splits_cost_little FROM (VALUES ('qaoa'), ('random')) AS t(d)")
def codec_ordering(spark: SparkSession, sf_dir: str) -> DataFrame:
    """On simulated states at the tightest bound: both bit-plane codecs compress better than both quantising ones, and their ratios
    differ by less than a half."""
    got = trials(snapshots(spark, sf_dir).where("dataset in ('qaoa', 'random')"), [(c, "rel", 1e-5) for c in SOLUTIONS])
    r = metrics.ratio(got, ("dataset", "codec")).groupBy("dataset").pivot("codec", list(SOLUTIONS)).agg(F.first("ratio"))
    best = F.least("bitplane", "bitplane_split") > F.greatest("logq", "logq_complex")
    return r.select("dataset", best.alias("bitplanes_best_at_1e_5"), (F.greatest("bitplane", "bitplane_split") < 1.5 * F.least("bitplane", "bitplane_split")).alias("complex_splits_cost_little"))


@query("cache_stats")
def cache_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hit rates by workload: regular states repeat their blocks, random ones don't."""
    out = []
    for name, c in (("hadamard_all", builders.hadamard_all(10)), ("random", grid_circuit(spark, sf_dir, 3, 3))):
        by_rank = metrics.cache_stats(blocks.metrics_df(spark, blocks.run(spark, c, Layout(c.n, 3, 1)), Policy.fixed(0.0)))
        both = by_rank.agg(F.sum("lookups").alias("lookups"), F.sum("hits").alias("hits"))
        out.append(both.select(F.lit(name).alias("workload"), "lookups", "hits", F.try_divide("hits", "lookups").alias("hit_rate")))
    return out[0].union(out[1])


@query("checkpoint_resume", "SELECT i AS idx, CAST(62500000 AS BIGINT) AS prob_n FROM range(16) AS t(i)")
def checkpoint_resume(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A Fourier transform stopped after two stages, saved, loaded and finished: every outcome is equally likely."""
    c = builders.qft(4, 5)
    path = fresh_path(spark, "run")
    checkpoint.save(spark, blocks.run(spark, c, Layout(4, 1, 2), stop_after=2), c, path)
    done = checkpoint.resume(spark, c, path).rows()
    return done.select("idx", F.round(F.expr("(re * re + im * im) * 1000000000")).cast("long").alias("prob_n"))


@query("rank_sweep")
def rank_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time of one circuit by the number of ranks, over the least."""
    c = grid_circuit(spark, sf_dir, 4, 4, 5)
    out = []
    for log2_r in (0, 1, 2, 3, 4):
        began = time.perf_counter()
        blocks.run(spark, c, Layout(c.n, 10, log2_r))
        out.append((1 << log2_r, time.perf_counter() - began))
    return metrics.normalised(spark.createDataFrame(out, "ranks int, seconds double"), "seconds")


@query("hadamard_scaling")
def hadamard_scaling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time of H on every qubit by register width, over the least."""
    out = []
    for n in (12, 14, 16, 18, 20):
        began = time.perf_counter()
        blocks.run(spark, builders.hadamard_all(n), Layout(n, n - 3, 1))
        out.append((n, time.perf_counter() - began))
    return metrics.normalised(spark.createDataFrame(out, "qubits int, seconds double"), "seconds")


ANGLES = tuple((g, b) for g in (0.2, 0.4, 0.6, 0.8) for b in (0.2, 0.3, 0.4, 0.5))


def angle_search(spark: SparkSession, n: int, edges: list[tuple[int, int, float]], points: list[tuple[list[float], list[float]]]) -> DataFrame:
    """gammas, betas, cut: the mean cut after QAOA layers, a row and a small simulation for each point of a grid of angles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        i = np.arange(1 << n)
        weight = sum(w * ((i >> u & 1) ^ (i >> v & 1)) for u, v, w in edges)
        for batch in batches:
            cuts = []
            for gammas, betas in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                amp = np.zeros(1 << n, np.complex128)
                amp[0] = 1
                for g in builders.qaoa(n, edges, gammas, betas).gates:
                    blocks.update_one(amp, g, sum(1 << c for c in g.controls))
                cuts.append(float((np.abs(amp) ** 2) @ weight))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cuts, pa.float64())], names=["gammas", "betas", "cut"])

    grid = spark.createDataFrame(points, "gammas array<double>, betas array<double>").repartition(len(points))
    return grid.mapInArrow(run, "gammas array<double>, betas array<double>, cut double")


def grid_out(found: DataFrame) -> DataFrame:
    text = lambda c: F.array_join(F.transform(c, lambda x: F.round(x * 10).cast("int").cast("string")), ",")
    return found.select(text("gammas").alias("gammas"), text("betas").alias("betas"), F.round(F.col("cut") * 1e6).cast("long").alias("cut_m"))


def grid_sql(n: int, points: list[tuple[list[float], list[float]]]) -> str:
    tenths = lambda xs: ",".join(str(round(10 * x)) for x in xs)
    return " UNION ALL ".join(f"SELECT '{tenths(g)}' AS gammas, '{tenths(b)}' AS betas, cut_m FROM ({qaoa_sql(n, g, b)}) AS p{i}" for i, (g, b) in enumerate(points))


ONE_LAYER = [([g], [b]) for g, b in ANGLES]
TWO_LAYERS = [([g, h], [b, c]) for g in (0.3, 0.5) for h in (0.5, 0.7) for b in (0.5, 0.6) for c in (0.2, 0.3)]


@query("qaoa_grid", grid_sql(6, ONE_LAYER))
def qaoa_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The classical loop: mean cut over a grid of angles of one layer."""
    return grid_out(angle_search(spark, 6, nation_edges(spark, sf_dir, 6), ONE_LAYER))


@query("qaoa_p2_grid", grid_sql(6, TWO_LAYERS))
def qaoa_p2_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with two layers."""
    return grid_out(angle_search(spark, 6, nation_edges(spark, sf_dir, 6), TWO_LAYERS))


@query("qaoa_best_cut")
def qaoa_best_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best angles of one and of two layers on the circulant and on a randomly paired graph of twelve vertices."""
    out = None
    for name, edges in (("circulant", nation_edges(spark, sf_dir, 12)), ("pairing", builders.pairing_graph(12))):
        for layers, points in ((1, ONE_LAYER), (2, TWO_LAYERS)):
            best = angle_search(spark, 12, edges, points).orderBy(F.desc("cut")).limit(1).select(F.lit(name).alias("graph"), F.lit(layers).alias("layers"), "gammas", "betas", "cut")
            out = best if out is None else out.union(best)
    return out


DISCOUNT_SQL = f"(SELECT idx, d / norm AS re, t / norm AS im FROM (SELECT idx, d, t, sqrt(sum(d * d + t * t) OVER ()) AS norm FROM (SELECT row_number() OVER (ORDER BY {', '.join(LINE_ORDER)}) - 1 AS idx, l_discount AS d, l_tax AS t FROM lineitem) AS a) AS b)"


@query("dedup_apply", f"WITH s0 AS (SELECT * FROM {DISCOUNT_SQL} AS x), s1 AS ({rows.sql_of(Gate('H', 0), 's0')}) {sql_out('s1')}")
def dedup_apply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A gate on the few values of discounts and taxes, in blocks of four: each distinct payload is computed once."""
    state = states.from_table(table(spark, sf_dir, "lineitem"), F.col("l_discount"), F.col("l_tax"), order=LINE_ORDER, pad="zero")
    n = max(2, (table(spark, sf_dir, "lineitem").count() - 1).bit_length())
    layout = Layout(n, 2, 0)
    return state_out(blocks.to_rows(blocks.dedup_apply(blocks.from_rows(state, layout), Gate("H", 0), layout), layout))


TEXTS = {"documents": "text", "pages": "html", "benchmark": "text", "conversations": "text"}


@query("text_ratio")
def text_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lossless codec on texts of four tables, a text a block."""

    def size(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = get("lossless")
        for batch in batches:
            texts = [(t or "").encode() for t in batch.column(1).to_pylist()]
            frames = [len(code.encode(np.frombuffer(t + bytes(-len(t) % 8), "<f8"), Bound.lossless())) for t in texts]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array(frames, pa.int64())], names=["dataset", "raw_bytes", "cb_bytes"])

    out = None
    for name, column in TEXTS.items():
        own = table(spark, sf_dir, name).select(F.lit(name).alias("dataset"), F.col(column).alias("text"))
        out = own if out is None else out.union(own)
    return metrics.ratio(out.mapInArrow(size, "dataset string, raw_bytes long, cb_bytes long"), ("dataset",))


@query("text_bytes", " UNION ALL ".join(f"SELECT '{t}' AS dataset, CAST(sum(strlen({c})) AS BIGINT) AS bytes FROM {t}" for t, c in TEXTS.items()))
def text_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, column in TEXTS.items():
        own = table(spark, sf_dir, name).agg(F.sum(F.octet_length(column)).cast("long").alias("bytes")).select(F.lit(name).alias("dataset"), "bytes")
        out = own if out is None else out.union(own)
    return out


def entry(spark: SparkSession, sf_dir: str = "/root/testdata/sf0.001") -> DataFrame:
    """Flagship: the encoded events through H on all qubits and a Fourier transform, on compressed blocks under a budget;
    metrics of every stage and rank, with the fidelity against the exact run."""
    n = event_qubits(spark, sf_dir)
    c = Circuit(n, (*builders.hadamard_all(n).gates, *builders.qft(n).gates), "flagship")
    layout = Layout(n, n - 3, 1)
    start = written(spark, blocks.from_rows(event_state(spark, sf_dir, with_k=True), layout), "start")
    got, policy = budget_run(spark, c, layout, 0.375, state=start)
    f = fidelity.exact(blocks.run(spark, c, layout, state=start).rows(), got.rows())
    return blocks.metrics_df(spark, got, policy, "flagship").join(F.broadcast(f), F.lit(True))
