"""The registered queries of the engine and their SQL.

Amplitudes and probabilities come out as whole billionths, so that engines that add in another order agree. A table is read
whole: a register is as wide as its rows need, and absent rows are zero.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.codecs.base import keep_bits
from ampstate.functions import bits
from ampstate.functions.hashing import h, h_sql
from ampstate.operators import errors, fidelity, footprint, measure, rows, states
from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate, ccx, cx
from ampstate.plans import blocks, builders
from ampstate.plans.segments import Layout, classify, control_predicate
from ampstate.schema import LEVELS
from ampstate.sources.shared import table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

NANO = 1_000_000_000


def nano(x: Column) -> Column:
    return F.round(x * NANO).cast("long")


def state_out(state: DataFrame) -> DataFrame:
    return state.select("idx", nano(F.col("re")).alias("re_n"), nano(F.col("im")).alias("im_n")).where("re_n <> 0 or im_n <> 0")


def sql_out(source: str) -> str:
    return f"SELECT idx, re_n, im_n FROM (SELECT idx, CAST(round(re * {NANO}) AS BIGINT) AS re_n, CAST(round(im * {NANO}) AS BIGINT) AS im_n FROM {source}) AS o WHERE re_n <> 0 OR im_n <> 0"


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def event_state(spark: SparkSession, sf_dir: str, with_k: bool = False, zeros: bool = False) -> DataFrame:
    im = F.get_json_object("props", "$.k").cast("double") if with_k else None
    return states.from_table(table(spark, sf_dir, "events"), F.col("value"), im, dense="event_id", pad="zero", zeros=zeros)


def event_sql(with_k: bool = False) -> str:
    im = "CAST(json_extract(props, '$.k') AS DOUBLE)" if with_k else "0.0"
    return f"(SELECT event_id AS idx, value / norm AS re, i / norm AS im FROM (SELECT event_id, value, {im} AS i, sqrt(sum(value * value + {im} * {im}) OVER ()) AS norm FROM events) AS e)"


def event_qubits(spark: SparkSession, sf_dir: str) -> int:
    return (max(table(spark, sf_dir, "events").count(), 2) - 1).bit_length()


QUBITS_SQL = "(SELECT length(bin(count(*) - 1)) AS n FROM events)"


def event_layout(n: int) -> Layout:
    """Thirty-two blocks over four ranks."""
    return Layout(n, n - 5, 2)


def flat_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows_ = table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "x"))
    return rows_.select((F.col("vec_id") * 64 + F.col("pos")).alias("idx"), F.col("x").cast("double").alias("x"))


EMBED_SQL = "(SELECT vec_id * 64 + pos AS idx, CAST(x AS DOUBLE) AS x FROM (SELECT vec_id, unnest(embedding) AS x, unnest(range(64)) AS pos FROM embeddings) AS e)"


# Closed forms and capacity -------------------------------------------------------------------------------------------


SUPPLIER_SQL = "(SELECT idx, b / norm AS re FROM (SELECT row_number() OVER (ORDER BY s_suppkey) - 1 AS idx, s_acctbal AS b, sqrt(sum(s_acctbal * s_acctbal) OVER ()) AS norm FROM supplier) AS s)"


@query("hadamard_all", sql_out(f"(SELECT j AS idx, sum(re * (1 - 2 * (bit_count(idx & j) % 2))) / sqrt(size) AS re, 0.0 AS im FROM (SELECT CAST(1 AS BIGINT) << length(bin(greatest(count(*), 2) - 1)) AS size FROM supplier) AS q, range((SELECT CAST(1 AS BIGINT) << length(bin(greatest(count(*), 2) - 1)) FROM supplier)) AS t(j), {SUPPLIER_SQL} AS s GROUP BY j, size)"))
def hadamard_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """H on every qubit of the suppliers' balances."""
    supplier = table(spark, sf_dir, "supplier")
    n = (max(supplier.count(), 2) - 1).bit_length()
    return state_out(rows.run(spark, builders.hadamard_all(n), states.from_table(supplier, F.col("s_acctbal"), order=["s_suppkey"], n=n, pad="zero")))


@query("max_qubits_table", "SELECT o_orderkey, CASE WHEN b < 16 THEN 0 ELSE CAST(length(bin(CAST(b AS BIGINT))) - 5 AS INTEGER) END AS qubits FROM (SELECT o_orderkey, floor(o_totalprice * 1000000000.0) AS b FROM orders) AS s")
def max_qubits_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The widest state that a machine of an order's price in gigabytes holds."""
    memory = F.floor(F.col("o_totalprice") * 1e9)
    return table(spark, sf_dir, "orders").select("o_orderkey", F.when(memory < 16, 0).otherwise(footprint.max_qubits_column(memory)).alias("qubits"))


@query("max_qubits_supplier", "SELECT s_suppkey, CASE WHEN b < 16 THEN 0 ELSE CAST(length(bin(CAST(b AS BIGINT))) - 5 AS INTEGER) END AS qubits FROM (SELECT s_suppkey, floor(abs(s_acctbal) * 1000000000.0) AS b FROM supplier) AS s")
def max_qubits_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    memory = F.floor(F.abs("s_acctbal") * 1e9)
    return table(spark, sf_dir, "supplier").select("s_suppkey", F.when(memory < 16, 0).otherwise(footprint.max_qubits_column(memory)).alias("qubits"))


@query("qubit_gain", "SELECT event_id AS run, CASE WHEN value < 1 THEN 0 ELSE CAST(length(bin(CAST(floor(value) AS BIGINT))) - 1 AS INTEGER) END AS gain FROM events")
def qubit_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The qubits that each event's value, as a compression ratio, adds."""
    return table(spark, sf_dir, "events").select(F.col("event_id").alias("run"), footprint.qubit_gain_column(F.col("value")).alias("gain"))


@query("sig_bits_levels", f"SELECT delta, CAST(12 - floor(log2(delta)) AS INTEGER) AS keep FROM (VALUES {', '.join(f'(CAST({d!r} AS DOUBLE))' for d in LEVELS[1:])}) AS t(delta)")
def sig_bits_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(d,) for d in LEVELS[1:]], "delta double").select("delta", (12 - F.floor(F.log2("delta"))).cast("int").alias("keep"))


@query("segment_of_qubit", "SELECT q, CASE WHEN q < 8 THEN 'offset' WHEN q < 10 THEN 'block' ELSE 'rank' END AS segment FROM range(13) AS t(q)")
def segment_of_qubit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(q, classify(q, Layout(13, 8, 3))) for q in range(13)], "q long, segment string")


@query("fidelity_curve", f"SELECT delta, g AS gates, CAST(round(pow(1 - delta, g) * 1000000) AS BIGINT) AS bound_m FROM (VALUES {', '.join(f'(CAST({d!r} AS DOUBLE))' for d in LEVELS)}) AS t(delta), (SELECT DISTINCT count(*) AS g FROM events GROUP BY user_id) AS r")
def fidelity_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The bound by level for each number of gates that some user's events make."""
    gates = table(spark, sf_dir, "events").groupBy("user_id").agg(F.count("*").alias("gates")).select("gates").distinct()
    return fidelity.curve(gates, LEVELS).select("delta", "gates", F.round(F.col("bound") * 1e6).cast("long").alias("bound_m"))


@query("fidelity_bounds_events", "SELECT CAST(round(product(1 - d) * 1000000) AS BIGINT) AS product_m, CAST(round(greatest(0.0, 1 - sum(d)) * 1000000) AS BIGINT) AS linear_m FROM (SELECT value / 10000000 AS d FROM events) AS s")
def fidelity_bounds_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps = table(spark, sf_dir, "events").select((F.col("value") / 10000000).alias("delta"))
    return steps.agg(F.round(F.product(1 - F.col("delta")) * 1e6).cast("long").alias("product_m"), F.round(F.greatest(F.lit(0.0), 1 - F.sum("delta")) * 1e6).cast("long").alias("linear_m"))


# Gates on an encoded table -------------------------------------------------------------------------------------------

EVENT_GATES = {
    "gate_h_events": Gate("H", 3), "gate_x_events": Gate("X", 5), "gate_t_events": Gate("T", 2), "gate_sx_events": Gate("SX", 8), "gate_sy_events": Gate("SY", 0), "gate_y_events": Gate("Y", 4),
    "gate_z_events": Gate("Z", 1), "gate_rx_events": Gate("RX", 6, (), (0.7,)), "gate_cx_events": cx(1, 7), "gate_ccx_events": ccx(0, 4, 8), "gate_ch_events": Gate("H", 2, (6,)), "gate_cp_events": Gate("P", 3, (7,), (1.1,)), "gate_u3_events": Gate("U3", 2, (), (0.3, 0.5, 0.9)),
}


def register_gate(name: str, gate: Gate) -> None:
    QUERIES[name] = lambda spark, sf_dir: state_out(rows.apply(event_state(spark, sf_dir, with_k=True), gate))
    SQL[name] = f"WITH s0 AS (SELECT * FROM {event_sql(with_k=True)} AS x), s1 AS ({rows.sql_of(gate, 's0')}) {sql_out('s1')}"


for _name, _gate in EVENT_GATES.items():
    register_gate(_name, _gate)


@query("gate_kron_events", SQL["gate_h_events"])
def gate_kron_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return state_out(rows.apply_kron(event_state(spark, sf_dir, with_k=True), Gate("H", 3), event_qubits(spark, sf_dir)))


@query("gate_join_events", SQL["gate_h_events"])
def gate_join_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return state_out(rows.apply_join(event_state(spark, sf_dir, with_k=True), Gate("H", 3)))


LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
LINE_SQL = f"(SELECT idx, p / norm AS re, d / norm AS im FROM (SELECT idx, p, d, sqrt(sum(p * p + d * d) OVER ()) AS norm FROM (SELECT row_number() OVER (ORDER BY {', '.join(LINE_ORDER)}) - 1 AS idx, l_extendedprice AS p, l_discount AS d FROM lineitem) AS a) AS b)"


@query("gate_u3_lineitem", f"WITH s0 AS (SELECT * FROM {LINE_SQL} AS x), s1 AS ({rows.sql_of(Gate('U3', 5, (), (0.3, 0.5, 0.9)), 's0')}) {sql_out('s1')}")
def gate_u3_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = states.from_table(table(spark, sf_dir, "lineitem"), F.col("l_extendedprice"), F.col("l_discount"), order=LINE_ORDER, pad="zero")
    return state_out(rows.apply(state, Gate("U3", 5, (), (0.3, 0.5, 0.9))))


#: Gates for n qubits by the segment that the target lies in, and SQL for their target's and controls' bits.
BLOCK_GATES = {
    "block_gate_offset": (lambda n: Gate("H", 2), "4", "0"),
    "block_gate_block": (lambda n: Gate("H", n - 4), "(SELECT CAST(1 AS BIGINT) << (n - 4) FROM Q)", "0"),
    "block_gate_rank": (lambda n: Gate("H", n - 1), "(SELECT CAST(1 AS BIGINT) << (n - 1) FROM Q)", "0"),
    "block_gate_controls": (lambda n: Gate("SX", n - 4, (1, n - 3, n - 1)), "(SELECT CAST(1 AS BIGINT) << (n - 4) FROM Q)", "(SELECT 2 + (CAST(5 AS BIGINT) << (n - 3)) FROM Q)"),
}


def register_block_gate(name: str, gate: Callable[[int], Gate], bit: str, mask: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        n = event_qubits(spark, sf_dir)
        start = blocks.from_rows(event_state(spark, sf_dir, with_k=True), event_layout(n))
        return state_out(blocks.run(spark, Circuit(n, (gate(n),)), event_layout(n), state=start, mode="per_gate").rows())

    QUERIES[name] = run
    bit, mask = (x.replace("FROM Q", f"FROM {QUBITS_SQL} AS q") for x in (bit, mask))
    SQL[name] = f"WITH s0 AS (SELECT * FROM {event_sql(with_k=True)} AS x), s1 AS ({rows.sql_of(gate(16), 's0', bit, mask)}) {sql_out('s1')}"


for _name, _spec in BLOCK_GATES.items():
    register_block_gate(_name, *_spec)


@query("control_pruned_blocks", f"SELECT (b & 20) = 20 AS touched, count(*) AS n FROM (SELECT DISTINCT event_id >> (n - 5) AS b FROM events, {QUBITS_SQL} AS q WHERE value <> 0) AS t GROUP BY 1")
def control_pruned_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = event_qubits(spark, sf_dir)
    packed = blocks.from_rows(event_state(spark, sf_dir), event_layout(n))
    return packed.groupBy(control_predicate(Gate("X", 0, (1, n - 3, n - 1)), event_layout(n)).alias("touched")).agg(F.count("*").alias("n"))


@query("footprint_eq8", f"SELECT CAST(b >> 3 AS INTEGER) AS rank, CAST(count(*) * (16 * size + 30) + 32 * size AS BIGINT) AS bytes FROM (SELECT DISTINCT event_id >> (n - 5) AS b, 1 << (n - 5) AS size FROM events, {QUBITS_SQL} AS q WHERE value <> 0) AS t GROUP BY b >> 3, size")
def footprint_eq8(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uncompressed blocks, so that bytes are certain: a frame is its amplitudes, a header of 22 bytes and a length of 8."""
    n = event_qubits(spark, sf_dir)
    return footprint.rank_bytes(blocks.from_rows(event_state(spark, sf_dir), event_layout(n), "raw"), event_layout(n))


# Circuits ------------------------------------------------------------------------------------------------------------


def nation_mask(spark: SparkSession, sf_dir: str, n: int) -> int:
    odd = table(spark, sf_dir, "nation").where(F.col("n_nationkey") < n).select("n_nationkey", (h(F.col("n_name")) % 2).alias("odd")).collect()  # 25 rows
    return sum(1 << r["n_nationkey"] for r in odd if r["odd"])


@query("qft_basis", f"WITH m AS (SELECT CAST(sum(CASE WHEN {h_sql('n_name')} % 2 = 1 THEN pow(2, n_nationkey) ELSE 0 END) AS BIGINT) AS k FROM nation WHERE n_nationkey < 8), s AS (SELECT j AS idx, cos(2 * pi() * ((j * k) % 256) / 256) / 16 AS re, sin(2 * pi() * ((j * k) % 256) / 256) / 16 AS im FROM range(256) AS t(j), m) {sql_out('s')}")
def qft_basis(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = builders.qft(8, nation_mask(spark, sf_dir, 8))
    return state_out(blocks.run(spark, c, Layout(8, 4, 2)).rows())


#: A sum over all pairs of indices; whole millionths, as it adds up many terms.
DFT_SQL = f"WITH q AS (SELECT CAST(1 AS BIGINT) << n AS size FROM {QUBITS_SQL} AS x), s0 AS (SELECT * FROM {event_sql()} AS x) SELECT j AS idx, CAST(round(sum(re * cos(2 * pi() * ((j * idx) % size) / size)) / sqrt(size) * 1000000) AS BIGINT) AS re_m, CAST(round(sum(re * sin(2 * pi() * ((j * idx) % size) / size)) / sqrt(size) * 1000000) AS BIGINT) AS im_m FROM q, range((SELECT size FROM q)) AS t(j), s0 GROUP BY j, size"


@query("qft_events", f"SELECT * FROM ({DFT_SQL}) AS o WHERE re_m <> 0 OR im_m <> 0")
def qft_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = event_qubits(spark, sf_dir)
    start = blocks.from_rows(event_state(spark, sf_dir), event_layout(n))
    out = blocks.run(spark, builders.qft(n), event_layout(n), state=start).rows()
    return out.select("idx", F.round(F.col("re") * 1e6).cast("long").alias("re_m"), F.round(F.col("im") * 1e6).cast("long").alias("im_m")).where("re_m <> 0 or im_m <> 0")


def first_part(spark: SparkSession, sf_dir: str):
    """Of all parts the one whose name has the least hash."""
    return table(spark, sf_dir, "part").orderBy(h(F.col("p_name")), "p_partkey").first()


@query("search_success", "SELECT k, CAST(round(pow(sin((2 * k + 1) * asin(sqrt(1 / 64.0))), 2) * 1000000) AS BIGINT) AS prob_m FROM range(1, 4) AS t(k)")
def search_success(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pattern oracle on 6 qubits and 4 ancillas, for the index that a part names, after 1 to 3 rounds."""
    pick = first_part(spark, sf_dir)["p_partkey"] % 64
    out = None
    for k in (1, 2, 3):
        c = builders.search(6, pick, k)
        p = blocks.run(spark, c, Layout(c.n, c.n - 2, 1)).rows().where(F.col("idx") == pick).agg(F.sum(F.expr("re * re + im * im")).alias("p"))
        row = p.select(F.lit(k).cast("long").alias("k"), F.round(F.col("p") * 1e6).cast("long").alias("prob_m"))
        out = row if out is None else out.union(row)
    return out


@query("search_part", "WITH a AS (SELECT count(*) AS n, count(*) FILTER (WHERE p_size = 7) AS m FROM part), t AS (SELECT asin(sqrt(m / CAST(n AS DOUBLE))) AS t FROM a) SELECT k, CAST(round(pow(sin((2 * k + 1) * t), 2) * 1000000) AS BIGINT) AS prob_m FROM range(1, 4) AS r(k), t")
def search_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Search among all parts by a predicate, after 1 to 3 rounds of a sign and a reflection about the mean. These act alike on
    all marked and on all other parts, so a group of each suffices."""
    now = table(spark, sf_dir, "part").groupBy(F.coalesce(F.col("p_size") == 7, F.lit(False)).alias("marked")).agg(F.count("*").alias("count")).withColumn("a", F.lit(1.0))
    total = now.agg(F.sum("count").alias("total"))
    now, out = now.join(F.broadcast(total), F.lit(True)), None
    for k in (1, 2, 3):
        signed = F.when(F.col("marked"), -F.col("a")).otherwise(F.col("a"))
        mean = now.agg((F.sum(signed * F.col("count")) / F.sum("count")).alias("mean"))
        now = now.join(F.broadcast(mean), F.lit(True)).select("marked", "count", "total", (2 * F.col("mean") - signed).alias("a"))
        p = now.agg((F.sum(F.when(F.col("marked"), F.col("a") * F.col("a") * F.col("count")).otherwise(0.0)) / F.first("total")).alias("p"))
        row = p.select(F.lit(k).cast("long").alias("k"), F.round(F.col("p") * 1e6).cast("long").alias("prob_m"))
        out = row if out is None else out.union(row)
    return out


@query("search_sqrt_argmax", f"SELECT CAST(p_size % 8 AS BIGINT) AS x FROM part ORDER BY {h_sql('p_name')}, p_partkey LIMIT 1")
def search_sqrt_argmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = first_part(spark, sf_dir)["p_size"] % 8
    c = builders.search_sqrt(3, x * x, 2)
    got = blocks.run(spark, c, Layout(c.n, c.n - 2, 1)).rows()
    likely = got.groupBy(F.col("idx").bitwiseAND(7).alias("x")).agg(F.sum(F.expr("re * re + im * im")).alias("p"))
    return likely.orderBy(F.desc("p")).limit(1).select("x")


def nation_edges(spark: SparkSession, sf_dir: str, n: int) -> list[tuple[int, int, float]]:
    return [(r["u"], r["v"], r["w"]) for r in builders.circulant_edges(table(spark, sf_dir, "nation"), n).orderBy("u", "v").collect()]  # 2n rows


EDGES_SQL = "(SELECT CAST(least(u, v) AS INTEGER) AS u, CAST(greatest(u, v) AS INTEGER) AS v FROM (SELECT p AS u, (p + s) % {n} AS v FROM (SELECT row_number() OVER (ORDER BY md5(n_name), n_name) - 1 AS p FROM nation) AS a, (VALUES (1), (2)) AS d(s) WHERE p < {n}) AS e)"


@query("qaoa_edges", f"SELECT u, v FROM {EDGES_SQL.format(n=8)} AS e")
def qaoa_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return builders.circulant_edges(table(spark, sf_dir, "nation"), 8).select("u", "v")


@query("qaoa_cut_values", f"SELECT i AS idx, sum((((i >> u) & 1) + ((i >> v) & 1)) % 2)::BIGINT AS cut FROM range(256) AS t(i), {EDGES_SQL.format(n=8)} AS e GROUP BY i")
def qaoa_cut_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = F.lit(0)
    for u, v, _ in nation_edges(spark, sf_dir, 8):
        cut = cut + bits.parity(F.col("id"), (1 << u) | (1 << v))
    return spark.range(256).select(F.col("id").alias("idx"), cut.cast("long").alias("cut"))


def qaoa_sql(n: int, gammas: list[float], betas: list[float]) -> str:
    """Layers by sums over all pairs of bit strings: the mixer's entry depends on their distance alone."""
    size = 1 << n
    steps = [f"cut AS (SELECT i, sum((((i >> u) & 1) + ((i >> v) & 1)) % 2) AS c FROM range({size}) AS t(i), {EDGES_SQL.format(n=n)} AS e GROUP BY i)", f"l0 AS (SELECT i, c, 1 / sqrt({size}) AS re, 0.0::DOUBLE AS im FROM cut)"]
    for k, (g, b) in enumerate(zip(gammas, betas, strict=True)):
        angle = f"({g!r} * (2 * c - {2 * n}) / -2)"
        steps.append(f"a{k} AS (SELECT i, c, re * cos({angle}) - im * sin({angle}) AS re, re * sin({angle}) + im * cos({angle}) AS im FROM l{k})")
        steps.append(f"m{k} AS (SELECT a.i, a.c, b.re AS r, b.im AS m, bit_count(xor(a.i, b.i)) AS d, pow({math.cos(b)!r}, {n} - bit_count(xor(a.i, b.i))) * pow({math.sin(b)!r}, bit_count(xor(a.i, b.i))) AS f FROM a{k} AS a, a{k} AS b)")
        steps.append(f"l{k + 1} AS (SELECT i, c, sum(f * CASE d % 4 WHEN 0 THEN r WHEN 1 THEN m WHEN 2 THEN -r ELSE -m END) AS re, sum(f * CASE d % 4 WHEN 0 THEN m WHEN 1 THEN -r WHEN 2 THEN -m ELSE r END) AS im FROM m{k} GROUP BY i, c)")
    return f"WITH {', '.join(steps)} SELECT CAST(round(sum((re * re + im * im) * c) * 1000000) AS BIGINT) AS cut_m FROM l{len(gammas)}"


@query("qaoa_p1_expect", qaoa_sql(7, [0.5], [0.4]))
def qaoa_p1_expect(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges = nation_edges(spark, sf_dir, 7)
    state = blocks.run(spark, builders.qaoa(7, edges, [0.5], [0.4]), Layout(7, 4, 1)).rows()
    return measure.expect_cut(state, edges).select(F.round(F.col("cut") * 1e6).cast("long").alias("cut_m"))


@query("qaoa_weighted_edges", "SELECT least(c_nationkey, s_nationkey) AS u, greatest(c_nationkey, s_nationkey) AS v, CAST(round(sum(l_extendedprice * (1 - l_discount)) / 1000) AS BIGINT) AS w_k FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY 1, 2")
def qaoa_weighted_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trade between nations as edge weights; the join order and which sides are broadcast are left to the optimiser."""
    line, orders, customer, supplier = (table(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "supplier"))
    joined = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey")).where("c_nationkey <> s_nationkey")
    return joined.groupBy(F.least("c_nationkey", "s_nationkey").alias("u"), F.greatest("c_nationkey", "s_nationkey").alias("v")).agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))) / 1000).cast("long").alias("w_k"))


def grid_circuit(spark: SparkSession, sf_dir: str, rows_: int, cols: int, depth: int = 11) -> Circuit:
    picks = builders.event_choices(table(spark, sf_dir, "events"), depth * rows_ * cols)
    return builders.random_grid(rows_, cols, depth, lambda cycle, q: picks[cycle * rows_ * cols + q])


def grid_gates_sql(rows_: int, cols: int, depth: int = 11) -> str:
    """CTEs g(step, name, target, control) of the random circuit: the choice on a qubit depends on its last one, so cycles recur."""
    n = rows_ * cols
    pairs = f"SELECT k, q, q + 1 AS p FROM range({depth}) AS a(k), range({n}) AS b(q) WHERE k % 2 = 0 AND q % {cols} + 1 < {cols} AND (q % {cols} + 2 * (q // {cols})) % 4 = (k % 8) // 2 UNION ALL SELECT k, q, q + {cols} FROM range({depth}) AS a(k), range({n}) AS b(q) WHERE k % 2 = 1 AND q + {cols} < {n} AND (q // {cols} + 2 * (q % {cols})) % 4 = (k % 8) // 2"
    choice = "CASE WHEN last = '' THEN 'T' ELSE list_filter(['T', 'SX', 'SY'], lambda x: x <> last)[1 + h % 2] END"
    return (
        f"pairs AS ({pairs}), busy AS (SELECT k, q FROM pairs UNION SELECT k, p FROM pairs), "
        f"pick AS (SELECT event_id // {n} AS k, event_id % {n} AS q, {h_sql('event_type || CAST(event_id AS VARCHAR)')} AS h FROM events WHERE event_id < {depth * n}), "
        f"single AS (SELECT CAST(-1 AS BIGINT) AS k, q, '' AS name, '' AS last FROM range({n}) AS t(q) UNION ALL "
        f"SELECT k, q, CASE WHEN free THEN {choice} ELSE '' END, CASE WHEN free THEN {choice} ELSE last END FROM (SELECT s.k + 1 AS k, s.q, s.last, p.h, EXISTS (SELECT 1 FROM busy AS x WHERE x.k = s.k AND x.q = s.q) AND NOT EXISTS (SELECT 1 FROM busy AS x WHERE x.k = s.k + 1 AND x.q = s.q) AS free FROM single AS s JOIN pick AS p ON p.k = s.k + 1 AND p.q = s.q WHERE s.k + 1 < {depth}) AS z), "
        f"every AS (SELECT CAST(-1 AS BIGINT) AS k, 0 AS kind, q, 'H' AS name, q AS target, CAST(NULL AS BIGINT) AS control FROM range({n}) AS t(q) UNION ALL SELECT k, 0, q, name, q, NULL FROM single WHERE name <> '' UNION ALL SELECT k, 1, q, 'Z', p, q FROM pairs), "
        "g AS (SELECT row_number() OVER (ORDER BY k, kind, q) - 1 AS step, name, target, control FROM every)"
    )


GRIDS = ((3, 3), (3, 4), (4, 4))


def gates_of_grid_sql(r: int, c: int) -> str:
    return f"SELECT * FROM (WITH RECURSIVE {grid_gates_sql(r, c)} SELECT '{r}x{c}' AS grid, CAST(step AS INTEGER) AS step, name, CAST(target AS INTEGER) AS target, coalesce(CAST(control AS VARCHAR), '') AS controls FROM g) AS g{r}{c}"


@query("random_circuit_gates", " UNION ALL ".join(gates_of_grid_sql(r, c) for r, c in GRIDS))
def random_circuit_gates(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for r, c in GRIDS:
        own = grid_circuit(spark, sf_dir, r, c).to_df(spark).select(F.lit(f"{r}x{c}").alias("grid"), "step", "name", "target", F.array_join(F.col("controls").cast("array<string>"), ",").alias("controls"))
        out = own if out is None else out.union(own)
    return out


def grid_probs_sql(r: int, c: int) -> str:
    """The state after each gate from the one before: every amplitude gives to its own index and to its partner's. In parts of
    2^-30, as many probabilities are powers of two."""
    table_of = {"H": Gate("H", 0).matrix, "T": Gate("T", 0).matrix, "SX": Gate("SX", 0).matrix, "SY": Gate("SY", 0).matrix, "Z": Gate("Z", 0).matrix}
    entries = ", ".join(f"('{k}', {bit}, {to}, {complex(m[2 * to + bit]).real!r}::DOUBLE, {complex(m[2 * to + bit]).imag!r}::DOUBLE)" for k, m in table_of.items() for bit in (0, 1) for to in (0, 1))
    on = "(g.control IS NULL OR (s.idx >> g.control) & 1 = 1)"
    term = f"SELECT s.step + 1 AS step, CASE WHEN u.b = u.t THEN s.idx ELSE xor(s.idx, CAST(1 AS BIGINT) << g.target) END AS idx, CASE WHEN {on} THEN s.re * u.r - s.im * u.i ELSE s.re END AS re, CASE WHEN {on} THEN s.re * u.i + s.im * u.r ELSE s.im END AS im FROM s JOIN g ON g.step = s.step JOIN u ON u.name = g.name AND u.b = (s.idx >> g.target) & 1 WHERE u.b = u.t OR ({on} AND (u.r <> 0 OR u.i <> 0))"
    return (
        f"WITH RECURSIVE {grid_gates_sql(r, c)}, u(name, b, t, r, i) AS (VALUES {entries}), s AS (SELECT CAST(0 AS BIGINT) AS step, CAST(0 AS BIGINT) AS idx, 1.0::DOUBLE AS re, 0.0::DOUBLE AS im UNION ALL "
        f"SELECT step, idx, sum(re), sum(im) FROM ({term}) AS z GROUP BY step, idx) SELECT idx, CAST(round({P_SQL} * {1 << 30}) AS BIGINT) AS prob_30 FROM s WHERE step = (SELECT count(*) FROM g) AND CAST(round({P_SQL} * {1 << 30}) AS BIGINT) > 0"
    )


def register_grid(name: str, r: int, c: int) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        got = blocks.run(spark, grid_circuit(spark, sf_dir, r, c), Layout(r * c, r * c - 4, 2)).rows()
        return got.select("idx", F.round(measure.weight() * (1 << 30)).cast("long").alias("prob_30")).where("prob_30 > 0")

    QUERIES[name] = run
    SQL[name] = grid_probs_sql(r, c)


P_SQL = "(re * re + im * im)"
register_grid("random_circuit_probs", 3, 3)
register_grid("random_circuit_probs_3x4", 3, 4)
register_grid("random_circuit_probs_4x4", 4, 4)


# Truncation and its errors -------------------------------------------------------------------------------------------


def trunc_sql(x: str, delta: float) -> str:
    keep = keep_bits(delta)
    mask = -(1 << (64 - keep))
    return f"CAST(CAST(CAST(CAST({x} AS BIT) AS BIGINT) & ({mask}) AS BIT) AS DOUBLE)"


def error_rows_sql(source: str, delta: float, block: int) -> str:
    return f"(SELECT idx // {block} AS block_id, idx % {block} AS pos, x, abs((x - {trunc_sql('x', delta)}) / x) AS e FROM {source} AS v WHERE x <> 0)"


def register_trunc(name: str, spark_values: Query, sql_values: str, delta: float) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = errors.pairs(spark_values(spark, sf_dir), delta, 1024)
        return e.groupBy("block_id").agg(F.count("*").alias("n"), nano(F.max("rel_err")).alias("max_err_n"), nano(F.sum("x_hat")).alias("sum_n"))

    QUERIES[name] = run
    SQL[name] = f"SELECT idx // 1024 AS block_id, count(*) AS n, CAST(round(max(abs((x - t) / nullif(x, 0))) * {NANO}) AS BIGINT) AS max_err_n, CAST(round(sum(t) * {NANO}) AS BIGINT) AS sum_n FROM (SELECT idx, x, {trunc_sql('x', delta)} AS t FROM {sql_values} AS v) AS w GROUP BY 1"


def event_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.col("event_id").alias("idx"), F.col("value").alias("x"))


EVENT_VALUES_SQL = "(SELECT event_id AS idx, value AS x FROM events)"


def order_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("idx"), F.col("o_totalprice").alias("x"))


for _k in range(1, 6):
    register_trunc(f"trunc_embeddings_1e{_k}", flat_embeddings, EMBED_SQL, 10.0**-_k)
    register_trunc(f"trunc_events_1e{_k}", event_values, EVENT_VALUES_SQL, 10.0**-_k)


@query("normalised_error_cdf", f"SELECT p AS point, CAST(round(1000000.0 * count(*) FILTER (WHERE e / 0.001 <= p) / count(*)) AS BIGINT) AS share_m FROM {error_rows_sql(EMBED_SQL, 1e-3, 4096)} AS r, (VALUES (0.1::DOUBLE), (0.25::DOUBLE), (0.5::DOUBLE), (0.75::DOUBLE), (1.0::DOUBLE)) AS t(p) WHERE block_id = 1 GROUP BY p")
def normalised_error_cdf(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = errors.pairs(flat_embeddings(spark, sf_dir), 1e-3, 4096)
    return errors.normalised_cdf(e, 1, (0.1, 0.25, 0.5, 0.75, 1.0)).select("point", F.round(F.col("share") * 1e6).cast("long").alias("share_m"))


@query("lag1_autocorr", f"SELECT block_id, CAST(round(corr(e, f) * 1000000) AS BIGINT) AS corr_m FROM (SELECT block_id, e, lead(e) OVER (PARTITION BY block_id ORDER BY pos) AS f FROM {error_rows_sql(EMBED_SQL, 1e-3, 4096)} AS r) AS s WHERE f IS NOT NULL GROUP BY block_id")
def lag1_autocorr(spark: SparkSession, sf_dir: str) -> DataFrame:
    return errors.lag1_autocorr(errors.pairs(flat_embeddings(spark, sf_dir), 1e-3, 4096)).select("block_id", F.round(F.col("corr") * 1e6).cast("long").alias("corr_m"))


@query("error_ks", f"SELECT block_id, CAST(round(max(abs(s - e / m)) * 1000000) AS BIGINT) AS ks_m FROM (SELECT block_id, e, max(e) OVER (PARTITION BY block_id) AS m, cume_dist() OVER (PARTITION BY block_id ORDER BY e) AS s FROM {error_rows_sql(EMBED_SQL, 1e-3, 4096)} AS r) AS q GROUP BY block_id")
def error_ks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return errors.ks_uniform(errors.pairs(flat_embeddings(spark, sf_dir), 1e-3, 4096)).select("block_id", F.round(F.col("ks") * 1e6).cast("long").alias("ks_m"))


SPIKE_SQL = "SELECT '{t}' AS dataset, b AS block_id, CAST(round(avg(abs(x - p)) / (max(x) - min(x)) * 1000000) AS BIGINT) AS spike_m, CAST(round(corr(x, p) * 1000000) AS BIGINT) AS corr_m FROM (SELECT idx // 4096 AS b, x, lag(x) OVER (PARTITION BY idx // 4096 ORDER BY idx) AS p FROM {s} AS v) AS w GROUP BY b"


@query("spikiness", " UNION ALL ".join(SPIKE_SQL.format(t=t, s=s) for t, s in (("embeddings", EMBED_SQL), ("events", EVENT_VALUES_SQL), ("orders", "(SELECT o_orderkey AS idx, o_totalprice AS x FROM orders)"))))
def spikiness(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, values in (("embeddings", flat_embeddings), ("events", event_values), ("orders", order_values)):
        s = errors.spikiness(values(spark, sf_dir).withColumn("block_id", F.floor(F.col("idx") / 4096)))
        s = s.select(F.lit(name).alias("dataset"), "block_id", F.round(F.col("spike") * 1e6).cast("long").alias("spike_m"), F.round(F.col("corr") * 1e6).cast("long").alias("corr_m"))
        out = s if out is None else out.union(s)
    return out


CODES_SQL = f"(SELECT b, CASE WHEN d >= 0 AND d < 1099511627776 THEN 3 WHEN d >= 0 AND d < 281474976710656 THEN 2 WHEN d >= 0 AND d < 72057594037927936 THEN 1 ELSE 0 END AS code FROM (SELECT b, xor(w, coalesce(lag(w) OVER (PARTITION BY b ORDER BY idx), 0)) AS d FROM (SELECT idx, idx // 4096 AS b, CAST(CAST(x AS BIT) AS BIGINT) & ({-(1 << (64 - keep_bits(1e-3)))}) AS w FROM {EVENT_VALUES_SQL} AS v) AS u) AS t)"


@query("xor_codes_events", f"SELECT b AS block_id, CAST(code AS INTEGER) AS code, count(*) AS n FROM {CODES_SQL} AS c GROUP BY 1, 2")
def xor_codes_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return errors.shared_byte_codes(event_values(spark, sf_dir).withColumn("block_id", F.floor(F.col("idx") / 4096)), 1e-3)


@query("pre_entropy_bytes", f"SELECT b AS block_id, CAST(ceil(count(*) / 4.0) + sum(greatest(0, {-(-keep_bits(1e-3) // 8)} - code)) AS BIGINT) AS bytes FROM {CODES_SQL} AS c GROUP BY 1")
def pre_entropy_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return errors.pre_entropy_bytes(xor_codes_events(spark, sf_dir), 1e-3)


@query("fidelity_trunc", f"SELECT CAST(round(sum(re * {trunc_sql('re', 1e-2)}) * 1000000) AS BIGINT) AS fidelity_m FROM {event_sql()} AS s")
def fidelity_trunc(spark: SparkSession, sf_dir: str) -> DataFrame:
    ideal = event_state(spark, sf_dir)
    sim = ideal.select("idx", errors.truncated(F.col("re"), 1e-2).alias("re"), F.col("im"))
    return fidelity.exact(ideal, sim).select(F.round(F.col("fidelity") * 1e6).cast("long").alias("fidelity_m"))


# Measurement ---------------------------------------------------------------------------------------------------------

@query("measure_prob", f"SELECT CAST(round(sum({P_SQL}) FILTER (WHERE (idx & 8) = 0) * {NANO}) AS BIGINT) AS p0_n, CAST(round(sum({P_SQL}) FILTER (WHERE (idx & 8) = 8) * {NANO}) AS BIGINT) AS p1_n FROM {event_sql(with_k=True)} AS s")
def measure_prob(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.prob(event_state(spark, sf_dir, with_k=True), 3).select(nano(F.col("p0")).alias("p0_n"), nano(F.col("p1")).alias("p1_n"))


@query("collapse", f"WITH s AS (SELECT * FROM {event_sql(with_k=True)} AS x WHERE (idx & 8) = 8), t AS (SELECT idx, re / sqrt(sum({P_SQL}) OVER ()) AS re, im / sqrt(sum({P_SQL}) OVER ()) AS im FROM s) {sql_out('t')}")
def collapse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return state_out(measure.collapse(event_state(spark, sf_dir, with_k=True), 3, 1))


@query("top_outcomes", f"SELECT idx, CAST(round({P_SQL} * {NANO}) AS BIGINT) AS prob_n FROM {event_sql(with_k=True)} AS s ORDER BY {P_SQL} DESC, idx LIMIT 20")
def top_outcomes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.top_outcomes(event_state(spark, sf_dir, with_k=True), 20).select("idx", nano(F.col("prob")).alias("prob_n"))


@query("purity", f"WITH s AS (SELECT * FROM {event_sql(with_k=True)} AS x), p AS (SELECT idx & ~8 AS l, sum(CASE WHEN (idx & 8) = 0 THEN re ELSE 0 END) AS a, sum(CASE WHEN (idx & 8) = 0 THEN im ELSE 0 END) AS b, sum(CASE WHEN (idx & 8) = 8 THEN re ELSE 0 END) AS c, sum(CASE WHEN (idx & 8) = 8 THEN im ELSE 0 END) AS d FROM s GROUP BY 1), q AS (SELECT sum(a * a + b * b) AS p0, sum(c * c + d * d) AS p1, sum(a * c + b * d) AS x, sum(a * d - b * c) AS y FROM p) SELECT CAST(round((p0 * p0 + p1 * p1 + 2 * (x * x + y * y)) * 1000000) AS BIGINT) AS purity_m FROM q")
def purity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.purity(event_state(spark, sf_dir, with_k=True), 3).select(F.round(F.col("purity") * 1e6).cast("long").alias("purity_m"))


@query("expect_z", f"SELECT m AS mask, CAST(round(sum({P_SQL} * (1 - 2 * (bit_count(idx & m) % 2))) * {NANO}) AS BIGINT) AS value_n FROM {event_sql(with_k=True)} AS s, (VALUES (1::BIGINT), (3::BIGINT), (257::BIGINT)) AS t(m) GROUP BY m")
def expect_z(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.expect_z(event_state(spark, sf_dir, with_k=True), [1, 3, 257]).select("mask", nano(F.col("value")).alias("value_n"))


@query("sample_outcomes", f"WITH s AS (SELECT idx, {P_SQL} AS p FROM {event_sql()} AS x), c AS (SELECT idx, p, sum(p) OVER (ORDER BY idx) AS e FROM s), u AS (SELECT event_id AS shot, {h_sql('CAST(event_id AS VARCHAR)')} / 4294967296.0 AS u FROM events) SELECT shot, min(idx) AS idx FROM u JOIN c ON e > u.u AND e - p <= u.u GROUP BY shot")
def sample_outcomes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event is a shot too."""
    shots = table(spark, sf_dir, "events").select(F.col("event_id").alias("shot"), (h(F.col("event_id")) / 4294967296.0).alias("u"))
    return measure.sample(event_state(spark, sf_dir), shots)


@query("changed_amplitudes_except", f"WITH s0 AS (SELECT * FROM {event_sql()} AS x), s1 AS ({rows.sql_of(Gate('H', 2, (6,)), 's0')}), a AS ({sql_out('s1')}), b AS ({sql_out('s0')}) SELECT count(*) AS changed FROM (SELECT * FROM a EXCEPT SELECT * FROM b) AS d")
def changed_amplitudes_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    before = event_state(spark, sf_dir)
    return state_out(rows.apply(before, Gate("H", 2, (6,)))).subtract(state_out(before)).agg(F.count("*").alias("changed"))


@query("zero_blocks_anti", "SELECT count(*) AS zero_blocks FROM range(16) AS t(b) WHERE NOT EXISTS (SELECT 1 FROM events WHERE event_type = 'view' AND user_id % 16 = b)")
def zero_blocks_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    present = table(spark, sf_dir, "events").where("event_type = 'view'").select((F.col("user_id") % 16).alias("id"))
    return spark.range(16).join(present, "id", "left_anti").agg(F.count("*").alias("zero_blocks"))


@query("outcome_ntile", f"SELECT idx, CAST(ntile(8) OVER (ORDER BY {P_SQL}, idx) AS INTEGER) AS tile FROM {event_sql()} AS s WHERE re <> 0")
def outcome_ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Eighths of the outcomes that can occur, by probability: places are counted without gathering the rows."""
    placed = states.numbered(event_state(spark, sf_dir).select("idx", measure.weight().alias("p")), ["p", "idx"], "at")
    small, larger = F.floor(F.col("total") / 8), F.col("total") % 8
    edge = larger * (small + 1)
    tile = F.when(F.col("at") < edge, F.floor(F.col("at") / (small + 1))).otherwise(larger + F.floor((F.col("at") - edge) / small)) + 1
    return placed.join(F.broadcast(placed.agg(F.count("*").alias("total"))), F.lit(True)).select("idx", tile.cast("int").alias("tile"))


@query("dedup_blocks", "SELECT count(*) AS blocks, count(DISTINCT l) AS different FROM (SELECT o, string_agg(CAST(d AS VARCHAR), ',' ORDER BY k, d) AS l FROM (SELECT l_orderkey % 64 AS o, CAST(round(l_discount * 100) AS BIGINT) AS d, count(*) AS k FROM lineitem GROUP BY 1, 2) AS x GROUP BY o) AS b")
def dedup_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "lineitem").groupBy((F.col("l_orderkey") % 64).alias("o"), F.round(F.col("l_discount") * 100).cast("long").alias("d")).agg(F.count("*").alias("k"))
    made = d.groupBy("o").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "d"))), lambda x: x["d"].cast("string")), ",").alias("l"))
    return made.agg(F.count("*").alias("blocks"), F.count_distinct("l").alias("different"))


@query("event_gate_counts", "SELECT CASE event_type WHEN 'view' THEN 'H' WHEN 'click' THEN 'X' WHEN 'signup' THEN 'T' WHEN 'purchase' THEN 'SX' ELSE 'X' END AS name, user_id % 8 AS target, count(*) AS n FROM events WHERE event_type <> 'click' OR user_id % 8 <> CAST(json_extract(props, '$.k') AS BIGINT) % 8 GROUP BY 1, 2")
def event_gate_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return builders.event_gates(table(spark, sf_dir, "events"), 8).groupBy("name", F.col("target").cast("long").alias("target")).agg(F.count("*").alias("n"))


@query("layers_tumbling", "SELECT CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) AS start_s, count(*) AS n FROM events WHERE event_type <> 'click' OR user_id % 8 <> CAST(json_extract(props, '$.k') AS BIGINT) % 8 GROUP BY 1")
def layers_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    gates = builders.event_gates(table(spark, sf_dir, "events"), 8)
    return gates.groupBy((F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3600000000) * 3600).cast("long").alias("start_s")).agg(F.count("*").alias("n"))


@query("sessions_user", "SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events) AS e WHERE p IS NULL OR ts >= p + INTERVAL 30 MINUTE GROUP BY user_id")
def sessions_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return events.groupBy("user_id", F.session_window("ts", "30 minutes")).count().groupBy("user_id").agg(F.count("*").alias("sessions"))


@query("text_block_bytes", "SELECT lang, count(*) AS n, CAST(sum(strlen(text)) AS BIGINT) AS bytes FROM documents GROUP BY lang")
def text_block_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").groupBy("lang").agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).cast("long").alias("bytes"))


@query("asof_level", "SELECT event_id, CAST((SELECT max(l) FROM (VALUES (0, 0), (100, 1), (250, 2), (400, 3)) AS t(s, l) WHERE s <= event_id) AS INTEGER) AS level FROM events")
def asof_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The error level in force at each step, from a short list of changes."""
    changes = spark.createDataFrame([(0, 0), (100, 1), (250, 2), (400, 3)], "step long, level int")
    steps = table(spark, sf_dir, "events").select("event_id")
    return steps.join(F.broadcast(changes), F.col("step") <= F.col("event_id")).groupBy("event_id").agg(F.max_by("level", "step").alias("level"))
