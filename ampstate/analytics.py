"""Registered queries of the relational operators around the methods: joins, windows, set operations, aggregates, UDFs."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, DoubleType

from ampstate.codecs import Bound, get
from ampstate.codecs.base import decode_any
from ampstate.functions import bits
from ampstate.operators import alternatives, errors, fidelity, measure, rows, states
from ampstate.operators.gates import Gate
from ampstate.plans import blocks, builders
from ampstate.plans.segments import Layout, control_predicate, partner
from ampstate.queries import EMBED_SQL, EVENT_VALUES_SQL, NANO, P_SQL, QUBITS_SQL, SQL, error_rows_sql, event_layout, event_qubits, event_sql, event_state, event_values, flat_embeddings, nano, nation_mask, query, sql_out, state_out, trunc_sql
from ampstate.sources.shared import fresh_path, table

# Joins ---------------------------------------------------------------------------------------------------------------


def truncated_pair(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    ideal = event_state(spark, sf_dir)
    return ideal, ideal.select("idx", errors.truncated(F.col("re"), 1e-2).alias("re"), "im")


def register_strategy(name: str, strategy: str) -> None:
    @query(name, SQL["fidelity_trunc"])
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ideal, sim = truncated_pair(spark, sf_dir)
        return fidelity.exact(ideal, sim, strategy=strategy).select(F.round(F.col("fidelity") * 1e6).cast("long").alias("fidelity_m"))


register_strategy("fidelity_shuffle_hash", "SHUFFLE_HASH")
register_strategy("fidelity_merge", "MERGE")


@query("touched_semi", f"SELECT DISTINCT event_id >> (n - 5) AS block_id FROM events, {QUBITS_SQL} AS q WHERE value <> 0 AND (event_id >> (n - 5)) & 4 = 4 AND (event_id >> (n - 5)) IN (SELECT user_id % 32 FROM events WHERE event_type = 'error')")
def touched_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks that a control's bit lets a gate touch, of those that an error event names: a left semi join."""
    n = event_qubits(spark, sf_dir)
    packed = blocks.from_rows(event_state(spark, sf_dir), event_layout(n)).select("block_id")
    named = table(spark, sf_dir, "events").where("event_type = 'error'").select((F.col("user_id") % 32).alias("block_id"))
    return packed.where(control_predicate(Gate("X", 0, (n - 3,)), event_layout(n))).join(named, "block_id", "left_semi")


@query("rank_pruned", f"SELECT CAST(b >> 3 AS INTEGER) AS rank, count(*) AS n FROM (SELECT DISTINCT event_id >> (n - 5) AS b FROM events, {QUBITS_SQL} AS q WHERE value <> 0) AS t WHERE b >> 3 = 1 GROUP BY 1")
def rank_pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks by rank in folders of their own, one of which is read."""
    n = event_qubits(spark, sf_dir)
    path, layout = fresh_path(spark, "ranks"), event_layout(n)
    blocks.write_ranks(blocks.from_rows(event_state(spark, sf_dir), layout), layout, path)
    return blocks.read_ranks(spark, path, F.col("rank") == 1).groupBy("rank").agg(F.count("*").alias("n"))


@query("interval_requests", "SELECT g.event_id AS event_id, count(*) AS n FROM events AS g JOIN events AS r ON r.event_type = 'error' AND g.event_type = 'view' AND r.user_id % 8 = g.user_id % 8 AND r.ts >= g.ts AND r.ts <= g.ts + INTERVAL 10 MINUTE GROUP BY 1")
def interval_requests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views with the error events on their qubit within ten minutes after them: an equality of ten-minute buckets, then the
    exact interval."""
    events = table(spark, sf_dir, "events").select("event_id", "event_type", (F.col("user_id") % 8).alias("qubit"), F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    size = 600_000_000
    gates = events.where("event_type = 'view'").select("event_id", "qubit", "at", F.explode(F.array(F.floor(F.col("at") / size), F.floor(F.col("at") / size) + 1)).alias("bucket"))
    asked = events.where("event_type = 'error'").select(F.col("qubit").alias("q"), F.col("at").alias("then"), F.floor(F.col("at") / size).alias("b"))
    met = gates.join(asked, (F.col("qubit") == F.col("q")) & (F.col("bucket") == F.col("b")) & (F.col("then") >= F.col("at")) & (F.col("then") <= F.col("at") + size))
    return met.groupBy("event_id").agg(F.count("*").alias("n"))


@query("labelled_ratio", "SELECT coalesce(CAST(l.quality AS VARCHAR), 'none') AS quality, count(*) AS n, CAST(sum(strlen(d.text)) AS BIGINT) AS bytes FROM documents AS d LEFT JOIN labels AS l ON l.doc_id = d.doc_id GROUP BY 1")
def labelled_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of texts by label; unlabelled texts stay: a left outer join."""
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels").select("doc_id", "quality")
    return docs.join(labels, "doc_id", "left").groupBy(F.coalesce(F.col("quality").cast("string"), F.lit("none")).alias("quality")).agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).cast("long").alias("bytes"))


# Aggregates ----------------------------------------------------------------------------------------------------------


@query("error_quantiles", f"SELECT block_id, CAST(round(quantile_cont(e, 0.5) * {NANO}) AS BIGINT) AS median_n, CAST(round(quantile_cont(e, 0.95) * {NANO}) AS BIGINT) AS high_n FROM {error_rows_sql(EMBED_SQL, 1e-3, 4096)} AS r GROUP BY block_id")
def error_quantiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = errors.pairs(flat_embeddings(spark, sf_dir), 1e-3, 4096).where("rel_err is not null")
    return e.groupBy("block_id").agg(nano(F.percentile("rel_err", 0.5)).alias("median_n"), nano(F.percentile("rel_err", 0.95)).alias("high_n"))


@query("error_sketch", f"SELECT block_id, true AS near FROM {error_rows_sql(EMBED_SQL, 1e-3, 4096)} AS r GROUP BY block_id")
def error_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether a mergeable sketch's median has between 45 and 55 percent of a block's errors below it."""
    e = errors.pairs(flat_embeddings(spark, sf_dir), 1e-3, 4096).where("rel_err is not null")
    sketch = e.groupBy("block_id").agg(F.kll_sketch_agg_double("rel_err").alias("sketch"))
    median = sketch.select("block_id", F.kll_sketch_get_quantile_double("sketch", F.lit(0.5)).alias("median"))
    share = e.join(F.broadcast(median), "block_id").groupBy("block_id").agg(F.avg((F.col("rel_err") < F.col("median")).cast("double")).alias("share"))
    return share.select("block_id", F.col("share").between(0.45, 0.55).alias("near"))


@query("parity_masks", "SELECT event_type, bit_xor(event_id) AS parity, bit_or(user_id) AS any_bit, bit_and(event_id | 1) AS all_bits FROM events GROUP BY event_type")
def parity_masks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.bit_xor("event_id").alias("parity"), F.bit_or("user_id").alias("any_bit"), F.bit_and(F.col("event_id").bitwiseOR(1)).alias("all_bits"))


@query("error_histogram", f"SELECT CAST(floor(e / 0.0001) + 1 AS BIGINT) AS bucket, count(*) AS n FROM {error_rows_sql(EVENT_VALUES_SQL, 1e-3, 4096)} AS r GROUP BY 1")
def error_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = errors.pairs(event_values(spark, sf_dir), 1e-3, 4096).where("rel_err is not null")
    return e.groupBy((F.floor(F.col("rel_err") / 0.0001) + 1).cast("long").alias("bucket")).agg(F.count("*").alias("n"))


@query("redundancy", "SELECT l_discount, count(DISTINCT l_tax) AS taxes, count(*) AS n FROM lineitem GROUP BY l_discount")
def redundancy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many different values repeat, before a cache is worth its while."""
    return table(spark, sf_dir, "lineitem").groupBy("l_discount").agg(F.count_distinct("l_tax").alias("taxes"), F.count("*").alias("n"))


@query("ratio_grouping_sets", "SELECT event_type, user_id % 4 AS part, CAST(grouping(event_type) * 2 + grouping(user_id % 4) AS BIGINT) AS level, CAST(sum(round(value * 100)) AS BIGINT) AS cents FROM events GROUP BY GROUPING SETS ((event_type), (user_id % 4), ())")
def ratio_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    table(spark, sf_dir, "events").selectExpr("event_type", "user_id % 4 AS part", "cast(round(value * 100) as bigint) AS cents").createOrReplaceTempView("cents")
    return spark.sql("SELECT event_type, part, cast(grouping_id() AS bigint) AS level, sum(cents) AS cents FROM cents GROUP BY GROUPING SETS ((event_type), (part), ())")


# Windows, top-k, set operations --------------------------------------------------------------------------------------


@query("local_spikiness", "SELECT idx, CAST(round(avg(x) OVER w * 1000000) AS BIGINT) AS mean_m, CAST(round(coalesce(stddev_samp(x) OVER w, 0) * 1000) AS BIGINT) AS spread_k FROM (SELECT event_id AS idx, event_id // 4096 AS b, value AS x FROM events) AS e WINDOW w AS (PARTITION BY b ORDER BY idx ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING)")
def local_spikiness(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy(F.floor(F.col("idx") / 4096)).orderBy("idx").rowsBetween(-2, 2)
    return event_values(spark, sf_dir).select("idx", F.round(F.avg("x").over(w) * 1e6).cast("long").alias("mean_m"), F.round(F.coalesce(F.stddev_samp("x").over(w), F.lit(0.0)) * 1e3).cast("long").alias("spread_k"))


@query("gate_rate", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 10 MINUTE PRECEDING AND CURRENT ROW) AS recent FROM events")
def gate_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-600_000_000, 0)
    return table(spark, sf_dir, "events").select("event_id", "user_id", at.alias("at")).select("event_id", F.count("*").over(w).alias("recent"))


@query("worst_blocks", " UNION ALL ".join(f"SELECT * FROM (SELECT '{t}' AS dataset, block_id, CAST(round(max(e) * {NANO}) AS BIGINT) AS max_err_n FROM {error_rows_sql(s, 1e-3, 1024)} AS r GROUP BY block_id QUALIFY row_number() OVER (ORDER BY max(e) DESC, block_id) <= 2) AS q{i}" for i, (t, s) in enumerate((("embeddings", EMBED_SQL), ("events", EVENT_VALUES_SQL)))))
def worst_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two blocks of each dataset with the largest errors: a top-k in each group."""
    some = [errors.pairs(v(spark, sf_dir), 1e-3, 1024).withColumn("dataset", F.lit(t)) for t, v in (("embeddings", flat_embeddings), ("events", event_values))]
    most = some[0].unionByName(some[1]).groupBy("dataset", "block_id").agg(F.max("rel_err").alias("e"))
    best = F.row_number().over(Window.partitionBy("dataset").orderBy(F.desc("e"), "block_id"))
    return most.withColumn("place", best).where("place <= 2").select("dataset", "block_id", nano(F.col("e")).alias("max_err_n"))


@query("outcome_page", f"SELECT idx, CAST(round({P_SQL} * {NANO}) AS BIGINT) AS prob_n FROM {event_sql()} AS s ORDER BY {P_SQL} DESC, idx LIMIT 15 OFFSET 30")
def outcome_page(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_state(spark, sf_dir).select("idx", measure.weight().alias("p")).orderBy(F.desc("p"), "idx").offset(30).limit(15).select("idx", nano(F.col("p")).alias("prob_n"))


@query("common_support", "SELECT user_id % 64 AS idx FROM events WHERE event_type = 'view' INTERSECT SELECT user_id % 64 FROM events WHERE event_type = 'purchase'")
def common_support(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events")
    part = lambda kind: events.where(F.col("event_type") == kind).select((F.col("user_id") % 64).alias("idx"))
    return part("view").intersect(part("purchase"))


@query("state_view", f"SELECT idx & 7 AS low, CAST(round(sum({P_SQL}) * {NANO}) AS BIGINT) AS p_n FROM {event_sql(with_k=True)} AS s GROUP BY 1")
def state_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A state as a view, read by SQL."""
    states.view(event_state(spark, sf_dir, with_k=True), "state")
    return spark.sql(f"SELECT idx & 7 AS low, CAST(round(sum(re * re + im * im) * {NANO}) AS BIGINT) AS p_n FROM state GROUP BY 1")


@query("bit_strings", f"SELECT lpad(bin(idx), 24, '0') AS outcome, CAST(round({P_SQL} * {NANO}) AS BIGINT) AS prob_n FROM {event_sql()} AS s")
def bit_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event's outcome, also those that cannot occur."""
    return event_state(spark, sf_dir, zeros=True).select(bits.text(F.col("idx"), 24).alias("outcome"), nano(measure.weight()).alias("prob_n"))


# User functions ------------------------------------------------------------------------------------------------------


@F.pandas_udf(DoubleType())
def amp_ratio(values: pd.Series) -> float:
    """Compression ratio of a group's values, in bit planes at a relative bound of 1e-3."""
    x = values.to_numpy(np.float64)
    return x.nbytes / len(get("bitplane").encode(x, Bound.rel(1e-3)))


@F.pandas_udf(BinaryType())
def amp_pack(offset: pd.Series, re: pd.Series, im: pd.Series) -> bytes:
    """One lossless frame of a group's amplitudes; what is absent up to the highest offset is zero."""
    amp = np.zeros(int(offset.max()) + 1, np.complex128)
    amp[offset.to_numpy()] = re.to_numpy() + 1j * im.to_numpy()
    return get("lossless").encode(amp.view(np.float64), Bound.lossless())


@query("pack_aggregate", f"SELECT idx // 256 AS block_id, CAST(2 * (max(idx % 256) + 1) AS BIGINT) AS n, CAST(round(sum(re) * 1000000) AS BIGINT) AS sum_m FROM {event_sql()} AS s GROUP BY 1")
def pack_aggregate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks packed by an aggregate function and read back."""
    state = event_state(spark, sf_dir, zeros=True).withColumn("block_id", F.floor(F.col("idx") / 256))
    packed = state.groupBy("block_id").agg(amp_pack((F.col("idx") % 256).cast("int"), F.col("re"), F.col("im")).alias("frame"))

    def read(batches):
        for batch in batches:
            values = [decode_any(b.as_py()) for b in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(v) for v in values], pa.int64()), pa.array([float(v[0::2].sum()) for v in values])], names=["block_id", "n", "s"])

    return packed.mapInArrow(read, "block_id long, n long, s double").select("block_id", "n", F.round(F.col("s") * 1e6).cast("long").alias("sum_m"))


@query("ratio_aggregate", "SELECT o_orderpriority AS series, true AS smaller FROM orders GROUP BY 1")
def ratio_aggregate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether the aggregate finds that each group's values compress."""
    return table(spark, sf_dir, "orders").groupBy(F.col("o_orderpriority").alias("series")).agg(amp_ratio("o_totalprice").alias("r")).select("series", (F.col("r") > 1).alias("smaller"))


@query("cogroup_exchange", SQL["block_gate_rank"])
def cogroup_exchange(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A gate across ranks as a cogroup: both halves of each pair of blocks meet under the lower one's number."""
    n = event_qubits(spark, sf_dir)
    layout = event_layout(n)
    packed = blocks.from_rows(event_state(spark, sf_dir, with_k=True), layout)
    return state_out(blocks.to_rows(blocks.exchange_apply(packed, Gate("H", n - 1), layout), layout))


# The codec's own bytes -----------------------------------------------------------------------------------------------


def blocked(values: DataFrame, size: int) -> DataFrame:
    """block_id, values in order of idx."""
    rows_ = values.groupBy(F.floor(F.col("idx") / size).cast("long").alias("block_id")).agg(F.array_sort(F.collect_list(F.struct("idx", "x"))).alias("v"))
    return rows_.select("block_id", F.transform("v", lambda s: s["x"]).alias("values"))


def codec_rows(values: DataFrame, codec: str, delta: float) -> DataFrame:
    """block_id, n, bytes of codes and kept bytes before the general-purpose compressor, the codes' counts, and the sum of what
    is decoded."""

    def run(batches):
        for batch in batches:
            out = []
            for block_id, xs in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                x, c = xs.values.to_numpy(zero_copy_only=False), get(codec)
                _, (codes, kept, *_) = c.parts(x, Bound.rel(delta))
                each = ((np.frombuffer(codes, np.uint8)[:, None] >> np.array([0, 2, 4, 6], np.uint8)) & 3).reshape(-1)[: len(x)]
                out.append((block_id, len(x), len(codes) + len(kept), np.bincount(each, minlength=4).tolist(), float(c.decode(c.encode(x, Bound.rel(delta))).sum())))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)], names=["block_id", "n", "bytes", "codes", "total"])

    return values.mapInArrow(run, "block_id long, n long, bytes long, codes array<long>, total double")


for _k in (1, 3, 5):

    @query(f"bitplane_roundtrip_1e{_k}", f"SELECT idx // 4096 AS block_id, count(*) AS n, CAST(round(sum({trunc_sql('x', 10.0**-_k)}) * 1000000) AS BIGINT) AS sum_m FROM {EMBED_SQL} AS v GROUP BY 1")
    def _roundtrip(spark: SparkSession, sf_dir: str, delta: float = 10.0**-_k) -> DataFrame:
        """What the bit-plane codec writes and reads back is what SQL truncates to."""
        got = codec_rows(blocked(flat_embeddings(spark, sf_dir), 4096), "bitplane", delta)
        return got.select("block_id", "n", F.round(F.col("total") * 1e6).cast("long").alias("sum_m"))


@query("bitplane_codes", SQL["xor_codes_events"])
def bitplane_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The codes in the codec's own frames."""
    got = codec_rows(blocked(event_values(spark, sf_dir), 4096), "bitplane", 1e-3)
    return got.select("block_id", F.posexplode("codes").alias("code", "n")).where("n > 0")


@query("bitplane_bytes", SQL["pre_entropy_bytes"])
def bitplane_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return codec_rows(blocked(event_values(spark, sf_dir), 4096), "bitplane", 1e-3).select("block_id", "bytes")


# Errors as noise, drift, alternatives --------------------------------------------------------------------------------


@query("norm_drift", f"SELECT CAST(round(sum({trunc_sql('re', 1e-2)} * {trunc_sql('re', 1e-2)}) * {NANO}) AS BIGINT) AS norm2_n FROM {event_sql()} AS s")
def norm_drift(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What truncation leaves of a state's norm; never over one."""
    return measure.norm(truncated_pair(spark, sf_dir)[1]).select(nano(F.col("norm2")).alias("norm2_n"))


@query("noise_state", sql_out(f"(SELECT idx, re - {trunc_sql('re', 1e-2)} AS re, 0.0 AS im FROM {event_sql()} AS s)"))
def noise_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What truncation takes away, as a state of its own: the part of the error that could pass for physical noise."""
    return state_out(fidelity.as_noise(*truncated_pair(spark, sf_dir)))


QFT_OUT = (0, 3, 5, 6)
QFT_SQL = f"SELECT j AS idx, CAST(round(cos(2 * pi() * ((j * 5) % 8) / 8) / sqrt(8) * {NANO}) AS BIGINT) AS re_n, CAST(round(sin(2 * pi() * ((j * 5) % 8) / 8) / sqrt(8) * {NANO}) AS BIGINT) AS im_n FROM (VALUES {', '.join(f'(CAST({j} AS BIGINT))' for j in QFT_OUT)}) AS t(j)"


@query("path_sum", f"SELECT j AS idx, CAST(round(cos(2 * pi() * ((j * 5) % 8) / 8) / sqrt(8) * {NANO}) AS BIGINT) AS re_n, CAST(round(sin(2 * pi() * ((j * 5) % 8) / 8) / sqrt(8) * {NANO}) AS BIGINT) AS im_n FROM (SELECT DISTINCT user_id % 8 AS j FROM events) AS t")
def path_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The amplitudes of a Fourier transform on 3 qubits that events ask for, each as a sum over its paths."""
    asked = table(spark, sf_dir, "events").select((F.col("user_id") % 8).alias("idx")).distinct()
    got = alternatives.path_amplitudes(spark, builders.qft(3, 5), asked)
    return got.select("idx", nano(F.col("re")).alias("re_n"), nano(F.col("im")).alias("im_n"))


@query("tensor_contraction", QFT_SQL)
def tensor_contraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same amplitudes by contracting the circuit's tensors."""
    got = alternatives.contracted_amplitudes(spark, builders.qft(3, 5), list(QFT_OUT))
    return got.select("idx", nano(F.col("re")).alias("re_n"), nano(F.col("im")).alias("im_n"))


PAIRING_SQL = "WITH n AS (SELECT c_custkey AS i, row_number() OVER (ORDER BY md5(CAST(c_custkey AS VARCHAR)), c_custkey) - 1 AS v FROM customer QUALIFY v < 12), s AS (SELECT a, v, row_number() OVER (PARTITION BY a ORDER BY md5('pairing/' || a || '/' || i || '/' || k), v) - 1 AS place FROM range(10000) AS x(a), n, range(4) AS z(k)), p AS (SELECT f.a AS a, least(f.v, g.v) AS u, greatest(f.v, g.v) AS v FROM s AS f JOIN s AS g ON g.a = f.a AND g.place = f.place + 1 WHERE f.place % 2 = 0), ok AS (SELECT a FROM p GROUP BY a HAVING count(DISTINCT u * 100 + v) = 24 AND count(*) FILTER (WHERE u = v) = 0) SELECT CAST(u AS INTEGER) AS u, CAST(v AS INTEGER) AS v FROM p WHERE a = (SELECT min(a) FROM ok)"


@query("pairing_edges", PAIRING_SQL)
def pairing_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A random 4-regular graph of the twelve customers whose keys' hashes come first, by pairing half edges until none is a loop
    or double; vertices count in the order of those hashes."""
    text = F.col("c_custkey").cast("string")
    first = table(spark, sf_dir, "customer").orderBy(F.md5(text), "c_custkey").limit(12).select("c_custkey").collect()
    return spark.createDataFrame(builders.pairing_graph(12, names=[r["c_custkey"] for r in first]), "u int, v int, w double").select("u", "v")


def product_sql(qubit: str, mask: str) -> str:
    on = f"(idx & {mask}) = {mask}"
    return f"SELECT CAST({qubit} AS INTEGER) AS qubit, abs(p0 * p0 + p1 * p1 + 2 * (x * x + y * y) - 1) <= 1e-9 AS product FROM (SELECT sum(a * a + b * b) AS p0, sum(c * c + d * d) AS p1, sum(a * c + b * d) AS x, sum(a * d - b * c) AS y FROM (SELECT idx & ~{mask} AS l, sum(CASE WHEN {on} THEN 0 ELSE re END) AS a, sum(CASE WHEN {on} THEN 0 ELSE im END) AS b, sum(CASE WHEN {on} THEN re ELSE 0 END) AS c, sum(CASE WHEN {on} THEN im ELSE 0 END) AS d FROM s GROUP BY 1) AS p) AS r"


TOP_SQL = f"(SELECT n FROM {QUBITS_SQL} AS q)"


@query("product_check", f"WITH s0 AS (SELECT * FROM {event_sql(with_k=True)} AS x), s AS (SELECT idx + b * (CAST(1 AS BIGINT) << {TOP_SQL}) AS idx, re / sqrt(2) AS re, im / sqrt(2) AS im FROM s0, (VALUES (0), (1)) AS t(b)) {product_sql('0', '1')} UNION ALL {product_sql('3', '8')} UNION ALL {product_sql(TOP_SQL, f'(CAST(1 AS BIGINT) << {TOP_SQL})')}")
def product_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the encoded events and a further qubit that only an H acts on: which stand in a product with the rest."""
    n = event_qubits(spark, sf_dir)
    state = rows.apply(event_state(spark, sf_dir, with_k=True), Gate("H", n))
    return spark.createDataFrame([(q, measure.is_product(state, q)) for q in (0, 3, n)], "qubit int, product boolean")


@query("weighted_cut", "WITH t AS (SELECT least(c_nationkey, s_nationkey) AS u, greatest(c_nationkey, s_nationkey) AS v, CAST(round(sum(l_extendedprice * (1 - l_discount)) / 1000) AS BIGINT) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY 1, 2) SELECT i AS idx, CAST(coalesce(sum(CASE WHEN ((i >> u) & 1) <> ((i >> v) & 1) THEN w END), 0) AS BIGINT) AS cut FROM range(256) AS r(i), t WHERE u < 8 AND v < 8 GROUP BY i")
def weighted_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trade that each parting of the first eight nations cuts: the weighted graph as a diagonal observable."""
    from ampstate.queries import QUERIES

    edges = QUERIES["qaoa_weighted_edges"](spark, sf_dir).where("u < 8 and v < 8")
    parts = spark.range(256).select(F.col("id").alias("idx"))
    apart = bits_differ(F.col("idx"), F.col("u"), F.col("v"))
    return parts.join(F.broadcast(edges), F.lit(True)).groupBy("idx").agg(F.sum(F.when(apart, F.col("w_k")).otherwise(0)).cast("long").alias("cut"))


def bits_differ(idx, u, v):
    one = lambda q: F.call_function("shiftright", idx, q.cast("int")).bitwiseAND(1)
    return one(u) != one(v)


# Small measures ------------------------------------------------------------------------------------------------------


@query("running_bound", "SELECT step, CAST(round(exp(sum(ln(1 - d)) OVER (ORDER BY step)) * 1000000) AS BIGINT) AS bound_m FROM (SELECT event_id AS step, value / 10000000 AS d FROM events WHERE event_type = 'error') AS s")
def running_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fidelity bound after each step of one run, its errors taken from the error events."""
    steps = table(spark, sf_dir, "events").where("event_type = 'error'").select(F.col("event_id").alias("step"), (F.col("value") / 10000000).alias("delta"))
    return fidelity.running(steps).select("step", F.round(F.col("bound") * 1e6).cast("long").alias("bound_m"))


@query("linear_bound", "SELECT CAST(round(greatest(0.0, 1 - sum(value / 10000000)) * 1000000) AS BIGINT) AS bound_m FROM events")
def linear_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps = table(spark, sf_dir, "events").select((F.col("value") / 10000000).alias("delta"))
    return fidelity.lower_bound_df(steps, "linear").select(F.round(F.col("bound") * 1e6).cast("long").alias("bound_m"))


@query("max_error_by_block", f"SELECT block_id, CAST(round(max(e) * {NANO}) AS BIGINT) AS max_err_n FROM {error_rows_sql(EVENT_VALUES_SQL, 1e-2, 4096)} AS r GROUP BY block_id")
def max_error_by_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = errors.max_by_block(errors.pairs(event_values(spark, sf_dir), 1e-2, 4096))
    return e.select("block_id", nano(F.col("max_rel_err")).alias("max_err_n"))


@query("partner_blocks", f"SELECT DISTINCT event_id >> (n - 5) AS block_id, xor(event_id >> (n - 5), CAST(16 AS BIGINT)) AS partner FROM events, {QUBITS_SQL} AS q WHERE value <> 0 AND event_id >> (n - 5) BETWEEN 4 AND 12")
def partner_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The blocks of a range, and those that a gate on the highest qubit pairs them with."""
    n = event_qubits(spark, sf_dir)
    some = blocks.slice_blocks(blocks.from_rows(event_state(spark, sf_dir), event_layout(n)), 4, 12)
    return some.select("block_id", partner(F.col("block_id"), n - 1, event_layout(n)).alias("partner"))


@query("measured_qubit", f"WITH s AS (SELECT * FROM {event_sql(with_k=True)} AS x), o AS (SELECT CASE WHEN 0.5 >= sum({P_SQL}) FILTER (WHERE (idx & 8) = 0) THEN 8 ELSE 0 END AS bit FROM s), t AS (SELECT idx, re, im FROM s, o WHERE (idx & 8) = bit), u AS (SELECT idx, re / sqrt(sum({P_SQL}) OVER ()) AS re, im / sqrt(sum({P_SQL}) OVER ()) AS im FROM t) {sql_out('u')}")
def measured_qubit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A qubit measured with the uniform number one half: the state that is left."""
    return state_out(measure.measure(event_state(spark, sf_dir, with_k=True), 3, 0.5)[1])


@query("uncompressed_run", SQL["qft_basis"])
def uncompressed_run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The baseline that keeps raw blocks, over the same transform."""
    return state_out(blocks.run(spark, builders.qft(8, nation_mask(spark, sf_dir, 8)), Layout(8, 4, 2), codec="raw").rows())


@query("fused_run", SQL["qft_basis"])
def fused_run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with neighbouring gates of a qubit made one."""
    return state_out(blocks.run(spark, builders.qft(8, nation_mask(spark, sf_dir, 8)), Layout(8, 4, 2), fuse=True).rows())
