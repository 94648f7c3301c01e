"""The block engine: a state as compressed blocks, a stage of gates as one exchange and one task a rank.

Blocks without any non-zero amplitude are absent. A rank's task holds its blocks compressed and decodes two at a time; a run of
gates that each stay inside blocks is one pass over them. Blocks that the controls of all a stage's gates exclude take no part
in its exchange.
"""

from __future__ import annotations

import hashlib
import time
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.codecs import Bound, get
from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate
from ampstate.operators.metrics import exchange_seconds
from ampstate.plans import planner
from ampstate.plans.adaptive import BudgetExceeded, Policy
from ampstate.plans.cache import LruBlockCache
from ampstate.plans.segments import Layout, control_mask, control_predicate, rank_of
from ampstate.schema import BLOCK_ROW, STATE_ROW
from ampstate.sources.shared import dropped, written_at

ARROW_BLOCK = pa.schema([("block_id", pa.int64()), ("n_amp", pa.int32()), ("codec", pa.string()), ("level", pa.int8()), ("delta", pa.float64()), ("payload", pa.binary()), ("raw_bytes", pa.int64()), ("cb_bytes", pa.int64()), ("digest", pa.binary()), ("norm2", pa.float64()), ("n_nonzero", pa.int32())])
#: What a rank's task reports beside its blocks, on rows of their own whose block_id is null.
REPORT = [("rank", pa.int32()), ("top_level", pa.int8()), ("t_comp", pa.float64()), ("t_decomp", pa.float64()), ("t_compute", pa.float64()), ("cache_lookups", pa.int64()), ("cache_hits", pa.int64()), ("blocks_touched", pa.int64()), ("blocks_skipped", pa.int64()), ("lossy_events", pa.int64()), ("over", pa.bool_())]
STAGE_ROW = f"{BLOCK_ROW}, rank int, top_level tinyint, t_comp double, t_decomp double, t_compute double, cache_lookups long, cache_hits long, blocks_touched long, blocks_skipped long, lossy_events long, over boolean"
BLOCK_COLUMNS = ARROW_BLOCK.names


def block_row(block_id: int, amp: np.ndarray, codec: str, level: int, delta: float, payload: bytes) -> tuple:
    norm2 = float(np.vdot(amp, amp).real)
    return block_id, len(amp), codec, level, delta, payload, amp.nbytes, len(payload), hashlib.sha256(payload).digest(), norm2, int(np.count_nonzero(amp))


def from_rows(state: DataFrame, layout: Layout, codec: str = "lossless", bound: Bound | None = None) -> DataFrame:
    """Packs (idx, re, im) rows into compressed blocks: one exchange by block."""
    bound = bound or Bound.lossless()
    delta = bound.value

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, rest = get(codec), None

        def packed(columns: list[np.ndarray], cuts: np.ndarray) -> Iterator[tuple]:
            """Of the blocks that start at cuts."""
            block_id, offset, re, im = columns
            for lo, hi in zip(cuts.tolist(), [*cuts[1:].tolist(), len(block_id)], strict=True):
                amp = np.zeros(layout.block, np.complex128)
                amp.real[offset[lo:hi]], amp.imag[offset[lo:hi]] = re[lo:hi], im[lo:hi]
                yield block_row(int(block_id[lo]), amp, codec, 0, delta, code.encode(amp.view(np.float64), bound))

        for batch in batches:
            new = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            columns = new if rest is None else [np.concatenate(x) for x in zip(rest, new, strict=True)]
            if not len(columns[0]):
                continue
            cuts = np.append(0, np.flatnonzero(np.diff(columns[0])) + 1)
            rest = [c[cuts[-1] :] for c in columns]  # the last block may go on
            if len(cuts) > 1:
                yield from block_batches(packed([c[: cuts[-1]] for c in columns], cuts[:-1]))
        if rest is not None:
            yield from block_batches(packed(rest, np.array([0])))

    split = state.select(F.shiftright("idx", layout.log2_b).alias("block_id"), F.col("idx").bitwiseAND(layout.block - 1).cast("int").alias("offset"), "re", "im")
    return split.repartition("block_id").sortWithinPartitions("block_id").mapInArrow(pack, BLOCK_ROW)


def block_batches(rows: Iterator[tuple], most: int = 4096, most_bytes: int = 1 << 24) -> Iterator[pa.RecordBatch]:
    """Block rows, many to a batch, as a batch of its own costs more than a small block does."""
    some, size = [], 0
    for row in rows:
        some.append(row)
        size += len(row[5])
        if len(some) == most or size > most_bytes:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*some, strict=True), ARROW_BLOCK, strict=True)], schema=ARROW_BLOCK)
            some, size = [], 0
    if some:
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*some, strict=True), ARROW_BLOCK, strict=True)], schema=ARROW_BLOCK)


def to_rows(blocks: DataFrame, layout: Layout) -> DataFrame:
    """Unpacks blocks into rows without an exchange; zero amplitudes stay away."""

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            some, held = [], 0
            for block_id, codec, payload in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                some.append((block_id << layout.log2_b, get(codec).decode(payload).view(np.complex128)))
                held += layout.block
                if held >= 1 << 16:
                    yield rows_of(some)
                    some, held = [], 0
            if some:
                yield rows_of(some)

    def rows_of(some: list[tuple[int, np.ndarray]]) -> pa.RecordBatch:
        amp = np.concatenate([x for _, x in some])
        at = np.flatnonzero(amp)
        idx = np.repeat(np.array([first for first, _ in some], np.int64), layout.block)[at] + (at & (layout.block - 1))
        return pa.RecordBatch.from_arrays([pa.array(idx), pa.array(amp.real[at]), pa.array(amp.imag[at])], names=["idx", "re", "im"])

    return blocks.select("block_id", "codec", "payload").mapInArrow(unpack, STATE_ROW)


def basis(spark: SparkSession, layout: Layout, index: int = 0, codec: str = "lossless") -> DataFrame:
    amp = np.zeros(layout.block, np.complex128)
    amp[index & (layout.block - 1)] = 1
    row = block_row(index >> layout.log2_b, amp, codec, 0, 0.0, get(codec).encode(amp.view(np.float64), Bound.lossless()))
    return spark.createDataFrame([tuple(bytearray(v) if isinstance(v, bytes) else v for v in row)], BLOCK_ROW)


def write_ranks(blocks: DataFrame, layout: Layout, path: str) -> None:
    """Blocks in a folder for each rank, not compressed again."""
    kept = blocks.withColumn("rank", rank_of(F.col("block_id"), layout))
    kept.write.mode("overwrite").option("compression", "uncompressed").partitionBy("rank").parquet(path)


def read_ranks(spark: SparkSession, path: str, which: Column | None = None) -> DataFrame:
    """Blocks of the ranks that a predicate on rank names; other folders are not listed."""
    found = spark.read.schema(f"{BLOCK_ROW}, rank int").parquet(path)
    return found if which is None else found.where(which)


def exchange_apply(blocks: DataFrame, gate: Gate, layout: Layout, codec: str = "bitplane", bound: Bound | None = None) -> DataFrame:
    """A gate that mixes two blocks, as a cogroup of the blocks with the target's bit off and those with it on, by the lower
    one's number. Blocks that controls exclude pass by."""
    if gate.target < layout.log2_b:
        raise ValueError("only for targets above the offset")
    bound = bound or Bound.lossless()
    bit, inside = 1 << (gate.target - layout.log2_b), sum(1 << c for c in gate.controls if c < layout.log2_b)
    touched, rest = blocks.where(control_predicate(gate, layout)), blocks.where(~control_predicate(gate, layout))
    low = F.col("block_id").bitwiseAND(F.lit(~bit).cast("long"))
    off = F.col("block_id").bitwiseAND(F.lit(bit).cast("long")) == 0
    first, second = (touched.where(on).select(low.alias(f"low{k}"), F.col("codec").alias(f"codec{k}"), F.col("payload").alias(f"payload{k}")) for k, on in enumerate((off, ~off)))

    def pair(key: tuple, first: pa.Table, second: pa.Table) -> pa.Table:
        amps = []
        for t in (first, second):
            amps.append(get(t.column(1)[0].as_py()).decode(t.column(2)[0].as_py()).view(np.complex128).copy() if t.num_rows else np.zeros(layout.block, np.complex128))
        update_two(*amps, gate, inside)
        number = key[0].as_py()
        rows = [block_row(b, x, codec, 0, bound.value, get(codec).encode(x.view(np.float64), bound)) for b, x in zip((number, number | bit), amps, strict=True) if x.any()]
        return pa.table([list(c) for c in zip(*rows, strict=True)] if rows else [[] for _ in ARROW_BLOCK], schema=ARROW_BLOCK)

    done = first.groupBy("low0").cogroup(second.groupBy("low1")).applyInArrow(pair, BLOCK_ROW)
    return done.unionByName(rest.select(*BLOCK_COLUMNS))


def slice_blocks(blocks: DataFrame, low: int, high: int) -> DataFrame:
    return blocks.where(F.col("block_id").between(low, high))


def update_one(amp: np.ndarray, gate: Gate, controls: int) -> None:
    """The gate inside one block: pairs 2^target apart, where the offset has all bits of controls."""
    a, b, c, d = gate.matrix
    v = amp.reshape(-1, 2, 1 << gate.target)
    on = slice(None) if not controls else None
    if on is not None:
        lo, hi = v[:, 0], v[:, 1]
        v[:, 0], v[:, 1] = a * lo + b * hi, c * lo + d * hi
        return
    low = np.arange(len(amp))
    low = low[((low & (1 << gate.target)) == 0) & ((low & controls) == controls)]
    x, y = amp[low], amp[low | (1 << gate.target)]
    amp[low], amp[low | (1 << gate.target)] = a * x + b * y, c * x + d * y


def update_two(first: np.ndarray, second: np.ndarray, gate: Gate, controls: int) -> None:
    """The gate across two blocks: pairs at the same offset."""
    a, b, c, d = gate.matrix
    at = slice(None)
    if controls:
        at = np.arange(len(first))
        at = at[(at & controls) == controls]
    x, y = first[at].copy(), second[at].copy()
    first[at], second[at] = a * x + b * y, c * x + d * y


@dataclass
class Rank:
    """One rank's blocks, compressed, and the work of a stage on them."""

    layout: Layout
    codec: str
    policy: Policy
    budget: int | None
    level: int
    cache_lines: int
    batch: bool = True
    blocks: dict[int, tuple[str, bytes]] = field(default_factory=dict)

    def __post_init__(self):
        self.times = {"comp": 0.0, "decomp": 0.0, "compute": 0.0}
        self.touched = self.skipped = self.lossy = 0
        self.cache = LruBlockCache(self.cache_lines) if self.cache_lines else None
        self.meta: dict[int, tuple[float, int]] = {}

    def delta(self) -> float:
        return self.policy.levels[self.level]

    def load(self, block_id: int) -> np.ndarray:
        t = time.perf_counter()
        if block_id in self.blocks:
            codec, payload = self.blocks[block_id]
            amp = get(codec).decode(payload).view(np.complex128).copy()
        else:
            amp = np.zeros(self.layout.block, np.complex128)
        self.times["decomp"] += time.perf_counter() - t
        return amp

    def pack(self, amp: np.ndarray) -> tuple[str, bytes, float, int] | None:
        if not amp.any():
            return None
        t = time.perf_counter()
        delta = self.delta()
        x = amp.view(np.float64)
        if self.codec != "raw" and get("constant").fits(x):
            codec, delta = "constant", 0.0
        else:
            codec = self.codec if delta else "lossless" if self.codec != "raw" else "raw"
        payload = get(codec).encode(x, Bound.rel(delta))
        self.times["comp"] += time.perf_counter() - t
        self.lossy += delta > 0
        return codec, payload, float(np.vdot(amp, amp).real), int(np.count_nonzero(amp))

    def store(self, block_id: int, made: tuple[str, bytes, float, int] | None) -> None:
        if made is None:
            self.blocks.pop(block_id, None)
            self.meta.pop(block_id, None)
        else:
            self.blocks[block_id] = made[:2]
            self.meta[block_id] = made[2:]

    def stage(self, gates: tuple[Gate, ...]) -> None:
        """All gates in order; neighbours that stay inside blocks go together, unless batch is off."""
        i = 0
        while i < len(gates):
            j = i
            while j < len(gates) and self.stays(gates[j]) and (self.batch or j == i):
                j += 1
            if j > i:
                for block_id in list(self.blocks):
                    self.inside(gates[i:j], block_id)
            else:
                self.pairs(gates[i])
                j = i + 1
            i = j

    def stays(self, gate: Gate) -> bool:
        return gate.target < self.layout.log2_b or gate.kind == "diagonal"

    def pairs(self, gate: Gate) -> None:
        """A gate that mixes two blocks."""
        need, inside = control_mask(gate, self.layout), sum(1 << c for c in gate.controls if c < self.layout.log2_b)
        bit = 1 << (gate.target - self.layout.log2_b)
        for low in sorted({b & ~bit for b in self.blocks}):
            if low & need == need:
                self.work([(gate, inside, None)], low, low | bit)
            else:
                self.skipped += (low in self.blocks) + (low | bit in self.blocks)

    def inside(self, gates: tuple[Gate, ...], block_id: int) -> None:
        """Those of the gates that touch a block, on it alone."""
        some = []
        for gate in gates:
            need, inside = control_mask(gate, self.layout), sum(1 << c for c in gate.controls if c < self.layout.log2_b)
            if block_id & need != need:
                continue
            factor = None
            if gate.target >= self.layout.log2_b:
                factor = complex(gate.matrix[3 if block_id >> (gate.target - self.layout.log2_b) & 1 else 0])
            if factor != 1:
                some.append((gate, inside, factor))
        self.skipped += len(gates) - len(some)
        if some:
            self.work(some, block_id, None)

    def work(self, ops: list[tuple[Gate, int, complex | None]], first: int, second: int | None) -> None:
        """Gates, each with its controls inside blocks and, if only a phase is left of it, that, on one block or a pair."""
        before = tuple(self.blocks.get(b, ("", b"")) for b in (first, second) if b is not None)
        self.touched += len(ops) * sum(bool(p) for _, p in before)
        key = (*((g.name, g.params, g.given, g.target if second is None and f is None else -1, inside, f) for g, inside, f in ops), self.level, before)
        if self.cache is not None and (hit := self.cache.get(key)) is not None:
            for block_id, made in zip((first, second), hit, strict=False):
                self.store(block_id, made)
            return
        x = self.load(first)
        y = None if second is None else self.load(second)
        t = time.perf_counter()
        for gate, inside, factor in ops:
            if y is not None:
                update_two(x, y, gate, inside)
            elif factor is None:
                update_one(x, gate, inside)
            elif inside:
                at = np.arange(len(x))
                x[(at & inside) == inside] *= factor
            else:
                x *= factor
        self.times["compute"] += time.perf_counter() - t
        made = tuple(self.pack(v) for v in (x, y) if v is not None)
        if self.cache is not None:
            self.cache.put(key, made)
        for block_id, m in zip((first, second), made, strict=False):
            self.store(block_id, m)

    def size(self) -> int:
        return sum(len(p) for _, p in self.blocks.values())


#: Blocks in a batch that leaves a task.
SENT = 16


def stage_of(stage: planner.Stage, codec: str, policy: Policy, level: int, cache_lines: int, batch: bool):
    """The function of a rank's batches of block rows; the last row that it gives is the report."""
    layout = stage.layout
    budget = policy.rank_budget(1 << layout.log2_r, 2 * 16 * layout.block) if policy.scope == "rank" else None
    schema = pa.schema([*ARROW_BLOCK, *(pa.field(k, t) for k, t in REPORT)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        given: dict[int, tuple[str, bytes]] = {}
        rows: dict[int, tuple] = {}  # what else a block's row has, without its payload
        rank, reached = 0, level
        for some in batches:
            rank = some.column("rank")[0].as_py()
            for r in some.select(BLOCK_COLUMNS).to_pylist():
                given[r["block_id"]] = (r["codec"], r["payload"])
                rows[r["block_id"]] = (r["level"], r["delta"], r["digest"], r["norm2"], r["n_nonzero"])
                reached = max(reached, r["level"]) if policy.scope == "rank" else level
        start = min(reached, len(policy.levels) - 1)
        while True:
            work = Rank(layout, codec, policy, budget, start, cache_lines, batch, dict(given))
            work.stage(stage.gates)
            over = budget is not None and work.size() > budget
            if not over or policy.timing == "next_step" or start + 1 >= len(policy.levels):
                break
            start += 1  # the stage starts over from its input, so errors of what is given up don't add up
        if over and start + 1 >= len(policy.levels) and policy.on_exhausted == "raise":
            raise BudgetExceeded(f"rank {rank}: {work.size()} bytes are over {budget} at the loosest level")
        reached = min(start + 1, len(policy.levels) - 1) if over and policy.timing == "next_step" else start
        none = [None] * len(REPORT)
        out: list[list] = []
        for b, (c, p) in sorted(work.blocks.items()):
            if p is given.get(b, ("", None))[1]:
                _, delta, digest, norm2, full = rows[b]
            else:
                delta, digest, (norm2, full) = policy.levels[start], hashlib.sha256(p).digest(), work.meta[b]
            out.append([b, layout.block, c, reached, delta, p, 16 * layout.block, len(p), digest, norm2, full, *none])
            if len(out) == SENT:
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)
                out = []
        counts = work.cache
        report = (rank, start if work.lossy else 0, work.times["comp"], work.times["decomp"], work.times["compute"], counts.lookups if counts else 0, counts.hits if counts else 0, work.touched, work.skipped, work.lossy, bool(over))
        out.append([None] * len(ARROW_BLOCK) + list(report))
        yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

    return run


def takes_part(stage: planner.Stage) -> Column | None:
    """Whether a block may be touched by some gate of a stage, or share its pair; None if all may."""
    masks = set()
    for g in stage.gates:
        m = control_mask(g, stage.layout)
        if g.kind == "diagonal" and g.target >= stage.layout.log2_b and complex(g.matrix[0]) == 1:
            m |= 1 << (g.target - stage.layout.log2_b)
        masks.add(m)
    if 0 in masks or not masks:
        return None
    out = F.lit(False)
    for m in sorted(masks):
        out = out | (F.col("block_id").bitwiseAND(F.lit(m).cast("long")) == m)
    return out


@dataclass
class Run:
    """A finished run: its blocks, their layout, and a row of metrics a stage and rank."""

    blocks: DataFrame
    layout: Layout
    metrics: list[dict]
    next_step: int
    level: int

    def rows(self) -> DataFrame:
        return to_rows(self.blocks, self.layout)

    def deltas(self, policy: Policy) -> list[float]:
        """The loosest bound used in each stage, 0 where nothing lossy was written."""
        by: dict[int, float] = {}
        for m in self.metrics:
            by[m["step"]] = max(by.get(m["step"], 0.0), policy.levels[m["top_level"]] if m["lossy_events"] else 0.0)
        return [by[k] for k in sorted(by)]


def run(spark: SparkSession, circuit: Circuit, layout: Layout, codec: str = "bitplane", policy: Policy | None = None, cache_lines: int = 64, mode: str = "stages", state: DataFrame | None = None, first_step: int = 0, level: int | None = None, stop_after: int | None = None, batch: bool = True, fuse: bool = False) -> Run:
    """Runs a circuit on compressed blocks. The reports of ranks, small rows, are all that the driver sees.

    mode 'per_gate' and batch False code every block anew after each gate, as 'stages' does after each run of gates inside
    blocks. A stage's table goes once the next one stands. fuse makes one gate of neighbours on a qubit first; steps then count
    the fused gates.
    """
    if fuse:
        circuit = Circuit(circuit.n, planner.fused(circuit.gates), circuit.name, circuit.initial)
    policy = policy or Policy.fixed(0.0)
    now = basis(spark, layout, circuit.initial, "raw" if codec == "raw" else "lossless") if state is None else state
    level = policy.start if level is None else level
    metrics: list[dict] = []
    stages = [s for s in planner.plan(circuit, layout, mode) if s.first >= first_step]
    done, held = first_step, None
    for s in stages[:stop_after]:
        part = takes_part(s)
        while True:
            began, group = time.perf_counter(), f"stage-{uuid.uuid4().hex}"
            context = spark.sparkContext
            before = context.getLocalProperty("spark.jobGroup.id")
            context.setLocalProperty("spark.jobGroup.id", group)
            some = now if part is None else now.where(part)
            grouped = some.withColumn("rank", rank_of(F.col("block_id"), s.layout)).groupBy("rank").applyInArrow(stage_of(s, codec, policy, level, cache_lines, batch), STAGE_ROW)
            if part is not None:
                grouped = grouped.unionByName(now.where(~part), allowMissingColumns=True)
            out, path = written_at(spark, grouped, "stage")
            context.setLocalProperty("spark.jobGroup.id", before)
            sizes = out.where("block_id is not null").groupBy(rank_of(F.col("block_id"), s.layout).alias("rank")).agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("cb_bytes").alias("cb_bytes"))
            report = [r.asDict() for r in sizes.join(out.where("block_id is null").select([k for k, _ in REPORT]), "rank", "full").collect()]
            none = {"over": False, "t_comp": 0.0, "t_decomp": 0.0, "t_compute": 0.0}  # ranks without work have sizes alone
            report = [{k: none.get(k, 0) if v is None else v for k, v in r.items()} for r in report]
            wall, exchange = time.perf_counter() - began, exchange_seconds(spark, group)
            total = sum(r["cb_bytes"] for r in report)
            if policy.scope == "global" and policy.budget_bytes is not None and total > policy.budget_bytes - (2 * 16 * layout.block << layout.log2_r):
                if level + 1 >= len(policy.levels):
                    if policy.on_exhausted == "raise":
                        raise BudgetExceeded(f"step {s.first}: {total} bytes at the loosest level")
                else:
                    level += 1
                    if policy.timing == "same_step":
                        dropped(spark, path)
                        continue
            break
        now = out.where("block_id is not null").select(*BLOCK_COLUMNS)
        dropped(spark, held)
        held, done = path, s.first + len(s.gates)
        for r in report:
            metrics.append(r | {"step": s.first, "gates": len(s.gates), "wall": wall, "exchange": exchange})
    return Run(now, layout, metrics, done, level)


def metrics_df(spark: SparkSession, result: Run, policy: Policy, run_id: str = "run") -> DataFrame:
    """METRIC_ROW rows; communication is what the stage's tasks took to write and fetch what they exchanged."""
    from ampstate.schema import METRIC_ROW

    rows = []
    for m in result.metrics:
        raw, cb = m["raw_bytes"] or 0, m["cb_bytes"] or 0
        rows.append((run_id, m["step"], m["rank"], m["top_level"], policy.levels[m["top_level"]] if m["lossy_events"] else 0.0, raw, cb, raw / cb if cb else None, m["t_comp"], m["t_decomp"], m["exchange"], m["t_compute"], m["cache_lookups"], m["cache_hits"], m["blocks_touched"], m["blocks_skipped"]))
    return spark.createDataFrame(rows, METRIC_ROW)


def dedup_apply(blocks: DataFrame, gate: Gate, layout: Layout, codec: str = "bitplane", bound: Bound | None = None) -> DataFrame:
    """A gate inside blocks, each distinct payload computed once in the whole cluster: grouped by digest, computed, joined
    back by digest. Blocks that controls exclude pass by."""
    if gate.target >= layout.log2_b:
        raise ValueError("only for targets inside blocks")
    bound = bound or Bound.lossless()
    inside = sum(1 << c for c in gate.controls if c < layout.log2_b)
    blocks, _ = written_at(blocks.sparkSession, blocks, "blocks")  # read twice
    touched, rest = blocks.where(control_predicate(gate, layout)), blocks.where(~control_predicate(gate, layout))

    def compute(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = get(codec)
        for batch in batches:
            olds, names, payloads = (c.to_pylist() for c in batch.columns)
            made = []
            for name, payload in zip(names, payloads, strict=True):
                amp = get(name).decode(payload).view(np.complex128).copy()
                update_one(amp, gate, inside)
                made.append(block_row(0, amp, codec, 0, bound.value, code.encode(amp.view(np.float64), bound)))
            at = 0
            for out in block_batches(iter(made)):
                yield pa.RecordBatch.from_arrays([pa.array(olds[at : at + out.num_rows], pa.binary()), *out.columns[1:]], names=["old", *BLOCK_COLUMNS[1:]])
                at += out.num_rows

    distinct = touched.groupBy("digest").agg(F.any_value("codec").alias("codec"), F.any_value("payload").alias("payload"))
    new = distinct.mapInArrow(compute, "old binary, " + BLOCK_ROW.split(", ", 1)[1])
    back = touched.select("block_id", F.col("digest").alias("old")).join(new, "old").select(*BLOCK_COLUMNS)
    return back.unionByName(rest.select(*BLOCK_COLUMNS))
