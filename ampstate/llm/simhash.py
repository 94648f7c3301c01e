"""SimHash near-duplicates by deletion-variant signatures.

Two fingerprints of 64 bits that differ in at most 3 have, among their two halves, one that differs in at most one bit.
Each half is therefore indexed under its 32 variants with one bit struck out: halves that differ in one bit share the
variant without it, equal halves share all. Fingerprints that meet under a variant are compared in full, block by block in
the task that holds the variant, which returns no pairs but a forest that joins what is linked. A variant that very many
fingerprints share is dealt over several tasks, each with two blocks of them. Components follow by rounds of star
contraction on one document of each fingerprint, so exact copies never meet each other anywhere.

near_groups() finds texts whose five-word shingles have a Jaccard similarity of at least 0.8. Some ten bits of 64 differ
then, so its fingerprints are longer: LANES words of 64 bits, of two-word shingles, which an edit changes least, with two
segments of WIDTH bits in each. Any one segment that differs in at most one bit brings two texts together under a variant; there
is no guarantee for a pair, but ten segments miss one in some hundred at 0.8 and fewer above. An index row is 16 bytes whatever
the text: the variant, some bits to compare by, and the text's number. Where only one pair under a variant is close by these, it is
taken; more texts meet there with their whole fingerprints, and a forest joins all that are close by these and by length. The variants
are gone through in PHASES, and what earlier ones have joined does not meet again: near copies share nearly all variants, and would
bring the same links from each. What hangs together so is a cluster; no link leaves one, and in it all texts are compared on the
shingles, the forest of what is similar kept.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.llm.common import dropped, written, written_at
from ampstate.llm.hashing import STEP, code_points, grouped as batches_of, mixed, word_hashes

BITS, HALF, LINK = 64, 32, 3

#: Of near_groups(): lanes of 64 bits, two segments in each. Of the 16 bits left in each, the first lane's hold the length, the
#: next two lanes' go with every index row.
LANES, WIDTH = 5, 24
LANE_NAMES = [f"f{i}" for i in range(LANES)]
SIZE, SIMILARITY = 5, 0.8
NEAR = int(0.15 * (64 * LANES - 16))
#: The segments' first variants, which join texts with an equal segment, before the others; slots are segment * WIDTH + struck bit.
PHASES = [
    [0],
    [WIDTH * i for i in range(1, 2 * LANES)],
    [i for i in range(2 * LANES * WIDTH) if i % WIDTH],
]
#: Steps of the length code for a doubling, and what a ratio of SIMILARITY takes.
SCALE = 2000
#: Most differing bits of the 31 that go with index rows, and most texts whose pairs are all taken.
CLOSE, MANY = 9, 16
APART = int(np.ceil(SCALE * -np.log2(SIMILARITY)))
#: Whatever separates words, by code point.
BLANK = np.zeros(128, bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True


def fingerprint(text: str | None, size: int = 3, seed: int = 42) -> int:
    """Majority bits of the XXH64 hashes of the text's word shingles, as a signed 64-bit number."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) <= size:
        h = [digest(b" ".join(words), seed)]
    else:
        h = [digest(b" ".join(s), seed) for s in zip(*(words[i:] for i in range(size)))]
    return int(majority(np.array(h, "<u8")[:, None])[0].view(np.int64))


def majority(hashes: np.ndarray) -> np.ndarray:
    """The bits, a lane a column, that are 1 in over half the rows of hashes."""
    n, lanes = hashes.shape
    ones = np.zeros(64 * lanes, np.int64)
    for i in range(0, n, 255 * 16):
        bits = np.unpackbits(np.ascontiguousarray(hashes[i : i + 255 * 16]).view(np.uint8), axis=1, bitorder="little")
        for j in range(0, len(bits), 255):
            ones += np.add.reduce(bits[j : j + 255], axis=0, dtype=np.uint8)
    return np.packbits(ones * 2 > n, bitorder="little").view("<u8")


def fingerprints(docs: DataFrame, size: int = 3) -> DataFrame:
    """doc_id and fp (signed 64-bit) of every row of docs(doc_id, text), in one pass."""

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([fingerprint(t.as_py(), size) for t in batch.column(1)], pa.int64())], names=["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(take, "doc_id long, fp long")


def variants(nodes: DataFrame) -> DataFrame:
    """key, node and fp of each of a fingerprint's variants: key is its half's number and struck bit over the rest of the half."""
    bit = F.explode(F.sequence(F.lit(0), F.lit(BITS - 1))).alias("bit")
    half = F.when(F.col("bit") < HALF, F.col("fp").bitwiseAND(0xFFFFFFFF)).otherwise(F.shiftrightunsigned("fp", HALF))
    struck = half.bitwiseAND(F.expr("4294967295L - shiftleft(1L, bit % 32)"))
    return nodes.select("node", "fp", bit).select((F.col("bit").cast("long") * (1 << 32) + struck).alias("key"), "node", "fp")


def index_rows(nodes: DataFrame, slots: list[int]) -> DataFrame:
    """entry, node, part and length code of the variants that slots name: entry has from its highest bit on the number of segment and struck bit
    (8 bits), the segment without it (24), the struck bit itself, and 31 bits to compare by."""
    slot = F.explode(F.expr(f"filter(sequence(0, {2 * LANES * WIDTH - 1}), x -> array_contains(array({', '.join(map(str, slots))}), x))")).alias("slot")
    rest = F.shiftleft(F.shiftrightunsigned("f1", 48), 15).bitwiseOR(F.shiftrightunsigned("f2", 49))
    lane = F.element_at(F.array(*LANE_NAMES), F.expr(f"cast(floor(slot / {2 * WIDTH}) as int) + 1"))
    segment = F.call_function("shiftrightunsigned", lane, F.expr(f"cast(floor(slot / {WIDTH}) as int) % 2 * {WIDTH}")).bitwiseAND(F.lit((1 << WIDTH) - 1).cast("long"))
    length = F.shiftrightunsigned("f0", 48).cast("int").alias("length")
    rows = nodes.select("node", "part", *LANE_NAMES, slot).select("node", "part", length, "slot", segment.alias("segment"), rest.alias("rest"))
    place = F.expr(f"shiftleft(1L, slot % {WIDTH})")
    own = F.when(F.col("segment").bitwiseAND(place) != 0, F.lit(1 << 31).cast("long")).otherwise(F.lit(0).cast("long"))
    struck = F.col("segment").bitwiseAND(F.bitwise_not(place))
    return rows.select(F.shiftleft(F.col("slot").cast("long"), 56).bitwiseOR(F.shiftleft(struck, 32)).bitwiseOR(own).bitwiseOR(F.col("rest")).alias("entry"), "node", "part", "length")


def heavy_keys(spark: SparkSession, keys: DataFrame, heavy: int, sample: int, rows: int) -> DataFrame:
    """key and blocks of the keys that more than heavy rows have, by an estimate from one in sample of the nodes; keys stand for
    rows index rows in all."""
    known = keys.groupBy("key").count().where(F.col("count") * sample > heavy)
    return written(spark, known.select("key", F.ceil(F.col("count") * sample / heavy).cast("int").alias("blocks")), "heavy", rows // sample, 1_000_000)


def sampled(nodes: DataFrame, sample: int) -> DataFrame:
    return nodes.where(F.pmod(F.xxhash64("node"), F.lit(sample)) == 0)


def dealt(rows: DataFrame, known: DataFrame) -> DataFrame:
    """(key, pair, node, lanes) rows from (key, node, lanes), those of a (key, pair) side by side in one task.

    The nodes of a heavy key stand in blocks, and a pair is two of the blocks. That only decides how rows are dealt, never what
    is compared.
    """
    n = known.count()
    if not n:
        return rows.select("key", F.lit(0).alias("pair"), *rows.columns[1:]).repartition("key").sortWithinPartitions("key")
    both = rows.join(F.broadcast(known) if n <= 50_000 else known, "key", "left")  # 12 bytes a row
    own = F.pmod(F.xxhash64("node", F.lit(7)), F.col("blocks")).cast("int")
    other = F.explode(F.when(F.col("blocks").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))).alias("other_block")
    both = both.withColumn("own_block", own).select(*rows.columns, "own_block", other)  # names that no caller's rows have
    pair = F.when(F.col("own_block").isNull(), F.lit(0)).otherwise(F.hash(F.least("own_block", "other_block"), F.greatest("own_block", "other_block")))
    return both.select("key", pair.alias("pair"), *rows.columns[1:]).repartition("key", "pair").sortWithinPartitions("key", "pair")


def forest(nodes: np.ndarray, fps: np.ndarray, links: int = LINK) -> tuple[np.ndarray, np.ndarray]:
    """Edges without cycles that join all nodes whose fingerprints links of so many bits join.

    A breadth-first walk: each fingerprint is compared once with those not reached yet, so memory stays linear.
    """
    left, right = [], []
    rest = np.arange(len(nodes))
    while len(rest):
        queue, rest = [rest[0]], rest[1:]
        while queue and len(rest):
            at = queue.pop()
            near = np.bitwise_count(fps[rest] ^ fps[at]) <= links
            if near.any():
                found, rest = rest[near], rest[~near]
                left.extend([at] * len(found))
                right.extend(found)
                queue.extend(found)
    return nodes[left], nodes[right]


def each_run(batches: Iterator[pa.RecordBatch], work: Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    """(u, v) edges, u < v, that work(keys, nodes, lanes, starts of the runs of a key and pair) finds in sorted rows; runs of
    one row are left out."""
    rest: list[np.ndarray] | None = None

    def edges(columns: list[np.ndarray], cuts: np.ndarray) -> pa.RecordBatch:
        """Of the runs that start at cuts."""
        full = np.diff(cuts, append=len(columns[0])) > 1
        kept = np.repeat(full, np.diff(cuts, append=len(columns[0])))
        keys, _, nodes, *lanes = (c[kept] for c in columns)
        sizes = np.diff(cuts, append=len(columns[0]))[full]
        u, v = work(keys, nodes, np.stack(lanes, 1).view(np.uint64), np.cumsum([0, *sizes])[:-1]) if len(keys) else (nodes, nodes)
        two = np.unique(np.stack([np.minimum(u, v), np.maximum(u, v)], 1), axis=0)
        return pa.RecordBatch.from_arrays([pa.array(two[:, 0].copy()), pa.array(two[:, 1].copy())], names=["u", "v"])

    for batch in batches:
        new = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        columns = new if rest is None else [np.concatenate(x) for x in zip(rest, new, strict=True)]
        if not len(columns[0]):
            continue
        cuts = np.flatnonzero((np.diff(columns[0]) != 0) | (np.diff(columns[1]) != 0)) + 1
        cuts = np.append(0, cuts)
        rest = [c[cuts[-1] :] for c in columns]  # the last run may go on
        if len(cuts) > 1:
            yield edges([c[: cuts[-1]] for c in columns], cuts[:-1])
    if rest is not None and len(rest[0]):
        yield edges(rest, np.array([0]))


def linked(keys: np.ndarray, nodes: np.ndarray, lanes: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A forest of the links of each run."""
    fps, sizes = lanes[:, 0], np.diff(starts, append=len(nodes))
    two = starts[sizes == 2]  # most runs
    two = two[np.bitwise_count(fps[two] ^ fps[two + 1]) <= LINK]
    u, v = [nodes[two]], [nodes[two + 1]]
    for i, n in zip(starts[sizes > 2], sizes[sizes > 2], strict=True):
        a, b = forest(nodes[i : i + n], fps[i : i + n])
        u.append(a)
        v.append(b)
    return np.concatenate(u), np.concatenate(v)


def links(spark: SparkSession, nodes: DataFrame, heavy: int = 4096, sample: int = 32) -> DataFrame:
    """(u, v) edges between nodes of distinct fingerprints (node, fp) within LINK bits: enough to connect all that are linked."""
    rows = dealt(variants(nodes), heavy_keys(spark, variants(sampled(nodes, sample)), heavy, sample, BITS * nodes.count()))
    return rows.mapInArrow(lambda batches: each_run(batches, linked), "u long, v long").distinct()


def components(spark: SparkSession, edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of the edges (u, v): its component's smallest node. Written tables cut the lineage."""
    now, path = written_at(spark, edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct(), "edges")
    before = None
    for _ in range(most_rounds):
        state = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == before or not state[0]:
            break
        before = state
        both = now.union(now.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).union(small.select("u", F.col("m").alias("v")))
        held = path
        now, path = written_at(spark, small.where("u <> v").distinct().coalesce(1 + 2 * state[0] // 100_000), "stars")  # two edges for one at most
        dropped(spark, held)
    else:
        raise RuntimeError(f"components: no end after {most_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v")).distinct()


def grouped(spark: SparkSession, docs: DataFrame, size: int = 3, heavy: int = 4096, sample: int = 32) -> DataFrame:
    """doc_id, fp, component_id of every row of docs(doc_id, text); fingerprints link at 3 or fewer differing bits.

    component_id is the smallest doc_id that links reach, a row's own included. A text without words (null, empty, blank)
    has fingerprint zero and links as any other; repeated rows each give a row; an empty table gives none; other columns
    are not read. A null doc_id never is a component's smallest unless all of it are null. Ids are below 2^62.
    """
    made = written(spark, fingerprints(docs, size), "fingerprints")
    nameless = F.lit((1 << 63) - 1) - F.pmod("fp", F.lit(1 << 62))  # stands for a fingerprint that no doc_id has
    first = made.groupBy("fp").agg(F.min("doc_id").alias("least")).select("fp", F.coalesce("least", nameless).alias("node"))
    n = made.count()
    first = written(spark, first, "nodes", n)
    tree = components(spark, links(spark, first, heavy, sample))
    named = first.join(tree, "node", "left").select("fp", F.coalesce("root", "node").alias("id"))
    named = written(spark, named.select(F.col("fp").alias("of"), F.when(F.col("id") < 1 << 62, F.col("id")).alias("component_id")), "named", n)
    return made.join(named, F.col("fp") == F.col("of")).select("doc_id", "fp", "component_id")


# Five-word shingles at a similarity of 0.8 -----------------------------------------------------------------------------


def shingles(words: np.ndarray, size: int) -> np.ndarray:
    """Different hashes of the runs of size words, of all words if they are fewer; none give none."""
    size = min(size, len(words))
    n = len(words) - size + 1
    out = np.zeros(n if size else 0, np.uint64)
    for k in range(size):
        out = out * np.uint64(STEP[0] | 5) + words[k : k + n]
    return np.unique(mixed(out))


def texts_words(texts: list[str]) -> Iterator[tuple[int, np.ndarray]]:
    """The number of each text and the hashes of its words."""
    for begin, some in batches_of(texts):
        code = code_points("\n".join(some))
        at, words = word_hashes(code, ~BLANK[np.minimum(code, 127)])
        ends = np.searchsorted(at, np.cumsum([len(t) + 1 for t in some]))
        for i, (a, b) in enumerate(zip([0, *ends[:-1]], ends, strict=True)):
            yield begin + i, words[a:b]


def signature(words: np.ndarray) -> list[int]:
    """A hash of the text's set of shingles, and the lanes of its fingerprint, as signed numbers."""
    own, pairs = shingles(words, SIZE), shingles(words, 2)
    lanes = np.zeros(LANES, np.uint64)
    if len(pairs):
        lanes = majority(np.stack([mixed(pairs + np.uint64(STEP[1] * k & (1 << 64) - 1), STEP[1]) for k in range(LANES)], 1)).astype(np.uint64)
    code = min(round(SCALE * np.log2(len(own) + 1)), 0xFFFF)
    lanes[0] = (lanes[0] & np.uint64((1 << 48) - 1)) | np.uint64(code << 48)
    return np.concatenate([[own.sum(dtype=np.uint64)], lanes]).astype(np.uint64).view(np.int64).tolist()


def signatures(docs: DataFrame) -> DataFrame:
    """doc_id, whole and the lanes of every row of docs(doc_id, text), in one pass."""

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = np.array([signature(w) for _, w in texts_words([t or "" for t in batch.column(1).to_pylist()])], np.int64).reshape(-1, LANES + 1)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(rows[:, i].copy()) for i in range(LANES + 1))], names=["doc_id", "whole", *LANE_NAMES])

    return docs.select("doc_id", "text").mapInArrow(take, "doc_id long, whole long, " + ", ".join(f"{x} long" for x in LANE_NAMES))


def apart(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Differing bits of fingerprints, over NEAR where lengths rule a link out."""
    low, sixteen = np.uint64((1 << 48) - 1), np.uint64(48)
    d = np.bitwise_count((x[..., 0] ^ y[..., 0]) & low).astype(np.int32) + np.bitwise_count(x[..., 1:] ^ y[..., 1:]).sum(-1, dtype=np.int32)
    longer = np.abs((x[..., 0] >> sixteen).astype(np.int32) - (y[..., 0] >> sixteen).astype(np.int32)) > APART
    return np.where(longer, 64 * LANES, d)


def first_variant(key: int, own: int) -> int:
    """The key of the first variant of a segment, from the key of any variant of it and its struck bit there."""
    slot, rest = key >> WIDTH, key & (1 << WIDTH) - 1
    return (slot - slot % WIDTH << WIDTH) | (rest | own << slot % WIDTH) & ~1


def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From sorted (entry, node, part, length) rows: u, v of the only close pair under a variant, and u, key of each text under one where
    more are close, or that very many share. Texts of one part are joined already and no pair,
    nor are texts whose lengths rule a link out.

    Texts with equal segments share all variants of them, so these meet under the first one only; under the others, texts that
    differ in the struck bit do. Where very many share one of the others, only those of the rarer struck bit have a row, and key is
    the first variant of the segment that the rest have: all texts under that are to be met.
    """
    rest: tuple[np.ndarray, ...] | None = None
    names, few = ["u", "v", "key"], np.arange(MANY)
    wide, ones = np.uint64(32), np.uint64((1 << 31) - 1)

    def take(entry: np.ndarray, node: np.ndarray, part: np.ndarray, length: np.ndarray) -> pa.RecordBatch:
        key = entry >> wide
        begin = np.append(0, np.flatnonzero(np.diff(key)) + 1)
        size = np.diff(begin, append=len(key))
        run = np.repeat(np.arange(len(size)), size)
        own, bits = (entry >> np.uint64(31)) & np.uint64(1), entry & ones
        first, second = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for gap in few[1 : int(size.max(initial=0))]:  # pairs that stand so many rows apart
            at = np.flatnonzero(np.repeat((size > gap) & (size <= MANY), size))
            at = at[at + gap < len(key)]
            at = at[(key[at] == key[at + gap]) & (part[at] != part[at + gap]) & (np.abs(length[at] - length[at + gap]) <= APART)]
            at = at[((key[at] >> np.uint64(WIDTH)) % np.uint64(WIDTH) == 0) | (own[at] != own[at + gap])]
            at = at[np.bitwise_count(bits[at] ^ bits[at + gap]) <= CLOSE]
            first.append(at)
            second.append(at + gap)
        one, other = np.concatenate(first), np.concatenate(second)
        lone = np.bincount(run[one], minlength=len(size))[run[one]] == 1
        zeroth = (key[begin] >> np.uint64(WIDTH)) % np.uint64(WIDTH) == 0
        parted = np.minimum.reduceat(part, begin) != np.maximum.reduceat(part, begin)
        many = np.repeat((size > MANY) & zeroth & parted, size)
        many[one[~lone]] = many[other[~lone]] = True
        far, far_key = [], []
        for i in np.flatnonzero((size > MANY) & ~zeroth & parted):
            at = np.arange(begin[i], begin[i] + size[i])
            less, more = at[own[at] == 0], at[own[at] == 1]
            if len(less) > len(more):
                less, more = more, less
            for k in less:
                near = (np.bitwise_count(bits[more] ^ bits[k]) <= CLOSE) & (part[more] != part[k]) & (np.abs(length[more] - length[k]) <= APART)
                if near.any():
                    far.append(node[k])
                    far_key.append(first_variant(int(key[k]), 1 - int(own[k])))
        two = np.unique(np.sort(np.stack([node[one[lone]], node[other[lone]]], 1), axis=1), axis=0)
        u = np.concatenate([two[:, 0], node[many], np.array(far, np.int64)])
        v = pa.array([*two[:, 1].tolist(), *[None] * (len(u) - len(two))], pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(u), v, pa.array([*[None] * len(two), *key[many].tolist(), *far_key], pa.int64())], names=names)

    for batch in batches:
        entry, *others = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        now = entry.view(np.uint64), *others
        if rest is not None:
            now = tuple(np.concatenate(x) for x in zip(rest, now, strict=True))
        if not len(now[0]):
            continue
        last = int(np.argmax(now[0] >> wide == now[0][-1] >> wide))  # the last key may go on
        rest = tuple(c[last:] for c in now)
        if last:
            yield take(*(c[:last] for c in now))
    if rest is not None:
        yield take(*rest)


def near_links(keys: np.ndarray, nodes: np.ndarray, lanes: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A forest of each run that joins all parts of it that fingerprints within NEAR bits and lengths join, from the smallest node
    on; the last of the lanes is a node's part, and those of one part are joined already."""
    lanes, parts = lanes[:, :-1], lanes[:, -1]
    u, v = [nodes[:0]], [nodes[:0]]
    for i, n in zip(starts, np.diff(starts, append=len(nodes)), strict=True):
        rest = i + np.argsort(nodes[i : i + n], kind="stable")
        while len(rest) > 1:
            own = parts[rest] == parts[rest[0]]
            queue, rest = list(rest[own][::-1]), rest[~own]
            while queue and len(rest):
                at = queue.pop()
                found = apart(lanes[rest], lanes[at]) <= NEAR
                if found.any():
                    reached, first = np.unique(parts[rest[found]], return_index=True)
                    u.append(np.full(len(first), nodes[at]))
                    v.append(nodes[rest[found][first]])
                    whole = np.isin(parts[rest], reached)
                    near, rest = rest[whole], rest[~whole]
                    queue.extend(near[::-1])
    return np.concatenate(u), np.concatenate(v)


def stray(rows: DataFrame, hot: DataFrame) -> DataFrame:
    """node, key of the index rows (entry, node, part) under hot keys that are not of a key's commonest part: key is the first
    variant of the segment with the other struck bit."""
    slot, place = F.expr(f"cast(shiftrightunsigned(key, {WIDTH}) as int)"), F.expr(f"cast(shiftrightunsigned(key, {WIDTH}) % {WIDTH} as int)")
    rows = rows.withColumn("key", F.shiftrightunsigned("entry", 32)).join(F.broadcast(hot.select("key")), "key")
    common = rows.groupBy("key", "part").count().groupBy(F.col("key").alias("at")).agg(F.max_by("part", F.struct("count", "part")).alias("most"))
    rows = rows.join(F.broadcast(common), F.col("key") == F.col("at")).where("part <> most")
    rest = F.col("key").bitwiseAND(F.lit((1 << WIDTH) - 1).cast("long"))
    other = F.when(F.col("entry").bitwiseAND(F.lit(1 << 31).cast("long")) == 0, F.call_function("shiftleft", F.lit(1).cast("long"), place)).otherwise(F.lit(0).cast("long"))
    first = F.shiftleft((slot - place).cast("long"), WIDTH).bitwiseOR(rest.bitwiseOR(other).bitwiseAND(F.lit(-2).cast("long")))
    return rows.select("node", first.alias("key"))


def phase_pairs(spark: SparkSession, nodes: DataFrame, slots: list[int], n: int, heavy: int, sample: int) -> DataFrame:
    """(u, v) of nodes (node, part, lanes) of two parts that may be similar, by fingerprints that meet under one of slots and lengths.

    Slots are all first variants of a segment or none is. Of the latter, texts that meet very many are put to the first variant of
    these; so what very many share is dealt once for a segment, not for each variant of it.
    """
    key = F.shiftrightunsigned("entry", 32).alias("key")
    firsts = [i for i in range(2 * LANES * WIDTH) if i % WIDTH == 0]
    size, later = len(slots) * n, slots[0] % WIDTH > 0
    known = heavy_keys(spark, index_rows(sampled(nodes, sample), slots + firsts * later).select(key), heavy, sample, size)
    rows, heavies = index_rows(nodes, slots), known.count()
    kept = rows if not heavies else rows.withColumn("key", key).join(F.broadcast(known), "key", "left_anti")
    met = kept.select("entry", "node", "part", "length").repartition(F.shiftrightunsigned("entry", 32)).sortWithinPartitions("entry").mapInArrow(close, "u long, v long, key long")
    met = written(spark, met, "met", size, 1_000_000)
    crowded = met.where("v is null").select("key", F.col("u").alias("node"))
    if later:
        if heavies:
            crowded = crowded.union(stray(rows, known.where(f"shiftrightunsigned(key, {WIDTH}) % {WIDTH} <> 0")).select("key", "node"))
        crowded = written(spark, crowded.distinct(), "crowded", size, 5_000_000)
        asked = crowded.where(f"shiftrightunsigned(key, {WIDTH}) % {WIDTH} = 0").select("key").distinct()
        if asked.count() <= 50_000:  # 8 bytes each
            asked = F.broadcast(asked)
        crowded = crowded.union(index_rows(nodes, firsts).select(key, "node").join(asked, "key", "left_semi")).distinct()
    elif heavies:
        crowded = crowded.union(rows.select(key, "node").join(F.broadcast(known.select("key")), "key"))
    near = dealt(crowded.join(nodes, "node").select("key", "node", *LANE_NAMES, "part"), known).mapInArrow(lambda batches: each_run(batches, near_links), "u long, v long")
    lone = written(spark, met.where("v is not null").select("u", "v").distinct(), "pairs", size, 5_000_000)
    left, right = (nodes.select(F.col("node").alias(x), F.struct(*LANE_NAMES).alias(f"{x}_lanes")) for x in ("u", "v"))
    low = F.lit((1 << 48) - 1).cast("long")
    differ = lambda i: F.col(f"u_lanes.f{i}").bitwiseXOR(F.col(f"v_lanes.f{i}"))
    bits = sum((F.bit_count(differ(i)) for i in range(1, LANES)), F.bit_count(differ(0).bitwiseAND(low)))
    longer = F.abs(F.shiftrightunsigned("u_lanes.f0", 48) - F.shiftrightunsigned("v_lanes.f0", 48))
    lone = lone.join(left, "u").join(right, "v").where((bits <= NEAR) & (longer <= APART)).select("u", "v")
    return written(spark, lone.union(near).where("u <> v").distinct(), "near", size, 5_000_000)


def pairs_of(spark: SparkSession, nodes: DataFrame, heavy: int, sample: int) -> DataFrame:
    """(u, v) of nodes (node, lanes) that may be similar, by fingerprints and lengths: enough to connect all such."""
    n = nodes.count()
    now, edges = nodes.select("node", *LANE_NAMES, F.col("node").alias("part")), None
    for slots in PHASES:
        if edges is not None:
            tree = written(spark, components(spark, edges), "parts", n, 1_000_000).select(F.col("node").alias("of"), "root")
            now = nodes.join(tree, F.col("node") == F.col("of"), "left").select("node", *LANE_NAMES, F.coalesce("root", "node").alias("part"))
            now = written(spark, now, "parted", n, 20_000)
        found = phase_pairs(spark, now, slots, n, heavy, sample)
        edges = found if edges is None else edges.union(found)
    return edges


def similar_links(nodes: np.ndarray, sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """A forest that joins all nodes whose sets (sorted, different numbers) a similarity of at least SIMILARITY joins: a
    breadth-first walk that compares each set once with those not reached yet."""
    u, v = [], []
    sizes = np.array([len(x) for x in sets], np.int64)
    rest = np.argsort(nodes, kind="stable")
    rest = rest[sizes[rest] > 0]
    while len(rest) > 1:
        queue, rest = [rest[0]], rest[1:]
        flat = np.concatenate([sets[i] for i in rest])
        while queue and len(rest):
            at = queue.pop()
            own, n = sets[at], sizes[rest]
            same = own[np.minimum(np.searchsorted(own, flat), len(own) - 1)] == flat
            both = np.add.reduceat(same, np.cumsum(n) - n, dtype=np.int64)
            found = both >= SIMILARITY * (len(own) + n - both)
            if found.any():
                near, flat, rest = rest[found], flat[np.repeat(~found, n)], rest[~found]
                u.extend([nodes[at]] * len(near))
                v.extend(nodes[near])
                queue.extend(near[::-1])
    return np.array(u, np.int64), np.array(v, np.int64)


def each_cluster(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """u, v of the links in each cluster, from (key, pair, node, set) rows, those of a key and pair side by side."""
    now, nodes, sets = None, [], []

    def edges() -> pa.RecordBatch:
        u, v = similar_links(np.array(nodes, np.int64), sets)
        return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])

    for batch in batches:
        values, ends = batch.column(3).values.to_numpy(zero_copy_only=False), batch.column(3).offsets.to_numpy()
        for i, (key, pair, node) in enumerate(zip(*(c.to_pylist() for c in batch.columns[:3]), strict=True)):
            if now != (key, pair):
                if len(nodes) > 1:
                    yield edges()
                now, nodes, sets = (key, pair), [], []
            nodes.append(node)
            sets.append(values[ends[i] : ends[i + 1]])
    if len(nodes) > 1:
        yield edges()


def verified(spark: SparkSession, docs: DataFrame, clusters: DataFrame, most: int = 1024, most_broadcast: int = 1_000_000) -> DataFrame:
    """(u, v) edges that join all doc_ids of a cluster (node, root) whose texts' sets of shingles, as 32-bit hashes, are similar
    enough. A cluster of over most texts is dealt over several tasks, each with two blocks of it."""

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [np.unique((shingles(w, SIZE) >> np.uint64(32)).astype(np.uint32).view(np.int32)) for _, w in texts_words([t or "" for t in batch.column(1).to_pylist()])]
            ends = np.cumsum([0, *map(len, sets)]).astype(np.int32)
            values = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.array([], np.int32), *sets])))
            yield pa.RecordBatch.from_arrays([batch.column(0), values], names=["id", "own"])

    clusters = written(spark, clusters, "clusters")
    n = clusters.count()
    ids = clusters.select(F.col("node").alias("of"))
    if n <= most_broadcast:  # 8 bytes each
        ids = F.broadcast(ids)
    own = docs.select("doc_id", "text").join(ids, F.col("doc_id") == F.col("of"), "left_semi").mapInArrow(take, "id long, own array<int>")
    own = written(spark, own, "shingles")
    large = clusters.groupBy(F.col("root").alias("key")).count().where(F.col("count") > most)
    large = written(spark, large.select("key", F.ceil(F.col("count") / most).cast("int").alias("blocks")), "large", n // most)
    of = clusters.select("node", F.col("root").alias("key"))
    rows = own.join(F.broadcast(of) if n <= most_broadcast else of, F.col("id") == F.col("node")).select("key", "node", "own")
    return dealt(rows, large).mapInArrow(each_cluster, "u long, v long")


def near_groups(spark: SparkSession, docs: DataFrame, heavy: int = 4096, sample: int = 32) -> DataFrame:
    """doc_id and component_id, the smallest doc_id of its group, of every row of docs(doc_id, text) with a doc_id.

    Texts with the same set of five-word shingles are one group, and so are those that links of a Jaccard similarity of at
    least 0.8 join; fewer words than five are one shingle, and texts without words are alike. Rows that repeat a doc_id each
    give a row. An empty table gives none; other columns are not read.
    """
    made = written(spark, signatures(docs.where("doc_id is not null")), "signatures")
    n = made.count()
    nodes = written(spark, made.groupBy("whole", *LANE_NAMES).agg(F.min("doc_id").alias("node")), "nodes", n, 20_000)
    clusters = components(spark, pairs_of(spark, nodes, heavy, sample))
    tree = components(spark, verified(spark, docs, clusters))
    named = nodes.join(tree, "node", "left").select("whole", *LANE_NAMES, F.coalesce("root", "node").alias("component_id"))
    named = written(spark, named, "named", n)
    return made.join(named, ["whole", *LANE_NAMES]).select("doc_id", "component_id")


def representatives(spark: SparkSession, docs: DataFrame, most_broadcast: int = 1_000_000) -> DataFrame:
    """The rows of docs whose doc_id is the smallest of their near_groups() group: one document of each, all columns.

    doc_id names a document: rows that repeat one stay or go together, and rows without one stay.
    """
    lost = written(spark, near_groups(spark, docs).where("doc_id <> component_id").select(F.col("doc_id").alias("lost")).distinct(), "lost", docs.count())
    if lost.count() <= most_broadcast:  # 8 bytes each
        lost = F.broadcast(lost)
    return docs.select(F.struct("*").alias("row")).join(lost, F.col("row.doc_id") == F.col("lost"), "left_anti").select("row.*")
