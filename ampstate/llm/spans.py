"""Substring deduplication over sliding runs of sentences.

A text is cut into sentences, after the marks that end one in any script and after line feeds. A sentence of WINDOW words or
more is cut further, behind the word of least hash in each window of so many words: where the cuts inside a passage are
depends on its own words but for the WINDOW - 1 at either end, so no part has more than WINDOW words and a passage of more than
fifty words holds a whole run wherever in a sentence it starts and ends. All these parts are called sentences here. From
every sentence on, and up to every mark that ends one, the shortest run of several with enough words is hashed by its words
alone. Runs meet over the corpus by their hash; in order of doc_id and place the first stays, and a sentence that any other one
covers is removed. A hash may be one that a large part of the corpus shares: such ones are looked for in a sample, and their
first places are found by partial aggregates and broadcast.

Hashing is done on whole batches of texts at once: a word's hash is a sum of its characters by place, a run's a difference of
two prefix sums of its words. A run has 96 bits, 64 to join on and 32 that must agree as well.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ampstate.llm.common import written
from ampstate.llm.hashing import STEP, code_points, grouped, mixed, powers, word_hashes

#: Marks that end a sentence, in Latin, Greek, Armenian, Hebrew, Arabic, Indic, South-East and East Asian scripts.
MARKS = ".!?\n;։׃؟۔।॥ฯ๚๛၊။።፧፨។៕…‼‽⁇⁈⁉。﹒﹖﹗！．？｡"
#: Other marks that part words of scripts without blanks; characters from U+0080 on are parts of words else.
PARTS = "·՝،؛፣፤፥፦　、﹐﹑﹔﹕，：；､"
WINDOW = 6
SIZE, LEAST = 2, 24


def kinds() -> np.ndarray:
    """0: parts words, 1: of a word, 2: ends a sentence; by code point, those from U+FFFF on as U+FFFF."""
    out = np.ones(1 << 16, np.uint8)
    out[:128] = 0
    for low, high in ("09", "AZ", "az"):
        out[ord(low) : ord(high) + 1] = 1
    out[list(map(ord, PARTS))] = 0
    out[list(map(ord, MARKS))] = 2
    return out


KINDS = kinds()


class Cut(NamedTuple):
    """Texts cut into sentences: hashes of their words, the first word of each sentence (and a last entry for the end), the
    text of each sentence, whether a mark or the text ends it, and the character that each word starts at, counted over all
    texts with one more between them."""

    words: np.ndarray
    first: np.ndarray
    text: np.ndarray
    marked: np.ndarray
    begin: np.ndarray


def cut(texts: list[str]) -> Cut:
    code = code_points("\n".join(texts))
    kind = KINDS[np.minimum(code, 0xFFFF)]
    begin, words = word_hashes(code, kind == 1)
    ends = np.flatnonzero(kind == 2)
    after = np.searchsorted(ends, begin)  # a word starts a sentence if a mark stands between it and the one before
    natural = np.diff(after, prepend=-1) > 0
    fresh = natural.copy()
    fresh[minima(words, np.cumsum(natural))] = True
    first = np.flatnonzero(fresh)
    starts = np.cumsum([0, *(len(t) + 1 for t in texts)])
    return Cut(words, np.append(first, len(words)), np.searchsorted(starts, begin[first], "right") - 1, np.append(natural[first[1:]], True)[: len(first)], begin)


def minima(words: np.ndarray, sentence: np.ndarray) -> np.ndarray:
    """The words that follow the one of least hash, of equal ones the last, of some WINDOW words of one sentence."""
    n = len(words) - WINDOW + 1
    if n < 1:
        return np.array([], np.int64)
    key = (words & np.uint64(0xFFFFFFFF00000000)) | (np.uint64(0xFFFFFFFF) - np.arange(len(words), dtype=np.uint64))
    have = 1
    while have < WINDOW:
        step = min(have, WINDOW - have)
        key = np.minimum(key[: len(key) - step], key[step:])
        have += step
    key = key[sentence[:n] == sentence[WINDOW - 1 :]]
    at = np.unique(np.uint64(0xFFFFFFFF) - (key & np.uint64(0xFFFFFFFF))).astype(np.int64) + 1
    at = at[at < len(words)]
    return at[sentence[at] == sentence[at - 1]]


class Runs(NamedTuple):
    text: np.ndarray
    first: np.ndarray  # sentence of the text
    last: np.ndarray
    hash: np.ndarray
    check: np.ndarray


def runs(texts: list[str], size: int = SIZE, least: int = LEAST) -> Runs:
    """From each sentence on, and up to each mark, the shortest run of at least size sentences and least words."""
    made = cut(texts)
    k = np.arange(len(made.text))
    end = np.maximum(k + size, np.searchsorted(made.first, made.first[:-1] + least))
    whole = end <= np.searchsorted(made.text, made.text, "right")
    stop = np.flatnonzero(made.marked) + 1
    start = np.minimum(stop - size, np.searchsorted(made.first, made.first[stop] - least, "right") - 1)
    own = start >= np.searchsorted(made.text, made.text[stop - 1])
    start, stop = start[own], stop[own]
    own = end[start] != stop
    k, end = np.append(k[whole], start[own]), np.append(end[whole], stop[own])
    a, b = made.first[k], made.first[end]
    found = []
    for base, words in zip(STEP, (made.words, mixed(made.words, STEP[1])), strict=True):
        base |= 5  # odd, and a power of it repeats late
        upto = np.append(np.uint64(0), np.cumsum(words * powers(base, len(words))[1:], dtype=np.uint64))
        found.append(mixed((upto[b] - upto[a]) * powers(pow(base, -1, 1 << 64), len(words))[a]))
    lowest = np.searchsorted(made.text, made.text[k])
    return Runs(made.text[k], (k - lowest).astype(np.int32), (end - 1 - lowest).astype(np.int32), found[0].view(np.int64), (found[1] >> np.uint64(32)).astype(np.uint32).view(np.int32))


def spans(docs: DataFrame, size: int = SIZE, least: int = LEAST) -> DataFrame:
    """doc_id, text_hash, first, last, hash, check: the runs of every row of docs."""

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t or "" for t in batch.column(2).to_pylist()]
            for begin, some in grouped(texts):
                r = runs(some, size, least)
                rows = pa.array(r.text + begin)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), *map(pa.array, r[1:])], names=["doc_id", "text_hash", "first", "last", "hash", "check"])

    return docs.select("doc_id", F.xxhash64("text").alias("text_hash"), "text").mapInArrow(take, "doc_id long, text_hash long, first int, last int, hash long, check int")


def common(spark: SparkSession, docs: DataFrame, size: int, least: int, heavy: int, sample: int, most: int) -> DataFrame | None:
    """hash: those that more than heavy runs share by an estimate from a sample of the texts, at most the most frequent most;
    None if there is none. It only decides how rows are dealt."""
    some = spans(docs.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(sample)) == 0), size, least)
    known = some.groupBy("hash").count().where(F.col("count") * sample > heavy).orderBy(F.desc("count"), "hash").limit(most)
    known = written(spark, known.select("hash"), "common")
    return None if known.isEmpty() else known


def removed(spark: SparkSession, docs: DataFrame, size: int = SIZE, least: int = LEAST, heavy: int = 2_000, sample: int = 32, most: int = 500_000) -> DataFrame:
    """doc_id, text_hash, ranges, first_doc_id: the sentences of each text that runs cover which are not the first of their kind.

    Repeated rows (doc_id and text alike) count as one text; a run that one text has twice is removed at its second place.
    A null doc_id comes first in the order. The runs of a hash meet in one task, but for those of common hashes, at most most of
    them: their first places are found by partial aggregates and broadcast, so their runs never move.
    """
    made, known = spans(docs, size, least), common(spark, docs, size, least, heavy, sample, most)
    place, later = F.struct("doc_id", "text_hash", "first"), ["doc_id", "text_hash", "first", "last", F.col("kept.doc_id").alias("kept_id")]
    same = Window.partitionBy("hash", "check").orderBy("doc_id", "text_hash", "first")
    rare = made if known is None else made.join(F.broadcast(known), "hash", "left_anti")
    late = rare.withColumn("kept", F.first(place).over(same)).where(~place.eqNullSafe(F.col("kept"))).select(later)
    if known is not None:
        met = written(spark, made.join(F.broadcast(known), "hash"), "met")
        kept = written(spark, met.groupBy("hash", "check").agg(F.min(place).alias("kept")), "kept")
        small = kept.count() <= 2 * most  # 40 bytes a row; more only where hashes collide
        late = late.union(met.join(F.broadcast(kept) if small else kept, ["hash", "check"]).where(~place.eqNullSafe(F.col("kept"))).select(later))
    by_text = late.groupBy("doc_id", "text_hash").agg(F.collect_set(F.struct("first", "last")).alias("runs"), F.min("kept_id").alias("first_doc_id"))
    return written(spark, by_text.select("doc_id", "text_hash", united(F.array_sort("runs")).alias("ranges"), "first_doc_id"), "removed")


def united(runs: Column) -> Column:
    """The disjoint ranges (first, last) that sorted ones cover together."""
    none = F.array().cast("array<struct<first:int,last:int>>")
    begin = F.struct(F.lit(None).cast("struct<first:int,last:int>").alias("open"), none.alias("done"))

    def step(s: Column, r: Column) -> Column:
        apart = s["open"].isNull() | (r["first"] > s["open"]["last"] + 1)
        wider = F.struct(s["open"]["first"].alias("first"), F.greatest(s["open"]["last"], r["last"]).alias("last"))
        done = F.when(apart & s["open"].isNotNull(), F.concat(s["done"], F.array(s["open"]))).otherwise(s["done"])
        return F.struct(F.when(apart, r).otherwise(wider).alias("open"), done.alias("done"))

    return F.aggregate(runs, begin, step, lambda s: F.concat(s["done"], F.array(s["open"])))


def deduplicated(spark: SparkSession, docs: DataFrame, size: int = SIZE, least: int = LEAST, heavy: int = 2_000, sample: int = 32, most: int = 500_000) -> DataFrame:
    """doc_id, text, n_removed, n_words_removed, changed, first_doc_id for every row of docs(doc_id, text).

    text is what stays of it, the sentences left joined as they stood; n_removed counts the sentences that went, and
    first_doc_id is the smallest doc_id among those that keep what was removed. Null texts stay null, empty ones empty;
    repeated rows are treated alike; an empty table gives none; other columns are not read.
    """
    gone = removed(spark, docs, size, least, heavy, sample, most)
    gone = gone.select(F.col("doc_id").alias("gone_id"), F.col("text_hash").alias("gone_hash"), "ranges", "first_doc_id")
    if (gone.agg(F.sum(4 + F.size("ranges"))).first()[0] or 0) <= 2 * most:
        gone = F.broadcast(gone)
    keyed = docs.select("doc_id", "text", F.xxhash64("text").alias("text_hash"))
    both = keyed.join(gone, keyed.doc_id.eqNullSafe(F.col("gone_id")) & (F.col("text_hash") == F.col("gone_hash")), "left").select("doc_id", "text", "ranges", "first_doc_id")

    def trim(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = [i for i, a in enumerate(batch.column(2)) if a.is_valid]
            texts, counts = batch.column(1), np.zeros((2, len(batch)), np.int64)
            if at:
                whole = texts.to_pylist()
                for i in at:
                    whole[i], counts[0, i], counts[1, i] = trimmed(whole[i], [(r["first"], r["last"]) for r in batch.column(2)[i].as_py()])
                texts = pa.array(whole, pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), texts, pa.array(counts[0]), pa.array(counts[1]), pa.array(counts[0] > 0), batch.column(3)], names=["doc_id", "text", "n_removed", "n_words_removed", "changed", "first_doc_id"])

    return both.mapInArrow(trim, "doc_id long, text string, n_removed long, n_words_removed long, changed boolean, first_doc_id long")


def trimmed(text: str, ranges: list[tuple[int, int]]) -> tuple[str, int, int]:
    """The text without ranges of its sentences, how many sentences went, and how many words."""
    made = cut([text])
    edges = [0, *made.begin[made.first[1:-1]].tolist(), len(text)]  # what stands before the first word is the first sentence's
    kept, at = [], 0
    for first, last in ranges:
        kept.append(text[at : edges[first]])
        at = edges[last + 1]
    return "".join([*kept, text[at:]]), sum(b - a + 1 for a, b in ranges), int(sum(made.first[b + 1] - made.first[a] for a, b in ranges))
