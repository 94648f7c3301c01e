"""Benchmark decontamination by winnowed fingerprints.

Words are hashed in k-grams; of every w consecutive hashes the least is a fingerprint. Two texts that share a span of
k + w - 1 words share a window of w hashes and so a fingerprint, whatever stands around it. A benchmark window of 13 words
is thus met by each document that has it; every hit is then extended word by word on both sides, and only extensions of a
whole window count. An item shorter than a window is one window of its own length, with k and w cut to fit.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.llm.common import NOT_ALNUM, ascii_lower, let, split_words, written

#: Fixed values of the contract.
SPAN = 13
LEAST_SHARE = 20
K = 8


def shape(span: int, k: int = K) -> tuple[int, int]:
    """k and w for shared spans of so many words."""
    k = min(k, span)
    return k, span - k + 1


def words_of(text: Column) -> Column:
    return split_words(ascii_lower(text), NOT_ALNUM)


def gram_hashes(words: Column, k: int) -> Column:
    """The hashes of all k-grams, by their first word's place."""
    last = F.size(words) - k + 1
    return F.when(last > 0, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.xxhash64(F.slice(words, i, k)))).otherwise(F.array().cast("array<bigint>"))


def shifted(a: Column, by: int) -> Column:
    return F.slice(a, by + 1, F.greatest(F.size(a) - by, F.lit(0)))


def sliding(a: Column, w: int, pick: Callable[[Column, Column], Column]) -> Column:
    """pick over every w consecutive elements, in about log w passes; fewer than w give nothing."""

    def widen(out: Column, have: int) -> Column:
        if have == w:
            return out
        step = min(have, w - have)
        return let(F.zip_with(F.slice(out, 1, F.greatest(F.size(out) - step, F.lit(0))), shifted(out, step), pick), lambda x: widen(x, have + step))

    return widen(a, 1)


def selected(hashes: Column, w: int) -> Column:
    """The hashes that are the least of some window of w, null elsewhere, in place."""
    if w == 1:
        return hashes
    pad = F.array_repeat(F.lit(-(1 << 63)).cast("bigint"), w - 1)
    least = let(hashes, lambda h: sliding(h, w, lambda a, b: F.least(a, b)))
    #: Beside each place, the largest of the minima of the windows around it.
    most = let(F.concat(pad, least, pad), lambda m: sliding(m, w, lambda a, b: F.greatest(a, b)))
    return F.zip_with(hashes, most, lambda h, m: F.when(h == m, h))


def item_grams(bench: DataFrame, span: int, short: bool) -> DataFrame:
    """span, gram, item_id, before, own, after: fingerprints of the benchmark with the words around them.

    On this side every k-gram is kept, so the documents' winnowed ones find their like by equality alone.
    """
    k, w = shape(span)
    words = F.col("words")
    fits = F.size(words) == span if short else F.size(words) >= span
    rows = bench.where(fits).select("item_id", "words", F.posexplode_outer(gram_hashes(words, k)).alias("at", "gram"))
    return rows.select(F.lit(span).alias("span"), "gram", "item_id", *context(words, F.col("at"), F.lit(k), F.lit(w))).distinct()


def context(words: Column, at: Column, k: Column, w: Column) -> list[Column]:
    """Up to w - 1 words before place at, the k words there, up to w - 1 words after them."""
    begin = F.greatest(at - (w - 1), F.lit(0))
    return [F.slice(words, begin + 1, at - begin).alias("before"), F.slice(words, at + 1, k).alias("own"), F.slice(words, at + k + 1, w - 1).alias("after")]


def agreeing(a: Column, b: Column, most: int, backwards: bool) -> Column:
    """How many words two arrays agree in from their near end on."""
    out = F.lit(0)
    for i in range(most, 0, -1):
        x, y = (F.try_element_at(c, F.lit(-i if backwards else i)) for c in (a, b))
        out = F.when(x == y, 1 + out).otherwise(0)
    return out


def by_span(span: Column, spans: list[int], part: int) -> Column:
    """k (part 0) or w (part 1) of a row's span."""
    out = F.lit(shape(spans[0])[part])
    for n in spans[1:]:
        out = F.when(span == n, shape(n)[part]).otherwise(out)
    return out


def fingerprints(docs: DataFrame, spans: list[int]) -> DataFrame:
    """doc_id, text_hash, words, n_words, span, n, gram: a document's fingerprints for each span of spans, n from 1 on by
    their place, and one row with n = 0 and no gram.

    All spans' hashes stand in one array, which is exploded once; where one span's end follows from the number of words.
    """
    read = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), words_of(F.col("text")).alias("words"))
    read = read.select("doc_id", "text_hash", "words", F.size("words").alias("n_words"), *(gram_hashes(F.col("words"), shape(n)[0]).alias(f"hashes_{n}") for n in spans))
    marked = F.concat(F.array(F.lit(None).cast("bigint")), *(selected(F.col(f"hashes_{n}"), shape(n)[1]) for n in spans))
    read = read.select("doc_id", "text_hash", "words", "n_words", marked.alias("marked"))
    spread = read.select("doc_id", "text_hash", "words", "n_words", F.posexplode_outer("marked").alias("at", "gram")).where("at = 0 or gram is not null")  # outer, as a filter on its size would compute it twice
    upto, span, n = F.lit(0), F.lit(spans[-1]), F.col("at")
    for s in spans[:-1]:
        end = upto + F.greatest(F.col("n_words") - shape(s)[0] + 1, F.lit(0))
        span = F.when((F.col("at") > upto) & (F.col("at") <= end), s).otherwise(span)
        n = F.when(F.col("at") > end, F.col("at") - end).otherwise(n)
        upto = end
    return spread.select("doc_id", "text_hash", "words", "n_words", span.alias("span"), n.alias("n"), "gram")


def hits(spark: SparkSession, docs: DataFrame, items: DataFrame, most_bytes: int) -> DataFrame:
    """doc_id, text_hash, n_words, begin, end, item_id: each document word range that some windows of an item cover.

    Every document also gives one row without a range. The benchmark's grams are broadcast up to most_bytes; beyond, only
    documents' fingerprints move to them, and the places that met come back to the texts.
    """
    sizes = sorted(r[0] for r in items.select(F.least(F.size("words"), F.lit(SPAN)).alias("n")).distinct().collect())  # SPAN at most
    spans = sizes or [SPAN]
    grams = item_grams(items, spans[0], spans[0] < SPAN)
    for n in spans[1:]:
        grams = grams.union(item_grams(items, n, n < SPAN))
    grams = written(spark, grams, "grams", items.agg(F.sum(F.size("words"))).first()[0] or 0)
    size = grams.agg(F.sum(60 + F.length(F.concat_ws("", "before", "own", "after")) + 24 * (F.size("before") + F.size("own") + F.size("after")))).first()[0] or 0
    grams = grams.select("span", "gram", "item_id", F.struct("before", "own", "after").alias("item"))
    marks = fingerprints(docs, spans)
    if size <= most_bytes:
        met = marks.join(F.broadcast(grams), ["span", "gram"], "left")
    else:
        slim = marks.where("n > 0").select("span", "gram", "doc_id", "text_hash", "n").join(grams.select("span", "gram").distinct(), ["span", "gram"], "left_semi")
        places = written(spark, slim.groupBy("doc_id", "text_hash").agg(F.collect_set(F.struct("span", "n", "gram")).alias("marks")), "places")
        places = places.select(F.col("doc_id").alias("of"), F.col("text_hash").alias("of_hash"), "marks")
        read = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), words_of(F.col("text")).alias("words"))
        own = F.struct(F.lit(spans[0]).alias("span"), F.lit(0).alias("n"), F.lit(None).cast("bigint").alias("gram"))
        back = read.join(places, read.doc_id.eqNullSafe(F.col("of")) & (F.col("text_hash") == F.col("of_hash")), "left")
        back = back.select("doc_id", "text_hash", "words", F.size("words").alias("n_words"), F.explode(F.concat(F.array(own), F.coalesce("marks", F.array().cast("array<struct<span:int,n:int,gram:bigint>>")))).alias("mark"))
        k, w = (by_span(F.col("mark.span"), spans, i) for i in (0, 1))
        near = back.select("doc_id", "text_hash", "n_words", "mark.span", "mark.n", "mark.gram", *context(F.col("words"), F.greatest(F.col("mark.n") - 1, F.lit(0)), k, w))
        met = near.join(grams, ["span", "gram"], "left")
    met = met.where("n = 0 or item is not null")
    at, k, w = F.col("n") - 1, by_span(F.col("span"), spans, 0), by_span(F.col("span"), spans, 1)
    if size <= most_bytes:
        met = met.select("doc_id", "text_hash", "n_words", "span", "n", "item_id", "item", *context(F.col("words"), F.greatest(at, F.lit(0)), k, w))
    left, right = agreeing(F.col("before"), F.col("item.before"), SPAN - K, True), agreeing(F.col("after"), F.col("item.after"), SPAN - K, False)
    found = met.select("doc_id", "text_hash", "n_words", "span", "n", "item_id", left.alias("left"), right.alias("right"), (F.col("own") == F.col("item.own")).alias("same"))
    whole = F.col("same") & (F.col("left") + k + F.col("right") >= F.col("span"))
    return found.where((F.col("n") == 0) | whole).select(
        "doc_id", "text_hash", F.col("n_words").cast("long").alias("n_words"), F.when(F.col("n") > 0, at - F.col("left")).alias("begin"), F.when(F.col("n") > 0, at + k + F.col("right")).alias("end"), F.when(F.col("n") > 0, F.col("item_id")).alias("item_id")
    )


def covered(ranges: Column) -> Column:
    """Words inside any of an array of (begin, end) ranges."""
    zero = F.struct(F.lit(0).cast("long").alias("total"), F.lit(0).alias("upto"))
    step = lambda s, r: F.struct((s["total"] + F.greatest(r["end"] - F.greatest(r["begin"], s["upto"]), F.lit(0))).cast("long").alias("total"), F.greatest(s["upto"], r["end"]).alias("upto"))
    return F.aggregate(F.array_sort(ranges), zero, step, lambda s: s["total"])


def judged(spark: SparkSession, docs: DataFrame, bench: DataFrame, most_bytes: int = 64 << 20) -> DataFrame:
    """doc_id, text_hash, n_words, n_hit, n_items, items, contaminated for every row of docs(doc_id, text), in one pass.

    Null and empty texts have no words and are clean; items without words have no window; rows repeated in full each give
    a row; an empty table on either side gives clean rows or none; other columns are not read. The benchmark's grams are
    broadcast up to most_bytes and joined by a shuffle beyond.
    """
    items = written(spark, bench.select("item_id", words_of(F.col("text")).alias("words")).where(F.size("words") > 0), "items", bench.count())
    found = hits(spark, docs, items, most_bytes)
    per = found.groupBy("doc_id", "text_hash", "n_words").agg(
        F.count_if(F.col("begin").isNull()).alias("rows"),
        F.collect_set(F.when(F.col("begin").isNotNull(), F.struct("begin", "end"))).alias("ranges"),
        F.array_sort(F.collect_set(F.when(F.col("begin").isNotNull(), F.coalesce(F.col("item_id").cast("string"), F.lit(""))))).alias("items"),
    )
    out = per.select("doc_id", "text_hash", "rows", "n_words", covered(F.col("ranges")).alias("n_hit"), F.size("items").cast("long").alias("n_items"), "items")
    bad = (F.col("n_hit") > 0) & (LEAST_SHARE * F.col("n_hit") >= F.col("n_words"))
    return out.select("*", bad.alias("contaminated")).select("*", F.explode(F.array_repeat(F.lit(0), F.col("rows").cast("int")))).drop("rows", "col")


def clean_rows(spark: SparkSession, docs: DataFrame, bench: DataFrame, most_bytes: int = 64 << 20) -> DataFrame:
    """The rows of docs that judged() does not call contaminated, with all their columns, whatever else they are called.

    Null and empty texts stay, rows that repeat one stay or go together, and an empty table on either side takes no row away.
    """
    bad = judged(spark, docs, bench, most_bytes).where("contaminated").select("doc_id", "text_hash").distinct()
    bad = written(spark, bad.select(F.struct("doc_id", "text_hash").alias("bad")), "contaminated", docs.count())
    rows = docs.select(F.struct("*").alias("row"))
    same = F.col("row.doc_id").eqNullSafe(F.col("bad.doc_id")) & (F.xxhash64("row.text") == F.col("bad.text_hash"))
    return rows.join(bad, same, "left_anti").select("row.*")
