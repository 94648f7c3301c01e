"""Mixing sources to target weights by exponential keys.

Each row draws a key -ln(u) / quality with u in (0, 1] from a hash of its doc_id (of its text if it has none), so that taking
rows in ascending key order is weighted sampling without replacement. A source's budget of words is met by complete epochs first; what is left
is filled in key order while rows fit, and by the one row beyond that comes nearest to what is then open. The order of a source is never formed in one task: rows are
counted in many key bins per source, bins are prefix-summed, and only the one bin a source's budget ends in is sorted. Bins
are even in the logarithm of the key, which a weight only shifts, so whatever the weights none holds many rows.
What comes out is a cut per source, a few numbers, that every row is held against where it lies.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ampstate.llm.common import BLANKS, written

#: Fixed values of the contract.
WEIGHTS = (5.0, 2.0, 1.0)
MOST_EPOCHS = 3


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(f"[^{BLANKS}]+")), F.lit(0)).cast("long")


def quality(text: Column) -> Column:
    """Letters' share of a text in tenths, at least 0.1, in any script: prose outweighs tables and junk of symbols."""
    letters = F.length(F.regexp_replace(text, r"[^\p{L}\p{M}]+", ""))
    return F.coalesce(F.greatest(F.lit(1), F.floor(10 * letters / F.greatest(F.length(text), F.lit(1)))), F.lit(1)) / 10.0


def exponential_key(doc_id: Column, text: Column, weight: Column) -> Column:
    digits = F.conv(F.substring(F.md5(F.coalesce(doc_id.cast("string"), text, F.lit(""))), 1, 12), 16, 10).cast("double")
    return -F.log((digits + 1) / float(1 << 48)) / weight


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = 1.0, most: int = MOST_EPOCHS) -> DataFrame:
    """source, source_size, target from (source, source_size), a row a source.

    Sources by code point, null last, take the weights in turn. Their targets share the total by weight; one above most
    times its source's size stops there and its excess is shared anew. In the order of most * size / weight those that
    stop come first, so the level of the others follows from prefix sums.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    n = F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights)))
    weight = F.element_at(F.array(*map(F.lit, weights)), (n + 1).cast("int"))
    everyone = Window.partitionBy()
    ratio = most * F.col("source_size") / F.col("weight")
    ordered = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before = ordered.rowsBetween(Window.unboundedPreceding, -1)
    placed = (
        sizes.withColumn("weight", weight)
        .withColumn("ratio", ratio)
        .withColumn("full", F.sum("source_size").over(everyone) * share)
        .withColumn("place", F.row_number().over(ordered))
        .withColumn("level", (F.col("full") - F.coalesce(most * F.sum("source_size").over(before), F.lit(0))) / (F.sum("weight").over(everyone) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
    )
    level = F.min(F.when(F.col("ratio") >= F.col("level"), F.struct("place", "level"))).over(everyone)["level"]
    target = F.least(most * F.col("source_size").cast("double"), F.coalesce(level, F.lit(float("inf"))) * F.col("weight"))
    return placed.select("source", "source_size", target.alias("target"))


def cuts(spark: SparkSession, slim: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = 1.0, most: int = MOST_EPOCHS, bin_rows: int = 20_000) -> DataFrame:
    """source, source_size, target, epochs, cut and fill from slim(doc_id, source, size, key), a row a source.

    A row is taken epochs times, and once more if its (key, doc_id) is at most cut or equal to fill.
    """
    bins = max(64, slim.count() // bin_rows)  # for each e-fold of the key: a bin has at most 1 / (e bins) of any one weight's rows
    spot = F.floor(F.log(F.greatest("key", F.lit(1e-300))) * bins).cast("long")
    binned = slim.withColumn("bin", spot)
    sums = binned.groupBy("source", "bin").agg(F.sum("size").alias("words"))
    sizes = sums.groupBy("source").agg(F.sum("words").alias("source_size"))
    aim = targets(sizes, weights, share, most)
    epochs = F.when(F.col("source_size") > 0, F.least(F.floor(F.col("target") / F.col("source_size")), F.lit(most))).otherwise(0).cast("long")
    aim = written(spark, aim.withColumn("epochs", epochs).withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size")), "targets", slim.select("source").distinct().count())
    ordered = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    same = lambda a, b: a["source"].eqNullSafe(b["source"])
    prefix = sums.withColumn("before", F.coalesce(F.sum("words").over(ordered), F.lit(0)))
    last = prefix.join(aim, same(prefix, aim)).where("rest > 0 and before < rest and before + words >= rest")
    last = written(spark, last.select(prefix.source, "bin", "before", "rest"), "last_bins", aim.count())
    inside = binned.join(F.broadcast(last) if last.count() <= 50_000 else last, same(binned, last) & (binned.bin == last.bin)).select(binned.source, "key", "doc_id", "size", "before", "rest")
    upto = Window.partitionBy("source").orderBy("key", "doc_id").rowsBetween(Window.unboundedPreceding, 0)
    fine = inside.withColumn("upto", F.col("before") + F.sum("size").over(upto))
    place = F.struct("key", F.col("doc_id").alias("id"))
    start = fine.groupBy(F.col("source").alias("cut_source")).agg(F.max(F.when(F.col("upto") <= F.col("rest"), place)).alias("cut"), F.min("key").alias("edge"), F.max(F.when(F.col("upto") <= F.col("rest"), F.col("upto"))).alias("filled"), F.min("before").alias("earlier"))
    start = aim.join(start, F.col("source").eqNullSafe(F.col("cut_source")), "left")
    #: Where not even the bin's first row fits, the cut is just below the bin: no row has its key and an id of null first.
    cut = F.when(F.col("rest") <= 0, F.struct(F.lit(-1.0).alias("key"), F.lit(None).cast("long").alias("id"))).otherwise(F.coalesce("cut", F.struct((F.col("edge") * (1 - 1e-15)).alias("key"), F.lit(None).cast("long").alias("id"))))
    start = written(spark, start.select("source", "source_size", "target", "epochs", cut.alias("cut"), (F.col("rest") - F.coalesce("filled", "earlier", F.lit(0))).alias("open")), "cuts", aim.count())
    left = with_cuts(slim, start).where((F.col("open") > 0) & ~taken_once() & (F.abs(F.col("size") - F.col("open")) < F.col("open")))
    fill = left.groupBy(F.col("source").alias("cut_source")).agg(F.min(F.struct(F.abs(F.col("size") - F.col("open")).alias("off"), "key", F.col("doc_id").alias("id"))).alias("fill"))
    out = start.join(fill, F.col("source").eqNullSafe(F.col("cut_source")), "left")
    return written(spark, out.select("source", "source_size", "target", "epochs", "cut", F.struct("fill.key", "fill.id").alias("fill")), "filled_cuts", aim.count())


def taken_once() -> Column:
    """Whether a row's (key, doc_id) is at most its source's cut; a null doc_id comes first."""
    cut_key, cut_id = F.col("cut.key"), F.col("cut.id")
    return (F.col("key") < cut_key) | (F.col("key") == cut_key) & (F.col("doc_id").isNull() | F.coalesce(F.col("doc_id") <= cut_id, F.lit(False)))


def slim_of(docs: DataFrame, weight: Column | None = None) -> DataFrame:
    text = F.col("text")
    key = exponential_key(F.col("doc_id"), text, quality(text) if weight is None else weight)
    return docs.select("doc_id", "source", word_count(text).alias("size"), key.alias("key"))


def copies() -> Column:
    """How often the mix takes a row that has key, doc_id and its source's cut and fill beside it."""
    fills = F.col("key").eqNullSafe(F.col("fill.key")) & F.col("doc_id").eqNullSafe(F.col("fill.id"))
    return F.col("epochs") + (taken_once() | fills).cast("long")


def with_cuts(rows: DataFrame, cut: DataFrame) -> DataFrame:
    """rows beside their source's cut; cuts are broadcast up to a checked number of sources."""
    cut = cut.withColumnRenamed("source", "cut_source")
    small = cut.count() <= 50_000
    return rows.join(F.broadcast(cut) if small else cut, rows.source.eqNullSafe(cut.cut_source), "left").drop("cut_source")


def mixed(spark: SparkSession, docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = 1.0, most: int = MOST_EPOCHS) -> DataFrame:
    """doc_id, size, source_size, target, taken for every row of docs(doc_id, text, source).

    A null text has no words; a null source is a source of its own, the last; a null doc_id draws the key of its text, and
    ties, as repeated rows are, are taken or left together up to doc_id. A source without words has target 0, an empty
    table gives no rows, and other columns are not read. Reruns agree: keys are hashes.
    """
    slim = written(spark, slim_of(docs), "sizes")
    out = with_cuts(slim, cuts(spark, slim, weights, share, most))
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * copies()).alias("taken"))


def mixed_rows(spark: SparkSession, docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = 1.0, most: int = MOST_EPOCHS) -> DataFrame:
    """The rows of docs that the mix takes, each as often as it takes it, with all their columns and no shuffle of them.

    Rows with null or empty texts have no words and are taken with the epochs and keys of their source like any other; nulls,
    ties, repeated rows and an empty table are as in mixed().
    """
    slim = written(spark, slim_of(docs), "sizes")
    cut = cuts(spark, slim, weights, share, most)
    key = exponential_key(F.col("doc_id"), F.col("text"), quality(F.col("text")))
    rows = docs.select(F.struct("*").alias("row"), "doc_id", "source", key.alias("key"))
    out = with_cuts(rows, cut)
    return out.select("row", F.explode(F.array_repeat(F.lit(0), copies().cast("int")))).select("row.*")
