"""URL filters: host rules first, then the ratio of two character language models.

Rules (host, path prefix, verdict) decide the URLs they fit. The URLs that rules allow and block train two Markov models of
characters with contexts of 2, 1 and 0: each order is smoothed into the next shorter by the number of its context's
followers (Witten and Bell's rule), the shortest into the uniform. Characters are first put into 40 classes, so a model
has at most 40^3 entries whatever the corpus, and the table of both is small enough to broadcast by construction. A URL's
score is the difference of its log-likelihoods over its length, held against the cut that lies as many standard deviations
from the mean of either training side.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.llm.common import ascii_lower, written

#: Fixed rules of the contract: host, path prefix, verdict.
RULES = (("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block"))
#: One in so many ruled URLs is for calibration alone.
ASIDE = 5
#: The alphabet of the models; any other character is the class of "~", and "^" starts a URL.
ALPHABET = "abcdefghijklmnopqrstuvwxyz0./:-_?=&%#+~^"


def host_of(url: Column) -> Column:
    return ascii_lower(F.coalesce(F.regexp_extract(url, "(?s)^.*?://([^/?#]*)", 1), F.lit("")))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, "(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: tuple = RULES) -> Column:
    """(rule, verdict) of the longest rule that fits, else null; of equally long ones the last in code point order."""
    fits = [F.when(((host == h) | host.endswith("." + h)) & path.startswith(p), F.struct(F.lit(len(h + p)).alias("n"), F.lit(h + p).alias("rule"), F.lit(v).alias("verdict"))) for h, p, v in rules]
    return F.greatest(*fits) if len(fits) > 1 else fits[0]


def plain(url: Column) -> Column:
    """The URL in the models' alphabet: lower case, digits as 0, what is foreign as ~."""
    low = F.regexp_replace(ascii_lower(F.coalesce(url, F.lit(""))), "[0-9]", "0")
    return F.regexp_replace(low, "[^a-z0./:\\-_?=&%#+]", "~")


def grams(rows: DataFrame, keys: list[str]) -> DataFrame:
    """keys, gram: a row for each character with the two before it."""
    text = F.concat(F.lit("^^"), F.col("text"))
    return rows.select(*keys, text.alias("padded"), F.explode(F.sequence(F.lit(1), F.greatest(F.length("text"), F.lit(1)))).alias("i")).select(*keys, F.substr("padded", F.col("i"), F.lit(3)).alias("gram")).where(F.length("gram") == 3)


def model(labelled: DataFrame) -> DataFrame:
    """gram, score for every gram of 40^3: log P(last | first two) in the accepted model less that in the rejected one.

    labelled has verdict and text. Grams of no training URL follow from shorter contexts, to the uniform at last.
    """
    counts = grams(labelled, ["verdict"]).groupBy("verdict", "gram").count()
    size = len(ALPHABET) - 1

    def order(n: int) -> tuple[DataFrame, DataFrame]:
        """verdict, context, c, m: times c follows the last n characters; with t: all that follow, k: different ones."""
        tail = F.substr("gram", F.lit(3 - n), F.lit(n)) if n else F.lit("")
        at = counts.groupBy("verdict", tail.alias("context"), F.substr("gram", F.lit(3), F.lit(1)).alias("c")).agg(F.sum("count").alias("m"))
        return at, at.groupBy("verdict", "context").agg(F.sum("m").alias("t"), F.count("*").alias("k"))

    #: The fixed grid of a verdict, two characters and a third that is not the start.
    letter = lambda i: F.substr(F.lit(ALPHABET), (i + 1).cast("int"), F.lit(1))
    i = F.col("id")
    third = F.substr(F.lit(ALPHABET.replace("^", "")), (i % size + 1).cast("int"), F.lit(1))
    two = F.concat(letter(F.floor(i / size) % (size + 1)), letter(F.floor(i / (size * (size + 1))) % (size + 1)))
    grid = labelled.sparkSession.range(2 * (size + 1) ** 2 * size).select(F.when(i < (size + 1) ** 2 * size, "allow").otherwise("block").alias("verdict"), two.alias("two"), third.alias("c"))
    p = F.lit(1.0 / size)
    for n in (0, 1, 2):
        at, total = order(n)
        context = F.substr("two", F.lit(3 - n), F.lit(n)) if n else F.lit("")
        grid = grid.withColumn("context", context).join(F.broadcast(at), ["verdict", "context", "c"], "left").join(F.broadcast(total), ["verdict", "context"], "left").withColumn(f"p{n}", F.when(F.col("t").isNull(), p).otherwise((F.coalesce("m", F.lit(0)) + F.col("k") * p) / (F.col("t") + F.col("k")))).drop("context", "m", "t", "k")
        p = F.col(f"p{n}")
    signed = F.when(F.col("verdict") == "allow", F.log("p2")).otherwise(-F.log("p2"))
    return grid.groupBy(F.concat("two", "c").alias("gram")).agg(F.sum(signed).alias("score"))


def scored(rows: DataFrame, keys: list[str], table: DataFrame) -> DataFrame:
    """keys, n, score: the mean of the grams' scores; n rows had these keys. An empty text has score null."""
    full = F.broadcast(table)
    first = F.sum(F.col("gram").startswith("^^").cast("long"))
    return grams(rows, keys).join(full, "gram", "left").groupBy(*keys).agg(first.alias("n"), F.avg("score").alias("score"))


def calibration(rows: list) -> dict[str, dict]:
    """n, mean and squares of the scores of each verdict, of what was kept aside if both verdicts have some."""
    out = {}
    for only_aside in (False, True):
        some = [r for r in rows if r["sum"] is not None and (r["aside"] or not only_aside)]
        if only_aside and len({r["ruled"] for r in some}) < 2:
            break
        out = {}
        for v in {r["ruled"] for r in some}:
            own = [r for r in some if r["ruled"] == v]
            n = sum(r["n"] for r in own)
            out[v] = {"n": n, "mean": sum(r["sum"] for r in own) / n, "squares": sum(r["squares"] for r in own)}
    return out


def judged(spark: SparkSession, pages: DataFrame, rules: tuple = RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, score for every row of pages(page_id, url).

    A null URL or one without :// has empty host and path. An empty URL, and any URL where no rule allows or none blocks
    another, is allowed by the models for want of evidence. Repeated rows each give a row, an empty table gives none, other
    columns are not read; the score is the calibrated one, above zero for accepted, null where the models have no say.
    """
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    read = pages.select("page_id", host.alias("host"), path.alias("path"), plain(F.col("url")).alias("text"))
    read = read.select("*", rule_of(F.col("host"), F.col("path"), rules).alias("hit"))
    read = read.select("page_id", "host", "path", "text", F.col("hit.rule").alias("rule"), F.col("hit.verdict").alias("ruled"))
    read = written(spark, read, "urls")
    aside = F.pmod(F.conv(F.substring(F.md5("text"), 1, 8), 16, 10).cast("long"), F.lit(ASIDE)) == 0
    labelled = read.where(F.col("ruled").isNotNull() & ~aside).select(F.col("ruled").alias("verdict"), "text")
    table = written(spark, model(labelled), "url_model")
    keys = ["page_id", "host", "path", "text", "rule", "ruled"]
    all_scored = written(spark, scored(read, keys, table), "url_scores")
    ruled = all_scored.where("ruled is not null").groupBy("ruled", aside.alias("aside")).agg(F.sum("n").alias("n"), F.sum(F.col("score") * F.col("n")).alias("sum"), F.sum(F.col("score") * F.col("score") * F.col("n")).alias("squares"))
    known = calibration(ruled.collect())  # four rows at most
    if len(known) == 2:
        (a, sa), (b, sb) = ((r["mean"], max(r["squares"] / r["n"] - r["mean"] ** 2, 1e-12) ** 0.5) for r in (known["allow"], known["block"]))
        cut = (a * sb + b * sa) / (sa + sb)
        score = F.col("score") - F.lit(cut)
    else:
        score = F.lit(None).cast("double")
    verdict = F.coalesce(F.col("ruled"), F.when(score < 0, F.lit("block")), F.lit("allow"))
    out = all_scored.select("page_id", "host", "path", "rule", verdict.alias("verdict"), score.alias("score"), "n")
    empty = read.where("text = ''").select("page_id", "host", "path", "rule", F.coalesce("ruled", F.lit("allow")).alias("verdict"), F.lit(None).cast("double").alias("score"), F.lit(1).cast("long").alias("n"))
    return out.union(empty).select("*", F.explode(F.array_repeat(F.lit(0), F.col("n").cast("int")))).drop("n", "col")
