"""Language identification: multinomial logistic regression on TF-IDF character n-grams.

A text becomes its letters in lower case, one space between words. All its 1- to 3-grams are hashed into a fixed number of
features; a feature's value is its share of the text's n-grams times its inverse document frequency, which is counted over
all documents that may be learnt from. The regression is trained by follow-the-regularised-leader steps with an
elastic-net penalty on a bounded sample of them, a share per language, and its probabilities are then calibrated by one
temperature on rows kept aside. Prediction is a pass without a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

LETTER = regex.compile(r"\p{L}")
FOLD = regex.compile(r"[^\p{L}\p{M}]+")
FEATURES = 1 << 15
ORDERS = (1, 2, 3)
MULTIPLY = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D], np.uint32)  # odd constants of common integer hashes


def features(text: str) -> np.ndarray:
    """The feature of every n-gram of a text, repeats included."""
    code = np.frombuffer(f" {FOLD.sub(' ', text.lower()).strip()} ".encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint32)
    out = []
    h = np.zeros(len(code), np.uint32)
    for n, m in zip(ORDERS, MULTIPLY, strict=True):
        h = (h[: len(code) - n + 1] if n > 1 else h) * np.uint32(31) + code[n - 1 :] * m
        mixed = h * np.uint32(0x9E3779B1)
        out.append((mixed ^ (mixed >> np.uint32(15))) >> np.uint32(17))
    return np.concatenate(out)


def in_training(doc_id: Column) -> Column:
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(4)) != 2


def document_frequencies(docs: DataFrame) -> tuple[np.ndarray, int]:
    """How many texts have each feature, over all rows; the sums of FEATURES numbers meet on the driver."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = np.zeros(FEATURES, np.int64), 0
        seen = np.zeros(FEATURES, bool)
        for batch in batches:
            for text in batch.column(0):
                f = features(text.as_py())
                seen[f] = True
                total += seen
                seen[f] = False
                n += 1
        if n:
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(total[at], n))], names=["feature", "n"])

    rows = docs.select("text").mapInArrow(count, "feature long, n long").groupBy("feature").agg(F.sum("n").alias("n")).toPandas()
    out, counts = np.zeros(FEATURES, np.int64), dict(zip(rows["feature"], rows["n"], strict=True))
    n = int(counts.pop(-1, 0))
    out[list(counts)] = list(counts.values())
    return out, n


def sample(docs: DataFrame, per_language: int, most_languages: int, most_entries: int) -> list[tuple[str, np.ndarray, np.ndarray]]:
    """(lang, features, counts) of about per_language rows of each language, chosen by a hash of doc_id.

    The most_languages most frequent languages count, and of each the rows drawn first whose entries, 8 bytes each, sum up to
    most_entries at most; so the driver gets that many bytes at most.
    """
    counts = docs.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(most_languages)
    share = counts.select(F.col("lang").alias("of"), F.least(F.lit(1.0), per_language / F.col("count")).alias("share"))
    draw = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id"), F.lit(0)), F.lit("language sample")), F.lit(1 << 30)) / float(1 << 30)
    chosen = docs.select("lang", "text", draw.alias("draw")).join(F.broadcast(share), F.col("lang") == F.col("of")).where("draw < share").select("lang", "text", "draw")

    def take(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [np.unique(features(t.as_py()), return_counts=True) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array([a.astype(np.int32).tobytes() for a, _ in made], pa.binary()), pa.array([b.astype(np.int32).tobytes() for _, b in made], pa.binary())], names=["lang", "draw", "f", "c"])

    upto = Window.partitionBy("lang").orderBy("draw", "f", "c").rowsBetween(Window.unboundedPreceding, 0)  # some per_language rows
    rows = chosen.mapInArrow(take, "lang string, draw double, f binary, c binary").withColumn("entries", F.sum(F.length("f") / 4).over(upto))
    rows = rows.where(F.col("entries") <= most_entries).select("lang", "f", "c").collect()
    return sorted(((r["lang"], np.frombuffer(r["f"], np.int32), np.frombuffer(r["c"], np.int32)) for r in rows), key=lambda r: (r[0], r[1].tobytes()))


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


class Regression:
    """Weights by follow-the-regularised-leader steps for each coordinate and class, and a temperature."""

    def __init__(self, langs: list[str], idf: np.ndarray, alpha: float = 0.5, beta: float = 1.0, l1: float = 1e-3, l2: float = 1e-3):
        self.langs, self.idf = langs, idf.astype(np.float32)
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2
        self.z, self.n = np.zeros((FEATURES, len(langs))), np.zeros((FEATURES, len(langs)))
        self.weights, self.temperature = np.zeros((FEATURES, len(langs)), np.float32), 1.0

    def at(self, f: np.ndarray) -> np.ndarray:
        z, n = self.z[f], self.n[f]
        w = -(z - np.sign(z) * self.l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2)
        return np.where(np.abs(z) <= self.l1, 0.0, w)

    def values(self, f: np.ndarray, c: np.ndarray) -> np.ndarray:
        return c / max(1, c.sum()) * self.idf[f] * 8

    def fit(self, rows: list[tuple[str, np.ndarray, np.ndarray]], epochs: int, seed: int = 7) -> None:
        place = {x: i for i, x in enumerate(self.langs)}
        aside = [r for i, r in enumerate(rows) if i % 5 == 4]
        used = [r for i, r in enumerate(rows) if i % 5 != 4] or rows
        order = np.random.default_rng(seed)
        for _ in range(epochs):
            for i in order.permutation(len(used)):
                lang, f, c = used[i]
                x, w = self.values(f, c), self.at(f)
                p = softmax(x @ w)
                p[place[lang]] -= 1
                g = x[:, None] * p[None, :]
                step = (np.sqrt(self.n[f] + g * g) - np.sqrt(self.n[f])) / self.alpha
                self.z[f] += g - step * w
                self.n[f] += g * g
        self.weights = self.at(np.arange(FEATURES)).astype(np.float32)
        if aside:
            logits = np.array([self.values(f, c) @ self.weights[f] for _, f, c in aside])
            truth = np.array([place[r[0]] for r in aside])
            loss = lambda t: -np.log(softmax(logits / t)[np.arange(len(truth)), truth] + 1e-12).mean()
            self.temperature = float(min(np.geomspace(0.05, 20, 121), key=loss))

    def table(self) -> np.ndarray:
        """What one occurrence of a feature adds to the logits of a text, but for the text's length."""
        return (self.weights * self.idf[:, None] * 8 / self.temperature).astype(np.float32)


def predict(text: str | None, table: np.ndarray, langs: list[str]) -> tuple[str, float]:
    if not text or not langs or not LETTER.search(text):
        return "und", 0.0
    f = features(text)
    p = softmax(np.array([table[f[i : i + (1 << 20)]].sum(axis=0, dtype=np.float64) for i in range(0, len(f), 1 << 20)]).sum(axis=0) / len(f))
    return langs[int(p.argmax())], float(p.max())


def trained(docs: DataFrame, per_language: int = 1000, epochs: int = 4, most_languages: int = 200, most_entries: int = 2_000_000) -> Regression:
    """The regression of docs(doc_id, text, lang): document frequencies of all rows that may be learnt from, weights and
    temperature of a sample of them."""
    known = docs.where(in_training(F.col("doc_id")) & F.col("text").isNotNull() & F.col("lang").isNotNull()).select("doc_id", "text", "lang")
    df, n = document_frequencies(known)
    rows = sample(known, per_language, most_languages, most_entries)
    fitted = Regression(sorted({r[0] for r in rows}), np.log((1 + n) / (1 + df)))
    fitted.fit(rows, epochs)
    return fitted


def identified(spark: SparkSession, docs: DataFrame, per_language: int = 1000, epochs: int = 4, most_languages: int = 200, most_entries: int = 2_000_000) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of docs(doc_id, text, lang).

    Learns from rows with text and lang whose crc32(doc_id) mod 4 is not 2: document frequencies from all of them, weights
    and temperature from about per_language rows of each of the most_languages most frequent languages, most_entries features
    of each at most. A text that is null or has no letter is und with score 0, as is any if there is nothing to learn from;
    repeated rows each give a row; an empty table gives none; other columns are not read.
    """
    fitted = trained(docs, per_language, epochs, most_languages, most_entries)
    langs = fitted.langs
    shared = spark.sparkContext.broadcast(fitted.table())  # FEATURES floats a language

    def guess(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [predict(t.as_py(), shared.value, langs) for t in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([a for a, _ in made], pa.string()), pa.array([b for _, b in made], pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    return docs.select("doc_id", (~in_training(F.col("doc_id"))).alias("held_out"), "text").mapInArrow(guess, "doc_id long, held_out boolean, lang_pred string, score double")
