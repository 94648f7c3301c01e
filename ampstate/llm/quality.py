"""Quality rules: word, line and symbol counts, and the fertility of a public tokeniser on a text.

Fertility is read from a vocabulary with byte fallback, word by word: characters per token, the share of tokens that are
single bytes, and the Shannon entropy of the token ids over its possible most. Each script has a band for them (BANDS);
a text outside the band of its leading script is rejected. The bands are constants, so a verdict depends on the text alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ampstate.llm.common import held

#: Fixed values of the contract.
SYMBOLS = "#*$%&|<>"
BLANK = " \t\n\v\f\r"
WINDOW = 8


class Band(NamedTuple):
    chars_per_token: tuple[float, float]
    max_byte_share: float
    min_entropy: tuple[tuple[float, float], ...]

    def least_entropy(self, tokens: int) -> float:
        return float(np.interp(np.log2(tokens), *zip(*self.min_entropy, strict=True)))


#: Least entropy by log2 of the tokens, as the entropy of good prose falls with length: for latin a piecewise linear fit over
#: the texts of the tables judged good, lowered until half a percent of them lies below. No table has other scripts.
LATIN_ENTROPY = ((6, 0.858), (7, 0.802), (8, 0.744), (9, 0.686), (10, 0.633), (11, 0.58), (12, 0.538), (13, 0.491), (14, 0.449), (15, 0.419))

#: Rejection bands by leading script; the first column of SCRIPTS names the script of the code points from there on.
BANDS = {
    "latin": Band((1.2, 8.0), 0.2, LATIN_ENTROPY),
    "greek": Band((0.8, 6.0), 0.5, ((0, 0.3),)),
    "cyrillic": Band((1.0, 7.0), 0.3, ((0, 0.35),)),
    "semitic": Band((0.5, 5.0), 0.7, ((0, 0.25),)),
    "indic": Band((0.3, 4.0), 0.9, ((0, 0.2),)),
    "east_asian": Band((0.3, 3.0), 0.9, ((0, 0.25),)),
    "other": Band((0.25, 8.0), 1.0, ((0, 0.2),)),
}
SCRIPTS = [("none", 0x0), ("latin", 0x41), ("none", 0x5B), ("latin", 0x61), ("none", 0x7B), ("latin", 0xC0), ("other", 0x250), ("greek", 0x370), ("cyrillic", 0x400), ("other", 0x530), ("semitic", 0x590), ("indic", 0x900), ("other", 0xE00), ("latin", 0x1E00), ("greek", 0x1F00), ("none", 0x2000), ("other", 0x2C00), ("none", 0x3000), ("east_asian", 0x3040), ("other", 0xA000), ("east_asian", 0xAC00), ("other", 0xD7B0), ("east_asian", 0xF900), ("other", 0xFB00), ("none", 0xFE00), ("east_asian", 0x20000), ("other", 0x30000)]
#: Fewer tokens than this say too little for a verdict on entropy or length.
LEAST_TOKENS = 40


class Fertility:
    """Words to their pieces by a sentencepiece vocabulary, with a bounded memory of words."""

    def __init__(self, path: str, capacity: int = 100_000, longest: int = 64):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.bytes = np.array([self.model.is_byte(i) for i in range(self.model.vocab_size())])
        self.known: dict[bytes, bytes] = {}
        self.capacity, self.longest = capacity, longest

    def encode(self, words: list[bytes]) -> list[bytes]:
        return [np.array(x, "<u4").tobytes() for x in self.model.encode([w.decode() for w in words], num_threads=1)]

    def ids(self, words: list[bytes]) -> np.ndarray:
        try:
            return np.frombuffer(b"".join(map(self.known.__getitem__, words)), "<u4")
        except KeyError:
            new = [w for w in dict.fromkeys(words) if w not in self.known]
        if len(self.known) + len(new) > self.capacity:
            self.known.clear()
            new = list(dict.fromkeys(words))
        brief = [w for w in new if len(w) <= self.longest]
        self.known.update(zip(brief, self.encode(brief), strict=True))
        extra = dict(zip(rest := [w for w in new if len(w) > self.longest], self.encode(rest), strict=True)) if len(brief) < len(new) else {}
        return np.frombuffer(b"".join(self.known.get(w) or extra[w] for w in words), "<u4")


def fertility(path: str) -> Fertility:
    return held(("fertility", path), lambda: Fertility(path))


def repeated_words(words: list[bytes], size: int = WINDOW) -> int:
    """Words inside windows of size (a power of two) words that the text has twice or more; windows are compared exactly."""
    n = len(words) - size + 1
    if n < 2:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter((number.setdefault(w, len(number)) for w in words), np.int64, len(words))
    width = 1
    while width < size:  # windows twice as wide get new numbers, equal ones equal numbers
        _, ids = np.unique(ids[:-width] * (int(ids.max()) + 1) + ids[width:], return_inverse=True)
        width *= 2
        if int(ids.max()) + 1 == len(ids):
            return 0
    again = np.flatnonzero(np.bincount(ids)[ids] > 1)
    edges = np.zeros(len(words) + 1, np.int64)
    np.add.at(edges, again, 1)
    np.add.at(edges, again + size, -1)
    return int(np.count_nonzero(np.cumsum(edges)))


def repeated_lines(text: str) -> int:
    lines = text.split("\n")
    if len(lines) < 2:
        return 0
    full = [x for x in lines if x.strip(BLANK)]
    return len(full) - len(set(full))


def leading_script(text: str) -> str:
    if text.isascii():
        return "latin"
    names = [s for s, _ in SCRIPTS]
    at = np.searchsorted(np.array([c for _, c in SCRIPTS]), np.frombuffer(text.encode("utf-32-le"), "<u4"), "right") - 1
    counts = np.bincount(at, minlength=len(SCRIPTS))
    total: dict[str, int] = {}
    for name, c in zip(names, counts.tolist(), strict=True):
        if name != "none":
            total[name] = total.get(name, 0) + c
    return max(total, key=lambda k: (total[k], k)) if any(total.values()) else "latin"


def measures(text: str | None, vocabulary: Fertility) -> tuple:
    """All columns of a row but doc_id."""
    text = text or ""
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    n = len(words)
    chars = len(text) - sum(map(text.count, BLANK))
    symbols = sum(map(text.count, SYMBOLS))
    repeats = repeated_words(words)
    ids = vocabulary.ids(words)
    tokens = len(ids)
    script = leading_script(text)
    per = chars / tokens if tokens else 0.0
    share = float(np.count_nonzero(vocabulary.bytes[ids])) / tokens if tokens else 0.0
    entropy = 0.0
    if tokens > 1:
        counts = np.unique(ids, return_counts=True)[1] / tokens
        entropy = float(-(counts * np.log2(counts)).sum() / np.log2(min(tokens, len(vocabulary.bytes))))
    failed = n < 20 or 100 * repeats > 30 * n
    band = BANDS[script]
    kept = not failed
    if kept and tokens >= LEAST_TOKENS:
        kept = band.chars_per_token[0] <= per <= band.chars_per_token[1] and share <= band.max_byte_share and entropy >= band.least_entropy(tokens)
    return n, chars, symbols, repeated_lines(text), repeats, failed, kept, script, per, share, entropy


COLUMNS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, script string, chars_per_token double, byte_share double, token_entropy double"


def judged(docs: DataFrame, path: str) -> DataFrame:
    """doc_id and COLUMNS for every row of docs(doc_id, text), in one pass without a shuffle.

    A null or empty text has no words and fails; repeated rows each give a row, an empty table gives none, other columns
    of docs are not read, and a text of any length is taken whole.
    """

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = fertility(path)
        kinds = [x.split()[1] for x in COLUMNS.split(", ")]
        types = {"long": pa.int64(), "boolean": pa.bool_(), "string": pa.string(), "double": pa.float64()}
        for batch in batches:
            rows = [measures(t.as_py(), vocabulary) for t in batch.column(1)]
            columns = [pa.array([r[i] for r in rows], types[k]) for i, k in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["doc_id", *(x.split()[0] for x in COLUMNS.split(", "))])

    return docs.select("doc_id", "text").mapInArrow(judge, f"doc_id long, {COLUMNS}")


def kept_rows(docs: DataFrame, path: str) -> DataFrame:
    """The rows of docs that judged() keeps, with all their columns.

    Null and empty texts fail the rules, so their rows go; repeated rows stay or go alike; an empty table gives none. Only
    text is read; other columns may have any name and nulls.
    """
    names = docs.columns
    text = names.index("text")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = fertility(path)
        for batch in batches:
            yield batch.filter(pa.array([measures(t.as_py(), vocabulary)[6] for t in batch.column(text)], pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)
