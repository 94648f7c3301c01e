"""Token counts by overlap resynchronisation.

A document longer than a chunk is encoded in overlapping chunks whose tokens keep their offsets. Two neighbours are
spliced at an offset where both start a pre-token. That offset is stable: the pre-tokeniser reads left to right and its
choice at an offset depends on the text from there on alone, so two encodings that meet at an offset agree after it, up to
the last pre-tokens of a chunk, which its end may have cut. Where no such offset lies in the overlap, the overlap widens,
and past the whole chunk the chunk itself grows, so in the worst case the document is encoded in one piece.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ampstate.llm.common import held

#: The pre-tokeniser's pattern in the standard library's terms, and what it is not known to agree on with the tokenizers
#: library (tests/llm compares them code point by code point); a text with any such character is left to the library.
SPLIT = re.compile(r"'(?:s|t|re|ve|m|ll|d)| ?[^\W\d_]+| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
UNCERTAIN = re.compile("[^\x00-\x1b\x20-\xb1\xb4-\xb8\xba\xbb\xbf-\u024f\u2010-\u2027\u2030-\u205e]")


class Pieces:
    """A public tokeniser with a bounded memory of the pre-tokens it has encoded."""

    def __init__(self, path: str, capacity: int = 150_000):
        from tokenizers import Tokenizer, processors

        self.tok = Tokenizer.from_file(path)
        self.tok.post_processor = processors.ByteLevel(trim_offsets=False)  # adds nothing; a blank counts to its token's offsets
        self.tok.no_truncation()
        self.tok.no_padding()
        self.width = 2 if self.tok.get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4
        self.dtype = np.dtype(f"<u{self.width}")
        self.added = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        form = json.loads(self.tok.to_str())
        split = form["pre_tokenizer"] or {}
        own = split.get("type") == "ByteLevel" and split["use_regex"] and not split["add_prefix_space"] and not form["normalizer"] and not form["model"].get("dropout")
        self.pattern = SPLIT if own else None
        self.line = self.tok.encode("\n", add_special_tokens=False).ids
        self.margin = max([2, *map(len, self.added)]) + 2
        self.known: dict[str, bytes] = {}
        self.young: dict[str, bytes] = {}
        self.capacity = capacity

    def encoded(self, words: list[str]) -> list[bytes]:
        """The ids of pre-tokens: in one text, a line each, as a line feed before a pre-token is one of its own."""
        lined = [w for w in words if not w.isspace()]
        if not lined:
            return [np.array(self.tok.encode(w, add_special_tokens=False).ids, self.dtype).tobytes() for w in words]
        ids = np.array(self.tok.encode_batch_fast(["\n".join(lined) + "\n"], add_special_tokens=False)[0].ids, self.dtype)
        ends = np.flatnonzero(ids == self.line[0])
        if len(self.line) != 1 or len(ends) != len(lined):
            raise ValueError("this vocabulary has no token for a line feed alone")
        raw, w = ids.tobytes(), self.width
        ends = (ends * w).tolist()
        found = dict(zip(lined, (raw[a:b] for a, b in zip([0, *(e + w for e in ends)], ends, strict=False)), strict=True))
        for word in words:
            if word not in found:
                found[word] = np.array(self.tok.encode(word, add_special_tokens=False).ids, self.dtype).tobytes()
        return [found[word] for word in words]

    def pieces_of(self, words: list[str]) -> list[bytes]:
        """The ids of each pre-token. Those met again while their generation of new ones lasts stay known."""
        known, young = self.known, self.young
        new = set(words).difference(known)
        if not new:
            return list(map(known.__getitem__, words))
        again = [w for w in new if w in young]
        for w in again:
            known[w] = young.pop(w)
        new.difference_update(again)
        made = list(new)
        fresh = dict(zip(made, self.encoded(made), strict=True))
        known.update(fresh)
        found = list(map(known.__getitem__, words))
        for w in made:
            del known[w]
        young.update(fresh)
        if len(young) > self.capacity:
            young.clear()
        if len(known) > 2 * self.capacity:
            known.clear()
        return found

    def plain(self, text: str) -> bool:
        """Whether the memory of pre-tokens may serve this text."""
        return self.pattern is not None and not any(a in text for a in self.added) and not UNCERTAIN.search(text)

    def ids(self, text: str) -> bytes:
        """The ids of a whole text, little-endian."""
        if not self.plain(text):
            return np.array(self.tok.encode(text, add_special_tokens=False).ids, self.dtype).tobytes()
        return b"".join(self.pieces_of(self.pattern.findall(text)))

    def marked(self, text: str) -> tuple[np.ndarray, np.ndarray, bytes]:
        """Offsets at which pre-tokens start, the ids before each, and all ids."""
        if self.plain(text):
            words = self.pattern.findall(text)
            found = self.pieces_of(words)
            starts = np.cumsum([0, *map(len, words)])[:-1]
            before = np.cumsum([0, *map(len, found)])[:-1] // self.width
            return starts, before, b"".join(found)
        e = self.tok.encode(text, add_special_tokens=False)
        of = [-1 if w is None else w for w in e.word_ids]
        at = [i for i, w in enumerate(of) if i == 0 or w != of[i - 1] or w == -1]
        offsets = e.offsets
        return np.array([offsets[i][0] for i in at], np.int64), np.array(at, np.int64), np.array(e.ids, self.dtype).tobytes()

    def spliced(self, text: str, chunk: int, overlap: int) -> tuple[bytes, int]:
        """The ids of a text of any length, and how many chunks gave them."""
        if len(text) <= chunk:
            return self.ids(text), 1
        out, used = [], 1
        base, end = 0, chunk  # of the current chunk
        starts, before, ids = self.marked(text[base:end])
        first = 0  # the pre-token from which the current chunk's ids count
        while end < len(text):
            wide, size = overlap, end - base
            while True:
                if end - wide <= base + (starts[first] if len(starts) else 0):  # nothing to align: the chunk grows
                    size *= 2
                    end = min(len(text), base + size)
                    kept = starts[first] if len(starts) else 0
                    starts, before, ids = self.marked(text[base:end])
                    first = int(np.searchsorted(starts, kept))
                    used += 1
                    if end == len(text):
                        break
                    wide = overlap
                    continue
                begin = end - wide
                s, b, i = self.marked(text[begin : end + chunk])
                safe = base + starts[first : max(first, len(starts) - 2)]
                common = np.intersect1d(safe[safe <= end - self.margin], begin + s)
                used += 1
                if len(common):
                    p = common[-1]
                    cut = int(np.searchsorted(starts, p - base))
                    out.append(ids[before[first] * self.width : before[cut] * self.width])
                    base, end, starts, before, ids = begin, min(len(text), end + chunk), s, b, i
                    first = int(np.searchsorted(s, p - begin))
                    break
                wide *= 4
        out.append(ids[(before[first] if len(before) else 0) * self.width :])
        return b"".join(out), used


def pieces(path: str) -> Pieces:
    return held(("pieces", path), lambda: Pieces(path))


def count_tokens(docs: DataFrame, path: str, limit: int = 1024, chunk: int = 32_768, overlap: int = 1_024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit, n_chunks for every row of docs(doc_id, text).

    One pass without a shuffle; a task holds a batch of texts and one chunk's tokens beyond that. A .json file is read by
    the tokenizers library, a .model file by sentencepiece (whole texts). A null text counts as empty, an empty one has no
    tokens, repeated rows each give a row, an empty table gives none, and other columns of docs are not read.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if path.endswith(".model"):
            import sentencepiece

            model = sentencepiece.SentencePieceProcessor(model_file=path)

            def tokens(text: str) -> tuple[int, int]:
                return len(model.encode(text, num_threads=1)), 1
        else:
            made = pieces(path)

            def tokens(text: str) -> tuple[int, int]:
                ids, used = made.spliced(text, chunk, overlap)
                return len(ids) // made.width, used

        for batch in batches:
            n, c = [], []
            for text in batch.column(2):
                a, b = tokens(text.as_py() or "")
                n.append(a)
                c.append(b)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(c, pa.int64())], names=["doc_id", "n_bytes", "n_tokens", "n_chunks"])

    read = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "text")
    out = read.mapInArrow(count, "doc_id long, n_bytes long, n_tokens long, n_chunks long")
    return out.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"), "n_chunks")
