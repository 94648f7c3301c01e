"""The text operators against brute force, and on nulls, empty and long texts, ties, repeats, empty and odd tables."""

import hashlib
import re
import zlib

import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

from ampstate.llm import decontam, hashing, langid, licenses, mixing, quality, records, simhash, spans, tokens, urls
from ampstate.llm.queries import PIECE_BPE, tokenizer_path

PROSE = "The mill by the river was old, and its wheel had not turned for years. Children threw stones at it. Nobody else came. "
ROWS = [
    (1, None, "en", "a"), (2, "", "en", "a"), (3, PROSE * 3, "en", "a"), (4, PROSE * 3, "en", None), (4, PROSE * 3, "en", None), (5, "x", None, "b"),
    (6, PROSE + "Another ending altogether stands here, after what all the others say.", "en", "b"), (None, "no id here at all", "en", "b"),
    (7, "Licensed under the Apache License, Version 2.0. And CC BY-NC as well, or under the MIT License.", "en", "c"),
    (8, "ÀÉ漢字 \x00 <|endoftext|> \t\n" + "long " * 30_000, "fr", "c"), (9, "*** $$$ ###", "", "c"), (10, " \n\t ", "de", "c"),
]
SCHEMA = "doc_id long, text string, lang string, source string"


def lower(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text or "")


def words(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text))


def blanks(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


@pytest.fixture(scope="module")
def docs(spark):
    """Columns whose names the operators use within, beside those they read."""
    return spark.createDataFrame(ROWS, SCHEMA).withColumns({"key": F.lit("k"), "n_words": F.lit("w"), "fp": F.lit(1), "root": F.lit(2), "hash": F.lit(3), "cut": F.lit(4), "words": F.lit("z")}).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_mixing(spark, docs, none):
    got = mixing.mixed(spark, docs).toPandas()
    assert sorted(got["size"]) == sorted(len(blanks(r[1])) for r in ROWS)
    assert got.target.groupby(got.source_size).first().sum() == pytest.approx(got["size"].sum())
    assert (got.taken <= 3 * got["size"]).all()
    again = mixing.mixed(spark, docs).toPandas()
    assert sorted(map(tuple, got.fillna(-1).values)) == sorted(map(tuple, again.fillna(-1).values))
    assert mixing.mixed(spark, none).count() == 0
    assert mixing.mixed_rows(spark, docs).columns == docs.columns
    assert mixing.mixed_rows(spark, none).count() == 0


def test_mixing_bins_are_small_whatever_the_weights(spark):
    """Half of the rows weigh a tenth, so their keys lie far apart: no bin a budget ends in may hold many rows."""
    slim = spark.range(20_000).select(F.col("id").alias("doc_id"), F.lit("a").alias("source"), F.lit(1).cast("long").alias("size"), mixing.exponential_key(F.col("id"), F.lit(""), F.when(F.col("id") % 2 == 0, 0.1).otherwise(1.0)).alias("key"))
    bins = slim.groupBy(F.floor(F.log("key") * 64)).count().agg(F.max("count")).first()[0]
    assert bins <= 20_000 / 64
    cut = mixing.cuts(spark, slim, share=0.9).first()
    assert slim.where((F.col("key") <= cut["cut"]["key"])).count() == 18_000


def test_mixing_targets_stop_at_three_epochs(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), ("c", 1000), (None, 10)], "source string, source_size long")
    got = {r["source"]: r["target"] for r in mixing.targets(sizes).collect()}
    assert got["a"] == 30
    assert got[None] == 30
    assert got["b"] == pytest.approx(1960 * 2 / 3)
    assert sum(got.values()) == pytest.approx(2020)


def brute_hits(docs, items):
    window = {}
    for i, t in items:
        w = words(t)
        n = min(13, len(w))
        for j in range(len(w) - n + 1) if n else ():
            window.setdefault(tuple(w[j : j + n]), set()).add(i)
    out = []
    for i, t in docs:
        w, hit, found = words(t), set(), set()
        for n in {len(k) for k in window}:
            for j in range(len(w) - n + 1):
                if ids := window.get(tuple(w[j : j + n])):
                    hit.update(range(j, j + n))
                    found |= ids
        out.append((-1 if i is None else i, len(w), len(hit), ",".join(sorted(map(str, found))), len(hit) > 0 and 20 * len(hit) >= len(w)))
    return sorted(out)


def test_decontamination(spark, docs, none):
    rng = np.random.default_rng(3)
    vocabulary = [f"w{i}" for i in range(12)]
    some = [(100 + i, " ".join(rng.choice(vocabulary, rng.integers(0, 60)))) for i in range(40)]
    items = [(1, " ".join(some[0][1].split()[3:30])), (2, "Stones at it"), (3, None), (4, ""), (5, "w1 w2"), (6, PROSE), (6, PROSE), (7, " ".join(rng.choice(vocabulary, 25))), (8, " ".join(some[5][1].split()[:13])), (9, "the")]
    rows = [(r[0], r[1]) for r in ROWS] + some
    bench = spark.createDataFrame(items, "item_id long, text string").withColumn("gram", F.lit(1))
    got = decontam.judged(spark, spark.createDataFrame(rows, "doc_id long, text string"), bench)
    assert sorted((-1 if r["doc_id"] is None else r["doc_id"], r["n_words"], r["n_hit"], ",".join(r["items"]), r["contaminated"]) for r in got.collect()) == brute_hits(rows, items)
    forced = decontam.judged(spark, spark.createDataFrame(rows, "doc_id long, text string"), bench, most_bytes=0)
    assert sorted(map(str, forced.collect())) == sorted(map(str, got.collect()))
    assert decontam.judged(spark, none, bench).count() == 0
    assert decontam.clean_rows(spark, docs, none.selectExpr("doc_id as item_id", "text")).count() == len(ROWS)
    assert decontam.clean_rows(spark, docs, bench).columns == docs.columns
    odd = docs.withColumns({"bad": F.lit(1), "bad_id": F.lit(2), "text_hash": F.lit(3), "row": F.lit(4), "lost": F.lit(5)})
    kept = decontam.clean_rows(spark, odd, bench)
    assert kept.columns == odd.columns
    bad = {r["doc_id"] for r in decontam.judged(spark, docs, bench).where("contaminated").collect()}
    assert sorted(str(r["doc_id"]) for r in kept.collect()) == sorted(str(r[0]) for r in ROWS if r[0] not in bad)
    assert simhash.representatives(spark, odd).columns == odd.columns


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokenizer_path())


def test_token_counts(spark, docs, none, library):
    got = tokens.count_tokens(docs, tokenizer_path(), chunk=500, overlap=20).toPandas()
    want = [(len((r[1] or "").encode()), len(library.encode(r[1] or "", add_special_tokens=False).ids)) for r in ROWS]
    assert sorted(zip(got.n_bytes, got.n_tokens, strict=True)) == sorted(want)
    assert (got.over_limit == (got.n_tokens > 1024)).all()
    assert got.n_chunks.max() > 100
    assert tokens.count_tokens(none, tokenizer_path()).count() == 0
    assert tokens.count_tokens(docs.limit(3), tokenizer_path(PIECE_BPE)).count() == 3


def test_resynchronisation_where_nothing_aligns(library):
    p = tokens.Pieces(tokenizer_path())
    hard = "a" * 3000 + " " * 2000 + "<|endoftext|>" * 30 + "x<|endoftext|" + "é" * 400 + "\n\n \t" * 60 + "漢字" * 300 + "ab1  c's " * 60
    want = library.encode(hard * 2, add_special_tokens=False).ids
    for chunk, overlap in ((1000, 50), (300, 8), (37, 4)):
        ids, used = p.spliced(hard * 2, chunk, overlap)
        assert np.frombuffer(ids, p.dtype).tolist() == want
        assert used > 2


def test_resynchronisation_with_trimmed_offsets(library, tmp_path):
    """A vocabulary whose post-processor leaves blanks out of offsets: splices must not mistake a word for one with a blank."""
    import json

    form = json.loads(library.to_str())
    form["post_processor"] = {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": True}
    (tmp_path / "trimmed.json").write_text(json.dumps(form))
    p = tokens.Pieces(str(tmp_path / "trimmed.json"))
    text = "漢 " + "a word and another  one " * 300
    want = library.encode(text, add_special_tokens=False).ids
    for chunk in range(60, 90):
        assert np.frombuffer(p.spliced(text, chunk, 7)[0], p.dtype).tolist() == want


def test_pretokens_agree_on_every_sure_character(library):
    for c in map(chr, range(0x3000)):
        s = f"a{c}b{c} {c}1{c}\n{c}{c}!{c}  {c}"
        if not tokens.UNCERTAIN.search(s):
            assert tokens.SPLIT.findall(s) == [s[a:b] for _, (a, b) in library.pre_tokenizer.pre_tokenize_str(s)], hex(ord(c))


def test_simhash(spark, docs, none):
    rng = np.random.default_rng(2)
    base = [f"t{i}" for i in rng.integers(0, 500, 400)]
    near = []
    for i in range(60):
        w = list(base)
        for k in rng.integers(0, 400, rng.integers(0, 5)):
            w[k] = f"n{rng.integers(0, 99)}"
        near.append((1000 - i, " ".join(w)))
    rows = [(r[0], r[1]) for r in ROWS if r[0] is not None] + near
    got = simhash.grouped(spark, spark.createDataFrame(rows, "doc_id long, text string")).toPandas().drop_duplicates().sort_values("doc_id")
    fps = []
    rows = sorted({r[0]: r[1] for r in rows}.items())
    for _, t in rows:
        w = [x.encode() for x in blanks(lower(t))]
        s = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) > 2 else [b" ".join(w)] if w else []
        hashes = [xxhash.xxh64_intdigest(x, 42) for x in s]
        fps.append(sum(1 << k for k in range(64) if 2 * sum(x >> k & 1 for x in hashes) > len(hashes)))
    assert [x & (1 << 64) - 1 for x in got.fp] == fps
    reach = list(range(len(fps)))
    for _ in fps:
        reach = [min(reach[j] for j in range(len(fps)) if (fps[i] ^ fps[j]).bit_count() <= 3) for i in range(len(fps))]
    assert list(got.component_id) == [rows[i][0] for i in reach]
    assert len(set(reach)) < len(reach)
    assert simhash.grouped(spark, none).count() == 0
    kept = simhash.representatives(spark, docs)
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} >= {1, 3, None}


def shingle_set(text):
    w = [x.encode() for x in blanks(lower(text))]
    return {b" ".join(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) > 5 else {b" ".join(w)} if w else set()


def similar(a, b):
    return not a | b or len(a & b) >= 0.8 * len(a | b)


@pytest.mark.parametrize("options", [{}, {"heavy": 8, "sample": 1}])
def test_near_groups(spark, none, options):
    """A star of copies of one text, chains and pairs near the threshold: groups are those of all pairs compared."""
    rng = np.random.default_rng(8)
    rows = [(r[0], r[1]) for r in ROWS if r[0] is not None]
    for k, n in enumerate((30, 60, 200, 200, 1000)):
        base = [f"t{i}" for i in rng.integers(0, 3000, n)]
        for i in range(25):
            w = list(base)
            for at in rng.integers(0, n, rng.integers(0, n // 30 + 2)):
                w[at] = f"n{rng.integers(0, 99)}"
            rows.append((2000 - 100 * k - i, " ".join(w[: n - int(rng.integers(0, 2)) * n // 20])))
    rows += [(3000, "only four words here"), (3001, "ONLY four\twords  here"), (3002, "only four words there"), (3003, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"node": F.lit(1), "key": F.lit(2), "f0": F.lit(3), "component_id": F.lit(4)})
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_groups(spark, df, **options).collect()}
    ids = sorted({r[0] for r in rows})
    sets = {i: shingle_set(t) for i, t in rows}
    reach = {i: i for i in ids}
    for _ in ids:
        new = {i: min(reach[j] for j in ids if similar(sets[i], sets[j])) for i in ids}
        if new == reach:
            break
        reach = new
    assert got == reach
    assert len(set(reach.values())) < len(ids) - 40
    assert simhash.near_groups(spark, none).count() == 0
    kept = simhash.representatives(spark, df.union(df.limit(1).withColumn("doc_id", F.lit(None).cast("long"))))
    assert kept.columns == df.columns
    assert sorted({r["doc_id"] or -1 for r in kept.collect()}) == sorted({-1, *reach.values()})


def test_heavy_variants_are_dealt(spark):
    rng = np.random.default_rng(4)
    high = 0x1234567 << 32
    low = rng.integers(0, 1 << 32, 300, dtype=np.int64)
    fps = np.unique(np.concatenate([high + low, high + (low ^ 5)]))
    df = spark.createDataFrame([(int(x), int(x)) for x in fps], "node long, fp long")
    edges = simhash.links(spark, df, heavy=16, sample=1).collect()
    label = {int(x): i for i, x in enumerate(fps)}
    for _ in range(20):
        for e in edges:
            label[e["u"]] = label[e["v"]] = min(label[e["u"]], label[e["v"]])
    u = fps.view(np.uint64)
    for i in range(len(fps)):
        for j in np.flatnonzero(np.bitwise_count(u ^ u[i]) <= 3):
            assert label[int(fps[i])] == label[int(fps[j])]


def test_licenses(spark, docs, none):
    got = licenses.digest(docs).toPandas()
    row = got[got.doc_id == 7].iloc[0]
    w = words(ROWS[8][1])
    starts = [i for i in range(len(w)) for p in ("under the mit license", "apache license version 2", "cc by nc") if w[i : i + len(p.split())] == p.split()]
    assert (row.n_words, row.n_base, row.first_word, row.last_word, row.base_labels, row.labels) == (len(w), 3, min(starts), max(starts), "apache-2,cc-by-nc,mit", "apache-2,cc-by-nc,mit")
    assert sorted(got.n_words) == sorted(len(words(r[1])) for r in ROWS)
    assert got[got.doc_id == 1].iloc[0].labels == ""
    assert licenses.digest(none).count() == 0
    assert len(licenses.rules()) > 300
    text = "Released under the GNU Lesser General Public License version 2.1; see the GNU General Public License."
    assert licenses.digest(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()["labels"] == "gpl,lgpl-2.1"


def matches(parsed):
    """Texts that a parsed regex matches, with each choice taken, and repeats left out or taken once."""
    out = [""]
    for op, x in parsed:
        if str(op) == "LITERAL":
            own = [chr(x)]
        elif str(op) == "ANY":
            own = ["q"]
        elif str(op) == "IN":
            own = [chr(c) for kind, of in x for c in (range(of[0], of[1] + 1) if str(kind) == "RANGE" else [of])]
        elif str(op) == "SUBPATTERN":
            own = matches(x[3])
        elif str(op) == "BRANCH":
            own = [m for b in x[1] for m in matches(b)]
        else:
            own = matches(x[2]) + ([""] if x[0] == 0 else [])
        out = [a + b for a in out for b in own]
    return out


def test_license_keywords_are_in_every_match():
    named = [(k, name) for _, k, name, _ in licenses.FAMILIES] + [(k, regex) for _, k, regex, _ in licenses.NOTICES] + [(" licen", name) for _, name in licenses.NAMES]
    assert not [(m, k) for k, regex in named for m in matches(re._parser.parse(regex)) if not any(x in f" {m} " for x in k.split("|"))]


def test_licenses_without_the_usual_word(spark):
    texts = {"The Expat License.": "mit", "Released under the FreeBSD license": "bsd-2-clause", "PSF License": "python-2", "For personal use only!": "non-commercial", "It may not be copied without written permission.": "proprietary"}
    got = licenses.digest(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id")
    assert [r["labels"] for r in got.collect()] == list(texts.values())


def licenses_slowly(text):
    """labels and base places of a text, rule by rule, with a regex engine of its own."""
    import regex

    w = words(text)
    flat = f" {' '.join(w)} " if w else "  "
    found = []
    for r in licenses.rules():
        if "spdx" in r["regex"] and "spdx" not in flat:  # a slow search that cannot succeed
            continue
        for m in regex.finditer(r["regex"], flat):
            begin = flat[: m.start()].count(" ") - 1
            found.append((begin, -(begin + m[0].count(" ") + 1), -r["priority"] * 1000 + r["place"], r["label"], r["priority"] == 99))
    stay, upto = [], -1
    for begin, back, rank, label, _ in sorted(found):
        if -back <= upto:
            continue
        if stay and begin < upto:
            if stay[-1][0] <= rank:
                continue
            stay.pop()
        stay.append((rank, label))
        upto = -back
    base = [(b, x) for b, _, _, x, is_base in found if is_base]
    labels = {x for _, x in stay} | {x for _, x in base}
    return len(w), len(base), min((b for b, _ in base), default=None), max((b for b, _ in base), default=None), ",".join(sorted({x for _, x in base})), ",".join(sorted(labels))


LICENSED = {
    "GNU GPL version 3": "gpl-3", "the GPL version 2": "gpl-2", "LGPL version 2.1 or so": "lgpl-2.1", "Mozilla Public License v 2.0": "mpl-2",
    "under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of it": "gpl-3",
    "SPDX-License-Identifier: Apache-2.0 OR MIT": "apache-2,mit", "SPDX-License-Identifier: MIT AND GPL-2.0-only": "gpl-2,mit", "a new BSD-style license": "bsd-3-clause", "no license at all": "",
    "The Sleepycat License": "sleepycat", "PolyForm Noncommercial License 1.0.0": "polyform-noncommercial", "the Zope Public License, version 2.1": "zpl-2.1",
}


def test_licenses_by_name_and_version(spark):
    got = licenses.digest(spark.createDataFrame(list(enumerate(LICENSED)), "doc_id long, text string")).orderBy("doc_id")
    assert [r["labels"] for r in got.collect()] == list(LICENSED.values())


def test_licenses_against_brute_force(spark, sf):
    rng = np.random.default_rng(23)
    names = [*LICENSED, "under the MIT license", "Apache License, Version 2", "cc by-nc", "CC BY-NC-SA 4.0", "licensed under the terms of the Apache license", "released into the public domain", "All rights reserved"]
    mixed = [" ".join(rng.choice([*names, "of", "the", "license", "version 2", "or", "MIT", "BSD"], rng.integers(0, 9))) for _ in range(150)]
    texts = mixed + [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").where("n_chars < 4000").select("text").collect()] + [None, "", "cc by nc " * 500]
    got = licenses.digest(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").drop("score", "doc_id").collect()
    assert [tuple(r) for r in got] == [licenses_slowly(t) for t in texts]


def test_records(spark, docs, none, library):
    manifest = records.write_records(spark, docs, tokenizer_path(), 0, chunk=500, overlap=20)
    got = records.read_records(manifest).orderBy("start").collect()
    order = sorted(ROWS, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    want = [[*library.encode(r[1] or "", add_special_tokens=False).ids, 0] for r in order]
    assert [r["doc_id"] for r in got] == [r[0] for r in order]
    assert [list(r["ids"]) for r in got] == want
    assert [r["start"] for r in got] == np.cumsum([0, *map(len, want)])[:-1].tolist()
    assert [r["ids_crc32"] for r in got] == [zlib.crc32(np.array(x, "<u4").tobytes()) for x in want]
    first = manifest.orderBy(F.col("first").asc_nulls_first()).first()
    assert [list(map(int, i)) for _, i in records.fetch(first["path"], [1, 0])] == [want[1], want[0]]
    assert records.read_records(records.write_records(spark, none, tokenizer_path(), 0), False).count() == 0


def test_damaged_record_is_found():
    data = bytearray(records.frame(5, b"\1\0\2\0"))
    assert records.unframe(bytes(data), 0, 2)[0] == 5
    for i in (0, 9, 14, len(data) - 1):
        bad = bytearray(data)
        bad[i] ^= 1
        with pytest.raises(ValueError, match="record at 0"):
            records.unframe(bytes(bad), 0, 2)


def test_substring_dedup(spark, docs, none):
    passage = "A passage of some length was copied here. It goes on for a while, so that it has many words. Then it ends, as all of them do."
    rows = [(1, f"First words of one. {passage} Last words of one."), (2, f"Other words of two.\n{passage} Other end."), (3, "Quite another text, with nothing of the kind. It stands alone here, in all of its parts."), (4, None), (5, "")]
    got = {r["doc_id"]: r for r in spans.deduplicated(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1]["text"] == rows[0][1]
    assert got[3]["text"] == rows[2][1]
    assert got[2]["text"] == "Other words of two.\nOther end."
    assert got[2]["first_doc_id"] == 1
    assert (got[4]["text"], got[5]["text"]) == (None, "")
    twice = spans.deduplicated(spark, spark.createDataFrame([(1, f"{passage} Between them. {passage}")], "doc_id long, text string")).first()
    assert twice["text"].strip() == f"{passage} Between them."
    assert spans.deduplicated(spark, none).count() == 0
    assert spans.deduplicated(spark, docs).count() == len(ROWS)


def cut_slowly(text):
    """Words of each sentence, by a walk over characters and windows."""
    out, word, new = [], "", True

    def end():
        nonlocal word, new
        if word:
            if new or not out:
                out.append([])
            out[-1].append(word)
            word, new = "", False

    for c in text + " ":
        kind = spans.KINDS[min(ord(c), 0xFFFF)]
        if kind == 1:
            word += lower(c)
        else:
            end()
            new |= kind == 2
    parts, stops = [], []
    for ws in out:
        h = [int(spans.cut([w]).words[0]) >> 32 for w in ws]
        cuts = set()
        for i in range(len(ws) - spans.WINDOW + 1):
            own = h[i : i + spans.WINDOW]
            cuts.add(max(j for j in range(spans.WINDOW) if own[j] == min(own)) + i + 1)
        edges = [0, *sorted(c for c in cuts if c < len(ws)), len(ws)]
        parts += [ws[a:b] for a, b in zip(edges, edges[1:], strict=False)]
        stops.append(len(parts))
    return parts, stops


def dedup_slowly(rows, size=spans.SIZE, least=spans.LEAST):
    """doc_id: numbers of the sentences that go; runs are compared as words."""
    found, gone = {}, {}
    for i, t in sorted({r for r in rows}, key=lambda r: (r[0] is not None, r[0] or 0)):
        parts, stops = cut_slowly(t or "")
        fits = {(a, b) for a in range(len(parts)) for b in range(a + size, min(len(parts), a + size + least) + 1) if sum(map(len, parts[a:b])) >= least}
        runs = {min((x for x in fits if x[0] == a), key=lambda x: x[1]) for a, _ in fits} | {max(x for x in fits if x[1] == b) for b in stops if any(x[1] == b for x in fits)}
        for a, b in sorted(runs):
            key = tuple(w for p in parts[a:b] for w in p)
            if found.setdefault(key, (i, a)) != (i, a):
                gone.setdefault(i, set()).update(range(a, b))
    return {i: len(g) for i, g in gone.items()}


@pytest.mark.parametrize("options", [{}, {"heavy": 3, "sample": 1}, {"heavy": 3, "sample": 2, "most": 5}])
def test_substring_dedup_against_brute_force(spark, options):
    rng = np.random.default_rng(17)
    shared = [" ".join(f"s{x}" for x in rng.integers(0, 40, 60)) for _ in range(4)]
    marks = [" ", " ", " ", ", ", ". ", "! ", "\n", "。", "; (", " — "]
    rows = []
    for i in range(60):
        parts = [f"W{x}" for x in rng.integers(0, 10**6, rng.integers(0, 60))] + [shared[k] for k in rng.integers(0, 4, rng.integers(0, 3))]
        rng.shuffle(parts)
        rows.append((100 - i, "".join(p + marks[rng.integers(0, len(marks))] for p in parts)))
    rows += [(500, rows[0][1]), (500, rows[0][1]), (501, "tie. " * 200), (502, "tie. " * 200), (503, "x" * 5000 + " " + shared[0])]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"kept": F.lit(1), "gone_id": F.lit(2), "ranges": F.lit(3), "key": F.lit(4)})
    got = spans.deduplicated(spark, df, **options)
    assert {r["doc_id"]: r["n_removed"] for r in got.collect() if r["changed"]} == dedup_slowly(rows)


def test_batches_of_texts_give_the_runs_of_each():
    rng = np.random.default_rng(5)
    texts = ["", "one", "  ", *(" ".join(f"w{x}" for x in rng.integers(0, 99, n)) for n in (0, 3, 40, 500, 24, 23)), "é" * 9000 + " b" * 60]
    alone = [list(zip(*(c.tolist() for c in spans.runs([t])[1:]), strict=True)) for t in texts]
    together = [[] for _ in texts]
    for i, *row in zip(*(c.tolist() for c in spans.runs(texts)), strict=True):
        together[i].append(tuple(row))
    assert [sorted(x) for x in together] == [sorted(x) for x in alone]
    code = hashing.code_points(" ".join(texts))
    assert all((a == b).all() for a, b in zip(*(hashing.word_hashes(code, code != 32, slab) for slab in (1 << 19, 64)), strict=True))


def test_substring_dedup_inside_long_clauses(spark):
    rng = np.random.default_rng(11)
    fresh = lambda n: [f"w{x}" for x in rng.integers(0, 10**9, n)]
    passage, clause, dense = " ".join(fresh(51)), " ".join(fresh(300)), "。".join("".join(fresh(3)) for _ in range(60))
    texts = [f"{' '.join(fresh(30))} {passage} {' '.join(fresh(9))}", f"{' '.join(fresh(4))} {passage} {' '.join(fresh(41))}", clause, clause, dense, dense, " ".join(fresh(400))]
    rows = spans.deduplicated(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()
    assert [r["changed"] for r in rows] == [False, True, False, True, False, True, False]
    assert 26 <= rows[1]["n_words_removed"] <= 51
    assert rows[3]["n_words_removed"] >= 290
    assert rows[5]["n_words_removed"] >= 50
    for _ in range(200):  # wherever it starts and ends, a whole run lies inside
        words = fresh(51)
        a, b = (set(spans.runs([" ".join(fresh(n) + words + fresh(m))]).hash.tolist()) for n, m in rng.integers(0, 40, (2, 2)))
        assert a & b


def test_quality(spark, docs, none):
    got = quality.judged(docs, tokenizer_path(PIECE_BPE)).toPandas()
    want = []
    for r in ROWS:
        w, t = blanks(r[1]), r[1] or ""
        seen, dup = set(), 0
        for line in t.split("\n"):
            if blanks(line):
                dup += line in seen
                seen.add(line)
        grams = [tuple(w[i : i + 8]) for i in range(len(w) - 7)]
        count = pd.Series(grams).value_counts() if grams else {}
        again = {j for i, g in enumerate(grams) if count[g] > 1 for j in range(i, i + 8)}
        want.append((len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), dup, len(again), len(w) < 20 or 100 * len(again) > 30 * len(w)))
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    assert sorted(map(tuple, got[names].values.tolist())) == sorted(want)
    assert not (got.kept & got.base_failed).any()
    assert quality.judged(none, tokenizer_path(PIECE_BPE)).count() == 0
    assert quality.kept_rows(docs, tokenizer_path(PIECE_BPE)).columns == docs.columns


def test_quality_rejects_junk_by_fertility(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id")
    good = docs.where("quality = 1").select("doc_id", "text")
    planted = good.select("doc_id", F.regexp_replace("text", r"(\w)(\s)", "$1&&&$2").alias("text"))
    rates = []
    for texts in (good, docs.where("quality = 0").select("doc_id", "text"), planted):
        got = quality.judged(texts, tokenizer_path(PIECE_BPE)).where("not base_failed and n_words >= 40").agg(F.avg((~F.col("kept")).cast("double")), F.count("*")).first()
        assert got[1] >= 5
        rates.append(got[0])
    assert rates[0] <= 0.03
    assert min(rates[1:]) >= 0.9


def test_urls(spark):
    rows = [(1, "http://a.Example.com/en/7?x"), (2, "https://x.com/en/1"), (3, "ftp://b.net/de/8#t"), (4, "http://q.example.net/de/8"), (5, "nothing"), (6, None), (7, ""), (8, "http://y.org/es/"), (9, "http://new.biz/fr/é"), (9, "http://new.biz/fr/é"), (10, "http://only"), (None, "http://xcom/en/")]
    got = {r["page_id"]: r for r in urls.judged(spark, spark.createDataFrame(rows, "page_id long, url string").withColumn("text", F.lit(1))).collect()}
    assert [(got[i]["host"], got[i]["path"], got[i]["rule"], got[i]["verdict"]) for i in (1, 2, 3, 4, 8)] == [
        ("a.example.com", "/en/7", "example.com/en/7", "allow"), ("x.com", "/en/1", "com/en/", "block"), ("b.net", "/de/8", "net/de/", "allow"), ("q.example.net", "/de/8", "example.net/de/8", "block"), ("y.org", "/es/", "org/es/", "block"),
    ]
    assert (got[5]["host"], got[6]["path"], got[10]["host"], got[10]["path"]) == ("", "", "only", "")
    assert got[None]["rule"] is None
    assert {r["verdict"] for r in got.values()} <= {"allow", "block"}
    assert urls.judged(spark, spark.createDataFrame([], "page_id long, url string")).count() == 0
    assert urls.judged(spark, spark.createDataFrame(rows, "page_id long, url string")).count() == len(rows)


def test_language(spark, sf, docs, none):
    full = spark.read.parquet(f"{sf}/documents.parquet")
    got = langid.identified(spark, full, per_language=40).join(full.select("doc_id", "lang"), "doc_id").toPandas()
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 4 == 2 for i in got.doc_id]).all()
    held = got[got.held_out]
    assert (held.lang == held.lang_pred).mean() > 0.95
    assert got.score.between(0, 1).all()
    odd = langid.identified(spark, docs).toPandas()
    assert set(odd[odd.doc_id.isin([1, 2, 9, 10])].lang_pred) == {"und"}
    assert langid.identified(spark, none).count() == 0


def test_urls_very_long_and_ties(spark):
    long_path = "/en/" + "a/b-c" * 20_000
    rows = [(i, f"http://h{i % 7}.com{long_path}") for i in range(4)] + [(9, f"http://x.biz{long_path}"), (9, f"http://x.biz{long_path}"), (10, "http://n.net/de/" + "q" * 50_000), (11, "http://ÄÖ.org/es/é")]
    got = urls.judged(spark, spark.createDataFrame(rows, "page_id long, url string").withColumns({"gram": F.lit(1), "score": F.lit(2), "ruled": F.lit(3)})).collect()
    assert sorted(r["page_id"] for r in got) == sorted(r[0] for r in rows)
    assert {r["verdict"] for r in got if r["page_id"] < 4} == {"block"}
    assert len({(r["verdict"], r["score"]) for r in got if r["page_id"] == 9}) == 1
    assert next(r for r in got if r["page_id"] == 11)["host"] == "ÄÖ.org"


def features_slowly(text):
    """A text's n-grams by hash, one after the other in plain integers."""
    import regex

    t = f" {regex.sub(r'[^\p{L}\p{M}]+', ' ', text.lower()).strip()} "
    out = []
    for n in langid.ORDERS:
        for i in range(len(t) - n + 1):
            h = 0
            for c, m in zip(t[i : i + n], langid.MULTIPLY.tolist(), strict=False):
                h = (h * 31 + ord(c) * m) % (1 << 32)
            h = h * 0x9E3779B1 % (1 << 32)
            out.append((h ^ (h >> 15)) >> 17)
    return out


def test_language_against_brute_force(spark, sf):
    """Features, document frequencies, sums of weights and probabilities, each written out again."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("n_chars < 1500").cache()
    rows = docs.select("doc_id", "text", "lang").collect()
    options = {"per_language": 15, "epochs": 2}
    learnt = [r for r in rows if zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2 and r["text"] is not None and r["lang"] is not None]
    df, n = langid.document_frequencies(docs.where(F.col("doc_id").isin([r["doc_id"] for r in learnt])))
    want = np.zeros(langid.FEATURES, int)
    for r in learnt:
        want[sorted(set(features_slowly(r["text"])))] += 1
    assert n == len(learnt)
    assert (df == want).all()
    fitted = langid.trained(docs, **options)
    table = (fitted.weights * np.log((1 + n) / (1 + want))[:, None] * 8 / fitted.temperature).astype(np.float32).astype(float)
    for r in langid.identified(spark, docs, **options).collect():
        f = features_slowly(next(x["text"] for x in rows if x["doc_id"] == r["doc_id"]))
        logits = table[f].sum(0) / len(f)
        p = np.exp(logits - logits.max()) / np.exp(logits - logits.max()).sum()
        assert r["lang_pred"] == fitted.langs[int(p.argmax())]
        assert r["score"] == pytest.approx(p.max(), abs=1e-6)


def test_language_sample_is_bounded(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = langid.sample(docs, 1000, 2, 3000)
    assert len({r[0] for r in rows}) == 2
    for lang in {r[0] for r in rows}:
        assert 0 < sum(len(r[1]) for r in rows if r[0] == lang) <= 3000


def test_sha_of_no_items_is_that_of_an_empty_text(spark, sf):
    from ampstate.llm.queries import QUERIES

    got = QUERIES["op2_decontamination"](spark, sf).where("n_items = 0").first()
    assert got["items_sha256"] == hashlib.sha256(b"").hexdigest()


def test_pipeline_is_its_stages(spark, sf):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names, start = docs.columns, {r["doc_id"] for r in docs.select("doc_id").collect()}
    now = docs
    for _, stage in corpus_pipeline.STAGES[:4]:
        now = stage(spark, now, sf)
        assert now.columns == names
        left = [r["doc_id"] for r in now.select("doc_id").collect()]
        assert set(left) <= start
        start = set(left)
    out = corpus_pipeline.run(spark, sf).toPandas().sort_values("start")
    assert sorted(out.doc_id) == sorted(left)
    assert (np.diff(out.start) == out.n_tokens[:-1]).all()
    assert (np.diff(out.doc_id) >= 0).all()


def test_pipeline_stages_on_odd_rows(spark, sf, docs, none):
    """Nulls in every column, empty and long texts, repeated rows, names that the stages use themselves; and no rows at all."""
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    odd = docs.union(docs.limit(1).select(*(F.lit(None).cast(t).alias(c) for c, t in docs.dtypes))).withColumns({c: F.lit(1) for c in ("row", "bad", "lost", "of", "entry", "node", "component_id", "size", "fill", "epochs", "text_hash", "start")})
    for _, stage in corpus_pipeline.STAGES[:4]:
        assert stage(spark, none, sf).count() == 0
        kept = stage(spark, odd, sf)
        assert kept.columns == odd.columns
        assert {r["doc_id"] for r in kept.collect()} <= {None, *(r[0] for r in ROWS)}
    last = corpus_pipeline.STAGES[4][1]
    assert last(spark, none, sf).count() == 0
    assert last(spark, odd, sf).count() == len(ROWS) + 1


def test_a_crowded_variant_joins_all_that_is_close(spark):
    """Two bunches under one variant, each text with its nearest in its own bunch: a cluster of both."""
    rng = np.random.default_rng(9)
    base = rng.integers(0, 1 << 62, simhash.LANES)
    rows = []
    for i in range(40):
        lanes = base.copy()
        lanes[3] ^= (0xFFF << 20) * (i >= 20)
        lanes[4] ^= 1 << int(rng.integers(0, 62))
        lanes[0] = (lanes[0] & (1 << 48) - 1) | (5000 << 48)
        rows.append((i, *map(int, lanes)))
    nodes = spark.createDataFrame(rows, "node long, " + ", ".join(f"{x} long" for x in simhash.LANE_NAMES)).dropDuplicates(simhash.LANE_NAMES)
    edges = simhash.pairs_of(spark, nodes, 4096, 32)
    assert edges.count() < 3 * nodes.count()  # and no pair for each two texts
    assert {r["root"] for r in simhash.components(spark, edges).collect()} == {0}


def test_links_in_a_cluster_are_those_of_all_pairs():
    rng = np.random.default_rng(6)
    sets = [np.unique(np.append(np.arange(100)[rng.random(100) < 0.93], rng.integers(200, 999, rng.integers(0, 9)))) for _ in range(60)] + [np.array([], int)]
    label = list(range(61))
    for u, v in zip(*simhash.similar_links(np.arange(61), sets), strict=True):
        a, b = label[u], label[v]
        label = [a if x == b else x for x in label]
    pairs = [(i, j) for i in range(60) for j in range(i) if similar(set(sets[i].tolist()), set(sets[j].tolist()))]
    want = list(range(61))
    for i, j in pairs:
        a, b = want[i], want[j]
        want = [a if x == b else x for x in want]
    assert [label.index(x) for x in label] == [want.index(x) for x in want]
    assert 1 < len(set(want)) < 61


def test_near_copies_are_not_linked_anew_under_each_variant(spark):
    """They share nearly all 240 variants; a link or two for each text is enough, and a few more may come."""
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 62, simhash.LANES)
    rows = []
    for i in range(600):
        lanes = base.copy()
        for b in rng.integers(0, 48 * simhash.LANES, 12):
            lanes[b // 48] ^= 1 << int(b % 48)
        lanes[0] = (lanes[0] & (1 << 48) - 1) | (5000 << 48)
        rows.append((i, *map(int, lanes)))
    nodes = spark.createDataFrame(rows, "node long, " + ", ".join(f"{x} long" for x in simhash.LANE_NAMES))
    edges = simhash.pairs_of(spark, nodes, 4096, 32).cache()
    assert edges.count() < 6 * len(rows)
    assert {r["root"] for r in simhash.components(spark, edges).collect()} == {0}


def test_a_large_cluster_is_compared_in_blocks(spark):
    rng = np.random.default_rng(5)
    base = [f"t{i}" for i in rng.integers(0, 900, 80)]
    rows = []
    for i in range(40):
        w = list(base)
        w[int(rng.integers(0, 80))] = f"n{i}"
        rows.append((i, " ".join(w if i % 10 else reversed(w))))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    clusters = docs.select(F.col("doc_id").alias("node"), F.lit(0).cast("long").alias("root"))
    got = {r["node"]: r["root"] for r in simhash.components(spark, simhash.verified(spark, docs, clusters, most=8)).collect()}
    sets = {i: shingle_set(t) for i, t in rows}
    want = {i: i for i in sets}
    for _ in sets:
        want = {i: min(want[j] for j in sets if similar(sets[i], sets[j])) for i in sets}
    assert {i: got.get(i, i) for i in sets} == want
    assert 1 < len(set(want.values())) < len(rows)
