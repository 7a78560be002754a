"""Licence, BPE, fingerprint and packing operators against plain versions."""

import hashlib
import random
import re
import zlib

import numpy as np
from lexassoc import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from lexassoc.llm import bpe, common, fingerprint, license_scan, packing

PATH = _tokenizer_assets.path("word_bpe_49k.json")
ODD = [None, "", " ", "\n\n", "under the mit license", "UNDER the\tMIT-License, under the mit license", "a" * 70_000, "é" * 500, "word " * 3000, "<|endoftext|>x<|startoftext|>", "ǅ ﬁ Å Σς İ", "\x00\x01"]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "clash", 1.0, "x") for i, t in enumerate(ODD)] + [(3, "\n\n", None, None, None)] * 2
    return spark.createDataFrame(rows, "doc_id long, text string, labels string, score double, id string").repartition(3)


def empty(df):
    return df.filter("doc_id < 0")


WORDS = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def base_places(text):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    words = WORDS.findall(low)
    at = [(i, label) for phrase, label in license_scan.BASE.items() for i in range(len(words)) if words[i : i + len(phrase.split())] == phrase.split()]
    return len(words), len(at), min((i for i, _ in at), default=None), max((i for i, _ in at), default=None), ",".join(sorted({x for _, x in at}))


def test_license_scan_equals_brute_force(spark, odd):
    rng = random.Random(1)
    bits = ["under", "the", "MIT", "license", "apache", "Version", "2", "cc", "by", "nc", "é", "\n", "SPDX-License-Identifier: MIT", ", "]
    rows = [(i, " ".join(rng.choices(bits, k=rng.randint(0, 60)))) for i in range(300)]
    for df, texts in ((spark.createDataFrame(rows, "doc_id long, text string"), dict(rows)), (odd, dict(enumerate(ODD)))):
        got = license_scan.scan(df).collect()
        assert len(got) == df.count()
        for r in got:
            assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == base_places(texts[r["doc_id"]])
            assert set(r["base_labels"].split(",")) - {""} <= set(r["labels"].split(",")) and 0 <= r["score"] <= 1
    assert license_scan.scan(empty(odd)).isEmpty()


def test_license_expressions():
    e = lambda x: license_scan.evaluate(license_scan.tokens(x.encode(), 0))
    assert e("MIT OR GPL-2.0").permissive and not e("MIT AND GPL-2.0").permissive
    assert e("GPL-2.0 OR MIT AND Apache-2.0").permissive and not e("(GPL-2.0 OR MIT) AND GPL-3.0").permissive
    assert e("GPL-2.0 WITH Classpath-exception-2.0").labels == {"gpl-2.0"}
    assert e("MIT and then prose").labels == {"mit"} and e("") is None and e("none of these") is None
    assert e("MIT OR").labels == {"mit"} and e("(MIT").labels == {"mit"} and e("AND") is None and e("MIT AND (").labels == {"mit"}
    assert e("GPL-2.0+").labels == {"gpl-2.0-or-later"} and e("LicenseRef-Own OR MIT").labels == {"licenseref-own", "mit"}
    assert e("GPL-2.0 WITH no-such-exception").labels == {"gpl-2.0"} and e("MIT\nApache-2.0").labels == {"mit"}


def test_license_tags_are_read_where_the_automaton_finds_them():
    found = license_scan.automaton()
    labels = lambda t: license_scan.scan_text(t, found)[5]
    assert labels("é SPDX -- License -- Identifier: MIT") == "mit"
    assert labels("SPDX-License-Identifier: none of these") == "" and labels("SPDX-License-Identifier") == ""
    assert labels("// SPDX-License-Identifier: (ISC OR GPL-2.0 WITH Classpath-exception-2.0)\n// spdx license identifier zlib;") == "gpl-2.0,isc,zlib"
    assert labels("x " * 50_000 + "SPDX-License-Identifier: BSD-3-Clause") == "bsd-3-clause"


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH)


def random_texts(n, seed):
    rng = random.Random(seed)
    letters = [*"abcdeorstinghlm '’ABC\t\n\r\x0b\x0c\x1c\x85é½3中😀.,<|>_-#$", "<|startoftext|>", "<|endoftext|>", "'s", "'ll", "tion", "the ", "́", "Σ", "İ", "ǅ", "ﬁ", "각"]
    return ["".join(rng.choices(letters, k=rng.randint(0, 60))) for _ in range(n)]


def test_bpe_equals_the_library(spark, odd, library):
    texts = random_texts(2000, 5)
    own = bpe.WordBpe(PATH)
    for t, ids in zip(texts, own.encode_batch(texts), strict=True):
        want = library.encode(t, add_special_tokens=False).ids
        assert np.frombuffer(ids, "<u4").tolist() == want, t
        assert own.decode(ids) == library.decode(want, skip_special_tokens=False)
    for r in bpe.digests(odd, PATH).collect():
        want = library.encode(ODD[r["doc_id"]] or "", add_special_tokens=False).ids
        assert r["n_tokens"] == len(want) and r["ids_sha256"] == hashlib.sha256(np.array(want, "<u4").tobytes()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(library.decode(want, skip_special_tokens=False).encode()).hexdigest()
    assert bpe.digests(empty(odd), PATH).isEmpty()


def test_bpe_caches_change_nothing(monkeypatch, library):
    monkeypatch.setattr(bpe, "CACHE_WORDS", 20)
    monkeypatch.setattr(bpe, "CACHE_PAIRS", 20)
    own, texts = bpe.WordBpe(PATH), random_texts(400, 6)
    for k in range(0, 400, 40):
        for t, ids in zip(texts[k : k + 40], own.encode_batch(texts[k : k + 40]), strict=True):
            assert np.frombuffer(ids, "<u4").tolist() == library.encode(t, add_special_tokens=False).ids
    assert own.exact_words > 0


def test_long_words_equal_the_library(library):
    rng, own = random.Random(8), bpe.WordBpe(PATH)
    words = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=n)) for n in (511, 512, 513, 20_000)] + ["ab" * 6000, "a" * 9001, "tion" * 2000 + "x"]
    for w, ids in zip(words, own.encode_batch(words), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == library.encode(w, add_special_tokens=False).ids
    assert own.merged(words[:2]) == own._merged_together(words[:2])


def test_bpe_columns_round_trip(odd, library):
    back = bpe.decode(bpe.encode(odd, PATH), PATH).collect()
    for r in back:
        assert r["text"] == library.decode(library.encode(ODD[r["doc_id"]] or "", add_special_tokens=False).ids, skip_special_tokens=False)


def test_fingerprints_and_followers(spark):
    rng = random.Random(3)
    texts = ["A  b", "a B", "ａ b", "a\nb ", None, "", *["".join(rng.choices("ab cé", k=rng.randint(0, 9))) for _ in range(300)]]
    rows = [(i * 7 - 900, t, i) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, id int").repartition(5)
    got = {r["doc_id"]: r for r in fingerprint.groups(df, known=fingerprint.compared(df)).collect()}
    assert len(got) == len(rows)
    first = {}
    for i, (key, t, _) in enumerate(rows):
        t, nxt = t or "", rows[(i + 1) % len(rows)][1] or ""
        other = t[: len(t) - len(t) // 2] + nxt[: len(t) // 2]
        r = got[key]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(other.encode()).hexdigest()
        assert r["near_edited"] == float(fingerprint.canonical(t) == fingerprint.canonical(other))
        assert r["near_next"] == float(fingerprint.canonical(t) == fingerprint.canonical(nxt))
        assert r["edited_fingerprint"] == fingerprint.digest(fingerprint.canonical(other))
        assert r["group_id"] == first.setdefault(fingerprint.canonical(t), key)
    assert len({got[r[0]]["fingerprint"] for r in rows[:4]}) == 1
    assert fingerprint.groups(df.filter("doc_id = 1"), known=fingerprint.compared(df.filter("doc_id = 1"))).isEmpty()
    one = df.filter("doc_id = -900")
    assert fingerprint.compared(one).first()["near_next"] == 1.0


def test_followers_of_ids_that_no_float_holds(spark):
    rng = random.Random(5)
    ids = sorted({-(1 << 63), (1 << 63) - 1, *(rng.randrange(-(1 << 63), 1 << 63) for _ in range(600)), *((1 << 60) + i for i in range(300))})
    rows = [(key, f"text {rng.randint(0, 99)}") for key in ids]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # as large tables are dealt
    try:
        got = {r["doc_id"]: r for r in fingerprint.compared(df).collect()}
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert len(got) == len(rows)
    for i, (key, t) in enumerate(rows):
        other = fingerprint.edited(t, rows[(i + 1) % len(rows)][1])
        assert got[key]["edited_sha256"] == hashlib.sha256(other.encode()).hexdigest()


def test_fingerprint_ties_and_null_ids(spark):
    df = spark.createDataFrame([(1, "x"), (1, "y"), (None, "z"), (2, "w"), (2, "w")], "doc_id long, text string")
    assert fingerprint.compared(df).count() == 5


def test_one_id_may_take_many_ranges(spark, monkeypatch):
    rng = random.Random(4)
    rows = [(rng.choice([None, 7, 7, 7, 7, 8, 9]), "".join(rng.choices("abcd e", k=rng.randint(0, 40)))) for _ in range(900)] + [(7, "same same")] * 90 + [(8, "long " * 30_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(7)
    monkeypatch.setattr(fingerprint, "RANGE_BYTES", 8000)
    placed = df.select("doc_id", "text", F.xxhash64("text").alias("h")).collect()
    order = sorted(placed, key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0, r["h"], r["text"]))
    want = sorted((str(r["doc_id"]), hashlib.sha256(fingerprint.edited(r["text"], order[(i + 1) % len(order)]["text"]).encode()).hexdigest()) for i, r in enumerate(order))
    got = fingerprint.compared(df).collect()
    assert sorted((str(r["doc_id"]), r["edited_sha256"]) for r in got) == want
    assert fingerprint.in_order(df).select("part").distinct().count() > 10
    monkeypatch.setattr(common, "LEAST_HOT", 5)
    known = fingerprint.compared(df)
    groups = fingerprint.groups(df, known=known).collect()
    first = {}
    for r in placed:
        key = fingerprint.digest(fingerprint.canonical(r["text"]))
        if r["doc_id"] is not None:
            first[key] = min(first.get(key, r["doc_id"]), r["doc_id"])
    assert len(groups) == len(rows) and all(r["group_id"] == first.get(r["fingerprint"]) for r in groups)


def test_digest_collisions_are_told_apart(spark, monkeypatch):
    known = spark.createDataFrame([(1, "f"), (2, "f"), (3, "f"), (4, "g")], "doc_id long, fingerprint string")
    df = spark.createDataFrame([(1, "p"), (2, "q"), (3, "p"), (4, "q")], "doc_id long, text string")
    real = fingerprint.fingerprints
    monkeypatch.setattr(fingerprint, "fingerprints", lambda *a, **k: real(*a, **k).withColumn("fingerprint", F.lit("f")))
    got = {r["doc_id"]: r["group_id"] for r in fingerprint.groups(df, known=known).collect()}
    assert got == {1: 1, 2: 2, 3: 1, 4: 4}


def test_packing_fills_and_keeps_all(spark, odd, library):
    texts = ["the " * n for n in (0, 1, 5, 300, 2047, 2048, 5000, 700, 1300, 40)] + ODD
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(4)
    got = packing.pack(df, PATH).collect()
    by_doc, by_seq = {}, {}
    for r in got:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_seq.setdefault(r["sequence_id"], []).append(r)
    for i, t in enumerate(texts):
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 0]
        parts = sorted(by_doc[i], key=lambda r: r["piece"])
        assert [r["start"] for r in parts] == list(range(0, len(ids), 2048)) and sum(r["length"] for r in parts) == len(ids)
        for r in parts:
            assert r["ids_crc32"] == zlib.crc32(np.array(ids[r["start"] : r["start"] + r["length"]], "<u4").tobytes())
    for rows in by_seq.values():
        at = 0
        for r in sorted(rows, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 2048
    assert len(by_seq) <= -(-sum(r["length"] for r in got) // 2048) + 1
    assert packing.pack(empty(odd), PATH).isEmpty() and packing.pack(odd, PATH).count() >= odd.count()


def test_fullest_is_the_best_subset():
    rng = random.Random(11)
    for _ in range(300):
        counts = np.zeros(41, np.int64)
        for _ in range(rng.randint(0, 6)):
            counts[rng.randint(1, 40)] += rng.randint(1, 3)
        room = rng.randint(1, 40)
        sums = {0}
        for n in range(1, 41):
            for _ in range(int(counts[n])):
                sums |= {s + n for s in sums}
        used = packing.fullest(counts, room)
        assert sum(n * k for n, k in used) == max(s for s in sums if s <= room)
        assert all(counts[n] >= k for n, k in used)
