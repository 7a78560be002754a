"""Near-duplicates against brute force, classifiers on held-out rows, the pipeline stage by stage."""

import random
import re
import zlib

import numpy as np
import pytest

from pyspark.sql import functions as F

import corpus_pipeline
from lexassoc.llm import byte_cnn, common, graph, langid, learned, near_dup, quality, shingles
from lexassoc.llm.byte_cnn import windows

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingle_set(text):
    words = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if len(words) < 5:
        return frozenset([tuple(words)] if words else [])
    return frozenset(tuple(words[i : i + 5]) for i in range(len(words) - 4))


def brute_groups(rows):
    """(id, text) rows to {id: (size, least id reachable)}, by all pairs."""
    sets = [shingle_set(t) for _, t in rows]
    label = [i for i, _ in rows]
    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both) and label[a] != label[b]:
                low, high = sorted((label[a], label[b]))
                label = [low if x == high else x for x in label]
    return {rows[k][0]: (len(sets[k]), label[k]) for k in range(len(rows))}


@pytest.fixture(scope="module")
def docs():
    rng = random.Random(12)
    vocab = ["".join(rng.choices("abcdeÉ", k=4)) for _ in range(300)]
    rows = [(0, None), (1, ""), (2, " \t"), (3, "one two"), (4, "ONE\x0btwo"), (5, "two one"), (6, "a b c d e"), (7, "a b c d e f")]
    seeds = [[rng.choice(vocab) for _ in range(rng.randint(8, 120))] for _ in range(40)]
    while len(rows) < 420:
        words = list(rng.choice(seeds))
        for _ in range(rng.choice([0, 0, 1, 2, 3, 5, 8])):
            words[rng.randrange(len(words))] = rng.choice(vocab)
        rows.append((len(rows), " ".join(words)))
    return rows


@pytest.mark.parametrize(("rows", "paired"), [(4096, 24), (6, 24), (6, 1), (20, 1)])
def test_groups_equal_brute_force(spark, monkeypatch, docs, rows, paired):
    monkeypatch.setattr(near_dup, "PAIRED_BLOCKS", paired)
    df = spark.createDataFrame([(i, t, "c") for i, t in docs], "doc_id long, text string, label string").repartition(5)
    got = near_dup.groups(df, cell_rows=rows).collect()
    want = brute_groups(docs)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got} == want
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got) and len(got) == len(docs)


def test_groups_of_nothing_and_of_repeated_rows(spark, docs):
    df = spark.createDataFrame([(i, t) for i, t in docs], "doc_id long, text string")
    assert near_dup.groups(df.filter("doc_id < 0")).isEmpty()
    twice = near_dup.groups(df.limit(50).unionAll(df.limit(50)))
    assert twice.count() == 100


def test_groups_when_every_pair_goes_through_the_prefix_filter(spark, monkeypatch, docs):
    monkeypatch.setattr(near_dup, "LIKELY_ERRORS", -1)
    monkeypatch.setattr(common, "LEAST_HOT", 3)
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dup.groups(df).collect()} == brute_groups(docs)


def test_prefix_filter_loses_no_link():
    rng = np.random.default_rng(9)
    for trial in range(60):
        pool = rng.integers(0, 1 << 62, 60, np.uint64)
        cell, sets = near_dup.Cell(75), []
        for k in range(int(rng.integers(2, 40))):
            base = sets[int(rng.integers(len(sets)))] if sets and rng.random() < 0.6 else pool[rng.random(60) < rng.random()]
            own = np.unique(np.concatenate([base[rng.random(len(base)) < 0.9], rng.choice(pool, int(rng.integers(1, 5)))]))
            sets.append(own)
            cell.add(k, own, k)
        at = np.concatenate([[0], np.cumsum([len(x) for x in sets])])
        got = np.arange(len(sets))
        cell._rest(got, np.concatenate(sets), at)
        want = np.arange(len(sets))
        for i in range(len(sets)):
            for j in range(i):
                if cell.linked(sets[i], sets[j]) and want[i] != want[j]:
                    low, high = sorted((want[i], want[j]))
                    want[want == high] = low
        assert got.tolist() == want.tolist() == cell.labels().tolist()


def test_an_id_with_several_texts_is_one_document(spark):
    text = lambda k: " ".join(f"word{k}x{i}" for i in range(30))
    rows = [(2, text(1)), (5, text(1)), (5, text(2)), (7, text(2)), (9, text(3)), (9, text(4)), (9, None), (3, text(4)), (8, text(5)), (8, text(5)), (None, text(1))]
    df = spark.createDataFrame([(i, t, 1, "d") for i, t in rows], "doc_id long, text string, label int, digest string").repartition(3)
    got = near_dup.groups(df).collect()
    assert len(got) == len(rows)
    want = {2: 2, 5: 2, 7: 2, 9: 3, 3: 3, 8: 8, None: None}
    assert all(r["component_id"] == want[r["doc_id"]] for r in got)


def test_very_long_texts_are_compared_whole(spark):
    words = [f"w{i}" for i in range(60_000)]
    rows = [(1, " ".join(words)), (2, " ".join([*words[:58_000], *(f"v{i}" for i in range(2000))])), (3, " ".join(words[:30_000])), (4, "x" * 500_000)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dup.groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (59_996, 1), 2: (59_996, 1), 3: (29_996, 3), 4: (1, 4)}


def test_all_links_of_the_given_documents_are_found(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    want = brute_groups([(r["doc_id"], r["text"]) for r in docs.collect()])
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dup.groups(docs).collect()} == want


def test_hot_keys_are_joined_like_others(spark, monkeypatch):
    monkeypatch.setattr(common, "LEAST_HOT", 10)
    rows = spark.createDataFrame([(k % 7 if k < 90 else k, k) for k in range(120)] + [(None, 1)], "key long, v long")
    table = spark.createDataFrame([(k, f"x{k}", 13) for k in range(5)] + [(k, f"x{k}", 1) for k in range(90, 110)], "key long, name string, _n long")
    for how in ("inner", "left"):
        want = sorted(map(str, rows.join(table.drop("_n"), "key", how).collect()))
        assert sorted(map(str, common.keyed_join(rows, table, "key", 100, how).collect())) == want


def test_components(spark):
    rng = random.Random(3)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(k, k + 1) for k in range(400, 460)] + [(7, 7), (None, 3)]
    label = {n: n for e in edges if None not in e and e[0] != e[1] for n in e}
    changed = True
    while changed:
        changed = False
        for a, b in edges:
            if None not in (a, b) and a != b and label[a] != label[b]:
                label[a] = label[b] = min(label[a], label[b])
                changed = True
    got = {r["node"]: r["component"] for r in graph.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == label
    assert graph.components(spark.createDataFrame([], "u long, v long")).isEmpty()


def test_signatures_estimate_similarity():
    rng = np.random.default_rng(1)
    a = np.unique(rng.integers(0, 1 << 63, 4000, np.uint64))
    b = np.unique(np.concatenate([a[:3000], rng.integers(0, 1 << 63, 500, np.uint64)]))
    sig = shingles.signatures(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]), 4000)
    assert abs((sig[0] == sig[1]).mean() - shingles.common(a, b) / (len(a) + len(b) - shingles.common(a, b))) < 0.05


def test_windows_cover_every_byte():
    for n in (0, 1, 255, 256, 257, 479, 480, 481, 5000):
        data = np.arange(n) % 251 + 1
        wins, of = windows(np.concatenate([data, [7] * 9]).astype(np.uint8), np.array([0, n, n + 9]))
        own = wins[of == 0]
        assert set(data.tolist()) <= set(own.ravel().tolist()) and len(wins[of == 1]) == 1
        assert (own[-1][: min(n, 256)] == data[max(0, n - 256) :]).all()


def _plain_logits(model, win):
    """The forward pass of one window in plain loops."""
    p, depth = model.p, model.depth
    rows = [p["embed"][b] for b in win]
    h = []
    for f, width in enumerate(w for w, n in model.widths for _ in range(n)):
        best = -np.inf
        for at in range(len(win) - width + 1):
            best = max(best, sum(float(rows[at + i][d]) * float(p["filter"][i * depth + d, f]) for i in range(width) for d in range(depth)))
        h.append(max(0.0, best + float(p["bias"][f])))
    return [sum(x * float(p["out"][f, k]) for f, x in enumerate(h)) + float(p["shift"][k]) for k in range(model.classes)]


def test_network_equals_plain_loops_and_its_gradients_finite_differences():
    model = byte_cnn.ByteCnn(3, ((3, 2), (5, 2)), depth=4, seed=4)
    rng = np.random.default_rng(0)
    wins, labels = rng.integers(0, 256, (6, 40)).astype(np.uint8), np.array([0, 1, 2, 0, 1, 2])
    assert np.allclose(model.logits(wins, 4), [_plain_logits(model, w) for w in wins], atol=1e-3)
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    model.mask = model.mask.astype(np.float64)

    def loss():
        z = model._responses(wins)[2]
        h = np.maximum(z.max(1) + model.p["bias"], 0)
        return -np.log(byte_cnn.softmax(h @ model.p["out"] + model.p["shift"])[np.arange(6), labels]).mean()

    grads = model._gradients(wins, labels)
    for name, g in grads.items():
        for at in [np.unravel_index(np.abs(g).argmax(), g.shape), *(tuple(rng.integers(0, n) for n in g.shape) for _ in range(4))]:
            if name == "filter" and not model.mask[at]:
                continue
            old = model.p[name][at]
            model.p[name][at] = old + 1e-6
            up = loss()
            model.p[name][at] = old - 1e-6
            down = loss()
            model.p[name][at] = old
            assert abs((up - down) / 2e-6 - g[at]) < 1e-4, (name, at)


def test_filters_see_every_offset_of_a_window():
    model = byte_cnn.ByteCnn(2, ((3, 2), (6, 2)), depth=4, seed=2)
    for f, width in enumerate((3, 3, 6, 6)):
        mark = np.arange(1, width + 1)
        model.p["embed"][:] = 0
        model.p["embed"][mark] = model.p["filter"][: width * 4, f].reshape(width, 4)
        top = set()
        for at in range(256 - width + 1):
            win = np.zeros((1, 256), np.uint8)
            win[0, at : at + width] = mark
            z = model._responses(win)[2][0, :, f]
            assert z.argmax() == at
            top.add(float(z.max()))
        assert max(top) - min(top) < 1e-4


def test_training_data_is_bounded_and_the_same_each_time(spark):
    rows = [(1, "hot one " * 200)] * 400 + [(1, f"other {k}") for k in range(50)] + [(k, f"text {k} " * 90) for k in range(2, 60)] + [(None, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(k % 60, k % 2) for k in range(500)], "id long, label int")
    chosen = learned.sample(labels, 3)
    assert chosen.count() <= 12
    everything = labels.groupBy("id").agg(F.min("label").alias("label"))
    wins, label = learned.training_windows(docs, everything, 2)
    again, _ = learned.training_windows(docs.repartition(9), everything, 2)
    assert len(wins) == len(label) <= 2 * 60 and (wins == again).all()
    assert sorted(map(str, learned.sample(labels.repartition(5), 3).collect())) == sorted(map(str, chosen.collect()))


@pytest.fixture(scope="module")
def tables(spark):
    root = "/root/testdata/sf0.1"
    return spark.read.parquet(f"{root}/documents.parquet"), spark.read.parquet(f"{root}/labels.parquet")


def test_quality_on_held_out_rows(spark, tables):
    docs, labels = tables
    model = quality.fit(docs, labels)
    scored = quality.with_scores(docs.select("doc_id", "text"), model).join(labels, "doc_id").collect()
    held = [r for r in scored if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0]
    right = [(r["score"] >= 0.3) == (r["quality"] == 1) for r in held]
    kept = [r["score"] >= 0.3 for r in held if r["quality"] == 1]
    assert len(held) > 500 and np.mean(right) > 0.97 and np.mean(kept) > 0.98
    odd = spark.createDataFrame([(1, None, 9.0), (2, "", 9.0), (3, "x" * 100_000, 9.0), (3, "x" * 100_000, 9.0)], "doc_id long, text string, score double")
    got = [r["score"] for r in quality.with_scores(odd, model).orderBy("doc_id").collect()]
    assert len(got) == 4 and all(0 <= s <= 1 for s in got) and got[0] == got[1] and got[2] == got[3]


def test_language_on_held_out_rows(spark, tables):
    docs, _ = tables
    model, names = langid.fit(docs)
    assert names == sorted(names) and len(names) == 4
    held = docs.filter(learned.held_out("doc_id")).select("doc_id", "text", "lang")
    got = langid.with_language(held, model, names).collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in got]) > 0.97
    odd = spark.createDataFrame([(1, None, "en"), (2, "", "en"), (3, "12 34 !", "en"), (4, "the", "en")], "doc_id long, text string, lang_pred string")
    assert [r["lang_pred"] == "und" for r in langid.with_language(odd, model, names).orderBy("doc_id").collect()] == [True, True, True, False]


def test_nothing_to_learn_from(spark):
    docs = spark.createDataFrame([(1, "abc", None)], "doc_id long, text string, lang string")
    model = quality.fit(docs, spark.createDataFrame([], "doc_id long, quality int"))
    assert quality.with_scores(docs, model).first()["score"] == 0.5
    assert langid.with_language(docs, *langid.fit(docs)).first()["lang_pred"] == "und"


def test_sample_never_has_held_out_rows(spark):
    df = spark.createDataFrame([(i, i % 2) for i in range(3000)] + [(None, 1), (5, None)], "id long, label int")
    got = learned.sample(df, 100).collect()
    assert 100 < len(got) <= 400 and not any(zlib.crc32(str(r["id"]).encode()) % 5 == 0 for r in got)


def test_pipeline_stages(spark):
    root = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{root}/documents.parquet")
    sizes, now = [docs.count()], docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, now, root)
        assert out.columns == docs.columns and dict(out.dtypes) == dict(docs.dtypes), name
        before, now = now, corpus_pipeline.staged(out, f"test-{name}")
        sizes.append(now.count())
        if name == "near_dedup":
            want = brute_groups([(r["doc_id"], r["text"]) for r in before.collect()])
            assert {r["doc_id"] for r in now.collect()} == {k for k, (_, c) in want.items() if k == c}
        if name == "secrets":
            from tests.llm.test_media_chat_secrets import brute_spans

            assert all(brute_spans(r["text"])[0] == "" for r in now.collect())
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] > 0.6 * sizes[0]
    packed = corpus_pipeline.STAGES[-1][1](spark, now, root)
    assert {r["doc_id"] for r in packed.select("doc_id").collect()} == {r["doc_id"] for r in now.select("doc_id").collect()}
    assert corpus_pipeline.run(spark, root).count() == packed.count()


def test_rows_without_an_id_and_with_a_shared_one_stay(spark):
    text = lambda k: " ".join(f"word{k}x{i}" for i in range(30))
    rows = [(1, text(1)), (1, text(1)), (1, text(2)), (2, text(3)), (None, text(4)), (None, text(5)), (None, text(5)), (None, text(3)), (None, None), (None, "few words")]
    docs = spark.createDataFrame([(k, t, "en", "s", 1) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    out = corpus_pipeline.one_of_each(spark, docs, "")
    assert out.columns == docs.columns and dict(out.dtypes) == dict(docs.dtypes)
    got = sorted(((r["doc_id"], r["text"]) for r in out.collect()), key=str)
    assert got == sorted([(1, text(1)), (1, text(2)), (2, text(3)), (None, text(4)), (None, text(5)), (None, None), (None, "few words")], key=str)
    whole = corpus_pipeline.packed(spark, corpus_pipeline.without_secrets(spark, corpus_pipeline.staged(out, "t"), ""), "")
    assert whole.filter("doc_id is null").count() >= 3


def test_language_stage_needs_a_score_or_nothing_to_learn(spark, monkeypatch):
    docs = spark.createDataFrame([(1, "abc", None), (2, "12 !", None), (3, None, None), (4, "def", None)], "doc_id long, text string, lang string")
    assert sorted(r["doc_id"] for r in corpus_pipeline.known_language(spark, docs, "").collect()) == [1, 4]
    scored = docs.withColumn("_lang", F.lit("en")).withColumn("_lang_score", F.when(F.col("doc_id") == 1, 0.49).otherwise(0.5))
    monkeypatch.setattr(langid, "with_language", lambda *a: scored)
    assert [r["doc_id"] for r in langid.keep_known(docs.filter("doc_id <> 3"), object(), ["en"]).collect() if r["doc_id"] in (1, 4)] == [4]


ODD_COLUMNS = "doc_id long, text string, lang string, source string, n_chars long, copy long, _quality double, _found string, _candidate long, _kinds string, _lang string, _lang_score double, _place long, id long, label int, label2 int, score double, lang_pred string, digest string"


def odd_documents(spark):
    long = "the quick brown fox and the lazy dog went over the hill to see " * 4000
    texts = [None, "", "  ", "12 34", "password = hunter2222 and more words of text here", long, long, "a short text in plain words", "a short text in plain words", "é"]
    rows = [(k, t, *([None] * 3 if k % 2 else ["en", "s", 3]), k, 0.1, "f", 1, "k", "x", 0.2, 5, k, 1, 2, 0.5, "xx", "d") for k, t in enumerate(texts)]
    return spark.createDataFrame([*rows, rows[4], (None, *rows[4][1:]), (None, None, *rows[4][2:])], ODD_COLUMNS)


@pytest.mark.parametrize("nth", range(len(corpus_pipeline.STAGES)))
def test_stages_take_odd_tables(spark, nth):
    name, stage = corpus_pipeline.STAGES[nth]
    docs, root = odd_documents(spark), "/root/testdata/sf0.001"
    out = stage(spark, docs, root)
    if name != "packing":
        assert out.columns == docs.columns and dict(out.dtypes) == dict(docs.dtypes)
    rows = out.collect()
    ids = {r["doc_id"] for r in rows}
    if name == "near_dedup":
        assert ids == {None, 0, 1, 2, 3, 4, 5, 7, 9} and len(rows) == 9
    if name in ("secrets", "packing"):
        assert ids == {None, *range(10)}
    if name == "secrets":
        assert len(rows) == docs.count() and all("hunter2222" not in (r["text"] or "") for r in rows)
    assert stage(spark, docs.limit(0), root).isEmpty()
