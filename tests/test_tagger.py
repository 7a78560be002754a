from itertools import product

import numpy as np
import pyarrow as pa

import pytest

from lexassoc.operators import chains, morphs, tagger
from lexassoc.plans import extra_queries


def _drawn(sizes):
    rng = np.random.default_rng(3)
    m = tagger.Model("crf", rng.normal(size=(tagger.FEATURES, 3)), rng.normal(size=(3, 3)))
    seqs = [["".join(rng.choice(list("abé漢"), 1 + i % 2)) for i in range(n)] for n in sizes]
    f, size = tagger.encoded(pa.array(seqs, pa.list_(pa.string())))
    return rng, m, seqs, f, tagger._firsts(size)


def test_blocks_equal_all_paths():
    sizes = [3, 1, 0, 6, 2, 5]
    rng, m, seqs, f, first = _drawn(sizes)
    tags = rng.integers(0, 3, len(f))
    emit = m.emit[f].sum(1)
    at, total, path, move = 0, 0.0, [], np.zeros((3, 3))
    place = np.zeros((len(f), 3))
    for n in filter(None, sizes):
        own = list(product(range(3), repeat=n))
        score = lambda p: sum(emit[at + i, k] for i, k in enumerate(p)) + sum(m.move[a, b] for a, b in zip(p, p[1:]))  # noqa: B023, E731
        s = np.array([score(p) for p in own])
        w = np.exp(s - s.max()) / np.exp(s - s.max()).sum()
        gold = tuple(tags[at : at + n].tolist())
        total += score(gold) - s.max() - np.log(np.exp(s - s.max()).sum())
        path += own[int(s.argmax())]
        for p, k in [*zip(own, -w), (gold, 1.0)]:
            for i, tag in enumerate(p):
                place[at + i, tag] += k
            for a, b in zip(p, p[1:]):
                move[a, b] += k
        at += n
    want = np.zeros_like(m.emit)
    np.add.at(want, f.ravel(), np.repeat(place, 5, axis=0))
    g_emit, g_move = np.zeros_like(m.emit), np.zeros((3, 3))
    assert np.isclose(tagger.gradient(f, tags, first, m, g_emit, g_move), total)
    assert np.allclose(g_emit, want) and np.allclose(g_move, move)
    assert tagger._best(f, first, m).tolist() == path


def test_long_lines_are_tagged_like_short_blocks():
    _, m, seqs, f, first = _drawn([2000, 7, 300])
    apart = [tagger.decode(s, m) for s in seqs]
    assert [tagger.TAGS[k] for k in tagger._best(f, first, m)] == sum(apart, [])


def test_lines_of_any_length_are_tagged(spark, tmp_path):
    lines = ["one", "two words", " ".join(["many"] * 90), "...", "five words in this line"]
    docs = [(i, t, "en", "src0") for i, t in enumerate(lines * 3)] + [(99, "palabra extranjera muchas", "es", "src0")]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    got = extra_queries.tag_transcriptions(spark, str(tmp_path)).collect()
    assert len(got) == 15
    assert sum("".join(r["units"]).count("many") for r in got) >= 3 * 89


@pytest.mark.parametrize("rounds, piece, lanes", [(0, 512, 4096), (8, 512, 4096), (8, 7, 3), (3, 1, 1)])
def test_packs_have_the_gradient_of_their_places(monkeypatch, rounds, piece, lanes):
    for name, value in (("ROUNDS", rounds), ("OFTEN", 2), ("PIECE", piece), ("LANES", lanes)):
        monkeypatch.setattr(chains, name, value)
    rng, m, seqs, f, first = _drawn([2000, 7, 0, 300, 1, 1, 60, 2])
    tags = rng.integers(0, 3, len(f))
    table, of = np.unique(f, axis=0, return_inverse=True)
    p = next(chains.opened(chains.row(chains.pack(table, of.ravel(), first, tags))))
    assert len(p.pairs) > 5 or rounds == 0
    got, want = ((np.zeros_like(m.emit), np.zeros((3, 3))) for _ in range(2))
    chains.gradient(p, m.emit, m.move, *got)
    tagger.gradient(f, tags, first, m, *want)
    assert np.allclose(got[0], want[0], atol=1e-7) and np.allclose(got[1], want[1], atol=1e-7)


def test_texts_are_like_their_letters(spark):
    words = ["abéqzc", "qz", "", "b\U0001F600qzqz", "aaa", "q"] * 5
    places = [(3, 2), (0, 2), (-1, 0), (2, 2), (-1, 0), (0, 1)] * 5
    texts = spark.createDataFrame([(i, w, *p) for i, (w, p) in enumerate(zip(words, places))], "id long, text string, begin long, size long")
    tags = [["O" if i < b or i >= b + n else "B" if i == b else "I" for i in range(len(w))] for w, (b, n) in zip(words, places)]
    lists = spark.createDataFrame([(i, list(w), t) for i, (w, t) in enumerate(zip(words, tags))], "id long, units array<string>, tags array<string>")
    for kind in ("crf", "perceptron", "rules"):
        a, b = (tagger.fit(df, kind, 3, rules=frozenset("éq")) for df in (texts, lists))
        assert np.allclose(a.emit, b.emit) and np.allclose(a.move, b.move)
        tagged = tagger.tag(lists, b)
        units = {r["id"]: r["u"] for r in tagged.select("id", morphs.merge_spans(tagged["units"], tagged["tags"]).alias("u")).collect()}
        assert {r["id"]: r["units"] for r in tagger.merged(texts, a).collect()} == units
        rows = [{tuple(r) for r in d.collect()} for d in (tagger.spans(texts, a), morphs.tag_spans(tagged.select("id", "tags")))]
        assert rows[0] == rows[1] and rows[0]


@pytest.mark.parametrize("lanes", [3, 200])
def test_lines_side_by_side_are_tagged_like_blocks(monkeypatch, lanes):
    monkeypatch.setattr(tagger, "LANES", lanes)
    monkeypatch.setattr(tagger, "LONG", 50)
    _, m, seqs, f, first = _drawn([5, 700, 0, 1, 1, *range(100), 33])
    table, of = np.unique(f, axis=0, return_inverse=True)
    got = tagger._best_lines(table, of.ravel(), np.array([len(x) for x in seqs]), m)
    assert got.tolist() == tagger._best(f, first, m).tolist()
