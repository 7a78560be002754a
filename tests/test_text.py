from pyspark.sql import functions as F

from lexassoc.functions import grammar, udfs
from lexassoc.operators import han, morphs, prepare, segments, tagger
from lexassoc.plans import core_queries
from lexassoc.sources import markup


def units(df):
    return sorted(r["units"] for r in df.collect())


def test_profiles(spark):
    f = spark.createDataFrame([("The cat of  cats, runs of the",), ("",), (None,)], "text string")
    cut = segments.cut_words(segments.clauses(f), segments.DELIMITERS["en"])
    assert units(segments.units(cut, "spaced")) == [["cat"], ["cats"], ["runs"]]
    assert units(segments.units(cut, "unspaced")) == [list("cat"), list("cats"), list("runs")]
    assert units(segments.units(cut, "inword")) == [list("cat"), list("cats"), list("runs")]
    got = segments.detect(spark.createDataFrame([("a b, a b",)], "text string"), "spaced", words=[])
    assert [(r["units"], r["mult"]) for r in got.collect()] == [(["a", "b"], 2)]


def test_positional_rules_repeat_until_nothing_changes(spark):
    df = spark.createDataFrame([(" so  so  big  dog  ah  ah ",), (" big  ah  dog ",), (" ah ",)], "piece string")
    got = [" ".join(r["piece"].split()) for r in segments.positional_trim(df, ["so"], ["ah"]).collect()]
    assert got == ["big dog", "big ah dog"]


def test_loanwords_take_the_longest_match(spark):
    df = spark.createDataFrame([("巧克力咖啡巧克",)], "text string")
    assert morphs.with_lexicon(df, ["巧克力", "巧克", "咖啡"]).first()["units"] == ["巧克力", "咖啡", "巧克"]
    assert morphs.with_lexicon(df, ["咖啡"]).first()["units"] == ["巧", "克", "力", "咖啡", "巧", "克"]


def test_spans_merge(spark):
    df = spark.createDataFrame([(1, list("abcdef"), ["O", "B", "I", "O", "B", "B"])], "id long, units array<string>, tags array<string>")
    assert df.select(morphs.merge_spans(F.col("units"), F.col("tags")).alias("u")).first()["u"] == ["a", "bc", "d", "e", "f"]
    got = {(r["begin"], r["finish"]) for r in morphs.tag_spans(df.select("id", "tags")).collect()}
    assert got == {(1, 3), (4, 5), (5, 6)}


def test_han_segments(spark):
    rows = [(1, "老人买了三本新书,谁也对"), (2, "从北京开始学习啊"), (3, "今天晚上目前市场的变化A计划"), (4, "对手很强吧")]
    df = spark.createDataFrame(rows, "id int, text string")
    got = {}
    for r in han.detect(df, protected=["对手"]).collect():
        got.setdefault(r["id"], []).append(r["segment"])
    assert got == {1: ["老人买", "新书"], 2: ["北京", "学习"], 3: ["市场", "变化", "计划"], 4: ["对手", "强"]}
    assert [r["segment"] for r in han.detect(df.filter("id = 4")).collect()] == ["手", "强"]


def test_han_frames_within_frames(spark):
    df = spark.createDataFrame([(5, "在春天的山里种树中唱歌")], "id int, text string")
    assert {r["segment"] for r in han.detect(df, protected=["对手"]).collect()} == {"春天", "山里种树", "唱歌"}


def test_han_segments_of_a_given_table(spark, tmp_path):
    names = ["cold ring", "small anvil", "plate new", "gizmo blue", None, ""]
    spark.createDataFrame(list(enumerate(names)), "p_partkey long, p_name string").write.parquet(f"{tmp_path}/part.parquet")
    got = {(r["id"], r["segment"]) for r in core_queries.han_worked_example(spark, str(tmp_path)).collect()}
    want = {0: ["今对手", "天", "水"], 1: ["手手", "本中", "手"], 2: ["手本书新", "中新"], 3: ["水天", "三", "山手", "新"]}
    assert got == {(k, x) for k, v in want.items() for x in v}


def test_grammar_rejects_recursion():
    import pytest

    with pytest.raises(ValueError):
        grammar.compile_rules({"a": "x<b>", "b": "<a>"}, ["a"])
    assert grammar.compile_rules({"d": "[0-9]", "n": "<d>+"}, ["n"]) == "(?:(?:(?:[0-9])+))"


def test_html_fields_and_repeats(spark):
    page = "<html><script>x&lt;1</script><ul><li>Home</li><li>News</li></ul><p>Fish &amp; <b>chips</b></p></html>"
    df = spark.createDataFrame([(1, page), (2, page.replace("Fish", "Peas")), (3, None)], "page_id long, html string")
    got = markup.html_fields(df)
    assert [r["text"] for r in got.filter("doc_id = 1").orderBy("field_no").collect()] == ["Home", "News", "Fish & chips"]
    kept = prepare.drop_repeated_fields(got).orderBy("doc_id", "field_no").collect()
    assert [(r["doc_id"], r["text"]) for r in kept] == [(1, "Home"), (1, "News"), (1, "Fish & chips"), (2, "Peas & chips")]
    assert "Fish & chips" not in {r["text"] for r in markup.html_fields_sql(df).collect()}  # every tag ends a field there


def test_folding(spark):
    df = spark.createDataFrame([("Été colour",)], "text string")
    assert prepare.fold_variants(df, {**prepare.ACCENTS, "colour": "color"}).first()["text"] == "ete color"


def test_table_function(spark):
    udfs.install(spark)
    rows = spark.sql("SELECT * FROM ngrams(array('a', 'b', 'c'), 2)").collect()
    assert sorted(r["surface"] for r in rows) == ["a", "ab", "b", "bc", "c"]


def test_taggers_learn(spark):
    rows = []
    for i in range(120):
        word = ["x", "q", "z"] if i % 2 else ["q", "x"]
        units = list("abc")[: 1 + i % 3] + word + list("de")
        tags = ["O"] * (1 + i % 3) + ["B"] + ["I"] * (len(word) - 1) + ["O", "O"]
        rows.append((i, units, tags))
    df = spark.createDataFrame(rows, "id long, units array<string>, tags array<string>")
    truth = morphs.tag_spans(df.select("id", "tags"))
    for kind in ("crf", "perceptron"):
        m = tagger.fit(df, kind, steps=12)
        got = tagger.span_prf(morphs.tag_spans(tagger.tag(df, m).select("id", "tags")), truth).first()
        assert got["f1"] > 0.95, kind
    rules = tagger.fit(df, "rules", rules=frozenset("q"))
    assert tagger.decode(["a", "q"], rules) == ["O", "B"]
