"""Queries of review, evaluation, baselines and experiments, with their SQL."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexassoc.functions.measures import shown
from lexassoc.operators import baselines, gold, metrics, prepare, review
from lexassoc.operators import segments as seg
from lexassoc.operators.extract import Settings
from lexassoc.plans import oracle as o
from lexassoc.plans import workloads as w
from lexassoc.plans.registry import query
from lexassoc.sources import readers
from lexassoc.staging import once

_RUN = [*o.corpus("unspaced"), *o.rounds(3), *o.candidates(), *o.ordered()]
_PROJ = [*_RUN, *o.sample(), *o.projected(8)]
_MOST = 8  # three rounds join at most eight letters


def _reviewed(cascade: str = "direct") -> list[str]:
    """`reviewed`: the projected list with q1, q2, skip, valid and status, settled by ascending length."""
    out = [
        *_PROJ,
        o.common(w.MIN_DF),
        "letters AS (SELECT DISTINCT unnest(string_split(surface, '')) AS surface FROM gold)",
        """asked0 AS MATERIALIZED (SELECT p.luc, p."left" AS l, p."right" AS r, p.n_graphies AS size, p.luc IN (SELECT surface FROM gold) AS q1,
  p.luc IN (SELECT surface FROM gold UNION ALL SELECT surface FROM letters) AS q2, p.luc IN (SELECT word FROM common) AS skip FROM proj p)""",
        "bad1 AS (SELECT luc, false AS bad, false AS hit FROM asked0 WHERE size < 2)",
    ]
    for size in range(2, _MOST + 1):
        strike = "NOT hit AND NOT skip AND NOT q1 AND NOT q2" + (" OR hit" if cascade == "transitive" else "")
        out.append(
            f"""bad{size} AS MATERIALIZED (SELECT * FROM bad{size - 1} UNION ALL SELECT luc, {strike} AS bad, hit FROM
  (SELECT *, l IN (SELECT luc FROM bad{size - 1} WHERE bad) OR r IN (SELECT luc FROM bad{size - 1} WHERE bad) AS hit FROM asked0 WHERE size = {size}))"""
        )
    out.append(
        f"""reviewed AS MATERIALIZED (SELECT a.luc, CASE WHEN b.hit THEN 'removed' WHEN a.skip THEN 'ignored' ELSE 'submitted' END AS status, a.q1, a.q2, a.q1 AS valid
  FROM asked0 a JOIN bad{_MOST} b ON b.luc = a.luc)"""
    )
    return out


@query(o.query("SELECT luc, rank FROM proj", *_PROJ))
def project_candidates(spark: SparkSession, root: str) -> DataFrame:
    return w.projected(spark, root).select("luc", "rank")


@query(o.query("SELECT luc, rank FROM listed WHERE luc IN (SELECT surface FROM proj_runs GROUP BY surface HAVING sum(mult) >= 2)", *_PROJ))
def project_repeated(spark: SparkSession, root: str) -> DataFrame:
    return gold.project(w.listed(spark, root), w.sample_segments(spark, root), _MOST, min_repeat=2).select("luc", "rank")


@query(o.query("SELECT luc, rank FROM proj WHERE luc NOT IN (SELECT word FROM common)", *_PROJ, o.common(w.MIN_DF)))
def ignore_common(spark: SparkSession, root: str) -> DataFrame:
    return gold.ignore(w.projected(spark, root), w.common_words(spark, root)).select("luc", "rank")


for _profile in ("unspaced", "spaced"):
    for _level in ("shallow", "deep"):

        def _gold(spark: SparkSession, root: str, profile: str = _profile, level: str = _level) -> DataFrame:
            return getattr(gold, level)(w.planted_gold(spark, root, profile))

        query(o.query(f"SELECT surface FROM all_{_level}", *o.planted(_profile)), f"gold_{_level}" + ("" if _profile == "unspaced" else "_spaced"))(_gold)


@query(o.query("SELECT k, array_to_string(w, ' ') AS unit, sampled, count(*) AS fields FROM placed GROUP BY ALL", *o.planted("spaced")))
def planted_units(spark: SparkSession, root: str) -> DataFrame:
    """The units planted, and in how many fields of the sample and of other texts each stands."""
    at = w.plant_places(spark, root)
    return at.groupBy(F.col("k").cast("long").alias("k"), F.array_join("words", " ").alias("unit"), "sampled").agg(F.count("*").alias("fields"))


@query("""WITH names AS (SELECT DISTINCT p_name AS s FROM part WHERE p_name <> ''), words AS (SELECT DISTINCT unnest(string_split(s, ' ')) AS s FROM names)
SELECT 'shallow' AS level, s AS surface FROM names UNION ALL SELECT 'deep', s FROM (SELECT s FROM names UNION SELECT s FROM words WHERE length(s) > 1)""")
def gold_worked_example(spark: SparkSession, root: str) -> DataFrame:
    """Trees of parts' names over their words over letters: the shallow set has the names, the deep one the words too."""
    names = readers.table(spark, root, "part").filter("p_name <> ''").select("p_name").distinct()
    nodes = gold.name_trees(names.select(F.col("p_name").alias("name")))
    return reduce(DataFrame.unionByName, [f(nodes).select(F.lit(level).alias("level"), "surface") for level, f in (("shallow", gold.shallow), ("deep", gold.deep))])


def _review(name: str, cascade: str) -> None:
    @query(o.query("SELECT luc, status, q1, q2, valid FROM reviewed", *_reviewed(cascade)), name)
    def run(spark: SparkSession, root: str) -> DataFrame:
        return w.reviewed(spark, root, cascade=cascade).select("luc", "status", "q1", "q2", "valid")


_review("review_simulated", "direct")
_review("review_transitive", "transitive")


@query(o.query(
    "SELECT luc, EXISTS (SELECT 1 FROM gold g WHERE contains(g.surface, luc)) AS q2 FROM proj", *_PROJ))
def review_substring(spark: SparkSession, root: str) -> DataFrame:
    """The second answer by the variant that asks whether the unit stands inside a gold root."""
    nodes = w.gold_nodes(spark, root)
    return review.simulate(w.projected(spark, root), gold.deep(nodes), nodes, "substring").select("luc", "q2")


_EFFORT = """SELECT count(*) FILTER (status = 'submitted') AS submitted, count(*) FILTER (status = 'removed') AS removed, count(*) FILTER (status = 'ignored') AS ignored,
round(avg(valid::INT) FILTER (status = 'submitted'), 6) AS precision_review, round(avg(valid::INT) FILTER (status <> 'ignored'), 6) AS precision_plain FROM reviewed"""


@query(o.query(_EFFORT, *_reviewed()))
def review_effort(spark: SparkSession, root: str) -> DataFrame:
    return metrics.review_effort(w.reviewed(spark, root))


@query(o.query("SELECT count(*) AS submitted, CAST(sum(valid::INT) AS BIGINT) AS valid, round(avg(valid::INT), 6) AS precision FROM (SELECT luc IN (SELECT surface FROM gold) AS valid FROM proj)", *_PROJ))
def review_off(spark: SparkSession, root: str) -> DataFrame:
    """The list without a review."""
    return metrics.precision(metrics.labelled(review.off(w.projected(spark, root)), gold.deep(w.gold_nodes(spark, root))))


_SEEN = "seen AS MATERIALIZED (SELECT true AS review, luc, valid FROM judged WHERE NOT skip AND NOT hit UNION ALL SELECT false, luc, valid FROM judged WHERE NOT skip)"
_PR = "\nUNION ALL\n".join(
    f"""SELECT '{level}' AS level, review, (SELECT count(*) FROM {level}) AS gold, found, round(found / (SELECT count(*) FROM {level}), 6) AS recall, precision FROM
  (SELECT review, count(*) FILTER (luc IN (SELECT surface FROM {level})) AS found, round(avg(valid::INT), 6) AS precision FROM seen GROUP BY review)"""
    for level in ("deep", "shallow")
)


def _judged(profile: str = "unspaced", sel: str = "pmi", cmp: str = "ll", n: int = 3) -> list[str]:
    return [*o.planted(profile), *o.rounds(n, sel, cmp), *o.candidates(), *o.judged(n, profile), _SEEN]


def _submitted(spark: SparkSession, root: str, profile: str, s: Settings, with_review: bool) -> DataFrame:
    """What the reviewer sees, or would see if no answer removed anything."""
    own = w.planted_reviewed(spark, root, profile, s)
    return own.filter("status = 'submitted'") if with_review else gold.ignore(own, w.common_words(spark, root))


def _levels(spark: SparkSession, root: str, profile: str) -> dict[str, DataFrame]:
    nodes, words = w.planted_gold(spark, root, profile), w.common_words(spark, root)
    return {"deep": gold.without_common(gold.deep(nodes), words), "shallow": gold.without_common(gold.shallow(nodes), words)}


@query(o.query(_PR, *_judged()))
def precision_recall(spark: SparkSession, root: str) -> DataFrame:
    """Precision, and recall on either level of gold trees, with and without a review; common words are ignored."""
    rows = []
    for on in (True, False):
        asked = _submitted(spark, root, "unspaced", Settings(), on)
        for level, units in _levels(spark, root, "unspaced").items():
            found = metrics.recall(asked, units).select(F.lit(level).alias("level"), F.lit(on).alias("review"), "gold", "found", "recall")
            rows.append(found.crossJoin(metrics.precision(asked).select("precision")))  # one row each
    return reduce(DataFrame.unionByName, rows)


_RANKS = [100, 200, 300, 400, 500, 600, 700, 1000, 1500, 2000]
_BY_RANK = ["rank"]


@query(o.query(
    f"SELECT place AS at_rank, round(so_far / place, 6) AS precision FROM (SELECT row_number() OVER (ORDER BY rank) AS place, sum((luc IN (SELECT surface FROM gold))::INT) OVER (ORDER BY rank) AS so_far FROM proj) WHERE place IN ({', '.join(map(str, _RANKS))})",
    *_PROJ))
def precision_at_rank(spark: SparkSession, root: str) -> DataFrame:
    own = metrics.labelled(w.projected(spark, root), gold.deep(w.gold_nodes(spark, root)))
    return metrics.precision_at(own, _RANKS, _BY_RANK)


def _decile_sql(name: str, order: str) -> str:
    return f"""SELECT '{name}' AS list_order, decile, n, valid, round(sum(valid) OVER (ORDER BY decile) / sum(n) OVER (ORDER BY decile), 6) AS precision,
  round(sum(valid) OVER (ORDER BY decile) / (SELECT count(*) FROM gold), 6) AS recall FROM
  (SELECT decile, count(*) AS n, CAST(sum(valid::INT) AS BIGINT) AS valid FROM (SELECT ntile(10) OVER (ORDER BY {order}) AS decile, luc IN (SELECT surface FROM gold) AS valid FROM proj) GROUP BY decile)"""


@query(o.query(_decile_sql("score", "rank") + " UNION ALL " + _decile_sql("frequency", "nb DESC, luc"), *_PROJ))
def decile_curve(spark: SparkSession, root: str) -> DataFrame:
    deep = gold.deep(w.gold_nodes(spark, root))
    own = metrics.labelled(w.projected(spark, root), deep)
    curves = metrics.decile_curve(own, _BY_RANK, "score", deep).unionByName(metrics.decile_curve(own, [F.col("nb").desc(), F.col("luc")], "frequency", deep))
    return curves.withColumn("decile", F.col("decile").cast("long"))


_BANDS = "CASE WHEN length(surface) > 7 THEN 'long' WHEN length(surface) > 3 THEN 'middle' ELSE 'short' END AS length_band, CASE WHEN nb <= 3 THEN 'rare' WHEN nb <= 30 THEN 'some' ELSE 'many' END AS number_band"


@query(o.query(
    f"""SELECT length_band, number_band, count(*) AS gold, count(*) FILTER (NOT hit) AS missed FROM (SELECT {_BANDS}, surface IN (SELECT luc FROM proj) AS hit FROM
  (SELECT surface, (SELECT count(*) FROM all_words a WHERE a.word = g.surface) AS nb FROM gold g)) GROUP BY CUBE (length_band, number_band)""",
    *_PROJ, f"all_words AS MATERIALIZED (SELECT unnest({o.words_of('clause')}) AS word FROM (SELECT unnest(string_split_regex(lower(text), '[^\\p{{L}} ]+')) AS clause FROM fields))"))
def miss_profile(spark: SparkSession, root: str) -> DataFrame:
    words = w.words_of(w.corpus(spark, root)).groupBy("word").agg(F.count("*").alias("nb"))
    known = gold.deep(w.gold_nodes(spark, root)).join(words.withColumnRenamed("word", "surface"), "surface", "left").withColumn("nb", F.coalesce("nb", F.lit(0)))
    return metrics.miss_profile(w.projected(spark, root), known)


@query(o.query(
    """SELECT cause, count(*) AS n FROM (SELECT luc, CASE WHEN EXISTS (SELECT 1 FROM gold g WHERE contains(g.surface, luc)) THEN 'composition' ELSE 'association' END AS cause
  FROM proj WHERE luc NOT IN (SELECT surface FROM gold)) GROUP BY cause""", *_PROJ))
def error_profile(spark: SparkSession, root: str) -> DataFrame:
    """Errors inside one gold root, found by spans in the sample's segments, against those that straddle roots."""
    cut = F.filter(F.split("piece", " +"), lambda x: x != "")
    lines = seg.cut_words(seg.clauses(w.sample_docs(spark, root).select("doc_id", "text")), seg.DELIMITERS["en"]).select(F.xxhash64("piece").alias("seg"), cut.alias("words")).distinct()
    ends = F.transform("words", lambda x, i: F.aggregate(F.slice("words", F.lit(1), i + 1), F.lit(0), lambda s, y: s + F.char_length(y)))
    roots = lines.select("seg", F.explode(F.arrays_zip(F.col("words").alias("word"), ends.alias("finish"))).alias("z"))
    roots = roots.select("seg", (F.col("z.finish") - F.char_length("z.word")).alias("begin"), F.col("z.finish").alias("finish")).filter("finish - begin > 1")
    letters = lines.select("seg", F.split(F.array_join("words", ""), "").alias("units"))
    places = F.transform("units", lambda _, i: F.struct(i.alias("begin"), F.slice("units", i + 1, F.lit(_MOST)).alias("win")))
    starts = letters.select("seg", F.explode(places).alias("p")).select("seg", "p.begin", "p.win")
    sized = starts.select("*", F.explode(F.sequence(F.lit(1), F.size("win"))).alias("size"))
    spans = sized.select("seg", "begin", (F.col("begin") + F.col("size")).alias("finish"), F.array_join(F.slice("win", F.lit(1), F.col("size")), "").alias("luc"))
    own = metrics.labelled(w.projected(spark, root), gold.deep(w.gold_nodes(spark, root))).filter("not valid").select("luc")
    return metrics.error_profile(own, spans.join(own, "luc", "left_semi"), roots)


@query(o.query(
    """SELECT status, CASE WHEN n_graphies > 7 THEN 'long' WHEN n_graphies > 3 THEN 'middle' ELSE 'short' END AS length_band, count(*) AS n, CAST(sum(valid::INT) AS BIGINT) AS valid
  FROM reviewed JOIN proj USING (luc) GROUP BY CUBE (status, length_band)""", *_reviewed()))
def metrics_cube(spark: SparkSession, root: str) -> DataFrame:
    own = w.reviewed(spark, root).withColumn("length_band", metrics.length_band(F.col("n_graphies")))
    return own.cube("status", "length_band").agg(F.count("*").alias("n"), F.sum(F.col("valid").cast("long")).alias("valid"))


_AV = [
    o.ngrams("segments", 7, "av_runs"),
    """av_all AS (SELECT surface, CAST(sum(mult) AS BIGINT) AS freq, CAST(count(DISTINCT before) + coalesce(sum(mult) FILTER (before IS NULL), 0) AS BIGINT) AS av_left,
  CAST(count(DISTINCT after) + coalesce(sum(mult) FILTER (after IS NULL), 0) AS BIGINT) AS av_right FROM av_runs GROUP BY surface),
av AS MATERIALIZED (SELECT surface, least(av_left, av_right) AS av, freq FROM av_all WHERE least(av_left, av_right) >= 3)""",
]
_VARIETY = o.query("SELECT surface, av, freq FROM av", *o.corpus("unspaced"), *_AV)


@query(_VARIETY)
def accessor_variety(spark: SparkSession, root: str) -> DataFrame:
    return w.variety(spark, root)


@query(_VARIETY)
def accessor_variety_pruned(spark: SparkSession, root: str) -> DataFrame:
    return w.variety_of(spark, root, prune=True)


@query(o.query("SELECT 'left' AS side, count(*) AS n, CAST(sum(av_left) AS BIGINT) AS total FROM av_all WHERE av_left >= 3 UNION ALL SELECT 'right', count(*), CAST(sum(av_right) AS BIGINT) FROM av_all WHERE av_right >= 3", *o.corpus("unspaced"), *_AV))
def av_left_right(spark: SparkSession, root: str) -> DataFrame:
    sides = [w.variety_of(spark, root, side=s).agg(F.lit(s).alias("side"), F.count("*").alias("n"), F.sum("av").alias("total")) for s in ("left", "right")]
    return reduce(DataFrame.unionByName, sides)


@query()
def av_approx(spark: SparkSession, root: str) -> DataFrame:
    return baselines.accessor_variety(w.segments_of(spark, root), approx=True)


@query(o.query("SELECT surface, CAST(sum(mult) AS BIGINT) AS freq FROM runs GROUP BY surface HAVING sum(mult) >= 2", *o.corpus("unspaced"), o.ngrams("segments", 4, "runs", 2)))
def ngram_frequency(spark: SparkSession, root: str) -> DataFrame:
    return baselines.ngram_frequency(w.segments_of(spark, root), 4)


@query(o.query("SELECT array_to_string(units, '') AS surface, len(units) AS size, CAST(sum(mult) AS BIGINT) AS freq FROM segments GROUP BY ALL", *o.corpus("unspaced")))
def segment_frequency(spark: SparkSession, root: str) -> DataFrame:
    return baselines.segment_frequency(w.segments_of(spark, root)).withColumn("size", F.col("size").cast("long"))


@query(o.query("SELECT step, x, y, luc, assoc, floor(score * 1e6 + 0.50037) / 1e6 AS score FROM made", *o.corpus("unspaced"), *o.rounds(1, comparison="pmi")))
def bigram_mi(spark: SparkSession, root: str) -> DataFrame:
    return baselines.bigram_mi(w.segments_of(spark, root)).withColumn("score", shown("score"))


_VERSUS = [*_PROJ, *_AV, "cut AS (SELECT * FROM proj WHERE nb >= 3 AND n_graphies <= 7)", "av_proj AS (SELECT * FROM av WHERE surface IN (SELECT surface FROM proj_runs WHERE size <= 7))"]


@query(o.query(
    """SELECT count(*) FILTER (a AND b) AS common, count(*) FILTER (a AND NOT b) AS only_a, count(*) FILTER (b AND NOT a) AS only_b FROM
  (SELECT surface IN (SELECT luc FROM cut) AS a, surface IN (SELECT surface FROM av_proj) AS b FROM gold)""", *_VERSUS))
def method_overlap(spark: SparkSession, root: str) -> DataFrame:
    return metrics.overlap(baselines.comparable(w.projected(spark, root)), w.variety_projected(spark, root), gold.deep(w.gold_nodes(spark, root)))


@query(o.query(
    """SELECT 'both' AS part, count(*) AS n FROM (SELECT luc FROM cut INTERSECT SELECT surface FROM av_proj) UNION ALL SELECT 'extraction', count(*) FROM (SELECT luc FROM cut EXCEPT SELECT surface FROM av_proj)
UNION ALL SELECT 'variety', count(*) FROM (SELECT surface FROM av_proj EXCEPT SELECT luc FROM cut)""", *_VERSUS))
def setops_methods(spark: SparkSession, root: str) -> DataFrame:
    a, b = baselines.comparable(w.projected(spark, root)).select("luc"), w.variety_projected(spark, root).select("luc")
    parts = {"both": a.intersect(b), "extraction": a.subtract(b), "variety": b.subtract(a)}
    return reduce(DataFrame.unionByName, [d.agg(F.lit(k).alias("part"), F.count("*").alias("n")) for k, d in parts.items()])


@query(o.query(
    """SELECT 'extraction' AS method, (SELECT count(*) FROM cand WHERE nb >= 3 AND n_graphies <= 7) AS lucs, count(*) AS projected, round(avg((luc IN (SELECT surface FROM gold))::INT), 6) AS precision,
  round(count(*) FILTER (luc IN (SELECT surface FROM gold)) / (SELECT count(*) FROM gold), 6) AS recall FROM cut
UNION ALL SELECT 'variety', (SELECT count(*) FROM av), count(*), round(avg((surface IN (SELECT surface FROM gold))::INT), 6), round(count(*) FILTER (surface IN (SELECT surface FROM gold)) / (SELECT count(*) FROM gold), 6) FROM av_proj
UNION ALL SELECT 'variety at equal size', (SELECT count(*) FROM av), count(*), round(avg((surface IN (SELECT surface FROM gold))::INT), 6), round(count(*) FILTER (surface IN (SELECT surface FROM gold)) / (SELECT count(*) FROM gold), 6)
  FROM (SELECT * FROM av_proj ORDER BY av DESC, freq DESC, surface LIMIT (SELECT count(*) FROM cut))""", *_VERSUS))
def versus_variety(spark: SparkSession, root: str) -> DataFrame:
    """Both methods over the same segments: list sizes, precision and recall, and variety's at the other's size."""
    deep = gold.deep(w.gold_nodes(spark, root))
    size = F.count("*")
    mine, theirs = baselines.comparable(w.projected(spark, root)), w.variety_projected(spark, root)
    n = mine.count()
    head = theirs.orderBy(*baselines.rank_order("luc")).limit(n)
    made = {"extraction": (baselines.comparable(w.candidates(spark, root)), mine), "variety": (w.variety(spark, root), theirs), "variety at equal size": (w.variety(spark, root), head)}

    def row(name: str, whole: DataFrame, own: DataFrame) -> DataFrame:
        p = metrics.precision(metrics.labelled(own.select("luc"), deep)).select(F.col("submitted").alias("projected"), "precision")
        return whole.agg(F.lit(name).alias("method"), size.alias("lucs")).crossJoin(p).crossJoin(metrics.recall(own, deep).select("recall"))  # one row each

    return reduce(DataFrame.unionByName, [row(k, *v) for k, v in made.items()])


def _grid_sql(profile: str, sel: str, cmp: str, n: int) -> str:
    found = lambda level: f"round(count(*) FILTER (luc IN (SELECT surface FROM {level})) / (SELECT count(*) FROM {level}), 6) AS {level}_recall"
    return o.query(
        f"""SELECT '{profile}' AS profile, '{sel}' AS selection, '{cmp}' AS comparison, CAST({n} AS BIGINT) AS rounds, review, (SELECT count(*) FROM cand) AS lucs, (SELECT count(*) FROM judged) AS projected,
  (SELECT count(*) FROM judged WHERE skip AND NOT hit) AS ignored, (SELECT count(*) FROM judged WHERE hit) AS removed, round(avg(valid::INT), 6) AS precision,
  {found('deep')}, {found('shallow')} FROM seen GROUP BY review""",
        *_judged(profile, sel, cmp, n))


_PAIRS = [(s, c) for s in ("pmi", "ps") for c in ("ll", "pmi3")]


def _union(profile: str, n: int) -> str:
    return "\nUNION ALL\n".join(f"SELECT * FROM ({_grid_sql(profile, *p, n)})" for p in _PAIRS)


def _grid(spark: SparkSession, root: str, profile: str, n: int) -> DataFrame:
    """All pairs' rows. All lists are reviewed at once, and each is read once for both of its rows; the gold's levels and the common words are flags of its units."""
    runs = [Settings(*p, max_rounds=n) for p in _PAIRS]
    flags = [d.select(F.col("surface").alias("luc"), F.lit(True).alias(level)) for level, d in _levels(spark, root, profile).items()]
    levels = once(spark, ("levels", root, profile), lambda: flags[0].join(flags[1], "luc", "full_outer"))
    gold_size = levels.agg(F.count("deep").alias("n_deep"), F.count("shallow").alias("n_shallow"))
    words = w.common_words(spark, root).select(F.col("word").alias("luc"), F.lit(True).alias("common")).distinct()
    pair = lambda s: [F.lit(s.selection).alias("selection"), F.lit(s.comparison).alias("comparison")]
    sizes = [w.planted_candidates(spark, root, profile, s).agg(*pair(s), F.count("*").alias("lucs")) for s in runs]
    lists = w.planted_reviewed(spark, root, profile, *runs).select("selection", "comparison", "luc", "status", "valid")
    flagged = lists.join(levels, "luc", "left").join(words, "luc", "left")
    is_ = lambda c: F.col("status") == c
    shown_to = {True: is_("submitted"), False: F.col("common").isNull()}
    got = [F.count("*").alias("projected"), F.count_if(is_("ignored")).alias("ignored"), F.count_if(is_("removed")).alias("removed")]
    for on, asked in shown_to.items():
        got.append(F.round(F.avg(F.when(asked, F.col("valid").cast("double"))), 6).alias(f"precision_{on}"))
        got += [F.count(F.when(asked, F.col(level))).alias(f"{level}_{on}") for level in ("deep", "shallow")]
    pairs = ["selection", "comparison"]
    whole = reduce(DataFrame.unionByName, sizes).join(flagged.groupBy(*pairs).agg(*got), pairs, "left").fillna(0, ["projected", "ignored", "removed"]).crossJoin(gold_size)  # one row
    recall = lambda on, level: F.round(F.try_divide(F.coalesce(f"{level}_{on}", F.lit(0)), f"n_{level}"), 6).alias(f"{level}_recall")
    fixed = [F.lit(profile).alias("profile"), *pairs, F.lit(n).cast("long").alias("rounds")]
    rows = [whole.select(*fixed, F.lit(on).alias("review"), "lucs", "projected", "ignored", "removed", F.col(f"precision_{on}").alias("precision"), recall(on, "deep"), recall(on, "shallow")) for on in shown_to]
    return once(spark, ("grid", root, profile, n), lambda: rows[0].unionByName(rows[1]))


def _measure_grid(profile: str, n: int, name: str) -> None:
    @query(_union(profile, n), name)
    def run(spark: SparkSession, root: str) -> DataFrame:
        return _grid(spark, root, profile, n)


_measure_grid("unspaced", 3, "measure_grid")
_measure_grid("unspaced", 4, "measure_grid_four_rounds")
_measure_grid("spaced", 3, "measure_grid_spaced")


@query(f"SELECT review, round(max(precision) - min(precision), 6) AS spread_precision, round(max(deep_recall) - min(deep_recall), 6) AS spread_deep_recall, round(max(shallow_recall) - min(shallow_recall), 6) AS spread_shallow_recall FROM ({_union('unspaced', 3)}) GROUP BY review")
def measure_spread(spark: SparkSession, root: str) -> DataFrame:
    grid = _grid(spark, root, "unspaced", 3)
    return reduce(DataFrame.unionByName, [metrics.spread(grid.filter(F.col("review") == on), "precision", "deep_recall", "shallow_recall").select(F.lit(on).alias("review"), "*") for on in (True, False)])


_LISTS = f"""SELECT 'extraction' AS method, row_number() OVER (ORDER BY rank) AS place, sum((luc IN (SELECT surface FROM gold))::INT) OVER (ORDER BY rank) AS so_far FROM cut
  UNION ALL SELECT 'frequency', row_number() OVER (ORDER BY nb DESC, luc), sum((luc IN (SELECT surface FROM gold))::INT) OVER (ORDER BY nb DESC, luc) FROM cut
  UNION ALL SELECT 'variety', row_number() OVER (ORDER BY av DESC, freq DESC, surface), sum((surface IN (SELECT surface FROM gold))::INT) OVER (ORDER BY av DESC, freq DESC, surface) FROM av_proj"""


@query(o.query(f"SELECT method, place AS at_rank, round(so_far / place, 6) AS precision, round(so_far / (SELECT count(*) FROM gold), 6) AS recall FROM ({_LISTS}) WHERE place IN ({', '.join(map(str, _RANKS))})", *_VERSUS))
def precision_at_rank_methods(spark: SparkSession, root: str) -> DataFrame:
    """Both methods' lists, and the extraction's by frequency, along their ranks."""
    deep = gold.deep(w.gold_nodes(spark, root))
    mine, theirs = (metrics.labelled(d, deep) for d in (baselines.comparable(w.projected(spark, root)), w.variety_projected(spark, root)))
    lists = {"extraction": (mine, _BY_RANK), "frequency": (mine, [F.col("nb").desc(), F.col("luc")]), "variety": (theirs, baselines.rank_order("luc"))}
    return reduce(DataFrame.unionByName, [metrics.precision_at(d, _RANKS, by, deep).select(F.lit(k).alias("method"), "at_rank", "precision", "recall") for k, (d, by) in lists.items()])


_ABLATIONS = {"full": {}, "no context": {"context": False}, "no likelihood test": {"threshold": None}, "one round": {"max_rounds": 1}}


def _ablation_sql(name: str, kw: dict) -> str:
    n = kw.get("max_rounds", 3)
    rest = {k: v for k, v in kw.items() if k != "max_rounds"}
    valid = "luc IN (SELECT surface FROM gold)"
    return o.query(
        f"""SELECT '{name}' AS variant, (SELECT count(*) FROM cand WHERE nb >= 3 AND n_graphies <= 7) AS lucs, count(*) AS projected, round(avg(({valid})::INT), 6) AS precision,
  round(count(*) FILTER ({valid}) / (SELECT count(*) FROM gold), 6) AS recall, round(2 * avg(({valid})::INT) * (count(*) FILTER ({valid}) / (SELECT count(*) FROM gold)) / (avg(({valid})::INT) + count(*) FILTER ({valid}) / (SELECT count(*) FROM gold)), 6) AS f1
  FROM proj WHERE nb >= 3 AND n_graphies <= 7""",
        *o.corpus("unspaced"), *o.rounds(n, **rest), *o.candidates(), *o.sample(), *o.projected(8, "ranked"))


@query("\nUNION ALL\n".join(f"SELECT * FROM ({_ablation_sql(*x)})" for x in _ABLATIONS.items()))
def ablation_scores(spark: SparkSession, root: str) -> DataFrame:
    """What each of the three mechanisms adds to precision and recall, over comparable lists without a review."""
    deep, rows = gold.deep(w.gold_nodes(spark, root)), []
    for name, kw in _ABLATIONS.items():
        whole = baselines.comparable(w.candidates(spark, root, s=Settings(**kw)))
        own = gold.project(whole, w.sample_segments(spark, root), _MOST).select("luc")
        valid = metrics.labelled(own, deep)
        both = valid.agg(F.count("*").alias("projected"), F.avg(F.col("valid").cast("double")).alias("p")).crossJoin(metrics.recall(own, deep).select((F.col("found") / F.col("gold")).alias("r")))
        size = whole.agg(F.lit(name).alias("variant"), F.count("*").alias("lucs"))
        scored = size.crossJoin(both)  # one row each
        rows.append(scored.select("variant", "lucs", "projected", F.round("p", 6).alias("precision"), F.round("r", 6).alias("recall"), F.round(metrics.f1(F.col("p"), F.col("r")), 6).alias("f1")))
    return reduce(DataFrame.unionByName, rows)


@query(o.query(
    """SELECT (SELECT count(*) FROM cand) AS lucs, (SELECT count(*) FROM proj) AS projected, count(*) FILTER (status = 'removed') AS removed, count(*) FILTER (status = 'ignored') AS ignored,
  count(*) FILTER (status = 'submitted' AND valid) AS valid, count(*) FILTER (status = 'submitted' AND NOT valid) AS invalid, (SELECT max(n_graphies) FROM cand) AS longest, (SELECT min(nb) FROM cand) AS rarest FROM reviewed""", *_reviewed()))
def run_report(spark: SparkSession, root: str) -> DataFrame:
    own, whole = w.reviewed(spark, root), w.candidates(spark, root)
    count = lambda c, name: F.count(F.when(c, 1)).alias(name)
    status = F.col("status")
    kept = own.agg(
        F.count("*").alias("projected"), count(status == "removed", "removed"), count(status == "ignored", "ignored"), count((status == "submitted") & F.col("valid"), "valid"), count((status == "submitted") & ~F.col("valid"), "invalid")
    )
    size = whole.agg(F.count("*").alias("lucs"), F.max("n_graphies").cast("long").alias("longest"), F.min("nb").alias("rarest"))
    return size.crossJoin(kept)  # one row each


@query(o.query(
    """SELECT luc, rank, nb, n_graphies, kind FROM (SELECT *, 'longest' AS kind FROM (SELECT luc, rank, nb, n_graphies FROM proj ORDER BY n_graphies DESC, rank LIMIT 10)
  UNION ALL SELECT *, 'rarest' FROM (SELECT luc, rank, nb, n_graphies FROM proj ORDER BY nb, rank LIMIT 10) UNION ALL SELECT *, 'first' FROM (SELECT luc, rank, nb, n_graphies FROM proj ORDER BY rank LIMIT 10))""", *_PROJ))
def sample_list(spark: SparkSession, root: str) -> DataFrame:
    own = w.projected(spark, root).select("luc", "rank", "nb", F.col("n_graphies").cast("long").alias("n_graphies"))
    orders = {"longest": [F.col("n_graphies").desc(), F.col("rank")], "rarest": [F.col("nb"), F.col("rank")], "first": [F.col("rank")]}
    return reduce(DataFrame.unionByName, [own.orderBy(*by).limit(10).withColumn("kind", F.lit(k)) for k, by in orders.items()])


@query("""WITH own AS (SELECT quality AS a, toxic AS b FROM labels WHERE quality IS NOT NULL AND toxic IS NOT NULL), s AS (SELECT count(*) AS n, avg((a = b)::INT) AS same, avg(a) AS pa, avg(b) AS pb FROM own)
SELECT n, round(same, 6) AS observed, round(pa * pb + (1 - pa) * (1 - pb), 6) AS chance, round((same - (pa * pb + (1 - pa) * (1 - pb))) / (1 - (pa * pb + (1 - pa) * (1 - pb))), 6) AS kappa FROM s""")
def annotator_agreement(spark: SparkSession, root: str) -> DataFrame:
    """Kappa of two columns of labels, standing for two annotators."""
    return metrics.agreement(readers.table(spark, root, "labels").filter("quality is not null and toxic is not null"), "quality", "toxic")


@query(o.query(
    "SELECT lang, source, count(*) AS fields, count(DISTINCT text) AS texts FROM fields_raw GROUP BY GROUPING SETS ((lang, source), (lang), ())", o.fields("de", dedup=False)))
def corpus_slices(spark: SparkSession, root: str) -> DataFrame:
    own = readers.documents(spark, root, "de")
    own.createOrReplaceTempView("lexassoc_fields")
    return spark.sql("SELECT lang, source, count(*) AS fields, count(DISTINCT text) AS texts FROM lexassoc_fields GROUP BY GROUPING SETS ((lang, source), (lang), ())")


@query("SELECT count(*) FILTER (source IN ('src0', 'src1', 'src2', 'src3')) AS reference, count(*) FILTER (NOT coalesce(source IN ('src0', 'src1', 'src2', 'src3'), false)) AS evaluation FROM documents")
def split_corpus(spark: SparkSession, root: str) -> DataFrame:
    ref, ev = prepare.split_corpus(readers.table(spark, root, "documents").select("source"), prepare.reference_sources())
    return ref.agg(F.count("*").alias("reference")).crossJoin(ev.agg(F.count("*").alias("evaluation")))  # one row each
