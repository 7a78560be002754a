"""Queries around the methods: markup, symbols, joins, SQL surface, sinks, tagging, streams."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexassoc.functions import udfs
from lexassoc.functions.measures import shown
from lexassoc.operators import baselines, coded, counts, extract, organise, prepare, segments, tagger
from lexassoc.operators.extract import Settings
from lexassoc.plans import oracle as o
from lexassoc.plans import workloads as w
from lexassoc.plans.registry import query
from lexassoc.sources import markup, readers
from lexassoc.staging import new_folder, once, staged
from lexassoc.streaming import ingest


#: Whole entities that the given pages have, and their signs; & comes last, so nothing is decoded twice.
#: The parser knows all entities, and those that a cut-off page leaves open, which this SQL doesn't.
ENTITIES = (("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&"))
_DECODED = reduce(lambda text, e: f"replace({text}, '{e[0]}', '{e[1]}')", ENTITIES, "parts[i + 1]")

#: The parser's fields by patterns: hidden elements and other tags end a field, inline tags and comments don't.
_PARSED = f"""cut AS (SELECT page_id AS doc_id, string_split(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style|noscript|template)[^>]*>.*?</(script|style|noscript|template)>', chr(1), 'g'),
  '(?is)<!--.*?-->|</?(a|b|i|em|strong|span|u|small|sub|sup|code|mark)(\\s[^>]*)?>', '', 'g'), '<[^>]*>', chr(1), 'g'), chr(1)) AS parts FROM pages),
cells AS (SELECT doc_id, i, trim(regexp_replace({_DECODED}, '\\s+', ' ', 'g')) AS text FROM cut, unnest(range(len(parts))) AS t(i)),
parsed AS (SELECT doc_id, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS INTEGER) AS field_no, CAST(NULL AS VARCHAR) AS lang, 'pages' AS source, text FROM cells WHERE text <> '')"""


@query(f"WITH {_PARSED} SELECT * FROM parsed")
def html_fields(spark: SparkSession, root: str) -> DataFrame:
    return markup.html_fields(readers.table(spark, root, "pages"))


@query(f"WITH {_PARSED} SELECT * FROM parsed QUALIFY row_number() OVER (PARTITION BY text ORDER BY doc_id, field_no) = 1")
def html_fields_dedup(spark: SparkSession, root: str) -> DataFrame:
    """Menus and buttons that pages repeat are kept once."""
    return prepare.drop_repeated_fields(markup.html_fields(readers.table(spark, root, "pages")))


_SQL_FIELDS = """page_fields AS (SELECT page_id AS doc_id, i AS field_no, trim(regexp_replace(replace(replace(replace(replace(replace(parts[i + 1], '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&amp;', '&'), '\\s+', ' ', 'g')) AS text
  FROM (SELECT page_id, string_split(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->', ' ', 'g'), '<[^>]*>', chr(10), 'g'), chr(10)) AS parts FROM pages) p, unnest(range(len(parts))) AS t(i))"""


@query(f"WITH {_SQL_FIELDS} SELECT text, count(*) AS n, min(doc_id) AS first FROM page_fields WHERE text <> '' GROUP BY text")
def html_fields_sql(spark: SparkSession, root: str) -> DataFrame:
    """Fields of pages with built-in functions only, and how often each is repeated."""
    return markup.html_fields_sql(readers.table(spark, root, "pages")).groupBy("text").agg(F.count("*").alias("n"), F.min("doc_id").alias("first"))


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path FROM pages")
def page_url_parts(spark: SparkSession, root: str) -> DataFrame:
    return markup.url_parts(readers.table(spark, root, "pages"))


_BRANDS = """brands AS (SELECT l_orderkey, list(p_brand ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS units FROM lineitem JOIN part ON p_partkey = l_partkey GROUP BY l_orderkey)"""


def _brands(spark: SparkSession, root: str) -> DataFrame:
    """Brands of an order's lines in their order; an order has a handful of lines."""
    lines = readers.table(spark, root, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice")
    joined = lines.join(readers.table(spark, root, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    row = F.struct("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "p_brand")
    return joined.groupBy("l_orderkey").agg(F.sort_array(F.collect_list(row)).alias("r")).select("l_orderkey", F.transform("r", lambda x: x["p_brand"]).alias("units"))


@query(f"WITH {_BRANDS} SELECT len(units) AS size, count(*) AS orders, count(DISTINCT units) AS kinds FROM brands GROUP BY len(units)")
def brand_sequences(spark: SparkSession, root: str) -> DataFrame:
    return _brands(spark, root).groupBy(F.size("units").cast("long").alias("size")).agg(F.count("*").alias("orders"), F.count_distinct("units").alias("kinds"))


@query(f"""WITH {_BRANDS},
pairs AS (SELECT r_name AS region, c_mktsegment AS segment, units[i] AS x, units[i + 1] AS y FROM brands b JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey
  JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey, unnest(range(1, len(units))) AS t(i))
SELECT region, segment, x, y, count(*) AS fxy FROM pairs GROUP BY CUBE (region, segment), x, y HAVING count(*) >= 3""")
def brand_couples_by_region(spark: SparkSession, root: str) -> DataFrame:
    """Couples of brands by region and market segment, with all subtotals."""
    t = lambda name: readers.table(spark, root, name)
    place = t("customer").join(t("nation"), F.col("n_nationkey") == F.col("c_nationkey")).join(t("region"), F.col("r_regionkey") == F.col("n_regionkey"))
    orders = t("orders").select("o_orderkey", "o_custkey").join(place.select("c_custkey", F.col("c_mktsegment").alias("segment"), F.col("r_name").alias("region")), F.col("o_custkey") == F.col("c_custkey"))
    pair = F.zip_with(F.slice("units", F.lit(1), F.size("units") - 1), F.slice("units", F.lit(2), F.size("units") - 1), lambda x, y: F.struct(x.alias("x"), y.alias("y")))
    rows = _brands(spark, root).filter(F.size("units") > 1).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select("region", "segment", F.explode(pair).alias("c")).select("region", "segment", "c.x", "c.y")
    rows.createOrReplaceTempView("lexassoc_brand_couples")
    return spark.sql("SELECT region, segment, x, y, count(*) AS fxy FROM lexassoc_brand_couples GROUP BY CUBE (region, segment), x, y HAVING count(*) >= 3")


@query("""WITH sold AS (SELECT n_name AS nation, l_orderkey, list(p_brand ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS units FROM lineitem JOIN part ON p_partkey = l_partkey
  JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey GROUP BY n_name, l_orderkey)
SELECT nation, units[i] AS x, units[i + 1] AS y, count(*) AS fxy FROM sold, unnest(range(1, len(units))) AS t(i) GROUP BY ALL""")
def brand_couples_by_supplier(spark: SparkSession, root: str) -> DataFrame:
    """Couples of brands among the lines of an order that suppliers of one nation deliver."""
    t = lambda name: readers.table(spark, root, name)
    place = t("supplier").join(t("nation"), F.col("n_nationkey") == F.col("s_nationkey")).select("s_suppkey", F.col("n_name").alias("nation"))
    lines = t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice").join(t("part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    row = F.struct("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "p_brand")
    sold = lines.join(place, F.col("s_suppkey") == F.col("l_suppkey")).groupBy("nation", "l_orderkey").agg(F.sort_array(F.collect_list(row)).alias("r"))
    units = F.transform("r", lambda x: x["p_brand"])
    pair = F.zip_with(F.slice("units", F.lit(1), F.size("units") - 1), F.slice("units", F.lit(2), F.size("units") - 1), lambda x, y: F.struct(x.alias("x"), y.alias("y")))
    rows = sold.select("nation", units.alias("units")).filter(F.size("units") > 1).select("nation", F.explode(pair).alias("c"))
    return rows.groupBy("nation", F.col("c.x").alias("x"), F.col("c.y").alias("y")).agg(F.count("*").alias("fxy"))


@query(o.query(f"SELECT x, y, fxy, {o.shown('cmp')} AS pmi FROM scored1",
    "segments AS (SELECT string_split(p_name, ' ') AS units, count(*) AS mult FROM part GROUP BY 1)", o.tokens(), o.statistics(1, "t0"), o.scores(1, comparison="pmi", threshold=None, hapax=False)))
def part_name_control(spark: SparkSession, root: str) -> DataFrame:
    """Negative control: words of part names are independent, so PMI is near 0."""
    seg = readers.table(spark, root, "part").groupBy(F.split("p_name", " ").alias("units")).agg(F.count("*").alias("mult"))
    near = counts.neighbours(counts.tokens(seg))
    s = extract.selection.scored(counts.statistics(near), "pmi", "pmi", None, False)
    return s.select("x", "y", "fxy", shown("cmp").alias("pmi"))


_GAP = 12 * 3600
_SESSIONS = f"""marked AS (SELECT *, CASE WHEN ts - lag(ts) OVER w >= INTERVAL {_GAP} SECOND THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
numbered AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nth FROM marked),
sess AS (SELECT user_id, nth, min(ts) AS begin, list(event_type ORDER BY ts, event_id) AS units FROM numbered GROUP BY user_id, nth)"""


def _sessions(spark: SparkSession, root: str) -> DataFrame:
    grouped = readers.table(spark, root, "events").groupBy(F.session_window("ts", "12 hours").alias("s"), "user_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e"))
    return grouped.select("user_id", F.col("s.start").alias("begin"), F.transform("e", lambda x: x["event_type"]).alias("units"))


@query(f"WITH {_SESSIONS} SELECT user_id, len(units) AS size, count(*) AS n FROM sess GROUP BY ALL")
def session_sequences(spark: SparkSession, root: str) -> DataFrame:
    return _sessions(spark, root).groupBy("user_id", F.size("units").cast("long").alias("size")).agg(F.count("*").alias("n"))


@query(f"WITH {_SESSIONS} SELECT units[i] AS x, units[i + 1] AS y, count(*) AS fxy FROM sess, unnest(range(1, len(units))) AS t(i) GROUP BY ALL")
def session_couples(spark: SparkSession, root: str) -> DataFrame:
    own = _sessions(spark, root).withColumn("mult", F.lit(1).cast("long"))
    return counts.couples_of_arrays(own).groupBy("x", "y").agg(F.sum("mult").alias("fxy"))


@query("""WITH v AS (SELECT * FROM (VALUES (1, TIMESTAMP '2024-01-01 00:00:00'), (2, TIMESTAMP '2024-01-08 00:00:00'), (3, TIMESTAMP '2024-01-15 00:00:00')) AS t(version, since))
SELECT event_type, version, count(*) AS n FROM (SELECT e.event_type, (SELECT max(version) FROM v WHERE v.since <= e.ts) AS version FROM events e) GROUP BY ALL""")
def asof_lexicon_events(spark: SparkSession, root: str) -> DataFrame:
    """The lexicon version in force at each event: ranges of a short, sorted list, looked up by a range condition."""
    versions = spark.sql("SELECT * FROM VALUES (1, TIMESTAMP '2024-01-01 00:00:00'), (2, TIMESTAMP '2024-01-08 00:00:00'), (3, TIMESTAMP '2024-01-15 00:00:00') AS t(version, since)")
    spans = versions.withColumn("until", F.lead("since").over(Window.orderBy("since")))
    e = readers.table(spark, root, "events").select("event_type", "ts")
    inside = (e["ts"] >= spans["since"]) & (spans["until"].isNull() | (e["ts"] < spans["until"]))
    return e.join(F.broadcast(spans), inside, "left").groupBy("event_type", "version").agg(F.count("*").alias("n"))  # three rows


@query("SELECT event_type, CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY ALL")
def events_props(spark: SparkSession, root: str) -> DataFrame:
    return readers.table(spark, root, "events").groupBy("event_type", F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def events_windows(spark: SparkSession, root: str) -> DataFrame:
    day = F.window("ts", "1 day")
    grouped = readers.table(spark, root, "events").groupBy(day.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return grouped.select(F.col("w.start").alias("day"), "event_type", "n", "total")


@query("SELECT item_id, length(text) AS letters FROM benchmark b WHERE NOT EXISTS (SELECT 1 FROM documents d WHERE d.text = b.text)")
def exists_dictionary(spark: SparkSession, root: str) -> DataFrame:
    """Benchmark items that are no whole document, by a correlated subquery."""
    readers.table(spark, root, "benchmark").createOrReplaceTempView("lexassoc_benchmark")
    readers.table(spark, root, "documents").createOrReplaceTempView("lexassoc_documents")
    return spark.sql("SELECT item_id, CAST(length(text) AS BIGINT) AS letters FROM lexassoc_benchmark b WHERE NOT EXISTS (SELECT 1 FROM lexassoc_documents d WHERE d.text = b.text)")


@query("""WITH r AS (SELECT item_id, list_filter(string_split(lower(text), ' '), lambda w: w <> '') AS words FROM benchmark)
SELECT surface, count(*) AS n FROM (SELECT array_to_string(words[i:i + k - 1], '') AS surface FROM (SELECT words, i, unnest(range(1, least(3, len(words) - i + 1) + 1)) AS k FROM r, unnest(range(1, len(words) + 1)) AS t(i))) GROUP BY surface""")
def udtf_ngrams(spark: SparkSession, root: str) -> DataFrame:
    """Runs of words through the table function, joined laterally."""
    udfs.install(spark)
    words = F.filter(F.split(F.lower("text"), " "), lambda x: x != "")
    readers.table(spark, root, "benchmark").select("item_id", words.alias("words")).createOrReplaceTempView("lexassoc_items")
    return spark.sql("SELECT surface, count(*) AS n FROM lexassoc_items, LATERAL ngrams(words, 3) GROUP BY surface")


@query(o.query('SELECT luc, "left", "right", nb, first AS first_step FROM cand', *o.corpus("unspaced"), *o.rounds(3), *o.candidates()))
def sink_roundtrip(spark: SparkSession, root: str) -> DataFrame:
    """The list written by round as JSON and read back with its schema."""
    path = new_folder(spark, "sink")
    readers.write_candidates(w.candidates(spark, root).select("luc", "left", "right", "nb", "first_step"), path, "json")
    return spark.read.schema("luc string, left string, right string, nb bigint, first_step int").json(path)


@query("SELECT role, count(*) AS fields, count(DISTINCT text) AS texts FROM (SELECT role, unnest(string_split(text, chr(10))) AS text FROM conversations) WHERE trim(text) <> '' GROUP BY role")
def conversation_corpus(spark: SparkSession, root: str) -> DataFrame:
    return readers.conversations(spark, root).groupBy(F.col("source").alias("role")).agg(F.count("*").alias("fields"), F.count_distinct("text").alias("texts"))


@query("SELECT label, count(*) AS n, CAST(sum(len(embedding)) AS BIGINT) AS numbers FROM embeddings GROUP BY label")
def embeddings_scan(spark: SparkSession, root: str) -> DataFrame:
    return readers.table(spark, root, "embeddings").groupBy("label").agg(F.count("*").alias("n"), F.sum(F.size("embedding")).alias("numbers"))


@query("SELECT quality, toxic, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS letters FROM documents JOIN labels USING (doc_id) GROUP BY ROLLUP (quality, toxic)")
def label_slices(spark: SparkSession, root: str) -> DataFrame:
    docs = readers.table(spark, root, "documents").select("doc_id", "n_chars")
    return docs.join(readers.table(spark, root, "labels"), "doc_id").rollup("quality", "toxic").agg(F.count("*").alias("n"), F.sum("n_chars").alias("letters"))


@query(o.query("SELECT x, y, sum(change) AS change FROM (SELECT x, y, fxy AS change FROM pairs2 UNION ALL SELECT x, y, -fxy FROM pairs1) GROUP BY x, y HAVING sum(change) <> 0", *o.corpus("spaced"), *o.rounds(2)).replace("sum(change) AS change FROM", "CAST(sum(change) AS BIGINT) AS change FROM"))
def couple_delta(spark: SparkSession, root: str) -> DataFrame:
    """How a round changes the couple counts, from the states before and after it."""
    seg = w.segments_of(spark, root, "spaced")
    tok = staged(counts.neighbours(counts.tokens(seg)), "delta")
    after = extract.selection.fuse(extract.one_round(tok, Settings()))
    rows = lambda t: t.filter("nxt is not null").select(F.col("unit").alias("x"), F.col("nxt").alias("y"), "mult")
    return counts.delta(rows(tok), rows(counts.neighbours(after)))


def _stability(lang: str) -> str:
    return o.query(f"SELECT '{lang}' AS lang, count(*) AS lucs, CAST(sum(nb) AS BIGINT) AS fusions, max(n_graphies) AS longest FROM cand", *o.corpus("unspaced", lang), *o.rounds(3), *o.candidates())


@query("\nUNION ALL\n".join(f"SELECT * FROM ({_stability(x)})" for x in ("de", "es", "fr")))
def stability_by_language(spark: SparkSession, root: str) -> DataFrame:
    """The same run over three more corpora."""
    def row(lang: str) -> DataFrame:
        return w.candidates(spark, root, lang=lang).agg(F.lit(lang).alias("lang"), F.count("*").alias("lucs"), F.sum("nb").alias("fusions"), F.max("n_graphies").cast("long").alias("longest"))

    return reduce(DataFrame.unionByName, [row(x) for x in ("de", "es", "fr")])


_SOURCES = ("src4", "src5", "src6")


def _source_sql(name: str) -> str:
    return o.query(
        f"SELECT '{name}' AS source, count(*) AS lucs, CAST(coalesce(sum(nb), 0) AS BIGINT) AS fusions, CAST(coalesce(max(n_graphies), 0) AS BIGINT) AS longest FROM cand",
        o.fields("en", where=f"source = '{name}'"), o.pieces("fields"), o.units("unspaced"), o.segments("unspaced"), *o.rounds(3), *o.candidates())


def _run_size(made: DataFrame, **names: str) -> DataFrame:
    size = organise.derivations(made).agg(F.count("*").alias("lucs"), F.coalesce(F.sum("nb"), F.lit(0)).alias("fusions"), F.coalesce(F.max("n_graphies"), F.lit(0)).cast("long").alias("longest"))
    return size.select(*[F.lit(v).alias(k) for k, v in names.items()], "*")


@query("\nUNION ALL\n".join(f"SELECT * FROM ({_source_sql(x)})" for x in _SOURCES))
def stability_by_source(spark: SparkSession, root: str) -> DataFrame:
    """The same run over the English documents of single sources."""
    def row(name: str) -> DataFrame:
        own = prepare.drop_repeated_fields(readers.documents(spark, root, "en").filter(F.col("source") == name))
        return _run_size(extract.associations(segments.detect(own, "unspaced")), source=name)

    return reduce(DataFrame.unionByName, [row(x) for x in _SOURCES])


@query(o.query(
    "SELECT step, x, y, luc, assoc, floor(score * 1e6 + 0.50037) / 1e6 AS score FROM made",
    "fields AS (SELECT DISTINCT line AS text FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM conversations) WHERE trim(line) <> '')",
    o.pieces("fields"), o.units("spaced"), o.segments("spaced"), *o.rounds(3)))
def extract_conversations(spark: SparkSession, root: str) -> DataFrame:
    """The run over the second corpus: lines of conversations, as words."""
    own = prepare.drop_repeated_fields(readers.conversations(spark, root))
    return extract.associations(segments.detect(own, "spaced")).withColumn("score", shown("score"))


def _spliced(spark: SparkSession, root: str) -> DataFrame:
    """All English lines, each with a Spanish word put in by a hash of its place; the splice is the truth.

    Lines of any length stay; one without words has no units, and one whose hash meets no Spanish word has no splice.
    """
    en = readers.documents(spark, root, "en").select("doc_id", "field_no", "text").repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "doc_id", "field_no")
    en = en.select("doc_id", "field_no", F.array_remove(F.split(F.lower("text"), r"[^\p{L}]+"), "").alias("words"))
    lists = w.words_of(readers.table(spark, root, "documents").filter("lang = 'es'")).select("word").distinct().filter(F.char_length("word") > 3)
    pool = lists.select(F.pmod(F.xxhash64("word"), F.lit(997)).alias("slot"), "word").groupBy("slot").agg(F.min("word").alias("foreign"))
    mark = F.pmod(F.xxhash64("doc_id", "field_no"), F.lit(997))
    own = en.withColumn("slot", mark).join(F.broadcast(pool), "slot", "left")  # 997 rows at most
    at = F.when(F.col("foreign").isNotNull() & (F.size("words") > 0), F.pmod(F.xxhash64("field_no", "doc_id"), F.greatest(F.size("words"), F.lit(1))).cast("int")).otherwise(-1)
    own = own.select(F.xxhash64("doc_id", "field_no").alias("id"), "words", "foreign", at.alias("at"))
    before = F.array_join(F.slice("words", F.lit(1), F.greatest("at", F.lit(0))), "")
    after = F.array_join(F.slice("words", F.col("at") + 2, F.size("words")), "")
    text = F.when(F.col("at") < 0, F.array_join("words", "")).otherwise(F.concat(before, "foreign", after))
    span = F.when(F.col("at") < 0, -1).otherwise(F.char_length(before)).alias("begin"), F.when(F.col("at") < 0, 0).otherwise(F.char_length("foreign")).alias("size")
    return own.select("id", text.alias("text"), *span)


def _held(data: DataFrame) -> DataFrame:
    """The fold that no tagger learns from, for its figures."""
    return data.filter(F.pmod("id", F.lit(5)) == 0)


def _lines(spark: SparkSession, root: str) -> DataFrame:
    return once(spark, ("spliced", root), lambda: _spliced(spark, root))


def _model(spark: SparkSession, root: str, kind: str) -> tagger.Model:
    """The tagger of all lines but the held-out ones, fitted once."""
    own = _lines(spark, root).filter(F.pmod("id", F.lit(5)) != 0)
    if kind == "rules":  # letters beyond ASCII, of which a script has few
        letters = own.select(F.explode(F.array_distinct(F.split(F.regexp_replace("text", "[\\x00-\\x7E]+", ""), ""))).alias("c")).distinct()
        return tagger.fit(own, kind, rules=frozenset(r["c"] for r in letters.filter("c >= '\u007f'").collect()))

    def make() -> DataFrame:
        m = tagger.fit(own, kind)
        return spark.createDataFrame([(m.emit.tobytes(), m.move.tobytes())], "emit binary, move binary")

    kept = once(spark, ("model", root, kind), make).first()
    return tagger.Model(kind, *(np.frombuffer(x).reshape(-1, 3) for x in kept))


@query()
def tag_transcriptions(spark: SparkSession, root: str) -> DataFrame:
    """All lines as units with tagged spans merged into one unit each."""
    return once(spark, ("tagged", root), lambda: tagger.merged(_lines(spark, root), _model(spark, root, "crf")))


@query()
def tagger_span_prf(spark: SparkSession, root: str) -> DataFrame:
    """Span precision, recall and F1 on held-out lines of the CRF, of the averaged perceptron and of rules: accented letters."""
    data = _held(_lines(spark, root))
    truth = data.filter("begin >= 0").select("id", "begin", (F.col("begin") + F.col("size")).cast("int").alias("finish"))
    rows = [tagger.span_prf(tagger.spans(data, _model(spark, root, k)), truth).withColumn("kind", F.lit(k)) for k in ("crf", "perceptron", "rules")]
    return reduce(DataFrame.unionByName, rows)


@query("SELECT x, y, count(*) AS fxy FROM (SELECT event_type AS x, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS y FROM events) WHERE y IS NOT NULL GROUP BY ALL")
def stream_couples_equals_batch(spark: SparkSession, root: str) -> DataFrame:
    """Couples of each user's symbols from a stateful stream."""
    events = spark.readStream.schema("event_id bigint, ts timestamp, user_id bigint, event_type string").parquet(f"{root}/events.parquet*")
    return ingest.drained(ingest.running_couples(events), "couples").groupBy("x", "y").agg(F.count("*").alias("fxy"))


@query("SELECT * FROM (SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2) WHERE day + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR")
def stream_windows(spark: SparkSession, root: str) -> DataFrame:
    """Daily counts of a stream; days that the watermark hasn't closed are still held back."""
    events = spark.readStream.schema("event_id bigint, ts timestamp, user_id bigint, event_type string").parquet(f"{root}/events.parquet*")
    return ingest.drained(ingest.windowed_symbols(events, "1 day"), "windows").select(F.col("w.start").alias("day"), "event_type", "n")


@query(f"""WITH {_SESSIONS.replace("min(ts) AS begin", "min(ts) AS begin, max(ts) AS last")}
SELECT user_id, begin, units FROM sess WHERE date_trunc('millisecond', last + INTERVAL {_GAP} SECOND) <= date_trunc('millisecond', (SELECT max(ts) FROM events) - INTERVAL 1 DAY)""")
def stream_sessions(spark: SparkSession, root: str) -> DataFrame:
    """Sessions of a stream that the watermark has closed."""
    events = spark.readStream.schema("event_id bigint, ts timestamp, user_id bigint, event_type string").parquet(f"{root}/events.parquet*")
    return ingest.drained(ingest.sessions(events), "sessions")


@query("SELECT DISTINCT text FROM benchmark")
def stream_dedup_fields(spark: SparkSession, root: str) -> DataFrame:
    """Repeated fields dropped by a stream."""
    items = spark.readStream.schema("item_id bigint, text string").parquet(f"{root}/benchmark.parquet*")
    return ingest.drained(ingest.first_fields(items.withColumn("ts", F.lit("2024-01-01").cast("timestamp"))), "fields").select("text")


_COST = "\nUNION ALL\n".join(
    f"""SELECT CAST({k} AS INTEGER) AS step, (SELECT CAST(sum(mult) AS BIGINT) FROM t{k - 1}) AS tokens, (SELECT count(*) FROM t{k - 1}) AS rows_read, (SELECT count(*) FROM units{k}) AS unit_types,
  (SELECT count(*) FROM scored{k}) AS couple_types, (SELECT count(*) FROM scored{k} WHERE eligible) AS eligible, (SELECT count(*) FROM made{k}) AS fused_types, (SELECT CAST(coalesce(sum(assoc), 0) AS BIGINT) FROM made{k}) AS fusions"""
    for k in (1, 2, 3)
)


@query(o.query(_COST, *o.corpus("unspaced"), *o.rounds(3)))
def cost_report(spark: SparkSession, root: str) -> DataFrame:
    """What a round's cost follows: tokens, distinct rows, types of units and couples, eligible couples, fusions.

    Times and tokens a second are bench.py's."""
    run, s = extract.run(w.segments_of(spark, root)), Settings()

    def row(k: int) -> DataFrame:
        near = run.tokens[k - 1]
        e = extract.eligible_couples(near, s).agg(F.count("*").alias("couple_types"), F.count_if("eligible").alias("eligible"))
        size = near.agg(F.lit(k).alias("step"), F.sum("mult").alias("tokens"), F.count("*").alias("rows_read"), F.count_distinct("unit").alias("unit_types"))
        made = run.associations.filter(F.col("step") == k).agg(F.count("*").alias("fused_types"), F.coalesce(F.sum("assoc"), F.lit(0)).alias("fusions"))
        return size.crossJoin(e).crossJoin(made)  # one row each

    return reduce(DataFrame.unionByName, [row(k) for k in (1, 2, 3)])


@query()
def av_sketch_error(spark: SparkSession, root: str) -> DataFrame:
    """How far the sketched varieties are from the exact ones, by length: runs of either, mean and largest relative error."""
    seg = w.segments_of(spark, root)
    exact, near = baselines.accessor_variety(seg, min_av=1), baselines.accessor_variety(seg, min_av=1, approx=True).select("surface", F.col("av").alias("sketch"))
    error = F.abs(F.col("sketch") - F.col("av")) / F.col("av")
    return exact.join(near, "surface").groupBy(F.char_length("surface").alias("size")).agg(
        F.count("*").alias("runs"), F.count_if((F.col("av") >= 3) != (F.col("sketch") >= 3)).alias("other_side"), F.round(F.avg(error), 6).alias("mean_error"), F.round(F.max(error), 6).alias("largest_error"))


def _files(spark: SparkSession, df: DataFrame, name: str, parts: list) -> str:
    """A folder with one file a part, written one after another, as a stream would find them."""
    path = new_folder(spark, name)
    for part in parts:
        df.filter(part).coalesce(1).write.mode("append").parquet(path)
    return path


_EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string"


@query("SELECT * FROM (SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2) WHERE day + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR")
def stream_late_rows(spark: SparkSession, root: str) -> DataFrame:
    """Daily counts of a stream of three files, the last with rows that all come too late and change nothing."""
    e = readers.table(spark, root, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    half = e.agg(F.timestamp_seconds((F.unix_seconds(F.min("ts")) + F.unix_seconds(F.max("ts"))) / 2)).first()[0]
    first, last = e.agg(F.min("ts"), F.max("ts")).first()
    path = _files(spark, e, "late", [F.col("ts") < half, F.col("ts") >= half, F.col("ts") < first + (half - first) / 4])
    events = spark.readStream.schema(_EVENTS).option("maxFilesPerTrigger", 1).parquet(path)
    return ingest.drained(ingest.windowed_symbols(events, "1 day"), "late").select(F.col("w.start").alias("day"), "event_type", "n")


@query("SELECT * FROM (SELECT time_bucket(INTERVAL 12 HOUR, ts) + k * INTERVAL 12 HOUR AS begin, event_type, count(*) AS n FROM events, (VALUES (0), (-1)) AS t(k) GROUP BY 1, 2) WHERE begin + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR")
def stream_sliding_windows(spark: SparkSession, root: str) -> DataFrame:
    """Counts of a day, every twelve hours."""
    events = spark.readStream.schema(_EVENTS).parquet(f"{root}/events.parquet*")
    return ingest.drained(ingest.windowed_symbols(events, "1 day", "12 hours"), "sliding").select(F.col("w.start").alias("begin"), "event_type", "n")


@query(o.query("SELECT x, y, CAST(fxy AS BIGINT) AS fxy FROM pairs1", o.fields("fr", dedup=False), o.pieces("fields", "fr"), o.units("spaced"), o.segments("spaced"), o.tokens(), o.statistics(1, "t0")))
def stream_batches_merged(spark: SparkSession, root: str) -> DataFrame:
    """Couple counts of four micro-batches, each stored on its own and merged when read."""
    own = readers.documents(spark, root, "fr")
    path = _files(spark, own, "fields", [F.pmod("doc_id", F.lit(4)) == k for k in range(4)])
    store, state = new_folder(spark, "counts"), new_folder(spark, "state")
    fields = spark.readStream.schema("doc_id bigint, field_no int, lang string, source string, text string").option("maxFilesPerTrigger", 1).parquet(path)
    ingest.couples_per_batch(fields, "spaced", "fr", store).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return ingest.stored_couples(spark, store)


@query(o.query("SELECT x, y, luc, first_step, nb, kind FROM (SELECT \"left\" AS x, \"right\" AS y, luc, first AS first_step, nb FROM cand), (VALUES ('csv'), ('parquet'), ('bucketed')) AS t(kind)", *o.corpus("unspaced"), *o.rounds(3), *o.candidates()))
def sinks_roundtrip(spark: SparkSession, root: str) -> DataFrame:
    """The list through CSV, through Parquet by round, and through a bucketed table."""
    own = w.candidates(spark, root).select(F.col("left").alias("x"), F.col("right").alias("y"), "luc", "first_step", "nb")
    back = []
    for kind in ("csv", "parquet"):
        path = new_folder(spark, f"sink-{kind}")
        readers.write_candidates(own, path, kind)
        back.append(spark.read.schema("x string, y string, luc string, nb bigint, first_step int").format(kind).load(path).withColumn("kind", F.lit(kind)))
    back.append(readers.write_bucketed(own, "lexassoc_bucketed", new_folder(spark, "sink-bucketed"), "luc").withColumn("kind", F.lit("bucketed")))
    return reduce(DataFrame.unionByName, back)


@query("SELECT kind, count(*) AS fields, count(DISTINCT doc_id) AS texts, CAST(sum(field_no) AS BIGINT) AS numbers, CAST(sum(length(text)) AS BIGINT) AS letters FROM (SELECT item_id AS doc_id, i AS field_no, parts[i + 1] AS text FROM (SELECT item_id, string_split(replace(text, chr(13), ''), chr(10)) AS parts FROM benchmark) b, unnest(range(len(parts))) AS t(i)) f, (VALUES ('json'), ('csv'), ('text')) AS k(kind) WHERE trim(text) <> '' GROUP BY kind")
def sources_roundtrip(spark: SparkSession, root: str) -> DataFrame:
    """Benchmark texts as fields, read from JSON, from CSV and from plain text files, one a text."""
    items = readers.table(spark, root, "benchmark").select("item_id", F.replace("text", F.lit("\r"), F.lit("")).alias("text"))
    lines = items.select(F.col("item_id").alias("doc_id"), F.posexplode(F.split("text", "\n")).alias("field_no", "text")).filter(F.trim("text") != "")
    own = lines.select("doc_id", "field_no", F.lit("en").alias("lang"), F.lit("benchmark").alias("source"), "text")
    found = []
    for kind in ("json", "csv"):
        path = new_folder(spark, f"source-{kind}")
        own.write.options(**({"header": "true", "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false"} if kind == "csv" else {})).format(kind).save(path)
        found.append(readers.fields(spark, path, kind).withColumn("kind", F.lit(kind)))
    path = new_folder(spark, "source-text")
    items.select("item_id", F.col("text").alias("value")).repartition("item_id").write.partitionBy("item_id").text(path)
    found.append(readers.text_files(spark, f"{path}/*/*.txt").withColumn("kind", F.lit("text")))
    every = reduce(DataFrame.unionByName, found)
    return every.groupBy("kind").agg(F.count("*").alias("fields"), F.count_distinct("doc_id").alias("texts"), F.sum("field_no").alias("numbers"), F.sum(F.char_length("text")).alias("letters"))


@query()
def extract_transcriptions(spark: SparkSession, root: str) -> DataFrame:
    """The run over lines whose tagged transcriptions are one unit each."""
    cut = tag_transcriptions(spark, root).filter(F.size("units") > 0).select("units", F.lit(1).cast("long").alias("mult"))
    try:  # counts are sums, so lines needn't be made distinct, which would move them all
        made = coded.associations(cut, Settings())
    except coded.TooMany:
        made = extract.associations(segments.compact(cut))
    return made.withColumn("score", shown("score"))
