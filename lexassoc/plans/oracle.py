"""Independent SQL for the engine's tables, in DuckDB's dialect: each function returns named CTEs to put together."""

from __future__ import annotations

from lexassoc.operators.planting import LONGEST, SHORTEST, TIMES, UNITS
from lexassoc.operators.prepare import ACCENTS
from lexassoc.operators.segments import DELIMITERS, ENGLISH


#: A word of this many reference documents is common.
MIN_DF = 12


def query(select: str, *ctes: str) -> str:
    return "WITH " + ",\n".join(c for c in ctes if c) + "\n" + select


def shown(score: str) -> str:
    return f"floor(({score}) * 1e6 + 0.50037) / 1e6"


def _alt(words: list[str]) -> str:
    return "(?:" + "|".join(sorted(words, key=lambda w: (-len(w), w))) + ")"


def fields(lang: str = "en", name: str = "fields", dedup: bool = True, where: str = "true") -> str:
    raw = f"""{name}_raw AS (SELECT doc_id, i AS field_no, lang, source, parts[i + 1] AS text
  FROM (SELECT doc_id, lang, source, string_split(text, chr(10)) AS parts FROM documents WHERE lang = '{lang}' AND ({where})) d, unnest(range(len(parts))) AS t(i)
  WHERE trim(parts[i + 1]) <> '')"""
    if not dedup:
        return f"{raw},\n{name} AS (SELECT * FROM {name}_raw)"
    return f"""{raw},
{name} AS (SELECT doc_id, field_no, lang, source, text FROM
  (SELECT *, row_number() OVER (PARTITION BY text ORDER BY doc_id, field_no, lang, source) AS nth FROM {name}_raw) WHERE nth = 1)"""


def pieces(source: str = "fields", lang: str = "en", name: str = "pieces", extra: str = "") -> str:
    cut = f" {_alt(DELIMITERS[lang])} "
    return f"""{name}_clauses AS (SELECT {extra} unnest(string_split_regex(lower(text), '[^\\p{{L}} ]+')) AS clause FROM {source}),
{name} AS (SELECT {extra} piece FROM (SELECT {extra} unnest(string_split(regexp_replace(' ' || regexp_replace(clause, ' +', '  ', 'g') || ' ', '{cut}', '|', 'g'), '|')) AS piece
  FROM {name}_clauses WHERE trim(clause) <> '') WHERE trim(piece) <> '')"""


def words_of(piece: str = "piece") -> str:
    return f"list_filter(string_split({piece}, ' '), lambda w: w <> '')"


def units(profile: str, source: str = "pieces", name: str = "each_segment", extra: str = "") -> str:
    own = {
        "spaced": f"SELECT {extra} {words_of()} AS units FROM {source}",
        "unspaced": f"SELECT {extra} string_split(replace(piece, ' ', ''), '') AS units FROM {source}",
        "inword": f"SELECT {extra} string_split(word, '') AS units FROM (SELECT {extra} unnest({words_of()}) AS word FROM {source})",
    }[profile]
    return f"{name} AS ({own})"


def segments(profile: str, name: str = "segments", source: str = "each_segment") -> str:
    return f"{name} AS MATERIALIZED (SELECT units, count(*) AS mult FROM {source} WHERE len(units) > 0 GROUP BY units)"


def corpus(profile: str, lang: str = "en") -> list[str]:
    """CTEs up to `segments`."""
    return [fields(lang), pieces("fields", lang), units(profile), segments(profile)]


def tokens(name: str = "t0", source: str = "segments") -> str:
    return f"""{name}_seg AS (SELECT row_number() OVER (ORDER BY units) AS seg, units, mult FROM {source}),
{name} AS MATERIALIZED (SELECT seg, i - 1 AS pos, units[i] AS unit, 1 AS morphs, mult FROM {name}_seg, unnest(range(1, len(units) + 1)) AS t(i))"""


MEASURES = {
    "pmi": "ln(a / (l * r / n))",
    "ps": "CASE WHEN n > 1 THEN a * (ln(a) - ln(l * r / n) - 1.0) / ln(n) END",
    "pmi3": "ln(n * a * a * a / (l * r))",
}


def _cell(seen: str, chance: str) -> str:
    return f"(CASE WHEN {seen} > 0 AND {chance} > 0 THEN ({seen}) * ln(({seen}) / ({chance})) ELSE 0.0 END)"


MEASURES["ll"] = "2.0 * (" + " + ".join(
    _cell(*x) for x in (("a", "l * r / n"), ("(l - a)", "l * (n - r) / n"), ("(r - a)", "(n - l) * r / n"), ("(n - l - r + a)", "(n - l) * (n - r) / n"))
) + ")"


def statistics(k: int, source: str, marginals: str = "positional") -> str:
    """near{k}: tokens with neighbours; units{k}, pairs{k}, all{k}; stats{k}: couples with all counts."""
    fx, fy = ("fx", "fy") if marginals == "positional" else ("nb", "nb")
    return f"""near{k} AS MATERIALIZED (SELECT *, lead(unit) OVER w AS nxt, lag(unit) OVER w AS prv, lead(morphs) OVER w AS more, row_number() OVER w AS i
  FROM {source} WINDOW w AS (PARTITION BY seg ORDER BY pos)),
units{k} AS (SELECT unit, sum(mult) AS nb, coalesce(sum(mult) FILTER (nxt IS NOT NULL), 0) AS fx, coalesce(sum(mult) FILTER (prv IS NOT NULL), 0) AS fy FROM near{k} GROUP BY unit),
pairs{k} AS (SELECT unit AS x, nxt AS y, sum(mult) AS fxy FROM near{k} WHERE nxt IS NOT NULL GROUP BY ALL),
all{k} AS (SELECT coalesce(sum(mult), 0) AS n FROM near{k} WHERE nxt IS NOT NULL),
stats{k} AS (SELECT p.x, p.y, CAST(p.fxy AS BIGINT) AS fxy, CAST(u.{fx} AS BIGINT) AS fx, CAST(v.{fy} AS BIGINT) AS fy, CAST(n AS BIGINT) AS n, CAST(u.nb AS BIGINT) AS nbx, CAST(v.nb AS BIGINT) AS nby
  FROM pairs{k} p JOIN units{k} u ON u.unit = p.x JOIN units{k} v ON v.unit = p.y CROSS JOIN all{k})"""


def scores(k: int, selection: str = "pmi", comparison: str = "ll", threshold: float | None = 0.0, hapax: bool = True) -> str:
    """scored{k}: stats{k} with sel, cmp and eligible."""
    test = "true"
    if threshold is not None:
        test = "fxy::HUGEINT * n > fx::HUGEINT * fy" if selection == "pmi" and threshold == 0 else f"coalesce(sel > {threshold}, false)"
    rule = "(nbx <> 1 OR nby <> 1)" if hapax else "true"
    return f"""scored{k} AS MATERIALIZED (SELECT *, ({test}) AND {rule} AND cmp IS NOT NULL AS eligible FROM (SELECT x, y, fxy, fx, fy, n, nbx, nby,
  round({MEASURES[selection]}, 9) AS sel, round({MEASURES[comparison]}, 9) AS cmp FROM (SELECT *, fxy::DOUBLE AS a, fx::DOUBLE AS l, fy::DOUBLE AS r FROM
  (SELECT x, y, fxy, fx, fy, n::DOUBLE AS n, nbx, nby FROM stats{k}))))"""


def chosen(k: int, context: bool = True, tie: str = "left") -> str:
    """chosen{k}: tokens with key and chosen, by islands of rising scores."""
    to_left, to_right = (">=", ">") if tie == "left" else (">", ">=")
    if context:
        left, right = f"coalesce(lag(key) OVER w {to_left} key, false)", f"coalesce(lead(key) OVER w {to_right} key, false)"
    elif tie == "left":
        left, right = "coalesce(lag(key) OVER w IS NOT NULL, false)", "false"
    else:
        left, right = "false", "coalesce(lead(key) OVER w IS NOT NULL, false)"
    return f"""keyed{k} AS (SELECT t.*, e.cmp AS key FROM near{k} t LEFT JOIN scored{k} e ON e.x = t.unit AND e.y = t.nxt AND e.eligible),
steps{k} AS (SELECT *, key IS NOT NULL AND {left} AS up_left, key IS NOT NULL AND {right} AS up_right FROM keyed{k} WINDOW w AS (PARTITION BY seg ORDER BY pos)),
chosen{k} AS MATERIALIZED (SELECT *, key IS NOT NULL AND (i - max(i) FILTER (NOT up_left) OVER (PARTITION BY seg ORDER BY pos ROWS UNBOUNDED PRECEDING)) % 2 = 0
  AND (min(i) FILTER (NOT up_right) OVER (PARTITION BY seg ORDER BY pos DESC ROWS UNBOUNDED PRECEDING) - i) % 2 = 0 AS chosen FROM steps{k})"""


def fused(k: int) -> str:
    """made{k}: associations; t{k}: tokens after the round."""
    return f"""made{k} AS (SELECT {k} AS step, unit AS x, nxt AS y, unit || nxt AS luc, CAST(sum(mult) AS BIGINT) AS assoc, max(key) AS score FROM chosen{k} WHERE chosen GROUP BY unit, nxt),
t{k} AS MATERIALIZED (SELECT seg, pos, CASE WHEN chosen THEN unit || nxt ELSE unit END AS unit, CASE WHEN chosen THEN morphs + more ELSE morphs END AS morphs, mult
  FROM (SELECT *, coalesce(lag(chosen) OVER (PARTITION BY seg ORDER BY pos), false) AS gone FROM chosen{k}) WHERE NOT gone)"""


def rounds(n: int, selection: str = "pmi", comparison: str = "ll", threshold: float | None = 0.0, hapax: bool = True, marginals: str = "positional", context: bool = True, tie: str = "left") -> list[str]:
    """CTEs from `segments` to made1..n, t1..n and `made`."""
    out = [tokens()]
    for k in range(1, n + 1):
        out += [statistics(k, f"t{k - 1}", marginals), scores(k, selection, comparison, threshold, hapax), chosen(k, context, tie), fused(k)]
    return [*out, "made AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT * FROM made{k}" for k in range(1, n + 1)) + ")"]


def candidates() -> list[str]:
    """`cand`: each unit by its most frequent couple; `ranked`: with raw_rank by score."""
    return [
        """couples AS (SELECT luc, x, y, sum(assoc) AS couple_freq, arg_min(score, step) AS score, min(step) AS first_step FROM made GROUP BY luc, x, y),
cand AS MATERIALIZED (SELECT luc, x AS left, y AS right, score, CAST(couple_freq AS BIGINT) AS couple_freq, CAST(nb AS BIGINT) AS nb, length(luc) AS n_graphies, first FROM
  (SELECT *, row_number() OVER (PARTITION BY luc ORDER BY couple_freq DESC, score DESC, length(x) DESC, x DESC) AS nth, sum(couple_freq) OVER (PARTITION BY luc) AS nb, min(first_step) OVER (PARTITION BY luc) AS first FROM couples) WHERE nth = 1),
ranked AS MATERIALIZED (SELECT luc, "left", "right", score, couple_freq, nb, n_graphies, first AS first_step, row_number() OVER (ORDER BY score DESC, luc) AS raw_rank FROM cand)"""
    ]


def ordered(component_order: str = "left") -> list[str]:
    """`listed`: ranked with anchor_rank, post_key and rank, by a recursive closure."""
    links = """links AS (SELECT luc AS parent, "left" AS child, '0' AS turn FROM ranked UNION ALL SELECT luc, "right", '1' FROM ranked)"""
    if component_order == "score":
        links = """mates AS (SELECT p.luc, p."left", p."right", a.raw_rank AS left_rank, b.raw_rank AS right_rank FROM ranked p LEFT JOIN ranked a ON a.luc = p."left" LEFT JOIN ranked b ON b.luc = p."right"),
links AS (SELECT luc AS parent, "left" AS child, CASE WHEN right_rank < left_rank THEN '1' ELSE '0' END AS turn FROM mates
  UNION ALL SELECT luc, "right", CASE WHEN left_rank <= right_rank THEN '1' ELSE '0' END FROM mates)"""
    return [
        f"""{links},
reach AS (WITH RECURSIVE r(ancestor, anchor_rank, node, path) AS (SELECT luc, raw_rank, luc, '' FROM ranked
  UNION ALL SELECT r.ancestor, r.anchor_rank, l.child, r.path || l.turn FROM r JOIN links l ON l.parent = r.node WHERE l.child IN (SELECT luc FROM ranked)) SELECT * FROM r),
places AS (SELECT node AS luc, anchor_rank, post_key FROM (SELECT node, anchor_rank, path || '2' AS post_key, row_number() OVER (PARTITION BY node ORDER BY anchor_rank, path || '2') AS nth FROM reach) WHERE nth = 1),
listed AS MATERIALIZED (SELECT k.*, p.anchor_rank, p.post_key, row_number() OVER (ORDER BY p.anchor_rank, p.post_key) AS rank FROM ranked k JOIN places p ON p.luc = k.luc)"""
    ]


def sample(n: int = 20, seed: str = "42", lang: str = "en") -> list[str]:
    """`sample` documents, their words (`sample_words`), segments (`sample_segments`) and gold words (`gold`)."""
    return [
        f"sample AS (SELECT * FROM documents WHERE lang = '{lang}' ORDER BY md5('{seed}' || doc_id::VARCHAR), doc_id LIMIT {n})",
        "sample_words AS (SELECT DISTINCT unnest(list_filter(string_split(clause, ' '), lambda w: w <> '')) AS word FROM (SELECT unnest(string_split_regex(lower(text), '[^\\p{L} ]+')) AS clause FROM sample))",
        "gold AS (SELECT word AS surface FROM sample_words WHERE length(word) > 1)",
        pieces("sample", lang, "sample_pieces"),
        units("unspaced", "sample_pieces", "sample_each"),
        "sample_segments AS (SELECT units, count(*) AS mult FROM sample_each WHERE len(units) > 0 GROUP BY units)",
    ]


def ngrams(source: str, longest: int, name: str, shortest: int = 1) -> str:
    """Runs of letters as pieces of one string, which the engine shares between rows."""
    return f"""{name} AS (SELECT substr(s, i, k) AS surface, k AS size, mult, CASE WHEN i > 1 THEN substr(s, i - 1, 1) END AS before, CASE WHEN i + k <= n THEN substr(s, i + k, 1) END AS after FROM
  (SELECT s, n, mult, i, unnest(range({shortest}, least({longest}, n - i + 1) + 1)) AS k FROM
    (SELECT s, n, mult, unnest(range(1, n + 1)) AS i FROM (SELECT array_to_string(units, '') AS s, len(units) AS n, mult FROM {source}))))"""


def projected(longest: int, source: str = "listed", name: str = "proj") -> list[str]:
    return [
        ngrams("sample_segments", longest, f"{name}_runs"),
        f"{name} AS MATERIALIZED (SELECT * FROM {source} WHERE luc IN (SELECT surface FROM {name}_runs))",
    ]


def common(min_df: int) -> str:
    return f"""common AS (SELECT word, count(DISTINCT doc_id) AS df FROM (SELECT doc_id, unnest(list_filter(string_split(clause, ' '), lambda w: w <> '')) AS word FROM
  (SELECT doc_id, unnest(string_split_regex(lower(text), '[^\\p{{L}} ]+')) AS clause FROM documents WHERE lang = 'en' AND source IN ('src0', 'src1', 'src2', 'src3')))
  GROUP BY word HAVING count(DISTINCT doc_id) >= {min_df})"""


def fold(col: str = "text") -> str:
    return f"translate(lower({col}), '{''.join(ACCENTS)}', '{''.join(ACCENTS.values())}')"


def planted(profile: str) -> list[str]:
    """From `fields` on: units (`plants`), their places, `planted` fields, `segments`, the sample's, and gold by level.

    Gives deep, shallow and nodes (all surfaces), without common words in the first two.
    """
    sizes = "/".join(map(str, TIMES))
    times = "[" + ", ".join(map(str, TIMES)) + "]"
    most = sum(t - 1 for t in TIMES) * -(-UNITS // len(TIMES))
    words = "unnest(list_filter(string_split(clause, ' '), lambda w: w <> '')) AS word FROM (SELECT unnest(string_split_regex(lower(text), '[^\\p{L} ]+')) AS clause FROM "
    inner = "SELECT k, w[1] || w[2] AS surface FROM sampled_units WHERE len(w) > 2 UNION SELECT k, w[3] || w[4] FROM sampled_units WHERE len(w) = 4"
    roots = "SELECT array_to_string(w, '') AS surface FROM sampled_units"
    parts = "SELECT unnest(w) AS surface FROM sampled_units"
    if profile == "spaced":
        gold = [f"all_shallow AS ({roots})", f"all_deep AS ({roots} UNION SELECT surface FROM ({inner}))", f"nodes AS (SELECT surface FROM all_deep UNION {parts})"]
    else:
        gold = [
            f"own_words AS (SELECT DISTINCT word AS surface FROM (SELECT {words} sample_fields)) WHERE length(word) > 1)",
            f"all_shallow AS ({roots} UNION SELECT surface FROM own_words)",
            f"all_deep AS (SELECT surface FROM all_shallow UNION SELECT surface FROM ({inner}) UNION {parts})",
            "nodes AS (SELECT surface FROM all_deep UNION SELECT DISTINCT unnest(string_split(surface, '')) FROM all_deep)",
        ]
    mark = lambda seed: f"md5('{seed}' || doc_id::VARCHAR || '-' || field_no::VARCHAR)"
    return [
        fields("en"),
        common(MIN_DF),
        f"sample AS (SELECT doc_id FROM documents WHERE lang = 'en' ORDER BY md5('42' || doc_id::VARCHAR), doc_id LIMIT 20) /* units occur {sizes} times */",
        f"ref_words AS (SELECT DISTINCT word FROM (SELECT {words} documents WHERE lang = 'en' AND source IN ('src0', 'src1', 'src2', 'src3'))) WHERE length(word) BETWEEN {SHORTEST} AND {LONGEST})",
        f"unit_words AS (SELECT word, row_number() OVER (ORDER BY md5('unit' || word), word) - 1 AS i FROM ref_words QUALIFY i < {4 * UNITS})",
        f"plants AS MATERIALIZED (SELECT k, list_slice(w, 1, 2 + k % 3) AS w, {times}[k % {len(TIMES)} + 1] AS times FROM (SELECT i // 4 AS k, list(word ORDER BY i) AS w FROM unit_words GROUP BY 1 HAVING count(*) = 4))",
        "sample_fields AS (SELECT * FROM fields WHERE doc_id IN (SELECT doc_id FROM sample))",
        f"inside AS (SELECT doc_id, field_no, row_number() OVER (ORDER BY {mark('s')}, doc_id, field_no) - 1 AS r FROM sample_fields QUALIFY r < {UNITS})",
        f"outside AS (SELECT doc_id, field_no, row_number() OVER (ORDER BY {mark('o')}, doc_id, field_no) - 1 AS r FROM fields WHERE doc_id NOT IN (SELECT doc_id FROM sample) QUALIFY r < {most})",
        "more AS (SELECT k, w, row_number() OVER (ORDER BY j, k) - 1 AS r FROM (SELECT k, w, unnest(range(1, times)) AS j FROM plants))",
        "placed AS MATERIALIZED (SELECT doc_id, field_no, k, w, true AS sampled FROM inside JOIN plants ON k = r UNION ALL SELECT doc_id, field_no, k, w, false FROM outside JOIN more USING (r))",
        "sampled_units AS MATERIALIZED (SELECT DISTINCT k, w FROM placed WHERE sampled)",
        """planted AS MATERIALIZED (SELECT f.doc_id, f.field_no, CASE WHEN p.w IS NULL THEN text WHEN strpos(text, ' ') = 0 THEN text || ' ' || array_to_string(p.w, ' ')
  ELSE substr(text, 1, strpos(text, ' ')) || array_to_string(p.w, ' ') || substr(text, strpos(text, ' ')) END AS text FROM fields f LEFT JOIN placed p ON p.doc_id = f.doc_id AND p.field_no = f.field_no)""",
        pieces("planted", "en", "pieces"),
        units(profile),
        segments(profile),
        "planted_sample AS (SELECT * FROM planted WHERE doc_id IN (SELECT doc_id FROM sample))",
        pieces("planted_sample", "en", "sample_pieces"),
        units(profile, "sample_pieces", "sample_each"),
        "sample_segments AS (SELECT units, count(*) AS mult FROM sample_each WHERE len(units) > 0 GROUP BY units)",
        *gold,
        "deep AS MATERIALIZED (SELECT surface FROM all_deep WHERE surface NOT IN (SELECT word FROM common))",
        "shallow AS MATERIALIZED (SELECT surface FROM all_shallow WHERE surface NOT IN (SELECT word FROM common))",
    ]


def run_surfaces(source: str, longest: int, name: str) -> str:
    """Distinct surfaces of runs of up to `longest` units, of any length in letters."""
    return f"""{name} AS (SELECT DISTINCT array_to_string(units[i:i + k - 1], '') AS surface FROM (SELECT units, i, unnest(range(1, least({longest}, len(units) - i + 1) + 1)) AS k
  FROM (SELECT units, unnest(range(1, len(units) + 1)) AS i FROM {source})))"""


def judged(n: int, profile: str) -> list[str]:
    """`judged`: the projected candidates of n rounds with valid, skip and hit (removed by a review), by ascending height."""
    out = [
        run_surfaces("sample_segments", 2**n, "sample_runs") if profile == "spaced" else ngrams("sample_segments", 2**n, "sample_runs"),
        *ordered(),
        "heights AS (SELECT ancestor AS luc, max(length(path)) AS height FROM reach GROUP BY ancestor)",
        """asked AS MATERIALIZED (SELECT c.luc, c."left" AS l, c."right" AS r, h.height, c.luc IN (SELECT surface FROM all_deep) AS q1, c.luc IN (SELECT surface FROM nodes) AS q2,
  c.luc IN (SELECT word FROM common) AS skip FROM cand c JOIN heights h ON h.luc = c.luc WHERE c.luc IN (SELECT surface FROM sample_runs))""",
        "struck0 AS MATERIALIZED (SELECT luc, NOT skip AND NOT q1 AND NOT q2 AS bad, false AS hit FROM asked WHERE height = 0)",
    ]
    for h in range(1, 2**n):
        out.append(
            f"""struck{h} AS MATERIALIZED (SELECT * FROM struck{h - 1} UNION ALL SELECT luc, NOT hit AND NOT skip AND NOT q1 AND NOT q2, hit FROM
  (SELECT *, l IN (SELECT luc FROM struck{h - 1} WHERE bad) OR r IN (SELECT luc FROM struck{h - 1} WHERE bad) AS hit FROM asked WHERE height = {h}))"""
        )
    return [*out, f"judged AS MATERIALIZED (SELECT a.luc, a.q1 AS valid, a.skip, s.hit FROM asked a JOIN struck{2**n - 1} s ON s.luc = a.luc)"]


def ruled_pieces(source: str = "fields") -> str:
    """`pieces` of a table by all of the English rules."""
    r, text = ENGLISH, "' ' || regexp_replace(clause, ' +', '  ', 'g') || ' '"
    for entry in r.protected:
        parts = entry.split(" ")
        text = f"replace({text}, ' {'  '.join(parts)} ', ' {'_'.join(parts)} ')"
    named = dict(r.grammar)
    number, unit, part = named["number"], named["unit"], named["part"]
    text = f"regexp_replace({text}, ' (?:{number})  (?:{unit}) | (?:{part})  (?:sh|wh) ', '|', 'g')"
    for opening, closing in r.frames:
        text = f"regexp_replace({text}, ' {opening} ([^|]+?) {closing} ', '|\\1|', 'g')"
    text = f"regexp_replace({text}, ' {_alt(r.of('any'))} ', '|', 'g')"
    text = f"regexp_replace({text}, ' {_alt(list(r.inflexions))} ', '', 'g')"
    trimmed = f"regexp_replace(regexp_replace(piece, '^(?: *{_alt(r.of('initial'))} )+', ''), '(?: {_alt(r.of('final'))} *)+$', '')"
    return f"""ruled_clauses AS (SELECT unnest(string_split_regex(lower(text), '[^\\p{{L}} ]+')) AS clause FROM {source}),
ruled_cut AS (SELECT unnest(string_split({text}, '|')) AS piece FROM ruled_clauses WHERE trim(clause) <> ''),
pieces AS (SELECT replace(piece, '_', ' ') AS piece FROM (SELECT {trimmed} AS piece FROM ruled_cut WHERE trim(piece) <> '') WHERE trim(piece) <> '')"""
