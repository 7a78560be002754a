"""Secret scan with DataFrame functions only, steered by a trigram inverted index.

Each rule's regex gives a Boolean trigram query (in lower case). The index has a posting (trigram, id) for each row
and each trigram that a rule asks for; a rule's candidates come from intersecting the postings of a branch and joining
the branches, and only candidates are matched against the regex. A rule without mandatory trigrams scans every row.
Places come from the lengths of what a split leaves between matches, in code points.

Null and empty texts have no spans; texts of any length are read whole. Rows that repeat an id, or have none, share
candidates, which the regex then settles for each row. Other columns are kept by redact(), whatever their names, and
ignored by spans(). An empty table gives an empty one.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexassoc.llm.common import fresh, staged

#: Candidate ids are broadcast to the scan up to this many bytes; beyond, that join shuffles.
BROADCAST_BYTES = 64 << 20
#: Most strings that a stretch of a regex may stand for and still be expanded.
MOST_STRINGS = 64


@dataclass(frozen=True)
class Rule:
    """A kind of secret: spans of the regex whose group `group` has at least `least` characters."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 0
    base: bool = False


#: The base rules in their order, then those that the method adds. A run of 24 hex digits begins where a
#: maximal run does, so the bounded forms of access and hex find the same spans as dropping short ones.
RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6, True),
    Rule("access", r"AKIA[A-Z0-9]{16,}", base=True),
    Rule("hex", r"[0-9a-f]{24,}", base=True),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("google", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("slack", r"xox[abprs]-[0-9A-Za-z-]{10,}"),
    Rule("stripe", r"[rs]k_live_[0-9A-Za-z]{16,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]+"),
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----"),
)

Query = frozenset  # of branches, each a frozenset of trigrams that must all be there; a branch without any is always true
ANY: Query = frozenset({frozenset()})


def _least(branches: set[frozenset[str]]) -> Query:
    """Without branches that ask for more than another one."""
    return frozenset(b for b in branches if not any(o < b for o in branches))


def _of_strings(strings: set[str]) -> Query:
    return _least({frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings})


def _both(a: Query, b: Query) -> Query:
    return _least({x | y for x in a for y in b})


class _Reader:
    """Walks a parsed regex: the strings that a stretch stands for while those are few, else a query."""

    def __init__(self) -> None:
        from re import _constants, _parser

        self.c, self.parse = _constants, _parser.parse

    def strings(self, op, arg) -> set[str] | None:
        c = self.c
        if op is c.LITERAL:
            return {chr(arg).lower()}
        if op is c.IN:
            out: set[str] = set()
            for kind, value in arg:
                if kind is c.LITERAL:
                    out.add(chr(value).lower())
                elif kind is c.RANGE and value[1] - value[0] < MOST_STRINGS:
                    out |= {chr(x).lower() for x in range(value[0], value[1] + 1)}
                else:
                    return None
            return out if len(out) <= 8 else None
        if op is c.SUBPATTERN:
            return self.sequence_strings(arg[3])
        if op is c.BRANCH:
            own = [self.sequence_strings(s) for s in arg[1]]
            return set().union(*own) if all(x is not None for x in own) else None
        if op in (c.MAX_REPEAT, c.MIN_REPEAT) and arg[1] is not c.MAXREPEAT and arg[1] <= 2:
            one = self.sequence_strings(arg[2])
            if one is None:
                return None
            out = set()
            for n in range(arg[0], arg[1] + 1):
                out |= {"".join(x) for x in product(one, repeat=n)}
            return out if len(out) <= MOST_STRINGS else None
        return None

    def sequence_strings(self, items) -> set[str] | None:
        out = {""}
        for op, arg in items:
            own = self.strings(op, arg)
            if own is None or len(out) * len(own) > MOST_STRINGS:
                return None
            out = {a + b for a in out for b in own}
        return out

    def query(self, items) -> Query:
        found, run = ANY, {""}
        for op, arg in items:
            own = self.strings(op, arg)
            if own is not None and len(run) * len(own) <= MOST_STRINGS:
                run = {a + b for a in run for b in own}
                continue
            found, run = _both(found, _of_strings(run)), own or {""}
            if own is None:
                found = _both(found, self.inner(op, arg))
        return _both(found, _of_strings(run))

    def inner(self, op, arg) -> Query:
        c = self.c
        if op is c.SUBPATTERN:
            return self.query(arg[3])
        if op is c.BRANCH:
            return _least(set().union(*(self.query(s) for s in arg[1])))
        if op in (c.MAX_REPEAT, c.MIN_REPEAT) and arg[0] > 0:
            return self.query(arg[2])
        return ANY


def trigram_query(pattern: str) -> Query:
    """Branches of trigrams: a text in which the regex matches has, in lower case, all trigrams of some branch."""
    reader = _Reader()
    return reader.query(reader.parse(pattern))


def candidates(df: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(id, kinds): the rows that may match rules with mandatory trigrams, by postings."""
    asked = [(r.kind, k, g, len(b)) for r in rules if (q := trigram_query(r.pattern)) != ANY for k, b in enumerate(sorted(map(sorted, q))) for g in b]
    grams = sorted({g for _, _, g, _ in asked})
    has = lambda t: F.filter(F.array(*map(F.lit, grams)), lambda g: F.contains(t, g))
    lowered = F.array(F.lower(df[text_col].cast("string")))  # bound once for all trigrams
    postings = df.select(df[id_col].cast("long").alias("id"), F.explode(F.transform(lowered, has)[0]).alias("gram"))
    table = df.sparkSession.createDataFrame(asked, "kind string, branch int, gram string, need int")  # a few rows a rule
    met = postings.join(F.broadcast(table), "gram").groupBy("id", "kind", "branch", "need").agg(F.count_distinct("gram").alias("n"))
    return met.filter("n = need").groupBy("id").agg(F.collect_set("kind").alias("kinds"))


def _running(lengths: Column) -> Column:
    """Sums of all earlier elements; block sums keep long arrays from costing their square."""
    step = 256
    total = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x)
    blocks = F.transform(F.sequence(F.lit(0), F.floor(F.size(lengths) / step).cast("int")), lambda b: total(F.slice(lengths, b * step + 1, F.lit(step))))
    return F.transform(
        F.array(blocks),
        lambda sums: F.transform(lengths, lambda _, i: total(F.slice(sums, F.lit(1), F.floor(i / step).cast("int"))) + total(F.slice(lengths, F.floor(i / step).cast("int") * step + 1, i % step))),
    )[0]


def _rule_spans(text: Column, rule: Rule, order: int) -> Column:
    """Structs (start, order, end, kind) of a rule's spans in a text."""
    kept = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(rule.group))
    matched = F.struct(F.split(text, rule.pattern, -1).alias("gaps"), F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0)).alias("whole"), kept.alias("kept"))

    def placed(m: Column) -> Column:
        sizes = F.struct(F.transform(m["gaps"], lambda g: F.char_length(g).cast("long")).alias("gap"), F.transform(m["whole"], lambda w: F.char_length(w).cast("long")).alias("size"), m["kept"].alias("kept"))

        def located(s: Column) -> Column:
            steps = F.zip_with(F.slice(s["gap"], F.lit(1), F.size(s["size"])), s["size"], lambda g, n: g + n)
            starts = F.zip_with(F.zip_with(F.transform(F.array(steps), _running)[0], s["gap"], lambda a, g: a + g), s["size"], lambda a, n: F.struct(a.alias("start"), F.lit(order).alias("order"), (a + n).alias("end"), F.lit(rule.kind).alias("kind")))
            cut = F.slice(starts, F.lit(1), F.size(s["size"]))
            long_enough = F.zip_with(cut, s["kept"], lambda x, k: F.when(F.char_length(k) >= rule.least, x))
            return F.filter(long_enough, lambda x: x.isNotNull())

        return F.transform(F.array(sizes), located)[0]

    return F.transform(F.array(matched), placed)[0]


_EMPTY = "array<struct<start:bigint,order:int,end:bigint,kind:string>>"


def with_spans(df: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text", id_col: str = "doc_id", out: str = "found") -> DataFrame:
    """df's rows and columns, and an array of structs (start, order, end, kind) sorted by start, then rule."""
    known = staged(candidates(df, rules, text_col, id_col), "candidates")
    small = known.count() * 64 <= BROADCAST_BYTES
    candidate, kinds = fresh(df.columns, "_candidate"), fresh(df.columns, "_kinds")
    known = known.withColumnsRenamed({"id": candidate, "kinds": kinds})
    joined = df.drop(out).join(F.broadcast(known) if small else known, df[id_col].cast("long").eqNullSafe(known[candidate]), "left")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    parts = []
    for order, rule in enumerate(rules):
        asked = F.array_contains(kinds, rule.kind) if trigram_query(rule.pattern) != ANY else text.rlike(rule.pattern)
        parts.append(F.when(asked, _rule_spans(text, rule, order)).otherwise(F.array().cast(_EMPTY)))
    return joined.withColumn(out, F.array_sort(F.concat(*parts))).drop(candidate, kinds)


def _listed(spans: Column) -> Column:
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))


def spans(df: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Per row: counts of the base kinds, a digest of the base spans, and all spans as text."""
    base = [r.kind for r in rules if r.base]
    found = with_spans(df.select(id_col, text_col), rules, text_col, id_col)
    of_base = F.filter("found", lambda s: s["order"] < len(base))
    count = lambda kind: F.size(F.filter("found", lambda s: s["kind"] == kind)).cast("long")
    counts = [count(k).alias(f"n_{k}") for k in base]
    return found.select(id_col, *counts, F.sha2(_listed(of_base), 256).alias("base_sha256"), _listed(F.col("found")).alias("spans"))


def redact(df: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """df with each span replaced by its kind in brackets; of spans that overlap, the first one's kind stands for all."""
    spans_col = fresh(df.columns, "_found")
    found = with_spans(df, rules, text_col, id_col, spans_col)
    text = F.col(text_col).cast("string")

    def step(state: Column, s: Column) -> Column:
        fresh = s["start"] >= state["at"]
        gap = F.substring(text, (state["at"] + 1).cast("int"), (s["start"] - state["at"]).cast("int"))
        piece = F.when(fresh, F.concat(gap, F.lit("["), F.upper(s["kind"]), F.lit("]"))).otherwise(F.lit(""))
        return F.struct(F.greatest(state["at"], s["end"]).alias("at"), F.array_append(state["parts"], piece).alias("parts"))

    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("parts"))
    rest = lambda r: F.concat(F.concat_ws("", r["parts"]), F.substring(text, (r["at"] + 1).cast("int"), F.char_length(text)))
    cut = F.aggregate(spans_col, start, step, rest)
    return found.withColumn(text_col, F.when(F.size(spans_col) > 0, cut).otherwise(F.col(text_col))).drop(spans_col)


def oracle(rules: tuple[Rule, ...] = RULES) -> str:
    """DuckDB SQL for spans() over documents."""
    parts, base = [], [r.kind for r in rules if r.base]
    for order, r in enumerate(rules):
        p = r.pattern.replace("'", "''")
        parts.append(
            f"SELECT doc_id, text, {order} AS ord, '{r.kind}' AS kind, {r.least} AS least, string_split_regex(t, '{p}') AS gaps, "
            f"regexp_extract_all(t, '{p}', 0) AS whole, regexp_extract_all(t, '{p}', {r.group}) AS kept FROM docs"
        )
    counts = ", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in base)
    return f"""
WITH docs AS (SELECT doc_id, text, coalesce(text, '') AS t FROM documents),
raw AS ({" UNION ALL ".join(parts)}),
single AS (SELECT doc_id, ord, kind, least, unnest(range(1, len(whole) + 1)) AS i, gaps, whole, kept FROM raw WHERE len(whole) > 0),
placed AS (SELECT doc_id, ord, kind, least, kept[i] AS k, length(whole[i]) AS size,
  list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(whole[1:i - 1], lambda x: length(x))), 0) AS start FROM single),
good AS (SELECT doc_id, ord, kind, CAST(start AS BIGINT) AS start, CAST(start + size AS BIGINT) AS stop FROM placed WHERE length(k) >= least),
rolled AS (SELECT doc_id, {counts},
  string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, ord) FILTER (ord < {len(base)}) AS base,
  string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, ord) AS spans FROM good GROUP BY doc_id)
SELECT d.doc_id, {", ".join(f"coalesce(n_{k}, 0) AS n_{k}" for k in base)}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM docs d LEFT JOIN rolled r ON r.doc_id = d.doc_id
"""
