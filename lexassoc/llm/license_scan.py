"""Licence scan: an Aho-Corasick automaton over normalised words, and licence expressions by two stacks.

Words are runs of a-z, 0-9 and non-ASCII characters after A-Z is lowered. The automaton holds whole phrases with a
space on either side, so it reports every place, overlapping ones too. Where it reports a tag phrase, the expression
parser reads on from that place in the text and takes known identifiers only, so prose after a tag gives no label.
Null and empty texts have no words and no labels (null positions, score 0); long texts are read whole; phrases that
overlap or tie all count; repeated rows give repeated rows; other columns are ignored, so their names can't clash; an
empty table gives an empty one.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from lexassoc.llm.common import slices, texts

#: The base phrases and their labels.
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Notice phrases that add labels.
NOTICES = {
    "permission is hereby granted free of charge": "mit",
    "gnu general public license": "gpl",
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license": "mpl",
    "redistribution and use in source and binary forms": "bsd",
    "licensed under the apache license": "apache-2",
    "this is free and unencumbered software released into the public domain": "unlicense",
    "creative commons attribution": "cc-by",
    "creative commons zero": "cc0",
    "all rights reserved": "proprietary",
}
TAG = "spdx license identifier"

#: Identifiers of the public licence list that the parser knows, in lower case.
KNOWN = frozenset(
    """0bsd afl-3.0 agpl-1.0 agpl-3.0 agpl-3.0-only agpl-3.0-or-later apache-1.0 apache-1.1 apache-2.0 apsl-2.0 artistic-1.0
    artistic-2.0 blueoak-1.0.0 bsd-1-clause bsd-2-clause bsd-2-clause-patent bsd-3-clause bsd-3-clause-clear
    bsd-4-clause bsl-1.0 busl-1.1 cc-by-1.0 cc-by-2.0 cc-by-2.5 cc-by-3.0 cc-by-4.0 cc-by-nc-1.0 cc-by-nc-2.0
    cc-by-nc-3.0 cc-by-nc-4.0 cc-by-nc-nd-4.0 cc-by-nc-sa-4.0 cc-by-nd-4.0 cc-by-sa-3.0 cc-by-sa-4.0 cc0-1.0 cddl-1.0
    cddl-1.1 cecill-2.1 cpl-1.0 ecl-2.0 epl-1.0 epl-2.0 eupl-1.1 eupl-1.2 gfdl-1.2 gfdl-1.3 gpl-1.0 gpl-2.0
    gpl-2.0-only gpl-2.0-or-later gpl-3.0 gpl-3.0-only gpl-3.0-or-later hpnd ipl-1.0 isc lgpl-2.0 lgpl-2.0-only
    lgpl-2.0-or-later lgpl-2.1 lgpl-2.1-only lgpl-2.1-or-later lgpl-3.0 lgpl-3.0-only lgpl-3.0-or-later libpng lppl-1.3c
    mit mit-0 mpl-1.1 mpl-2.0 mpl-2.0-no-copyleft-exception ms-pl ms-rl mulanpsl-2.0 ncsa odbl-1.0 ofl-1.1 openssl
    osl-3.0 php-3.01 postgresql psf-2.0 python-2.0 qpl-1.0 ruby sspl-1.0 unicode-3.0 unicode-dfs-2016 unlicense upl-1.0
    vim w3c wtfpl x11 zlib zpl-2.1""".split()
)
#: Exceptions that may follow `with`, in lower case.
EXCEPTIONS = frozenset(
    """autoconf-exception-2.0 autoconf-exception-3.0 bison-exception-2.2 bootloader-exception classpath-exception-2.0
    font-exception-2.0 gcc-exception-2.0 gcc-exception-3.1 gpl-cc-1.0 libtool-exception linux-syscall-note llvm-exception
    lgpl-3.0-linking-exception openjdk-assembly-exception-1.0 openssl-exception qt-gpl-exception-1.0
    swift-exception u-boot-exception-2.0 universal-foss-exception-1.0""".split()
)
#: Identifiers whose label differs from their lowered form, and labels that allow any use.
CANONICAL = {"apache-2.0": "apache-2", "cc-by-nc-4.0": "cc-by-nc", "cc-by-4.0": "cc-by", "cc0-1.0": "cc0", "mpl-2.0": "mpl"}
PERMISSIVE = {"mit", "mit-0", "0bsd", "apache-2", "bsd", "bsd-2-clause", "bsd-3-clause", "isc", "unlicense", "cc0", "cc-by", "zlib"}

WEIGHT = {"base": 0.8, "tag": 0.9, "notice": 0.6}

_FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b > 127 else 32 for b in range(256))
#: What may stand between a tag and its expression, and the tokens of an expression, parted by blanks.
_AFTER_TAG = re.compile(rb"[ \t:=\"'`]*")
_TOKEN = re.compile(rb"[ \t]*([()]|[A-Za-z0-9][A-Za-z0-9.+-]*)")
_OWN = re.compile(r"(documentref-[a-z0-9.-]+:)?licenseref-[a-z0-9.-]+")
_RANK = {"or": 1, "and": 2, "with": 3}

SCHEMA = (
    "{id} long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, "
    "score double, n_tags long, permissive boolean"
)


class Clause:
    """Value of a licence (sub)expression: its labels, and whether some choice in it is permissive."""

    __slots__ = ("labels", "permissive")

    def __init__(self, labels: frozenset[str], permissive: bool):
        self.labels, self.permissive = labels, permissive

    @classmethod
    def leaf(cls, name: str) -> Clause | None:
        """The value of an identifier; `+` stands for later versions too. None for a word that is no identifier."""
        low = name.lower().rstrip(".")
        own = low.removesuffix("+")
        if own not in KNOWN and not _OWN.fullmatch(low):
            return None
        label = CANONICAL.get(own, own)
        if low != own and own.endswith(tuple("0123456789")) and label == own:
            label = f"{own}-or-later"
        return cls(frozenset({label}), label in PERMISSIVE)

    def joined(self, op: str, other: Clause) -> Clause:
        if op == "with":  # an exception adds permissions to the licence before it and is no licence itself
            return self
        ok = self.permissive or other.permissive if op == "or" else self.permissive and other.permissive
        return Clause(self.labels | other.labels, ok)


def tokens(text: bytes, at: int) -> Iterator[str]:
    """The words and brackets of an expression that begins at a place in a text, up to a line end or another sign."""
    at = _AFTER_TAG.match(text, at).end()
    while m := _TOKEN.match(text, at):
        yield m[1].decode()
        at = m.end()


def evaluate(expression: Iterable[str]) -> Clause | None:
    """Shunting yard over and/or/with and brackets; with binds tightest, then and.

    Stops before the first word that doesn't fit, as prose may follow a tag, and drops an operator or bracket that is
    left open there; None if no identifier comes first.
    """
    values: list[Clause] = []
    ops: list[str] = []

    def reduce() -> None:
        right, left = values.pop(), values.pop()
        values.append(left.joined(ops.pop(), right))

    operand = True  # what is expected next
    for token in expression:
        word = token.lower()
        if operand and word == "(":
            ops.append(word)
        elif operand:
            exception = bool(ops) and ops[-1] == "with"
            clause = Clause(frozenset(), False) if exception and word.rstrip(".") in EXCEPTIONS else None if exception else Clause.leaf(token)
            if clause is None:
                break
            values.append(clause)
            operand = False
        elif word == ")":
            while ops and ops[-1] != "(":
                reduce()
            if not ops:
                break
            ops.pop()
        elif word in _RANK:
            while ops and ops[-1] != "(" and _RANK[ops[-1]] >= _RANK[word]:
                reduce()
            ops.append(word)
            operand = True
        else:
            break
    while ops and operand and values:  # the operator, and brackets after it, that no operand followed
        operand = ops.pop() == "("
    while ops:
        if ops[-1] == "(" or len(values) < 2:
            ops.pop()
        else:
            reduce()
    return values[-1] if values else None


def automaton() -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    kinds = [*((p, "base", x) for p, x in BASE.items()), *((p, "notice", x) for p, x in NOTICES.items()), (TAG, "tag", "")]
    for phrase, kind, label in kinds:
        found.add_word(f" {phrase} ", (len(phrase) + 1, kind, label))
    found.make_automaton()
    return found


def _word_ends(raw: bytes, line: bytes, ends: list[int]) -> Iterator[int]:
    """Where in the text the words end that close a phrase at these places of the line of words."""
    inside = np.frombuffer(raw.translate(_FOLD), np.uint8) != 32
    stops = np.flatnonzero(inside & ~np.append(inside[1:], False)) + 1
    for end in ends:
        yield int(stops[line.count(b" ", 0, end) - 1])


def scan_text(text: str, found: ahocorasick.Automaton) -> tuple:
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.translate(_FOLD).split()
    line = b" " + b" ".join(words) + b" "
    base, labels, places, ends = set(), set(), [], []
    kinds, at, seen, permissive = set(), 0, 0, None
    for end, (length, kind, label) in found.iter(line.decode("latin-1")):
        if kind == "base":
            start = end - length
            if start >= at:
                seen, at = seen + line.count(b" ", at, start), start
                places.append(seen)
            else:  # a longer phrase that began before the last one
                places.append(line.count(b" ", 0, start))
            base.add(label)
        elif kind == "tag":
            ends.append(end)
            continue
        kinds.add(kind)
        labels.add(label)
    for at in _word_ends(raw, line, ends) if ends else ():
        if clause := evaluate(tokens(raw, at)):
            kinds.add("tag")
            labels |= clause.labels
            permissive = clause.permissive if permissive is None else permissive and clause.permissive
    doubt = 1.0
    for kind in sorted(kinds):
        doubt *= 1 - WEIGHT[kind]
    first, last = (min(places), max(places)) if places else (None, None)
    return len(words), len(places), first, last, ",".join(sorted(base)), ",".join(sorted(labels)), round(1 - doubt, 6), len(ends), permissive


def scan(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of df: counts and places of base phrases, labels of both kinds, a score in 0..1."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = automaton()
        for batch in slices(batches, "text"):
            cols = zip(*(scan_text(t, found) for t in texts(batch, "text")), strict=True)
            kinds = (*[pa.int64()] * 4, pa.string(), pa.string(), pa.float64(), pa.int64(), pa.bool_())
            arrays = [batch.column("id"), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))]
            yield pa.RecordBatch.from_arrays(arrays, [id_col, *_NAMES])

    own = df.select(df[id_col].cast("long").alias("id"), df[text_col].cast("string").alias("text"))
    return own.mapInArrow(rows, SCHEMA.format(id=id_col))


_NAMES = [x.split()[0] for x in SCHEMA.split(", ")[1:]]


def base_oracle() -> str:
    """DuckDB SQL for the base columns over documents."""
    found = [
        f"list_transform(list_filter(range(1, len(w) + 1), lambda i: {' AND '.join(f'coalesce(w[i + {k}], {chr(39) * 2}) = {chr(39)}{x}{chr(39)}' for k, x in enumerate(p.split()))}), lambda i: struct_pack(i := i - 1, label := '{label}'))"
        for p, label in BASE.items()
    ]
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return f"""
WITH words AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{upper}', '{lower}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
hits AS (SELECT doc_id, len(w) AS n_words, list_concat({", ".join(found[:2])}) || {found[2]} AS h FROM words)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(len(h) AS BIGINT) AS n_base, CAST(list_min(list_transform(h, lambda x: x.i)) AS BIGINT) AS first_word,
  CAST(list_max(list_transform(h, lambda x: x.i)) AS BIGINT) AS last_word, coalesce(array_to_string(list_sort(list_distinct(list_transform(h, lambda x: x.label))), ','), '') AS base_labels FROM hits
"""
