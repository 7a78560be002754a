"""Shallow grammars of delimiter expressions, compiled to one regular expression.

Rules are named and may use other rules in angle brackets, without recursion; alternatives are parted by a bar. A frame
rule has an opening and a closing part: both are delimiters and what they enclose stays.
"""

from __future__ import annotations

import re

_USE = re.compile(r"<(\w+)>")

#: Numerals, measure and time words of a small Han grammar.
HAN_RULES = {
    "digit": "[零〇一二两三四五六七八九十百千万亿]",
    "number": "<digit>+",
    "unit": "[个只条张本次年月日天元]|美元",
    "part": "今天|昨天|明天",
    "time": "早上|上午|下午|晚上",
    "numeric": "<number>(?:<unit>)",
    "temporal": "(?:<part>)(?:<time>)?|<number>点(?:左右)?",
}
HAN_FRAMES = [("从", "开始"), ("在", "中")]


def expand(name: str, rules: dict[str, str], seen: tuple[str, ...] = ()) -> str:
    """A rule's regex with the rules that it uses put in."""
    if name in seen:
        raise ValueError(f"rule {name} uses itself")
    return _USE.sub(lambda m: f"(?:{expand(m[1], rules, (*seen, name))})", rules[name])


def compile_rules(rules: dict[str, str], top: list[str]) -> str:
    """One regex for the top rules; earlier ones win."""
    return "(?:" + "|".join(f"(?:{expand(t, rules)})" for t in top) + ")"


def frame(opening: str, closing: str) -> tuple[str, str]:
    """(pattern, replacement) that cuts at both parts of a frame and keeps what they enclose, however long it is."""
    return f"{opening}([^|]+?){closing}", "|$1|"
