"""Placeholders for numbers and other record-specific parts of messages."""

from __future__ import annotations

from collections.abc import Sequence
from typing import NamedTuple

from pyspark.sql import Column
from pyspark.sql import functions as F


class Rule(NamedTuple):
    name: str
    regex: str
    token: str


def rule(name: str, regex: str, token: str = "xx") -> Rule:
    return Rule(name, regex, token)


#: Specific parts before plain digits.
DEFAULT_RULES = (
    rule("url", r"https?://[^ \n\"<>]+"),
    rule("mail", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}"),
    rule("stamp", r"\d{4}[-/]\d{2}[-/]\d{2}[-T ]\d{2}:\d{2}:\d{2}(\.\d+)?"),
    rule("ip", r"\d{1,3}(\.\d{1,3}){3}"),
    rule("phone", r"\+\d[\d ()-]{6,}\d"),
    rule("path", r"(/[A-Za-z0-9_.-]+){2,}"),
    rule("hex", r"0x[0-9A-Fa-f]+"),
    rule("number", r"\d+"),
)
NUMBERS = (DEFAULT_RULES[3], DEFAULT_RULES[7])


def mask(column: str | Column, rules: Sequence[Rule] = DEFAULT_RULES, keep: Sequence[str] = ()) -> Column:
    """The message with placeholders; parts that match a regex of keep stay as they are."""
    c = F.col(column) if isinstance(column, str) else column
    if keep:
        kept = "|".join(f"(?:{k})" for k in keep)
        parts = F.split(c, f"(?:{kept})")
        found = F.concat(F.regexp_extract_all(c, F.lit(f"({kept})"), F.lit(1)), F.array(F.lit("")))
        return F.array_join(F.zip_with(parts, found, lambda p, k: F.concat(_apply(p, rules), F.coalesce(k, F.lit("")))), "")
    return _apply(c, rules)


def _apply(c: Column, rules: Sequence[Rule]) -> Column:
    for r in rules:
        c = F.regexp_replace(c, r.regex, r.token)
    return c


def mask_numbers(column: str | Column, token: str = "xx") -> Column:
    return mask(column, [Rule(r.name, r.regex, token) for r in NUMBERS])
