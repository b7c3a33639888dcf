"""English suffix stripping (Porter) as a chain of SQL expressions that two engines read alike.

Every rule is a CASE over anchored patterns without look-behind or back references. The same chain is rendered for Spark and for DuckDB;
it runs on the distinct vocabulary, never on running text.
"""

from __future__ import annotations

import re
from functools import cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The published suffix rules.
STEP2 = "ational>ate tional>tion enci>ence anci>ance izer>ize abli>able alli>al entli>ent eli>e ousli>ous ization>ize ation>ate ator>ate alism>al iveness>ive fulness>ful ousness>ous aliti>al iviti>ive biliti>ble"
STEP3 = "icate>ic ative> alize>al iciti>ic ical>ic ful> ness>"
STEP4 = "al ance ence er ic able ible ant ement ment ent ou ism ate iti ous ive ize"

_C, _V = "[^aeiou][^aeiouy]*", "[aeiouy][aeiou]*"
SOME = f"^({_C})?{_V}{_C}"  # at least one vowel-consonant turn
MORE = f"^({_C})?{_V}{_C}{_V}{_C}"
ONE = f"^({_C})?{_V}{_C}({_V})?$"
VOWEL = f"^({_C})?[aeiouy]"
SHORT = f"^{_C}[aeiouy][^aeiouwxy]$"
TWIN = "(bb|cc|dd|ff|gg|hh|jj|kk|mm|nn|pp|qq|rr|tt|vv|ww|xx)$"


def _steps(match: str, ends: str) -> list[str]:
    has = lambda text, pattern: f"{match}({text}, '{pattern}')"
    tail = lambda text, *suffixes: "(" + " OR ".join(f"{ends}({text}, '{s}')" for s in suffixes) + ")"
    cut = lambda n, w="w": f"left({w}, length({w}) - {n})"

    def table(rules: str, condition: str) -> str:
        pairs = sorted((r.split(">") for r in rules.split()), key=lambda p: -len(p[0]))
        return "CASE " + " ".join(f"WHEN {tail('w', a)} THEN CASE WHEN {has(cut(len(a)), condition)} THEN concat({cut(len(a))}, '{b}') ELSE w END" for a, b in pairs) + " ELSE w END"

    def tidy(w: str) -> str:
        return f"CASE WHEN {tail(w, 'at', 'bl', 'iz')} THEN concat({w}, 'e') WHEN {has(w, TWIN)} THEN {cut(1, w)} WHEN {has(w, ONE)} AND {has(w, SHORT)} THEN concat({w}, 'e') ELSE {w} END"

    four = sorted(STEP4.split() + ["ion"], key=lambda s: -len(s))
    return [
        f"CASE WHEN {tail('w', 'sses', 'ies')} THEN {cut(2)} WHEN {tail('w', 'ss')} THEN w WHEN {tail('w', 's')} THEN {cut(1)} ELSE w END",
        f"CASE WHEN {tail('w', 'eed')} THEN CASE WHEN {has(cut(3), SOME)} THEN {cut(1)} ELSE w END WHEN {tail('w', 'ed')} AND {has(cut(2), VOWEL)} THEN {tidy(cut(2))} WHEN {tail('w', 'ing')} AND {has(cut(3), VOWEL)} THEN {tidy(cut(3))} ELSE w END",
        f"CASE WHEN {tail('w', 'y')} AND {has(cut(1), VOWEL)} THEN concat({cut(1)}, 'i') ELSE w END",
        table(STEP2, SOME),
        table(STEP3, SOME),
        "CASE " + " ".join(f"WHEN {tail('w', s)} THEN CASE WHEN {has(cut(len(s)), MORE)}" + (f" AND {tail(cut(3), 's', 't')}" if s == "ion" else "") + f" THEN {cut(len(s))} ELSE w END" for s in four) + " ELSE w END",
        f"CASE WHEN {tail('w', 'e')} AND ({has(cut(1), MORE)} OR ({has(cut(1), ONE)} AND NOT {has(cut(1), SHORT)})) THEN {cut(1)} ELSE w END",
        f"CASE WHEN {tail('w', 'll')} AND {has('w', MORE)} THEN {cut(1)} ELSE w END",
    ]


def porter_stem(column: str) -> Column:
    """Stem of a column of lower-case words; words of up to two letters and words beyond a-z stay.

    Each step binds its input as a lambda variable, so the expression grows linearly however often the optimizer copies it.
    """
    text = column
    for step in _steps("regexp_like", "endswith"):
        text = f"transform(array({text}), w -> {step})[0]"
    stem = F.when(F.col(column).rlike("^[a-z]{3,}$"), F.expr(text)).otherwise(F.col(column))
    return F.coalesce(stem, F.lit(""))  # never null, so that no null check makes the chain run twice


def stem_words(words: DataFrame, column: str, into: str) -> DataFrame:
    return words.withColumn(into, porter_stem(column))


def stem_sql(relation: str, column: str, into: str) -> str:
    """DuckDB: a SELECT over ``relation`` with all its columns and the stem."""
    sql = f"SELECT *, {column} AS w FROM {relation}"
    for step in _steps("regexp_matches", "ends_with"):
        sql = f"SELECT * REPLACE ({step} AS w) FROM ({sql})"
    return f"SELECT * EXCLUDE (w), CASE WHEN regexp_matches({column}, '^[a-z]{{3,}}$') THEN w ELSE {column} END AS {into} FROM ({sql})"


@cache
def _plain() -> tuple:
    rules = [sorted((tuple(r.split(">")) for r in table.split()), key=lambda p: -len(p[0])) for table in (STEP2, STEP3)]
    return [re.compile(p).search for p in (SOME, MORE, ONE, VOWEL, SHORT, TWIN)], rules, sorted(STEP4.split() + ["ion"], key=lambda s: -len(s)), re.compile("[a-z]{3,}").fullmatch


def stem_word(w: str) -> str:
    """The same stem of one word, for tasks that see words in Python."""
    (some, more, one, vowel, short, twin), rules, four, known = _plain()
    if not known(w):
        return w
    if w.endswith(("sses", "ies")):
        w = w[:-2]
    elif w.endswith("s") and not w.endswith("ss"):
        w = w[:-1]
    if w.endswith("eed"):
        w = w[:-1] if some(w[:-3]) else w
    else:
        for end in ("ed", "ing"):
            if w.endswith(end) and vowel(w[: -len(end)]):
                w = w[: -len(end)]
                if w.endswith(("at", "bl", "iz")):
                    w += "e"
                elif twin(w):
                    w = w[:-1]
                elif one(w) and short(w):
                    w += "e"
                break
    if w.endswith("y") and vowel(w[:-1]):
        w = w[:-1] + "i"
    for table in rules:
        for a, b in table:
            if w.endswith(a):
                w = w[: len(w) - len(a)] + b if some(w[: len(w) - len(a)]) else w
                break
    for a in four:
        if w.endswith(a):
            stem = w[: len(w) - len(a)]
            if more(stem) and (a != "ion" or stem.endswith(("s", "t"))):
                w = stem
            break
    if w.endswith("e") and (more(w[:-1]) or (one(w[:-1]) and not short(w[:-1]))):
        w = w[:-1]
    return w[:-1] if w.endswith("ll") and more(w) else w
