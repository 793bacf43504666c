"""Text analysis with column functions: words, stop words, stems.

Null text has no words. Everything here stays in the JVM.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Short public stop lists.
STOPWORDS = {
    "en": ["a", "an", "and", "are", "as", "at", "be", "by", "for", "from", "in", "is", "it", "of", "on", "or", "that", "the", "this", "to", "was", "with"],
    "de": ["auch", "das", "dem", "den", "der", "des", "die", "ein", "eine", "für", "im", "in", "ist", "mit", "nicht", "sich", "und", "von", "zu"],
    "fr": ["au", "dans", "de", "des", "du", "elle", "en", "est", "et", "il", "la", "le", "les", "ou", "par", "pas", "pour", "que", "qui", "sur", "un", "une"],
    "es": ["al", "como", "con", "de", "del", "el", "en", "es", "la", "las", "los", "no", "para", "por", "que", "se", "su", "un", "una", "y"],
}
# Phrases that anchors carry whatever they point to.
ANCHOR_PHRASES = ["click here", "read more", "learn more", "home page", "back to top", "next page", "more", "here", "link", "home"]


def tokens(text: Column) -> Column:
    """Runs of letters, lower-cased."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}]+"), lambda w: w != "")


def without_stopwords(words: Column, lang: Column | None = None) -> Column:
    """words less the stop list of `lang` (all lists where it is null)."""
    every = sorted({w for ws in STOPWORDS.values() for w in ws})
    if lang is None:
        return F.filter(words, lambda w: ~w.isin(every))

    def less(listed: list[str]) -> Column:
        return F.filter(words, lambda w: ~w.isin(listed))

    out = F.when(lang == "en", less(STOPWORDS["en"]))
    for name in ("de", "fr", "es"):
        out = out.when(lang == name, less(STOPWORDS[name]))
    return out.otherwise(less(every))


def anchor_terms(anchor: Column) -> Column:
    """Words of an anchor text without boilerplate phrases and without stop words of any language."""
    text = F.lower(F.coalesce(anchor, F.lit("")))
    for phrase in ANCHOR_PHRASES:
        text = F.regexp_replace(text, rf"(^|[^\p{{L}}]){phrase}($|[^\p{{L}}])", " ")
    return without_stopwords(tokens(text))


# The stemmer's measures of a stem, over its letters: consonants without y at the start of a group, vowels with y.
_C, _V = "[^aeiou][^aeiouy]*", "[aeiouy][aeiou]*"
_M1 = f"^({_C})?{_V}{_C}"  # one group at least
_M2 = f"^({_C})?{_V}{_C}{_V}{_C}"  # two groups at least
_ONE = f"^({_C})?{_V}{_C}({_V})?$"  # exactly one
_VOWEL = f"^({_C})?[aeiouy]"
_SHORT = f"^{_C}[aeiouy][^aeiouwxy]$"
# Suffixes of the published algorithm.
_STEP2 = [("ational", "ate"), ("tional", "tion"), ("enci", "ence"), ("anci", "ance"), ("izer", "ize"), ("bli", "ble"), ("alli", "al"), ("entli", "ent"), ("eli", "e"), ("ousli", "ous"), ("ization", "ize"), ("ation", "ate"), ("ator", "ate"), ("alism", "al"), ("iveness", "ive"), ("fulness", "ful"), ("ousness", "ous"), ("aliti", "al"), ("iviti", "ive"), ("biliti", "ble"), ("logi", "log")]
_STEP3 = [("icate", "ic"), ("ative", ""), ("alize", "al"), ("iciti", "ic"), ("ical", "ic"), ("ful", ""), ("ness", "")]
_STEP4 = ["al", "ance", "ence", "er", "ic", "able", "ible", "ant", "ement", "ment", "ent", "ou", "ism", "ate", "iti", "ous", "ive", "ize"]


class _Dialect:
    """The few spellings in which two SQL engines differ."""

    def __init__(self, match: str):
        self.match = match

    def like(self, x: str, pattern: str) -> str:
        return self.match.format(x=x, p=pattern)


SPARK = _Dialect("({x} rlike '{p}')")
DUCK = _Dialect("regexp_matches({x}, '{p}')")


def _ends(w: str, suffix: str) -> str:
    return f"(right({w}, {len(suffix)}) = '{suffix}' and length({w}) > {len(suffix)})"


def _less(w: str, n: int) -> str:
    return f"substr({w}, 1, length({w}) - {n})"


def porter_steps(w: str, d: _Dialect) -> list[str]:
    """SQL of each step over the word `w`, to be applied one after another."""

    def mapped(table, least):
        arms = [f"when {_ends(w, a)} then case when {d.like(_less(w, len(a)), least)} then concat({_less(w, len(a))}, '{b}') else {w} end" for a, b in sorted(table, key=lambda x: -len(x[0]))]
        return f"case when length({w}) < 3 then {w} {' '.join(arms)} else {w} end"

    plural = f"""case when length({w}) < 3 then {w} when {_ends(w, 'sses')} or {_ends(w, 'ies')} then {_less(w, 2)} when right({w}, 2) = 'ss' then {w} when {_ends(w, 's')} then {_less(w, 1)} else {w} end"""

    def tidy(s):
        last, before = f"right({s}, 1)", f"substr({s}, length({s}) - 1, 1)"
        return f"""case when right({s}, 2) in ('at', 'bl', 'iz') then concat({s}, 'e')
          when length({s}) > 1 and {last} = {before} and {last} not in ('a', 'e', 'i', 'o', 'u', 'y', 'l', 's', 'z') then {_less(s, 1)}
          when {d.like(s, _SHORT)} then concat({s}, 'e') else {s} end"""

    past = f"""case when length({w}) < 3 then {w} when {_ends(w, 'eed')} then case when {d.like(_less(w, 3), _M1)} then {_less(w, 1)} else {w} end
      when {_ends(w, 'ed')} then case when {d.like(_less(w, 2), _VOWEL)} then {tidy(_less(w, 2))} else {w} end
      when {_ends(w, 'ing')} then case when {d.like(_less(w, 3), _VOWEL)} then {tidy(_less(w, 3))} else {w} end else {w} end"""
    final_y = f"case when length({w}) >= 3 and {_ends(w, 'y')} and {d.like(_less(w, 1), _VOWEL)} then concat({_less(w, 1)}, 'i') else {w} end"
    ion = f"when ({_ends(w, 'sion')} or {_ends(w, 'tion')}) then case when {d.like(_less(w, 3), _M2)} then {_less(w, 3)} else {w} end"
    dropped = " ".join(f"when {_ends(w, a)} then case when {d.like(_less(w, len(a)), _M2)} then {_less(w, len(a))} else {w} end" for a in sorted(_STEP4, key=lambda x: -len(x)))
    step4 = f"case when length({w}) < 3 then {w} {dropped} {ion} else {w} end"
    stem = _less(w, 1)
    final_e = f"case when length({w}) >= 3 and {_ends(w, 'e')} and ({d.like(stem, _M2)} or ({d.like(stem, _ONE)} and not {d.like(stem, _SHORT)})) then {stem} else {w} end"
    double_l = f"case when length({w}) >= 3 and right({w}, 2) = 'll' and {d.like(w, _M2)} then {_less(w, 1)} else {w} end"
    return [plural, past, final_y, mapped(_STEP2, _M1), mapped(_STEP3, _M1), step4, final_e, double_l]


def stems(words: DataFrame, column: str = "term", out: str = "stem") -> DataFrame:
    """words with the stem of `column`. Give it the distinct vocabulary and join back: it is far smaller than the text."""
    df = words.withColumn(out, F.col(column))
    for step in porter_steps(out, SPARK):
        df = df.withColumn(out, F.expr(step))
    return df


def porter_sql(relation: str, column: str = "term", out: str = "stem") -> str:
    """The same steps as nested selects for the other engine."""
    sql = f"SELECT *, {column} AS {out} FROM {relation}"
    for step in porter_steps(out, DUCK):
        sql = f"SELECT * REPLACE ({step} AS {out}) FROM ({sql})"
    return sql
