"""Feature text and n-grams as column expressions; all of it stays in Catalyst."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Words for comment-loading elements by language (fixed values); the first row is the method's, the others translate it.
KEYWORDS = {
    "en": ("comment", "discussion", "discuss", "reply"),
    "de": ("kommentar", "diskussion", "diskutier", "antwort"),
    "es": ("comentario", "discusión", "discutir", "respuesta"),
    "fr": ("commentaire", "discussion", "discuter", "répon"),
}


def letters(text: Column, gap: str = "") -> Column:
    """Lower-case letters of a text; each run of other characters becomes ``gap``."""
    return F.lower(F.trim(F.regexp_replace(text, "[^\\p{L}]+", gap)) if gap else F.regexp_replace(text, "[^\\p{L}]+", ""))


def alpha_text(text: Column, attr_values: Column, boundary: str = "none") -> Column:
    """Letters of an element's text and attribute values.

    ``none``: one letter stream; ``space``: other characters become a space; ``value``: values are kept apart by a line
    break, which no n-gram crosses if :func:`char_ngrams` is told so.
    """
    if boundary == "value":
        parts = F.transform(F.concat(F.array(F.coalesce(text, F.lit(""))), F.coalesce(attr_values, F.array())), lambda v: letters(v))
        return F.array_join(F.filter(parts, lambda v: v != ""), "\n")
    joined = F.concat_ws(" " if boundary == "space" else "", text, attr_values)
    return letters(joined, " " if boundary == "space" else "")


def char_ngrams(col: Column, n: int = 3, apart: str | None = None) -> Column:
    """All character n-grams in order, repeats included; texts shorter than ``n`` give none."""

    def of(s: Column) -> Column:
        # The characters are bound once, as a lambda's variable: picking them by position from the text would be quadratic.
        none = F.array().cast("array<string>")
        grams = lambda c: F.transform(F.sequence(F.lit(0), F.size(c) - n), lambda i: F.concat(*(F.get(c, i + k) for k in range(n))))
        chars = F.regexp_extract_all(s, F.lit("(?s)."), F.lit(0))
        return F.get(F.transform(F.array(chars), lambda c: F.when(F.size(c) >= n, grams(c)).otherwise(none)), F.lit(0))

    if apart is not None:
        return F.flatten(F.transform(F.split(F.coalesce(col, F.lit("")), apart), of))
    return of(F.coalesce(col, F.lit("")))


def unescape_entities(col: Column) -> Column:
    """The five common character references, in SQL; page kernels know the full table."""
    out = col
    for ref, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        out = F.replace(out, F.lit(ref), F.lit(char))
    return out


def keyword_match(text: Column, lang: Column) -> Column:
    """Whether a text holds a keyword of its language; unknown languages use the English words."""
    low = F.lower(F.coalesce(text, F.lit("")))
    has = lambda words: F.array_contains(F.transform(F.array(*map(F.lit, words)), lambda w: low.contains(w)), True)
    out = has(KEYWORDS["en"])
    for code in ("de", "es", "fr"):
        out = F.when(lang == code, has(KEYWORDS[code]) | has(KEYWORDS["en"][:1])).otherwise(out)
    return out
