"""Column expressions on text: tokens, n-grams, slugs and parts of addresses. All run inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

LETTERS = r"\p{L}+"


def tokens(text: Column) -> Column:
    """Runs of letters of the lower-cased text; none for null."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(LETTERS), F.lit(0))


def ngrams(words: Column, n: int, joiner: str = " ") -> Column:
    """All runs of n neighbouring words, joined; none if there are fewer."""
    last = F.size(words) - n + 1
    grams = F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.array_join(F.slice(words, i, n), joiner))
    return F.when(last >= 1, grams).otherwise(F.array().cast("array<string>"))


def char_bigrams(word: Column) -> Column:
    """Pairs of neighbouring characters of the word between two marks."""
    marked = F.concat(F.lit("^"), word, F.lit("$"))
    return F.transform(F.sequence(F.lit(1), F.length(marked) - 1), lambda i: F.substring(marked, i, F.lit(2)))


def clip_window(words: Column, size: int, anchor: Column | None = None) -> Column:
    """At most ``size`` words around the anchor's position (from 0), or the first ones."""
    if anchor is None:
        return F.slice(words, 1, size)
    start = F.greatest(F.lit(1), F.least(anchor + 1 - size // 2, F.size(words) - size + 1))
    return F.slice(words, start, size)


def capital(word: Column) -> Column:
    """The word with its first letter in upper case, one letter for one: those that would become several (a ligature) stay, and the sharp s has a capital of its own."""
    first = F.substring(word, 1, 1)
    upper, title = F.upper(first), F.initcap(first)
    return F.concat(F.when(first == "ß", "ẞ").when(F.length(upper) < 2, upper).when(F.length(title) < 2, title).otherwise(first), F.substring(word, F.lit(2), F.length(word)))


def slug(text: Column, n: int) -> Column:
    return F.array_join(F.slice(tokens(text), 1, n), "-")


def url_parts(url: Column) -> Column:
    """Lower-cased runs of letters and digits of an address' path, without its file ending."""
    path = F.regexp_replace(F.regexp_extract(F.lower(url), r"^[^:]*://[^/]*/([^?#]*)", 1), r"\.[a-z0-9]{1,4}$", "")
    return F.regexp_extract_all(path, F.lit(r"[\p{L}0-9]+"), F.lit(0))


def plain(html: Column) -> Column:
    """Markup replaced by spaces, the common entities decoded."""
    bare = F.regexp_replace(html, r"<[^>]*>", " ")
    for entity, sign in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        bare = F.replace(bare, F.lit(entity), F.lit(sign))
    return bare


def whole_word(text: Column, word: Column) -> Column:
    """How often the word occurs among the tokens."""
    return F.size(F.filter(tokens(text), lambda w: w == F.lower(word)))


def props_k(props: Column) -> Column:
    """The integer k of a JSON text like {"k": 7}; null where there is none."""
    return F.get_json_object(props, "$.k").try_cast("int")
