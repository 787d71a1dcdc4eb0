"""Text to tokens and phrases with built-in functions only."""

from __future__ import annotations

from functools import lru_cache
from importlib import resources

from pyspark.sql import Column
from pyspark.sql import functions as F

TOKEN = r"[\p{L}\p{N}]+|[^\p{L}\p{N} ]"
BREAK = "\u0001"
LANGUAGES = ("english", "french", "german", "spanish")

#: The rules of domain cleaning, (what it masks, pattern).
DOMAIN_RULES = (
    ("email", r"[\p{L}\p{N}._+-]+@[\p{L}\p{N}-]+\.[\p{L}\p{N}.-]+"),
    ("url", r"https?://[^ \n]+"),
    ("address", r"[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}"),
    ("phone", r"\+?[0-9]{1,3}[ -]\(?[0-9]{2,4}\)?[ -][0-9]{3}[ -]?[0-9]{4}"),
    ("number", r"[0-9]{6,}"),
    ("marker", r"#{2,}|\*{2,}|\${2,}|&{2,}|%{2,}|\|"),
)


@lru_cache
def stopwords(languages: tuple[str, ...] = LANGUAGES) -> tuple[str, ...]:
    """The public stop lists of Spark's own stop-word remover (``stoplists/*.txt``), cut into the words our tokens are."""
    found: set[str] = set()
    for name in languages:
        for line in (resources.files(__package__) / "stoplists" / f"{name}.txt").read_text("utf-8").splitlines():
            found.update(p for p in line.strip().lower().replace("’", "'").split("'") if p.isalpha())
    return tuple(sorted(found))


def token_stream(text: Column) -> Column:
    """Lower-cased words, and every other character but spaces as a token of its own."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(TOKEN), F.lit(0))


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(r"[\p{L}\p{N}]+"), F.lit(0))


def breaks(t: Column, stops: tuple[str, ...], markers: tuple[str, ...] = (), number_policy: str = "keep", min_word_len: int = 1) -> Column:
    """Whether a token ends a phrase."""
    out = t.isin(*stops, *markers) | ~t.rlike(r"^[\p{L}\p{N}]")
    if number_policy == "break":
        out = out | t.rlike(r"^\p{N}+$")
    if min_word_len > 1:
        out = out | (F.length(t) < min_word_len)
    return out


def mark_breaks(tokens: Column, stops: tuple[str, ...], markers: tuple[str, ...] = (), number_policy: str = "keep", min_word_len: int = 1) -> Column:
    """Tokens with stop words, punctuation and markers replaced by the break symbol."""
    return F.transform(tokens, lambda t: F.when(breaks(t, stops, markers, number_policy, min_word_len), F.lit(BREAK)).otherwise(t))


def phrase_runs(marked: Column) -> Column:
    """Maximal runs of words between breaks, as strings."""
    return F.filter(F.transform(F.split(F.array_join(marked, " "), BREAK), lambda p: F.trim(p)), lambda p: p != "")


def masked(text: Column, rules: tuple[tuple[str, str], ...] = DOMAIN_RULES) -> Column:
    """Domain cleaning: names of mail boxes, hosts, phones and markers become blanks."""
    for _, pattern in rules:
        text = F.regexp_replace(text, pattern, " ")
    return text


def strip_tags(html: Column) -> Column:
    """Page text: scripts, styles, comments and tags removed, common entities decoded, blanks folded."""
    out = F.regexp_replace(F.coalesce(html, F.lit("")), r"(?is)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->", " ")
    out = F.regexp_replace(out, r"<[^>]*>", " ")
    for entity, ch in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(ch))
    return F.trim(F.regexp_replace(out, r"[ \t\n\r\f]+", " "))
