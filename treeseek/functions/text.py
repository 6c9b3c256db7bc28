"""Node text, tokens, keywords and phrases."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = r"[\p{L}\p{N}]+"
#: Attributes that never belong to a node's text.
EXCLUDED = frozenset({"code", "codeSystem", "id", "root", "extension", "templateId", "sys"})


def tokens(text: Column, stem: str = "none") -> Column:
    """Lower-cased runs of letters and digits; ``stem='plural_s'`` drops a final s of longer words."""
    out = F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0))
    return out if stem == "none" else F.transform(out, lambda t: F.regexp_replace(t, "(?<=..)s$", ""))


def node_text(tag: Column, attrs: Column, content: Column, exclude: frozenset[str] = EXCLUDED) -> Column:
    """Tag, names and values of the attributes that aren't excluded, content."""
    kept = F.map_filter(attrs, lambda k, _: ~k.isin(sorted(exclude)))
    words = F.flatten(F.transform(F.array_sort(F.map_entries(kept)), lambda e: F.array(e["key"], e["value"])))
    return F.trim(F.concat_ws(" ", tag, F.coalesce(words, F.array().cast("array<string>")), content))


def code_ref(attrs: Column, system: str = "sys", concept: str = "code") -> Column:
    """``struct(system, concept)`` from two attributes; null where either is missing or no number."""
    number = F.element_at(attrs, concept).try_cast("long")
    return F.when(number.isNotNull() & F.element_at(attrs, system).isNotNull(), F.struct(F.element_at(attrs, system).alias("system"), number.alias("concept")))


def phrase_tf(words: Column, phrase: list[str]) -> Column:
    """How often the words hold the phrase as a run."""
    n = len(phrase)
    if n == 1:
        return F.size(F.filter(words, lambda w: w == phrase[0]))
    whole = F.array(*[F.lit(w) for w in phrase])
    starts = F.sequence(F.lit(1), F.size(words) - n + 1)
    return F.when(F.array_contains(words, phrase[0]) & (F.size(words) >= n), F.size(F.filter(starts, lambda i: F.slice(words, i, n) == whole))).otherwise(0)


def held_tf(words: Column, phrase: Column, longest: int) -> Column:
    """``phrase_tf`` of a column of phrases of up to ``longest`` words, whose first word the words hold."""
    one = F.size(F.filter(words, lambda w: w == F.get(phrase, F.lit(0))))
    if longest < 2:
        return one
    n = F.size(phrase)
    starts = F.sequence(F.lit(1), F.size(words) - n + 1)
    return F.when(n == 1, one).when(F.size(words) >= n, F.size(F.filter(starts, lambda i: F.slice(words, i, n) == phrase))).otherwise(0)


def parse_keyword(keyword: str) -> list[str]:
    """Tokens of a keyword; several make it a phrase."""
    import regex

    return regex.findall(WORD, keyword.lower())
