"""Which keywords a row contains."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from prefsearch.catalog import Relation

#: Fixed value: what separates tokens.
SEPARATORS = r"[^\p{L}\p{N}#_]+"


def text_of(relation: Relation) -> Column:
    return F.lower(F.concat_ws(" ", *(F.expr(t) for t in relation.texts))) if relation.texts else F.lit("")


def token_list(text: Column) -> Column:
    """Tokens in order, with repeats."""
    return F.filter(F.split(text, SEPARATORS), lambda t: t != "")


def tokens_of(relation: Relation) -> Column:
    """Set of a row's tokens."""
    return F.array_distinct(token_list(text_of(relation)))


def contains_phrase(tokens: Column, phrase: str) -> Column:
    """The phrase's words stand side by side in the token list."""
    words = phrase.lower().split()
    starts = F.sequence(F.lit(1), F.greatest(F.size(tokens) - len(words) + 1, F.lit(1)))
    wanted = F.array(*(F.lit(w) for w in words))
    return F.exists(starts, lambda i: F.slice(tokens, i, len(words)) == wanted)


def contains(relation: Relation, keyword: str, mode: str = "token") -> Column:
    """token: one of the row's tokens; value: a whole column's value; phrase: adjacent tokens."""
    if mode == "token":
        return F.array_contains(token_list(text_of(relation)), keyword)
    if mode == "value":
        same = [F.coalesce(F.lower(F.expr(t)) == keyword.lower(), F.lit(False)) for t in relation.texts] or [F.lit(False)]
        return F.array_contains(F.array(*same), True)
    if mode == "phrase":
        return contains_phrase(token_list(text_of(relation)), keyword)
    raise ValueError(f"unknown mode {mode!r}")
