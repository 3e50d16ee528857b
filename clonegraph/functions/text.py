"""Tokens, normalisation levels and features of blocks, as columns.

Levels are nested: root(type(specific(x))), so blocks equal at a finer level are equal at a coarser
one. The first token of a block plays the mnemonic and keeps its specific form at every level.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Fixed value: a token is a run of characters other than ASCII white space and punctuation.
TOKEN = r"[^\x09-\x0D\x20-\x2F\x3A-\x40\x5B-\x60\x7B-\x7E]+"
BETWEEN = r"[\x09-\x0D\x20-\x2F\x3A-\x40\x5B-\x60\x7B-\x7E]+"  # what lies between tokens
LEVELS = ("none", "specific", "type", "root")
FAMILIES = ("mnemonic", "operand", "ngram")


def form(raw: Column) -> Column:
    """The comparison form of a block: trimmed, lower case, no full stops at the end."""
    return F.regexp_replace(F.lower(F.trim(raw)), r"\.+$", "")


def tokenize(raw: Column) -> Column:
    """The tokens in order; cutting at what lies between costs a fraction of extracting them one by one."""
    return F.array_remove(F.split(F.coalesce(raw, F.lit("")), BETWEEN), "")


def specific_norm(raw: Column) -> Column:
    """Specific forms of the tokens, joined by single spaces; of a whole text at once."""
    words = F.trim(F.regexp_replace(F.coalesce(raw, F.lit("")), BETWEEN, " "))
    return F.regexp_replace(F.lower(words), "[1-9]", "0")


def specific(token: Column) -> Column:
    return F.regexp_replace(F.lower(token), "[0-9]", "0")


def type_of(token: Column) -> Column:
    """Numbers by magnitude, words by first letter and length class; from the specific form."""
    n = F.length(token)
    size = F.when(n <= 3, "s").when(n <= 6, "m").otherwise("l")
    return F.when(token.rlike("^0+$"), F.concat(F.lit("#"), F.least(n, F.lit(9)).cast("string"))).otherwise(F.concat(F.substring(token, 1, 1), size))


def root_of(token: Column) -> Column:
    """NUM, WORD or OTHER; from the type form."""
    return F.when(token.startswith("#"), "NUM").when(token.startswith("0"), "OTHER").otherwise("WORD")


def normalize(tokens: Column, level: str) -> Column:
    """Tokens of a block at a level."""
    if level == "none":
        return tokens
    fine = F.transform(tokens, specific)
    if level == "specific":
        return fine
    coarse = (lambda t: type_of(t)) if level == "type" else (lambda t: root_of(type_of(t)))
    return F.transform(fine, lambda t, i: F.when(i == 0, t).otherwise(coarse(t)))


def ngrams(tokens: Column, n: int, ordered: bool = True) -> Column:
    """Runs of n tokens joined by spaces; unordered ones are sorted inside."""
    many = F.size(tokens) - (n - 1)
    part = lambda i: F.slice(tokens, i, F.lit(n))
    run = (lambda i: F.array_join(part(i), " ")) if ordered else (lambda i: F.array_join(F.array_sort(part(i)), " "))
    return F.when(many > 0, F.transform(F.sequence(F.lit(1), F.greatest(many, F.lit(1))), run)).otherwise(F.array().cast("array<string>"))


def features(tokens: Column, families=FAMILIES, n=(2,)) -> Column:
    """Feature strings of a block, repeats kept: mnemonics, mnemonic with operand, mnemonic n-grams."""
    parts = []
    if "mnemonic" in families:
        parts.append(F.transform(tokens, lambda t: F.concat(F.lit("m:"), t)))
    if "operand" in families:
        parts.append(F.transform(F.slice(tokens, 2, F.greatest(F.size(tokens), F.lit(1))), lambda t: F.concat(F.lit("o:"), F.element_at(tokens, 1), F.lit("|"), t)))
    if "ngram" in families:
        parts += [F.transform(ngrams(tokens, k), lambda g: F.concat(F.lit("g:"), g)) for k in n]
    return F.concat(*parts)
