"""Column functions on text: tokens, rule labels, script, hashes. All stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# fixed values: the token alternatives, tried left to right
USER = "@[A-Za-z0-9_]+"
HASHTAG = "#[\\p{L}0-9_]+"
EMOTICON = "[:;=]-?[()DP]|[\\x{1F300}-\\x{1FAFF}]"
NUMBER = "[0-9]+(?:[.,][0-9]+)*"
WORD = "[\\p{L}\\p{M}]+(?:['’-][\\p{L}\\p{M}]+)*"
OTHER = "[^\\s\\p{L}\\p{M}0-9]"
TOKEN = "|".join([USER, HASHTAG, EMOTICON, NUMBER, WORD, OTHER])
EMOTICON_MARK = "☺"


def token_list(text: Column) -> Column:
    """Tokens of a text: user names, hashtags, emoticons, numbers and words whole, other signs alone."""
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(TOKEN), F.lit(0))


def hash_bucket(key: Column, salt: str, modulo: int = 10000) -> Column:
    """A repeatable number in [0, modulo) that any engine with md5 can compute."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(salt + ":"), key.cast("string"))), 1, 7), 16, 10).cast("bigint") % modulo


def rule_label(tok: Column) -> Column:
    """``other`` for user names, emoticons, numbers and punctuation, else null."""
    return F.when(tok.rlike(f"^(?:{USER})$") | tok.rlike(f"^(?:{EMOTICON})$") | ~tok.rlike("[\\p{L}]"), F.lit("other"))


def word_form(tok: Column) -> Column:
    """Lower-cased form without a hashtag sign."""
    return F.lower(F.regexp_replace(tok, "^#", ""))


def mask_emoticons(tok: Column) -> Column:
    return F.when(tok.rlike(f"^(?:{EMOTICON})$"), F.lit(EMOTICON_MARK)).otherwise(tok)


def latin_share(text: Column) -> tuple[Column, Column]:
    """Letters of a text, and how many are not Latin."""
    letters = F.length(F.regexp_replace(text, "[^\\p{L}]", ""))
    return letters, letters - F.length(F.regexp_replace(text, "[^\\p{IsLatin}]", ""))


def char_ngrams(form: Column, n: int | Column) -> Column:
    """All substrings of ``n`` characters, no padding; none for shorter forms."""
    size = F.length(form)
    width = F.lit(n) if isinstance(n, int) else n
    return F.when(size >= width, F.transform(F.sequence(F.lit(1), size - width + 1), lambda i: F.substring(form, i, width))).otherwise(F.array().cast("array<string>"))


def all_char_ngrams(form: Column, lo: int, hi: int) -> Column:
    return F.flatten(F.array(*[char_ngrams(form, n) for n in range(lo, hi + 1)]))
