"""Characters: views of a text, classes, pairs and longer n-grams, all as column expressions."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

# The closed lexicon of functional words, by language.
FUNCTION_WORDS: dict[str, str] = {
    "en": "the of and to a in is that it for was on with be by as this are at from",
    "fr": "de la le et les des en un du une que pour est qui par dans sur au pas avec",
    "de": "der die und in den von zu das mit sich auf für ist nicht dem im ein als des eine",
    "es": "de la que el en y los se del las por un no con su una es para al lo",
    "ja": "は が を に へ と で も の や か ね よ から まで より だけ など ので のに です ます でした ました だ である た て する した して いる ある ない れる られる せる させる こと もの",
}
#: A run of kana that is made of particles and auxiliaries alone is no word.
PARTICLE_RUN = "^(?:" + "|".join(sorted(FUNCTION_WORDS["ja"].split(), key=lambda w: (-len(w), w))) + ")+$"
ALL_FUNCTION_WORDS = sorted({w for ws in FUNCTION_WORDS.values() for w in ws.split()})

#: Class codes and the pattern of one character of each, tried in this order.
CLASS_PATTERNS = (("V", "[aeiou]"), ("C", "[a-z]"), ("K", r"\p{IsHan}"), ("H", r"\p{IsHiragana}"), ("T", r"\p{IsKatakana}"), ("A", r"\p{L}"), ("D", r"\p{N}"), ("P", r"[\p{P}\p{S}\p{Z}]"))
#: Runs of these are the units that a change of script ends.
RUN_PATTERN = r"\p{IsHan}+|\p{IsHiragana}+|\p{IsKatakana}+|[\p{L}&&[^\p{IsHan}\p{IsHiragana}\p{IsKatakana}]]+|\p{N}+"
WORD_PATTERN = r"(\p{L}+)"
NO_LETTERS = r"\P{L}+"
SEPARATORS = r"[^\p{L}\p{N}]+"


def text_of(col: str | Column) -> Column:
    return F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))


def run_on(col: str | Column) -> Column:
    """Lower case without separators: the form of a script that marks no word boundaries."""
    return F.regexp_replace(F.lower(text_of(col)), SEPARATORS, "")


def words_of(col: str | Column) -> Column:
    """The words of separated text."""
    return F.regexp_extract_all(F.lower(text_of(col)), F.lit(WORD_PATTERN), F.lit(1))


@lru_cache(maxsize=1)
def letter_table(spark: SparkSession) -> np.ndarray:
    """Packed bits by code point: the letters that words_of takes words to be made of."""
    points = "".join(map(chr, [*range(1, 0xD800), *range(0xE000, 0x110000)]))
    letters = spark.range(1).select(F.regexp_replace(F.lit(points), NO_LETTERS, "")).collect()[0][0]
    table = np.zeros(0x110000, bool)
    table[np.frombuffer(letters.encode("utf-32-le"), np.uint32)] = True
    return np.packbits(table)


def char_array(col: str | Column) -> Column:
    """Characters in order; an empty text has none."""
    col = F.col(col) if isinstance(col, str) else col
    return F.when(F.length(col) > 0, F.split(col, "")).otherwise(F.array().cast("array<string>"))


def gram_array(col: str | Column, n: int) -> Column:
    """Overlapping n-grams in order; none in a shorter text. Built from the characters by one pass for each place, since a substring by
    position reads its text from the beginning, which costs the square of a text's length."""
    col = F.col(col) if isinstance(col, str) else col
    chars, count = char_array(col), F.greatest(F.length(col) - (n - 1), F.lit(0))
    grams = F.slice(chars, 1, count)
    for k in range(2, n + 1):
        grams = F.zip_with(grams, F.slice(chars, k, count), lambda a, b: F.concat(a, b))
    return F.when(F.length(col) >= n, grams).otherwise(F.array().cast("array<string>"))


def char_class(col: str | Column) -> Column:
    """Class code of one character: V vowel, C consonant, A other letter, K Han, H hiragana, T katakana, D digit, P sign, O other."""
    col = F.col(col) if isinstance(col, str) else col
    out = F.when(F.lit(False), "")
    for code, pattern in CLASS_PATTERNS:
        out = out.when(col.rlike(f"^{pattern}"), code)
    return out.otherwise("O")


def class_runs(col: str | Column) -> Column:
    """Maximal runs of one script, in order; separators end runs and are dropped."""
    return F.regexp_extract_all(F.lower(text_of(col)), F.lit(f"({RUN_PATTERN})"), F.lit(1))


def occurrences(body: Column, term: Column) -> Column:
    """Non-overlapping occurrences of a term in unsegmented text."""
    return ((F.length(body) - F.length(F.replace(body, term, F.lit("")))) / F.length(term)).cast("bigint")
