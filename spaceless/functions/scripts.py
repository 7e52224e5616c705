"""Character types, script projection, and cutting text into sentences, tokens and script runs."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Sentence and token patterns, the letters of the given languages, first letters of the target scripts.
SENTENCE = r"[^\n.!?]+[.!?]*"
TOKEN = r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]"
LETTERS = "abcdefghijklmnopqrstuvwxyzäöüßéèêçñóí"
FIRST = {"hiragana": 0x3042, "katakana": 0x30A2, "kanji": 0x4E64}
SCRIPT = {name: "".join(chr(first + i) for i in range(len(LETTERS))) for name, first in FIRST.items()}

#: Regular expressions of the character types of each profile; what fits none is punctuation.
PROFILES: dict[str, dict[str, str]] = {
    "japanese": {
        "kanji": r"[\x{4E00}-\x{9FFF}\x{3005}]",
        "hiragana": r"[\x{3041}-\x{309F}]",
        "katakana": r"[\x{30A0}-\x{30FF}\x{FF66}-\x{FF9F}]",
        "roman": r"[A-Za-z\x{FF21}-\x{FF3A}\x{FF41}-\x{FF5A}]",
        "digit": r"[0-9\x{FF10}-\x{FF19}]",
    },
    "latin_case": {"lower": r"[a-z]", "accented": r"[äöüßéèêçñóí]", "upper": r"[A-ZÄÖÜÉÈÊÇÑÓÍ]", "digit": r"[0-9]"},
    "vowel_consonant": {"vowel": r"[aeiouäöüéèêóíAEIOUÄÖÜÉÈÊÓÍ]", "consonant": r"[b-df-hj-np-tv-zßçñB-DF-HJ-NP-TV-ZÇÑ]", "digit": r"[0-9]"},
}


def sentences(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(SENTENCE), F.lit(0))


def gold_tokens(sentence: Column) -> Column:
    """Runs of letters and digits, or single other signs."""
    return F.regexp_extract_all(sentence, F.lit(TOKEN), F.lit(0))


def project(word: Column, function_words: Column) -> Column:
    """Rewrite a word into one of three scripts: function words, capitalised words, others."""
    low, first = F.lower(word), F.substring(word, 1, 1)
    into = lambda s: F.translate(low, LETTERS, SCRIPT[s])
    return F.when(F.array_contains(function_words, low), into("hiragana")).when(first != F.lower(first), into("katakana")).otherwise(into("kanji"))


def run_pattern(profile: str) -> str:
    """A maximal run of one type, or a single punctuation mark."""
    kinds = PROFILES[profile].values()
    return "|".join(f"{k}+" for k in kinds) + r"|[\s\S]"


def script_runs(text: Column, profile: str = "japanese") -> Column:
    """The text cut wherever the character type changes."""
    return F.regexp_extract_all(text, F.lit(run_pattern(profile)), F.lit(0))


def char_type(letter: Column, profile: str = "japanese") -> Column:
    """Type of the first letter of a string."""
    case = F
    for name, pattern in PROFILES[profile].items():
        case = case.when(letter.rlike(f"^{pattern}"), name)
    return case.otherwise("punctuation")


def spans(words: Column) -> Column:
    """array<struct<k, b, e, w>>: positions of consecutive words in their concatenation."""
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<k:int,b:int,e:int,w:string>>").alias("out"))

    def step(acc: Column, w: Column) -> Column:
        end = acc["at"] + F.length(w)
        span = F.struct(F.size(acc["out"]).alias("k"), acc["at"].alias("b"), end.alias("e"), w.alias("w"))
        return F.struct(end.alias("at"), F.array_append(acc["out"], span).alias("out"))

    return F.aggregate(words, start, step, lambda acc: acc["out"])
