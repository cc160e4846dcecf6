"""Text normalisation and counting as column expressions that stay inside generated code.

Null is null unless a function says otherwise. Token strings are joined by one blank.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Characters to strip, and entities with their symbols (the ampersand comes last).
SOFT_HYPHEN, ZERO_WIDTH_SPACE = "\u00ad", "\u200b"
ENTITIES = [
    ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&apos;", "'"), ("&#39;", "'"), ("&#124;", "|"), ("&#91;", "["),
    ("&#93;", "]"), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&"),
]
#: Stands for a bound apostrophe while marks are parted; a letter that no language here writes.
_APOSTROPHE = "\ua78c"
#: Letters that count for a language; ``letters`` is any letter, ``ascii`` the standard alphabet.
ALPHABETS = {"letters": r"\p{L}", "ascii": "A-Za-z", "de": "A-Za-zÄÖÜäöüß", "en": "A-Za-z", "fr": r"\p{L}", "es": r"\p{L}"}


def strip_invisible(text: Column) -> Column:
    """Without soft hyphens and zero-width spaces."""
    return F.translate(text, SOFT_HYPHEN + ZERO_WIDTH_SPACE, "")


def replace_hash(text: Column, to: str = "_") -> Column:
    """The reserved separator ``#`` becomes ``to``."""
    return F.replace(text, F.lit("#"), F.lit(to))


def unescape_entities(text: Column) -> Column:
    """Escaped characters become their symbols, each level once."""
    for name, symbol in ENTITIES:
        text = F.replace(text, F.lit(name), F.lit(symbol))
    return text


def squeeze_ws(text: Column) -> Column:
    """Runs of white space become one blank; none at the ends."""
    return F.trim(F.regexp_replace(text, r"\s+", " "))


def token_string(text: Column, lang: str = "generic") -> Column:
    """Tokens joined by blanks: every mark that is neither letter, digit nor ``_`` stands alone.

    Apostrophes differ by language: ``en`` binds one to the letters after it, ``fr`` and ``es`` to those
    before it, ``de`` and ``generic`` part it from both. No look-behind, so that the SQL oracle's
    engine agrees.
    """
    if lang == "en":
        text = F.regexp_replace(text, r"(\p{L})'(\p{L})", f"$1 {_APOSTROPHE}$2")
    elif lang in ("fr", "es"):
        text = F.regexp_replace(text, r"(\p{L})'(\p{L})", f"$1{_APOSTROPHE} $2")
    spaced = F.regexp_replace(text, "([^\\p{L}\\p{N}\\s_])", " $1 ")
    joined = squeeze_ws(spaced)
    return F.replace(joined, F.lit(_APOSTROPHE), F.lit("'")) if lang in ("en", "fr", "es") else joined


def tokenize(text: Column, lang: str = "generic") -> Column:
    """The tokens as an array; no tokens for a blank text."""
    joined = token_string(text, lang)
    return F.when(joined == "", F.array().cast("array<string>")).otherwise(F.split(joined, " "))


def mask_numbers(tokens: Column, symbol: str = "$num") -> Column:
    """Tokens that are numbers become the category symbol (for count models)."""
    return F.transform(tokens, lambda t: F.when(t.rlike(r"^[0-9]+([.,][0-9]+)*$"), F.lit(symbol)).otherwise(t))


def n_tokens(text: Column) -> Column:
    """Tokens of a blank-joined string; null and blank give 0."""
    return F.coalesce(F.regexp_count(text, F.lit(r"\S+")), F.lit(0))


def n_with_letter(text: Column, alphabet: str = "letters") -> Column:
    """Tokens with a letter of the alphabet; null gives 0.

    Everything else within tokens is deleted and the remaining runs are counted, which is linear even
    on a very long token without letters.
    """
    kept = F.regexp_replace(text, rf"[^\s{ALPHABETS[alphabet]}]+", "")
    return F.coalesce(F.regexp_count(kept, F.lit(r"\S+")), F.lit(0))


def n_chars(text: Column, tokens: Column) -> Column:
    """Characters of the tokens of a blank-joined string, without the blanks."""
    return F.coalesce(F.length(text), F.lit(0)) - F.greatest(tokens - 1, F.lit(0))


def word_distance(a: Column, b: Column, limit: Column | int | None = None) -> Column:
    """Word edit distance of two token arrays, up to ``limit`` (-1 beyond it).

    Distinct words of both sides become one character each, so Spark's own banded character distance
    does the work. Characters are taken from U+4E00 on, where 20,000 neighbours are free.
    """
    words = F.array_distinct(F.concat(a, b))

    def coded(side):
        return F.array_join(F.transform(side, lambda w: _letter(F.array_position(words, w))), "")

    if limit is None:
        return F.levenshtein(coded(a), coded(b))
    return F.call_function("levenshtein", coded(a), coded(b), F.lit(limit) if isinstance(limit, int) else limit)


def _letter(k: Column) -> Column:
    """The k-th character from U+4E00 on, built from its UTF-16 bytes."""
    return F.decode(F.unhex(F.lpad(F.hex(k + 0x4E00), 4, "0")), "UTF-16BE")


def has_run(tokens: Column, run: int = 3) -> Column:
    """Whether ``run`` neighbouring tokens are equal."""
    last = F.size(tokens) - run + 1
    at = F.sequence(F.lit(1), F.greatest(last, F.lit(1)))
    same = F.exists(
        at,
        lambda i: F.forall(F.sequence(F.lit(1), F.lit(run - 1)), lambda k: F.get(tokens, i - 1) == F.get(tokens, i - 1 + k)),
    )
    return F.coalesce((last >= 1) & same, F.lit(False))
