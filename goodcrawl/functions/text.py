"""Words, phrases and lengths of text, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Prepositions that may join the outer words of a three-word phrase.
PREPOSITIONS = {
    "en": ("of", "in", "for", "on", "with", "by", "to", "from", "at"),
    "de": ("von", "in", "für", "auf", "mit", "zu", "bei", "aus", "nach"),
    "fr": ("de", "en", "pour", "sur", "avec", "par", "dans", "chez"),
    "es": ("de", "en", "por", "con", "para", "sobre", "sin", "desde"),
}
LETTERS = r"\p{L}+"


def all_prepositions() -> tuple[str, ...]:
    return tuple(sorted({w for ws in PREPOSITIONS.values() for w in ws}))


def words(text: Column, lower: bool = True) -> Column:
    """Runs of letters in order; null and empty texts have none."""
    text = F.coalesce(text, F.lit(""))
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(LETTERS), F.lit(0))


def phrases(ws: Column, prepositions=None, bridge: bool = True, keep_inner: bool = False) -> Column:
    """Two-word phrases of a word array, then three-word ones whose middle word is a preposition.

    With ``bridge``, pairs that begin or end in a preposition are left out unless ``keep_inner``, and a three-word phrase
    needs other words at its ends.
    """
    found = sorted(all_prepositions() if prepositions is None else prepositions)
    # a lambda is interpreted for each word: one look into a hash set for it, and then flags; of a text's words only few are bridges
    flags = F.transform(ws, lambda w: w.isin(found)) if bridge else None
    at = lambda last: F.when(F.size(ws) > last, F.sequence(F.lit(0), F.size(ws) - 1 - last)).otherwise(F.expr("CAST(array() AS ARRAY<INT>)"))
    w = lambda i: F.get(ws, i)
    none = F.expr("CAST(array() AS ARRAY<STRING>)")
    pair = lambda i: F.concat_ws(" ", w(i), w(i + 1))
    if not bridge:
        return F.transform(at(1), pair)

    def made(is_prep: Column) -> Column:
        f = lambda i: F.get(is_prep, i)
        pairs = F.transform(at(1) if keep_inner else F.filter(at(1), lambda i: ~(f(i) | f(i + 1))), pair)
        joined = F.filter(at(2), lambda i: f(i + 1) & ~f(i) & ~f(i + 2))
        return F.concat(pairs, F.transform(joined, lambda i: F.concat_ws(" ", w(i), w(i + 1), w(i + 2))))

    # the flags are bound to a lambda's variable, so that they are made once for a text
    return F.coalesce(F.get(F.transform(F.array(flags), made), F.lit(0)), none)


def doc_length(text: Column, unit: str = "chars") -> Column:
    text = F.coalesce(text, F.lit(""))
    return (F.length(text) if unit == "chars" else F.size(words(text))).cast("long")


def fold(key: Column, folds: int = 4) -> Column:
    """Fold of a row by the first eight digits of its id's md5."""
    return (F.conv(F.substring(F.md5(key.cast("string").cast("binary")), 1, 8), 16, 10).cast("long") % folds).cast("int")


def md5_order(prefix: str, key: Column) -> Column:
    """A fixed random order of rows."""
    return F.md5(F.concat(F.lit(prefix), key.cast("string")).cast("binary"))
