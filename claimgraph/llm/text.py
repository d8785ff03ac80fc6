"""Shared definitions of the text operators: what a word, a fold and a repeated pass is."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: ASCII white space, as a Java/RE2 character class body.
SPACE = r"\x20\x09-\x0D"
WORD = rf"[^{SPACE}]+"
#: For bytes.translate: A-Z to a-z, nothing else.
LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def n_words(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def fold(doc_id: str, folds: int) -> Column:
    """crc32 of the id written as text, modulo ``folds``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % F.lit(folds)


def lower_words(text: str | None) -> list[bytes]:
    """ASCII-lower-cased words as UTF-8; bytes.split() without argument splits at exactly the class SPACE."""
    return (text or "").encode("utf-8", "surrogatepass").translate(LOWER).split()
