"""Folding of text to small alphabets, and reverse complements, as column functions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

LETTERS = "abcdefghijklmnopqrstuvwxyz "
#: The 27 letters cycled over four, and an involution of the 27 that turns each strand into the other.
FOUR = "".join("ACGT"[k % 4] for k in range(27))
PAIRED = LETTERS[::-1]


def fold_text(text: Column | str) -> Column:
    """Lower case a-z, every run of other characters one space: 27 letters. Null stays null."""
    return F.regexp_replace(F.lower(text), "[^a-z]+", " ")


def fold4(text: Column | str) -> Column:
    """fold_text over the four letters A, C, G, T."""
    return F.translate(fold_text(text), LETTERS, FOUR)


def revcomp(seq: Column | str, pairs: tuple[str, str] = ("ACGT", "TGCA")) -> Column:
    """The other strand: reversed, letters exchanged by pairs."""
    return F.reverse(F.translate(seq, *pairs))


def coded(value: Column, codes: dict[str, str]) -> Column:
    """One character for each of the known values, null for others."""
    out = F.lit(None).cast("string")
    for name, ch in codes.items():
        out = F.when(value == name, F.lit(ch)).otherwise(out)
    return out


#: Fixed one-letter codes of the given tables' values.
EVENT_CODES = {"view": "v", "click": "c", "error": "e", "purchase": "p", "signup": "s"}
TYPE_CODES = {"STANDARD": "t", "ECONOMY": "e", "PROMO": "p", "LARGE": "l", "SMALL": "s", "MEDIUM": "m"}
