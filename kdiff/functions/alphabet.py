"""Foldings of text to small alphabets, as columns; they give the same in Spark and in SQL engines."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

LETTERS27 = "abcdefghijklmnopqrstuvwxyz "
LETTERS4 = "acgtacgtacgtacgtacgtacgtacg"


def fold27(text: Column) -> Column:
    """a-z and the space; all else goes."""
    return F.regexp_replace(F.lower(text), "[^a-z ]", "")


def fold4(text: Column) -> Column:
    """Four letters: the 27 of ``fold27`` dealt in turn."""
    return F.translate(fold27(text), LETTERS27, LETTERS4)


def reverse_complement(seq: Column) -> Column:
    return F.reverse(F.translate(seq, "acgt", "tgca"))


FOLDS = {"fold27": fold27, "fold4": fold4, "none": lambda c: c}
