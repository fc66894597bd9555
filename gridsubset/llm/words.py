"""Words, as the operators on documents count them: runs of anything but ASCII white space."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(text: Column) -> Column:
    """Only A-Z lowered, so that every engine agrees."""
    return F.translate(text, UPPER, LOWER)


def words(text: Column) -> Column:
    """The array of words; empty for an empty text."""
    return F.array_remove(F.split(text, SPACE), "")
