"""Cleaning of names and addresses before they are compared."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Words spelt out and their short forms: fixed values.
STREET_WORDS = {"street": "st", "boulevard": "blvd", "avenue": "ave", "road": "rd", "lane": "ln", "drive": "dr"}


def clean(value: Column, words: dict[str, str] | None = None) -> Column:
    """Lower case, no punctuation, single spaces, trimmed, whole words replaced; empty becomes null."""
    out = F.trim(F.regexp_replace(F.regexp_replace(F.lower(value), r"[.,;:'\"]", ""), r"\s+", " "))
    for long, short in (words if words is not None else STREET_WORDS).items():
        out = F.regexp_replace(out, rf"\b{long}\b", short)
    return F.when(out != "", out)


def digits(value: Column) -> Column:
    out = F.regexp_replace(value, r"\D", "")
    return F.when(out != "", out)
