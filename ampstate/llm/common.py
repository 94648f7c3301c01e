"""Helpers shared by the text operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

from ampstate.sources.shared import dropped, fresh_path, table, written, written_at

__all__ = ["BLANKS", "NOT_ALNUM", "ascii_lower", "dropped", "fresh_path", "held", "let", "split_words", "table", "written", "written_at"]

#: The one model that a Python worker holds, and what it is.
HELD: dict[tuple, object] = {}


def held(key: tuple, make: Callable[[], object]) -> object:
    """make() for this key, kept until another key is asked for: a worker that serves one stage after the other holds the
    vocabulary and memory of one of them."""
    if key not in HELD:
        HELD.clear()
        HELD[key] = make()
    return HELD[key]

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(text: Column) -> Column:
    """A-Z lower-cased, all else as it is."""
    return F.translate(text, UPPER, LOWER)


def split_words(text: Column, separators: str) -> Column:
    """The words of a text between runs of separators (a regex class body); null and empty texts give no words."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), f"[{separators}]+"), "")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once however often body names it."""
    return F.transform(F.array(value), body)[0]


#: Fixed classes of the contracts: what separates words.
BLANKS = "\\x20\\x09-\\x0D"
NOT_ALNUM = "\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F"
