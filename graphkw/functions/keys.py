"""Column functions shared by the graph builders and searches; all run inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Display weights are micro-units divided by this.
MICRO = 1_000_000


def hex_number(text: Column, digits: int = 8) -> Column:
    """The first hex digits of the text's md5 as a number; DuckDB computes the same."""
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")


def edge_weight(a: Column, b: Column, seed: str = "") -> Column:
    """Weight of an undirected edge in micro-units, uniform in 1..1,000,000."""
    pair = F.concat(F.lit(seed), F.least(a, b), F.lit("|"), F.greatest(a, b))
    return hex_number(pair) % MICRO + 1


def display_weight(w: Column) -> Column:
    return (w.cast("decimal(18,6)") / MICRO).cast("decimal(18,6)")


def words(text: Column, least: int = 1) -> Column:
    """Distinct lower-case letter runs of at least so many letters."""
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(rf"([a-z]{{{least},}})"), F.lit(1)))


def fold_accents(text: Column) -> Column:
    """Lower case, common Latin accents removed."""
    return F.translate(F.lower(text), "áàâäãåéèêëíìîïóòôöõúùûüñçß", "aaaaaaeeeeiiiiooooouuuuncs")


def slot_bit(slot: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1), slot)
