"""Residue strings: text to residues, masses, and the expressions that both dialects share."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from groupdeal.settings import PROTON, RESIDUE_MASS, WATER


def residues(text: Column) -> Column:
    """The letters of a text as residues; letters that name no residue get a fixed stand-in. Null text: empty."""
    letters = F.regexp_replace(F.coalesce(text, F.lit("")), "[^A-Za-z]", "")
    return F.translate(F.upper(letters), "BJOUXZ", "NLKCAQ")


def mass_sql(seq: str) -> str:
    """Sum of residue masses and water, as an expression that Spark and DuckDB both read."""
    terms = [f"(length({seq}) - length(replace({seq}, '{r}', ''))) * CAST({m} AS BIGINT)" for r, m in RESIDUE_MASS.items()]
    return f"({' + '.join(terms)} + CAST({WATER} AS BIGINT))"


def peptide_mass(seq: str = "seq") -> Column:
    return F.expr(mass_sql(seq))


def prefix_masses(seq: str = "seq", shifts: str | None = None) -> Column:
    """Running sums of residue masses, from 0 to the whole; ``shifts`` is an array of extra mass by position."""
    table = "map(" + ", ".join(f"'{r}', {m}L" for r, m in RESIDUE_MASS.items()) + ")"
    extra = f" + {shifts}[i]" if shifts else ""
    return F.expr(f"aggregate(transform(split({seq}, ''), (c, i) -> element_at({table}, c){extra}), array(0L), (a, m) -> concat(a, array(a[size(a) - 1] + m)))")


def ladder(prefix: str, series: str) -> str:
    """SQL of the m/z array (charge 1) of the b or y series, ordinals 1 to length - 1, from prefix sums."""
    n = f"size({prefix})"
    if series == "b":
        return f"transform(slice({prefix}, 2, {n} - 2), m -> m + {PROTON}L)"
    return f"transform(reverse(slice({prefix}, 2, {n} - 2)), m -> {prefix}[{n} - 1] - m + {WATER + PROTON}L)"
