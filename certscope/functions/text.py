"""String functions of address cleaning."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def normalise(text: Column | str) -> Column:
    """Lower case, runs of white space as one blank, none at the ends."""
    return F.trim(F.regexp_replace(F.lower(text), r"\s+", " "))


def levenshtein_similarity(a: Column | str, b: Column | str, norm: str = "max_len") -> Column:
    """1 for equal strings, 0 for nothing in common; two empty ones are equal.

    ``norm`` divides the distance by the longer length or by both together."""
    longer = F.greatest(F.length(a), F.length(b)) if norm == "max_len" else F.length(a) + F.length(b)
    return F.when(longer == 0, F.lit(1.0)).otherwise(1 - F.levenshtein(a, b) / longer)


def most_edits(longer: Column | str, phi: float) -> Column:
    """Edits that a similarity of at least phi allows (guarded against rounding)."""
    return F.floor((1 - F.lit(phi)) * F.length(longer) + 1e-9).cast("int")
