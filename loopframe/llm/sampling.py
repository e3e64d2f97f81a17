"""Bounded, repeatable samples for fitting models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_SPAN = 1 << 40


def bounded_sample(df: DataFrame, rows: int, *key: str, text_col: str | None = None, most_bytes: int | None = None) -> DataFrame:
    """At most ``rows`` rows of ``df``: those whose key hashes below a cut that a tenth fewer are expected to pass.

    The cut comes from one count, so nothing is sorted and no task gathers more
    than the sample, however large ``df`` is.  With ``text_col`` and ``most_bytes`` the cut is
    also such that about that many bytes of text pass.  A table within the bounds is
    taken whole.  The limit only acts where many rows share one key.
    """
    size = F.sum(F.octet_length(text_col).cast("long")) if most_bytes else F.lit(0)
    found = df.agg(F.count(F.lit(1)).alias("n"), size.alias("b")).first()
    share = min(rows / max(found["n"], 1), (most_bytes or 1) / max(found["b"] or 0, 1) if most_bytes else 1.0)
    if share >= 1:
        return df
    place: Column = F.pmod(F.xxhash64(*key), F.lit(_SPAN))
    return df.filter(place < F.lit(int(_SPAN * 0.9 * share))).limit(max(1, int(rows * min(1.0, share * found["n"] / rows))))
