"""Canonical form of patterns that match in either orientation, and containment between patterns.

Arrays compare event by event and then by length, which is the order of sequences that the form needs.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .occurrence import is_subseq


def is_canonical(pl: Column, pr: Column) -> Column:
    return pl <= pr


def canonicalise(pl: Column, pr: Column) -> Column:
    """struct(pl, pr) with the smaller sequence first."""
    return F.when(pl <= pr, F.struct(pl.alias("pl"), pr.alias("pr"))).otherwise(F.struct(pr.alias("pl"), pl.alias("pr")))


def same_pattern(al: Column, ar: Column, bl: Column, br: Column) -> Column:
    """Whether two patterns are one up to the mirror."""
    return ((al == bl) & (ar == br)) | ((al == br) & (ar == bl))


def covers(bl: Column, br: Column, sl: Column, sr: Column, orientation: str = "either") -> Column:
    """Whether pattern (bl, br) has more events than (sl, sr) and contains it, directly or mirrored."""
    larger = F.size(bl) + F.size(br) > F.size(sl) + F.size(sr)
    direct = is_subseq(sl, bl) & is_subseq(sr, br)
    if orientation == "direct":
        return larger & direct
    return larger & (direct | (is_subseq(sl, br) & is_subseq(sr, bl)))
