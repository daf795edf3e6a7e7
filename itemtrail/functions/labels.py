"""Algebra of dotted bundle labels as plain column expressions: no Python on the data path."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def parts(gid: Column) -> Column:
    return F.split(gid, r"\.")


def depth(gid: Column) -> Column:
    """Visited places of the bundle; the root label has none."""
    return F.size(parts(gid)) - 1


def parent(gid: Column) -> Column:
    return F.when(depth(gid) > 0, F.regexp_replace(gid, r"\.[0-9]+$", ""))


def ancestors(gid: Column, own: bool = False) -> Column:
    """Labels above a label, from the first place down; with ``own`` the label itself too."""
    p = parts(gid)
    return F.transform(F.sequence(F.lit(2), F.greatest(F.size(p), F.lit(2))), lambda n: F.array_join(F.slice(p, 1, n), ".")) if own else F.filter(
        F.transform(F.sequence(F.lit(2), F.greatest(F.size(p), F.lit(2))), lambda n: F.when(n < F.size(p), F.array_join(F.slice(p, 1, n), "."))), lambda x: x.isNotNull()
    )


def is_prefix(upper: Column, lower: Column) -> Column:
    """Component-wise: 1.2 is above 1.2.0 but not above 1.20."""
    return F.startswith(lower, F.concat(upper, F.lit("."))) | (upper == lower)


def sort_key(gid: Column, width: int = 10) -> Column:
    """Fixed-width parts, so that string order is path order; clusters files by label."""
    return F.array_join(F.transform(parts(gid), lambda x: F.lpad(x, width, "0")), ".")
