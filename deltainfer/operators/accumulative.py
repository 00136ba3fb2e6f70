"""Increments of sums, means and weighted sums: fully reversible, so a target is
its stored sum and degree plus the reduced change of both."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from deltainfer.functions.vectors import add


def update(s_old: Column, deg_old: Column, change: Column, ddeg: Column) -> tuple[Column, Column]:
    """New sum and degree; an emptied neighbourhood is NULL again."""
    deg = F.coalesce(deg_old, F.lit(0)) + F.coalesce(ddeg, F.lit(0))
    return F.when(deg > 0, add(s_old, change)), deg
