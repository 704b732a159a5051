"""Real values to small integers."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def nearest(c: Column) -> Column:
    return F.round(c).cast("int")


def log_nearest(c: Column, base: float = math.e) -> Column:
    """Nearest integer of the logarithm; null (no feature) unless c > 0."""
    return F.when(c > 0, F.round(F.ln(c) / math.log(base) if base != math.e else F.ln(c)).cast("int"))


def scale_floor(n: Column, total: Column, scale: int) -> Column:
    """Integer part of scale * n / total, in integers."""
    whole = F.lit(scale) * n
    return ((whole - whole % total) / total).cast("int")


def thresholds(c: Column, cuts: list[float]) -> Column:
    """The rival discretization: a boolean for each cut-off."""
    return F.array(*[c >= F.lit(x) for x in cuts])
