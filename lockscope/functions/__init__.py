"""Column functions shared by the plans."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def pairs_of(n: Column) -> Column:
    """How many unordered pairs n things make."""
    return F.floor(n * (n - 1) / 2).cast("long")


def conflicts(left_mode: Column, right_mode: Column) -> Column:
    """Shared locks agree with each other only."""
    return (left_mode == "X") | (right_mode == "X")
