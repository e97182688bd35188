"""Sign folding: a bijection of all integers with the naturals, as Columns, SQL text and over arrays."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def fold(c: Column) -> Column:
    """2t for t >= 0, else -2t - 1."""
    return F.when(c >= 0, 2 * c).otherwise(-2 * c - 1)


def unfold(c: Column) -> Column:
    return F.when(c % 2 == 0, F.shiftright(c, 1)).otherwise(-F.shiftright(c + 1, 1))


def fold_sql(t: str) -> str:
    return f"(CASE WHEN ({t}) >= 0 THEN 2 * ({t}) ELSE -2 * ({t}) - 1 END)"


def fold_np(t: np.ndarray) -> np.ndarray:
    return np.where(t >= 0, 2 * t, -2 * t - 1)


def fold_int(t: int) -> int:
    return 2 * t if t >= 0 else -2 * t - 1


def unfold_int(n: int) -> int:
    return n >> 1 if n % 2 == 0 else -((n + 1) >> 1)
