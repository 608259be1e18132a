"""Where a value lies among cut points, for a few of them or for very many."""

from __future__ import annotations

import datetime

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Up to so many cuts the place is a balanced tree of comparisons in the JVM; beyond, a binary search over Arrow batches.
FEW_CUTS = 64
#: Cuts that a task gets, some tens of MB; more are refused.
MOST_CUTS = 1 << 22


def _array(cuts: list) -> np.ndarray:
    if len(cuts) > MOST_CUTS:
        raise ValueError(f"{len(cuts)} cuts are more than {MOST_CUTS}")
    if isinstance(cuts[0], datetime.datetime):
        return np.array(cuts, dtype="datetime64[us]")
    return np.array(cuts) if isinstance(cuts[0], (bool, int, float)) else np.array(cuts, dtype=object)


def _places(values: pd.Series, array: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cuts below each value, and cuts up to and with it."""
    found = values.to_numpy()
    if array.dtype.kind == "M":
        found = found.astype(array.dtype)
    return np.searchsorted(array, found, side="left"), np.searchsorted(array, found, side="right")


def cuts_below(value: Column, cuts: list) -> Column:
    """Number of the ascending distinct cuts that are below the value: part i holds the values over cut i - 1 up to and with cut i; null is in part 0."""
    if len(cuts) <= FEW_CUTS:

        def tree(low: int, high: int) -> Column:
            if low == high:
                return F.lit(low)
            middle = (low + high) // 2
            return F.when(value > F.lit(cuts[middle]), tree(middle + 1, high)).otherwise(tree(low, middle))

        return tree(0, len(cuts)).cast("int")
    array = _array(cuts)

    @F.pandas_udf("int")
    def place(values: pd.Series) -> pd.Series:
        return pd.Series(_places(values, array)[0].astype(np.int32))

    # The batches hold null rows too: a stand-in keeps whole numbers whole and text comparable.
    filled = value if isinstance(cuts[0], (float, datetime.datetime)) else F.coalesce(value, F.lit(cuts[0]))
    return F.when(value.isNull(), F.lit(0)).otherwise(place(filled))


def cell_of(value: Column, cuts: list, inside: list[int]) -> tuple[Column, Column]:
    """(cell, kept) of a value that is not null: cells are even between ascending distinct cuts and odd on one; kept where the cell is among `inside`."""
    if len(cuts) <= FEW_CUTS:

        def tree(low: int, high: int) -> Column:
            if low == high:
                return F.lit(2 * low)
            middle = (low + high) // 2
            return F.when(value > F.lit(cuts[middle]), tree(middle + 1, high)).when(value == F.lit(cuts[middle]), F.lit(2 * middle + 1)).otherwise(tree(low, middle))

        cell = tree(0, len(cuts))
        return cell, cell.isin(inside)
    array, wanted = _array(cuts), np.zeros(2 * len(cuts) + 1, dtype=bool)
    wanted[inside] = True

    @F.pandas_udf("long")
    def place(values: pd.Series) -> pd.Series:
        below, upto = _places(values, array)
        return pd.Series((below + upto) * 2 + wanted[below + upto])

    coded = place(value)
    return F.shiftright(coded, 1), coded.bitwiseAND(F.lit(1)) == 1
