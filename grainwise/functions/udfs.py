"""Python forms of a few functions; each has a native twin that queries use."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, LongType, StructField, StructType


@pandas_udf(DoubleType())
def occupancy(product: pd.Series, m: pd.Series) -> pd.Series:
    """Cells hit when m rows fall on ``product`` cells at random."""
    p, n = product.to_numpy(float), m.to_numpy(float)
    with np.errstate(divide="ignore"):
        return pd.Series(np.where(p <= 1, p, -p * np.expm1(n * np.log1p(-1 / np.maximum(p, 1)))))


def gee(fraction: float):
    """A grouped aggregate: the estimated distinct keys from the counts of each key in a sample."""

    @pandas_udf(DoubleType())
    def estimate(counts: pd.Series) -> float:
        once = int((counts == 1).sum())
        return once / math.sqrt(fraction) + (len(counts) - once)

    return estimate


@udtf(returnType=StructType([StructField("sub", LongType())]))
class SubGrains:
    """All sub-masks of a mask, itself and 0 included."""

    def eval(self, mask: int) -> Iterator[tuple[int]]:
        sub = mask
        while True:
            yield (sub,)
            if sub == 0:
                return
            sub = (sub - 1) & mask


def binomial(n, i):
    """n over i as a column, by factorials (n up to 20)."""
    n, i = F.lit(n) if isinstance(n, int) else n, F.lit(i) if isinstance(i, int) else i
    return F.round(F.factorial(n) / (F.factorial(i) * F.factorial(n - i)))
