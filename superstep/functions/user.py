"""User functions of each kind, for callbacks that built-in functions can't say."""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import IntegerType, LongType, StructType


@pandas_udf(IntegerType())
def twice_plus_one(x: pd.Series) -> pd.Series:
    return 2 * x + 1


@udtf(returnType=StructType().add("id", LongType()).add("neighbor", LongType()))
class Neighbors:
    """Both ends of an edge, each told of the other."""

    def eval(self, src: int, dst: int):
        yield src, dst
        yield dst, src


def partial_sums(batches: Iterable[pd.DataFrame]):
    """Each batch's element-wise sum for each label: rows label, v."""
    for b in batches:
        b = b[b["v"].notna()]
        if len(b):
            rows = [(k, np.sum(np.stack(list(v)), 0)) for k, v in b.groupby("label", dropna=False)["v"]]
            yield pd.DataFrame(rows, columns=["label", "v"])
