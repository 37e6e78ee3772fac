"""Python functions for what built-in functions lack: scalar, Pandas, Arrow, aggregate and table functions."""

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.udf(returnType=T.IntegerType(), useArrow=False)
def digit_sum(x: int) -> int | None:
    """Sum of decimal digits, row by row."""
    return None if x is None else sum(map(int, str(abs(x))))


@F.pandas_udf(T.DoubleType())
def with_tax(price: pd.Series, tax: pd.Series) -> pd.Series:
    """A price with its tax, in Arrow batches."""
    return price * (1 + tax)


@F.arrow_udf(T.LongType())
def arrow_lengths(text: pa.Array) -> pa.Array:
    """Characters of a text, without leaving Arrow."""
    return pc.cast(pc.utf8_length(text), pa.int64())


@F.pandas_udf(T.DoubleType())
def weighted_price(price: pd.Series, quantity: pd.Series) -> float:
    """Mean price weighted by quantity, of one group."""
    return float((price * quantity).sum() / quantity.sum())


@F.udtf(returnType=T.StructType([T.StructField("months", T.IntegerType()), T.StructField("remaining", T.DoubleType())]))
class Instalments:
    """One row for each month of a payment in equal parts."""

    def eval(self, total: float, months: int) -> Iterator[tuple[int, float]]:
        for k in range(1, months + 1):
            yield k, total * (months - k) / months
