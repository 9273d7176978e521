"""A grouped aggregate beside the built-in form of the same measure."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F


def squared_deviation():
    """The balance objective of a group of loads, as an aggregate for ``agg``: the sum of squared differences from
    the even share. ``balance.objective`` says the same in built-in functions and exactly; use that for data of size."""

    @F.pandas_udf("double")
    def f(load: pd.Series) -> float:
        return float(((load - load.mean()) ** 2).sum())

    return f
