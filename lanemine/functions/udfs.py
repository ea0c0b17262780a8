"""User-defined functions for what built-in expressions can't say."""

from __future__ import annotations

import datetime
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf, udf, udtf

from lanemine.operators.canon import canonical_code

shape_code = udf(lambda shape: canonical_code(shape), "string")


@pandas_udf("double")
def great_circle_miles(olat10: pd.Series, olon10: pd.Series, dlat10: pd.Series, dlon10: pd.Series) -> pd.Series:
    a, b = np.radians(olat10 / 10), np.radians(dlat10 / 10)
    x, y = np.radians((dlat10 - olat10) / 10), np.radians((dlon10 - olon10) / 10)
    return 2 * 3958.8 * np.arcsin(np.sqrt(np.sin(x / 2) ** 2 + np.cos(a) * np.cos(b) * np.sin(y / 2) ** 2))


@pandas_udf("double")
def label_entropy(labels: pd.Series) -> float:
    p = labels.value_counts(normalize=True)
    return float(-(p * np.log2(p)).sum())


@udtf(returnType="day: date")
class ExpandDays:
    """A row for each day of an interval, both ends included."""

    def eval(self, start: datetime.date, end: datetime.date) -> Iterator[tuple[datetime.date]]:
        for k in range((end - start).days + 1):
            yield (start + datetime.timedelta(days=k),)
