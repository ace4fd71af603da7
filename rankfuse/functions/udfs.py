"""Vectorised user functions, for monotone functions that Catalyst has no expression for."""

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import LongType


@pandas_udf(LongType())
def root_grade(grade: pd.Series) -> pd.Series:
    """Square root in hundredths."""
    return np.floor(np.sqrt(grade.astype("float64")) * 100).astype("int64")


@pandas_udf(LongType())
def kth_largest(grade: pd.Series) -> int:
    """Third largest of a group, or its smallest if there are fewer."""
    top = grade.nlargest(3)
    return int(top.iloc[-1])
