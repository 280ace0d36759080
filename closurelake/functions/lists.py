"""An aggregate over sorted lists."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import ArrayType, LongType


@pandas_udf(ArrayType(LongType()))  # a parsed type would need a session at import
def merge_sorted_lists(lists: pd.Series) -> np.ndarray:
    """The union of a group's sorted lists, sorted, each entry once. A group's lists must fit in a task: chunk them first."""
    some = [x for x in lists if x is not None and len(x)]
    return np.unique(np.concatenate(some)) if some else np.zeros(0, np.int64)
