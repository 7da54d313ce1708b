"""Contexts of blocks: the class of the largest value decides the codebook."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from intlists.functions import columns as C

#: The context number of books that serve all blocks.
ALL = -1
LIMITS = (2, 4, 16, 256, 65536)


def loglog(largest) -> np.ndarray:
    """Six classes with upper limits 2, 4, 16, 256, 65536, 2^32."""
    return np.searchsorted(np.array(LIMITS), np.asarray(largest), "left")


def log2(largest) -> np.ndarray:
    return np.frexp(np.asarray(largest, np.float64))[1].astype(np.int64) - 1  # exact below 2^53


def max_median(largest, median) -> np.ndarray:
    """Eight classes of the largest value's bits times eight of the lower median's."""
    one = lambda v: np.minimum((np.frexp(np.asarray(v, np.float64))[1]) // 4, 7)
    return (one(largest) * 8 + one(median)).astype(np.int64)


def of(kind: str, vals: np.ndarray) -> np.ndarray:
    """The context of each row of a matrix of values."""
    if kind == "loglog":
        return loglog(vals.max(1))
    if kind == "log2":
        return log2(vals.max(1))
    if kind == "max_median":
        return max_median(vals.max(1), np.sort(vals, 1)[:, (vals.shape[1] - 1) // 2])
    raise ValueError(kind)


def with_context(blocks: DataFrame, kind: str = "loglog") -> DataFrame:
    """Adds context."""
    top = F.array_max("vals")
    if kind == "loglog":
        made = C.context_loglog(top)
    elif kind == "log2":
        made = C.context_log2(top)
    elif kind == "max_median":
        made = C.context_max_median(top, F.element_at(F.array_sort("vals"), F.floor((F.size("vals") + 1) / 2).cast("int")))
    else:
        raise ValueError(kind)
    return blocks.withColumn("context", made.cast("int"))
