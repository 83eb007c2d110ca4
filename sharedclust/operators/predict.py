"""Labels of points by finished models: one projection, no shuffle."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import kernels
from .assign import exhaustive


def label_all(df: DataFrame, group, models: dict[str, np.ndarray], distances: bool = False) -> DataFrame:
    """`df` with label_<task>, and dist_<task> in 0..1 units if asked for; -1 for rows with a missing attribute."""
    out = df
    for t in group.tasks:
        near = exhaustive(t.attributes, models[t.name], t.metric)
        missing = F.lit(False)
        for a in t.attributes:
            missing = missing | F.col(a).isNull()
        out = out.withColumn(f"label_{t.name}", F.when(missing, F.lit(-1)).otherwise(near["c"]))
        if distances:
            rank = near["d"]
            out = out.withColumn(f"dist_{t.name}", (F.sqrt(rank) if t.metric == "euclidean" else rank) / 1048576.0)
    return out


def nearest_udf(models: np.ndarray, metric: str = "euclidean"):
    """A vectorised function of the attributes for large k, where an unrolled expression would be slow to compile."""

    @F.pandas_udf("int")
    def nearest(*columns: pd.Series) -> pd.Series:
        x = np.stack([c.to_numpy(float) for c in columns], axis=1)
        return pd.Series(kernels.nearest(x, models, metric)[0].astype(np.int32))

    return nearest


def nearest_column(attributes, models: np.ndarray, metric: str = "euclidean", unrolled: int = 30) -> Column:
    """The expression for small k times d, the vectorised function beyond."""
    if models.size <= unrolled:
        return exhaustive(attributes, models, metric)["c"]
    return nearest_udf(models, metric)(*attributes)
