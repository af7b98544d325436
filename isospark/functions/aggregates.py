"""Aggregate functions over Arrow batches, for use in groupBy().agg()."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf


@pandas_udf("double")
def mesh_volume(x0: pd.Series, y0: pd.Series, z0: pd.Series, x1: pd.Series, y1: pd.Series, z1: pd.Series, x2: pd.Series, y2: pd.Series, z2: pd.Series) -> float:
    """Volume that the triangles of a group enclose (a group's rows meet in one task: group by block or disk first)."""
    a, b, c = (np.stack(t, 1) for t in ((x0, y0, z0), (x1, y1, z1), (x2, y2, z2)))
    return float((a * np.cross(b, c)).sum() / 6)


@pandas_udf("int")
def front_shade(depth: pd.Series, shade: pd.Series) -> int:
    """Shade of the nearest fragment of a pixel."""
    return int(shade[depth.idxmin()])
