"""Z-order of cell coordinates in vectorised batches, for keys wider than an expression should spell out."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from .geometry import Scheme


def interleaved(coordinates: list[np.ndarray], bits: int) -> np.ndarray:
    """Bit b of axis a becomes bit b * axes + a."""
    out = np.zeros(len(coordinates[0]), np.int64)
    for b in range(bits):
        for a, x in enumerate(coordinates):
            out |= ((x >> b) & 1) << (b * len(coordinates) + a)
    return out


def zorder_column(scheme: Scheme, level: int) -> Column:
    """The Z-order of an object's cell of a level, from its centre, by an Arrow-batched function."""
    bits = (scheme.splits**level - 1).bit_length()

    @F.pandas_udf("long")
    def key(*axes: pd.Series) -> pd.Series:
        return pd.Series(interleaved([x.to_numpy(np.int64) for x in axes], bits))

    step = scheme.splits ** (scheme.depth - level)
    return key(*(F.floor(p / step).cast("long") for p in scheme.place_columns()))
