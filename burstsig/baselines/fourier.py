"""Fourier low-pass: the lowest frequencies of a whole series, which loses where a burst begins and ends."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def lowpass(samples: DataFrame, keep: int, value: str = "v") -> DataFrame:
    """``wave`` from the ``keep`` lowest frequencies (the mean is the first)."""

    @F.pandas_udf("array<double>")
    def run(v: pd.Series) -> pd.Series:
        def one(x):
            f = np.fft.rfft(np.asarray(x, float))
            f[keep:] = 0
            return np.round(np.fft.irfft(f, len(x)), 6) + 0.0 if len(x) else x

        return v.map(one)

    return samples.withColumn("wave", run(value))
