"""SQL functions of the engine: ``register`` adds them to a session.

``vg_dispersion(values, window)``, ``vg_spectrum_mask(values, pct)`` and
``vg_gap(p, f)`` take arrays; ``vg_windows(n, length, stride)`` is a table
function.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from viewgap.masks import spectrum as spectral
from viewgap.masks import time as temporal


def register(spark: SparkSession) -> None:
    @F.pandas_udf("array<double>")
    def dispersion(values: pd.Series, window: pd.Series) -> pd.Series:
        out = []
        for v, w in zip(values, window, strict=True):
            x = np.asarray(v, dtype=float)
            out.append(temporal.values(x[None, :, None], int(w), "vmr_pop")[0] if len(x) else x)
        return pd.Series(out)

    @F.pandas_udf("array<double>")
    def spectrum_mask(values: pd.Series, pct: pd.Series) -> pd.Series:
        """The values without their weakest frequencies."""
        out = []
        for v, p in zip(values, pct, strict=True):
            x = np.asarray(v, dtype=float)
            if len(x):
                z, mask = spectral.low_bins(x[None, :, None], int(p))
                x = spectral.inverse_parts(z, mask, len(x))[0][0, :, 0]
            out.append(x)
        return pd.Series(out)

    @F.pandas_udf("double")
    def gap(p: pd.Series, f: pd.Series) -> pd.Series:
        from viewgap.nn.layers import symmetric_kl
        from viewgap.nn.tensor import Tensor

        return pd.Series([float(symmetric_kl(Tensor(np.asarray(a, float)), Tensor(np.asarray(b, float))).data) for a, b in zip(p, f, strict=True)])

    @F.udtf(returnType="lo long, hi long")
    class Windows:
        def eval(self, n: int, length: int, stride: int):
            for lo in range(0, n, stride):
                yield lo, min(lo + length, n) - 1

    spark.udf.register("vg_dispersion", dispersion)
    spark.udf.register("vg_spectrum_mask", spectrum_mask)
    spark.udf.register("vg_gap", gap)
    spark.udtf.register("vg_windows", Windows)
