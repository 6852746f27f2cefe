"""The methods as SQL functions: call register(spark) once in a session."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> list[str]:
    """cl_mean, cl_median, cl_map (counts, a) -> number; cl_posterior(counts, a) -> rows (k, p), for LATERAL;
    cl_convolve(pmf) -> array, an aggregate of few rows."""
    import numpy as np

    from countlens.operators.parallel import convolve
    from countlens.operators.posterior import Kernel, pmf_of, summary_of

    def summaries(counts: pd.Series, a: pd.Series, which: int) -> list:
        kernels: dict[float, Kernel] = {}
        out = []
        for v, x in zip(counts, a, strict=True):
            if v is None or x is None or not len(v):
                out.append(None)
                continue
            k = kernels.setdefault(float(x), Kernel(float(x)))
            out.append(summary_of(pmf_of([int(c) for c in v], k), 0.9, float(x), "product")[which])
        return out

    @F.pandas_udf("double")
    def cl_mean(counts: pd.Series, a: pd.Series) -> pd.Series:
        return pd.Series(summaries(counts, a, 0), dtype="float64")

    @F.pandas_udf("long")
    def cl_median(counts: pd.Series, a: pd.Series) -> pd.Series:
        return pd.Series(summaries(counts, a, 1), dtype="Int64")

    @F.pandas_udf("long")
    def cl_map(counts: pd.Series, a: pd.Series) -> pd.Series:
        return pd.Series(summaries(counts, a, 2), dtype="Int64")

    @F.pandas_udf("array<double>")
    def cl_convolve(pmf: pd.Series) -> list:
        out = np.ones(1)
        for p in pmf:
            out = convolve(out, np.asarray(p, float))
        return out.tolist()

    @F.udtf(returnType="k: bigint, p: double")
    class ClPosterior:
        def eval(self, counts, a):
            if counts:
                for k, p in enumerate(pmf_of([int(c) for c in counts], Kernel(float(a)))):
                    yield k, float(p)

    for name, f in (("cl_mean", cl_mean), ("cl_median", cl_median), ("cl_map", cl_map), ("cl_convolve", cl_convolve)):
        spark.udf.register(name, f)
    spark.udtf.register("cl_posterior", ClPosterior)
    return ["cl_mean", "cl_median", "cl_map", "cl_convolve", "cl_posterior"]
