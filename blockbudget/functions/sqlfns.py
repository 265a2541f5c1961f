"""The engine's functions for SQL text: scores, the controller, and triangles as a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import kernels
from .cases import triangles as _triangles


def _score_function(kernel):
    def run(values: pd.Series, dims: pd.Series) -> pd.Series:
        out = np.zeros(len(values))
        shapes = [tuple(int(x) for x in d) for d in dims]
        for shape in set(shapes):
            at = [i for i, s in enumerate(shapes) if s == shape and len(values.iloc[i]) == int(np.prod(s))]
            if at:
                out[at] = kernel(kernels.clean(np.stack([np.asarray(values.iloc[i], np.float32) for i in at])), shape)
        return pd.Series(out)

    run.__annotations__ = {"values": pd.Series, "dims": pd.Series, "return": pd.Series}
    return F.pandas_udf(run, "double")


def _ranged_function(kernel):
    """The same with the variable's known range, one for all rows of a batch."""

    def run(values: pd.Series, dims: pd.Series, low: pd.Series, high: pd.Series) -> pd.Series:
        out = np.zeros(len(values))
        for i, (v, d, lo, hi) in enumerate(zip(values, dims, low, high)):
            if len(v) == int(np.prod(d)):
                out[i] = kernel(kernels.clean(np.asarray(v, np.float32)[None]), tuple(d), low=lo, high=hi)[0]
        return pd.Series(out)

    run.__annotations__ = {"values": pd.Series, "dims": pd.Series, "low": pd.Series, "high": pd.Series, "return": pd.Series}
    return F.pandas_udf(run, "double")


class Triangles:
    """One row a triangle of the surface of (values, dims) at a level."""

    def eval(self, values: list, dims: list, level: float):
        v = np.asarray(values, float)
        if len(dims) == 3 and v.size == int(np.prod(dims)) and v.size:
            for t in _triangles(v, tuple(dims), level):
                yield tuple(map(float, t.ravel()))


def register(spark: SparkSession) -> None:
    """byte_entropy, interp_mse, value_range, block_variance (values, dims); hist_entropy (values, dims, low, high); next_percent; triangles."""
    for name, kernel in (("byte_entropy", kernels.byte_entropy), ("interp_mse", kernels.interpolation_error), ("value_range", kernels.value_range), ("block_variance", kernels.variance)):
        spark.udf.register(name, _score_function(kernel))

    spark.udf.register("hist_entropy", _ranged_function(kernels.histogram_entropy))

    # a SQL function, so that it is inlined and stays in codegen
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION next_percent(target DOUBLE, t0 DOUBLE, p0 DOUBLE, t1 DOUBLE, p1 DOUBLE) RETURNS DOUBLE
        RETURN greatest(0D, least(100D, CASE WHEN p1 = p0 AND t1 > target AND p1 < 100 THEN p1 + 1 WHEN p1 = p0 AND t1 < target AND p1 > 0 THEN p1 - 1
        WHEN p1 = p0 THEN p1 WHEN (t1 - t0) / (p1 - p0) >= 0 THEN p1 + 1 ELSE p1 + try_divide(target - t1, (t1 - t0) / (p1 - p0)) END))"""
    )
    columns = ", ".join(f"{a}{p} double" for a in "abc" for p in "xyz")
    spark.udtf.register("triangles", F.udtf(Triangles, returnType=columns))
