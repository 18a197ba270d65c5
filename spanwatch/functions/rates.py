"""Model-based thresholds and the false-alarm rate of screening, under a normal model whose standard
deviation equals its mean."""

from __future__ import annotations

from statistics import NormalDist

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

_N = NormalDist()


def model_factor(p: float) -> float:
    """Threshold over expected aggregate for alarms of probability p."""
    return 1 - _N.inv_cdf(p)


def false_alarm_rate(p: float, ratio: float) -> float:
    """Probability that a window ``ratio`` times as long as the monitored one reaches its threshold."""
    return _N.cdf(1 - model_factor(p) / ratio)


def false_alarm_column(p: Column, ratio: Column) -> Column:
    """False-alarm rates of a whole grid: an Arrow UDF, as there is no built-in normal quantile."""

    @F.pandas_udf("double")
    def rate(p: pd.Series, t: pd.Series) -> pd.Series:
        return pd.Series([false_alarm_rate(a, b) for a, b in zip(p, t)])

    return rate(p, ratio)


def normal_cdf(x: Column) -> Column:
    @F.pandas_udf("double")
    def cdf(x: pd.Series) -> pd.Series:
        return x.map(_N.cdf)

    return cdf(x)
