"""Signals from a conductance series (topic, window_end, phi column)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def drops(series: DataFrame, min_drop: float, phi: str = "phi_exact") -> DataFrame:
    """(topic, window_end, phi, drop): windows whose value is lower than the one before by ``min_drop`` or more."""
    w = W.partitionBy("topic").orderBy("window_end")
    fall = F.lag(phi).over(w) - F.col(phi)
    return series.withColumn("drop", fall).filter(F.round("drop", 9) >= min_drop).select("topic", "window_end", phi, "drop")


def unstable(series: DataFrame, threshold: float, phi: str = "phi_exact") -> DataFrame:
    """Windows whose value is below ``threshold``."""
    return series.filter(F.col(phi) < threshold).select("topic", "window_end", phi)
