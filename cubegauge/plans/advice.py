"""Which estimator suits a need."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def recommend(need_bound: bool, may_scan: bool, uniform: bool, few_duplicates: bool) -> str:
    """``sketch`` where data may be scanned and skew or a bound matters; else what the data's shape allows."""
    if may_scan and (need_bound or not uniform):
        return "sketch"
    if uniform:
        return "analytic"
    return "sampling" if few_duplicates else "analytic"


def recommend_column(need_bound: Column, may_scan: Column, uniform: Column, few_duplicates: Column) -> Column:
    return (
        F.when(may_scan & (need_bound | ~uniform), "sketch").when(uniform, "analytic")
        .when(few_duplicates, "sampling").otherwise("analytic")
    )
