"""Measures of accuracy and cost."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.model import CubeSpec
from ..sources.tables import literals


def cube_total(estimates: DataFrame, value: str = "est") -> DataFrame:
    return estimates.agg(F.sum(value).alias("cube_est"))


def blowup(estimates: DataFrame, n_rows: Column, value: str = "est") -> DataFrame:
    """The cube's tuples, and those for each row of the data; null over no rows."""
    return estimates.agg(F.sum(value).alias("cube_est")).select("cube_est", F.try_divide("cube_est", n_rows).alias("blowup"))


def paired(estimates: DataFrame, exact: DataFrame) -> DataFrame:
    """``gid, group_by, est, size`` for every group-by of either."""
    return estimates.select("gid", "group_by", "est").join(exact.select("gid", "size"), "gid", "full")


def relative_error(estimates: DataFrame, exact: DataFrame) -> DataFrame:
    """Signed error of each group-by as a fraction of its size; null where that is 0."""
    return paired(estimates, exact).withColumn("rel_err", F.try_divide(F.col("est") - F.col("size"), F.col("size")))


def combined_error(errors: DataFrame) -> DataFrame:
    """Error of the sum, as the size-weighted mean of the parts' errors, beside the largest of those."""
    weighted = F.try_divide(F.sum(F.col("size") * F.col("rel_err")), F.sum("size"))
    return errors.agg(weighted.alias("combined"), F.max(F.abs("rel_err")).alias("largest"))


def check_sum_bound(errors: DataFrame) -> DataFrame:
    """Whether the error of the sum stays within the largest error of a part (it must)."""
    return combined_error(errors).select("combined", "largest", (F.abs("combined") <= F.col("largest") + 1e-12).alias("holds"))


def normalised(estimate: Column, actual: Column) -> Column:
    """The estimate where the actual size counts 100; null where that is 0."""
    return F.try_divide(estimate * 100, actual)


def empirical_se(draws: DataFrame, est: str, actual: Column) -> DataFrame:
    """Root mean square and mean of relative errors over repeated draws."""
    err = F.try_divide(F.col(est) - actual, actual)
    return draws.agg(F.sqrt(F.avg(err * err)).alias("rms"), F.avg(err).alias("mean"), F.count("*").alias("draws"))


def predicted_se(m: int) -> float:
    """Standard error to expect of m averaged bitmaps."""
    return 0.78 / m**0.5


def bitmap_bits(spec: CubeSpec, m: int, length: int) -> int:
    return spec.n_groupbys() * length * m


def counter_bits(spec: CubeSpec, m: int, length: int, int_bytes: int = 8) -> int:
    return bitmap_bits(spec, m, length) * int_bytes * 8


def work_model(spec: CubeSpec, n_rows: Column, sample_size: int) -> list[tuple[str, Column, Column]]:
    """(method, rows read, updates) of each way to size a cube."""
    c = spec.n_groupbys()
    return [
        ("analytic", F.lit(0).cast("long"), F.lit(c).cast("long")),
        ("sampling", F.lit(sample_size).cast("long"), F.lit(sample_size * c).cast("long")),
        ("probabilistic", n_rows.cast("long"), (n_rows * c).cast("long")),
        ("exact_by_groupby", (n_rows * c).cast("long"), (n_rows * c).cast("long")),
    ]


def duplicate_ratio(exact: DataFrame, n_rows: Column) -> DataFrame:
    """Rows for each distinct projected row: what misleads a sample; null for an empty group-by."""
    return exact.select("gid", "group_by", F.try_divide(n_rows, F.col("size")).alias("dup_ratio"))


def to_bytes(estimates: DataFrame, spec: CubeSpec, widths: dict[str, int], measure_bytes: int = 8) -> DataFrame:
    """Estimated bytes: tuples times the widths of a group-by's columns and its measure."""
    rows = [(g.gid, measure_bytes + sum(widths[c] for c in g.columns)) for g in spec.groupbys()]
    width = literals(estimates.sparkSession, rows, "gid int, width int")
    return estimates.join(F.broadcast(width), "gid").select("gid", "group_by", (F.col("est") * F.col("width")).alias("est_bytes"))
