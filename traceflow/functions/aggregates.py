"""Aggregates by name, each with its whole form (over a group), and, where one exists, a form built from running totals for moving windows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Agg:
    """fn over a field (an SQL expression). Hashable, so that equal operators can be found."""

    fn: str
    field: str | None = None


@dataclass(frozen=True)
class AggSpec:
    """How an aggregate is computed. whole: from a value column (NULL where a record does not count). invertible: sums from which the result follows,
    so a moving window is a difference of running totals."""

    whole: Callable[[Column], Column]
    invertible: tuple[tuple[Callable[[Column], Column], ...], Callable[..., Column]] | None = None
    buffer_bytes: int = 8


def _var(n: Column, s: Column, ss: Column) -> Column:
    return F.when(n > 1, (ss - s * s / n) / (n - 1))


def _clock() -> Column:
    return F.when(F.col("__t").isNotNull(), F.struct("__t", "__pos"))


def stepwise(init: Callable[[], Column], step: Callable[[Column, Column], Column], finish: Callable[[Column], Column] | None = None) -> AggSpec:
    """An aggregate of an extension's author: a state, a step from (state, value) in the order of the stream, and what the final state gives. NULL values are passed over. The window's
    values are gathered for it, so it is for windows of bounded size."""

    def whole(v: Column) -> Column:
        gathered = F.filter(F.collect_list(F.struct(F.col("__t").alias("t"), F.col("__pos").alias("p"), v.alias("v"))), lambda x: x["v"].isNotNull())
        return F.aggregate(F.array_sort(gathered), init(), lambda s, x: step(s, x["v"]), finish or (lambda s: s))

    return AggSpec(whole, None, 64)


def stable_mean() -> AggSpec:
    """Mean by small corrections, which neither overflows nor loses small values beside a large total."""
    return stepwise(
        lambda: F.struct(F.lit(0).cast("long").alias("n"), F.lit(0.0).alias("m")),
        lambda s, v: F.struct((s["n"] + 1).alias("n"), (s["m"] + (v.cast("double") - s["m"]) / (s["n"] + 1)).alias("m")),
        lambda s: F.when(s["n"] > 0, s["m"]),
    )


SPECS: dict[str, AggSpec] = {
    "count": AggSpec(F.count, ((lambda v: v.isNotNull().cast("long"),), lambda n: n)),
    "sum": AggSpec(F.sum, ((lambda v: F.coalesce(v, F.lit(0)),), lambda s: s)),
    "mean": AggSpec(F.avg, ((lambda v: v.isNotNull().cast("long"), lambda v: F.coalesce(v, F.lit(0))), lambda n, s: F.when(n > 0, s / n)), 16),
    "min": AggSpec(F.min),
    "max": AggSpec(F.max),
    "stddev": AggSpec(F.stddev_samp, ((lambda v: v.isNotNull().cast("long"), lambda v: F.coalesce(v, F.lit(0)), lambda v: F.coalesce(v * v, F.lit(0))), lambda n, s, ss: F.sqrt(_var(n, s, ss))), 24),
    "variance": AggSpec(F.var_samp, None, 24),
    "distinct": AggSpec(F.count_distinct),
    "approx_distinct": AggSpec(F.approx_count_distinct),
    "first": AggSpec(lambda v: F.min_by(v, _clock())),
    "last": AggSpec(lambda v: F.max_by(v, _clock())),
    "own": AggSpec(lambda v: F.max_by(v, _clock())),  # of the record that a moving window belongs to, whatever else has its time; elsewhere of the last record
    "diff": AggSpec(lambda v: F.max_by(v, _clock()) - F.min_by(v, _clock())),
    "stable_mean": stable_mean(),
    "median": AggSpec(lambda v: F.percentile_approx(v, 0.5)),
}


def register_aggregate(name: str, spec: AggSpec) -> None:
    SPECS[name] = spec


def register_function(spark: SparkSession, name: str, function: Callable, returns: str) -> None:
    """A user's function over batches of values (pandas series), for use in any expression of a query."""
    spark.udf.register(name, F.pandas_udf(function, returns))


#: Table functions by name, for Flow.expand.
TABLE_FUNCTIONS: dict[str, Callable] = {}


def register_table_function(name: str, handler: type, returns: str) -> None:
    """A user's parser: a class whose eval yields any number of tuples for one record (pyspark.sql.functions.udtf)."""
    TABLE_FUNCTIONS[name] = F.udtf(handler, returnType=returns, useArrow=True)


def count() -> Agg:
    return Agg("count")


def total(field: str) -> Agg:
    return Agg("sum", field)


def mean(field: str) -> Agg:
    return Agg("mean", field)


def value(agg: Agg, when: Column | None = None) -> Column:
    v = F.lit(1) if agg.field is None else F.expr(agg.field)
    return v if when is None else F.when(when, v)


def whole(agg: Agg, when: Column | None = None) -> Column:
    return SPECS[agg.fn].whole(value(agg, when))


def burstiness(counts: str) -> dict[str, Column]:
    """Measures over counts per window: peak to mean, index of dispersion, coefficient of variation."""
    c = F.col(counts).cast("double")
    return {"peak_to_mean": F.max(c) / F.avg(c), "dispersion": F.var_samp(c) / F.avg(c), "variation": F.stddev_samp(c) / F.avg(c)}
