"""What the methods are judged by: errors, sizes, bounds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def relative_error(answers: DataFrame, truth: str = "f", estimate: str = "est") -> DataFrame:
    """(are): the mean over distinct keys of the error divided by the count."""
    return answers.agg(F.round(F.avg(F.abs(F.col(truth) - F.col(estimate)) / F.col(truth)), 6).alias("are"))


def absolute_error(answers: DataFrame, truth: str = "f", estimate: str = "est") -> DataFrame:
    return answers.agg(F.round(F.sum(F.abs(F.col(truth) - F.col(estimate))) / F.count("*"), 6).alias("aae"))


def compression_error(original: DataFrame, compressed: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(total_error, mean_error): the sum, and mean, over all counters of what compression changed; counters that
    original lacks are 0."""
    both = compressed.select(*(by or []), "pos", F.col("val").alias("rep")).join(original, [*(by or []), "pos"], "left")
    total = F.sum(F.abs(F.col("rep") - F.coalesce("val", F.lit(0)))).cast("double")
    return both.agg(total.alias("total_error"), F.round(total / F.count("*"), 6).alias("mean_error"))


def one_sided(answers: DataFrame, over: bool = True) -> DataFrame:
    """(violations): answers below the truth, or above it for sketches that never over-estimate."""
    wrong = F.col("est") < F.col("f") if over else F.col("est") > F.col("f")
    return answers.agg(F.count_if(wrong).alias("violations"))


def greedy_totals(sketch_cells: DataFrame, lam: int, ts: list[int]) -> DataFrame:
    """(t, total_error): for pairs of groups, the t least of the 2 lam counters share the cluster between them, the
    others keep the outer one of their group. sketch_cells: every (pos, val), zeros too, pairs of groups being whole."""
    pair, group = F.floor(F.col("pos") / (2 * lam)), F.floor(F.col("pos") / lam)
    ranked = sketch_cells.withColumn("pair", pair).withColumn("g", group).withColumn("rank", F.row_number().over(Window.partitionBy("pair").orderBy("val", "pos")))
    spread = ranked.withColumn("t", F.explode(F.array(*[F.lit(t) for t in ts])))
    inner = F.col("rank") <= F.col("t")
    cluster = F.when(inner, 2 * F.col("pair") + 1).otherwise(F.col("g") + F.when(F.col("g") % 2 == 1, 1).otherwise(0))
    sums = spread.withColumn("cluster", cluster).groupBy("t", "cluster").agg((F.max("val") * F.count("*") - F.sum("val")).alias("e"))
    return sums.groupBy("t").agg(F.sum("e").cast("long").alias("total_error"))


def bound_greedy(lam: Column, t: Column) -> Column:
    """Of the expected error of greedy_totals, in units of d times the stream's length."""
    s = 2 * lam - t + 1
    return s + (2 * lam + 1) / s - 3


def bound_optimal(lam: Column) -> Column:
    """Of the optimal assignment's expected error, zeros counting; the least of bound_greedy over real t."""
    return 2 * F.sqrt(2 * lam + 1) - 3


def bound_optimal_nonzero(lam: Column, d: Column, distinct: Column, width: Column) -> Column:
    """The same where zeros are ignored; distinct keys leave a share p of the counters empty."""
    p = F.exp(-d * distinct / width)
    return 2 * F.sqrt(2 * lam * (1 - p) + p) - 2
