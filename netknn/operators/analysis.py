"""Closed forms that compare the zoned with the uniform plan at equal storage.

alpha: whole road length over that of the hot zones; beta: cold over hot stride; H: uniform over hot stride.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def stride_ratio(alpha: Column, beta: Column) -> Column:
    """H, from equal numbers of tuples under both plans."""
    return alpha * beta / (alpha + beta - 1)


def speed_up(alpha: Column, beta: Column) -> Column:
    """Gain of a query in a hot zone, as the searched area shrinks with the square of the radius."""
    return stride_ratio(alpha, beta) ** 2


def speed_up_bound(alpha: Column, beta: Column) -> Column:
    return F.least(alpha, beta) ** 2 / 4


def analysis_grid(grid: DataFrame) -> DataFrame:
    """``grid(alpha, beta)`` with (alpha, beta, h, speedup, bound)."""
    x, y = F.col("alpha"), F.col("beta")
    return grid.select("alpha", "beta", F.round(stride_ratio(x, y), 6).alias("h"), F.round(speed_up(x, y), 6).alias("speedup"), F.round(speed_up_bound(x, y), 6).alias("bound"))


def equal_storage_strides(df: DataFrame) -> DataFrame:
    """``df(alpha, beta, stride)`` with the real hot and cold strides of equal storage, rounded up, and the storage then reached.

    Storage goes with 1/stride: the hot part weighs 1/alpha of the roads, the cold part the rest.
    """
    hot = F.col("stride") / stride_ratio(F.col("alpha"), F.col("beta"))
    up_hot, up_cold = F.greatest(F.lit(1), F.ceil(F.round(hot, 9))), F.greatest(F.lit(1), F.ceil(F.round(hot * F.col("beta"), 9)))
    share = 1 / F.col("alpha")
    return df.select(
        "alpha", "beta", "stride", F.round(hot, 6).alias("stride_hot"), F.round(hot * F.col("beta"), 6).alias("stride_cold"), up_hot.alias("hot_up"), up_cold.alias("cold_up"),
        F.round((share / up_hot + (1 - share) / up_cold) * F.col("stride"), 6).alias("storage_ratio"),
    )


def mixed_cost(df: DataFrame) -> DataFrame:
    """``df(alpha, beta, p)`` with the mean cost relative to the uniform plan if a share p of queries is hot, and the break-even share."""
    h = stride_ratio(F.col("alpha"), F.col("beta"))
    hot, cold = 1 / h**2, (F.col("beta") / h) ** 2
    cost = F.col("p") * hot + (1 - F.col("p")) * cold
    even = F.when(cold > hot, (cold - 1) / (cold - hot)).otherwise(F.lit(0.0))
    return df.select("alpha", "beta", "p", F.round(cost, 7).alias("rel_cost"), F.round(F.greatest(even, F.lit(0.0)), 7).alias("break_even"))
