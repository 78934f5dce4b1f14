"""Column expressions: bounds, classes, vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Sides known to have at most this many rows are broadcast; larger ones are left to the planner.
BROADCAST_ROWS = 200_000


def broadcast_checked(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """Broadcast ``df`` if a count that stops at ``most`` + 1 rows shows that it is small; else leave it."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def inside_expr(value: Column, lower: Column, upper: Column, lower_incl: Column | bool = True, upper_incl: Column | bool = True) -> Column:
    """True, false or null (value missing).  A null bound is open."""
    flag = lambda x: x if isinstance(x, Column) else F.lit(x)
    above = lower.isNull() | F.when(flag(lower_incl), value >= lower).otherwise(value > lower)
    below = upper.isNull() | F.when(flag(upper_incl), value <= upper).otherwise(value < upper)
    return F.when(value.isNotNull(), above & below)


def excess_expr(value: Column, lower: Column, upper: Column) -> Column:
    """How far a value lies outside its bounds, relative to the bound; null inside."""
    over = F.when(value > upper, F.try_divide(value - upper, F.abs(upper)))
    under = F.when(value < lower, F.try_divide(lower - value, F.abs(lower)))
    return F.coalesce(over, under)


def constant(x: Column) -> Column:
    """Whether a value is the same in all rows, as an aggregate; null without rows.

    Its deviation does not tell: merged from parts of some sizes (47 rows of 24.0) it is a rounding error, not zero.
    """
    return F.min(x) == F.max(x)


def correlation(a: Column, b: Column) -> Column:
    """Correlation of two values over the rows that have both; NaN where one of them never changes, null without rows.

    Spark's own ``corr`` divides by zero there, which is an error under ANSI rules.
    """
    x, y = F.when(b.isNotNull(), a), F.when(a.isNotNull(), b)
    spread = F.stddev_pop(x) * F.stddev_pop(y)
    return F.when(constant(x) | constant(y) | (spread == 0), F.lit(float("nan"))).otherwise(F.try_divide(F.covar_pop(x, y), spread))


def encounter_table(df: DataFrame, hits: str, by: list[str], cuts: tuple[float, ...] = (1.0,)) -> DataFrame:
    """Add encounter_rate, mean_hits, deviation, aad and class (dominant, non-dominant, rare) to counted groups.

    A group is dominant if it lies above the mean by more than the average absolute deviation, rare if it lies
    below by more.  With further cuts, in multiples of that deviation, classes get a number.
    """
    w = Window.partitionBy(*by)
    out = df.withColumn("encounter_rate", F.col(hits) / F.sum(hits).over(w)).withColumn("mean_hits", F.avg(hits).over(w))
    out = out.withColumn("deviation", F.col(hits) - F.col("mean_hits"))
    out = out.withColumn("aad", F.avg(F.abs("deviation")).over(w))
    name = F.lit("NON-DOMINANT")
    for k, cut in enumerate(sorted(cuts), 1):
        tail = "" if len(cuts) == 1 else f"-{k}"
        name = F.when(F.col("deviation") > cut * F.col("aad"), "DOMINANT" + tail).when(F.col("deviation") < -cut * F.col("aad"), "RARE" + tail).otherwise(name)
    return out.withColumn("class", name)


def distance(a: Column, b: Column, metric: str = "l2") -> Column:
    """Distance of two double arrays: l2, l1 or cosine."""
    total = lambda arr: F.aggregate(arr, F.lit(0.0), lambda s, x: s + x)
    if metric == "l1":
        return total(F.zip_with(a, b, lambda x, y: F.abs(x - y)))
    if metric == "cosine":
        dot = total(F.zip_with(a, b, lambda x, y: x * y))
        norm = lambda v: F.sqrt(total(F.transform(v, lambda x: x * x)))
        return 1 - F.try_divide(dot, norm(a) * norm(b))
    return F.sqrt(total(F.zip_with(a, b, lambda x, y: (x - y) * (x - y))))


def nearest(vector: Column, codebook: list[list[float]], metric: str = "l2") -> Column:
    """Struct (distance, cell) of the nearest code vector; ties go to the lower cell.  The codebook is a literal."""
    entries = [F.struct(distance(vector, F.array(*[F.lit(float(x)) for x in code]), metric).alias("distance"), F.lit(i).alias("cell")) for i, code in enumerate(codebook)]
    return F.array_min(F.array(*entries))


def fee_to_hourly(fee: float, days: int = 30, digits: int = 4, mode: str = "floor") -> float:
    """A monthly fee per client as the most an hour of a client may cost, cut or rounded to some digits."""
    import math

    scaled = fee / (24 * days) * 10**digits
    return (math.floor(scaled) if mode == "floor" else round(scaled)) / 10**digits


def break_even_clients(min_vms: int, price: float, limit: float) -> int:
    """The fewest clients that pay for the smallest deployment."""
    import math

    return math.ceil(round(min_vms * price / limit, 9))
