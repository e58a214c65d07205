"""Places in an order without a task that sorts a whole group: sums of blocks first, then places within a block."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BLOCK_BITS = 16


def block_of(v: Column) -> Column:
    """The block of an id or number: 2^16 neighbouring ones."""
    return F.shiftright(v.cast("bigint"), BLOCK_BITS)


def running_sum(rows: DataFrame, by: list[str], order: str, value: Column, name: str) -> DataFrame:
    """Adds ``name``: the sum of ``value`` over the rows of the group that stand before, ``order`` being unique within it."""
    rows = rows.withColumn("__block", block_of(F.col(order))).withColumn("__value", value)
    sums = rows.groupBy(*by, "__block").agg(F.sum("__value").alias("__sum"))
    base = sums.withColumn("__base", F.sum("__sum").over(Window.partitionBy(*by).orderBy("__block")) - F.col("__sum")).drop("__sum")
    inside = F.sum("__value").over(Window.partitionBy(*by, "__block").orderBy(order)) - F.col("__value")
    out = rows.withColumn("__inside", inside).join(base, [*by, "__block"])
    return out.withColumn(name, F.col("__base") + F.col("__inside")).drop("__block", "__value", "__base", "__inside")


def place_in(rows: DataFrame, by: list[str], order: str, name: str) -> DataFrame:
    """Adds ``name``: how many rows of the group stand before, equal ones in any order."""
    rows = rows.withColumn("__block", block_of(F.col(order)))
    counts = rows.groupBy(*by, "__block").agg(F.count(F.lit(1)).alias("__n"))
    base = counts.withColumn("__base", F.sum("__n").over(Window.partitionBy(*by).orderBy("__block")) - F.col("__n")).drop("__n")
    inside = F.row_number().over(Window.partitionBy(*by, "__block").orderBy(order)) - 1
    out = rows.withColumn("__inside", inside).join(base, [*by, "__block"])
    return out.withColumn(name, F.col("__base") + F.col("__inside")).drop("__block", "__base", "__inside")


def ranks(rows: DataFrame, by: str, value: str) -> DataFrame:
    """Adds rank, dense rank and percent rank by falling ``value`` within ``by``, from the histogram of values."""
    hist = rows.groupBy(by, value).agg(F.count(F.lit(1)).alias("__n"))
    down = Window.partitionBy(by).orderBy(F.col(value).desc())  # a row per different value
    before = F.sum("__n").over(down) - F.col("__n")
    total = F.sum("__n").over(Window.partitionBy(by))
    share = F.when(total > 1, before / (total - 1)).otherwise(F.lit(0.0))
    known = hist.select(by, value, (before + 1).alias("rk"), F.row_number().over(down).alias("dense"), share.alias("pr"))
    return rows.join(known, [by, value])


def tiles(rows: DataFrame, by: str, value: str, order: str, n: int) -> DataFrame:
    """Adds ``tile``: the group in falling ``value``, then rising ``order``, cut in ``n`` parts that differ by one row at most."""
    hist = rows.groupBy(by, value).agg(F.count(F.lit(1)).alias("__n"))
    before = F.sum("__n").over(Window.partitionBy(by).orderBy(F.col(value).desc())) - F.col("__n")
    known = hist.select(by, value, before.alias("__before"), F.sum("__n").over(Window.partitionBy(by)).alias("__total"))
    out = place_in(rows, [by, value], order, "__place").join(known, [by, value]).withColumn("__at", F.col("__before") + F.col("__place"))
    size, over = F.floor(F.col("__total") / n), F.col("__total") % n
    tile = F.when(F.col("__at") < over * (size + 1), F.floor(F.col("__at") / (size + 1))).otherwise(over + F.floor((F.col("__at") - over * (size + 1)) / size))
    return out.withColumn("tile", (tile + 1).cast("int")).drop("__before", "__total", "__place", "__at")
