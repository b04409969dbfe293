"""Relational helpers that Spark's DataFrame API lacks: as-of join, top-k of groups, global ranks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, *, left_on: str, right_on: str, by: tuple[str, ...] = (), block: int = 64) -> DataFrame:
    """Each left row with the last right row at or before it (nulls if there is none).

    Both sides stand in blocks of the ordered key; the last right row before a block
    is carried in, so no window spans the whole table.  ``right`` has one row for
    each key and group.
    """
    keys = list(by)
    cols = [c for c in right.columns if c not in keys]
    r = right.select(*keys, F.floor(F.col(right_on) / block).alias("_b"), F.col(right_on).alias("_at"), F.struct(*cols).alias("_r"))
    ends = r.groupBy(*keys, "_b").agg(F.max_by("_r", "_at").alias("_last"))
    lo = left.select(*keys, F.floor(F.col(left_on) / block).alias("_b")).distinct()
    # the last row of an earlier block, for every block that a left row stands in
    marks = lo.join(ends, [*keys, "_b"], "full")
    w = Window.partitionBy(*keys).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    carry = marks.select(*keys, "_b", F.last("_last", ignorenulls=True).over(w).alias("_carry"))
    both = left.select(*keys, F.floor(F.col(left_on) / block).alias("_b"), F.col(left_on).alias("_at"), F.struct(*[c for c in left.columns if c not in keys]).alias("_l"), F.lit(1).alias("_side")).unionByName(
        r.withColumn("_side", F.lit(0)), allowMissingColumns=True
    )
    inside = Window.partitionBy(*keys, "_b").orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    near = both.withColumn("_near", F.last("_r", ignorenulls=True).over(inside)).where("_side = 1").join(carry, [*keys, "_b"], "left")
    got = F.coalesce("_near", "_carry")
    return near.select(*keys, *[F.col("_l")[c].alias(c) for c in left.columns if c not in keys], *[got[c].alias(c) for c in cols])


def top_k(df: DataFrame, *, by: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark limits each group before the exchange."""
    return df.withColumn("_n", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_n") <= k).drop("_n")


def global_ranks(df: DataFrame, *, by: str, tie: str, cells: int = 256) -> DataFrame:
    """``rk``, ``dr`` and ``rn`` over the whole table by a number, largest first.

    Rows are ranked inside cells of the number's range and shifted by the counts of
    the cells before; equal numbers share a cell.
    """
    b = df.agg(F.min(by).alias("lo"), F.max(by).alias("hi"))
    cell = F.floor((F.col("hi") - F.col(by)) * F.lit(cells) / (F.col("hi") - F.col("lo") + 1))
    x = df.crossJoin(F.broadcast(b)).withColumn("_cell", cell).drop("lo", "hi")
    n = x.groupBy("_cell").agg(F.count("*").alias("n"), F.count_distinct(by).alias("k"))
    w = Window.orderBy("_cell")  # one row for each cell
    shift = n.select("_cell", (F.sum("n").over(w) - F.col("n")).alias("_n"), (F.sum("k").over(w) - F.col("k")).alias("_k"))
    p = Window.partitionBy("_cell")
    y = x.join(F.broadcast(shift), "_cell")
    o = p.orderBy(F.desc(by))
    return y.select(*df.columns, (F.rank().over(o) + F.col("_n")).alias("rk"), (F.dense_rank().over(o) + F.col("_k")).alias("dr"), (F.row_number().over(p.orderBy(F.desc(by), tie)) + F.col("_n")).alias("rn"))
