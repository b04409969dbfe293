"""Connected components of a link table, without bringing links to the driver.

Large-star and small-star steps alternate until nothing changes.  Both keep the
number of links linear.  The smallest neighbour comes from a partial aggregation
and returns by a plain equi-join, so a node with very many links is split by
adaptive skew handling and never gathered.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, stash


def _large(links: DataFrame) -> DataFrame:
    both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small(links: DataFrame) -> DataFrame:
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    joined = links.join(least, "u")
    out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
    return out.where("u <> v").distinct()


#: Links that one partition holds; fewer need no exchange at all.
LINKS_EACH = 400_000


def _mark(links: DataFrame) -> tuple:
    row = links.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return row[0], row[1]


def connected_components(links: DataFrame, most: int = 60) -> DataFrame:
    """(node, component) of every node of ``links(u, v)``; the component is its smallest node.

    Self links and nulls are ignored; an empty table gives an empty result.
    """
    links = links.where("u is not null and v is not null and u <> v")
    now = stash(links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links")
    mark = _mark(now)
    if mark[0]:
        for _ in range(most):
            before, now = now, stash(_small(_large(now.coalesce(1 + mark[0] // LINKS_EACH))), "links")
            discard(before)
            last, mark = mark, _mark(now)
            if mark == last:
                break
        else:
            raise RuntimeError(f"no fixed point after {most} rounds")
    roots = now.select(F.col("v").alias("node")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots.select("node", F.col("node").alias("component")))
