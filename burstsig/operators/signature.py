"""Alignment and generation of the signature."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bursts import offsets


def align(selected: DataFrame) -> DataFrame:
    """``app, nb, r, b, t, at``: the mean crest time of each common burst, rounded half up."""
    at = selected.groupBy("app", "nb").agg(F.floor(F.avg("t") + 0.5).alias("at"), F.count("*").alias("n"))
    return selected.select("app", "nb", "r", "b", "t").join(at, ["app", "nb"])


def generate(selected: DataFrame, bursts: DataFrame, length: DataFrame, *, divisor: str = "selected", overlap: str = "max") -> DataFrame:
    """``app, i, sig``: averaged values of the common bursts before smoothing; places without one are left out.

    ``divisor`` selected: places where a burst has no value count as zero; present:
    they don't count.  Bursts that overlap take the larger value, or the sum.
    """
    own = offsets(bursts).join(align(selected), ["app", "r", "b"])
    total = own.groupBy("app", "nb", "at", "n", "offset").agg(F.sum("x").alias("x"), F.count("*").alias("k"))
    v = total.select("app", (F.col("at") + F.col("offset")).alias("i"), (F.col("x") / F.col("n" if divisor == "selected" else "k")).alias("x"))
    out = v.groupBy("app", "i").agg((F.max("x") if overlap == "max" else F.sum("x")).alias("sig"))
    return out.join(length, "app").where("i >= 0 and i < n").select("app", F.col("i").cast("long").alias("i"), F.round("sig", 6).alias("sig"))


def dense_arrays(signature: DataFrame, length: DataFrame) -> DataFrame:
    """``app, sig`` as one array of the run's length, zero outside common bursts."""
    got = signature.groupBy("app").agg(F.array_sort(F.collect_list(F.struct("i", "sig"))).alias("e"))
    n = F.col("n").cast("int")
    zeros = lambda k: F.array_repeat(F.lit(0.0), k)
    filled = F.flatten(F.transform("e", lambda x, k: F.concat(F.array(x["sig"]), zeros((F.coalesce(F.get("e", k + 1)["i"], F.col("n")) - x["i"] - 1).cast("int")))))
    sig = F.when(F.col("e").isNull(), zeros(n)).otherwise(F.concat(zeros(F.get("e", F.lit(0))["i"].cast("int")), filled))
    return length.join(got, "app", "left").select("app", sig.alias("sig"))
