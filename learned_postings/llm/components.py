"""Connected components by alternating large-star and small-star, on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored


def _large_star(e: DataFrame) -> DataFrame:
    both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(e: DataFrame) -> DataFrame:
    down = e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = down.groupBy("u").agg(F.min("v").alias("m"))
    hung = down.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return hung.unionByName(low.select("u", F.col("m").alias("v")))


def _is_stars(e: DataFrame) -> bool:
    """Whether each u hangs on one v and no node is on both sides: then v is the least node of its component."""
    sides = e.select(F.col("u").alias("x"), F.lit(1).alias("below"), F.lit(0).alias("above")).unionByName(e.select(F.col("v").alias("x"), F.lit(0).alias("below"), F.lit(1).alias("above")))
    at = sides.groupBy("x").agg(F.sum("below").alias("below"), F.max("above").alias("above"))
    return not at.agg(F.max((F.col("below") + F.col("above") > 1).cast("int"))).first()[0]


def components(edges: DataFrame, a: str = "u", b: str = "v", max_rounds: int = 60) -> DataFrame:
    """Rows (node, component): component is the smallest node that edges reach.

    Only nodes with an edge to another node appear; self loops and null ends are
    ignored; repeated edges count once; without edges the result is empty. Every
    round is written to the shared folder, so a lost executor costs one round.
    Rounds end when the edges are stars, which costs one aggregate and no further round.
    """
    u, v = F.col(a).cast("long"), F.col(b).cast("long")
    e = stored(edges.select(F.greatest(u, v).alias("u"), F.least(u, v).alias("v"), (u != v).alias("apart")).where("apart").select("u", "v").distinct(), "edges")
    for _ in range(max_rounds):
        if _is_stars(e):
            break
        e = stored(_small_star(_large_star(e)).where("u <> v").distinct(), "star")
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
