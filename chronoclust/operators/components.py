"""Connected components by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.durable import cut


def components(edges: DataFrame, a: str = "u", b: str = "v", max_rounds: int = 60) -> DataFrame:
    """``(vertex, component)`` for every endpoint; component = smallest vertex that it reaches.

    Each round hangs the larger neighbours of a vertex under its smallest neighbour (large star),
    then links all smaller neighbours to the smallest (small star). A vertex is never gathered in
    one row: both stars are a ``min`` aggregate and a join, so a hub with a third of all edges
    is pre-aggregated on the map side and its join partition can be split by AQE. Null endpoints
    are ignored; a self loop makes a component of one vertex.
    """
    raw = edges.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x is not null and y is not null")
    loops = raw.where("x = y").select(F.col("x").alias("vertex"), F.col("x").alias("component"))
    forest = cut(raw.where("x <> y").select(F.greatest("x", "y").alias("x"), F.least("x", "y").alias("y")).distinct())
    seen = None
    for _ in range(max_rounds):
        both = forest.unionByName(forest.select(F.col("y").alias("x"), F.col("x").alias("y")))
        low = both.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m"))
        large = both.where("y > x").join(low, "x").select(F.col("y").alias("x"), F.col("m").alias("y"))
        large = large.unionByName(forest.join(low, "x").select("x", F.col("m").alias("y"))).where("x <> y").distinct()
        floor = large.groupBy("x").agg(F.min("y").alias("m"))
        small = large.join(floor, "x").where("y <> m").select(F.col("y").alias("x"), F.col("m").alias("y"))
        forest = cut(small.unionByName(floor.select("x", F.col("m").alias("y"))).distinct())
        sign = forest.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("x", "y").cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)"))).first()
        if sign == seen:
            break
        seen = sign
    else:
        raise RuntimeError("components did not settle")
    roots = forest.select(F.col("y").alias("vertex"), F.col("y").alias("component"))
    told = forest.select(F.col("x").alias("vertex"), F.col("y").alias("component"))
    return told.unionByName(roots).unionByName(loops).groupBy("vertex").agg(F.min("component").alias("component"))
