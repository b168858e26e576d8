"""Connected components of a large edge table by alternating star contractions, a few joins and aggregations a round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.llm.common import stash


def _summary(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("x")).first()
    return row["n"], row["x"]


def components(edges: DataFrame, left: str, right: str) -> DataFrame:
    """``node, root`` for every node that has an edge and is not itself the smallest of its component. Each round first hangs
    the larger neighbours of every node below its smallest neighbour, then the smaller ones; edges never grow in number, and
    the rounds needed grow with the logarithm of the largest distance. Lineage is cut by a table written each round."""
    big, small = F.greatest(left, right), F.least(left, right)
    now = stash(edges.where(F.col(left) != F.col(right)).select(big.alias("u"), small.alias("v")).distinct(), "edges")
    state = _summary(now)
    while state[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
        hung = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = hung.groupBy("u").agg(F.min("v").alias("m"))
        met = hung.join(low, "u")
        drawn = met.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(met.select("u", F.col("m").alias("v")))
        now = stash(drawn.where("u <> v").distinct(), "edges")
        before, state = state, _summary(now)
        if before == state:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
