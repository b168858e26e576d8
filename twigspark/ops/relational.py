"""Operators around the matching methods, as DataFrame-to-DataFrame transforms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def project_bindings(df: DataFrame, nodes: list[int]) -> DataFrame:
    return df.select(*[f"n{i}" for i in nodes])


def where_choice(df: DataFrame, layout, k: int, value: int) -> DataFrame:
    """Ids whose digit ``k`` has a value."""
    return df.where(layout.choice(F.col("id"), k) == value)


def batch_slice(df: DataFrame, batch: int, cap_bits: int) -> DataFrame:
    """Ids of one batch."""
    return df.where(F.col("id").between(batch << cap_bits, ((batch + 1) << cap_bits) - 1))


def keep_with(df: DataFrame, other: DataFrame, on) -> DataFrame:
    return df.join(other, on, "left_semi")


def drop_with(df: DataFrame, other: DataFrame, on) -> DataFrame:
    return df.join(other, on, "left_anti")


def band_join(left: DataFrame, value: str, bands: DataFrame, low: str, high: str, width: float) -> DataFrame:
    """Rows of ``left`` with the bands [low, high) that hold their value: bands are dealt to the buckets they touch, so the
    range condition becomes an equi-join (O26)."""
    first, last = F.floor(F.col(low) / width).cast("long"), F.floor((F.col(high) - 1e-9) / width).cast("long")
    dealt = bands.withColumn("_b", F.explode(F.sequence(first, last)))
    met = left.withColumn("_b", F.floor(F.col(value) / width).cast("long")).join(dealt, "_b")
    return met.where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, value: str) -> DataFrame:
    """Each row of ``left`` with the last ``value`` of ``right`` at or before it (O29): one window over both, no range join."""
    both = left.select(by, on, F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"))
    both = both.unionByName(right.select(by, on, F.lit(0).alias("_side"), F.lit(None).cast(both.schema["_row"].dataType).alias("_row"), F.col(value).alias("_v")))
    spot = Window.partitionBy(by).orderBy(on, "_side", "_v").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("_last", F.last("_v", True).over(spot)).where("_side = 1")
    return seen.select("_row.*", F.col("_last").alias(f"last_{value}"))


def interval_join(left: DataFrame, right: DataFrame, condition: Column) -> DataFrame:
    return left.join(right, condition)


def answers_per_root(df: DataFrame, least: int = 1) -> DataFrame:
    return df.groupBy("root").agg(F.count("*").alias("answers")).where(F.col("answers") >= least)


def top_roots(df: DataFrame, k: int) -> DataFrame:
    return answers_per_root(df).orderBy(F.desc("answers"), "root").limit(k)


def top_per_group(df: DataFrame, by: str, order: list, k: int) -> DataFrame:
    spot = Window.partitionBy(by).orderBy(*order)
    return df.withColumn("rank", F.row_number().over(spot)).where(F.col("rank") <= k)


def checksum(df: DataFrame) -> DataFrame:
    """Order-insensitive; no sum, which overflows under ANSI rules."""
    return df.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64(*df.columns)).alias("x"))


def dense_keys(df: DataFrame, column: str) -> DataFrame:
    """Distinct values with gapless keys."""
    values = df.select(column).distinct()
    return values.withColumn("key", (F.row_number().over(Window.orderBy(column)) - 1).cast("long"))


def running_bits(edges: DataFrame) -> DataFrame:
    """Bits used up to each edge of a relational pattern."""
    return edges.withColumn("upto", F.sum("width").over(Window.partitionBy("cap").orderBy("edge").rowsBetween(Window.unboundedPreceding, 0)))


def degree_deciles(degrees: DataFrame) -> DataFrame:
    """Largest degree in each tenth of the sources of a label."""
    spot = Window.partitionBy("elabel").orderBy("degree", "src")
    return degrees.withColumn("decile", F.ntile(10).over(spot)).groupBy("elabel", "decile").agg(F.max("degree").alias("largest"), F.count("*").alias("sources"))


def next_edges(turns: DataFrame) -> DataFrame:
    """Each turn with the one after it."""
    spot = Window.partitionBy("conv_id").orderBy("turn")
    return turns.select("conv_id", "turn", F.lead("turn").over(spot).alias("next_turn"), (F.col("turn") - F.lag("turn").over(spot)).alias("gap")).where("next_turn IS NOT NULL")


def rolling_count(events: DataFrame, days: int) -> DataFrame:
    """Events of a user in the last days."""
    seconds = F.unix_timestamp(F.col("ts").cast("timestamp"))
    spot = Window.partitionBy("user_id").orderBy("_s").rangeBetween(-days * 86400, 0)
    return events.withColumn("_s", seconds).select("event_id", F.count("*").over(spot).alias("recent"))


def k_hops(stream: DataFrame, roots: DataFrame, k: int) -> DataFrame:
    """``root, node, hops`` within ``k`` steps of a label."""
    now = roots.select(F.col("nid").alias("root"), F.col("nid").alias("node"), F.lit(0).alias("hops"))
    out = now
    edges = stream.select(F.col("src").alias("node"), "dst")
    for hop in range(1, k + 1):
        now = now.join(edges, "node").select("root", F.col("dst").alias("node"), F.lit(hop).alias("hops"))
        out = out.unionByName(now)
    return out.groupBy("root", "node").agg(F.min("hops").alias("hops"))
