"""Label streams (M04, M05, M22, M31): edges by label with the ordinal of each edge among its source's equal-label edges."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

STREAM = T.StructType([T.StructField("elabel", T.StringType()), T.StructField("src", T.LongType()), T.StructField("ordinal", T.IntegerType()), T.StructField("dst", T.LongType())])
CHUNK = 4096


def check_stream(stream: DataFrame) -> None:
    """Raise unless the frame has the columns of a stream."""
    check_schema(stream, T.StructType([f for f in STREAM.fields if f.name != "elabel"]))


def check_schema(df: DataFrame, wanted: T.StructType) -> None:
    """Raise unless ``df`` has the wanted columns with the wanted types."""
    have = {f.name: f.dataType for f in df.schema.fields}
    wrong = [f"{f.name}: {have.get(f.name)} instead of {f.dataType}" for f in wanted.fields if have.get(f.name) != f.dataType]
    if wrong:
        raise TypeError("; ".join(wrong))


def build_label_streams(edges: DataFrame, order_by: tuple[str, ...] = ("dst",)) -> DataFrame:
    """One shuffle by label and source, once for the graph; ordinals are fixed before any query-dependent filter."""
    spot = Window.partitionBy("elabel", "src").orderBy(*order_by)
    return edges.select("elabel", "src", (F.row_number().over(spot) - 1).cast("int").alias("ordinal"), "dst")


def build_any_stream(edges: DataFrame) -> DataFrame:
    """The stream of the edge wildcard: ordinals over all out-edges of a node, by label and target."""
    spot = Window.partitionBy("src").orderBy("elabel", "dst")
    return edges.select(F.lit("*").alias("elabel"), "src", (F.row_number().over(spot) - 1).cast("int").alias("ordinal"), "dst")


def prune_streams(streams: DataFrame, labels: list[str]) -> DataFrame:
    """Only the labels a pattern names; on a partitioned store this selects folders."""
    return streams.where(F.col("elabel").isin(labels))


def to_chunked_lists(streams: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """Target lists of each source, in pieces so that hubs never make giant arrays."""
    piece = F.floor(F.col("ordinal") / chunk).cast("int")
    rows = streams.groupBy("elabel", "src", piece.alias("chunk")).agg(F.sort_array(F.collect_list(F.struct("ordinal", "dst"))).alias("x"))
    return rows.select("elabel", "src", "chunk", F.transform("x", lambda e: e["dst"]).alias("dsts"))


def explode_lists(lists: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """Back from lists to a stream."""
    return lists.select("elabel", "src", "chunk", F.posexplode("dsts").alias("pos", "dst")).select("elabel", "src", (F.col("chunk") * chunk + F.col("pos")).cast("int").alias("ordinal"), "dst")


def fanout_stats(streams: DataFrame) -> DataFrame:
    """Exact bound, width, sources, edges and mean degree of each label (M06); a bound too small would lose answers."""
    degree = streams.groupBy("elabel", "src").agg(F.count("*").alias("d"))
    per = degree.groupBy("elabel").agg(F.max("d").alias("bound"), F.count("*").alias("n_src"), F.sum("d").alias("n_edges"))
    bits = F.when(F.col("bound") <= 1, 0).otherwise(F.length(F.bin(F.col("bound") - 1))).cast("int")
    return per.select("elabel", "bound", bits.alias("width"), "n_src", "n_edges")


def out_degree(edges: DataFrame) -> DataFrame:
    return edges.groupBy("elabel", "src").agg(F.count("*").alias("degree"))


def split_hubs(streams: DataFrame, light_width: int) -> tuple[DataFrame, DataFrame]:
    """Streams of sources with at most ``2**light_width`` edges of the label, and of the hubs."""
    degree = out_degree(streams)
    tagged = streams.join(degree, ["elabel", "src"])
    light = F.col("degree") <= (1 << light_width)
    return tagged.where(light).drop("degree"), tagged.where(~light).drop("degree")


def write_label_streams(streams: DataFrame, path: str, version: int = 1) -> None:
    """Parquet partitioned by label, sorted by source and ordinal inside files, with a manifest of the bounds."""
    streams.repartitionByRange("elabel", "src").sortWithinPartitions("elabel", "src", "ordinal").write.mode("overwrite").partitionBy("elabel").parquet(f"{path}/streams")
    manifest = fanout_stats(streams).select(F.to_json(F.struct(F.lit(version).alias("version"), "*")).alias("value"))
    manifest.coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def read_label_streams(spark: SparkSession, path: str, labels: list[str] | None = None) -> tuple[DataFrame, dict[str, dict]]:
    """The streams (only the folders of ``labels``) and the manifest by label."""
    streams = spark.read.parquet(f"{path}/streams").select("elabel", "src", "ordinal", "dst")
    manifest = {x["elabel"]: x for x in (json.loads(r["value"]) for r in spark.read.text(f"{path}/manifest").collect())}
    return (prune_streams(streams, labels) if labels else streams), manifest


def append_label(spark: SparkSession, path: str, streams: DataFrame) -> None:
    """Add streams of new labels to a store; stored labels keep their ids."""
    streams.write.mode("append").partitionBy("elabel").parquet(f"{path}/streams")
    whole = spark.read.parquet(f"{path}/streams").select("elabel", "src", "ordinal", "dst")
    rows = [r["value"] for r in fanout_stats(whole).select(F.to_json(F.struct(F.lit(2).alias("version"), "*")).alias("value")).collect()]  # one row a label
    spark.createDataFrame([(r,) for r in rows], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def following_edges(streams: DataFrame, new: DataFrame) -> DataFrame:
    """The streams' continuation by new edges (S4): ordinals follow the stored ones, which never change. Of what is stored only
    sources of new edges are looked at."""
    met = streams.join(new.select("elabel", "src").distinct(), ["elabel", "src"], "left_semi")
    last = met.groupBy("elabel", "src").agg((F.max("ordinal") + 1).alias("_from"))
    spot = Window.partitionBy("elabel", "src").orderBy("dst")
    fresh = new.withColumn("_n", F.row_number().over(spot) - 1).join(last, ["elabel", "src"], "left")
    return fresh.select("elabel", "src", (F.col("_n") + F.coalesce("_from", F.lit(0))).cast("int").alias("ordinal"), "dst")


def append_edges(streams: DataFrame, new: DataFrame) -> DataFrame:
    return streams.unionByName(following_edges(streams, new))


def compact_store(spark: SparkSession, path: str, to: str) -> None:
    """A store grown by appends, written anew elsewhere: few files, sorted by label, source and ordinal, a fresh manifest."""
    write_label_streams(read_label_streams(spark, path)[0], to)


def store_bytes(spark: SparkSession, path: str) -> dict[str, int]:
    """Bytes of the stored files of each label, from the file system."""
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/streams")
    system = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return {x.getPath().getName().partition("=")[2]: system.getContentSummary(x.getPath()).getLength() for x in system.listStatus(folder) if x.isDirectory()}


def write_bucketed(stream: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """A table with the rows of a stream in buckets of ``key``: joins of tables bucketed alike need no exchange."""
    stream.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return stream.sparkSession.table(name)
