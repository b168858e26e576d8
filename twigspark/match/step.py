"""One pattern edge as a DataFrame transform: the only place where edges are joined."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.address.layout import IdLayout
from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import PatternEdge, TreePattern
from twigspark.store.streams import CHUNK, to_chunked_lists


def node(i: int) -> str:
    return f"n{i}"


#: Bytes of a stream, at 20 an edge, up to which it goes to every task instead of being dealt with the candidates.
BROADCAST_BYTES = 64 << 20


def beside_candidates(graph: PropertyGraph, label: str, stream: DataFrame) -> DataFrame:
    """A stream to be joined with generated candidates, whose number no estimate knows: broadcast where its counted edges are few,
    sorted and merged beyond, so that candidates are never the side that is held in memory."""
    count = graph.edge_count(label)
    return F.broadcast(stream) if count is not None and 20 * count <= BROADCAST_BYTES else stream.hint("merge")


def distinct_from(df: DataFrame, child: int, bound: list[int]) -> DataFrame:
    """Injective matching (M25): the new image differs from all before."""
    for other in bound:
        df = df.where(F.col(node(child)) != F.col(node(other)))
    return df


def lookup_step(df: DataFrame, graph: PropertyGraph, pattern: TreePattern, edge: PatternEdge, layout: IdLayout, k: int) -> DataFrame:
    """Follow the out-edge that digit ``k`` of ``id`` names; a row without such an edge, or whose target fails the test, dies.
    At most one partner a row."""
    stream = graph.tested_stream(edge.label, pattern.nodes[edge.child]).select(F.col("src").alias("_src"), F.col("ordinal").cast("long").alias("_ordinal"), F.col("dst").alias(node(edge.child)))
    chosen = df.withColumn("_choice", layout.choice(F.col("id"), k).cast("long"))
    return chosen.join(beside_candidates(graph, edge.label, stream), (F.col(node(edge.parent)) == F.col("_src")) & (F.col("_choice") == F.col("_ordinal"))).drop("_choice", "_src", "_ordinal")


def list_step(df: DataFrame, graph: PropertyGraph, pattern: TreePattern, edge: PatternEdge, layout: IdLayout, k: int, chunk: int = CHUNK) -> DataFrame:
    """The same by chunked target lists (M10b): join on the source, index into the list; a missing index is a dead row."""
    lists = to_chunked_lists(graph.stream(edge.label).withColumn("elabel", F.lit(edge.label)), chunk).select(F.col("src").alias("_src"), F.col("chunk").alias("_chunk"), "dsts")
    chosen = df.withColumn("_choice", layout.choice(F.col("id"), k).cast("int"))
    piece = F.floor(F.col("_choice") / chunk).cast("int")
    met = chosen.join(beside_candidates(graph, edge.label, lists), (F.col(node(edge.parent)) == F.col("_src")) & (piece == F.col("_chunk")))
    out = met.withColumn(node(edge.child), F.get("dsts", F.col("_choice") % chunk)).where(F.col(node(edge.child)).isNotNull()).drop("_choice", "_src", "_chunk", "dsts")
    ok = graph.passing(pattern.nodes[edge.child])
    return out if ok is None else out.join(ok.withColumnRenamed("nid", node(edge.child)), node(edge.child), "left_semi")


def growth_step(df: DataFrame, graph: PropertyGraph, pattern: TreePattern, edge: PatternEdge, layout: IdLayout | None, k: int) -> DataFrame:
    """Follow every existing out-edge and write its ordinal into ``id``."""
    stream = graph.tested_stream(edge.label, pattern.nodes[edge.child]).select(F.col("src").alias("_src"), F.col("ordinal").alias("_ordinal"), F.col("dst").alias(node(edge.child)))
    met = df.join(stream, F.col(node(edge.parent)) == F.col("_src"))
    if layout is not None:
        met = met.withColumn("id", F.col("id") + layout.put(F.col("_ordinal"), k))
    return met.drop("_src", "_ordinal")
