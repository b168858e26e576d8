"""Baselines: step-wise traversal on the driver (B01), navigation as joins of edge tables (B02), plain SQL (B03), large patterns
without phases (B04), and the definition itself (B07)."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigspark.match.matching import match_batched, root_candidates
from twigspark.match.step import node
from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import PatternEdge, TreePattern, topological_edges
from twigspark.plans.keep import keep

#: Edges of a label that the driver-side baseline agrees to hold; beyond it roots are walked in pieces of about so many edges.
MAX_EDGES, PIECE_EDGES = 2_000_000, 200_000


def walk(adjacency: dict, passing: list[set | None], pattern: TreePattern, roots: list[int]) -> Iterator[tuple[int, ...]]:
    """Depth-first, one partial path at a time; ``adjacency[label][node]`` lists targets."""
    order = [pattern.edges[i] for i in topological_edges(pattern)]
    images: list[int | None] = [None] * pattern.size

    def follow(k: int) -> Iterator[tuple[int, ...]]:
        if k == len(order):
            yield tuple(images)
            return
        e = order[k]
        for target in adjacency[e.label].get(images[e.parent], ()):
            if passing[e.child] is None or target in passing[e.child]:
                images[e.child] = target
                yield from follow(k + 1)

    for root in roots:
        images[0] = root
        yield from follow(0)


def baseline_traversal(graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    """The single-threaded navigation engine that the methods are compared with: everything on the driver, or, where a label has too many
    edges for it, one such engine for each piece of the roots."""
    spark = next(iter(graph.facets.values())).sparkSession
    columns = ", ".join(f"{node(i)} long" for i in range(pattern.size))
    graph.bounds(pattern.labels)
    counts = [graph.edge_count(x) for x in pattern.labels]
    if max(counts, default=0) > MAX_EDGES:
        return _walk_pieces(graph, pattern, 1 + sum(counts) // PIECE_EDGES, columns)
    adjacency: dict = {}
    for label in pattern.labels:
        targets = defaultdict(list)
        for r in graph.stream(label).orderBy("src", "ordinal").collect():
            targets[r["src"]].append(r["dst"])
        adjacency[label] = targets
    passing = [None if (ok := graph.passing(t)) is None else {r["nid"] for r in ok.collect()} for t in pattern.nodes]
    roots = sorted(passing[0]) if passing[0] is not None else sorted({s for x in adjacency.values() for s in x})
    return spark.createDataFrame(list(walk(adjacency, passing, pattern, roots)), columns)


def _walk_pieces(graph: PropertyGraph, pattern: TreePattern, pieces: int, columns: str) -> DataFrame:
    """Roots dealt to pieces; a task gets the edges that can be reached from its roots, and which of their targets pass, and walks them
    depth-first as the driver does."""
    order = [pattern.edges[i] for i in topological_edges(pattern)]
    numbered = TreePattern(pattern.nodes, tuple(PatternEdge(e.parent, e.child, str(k)) for k, e in enumerate(order)))
    roots = root_candidates(graph, pattern).select(F.pmod(F.xxhash64("n0"), F.lit(pieces)).alias("_piece"), F.col("n0").alias("nid"))
    reached = {0: keep(roots, "walk-roots")}
    parts = [reached[0].select("_piece", F.lit(-1).alias("k"), "nid", F.lit(0).alias("ordinal"), F.lit(0).cast("long").alias("dst"), F.lit(True).alias("ok"))]
    for k, e in enumerate(order):
        edges = graph.stream(e.label).select(F.col("src").alias("nid"), "ordinal", "dst")
        found = reached[e.parent].join(edges, "nid").select("_piece", F.lit(k).alias("k"), "nid", "ordinal", "dst")
        test = graph.passing(pattern.nodes[e.child])
        found = found.withColumn("ok", F.lit(True)) if test is None else found.join(test.select(F.col("nid").alias("dst"), F.lit(True).alias("ok")), "dst", "left")
        found = keep(found.select("_piece", "k", "nid", "ordinal", "dst", F.coalesce("ok", F.lit(False)).alias("ok")), "walk-edges")
        reached[e.child] = found.where("ok").select("_piece", F.col("dst").alias("nid")).distinct()
        parts.append(found)

    def navigate(rows):
        import pandas as pd

        adjacency: dict = {str(k): defaultdict(list) for k in range(len(order))}
        passing: list = [set() for _ in numbered.nodes]
        starts = []
        for k, source, dst, ok in rows.sort_values(["k", "nid", "ordinal"])[["k", "nid", "dst", "ok"]].itertuples(index=False, name=None):
            if k < 0:
                starts.append(int(source))
                continue
            adjacency[str(k)][int(source)].append(int(dst))
            if ok:
                passing[order[k].child].add(int(dst))
        return pd.DataFrame(list(walk(adjacency, passing, numbered, starts)), columns=[node(i) for i in range(numbered.size)], dtype="int64")

    return reduce(DataFrame.unionByName, parts).groupBy("_piece").applyInPandas(navigate, columns)


def baseline_joins(graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    """The same navigation by relational means: edge tables joined one after the other in the order in which the pattern names them,
    and what was reached looked up among the nodes that pass, after each step. It knows neither ordinals nor streams nor ids."""
    if graph.absent(pattern):
        return root_candidates(graph, pattern).where(F.lit(False)).select(*[F.lit(0).cast("long").alias(node(i)) for i in range(pattern.size)])
    reached = graph.passing(pattern.nodes[0])
    if reached is None:
        reached = graph.all_edges().select(F.col("src").alias("nid")).distinct()
    reached = reached.withColumnRenamed("nid", node(0))
    for i in topological_edges(pattern, tie="declared"):
        edge, test = pattern.edges[i], pattern.nodes[pattern.edges[i].child]
        table = graph.all_edges() if edge.label == "*" else graph.edges[edge.label]
        reached = reached.join(table.select(F.col("src").alias(node(edge.parent)), F.col("dst").alias(node(edge.child))), node(edge.parent))
        if test.needed:
            reached = reached.join(graph.passing(test).withColumnRenamed("nid", node(edge.child)), node(edge.child))
    return reached.select(*[node(i) for i in range(pattern.size)])


def baseline_without_phases(graph: PropertyGraph, pattern: TreePattern, cap_bits: int, roots: DataFrame | None = None) -> DataFrame:
    """A large pattern in batches alone (B04): every id of the whole pattern is looked at."""
    return match_batched(graph, pattern, cap_bits, roots=roots, output="bindings", beyond="digits")


def baseline_sql(spark: SparkSession, folder: str, sql: str, tables: list[str]) -> DataFrame:
    """Hand-written SQL over the tables as views."""
    for t in tables:
        spark.read.parquet(f"{folder}/{t}.parquet").createOrReplaceTempView(t)
    return spark.sql(sql)


def brute_force_definition(graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    """Every combination of data nodes, kept if all edges exist: the definition of a match, for tiny graphs."""
    every = reduce(DataFrame.unionByName, [f.select("nid") for f in graph.facets.values()]).distinct()
    df = None
    for i, test in enumerate(pattern.nodes):
        ok = graph.passing(test)
        own = (every if ok is None else ok).select(F.col("nid").alias(node(i)))
        df = own if df is None else df.crossJoin(own)
    for e in pattern.edges:
        ends = graph.stream(e.label).select(F.col("src").alias("_s"), F.col("dst").alias("_d"))
        df = df.join(ends, (F.col(node(e.parent)) == F.col("_s")) & (F.col(node(e.child)) == F.col("_d")), "left_semi")
    return df.select(*[node(i) for i in range(pattern.size)])
