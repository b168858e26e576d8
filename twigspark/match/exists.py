"""Does a match exist, which roots have one, and which nodes answer one part of a pattern."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.match.matching import match_batched, match_growth, root_candidates
from twigspark.match.step import node
from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import TreePattern


def _holding(graph: PropertyGraph, pattern: TreePattern, at: int) -> DataFrame | None:
    """``nid`` of nodes that pass the test of pattern node ``at`` and have a match of everything below; None: every node."""
    ok = graph.passing(pattern.nodes[at])
    for e in pattern.edges:
        if e.parent == at:
            stream = graph.stream(e.label).select(F.col("src").alias("nid"), "dst")
            below = _holding(graph, pattern, e.child)
            if below is not None:
                stream = stream.join(below.withColumnRenamed("nid", "dst"), "dst", "left_semi")
            ok = stream.select("nid").distinct() if ok is None else ok.join(stream.select("nid"), "nid", "left_semi")
    return ok


def matching_roots(graph: PropertyGraph, pattern: TreePattern, roots: DataFrame | None = None) -> DataFrame:
    """``root``: semi-joins from the leaves up, so branches never multiply."""
    every = root_candidates(graph, pattern) if roots is None else roots
    if graph.absent(pattern):
        return every.where(F.lit(False)).select(F.col("n0").alias("root"))
    ok = _holding(graph, pattern, 0)
    return (every if ok is None else every.join(ok.withColumnRenamed("nid", "n0"), "n0", "left_semi")).select(F.col("n0").alias("root")).distinct()


def exists_match(graph: PropertyGraph, pattern: TreePattern, strategy: str = "semi", cap_bits: int = 12) -> bool:
    """``semi``: any root of the semi-join plan; ``growth``: first row of growth; ``batched``: stop after the first batch with a match."""
    if strategy == "semi":
        return not matching_roots(graph, pattern).limit(1).isEmpty()
    if strategy == "growth":
        return not match_growth(graph, pattern, output="bindings").limit(1).isEmpty()
    found = []
    match_batched(graph, pattern, cap_bits, mode="driver", on_batch=lambda b, part: bool(found.append(b)) if part.isEmpty() is False and not found else bool(found))
    return bool(found)


def first_match(graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    return match_growth(graph, pattern).limit(1)


def match_targets(graph: PropertyGraph, pattern: TreePattern, target: int) -> DataFrame:
    """``nid``: the distinct images of one pattern node. Down the path from the root to it; all other branches are semi-joins."""
    up = {e.child: e for e in pattern.edges}
    path, at = [], target
    while at:
        path.append(up[at])
        at = up[at].parent
    if graph.absent(pattern):
        return root_candidates(graph, pattern).where(F.lit(False)).select(F.col("n0").alias("nid"))
    now = _holding(graph, pattern, 0)
    now = root_candidates(graph, pattern).withColumnRenamed("n0", "nid") if now is None else now
    for e in reversed(path):
        stream = graph.stream(e.label).join(now.select(F.col("nid").alias("src")), "src", "left_semi").select(F.col("dst").alias("nid")).distinct()
        ok = _holding(graph, pattern, e.child)
        now = stream if ok is None else stream.join(ok, "nid", "left_semi")
    return now.select("nid").distinct()


def witness_per_root(graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    """``root, id``: the match with the smallest id of every root."""
    return match_growth(graph, pattern, output="ids").groupBy("root").agg(F.min("id").alias("id"))


def drop_matching(graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    """``root``: candidates without a match."""
    return root_candidates(graph, pattern).select(F.col("n0").alias("root")).join(matching_roots(graph, pattern), "root", "left_anti")


__all__ = ["drop_matching", "exists_match", "first_match", "match_targets", "matching_roots", "node", "witness_per_root"]
