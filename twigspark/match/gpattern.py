"""Patterns that are general directed graphs (M28): match the trees of a spanning forest, then check the edges that no tree has."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.match.matching import match_growth
from twigspark.match.step import node
from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import GraphPattern, spanning_forest


def match_graph_pattern(graph: PropertyGraph, pattern: GraphPattern) -> DataFrame:
    """``n0 .. nk`` by graph-pattern node. Trees meet on the edges between them (equi-joins with a label stream); further edges are
    semi-joins on their two ends."""
    trees, rest = spanning_forest(pattern)
    parts = []
    for numbers, tree in trees:
        found = match_growth(graph, tree, output="bindings")
        parts.append((set(numbers), found.select(*[F.col(node(i)).alias(node(n)) for i, n in enumerate(numbers)])))
    bound, df = parts.pop(0)
    left = list(rest)
    while parts or left:
        inner = next((e for e in left if e.parent in bound and e.child in bound), None)
        if inner is not None:
            left.remove(inner)
            ends = graph.stream(inner.label).select(F.col("src").alias(node(inner.parent)), F.col("dst").alias(node(inner.child))) if inner.parent != inner.child else graph.stream(inner.label).where("src = dst").select(F.col("src").alias(node(inner.parent)))
            df = df.join(ends, list(dict.fromkeys([node(inner.parent), node(inner.child)])), "left_semi")
            continue
        bridge = next((e for e in left if (e.parent in bound) != (e.child in bound)), None)
        if bridge is None:
            raise ValueError("the pattern is not connected")
        left.remove(bridge)
        outer = bridge.child if bridge.parent in bound else bridge.parent
        i = next(i for i, (nodes, _) in enumerate(parts) if outer in nodes)
        nodes, other = parts.pop(i)
        ends = graph.stream(bridge.label).select(F.col("src").alias(node(bridge.parent)), F.col("dst").alias(node(bridge.child))).distinct()
        inside = node(bridge.parent if outer == bridge.child else bridge.child)
        df = df.join(ends, inside).join(other, node(outer))
        bound |= nodes
    return df.select(*[node(i) for i in range(len(pattern.nodes))])
