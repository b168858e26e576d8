"""A tree pattern as SQL (O75): the joins that find its bindings, over views of streams and node facets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import TreePattern, topological_edges


def _view(kind: str, label: str) -> str:
    return f"{kind}_{'any' if label == '*' else label}"


def to_sql(pattern: TreePattern) -> str:
    """SQL over ``stream_<label>`` (``src, ordinal, dst``) and ``facet_<label>`` (``nid`` and data columns); columns are ``n0 .. nk``."""

    def tested(i: int, nid: str) -> list[str]:
        test, out = pattern.nodes[i], []
        for k, label in enumerate(test.needed):
            fits = f" WHERE {test.predicate}" if test.predicate and k == 0 else ""
            out.append(f"JOIN (SELECT nid FROM {_view('facet', label)}{fits}) t{i}_{k} ON t{i}_{k}.nid = {nid}")
        return out

    first = pattern.nodes[0]
    order = topological_edges(pattern)
    if not first.needed:
        raise ValueError("the root needs a label")
    spot = {0: "r.nid"}
    lines = [f"(SELECT nid FROM {_view('facet', first.needed[0])}{f' WHERE {first.predicate}' if first.predicate else ''}) r"]
    lines += [f"JOIN {_view('facet', x)} r{k} ON r{k}.nid = r.nid" for k, x in enumerate(first.needed[1:])]
    for k, i in enumerate(order):
        e = pattern.edges[i]
        lines.append(f"JOIN {_view('stream', e.label)} e{k} ON e{k}.src = {spot[e.parent]}")
        spot[e.child] = f"e{k}.dst"
        lines += tested(e.child, spot[e.child])
    return f"SELECT {', '.join(f'{spot[i]} AS n{i}' for i in range(pattern.size))} FROM {' '.join(lines)}"


def register_views(graph: PropertyGraph, patterns: list[TreePattern]) -> None:
    """Temporary views of all that the patterns name."""
    for p in patterns:
        for label in p.labels:
            graph.stream(label).createOrReplaceTempView(_view("stream", label))
        for label in {x for t in p.nodes for x in t.needed}:
            graph.facets[label].createOrReplaceTempView(_view("facet", label))


def match_sql(spark: SparkSession, graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    register_views(graph, [pattern])
    return spark.sql(to_sql(pattern))
