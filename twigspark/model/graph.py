"""The property graph: one facet (``nid`` and typed data columns) for each node label, and labelled edges; a store adds the
label streams and their bounds, read lazily and only for labels that a pattern names."""

from __future__ import annotations

from collections import ChainMap
from collections.abc import Callable, Iterable
from functools import reduce

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.address.layout import LAYOUTS, IdLayout
from twigspark.model.pattern import NodeTest, TreePattern, topological_edges
from twigspark.store.streams import build_any_stream, build_label_streams, check_stream


class PropertyGraph:
    """``facets`` by node label and ``edges`` by edge label (frames of ``src, dst``, perhaps with an order column)."""

    def __init__(self, facets: dict[str, DataFrame], edges: dict[str, DataFrame], order_by: tuple[str, ...] = ("dst",)):
        self.facets, self.edges, self.order_by = facets, edges, order_by
        self._streams: dict[str, DataFrame] = {}
        self._bounds: dict[str, int] = {}
        self._counts: dict[str, int] = {}
        self._given: set[str] = set()
        self._held: list[DataFrame] = []
        self._tested: dict[tuple[str, NodeTest], DataFrame] = {}

    def labelled(self, label: str) -> DataFrame:
        return self.edges[label].withColumn("elabel", F.lit(label))

    def all_edges(self, labels: list[str] | None = None) -> DataFrame:
        parts = [self.labelled(x).select("elabel", "src", "dst") for x in labels or sorted(self.edges)]
        return reduce(DataFrame.unionByName, parts)

    def stream(self, label: str) -> DataFrame:
        """``src, ordinal, dst`` of a label (or of the edge wildcard)."""
        if label not in self._streams:
            made = build_any_stream(self.all_edges()) if label == "*" else build_label_streams(self.labelled(label), self.order_by)
            self._streams[label] = made.select("src", "ordinal", "dst")
        return self._streams[label]

    def use_stream(self, label: str, stream: DataFrame, bound: int | None = None, count: int | None = None) -> None:
        """Take a stored, cached or filtered stream for a label; ids then refer to it."""
        check_stream(stream)
        self._streams[label] = stream
        self._given.add(label)
        self._bounds.pop(label, None)
        self._counts.pop(label, None)
        if bound is not None:
            self._bounds[label] = bound
        if count is not None:
            self._counts[label] = count

    def with_store(self, streams: DataFrame, manifest: dict[str, dict]) -> PropertyGraph:
        """The same nodes with the streams and bounds that ``read_label_streams`` returns, so that nothing is numbered or counted again."""
        same = self._copy()
        for label, entry in manifest.items():
            same.use_stream(label, streams.where(F.col("elabel") == label).select("src", "ordinal", "dst"), entry["bound"], entry["n_edges"])
        return same

    def _copy(self) -> PropertyGraph:
        same = PropertyGraph(self.facets, self.edges, self.order_by)
        same._streams, same._bounds, same._counts, same._given = dict(self._streams), dict(self._bounds), dict(self._counts), set(self._given)
        return same

    def with_tested(self, pattern: TreePattern, keep: Callable[[DataFrame], DataFrame]) -> PropertyGraph:
        """The same graph with each tested stream of a pattern kept, for patterns that many plans follow."""
        same = self._copy()
        for label, test in {(e.label, pattern.nodes[e.child]) for e in pattern.edges}:
            same._tested[label, test] = keep(self.tested_stream(label, test))
        return same

    def resident(self, patterns: Iterable[TreePattern]) -> PropertyGraph:
        """The same graph with all that the patterns name in memory (disk beyond): streams, facets cut to the columns that a test
        reads, and bounds. ``release`` lets go of them."""
        patterns, same = list(patterns), self._copy()
        labels = sorted({e.label for p in patterns for e in p.edges if e.label == "*" or e.label in self.edges})
        same.bounds(labels)
        for x in labels:
            same._streams[x] = self.stream(x).persist()
        tests = [t for p in patterns for t in p.nodes]
        named = sorted({x for t in tests for x in t.needed if x in self.facets})
        held = {}
        for x in named:
            words = " ".join(t.predicate or "" for t in tests if x in t.needed)
            held[x] = self.facets[x].select("nid", *[c for c in self.facets[x].columns if c != "nid" and c in words]).persist()
        same.facets = ChainMap(held, self.facets)
        same._held = [*held.values(), *(same._streams[x] for x in labels)]
        for df in same._held:
            df.count()
        return same

    def release(self) -> None:
        for df in self._held:
            df.unpersist()
        self._held = []

    def bounds(self, labels: Iterable[str]) -> dict[str, int]:
        """Largest number of equal-label out-edges of a node for each label (0 for an absent one): those not yet known are
        counted from source columns alone, in one job. A store hands them over with its streams."""
        labels = list(dict.fromkeys(labels))
        counts = []
        for x in labels:
            if x in self._bounds:
                continue
            self._bounds[x] = self._counts[x] = 0
            if x in self._given or x == "*" or x in self.edges:
                rows = self._streams[x] if x in self._given else self.all_edges() if x == "*" else self.edges[x]
                counts.append(rows.groupBy("src").agg(F.count("*").alias("n")).agg(F.max("n").alias("bound"), F.sum("n").alias("edges")).select(F.lit(x).alias("elabel"), "bound", "edges"))
        if counts:
            for r in reduce(DataFrame.unionByName, counts).collect():  # one row a label
                self._bounds[r["elabel"]], self._counts[r["elabel"]] = r["bound"] or 0, r["edges"] or 0
        return {x: self._bounds[x] for x in labels}

    def bound(self, label: str) -> int:
        return self.bounds([label])[label]

    def edge_count(self, label: str) -> int | None:
        """Edges of a label, if they were counted (with its bound)."""
        return self._counts.get(label)

    def absent(self, pattern: TreePattern) -> bool:
        return any(e.label != "*" and e.label not in self.edges for e in pattern.edges) or any(x not in self.facets for t in pattern.nodes for x in t.needed)

    def layout(self, pattern: TreePattern, kind: str = "low") -> IdLayout:
        return LAYOUTS[kind](self.edge_bounds(pattern))

    def edge_bounds(self, pattern: TreePattern) -> list[int]:
        """Bounds of the pattern's edges in topological order."""
        order = [pattern.edges[i].label for i in topological_edges(pattern)]
        found = self.bounds(order)
        return [found[x] for x in order]

    def passing(self, test: NodeTest) -> DataFrame | None:
        """``nid`` of the nodes that pass a test; None if every node does."""
        if not test.needed:
            if test.predicate:
                raise ValueError("a data test needs a label")
            return None
        frames = [self.facets[x] for x in test.needed]
        if test.predicate:
            fits = [i for i, x in enumerate(test.needed) if len(test.needed) == 1 or _fits(self.facets[x], test.predicate)]
            if not fits:
                raise ValueError(f"no label of {test.needed} has the columns of the test {test.predicate!r}")
            frames[fits[0]] = frames[fits[0]].where(test.predicate)  # raises for an unknown column
        out = frames[0].select("nid")
        for f in frames[1:]:
            out = out.join(f.select("nid"), "nid", "left_semi")
        return out

    def tested_stream(self, label: str, test: NodeTest) -> DataFrame:
        """The stream of a label, targets filtered by a node test, ordinals untouched."""
        if (label, test) in self._tested:
            return self._tested[label, test]
        ok = self.passing(test)
        stream = self.stream(label)
        return stream if ok is None else stream.join(ok.withColumnRenamed("nid", "dst"), "dst", "left_semi").select("src", "ordinal", "dst")


def _fits(facet: DataFrame, predicate: str) -> bool:
    """Of several labels of one node: does this one have the columns of the test?"""
    try:
        facet.where(predicate).schema  # noqa: B018  analysis only
    except AnalysisException:
        return False
    return True
