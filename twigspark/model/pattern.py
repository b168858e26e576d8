"""Tree patterns (M01, M03, M21-M25) and graph patterns (M28): driver-side descriptions, validated before any job starts."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class NodeTest:
    """A label (``*`` for any) or a set of labels that a node must all carry, and a predicate over the label's data columns."""

    label: str = "*"
    predicate: str | None = None
    labels: frozenset[str] = frozenset()

    @property
    def needed(self) -> list[str]:
        return sorted(self.labels) if self.labels else [] if self.label == "*" else [self.label]


@dataclass(frozen=True)
class PatternEdge:
    parent: int
    child: int
    label: str = "*"


@dataclass(frozen=True)
class TreePattern:
    """Nodes by index (0 is the root) and directed parent-child edges in declared order."""

    nodes: tuple[NodeTest, ...]
    edges: tuple[PatternEdge, ...] = ()
    names: tuple[str, ...] = field(default=())

    def __post_init__(self):
        object.__setattr__(self, "nodes", tuple(self.nodes))
        object.__setattr__(self, "edges", tuple(self.edges))
        object.__setattr__(self, "names", tuple(self.names) or tuple(f"q{i}" for i in range(len(self.nodes))))
        self.validate()

    def validate(self) -> None:
        if not self.nodes:
            raise ValueError("a pattern needs a root")
        parents: dict[int, int] = {}
        for e in self.edges:
            if not (0 <= e.parent < len(self.nodes) and 0 <= e.child < len(self.nodes)):
                raise ValueError(f"edge {e} leaves the pattern")
            if e.child in parents or e.child == 0:
                raise ValueError(f"node {e.child} has several parents, or is the root")
            parents[e.child] = e.parent
        for n in range(1, len(self.nodes)):
            seen, at = set(), n
            while at:
                if at in seen or at not in parents:
                    raise ValueError(f"node {n} does not hang below the root")
                seen.add(at)
                at = parents[at]

    @property
    def size(self) -> int:
        return len(self.nodes)

    def depth(self, edge: int) -> int:
        """1 for edges of the root."""
        up = {e.child: e.parent for e in self.edges}
        depth, at = 1, self.edges[edge].parent
        while at:
            at, depth = up[at], depth + 1
        return depth

    @property
    def labels(self) -> list[str]:
        return sorted({e.label for e in self.edges})


def topological_edges(pattern: TreePattern, tie: str = "depth") -> list[int]:
    """Edge indices, ancestors first: by depth and then declared order, or in declared order where that is already legal."""
    order = sorted(range(len(pattern.edges)), key=lambda i: (pattern.depth(i), i))
    if tie == "depth":
        return order
    bound, left, out = {0}, list(range(len(pattern.edges))), []
    while left:
        i = next(i for i in left if pattern.edges[i].parent in bound)
        left.remove(i)
        bound.add(pattern.edges[i].child)
        out.append(i)
    return out


@dataclass(frozen=True)
class GraphPattern:
    """A pattern that may have any directed edges."""

    nodes: tuple[NodeTest, ...]
    edges: tuple[PatternEdge, ...]


def spanning_forest(pattern: GraphPattern) -> tuple[list[tuple[list[int], TreePattern]], list[PatternEdge]]:
    """Trees that cover all nodes (each with its node numbers in the graph pattern), and the edges that no tree has. Roots are nodes without
    incoming edges first, then any node not yet covered."""
    incoming = {e.child for e in pattern.edges if e.child != e.parent}
    starts = [n for n in range(len(pattern.nodes)) if n not in incoming] + list(range(len(pattern.nodes)))
    covered: set[int] = set()
    used: set[int] = set()
    trees = []
    for start in starts:
        if start in covered:
            continue
        numbers, edges = [start], []
        covered.add(start)
        at = 0
        while at < len(numbers):
            for i, e in enumerate(pattern.edges):
                if e.parent == numbers[at] and e.child not in covered:
                    covered.add(e.child)
                    used.add(i)
                    numbers.append(e.child)
                    edges.append(PatternEdge(at, len(numbers) - 1, e.label))
            at += 1
        trees.append((numbers, TreePattern(tuple(pattern.nodes[n] for n in numbers), tuple(edges))))
    return trees, [e for i, e in enumerate(pattern.edges) if i not in used]
