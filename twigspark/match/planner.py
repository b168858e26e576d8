"""Phases, batches, costs and the choice of a strategy."""

from __future__ import annotations

import math
from dataclasses import dataclass

from twigspark.model.pattern import PatternEdge, TreePattern, topological_edges


def plan_phases(pattern: TreePattern, widths: list[int], cap_bits: int) -> list[list[int]]:
    """Positions of the ordered edges by phase: edges in order of depth fill a phase up to the capacity. An edge wider than the
    capacity gets a phase of its own."""
    phases: list[list[int]] = []
    used = 0
    for k, w in enumerate(widths):
        if not phases or used + w > cap_bits:
            phases.append([])
            used = 0
        phases[-1].append(k)
        used += w
    return phases


def split_prefix(pattern: TreePattern, widths: list[int], cap_bits: int) -> tuple[list[int], list[int]]:
    """Edge indices of the upper part that fits the capacity, and of the rest."""
    order = topological_edges(pattern)
    phases = plan_phases(pattern, widths, cap_bits)
    first = [order[k] for k in phases[0]] if phases else []
    return first, [i for i in order if i not in first]


def part_of(pattern: TreePattern, root: int, edges: list[int]) -> tuple[list[int], TreePattern]:
    """The tree of some of a pattern's edges below a node, and the pattern node behind each of its nodes."""
    numbers = [root]
    for i in topological_edges(pattern):
        if i in edges and pattern.edges[i].parent in numbers:
            numbers.append(pattern.edges[i].child)
    kept = [pattern.edges[i] for i in topological_edges(pattern) if i in edges and pattern.edges[i].child in numbers]
    return numbers, TreePattern(tuple(pattern.nodes[n] for n in numbers), tuple(PatternEdge(numbers.index(e.parent), numbers.index(e.child), e.label) for e in kept))


def prefix_tree(pattern: TreePattern, widths: list[int], cap_bits: int) -> tuple[list[int], TreePattern]:
    """The pattern cut to the edges of its first phase."""
    return part_of(pattern, 0, split_prefix(pattern, widths, cap_bits)[0])


def remainder_forest(pattern: TreePattern, prefix: list[int]) -> list[tuple[list[int], TreePattern]]:
    """What the prefix leaves: one tree for each node from which removed edges hang, rooted there."""
    rest = [i for i in range(len(pattern.edges)) if i not in prefix]
    return [part_of(pattern, n, rest) for n in boundary_nodes(pattern, prefix)]


def boundary_nodes(pattern: TreePattern, prefix: list[int]) -> list[int]:
    """Nodes bound by the prefix from which removed subtrees hang."""
    bound = {0} | {pattern.edges[i].child for i in prefix}
    return sorted({e.parent for i, e in enumerate(pattern.edges) if i not in prefix and e.parent in bound})


def batches_needed(bits: int, cap_bits: int) -> int:
    return 1 << max(0, bits - cap_bits)


def batches_as_printed(bits: int, cap_bits: int) -> int:
    """The published count, which does not cover the id space; kept as a diagnostic."""
    return 1 << (bits + cap_bits) // cap_bits


def waves(candidates: int, slots: int) -> int:
    return -(-candidates // slots)


@dataclass(frozen=True)
class Costs:
    roots: int
    bits: int
    ids: int
    enumerated: int
    grown: float


def costs(widths: list[int], degrees: list[float], roots: int) -> Costs:
    """Candidates of enumeration and of growth for edges with these widths and mean degrees."""
    bits = sum(widths)
    grown, rows = 0.0, float(roots)
    for d in degrees:
        rows *= d
        grown += rows
    return Costs(roots, bits, 1 << bits, roots << bits, grown)


def choose_strategy(widths: list[int], degrees: list[float], roots: int, cap_bits: int, want: str = "all") -> str:
    """``base`` while the candidates are few and fit one id, ``phased`` when ids under a capacity are asked for, ``batched`` for the
    existence of frequent answers, else ``growth``."""
    c = costs(widths, degrees, roots)
    if want == "exists" and c.bits > cap_bits and roots * math.prod(degrees) > c.enumerated / 1000:
        return "batched"
    if c.enumerated <= 1 << 24 and c.bits <= cap_bits:
        return "base"
    return "phased" if want == "ids" and c.bits > cap_bits else "growth"
