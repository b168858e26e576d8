"""SQL texts for the tree-pattern queries, built from the pattern and the declarative lists, independent of the engine."""

from __future__ import annotations

from twigspark.model.pattern import NodeTest, PatternEdge, TreePattern, topological_edges
from twigspark.sources.tables import EDGES, FACETS, sql_edges, sql_facet, sql_relations


def _relations(pattern: TreePattern) -> list[str]:
    labels = sorted(EDGES) if "*" in pattern.labels else pattern.labels
    return [EDGES[x][0] for x in labels if x in EDGES] + [FACETS[x][1] for t in pattern.nodes for x in t.needed]


def common(pattern: TreePattern, tight: bool = False) -> list[str]:
    """Derived relations, a stream ``o_<label>`` and a radix source ``b_<label>`` for each edge label; ``tight`` numbers only edges
    whose target passes the test of the label's (only) edge."""
    ctes = sql_relations(list(dict.fromkeys(_relations(pattern))))
    for label in pattern.labels:
        if label == "*":
            union = " UNION ALL ".join(f"SELECT '{x}' AS elabel, src, dst FROM ({sql_edges(x)}) d" for x in sorted(EDGES))
            ctes.append(f"o_any AS (SELECT src, row_number() OVER (PARTITION BY src ORDER BY elabel, dst) - 1 AS ordinal, dst FROM ({union}) u)")
        else:
            test = next(pattern.nodes[e.child] for e in pattern.edges if e.label == label)
            only = f" WHERE dst IN (SELECT nid FROM ({sql_facet(test.needed[0], test.predicate)}) f)" if tight and test.needed else ""
            ctes.append(f"o_{label} AS (SELECT src, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS ordinal, dst FROM ({sql_edges(label)}) d{only})")
        name = "any" if label == "*" else label
        ctes.append(f"b_{name} AS (SELECT max(ordinal) + 1 AS bound FROM o_{name})")
    return ctes


def joined(pattern: TreePattern) -> str:
    """FROM clause: node ``i`` is ``x<i>.nid``, edge ``k`` in topological order is ``e<k>``."""

    def nodes(i: int) -> str:
        tests = pattern.nodes[i].needed
        return f"({sql_facet(tests[0], pattern.nodes[i].predicate)})" if tests else ""

    text = f"{nodes(0)} x0"
    for k, i in enumerate(topological_edges(pattern)):
        e = pattern.edges[i]
        name = "any" if e.label == "*" else e.label
        parent = f"x{e.parent}.nid"
        text += f" JOIN o_{name} e{k} ON e{k}.src = {parent}"
        if nodes(e.child):
            text += f" JOIN {nodes(e.child)} x{e.child} ON x{e.child}.nid = e{k}.dst"
        else:
            text += f" JOIN (SELECT DISTINCT dst AS nid FROM o_{name}) x{e.child} ON x{e.child}.nid = e{k}.dst"
    return text


def radix(label: str, kind: str) -> str:
    name = "any" if label == "*" else label
    bound = f"(SELECT bound FROM b_{name})"
    if kind == "mixed":
        return f"greatest(1, {bound})"
    return f"(CASE WHEN {bound} <= 1 THEN 1 ELSE CAST(pow(2, ceil(log2({bound} - 0.5::DOUBLE))) AS BIGINT) END)"


def id_expression(pattern: TreePattern, kind: str = "low") -> str:
    order = topological_edges(pattern)
    terms = []
    for k in range(len(order)):
        others = order[k + 1 :] if kind == "high" else order[:k]
        terms.append(" * ".join([f"e{k}.ordinal", *[radix(pattern.edges[i].label, kind) for i in others]]))
    return f"CAST({' + '.join(terms) or '0'} AS BIGINT)"


def bindings(pattern: TreePattern, ids: str | None = None, bound: bool = True, where: str = "", tight: bool = False) -> str:
    names = [f"x{i}.nid AS n{i}" for i in range(pattern.size)] if bound else ["x0.nid AS root"]
    columns = names + ([f"{id_expression(pattern, ids)} AS id"] if ids else [])
    ctes = common(pattern, tight)
    head = f"WITH {', '.join(ctes)} " if ctes else ""
    return f"{head}SELECT {', '.join(columns)} FROM {joined(pattern)}" + (f" WHERE {where}" if where else "")


def wrapped(pattern: TreePattern, outer: str, ids: str | None = None, where: str = "") -> str:
    """``outer`` is a query over ``m``, the bindings."""
    inner = bindings(pattern, ids, where=where)
    head, _, select = inner.partition(" SELECT x0")
    return f"{head}, m AS (SELECT x0{select}) {outer}"


def trace(pattern: TreePattern, ids: str, kind: str = "low", outer: str = "") -> str:
    """Stop reasons of every candidate, counted; or ``outer``, a query over ``s`` (``root, id, step, status``)."""
    order = topological_edges(pattern)
    tests = {i: sql_facet(t.needed[0], t.predicate) for i, t in enumerate(pattern.nodes) if t.needed}
    text = f"({tests[0]}) x0 CROSS JOIN (SELECT unnest(range(0, {ids})) AS id) r"
    case = []
    for k, i in enumerate(order):
        scale = " * ".join(["1", *[radix(pattern.edges[x].label, "low") for x in (order[k + 1 :] if kind == "high" else order[:k])]])
        e = pattern.edges[i]
        parent = "x0.nid" if e.parent == 0 else f"t{[j for j, x in enumerate(order) if pattern.edges[x].child == e.parent][0]}.nid"
        size = radix(e.label, "low")
        text += f" LEFT JOIN o_{e.label} e{k} ON e{k}.src = {parent} AND e{k}.ordinal = (r.id // ({scale})) % {size}"
        text += f" LEFT JOIN ({tests[e.child]}) t{k} ON t{k}.nid = e{k}.dst"
        case.append(f"WHEN e{k}.dst IS NULL THEN '{k + 1} no_edge' WHEN t{k}.nid IS NULL THEN '{k + 1} node_test'")
    status = f"CASE {' '.join(case)} ELSE '{len(order) + 1} match' END"
    rows = f"WITH {', '.join(common(pattern))}, t AS (SELECT x0.nid AS root, r.id AS id, {status} AS s FROM {text}), s AS (SELECT root, id, CAST(split_part(s, ' ', 1) AS INTEGER) AS step, split_part(s, ' ', 2) AS status FROM t)"
    return f"{rows} {outer or 'SELECT step, status, count(*) AS n FROM s GROUP BY step, status'}"


def part_nodes(pattern: TreePattern, edges: int) -> list[int]:
    """Node 0 and the ends of the first edges in topological order."""
    return [0] + [pattern.edges[i].child for i in topological_edges(pattern)[:edges]]


def part(pattern: TreePattern, edges: int) -> TreePattern:
    """The pattern cut to its first edges."""
    kept = part_nodes(pattern, edges)
    cut = [pattern.edges[i] for i in topological_edges(pattern)[:edges]]
    return TreePattern(tuple(pattern.nodes[n] for n in kept), tuple(PatternEdge(kept.index(e.parent), kept.index(e.child), e.label) for e in cut))


def star(names, patterns: dict[str, TreePattern]) -> TreePattern:
    """A pattern that names every edge label of some patterns, for ``common``."""
    labels = sorted({e.label for x in names for e in patterns[x].edges})
    return TreePattern(tuple([NodeTest()] * (len(labels) + 1)), tuple(PatternEdge(0, i + 1, x) for i, x in enumerate(labels)))


def id_count(pattern: TreePattern, kind: str = "low") -> str:
    """Number of ids, as an expression where ``common`` is in scope."""
    return " * ".join(["1::BIGINT", *[f"{radix(pattern.edges[i].label, kind)}::BIGINT" for i in topological_edges(pattern)]])


def bit_width(label: str) -> str:
    return f"CAST(log2({radix(label, 'low')}) AS INTEGER)"


def phases(pattern: TreePattern, caps: list[int], outer: str) -> str:
    """``outer`` is a query over ``p`` (``cap, edge, elabel, width, phase``): a walk along the ordered edges that opens a phase when the next
    edge does not fit any more."""
    labels = [pattern.edges[i].label for i in topological_edges(pattern)]
    edges = " UNION ALL ".join(f"SELECT {k} AS edge, '{x}' AS elabel, {bit_width(x)} AS width" for k, x in enumerate(labels))
    walk = "SELECT c.cap, w.edge, w.elabel, w.width, 0 AS phase, w.width AS used FROM w, (VALUES " + ", ".join(f"({c})" for c in caps) + ") c(cap) WHERE w.edge = 0 UNION ALL SELECT p.cap, w.edge, w.elabel, w.width, CASE WHEN p.used + w.width > p.cap THEN p.phase + 1 ELSE p.phase END, CASE WHEN p.used + w.width > p.cap THEN w.width ELSE p.used + w.width END FROM p JOIN w ON w.edge = p.edge + 1"
    return f"WITH RECURSIVE {', '.join(common(pattern))}, w AS ({edges}), p AS ({walk}) {outer}"
