"""Worked examples, strategy equality on random graphs, plans, and edge cases."""

import random

import pytest

from twigspark.address.layout import LAYOUTS, IdLayout, width
from twigspark.baseline import traversal
from twigspark.match import exists, matching, planner
from twigspark.match.step import node
from twigspark.measure import trace as measures
from twigspark.model.graph import PropertyGraph
from twigspark.model.parse import format_pattern, parse_path, parse_pattern
from twigspark.model.pattern import NodeTest, PatternEdge, TreePattern, topological_edges
from twigspark.plans.workloads import PATTERNS
from twigspark.sources.tables import from_tables

COUNTS = {"p4": 146, "p5a": 23, "p5b": 19, "t6a": 38, "t6b": 166, "t11a": 16, "t11b": 33, "pair": 1560, "conv": 28, "docs": 54}


def answers(df, pattern):
    return sorted(tuple(r[node(i)] for i in range(pattern.size)) for r in df.collect())


@pytest.fixture(scope="module")
def small(spark):
    edges = {"knows": [(0, 1, 0), (0, 3, 1), (0, 2, 2)], "created": [(3, 4, 0), (3, 2, 1)]}
    facets = {"Age": [(3, "32")], "Language": [(2, "computer")], "Name": [(4, "Baby")], "Any": [(i, "") for i in range(5)]}
    return PropertyGraph({k: spark.createDataFrame(v, "nid long, v string") for k, v in facets.items()}, {k: spark.createDataFrame(v, "src long, dst long, pos long") for k, v in edges.items()}, order_by=("pos",))


def test_traced_example(spark, small):
    pattern = parse_pattern("a:* -knows-> b:Age[v = '32'] -created-> c:Language[v = 'computer'], b -created-> d:Name[v = 'Baby']")
    roots = spark.createDataFrame([(0,)], "n0 long")
    assert [width(small.bound(x)) for x in ("knows", "created")] == [2, 1]
    found = matching.match_base(small, pattern, roots).collect()
    assert [(r["id"], r["n0"], r["n1"], r["n2"], r["n3"]) for r in found] == [(5, 0, 3, 2, 4)]
    stops = {(r["step"], r["status"]): r["n"] for r in measures.stop_reasons(measures.trace_candidates(small, pattern).where("root = 0")).collect()}
    assert stops == {(1, "no_edge"): 4, (1, "node_test"): 8, (2, "node_test"): 2, (3, "node_test"): 1, (4, "match"): 1}


def test_bit_fields():
    low = IdLayout.low_first([4, 16, 4])
    assert low.scale == (1, 4, 64) and low.ids == 256 and low.bits == 8
    for kind in LAYOUTS:
        plan = LAYOUTS[kind]([3, 1, 5, 2])
        ids = set()
        for a in range(3):
            for c in range(5):
                for d in range(2):
                    i = plan.encode([a, 0, c, d])
                    assert plan.decode(i) == [a, 0, c, d] and 0 <= i < plan.ids
                    ids.add(i)
        assert len(ids) == 30
    assert [width(b) for b in (0, 1, 2, 3, 16, 17)] == [0, 0, 1, 2, 4, 5]


def test_phase_arithmetic():
    chain = TreePattern(tuple([NodeTest()] * 9), tuple(PatternEdge(i, i + 1, "x") for i in range(8)))
    assert [len(p) for p in planner.plan_phases(chain, [4] * 8, 16)] == [4, 4]
    assert planner.plan_phases(chain, [20, 4, 4, 4, 4, 4, 4, 4], 16) == [[0], [1, 2, 3, 4], [5, 6, 7]]
    tree = TreePattern(tuple([NodeTest()] * 9), (PatternEdge(0, 1, "x"), PatternEdge(0, 2, "x"), PatternEdge(0, 3, "x"), PatternEdge(0, 7, "x"), PatternEdge(2, 4, "x"), PatternEdge(2, 5, "x"), PatternEdge(7, 6, "x"), PatternEdge(7, 8, "x")))
    first, rest = planner.split_prefix(tree, [4] * 8, 16)
    assert len(first) == len(rest) == 4 and planner.boundary_nodes(tree, first) == [2, 7]
    assert planner.batches_needed(32, 16) == 65536 and planner.batches_as_printed(32, 16) == 8
    assert planner.waves(481, 480) == 2


@pytest.mark.parametrize("name", sorted(COUNTS))
def test_workload_counts(spark, name):
    graph = from_tables(spark, "/root/testdata/sf0.001")
    assert matching.match_growth(graph, PATTERNS[name], output="bindings").count() == COUNTS[name]


@pytest.mark.parametrize("seed", range(3))
def test_all_ways_agree_on_random_graphs(spark, seed):
    rng = random.Random(seed)
    n = 6
    facets = {x: spark.createDataFrame([(i, rng.randint(0, 2)) for i in range(n) if rng.random() < 0.7] or [(0, 0)], "nid long, v int") for x in "AB"}
    edges = {x: spark.createDataFrame([(rng.randrange(n), rng.randrange(n)) for _ in range(rng.randint(3, 9))], "src long, dst long") for x in "xy"}
    facets["C"] = spark.createDataFrame([(i, 0) for i in range(n)], "nid long, v int")
    graph = PropertyGraph(facets, edges)
    pattern = parse_pattern(["a:A -x-> b:B -y-> c:C, a -y-> d:C", "a:C -x-> b:A[v > 0], a -x-> c:*, c -y-> d:B", "a:C -*-> b:B -x-> c:C"][seed])
    want = answers(matching.match_base(graph, pattern), pattern)
    for df in (
        matching.match_base(graph, pattern, access="lists"),
        matching.match_base(graph, pattern, layout="high"),
        matching.match_base(graph, pattern, layout="mixed"),
        matching.match_batched(graph, pattern, 3, mode="driver"),
        matching.match_phased(graph, pattern, 2),
        matching.match_phased(graph, pattern, 4, adaptive=True),
        matching.match_growth(graph, pattern),
        traversal.baseline_traversal(graph, pattern),
        matching.rebind(graph, pattern, matching.match_growth(graph, pattern, output="ids")),
    ):
        assert answers(df, pattern) == want
    assert sorted(set(want)) == sorted(set(answers(traversal.brute_force_definition(graph, pattern), pattern)))
    assert {r["root"] for r in exists.matching_roots(graph, pattern).collect()} == {w[0] for w in want}
    assert exists.exists_match(graph, pattern) == exists.exists_match(graph, pattern, "batched", 3) == bool(want)
    t = pattern.size - 1
    assert {r["nid"] for r in exists.match_targets(graph, pattern, t).collect()} == {w[t] for w in want}
    injective = matching.match_growth(graph, pattern, distinct_nodes=True)
    assert answers(injective, pattern) == [w for w in want if len(set(w)) == len(w)]


def test_edge_cases(spark, small):
    assert matching.match_growth(small, parse_pattern("a:Any -absent-> b:Any")).count() == 0
    assert matching.match_base(small, parse_pattern("a:Age")).collect()[0]["id"] == 0
    with pytest.raises(ValueError):
        TreePattern((NodeTest(), NodeTest()), ())
    with pytest.raises(ValueError):
        matching.match_base(small, parse_pattern("a:Any -knows-> b:Any"), roots_count=1 << 40)


def test_texts():
    for p in PATTERNS.values():
        again = parse_pattern(format_pattern(p))
        assert again.nodes == p.nodes and again.edges == p.edges
        order = topological_edges(p)
        assert all(order.index(i) < order.index(j) for i in order for j in order if p.edges[i].child == p.edges[j].parent)
    tree = parse_path("Order[placed_by::Customer][has_item::Item?{l_returnflag = 'R'}/of_part::Part]/has_item::Item")
    assert [(e.parent, e.child, e.label) for e in tree.edges] == [(0, 1, "placed_by"), (0, 2, "has_item"), (2, 3, "of_part"), (0, 4, "has_item")]


def test_plan_is_declarative(spark):
    graph = from_tables(spark, "/root/testdata/sf0.001")
    plan = matching.match_growth(graph, PATTERNS["p4"])._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(c_mktsegment)" in plan or "EqualTo(c_mktsegment,BUILDING)" in plan
    assert "BatchEvalPython" not in plan and "CartesianProduct" not in plan
