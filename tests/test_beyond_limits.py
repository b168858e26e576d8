"""Work beyond a limit is done whole: digit by digit, in neighbouring batches, or in pieces."""

import pytest

from twigspark.address.layout import LAYOUTS
from twigspark.baseline import traversal
from twigspark.match import matching
from twigspark.measure import trace as measures
from twigspark.ops import catalogue as operators
from twigspark.plans import catalogue
from twigspark.plans.workloads import PATTERNS
from twigspark.sources.tables import from_tables

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def graph(spark):
    return from_tables(spark, SMALL)


def found(df):
    return sorted(tuple(r) for r in df.select(*sorted(df.columns)).collect())


@pytest.mark.parametrize("kind", ["low", "high", "mixed"])
def test_batches_digit_by_digit(graph, monkeypatch, kind):
    p = PATTERNS["p5a"]
    want = found(matching.match_growth(graph, p, layout=kind, output="ids"))
    monkeypatch.setattr(matching, "MAX_CANDIDATES", 100)
    for mode in ({"mode": "fused"}, {"mode": "driver"}, {"mode": "driver", "skip_dead": True}):
        assert found(matching.match_batched(graph, p, 9, layout=kind, output="ids", beyond="digits", **mode)) == want


def test_loop_over_many_batches_has_few_plans(graph):
    p = PATTERNS["p5a"]
    looped = matching.match_batched(graph, p, 7, output="ids", mode="driver")
    assert looped._jdf.queryExecution().analyzed().toString().count("Union") == 1
    assert looped._jdf.queryExecution().analyzed().toString().count("tested-") <= 4 * matching.MAX_PLANS
    assert found(looped) == found(matching.match_growth(graph, p, output="ids"))


def test_neighbours_hold_all_numbers():
    for numbers in (range(3), range(1000), [1, 2, 900, 901, 902, 5000, *range(7000, 7100)]):
        got = matching.neighbours(numbers, 8)
        assert len(got) <= 8 and all(a[1] <= b[0] for a, b in zip(got, got[1:], strict=False))
        assert all(any(a <= n < z for a, z in got) for n in numbers)
    assert matching.neighbours([0, 1, 2, 3, 10**6], 2) == [(0, 4), (10**6, 10**6 + 1)]


def test_phases_digit_by_digit(spark, graph, monkeypatch):
    p = PATTERNS["t6a"]
    want = found(matching.match_growth(graph, p, output="bindings"))
    plain = [tuple(r) for r in measures.phase_report(graph, p, 8).collect()]
    monkeypatch.setattr(matching, "MAX_CANDIDATES", 100)
    assert found(matching.match_phased(graph, p, 8, output="bindings", beyond="digits")) == want
    assert [tuple(r) for r in measures.phase_report(graph, p, 8).collect()] == plain
    assert measures.work_report(graph, {"t6a": p}, 8).count() == 1


@pytest.mark.parametrize("kind", ["low", "high"])
def test_waste_without_candidates(graph, monkeypatch, kind):
    p = PATTERNS["p5a"]
    trace, bits = measures.trace_candidates(graph, p, kind).cache(), graph.layout(p).bits
    cases = [(cap, steps) for cap in (4, 9, bits + 1) for steps in (0, 1, 2, 4)]
    want = [tuple(measures.batch_waste(trace, cap, bits, steps).first()) for cap, steps in cases]
    trace.unpersist()
    monkeypatch.setattr(measures, "guard", lambda *a: pytest.fail("candidates were made"))
    assert [tuple(measures.batch_waste_by_digits(graph, p, kind, cap, steps).first()) for cap, steps in cases] == want


@pytest.mark.parametrize("name", ["p4", "t6b"])
def test_walk_in_pieces(graph, monkeypatch, name):
    want = found(traversal.baseline_traversal(graph, PATTERNS[name]))
    monkeypatch.setattr(traversal, "MAX_EDGES", 0)
    monkeypatch.setattr(traversal, "PIECE_EDGES", 2000)
    assert want and found(traversal.baseline_traversal(graph, PATTERNS[name])) == want


def test_digits_of_fixed_width(spark, graph, monkeypatch):
    wide = spark.createDataFrame([(1, i) for i in range(2048)], "root long, id long")
    monkeypatch.setattr(operators, "_ids", lambda s, d: wide)
    got = {r["id"] for r in operators.queries()["digit_test"](spark, SMALL).collect()}
    assert got == {i for i in range(2048) if i >> 5 & 15 == 0}
    assert LAYOUTS["low"]([32, 16]).bits == 9


def test_report_keeps_its_phases(spark, monkeypatch):
    graph = from_tables(spark, SMALL)
    graph.bounds([e.label for e in PATTERNS["t11a"].edges])
    graph._bounds["has_item"] = 17  # five bits, as in larger tables
    monkeypatch.setattr(catalogue, "from_tables", lambda s, d: graph)
    assert [r["edges"] for r in catalogue.queries()["phase_report8_t11a"](spark, SMALL).collect()] == [2, 3, 4, 6, 10]


