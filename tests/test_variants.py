"""Each variant does what its name says, and would fail if another stood in for it; guards, recovery and streams with late rows."""

import random

import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from twigspark.address.layout import IdLayout
from twigspark.baseline import traversal
from twigspark.match import matching, planner
from twigspark.match.many import match_auto
from twigspark.match.step import node
from twigspark.measure import trace as measures
from twigspark.model.graph import PropertyGraph
from twigspark.model.parse import parse_pattern, parse_patterns
from twigspark.model.pattern import NodeTest, PatternEdge, TreePattern, topological_edges
from twigspark.plans.workloads import PATTERNS
from twigspark.sources.tables import from_tables
from twigspark.store import streams as store
from twigspark.streaming import events as streaming

SMALL = "/root/testdata/sf0.001"


def rows(df, pattern):
    return sorted(tuple(r[node(i)] for i in range(pattern.size)) for r in df.collect())


@pytest.fixture(scope="module")
def graph(spark):
    return from_tables(spark, SMALL)


def plan_of(df):
    return df._jdf.queryExecution().toString()


def test_unknown_column_of_a_test_raises(graph):
    with pytest.raises(AnalysisException):
        matching.match_growth(graph, parse_pattern("c:Customer[c_mktsegmnt = 'BUILDING'] -placed-> o:Order"))
    with pytest.raises(ValueError):
        graph.passing(NodeTest("*", "c_mktsegmnt = 'BUILDING'", frozenset({"Customer", "Order"})))
    assert graph.passing(NodeTest("*", "c_mktsegment = 'BUILDING'", frozenset({"Customer", "Order"}))).columns == ["nid"]


def test_guard_counts_roots(graph):
    with pytest.raises(ValueError, match="candidates"):
        matching.match_base(graph, PATTERNS["t11a"])
    with pytest.raises(ValueError, match="candidates"):
        matching.match_batched(graph, PATTERNS["t11a"], 16)
    with pytest.raises(ValueError, match="candidates"):
        matching.match_phased(graph, PATTERNS["t11a"], 28)


def test_batches_are_tasks(graph):
    p = PATTERNS["p5a"]
    bits = graph.layout(p).bits
    roots = matching.root_candidates(graph, p)
    for cap in (10, 12):
        whole = matching.batched_candidates(roots, graph.layout(p), cap)
        per = whole.groupBy(F.spark_partition_id().alias("t")).agg(F.min(F.shiftright("id", cap)).alias("a"), F.max(F.shiftright("id", cap)).alias("b"), F.count("*").alias("n")).collect()
        assert len(per) == 1 << bits - cap and all(r["a"] == r["b"] and r["n"] == 1 << cap for r in per)
    assert plan_of(matching.match_batched(graph, p, 10)) != plan_of(matching.match_batched(graph, p, 12))


def test_batch_number_stands_in_front_of_local_bits(spark):
    plan = IdLayout.low_first([16] * 4)
    got = matching.batched_candidates(spark.createDataFrame([(7,)], "n0 long"), plan, 10).agg(F.count("*").alias("n"), F.countDistinct("id").alias("d"), F.max("id").alias("m")).first()
    assert (got["n"], got["d"], got["m"]) == (65536, 65536, 65535)
    assert (5 << 10 | 3) == 5 * (1 << 10) + 3


def test_edges_per_phase_at_32_bits():
    for edges, phases in ((8, 1), (16, 2), (24, 3)):
        chain = TreePattern(tuple([NodeTest()] * (edges + 1)), tuple(PatternEdge(i, i + 1, "x") for i in range(edges)))
        assert [len(p) for p in planner.plan_phases(chain, [4] * edges, 32)] == [8] * phases


def test_loop_over_bindings_launches_one_by_one(graph):
    p, starts = PATTERNS["p5a"], []
    looped = matching.match_phased(graph, p, 16, output="bindings", loop="per_binding", phases=[[0], [1, 2, 3]], on_phase=lambda k, n: starts.append(n))
    assert starts == [1, 5] and plan_of(looped).split("== Physical")[0].count("LocalRelation") + plan_of(looped).split("== Physical")[0].count("LogicalRDD") >= 5
    assert rows(looped, p) == rows(matching.match_growth(graph, p), p)
    with pytest.raises(ValueError, match="launches"):
        matching.match_phased(graph, p, 16, loop="per_binding", phases=[[0], [1, 2, 3]], limit=4)


def test_join_baseline_is_no_method(graph, monkeypatch):
    p = PATTERNS["p5b"]
    monkeypatch.setattr(PropertyGraph, "stream", lambda *a: pytest.fail("the baseline read a stream"))
    joined = traversal.baseline_joins(graph, p)
    got = rows(joined, p)
    monkeypatch.undo()
    assert got == rows(matching.match_growth(graph, p), p)


def test_sibling_order_changes_ids_only(graph):
    p = PATTERNS["t6b"]
    want = None
    rng = random.Random(3)
    for _ in range(4):
        order = list(range(len(p.edges)))
        rng.shuffle(order)
        mixed = TreePattern(p.nodes, tuple(p.edges[i] for i in order))
        got = rows(matching.match_growth(graph, mixed), mixed)
        want = want or got
        assert got == want and got


def test_remainder_forest():
    p = PATTERNS["t11a"]
    first, rest = planner.split_prefix(p, [0, 5, 5, 5, 5, 0, 4, 4, 0, 0], 16)
    forest = planner.remainder_forest(p, first)
    assert [numbers[0] for numbers, _ in forest] == planner.boundary_nodes(p, first)
    assert sum(len(t.edges) for _, t in forest) == len(rest) and len(first) + len(rest) == len(p.edges)


def test_chooser_is_followed(graph, monkeypatch):
    p = PATTERNS["p4"]
    want = rows(matching.match_growth(graph, p), p)
    used = []
    import twigspark.match.many as many

    for name in ("match_base", "match_growth", "match_phased"):
        monkeypatch.setattr(many, name, lambda *a, _f=getattr(many, name), _n=name, **k: (used.append(_n), _f(*a, **k))[1])
    assert rows(match_auto(graph, p, 16), p) == want and used == ["match_base"]
    assert planner.choose_strategy([8] * 4, [1.5] * 4, 100, 16, "ids") == "phased"
    assert planner.choose_strategy([8] * 4, [200.0] * 4, 100, 16, "exists") == "batched"
    assert planner.choose_strategy([8] * 4, [1.5] * 4, 100, 16) == "growth"


def test_tight_layout_needs_fewer_bits(graph):
    p = PATTERNS["p4"]
    tight = matching.tightened(graph, p)
    assert tight.layout(p).bits < graph.layout(p).bits
    assert rows(matching.match_base(tight, p), p) == rows(matching.match_growth(graph, p), p)


def test_resident_reads_no_table(graph):
    p = PATTERNS["p5a"]
    held = graph.resident([p])
    df = matching.match_growth(held, p, output="ids")
    physical = plan_of(df).split("== Physical Plan ==")[1]
    assert "InMemoryTableScan" in physical and df.count() == 23
    assert "customer.parquet" not in plan_of(df).split("== Optimized")[1].split("InMemoryRelation")[0]
    held.release()


def test_printed_batch_count_does_not_cover(graph):
    assert planner.batches_as_printed(32, 16) < planner.batches_needed(32, 16)


def test_waste_and_phases(spark, graph):
    p = PATTERNS["p5a"]
    bits = graph.layout(p).bits
    waste = measures.batch_waste(measures.trace_candidates(graph, p), 8, bits, 1).first()
    assert waste["needed"] == 1 << bits - 8 and 0 < waste["with_answer"] <= waste["with_prefix"] <= waste["needed"]
    report = measures.phase_report(graph, p, 8).collect()
    assert report[-1]["stored"] == 23 and report[-1]["edges"] == 4 and report[0]["launched"] == 1 << 3 + 4


def test_query_file_lines():
    assert [n for n, _ in parse_patterns(["# x", "", "a = c:Customer[c_name = '#1'] -placed-> o:Order"])] == ["a"]


def test_store_hands_over_bounds(spark, graph, tmp_path):
    p, path = PATTERNS["p4"], str(tmp_path / "store")
    store.write_label_streams(store.build_label_streams(graph.all_edges(p.labels)), path)
    read, manifest = store.read_label_streams(spark, path, p.labels)
    stored = graph.with_store(read, manifest)
    assert stored.layout(p) == graph.layout(p) and stored.edge_count("has_item") == 6000
    assert set(store.store_bytes(spark, path)) == set(p.labels)
    short = parse_pattern("c:Customer[c_mktsegment = 'BUILDING'] -placed-> o:Order")
    assert "Window" not in plan_of(matching.match_growth(stored, short, output="ids"))
    assert "Window" in plan_of(matching.match_growth(graph, short, output="ids"))
    with pytest.raises(TypeError):
        graph._copy().use_stream("placed", spark.createDataFrame([(1, 2)], "src long, dst long"))


def test_buckets_meet_without_exchange(spark, graph):
    a = store.write_bucketed(graph.edges["placed"], "t_placed", "dst", 4)
    b = store.write_bucketed(graph.edges["has_item"], "t_items", "src", 4).withColumnRenamed("src", "o").withColumnRenamed("dst", "item")
    joined = a.join(b.hint("merge"), F.col("dst") == F.col("o"))
    assert "Exchange" not in plan_of(joined).split("== Physical Plan ==")[1] and joined.count() == 6000


def test_repeated_batch_replaces_its_part(spark, tmp_path):
    path = str(tmp_path / "s")
    spark.createDataFrame([], streaming.STORED).drop("batch").write.parquet(f"{path}/batch=-1")
    first = spark.createDataFrame([("a", 1, 10), ("a", 1, 11), ("b", 1, 12)], "elabel string, src long, dst long")
    second = spark.createDataFrame([("a", 1, 9), ("a", 2, 5)], "elabel string, src long, dst long")
    for number, batch in ((0, first), (1, second), (1, second)):
        streaming.ingest_batch(spark, path, batch, number)
    got = sorted(tuple(r) for r in spark.read.schema(streaming.STORED).parquet(path).drop("batch").collect())
    assert got == [("a", 1, 0, 10), ("a", 1, 1, 11), ("a", 1, 2, 9), ("a", 2, 0, 5), ("b", 1, 0, 12)]


def test_keyed_ordinals_go_on_over_batches(spark, tmp_path):
    import os

    schema = "elabel string, src long, dst long"
    parts = [[("a", 1, 10), ("a", 1, 11), ("b", 1, 12)], [("a", 1, 9), ("a", 2, 5), (None, 1, 3)], [("a", 1, 9), (None, 1, 4), ("a", None, 1)]]
    for i, part in enumerate(parts):
        at = str(tmp_path / f"in{i}")
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(at)
        for name in os.listdir(at):
            os.utime(f"{at}/{name}", (1000 + i, 1000 + i))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in*"))
    got = [tuple(r) for r in streaming.run_available_now(streaming.number_edges(stream)).collect()]
    assert sorted((str(x), str(s), d) for x, s, _, d in got) == sorted((str(x), str(s), d) for part in parts for x, s, d in part)
    at = {}
    for x, s, o, d in got:
        at.setdefault((x, s), {})[o] = d
    assert all(sorted(v) == list(range(len(v))) for v in at.values())
    assert {at[("a", 1)][0], at[("a", 1)][1]} == {10, 11}
    assert at[("a", 1)][2] == at[("a", 1)][3] == 9
    assert at[(None, 1)] == {0: 3, 1: 4}


def test_duplicates_go_and_late_rows_are_dropped(spark, tmp_path):
    import datetime
    import os

    day = lambda n: datetime.datetime(2024, 1, n)
    schema = "event_id long, ts timestamp"
    for i, part in enumerate([[(1, day(1)), (1, day(1)), (2, day(2))], [(2, day(2)), (3, day(9))], [(4, day(10))], [(5, day(1)), (6, day(10))]]):
        at = str(tmp_path / f"in{i}")
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(at)
        for name in os.listdir(at):
            if name.endswith(".parquet"):
                os.makedirs(tmp_path / "all", exist_ok=True)
                os.rename(f"{at}/{name}", tmp_path / "all" / f"{i}.parquet")
                os.utime(tmp_path / "all" / f"{i}.parquet", (1_700_000_000 + 10 * i,) * 2)
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "all"))
    got = sorted(r["event_id"] for r in streaming.run_available_now(streaming.dedup_late(stream)).collect())
    assert got == [1, 2, 3, 4, 6]  # 5 comes nine days late


def test_edges_count_once_for_bounds(graph):
    found = graph.bounds(["placed", "has_item", "absent", "*"])
    assert found["placed"] == 18 and found["has_item"] == 12 and found["absent"] == 0 and found["*"] > 18
    assert len(topological_edges(PATTERNS["t11a"])) == 10
