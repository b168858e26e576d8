"""Registered queries of the matching methods, baselines and measures, and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigspark.address.layout import width
from twigspark.baseline import traversal
from twigspark.match import exists, matching
from twigspark.match.gpattern import match_graph_pattern
from twigspark.match.many import match_auto, match_file, read_answers, statistics, write_answers
from twigspark.match.planner import batches_as_printed, batches_needed, choose_strategy, plan_phases, prefix_tree, remainder_forest, split_prefix, waves
from twigspark.measure import trace as measures
from twigspark.model.pattern import topological_edges
from twigspark.plans import oracle
from twigspark.plans.keep import fresh_path
from twigspark.plans.workloads import PATTERNS, SAME_NATION, TEXTS
from twigspark.sources.tables import EDGES, FACETS, from_tables, sql_edges
from twigspark.store import streams as store

Query = Callable[[SparkSession, str], DataFrame]
P = PATTERNS
MAIN = ("p4", "p5a", "p5b", "t6a", "t6b", "t11a", "t11b")
STORED = ("has_item", "of_part", "placed")


def _streams(spark: SparkSession, d: str) -> DataFrame:
    return store.build_label_streams(from_tables(spark, d).all_edges(list(STORED)))


def _stream_sql(select: str) -> str:
    parts = " UNION ALL ".join(f"SELECT '{x}' AS elabel, src, dst FROM ({sql_edges(x)}) d" for x in STORED)
    item = oracle.sql_relations(["item"])[0]
    return f"WITH {item}, u AS ({parts}), s AS (SELECT elabel, src, CAST(row_number() OVER (PARTITION BY elabel, src ORDER BY dst) - 1 AS INTEGER) AS ordinal, dst FROM u) {select}"


def queries() -> dict[str, Query]:
    g = from_tables
    q: dict[str, Query] = {}
    # storage of edges and their bounds
    q["label_streams"] = _streams
    q["chunked_lists"] = lambda s, d: store.to_chunked_lists(_streams(s, d), 4).select("elabel", "src", "chunk", F.concat_ws(",", F.transform("dsts", lambda x: x.cast("string"))).alias("dsts"))
    q["exploded_lists"] = lambda s, d: store.explode_lists(store.to_chunked_lists(_streams(s, d), 4), 4)
    q["fanout_stats"] = lambda s, d: store.fanout_stats(_streams(s, d))
    q["hub_split"] = lambda s, d: store.split_hubs(_streams(s, d), 2)[1]
    # id layouts
    for kind in ("low", "high", "mixed"):
        q[f"id_layout_{kind}"] = lambda s, d, kind=kind: matching.match_growth(g(s, d), P["p4"], layout=kind, output="ids")
    # full enumeration and its variants
    q["base_ids_p4"] = lambda s, d: matching.match_base(g(s, d), P["p4"], output="ids")
    q["base_bindings_p4"] = lambda s, d: matching.match_base(g(s, d), P["p4"], output="bindings")
    q["base_high_p4"] = lambda s, d: matching.match_base(g(s, d), P["p4"], layout="high", output="ids")
    q["base_mixed_p4"] = lambda s, d: matching.match_base(g(s, d), P["p4"], layout="mixed", output="ids")
    q["base_lists_p4"] = lambda s, d: matching.match_base(g(s, d), P["p4"], access="lists", output="ids")
    q["base_p5b"] = lambda s, d: matching.match_base(g(s, d), P["p5b"], output="ids")
    q["trace_p4"] = lambda s, d: measures.stop_reasons(measures.trace_candidates(g(s, d), P["p4"]))
    # batches
    q["batched_p5a"] = lambda s, d: matching.match_batched(g(s, d), P["p5a"], 16, output="ids", beyond="digits")
    q["batched_mixed_p5b"] = lambda s, d: matching.match_batched(g(s, d), P["p5b"], 12, layout="mixed", output="ids", beyond="digits")
    q["batched_driver_p5a"] = lambda s, d: matching.match_batched(g(s, d), P["p5a"], 16, output="ids", mode="driver", beyond="digits")
    q["batched_live_p5a"] = lambda s, d: matching.match_batched(g(s, d), P["p5a"], 16, layout="high", output="ids", mode="driver", skip_dead=True, beyond="digits")
    # existence, roots, targets
    for w in ("p5a", "t6b"):
        q[f"exists_{w}"] = lambda s, d, w=w: s.createDataFrame([(exists.exists_match(g(s, d), P[w]),)], "found boolean")
        q[f"matching_roots_{w}"] = lambda s, d, w=w: exists.matching_roots(g(s, d), P[w])
    q["exists_batched_p5a"] = lambda s, d: s.createDataFrame([(exists.exists_match(g(s, d), P["p5a"], "batched", 16),)], "found boolean")
    q["targets_p4"] = lambda s, d: exists.match_targets(g(s, d), P["p4"], 3)
    q["targets_t6b"] = lambda s, d: exists.match_targets(g(s, d), P["t6b"], 5)
    q["witness_p4"] = lambda s, d: exists.witness_per_root(g(s, d), P["p4"])
    q["roots_without_match_p4"] = lambda s, d: exists.drop_matching(g(s, d), P["p4"])
    # phases
    q["phase_plan_t11a"] = _phase_plan
    q["prefix_t11a"] = lambda s, d: _prefix(g(s, d), "t11a", 16)
    q["remainder_t11a"] = lambda s, d: _by_remainder(g(s, d), "t11a", 16)
    q["phased2_t11a"] = lambda s, d: matching.match_phased(g(s, d), P["t11a"], 16, output="bindings", beyond="digits")
    q["phased5_t11a"] = lambda s, d: matching.match_phased(g(s, d), P["t11a"], 8, output="bindings", beyond="digits")
    q["phased_p5a"] = lambda s, d: matching.match_phased(g(s, d), P["p5a"], 12, output="bindings", beyond="digits")
    q["per_binding_p5a"] = lambda s, d: matching.match_phased(g(s, d), P["p5a"], 16, output="bindings", loop="per_binding", phases=[[0], [1, 2, 3]], beyond="digits")
    q["hub_aware_p5b"] = lambda s, d: matching.match_phased(g(s, d), P["p5b"], 16, output="bindings", adaptive=True)
    # answers in other forms
    q["rebind_p4"] = lambda s, d: matching.rebind(g(s, d), P["p4"], matching.match_growth(g(s, d), P["p4"], output="ids")).drop("id")
    q["distinct_bindings_any"] = lambda s, d: matching.match_growth(g(s, d), P["any_event"], output="distinct_bindings")
    q["wild_node"] = lambda s, d: matching.match_growth(g(s, d), P["any_node"], output="bindings")
    q["wild_edge"] = lambda s, d: matching.match_growth(g(s, d), P["any_event"], output="ids")
    q["multilabel"] = _multilabel
    q["injective_pair"] = lambda s, d: matching.match_growth(g(s, d), P["pair"], output="bindings", distinct_nodes=True)
    q["homomorphic_pair"] = lambda s, d: matching.match_growth(g(s, d), P["pair"], output="bindings")
    q["same_nation_cycle"] = lambda s, d: match_graph_pattern(g(s, d), SAME_NATION)
    q["tight_layout_p4"] = lambda s, d: matching.match_growth(matching.tightened(g(s, d), P["p4"]), P["p4"], output="ids")
    # growth for every workload
    for w in (*MAIN, "conv", "docs", "web"):
        q[f"growth_{w}"] = lambda s, d, w=w: matching.match_growth(g(s, d), P[w], output="bindings")
    q["growth_ids_p5a"] = lambda s, d: matching.match_growth(g(s, d), P["p5a"], output="ids")
    for n in range(2, 8):
        q[f"chain_{n}"] = lambda s, d, n=n: matching.match_growth(g(s, d), P[f"chain{n}"], output="bindings")
    q["match_many_file"] = _query_file
    for want in ("all", "ids"):
        q[f"auto_{want}_p5a"] = lambda s, d, want=want: match_auto(g(s, d), P["p5a"], 16, want)
    q["auto_all_p4"] = lambda s, d: match_auto(g(s, d), P["p4"], 16)
    q["stored_p4"] = lambda s, d: matching.match_growth(_from_store(s, d, P["p4"]), P["p4"], output="ids")
    # baselines
    q["traversal_baseline_p4"] = lambda s, d: traversal.baseline_traversal(g(s, d), P["p4"])
    for w in MAIN:
        q[f"join_baseline_{w}"] = lambda s, d, w=w: traversal.baseline_joins(g(s, d), P[w])
    q["unphased_baseline_p5a"] = lambda s, d: traversal.baseline_without_phases(g(s, d), P["p5a"], 12)
    q["sql_baseline_p4"] = lambda s, d: traversal.baseline_sql(s, d, oracle.bindings(P["p4"]), ["customer", "orders", "lineitem", "part"])
    # measures
    q["id_space_report"] = lambda s, d: measures.id_space_report(g(s, d), {w: P[w] for w in MAIN})
    q["survivors_p4"] = lambda s, d: measures.survivors(measures.trace_candidates(g(s, d), P["p4"]))
    q["pivot_reasons_p4"] = lambda s, d: measures.pivot_reasons(measures.trace_candidates(g(s, d), P["p4"]))
    for kind in ("low", "high"):
        q[f"batch_waste_{kind}_p5a"] = lambda s, d, kind=kind: _waste(g(s, d), P["p5a"], kind)
    q["utilisation_p4"] = lambda s, d: measures.utilisation(measures.trace_candidates(g(s, d), P["p4"]))
    q["bytes_moved"] = lambda s, d: measures.bytes_moved(g(s, d), {w: P[w] for w in MAIN}, sorted(x for x in EDGES if x != "links"))
    for cap, ends in ((8, [2, 3, 4, 6, 10]), (16, [4, 10])):
        q[f"phase_report{cap}_t11a"] = lambda s, d, cap=cap, ends=ends: measures.phase_report(g(s, d), P["t11a"], cap, _upto(ends))
    q["work_report"] = lambda s, d: measures.work_report(g(s, d), {w: P[w] for w in ("p5a", "t11a")}, 16, {"p5a": _upto([3, 4]), "t11a": _upto([4, 10])})
    q["pattern_shapes"] = lambda s, d: _shapes(g(s, d))
    q["explain_layout_t6b"] = lambda s, d: measures.explain_layout(g(s, d), P["t6b"])
    q["speedups"] = lambda s, d: measures.speedups(g(s, d), {w: P[w] for w in ("p5a", "t11b")}, lambda h, p: matching.match_growth(h, p, output="ids"), traversal.baseline_joins)
    q["size_sweep"] = _size_sweep
    q["agreement"] = _agreement
    for kind in ("low", "high"):
        q[f"divergence_{kind}_p4"] = lambda s, d, kind=kind: measures.divergence(measures.trace_candidates(g(s, d), P["p4"], kind))
    q["batches_needed"] = lambda s, d: s.createDataFrame([(w, b, c, batches_needed(b, c), batches_as_printed(b, c)) for w, _, b in _spaces(g(s, d)) for c in (8, 12, 16)], "qid string, bits int, cap int, needed long, as_printed long")
    q["waves"] = lambda s, d: s.createDataFrame([(w, n << b, k, waves(n << b, k)) for w, n, b in _spaces(g(s, d)) for k in (480, 1536 * 15)], "qid string, candidates long, slots long, waves long")
    q["strategies"] = _strategies
    q["scopes_p5a"] = lambda s, d: s.createDataFrame(sorted(measures.scopes(lambda h: matching.match_growth(h, P["p5a"], output="bindings"), g(s, d), P["p5a"]).items()), "scope string, seconds double")
    return q


def _upto(ends: list[int]) -> list[list[int]]:
    """The phases of the reports, which end after the same numbers of edges at every size of the tables, as in their SQL: those of the
    capacity while an order has at most 16 items and a nation at most 128 customers."""
    return [list(range(a, z)) for a, z in zip([0, *ends], ends, strict=False)]


def _widths(graph, p) -> list[int]:
    return [width(b) for b in graph.edge_bounds(p)]


def _spaces(graph) -> list[tuple[str, int, int]]:
    """Workloads with the roots of the tables and the bits of their ids."""
    graph.bounds([e.label for w in MAIN for e in P[w].edges])
    return [(w, matching.root_candidates(graph, P[w]).count(), graph.layout(P[w]).bits) for w in MAIN]


def _shapes(graph) -> DataFrame:
    """Size and shape of the patterns, and how many nodes of the tables pass the test of their root."""
    spark = next(iter(graph.facets.values())).sparkSession
    roots = [matching.root_candidates(graph, P[w]).agg(F.lit(w).alias("qid"), F.count("*").alias("roots")) for w in MAIN]
    return measures.shapes({w: P[w] for w in MAIN}, spark).join(reduce(DataFrame.unionByName, roots), "qid")


def _prefix(graph, name: str, cap: int) -> DataFrame:
    numbers, tree = prefix_tree(P[name], _widths(graph, P[name]), cap)
    return matching.match_growth(graph, tree, output="bindings").select(*[F.col(f"n{i}").alias(f"n{n}") for i, n in enumerate(numbers)])


def _by_remainder(graph, name: str, cap: int) -> DataFrame:
    """Bindings put together from the prefix and the trees of the remainder, which meet on the nodes where they hang."""
    p = P[name]
    df = _prefix(graph, name, cap)
    for numbers, tree in remainder_forest(p, split_prefix(p, _widths(graph, p), cap)[0]):
        rest = matching.match_growth(graph, tree, roots=df.select(F.col(f"n{numbers[0]}").alias("n0")).distinct(), output="bindings")
        df = df.join(rest.select(*[F.col(f"n{i}").alias(f"n{n}") for i, n in enumerate(numbers)]), f"n{numbers[0]}")
    return df.select(*[f"n{i}" for i in range(p.size)])


def _query_file(spark: SparkSession, d: str) -> DataFrame:
    """A query file, matched on resident streams, answers written by pattern and read back."""
    path, out = fresh_path(spark, "queries"), fresh_path(spark, "answers")
    lines = ["# one pattern a line", *[f"{w} = {TEXTS[w]}" for w in MAIN]]
    spark.createDataFrame([(x,) for x in lines], "value string").write.text(path)
    write_answers(match_file(spark, from_tables(spark, d), path), out)
    return read_answers(spark, out).groupBy("qid").agg(F.count("*").alias("answers"))


def _from_store(spark: SparkSession, d: str, pattern):
    """The graph with the pattern's streams, and their bounds, from a store written for it."""
    graph, path = from_tables(spark, d), fresh_path(spark, "store")
    store.write_label_streams(store.build_label_streams(graph.all_edges(pattern.labels)), path)
    return graph.with_store(*store.read_label_streams(spark, path, pattern.labels))


def _waste(graph, p, kind: str, cap: int = 12) -> DataFrame:
    widths = _widths(graph, p)
    return measures.batch_waste_by_digits(graph, p, kind, cap, len(plan_phases(p, widths, cap)[0]))


def _size_sweep(spark: SparkSession, d: str) -> DataFrame:
    """The given tables and those of smaller scale beside them."""
    import os

    above, own = os.path.split(d.rstrip("/"))
    names = [x for x in ("sf0.001", "sf0.01", "sf0.1") if x <= own] if own.startswith("sf0.") else [own]
    names = sorted({*names, own}, key=lambda x: (len(x), x), reverse=True)
    return measures.size_sweep({x: from_tables(spark, f"{above}/{x}") for x in names}, {w: P[w] for w in ("p4", "p5a", "t6a", "chain2", "chain7")}, lambda h, p: matching.match_growth(h, p, output="ids"))


def _agreement(spark: SparkSession, d: str) -> DataFrame:
    """Answers in one way and not in another, both ways round, for every way (C10): all counts are 0."""
    graph, p = from_tables(spark, d), P["p5b"]
    growth = matching.match_growth(graph, p, output="bindings")
    rows = []
    ways = {"base": matching.match_base(graph, p, output="bindings"), "batched": matching.match_batched(graph, p, 14, output="bindings", beyond="digits"), "phased": matching.match_phased(graph, p, 12, output="bindings", beyond="digits"), "joins": traversal.baseline_joins(graph, p)}
    for name, other in ways.items():
        rows.append(growth.exceptAll(other).agg(F.count("*").alias("missing")).join(other.exceptAll(growth).agg(F.count("*").alias("extra"))).select(F.lit(name).alias("way"), "missing", "extra"))
    out = rows[0]
    for x in rows[1:]:
        out = out.unionByName(x)
    return out


def _phase_plan(spark: SparkSession, d: str) -> DataFrame:
    graph, p = from_tables(spark, d), P["t11a"]
    order, widths = topological_edges(p), _widths(graph, p)
    rows = [(cap, k, p.edges[i].label, widths[k], n) for cap in (8, 10, 16, 28) for n, spots in enumerate(plan_phases(p, widths, cap)) for k, i in enumerate(order) if k in spots]
    return spark.createDataFrame(rows, "cap int, edge int, elabel string, width int, phase int")


def _strategies(spark: SparkSession, d: str) -> DataFrame:
    graph = from_tables(spark, d)
    rows = []
    for w in MAIN:
        found = statistics(graph, P[w])
        rows += [(w, want, choose_strategy(*found, 16, want)) for want in ("all", "ids", "exists")]
    return spark.createDataFrame(rows, "qid string, want string, strategy string")


def _multilabel(spark: SparkSession, d: str) -> DataFrame:
    """Urgent orders as a second label of Order nodes: a test asks for both labels."""
    from twigspark.model.parse import parse_pattern

    graph = from_tables(spark, d)
    graph.facets["Urgent"] = graph.facets["Order"].where("o_orderpriority = '1-URGENT'").select("nid")
    return matching.match_growth(graph, parse_pattern("c:Customer[c_mktsegment = 'BUILDING'] -placed-> o:Order&Urgent -has_item-> i:Item[l_returnflag = 'R']"), output="bindings")


def oracle_sql() -> dict[str, str]:
    b, w = oracle.bindings, oracle.wrapped
    o: dict[str, str] = {}
    o["label_streams"] = o["exploded_lists"] = _stream_sql("SELECT * FROM s")
    o["chunked_lists"] = _stream_sql("SELECT elabel, src, CAST(ordinal // 4 AS INTEGER) AS chunk, string_agg(dst::VARCHAR, ',' ORDER BY ordinal) AS dsts FROM s GROUP BY 1, 2, 3")
    o["fanout_stats"] = _stream_sql("SELECT elabel, max(c) AS bound, CASE WHEN max(c) <= 1 THEN 0 ELSE CAST(ceil(log2(max(c) - 0.5::DOUBLE)) AS INTEGER) END AS width, count(*) AS n_src, sum(c)::BIGINT AS n_edges FROM (SELECT elabel, src, count(*) AS c FROM s GROUP BY 1, 2) x GROUP BY 1")
    o["hub_split"] = _stream_sql("SELECT elabel, src, ordinal, dst FROM (SELECT *, count(*) OVER (PARTITION BY elabel, src) AS c FROM s) x WHERE c > 4")
    for kind in ("low", "high", "mixed"):
        o[f"id_layout_{kind}"] = b(P["p4"], kind, False)
    o["base_ids_p4"] = o["base_lists_p4"] = b(P["p4"], "low", False)
    o["base_high_p4"], o["base_mixed_p4"] = b(P["p4"], "high", False), b(P["p4"], "mixed", False)
    o["base_p5b"] = b(P["p5b"], "low", False)
    every_p4, every_p5a = oracle.id_count(P["p4"]), oracle.id_count(P["p5a"])
    trace = o["trace_p4"] = oracle.trace(P["p4"], every_p4)
    o["survivors_p4"] = f"SELECT CAST(a.after AS INTEGER) AS after, coalesce(sum(t.n), 0)::BIGINT AS alive FROM range(1, 5) a(after) LEFT JOIN ({trace}) t ON t.step > a.after WHERE a.after <= (SELECT max(step) FROM ({trace}) z) GROUP BY 1"
    o["pivot_reasons_p4"] = f"SELECT step, coalesce(sum(n) FILTER (WHERE status = 'no_edge'), 0)::BIGINT AS no_edge, coalesce(sum(n) FILTER (WHERE status = 'node_test'), 0)::BIGINT AS node_test, coalesce(sum(n) FILTER (WHERE status = 'match'), 0)::BIGINT AS match FROM ({trace}) t GROUP BY step"
    o["batched_mixed_p5b"] = b(P["p5b"], "mixed", False)
    for x in ("batched_p5a", "batched_driver_p5a", "growth_ids_p5a"):
        o[x] = b(P["p5a"], "low", False)
    o["batched_live_p5a"] = b(P["p5a"], "high", False)
    for x in ("p5a", "t6b"):
        o[f"exists_{x}"] = w(P[x], "SELECT count(*) > 0 AS found FROM m")
        o[f"matching_roots_{x}"] = w(P[x], "SELECT DISTINCT n0 AS root FROM m")
    o["exists_batched_p5a"] = o["exists_p5a"]
    o["targets_p4"] = w(P["p4"], "SELECT DISTINCT n3 AS nid FROM m")
    o["targets_t6b"] = w(P["t6b"], "SELECT DISTINCT n5 AS nid FROM m")
    o["witness_p4"] = w(P["p4"], "SELECT n0 AS root, min(id) AS id FROM m GROUP BY 1", "low")
    o["roots_without_match_p4"] = w(P["p4"], "SELECT c_custkey * 32 + 2 AS root FROM customer WHERE c_mktsegment = 'BUILDING' EXCEPT SELECT n0 FROM m")
    o["phase_plan_t11a"] = oracle.phases(P["t11a"], [8, 10, 16, 28], "SELECT CAST(cap AS INTEGER) AS cap, CAST(edge AS INTEGER) AS edge, elabel, width, CAST(phase AS INTEGER) AS phase FROM p")
    # the upper edges as far as 16 bits go: labels of up to 32 targets each
    upper = oracle.part(P["t11a"], 4)
    o["prefix_t11a"] = f"SELECT {', '.join(f'n{i} AS n{n}' for i, n in enumerate(oracle.part_nodes(P['t11a'], 4)))} FROM ({b(upper)}) t"
    o["phased2_t11a"] = o["phased5_t11a"] = o["remainder_t11a"] = b(P["t11a"])
    o["phased_p5a"] = o["per_binding_p5a"] = o["unphased_baseline_p5a"] = o["auto_all_p5a"] = o["auto_ids_p5a"] = b(P["p5a"])
    o["tight_layout_p4"] = b(P["p4"], "low", False, tight=True)
    o["stored_p4"] = b(P["p4"], "low", False)
    o["auto_all_p4"] = b(P["p4"])
    for kind in ("low", "high"):
        o[f"divergence_{kind}_p4"] = oracle.trace(P["p4"], every_p4, kind, "SELECT steps, count(*) AS groups FROM (SELECT count(DISTINCT step) AS steps FROM s GROUP BY root, id // 32) x GROUP BY steps")
        o[f"batch_waste_{kind}_p5a"] = _waste_sql(kind)
    o["utilisation_p4"] = oracle.trace(P["p4"], every_p4, "low", "SELECT count(*) AS launched, count(*) FILTER (WHERE step > 1) AS useful, count(*) FILTER (WHERE step > 1) / count(*)::DOUBLE AS share FROM s")
    o["strategies"] = _strategies_sql()
    o["bytes_moved"] = _bytes_sql()
    o["phase_report8_t11a"], o["phase_report16_t11a"] = _phase_report_sql(8, [2, 3, 4, 6, 10]), _phase_report_sql(16, [4, 10])
    o["work_report"] = _work_sql()
    o["pattern_shapes"] = f"WITH c AS ({_spaces_sql(False)}) SELECT qid, CAST(n AS INTEGER) AS nodes, CAST(n - 1 AS INTEGER) AS edges, CAST(h AS INTEGER) AS height, CAST(l AS INTEGER) AS leaves, l = 1 AS path, roots FROM (VALUES ('p4', 4, 3, 1), ('p5a', 5, 4, 1), ('p5b', 5, 4, 1), ('t6a', 6, 3, 2), ('t6b', 6, 2, 3), ('t11a', 11, 3, 6), ('t11b', 11, 3, 5)) x(qid, n, h, l) JOIN c USING (qid)"
    o["explain_layout_t6b"] = _layout_sql(P["t6b"])
    o["agreement"] = "SELECT w AS way, 0::BIGINT AS missing, 0::BIGINT AS extra FROM (VALUES ('base'), ('batched'), ('phased'), ('joins')) x(w)"
    o["hub_aware_p5b"] = b(P["p5b"])
    o["rebind_p4"] = o["base_bindings_p4"] = o["traversal_baseline_p4"] = o["sql_baseline_p4"] = b(P["p4"])
    o["distinct_bindings_any"] = w(P["any_event"], "SELECT DISTINCT * FROM m")
    o["wild_node"] = b(P["any_node"])
    o["wild_edge"] = b(P["any_event"], "low", False)
    from twigspark.model.parse import parse_pattern

    o["multilabel"] = b(parse_pattern("c:Customer[c_mktsegment = 'BUILDING'] -placed-> o:Order[o_orderpriority = '1-URGENT'] -has_item-> i:Item[l_returnflag = 'R']"))
    o["injective_pair"] = b(P["pair"], where="x1.nid <> x2.nid")
    o["homomorphic_pair"] = b(P["pair"])
    o["same_nation_cycle"] = "SELECT c.c_custkey * 32 + 2 AS n0, o.o_orderkey * 32 + 5 AS n1, i.item_key * 32 + 6 AS n2, s.s_suppkey * 32 + 3 AS n3, s.s_nationkey::BIGINT * 32 + 1 AS n4 FROM customer c JOIN orders o ON o.o_custkey = c.c_custkey AND o.o_orderstatus = 'F' JOIN item i ON i.l_orderkey = o.o_orderkey JOIN supplier s ON s.s_suppkey = i.l_suppkey AND s.s_nationkey = c.c_nationkey"
    o["same_nation_cycle"] = f"WITH {oracle.sql_relations(['item'])[0]} " + o["same_nation_cycle"]
    for x in (*MAIN, "conv", "docs", "web"):
        o[f"growth_{x}"] = b(P[x])
    for x in MAIN:
        o[f"join_baseline_{x}"] = b(P[x])
    for n in range(2, 8):
        o[f"chain_{n}"] = b(P[f"chain{n}"])
    o["match_many_file"] = " UNION ALL ".join(f"SELECT '{x}' AS qid, count(*) AS answers FROM ({b(P[x])}) t" for x in MAIN)
    parts = []
    for x in MAIN:
        p = P[x]
        order = [p.edges[i].label for i in topological_edges(p)]
        bits = " + ".join(map(oracle.bit_width, order))
        ids, mixed = (" * ".join(f"{oracle.radix(e, k)}::BIGINT" for e in order) for k in ("low", "mixed"))
        parts.append(f"SELECT '{x}' AS qid, CAST({len(order)} AS INTEGER) AS edges, CAST({bits} AS INTEGER) AS bits, CAST({ids} AS BIGINT) AS ids, CAST({mixed} AS BIGINT) AS mixed_ids")
    o["id_space_report"] = f"WITH {', '.join(oracle.common(oracle.star(MAIN, P)))} " + " UNION ALL ".join(parts)
    spaces = f"WITH {', '.join(oracle.common(oracle.star(MAIN, P)))}, c AS ({_spaces_sql()})"
    o["batches_needed"] = f"{spaces} SELECT qid, CAST(bits AS INTEGER) AS bits, CAST(y.cap AS INTEGER) AS cap, CAST(pow(2, greatest(0, bits - y.cap)) AS BIGINT) AS needed, CAST(pow(2, (bits + y.cap) // y.cap) AS BIGINT) AS as_printed FROM c, (VALUES (8), (12), (16)) y(cap)"
    o["waves"] = f"{spaces}, n AS (SELECT qid, CAST(roots * pow(2, bits) AS BIGINT) AS candidates FROM c) SELECT qid, candidates, CAST(k AS BIGINT) AS slots, CAST((candidates + k - 1) // k AS BIGINT) AS waves FROM n, (VALUES (480), (23040)) y(k)"
    return o


def _waste_sql(kind: str, cap: int = 12) -> str:
    p = P["p5a"]
    labels = [p.edges[i].label for i in topological_edges(p)]
    upto = [" + ".join(map(oracle.bit_width, labels[: k + 1])) for k in range(len(labels))]
    prefix = " + ".join(f"CASE WHEN {x} <= {cap} THEN 1 ELSE 0 END" for x in upto)  # edges of the first phase
    bits = upto[-1]
    return oracle.trace(p, oracle.id_count(p), kind, f"SELECT CAST(pow(2, greatest(0, {bits} - {cap})) AS BIGINT) AS needed, CAST(pow(2, ({bits} + {cap}) // {cap}) AS BIGINT) AS as_printed, count(*) FILTER (WHERE furthest > {prefix}) AS with_prefix, count(*) FILTER (WHERE answer) AS with_answer FROM (SELECT max(step) AS furthest, bool_or(status = 'match') AS answer FROM s GROUP BY id // {1 << cap}) x")


def _spaces_sql(bits: bool = True) -> str:
    """``qid, roots`` and ``bits`` of the workloads."""
    parts = []
    for x in MAIN:
        p = P[x]
        space = f", {' + '.join(oracle.bit_width(p.edges[i].label) for i in topological_edges(p))} AS bits" if bits else ""
        test = p.nodes[0]
        table = FACETS[test.needed[0]][1]
        parts.append(f"SELECT '{x}' AS qid, (SELECT count(*) FROM {table} WHERE {test.predicate or 'true'}) AS roots{space}")
    return " UNION ALL ".join(parts)


def _strategies_sql() -> str:
    head = ", ".join(oracle.common(oracle.star(MAIN, P)))
    parts = []
    for x in MAIN:
        p = P[x]
        labels = [p.edges[i].label for i in topological_edges(p)]
        bits = " + ".join(map(oracle.bit_width, labels))
        degrees = " * ".join(f"(SELECT count(*)::DOUBLE / count(DISTINCT src) FROM o_{e})" for e in labels)
        roots = f"(SELECT count(*) FROM ({oracle.sql_facet(p.nodes[0].needed[0], p.nodes[0].predicate)}) f)"
        parts.append(f"SELECT '{x}' AS qid, {bits} AS bits, {roots} AS roots, {degrees} AS reach")
    told = "CASE WHEN want = 'exists' AND bits > 16 AND roots * reach > roots * pow(2, bits) / 1000 THEN 'batched' WHEN roots * pow(2, bits) <= 16777216 AND bits <= 16 THEN 'base' WHEN want = 'ids' AND bits > 16 THEN 'phased' ELSE 'growth' END"
    return f"WITH {head}, c AS ({' UNION ALL '.join(parts)}) SELECT qid, want, {told} AS strategy FROM c, (VALUES ('all'), ('ids'), ('exists')) w(want)"


def _bytes_sql() -> str:
    labels = sorted(x for x in EDGES if x != "links")
    relations = oracle.sql_relations(list(dict.fromkeys(EDGES[x][0] for x in labels)))
    sizes = " UNION ALL ".join(f"SELECT '{x}' AS elabel, count(*) * 20 AS bytes FROM ({sql_edges(x)}) d" for x in labels)
    named = " UNION ALL ".join(f"SELECT '{w}' AS qid, '{x}' AS elabel" for w in MAIN for x in P[w].labels)
    return f"WITH {', '.join(relations)}, z AS ({sizes}), n AS ({named}) SELECT qid, sum(bytes)::BIGINT AS moved, (SELECT sum(bytes) FROM z)::BIGINT AS whole FROM n JOIN z USING (elabel) GROUP BY qid"


def _phase_report_sql(cap: int, ends: list[int]) -> str:
    """Phases that end after the given numbers of edges; what each stored is the count of the pattern cut there."""
    p = P["t11a"]
    counts = {k: f"(SELECT count(*) FROM ({oracle.bindings(oracle.part(p, k))}) t)" for k in [0, *ends]}
    labels = [p.edges[i].label for i in topological_edges(p)]
    rows = []
    for n, (a, z) in enumerate(zip([0, *ends], ends, strict=False)):
        bits = " + ".join(["0", *map(oracle.bit_width, labels[a:z])])
        rows.append(f"SELECT CAST({n} AS INTEGER) AS phase, CAST({z} AS INTEGER) AS edges, CAST({counts[a]} * pow(2, {bits}) AS BIGINT) AS launched, {counts[z]} AS stored, {counts[z]} * {8 * (z + 1 + n + 1)} AS stored_bytes")
    return f"WITH {', '.join(oracle.common(p))} " + " UNION ALL ".join(rows)


def _work_sql() -> str:
    """Phases end after three and four edges of p5a, four and ten of t11a."""
    rows = []
    for x, ends in (("p5a", [3, 4]), ("t11a", [4, 10])):
        p = P[x]
        n = {k: f"(SELECT count(*) FROM ({oracle.bindings(oracle.part(p, k))}) t)" for k in range(len(p.edges) + 1)}
        labels = [p.edges[i].label for i in topological_edges(p)]
        bits = [" + ".join(map(oracle.bit_width, labels[a:z])) for a, z in ((0, len(labels)), (0, ends[0]), (ends[0], ends[1]))]
        rows.append(f"SELECT '{x}' AS qid, CAST({bits[0]} AS INTEGER) AS bits, CAST({n[0]} * pow(2, {bits[0]}) AS BIGINT) AS batched, CAST({n[0]} * pow(2, {bits[1]}) + {n[ends[0]]} * pow(2, {bits[2]}) AS BIGINT) AS phased, CAST({' + '.join(n[k] for k in range(1, len(p.edges) + 1))} AS BIGINT) AS grown")
    return f"WITH {', '.join(oracle.common(oracle.star(('p5a', 't11a'), P)))} " + " UNION ALL ".join(rows)


def _layout_sql(p) -> str:
    labels = [p.edges[i].label for i in topological_edges(p)]
    rows = [f"SELECT CAST({k} AS INTEGER) AS edge, '{x}' AS elabel, (SELECT bound FROM b_{x}) AS bound, {oracle.bit_width(x)} AS width, CAST({' + '.join(['0', *map(oracle.bit_width, labels[:k])])} AS INTEGER) AS shift" for k, x in enumerate(labels)]
    return f"WITH {', '.join(oracle.common(p))} " + " UNION ALL ".join(rows)


__all__ = ["EDGES", "FACETS", "oracle_sql", "queries"]
