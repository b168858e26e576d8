"""Measures: what becomes of each candidate (M10c, C09, C14, C15), batch waste (C11), phases (C12), bytes moved (C16), id-space and
layout reports (C07, C08, U4), timing scopes and speedups (C01-C06)."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigspark.address.layout import width
from twigspark.match.matching import by_digits, candidates, guard, match_phased, root_candidates
from twigspark.match.planner import batches_as_printed, batches_needed, plan_phases
from twigspark.match.step import growth_step, node
from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import TreePattern, topological_edges
from twigspark.plans.keep import keep


def trace_candidates(graph: PropertyGraph, pattern: TreePattern, layout: str = "low") -> DataFrame:
    """``root, id, step, status``: every candidate with the step (from 1) and reason at which it stopped."""
    plan = graph.layout(pattern, layout)
    roots = root_candidates(graph, pattern)
    count = roots.count()
    guard(count, plan.ids)
    df = candidates(roots, 0, plan.ids, count)
    step, status = F.lit(len(pattern.edges) + 1), F.lit("match")
    checks = []
    for k, i in enumerate(topological_edges(pattern)):
        e = pattern.edges[i]
        stream = graph.stream(e.label).select(F.col("src").alias(f"_s{k}"), F.col("ordinal").cast("long").alias(f"_o{k}"), F.col("dst").alias(f"_t{k}"))
        df = df.join(stream, (F.col(node(e.parent)) == F.col(f"_s{k}")) & (plan.choice(F.col("id"), k).cast("long") == F.col(f"_o{k}")), "left")
        ok = graph.passing(pattern.nodes[e.child])
        if ok is None:
            df = df.withColumn(node(e.child), F.col(f"_t{k}"))
        else:
            df = df.join(ok.select(F.col("nid").alias(node(e.child))), F.col(f"_t{k}") == F.col(node(e.child)), "left")
        checks.append((F.col(f"_t{k}").isNull(), F.col(node(e.child)).isNull()))
    for k, (missing, failed) in reversed(list(enumerate(checks))):
        step = F.when(missing | failed, k + 1).otherwise(step)
        status = F.when(missing, "no_edge").when(failed, "node_test").otherwise(status)
    return df.select(F.col("n0").alias("root"), "id", step.alias("step"), status.alias("status"))


def stop_reasons(trace: DataFrame) -> DataFrame:
    return trace.groupBy("step", "status").agg(F.count("*").alias("n"))


def survivors(trace: DataFrame) -> DataFrame:
    """``step, alive``: candidates still alive after each step."""
    last = trace.agg(F.max("step")).first()[0] or 1
    steps = trace.sparkSession.range(1, last + 1).select(F.col("id").cast("int").alias("after"))
    per = trace.groupBy("step").agg(F.count("*").alias("c"))
    return steps.join(per, F.col("step") > F.col("after"), "left").groupBy("after").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("alive"))


def utilisation(trace: DataFrame) -> DataFrame:
    """One row: candidates launched, those that did something beyond their first edge, their share."""
    alive = F.count_if(F.col("step") > 1)
    return trace.agg(F.count("*").alias("launched"), alive.alias("useful"), (alive / F.count("*")).alias("share"))


def pivot_reasons(trace: DataFrame) -> DataFrame:
    """Stop reasons as columns."""
    return trace.groupBy("step").pivot("status", ["no_edge", "node_test", "match"]).agg(F.count(F.lit(1))).na.fill(0)


def batch_waste(trace: DataFrame, cap_bits: int, bits: int, prefix_steps: int) -> DataFrame:
    """One row: batches needed, batches as printed, those in which some candidate of some root outlives the first ``prefix_steps``
    edges (all others are launched in vain, C11), and those that hold an answer."""
    per = trace.groupBy(F.shiftright("id", cap_bits).alias("b")).agg(F.max("step").alias("furthest"), F.bool_or(F.col("status") == "match").alias("answer"))
    return per.agg(F.lit(batches_needed(bits, cap_bits)).cast("long").alias("needed"), F.lit(batches_as_printed(bits, cap_bits)).cast("long").alias("as_printed"), F.count_if(F.col("furthest") > prefix_steps).alias("with_prefix"), F.count_if("answer").alias("with_answer"))


def batch_waste_by_digits(graph: PropertyGraph, pattern: TreePattern, layout: str, cap_bits: int, prefix_steps: int) -> DataFrame:
    """``batch_waste`` without a row for each candidate: what is alive after ``prefix_steps`` digits stands for all ids that begin with
    them, and the batches these ids fall into are counted (layouts with powers of two)."""
    plan, order = graph.layout(pattern, layout), topological_edges(pattern)
    edges, bits = [pattern.edges[i] for i in order], plan.bits
    roots = root_candidates(graph, pattern)
    alive, answers = by_digits(roots, graph, pattern, edges[:prefix_steps], plan), by_digits(roots, graph, pattern, edges, plan)
    known = sum(width(plan.radix[k]) for k in range(prefix_steps))
    if layout == "low":  # the known digits are the lowest bits of the id
        shift, each = cap_bits, 1 << max(0, bits - max(known, cap_bits))
    else:  # the highest
        shift = max(cap_bits, bits - known)
        each = 1 << shift - cap_bits
    count = lambda df, by, name: df.agg((F.countDistinct(F.shiftright("id", by))).alias(name))
    needed, printed = F.lit(batches_needed(bits, cap_bits)).cast("long"), F.lit(batches_as_printed(bits, cap_bits)).cast("long")
    both = count(alive, shift, "_prefixes").crossJoin(count(answers, cap_bits, "with_answer"))
    return both.select(needed.alias("needed"), printed.alias("as_printed"), (F.col("_prefixes") * F.lit(each).cast("long")).alias("with_prefix"), "with_answer")


def divergence(trace: DataFrame, lanes: int = 32) -> DataFrame:
    """``steps, groups``: groups of ``lanes`` consecutive ids by the number of different stop steps in them."""
    return trace.groupBy("root", F.expr(f"id div {lanes}").alias("g")).agg(F.countDistinct("step").alias("steps")).groupBy("steps").agg(F.count("*").alias("groups"))


def id_space_report(graph: PropertyGraph, patterns: dict[str, TreePattern]) -> DataFrame:
    """``qid, edges, bits, ids, mixed_ids``: bits of one id, ids with powers of two, ids with true bounds."""
    spark = next(iter(graph.facets.values())).sparkSession
    graph.bounds([e.label for p in patterns.values() for e in p.edges])
    rows = []
    for q, p in patterns.items():
        low, mixed = graph.layout(p), graph.layout(p, "mixed")
        rows.append((q, len(p.edges), low.bits, low.ids, mixed.ids))
    return spark.createDataFrame(rows, "qid string, edges int, bits int, ids long, mixed_ids long")


def shapes(patterns: dict[str, TreePattern], spark: SparkSession) -> DataFrame:
    """``qid, nodes, edges, height, leaves, path``: size and shape of patterns."""
    rows = []
    for q, p in patterns.items():
        parents = [e.parent for e in p.edges]
        leaves = sum(n not in parents for n in range(p.size))
        rows.append((q, p.size, len(p.edges), max([p.depth(i) for i in range(len(p.edges))], default=0), leaves, leaves == 1))
    return spark.createDataFrame(rows, "qid string, nodes int, edges int, height int, leaves int, path boolean")


def explain_layout(graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    """``edge, elabel, bound, width, shift``: which bits of a low-first id belong to which edge (U4)."""
    spark = next(iter(graph.facets.values())).sparkSession
    order, bounds, plan = topological_edges(pattern), graph.edge_bounds(pattern), graph.layout(pattern)
    rows = [(k, pattern.edges[i].label, bounds[k], width(bounds[k]), width(plan.scale[k])) for k, i in enumerate(order)]
    return spark.createDataFrame(rows, "edge int, elabel string, bound long, width int, shift int")


#: Bytes of one edge in a stream: source, ordinal, target.
EDGE_BYTES = 20


def bytes_moved(graph: PropertyGraph, patterns: dict[str, TreePattern], every: list[str]) -> DataFrame:
    """``qid, moved, whole``: bytes of the streams that a pattern names, and of all streams ``every`` (C16), as plain rows. Stored sizes
    are told by ``store_bytes``."""
    named = [(q, x) for q, p in patterns.items() for x in p.labels]
    spark = next(iter(graph.facets.values())).sparkSession
    sizes = graph.all_edges(every).groupBy("elabel").agg((F.count("*") * EDGE_BYTES).alias("bytes"))
    whole = sizes.agg(F.sum("bytes").alias("whole"))  # one row
    wanted = spark.createDataFrame(named, "qid string, elabel string")
    return wanted.join(F.broadcast(sizes), "elabel").groupBy("qid").agg(F.sum("bytes").alias("moved")).join(F.broadcast(whole))


def phase_report(graph: PropertyGraph, pattern: TreePattern, cap_bits: int, phases: list[list[int]] | None = None) -> DataFrame:
    """``phase, edges, launched, stored, stored_bytes``: edges bound after each phase, the candidates of its range, partial bindings it
    kept, and their bytes as eight for each image and id (C12). ``phases`` replaces the plan for ``cap_bits``."""
    spark = next(iter(graph.facets.values())).sparkSession
    bounds = graph.edge_bounds(pattern)
    phases = plan_phases(pattern, [width(b) for b in bounds], cap_bits) if phases is None else phases
    starts: list[int] = []
    found = match_phased(graph, pattern, cap_bits, output="bindings", phases=phases, on_phase=lambda p, n: starts.append(n), beyond="digits").count()
    rows, edges = [], 0
    for p, spots in enumerate(phases):
        edges += len(spots)
        kept = starts[p + 1] if p + 1 < len(phases) else found
        rows.append((p, edges, starts[p] << sum(width(bounds[k]) for k in spots), kept, kept * 8 * (edges + 1 + p + 1)))
    return spark.createDataFrame(rows, "phase int, edges int, launched long, stored long, stored_bytes long")


def work_report(graph: PropertyGraph, patterns: dict[str, TreePattern], cap_bits: int, phases: dict[str, list[list[int]]] | None = None) -> DataFrame:
    """``qid, bits, batched, phased, grown``: candidates that batches alone, phases at ``cap_bits`` and growth look at (W11, W13): the
    claim that large patterns need phases, in numbers that no machine changes. ``phases`` replaces the plans for ``cap_bits``."""
    spark = next(iter(graph.facets.values())).sparkSession
    rows = []
    for q, p in patterns.items():
        bits = graph.layout(p).bits
        phased = sum(r["launched"] for r in phase_report(graph, p, cap_bits, (phases or {}).get(q)).collect())  # a row a phase
        order = topological_edges(p)
        roots = root_candidates(graph, p)
        df, grown = roots.withColumn("id", F.lit(0).cast("long")), 0
        for k, i in enumerate(order):
            df = keep(growth_step(df, graph, p, p.edges[i], None, k), "grown")
            grown += df.count()
        rows.append((q, bits, roots.count() << bits, phased, grown))
    return spark.createDataFrame(rows, "qid string, bits int, batched long, phased long, grown long")


def timed(action: Callable[[], object]) -> float:
    begin = time.perf_counter()
    action()
    return time.perf_counter() - begin


def scopes(make: Callable[[PropertyGraph], DataFrame], graph: PropertyGraph, pattern: TreePattern) -> dict[str, float]:
    """Seconds of a match in the scopes: ``full`` (load, match, fetch), ``ans`` (match and fetch, everything resident) and ``alg``
    (match only); loading into memory is reported apart."""
    full = timed(lambda: make(graph._copy()).toArrow())
    held: list[PropertyGraph] = []
    load = timed(lambda: held.append(graph.resident([pattern])))
    ans = timed(lambda: make(held[0]).toArrow())
    alg = timed(lambda: make(held[0]).write.format("noop").mode("overwrite").save())
    held[0].release()
    return {"full": full, "load": load, "ans": ans, "alg": alg}


def speedups(graph: PropertyGraph, patterns: dict[str, TreePattern], make: Callable[[PropertyGraph, TreePattern], DataFrame], baseline: Callable[[PropertyGraph, TreePattern], DataFrame]) -> DataFrame:
    """``qid, scope, seconds, baseline_seconds, speedup, agree``: the time of a method in each scope against the baseline's time from
    the tables to the answer (C05), and whether both found the same number of answers (C10)."""
    spark = next(iter(graph.facets.values())).sparkSession
    rows = []
    for q, p in patterns.items():
        tables: list = []
        base = timed(lambda p=p, tables=tables: tables.append(baseline(graph._copy(), p).toArrow()))
        own = scopes(lambda g, p=p: make(g, p), graph, p)
        agree = tables[0].num_rows == make(graph._copy(), p).count()
        rows += [(q, scope, own[scope], base, base / own[scope], agree) for scope in ("full", "ans", "alg")]
    return spark.createDataFrame(rows, "qid string, scope string, seconds double, baseline_seconds double, speedup double, agree boolean")


def size_sweep(graphs: dict[str, PropertyGraph], patterns: dict[str, TreePattern], make: Callable[[PropertyGraph, TreePattern], DataFrame]) -> DataFrame:
    """``size, qid, nodes, moved, answers, seconds``: the same patterns over documents of several sizes."""
    rows = []
    for size, graph in graphs.items():
        spark = next(iter(graph.facets.values())).sparkSession
        for q, p in patterns.items():
            moved = bytes_moved(graph, {q: p}, p.labels).first()["moved"]
            tables: list = []
            seconds = timed(lambda p=p, graph=graph, tables=tables: tables.append(make(graph, p).toArrow()))
            rows.append((size, q, p.size, moved, tables[0].num_rows, seconds))
    return spark.createDataFrame(rows, "size string, qid string, nodes int, moved long, answers long, seconds double")
