"""Ways to find all matches of a tree pattern: full enumeration of candidate ids (M10), in batches (M11), in phases (M17, M18),
and prefix growth (M29); all return the same ids and bindings.

Results carry ``n0 .. nk`` (images by pattern node) and ``id`` (or ``phase_ids``); ``output`` cuts them to ``ids``, ``bindings`` or
``distinct_bindings`` (M20). An absent edge or node label gives an empty result; a pattern of one node gives its roots with id 0; a data
test that fits no column raises before any job.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.address.layout import LAYOUTS, IdLayout, width
from twigspark.match.planner import batches_needed, plan_phases
from twigspark.match.step import beside_candidates, distinct_from, growth_step, list_step, lookup_step, node
from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import TreePattern, topological_edges
from twigspark.plans.keep import keep
from twigspark.store.streams import build_label_streams

#: Candidates that one enumeration may generate; beyond it, phases or growth are the way.
MAX_CANDIDATES = 1 << 28
#: Candidates of one task, and of one row before it is spread.
PER_TASK, PER_ROW = 1 << 20, 1 << 12
#: Tasks of one enumeration at most.
MAX_TASKS = 4096
#: Partial bindings that the loop over single bindings agrees to launch.
MAX_LAUNCHES = 64
#: Plans of one loop over batches at most; beyond it a plan takes several batches in turn.
MAX_PLANS = 8


def root_candidates(graph: PropertyGraph, pattern: TreePattern, restrict: DataFrame | None = None) -> DataFrame:
    """``n0``: nodes that pass the root's test (M02), perhaps only those of ``restrict`` (``nid``)."""
    ok = graph.passing(pattern.nodes[0])
    if ok is None:
        ok = reduce(DataFrame.unionByName, [f.select("nid") for f in graph.facets.values()]).distinct()
    if restrict is not None:
        ok = ok.join(restrict.select("nid"), "nid", "left_semi")
    return ok.select(F.col("nid").alias("n0"))


def _nothing(graph: PropertyGraph, pattern: TreePattern, column: str = "id long") -> DataFrame:
    spark = next(iter(graph.facets.values())).sparkSession
    return spark.createDataFrame([], ", ".join([f"n{i} long" for i in range(pattern.size)] + [column]))


def form(found: DataFrame, pattern: TreePattern, output: str, ident: str = "id") -> DataFrame:
    names = [node(i) for i in range(pattern.size)]
    if output == "ids":
        return found.select(F.col("n0").alias("root"), ident)
    if output == "all":
        return found.select(*names, ident)
    found = found.select(*names)
    return found.distinct() if output == "distinct_bindings" else found


def guard(rows: int, ids: int, limit: int = MAX_CANDIDATES) -> int:
    """The number of candidates; raises beyond the limit."""
    if rows * ids > limit:
        raise ValueError(f"{rows} rows x {ids} ids are more than {limit} candidates: use phases or growth")
    return rows * ids


def candidates(rows: DataFrame, first: int, last: int, count: int | None = None) -> DataFrame:
    """Every row with every id of a range, made inside tasks. With ``count`` rows known, pieces of the range are dealt to as many
    tasks as their candidates need, however few partitions the rows have."""
    if last <= first:
        return rows.withColumn("id", F.lit(0).cast("long")).where(F.lit(False))
    pieces = F.sequence(F.lit(first).cast("long"), F.lit(last - 1).cast("long"), F.lit(PER_ROW).cast("long"))
    begun = rows.withColumn("_from", F.explode(pieces))
    if count is not None and (tasks := min(MAX_TASKS, count * (last - first) // PER_TASK)) > 1:
        begun = begun.repartition(tasks)
    upto = F.least(F.col("_from") + (PER_ROW - 1), F.lit(last - 1).cast("long"))
    return begun.withColumn("id", F.explode(F.sequence(F.col("_from"), upto))).drop("_from")


def by_digits(rows: DataFrame, graph: PropertyGraph, pattern: TreePattern, edges: list, plan: IdLayout, first: int = 0, last: int | None = None) -> DataFrame:
    """Every row with every id of a range, checked as it is made: a row takes each value of one digit and follows that edge before the
    next digit is dealt, so ids with a dead digit in common die together. Same survivors as ``candidates`` and one lookup an edge; the
    way beyond ``MAX_CANDIDATES``."""
    last = plan.ids if last is None else last
    df = rows.withColumn("id", F.lit(0).cast("long"))
    for k, edge in enumerate(edges):
        scale, low, high = plan.scale[k], 0, plan.radix[k] - 1
        if scale * plan.radix[k] == plan.ids:  # the digit in front: the range itself bounds it
            low, high = max(low, first // scale), min(high, (last - 1) // scale)
        digits = F.sequence(F.lit(low).cast("long"), F.lit(high).cast("long")) if low <= high else F.array().cast("array<long>")
        df = df.withColumn("_digit", F.explode(digits)).withColumn("id", F.col("id") + F.col("_digit") * scale).drop("_digit")
        if plan.kind == "high":  # the digits still to come stay below this one
            df = df.where((F.col("id") < last) & (F.col("id") + scale > first))
        df = lookup_step(df, graph, pattern, edge, plan, k)
    return df.where((F.col("id") >= first) & (F.col("id") < last)) if (first, last) != (0, plan.ids) else df


def batched_candidates(rows: DataFrame, plan: IdLayout, cap_bits: int) -> DataFrame:
    """Every row with every id, in batches: the batch number is put in front of the ``cap_bits`` bits that a batch counts, and each
    batch is a task (tasks take several in turn beyond ``MAX_TASKS``)."""
    numbers = batches_needed(plan.bits, cap_bits)
    dealt = rows.withColumn("_batch", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(numbers - 1).cast("long"))))
    tasks = min(numbers, MAX_TASKS)
    dealt = dealt.repartitionById(tasks, (F.col("_batch") % tasks).cast("int"))
    whole = candidates(dealt, 0, min(plan.ids, 1 << cap_bits)).withColumn("id", F.shiftleft(F.col("_batch"), cap_bits).bitwiseOR(F.col("id")))
    return whole.where(F.col("id") < plan.ids).drop("_batch")


def _checked(df: DataFrame, graph: PropertyGraph, pattern: TreePattern, plan: IdLayout, access: str = "lookup", distinct_nodes: bool = False) -> DataFrame:
    step = list_step if access == "lists" else lookup_step
    bound = [0]
    for k, i in enumerate(topological_edges(pattern)):
        edge = pattern.edges[i]
        df = step(df, graph, pattern, edge, plan, k)
        if distinct_nodes:
            df = distinct_from(df, edge.child, bound)
        bound.append(edge.child)
    return df


def _one_id(plan: IdLayout) -> IdLayout:
    if plan.bits > 62:
        raise ValueError(f"{plan.bits} bits do not fit into one id: use phases, or ask growth for bindings")
    return plan


def match_base(graph: PropertyGraph, pattern: TreePattern, roots: DataFrame | None = None, layout: str = "low", output: str = "all", access: str = "lookup", distinct_nodes: bool = False, first: int = 0, last: int | None = None, roots_count: int | None = None) -> DataFrame:
    """Full enumeration: one row for each root and id, killed at the first edge or test that fails. Roots are counted unless their
    number is given, and too many candidates raise."""
    if graph.absent(pattern):
        return form(_nothing(graph, pattern), pattern, output)
    roots = root_candidates(graph, pattern) if roots is None else roots
    plan = _one_id(graph.layout(pattern, layout))
    last = plan.ids if last is None else min(last, plan.ids)
    count = roots.count() if roots_count is None else roots_count
    guard(count, max(0, last - first))
    return form(_checked(candidates(roots, first, last, count), graph, pattern, plan, access, distinct_nodes), pattern, output)


def match_batched(graph: PropertyGraph, pattern: TreePattern, cap_bits: int, roots: DataFrame | None = None, layout: str = "low", output: str = "all", mode: str = "fused", on_batch: Callable[[int, DataFrame], bool] | None = None, skip_dead: bool = False, beyond: str = "raise") -> DataFrame:
    """Ids in batches of ``2**cap_bits``. ``fused`` is one plan whose tasks are the batches; ``driver`` runs one plan a batch (``on_batch``
    may stop early), or a plan for neighbouring batches where there are more than ``MAX_PLANS`` and nobody listens. With the
    high-first layout a batch fixes the upper edges: ``skip_dead`` evaluates that prefix first and leaves out batches in which it has
    no match, as far as the plans' ranges allow. More than ``MAX_CANDIDATES`` raise, or are made digit by digit (``beyond="digits"``)."""
    if graph.absent(pattern):
        return form(_nothing(graph, pattern), pattern, output)
    plan = _one_id(graph.layout(pattern, layout))
    roots = root_candidates(graph, pattern) if roots is None else roots
    count = roots.count()
    edges = [pattern.edges[i] for i in topological_edges(pattern)]
    digits = beyond == "digits" and count * plan.ids > MAX_CANDIDATES
    if mode == "fused":
        if digits:
            return form(by_digits(roots, graph, pattern, edges, plan), pattern, output)
        guard(count, plan.ids)
        return form(_checked(batched_candidates(roots, plan, cap_bits), graph, pattern, plan), pattern, output)
    span = 1 << cap_bits
    numbers = range(batches_needed(plan.bits, cap_bits))
    merged = on_batch is None and (digits or count * plan.ids <= MAX_CANDIDATES)
    if merged and len(numbers) > MAX_PLANS:
        graph = graph.with_tested(pattern, lambda df: keep(df, "tested"))  # read by every plan
    if skip_dead and layout == "high":
        numbers = live_batches(graph, pattern, plan, span, roots)
    parts = []
    for b, end in neighbours(numbers, MAX_PLANS) if merged else [(b, b + 1) for b in numbers]:
        if digits:
            part = form(by_digits(roots, graph, pattern, edges, plan, b * span, min(end * span, plan.ids)), pattern, output)
        else:
            part = match_base(graph, pattern, roots, layout, output, first=b * span, last=end * span, roots_count=count)
        parts.append(part)
        if on_batch is not None and on_batch(b, part):
            break
    return reduce(DataFrame.unionByName, parts) if parts else form(_nothing(graph, pattern), pattern, output)


def neighbours(numbers: list[int] | range, most: int) -> list[tuple[int, int]]:
    """Sorted numbers as at most ``most`` ranges that hold them all, cut at the widest gaps and then in the middle."""
    runs: list[list[int]] = []
    if len(numbers) <= most:
        return [(b, b + 1) for b in numbers]
    gaps = sorted(range(1, len(numbers)), key=lambda i: (numbers[i - 1] - numbers[i], i))[: most - 1]
    cuts = sorted(i for i in gaps if numbers[i] - numbers[i - 1] > 1)
    for a, z in zip([0, *cuts], [*cuts, len(numbers)], strict=True):
        runs.append([numbers[a], numbers[z - 1] + 1])
    while len(runs) < most:
        k = max(range(len(runs)), key=lambda i: runs[i][1] - runs[i][0])
        a, z = runs[k]
        runs[k : k + 1] = [[a, (a + z) // 2], [(a + z) // 2, z]]
    return [(a, z) for a, z in runs]


def live_batches(graph: PropertyGraph, pattern: TreePattern, plan: IdLayout, span: int, roots: DataFrame | None = None) -> list[int]:
    """Batches that hold a match of the edges they fix (high-first layout)."""
    order = topological_edges(pattern)
    fixed = 0
    while fixed < len(order) and plan.scale[fixed] >= span:
        fixed += 1
    df = (root_candidates(graph, pattern) if roots is None else roots).withColumn("id", F.lit(0).cast("long"))
    for k in range(fixed):
        df = growth_step(df, graph, pattern, pattern.edges[order[k]], plan, k)
    low = plan.scale[fixed - 1] if fixed else plan.ids
    first = df.select("id").distinct().select(F.expr(f"explode(sequence(id div {span}, (id + {low - 1}) div {span}))").alias("b"))
    return sorted(r["b"] for r in first.distinct().collect())  # batch numbers, bounded by the number of batches


def match_growth(graph: PropertyGraph, pattern: TreePattern, roots: DataFrame | None = None, layout: str | None = "low", output: str = "all", distinct_nodes: bool = False) -> DataFrame:
    """Prefix growth: follow existing edges only and compute the id. One lazy plan; the way for large data."""
    if graph.absent(pattern):
        return form(_nothing(graph, pattern), pattern, output)
    plan = _one_id(graph.layout(pattern, layout)) if layout and output in ("ids", "all") else None
    df = (root_candidates(graph, pattern) if roots is None else roots).withColumn("id", F.lit(0).cast("long"))
    bound = [0]
    for k, i in enumerate(topological_edges(pattern)):
        edge = pattern.edges[i]
        df = growth_step(df, graph, pattern, edge, plan, k)
        if distinct_nodes:
            df = distinct_from(df, edge.child, bound)
        bound.append(edge.child)
    return form(df, pattern, output)


def match_phased(graph: PropertyGraph, pattern: TreePattern, cap_bits: int, max_phases: int | None = None, roots: DataFrame | None = None, output: str = "all", adaptive: bool = False, loop: str = "set", store: bool = True, phases: list[list[int]] | None = None, limit: int = MAX_LAUNCHES, on_phase: Callable[[int, int], None] | None = None, beyond: str = "raise") -> DataFrame:
    """Two or more phases: match the upper part of the tree, store the partial bindings, continue each with the ids of the next part.
    One set-oriented job a phase. ``loop="per_binding"`` launches one enumeration for each partial binding instead: an ablation
    that raises beyond ``limit`` launches. ``adaptive`` enumerates, for each row, as many choices as its source has edges instead of a
    fixed range (M27). ``phases`` (positions of the ordered edges) replaces the plan for ``cap_bits``; ``on_phase`` hears, before
    each phase, its number and how many partial bindings it starts from. A phase of more than ``MAX_CANDIDATES`` raises, or makes its
    candidates digit by digit (``beyond="digits"``)."""
    if graph.absent(pattern):
        return form(_nothing(graph, pattern, "phase_ids array<long>"), pattern, output, "phase_ids")
    order = topological_edges(pattern)
    bounds = graph.edge_bounds(pattern)
    phases = plan_phases(pattern, [width(b) for b in bounds], cap_bits) if phases is None else phases
    if max_phases is not None and len(phases) > max_phases:
        raise ValueError(f"{len(phases)} phases are needed at {cap_bits} bits")
    df = (root_candidates(graph, pattern) if roots is None else roots).withColumn("phase_ids", F.array().cast("array<bigint>"))
    for p, spots in enumerate(phases):
        plan = LAYOUTS["low"]([bounds[k] for k in spots])
        edges = [pattern.edges[order[k]] for k in spots]
        count = None if adaptive else df.count()
        if on_phase is not None:
            on_phase(p, df.count() if count is None else count)
        if loop == "per_binding" and p:
            if count > limit:
                raise ValueError(f"{count} partial bindings are more than {limit} launches: continue them as a set")
            rows = df.collect()  # at most ``limit``
            parts = [_continue(df.sparkSession.createDataFrame([r], df.schema), graph, pattern, edges, plan, 1, beyond) for r in rows]
            df = reduce(DataFrame.unionByName, parts) if parts else _continue(df, graph, pattern, edges, plan, 0, beyond)
        elif adaptive:
            df = df.withColumn("id", F.lit(0).cast("long"))
            for k, edge in enumerate(edges):
                df = adaptive_step(df, graph, pattern, edge, plan, k)
            df = df.withColumn("phase_ids", F.concat("phase_ids", F.array("id"))).drop("id")
        else:
            df = _continue(df, graph, pattern, edges, plan, count, beyond)
        if store and p + 1 < len(phases):
            df = keep(df, "phase")
    return form(df, pattern, output, "phase_ids")


def _continue(df: DataFrame, graph: PropertyGraph, pattern: TreePattern, edges: list, plan: IdLayout, count: int, beyond: str = "raise") -> DataFrame:
    if beyond == "digits" and count * plan.ids > MAX_CANDIDATES:
        df = by_digits(df, graph, pattern, edges, plan)
    else:
        guard(count, plan.ids)
        df = candidates(df, 0, plan.ids, count)
        for k, edge in enumerate(edges):
            df = lookup_step(df, graph, pattern, edge, plan, k)
    return df.withColumn("phase_ids", F.concat("phase_ids", F.array("id"))).drop("id")


def adaptive_step(df: DataFrame, graph: PropertyGraph, pattern: TreePattern, edge, plan: IdLayout, k: int) -> DataFrame:
    """As many candidates as the bound source really has edges: a hub no longer sets the width for everybody."""
    degree = graph.stream(edge.label).groupBy(F.col("src").alias("_src")).agg(F.count("*").cast("int").alias("_degree"))
    wide = df.join(degree, F.col(node(edge.parent)) == F.col("_src")).drop("_src").withColumn("_choice", F.explode(F.sequence(F.lit(0), F.col("_degree") - 1)))
    stream = graph.tested_stream(edge.label, pattern.nodes[edge.child]).select(F.col("src").alias("_src"), F.col("ordinal").alias("_ordinal"), F.col("dst").alias(node(edge.child)))
    met = wide.join(beside_candidates(graph, edge.label, stream), (F.col(node(edge.parent)) == F.col("_src")) & (F.col("_choice") == F.col("_ordinal")))
    return met.withColumn("id", F.col("id") + plan.put(F.col("_ordinal"), k)).drop("_src", "_ordinal", "_choice", "_degree")


def rebind(graph: PropertyGraph, pattern: TreePattern, answers: DataFrame, layout: str = "low") -> DataFrame:
    """Bindings restored from ``root, id`` alone."""
    plan = graph.layout(pattern, layout)
    df = answers.select(F.col("root").alias("n0"), "id")
    for k, i in enumerate(topological_edges(pattern)):
        df = lookup_step(df, graph, pattern, pattern.edges[i], plan, k)
    return form(df, pattern, "all")


def tightened(graph: PropertyGraph, pattern: TreePattern) -> PropertyGraph:
    """The graph with streams cut to targets that pass the pattern's tests and renumbered (M31): fewer bits; ids refer to these
    streams. A label used by several edges keeps targets that any of them accepts."""
    out = PropertyGraph(graph.facets, graph.edges, graph.order_by)
    for label in pattern.labels:
        parts = [graph.tested_stream(label, pattern.nodes[e.child]).select("src", "dst") for e in pattern.edges if e.label == label]
        whole = reduce(DataFrame.unionByName, parts)
        whole = whole.distinct() if len(parts) > 1 else whole
        out.use_stream(label, build_label_streams(whole.withColumn("elabel", F.lit(label))).select("src", "ordinal", "dst"))
    return out
