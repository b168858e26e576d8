"""Many patterns over one graph (M32, W20), the choice of a way (M30), and a session style entry."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigspark.match.matching import match_base, match_batched, match_growth, match_phased, root_candidates
from twigspark.match.planner import choose_strategy
from twigspark.match.step import node
from twigspark.model.graph import PropertyGraph
from twigspark.model.parse import parse_pattern, read_patterns
from twigspark.model.pattern import TreePattern, topological_edges
from twigspark.plans.keep import keep
from twigspark.store.streams import fanout_stats


def match_many(graph: PropertyGraph, patterns: list[tuple[str, TreePattern]], resident: bool = True) -> DataFrame:
    """``qid, nodes`` (array of images) for all patterns. ``resident`` holds all that one of them names in memory while the answers
    are written to the shared folder, and lets go of it then."""
    held = graph.resident([p for _, p in patterns]) if resident else graph
    parts = [match_growth(held, p, output="bindings").select(F.lit(q).alias("qid"), F.array(*[node(i) for i in range(p.size)]).alias("nodes")) for q, p in patterns]
    whole = reduce(DataFrame.unionByName, parts)
    if not resident:
        return whole
    answers = keep(whole, "answers")
    held.release()
    return answers


def match_file(spark: SparkSession, graph: PropertyGraph, path: str, resident: bool = True) -> DataFrame:
    """Answers to all patterns of a query file (``read_patterns``)."""
    return match_many(graph, read_patterns(spark, path), resident)


def read_answers(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("nodes array<bigint>, qid string").parquet(path).select("qid", "nodes")


def match_auto(graph: PropertyGraph, pattern: TreePattern, cap_bits: int = 16, want: str = "all") -> DataFrame:
    """Bindings by the way that ``choose_strategy`` names for the pattern, its statistics and what is wanted (``exists``: at least
    one match, if there is any)."""
    if graph.absent(pattern):
        return match_growth(graph, pattern, output="bindings")
    way = choose_strategy(*statistics(graph, pattern), cap_bits, want)
    if way == "base":
        return match_base(graph, pattern, output="bindings")
    if way == "phased":
        return match_phased(graph, pattern, cap_bits, output="bindings")
    if way == "batched":
        found: list[DataFrame] = []
        last = match_batched(graph, pattern, cap_bits, output="bindings", mode="driver", on_batch=lambda b, part: not part.isEmpty() and not found.append(part))
        return found[0] if found else last
    return match_growth(graph, pattern, output="bindings")


def statistics(graph: PropertyGraph, pattern: TreePattern) -> tuple[list[int], list[float], int]:
    """Widths and mean degrees of the edges in topological order, and the number of root candidates."""
    named = [pattern.edges[i].label for i in topological_edges(pattern)]
    plain = [x for x in dict.fromkeys(named) if x != "*"]
    edges = graph.all_edges(plain) if plain else graph.all_edges([]).where(F.lit(False))
    if "*" in named:
        edges = edges.unionByName(graph.all_edges().withColumn("elabel", F.lit("*")))
    stats = {r["elabel"]: r for r in fanout_stats(edges).collect()}  # one row a label
    widths = [stats[x]["width"] if x in stats else 0 for x in named]
    degrees = [stats[x]["n_edges"] / stats[x]["n_src"] if x in stats else 0.0 for x in named]
    return widths, degrees, root_candidates(graph, pattern).count()


def write_answers(answers: DataFrame, path: str) -> None:
    """Answers by pattern."""
    answers.write.mode("overwrite").partitionBy("qid").parquet(path)


class GraphSession:
    """Matching as methods, and answers as temporary views for SQL."""

    def __init__(self, spark: SparkSession, graph: PropertyGraph):
        self.spark, self.graph = spark, graph

    def match(self, pattern: str | TreePattern, strategy: str = "growth", **options) -> DataFrame:
        pattern = parse_pattern(pattern) if isinstance(pattern, str) else pattern
        way = {"growth": match_growth, "base": match_base, "batched": match_batched, "phased": match_phased, "auto": match_auto}[strategy]
        return way(self.graph, pattern, **options)

    def sql_match(self, pattern: str, view: str) -> DataFrame:
        found = self.match(pattern)
        found.createOrReplaceTempView(view)
        return found
