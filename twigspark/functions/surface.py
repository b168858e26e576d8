"""Functions for SQL users (U1-U4): id digits as SQL functions, wide ids, degree skew, patterns as rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def register_sql_functions(spark: SparkSession) -> None:
    """``choice``, ``put_choice`` and ``id_bits`` as temporary SQL functions: plain expressions that Catalyst inlines."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION choice(id BIGINT, shift INT, width INT) RETURNS BIGINT RETURN shiftright(id, shift) & (shiftleft(1L, width) - 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION put_choice(k BIGINT, shift INT) RETURNS BIGINT RETURN shiftleft(k, shift)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION id_bits(id BIGINT, bits INT) RETURNS STRING RETURN lpad(bin(id), bits, '0')")


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two arrays of numbers, inside whole-stage code."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


@F.pandas_udf(T.StringType())
def decode_wide_id(ids, widths):
    """Digits of an id of any width given as decimal text, low digit first, for reports."""

    def digits(text, sizes):
        value, out = int(text), []
        for w in sizes:
            out.append(str(value & ((1 << int(w)) - 1)))
            value >>= int(w)
        return ",".join(out)

    return ids.combine(widths, digits)


def degree_gini(degrees: DataFrame) -> DataFrame:
    """Gini coefficient of the degrees of each label, from counts of equal degrees (never one list of all)."""
    counted = degrees.groupBy("elabel", "degree").agg(F.count("*").alias("c"))

    def gini(pdf):
        import pandas as pd

        pdf = pdf.sort_values("degree")
        n, total = pdf.c.sum(), (pdf.degree * pdf.c).sum()
        upto = pdf.c.cumsum() - pdf.c
        ranks = (upto + (pdf.c + 1) / 2) * pdf.c
        return pd.DataFrame({"elabel": [pdf.elabel.iloc[0]], "gini": [float(2 * (ranks * pdf.degree).sum() / (n * total) - (n + 1) / n)]})

    return counted.groupBy("elabel").applyInPandas(gini, "elabel string, gini double")


def register_pattern_function(spark: SparkSession) -> None:
    """``pattern_edges(text)``: a pattern as rows, for SQL."""

    @F.udtf(returnType="edge_idx int, parent int, child int, elabel string, depth int")
    class PatternEdges:
        def eval(self, text: str):
            from twigspark.model.parse import parse_pattern

            p = parse_pattern(text)
            for i, e in enumerate(p.edges):
                yield i, e.parent, e.child, e.label, p.depth(i)

    spark.udtf.register("pattern_edges", PatternEdges)
