"""Graphs in files: N-Triples (O03) and edge lists as CSV, JSON lines or ORC."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "elabel string, src long, dst long"
_TRIPLE = r'^\s*<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)")\s*\.\s*$'


def to_triples(facets: dict[str, DataFrame], edges: dict[str, DataFrame]) -> DataFrame:
    """``value``: one N-Triples line for every edge and every data value."""
    lines = []
    for label, df in edges.items():
        lines.append(df.select(F.format_string(f"<n:%d> <e:{label}> <n:%d> .", "src", "dst").alias("value")))
    for label, df in facets.items():
        lines.append(df.select(F.format_string(f"<n:%d> <a:label> \"{label}\" .", "nid").alias("value")))
        for c in df.columns:
            if c != "nid":
                text = F.regexp_replace(F.regexp_replace(F.col(c).cast("string"), r"\\", r"\\\\"), '"', '\\\\"')
                lines.append(df.where(F.col(c).isNotNull()).select(F.concat(F.format_string(f"<n:%d> <a:{c}> \"", "nid"), text, F.lit('" .')).alias("value")))
    out = lines[0]
    for x in lines[1:]:
        out = out.unionByName(x)
    return out


def write_triples(facets: dict[str, DataFrame], edges: dict[str, DataFrame], path: str) -> None:
    to_triples(facets, edges).write.mode("overwrite").text(path)


def read_triples(spark: SparkSession, path: str) -> DataFrame:
    """``s, p, o, is_literal`` of the lines that are triples."""
    part = lambda i: F.regexp_extract("value", _TRIPLE, i)
    rows = spark.read.text(path).where(F.col("value").rlike(_TRIPLE))
    literal = part(3) == ""
    value = F.regexp_replace(F.regexp_replace(part(4), r'\\"', '"'), r"\\\\", r"\\")
    return rows.select(part(1).alias("s"), part(2).alias("p"), F.when(literal, value).otherwise(part(3)).alias("o"), literal.alias("is_literal"))


def triple_edges(triples: DataFrame) -> DataFrame:
    """``elabel, src, dst`` of the triples that are edges."""
    rows = triples.where("NOT is_literal")
    return rows.select(F.regexp_extract("p", "^e:(.*)$", 1).alias("elabel"), F.regexp_extract("s", r"(\d+)$", 1).cast("long").alias("src"), F.regexp_extract("o", r"(\d+)$", 1).cast("long").alias("dst"))


def write_edges(edges: DataFrame, path: str, fmt: str) -> None:
    edges.select("elabel", "src", "dst").write.mode("overwrite").format(fmt).save(path)


def read_edges(spark: SparkSession, path: str, fmt: str) -> tuple[DataFrame, DataFrame | None]:
    """Edges with an explicit schema, and the malformed lines of text formats apart (in ``_bad``)."""
    if fmt in ("csv", "json"):
        raw = spark.read.schema(EDGE_SCHEMA + ", _bad string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad").option("columnPruning", "false").format(fmt).load(path)
        return raw.where("_bad IS NULL").drop("_bad"), raw.where("_bad IS NOT NULL")
    return spark.read.schema(EDGE_SCHEMA).format(fmt).load(path), None
