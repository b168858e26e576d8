"""Tables as a graph (O01, O02, O10): facets and edges of the star schema and the text tables, from one declarative list.

A node id is ``natural key * 32 + code of the label``; expressions below are common to Spark SQL and ANSI SQL, so oracles are built from
the same list. Only the keys of items and turns differ: Spark measures the span of a group (``MEASURED``), the oracles keep 64.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from twigspark.model.graph import PropertyGraph

TYPE_BITS = 32

# Node labels with their code, table and natural key.
FACETS: dict[str, tuple[int, str, str]] = {
    "Region": (0, "region", "r_regionkey"),
    "Nation": (1, "nation", "n_nationkey"),
    "Customer": (2, "customer", "c_custkey"),
    "Supplier": (3, "supplier", "s_suppkey"),
    "Part": (4, "part", "p_partkey"),
    "Order": (5, "orders", "o_orderkey"),
    "Item": (6, "item", "item_key"),
    "Event": (7, "events", "event_id"),
    "Brand": (8, "brand", "brand_key"),
    "PartType": (9, "parttype", "type_key"),
    "Doc": (10, "documents", "doc_id"),
    "DocLabel": (11, "labels", "doc_id"),
    "Source": (12, "source", "source_key"),
    "Page": (13, "pages", "page_id"),
    "Link": (14, "link", "link_key"),
    "Conv": (15, "conv", "conv_id"),
    "Turn": (16, "turn", "turn_key"),
}

# Edge labels with the relation they are read from, source label and key, target label and key, and a condition.
EDGES: dict[str, tuple[str, str, str, str, str, str]] = {
    "has_nation": ("nation", "Region", "n_regionkey", "Nation", "n_nationkey", ""),
    "in_region": ("nation", "Nation", "n_nationkey", "Region", "n_regionkey", ""),
    "has_customer": ("customer", "Nation", "c_nationkey", "Customer", "c_custkey", ""),
    "in_nation": ("customer", "Customer", "c_custkey", "Nation", "c_nationkey", ""),
    "employs": ("supplier", "Nation", "s_nationkey", "Supplier", "s_suppkey", ""),
    "based_in": ("supplier", "Supplier", "s_suppkey", "Nation", "s_nationkey", ""),
    "placed": ("orders", "Customer", "o_custkey", "Order", "o_orderkey", ""),
    "placed_by": ("orders", "Order", "o_orderkey", "Customer", "o_custkey", ""),
    "has_item": ("item", "Order", "l_orderkey", "Item", "item_key", ""),
    "of_order": ("item", "Item", "item_key", "Order", "l_orderkey", ""),
    "of_part": ("item", "Item", "item_key", "Part", "l_partkey", ""),
    "sold_in": ("item", "Part", "l_partkey", "Item", "item_key", ""),
    "from_supplier": ("item", "Item", "item_key", "Supplier", "l_suppkey", ""),
    "supplies": ("item", "Supplier", "l_suppkey", "Item", "item_key", ""),
    **{t: ("events", "Customer", "user_id", "Event", "event_id", f"event_type = '{t}'") for t in ("click", "view", "purchase", "error", "signup")},
    "of_brand": ("part", "Part", "p_partkey", "Brand", "CAST(regexp_extract(p_brand, '[0-9]+', 0) AS BIGINT)", ""),
    "has_brand_part": ("part", "Brand", "CAST(regexp_extract(p_brand, '[0-9]+', 0) AS BIGINT)", "Part", "p_partkey", ""),
    "of_type": ("typed_part", "Part", "p_partkey", "PartType", "type_key", ""),
    "has_type_part": ("typed_part", "PartType", "type_key", "Part", "p_partkey", ""),
    "published": ("documents", "Source", "CAST(regexp_extract(source, '[0-9]+', 0) AS BIGINT)", "Doc", "doc_id", "source IS NOT NULL"),
    "labelled": ("labels", "Doc", "doc_id", "DocLabel", "doc_id", ""),
    "has_turn": ("turn", "Conv", "conv_id", "Turn", "turn_key", ""),
    "next_turn": ("turn_pair", "Turn", "turn_key", "Turn", "next_key", "next_key IS NOT NULL"),
    "links": ("page_link", "Page", "page_id", "Link", "link_key", ""),
}
ITEM_ORDER = "l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus"

# Derived relations, in SQL that Spark and ANSI engines share.
DERIVED = {
    "item": f"SELECT *, CAST(l_orderkey AS BIGINT) * 64 + row_number() OVER (PARTITION BY l_orderkey ORDER BY {ITEM_ORDER}) - 1 AS item_key FROM lineitem",
    "brand": "SELECT DISTINCT CAST(regexp_extract(p_brand, '[0-9]+', 0) AS BIGINT) AS brand_key, p_brand FROM part",
    "parttype": "SELECT p_type, CAST(row_number() OVER (ORDER BY p_type) - 1 AS BIGINT) AS type_key FROM (SELECT DISTINCT p_type FROM part) d",
    "typed_part": "SELECT p.p_partkey, t.type_key FROM part p JOIN (SELECT p_type, CAST(row_number() OVER (ORDER BY p_type) - 1 AS BIGINT) AS type_key FROM (SELECT DISTINCT p_type FROM part) d) t ON p.p_type = t.p_type",
    "source": "SELECT DISTINCT CAST(regexp_extract(source, '[0-9]+', 0) AS BIGINT) AS source_key, source FROM documents WHERE source IS NOT NULL",
    "conv": "SELECT DISTINCT conv_id FROM conversations",
    "turn": "SELECT *, CAST(conv_id AS BIGINT) * 64 + turn AS turn_key FROM conversations",
    "turn_pair": "SELECT a.conv_id * 64 + a.turn AS turn_key, b.conv_id * 64 + b.turn AS next_key FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
}
# What Spark reads instead for relations whose keys hold a key of a group and a place in it: a group has as many places as the
# largest one needs, 64 at least (a power of two). ANSI arithmetic raises where such a key is no long any more.
_SPAN = "(SELECT CAST(pow(2, greatest(6, ceil(log2(coalesce(max({size}), 1))))) AS BIGINT) FROM {source})"
ITEM_SPAN = _SPAN.format(size="n", source="(SELECT count(*) AS n FROM lineitem GROUP BY l_orderkey)")
TURN_SPAN = _SPAN.format(size="turn + 1", source="conversations")
MEASURED = {
    "item": DERIVED["item"].replace("* 64", f"* {ITEM_SPAN}"),
    "turn": DERIVED["turn"].replace("* 64", f"* {TURN_SPAN}"),
    "turn_pair": DERIVED["turn_pair"].replace("a.conv_id * 64", f"CAST(a.conv_id AS BIGINT) * {TURN_SPAN}").replace("b.conv_id * 64", f"CAST(b.conv_id AS BIGINT) * {TURN_SPAN}"),
}
SQL_ONLY = {
    "page_link": "SELECT page_id, CAST(dense_rank() OVER (ORDER BY href) - 1 AS BIGINT) AS link_key, href FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages) d",
    "link": "SELECT DISTINCT link_key, href FROM page_link",
}


def nid(label: str, key: str) -> str:
    return f"CAST({key} AS BIGINT) * {TYPE_BITS} + {FACETS[label][0]}"


def scan(spark: SparkSession, folder: str, table: str, columns: list[str] | None = None, where: str | None = None) -> DataFrame:
    """A Parquet table; columns and filter reach the scan."""
    df = spark.read.parquet(f"{folder}/{table}.parquet")
    df = df.where(where) if where else df
    return df.select(*columns) if columns else df


def page_links(pages: DataFrame) -> DataFrame:
    """``page_id, href`` of every distinct link of a page."""
    return pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")).distinct()


def relation(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A table or a derived relation."""
    if name in ("page_link", "link"):
        links = page_links(scan(spark, folder, "pages", ["page_id", "html"]))
        keys = links.select("href").distinct().withColumn("link_key", (F.row_number().over(Window.orderBy("href")) - 1).cast("long"))
        return keys if name == "link" else links.join(keys, "href")
    if name not in DERIVED:
        return scan(spark, folder, name)
    base = {"item": "lineitem", "brand": "part", "parttype": "part", "typed_part": "part", "source": "documents"}.get(name, "conversations")
    return spark.sql(MEASURED.get(name, DERIVED[name]).replace(f"FROM {base}", "FROM {base}").replace(f"JOIN {base}", "JOIN {base}"), base=scan(spark, folder, base))


def facet(spark: SparkSession, folder: str, label: str) -> DataFrame:
    code, table, key = FACETS[label]
    df = relation(spark, folder, table)
    return df.selectExpr(f"{nid(label, key)} AS nid", *df.columns).where("nid IS NOT NULL")


def edges(spark: SparkSession, folder: str, label: str) -> DataFrame:
    table, a, ka, b, kb, where = EDGES[label]
    df = relation(spark, folder, table)
    df = df.where(where) if where else df
    return df.selectExpr(f"{nid(a, ka)} AS src", f"{nid(b, kb)} AS dst").where("src IS NOT NULL AND dst IS NOT NULL")


class _Lazy(dict):
    """A mapping whose frames are only planned when asked for."""

    def __init__(self, names, make):
        super().__init__({n: None for n in names})
        self.make = make

    def __getitem__(self, name):
        if super().__getitem__(name) is None:
            self[name] = self.make(name)
        return super().__getitem__(name)

    def values(self):
        return [self[n] for n in self]

    def items(self):
        return [(n, self[n]) for n in self]


def from_tables(spark: SparkSession, folder: str) -> PropertyGraph:
    """The whole graph; relations that no pattern names are never read."""
    return PropertyGraph(_Lazy(FACETS, lambda n: facet(spark, folder, n)), _Lazy(EDGES, lambda n: edges(spark, folder, n)))


def alphabet(edges_: DataFrame) -> DataFrame:
    """The edge labels that occur."""
    return edges_.select("elabel").distinct()


# --- SQL text for oracles -------------------------------------------------------------------------------------------------


def sql_relations(names: list[str]) -> list[str]:
    """Common table expressions of derived relations, in order of need."""
    out = []
    for n in names:
        if n == "link" and "page_link" not in names:
            out.append(f"page_link AS ({SQL_ONLY['page_link']})")
        if n in SQL_ONLY:
            out.append(f"{n} AS ({SQL_ONLY[n]})")
        elif n in DERIVED:
            out.append(f"{n} AS ({DERIVED[n]})")
    return list(dict.fromkeys(out))


def sql_edges(label: str) -> str:
    table, a, ka, b, kb, where = EDGES[label]
    return f"SELECT {nid(a, ka)} AS src, {nid(b, kb)} AS dst FROM {table}" + (f" WHERE {where}" if where else "")


def sql_facet(label: str, predicate: str | None = None) -> str:
    code, table, key = FACETS[label]
    return f"SELECT {nid(label, key)} AS nid FROM {table}" + (f" WHERE {predicate}" if predicate else "")
