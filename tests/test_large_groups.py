"""Node ids of orders and conversations with more rows than 64."""

import pytest

from twigspark.sources.tables import edges, facet

SIZES = {5: 70, 6: 3, 7: 200}


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    at = str(tmp_path_factory.mktemp("large"))
    items = [(o, i, 1000 * o + i, 1, "1995-01-01", 1.0, 1.0, 0.0, 0.0, "R", "F") for o, n in SIZES.items() for i in range(n)]
    spark.createDataFrame(items, "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long, l_shipdate string, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string").write.parquet(f"{at}/lineitem.parquet")
    spark.createDataFrame([(c, t, "user", "x") for c, n in SIZES.items() for t in range(n)], "conv_id long, turn int, role string, text string").write.parquet(f"{at}/conversations.parquet")
    return at


def test_items_of_large_orders_keep_apart(spark, folder):
    items = facet(spark, folder, "Item").collect()
    of = {r["nid"]: (r["l_orderkey"], r["l_partkey"]) for r in items}
    assert len(of) == len(items) == sum(SIZES.values())
    assert sorted((s, d) for s, d in edges(spark, folder, "has_item").collect()) == sorted((o * 32 + 5, n) for n, (o, _) in of.items())
    assert sorted((s, d) for s, d in edges(spark, folder, "of_part").collect()) == sorted((n, p * 32 + 4) for n, (_, p) in of.items())


def test_turns_of_long_conversations_keep_apart(spark, folder):
    turns = facet(spark, folder, "Turn").collect()
    of = {(r["conv_id"], r["turn"]): r["nid"] for r in turns}
    assert len(set(of.values())) == len(turns) == sum(SIZES.values())
    want = sorted((n, of[c, t + 1]) for (c, t), n in of.items() if (c, t + 1) in of)
    assert sorted(map(tuple, edges(spark, folder, "next_turn").collect())) == want


def test_ids_of_small_groups_stay(spark, sf_dir):
    assert {(r["nid"] - 16) // 32 - r["conv_id"] * 64 - r["turn"] for r in facet(spark, sf_dir, "Turn").collect()} == {0}
