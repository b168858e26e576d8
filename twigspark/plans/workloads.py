"""The experiment workloads as pattern texts (W01-W19), with the node counts and shapes of the published ones."""

from __future__ import annotations

from twigspark.model.parse import parse_pattern
from twigspark.model.pattern import GraphPattern, NodeTest, PatternEdge

TEXTS = {
    "p4": "c:Customer[c_mktsegment = 'BUILDING'] -placed-> o:Order[o_orderstatus = 'F'] -has_item-> i:Item[l_returnflag = 'R'] -of_part-> p:Part",
    "p5a": "r:Region[r_regionkey = 2] -has_nation-> n:Nation -has_customer-> c:Customer[c_mktsegment = 'BUILDING'] -placed-> o:Order[o_orderpriority = '1-URGENT'] -has_item-> i:Item[l_returnflag = 'R']",
    "p5b": "s:Supplier -supplies-> i:Item[l_returnflag = 'A'] -of_order-> o:Order[o_orderstatus = 'O'] -placed_by-> c:Customer[c_mktsegment = 'MACHINERY'] -in_nation-> n:Nation[n_regionkey = 1]",
    "t6a": "c:Customer -in_nation-> n:Nation -in_region-> r:Region[r_name = 'ASIA'], c -placed-> o:Order[o_orderpriority = '1-URGENT'] -has_item-> i:Item -of_part-> p:Part[p_type LIKE '%PROMO%']",
    "t6b": "o:Order[o_orderstatus = 'F'] -placed_by-> c:Customer, o -has_item-> i:Item[l_returnflag = 'R'] -of_part-> p:Part[p_type LIKE '%PROMO%'], o -has_item-> j:Item[l_returnflag = 'A'] -from_supplier-> s:Supplier",
    "t11a": "c:Customer[c_mktsegment = 'BUILDING'] -in_nation-> n:Nation, c -placed-> o:Order[o_orderpriority = '1-URGENT'], c -placed-> u:Order[o_orderpriority = '5-LOW'], c -click-> e:Event[value > 100], c -purchase-> b:Event[value > 100], n -in_region-> r:Region, o -has_item-> i:Item[l_returnflag = 'R'], u -has_item-> j:Item[l_returnflag = 'A'], i -of_part-> p:Part[p_type LIKE '%PROMO%'], i -from_supplier-> s:Supplier",
    "t11b": "o:Order[o_orderstatus = 'F'] -placed_by-> c:Customer -in_nation-> n:Nation -in_region-> r:Region, o -has_item-> i:Item[l_returnflag = 'R'], i -of_part-> p:Part[p_type LIKE '%PROMO%'], i -from_supplier-> s:Supplier -based_in-> m:Nation, o -has_item-> j:Item[l_returnflag = 'A'], j -of_part-> q:Part[p_type LIKE '%ECONOMY%'], j -from_supplier-> t:Supplier",
    "pair": "o:Order[o_orderstatus = 'F'] -has_item-> i:Item[l_returnflag = 'R'], o -has_item-> j:Item[l_returnflag = 'R']",
    "any_event": "c:Customer -*-> e:Event[value > 100]",
    "any_node": "c:Customer[c_mktsegment = 'BUILDING'] -placed-> o:* -has_item-> i:Item[l_returnflag = 'R']",
    "conv": "a:Turn[role = 'user'] -next_turn-> b:Turn[role = 'assistant'] -next_turn-> c:Turn[role = 'user']",
    "docs": "s:Source -published-> d:Doc[lang = 'en'] -labelled-> l:DocLabel[quality = 1]",
    "web": "p:Page -links-> l:Link",
    **{f"chain{n}": " ".join(["r:Region", "-has_nation-> n:Nation", "-has_customer-> c:Customer[c_mktsegment = 'BUILDING']", "-placed-> o:Order[o_orderpriority = '1-URGENT']", "-has_item-> i:Item[l_returnflag = 'R']", "-of_part-> p:Part", "-of_brand-> b:Brand"][:n]) for n in range(2, 8)},
}
PATTERNS = {k: parse_pattern(v) for k, v in TEXTS.items()}

SAME_NATION = GraphPattern(
    (NodeTest("Customer"), NodeTest("Order", "o_orderstatus = 'F'"), NodeTest("Item"), NodeTest("Supplier"), NodeTest("Nation")),
    (PatternEdge(0, 1, "placed"), PatternEdge(1, 2, "has_item"), PatternEdge(2, 3, "from_supplier"), PatternEdge(3, 4, "based_in"), PatternEdge(0, 4, "in_nation")),
)
