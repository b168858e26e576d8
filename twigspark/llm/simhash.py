"""SimHash fingerprints: hashed terms vote on 64 signed bits with their frequency as weight; permuted block tables find every
pair of fingerprints within a Hamming radius. DataFrame functions only.

Terms are pairs of neighbouring words (the last word stands alone), lower-cased, words between ASCII white space. Votes for
three bits share one long (21 bits each), so one pass sums 22 longs for each document; blocks of terms small enough never to
overflow a lane are summed first and unpacked after, which also splits a very long text over tasks.

Defined cases: a null text is empty; an empty text has no terms and fingerprint 0 (likeness 1 to another empty text); equal
texts always have equal fingerprints; ties of a vote leave the bit 0; repeated rows are fingerprinted once each; the next
document of equal ids follows the order of the input; an empty table gives an empty result.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twigspark.llm.common import WORD_GAP, settled, slices, stash

BITS = 64
_LANE, _PER = 21, 3
_SUMS = -(-BITS // _PER)
#: Terms of one first-level sum; a lane holds twice as many.
BLOCK = 1 << 20
#: Fingerprints of one bucket of a block table on one side of a cell.
CELL = 512


def terms(text: Column) -> Column:
    """Hashes of all neighbouring word pairs of a text, repeats included."""
    words = F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), WORD_GAP), lambda w: w != "")
    return F.when(F.size(words) > 0, F.zip_with(words, F.slice(words, 2, F.size(words)), lambda a, b: F.xxhash64(a, b))).otherwise(F.array().cast("array<bigint>"))


def _packed(term: Column, k: int) -> Column:
    lanes = [F.shiftleft(F.shiftrightunsigned(term, b).bitwiseAND(F.lit(1).cast("long")), _LANE * j) for j, b in enumerate(range(k * _PER, min(BITS, (k + 1) * _PER)))]
    total = lanes[0]
    for x in lanes[1:]:
        total = total.bitwiseOR(x)
    return total


def fingerprints(texts: DataFrame, key: list[str], text: str = "text") -> DataFrame:
    """``*key, fingerprint`` (long) of every row; ``key`` must identify the rows."""
    each = texts.select(*key, F.posexplode_outer(terms(F.col(text))).alias("_at", "_term"))
    block = F.shiftright(F.col("_at"), BLOCK.bit_length() - 1)
    first = each.groupBy(*key, block.alias("_block")).agg(F.count("_term").alias("_n"), *[F.sum(_packed(F.col("_term"), k)).alias(f"_s{k}") for k in range(_SUMS)])
    mask = F.lit((1 << _LANE) - 1).cast("long")
    votes = [F.sum(2 * F.shiftrightunsigned(F.col(f"_s{b // _PER}"), _LANE * (b % _PER)).bitwiseAND(mask) - F.col("_n")).alias(f"_v{b}") for b in range(BITS)]
    summed = first.groupBy(*key).agg(*votes)
    bits = [F.shiftleft((F.col(f"_v{b}") > 0).cast("long"), b) for b in range(BITS)]
    while len(bits) > 1:
        bits = [a.bitwiseOR(b) for a, b in zip(bits[::2], bits[1::2], strict=True)]
    return summed.select(*key, F.coalesce(bits[0], F.lit(0).cast("long")).alias("fingerprint"))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal bits."""
    return 1 - F.bit_count(a.bitwiseXOR(b)) / F.lit(float(BITS))


def as_hex(fingerprint: Column) -> Column:
    return F.lower(F.lpad(F.hex(fingerprint), 16, "0"))


def near_fingerprints(prints: DataFrame, radius: int = 3, blocks: int = 6, cell: int = CELL) -> DataFrame:
    """All pairs ``a < b`` of different fingerprints of the column ``fingerprint`` at most ``radius`` bits apart, with
    ``distance``. The bits form ``blocks`` blocks; two such fingerprints agree on at least ``blocks - radius`` of them, so
    each choice of that many blocks gives a table whose key is those blocks, and every pair meets in one table at least.
    Equal fingerprints are one class beforehand, so copies are never paired with each other. More blocks give longer keys
    (fewer chance meetings) and more tables. Keys of one fingerprint go at once; a bucket of more than ``cell`` becomes a grid of
    cells in which every pair still meets once."""
    if not 0 <= radius < blocks <= BITS:
        raise ValueError("need 0 <= radius < blocks <= 64")
    edges = [i * BITS // blocks for i in range(blocks + 1)]
    masks = []
    for kept in combinations(range(blocks), blocks - radius):
        mask = sum(((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in kept)
        masks.append(mask - (1 << 64) if mask >> 63 else mask)
    classes = prints.select("fingerprint").where("fingerprint is not null").distinct()
    keys = F.array(*[F.struct(F.lit(i).alias("t"), F.col("fingerprint").bitwiseAND(F.lit(m).cast("long")).alias("k")) for i, m in enumerate(masks)])
    dealt = stash(classes.select("fingerprint", F.explode(keys).alias("x")).select("fingerprint", "x.*"), "simhash-tables")
    shared = stash(dealt.groupBy("t", "k").agg(F.ceil(F.count("*") / cell).cast("int").alias("_n"), F.count("*").alias("_c")).where("_c > 1").drop("_c"), "simhash-buckets")
    held = stash(dealt.join(shared, ["t", "k"]), "simhash-shared")
    spot = F.pmod(F.xxhash64("fingerprint"), F.col("_n")).cast("int")
    every = F.explode(F.sequence(F.lit(0), F.col("_n") - 1))
    left = held.select("t", "k", spot.alias("_i"), every.alias("_j"), F.col("fingerprint").alias("a"))
    right = held.select("t", "k", every.alias("_i"), spot.alias("_j"), F.col("fingerprint").alias("b"))
    distance = F.bit_count(F.col("a").bitwiseXOR(F.col("b")))
    met = left.join(right, ["t", "k", "_i", "_j"]).where((F.col("a") < F.col("b")) & (distance <= radius))
    return met.groupBy("a", "b").agg(F.first(distance).alias("distance"))


def near_texts(docs: DataFrame, radius: int = 3, blocks: int = 6) -> DataFrame:
    """``fingerprint, members, least_id, near``: every fingerprint that occurs (hex), how many documents have it and the smallest of their ids,
    and the sorted fingerprints within the radius with their distances (``<hex>:<distance>``), all found by the block tables."""
    plain = settled(docs.select("doc_id", "text")).withColumn("_row", F.monotonically_increasing_id())
    prints = stash(fingerprints(plain, ["_row", "doc_id"]), "simhash-all")
    classes = prints.groupBy("fingerprint").agg(F.count("*").alias("members"), F.min("doc_id").alias("least_id"))
    pairs = near_fingerprints(prints, radius, blocks)
    both = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "distance"))
    listed = both.groupBy(F.col("a").alias("fingerprint")).agg(F.sort_array(F.collect_list(F.concat_ws(":", as_hex(F.col("b")), "distance"))).alias("near"))
    told = classes.join(listed, "fingerprint", "left")
    return told.select(as_hex(F.col("fingerprint")).alias("fingerprint"), "members", "least_id", F.coalesce("near", F.array().cast("array<string>")).alias("near"))


def following(docs: DataFrame) -> DataFrame:
    """``doc_id, _row, n_chars, next_row``: who follows whom in descending order of the id (nulls last), the first after the
    last. Only ids and lengths travel."""
    order = [F.col("doc_id").desc_nulls_last(), F.col("_row")]
    cut = slices(docs.select("doc_id", "_row", F.length(F.coalesce("text", F.lit(""))).cast("long").alias("n_chars")), order, "simhash-order")
    inside = Window.partitionBy("_slice").orderBy(*order)
    heads = cut.groupBy("_slice").agg(F.min_by("_row", F.struct(F.col("doc_id").isNull(), -F.col("doc_id"), F.col("_row"))).alias("head"))
    over = Window.orderBy("_slice")  # one row a slice
    first = F.first("head").over(over.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    turns = heads.select("_slice", F.coalesce(F.lead("head").over(over), first).alias("_after"))
    return cut.withColumn("_next", F.lead("_row").over(inside)).join(turns, "_slice").select("doc_id", "_row", "n_chars", F.coalesce("_next", "_after").alias("next_row"))


def edited_pairs(docs: DataFrame) -> DataFrame:
    """``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next``: the fingerprints of every text and of its edited form: the last half of the code points replaced by the first as many
    of the next document. A text travels once to meet its neighbours, its opening once more to the document before it."""
    plain = settled(docs.select("doc_id", "text")).withColumn("_row", F.monotonically_increasing_id())
    chain = following(plain)
    texts = plain.select("_row", F.coalesce("text", F.lit("")).alias("text"))
    asked = chain.select(F.col("next_row").alias("_row"), F.col("_row").alias("_owner"), F.floor(F.col("n_chars") / 2).cast("int").alias("_half"))
    openings = texts.join(asked, "_row").select(F.col("_owner").alias("_row"), "_half", F.expr("substring(text, 1, _half)").alias("_opening"))
    both = texts.join(openings, "_row")
    edited = F.concat(F.expr("substring(text, 1, char_length(text) - _half)"), F.col("_opening"))
    # the digest rides along as a term of its own kind, so that the texts are joined once
    kinds = F.array(F.struct(F.lit(0).alias("kind"), F.col("text").alias("body")), F.struct(F.lit(1).alias("kind"), edited.alias("body")))
    bodies = both.select("_row", F.sha2(edited.cast("binary"), 256).alias("edited_sha256"), F.explode(kinds).alias("x")).select("_row", "edited_sha256", "x.kind", "x.body")
    prints = stash(fingerprints(bodies, ["_row", "kind", "edited_sha256"], "body"), "simhash-prints")
    per = prints.groupBy("_row").agg(F.first("edited_sha256").alias("edited_sha256"), F.max(F.when(F.col("kind") == 0, F.col("fingerprint"))).alias("own"), F.max(F.when(F.col("kind") == 1, F.col("fingerprint"))).alias("changed"))
    own = per.select(F.col("_row").alias("next_row"), F.col("own").alias("_following"))
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long"))
    joined = chain.join(per, "_row", "left").join(own, "next_row", "left")
    mine, changed, after = zero(F.col("own")), zero(F.col("changed")), zero(F.col("_following"))
    return joined.select("doc_id", "n_chars", F.coalesce("edited_sha256", F.sha2(F.lit("").cast("binary"), 256)).alias("edited_sha256"), as_hex(mine).alias("fingerprint"), as_hex(changed).alias("edited_fingerprint"), likeness(mine, changed).alias("near_edited"), likeness(mine, after).alias("near_next"))
