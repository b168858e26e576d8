"""Mixing sources to target weights by weighted sampling without replacement (Efraimidis and Spirakis).

Every document draws an exponential key, divided by its quality weight; ascending keys within a source are a weighted random
order. A source's budget of words first buys complete epochs (every document once), what is left buys the documents with
the smallest keys, by a running sum. DataFrame functions only.

Defined cases: a null text has size 0 and is never taken (nor is any other text without words); null sources form one source, last in order; a null
document id or weight counts as empty or 1; repeated rows are separate documents that share a key; an empty table gives an
empty result; further columns of the input are not read by ``mix`` and kept by ``mixed_documents``. The table of sources (one row each, a configuration-sized set) is
ordered in one task, documents never are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twigspark.llm.common import WORD, crc32_utf8, running, settled, shielded, slices, stash

#: Weights of sources in code point order, repeating; total of the mix as a share of all words; most epochs of a source.
CYCLE = (3, 1, 2)
SHARE = 1.5
CEILING = 2
SEED = "mix-1"


def word_count(text: Column) -> Column:
    """Words between ASCII white space; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def exponential_key(doc_id: Column, weight: Column, seed: str = SEED) -> Column:
    """-ln(u) / weight with u in (0, 1) from a digest of the id: reruns agree, and smaller keys come first."""
    digest = F.md5(F.concat(F.coalesce(doc_id.cast("string"), F.lit("")), F.lit(f"|{seed}")))
    u = (F.conv(F.substring(digest, 1, 13), 16, 10).cast("long") + F.lit(0.5)) / F.lit(float(2**52))
    return -F.log(u) / F.coalesce(weight.cast("double"), F.lit(1.0))


def source_targets(sized: DataFrame, cycle=CYCLE, share: float = SHARE, ceiling: int = CEILING) -> DataFrame:
    """``source, source_size, target`` from rows with ``source`` and ``size``. Water filling: targets are proportional to the
    weights, except that none passes ``ceiling`` times its source; sources sorted by ceiling over weight fill up first, so
    one running sum finds the level at which the rest share what is left."""
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    spot = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(spot) - 1) % len(cycle)
    weighted = per.withColumn("w", F.element_at(F.array(*[F.lit(int(c)) for c in cycle]), (turn + 1).cast("int"))).withColumn("cap", F.lit(ceiling) * F.col("source_size"))
    fill = Window.orderBy(F.col("cap") / F.col("w"), F.col("source").asc_nulls_last())
    upto = fill.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    level = (F.lit(share) * F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(upto), F.lit(0))) / (F.sum("w").over(whole) - F.coalesce(F.sum("w").over(upto), F.lit(0)))
    levelled = weighted.withColumn("level", level).withColumn("n", F.row_number().over(fill))
    chosen = F.min(F.when(F.col("level") * F.col("w") <= F.col("cap"), F.struct("n", "level"))).over(whole)["level"]
    target = F.least(F.col("cap").cast("double"), F.coalesce(F.col("_level") * F.col("w"), F.col("cap").cast("double")))
    return levelled.withColumn("_level", chosen).select("source", "source_size", target.alias("target"))


def mix(docs: DataFrame, weights: DataFrame | None = None, carry: tuple[str, ...] = (), **policy) -> DataFrame:
    """``doc_id, source, size, source_size, target, copies, taken`` and the columns ``carry`` for every row of ``docs``
    (``doc_id, text, source``). ``weights`` gives ``_labelled`` (a document id, once) and its ``weight``. ``copies`` is how often the mix
    takes the document, ``taken`` the words that makes. The document in which the fractional epoch ends is taken if that
    brings the source nearer to its target. Texts are measured once, in place; only sizes travel."""
    slim = stash(docs.select(*carry, "doc_id", "source", word_count(F.col("text")).alias("size"), crc32_utf8(F.col("text")).alias("crc")), "mix-sizes")
    weighted = slim.withColumn("weight", F.lit(1.0)) if weights is None else slim.join(weights, F.col("doc_id") == F.col("_labelled"), "left").drop("_labelled")
    sized = weighted.withColumn("key", exponential_key(F.col("doc_id"), F.col("weight"))).drop("weight")
    order = [F.col("source").asc_nulls_last(), F.col("key"), F.col("doc_id").asc_nulls_last(), F.col("crc"), F.col("size")]
    cut = slices(sized, order, "mix")
    targets = source_targets(cut, **policy).withColumnRenamed("source", "_source")
    placed = running(cut, order, {"before": F.col("size")}, within=["source"]).join(targets, F.col("source").eqNullSafe(F.col("_source")))
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    left = F.col("target") - F.col("epochs") * F.col("source_size")
    part = (F.col("size") > 0) & (F.col("before") + F.col("size") / 2 <= left)
    copies = F.when(F.col("size") > 0, F.col("epochs") + part.cast("long")).otherwise(0).cast("long")
    return placed.withColumn("epochs", epochs.cast("long")).withColumn("copies", copies).select("doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"), *carry)


def quality_weights(labels: DataFrame) -> DataFrame:
    """``doc_id, weight``: 2 for documents labelled good, 0.5 for bad ones; the best label counts."""
    best = labels.groupBy("doc_id").agg(F.max("quality").alias("q"))
    return best.select(F.col("doc_id").alias("_labelled"), F.when(F.col("q") == 1, 2.0).when(F.col("q") == 0, 0.5).otherwise(1.0).alias("weight"))


def mix_labelled(docs: DataFrame, labels: DataFrame, carry: tuple[str, ...] = (), **policy) -> DataFrame:
    """``mix`` with the weights of ``quality_weights``."""
    return mix(docs, quality_weights(labels), carry, **policy)


def mixed_documents(docs: DataFrame, labels: DataFrame, **policy) -> DataFrame:
    """``docs``, all its columns, whatever their names, each row as often as the mix takes it."""
    given, docs = docs.columns, settled(shielded(docs, "doc_id", "text", "source"))
    numbered = docs.withColumn("_row", F.monotonically_increasing_id())
    taken = mix_labelled(numbered, labels, ("_row",), **policy).where("copies > 0").select("_row", F.col("copies").cast("int").alias("_copies"))
    again = numbered.join(taken, "_row").withColumn("_turn", F.explode(F.sequence(F.lit(1), F.col("_copies"))))
    return again.select(*docs.columns).toDF(*given)


ORACLE = """
WITH q AS (SELECT doc_id, CASE max(quality) WHEN 1 THEN 2.0::DOUBLE WHEN 0 THEN 0.5::DOUBLE ELSE 1.0::DOUBLE END AS weight FROM labels GROUP BY doc_id),
d AS (SELECT t.doc_id, t.source, coalesce(len(regexp_extract_all(t.text, '[^\\x20\\x09-\\x0D]+')), 0)::BIGINT AS size,
   -ln((('0x' || substr(md5(coalesce(t.doc_id::VARCHAR, '') || '|mix-1'), 1, 13))::BIGINT + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE) / coalesce(q.weight, 1.0::DOUBLE) AS key
   FROM documents t LEFT JOIN q ON q.doc_id = t.doc_id),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, 2 * source_size AS cap, [3, 1, 2][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INTEGER] AS w FROM s),
v AS (SELECT *, (1.5::DOUBLE * sum(source_size) OVER ()::DOUBLE - coalesce(sum(cap) OVER f, 0)::DOUBLE) / (sum(w) OVER () - coalesce(sum(w) OVER f, 0))::DOUBLE AS level,
   row_number() OVER (ORDER BY cap::DOUBLE / w::DOUBLE, source NULLS LAST) AS n FROM w
   WINDOW f AS (ORDER BY cap::DOUBLE / w::DOUBLE, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (SELECT source, source_size, least(cap::DOUBLE, (SELECT level FROM v WHERE level * w <= cap ORDER BY n LIMIT 1) * w) AS target FROM v),
p AS (SELECT d.*, t.source_size, t.target, coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id NULLS LAST, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE AS before
   FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
e AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size::DOUBLE)::BIGINT ELSE 0 END AS epochs FROM p)
SELECT doc_id, size, source_size, target, CASE WHEN size > 0 THEN size * (epochs + (before + size::DOUBLE / 2 <= target - epochs * source_size::DOUBLE)::BIGINT) ELSE 0 END::BIGINT AS taken FROM e
"""
