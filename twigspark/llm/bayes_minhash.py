"""Near-duplicate detection by MinHash with sequential Bayesian verification.

Sets are the distinct five-word shingles of whole texts. Equal sets are one class. Signatures are cut into bands; classes that
agree on a band are candidates. A candidate pair is compared batch by batch of its signature: as soon as the posterior
probability that its similarity reaches the threshold falls below the chosen miss probability, it is dropped; what survives is
checked on the full sets.

A bucket of m classes is not expanded into its m(m-1)/2 pairs. First every class is checked against the smallest of its
bucket; the links found give components. Only buckets that still hold several components are looked at again, and there only
pairs from different components, in blocks of bounded size (a hot bucket becomes a grid of blocks) that compare signatures and sets in place.
So every candidate pair is checked unless its ends are already known to be connected, which cannot change a component.

With 32 bands of 4 rows a pair at similarity 0.75 exactly shares no band with probability 5e-6.

Defined cases: null and empty texts, and texts of white space, have the empty set and are linked with nothing; fewer than five
words make one shingle of the whole sequence; repeated rows are documents of the same class; null document ids take part
(their component carries the smallest non-null id, null if there is none); an empty table gives an empty result; further
columns of the input are ignored by ``near_duplicates`` and kept by ``drop_near_duplicates``, whatever their names.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.llm.common import settled, shielded, stash
from twigspark.llm.components import components
from twigspark.llm.shingles import SHINGLE, WordHashes, multipliers, shingle_set, signature

PERCENT = 75
BANDS, ROWS = 32, 4
BATCH = 16
#: Posterior probability of reaching the threshold below which a pair is dropped.
MISS = 1e-7
#: Classes of one bucket on one side of a block.
BLOCK = 512
#: Texts checked against one representative in one group.
CHUNK = 256


def least_matches(threshold: float, miss: float = MISS, width: int = BANDS * ROWS, batch: int = BATCH) -> list[tuple[int, int]]:
    """After so many compared values, the matches a pair needs to stay: under a uniform prior the posterior after m of k
    matches exceeds the threshold with the probability that a binomial of k + 1 trials is at most m."""
    rules = []
    for k in range(batch, width + 1, batch):
        total, m = 0.0, 0
        while m <= k:
            total += math.comb(k + 1, m) * threshold**m * (1 - threshold) ** (k + 1 - m)
            if total >= miss:
                break
            m += 1
        rules.append((k, m))
    return rules


def survivors(a: np.ndarray, b: np.ndarray, rules: list[tuple[int, int]]) -> np.ndarray:
    """Which rows of two signature matrices stay, compared batch by batch."""
    alive = np.arange(len(a))
    seen = np.zeros(len(a), np.int32)
    done = 0
    for k, least in rules:
        if not len(alive):
            break
        seen = seen + (a[alive, done:k] == b[alive, done:k]).sum(axis=1, dtype=np.int32)
        keep = seen >= least
        alive, seen, done = alive[keep], seen[keep], k
    return alive


def _signatures(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint32).reshape(len(column), -1)


def document_features(docs: DataFrame, size: int = SHINGLE) -> DataFrame:
    """``_row, doc_id, n_shingles, h1, h2, bands, sig``: the set's size, a 128-bit digest of it, a key for each band, and the
    signature; digest, bands and signature are null for the empty set."""

    def compute(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, factors = WordHashes(), multipliers(BANDS * ROWS)
        tags = np.arange(BANDS, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)
        for batch in batches:
            counts, h1, h2, bands, sigs = [], [], [], [], []
            for text in batch.column("text"):
                found = shingle_set(text.as_py(), known, size)
                counts.append(len(found))
                if not len(found):
                    for x in (h1, h2, bands, sigs):
                        x.append(None)
                    continue
                low, high = np.frombuffer(hashlib.blake2b(found.tobytes(), digest_size=16).digest(), np.int64).tolist()
                sig = signature(found, factors)
                keys = sig.reshape(BANDS, ROWS).astype(np.uint64)
                key = tags.copy()
                for r in range(ROWS):
                    key = (key ^ keys[:, r]) * np.uint64(0x9FB21C651E98DF25)
                    key ^= key >> np.uint64(28)
                h1.append(low)
                h2.append(high)
                bands.append(key.view(np.int64).tolist())
                sigs.append(sig.tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("_row"), batch.column("doc_id"), pa.array(counts, pa.int64()), pa.array(h1, pa.int64()), pa.array(h2, pa.int64()), pa.array(bands, pa.list_(pa.int64())), pa.array(sigs, pa.binary())], ["_row", "doc_id", "n_shingles", "h1", "h2", "bands", "sig"])

    rows = docs.select("doc_id", "text").withColumn("_row", F.monotonically_increasing_id())
    return rows.mapInArrow(compute, "_row long, doc_id long, n_shingles long, h1 long, h2 long, bands array<long>, sig binary")


def _checked(pairs: DataFrame, texts: DataFrame, percent: int, size: int) -> DataFrame:
    """The pairs ``a, b`` whose full sets reach the threshold. A representative ``a`` travels once to each group of its
    partners; a popular one has many groups. Texts travel, not sets: they compress."""
    count = pairs.groupBy("a").agg(F.count("*").alias("_n"))
    groups = F.ceil(F.col("_n") / CHUNK).cast("int")
    dealt = pairs.join(count, "a").select("a", "b", F.pmod(F.xxhash64("b"), groups).cast("int").alias("g"))
    partners = dealt.join(texts, F.col("b") == F.col("cid")).select("a", "g", "b", "text")
    heads = count.select("a", F.explode(F.sequence(F.lit(0), groups - 1)).alias("g")).join(texts, F.col("a") == F.col("cid")).select("a", "g", F.col("a").alias("b"), "text")

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        current, own = None, None
        for batch in batches:
            out: tuple[list, list] = ([], [])
            for a, g, b, text in zip(*(batch.column(c).to_pylist() for c in ("a", "g", "b", "text")), strict=True):
                found = shingle_set(text, known, size)
                if a == b:
                    current, own = (a, g), found
                    continue
                if current != (a, g):
                    raise RuntimeError("a group without its representative")
                shared = len(own) + len(found) - len(np.union1d(own, found))
                if shared and 100 * shared >= percent * (len(own) + len(found) - shared):
                    out[0].append(a)
                    out[1].append(b)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out], ["a", "b"])

    together = heads.unionByName(partners).repartition("a", "g").sortWithinPartitions("a", "g", (F.col("a") != F.col("b")))
    return together.mapInArrow(check, "a long, b long")


def _likely(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """The pairs ``a, b`` that the sequential comparison of their signatures keeps; sizes too unequal are dropped first."""
    rules = least_matches(percent / 100)
    left = classes.select(F.col("cid").alias("a"), F.col("n_shingles").alias("na"), F.col("sig").alias("sa"))
    right = classes.select(F.col("cid").alias("b"), F.col("n_shingles").alias("nb"), F.col("sig").alias("sb"))
    sized = pairs.join(left, "a").join(right, "b").where(100 * F.least("na", "nb") >= percent * F.greatest("na", "nb")).select("a", "b", "sa", "sb")

    def prune(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                keep = survivors(_signatures(batch.column("sa")), _signatures(batch.column("sb")), rules)
                yield batch.select(["a", "b"]).take(pa.array(keep))

    return sized.mapInArrow(prune, "a long, b long")


def _across(buckets: DataFrame, percent: int, size: int, block: int = BLOCK) -> DataFrame:
    """Links ``a, b`` between different components, from rows ``key, band, cid, comp, sig, text`` of buckets that hold several
    components. Rows of the largest component of a bucket are not paired with each other: ``odd`` rows (all others) meet all
    rows, in a grid of blocks. Pairs are pruned and checked inside a block, each in the first band that they share."""
    rules = least_matches(percent / 100)
    per = buckets.groupBy("key", "comp").agg(F.count("*").alias("c"))
    total = per.groupBy("key").agg(F.sum("c").alias("_all"), F.max(F.struct("c", "comp")).alias("_top"))
    shape = total.select("key", F.col("_top.comp").alias("_main"), F.ceil(F.col("_all") / block).cast("int").alias("_na"), F.greatest(F.lit(1), F.ceil((F.col("_all") - F.col("_top.c")) / block)).cast("int").alias("_no"))
    rows = buckets.join(stash(shape, "near-shape"), "key")
    spot = F.xxhash64("cid")
    carried = ("band", "cid", "comp", "sig", "text")
    alls = rows.select("key", F.explode(F.sequence(F.lit(0), F.col("_no") - 1)).alias("ob"), F.pmod(spot, F.col("_na")).cast("int").alias("ab"), F.lit(False).alias("odd"), *carried)
    odds = rows.where("comp <> _main").select("key", F.pmod(spot, F.col("_no")).cast("int").alias("ob"), F.explode(F.sequence(F.lit(0), F.col("_na") - 1)).alias("ab"), F.lit(True).alias("odd"), *carried)

    def compare(group: list, known: WordHashes) -> list[tuple[int, int]]:
        odd, (band, cid, comp) = np.array([x[0] for x in group]), (np.array([x[k] for x in group], np.int64) for k in (1, 2, 3))
        sig = np.frombuffer(b"".join(x[4] for x in group), np.uint32).reshape(len(group), -1)
        sets: dict[int, np.ndarray] = {}

        def own(i: int) -> np.ndarray:
            if i not in sets:
                sets[i] = shingle_set(group[i][5], known, size)
            return sets[i]

        found, rest = [], np.flatnonzero(~odd)
        for i in np.flatnonzero(odd).tolist():
            fits = rest[comp[rest] != comp[i]]
            fits = fits[survivors(np.broadcast_to(sig[i], (len(fits), sig.shape[1])), sig[fits], rules)]
            if len(fits):
                shared = (sig[fits] == sig[i]).reshape(len(fits), BANDS, ROWS).all(axis=2)
                for j in fits[shared.argmax(axis=1) == band[i]].tolist():
                    a, b = own(i), own(j)
                    if 100 * min(len(a), len(b)) >= percent * max(len(a), len(b)):
                        both = len(np.intersect1d(a, b, assume_unique=True))
                        if 100 * both >= percent * (len(a) + len(b) - both):
                            found.append((min(cid[i], cid[j]), max(cid[i], cid[j])))
        return found

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        current, group = None, []

        def out(found: list) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], pa.int64()) for k in (0, 1)], ["a", "b"])

        for batch in batches:
            for key, ob, ab, *row in zip(*(batch.column(c).to_pylist() for c in ("key", "ob", "ab", "odd", *carried)), strict=True):
                if (key, ob, ab) != current:
                    if group:
                        yield out(compare(group, known))
                    current, group = (key, ob, ab), []
                group.append(row)
        if group:
            yield out(compare(group, known))

    return alls.unionByName(odds).repartition("key", "ob", "ab").sortWithinPartitions("key", "ob", "ab").mapInArrow(walk, "a long, b long").distinct()


def near_duplicates(docs: DataFrame, percent: int = PERCENT, size: int = SHINGLE) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept, _row, stays`` for every row of ``docs`` (``doc_id, text``). ``kept`` marks the
    document that gives the component its id, ``stays`` exactly one row of each component (repeated rows included)."""
    docs = settled(docs.select("doc_id", "text"))
    features = stash(document_features(docs, size), "near-features")
    filled = features.where("n_shingles > 0")
    equal = stash(filled.groupBy("h1", "h2").agg(F.min("_row").alias("cid")), "near-equal")  # dealt for the join alone, as below
    member = stash(filled.select("_row", "h1", "h2").join(equal, ["h1", "h2"]).select("_row", "cid"), "near-members")
    heads = equal.select("cid")
    classes = features.join(heads, F.col("_row") == F.col("cid"), "left_semi").select(F.col("_row").alias("cid"), "n_shingles", "bands", "sig")

    keys = classes.select("cid", F.posexplode("bands").alias("band", "key"))
    shared = keys.groupBy("key").agg(F.min("cid").alias("rep"), F.count("*").alias("size")).where("size > 1")
    shared = stash(shared, "near-shared")  # both sides of the join are then dealt for it alone, and a hot key can be split
    hits = stash(keys.join(shared, "key"), "near-hits")
    involved = hits.select("cid").distinct()
    numbered = docs.select("text").withColumn("_row", F.monotonically_increasing_id())
    texts = stash(numbered.join(involved, F.col("_row") == F.col("cid")).select("cid", "text"), "near-texts", "zstd")
    signed = stash(classes.select("cid", "n_shingles", "sig").join(involved, "cid"), "near-signed")

    stars = hits.where("cid <> rep").select(F.col("rep").alias("a"), F.col("cid").alias("b")).distinct()
    links = stash(_checked(_likely(stars, signed, percent), texts, percent, size), "near-links")
    first = components(links, "a", "b").select(F.col("node").alias("cid"), "root")
    named = hits.where("size > 2").join(first, "cid", "left").select("key", "band", "cid", F.coalesce("root", "cid").alias("comp"))
    named = stash(named, "near-named")
    mixed = stash(named.groupBy("key").agg(F.min("comp").alias("_lo"), F.max("comp").alias("_hi")).where("_lo <> _hi").select("key"), "near-mixed")
    open_ = named.join(mixed, "key").join(signed.join(texts, "cid"), "cid").select("key", "band", "cid", "comp", "sig", "text")
    bridges = _across(stash(open_, "near-open", "zstd"), percent, size)
    roots = components(stash(links.unionByName(bridges), "near-all-links"), "a", "b")

    spread = member.join(roots, F.col("cid") == F.col("node"), "left").select("_row", F.coalesce("root", "cid").alias("comp"))
    placed = features.select("_row", "doc_id", "n_shingles").join(spread, "_row", "left").withColumn("comp", F.coalesce("comp", "_row"))
    placed = stash(placed, "near-placed")
    least = placed.groupBy("comp").agg(F.min("doc_id").alias("component_id"), F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "_row")).alias("_one"))
    told = placed.join(least, "comp")
    return told.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)).alias("kept"), "_row", (F.col("_row") == F.col("_one._row")).alias("stays"))


def drop_near_duplicates(docs: DataFrame, percent: int = PERCENT, size: int = SHINGLE) -> DataFrame:
    """``docs``, all its columns, whatever their names, with one row of each component: the one with the smallest id."""
    given, docs = docs.columns, settled(shielded(docs, "doc_id", "text"))
    one = near_duplicates(docs, percent, size).where("stays").select("_row")
    return docs.withColumn("_row", F.monotonically_increasing_id()).join(one, "_row", "left_semi").drop("_row").toDF(*given)


ORACLE = """
WITH w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS (SELECT doc_id, list_distinct(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')] ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) END) AS sh FROM w),
e AS (SELECT doc_id, len(sh) AS n, unnest(sh) AS x FROM s),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS c FROM e a JOIN e b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM i WHERE 100 * c >= 75 * (na + nb - c)),
g AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (WITH RECURSIVE r(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.a, g.b FROM r JOIN g ON g.a = r.b) SELECT a, min(b) AS m FROM r GROUP BY a)
SELECT s.doc_id, len(s.sh)::BIGINT AS n_shingles, r.m AS component_id, s.doc_id = r.m AS kept FROM s JOIN r ON r.a = s.doc_id
"""
