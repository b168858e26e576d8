"""Sharding along a Hilbert curve: several metadata dimensions are quantised, rows sorted by curve index and cut into runs.

Neighbours on the curve are neighbours in every dimension, so each run (and each file of it) covers a small box and filters
on any of the dimensions skip most files. DataFrame functions only.

The walk keeps a state for each cell (the corner where the curve enters it and the axis along which it leaves); a table from
state and corner to step and next state is derived from the Gray code, for any number of dimensions.

Defined cases: null text has size 1 (no bytes plus 1) and the checksum of an empty text; null source or language sorts last;
ties on the curve go by text (hash, checksum, size) and document id; identical rows share the tie and are told apart by position only, so
their slots are interchangeable; fewer rows than shards leave shards empty; an empty table gives an empty result; further
columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twigspark.llm.common import crc32_utf8, running, settled, shielded, slices, stash

SHARDS = 16
#: Bits of each dimension.
BITS = 6


def _turn(x: int, by: int, n: int) -> int:
    """Rotate the low ``n`` bits of ``x`` left by ``by``."""
    by %= n
    return (x << by | x >> (n - by)) & ((1 << n) - 1)


def curve_table(n: int) -> list[int]:
    """Entry ``state << n | corner`` packs ``next state << n | step``; a state is ``entry * n + axis``."""
    gray = [i ^ i >> 1 for i in range(1 << n)]
    rank = {g: i for i, g in enumerate(gray)}
    ones = lambda i: (~i & (i + 1)).bit_length() - 1  # noqa: E731  trailing ones
    enter = [0 if i == 0 else gray[2 * ((i - 1) // 2)] for i in range(1 << n)]
    along = [0 if i == 0 else ones(i - 1) % n if i % 2 == 0 else ones(i) % n for i in range(1 << n)]
    table = []
    for state in range((1 << n) * n):
        entry, axis = divmod(state, n)
        for corner in range(1 << n):
            step = rank[_turn(corner ^ entry, -(axis + 1), n)]
            to_entry = entry ^ _turn(enter[step], axis + 1, n)
            to_axis = (axis + along[step] + 1) % n
            table.append((to_entry * n + to_axis) << n | step)
    return table


def hilbert_index(dims: list[Column], bits: int = BITS) -> Column:
    """Position on the curve of cells given by integer coordinates below ``2**bits``."""
    n = len(dims)
    table = F.array(*[F.lit(x) for x in curve_table(n)])
    point = F.array(*[d.cast("int") for d in dims])

    powers = F.array(*[F.lit(1 << b) for b in range(bits)])

    def descend(acc: Column, level: Column) -> Column:
        one = F.element_at(powers, level + 1)
        corner = sum((((point[i] - point[i] % one) / one).cast("int") % 2 * (1 << i) for i in range(n)), F.lit(0))
        packed = F.get(table, acc["state"] * (1 << n) + corner)
        return F.struct((acc["h"] * (1 << n) + packed % (1 << n)).alias("h"), F.shiftright(packed, n).alias("state"))

    start = F.struct(F.lit(0).cast("long").alias("h"), F.lit(0).alias("state"))
    levels = F.array(*[F.lit(b) for b in reversed(range(bits))])
    return F.aggregate(levels, start, descend, lambda acc: acc["h"])


def hilbert_index_py(point: tuple[int, ...], bits: int = BITS) -> int:
    """The same index of one cell, for tests and driver-side planning."""
    n, h, state = len(point), 0, 0
    table = curve_table(n)
    for b in reversed(range(bits)):
        corner = sum((x >> b & 1) << i for i, x in enumerate(point))
        packed = table[state << n | corner]
        h, state = h << n | packed & ((1 << n) - 1), packed >> n
    return h


def size_class(size: Column, bits: int = BITS) -> Column:
    """Logarithmic classes, four to a doubling, by integer arithmetic."""
    octave = F.length(F.bin(size)) - 1
    quarter = F.floor(size * 4 / F.pow(F.lit(2.0), octave)).cast("long") - 4
    return F.least(F.lit((1 << bits) - 1), octave * 4 + quarter).cast("int")


def rank_class(rows: DataFrame, column: str, bits: int = BITS) -> DataFrame:
    """``_v_<column>, _q_<column>``: each distinct value with its rank among the values, scaled to the dimension. Values are ranked in
    slices, since there may be very many."""
    value = f"_v_{column}"
    order = [F.col(value).asc_nulls_last()]
    ranked = running(slices(rows.select(F.col(column).alias(value)).distinct(), order, "shard-values"), order, {"_rank": F.lit(1).cast("long")})
    count = ranked.agg(F.count("*").alias("_count"))  # one row
    return ranked.join(F.broadcast(count)).select(value, F.floor(F.col("_rank") * (1 << bits) / F.col("_count")).cast("int").alias(f"_q_{column}"))


def assign_shards(docs: DataFrame, shards: int = SHARDS, bits: int = BITS, categories: tuple[str, ...] = ("source", "lang"), carry: tuple[str, ...] = ()) -> DataFrame:
    """``doc_id, size, text_crc32, <categories>, curve, shard, slot`` and the columns ``carry``: position along the curve, cut into ``shards`` runs
    whose counts differ by one at most; ``slot`` numbers the rows of a shard from 0. Rows with equal texts stand side by side, at the
    place of the first of them on the curve (``curve``), so that only a cut that falls into such a group parts it."""
    slim = docs.select(*carry, "doc_id", *categories, (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"), crc32_utf8(F.col("text")).alias("text_crc32"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("_text"))
    slim = stash(slim, "shard-rows")
    placed = slim
    for c in categories:
        placed = placed.join(rank_class(slim, c, bits), F.col(c).eqNullSafe(F.col(f"_v_{c}")), "left").drop(f"_v_{c}")
    dims = [F.col(f"_q_{c}") for c in categories] + [size_class(F.col("size"), bits)]
    curved = stash(placed.withColumn("_own", hilbert_index(dims, bits)).drop(*[f"_q_{c}" for c in categories]), "shard-curve")
    group = ["_text", "text_crc32", "size"]
    # written, so that a hot group can be split where it is joined
    copies = stash(curved.groupBy(*group).agg(F.count("*").alias("_n"), F.min("_own").alias("_least")).where("_n > 1").drop("_n"), "shard-copies")
    gathered = curved.join(copies, group, "left").withColumn("curve", F.coalesce("_least", "_own"))
    order = [F.col("curve"), *map(F.col, group), F.col("_own"), F.col("doc_id").asc_nulls_last(), *[F.col(c).asc_nulls_last() for c in categories]]
    ranked = running(slices(gathered, order, "shard-slices"), order, {"spot": F.lit(1).cast("long")})
    whole = slim.agg(F.count("*").alias("_n"))  # one row
    numbered = ranked.join(F.broadcast(whole)).withColumn("shard", F.expr(f"cast((spot * {shards}) div _n as int)"))
    slot = F.col("spot") - F.expr(f"(shard * _n + {shards - 1}) div {shards}")
    return numbered.select("doc_id", "size", "text_crc32", *categories, "curve", "shard", slot.alias("slot"), *carry)


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, categories: tuple[str, ...] = ("source", "lang")) -> None:
    """Write whole rows of ``docs`` as one folder a shard (``shard=<n>``), in curve order inside each file; a column of ``docs`` named
    ``shard`` is written as ``shard_``."""
    given = ["shard_" if c == "shard" else c for c in docs.columns]
    rows = settled(shielded(docs, "doc_id", "text", *categories)).withColumn("_row", F.monotonically_increasing_id())
    where = assign_shards(rows, shards, categories=categories, carry=("_row",)).select("_row", "shard", "slot")
    placed = rows.join(where, "_row").repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").drop("slot", "_row")
    names = [*rows.columns[:-1], "shard"]
    placed.select(*names).toDF(*given, "shard").write.partitionBy("shard").parquet(path)


def shard_query(docs: DataFrame) -> DataFrame:
    cut = assign_shards(docs)
    return cut.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
