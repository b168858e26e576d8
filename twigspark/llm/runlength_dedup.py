"""Removal of repeated passages: every byte covered by a string of 400 bytes that also starts anywhere else goes.

Distribution. Each window of 400 bytes has an anchor, the place of its smallest 32-byte hash (the leftmost of equal ones).
Equal windows have equal anchors at equal offsets, so windows fall into groups by the hash of their anchor, and no match is
ever between two groups. The windows that share one anchor form a range; its bytes are a *context*. Groups with a single
context hold no match. A context that occurs twice is repeated throughout. What remains, groups of different contexts, goes to
run-length indexes (``run_index``): a partition gathers groups to blocks of bounded size, builds the index of the distinct
contexts, streams the matching statistics and marks windows whose match reaches 400 bytes. Each window lies in one context
only, so overlapping contexts of a text never match themselves.

Hot groups (a passage shared by very many documents) are dealt anew by a finer key before they are indexed: windows in steps
of 16 offsets from the anchor, with the bytes all windows of the step share; and where even that is one large group, window by
window, where equality of the key decides. Nothing is dropped on either way.

Defined cases: null and empty texts have no bytes and nothing removed; texts below 400 bytes are never touched; equal texts of
400 bytes or more are removed whole, all of them; repeated rows are equal texts; a cut may fall inside a character (the digest
is of the bytes; ``remove_repeats`` drops the broken character); an empty table gives an empty result; further columns of the
input are ignored by ``repeated_spans`` and kept by ``remove_repeats``.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.llm.common import settled, shielded, stash
from twigspark.llm.run_index import RunLengthIndex
from twigspark.llm.shingles import mix64

LENGTH = 400
ANCHOR = 32
#: Bytes of contexts that one index takes, about.
INDEX_BYTES = 1 << 20
#: Contexts of one group beyond which it is dealt anew.
HOT = 1500
#: Offsets of a step of the finer key.
STEP = 16

_FACTORS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)


def _hash64(data: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(data, digest_size=8).digest(), "little", signed=True)


def anchors(data: bytes, length: int = LENGTH, anchor: int = ANCHOR) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``first window, anchor position, anchor hash`` for each run of windows of ``data`` with the same anchor."""
    n = len(data)
    if n < length:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64)
    grams = n - anchor + 1
    hashed = np.zeros(grams, np.uint64)
    for k in range(0, anchor, 8):
        hashed += np.ndarray((grams,), "<u8", data, offset=k, strides=(1,)) * np.uint64(_FACTORS[k // 8 % 4])
    hashed = mix64(hashed)
    width = length - anchor + 1
    keys = np.full(-(-grams // width) * width, np.iinfo(np.uint64).max, np.uint64)
    keys[:grams] = hashed & np.uint64(0xFFFFFFFF00000000) | np.arange(grams, dtype=np.uint64)
    blocks = keys.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    windows = n - length + 1
    spot = (np.minimum(behind[:windows], ahead[width - 1 : width - 1 + windows]) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    first = np.concatenate([[0], np.flatnonzero(spot[1:] != spot[:-1]) + 1])
    return first, spot[first], hashed[spot[first]].view(np.int64)


def text_features(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """One row a text: bytes, digest, and its contexts as parallel arrays (group ``f``, content ``c``, first and last window,
    anchor position)."""

    def compute(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("sizes", "digests", "f", "c", "lo", "hi", "m")
        for batch in batches:
            out: dict[str, list] = {k: [] for k in names}
            for text in batch.column("text"):
                data = (text.as_py() or "").encode("utf-8", "surrogatepass")
                lo, m, f = anchors(data, length)
                hi = np.append(lo[1:] - 1, len(data) - length) if len(lo) else lo
                out["sizes"].append(len(data))
                out["digests"].append(hashlib.sha256(data).digest())
                out["f"].append(f)
                out["c"].append([_hash64(data[a : b + length]) for a, b in zip(lo.tolist(), hi.tolist(), strict=True)])
                out["lo"].append(lo.astype(np.int32))
                out["hi"].append(hi.astype(np.int32))
                out["m"].append(m.astype(np.int32))
            long, short = pa.list_(pa.int64()), pa.list_(pa.int32())
            kinds = (pa.int64(), pa.binary(), long, long, short, short, short)
            yield pa.RecordBatch.from_arrays([batch.column("_row"), batch.column("doc_id"), *(pa.array(out[k], t) for k, t in zip(names, kinds, strict=True))], ["_row", "doc_id", "n_bytes", "sha", "f", "c", "lo", "hi", "m"])

    rows = docs.select("doc_id", "text").withColumn("_row", F.monotonically_increasing_id())
    return rows.mapInArrow(compute, "_row long, doc_id long, n_bytes long, sha binary, f array<long>, c array<long>, lo array<int>, hi array<int>, m array<int>")


def _sorted_out(occurrences: DataFrame, hot: int, name: str) -> tuple[DataFrame, DataFrame]:
    """From ``f, c, _row, lo, hi, m, weight``: spans repeated throughout, and the contexts to index (``hot``: those of hot
    groups, to be dealt anew before)."""
    group = occurrences.groupBy("f").agg(F.sum("weight").alias("_w"), (F.min("c") != F.max("c")).alias("mixed")).where("_w > 1").select("f", "mixed")
    group = stash(group, f"{name}-groups")  # both sides of the join are then dealt for it alone, and a hot key can be split
    hits = stash(occurrences.join(group, "f"), f"{name}-hits")
    mixed = hits.where("mixed")
    content = mixed.groupBy("f", "c").agg(F.sum("weight").alias("_n"), F.min(F.struct("_row", "lo", "hi", "m")).alias("one"))
    content = stash(content, f"{name}-content")
    many = content.where("_n > 1").select("f", "c")
    whole = hits.where("not mixed").select("_row", "lo", "hi").unionByName(mixed.join(many, ["f", "c"], "left_semi").select("_row", "lo", "hi"))
    size = stash(content.groupBy("f").agg(F.count("*").alias("_k")), f"{name}-sizes")
    asked = content.join(size, "f").select("f", "one.*", F.least(F.col("_n"), F.lit(2)).cast("int").alias("weight"), (F.col("_k") > hot).alias("hot"))
    return whole, asked


def _with_texts(contexts: DataFrame, texts: DataFrame, name: str, further: DataFrame | None = None) -> DataFrame:
    """``_row, text, asked``: the contexts of each text beside it, as one array (a text has no more of them than bytes), and
    the texts of the rows of ``further``. Written, so that a text travels once for all that is asked of it. By sort-merge at
    every size: what is asked for grows with the documents."""
    asked = contexts.select("_row", F.struct("f", "lo", "hi", "m", "weight", "hot").alias("x"))
    if further is not None:
        asked = asked.unionByName(further.select("_row", F.lit(None).cast(asked.schema["x"].dataType).alias("x")))
    listed = asked.groupBy("_row").agg(F.collect_list("x").alias("asked"))
    return stash(texts.select("_row", "text").join(listed.hint("merge"), "_row"), name, "zstd")


def _asked(texts: DataFrame, hot: bool) -> DataFrame:
    """Of what ``_with_texts`` returns, the contexts of hot groups or the others, and the texts that have some."""
    kept = F.filter("asked", lambda x: x["hot"] == hot)
    return texts.where(F.size(kept) > 0).select("_row", "text", kept.alias("asked"))


def _indexed(texts: DataFrame, length: int, encoder: Callable[[], Callable[[str], bytes]] | None = None, unit: int = 1) -> DataFrame:
    """``_row, lo, hi``: ranges of repeated windows inside the contexts, by run-length indexes of bounded blocks. Positions and lengths
    count symbols of ``unit`` bytes of what the ``encoder`` makes of a text (UTF-8 without one)."""

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder() if encoder else lambda text: text.encode("utf-8", "surrogatepass")
        for batch in batches:
            out: dict[str, list] = {k: [] for k in ("f", "_row", "lo", "data")}
            for row, text, asked in zip(*(batch.column(c).to_pylist() for c in ("_row", "text", "asked")), strict=True):
                data = encode(text)
                for x in asked:
                    out["f"].append(x["f"])
                    out["_row"].append(row)
                    out["lo"].append(x["lo"])
                    out["data"].append(data[x["lo"] * unit : (x["hi"] + length) * unit])
            yield pa.RecordBatch.from_arrays([pa.array(out["f"], pa.int64()), pa.array(out["_row"], pa.int64()), pa.array(out["lo"], pa.int32()), pa.array(out["data"], pa.binary())], list(out))

    def mark(block: list[tuple]) -> list[tuple[int, int, int]]:
        index = RunLengthIndex([x[3] for x in block], length * unit)
        found = []
        for (_, row, lo, _), starts in zip(block, index.repeated_starts(length * unit), strict=True):
            starts = starts[starts % unit == 0] // unit
            if len(starts):
                gaps = np.flatnonzero(np.diff(starts) > 1)
                begins = starts[np.concatenate([[0], gaps + 1])]
                ends = starts[np.concatenate([gaps, [len(starts) - 1]])]
                found += [(row, lo + a, lo + b) for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]
        return found

    def index_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, size, last = [], 0, None

        def out(found: list[tuple]) -> pa.RecordBatch:
            columns = list(zip(*found, strict=True)) or [(), (), ()]
            return pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int32()), pa.array(columns[2], pa.int32())], ["_row", "lo", "hi"])

        for batch in batches:
            for x in zip(*(batch.column(c).to_pylist() for c in ("f", "_row", "lo", "data")), strict=True):
                if x[0] != last and size >= INDEX_BYTES:
                    yield out(mark(block))
                    block, size = [], 0
                last = x[0]
                block.append(x)
                size += len(x[3])
        if block:
            yield out(mark(block))

    pieces = texts.mapInArrow(fetch, "f long, _row long, lo int, data binary")
    return pieces.repartition("f").sortWithinPartitions("f").mapInArrow(index_blocks, "_row long, lo int, hi int")


def _refined(texts: DataFrame, length: int, step: int) -> DataFrame:
    """The windows of the contexts as occurrences with a finer group: old group, step of the offset from the anchor, and the
    bytes that all windows of that step share. With ``step`` 1 those are the window itself."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: dict[str, list] = {k: [] for k in ("f", "c", "_row", "lo", "hi", "m", "weight")}
            for row, text, asked in zip(*(batch.column(c).to_pylist() for c in ("_row", "text", "asked")), strict=True):
                data = text.encode("utf-8", "surrogatepass")
                for x in asked:
                    m = x["m"]
                    for j in range((m - x["hi"]) // step, (m - x["lo"]) // step + 1):
                        lo, hi = max(x["lo"], m - j * step - step + 1), min(x["hi"], m - j * step)
                        core = data[m - j * step : m - j * step - step + 1 + length]
                        out["f"].append(_hash64(b"%d %d " % (x["f"], j) + core))
                        out["c"].append(0 if step == 1 else _hash64(data[lo : hi + length]))
                        for k, v in (("_row", row), ("lo", lo), ("hi", hi), ("m", m), ("weight", x["weight"])):
                            out[k].append(v)
            kinds = (pa.int64(), pa.int64(), pa.int64(), *[pa.int32()] * 4)
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), kinds, strict=True)], list(out))

    return texts.mapInArrow(split, "f long, c long, _row long, lo int, hi int, m int, weight int")


def repeated_spans(docs: DataFrame, length: int = LENGTH, hot: int = HOT) -> tuple[DataFrame, DataFrame, DataFrame]:
    """``features`` (a row for every text), ``ranges`` (``_row, ranges``: sorted ranges of repeated windows, only of texts
    that lose something and are not copied whole) and ``texts`` (those texts among others). Whole copies are told by
    ``copies`` of the features."""
    made = stash(text_features(docs, length), "repeat-features")
    equal = stash(made.groupBy("sha").agg(F.count("*").alias("copies"), F.min("_row").alias("_first")), "repeat-equal")
    features = stash(made.select("_row", "doc_id", "n_bytes", "sha").join(equal, "sha"), "repeat-copies")
    zipped = made.select("_row", F.explode(F.arrays_zip("f", "c", "lo", "hi", "m")).alias("x")).select("x.f", "x.c", "_row", "x.lo", "x.hi", "x.m", F.lit(1).alias("weight"))
    whole, contexts = _sorted_out(zipped, hot, "repeat-0")

    # copies of a text only bear witness; their own bytes go anyway, so their texts are not fetched for the ranges found
    sole = features.where("copies = 1").select("_row")
    touched = whole.select("_row").distinct().join(sole, "_row", "left_semi")
    numbered = docs.select("text").withColumn("_row", F.monotonically_increasing_id())
    texts = asking = _with_texts(contexts, numbered, "repeat-texts-0", touched)

    found = [whole, stash(_indexed(_asked(asking, False), length), "repeat-marks-0")]
    for depth, step in enumerate((STEP, 1), 1):
        crowded = _asked(asking, True)
        if crowded.isEmpty():
            break
        whole, contexts = _sorted_out(_refined(crowded, length, step), hot if step > 1 else 0, f"repeat-{depth}")
        found.append(whole)
        if step > 1:
            asking = _with_texts(contexts, crowded, f"repeat-texts-{depth}")
            found.append(stash(_indexed(_asked(asking, False), length), f"repeat-marks-{depth}"))
    marked = found[0]
    for x in found[1:]:
        marked = marked.unionByName(x)
    ranges = marked.join(sole, "_row").groupBy("_row").agg(F.sort_array(F.collect_list(F.struct("lo", "hi"))).alias("ranges"))

    return features, ranges, texts


def merged(ranges: list[dict], length: int = LENGTH) -> list[tuple[int, int]]:
    """Disjoint byte ranges, in order, covered by windows of the sorted ranges; touching ones are joined."""
    out: list[list[int]] = []
    for x in ranges:
        a, b = x["lo"], x["hi"] + length
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def without(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    kept, at = [], 0
    for a, b in spans:
        kept.append(data[at:a])
        at = b
    return b"".join([*kept, data[at:]])


def removal_report(docs: DataFrame, length: int = LENGTH, hot: int = HOT) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` for every row of ``docs`` (``doc_id, text``)."""
    features, ranges, texts = repeated_spans(settled(docs.select("doc_id", "text")), length, hot)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, removed, spans, digests = [], [], [], []
            for row, text, found in zip(*(batch.column(c).to_pylist() for c in ("_row", "text", "ranges")), strict=True):
                data = text.encode("utf-8", "surrogatepass")
                own = merged(found, length)
                rows.append(row)
                removed.append(sum(b - a for a, b in own))
                spans.append(len(own))
                digests.append(hashlib.sha256(without(data, own)).hexdigest())
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(digests, pa.string())], ["_row", "removed", "spans", "digest"])

    done = texts.select("_row", "text").join(ranges, "_row").select("_row", "text", "ranges").mapInArrow(cut, "_row long, removed long, spans long, digest string")
    gone = (F.col("copies") > 1) & (F.col("n_bytes") >= length)
    joined = features.join(done, "_row", "left")
    return joined.select(
        "doc_id",
        "n_bytes",
        F.when(gone, F.col("n_bytes")).otherwise(F.coalesce("removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(gone, 1).otherwise(F.coalesce("spans", F.lit(0))).cast("long").alias("n_spans"),
        F.when(gone, F.sha2(F.lit("").cast("binary"), 256)).otherwise(F.coalesce("digest", F.lower(F.hex("sha")))).alias("kept_sha256"),
    )


def remove_repeats(docs: DataFrame, length: int = LENGTH, hot: int = HOT) -> DataFrame:
    """``docs`` with all its columns, whatever their names, and the repeated bytes taken out of ``text`` (characters cut in two go whole);
    ``n_chars`` follows where it exists."""
    given, docs = docs.columns, settled(shielded(docs, "doc_id", "text", "n_chars"))
    features, ranges, _ = repeated_spans(docs, length, hot)
    gone = features.where((F.col("copies") > 1) & (F.col("n_bytes") >= length)).select("_row", F.array(F.struct(F.lit(0).cast("int").alias("lo"), (F.col("n_bytes") - length).cast("int").alias("hi"))).alias("ranges"))
    cuts = stash(ranges.unionByName(gone), "repeat-cuts").withColumnRenamed("_row", "_cut_row")

    names = docs.columns

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text").to_pylist()
            for i, found in enumerate(batch.column("ranges").to_pylist()):
                if found:
                    texts[i] = without(texts[i].encode("utf-8", "surrogatepass"), merged(found, length)).decode("utf-8", "ignore")
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if c == "text" else batch.column(c) for c in names], names)

    rows = docs.withColumn("_cut_at", F.monotonically_increasing_id()).join(cuts, F.col("_cut_at") == F.col("_cut_row"), "left")
    both = rows.select(*docs.columns, "ranges").mapInArrow(cut, docs.schema)
    return (both.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else both).toDF(*given)
