"""Removal of passages of more than 50 words that stand elsewhere too: every word covered by a run of 51 words that also starts
anywhere else goes, with the white space between such words.

Words stand between ASCII white space and are compared as written; which white space lies between them does not matter. A
passage of more than 50 words holds a run of 51 whatever its bytes, so none is too short to be seen.

Distribution as in ``runlength_dedup``, in words: each run of 51 words has an anchor, the place of its smallest hash of 16 words
(the leftmost of equal ones). Equal runs have equal anchors at equal offsets. Runs that share an anchor form a range; groups of
ranges with one content are decided by their digest. Ranges of groups with several contents go to the run-length indexes, a word
as a symbol of eight bytes of its hash; those of hot groups (more contents than an index should take) are decided run by run, by
the hash of anchor, offset and run.

Defined cases: null and empty texts, and texts of fewer than 51 words, never change; equal texts of 51 words or more lose all
their words; repeated rows are equal texts; runs may overlap others of the same text; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twigspark.llm.common import settled, shielded, stash
from twigspark.llm.runlength_dedup import HOT, _asked, _indexed, _sorted_out, _with_texts, without
from twigspark.llm.shingles import WordHashes, mix64

WORDS = 51
ANCHOR = 16

_WORD = re.compile(rb"[^\x20\x09-\x0D]+")
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _data(text: str | None) -> bytes:
    return (text or "").encode("utf-8", "surrogatepass")


def _runs(hashed: np.ndarray, sizes: tuple[int, ...]) -> list[np.ndarray]:
    """For each size the hashes of all runs of so many words, put together from runs of powers of two."""
    power, k, out = hashed, 1, [None] * len(sizes)
    ends = [0] * len(sizes)
    while k <= max(sizes):
        for i, size in enumerate(sizes):
            if size & k:
                n = len(hashed) - ends[i] - k + 1
                part = power[ends[i] : ends[i] + n]
                out[i] = part if out[i] is None else mix64(out[i][:n] * _A + part * _B + np.uint64(k))
                ends[i] += k
        power = mix64(power[:-k] * _B + power[k:] * _A)
        k *= 2
    return out


def contexts(data: bytes, known: WordHashes, words: int = WORDS, anchor: int = ANCHOR) -> tuple[np.ndarray, ...] | None:
    """``run hashes``, and for each range of runs with one anchor ``first run, last run, anchor, anchor hash, digest``; None for
    fewer words than a run has."""
    split = data.split()
    if len(split) < words:
        return None
    # one by one, as the memory may start afresh in between
    hashed = mix64(np.fromiter(map(known.__getitem__, split), np.uint64, len(split)))
    runs, grams = _runs(hashed, (words, anchor))
    width = words - anchor + 1
    keys = np.full(-(-len(grams) // width) * width, np.iinfo(np.uint64).max, np.uint64)
    keys[: len(grams)] = grams & np.uint64(0xFFFFFFFF00000000) | np.arange(len(grams), dtype=np.uint64)
    blocks = keys.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    n = len(runs)
    spot = (np.minimum(behind[:n], ahead[width - 1 : width - 1 + n]) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    lo = np.concatenate([[0], np.flatnonzero(spot[1:] != spot[:-1]) + 1])
    hi = np.append(lo[1:] - 1, n - 1)
    placed = mix64(runs + (spot - np.arange(n)).astype(np.uint64) * _A)  # a run at its offset from the anchor
    return placed, lo, hi, spot[lo], grams[spot[lo]], mix64(np.add.reduceat(placed, lo) + (hi - lo).astype(np.uint64))


def _occurrences(docs: DataFrame, words: int) -> DataFrame:
    """One row for each text of 51 words or more: its contexts as parallel arrays (group ``f``, content ``c``, first and last
    run, anchor)."""

    def compute(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        for batch in batches:
            out: dict[str, list] = {k: [] for k in ("_row", "f", "c", "lo", "hi", "m")}
            for row, text in zip(batch.column("_row").to_pylist(), batch.column("text"), strict=True):
                found = contexts(_data(text.as_py()), known, words)
                if found is not None:
                    _, lo, hi, m, f, c = found
                    for k, v in (("_row", row), ("f", f.view(np.int64)), ("c", c.view(np.int64)), ("lo", lo.astype(np.int32)), ("hi", hi.astype(np.int32)), ("m", m.astype(np.int32))):
                        out[k].append(v)
            long, short = pa.list_(pa.int64()), pa.list_(pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), (pa.int64(), long, long, short, short, short), strict=True)], list(out))

    return docs.mapInArrow(compute, "_row long, f array<long>, c array<long>, lo array<int>, hi array<int>, m array<int>")


def _single_runs(texts: DataFrame, words: int) -> DataFrame:
    """The runs of the contexts asked for, as occurrences of their own."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        for batch in batches:
            out: dict[str, list] = {k: [np.empty(0, np.int64)] for k in ("f", "_row", "lo", "weight")}
            for row, text, asked in zip(*(batch.column(c).to_pylist() for c in ("_row", "text", "asked")), strict=True):
                placed = contexts(_data(text), known, words)[0]
                for x in asked:
                    n = x["hi"] - x["lo"] + 1
                    out["f"].append(mix64(placed[x["lo"] : x["hi"] + 1] * _B + np.int64(x["f"]).view(np.uint64)).view(np.int64))
                    out["_row"].append(np.full(n, row))
                    out["lo"].append(np.arange(x["lo"], x["hi"] + 1))
                    out["weight"].append(np.full(n, x["weight"]))
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(v), t) for v, t in zip(out.values(), kinds, strict=True)], list(out))

    runs = texts.mapInArrow(split, "f long, _row long, lo int, weight int")
    return runs.select("f", F.lit(0).cast("long").alias("c"), "_row", "lo", F.col("lo").alias("hi"), F.lit(0).alias("m"), "weight")


def word_symbols() -> Callable[[str], bytes]:
    """Texts as eight bytes a word, none of them the separator of an index."""
    known = WordHashes()

    def encode(text: str) -> bytes:
        split = _data(text).split()
        hashed = np.fromiter(map(known.__getitem__, split), np.uint64, len(split))
        return (mix64(hashed) & np.uint64(0x7F7F7F7F7F7F7F7F)).astype("<u8").tobytes()

    return encode


def repeated_runs(docs: DataFrame, words: int = WORDS, hot: int = HOT) -> DataFrame:
    """``_row, ranges``: the sorted ranges of first words of repeated runs of each text that has some (``docs`` has ``_row``,
    ``text``)."""
    made = stash(_occurrences(docs, words), "passage-contexts")
    zipped = made.select("_row", F.explode(F.arrays_zip("f", "c", "lo", "hi", "m")).alias("x")).select("x.f", "x.c", "_row", "x.lo", "x.hi", "x.m", F.lit(1).alias("weight"))
    whole, asked = _sorted_out(zipped, hot, "passage-0")
    texts = _with_texts(asked, docs, "passage-texts")
    found = whole.unionByName(stash(_indexed(_asked(texts, False), words, word_symbols, 8), "passage-marks"))
    crowded = _asked(texts, True)
    if not crowded.isEmpty():
        runs = stash(_single_runs(crowded, words), "passage-runs")
        found = found.unionByName(_sorted_out(runs, 0, "passage-1")[0])
    return found.groupBy("_row").agg(F.sort_array(F.collect_list(F.struct("lo", "hi"))).alias("ranges"))


def spans(data: bytes, ranges: list[dict], words: int = WORDS) -> list[tuple[int, int]]:
    """Disjoint byte ranges, in order: from the first to the last of the words covered by runs that begin in the ranges."""
    at = [m.span() for m in _WORD.finditer(data)]
    out: list[list[int]] = []
    for x in ranges:
        a, b = x["lo"], x["hi"] + words
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(at[a][0], at[b - 1][1]) for a, b in out]


def remove_passages(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """``docs`` with all its columns, whatever their names, and the repeated runs of ``words`` words taken out of ``text``; ``n_chars``
    follows where it exists."""
    given, docs = docs.columns, settled(shielded(docs, "text", "n_chars"))
    ranges = repeated_runs(docs.select("text").withColumn("_row", F.monotonically_increasing_id()), words)
    cuts = stash(ranges, "passage-cuts").withColumnRenamed("_row", "_cut_row")
    names = docs.columns

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text").to_pylist()
            for i, found in enumerate(batch.column("ranges").to_pylist()):
                if found:
                    data = _data(texts[i])
                    texts[i] = without(data, spans(data, found, words)).decode("utf-8", "surrogatepass")
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if c == "text" else batch.column(c) for c in names], names)

    rows = docs.withColumn("_cut_at", F.monotonically_increasing_id()).join(cuts, F.col("_cut_at") == F.col("_cut_row"), "left")
    both = rows.select(*docs.columns, "ranges").mapInArrow(cut, docs.schema)
    return (both.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else both).toDF(*given)
