"""Packing token sequences by deficit round-robin over source queues.

Every round a source earns its target share of a window in tokens; whole tokens are served in source order, the fraction stays
as its deficit for the next round. Served tokens fill windows of fixed size without a gap, so each window holds the sources in
the target proportions (to within a token for each source), and only the last one is padded.

Because deficits are plain arithmetic, the place of any token follows from its position in its source's queue: what a source
has been served after w rounds is floor(w * window * share). So queues need no central loop: a partition counts its own tokens
for each source, and a table of totals by partition and source gives the queue positions across partitions (and with them the
deficits carried over). The servings are a table too, a row for each source and round in which it is served; a running sum in
order of round and source tells where in the packed stream each begins. Documents are cut at blocks of servings of their source
and meet the block there. Nothing is held for all sources or all rounds at once, so any number of sources is dealt alike.

Defined cases: null and empty texts are the single end token; a null source is a queue of its own; repeated rows are packed
each; texts may be longer than a window (pieces are cut freely at the ends of a serving or a window); an empty table gives an
empty result; further columns of the input are ignored.
"""

from __future__ import annotations

import json
import re
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twigspark.llm.common import running, slices, stash

WINDOW = 4096
END_ID = 2
#: Servings of a source that are placed together.
BLOCK = 64
#: Blocks that one row of work is spread to at most.
SPREAD = 64
#: Bytes of texts that are tokenized together, about; one text is never parted.
TOGETHER = 16 << 20
#: Bytes of pieces that are merged side by side, in classes; longer ones go to the tokenizer one by one.
WIDTHS = (4, 8, 12, 16, 24, 32)

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, queue long"


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from twigspark import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: The tokenizer's letter, digit and white-space classes among the first 256 code points, and its pieces.
_LETTER, _DIGIT, _SPACE = "a-zªµºÀ-ÖØ-öø-ÿ", "0-9²³¹¼½¾", "\t-\r \x85\xa0"
_PIECE = re.compile(rf"\n|'s|'t|'re|'ve|'m|'ll|'d|[{_LETTER}]+|[{_DIGIT}]|[^{_SPACE}{_LETTER}{_DIGIT}]+")
# Byte-level alphabet: printable bytes stand for themselves, the others for the code points from 256 on, in order.
_SEEN = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
_ALPHABET = {b: b if b in _SEEN else 256 + n for n, b in enumerate(_SEEN + [b for b in range(256) if b not in _SEEN], -len(_SEEN))}
_NARROW = re.compile(r"[\x00-\xff]*")


def _glued(values: pa.BinaryArray, codes: np.ndarray, counts: np.ndarray) -> pa.BinaryArray:
    """For each count, the values of that many of the next codes, put together."""
    if not len(codes):
        return pa.array([b""] * len(counts), pa.binary())
    taken = values.take(pa.array(codes))
    ends = np.frombuffer(taken.buffers()[1], "<i4", len(taken) + 1)[np.concatenate([[0], np.cumsum(counts)])]
    return pa.Array.from_buffers(pa.binary(), len(counts), [None, pa.py_buffer(ends), taken.buffers()[2]])


class Merges:
    """The merges of a byte-level byte-pair model, applied to many pieces at once: in every step each piece merges its pair of
    lowest rank, the leftmost of equal ones, as the model does piece by piece."""

    NONE = np.int32(2**31 - 1)

    def __init__(self, model: dict):
        vocab, suffix = model["vocab"], model.get("end_of_word_suffix") or ""
        self.stop = max(vocab.values()) + 1  # stands where no token is
        self.single = np.array([[vocab[chr(_ALPHABET[b]) + end] for b in range(256)] for end in ("", suffix)], np.int32)
        pairs = [tuple(x.split(" ")) if isinstance(x, str) else tuple(x) for x in model["merges"]]
        keys = np.array([vocab[a] * (self.stop + 1) + vocab[b] for a, b in pairs], np.int64)
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int32)
        self.order = np.argsort(keys).astype(np.int32)
        self.keys = np.append(keys[self.order], np.iinfo(np.int64).max)
        if not len(pairs) or (np.diff(self.keys) == 0).any() or len(pairs) >= 1 << 25:
            raise ValueError("merges that can't be ranked")

    @classmethod
    def of(cls, written: str) -> Merges | None:
        """From a tokenizer's JSON; None for a model that splits otherwise."""
        model = json.loads(written)["model"]
        if model.get("type") != "BPE" or any(model.get(k) for k in ("dropout", "continuing_subword_prefix", "byte_fallback", "ignore_merges")):
            return None
        try:
            return cls(model)
        except (KeyError, ValueError):
            return None

    def _ranked(self, left: np.ndarray, right: np.ndarray, at: np.ndarray | int) -> np.ndarray:
        """Rank and place of pairs in one number."""
        asked = left.astype(np.int64) * (self.stop + 1) + right
        i = np.searchsorted(self.keys, asked)
        found = self.keys[i] == asked
        out = np.full(len(asked), self.NONE, np.int32)
        out[found] = self.order[i[found]] << 6
        return np.where(found, out | at, out)

    def apply(self, data: np.ndarray, starts: np.ndarray, sizes: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Tokens of all pieces (``sizes`` of at most ``width`` bytes of ``data`` from ``starts`` on), and how many each has."""
        n = len(starts)
        # by place and piece; the last row stands before the first place and behind the last one
        tokens = np.full((width + 1, n), self.stop, np.int32)
        pairs = np.full((width + 1, n), self.NONE, np.int32)
        behind, ahead = (np.repeat(np.arange(k, width + 1 + k, dtype=np.int8)[:, None], n, axis=1) for k in (1, -1))
        for j in range(width):
            live = np.flatnonzero(sizes > j)
            tokens[j, live] = self.single[(sizes[live] == j + 1).astype(np.int8), data[starts[live] + j]]
        behind[sizes - 1, np.arange(n)] = width
        for j in range(width - 1):
            live = np.flatnonzero(sizes > j + 1)
            pairs[j, live] = self._ranked(tokens[j, live], tokens[j + 1, live], j)
        live = np.arange(n)
        while True:
            best = pairs[:, live].min(axis=0) if len(live) < n else pairs.min(axis=0)
            more = best != self.NONE
            live, best = live[more], best[more]
            if not len(live):
                break
            at, new = best & 63, self.made[best >> 6]
            gone = behind[at, live]
            after = behind[gone, live]
            before = ahead[at, live]
            tokens[at, live] = new
            tokens[gone, live] = self.stop
            pairs[gone, live] = self.NONE
            behind[at, live] = after
            ahead[after, live] = at
            pairs[at, live] = self._ranked(new, tokens[after, live], at)
            pairs[before, live] = self._ranked(tokens[before, live], new, before)
        kept = tokens[:width].T
        there = kept != self.stop
        return kept[there], there.sum(axis=1)


class ChunkIds:
    """Token ids (as bytes) of texts, each distinct chunk between white space and each distinct piece of them tokenized once. The
    tokenizer drops white space and never joins across it, so chunks can be encoded one by one; in chunks of the first 256 code
    points (lower-casing maps them one to one, and none combines) so can its pieces, which repeat far more often and are merged
    many at a time. Everything else goes to the tokenizer whole."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.kind = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        self.code = "H" if self.kind.itemsize == 2 else "I"
        written = self.tokenizer.to_str()
        self.by_piece = '"Split"' in written and all(self._whole(x) == b"".join(map(self._piece, _PIECE.findall(x.lower()))) for x in ("It's", "a1b2,;x", "don't...", "Ünïcode²"))
        self.merges = Merges.of(written) if self.by_piece else None

    def _whole(self, chunk: str) -> bytes:
        return np.array(self.tokenizer.encode(chunk, add_special_tokens=False).ids, self.kind).tobytes()

    def _piece(self, piece: str) -> bytes:
        written = piece.encode().decode("latin-1").translate(_ALPHABET)
        return array(self.code, [x.id for x in self.tokenizer.model.tokenize(written)]).tobytes()

    def of_pieces(self, pieces: pa.StringArray) -> pa.BinaryArray:
        """The ids of each piece (not empty)."""
        ends = np.frombuffer(pieces.buffers()[1], "<i4", len(pieces) + 1, 4 * pieces.offset)
        data, sizes = np.frombuffer(pieces.buffers()[2], np.uint8), np.diff(ends)
        found, rows, low = [], [], 0
        for width in WIDTHS if self.merges else ():
            own = np.flatnonzero((sizes > low) & (sizes <= width))
            tokens, counts = self.merges.apply(data, ends[own], sizes[own], width)
            spots = np.concatenate([[0], np.cumsum(counts)]).astype("<i4") * self.kind.itemsize
            found.append(pa.Array.from_buffers(pa.binary(), len(own), [None, pa.py_buffer(spots.astype("<i4")), pa.py_buffer(tokens.astype(self.kind))]))
            rows.append(own)
            low = width
        own = np.flatnonzero(sizes > low)
        found.append(pa.array(map(self._piece, pieces.take(pa.array(own)).to_pylist()), pa.binary()))
        rows.append(own)
        return pa.concat_arrays(found).take(pa.array(np.argsort(np.concatenate(rows))))

    def of_chunks(self, chunks: pa.Array) -> pa.BinaryArray:
        """The ids of each chunk, which holds no ASCII white space."""
        listed = chunks.to_pylist()
        narrow = np.array([self.by_piece and "<|" not in x and (x.isascii() or _NARROW.fullmatch(x) is not None) for x in listed], bool)
        found, rows = [], [np.flatnonzero(narrow), np.flatnonzero(~narrow)]
        if len(rows[0]):
            coded = pa.array(_PIECE.findall("\n".join([listed[i] for i in rows[0]]).lower() + "\n"), pa.string()).dictionary_encode()
            codes = coded.indices.to_numpy()
            parts = codes == codes[-1]  # between chunks
            found.append(_glued(self.of_pieces(coded.dictionary), codes[~parts], np.diff(np.flatnonzero(parts), prepend=-1) - 1))
        found.append(pa.array([self._whole(listed[i]) for i in rows[1]], pa.binary()))
        return pa.concat_arrays(found).take(pa.array(np.argsort(np.concatenate(rows))))

    def encode(self, texts: pa.Array, end: bytes = b"") -> pa.BinaryArray:
        """The ids of each text (null: none) and the ``end``."""
        split = pc.ascii_split_whitespace(texts.fill_null(""))
        coded, counts = split.flatten().dictionary_encode(), pc.list_value_length(split).to_numpy()
        codes = np.full(len(coded) + len(texts), len(coded.dictionary), np.int32)
        codes[np.arange(len(coded)) + np.repeat(np.arange(len(texts)), counts)] = coded.indices.to_numpy()
        return _glued(pa.concat_arrays([self.of_chunks(coded.dictionary), pa.array([end], pa.binary())]), codes, counts + 1)


@lru_cache(maxsize=2)
def chunk_ids(path: str) -> ChunkIds:
    """Read once a worker."""
    return ChunkIds(path)


def _portions(batch: pa.RecordBatch, column: str) -> Iterator[pa.RecordBatch]:
    """The rows of a batch, in slices of about ``TOGETHER`` bytes of the column."""
    sizes = pc.binary_length(batch.column(column)).fill_null(0).to_numpy()
    portion = np.cumsum(sizes, dtype=np.int64) // TOGETHER
    cuts = [0, *(np.flatnonzero(np.diff(portion)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:], strict=False):
        yield batch.slice(a, b - a)


def tokenized(docs: DataFrame, path: str, end_id: int = END_ID) -> DataFrame:
    """``doc_id, source, tokens, part, before, ids``: the ids of each text with the end id, and how many tokens of its source
    came before it in its partition."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = chunk_ids(path)
        end, wide = np.array([end_id], known.kind).tobytes(), known.kind.itemsize
        part, seen = TaskContext.get().partitionId(), {}
        for batch in (x for whole in batches for x in _portions(whole, "text")):
            ids = known.encode(batch.column("text"), end)
            tokens, before = (pc.binary_length(ids).to_numpy() // wide).astype(np.int64), []
            for source, n in zip(batch.column("source").to_pylist(), tokens.tolist(), strict=True):
                before.append(seen.get(source, 0))
                seen[source] = before[-1] + n
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("source"), pa.array(tokens), pa.array([part] * batch.num_rows, pa.int32()), pa.array(before, pa.int64()), ids], ["doc_id", "source", "tokens", "part", "before", "ids"])

    return docs.select("doc_id", "source", "text").mapInArrow(encode, "doc_id long, source string, tokens long, part int, before long, ids binary")


class Servings:
    """The servings of one queue of ``total`` tokens whose share of a window is ``weight / whole``, numbered from 0 without the
    rounds in which it is served nothing."""

    def __init__(self, total: int, weight: int, whole: int, window: int = WINDOW):
        self.total, self.whole, self.earned = total, whole, window * weight
        self.each = self.earned >= whole  # a token a round at least: no round is left out
        self.count = self.round_of(total - 1) + 1 if self.each else total

    def served(self, rounds: int) -> int:
        return min(self.total, rounds * self.earned // self.whole)

    def round_of(self, token: int) -> int:
        """The round that serves a token of the queue."""
        return ((token + 1) * self.whole - 1) // self.earned

    def number(self, token: int) -> int:
        """The serving in which a token is."""
        return self.round_of(token) if self.each else token

    def round(self, number: int) -> int:
        return number if self.each else self.round_of(number)

    def first(self, number: int) -> int:
        """The first token of a serving; the total from the last one on."""
        return self.served(number) if self.each else min(self.total, number)


def _queues(counts: DataFrame, weights: dict[str | None, int] | None) -> DataFrame:
    """``source, total, weight, queue``: the sources numbered in order, null last."""
    totals = counts.groupBy("source").agg(F.sum("n").alias("total"))
    if weights is None:
        totals = totals.withColumn("weight", F.col("total"))
    else:
        if any(w < 1 for w in weights.values()):
            raise ValueError("weights are whole numbers from 1 on")
        named = counts.sparkSession.createDataFrame([*weights.items()] or [(None, 1)], "_named string, weight long")  # as long as the parameter
        totals = totals.join(F.broadcast(named), F.col("source").eqNullSafe(F.col("_named")), "left").select("source", "total", F.coalesce("weight", F.lit(1)).cast("long").alias("weight"))
    order = [F.col("source").isNull(), F.col("source")]
    return stash(running(slices(totals, order, "pack-sources"), order, {"queue": F.lit(1).cast("long")}), "pack-queues")


def _blocks(queues: DataFrame, whole: int, window: int) -> DataFrame:
    """``queue, block, places``: where in the packed stream each serving of a block of a queue begins."""

    def chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for queue, total, weight in zip(*(batch.column(c).to_pylist() for c in ("queue", "total", "weight")), strict=True):
                n = -(-Servings(total, weight, whole, window).count // (BLOCK * SPREAD))
                for at in range(0, n, 10000):
                    k = min(10000, n - at)
                    yield pa.RecordBatch.from_arrays([pa.array([queue] * k, pa.int64()), pa.array([total] * k, pa.int64()), pa.array([weight] * k, pa.int64()), pa.array(range(at, at + k), pa.int64())], ["queue", "total", "weight", "chunk"])

    def serve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for queue, total, weight, chunk in zip(*(batch.column(c).to_pylist() for c in ("queue", "total", "weight", "chunk")), strict=True):
                own = Servings(total, weight, whole, window)
                numbers = range(chunk * BLOCK * SPREAD, min(own.count, (chunk + 1) * BLOCK * SPREAD))
                firsts = [own.first(i) for i in [*numbers, numbers.stop]]
                yield pa.RecordBatch.from_arrays([pa.array([own.round(i) for i in numbers], pa.int64()), pa.array([queue] * len(numbers), pa.int64()), pa.array(numbers, pa.int64()), pa.array(np.diff(firsts), pa.int64())], ["round", "queue", "number", "n"])

    spread = queues.select("queue", "total", "weight").mapInArrow(chunks, "queue long, total long, weight long, chunk long").repartition("queue", "chunk")
    servings = spread.mapInArrow(serve, "round long, queue long, number long, n long")
    order = [F.col("round"), F.col("queue")]
    placed = running(slices(servings, order, "pack-servings"), order, {"place": F.col("n")})
    block = F.floor(F.col("number") / BLOCK).cast("long").alias("block")
    by = placed.groupBy("queue", block).agg(F.sort_array(F.collect_list(F.struct("number", "place"))).alias("x"))
    return by.select("queue", "block", F.col("x.place").alias("places"))


def pack(docs: DataFrame, path: str | None = None, window: int = WINDOW, end_id: int = END_ID, weights: dict[str | None, int] | None = None) -> DataFrame:
    """One row for each piece (``PIECES``): a document's ids ``start .. start + length`` stand in sequence ``sequence_id`` from
    ``offset`` on. ``weights`` (whole numbers; 1 for sources not named) are the target proportions of a window; without them targets
    are the sources' own shares of the tokens, so that all queues end together. When a queue runs dry, the others go on in their
    proportions to each other; nothing is left out."""
    path = path or tokenizer_path()
    encoded = stash(tokenized(docs, path, end_id), "pack-ids", "zstd")
    counts = stash(encoded.groupBy("source", "part").agg(F.sum("tokens").alias("n")), "pack-counts")
    queues = _queues(counts, weights)
    whole = queues.agg(F.sum("weight")).first()[0] or 1
    upto = Window.partitionBy("source").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.select("source", "part", F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("base"))
    named = F.col("source").eqNullSafe(F.col("_source"))
    base = stash(before.withColumnRenamed("source", "_source").join(queues, named).select("_source", F.col("part").alias("_part"), "base", "queue", "total", "weight"), "pack-base")
    kind = chunk_ids(path).kind

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wide = kind.itemsize
        for batch in batches:
            out: list[list] = [[] for _ in range(9)]
            for doc, queue, total, weight, tokens, first, ids in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "queue", "total", "weight", "tokens", "first", "ids")), strict=True):
                own, at = Servings(total, weight, whole, window), first
                while at < first + tokens:
                    block = own.number(at) // BLOCK
                    stop = min(first + tokens, own.first((block + 1) * BLOCK))
                    for column, value in zip(out, (doc, queue, total, weight, tokens, block, at, at - first, ids[wide * (at - first) : wide * (stop - first)]), strict=True):
                        column.append(value)
                    at = stop
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out[:8]] + [pa.array(out[8], pa.binary())], ["doc_id", "queue", "total", "weight", "tokens", "block", "first", "start", "ids"])

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in range(8)]
            for doc, queue, total, weight, tokens, block, first, start, data, places in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "queue", "total", "weight", "tokens", "block", "first", "start", "ids", "places")), strict=True):
                ids = np.frombuffer(data, kind).astype("<u4").tobytes()
                own, at, end = Servings(total, weight, whole, window), first, first + len(data) // kind.itemsize
                number = own.number(at)
                low = own.first(number)
                while at < end:
                    high = own.first(number + 1)
                    stop, spot = min(end, high), places[number - block * BLOCK] + at - low
                    while at < stop:
                        n = min(stop - at, window - spot % window)
                        crc = zlib.crc32(ids[4 * (at - first) : 4 * (at - first + n)])
                        for column, value in zip(out, (doc, start + at - first, n, crc, tokens, spot // window, spot % window, queue), strict=True):
                            column.append(value)
                        at, spot = at + n, spot + n
                    number, low = number + 1, high
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out], [x.split()[0] for x in PIECES.split(", ")])

    rows = encoded.join(base, F.col("source").eqNullSafe(F.col("_source")) & (F.col("part") == F.col("_part")))
    segments = rows.select("doc_id", "queue", "total", "weight", "tokens", (F.col("base") + F.col("before")).alias("first"), "ids").mapInArrow(cut, "doc_id long, queue long, total long, weight long, tokens long, block long, first long, start long, ids binary")
    return segments.join(_blocks(queues, whole, window), ["queue", "block"]).mapInArrow(place, PIECES)
