"""Language identification by a linear-chain conditional random field over the words of a text.

Emissions are sums of weights of a word's features (prefixes, suffixes, character bigrams and trigrams, hashed to a fixed
table, and one lexicon flag for each language); transitions are learned. Forward-backward gives the posterior of each word's
language, so texts that switch languages get word labels; a document's language is the one with the largest mean posterior.

Training happens on the driver, on a sample of bounded size a language: of every language that occurs at most ``PER_LANGUAGE``
documents, ``SPAN`` characters of each, cut to chunks of words; chunks of different languages are chained so that switches are seen. Prediction reads whole
texts: chains of many documents advance together, position by position.

Defined cases: null texts and texts without a letter are ``und`` with score 0; words without letters are skipped; if no row
may be learned from, everything is ``und``; repeated rows are predicted alike; an empty table gives an empty result; language,
source and id never enter a prediction; further columns of the input are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from twigspark.llm.common import shielded

PER_LANGUAGE = 200
SPAN = 3000
TABLE = 1 << 14
CHAIN = 32
CHAINS = 1600
STEPS = 60
SEED = 7
UNKNOWN = "und"
#: Distinct words whose emissions a worker remembers; beyond it, the memory starts afresh.
REMEMBERED = 400_000
#: Positions of a block of a chain.
STRIDE = 48
#: Numbers in the transfer matrices that are held at once, about; a single document may need more.
MATRICES = 1 << 25


def fold(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo 3: documents with 1 are held out."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 3


def core(word: str) -> str:
    """The letters of a word, lower-cased; empty if it has none."""
    return word.lower() if word.isalpha() else "".join(c for c in word if c.isalpha()).lower()


def features(letters: str) -> list[int]:
    """Hashed affixes and n-grams of a word's letters."""
    framed = f"^{letters}$"
    found = [f"p{letters[:k]}" for k in (1, 2, 3)] + [f"s{letters[-k:]}" for k in (1, 2, 3, 4)]
    found += [framed[i : i + 2] for i in range(len(framed) - 1)] + [framed[i : i + 3] for i in range(len(framed) - 2)]
    return [zlib.crc32(x.encode("utf-8", "surrogatepass")) % TABLE for x in set(found)]


class Tagger:
    """Weights of a trained field: ``emit`` (features by languages), ``move`` (languages by languages), ``begin``."""

    def __init__(self, languages: list[str], lexicon: dict[str, int], emit: np.ndarray, move: np.ndarray, begin: np.ndarray):
        self.languages, self.lexicon = languages, lexicon
        self.emit, self.move, self.begin = emit, move, begin

    def word(self, letters: str) -> np.ndarray:
        own = self.emit[features(letters)].sum(axis=0)
        listed = self.lexicon.get(letters)
        return own if listed is None else own + self.emit[TABLE + listed]

    def posteriors(self, scores: np.ndarray, sizes: np.ndarray, each: bool = False) -> np.ndarray:
        """Posteriors of chains whose emission scores (positions by languages) stand one after another in ``scores``, summed
        over each chain, or of every position with ``each``.

        Chains are cut into blocks, and all blocks advance together. One pass gives each block's transfer matrix, by which
        the messages at the edges of the blocks follow exactly from chain start to chain end and back; two more passes carry them
        through the blocks. Long chains therefore cost no more steps than short ones."""
        k = len(self.languages)
        move = np.exp(self.move - self.move.max()).astype(np.float32)
        begin = np.exp(self.begin - self.begin.max()).astype(np.float32)
        score = np.exp(scores - scores.max(axis=1, keepdims=True)) + np.float32(1e-20)
        starts = np.cumsum(sizes) - sizes
        count = -(-sizes // STRIDE)
        chain = np.repeat(np.arange(len(sizes)), count)
        first_block = np.cumsum(count) - count
        turn = np.arange(len(chain)) - first_block[chain]
        begins = starts[chain] + turn * STRIDE
        length = np.minimum(STRIDE, sizes[chain] - turn * STRIDE)
        order = np.argsort(-length, kind="stable")  # blocks that end early drop out from the back
        begins, length = begins[order], length[order]
        place = np.empty_like(order)
        place[order] = np.arange(len(order))
        live = np.searchsorted(-length, -np.arange(STRIDE + 1), side="left")
        through = np.repeat(np.eye(k, dtype=np.float32)[None], len(order), axis=0)
        for t in range(STRIDE):
            n = live[t]
            if not n:
                break
            part = through[:n] if t == 0 else (through[:n].reshape(-1, k) @ move).reshape(-1, k, k)
            part = part * score[begins[:n] + t][:, None, :]
            through[:n] = part / part.sum(axis=(1, 2), keepdims=True)
        enter = np.empty((len(order), k), np.float32)
        leave = np.ones((len(order), k), np.float32)
        deep = np.argsort(-count, kind="stable")
        for j in range(int(count.max())):
            at = place[first_block[deep[: np.searchsorted(-count[deep], -j, side="left")]] + j]
            if j == 0:
                enter[at] = begin
            else:
                before = place[order[at] - 1]
                step = np.einsum("bi,bij->bj", enter[before], through[before]) @ move
                enter[at] = step / step.sum(axis=1, keepdims=True)
        for j in range(int(count.max()) - 2, -1, -1):
            at = place[first_block[deep[: np.searchsorted(-count[deep], -(j + 1), side="left")]] + j]
            after = place[order[at] + 1]
            step = np.einsum("bij,bj->bi", through[after], leave[after]) @ move.T
            leave[at] = step / step.sum(axis=1, keepdims=True)
        ahead = np.empty((STRIDE, len(order), k), np.float32)
        for t in range(STRIDE):
            n = live[t]
            if not n:
                break
            step = score[begins[:n] + t] * (enter[:n] if t == 0 else ahead[t - 1, :n] @ move)
            ahead[t, :n] = step / step.sum(axis=1, keepdims=True)
        total = np.zeros((len(order), k))
        out = np.empty_like(scores) if each else None
        back = leave
        for t in range(STRIDE - 1, -1, -1):
            n = live[t]
            if n and (m := live[t + 1]):
                step = (score[begins[:m] + t + 1] * back[:m]) @ move.T
                back[:m] = step / step.sum(axis=1, keepdims=True)
            own = ahead[t, :n] * back[:n]
            own /= own.sum(axis=1, keepdims=True)
            total[:n] += own
            if each:
                out[begins[:n] + t] = own
        return out if each else np.stack([np.bincount(chain[order], total[:, i], len(sizes)) for i in range(k)], axis=1)

    def label_words(self, text: str) -> list[tuple[str, str, float]]:
        """Word, language and posterior of every word with letters."""
        words = [w for w in text.split() if core(w)]
        if not words:
            return []
        found = self.posteriors(np.stack([self.word(core(w)) for w in words]), np.array([len(words)]), each=True)
        best = found.argmax(axis=1)
        return [(w, self.languages[b], float(p[b])) for w, b, p in zip(words, best, found, strict=True)]


class _Emissions(dict):
    """Row of a word in a growing table of emission scores; -1 for words without letters. Words with the same letters share
    a row."""

    def __init__(self, tagger: Tagger):
        super().__init__()
        self.tagger, self.used = tagger, 0
        self.letters: dict[str, int] = {"": -1}
        self.rows = np.empty((1 << 12, len(tagger.languages)), np.float32)

    def __missing__(self, word: str) -> int:
        letters = core(word)
        value = self.letters.get(letters)
        if value is None:
            if self.used == len(self.rows):
                self.rows = np.concatenate([self.rows, np.empty_like(self.rows)])
            self.rows[self.used] = self.tagger.word(letters)
            value = self.letters[letters] = self.used
            self.used += 1
        self[word] = value
        return value

    def chain(self, text: str) -> np.ndarray:
        """Emission scores of the words of a text that have letters."""
        if len(self) > REMEMBERED:
            self.clear()
        if self.used > REMEMBERED:
            self.clear()
            self.letters, self.used = {"": -1}, 0
        words = text.split()
        at = np.fromiter(map(self.__getitem__, words), np.int64, len(words))
        return self.rows[at[at >= 0]]


def train(samples: list[tuple[str, str]], chains: int = CHAINS, length: int = CHAIN, steps: int = STEPS, seed: int = SEED) -> Tagger | None:
    """Fit a field to ``(text, language)`` rows by gradient steps on its likelihood. Half of the chains stay in a language, half
    switch between two to four."""
    languages = sorted({lang for _, lang in samples})
    if not languages:
        return None
    rng = np.random.default_rng(seed)
    by: dict[str, list[str]] = {lang: [] for lang in languages}
    for t, x in samples:
        by[x] += [c for c in map(core, t.split()) if c]
    languages = [x for x in languages if by[x]]
    if not languages:
        return None
    counts = {x: Counter(by[x]) for x in languages}
    lexicon = {}
    top: dict[str, tuple[float, str, float]] = {}  # largest share of a word, its language, and the largest of the others
    for x in languages:
        for w, c in counts[x].items():
            first, of, second = top.get(w, (0, x, 0))
            share = c / len(by[x])
            top[w] = (share, x, first) if share > first else (first, of, max(second, share))
    for i, x in enumerate(languages):
        for w, c in counts[x].most_common(400):
            if c >= 3 and c / len(by[x]) > 5 * (top[w][2] if top[w][1] == x else top[w][0]):
                lexicon[w] = i
    k = len(languages)
    words: dict[str, int] = {}
    at, gold = np.zeros((chains, length), np.int64), np.zeros((chains, length), np.int64)
    for c in range(chains):
        fill = 0
        while fill < length:
            span = length if c % 2 else int(rng.integers(length // 4, length // 2 + 1))
            i = int(rng.integers(k))
            own = by[languages[i]]
            start = int(rng.integers(max(1, len(own) - span)))
            for w in own[start : start + span][: length - fill]:
                at[c, fill], gold[c, fill] = words.setdefault(w, len(words)), i
                fill += 1
    listed = [features(w) + ([TABLE + lexicon[w]] if w in lexicon else []) for w in words]
    size = max(map(len, listed))
    rows = TABLE + k
    table = np.full((len(listed), size), rows, np.int64)
    for i, f in enumerate(listed):
        table[i, : len(f)] = f
    emit, move, begin = np.zeros((rows + 1, k)), np.zeros((k, k)), np.zeros(k)
    moments = [[np.zeros_like(x), np.zeros_like(x)] for x in (emit, move, begin)]
    total = chains * length
    once = np.eye(k)
    gold_words = np.zeros((len(listed), k))
    np.add.at(gold_words, at.ravel(), once[gold.ravel()])
    gold_moves = np.zeros((k, k))
    np.add.at(gold_moves, (gold[:, :-1].ravel(), gold[:, 1:].ravel()), 1)
    gold_begin = once[gold[:, 0]].sum(axis=0)
    for n in range(1, steps + 1):
        score = sum(emit[column] for column in table.T)[at]
        score = np.exp(score - score.max(axis=2, keepdims=True))
        step = np.exp(move)
        ahead, back = np.empty_like(score), np.ones_like(score)
        for t in range(length):
            a = score[:, t] * (np.exp(begin) if t == 0 else ahead[:, t - 1] @ step)
            ahead[:, t] = a / a.sum(axis=1, keepdims=True)
        for t in range(length - 2, -1, -1):
            b = (score[:, t + 1] * back[:, t + 1]) @ step.T
            back[:, t] = b / b.sum(axis=1, keepdims=True)
        own = ahead * back
        own /= own.sum(axis=2, keepdims=True)
        left, right = ahead[:, :-1].reshape(-1, k), (score * back)[:, 1:].reshape(-1, k)
        pair = step * ((left / ((left @ step) * right).sum(axis=1, keepdims=True)).T @ right)  # summed over all positions
        hoped = np.stack([np.bincount(at.ravel(), own[:, :, j].ravel(), len(listed)) for j in range(k)], axis=1)
        by_word = gold_words - hoped
        slope = np.stack([np.bincount(table.ravel(), np.repeat(by_word[:, j], size), rows + 1) for j in range(k)], axis=1)
        slopes = (slope / total - 1e-5 * emit, (gold_moves - pair) / total - 1e-5 * move, (gold_begin - own[:, 0].sum(axis=0)) / total)
        for x, g, m in zip((emit, move, begin), slopes, moments, strict=True):
            m[0] = 0.9 * m[0] + 0.1 * g
            m[1] = 0.99 * m[1] + 0.01 * g * g
            x += 0.1 * (m[0] / (1 - 0.9**n)) / (np.sqrt(m[1] / (1 - 0.99**n)) + 1e-8)
        emit[rows] = 0
    return Tagger(languages, lexicon, emit[:rows].astype(np.float32), move.astype(np.float32), begin.astype(np.float32))


def training_sample(docs: DataFrame, per_language: int = PER_LANGUAGE, span: int = SPAN) -> list[tuple[str, str]]:
    """Bounded rows to learn from: of the documents that are not held out, about ``per_language`` of each language that occurs,
    with the smallest digests of their ids, a span of each at a place given by the digest."""
    usable = docs.where((fold(F.col("doc_id")) != 1) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    draw = F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), 1, 8), 16, 10).cast("long")
    share = F.least(F.lit(1.0), F.lit(1.5 * per_language) / F.count("*"))
    shares = F.broadcast(usable.groupBy("lang").agg(share.alias("_share")))  # a row a language, less than the weights it gets
    near = usable.withColumn("_draw", draw).join(shares, "lang").where(F.col("_draw") < F.col("_share") * float(2**32))
    start = F.lit(1) + F.pmod(F.col("_draw"), F.greatest(F.lit(1), F.length("text") - span + 1)).cast("int")
    drawn = near.select("lang", "_draw", F.substring(F.col("text"), start, F.lit(span)).alias("t"))
    turn = F.row_number().over(Window.partitionBy("lang").orderBy("_draw", "t"))
    rows = drawn.withColumn("_turn", turn).where(F.col("_turn") <= per_language).orderBy("_draw", "t").collect()
    return [(r["t"], r["lang"]) for r in rows]


def predict(docs: DataFrame, tagger: Tagger | None) -> DataFrame:
    """``docs`` (all its columns) with ``lang_pred`` and ``score``; columns of ``docs`` with those two names are replaced."""
    if tagger is None:
        return docs.withColumns({"lang_pred": F.lit(UNKNOWN), "score": F.lit(0.0)})
    kept = [c for c in docs.columns if c not in ("lang_pred", "score")]
    model = docs.sparkSession.sparkContext.broadcast(tagger)  # a fixed number of weights

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _Emissions(model.value)
        names = model.value.languages
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                part = batch.slice(at, 1000)
                chains = [known.chain(t.as_py() or "") for t in part.column("text")]
                found = [i for i, c in enumerate(chains) if len(c)]
                # blocks have a matrix of languages by languages each: with many languages, fewer documents advance together
                upto = np.cumsum([-(-len(chains[i]) // STRIDE) for i in found]) * len(names) ** 2 // MATRICES
                groups = [[i for i, g in zip(found, upto, strict=True) if g == own] for own in np.unique(upto)]
                sums = [x for g in groups for x in model.value.posteriors(np.concatenate([chains[i] for i in g]), np.array([len(chains[i]) for i in g]))]
                langs, scores = [UNKNOWN] * len(chains), [0.0] * len(chains)
                for i, s in zip(found, sums, strict=True):
                    best = int(s.argmax())
                    langs[i], scores[i] = names[best], float(min(1.0, s[best] / len(chains[i])))
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in kept), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*kept, "lang_pred", "score"])

    schema = docs.select(*kept).schema
    whole = T.StructType([*schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    return docs.select(*kept).mapInArrow(label, whole)


def known_languages(docs: DataFrame, tagger: Tagger | None, least: float) -> DataFrame:
    """``docs``, all its columns, whatever their names, without the rows that are in no language or in none with a score of ``least``."""
    told = predict(shielded(docs, "text"), tagger)
    return told.where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least)).drop("lang_pred", "score").toDF(*docs.columns)


def identify(docs: DataFrame) -> DataFrame:
    """Train on the documents that may be learned from, predict all: ``doc_id, held_out, lang_pred, score``."""
    tagger = train(training_sample(docs))
    inputs = docs.select((fold(F.col("doc_id")) == 1).alias("held_out"), "doc_id", "text")
    return predict(inputs, tagger).select("doc_id", "held_out", "lang_pred", "score")
