"""The whole pipeline against plain Python: every stage written again without Spark, one after the other."""

import hashlib
import itertools
import math
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq

from twigspark.llm import crf_langid, drr_packing

from .test_passages import brute


def planted():
    """``doc_id, text, lang, source`` rows: two languages, rejected texts, exact and near copies, passages of 50 and 51 words."""
    rng = random.Random(21)
    parts = {"aa": ["ba", "no", "la", "te", "mi", "do"], "bb": ["krex", "trox", "zup", "prix", "vurk", "gryz"]}
    said = lambda lang, n: " ".join("".join(rng.choices(parts[lang], k=rng.randint(2, 4))) for _ in range(n))
    texts = [(said(x, rng.randint(60, 400)), x) for i in range(150) for x in [("aa", "bb")[i % 2]]]
    for lang in ("aa", "bb"):
        p50, p51, long = said(lang, 50), said(lang, 51), said(lang, 180)
        for p in (p50, p51, long):
            texts += [(f"{said(lang, 90)} {p} {said(lang, 70 + i)}", lang) for i in range(4)]
        base = said(lang, 120).split()
        texts += [(" ".join(base), lang)] * 6
        texts += [(" ".join(base[:i] + ["x" + base[i]] + base[i + 1 :]).upper(), lang) for i in (3, 50, 119)]
    texts += [(None, "aa"), ("", "bb"), ("123 ### 4.5", "aa"), (" \n\t", None), ("ba no", None), ("ba no", "aa")]
    rng.shuffle(texts)
    return [(3 * i + 1, t, lang if i % 11 else None, None if i % 13 == 0 else f"s{i % 4}") for i, (t, lang) in enumerate(texts)]


def known_language(rows, tagger, least):
    kept = []
    for row in rows:
        words = [c for c in ("".join(c for c in w if c.isalpha()).lower() for w in (row[1] or "").split()) if c]
        if not words:
            continue
        score = np.stack([tagger.word(w) for w in words]).astype(float)
        score = np.exp(score - score.max(axis=1, keepdims=True))
        move, ahead, back = np.exp(tagger.move.astype(float)), [], [np.ones(len(tagger.languages))]
        for t, s in enumerate(score):
            a = s * (np.exp(tagger.begin) if t == 0 else ahead[-1] @ move)
            ahead.append(a / a.sum())
        for s in score[:0:-1]:
            b = move @ (s * back[-1])
            back.append(b / b.sum())
        own = np.array(ahead) * np.array(back[::-1])
        if (own / own.sum(axis=1, keepdims=True)).mean(axis=0).max() >= least:
            kept.append(row)
    return kept


def one_of_each_group(rows):
    def shingles(text):
        w = text.encode().lower().split()
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}

    sets = [shingles(r[1]) for r in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in itertools.combinations(range(len(rows)), 2):
        both = len(sets[i] & sets[j])
        if both and 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
            a, b = sorted((find(i), find(j)), key=lambda k: rows[k][0])
            root[b] = a
    return [r for i, r in enumerate(rows) if find(i) == i]


def mixed(rows, quality):
    """Each row with how often it is taken."""
    sources = sorted({r[3] for r in rows}, key=lambda s: (s is None, s))
    size = {s: sum(len(r[1].split()) for r in rows if r[3] == s) for s in sources}
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(sources)}
    target, open_, rest = {}, set(sources), 1.5 * sum(size.values())
    while open_:
        level = rest / sum(weight[s] for s in open_)
        full = {s for s in open_ if level * weight[s] > 2 * size[s]}
        for s in full or open_:
            target[s] = 2.0 * size[s] if full else level * weight[s]
        rest -= sum(target[s] for s in full)
        open_ = open_ - full if full else set()

    def key(row):
        u = (int(hashlib.md5(f"{row[0]}|mix-1".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
        return -math.log(u) / {1: 2.0, 0: 0.5, None: 1.0}[quality.get(row[0])]

    out = []
    for s in sources:
        epochs, before = (int(target[s] // size[s]) if size[s] else 0), 0
        for row in sorted((r for r in rows if r[3] == s), key=key):
            n = len(row[1].split())
            copies = epochs + (before + n / 2 <= target[s] - epochs * size[s]) if n else 0
            before += n
            out += [(row, copies)] if copies else []
    return out


def test_pipeline_against_plain_python(spark, tmp_path):
    from tokenizers import Tokenizer

    import corpus_pipeline

    rows = planted()
    quality = {r[0]: i % 2 for i, r in enumerate(rows) if i % 3}
    columns = [pa.array([r[0] for r in rows], pa.int64()), *(pa.array([r[k] for r in rows], pa.string()) for k in (1, 2, 3)), pa.array([len(r[1] or "") for r in rows], pa.int64())]
    pq.write_table(pa.table(columns, ["doc_id", "text", "lang", "source", "n_chars"]), tmp_path / "documents.parquet")
    labels = [pa.array([*quality], pa.int64()), pa.array([*quality.values()], pa.int32()), pa.array([0] * len(quality), pa.int32())]
    pq.write_table(pa.table(labels, ["doc_id", "quality", "toxic"]), tmp_path / "labels.parquet")
    pieces = corpus_pipeline.run(spark, str(tmp_path)).collect()

    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    tagger = crf_langid.train(crf_langid.training_sample(docs))
    kept = known_language(rows, tagger, corpus_pipeline.LEAST_SCORE)
    assert len(rows) - len(kept) == 4  # the four texts without a letter
    single = one_of_each_group(kept)
    assert len(kept) - len(single) == 2 * 8 + 1  # one of nine copies in each language, one of two short ones
    cut = [(r[0], " ".join(w), *r[2:]) for r, w in zip(single, brute([r[1] for r in single]), strict=True)]
    gone = Counter(len(r[1].split()) - len(c[1].split()) for r, c in zip(single, cut, strict=True))
    assert gone == {0: len(single) - 16, 51: 8, 180: 8}
    taken = mixed(cut, quality)

    tokenizer = Tokenizer.from_file(drr_packing.tokenizer_path())
    ids = {r[0]: np.array([*tokenizer.encode(r[1], add_special_tokens=False).ids, 2], "<u4") for r, _ in taken}
    queue, times = {r[0]: r[3] for r, _ in taken}, {r[0]: n for r, n in taken}
    want = Counter((i, at) for i, n in times.items() for at in range(len(ids[i])) for _ in range(n))
    got = Counter((p["doc_id"], p["start"] + k) for p in pieces for k in range(p["length"]))
    assert got == want
    for p in pieces:
        own = ids[p["doc_id"]]
        assert p["doc_tokens"] == len(own) and p["ids_crc32"] == zlib.crc32(own[p["start"] : p["start"] + p["length"]].tobytes())

    order = sorted(set(queue.values()), key=lambda s: (s is None, s))
    totals = {s: sum(n * len(ids[i]) for i, n in times.items() if queue[i] == s) for s in order}
    whole, stream, served, turn = sum(totals.values()), [], dict.fromkeys(order, 0), 0
    while len(stream) < whole:
        turn += 1
        for s in order:
            upto = min(totals[s], turn * 4096 * totals[s] // whole)
            stream += [s] * (upto - served[s])
            served[s] = upto
    places = sorted((p["sequence_id"] * 4096 + p["offset"], p["length"], p["doc_id"]) for p in pieces)
    assert whole > 5 * 4096 and [queue[i] for _, n, i in places for _ in range(n)] == stream
    assert [a for a, _, _ in places] == [0, *itertools.accumulate(n for _, n, _ in places)][:-1]
    assert all(p["offset"] + p["length"] <= 4096 for p in pieces)
