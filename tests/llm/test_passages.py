"""The pipeline's passage removal against brute force, on planted passages around 51 words."""

import random


def brute(texts, words=51):
    seen = {}
    for t in texts:
        w = (t or "").encode().split()
        for p in range(len(w) - words + 1):
            seen[tuple(w[p : p + words])] = seen.get(tuple(w[p : p + words]), 0) + 1
    out = []
    for t in texts:
        w = (t or "").encode().split()
        gone = {q for p in range(len(w) - words + 1) if seen[tuple(w[p : p + words])] > 1 for q in range(p, p + words)}
        out.append([x.decode() for i, x in enumerate(w) if i not in gone])
    return out


def planted():
    rng = random.Random(11)
    said = lambda n, k=10**6: " ".join(f"v{rng.randrange(k)}" for _ in range(n))
    short = " ".join(rng.choice("abcdefghij") for _ in range(51))  # 101 bytes
    p50, p51, p54, long = said(50), said(51, 900), said(54), said(300)
    texts = [None, "", " \n", said(20), said(30) + " " + short + " " + said(9), short.replace(" ", "\n"), said(5) + "\t" + p51 + "  " + said(80), said(60) + " " + p51 + " é" + said(4), p54 + " " + said(40), said(40) + " " + p54, said(9) + " " + p50 + " " + said(9), p50 + " " + said(12), long, long, long + " " + said(3), "z " * 80, said(400)]
    # contexts of one group that differ behind the anchor: parts of one passage in many documents
    body = said(200).split()
    texts += [said(7) + " " + " ".join(body[a : a + n]) + " " + said(6) for a in range(0, 140, 9) for n in (51, 58)]
    return texts


def test_passages_of_over_50_words_go(spark, sf_dir):
    import corpus_pipeline

    texts = planted()
    frame = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long").repartition(3).cache()
    out = corpus_pipeline.without_repeats(spark, frame, sf_dir)
    assert out.columns == frame.columns
    rows = {r["doc_id"]: r for r in out.collect()}
    want = brute(texts)
    assert len(rows) == len(texts)
    for i, t in enumerate(texts):
        assert (rows[i]["text"] or "").split() == want[i]
        assert rows[i]["text"] == t or len(want[i]) < len((t or "").split())
        if t is not None:
            assert rows[i]["n_chars"] == len(rows[i]["text"])
    assert want[5] == [] and len(want[8]) == 40 and want[10] == texts[10].split()
    assert corpus_pipeline.without_repeats(spark, frame.where("false"), sf_dir).count() == 0


def test_passages_go_by_run_length_indexes(spark, monkeypatch):
    from pyspark.sql import functions as F

    from twigspark.llm import word_repeats

    texts = planted()
    frame = spark.createDataFrame(list(enumerate(texts)), "_row long, text string").cache()
    asked = []
    monkeypatch.setattr(word_repeats, "_indexed", lambda df, *a, _f=word_repeats._indexed: (asked.append(df.count()), _f(df, *a))[1])
    flat = lambda hot: {(r["_row"], p) for r in word_repeats.repeated_runs(frame, hot=hot).select("_row", F.explode("ranges").alias("x")).select("_row", "x.lo", "x.hi").collect() for p in range(r["lo"], r["hi"] + 1)}
    seen = {}
    for i, t in enumerate(texts):
        w = (t or "").encode().split()
        for p in range(len(w) - 50):
            seen.setdefault(tuple(w[p : p + 51]), []).append((i, p))
    want = {x for at in seen.values() if len(at) > 1 for x in at}
    assert flat(1500) == want and asked[0] > 0
    assert flat(2) == want == flat(0)
