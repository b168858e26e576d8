"""Language identification with more languages than fit a short list."""

from twigspark.llm import crf_langid


def test_rare_languages_are_learned_too(spark):
    rows = [(9 * i + k, f"tu{i}x ka{i}z", f"l{i:03d}") for i in range(230) for k in range(9 if i % 2 else 4)]
    rows += [(10**6 + k, "common words", "l001") for k in range(2000)] + [(None, f"no id {k}", "l003") for k in range(700)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(3).cache()
    usable = {r["lang"]: r["count"] for r in frame.where((crf_langid.fold(frame.doc_id) != 1)).groupBy("lang").count().collect()}
    sample = crf_langid.training_sample(frame)
    taken = {x: sum(1 for _, y in sample if y == x) for x in {y for _, y in sample}}
    assert len(usable) > 200 and set(taken) == set(usable)
    assert all(taken[x] == n for x, n in usable.items() if n <= 200) and max(taken.values()) == 200
    tagger = crf_langid.train(sample, chains=200, steps=2)
    assert tagger.languages == sorted(usable)
    assert crf_langid.predict(frame, tagger).count() == len(rows)
