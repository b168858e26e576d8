"""Packing against a plain deficit round-robin, with few and with very many sources."""

import random

import pytest

from twigspark.llm import drr_packing


def dealt(totals, window):
    """Queue and position of every token, round by round, as the method says it."""
    whole, out, served, rounds = sum(totals.values()), [], dict.fromkeys(totals, 0), 0
    while len(out) < whole:
        rounds += 1
        for q, total in totals.items():
            upto = min(total, rounds * window * total // whole)
            out += [(q, i) for i in range(served[q], upto)]
            served[q] = upto
    return out


@pytest.mark.parametrize("sources", [3, 300])
def test_every_source_is_a_queue(spark, sources):
    rng = random.Random(9)
    names = [None, "", *[f"host{i}" for i in range(sources - 2)]]
    rows = [(i, names[i] if i < sources else names[2] if i % 2 else rng.choice(names), " ".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 40)))) for i in range(sources + 200)]
    frame = spark.createDataFrame(rows, "doc_id long, source string, text string").repartition(3).cache()
    pieces = drr_packing.pack(frame, window=64).collect()
    size = {r["doc_id"]: r["doc_tokens"] for r in pieces}
    assert len(size) == len(rows)
    queue = {r["doc_id"]: r["queue"] for r in pieces}
    by = {}
    for i, s, _ in rows:
        by.setdefault(s, set()).add(queue[i])
    assert all(len(x) == 1 for x in by.values()) and len(set.union(*by.values())) == sources
    order = sorted(names, key=lambda s: (s is None, s or ""))
    assert [min(by[s]) for s in order] == list(range(sources))
    totals = {min(by[s]): sum(size[i] for i, x, _ in rows if x == s) for s in order}
    want = [q for q, _ in dealt(totals, 64)]
    got = [None] * len(want)
    for r in pieces:
        at = r["sequence_id"] * 64 + r["offset"]
        assert got[at : at + r["length"]] == [None] * r["length"]
        got[at : at + r["length"]] = [r["queue"]] * r["length"]
    assert got == want
    for i in size:  # pieces of a document follow one another
        own = sorted((r["start"], r["length"], r["sequence_id"] * 64 + r["offset"]) for r in pieces if r["doc_id"] == i)
        assert [x[0] for x in own] == [sum(y[1] for y in own[:k]) for k in range(len(own))] and [x[2] for x in own] == sorted(x[2] for x in own)


def test_target_weights_rule_windows_until_a_queue_is_dry(spark):
    rng = random.Random(2)
    rows = [(i, "abn"[i % 3], " ".join(rng.choice("abcdefgh") for _ in range(30))) for i in range(90)] + [(1000 + i, "b", "one two three") for i in range(60)]
    rows = [(i, None if s == "n" else s, t) for i, s, t in rows]
    weights = {"a": 5, "b": 2, None: 1}
    pieces = drr_packing.pack(spark.createDataFrame(rows, "doc_id long, source string, text string").repartition(3), window=64, weights=weights).collect()
    size = {r["doc_id"]: r["doc_tokens"] for r in pieces}
    order = ["a", "b", None]
    totals = {k: sum(size[i] for i, s, _ in rows if s == name) for k, name in enumerate(order)}
    share = [weights[name] for name in order]
    want, served, turn = [], [0] * 3, 0
    while len(want) < sum(totals.values()):
        turn += 1
        for q in range(3):
            upto = min(totals[q], turn * 64 * share[q] // sum(share))
            want += [q] * (upto - served[q])
            served[q] = upto
    got = [None] * len(want)
    for r in pieces:
        at = r["sequence_id"] * 64 + r["offset"]
        got[at : at + r["length"]] = [r["queue"]] * r["length"]
    assert got == want and [got[:64].count(q) for q in range(3)] == [40, 16, 8]
    assert sum(r["length"] for r in pieces) == sum(totals.values())
    with pytest.raises(ValueError):
        drr_packing.pack(spark.createDataFrame(rows, "doc_id long, source string, text string"), weights={"a": 0})
