"""Token ids of whole batches: as the tokenizer gives them text by text, without a call of it for each word."""

import random

import numpy as np
import pyarrow as pa

from twigspark.llm import drr_packing


def awkward(seed=5, n=1500):
    rng = random.Random(seed)
    letters = [chr(i) for i in range(1, 400)] + list("  \n\t\r\x0b\x0c'stremvld<|>") * 8 + list("abcdefghij0123456789") * 10
    letters += ["́", " ", "　", "中", "😀", "İ", "Σ", "ſ", "<|endoftext|>"]
    return [None, "", " ", "\n", *("a" * k for k in range(1, 80)), *("".join(rng.choice(letters) for _ in range(rng.randrange(120))) for _ in range(n))]


def test_ids_of_awkward_texts():
    ids, texts = drr_packing.ChunkIds(drr_packing.tokenizer_path()), awkward()
    end = np.array([2], ids.kind).tobytes()
    want = [np.array(ids.tokenizer.encode(x or "", add_special_tokens=False).ids + [2], ids.kind).tobytes() for x in texts]
    assert ids.encode(pa.array(texts), end).to_pylist() == want
    assert ids.encode(pa.array(texts, pa.large_string()).slice(7, 90), end).to_pylist() == want[7:97]
    assert ids.encode(pa.array([], pa.string()), end).to_pylist() == []


def test_words_need_no_call_each():
    rng = random.Random(6)
    words = ["".join(rng.choice("abcdefghiéüß") for _ in range(rng.randrange(1, 15))) + rng.choice(["", ".", "'s", "12"]) for _ in range(3000)]
    ids = drr_packing.ChunkIds(drr_packing.tokenizer_path())
    tokenizer, ids.tokenizer = ids.tokenizer, None  # each distinct word cost a call
    got = ids.encode(pa.array([" ".join(words)]))[0].as_py()
    assert np.frombuffer(got, ids.kind).tolist() == tokenizer.encode(" ".join(words), add_special_tokens=False).ids


def test_texts_go_in_portions(monkeypatch):
    monkeypatch.setattr(drr_packing, "TOGETHER", 10)
    for texts in (["a" * 4] * 9, ["b" * 50, None, "", "c"], [None], []):
        parts = list(drr_packing._portions(pa.RecordBatch.from_arrays([pa.array(texts, pa.string())], ["text"]), "text"))
        assert [x for p in parts for x in p.column(0).to_pylist()] == texts
        sizes = [[len(x or "") for x in p.column(0).to_pylist()] for p in parts]
        assert all(sum(x) < 10 + max(x) for x in sizes if x)
