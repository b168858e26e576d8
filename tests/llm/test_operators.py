"""The training-data operators against brute force on small, awkward tables."""

import hashlib
import itertools
import random
import zlib

import numpy as np
import pytest

from pyspark.sql import functions as F

from twigspark.llm import bayes_minhash, crf_langid, drr_packing, hilbert_shards, html_blocks, kmeans_tree, mixing, run_index, runlength_dedup, simhash, warc, word_repeats
from twigspark.llm.shingles import WordHashes, shingle_set

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, f string, c long"


def awkward(seed=3):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(60)]
    said = lambda n: " ".join(rng.choice(words) for _ in range(n))
    passage, long = said(160), said(3000)
    rows = [(None, said(20)), (1, None), (2, ""), (3, "   \n"), (4, "one"), (5, passage), (6, said(30) + " " + passage + " " + said(40)), (7, said(5) + "\n" + passage), (8, long), (9, long), (9, long), (10, "é" * 500 + passage + "ü" * 300), (11, "aaaa" * 400), (12, "###"), (13, said(50) + "  \U0001f600")]
    base = said(120).split()
    for i in range(12):
        w = list(base)
        w[(7 * i) % 120] = f"x{i}"
        rows.append((20 + i, " ".join(w)))
    for i in range(8):
        rows.append((40 + i, said(10 + i) + " " + passage + " " + said(12)))
    return [(d, t, None if d == 4 else "en" if i % 2 else "fr", None if i % 7 == 0 else f"s{i % 3}", 0, "x", i) for i, (d, t) in enumerate(rows)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(awkward(), SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


def brute_removed(texts, length=400):
    data = [(t or "").encode() for t in texts]
    seen = {}
    for d in data:
        for p in range(len(d) - length + 1):
            seen[d[p : p + length]] = seen.get(d[p : p + length], 0) + 1
    out = []
    for d in data:
        gone = np.zeros(len(d), bool)
        for p in range(len(d) - length + 1):
            if seen[d[p : p + length]] > 1:
                gone[p : p + length] = True
        spans = int(gone[:1].sum() + (gone[1:] & ~gone[:-1]).sum())
        out.append((len(d), int(gone.sum()), spans, hashlib.sha256(bytes(np.frombuffer(d, np.uint8)[~gone])).hexdigest()))
    return out


@pytest.mark.parametrize("hot", [1500, 2])
def test_repeated_passages(docs, nothing, hot):
    rows = docs.collect()
    want = sorted((str(r["doc_id"]), *x) for r, x in zip(rows, brute_removed([r["text"] for r in rows]), strict=True))
    got = sorted((str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in runlength_dedup.removal_report(docs, hot=hot).collect())
    assert got == want
    assert runlength_dedup.removal_report(nothing).count() == 0


def test_remove_repeats_keeps_columns(docs):
    out = runlength_dedup.remove_repeats(docs)
    assert out.columns == docs.columns and out.count() == docs.count()


def test_run_index_streams_exact_matching_statistics():
    rng = random.Random(1)
    for _ in range(60):
        strings = [bytes(rng.choice(b"ab") for _ in range(rng.randint(1, 30))) for _ in range(rng.randint(1, 5))]
        index = run_index.RunLengthIndex(strings)
        text = b"\xff".join(strings) + b"\xff"
        got = index.matching_statistics()
        for i in range(len(text)):
            rest = text.index(b"\xff", i) - i
            best = max((next((k for k in range(rest) if text[i + k : i + k + 1] != text[q + k : q + k + 1]), rest) for q in range(len(text)) if q != i), default=0)
            assert got[i] == best


def test_hilbert_curve_steps_to_neighbours():
    cells = {hilbert_shards.hilbert_index_py(p, 2): p for p in itertools.product(range(4), repeat=3)}
    assert sorted(cells) == list(range(64))
    for i in range(63):
        assert sum(abs(a - b) for a, b in zip(cells[i], cells[i + 1], strict=True)) == 1


def test_shards(docs, nothing, spark):
    rows = hilbert_shards.assign_shards(docs).collect()
    assert len(rows) == docs.count()
    sizes = [sum(r["shard"] == s for r in rows) for s in range(16)]
    assert max(sizes) - min(sizes) <= 1
    for s in range(16):
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(sizes[s]))
    assert [r["curve"] for r in sorted(rows, key=lambda r: (r["shard"], r["slot"]))] == sorted(r["curve"] for r in rows)
    grid = spark.createDataFrame([(a, b, c) for a in range(8) for b in range(8) for c in range(8)], "a int, b int, c int")
    for r in grid.select("*", hilbert_shards.hilbert_index([grid.a, grid.b, grid.c], 3).alias("h")).collect():
        assert r["h"] == hilbert_shards.hilbert_index_py((r["a"], r["b"], r["c"]), 3)
    assert hilbert_shards.shard_query(nothing).count() == 0


def test_shard_query_against_plain_reading(docs):
    source = {}
    for r in docs.collect():
        data = (r["text"] or "").encode()
        source.setdefault((r["doc_id"], len(data) + 1, zlib.crc32(data)), []).append(r["text"])
    rows = hilbert_shards.shard_query(docs).collect()
    assert sorted((str(r["doc_id"]), r["size"], r["text_crc32"]) for r in rows) == sorted((str(k[0]), *k[1:]) for k, v in source.items() for _ in v)
    assert {r["law"] for r in rows} == {"rows"} and {r["grown_shard"] for r in rows} == {None}
    order = sorted(rows, key=lambda r: (r["shard"], r["slot"]))
    groups = [(r["size"], r["text_crc32"]) for r in order]
    turns = [g for k, g in enumerate(groups) if k == 0 or groups[k - 1] != g]
    assert len(turns) == len(set(turns))  # equal texts stand side by side, so only a cut parts them


def test_written_shards_keep_repeated_rows_and_columns(docs, spark, tmp_path):
    frame = docs.withColumn("shard", docs.c).withColumnRenamed("f", "_row")
    hilbert_shards.write_shards(frame, str(tmp_path / "s"))
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == docs.count() and set(back.columns) == {*frame.columns, "shard_", "shard"}
    assert sorted(r[0] for r in back.select("shard_").collect()) == sorted(r["c"] for r in docs.collect())


def test_columns_with_any_name_survive(docs, spark):
    """Columns named as the operators name their own, some twice."""
    names = ["ranges", "_row", "_copies", "_turn", "_cut_row", "_cut_at", "score", "lang_pred", "size", "key", "copies", "x", "x"]
    wide = docs.select("*", *[docs.c.alias(n) for n in names])
    labels = spark.createDataFrame([(5, 1, 0)], "doc_id long, quality int, toxic int")
    tagger = crf_langid.train([("bala nola tala " * 20, "aa"), ("krex trox " * 20, "bb")])
    for out in (runlength_dedup.remove_repeats(wide), word_repeats.remove_passages(wide), bayes_minhash.drop_near_duplicates(wide), mixing.mixed_documents(wide, labels), crf_langid.known_languages(wide, tagger, 0.0)):
        assert out.columns == wide.columns
        rows = out.collect()
        assert rows and all(len({r[k] for k in range(len(r) - len(names) - 1, len(r))}) == 1 for r in rows)
    assert bayes_minhash.near_duplicates(wide).count() == wide.count() == hilbert_shards.shard_query(docs.withColumn("_text", docs.c)).count()


def test_rows_are_numbered_once_for_unsteady_input(docs, spark, sf_dir):
    from twigspark.llm.common import settled

    plain = spark.read.parquet(f"{sf_dir}/documents.parquet").where("doc_id > 3").select("doc_id", "text")
    assert settled(plain) is plain
    assert settled(plain.repartition(3)) is not plain and settled(plain.orderBy(F.rand())).count() == plain.count()


def test_archives_round_trip(spark):
    pages = spark.createDataFrame([(1, "http://a/\r\nX: y", "<p>hi</p>"), (2, None, "<p>hi</p>"), (2, None, "<p>hi</p>"), (3, "u", None), (4, "u", ""), (None, "u", "a\r\n\r\nWARC/1.1\r\n\r\nb"), (5, "ü", "é " * 3000)], "page_id long, url string, html string")
    got = sorted(warc.captures_query(pages).collect(), key=str)
    assert len(got) == 7
    for r in got:
        html = {1: "<p>hi</p>", 2: "<p>hi</p>", 3: "", 4: "", None: "a\r\n\r\nWARC/1.1\r\n\r\nb", 5: "é " * 3000}[r["page_id"]].encode()
        import base64

        assert r["payload_bytes"] == len(html) and r["payload_digest"] == base64.b32encode(hashlib.sha1(html).digest()).decode()
    assert sorted((r["record_type"], str(r["refers_to"])) for r in got if r["page_id"] in (1, 2)) == [("response", "None"), ("revisit", "2"), ("revisit", "2")]
    assert {(r["page_id"], r["record_type"], r["refers_to"]) for r in got if r["page_id"] in (3, 4)} == {(3, "revisit", 4), (4, "response", None)}
    assert warc.captures_query(pages.where("false")).count() == 0


def plain_fingerprint(text):
    """Neighbouring word pairs vote, the last word alone; ties leave the bit 0."""
    import re

    import xxhash

    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text.lower()) if w]
    votes = [0] * 64
    for k, w in enumerate(words):
        h = xxhash.xxh64_intdigest(w.encode(), 42)
        if k + 1 < len(words):
            h = xxhash.xxh64_intdigest(words[k + 1].encode(), h)
        for b in range(64):
            votes[b] += 1 if h >> b & 1 else -1
    return sum(1 << b for b in range(64) if votes[b] > 0)


def test_simhash_against_plain_reading(docs, nothing, spark):
    """All columns, first and last documents included; of equal ids only the order among them is open, so ids are unique here."""
    frame = docs.where("doc_id is null or doc_id <> 9").cache()
    source = sorted(frame.collect(), key=lambda r: (r["doc_id"] is None, -(r["doc_id"] or 0)))
    texts = [r["text"] or "" for r in source]
    want = []
    for i, t in enumerate(texts):
        after = texts[(i + 1) % len(texts)]
        edited = t[: len(t) - len(t) // 2] + after[: len(t) // 2]
        a, b, c = map(plain_fingerprint, (t, edited, after))
        like = lambda x, y: 1 - bin(x ^ y).count("1") / 64
        want.append((source[i]["doc_id"], len(t), hashlib.sha256(edited.encode()).hexdigest(), f"{a:016x}", f"{b:016x}", like(a, b), like(a, c)))
    got = [tuple(r) for r in simhash.edited_pairs(frame).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    rows = simhash.edited_pairs(docs).collect()
    assert len(rows) == docs.count() and len({r["fingerprint"] for r in rows if r["doc_id"] in (8, 9)}) == 1
    assert simhash.edited_pairs(nothing).count() == 0


@pytest.mark.parametrize("cell", [512, 3])
def test_block_tables_find_all_near_fingerprints(spark, cell):
    rng = random.Random(5)
    base = [rng.getrandbits(63) for _ in range(40)]
    prints = base + [x ^ (1 << rng.randrange(63)) ^ (1 << rng.randrange(63)) for x in base] + base[:5]
    prints += [base[0] ^ (1 << k) for k in range(30)]  # a hot bucket
    near = simhash.near_fingerprints(spark.createDataFrame([(x,) for x in prints], "fingerprint long"), 3, cell=cell).collect()
    unique = sorted(set(prints))
    want = {(a, b, bin(a ^ b).count("1")) for a, b in itertools.combinations(unique, 2) if bin(a ^ b).count("1") <= 3}
    assert len(near) == len(want) and {(r["a"], r["b"], r["distance"]) for r in near} == want


def test_near_texts_against_plain_reading(docs, nothing):
    rows = docs.collect()
    by = {}
    for r in rows:
        by.setdefault(plain_fingerprint(r["text"] or ""), []).append(r["doc_id"])
    want = {}
    for f, own in by.items():
        near = sorted(f"{g:016x}:{bin(f ^ g).count('1')}" for g in by if g != f and bin(f ^ g).count("1") <= 3)
        want[f"{f:016x}"] = (len(own), min([x for x in own if x is not None], default=None), near)
    assert {r["fingerprint"]: (r["members"], r["least_id"], r["near"]) for r in simhash.near_texts(docs).collect()} == want
    assert simhash.near_texts(nothing).count() == 0


def test_neighbours(spark):
    rng = np.random.default_rng(2)
    vectors = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(400)] + [(1000 + i, [2.0] * 8) for i in range(60)]
    bad = [(500, None), (501, [0.0] * 8), (502, [None] + [1.0] * 7), (503, [float("nan")] * 8), (504, [1.0] * 3), (None, [1.0] * 8)]
    frame = spark.createDataFrame(vectors + bad, "vec_id long, embedding array<float>")
    got = kmeans_tree.neighbours(frame, k=10).collect()
    data = {i: np.float32(v).astype(float) for i, v in vectors} | {504: np.array([1.0] * 3 + [0.0] * 5)}  # shorter: zeros follow
    hits = total = 0
    assert {r["query_id"] for r in got} == {i for i in data if i % 20 == 0}
    for q in [i for i in data if i % 20 == 0]:
        order = sorted((-(data[i] @ data[q]), i) for i in data if i != q)[:10]
        own = sorted((r["rank"], r["vec_id"], r["score"]) for r in got if r["query_id"] == q)
        assert [r for r, _, _ in own] == list(range(1, 11))
        assert all(abs(s - data[i] @ data[q]) < 1e-9 for _, i, s in own)
        hits += len({i for _, i in order} & {i for _, i, _ in own})
        total += 10
    assert hits / total >= 0.9
    assert kmeans_tree.neighbours(frame.where("false")).count() == 0
    assert kmeans_tree.neighbours(frame.where("vec_id in (0, 1, 2)")).count() == 2


def test_main_text(spark):
    pages = spark.createDataFrame([(1, "u", "<html><body><nav><a href=x>Home page</a></nav><article><h1>T &amp; x</h1><p>Some   text<br>with <b>bold</b>ness and &eacute;.<p>More words stand here, in a second paragraph of the article.</article><footer>&copy; me</footer>"), (2, "u", None), (3, "u", ""), (4, "u", "<script>var x = '<p>no</p>';</script>"), (5, "u", "<body><p>cut " + "off in the middle of a long sentence " * 4 + "<b"), (6, "u", "<" * 500)], "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in html_blocks.extract(pages).collect()}
    assert got[1] == "T & x\nSome text with boldness and é.\nMore words stand here, in a second paragraph of the article."
    assert got[2] == got[3] == got[4] == "" and got[5].startswith("cut")
    assert html_blocks.extract(pages.where("false")).count() == 0


def test_decision_tree_uses_words_links_and_neighbours():
    tree = html_blocks.grow(*html_blocks.labelled_table())
    used = html_blocks.features_used(tree)
    assert {"words", "link density"} <= set(used) and {"words before", "words after", "link density after", "link density before"} & set(used)
    assert sum(n for k, n in used.items() if k.startswith(("words", "link"))) > sum(n for k, n in used.items() if not k.startswith(("words", "link")))
    pages = html_blocks.examples(300, seed=99)  # pages that were not learned from
    for part, least in ((pages, 0.99), (pages[1::2], 0.99)):  # the odd ones tell nothing by elements or names
        x, y = html_blocks.labelled_table(part)
        assert np.mean([html_blocks.decide(tree, r) == t for r, t in zip(x.tolist(), y, strict=True)]) > least


def test_page_without_any_hint_is_told_by_neighbours():
    tree = html_blocks.grow(*html_blocks.labelled_table())
    said = lambda n: " ".join(["word"] * n)
    line = "<div><a href=a>one</a> | <a href=b>two three</a> | <a href=c>four</a></div>"
    page = f"<div>{said(2)}</div>{line}<div><p>{said(40)}</p><p>{said(2)}</p><p>{said(60)}</p></div>{line}<div>{said(2)}</div>"
    assert html_blocks.main_text(page, tree) == "\n".join([said(40), said(2), said(60)])


def test_whole_pages_table_against_plain_reading(spark):
    """Pages of the given table hold their article between two tags and its blocks between paragraph and heading tags."""
    import html
    import re

    got = {r["page_id"]: r for r in html_blocks.extract(spark.read.parquet("/root/testdata/sf0.01/pages.parquet")).collect()}
    for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect():
        article = re.search(r"<article>(.*)</article>", r["html"] or "", re.S)
        blocks = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", x.replace("<br>", " "))).split()) for x in re.split(r"</?(?:p|h1)>", article[1] if article else "")]
        want = "\n".join(x for x in blocks if x)
        assert got[r["page_id"]]["text"] == want and got[r["page_id"]]["n_chars"] == len(want) and got[r["page_id"]]["url"] == r["url"]


def test_mix(docs, nothing, spark):
    labels = spark.createDataFrame([(5, 1, 0), (5, 0, 0), (6, 0, 1), (None, 1, 0)], "doc_id long, quality int, toxic int")
    rows = mixing.mix_labelled(docs, labels).collect()
    assert len(rows) == docs.count()
    by = {}
    for r in rows:
        assert 0 <= r["taken"] <= 2 * r["size"]
        by.setdefault(r["source"], []).append(r)
    whole = sum(r["size"] for r in rows)
    assert abs(sum(x[0]["target"] for x in by.values()) - 1.5 * whole) < 1e-6
    for own in by.values():
        assert own[0]["target"] <= 2 * own[0]["source_size"] + 1e-9
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= max(r["size"] for r in own) / 2 + 1
    again = mixing.mix_labelled(docs.repartition(5), labels).collect()
    assert sorted(map(str, rows)) == sorted(map(str, again))
    assert mixing.mix_labelled(nothing, labels).count() == 0
    assert mixing.mixed_documents(docs, labels).columns == docs.columns


def test_near_duplicates(docs, nothing):
    rows = docs.collect()
    sets = [set(shingle_set(r["text"], WordHashes()).tolist()) for r in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in itertools.combinations(range(len(rows)), 2):
        if sets[i] & sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
            root[find(j)] = find(i)
    least = {}
    for i, r in enumerate(rows):
        if r["doc_id"] is not None:
            least[find(i)] = min(least.get(find(i), r["doc_id"]), r["doc_id"])
    want = sorted(str((r["doc_id"], len(sets[i]), least.get(find(i)))) for i, r in enumerate(rows))
    got = bayes_minhash.near_duplicates(docs).collect()
    assert sorted(str((r["doc_id"], r["n_shingles"], r["component_id"])) for r in got) == want
    assert bayes_minhash.drop_near_duplicates(docs).count() == len({find(i) for i in range(len(rows))})
    assert bayes_minhash.near_duplicates(nothing).count() == 0


def test_sequential_bounds():
    for k, m in bayes_minhash.least_matches(0.75):
        assert 0 < m < 0.75 * k + 1


def test_packing(docs, nothing):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(drr_packing.tokenizer_path())
    rows = drr_packing.pack(docs, window=64).collect()
    places = sorted((r["sequence_id"], r["offset"], r["length"]) for r in rows)
    at = 0
    for s, o, n in places:
        assert s * 64 + o == at and o + n <= 64
        at += n
    want = {}
    for r in docs.collect():
        ids = np.array(tokenizer.encode(r["text"] or "", add_special_tokens=False).ids + [2], "<u4")
        want.setdefault(r["doc_id"], []).append(ids)
    assert at == sum(len(x) for own in want.values() for x in own)
    for r in rows:
        assert any(r["doc_tokens"] == len(x) and r["ids_crc32"] == zlib.crc32(x[r["start"] : r["start"] + r["length"]].tobytes()) for x in want[r["doc_id"]])
    assert drr_packing.pack(nothing).count() == 0


def test_languages(spark, docs, nothing):
    rng = random.Random(4)
    words = {"aa": ["bala", "nola", "tala"], "bb": ["krex", "trox", "prux"]}
    rows = [(i, " ".join(rng.choice(words[x]) for _ in range(30)), x) for i in range(120) for x in [("aa", "bb")[i % 2]]]
    frame = spark.createDataFrame([*rows, (900, None, "aa"), (901, "123 ###", "bb"), (902, "", None)], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r for r in crf_langid.identify(frame).collect()}
    assert all(got[i]["lang_pred"] == x for i, _, x in rows)
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (900, 901, 902))
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 3 == 1) for i in got)
    tagger = crf_langid.train([(t, x) for _, t, x in rows])
    mixed = tagger.label_words("bala nola tala krex trox prux")
    assert [x for _, x, _ in mixed] == ["aa"] * 3 + ["bb"] * 3
    assert crf_langid.identify(nothing.select("doc_id", "text", "lang")).count() == 0
    assert crf_langid.identify(docs.select("doc_id", "text", "lang", "f")).count() == docs.count()


def test_held_out_documents_of_the_table(spark):
    frame = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    told = crf_langid.identify(frame).join(frame.select("doc_id", "lang"), "doc_id").where("held_out AND lang IS NOT NULL AND lang_pred <> 'und'")
    rows = told.select("lang", "lang_pred").collect()
    assert len(rows) > 250 and sum(r["lang"] == r["lang_pred"] for r in rows) >= 0.98 * len(rows)


def test_forward_backward_is_exact(monkeypatch):
    monkeypatch.setattr(crf_langid, "STRIDE", 3)
    rng = np.random.default_rng(1)
    tagger = crf_langid.Tagger(list("abc"), {}, None, rng.normal(size=(3, 3)).astype(np.float32), rng.normal(size=3).astype(np.float32))
    sizes = np.array([1, 7, 2, 3, 6])
    scores = rng.normal(size=(sizes.sum(), 3)).astype(np.float32)
    got, at = tagger.posteriors(scores, sizes, each=True), 0
    for n in sizes:
        e, p = scores[at : at + n], np.zeros((n, 3))
        for y in itertools.product(range(3), repeat=int(n)):
            w = np.exp(tagger.begin[y[0]] + sum(e[t, y[t]] for t in range(n)) + sum(tagger.move[y[t], y[t + 1]] for t in range(n - 1)))
            for t in range(n):
                p[t, y[t]] += w
        assert np.allclose(p / p.sum(axis=1, keepdims=True), got[at : at + n], atol=1e-4)
        at += n


def test_pipeline_keeps_columns(spark, sf_dir):
    import corpus_pipeline
    from twigspark.llm.common import stash, table

    docs = table(spark, sf_dir, "documents")
    for name, stage in corpus_pipeline.STAGES:
        out = stash(stage(spark, docs, sf_dir), "test-stage")
        assert out.count() > 0
        if name != "packing":
            assert out.columns == docs.columns
        docs = out
