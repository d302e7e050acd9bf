"""The training-data operators against brute force on small fixtures."""

import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from comove.llm import bpe, chunks, decontam, jaccard, langid, shards, toolcalls, urls, warc
from comove.llm.attention import WINDOW, Attention, windows

TEXTS = [None, "", "a b c d", "A b c  D", "the of the of the of", "x", "   ", "é ñ 日本語 \U0001F600 don't 12", "<|endoftext|> a", "aaaa" * 3000, "one two three four five six seven eight nine ten eleven"]


def docs(spark, texts=TEXTS):
    return spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)] + [(2, "a b c d", 1)], "doc_id long, text string, n_tokens int")


def test_bpe_equals_library(spark):
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(bpe.vocabulary_path())
    rows = bpe.encode_documents(docs(spark), with_ids=True).collect()
    assert len(rows) == len(TEXTS) + 1
    for r in rows:
        want = tk.encode(TEXTS[r.doc_id] or "", add_special_tokens=False).ids
        assert np.frombuffer(r.ids, "<u4").tolist() == want and r.n_tokens == len(want)
        assert r.decoded == tk.decode(want, skip_special_tokens=False)
    assert bpe.encode_documents(docs(spark).limit(0)).count() == 0


def links(texts, k, num, den):
    sets = {}
    for i, t in enumerate(texts):
        w = (t or "").encode().lower().split()
        sets[i] = frozenset(tuple(w[j : j + k]) for j in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])
    comp = {i: i for i in sets}
    for _ in sets:
        for i in sets:
            for j in sets:
                if i != j and sets[i] and sets[j] and den * len(sets[i] & sets[j]) >= num * len(sets[i] | sets[j]):
                    comp[i] = comp[j] = min(comp[i], comp[j])
    return {i: (len(sets[i]), comp[i]) for i in sets}


@pytest.mark.parametrize("k,num", [(3, 90), (5, 80)])
def test_jaccard_join(spark, k, num):
    rng = np.random.default_rng(k)
    base = [" ".join(f"w{x}" for x in rng.integers(0, 400, n)) for n in (8, 14, 25, 60, 120)]
    texts = [None, "", "a", "a b", "A  b"]
    for b in base:
        texts.append(b)
        for _ in range(9):
            w = b.split()
            for _ in range(int(rng.integers(0, 4))):
                w[int(rng.integers(len(w)))] = f"z{rng.integers(9)}"
            texts.append(" ".join(w))
    rows = jaccard.join_classes(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), k, num, 100).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in rows} == links(texts, k, num, 100)


def link_counts(texts, k, num):
    """Other sets that are similar, by text; equal sets are one."""
    sets = [frozenset(tuple(w[j : j + k]) for j in range(len(w) - k + 1)) for w in (t.lower().split() for t in texts)]
    return [sum(100 * len(s & o) >= num * len(s | o) for o in set(sets) if o != s) for s in sets]


@pytest.mark.parametrize("block", [1024, 7])
def test_jaccard_counts_every_link(spark, monkeypatch, block):
    """Links between members of one component, also over several blocks, repeated ids and null ids."""
    monkeypatch.setattr(jaccard, "BLOCK_ROWS", block)
    rng = np.random.default_rng(9)
    texts = []
    for n, copies in ((120, 25), (40, 6), (90, 3)):
        base = [f"w{x}" for x in rng.integers(0, 5000, n)]
        for c in range(copies):
            w = list(base)
            w[int(rng.integers(n))] = f"z{c}"
            texts.append(" ".join(w))
    texts.append(texts[0].upper())
    ids = [None if i % 5 == 0 else 7 if i % 5 == 1 else i + 2**60 for i in range(len(texts))]
    rows = jaccard.join_classes(spark.createDataFrame(list(zip(ids, texts)), "doc_id long, text string"), 3, 90, 100).collect()
    want = link_counts(texts, 3, 90)
    assert max(want) == 24
    assert Counter((r.doc_id, r.n_links) for r in rows) == Counter(zip(ids, want))


def test_near_copy_stage_keeps_different_texts(spark):
    from comove.llm import q_jaccard

    one, two, three = (" ".join(f"{p}{i}" for i in range(30)) for p in "abc")
    near = one + " more"
    rows = [(1, one, "x"), (1, two, "x"), (None, three, "x"), (None, "quite another text of some words", "x"), (None, near, "x"), (5, near, "x"), (5, three, "x"), (8, None, "x"), (8, "", "x"), (None, None, "x"), (9, "one more plain text here", "x"), (9, "one more plain text here", "x")]
    kept = q_jaccard.stage(spark, spark.createDataFrame(rows, "doc_id long, text string, lang string"), "").collect()
    want = [(1, one), (1, two), (5, three), (None, "quite another text of some words"), (8, None), (8, ""), (None, None), (9, "one more plain text here")]
    assert Counter((r.doc_id, r.text) for r in kept) == Counter(want)


def test_subset_sizes_meet():
    rule = jaccard.Rule(80, 100)
    for n in range(1, 30):
        for m in range(rule.least(n), rule.most(n) + 1):
            c = rule.overlap(n, m)
            if c <= min(n, m):
                assert c in rule.subset_sizes(n) and c in rule.subset_sizes(m)


def test_decontamination(spark):
    item = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen"
    items = spark.createDataFrame([(1, item), (2, "tiny item"), (3, None), (3, "")], "item_id long, text string")
    every = decontam.contamination(docs(spark, [None, "", "x " + item.upper() + " y", "a TINY, item!", item.replace("seven", "7"), "...", "tiny item tiny item"]), items).collect()
    assert sorted((r.n_words, r.n_hit, r.n_items, r.contaminated) for r in every if r.doc_id == 2) == [(4, 0, 0, False), (16, 14, 1, True)]
    rows = {r.doc_id: r for r in sorted(every, key=lambda r: -r.n_words)}
    assert (rows[1].n_words, rows[2].n_words) == (0, 4)  # id 2 is given twice, see below
    assert (rows[3].n_words, rows[3].n_hit) == (3, 2) and rows[4].n_hit == 0 and rows[5].n_words == 0 and rows[0].n_words == 0
    assert rows[6].n_hit == 4 and rows[6].items_sha256 == hashlib.sha256(b"2").hexdigest()
    near = decontam.proximity_matches(docs(spark), spark.createDataFrame([(1, ["one", "four"]), (2, ["one", "eleven"])], "query_id long, terms array<string>"), 5).collect()
    assert [(r.query_id, r.first, r.last) for r in near] == [(1, 0, 3)]


def test_proximity_tries_every_span(spark):
    """Three terms, one repeated: the nearest posting of each is not always the one that fits."""
    spaced = ["x"] * 30
    spaced[8] = spaced[13] = "beta"
    spaced[10], spaced[14] = "alpha", "gamma"
    rows = spark.createDataFrame([(1, " ".join(spaced)), (None, " ".join(spaced)), (2, "beta alpha x x x gamma"), (3, "beta beta beta")], "doc_id long, text string")
    queries = spark.createDataFrame([(1, ["alpha", "beta", "gamma"]), (2, ["gamma"])], "query_id long, terms array<string>")
    got = decontam.proximity_matches(rows, queries, 5).collect()
    assert Counter((r.query_id, r.doc_id, r.first, r.last) for r in got) == Counter([(1, 1, 10, 14), (1, None, 10, 14), (2, 1, 14, 14), (2, None, 14, 14), (2, 2, 5, 5)])


def test_language(spark):
    model = langid.train(["the house of the man is here"] * 5 + ["das haus und der mann ist hier"] * 5, ["en"] * 5 + ["de"] * 5)
    got, score = model.documents([None, "", "12 ..", "the man", "der mann"])
    assert got == ["und", "und", "und", "en", "de"] and all(0 <= s <= 1 for s in score)
    assert langid.train([], []).documents(["a"]) == (["und"], [0.0])


def test_chunks(spark):
    text = " ".join(hashlib.sha1(bytes([i])).hexdigest() for i in range(60))
    a, b, c = chunks.fingerprints([text, "inserted " + text, text])
    assert a == c and chunks.likeness(a, b) > 0.8 and sum(a.values()) == len(text)
    rows = {r.doc_id: r for r in chunks.fingerprint_documents(spark.createDataFrame([(5, text), (9, None), (7, "abc")], "doc_id long, text string")).collect()}
    order = [(9, ""), (7, "abc"), (5, text)]
    for k, (i, t) in enumerate(order):
        assert rows[i].edited_sha256 == hashlib.sha256(chunks.edited(t, order[(k + 1) % 3][1]).encode()).hexdigest()


def test_urls(spark):
    pages = spark.createDataFrame([(1, "http://a.net/x"), (2, "https://www.Example.NET/en/1?q"), (3, "http://example.com/de/"), (4, None), (5, "nonsense"), (6, "http://net"), (6, "http://net")], "page_id long, url string")
    rules = spark.createDataFrame([("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block")], "host string, path string, verdict string")
    got = sorted((r.page_id, r.rule or "", r.verdict) for r in urls.judge(pages, rules).collect())
    assert got == [(1, "net/", "block"), (2, "example.net/en/", "allow"), (3, "example.com/de/", "block"), (4, "", "allow"), (5, "", "allow"), (6, "", "allow"), (6, "", "allow")]
    assert urls.judge(pages, rules.limit(0)).where("verdict = 'allow'").count() == 7


def test_warc(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "<a>"), (2, None, "<a>"), (3, "v\n", None), (4, "w", "")], "page_id long, url string, html string")
    made = warc.write(pages)
    rows = {r.page_id: r for r in warc.read(made, payloads=True).collect()}
    assert (rows[1].record_type, rows[1].refers_to, rows[2].record_type, rows[3].refers_to) == ("revisit", 2, "response", 4)
    warc.export(made, str(tmp_path))
    assert warc.read(warc.files(spark, str(tmp_path))).count() == 4


def test_shards(spark, tmp_path):
    for n in (1, 2, 5, 1000):
        slots = shards.permute(np.arange(n), n)
        assert sorted(slots.tolist()) == list(range(n)) and (shards.permute(slots, n, back=True) == np.arange(n)).all()
    made = shards.materialise(docs(spark))
    rows = shards.records(made).collect()
    shards.export(made, str(tmp_path))
    assert [s for s, _, _ in shards.resume(str(tmp_path), 3)] == list(range(3, len(rows)))
    assert shards.records(shards.materialise(docs(spark).limit(0))).count() == 0


def test_shards_are_placed_once_and_dealt_evenly(spark):
    runs = spark.sparkContext.accumulator(0)

    def place(batches):
        for pdf in batches:
            runs.add(len(pdf))
            yield pdf

    rows = spark.range(40 * 9).selectExpr("id AS slot", "id DIV 9 AS shard").repartition(3)
    parts = shards.dealt(rows.mapInPandas(place, "slot long, shard long"), 4).rdd.mapPartitions(lambda p: [sorted({r.shard for r in p})]).collect()
    assert runs.value == 40 * 9
    assert sorted(s for p in parts for s in p) == list(range(40)) and [len(p) for p in parts] == [10] * 4


def test_encoder_equals_the_plain_one():
    encode = shards.Encoder(bpe.vocabulary_path("byte_bpe_50k.tiktoken"))
    for t in [t or "" for t in TEXTS] + ["\0\0", " \r\n\t\u3000\x85 x", "<|endoftext|>", "\U0001F600é" * 50]:
        ids = encode(t)
        assert ids.dtype == np.dtype("<u2") and ids.tolist() == [*encode.encoding.encode_ordinary(t), shards.END]


def test_shards_keep_null_ids(spark, tmp_path):
    rows = [(None, "a b c"), (None, None), (2**60 + 1, "d"), (0, "e")]
    made = shards.materialise(spark.createDataFrame(rows, "doc_id long, text string"))
    assert Counter(r.doc_id for r in shards.records(made).collect()) == Counter(i for i, _ in rows)
    shards.export(made, str(tmp_path))
    assert Counter(i for _, i, _ in shards.resume(str(tmp_path), 0)) == Counter(i for i, _ in rows)


def test_tool_calls(spark):
    calls = spark.createDataFrame([(1, "a", 0, "t", '{"x": 1.0}', ["b"]), (1, "b", 1, "t", "{bad", []), (2, "a", 0, "t", "{}", ["a"])], toolcalls.CALL)
    results = spark.createDataFrame([(1, "a", 5, "r"), (9, "z", 0, "o")], toolcalls.RESULT)
    got = {(r.conv_id, r.call_id): (r.status, r.order_no) for r in toolcalls.format_calls(calls, results, {}).collect()}
    assert got == {(1, "b"): ("invalid", 0), (1, "a"): ("ok", 1), (2, "a"): ("cycle", None), (9, "z"): ("orphan", None)}
    assert toolcalls.canonical({"b": [1.0, 1e21, None, True], "a": "é"}) == '{"a":"é","b":[1,1e+21,null,true]}'


def test_attention_gradient_and_windows():
    m = Attention(12, inputs=12)
    rng = np.random.default_rng(0)
    x, y = rng.integers(0, 12, (2, 8)), rng.integers(0, 12, (2, 8))
    v = np.ones((2, 8), bool)
    _, g = m.gradient(x, y, v)
    i = int(np.abs(g).argmax())
    kept = m.flat[i]
    m.flat[i] = kept + 1e-2
    up = m.gradient(x, y, v)[0]
    m.flat[i] = kept - 1e-2
    assert abs((up - m.gradient(x, y, v)[0]) / 2e-2 - g[i]) < 1e-2 * abs(g[i]) + 1e-3
    text, start, skip = windows(np.array([1, 64, 65, 300]))
    for t, n in enumerate((1, 64, 65, 300)):
        seen = Counter(p for s, k in zip(start[text == t], skip[text == t]) for p in range(s + k, min(n, s + WINDOW)))
        assert seen == Counter(range(n))


def test_lm_learns_every_subword_id():
    from comove.llm import lm

    sizes = np.array([0, 1, WINDOW, 5 * WINDOW + 7])
    flat, at = [], 1
    for n in sizes:
        flat += [lm.END, *range(at, at + n), lm.END]
        at += n
    for overlap in (0, None):
        x, y, ok, text = lm.batches_of(np.array(flat), sizes, overlap)
        assert Counter(y[ok].tolist()) == Counter([*range(1, at), *[lm.END] * len(sizes)])
        assert Counter(text[np.nonzero(ok)[0]].tolist()) == Counter(dict(enumerate((sizes + 1).tolist())))
        assert x.shape[1] == WINDOW == 64 and lm.CLASSES == 256


def literal_log10(p, ids, targets):
    """One place at a time, from the definition."""
    d, heads = 32, 2
    x = np.array([p["emb"][i] for i in ids], np.float64) + p["pos"][: len(ids)]
    at = len(ids) - 1
    told = np.zeros(d)
    for h in range(heads):
        own = slice(h * d // heads, (h + 1) * d // heads)
        q = (x[at] @ p["q"])[own]
        raw = [float(q @ (x[j] @ p["k"])[own]) / np.sqrt(d // heads) for j in range(at + 1)]
        share = np.exp(np.array(raw) - max(raw))
        share /= share.sum()
        told[own] = sum(share[j] * (x[j] @ p["v"])[own] for j in range(at + 1))
    y = x[at] + told @ p["o"]
    z = y + np.maximum(y @ p["w1"] + p["b1"], 0) @ p["w2"]
    logits = z @ p["u"] + p["b"]
    return (logits - logits.max() - np.log(np.exp(logits - logits.max()).sum())) / np.log(10)


def test_lm_score_equals_literal_attention(spark):
    """Every id scored once, by a literal forward pass over its window; probabilities of
    all ids of the vocabulary sum to one."""
    from comove.llm import lm

    texts = ["the cat sat on the mat and looked at the dog " * 9, "a dog", None, "unseen words of the house"]
    frame = docs(spark, texts)
    fitted = lm.fit(frame)
    t, model, ids = fitted.tables, Attention(lm.CLASSES, fitted.flat), lm.Subwords(fitted.path)
    got = [(r.doc_id, r.score) for r in lm.score_with(frame.withColumn("held_out", frame.doc_id < 0), fitted).collect()]
    want = []
    for i, text in [*enumerate(texts), (2, "a b c d")]:
        flat = [lm.END, *(x for w in lm.tokens(text) for x in ids(w)), lm.END]
        total = 0.0
        for k in range(1, len(flat)):
            window = 0 if k <= 64 else -(-(k - 64) // 48)  # the first window that holds the target
            before = flat[window * 48 : k]
            logs = literal_log10(model.p, [t.row_of[x] for x in before], None)
            total += logs[t.class_of[flat[k]]] + t.log_id[flat[k]]
        want.append((i, total))
    for (i, a), (j, b) in zip(sorted(got), sorted(want)):
        assert i == j and abs(a - b) < 1e-3 * abs(b) + 1e-4
    logs = literal_log10(model.p, [0], None)
    assert abs((10.0 ** (logs[t.class_of] + t.log_id)).sum() - 1) < 1e-6


def test_lm_scores(spark):
    from pyspark.sql import functions as F

    from comove.llm import lm
    from comove.llm.common import held_by_crc

    texts = [None, "", "The cat  sat", "the dog sat", "cat"] * 6
    rows = lm.score(docs(spark, texts), held_by_crc(F.col("doc_id"), 10, 0)).collect()
    count = Counter()
    every = list(enumerate(texts)) + [(2, "a b c d")]
    for i, t in every:
        if zlib.crc32(str(i).encode()) % 10:
            count.update([*(t or "").lower().split(), None])
    total, kinds = sum(count.values()), len(count)
    want = defaultdict(list)
    for i, t in every:
        want[i].append(round(sum(np.log10((count[w] + 0.1) / (total + 0.1 * (kinds + 1))) for w in [*(t or "").lower().split(), None]), 5))
    got = defaultdict(list)
    for r in rows:
        got[r.doc_id].append(round(r.base_score, 5))
        assert r.train_tokens == total and r.score <= 0
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}


def test_the_lexicon_counts_the_words_of_all_texts(spark):
    """more texts than a sample took (20,000), every word of each is counted."""
    many = spark.range(0, 30_000, 1, 4).selectExpr("concat('every text, ', id, ' and tail', id % 3, '.') AS text")
    got = {r.word: r.n for r in bpe.frequent_words(many, bpe.vocabulary_path()).collect()}
    assert got == {"every": 30_000, " text": 30_000, ",": 30_000, " and": 30_000, " tail": 30_000, "0": 10_000, "1": 10_000, "2": 10_000, ".": 30_000}
    few = {r.word for r in bpe.frequent_words(many, bpe.vocabulary_path(), 7).collect()}
    assert {w for w, n in got.items() if n > 10_000} <= few <= set(got)


def test_words_are_counted_as_the_pattern_cuts_them():
    merger = bpe.Merger(bpe.vocabulary_path())
    odd = ["", " ", "a ", " a", "x\ny z", "it's we'll. 's", "  a", "a<|endoftext|>b c", "é, ü1 2x ê.", "q.. r?! \n", "a. b\n", "漢字 です。 ﬁx", "x ... y ÷ × z,", "tab\t s", "one\n\ntwo a b"]
    for texts in [*([t] for t in odd), odd, []]:
        got = Counter()
        for rows in bpe.word_counts(merger, texts):
            for word, n in zip(*(c.to_pylist() for c in rows.columns)):
                got[word] += n
        assert got == Counter(w for t in texts for w in merger.pieces(t))
