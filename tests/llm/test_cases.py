"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns
of every operator, and brute-force versions of whole results."""

import base64
import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from comove.llm import bpe, chunks, common, decontam, jaccard, langid, lm, q_decontam, q_jaccard, q_langid, q_toolcalls, shards, toolcalls, urls, warc

BIG = 2**60 + 1
LONG = " ".join(f"w{i % 977}x{i % 31}" for i in range(30_000))
ROWS = [(None, None), (None, "same words here and there"), (None, "same words here and there"), (BIG, "Same  words here and there"), (BIG, ""), (1, None), (2, "x"), (2, "x"), (3, LONG), (4, LONG + " tail"), (5, "   "), (6, "é ñ 日本語 \U0001F600 12 ...")]


def docs(spark, rows=ROWS):
    """With columns that other code uses as names of its own."""
    extra = "text string, lang string, score double, lang_pred string, row long, n_tokens int, run int, known boolean, term string, pos int, held_out string"
    return spark.createDataFrame([(i, t, "en", 0.5, "p", 9, 1, 2, False, "t", 3, "h") for i, t in rows], "doc_id long, " + extra)


IDS = Counter(i for i, _ in ROWS)


def ids_of(rows):
    return Counter(r.doc_id for r in rows)


OPERATORS = {
    "op1": lambda d: lm.score(d, F.lit(False)),
    "op2": lambda d: jaccard.join_classes(d.drop("row"), 3, 90, 100),
    "op3": chunks.fingerprint_documents,
    "op6": lambda d: langid.predict(d, langid.train(["the man is here", "der mann ist hier"], ["en", "de"]), ["doc_id", "score", "lang", "row"]),
    "op8": bpe.encode_documents,
    "op10": lambda d: decontam.contamination(d, d.sparkSession.createDataFrame([(1, "same words"), (None, None), (2, "")], "item_id long, text string")),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_every_row_has_its_result(spark, name):
    got = OPERATORS[name](docs(spark)).collect()
    assert ids_of(got) == IDS
    assert OPERATORS[name](docs(spark).limit(0)).count() == 0
    only = OPERATORS[name](docs(spark, [(None, "some words of a text")])).collect()
    assert ids_of(only) == {None: 1}


def test_training_order_cases(spark):
    from tiktoken import Encoding  # noqa: F401  the public vocabulary is read by it

    got = shards.records(shards.materialise(docs(spark))).collect()
    assert ids_of([r for r in got if r.seq_no == 0]) == IDS
    assert sorted(r.slot for r in got) == list(range(len(got))) and all(r.offset == r.slot % shards.SHARD * shards.STRIDE for r in got)


def test_training_order_reads_back_every_token(spark, monkeypatch):
    """Brute force: each document's sequences in order are its tokens and one end; the
    body of a shard holds every record at its stride."""
    monkeypatch.setattr(shards, "SHARD", 7)
    rows = [(i, " ".join(f"w{(i * 7 + j) % 50}" for j in range(i * 40))) for i in range(30)]
    made = shards.materialise(docs(spark, rows))
    encode = shards.Encoder(bpe.vocabulary_path("byte_bpe_50k.tiktoken"))
    found: dict[int, dict[int, list]] = {}
    for shard in made.collect():
        assert len(shard.body) == shard.records * shards.STRIDE
        for k in range(shard.records):
            r = np.frombuffer(shard.body[k * shards.STRIDE : (k + 1) * shards.STRIDE], shards.RECORD)[0]
            found.setdefault(int(r["doc_id"]), {})[int(r["number"])] = r["ids"][: r["tokens"]].tolist()
    for i, t in rows:
        assert [x for k in sorted(found[i]) for x in found[i][k]] == encode(t).tolist()
    later = shards.records(made, first_slot=10).collect()
    assert sorted(r.slot for r in later) == list(range(10, sum(map(len, found.values()))))


def test_fingerprints_follow_the_next_document(spark):
    """Brute force over all contract columns, null ids, repeats and many runs."""
    rng = random.Random(4)
    rows = [(rng.choice([None, 7, 7, 7, rng.randrange(1000), BIG + rng.randrange(9)]), " ".join(f"w{rng.randrange(300)}" for _ in range(rng.randrange(120)))) for _ in range(60)]
    frame = docs(spark, rows)
    spots = {r.text: r.s for r in frame.select("text", F.xxhash64("text").alias("s")).collect()}
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, spots[r[1]], r[1]), reverse=True)
    prints = [chunks.fingerprints([t])[0] for _, t in order]
    want = []
    for k, (i, t) in enumerate(order):
        after = order[(k + 1) % len(order)]
        changed = chunks.edited(t, after[1])
        own, new = prints[k], chunks.fingerprints([changed])[0]
        want.append((i, len(t), hashlib.sha256(changed.encode()).hexdigest(), chunks.to_text(own), chunks.to_text(new), chunks.likeness(own, new), chunks.likeness(own, prints[(k + 1) % len(order)])))
    got = [tuple(r) for r in chunks.fingerprint_documents(frame.repartition(3)).collect()]
    assert Counter(got) == Counter(want)


def test_archives_cases(spark):
    pages = [(None, None, "<a>"), (None, "u", "<a>"), (1, "u", "<a>"), (BIG, "v", "<a>"), (BIG, "v", "<a>"), (2, "w", None), (3, "x", ""), (None, "y", "alone"), (4, "z", "<b>" * 100_000)]
    frame = spark.createDataFrame([(*p, "r", 1) for p in pages], "page_id long, url string, html string, refers_to string, digest int")
    rows = warc.read(warc.write(frame, archive_bytes=50), payloads=True).collect()
    want = []
    for i, _, html in pages:
        raw = (html or "").encode()
        first = max((j for j, _, h in pages if (h or "") == (html or "") and j is not None), default=None)
        revisit = first is not None and first != i
        want.append((i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), "revisit" if revisit else "response", first if revisit else None))
    assert Counter((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in rows) == Counter(want)
    assert all(bytes(r.payload).decode() in {h or "" for _, _, h in pages} for r in rows if r.record_type == "response")
    assert warc.read(warc.write(frame.limit(0))).count() == 0


def test_url_rules_cases(spark):
    pages = spark.createDataFrame([(None, None, 1), (None, "http://a.net/" + "x" * 50_000, 1), (2, "", 1), (2, "", 1)], "page_id long, url string, verdict int")
    rules = spark.createDataFrame([("net", "/", "block"), ("net", "/", "block")], "host string, path string, verdict string")
    assert Counter((r.page_id, r.verdict) for r in urls.judge(pages, rules).collect()) == Counter([(None, "allow"), (None, "block"), (2, "allow"), (2, "allow")])
    assert urls.judge(pages.limit(0), rules).count() == 0


CALLS = "conv_id long, call_id string, turn long, name string, arguments string, after array<string>, status string"
RESULTS = "conv_id long, call_id string, turn long, content string, order_no int"


def test_calls_that_have_no_json_form(spark):
    odd = ['{"x":1e999}', '{"x":"\\ud800"}', '{"\\udfff":1}', "NaN", "[" * 100_000, None, "", '{"x":' + "9" * 5000 + "}"]
    calls = spark.createDataFrame([(BIG, f"c{i}", i, "t", a, None, "s") for i, a in enumerate(odd)] + [(None, None, None, None, '{"x": 2.50}', [None, "gone"], "s")], CALLS)
    schema = {"t": {"type": "object", "properties": {"x": {"type": "integer"}}}}
    got = {r.call_id: r for r in toolcalls.format_calls(calls, spark.createDataFrame([], RESULTS), schema).collect()}
    assert all(got[f"c{i}"].status == "invalid" and '"arguments":null' in got[f"c{i}"].json and got[f"c{i}"].order_no == i for i in range(len(odd)))
    assert (got[None].conv_id, got[None].status) == (None, "cycle")  # a null name names the call without an id: itself
    none = toolcalls.format_calls(calls.limit(0), spark.createDataFrame([], RESULTS), schema)
    assert none.count() == 0


def brute_order(calls):
    """Times by repeated passes over all calls."""
    turns = {c: t for c, t, _ in calls}
    after = {c: {p for p in a if p in turns} for c, _, a in calls}
    time = {}
    while True:
        free = [c for c in turns if c not in time and after[c] <= time.keys()]
        if not free:
            break
        for c in free:
            time[c] = max([turns[c], *(time[p] + 1 for p in after[c])])
    return {c: k for k, (_, _, c) in enumerate(sorted((t, turns[c], c) for c, t in time.items()))}


@pytest.mark.parametrize("one_task", [50_000, 3])
def test_call_order_equals_brute_force(spark, monkeypatch, one_task):
    monkeypatch.setattr(toolcalls, "ONE_TASK", one_task)
    rng = random.Random(one_task)
    rows, want = [], {}
    for conv in range(12):
        n = rng.randrange(1, 12)
        calls = [(f"k{j:02d}", j, [f"k{rng.randrange(n + 1):02d}" for _ in range(rng.randrange(3))] if rng.random() < 0.3 else [f"k{j - 1:02d}"] * (j > 0)) for j in range(n)]
        want |= {(conv, c): k for c, k in brute_order(calls).items()}
        rows += [(conv, c, t, "t", "{}", a, "s") for c, t, a in calls]
    got = toolcalls.format_calls(spark.createDataFrame(rows, CALLS).repartition(3), spark.createDataFrame([], RESULTS), {}).collect()
    assert {(r.conv_id, r.call_id): r.order_no for r in got if r.order_no is not None} == want
    for r in got:
        assert (r.status == "cycle") == (r.order_no is None)


def test_conversations_are_ordered_against_turns(spark, tmp_path):
    turns = [(1, 0, "system", "be kind"), (1, 1, "user", "a"), (1, 2, "assistant", "b"), (1, 3, "user", "c"), (2, 0, "user", "d"), (2, 1, "assistant", None), (2, 2, "user", "e")]
    spark.createDataFrame(turns, "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    got = {r.call_id: (r.order_no, r.status) for r in q_toolcalls.query(spark, str(tmp_path)).collect()}
    # the system's call waits for the first question; at one time the earlier turn comes first
    assert got == {"1:1": (0, "ok"), "1:0": (1, "unanswered"), "1:3": (2, "unanswered"), "2:0": (0, "ok"), "2:2": (1, "unanswered")}


def test_expected_transitions_equal_enumeration():
    from itertools import product

    rng = np.random.default_rng(5)
    psi, trans, lengths = rng.random((3, 5, 3)) + 0.1, rng.random((3, 3)) + 0.1, np.array([5, 1, 3])
    psi[1, 1:] = psi[2, 3:] = 1.0
    post, expected = langid.passes(psi, lengths, trans, pairs=True)
    want = np.zeros((3, 3))
    for b, n in enumerate(lengths):
        weight, places, pairs = 0.0, np.zeros((n, 3)), np.zeros((3, 3))
        for tags in product(range(3), repeat=int(n)):
            w = np.prod([psi[b, i, t] for i, t in enumerate(tags)]) * np.prod([trans[s, t] for s, t in zip(tags, tags[1:])])
            weight += w
            for i, t in enumerate(tags):
                places[i, t] += w
            for s, t in zip(tags, tags[1:]):
                pairs[s, t] += w
        assert np.allclose(post[b, :n], places / weight, atol=1e-6)
        want += pairs / weight
    assert np.allclose(expected, want)


def test_language_on_held_out_rows(spark):
    words = {"en": "the of and house man with water here is was".split(), "de": "der die und haus mann mit wasser hier ist war".split()}
    rng = random.Random(1)
    rows = [(i if i % 9 else None, " ".join(rng.choices(words[lang], k=rng.randrange(3, 30))), lang) for i in range(300) for lang in words]
    frame = spark.createDataFrame([(*r, 0.1, "q") for r in rows], "doc_id long, text string, lang string, score double, lang_pred string")
    model = langid.fit(frame, F.col("doc_id") % 3 > 0, per_language=100)
    got = langid.predict(frame, model, ["doc_id", "lang", "score"]).where("doc_id % 3 = 0 or doc_id is null").collect()
    assert np.mean([r.lang == r.lang_pred for r in got]) > 0.95 and all(0 <= r.score <= 1 for r in got)
    mixed = langid.label_words(spark.createDataFrame([(1, "the house of water und der mann ist hier")], "doc_id long, text string"), model).orderBy("word_no").collect()
    assert [r.lang for r in mixed] == ["en"] * 4 + ["de"] * 5
    kept = q_langid.stage(spark, frame.unionByName(spark.createDataFrame([(7, None, "en", 0.1, "q"), (8, "12", None, 0.1, "q")], frame.schema)), "")
    assert kept.columns == frame.columns and kept.count() == len(rows) and kept.where("score = 0.1 and lang_pred = 'q'").count() == len(rows)


def brute_contamination(texts, items, width=13, span=13):
    import re

    cut = lambda t: [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")) if w]
    own = list({(i, tuple(cut(t))) for i, t in items if cut(t)})
    held = Counter(w for _, ws in own for w in set(ws))
    out = []
    for i, t in texts:
        w, hit, names, near = cut(t), set(), set(), set()
        for name, ws in own:
            n = min(width, len(ws))
            windows = {ws[k : k + n] for k in range(len(ws) - n + 1)}
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in windows:
                    hit |= set(range(k, k + n))
                    names.add(str(name))
            rare = {x for _, x in sorted((held[x], x) for x in set(ws))[:3]}
            if any(rare <= set(w[k : k + span]) for k in range(len(w))):
                near.add(name)
        out.append((i, len(w), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w), len(near)))
    return out


@pytest.mark.parametrize("few", [300_000, 0])
def test_contamination_equals_brute_force(spark, monkeypatch, few):
    """Also with every small table shuffled instead of broadcast."""
    monkeypatch.setattr(decontam, "BROADCAST_ROWS", few)
    rng = random.Random(8)
    draw = lambda n: [rng.choice("a b c d e f g h i j".split()) + rng.choice(["", "1", "é"]) for _ in range(n)]
    items = [(k, " ".join(draw(rng.choice([1, 2, 3, 12, 13, 14, 20])))) for k in range(25)] + [(3, "a b"), (3, "a b"), (40, None), (41, "..")]
    texts = []
    for k in range(60):
        w = draw(rng.randrange(40))
        for _ in range(rng.randrange(3)):
            at = rng.randrange(len(w) + 1)
            w[at:at] = rng.choice(items[:25])[1].split()
        texts.append((k if k % 7 else None, rng.choice([" ", "-", "  \n"]).join(w).upper() + rng.choice(["", "!"])))
    texts += [(5, texts[5][1]), (1, None), (1, "")]
    got = decontam.contamination(docs(spark, texts), spark.createDataFrame([(*i, 1) for i in items], "item_id long, text string, doc_id int")).drop("row").collect()
    assert Counter(map(tuple, got)) == Counter(brute_contamination(texts, items))


def test_stages_equal_brute_force(spark, tmp_path):
    """Near copies, contamination and encoding, one after the other, as the pipeline does."""
    import corpus_pipeline

    rng = random.Random(2)
    vocabulary = [f"w{k}" for k in range(400)]
    base = [rng.choices(vocabulary, k=60) for _ in range(6)]
    rows = []
    for b in base:
        for c in range(4):
            w = list(b)
            w[rng.randrange(60)] = f"z{c}"
            rows.append((len(rows), " ".join(w)))
    rows += [(100, " ".join(rng.choices(vocabulary, k=50))), (101, "short one"), (102, None), (None, "no id but words of its own")]
    items = [(1, " ".join(base[0][5:25])), (2, "short one")]
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    frame = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = q_jaccard.stage(spark, frame, str(tmp_path))
    assert kept.columns == frame.columns
    sets = {r: frozenset(tuple(w[j : j + 5]) for j in range(max(0, len(w) - 4))) or frozenset([tuple(w)] if w else []) for r in rows for w in [(r[1] or "").split()]}
    comp = {r: r for r in rows}
    for _ in rows:
        for a in rows:
            for b in rows:
                if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                    comp[a] = comp[b] = min(comp[a], comp[b], key=lambda r: (r[0] is None, r[0] or 0))
    first = [r for r in rows if not sets[r] or comp[r] == r]
    assert Counter((r.doc_id, r.text) for r in kept.collect()) == Counter(first)
    clean = q_decontam.stage(spark, kept, str(tmp_path))
    bad = {r[0] for r in brute_contamination(first, items) if r[5]}
    assert clean.columns == frame.columns and Counter((r.doc_id, r.text) for r in clean.collect()) == Counter(r for r in first if r[0] not in bad)
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe.vocabulary_path())
    coded = {r.doc_id: np.frombuffer(r.ids, "<u4").tolist() for r in corpus_pipeline.STAGES[-1][1](spark, clean, str(tmp_path)).collect()}
    assert coded == {i: library.encode(t or "", add_special_tokens=False).ids for i, t in first if i not in bad}
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "ngram_jaccard_join", "decontamination", "bpe_encoding"]


@pytest.mark.parametrize("stage", [q_jaccard.stage, q_decontam.stage, q_langid.stage])
def test_stages_take_empty_tables(spark, tmp_path, stage):
    spark.createDataFrame([(1, "a b c")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    frame = spark.createDataFrame([(1, "x", "en")], "doc_id long, text string, lang string").limit(0)
    got = stage(spark, frame, str(tmp_path))
    assert got.columns == frame.columns and got.count() == 0


def test_crc_of_held_out_rows(spark):
    from comove.llm.common import held_by_crc

    rows = spark.range(50).select(F.col("id").alias("doc_id"), held_by_crc(F.col("id"), 10, 0).alias("out")).collect()
    assert all(r.out == (zlib.crc32(str(r.doc_id).encode()) % 10 == 0) for r in rows)


def test_lean_tasks_drop_what_a_worker_held(spark):
    def hold(batches):
        for pdf in batches:
            common.held("codec", lambda: bytearray(10))
            yield pdf

    def look(batches):
        for pdf in batches:
            yield pdf.assign(id=len(common._held))

    rows = spark.range(0, 4, 1, 1)
    assert rows.mapInPandas(hold, "id long").count() == 4
    assert {r.id for r in rows.mapInPandas(common.lean(look), "id long").collect()} == {0}


def test_ids_without_decoded_texts(spark):
    both, ids = (bpe.encode_documents(docs(spark), with_ids=True, with_decoded=d) for d in (None, False))
    assert ids.columns == [c for c in both.columns if c != "decoded"]
    assert sorted(map(str, ids.collect())) == sorted(map(str, both.drop("decoded").collect()))
