"""Queries against plain versions of their results; nulls, ties, empty tables and clashing names in every stage."""

import random
import re
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from relaxq.llm import chat, components, decontam, langid, media, packing, pii, secret_scan, simhash, toxicity


def test_packing_batches_equal_a_plain_version(spark):
    rnd = random.Random(12)
    rows = [(rnd.choice([None, *range(40)]), "x" * rnd.choice([0, 1, 2, 3, 9, 30, 31, 80, 400])) for _ in range(500)] + [(7, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = packing.pack(df, buckets=3, token_budget=120, rows_per_range=60).collect()
    sizes = [(i, len(t or "") + 1) for i, t in rows]
    lengths = sorted({n for _, n in sizes})
    bounds = packing.optimal_boundaries(lengths, [sum(n == x for _, n in sizes) for x in lengths], 3)
    want = []
    for k, top in enumerate(bounds):
        low = bounds[k - 1] if k else 0
        mine = sorted(((i, n) for i, n in sizes if low < n <= top), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
        each = max(1, 120 // top)
        want += [(i, n, k, top, at // each, at % each) for at, (i, n) in enumerate(mine)]
    key = lambda r: tuple((x is not None, x or 0) for x in r)
    assert sorted(map(tuple, got), key=key) == sorted(want, key=key)
    words = spark.createDataFrame([("b", "x"), ("a", "yy")], "doc_id string, text string")
    assert {r["doc_id"] for r in packing.pack(words).collect()} == {"a", "b"}


def test_toxicity_query_equals_a_plain_version(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    chain = toxicity.train(docs, spark.read.parquet(f"{data}/labels.parquet"), toxicity.given_categories())
    k = len(chain.place)
    for r, d in zip(sorted(toxicity.query(spark, data).collect(), key=lambda r: r["doc_id"]), sorted(docs.collect(), key=lambda r: r["doc_id"]), strict=True):
        words = set(re.findall(r"[^\W\d_]+", (d["text"] or "").lower()))
        parts = {p for w in words for p in [w, *(f"^{w[:n]}" for n in (5, 6) if len(w) > n)]}
        seen = {chain.place[h] for h in map(__import__("xxhash").xxh32_intdigest, parts) if h in chain.place}
        probs = []
        for w in chain.weights:
            z = sum(w[i] for i in seen) + sum(a * p for a, p in zip(w[k:-1], probs, strict=True)) + w[-1]
            probs.append(1 / (1 + np.exp(-z)))
        assert np.allclose([r[f"p_{n}"] for n in chain.names], probs) and r["rejected"] == (probs[-1] >= chain.threshold)


def test_toxicity_of_labels_that_training_never_saw(spark, data):
    big = data.replace("sf0.001", "sf0.1")  # 2,000 labels to learn from; the smaller tables have 200
    docs, labels = spark.read.parquet(f"{big}/documents.parquet"), spark.read.parquet(f"{big}/labels.parquet")
    half = F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0
    chain = toxicity.train(docs, labels.where(half), toxicity.given_categories())
    said = toxicity.predict(docs, chain).join(labels.where(~half), "doc_id")
    toxic, clean = said.where("toxic = 1"), said.where("toxic = 0")
    assert toxic.where("rejected").count() >= 0.8 * toxic.count() and clean.where("rejected").count() <= 0.02 * clean.count()


def test_language_query_equals_a_plain_version(spark, data):
    rows = spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text", "lang").collect()
    book = langid.Codebook()
    held = {r["doc_id"]: zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2 for r in rows}

    def plain(text):
        x = [int(c) for c in langid.letters(text or "")]
        out = np.zeros(langid.DIM)
        for a, b, c in zip(x, x[1:], x[2:]):
            out += np.roll(book.of_letter(a), 2).astype(int) * np.roll(book.of_letter(b), 1) * book.of_letter(c)
        return out

    few = [r for r in rows if r["doc_id"] % 5 == 0]
    protos = {}
    for lang in sorted({r["lang"] for r in rows if r["lang"]}):
        protos[lang] = langid.bundle(book, [r["text"] for r in rows if r["lang"] == lang and r["text"] is not None and not held[r["doc_id"]]]).sum(axis=0)
    got = {r["doc_id"]: r for r in langid.query(spark, data).collect()}
    for r in few:
        v = plain(r["text"])
        cosine = {k: float(v @ p / np.linalg.norm(v) / np.linalg.norm(p)) if v.any() else 0.0 for k, p in protos.items()}
        best = max(cosine, key=cosine.get) if v.any() else "und"
        assert (got[r["doc_id"]]["held_out"], got[r["doc_id"]]["lang_pred"]) == (held[r["doc_id"]], best)
        assert abs(got[r["doc_id"]]["score"] - max(0.0, cosine.get(best, 0.0))) < 1e-6


def test_secret_forest_on_unseen_families(spark):
    """Families that training left out: their values, and the words around them, are new."""
    corpus = secret_scan.word_list(spark)
    for out, least in ((["bearer", "chat_token", "uuid", "slug"], 0.9), (["cloud_key", "password", "path", "rule"], 0.9)):
        model = secret_scan.train(secret_scan.labelled_findings(spark, 3000, [f for f in secret_scan.FAMILIES if f not in out]), corpus=corpus)
        held = secret_scan.with_features(secret_scan.labelled_findings(spark, 800, out), corpus).withColumn("said", secret_scan.forest_column(model) >= 0.5)
        right = held.agg(F.avg((F.col("said") == (F.col("label") == 1)).cast("int"))).first()[0]
        assert right >= least


def test_secret_corpus_counts(spark):
    docs = spark.createDataFrame([(1, "aab aab x"), (2, "Aab ba"), (3, None), (4, "aab\n12"), (4, "")], "doc_id long, text string")
    corpus = secret_scan.corpus_of(docs)
    assert {tuple(r) for r in corpus.dictionary.collect()} == {("aab", 3)}
    # aa 3, ab 3, ba 1: six transitions from a, one from b
    assert np.allclose(np.exp([corpus.transitions[0], corpus.transitions[1], corpus.transitions[26]]), [4 / 32, 4 / 32, 2 / 27])
    assert secret_scan.corpus_of(docs.limit(0)).dictionary.count() == 0
    found = spark.createDataFrame([("aabZz9", "x ", None), ("aabZz9", None, None), ("z" * 200_000, "", "s")], "value string, before string, source string")
    rows = secret_scan.with_features(found, corpus).select("value", "word_cover", "transitions").collect()
    assert sorted(round(r["word_cover"], 3) for r in rows) == [0.0, 0.5, 0.5]


def test_turns_without_conversation_are_kept(spark):
    rows = [(0, 0, "user", "hi"), (1, 0, "user", "hi"), (None, 0, "user", "lost"), (None, 1, "assistant", "x" * 300_000)]
    df = spark.createDataFrame([(*r, "c") for r in rows], "conv_id long, turn long, role string, text string, prompt string")
    got = {r["pair_id"]: r for r in chat.preference_pairs(chat.neighbours(df)).collect()}
    assert got[None]["status"] == "no rejected" and "lost" in got[None]["chosen"] and "x" * 300_000 in got[None]["chosen"] and got[0]["status"] == "identical"


def test_values_that_a_fuller_neighbour_probes(spark):
    """Half values with few entries of their own, one bit away from one with very many."""
    rnd = random.Random(4)
    full, near = 0b11, 0b111  # even and odd parity
    fps = {(rnd.getrandbits(32) << 32) | full for _ in range(60)} | {(rnd.getrandbits(32) << 32) | near for _ in range(12)}
    some = sorted(fps)
    fps |= {f ^ (1 << 40) for f in some[:20]} | {f ^ (0b101 << 35) ^ 0b100 for f in some[20:40]}
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    nodes = dict(enumerate(sorted(fps)))
    df = spark.createDataFrame([(i, signed(f)) for i, f in nodes.items()], "node long, fp long")
    parent = {i: i for i in nodes}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in nodes:
        for j in nodes:
            if i < j and (nodes[i] ^ nodes[j]).bit_count() <= 3:
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    want = {i: root(i) for i in nodes}
    got = {i: i for i in nodes} | {r["node"]: r["component"] for r in components.components(simhash.links(df, bucket_pairs=16)).collect()}
    assert got == want


def test_media_of_clashing_columns(spark):
    df = spark.createDataFrame([(1, "a", "x"), (1, "a", "x")], "doc_id long, text string, n_bytes string")
    stored = media.store(df)
    assert [r["n_bytes"] for r in media.features(stored).collect()] == [1, 1]
    assert "n_bytes" not in media.features(stored.withColumn("n_bytes", F.lit("x"))).columns


def test_address_list_costs_its_length(spark):
    text = " ".join(f"u{i}@h{i}.example.org word" for i in range(40_000))
    began = time.perf_counter()
    spans = pii.base_spans(text)
    assert len(spans) == 40_000 and len(pii.outer_terms(text, spans)) == 40_000
    assert time.perf_counter() - began < 5
    near = text + " more"
    common = [(10 + i, f"the tree word and {i}") for i in range(300)]
    df = spark.createDataFrame([(0, text), (1, near), *common], "doc_id long, text string")
    found = {r["doc_id"]: r for r in pii.find(df).collect()}  # two texts with 40,000 entities in common are one class
    assert len(found[0]["base"]) == len(found[1]["base"]) == 40_000 and not found[10]["terms"]


def test_terms_are_generalised_before_they_are_removed(spark):
    common = "the red house stands near a green tree"
    rows = [(0, f"{common} Zorblat kim@home.example.org {common}"), (1, f"{common} Treemond a.b@x.org")] + [(10 + i, f"{common} treetop treeline {i}") for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = {r["doc_id"]: r["terms"] for r in pii.find(df).collect()}
    assert [t["action"] for t in found[0]] == [""] and [t["action"] for t in found[1]] == ["tree*"]
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(df).collect()}
    assert clean[0] == f"{common}  [EMAIL] {common}" and clean[1] == f"{common} [tree*] [EMAIL]"


def test_disclosing_terms_of_planted_people(spark):
    """Names that stand beside one person's address only: found; words of the whole corpus: not."""
    rnd = random.Random(2)
    vocabulary = ["".join(rnd.choice("abcdefghij") for _ in range(6)) for _ in range(300)]
    prose = lambda n: " ".join(rnd.choice(vocabulary) for _ in range(n))
    people = {i: ("".join(rnd.choice("klmnopqr") for _ in range(8)), f"p{i}@mail.example.org") for i in range(30)}
    rows = [(i, f"{prose(40)} {name} {prose(10)} {mail} {prose(30)} {name}") for i, (name, mail) in people.items()] + [(100 + i, prose(60)) for i in range(2000)]
    found = pii.find(spark.createDataFrame(rows, "doc_id long, text string")).where("terms is not null").collect()
    texts = dict(rows)
    said = [(r["doc_id"], texts[r["doc_id"]][t["start"] : t["end"]]) for r in found for t in r["terms"]]
    right = [x for x in said if x[1] == people[x[0]][0]]
    assert len(right) == 60 and len(right) >= 0.95 * len(said)


STAGE_DOCS = [
    (1, "plain words of a text about trees and houses and more of it", "en", "src", 10, 0.5),
    (1, "plain words of a text about trees and houses and more of it", "en", "src", 10, 0.5),
    (2, None, None, None, None, None),
    (3, "", "en", "src", 0, None),
    (None, "another text that stands alone and has no id at all, mail me@x.example.org", "en", "src", 5, 1.0),
    (4, "long " * 20_000, "en", "src", 100_000, 1.0),
]


@pytest.mark.parametrize("at", range(5))
def test_stages_on_odd_rows(spark, data, at):
    df = spark.createDataFrame(STAGE_DOCS, "doc_id long, text string, lang string, source string, n_chars long, component_id double")
    df = df.withColumns({c: F.lit("clash") for c in ("terms", "_hash", "_told", "_bad", "_gone", "rejected", "bucket", "item_id", "fp")})
    name, stage = corpus_pipeline.STAGES[at]
    got = stage(spark, df, data).collect()
    ids = sorted((r["doc_id"] is not None, r["doc_id"] or 0) for r in got)
    if name == "near_dedup":
        assert [i for _, i in ids] == [0, 1, 1, 2, 4]  # null and empty texts are alike
    else:
        assert [i for _, i in ids] == [0, 1, 1, 2, 3, 4]
    if name != "packing":
        assert set(got[0].asDict()) == set(df.columns)
    empty = stage(spark, df.limit(0), data)
    assert empty.count() == 0


def test_decontamination_of_short_items_in_one_pass(spark):
    items = spark.createDataFrame([(n, " ".join(f"w{n}x{i}" for i in range(n))) for n in range(1, 13)], "item_id long, text string")
    docs = spark.createDataFrame([(n, "pre " + " ".join(f"w{n}x{i}" for i in range(n)) + " post") for n in range(1, 13)] + [(99, "pre w5x0 w5x1 post")], "doc_id long, text string")
    got = {r["doc_id"]: (r["n_hit"], r["items"]) for r in decontam.report(docs, items).collect()}
    assert got == {n: (n, [str(n)]) for n in range(1, 13)} | {99: (0, [])}


def test_pipeline_gives_the_drivers_memory_back_between_stages(spark, data, monkeypatch):
    given = []
    monkeypatch.setattr(corpus_pipeline, "release", lambda s: given.append(s))
    corpus_pipeline.run(spark, data).count()
    assert len(given) == len(corpus_pipeline.STAGES) + 1 and set(given) == {spark}  # once more after training
