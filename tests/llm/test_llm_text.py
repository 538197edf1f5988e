"""Operators against brute force, round trips and held-out accuracy, on small fixtures."""

import hashlib
import random
import re
import struct
import zlib

import numpy as np
import pytest
import regex
import xxhash

from relaxq.llm import html_extract, langid, media, packing, pii, simhash, toxicity


# media
def test_png_round_trip_and_filters():
    rng = np.random.default_rng(1)
    for h, c in ((1, 3), (5, 3), (40, 1)):
        x = rng.integers(0, 256, (h, 64, c), dtype=np.uint8)
        assert (media.decode_png(media.encode_png(x)) == x).all()
    x = rng.integers(0, 256, (6, 8, 3), dtype=np.uint8)  # average and Paeth rows, written by a plain encoder
    rows, out = x.reshape(6, 24).astype(int), b""
    for r in range(6):
        kind = (3, 4, 0, 1, 2, 4)[r]
        up = rows[r - 1] if r else np.zeros(24, int)
        line = []
        for i in range(24):
            a, b, c = (rows[r][i - 3] if i > 2 else 0), up[i], (up[i - 3] if i > 2 else 0)
            p = a + b - c
            paeth = min((abs(p - a), 0, a), (abs(p - b), 1, b), (abs(p - c), 2, c))[2]
            line.append((rows[r][i] - (0, a, b, (a + b) // 2, paeth)[kind]) % 256)
        out += bytes([kind, *line])
    head = struct.pack(">IIBBBBB", 8, 6, 8, 2, 0, 0, 0)
    png = media.SIGNATURE + media._chunk(b"IHDR", head) + media._chunk(b"IDAT", zlib.compress(out)) + media._chunk(b"IEND", b"")
    assert (media.decode_png(png) == x).all()


@pytest.mark.parametrize("at", [0, 20, 45, -5])
def test_png_damage_is_found(at):
    png = bytearray(media.encode_png(np.zeros((3, 64, 3), np.uint8)))
    png[at] ^= 1
    with pytest.raises(ValueError):
        media.decode_png(bytes(png))


def test_media_operator(spark):
    texts = [None, "", "a" * 192, "é" * 5000, "x y z" * 100]
    df = spark.createDataFrame([(i, t, "clash") for i, t in enumerate(texts)] + [(4, texts[4], "again")], "doc_id long, text string, media string")
    rows = media.features(media.store(df)).collect()
    assert len(rows) == 6
    for r in rows:
        raw = (texts[r["doc_id"]] or "").encode()
        pay = raw + b" " * (-len(raw) % 192 if raw else 192)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(pay), hashlib.sha256(pay).hexdigest(), zlib.crc32(pay[-16:]))
    assert len({r["feature"] for r in rows if r["doc_id"] == 4}) == 1
    broken = spark.createDataFrame([(1, b"no"), (2, None)], "doc_id long, media binary")
    assert [r["error"] is not None for r in media.features(broken).collect()] == [True, True]
    assert media.features(media.store(df.limit(0))).count() == 0


# html
PAGE = """<html><head><title>t</title><script>var a="</p><article>";</script></head><body class="has-sidebar"><header>Top</header><nav><ul><li><a href=1>Menu</a></li></ul></nav>
<div class="cookie-notice">We use cookies</div><article><h1>The title</h1><p>First &amp; <b>long</b>   paragraph of the article<br>goes on here.<p>Short.</p>
<div class="ad">Buy now</div><form><label>Name</label><input></form><p>Last one &lt;ends&gt; with several more words in it.</p><section id="comments"><p>I disagree with all of it entirely.</p></section></article>
<aside><p>Related stories of the day and more</p></aside><footer>&copy; us</footer></body></html>"""


def test_main_text():
    want = "The title\n\nFirst & long paragraph of the article goes on here.\n\nShort.\n\nLast one <ends> with several more words in it."
    assert html_extract.main_text(PAGE) == want
    assert html_extract.main_text("") == "" and html_extract.main_text("<nav>x</nav>") == ""
    assert html_extract.main_text("just text &amp; more") == "just text & more"
    bare = "<body><div id=menu><a href=1>One</a> <a href=2>Two</a></div><div><div><p>" + "word " * 40 + "</p><p>Tiny.</p><p>" + "more " * 40 + "</p></div></div></body>"
    assert html_extract.main_text(bare).split("\n\n") == [("word " * 40).strip(), "Tiny.", ("more " * 40).strip()]


def test_smoothing_and_broken_markup():
    assert np.allclose(html_extract.smoothed_ratios(np.full(9, 3.0)), 3.0)
    assert html_extract.content_lines(np.array([0.0, 0, 0, 0, 0, 50, 60, 50, 0, 0, 0, 0, 0]))[5:8].all()
    for bad in ("<p", "<<<>>>", "</div></p>text", "<p>" * 3000 + "deep", "&#xffffff;"):
        assert isinstance(html_extract.main_text(bad), str)


def test_html_operator(spark):
    df = spark.createDataFrame([(1, PAGE, "u"), (2, None, None), (1, PAGE, "u")], "page_id long, html string, url string")
    got = html_extract.extract_with(df, "url").collect()
    assert len(got) == 3 and {r["text"] for r in got if r["page_id"] == 2} == {""}
    assert html_extract.extract(df).where("page_id = 1").first()["text"] == html_extract.main_text(PAGE)


# simhash
def plain_fp(text, width=3):
    w = [x for x in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text)) if x]
    s = [" ".join(w[i : i + width]) for i in range(len(w) - width + 1)] if len(w) >= width else ([" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprint():
    for t in ("", " \t", "One", "A b", "the cat sat on the mat the cat sat", "É é Ü x " * 30, "x " * 40_000):
        assert simhash.fingerprint(t) == plain_fp(t)


def components(fps, radius=3):
    ids = sorted(fps)
    parent = {i: i for i in ids}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a in ids:
        for b in ids:
            if a < b and bin((fps[a] ^ fps[b]) & (2**64 - 1)).count("1") <= radius:
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    return {i: root(i) for i in ids}


@pytest.mark.parametrize("limit", [1, 3, 10_000])
def test_links_give_all_components(spark, limit):
    """Crowded buckets (low limit) and pairs (high limit) must agree with brute force."""
    rnd = random.Random(limit)
    fps = {}
    for base in (rnd.getrandbits(64) for _ in range(6)):
        for _ in range(10):
            base ^= sum(1 << b for b in {rnd.randrange(64) for _ in range(rnd.randint(0, 4))})
            fps[len(fps)] = base
    uniq = {}
    for i, f in sorted(fps.items()):
        uniq.setdefault(f, i)
    rows = [(i, f - (1 << 64) if f >> 63 else f) for f, i in uniq.items()]
    df = spark.createDataFrame(rows, "node long, fp long")
    from relaxq.llm.components import components as spark_components

    got = {r["node"]: r["component"] for r in spark_components(simhash.links(df, limit)).collect()}
    want = components({i: f for f, i in uniq.items()})
    assert {i: got.get(i, i) for i in want} == want


def test_near_duplicates(spark):
    long = " ".join(f"w{i}" for i in range(400))
    rows = [(5, long, "a"), (2, long, "b"), (9, long + " tail", "c"), (7, None, "d"), (8, "", "e"), (1, "other text altogether here", "f"), (1, "other text altogether here", "f")]
    df = spark.createDataFrame(rows, "doc_id long, text string, fp string")
    got = {(r["doc_id"], r["component_id"]) for r in simhash.near_duplicates(df).collect()}
    want = components({r[0]: plain_fp(r[1] or "") for r in rows})
    assert got == set(want.items()) and simhash.near_duplicates(df).count() == 7
    assert simhash.near_duplicates(df.limit(0)).count() == 0
    assert simhash.keep_one(df).columns == df.columns


# pii
KIND_PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def plain_spans(text):
    out = []
    for k, p in KIND_PATTERNS.items():
        for m in regex.finditer(p, text):
            digits = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m[0].split(".")) if k == "ip" else 0, "card": 14 <= len(digits) <= 19 and pii.luhn(digits), "phone": 10 <= len(digits) <= 15}[k]
            if ok:
                out.append((k, m.start(), m.end()))
    return sorted(out, key=lambda s: (s[1], list(KIND_PATTERNS).index(s[0])))


def test_base_spans_equal_the_patterns():
    rnd = random.Random(4)
    parts = ["a.b", "@", ".", "x", "10", "255", "256.1", " ", "-", "+", "(", ")", "4111 1111 1111 1111", "+1 (555) 010-9999", "me@ex.org", "é", "1.2.3.4", "@@", "..", "+49", "0" * 16]
    for _ in range(3000):
        t = "".join(rnd.choice(parts) for _ in range(rnd.randint(1, 14)))
        assert pii.base_spans(t) == plain_spans(t), t
    assert pii.base_spans("a" * 200_000 + "@") == [] and pii.base_spans("1" * 100_000) == [] and pii.base_spans("@" * 50_000) == []
    assert pii.base_spans("0" * 5000 + "1.2.3.4") == [("ip", 0, 5007)] and pii.base_spans("1" * 5000 + ".2.3.4") == []


def test_disclosing_terms(spark):
    mail = "kim@home.example.org"
    rnd = random.Random(1)
    filler = lambda: " ".join(rnd.choice(["red", "blue", "green", "house", "tree"]) + "ish" for _ in range(6))
    rows = [(i, f"{filler()} Zorblat {mail} says {filler()}") for i in range(6)] + [(10 + i, f"says {filler()} {filler()} {i}") for i in range(60)] + [(99, None), (100, "")]
    df = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, spans string")
    for held in (1000, 0):
        found = {r["doc_id"]: r for r in pii.find(df, held_terms=held).collect()}
        for i in range(6):
            text = rows[i][1]
            assert [text[t["start"] : t["end"]] for t in found[i]["terms"]] == ["Zorblat"]
        assert not any(found[i]["terms"] for i in (12, 99, 100))
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(df).collect()}
    assert "Zorblat" not in clean[0] and mail not in clean[0] and "[EMAIL]" in clean[0] and clean[12] == rows[8][1] and clean[99] is None
    out = {r["doc_id"]: r for r in pii.digests(pii.find(df)).collect()}
    assert out[0]["n_email"] == 1 and out[0]["base_sha256"] == pii.digest_of(pii.base_spans(rows[0][1])) and ":" in out[0]["spans"] and out[0]["n_term"] == 1
    assert pii.find(df.limit(0)).count() == 0


def test_one_text_discloses(spark):
    common = "the red house stands near a green tree"
    rows = [(0, f"{common} Zorblat kim@home.example.org {common}"), (1, f"{common} Quexley +1 (555) 010-9999 {common}"), (2, f"{common} Quexley +1 (555) 010-9999 and {common}")] + [(10 + i, f"{common} {i}") for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = {r["doc_id"]: r["terms"] for r in pii.find(df).collect()}
    assert [[rows[i][1][t["start"] : t["end"]] for t in found[i]] for i in range(2)] == [["Zorblat"], ["Quexley"]]
    assert "Quexley" in [rows[2][1][t["start"] : t["end"]] for t in found[2]] and not found[10]
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(df).collect()}
    assert "Zorblat" not in clean[0] and "Quexley" not in clean[1] + clean[2] and common in clean[0]
    few = pii.disclosures(df, pii.scan(df)).collect()
    copied = df.where("doc_id = 0").union(df).union(df.where("doc_id = 0"))  # copies of one text add no weight
    again = pii.disclosures(copied, pii.scan(copied)).collect()
    once, thrice = (max(r["share"] for r in x if r["term"] == "zorblat") for x in (few, again))
    assert thrice <= once


@pytest.mark.parametrize("held", [1000, 0])
def test_far_terms_and_second_mentions_disclose(spark, held):
    common = "the red house stands near a green tree"
    far = f"Zorblat and again {common} kim@home.example.org {common} {common} Xu by Zorblat"
    rows = [(0, far), (1, far), (2, "Quixley Quixley a.quixley@x.org")] + [(10 + i, f"{common} and again by {i}") for i in range(300)] + [(None, far)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = {r["doc_id"]: r["terms"] for r in pii.find(df, held_terms=held).collect()}
    for i in (0, 1, None):
        assert [far[t["start"] : t["end"]] for t in found[i]] == ["Zorblat", "Xu", "Zorblat"]
    assert [t["start"] for t in found[2]] == [0, 8] and not found[10]


def test_outer_terms_equal_a_plain_reading():
    rnd = random.Random(8)
    parts = ["kim", "@", "ex.org", " ", "lo", "4111 1111 1111 1111", "+1 (555) 010-9999", "1.2.3.4", "x", "É"]
    for _ in range(1000):
        t = "".join(rnd.choice(parts) for _ in range(rnd.randint(1, 16)))
        spans = pii.base_spans(t)
        want = [(m[0], m.start(), m.end()) for m in re.finditer("[a-z\x80-\U0010ffff]+", pii._folded(t)) if not any(a < m.end() and m.start() < b for _, a, b in spans)] if spans else []
        assert [(w["term"], w["start"], w["end"]) for w in pii.outer_terms(t, spans)] == want


# packing
def plain_best(lengths, counts, k):
    from itertools import combinations

    n = len(lengths)
    best = None
    for cuts in combinations(range(n - 1), min(k, n) - 1):
        bounds = [lengths[c] for c in cuts] + [lengths[-1]]
        cost = sum(c * (next(b for b in bounds if b >= x) - x) for x, c in zip(lengths, counts))
        best = cost if best is None else min(best, cost)
    return best


def test_boundaries_are_optimal():
    rnd = random.Random(2)
    for _ in range(150):
        x = sorted(rnd.sample(range(1, 60), rnd.randint(1, 9)))
        c = [rnd.randint(1, 20) for _ in x]
        k = rnd.randint(1, 5)
        b = packing.optimal_boundaries(x, c, k)
        assert len(b) <= k and b[-1] == x[-1]
        assert sum(n * (next(u for u in b if u >= v) - v) for v, n in zip(x, c)) == plain_best(x, c, k)
    assert packing.optimal_boundaries([], [], 4) == []


def test_pack(spark):
    rows = [(i, "x" * (i % 50), "y") for i in range(300)] + [(None, "abc", None), (5, None, None), (7, "z" * 5000, "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, bucket string")
    got = packing.pack(df, buckets=4, token_budget=400, rows_per_range=40).collect()
    assert len(got) == len(rows)
    assert all(r["n_tokens"] <= r["bucket_tokens"] for r in got)
    groups = {}
    for r in got:
        groups.setdefault((r["bucket"], r["batch"]), []).append(r)
    for members in groups.values():
        assert sorted(m["place"] for m in members) == list(range(len(members)))
        assert len(members) * members[0]["bucket_tokens"] <= 400 or len(members) == 1
    one = packing.pack(df, buckets=4, token_budget=400, rows_per_range=10**9).collect()
    key = lambda r: (r["doc_id"] is not None, r["doc_id"], r["n_tokens"], r["bucket"], r["batch"], r["place"])
    assert sorted(map(key, one)) == sorted(map(key, got))
    assert packing.pack(df.limit(0)).count() == 0
    assert packing.padding(packing.pack(df)).count() >= 1


# language
def test_language(spark):
    rnd = random.Random(6)
    stems = {"aa": ["lor", "mip", "sud"], "bb": ["kzu", "wyx", "qok"], "cc": ["éta", "ñul", "ôze"]}
    text = lambda lang, n: " ".join("".join(rnd.choice(stems[lang]) for _ in range(rnd.randint(1, 3))) for _ in range(n))
    train = [(i, text(lang, 60), lang) for i, lang in enumerate(list(stems) * 20)] + [(900, None, "aa"), (901, "x", None)]
    test = [(i, text(lang, 12), lang) for i, lang in enumerate(list(stems) * 20)] + [(800, None, "aa"), (801, "12 34 --", "bb"), (802, "", "cc")]
    schema = "doc_id long, text string, lang string"
    protos = langid.train(spark.createDataFrame(train, schema).repartition(3))
    assert list(protos) == ["aa", "bb", "cc"]
    got = {r["doc_id"]: r for r in langid.predict(spark.createDataFrame(test, schema), protos).collect()}
    assert all(got[i]["lang_pred"] == lang and 0 < got[i]["score"] <= 1 for i, _, lang in test[:60])
    assert all((got[i]["lang_pred"], got[i]["score"]) == ("und", 0.0) for i in (800, 801, 802))
    none = langid.predict(spark.createDataFrame(test, schema), {}).collect()
    assert {r["lang_pred"] for r in none} == {"und"}


def test_bundles_are_sums():
    book = langid.Codebook(256)
    texts = ["abc abd", "xyz", "", "abc"]
    v = langid.bundle(book, texts)
    want = np.zeros((4, 256))
    for i, t in enumerate(texts):
        x = langid.letters(t)
        for a, b, c in zip(x, x[1:], x[2:]):
            want[i] += book.bind((int(a) << 42) | (int(b) << 21) | int(c))
    assert np.array_equal(v, want)
    assert np.array_equal(langid.bundle(book, texts, [0, 1, 1, 0], 2), np.stack([v[0] + v[3], v[1] + v[2]]))


# toxicity
def test_chain(spark):
    rnd = random.Random(8)
    word = lambda: "".join(rnd.choice("abcdefgh") for _ in range(5))
    rows, labels = [], []
    for i in range(900):
        rude, vile = rnd.random() < 0.3, False
        words = [word() for _ in range(30)]
        if rude:
            words.insert(3, rnd.choice(["grobian", "flegel"]))
            vile = rnd.random() < 0.5
            if vile:
                words.insert(9, rnd.choice(["schurke", "lump"]))
        rows.append((i, " ".join(words), "q"))
        labels.append((i, int(rude), int(vile)))
    docs = spark.createDataFrame([*rows, (1000, None, None), (1001, "", "q")], "doc_id long, text string, rejected string")
    from pyspark.sql import functions as F

    lab = spark.createDataFrame(labels[:600] + [(5, None, 1), (None, 1, 1)], "doc_id long, rude int, vile int")
    chain = toxicity.train(docs, lab, {"rude": F.col("rude"), "vile": F.col("vile")})
    got = {r["doc_id"]: r for r in toxicity.predict(docs, chain).collect()}
    right = sum(got[i]["rejected"] == bool(v) for i, _, v in labels[600:])
    assert right >= 290 and not got[1000]["rejected"] and not got[1001]["rejected"]
    kept = toxicity.keep_clean(docs, chain)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {i for i, r in got.items() if not r["rejected"]}
    again = toxicity.train(docs, lab, {"rude": F.col("rude"), "vile": F.col("vile")}, sample=300)
    assert again.names == ["rude", "vile"]
    empty = toxicity.train(docs, lab.limit(0), {"rude": F.col("rude")})
    assert toxicity.predict(docs, empty).where("rejected").count() == 0
