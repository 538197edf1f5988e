"""The operators in DataFrame functions, the pipeline, and the contracts' SQL, against brute force and DuckDB."""

import hashlib
import random
import re

import duckdb
import pytest

from relaxq.llm import chat, decontam, pii, registry, secret_scan, simhash
from relaxq.llm.common import ascii_lower


def words(t):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def plain_report(docs, items):
    out = {}
    for i, t in docs.items():
        w, hit, found = words(t), set(), set()
        for j, b in items.items():
            x = words(b)
            m = min(10, len(x))
            grams = {tuple(x[k : k + m]) for k in range(len(x) - m + 1)} if m else set()
            for k in range(len(w) - m + 1):
                if m and tuple(w[k : k + m]) in grams:
                    hit |= set(range(k, k + m))
                    found.add(str(j))
        out[i] = (len(w), len(hit), sorted(found))
    return out


@pytest.mark.parametrize("broadcast", [10**6, 0])
def test_winnowing_finds_every_window(spark, broadcast):
    rnd = random.Random(3)
    some = lambda n, k=4: [f"v{rnd.randrange(k)}" for _ in range(n)]  # noqa: E731  few words: many ties and repeats
    items = {1: " ".join(some(14)), 2: " ".join(some(10)), 3: "Alpha beta, Gamma", 4: "", 5: None, 6: "x " * 30, 7: "É ß ö"}
    docs = {0: None, 1: "", 2: " -- "}
    for i in range(3, 60):
        part = words(items[rnd.choice([1, 2, 3, 6, 7])])
        a = rnd.randrange(len(part))
        b = rnd.randint(a, len(part))
        docs[i] = " ".join(some(rnd.randint(0, 12)) + part[a:b] + some(rnd.randint(0, 12)))
    docs[60] = "see ALPHA--beta gamma! " + items[1].upper() + " " + items[1]
    docs[61] = "x " * 25
    docs[62] = "é ß ö É ß ö"
    d = spark.createDataFrame([(i, t, 1) for i, t in docs.items()] + [(60, docs[60], 2)], "doc_id long, text string, item_id int")
    b = spark.createDataFrame([(i, t, "z") for i, t in items.items()] + [(2, items[2], "again")], "item_id long, text string, doc_id string")
    got = decontam.report(d, b, broadcast_grams=broadcast).collect()
    assert len(got) == len(docs) + 1
    want = plain_report(docs, items)
    for r in got:
        assert (r["n_words"], r["n_hit"], list(r["items"])) == want[r["doc_id"]], r
        assert r["contaminated"] == (want[r["doc_id"]][1] > 0)
    if broadcast:
        kept = {r["doc_id"] for r in decontam.decontaminate(d, b).collect()}
        assert kept == {i for i, x in want.items() if not x[1]}
        assert decontam.report(d, b.limit(0)).where("contaminated").count() == 0
        assert decontam.report(d.limit(0), b).count() == 0


def test_ascii_lower(spark):
    df = spark.createDataFrame([("AbZ",), ("ÄbZ",), (None,), ("İK",)], "t string")
    assert [r[0] for r in df.select(ascii_lower(df.t)).collect()] == ["abz", "Äbz", None, "İk"]


def test_chat_pairs(spark):
    rows = [
        (0, 0, "user", "hi"), (0, 1, "assistant", "good"), (0, 2, "user", "thanks"), (0, 3, "assistant", "any time"),
        (1, 0, "user", "hi"), (1, 1, "assistant", "good"), (1, 2, "user", "thanks"), (1, 3, "assistant", "no"),
        (2, 0, "user", "same"), (3, 0, "user", "same"), (4, 0, None, None), (7, 1, "assistant", "alone"), (7, 0, "user", "q"),
        (8, 0, "user", "a"), (8, 1, "assistant", "b"), (9, 0, "user", "a"),
    ]
    df = spark.createDataFrame([(*r, "x") for r in rows], "conv_id long, turn long, role string, text string, prompt string")
    got = {r["pair_id"]: r for r in chat.preference_pairs(chat.neighbours(df)).collect()}
    render = lambda role, text: f"<|{role}|>\n{text}<|end|>\n"
    assert got[0]["prompt"] == render("user", "hi") + render("assistant", "good") + render("user", "thanks")
    assert got[0]["chosen"] == render("assistant", "any time") and got[0]["rejected"] == render("assistant", "no") and got[0]["status"] == "ok"
    s = got[0]["chosen_spans"][0]
    assert got[0]["chosen"][s["start"] : s["end"]] == "any time<|end|>\n"
    assert got[1]["status"] == "identical" and got[1]["chosen"] == "" and got[1]["prompt"] == render("user", "same")
    assert got[2]["status"] == "no rejected" and got[2]["chosen"] == render("unknown", "")
    assert got[3]["status"] == "no chosen" and got[3]["rejected"] == render("user", "q") + render("assistant", "alone") and got[3]["prompt"] == ""
    assert (got[4]["n_prompt_turns"], got[4]["chosen"], got[4]["rejected"]) == (1, render("assistant", "b"), "")
    assert chat.preference_pairs(chat.neighbours(df.limit(0))).count() == 0
    chosen = chat.turns_of(df, spark.createDataFrame([(77, 0, 1)], "pair_id long, chosen_id long, rejected_id long"))
    assert chat.preference_pairs(chosen).first()["prompt"] == got[0]["prompt"]


def test_secret_scan(spark):
    model = secret_scan.train(secret_scan.labelled_findings(spark, 1200))
    h = hashlib.sha256(b"z").hexdigest()
    texts = {
        1: f'x token = "{h[:40]}" and é {h[:40]}', 2: f"commit {h[:40]} done", 3: None, 4: "", 5: "example_placeholder_value_name_here_change", 6: "AKIA" + "ABCD1234" * 2, 7: "n" * 5000 + " end",
    }
    df = spark.createDataFrame([(i, t, "src", 0.5) for i, t in texts.items()] + [(1, texts[1], None, 0.1)], "doc_id long, text string, source string, probability double")
    got = [r for r in secret_scan.scan(df, model).collect()]
    assert all(texts[r["doc_id"]][r["start"] : r["end"]] == r["value"] for r in got)
    assert len([r for r in got if r["doc_id"] == 1]) == 4 and not [r for r in got if r["doc_id"] in (3, 4)]
    first = min((r for r in got if r["doc_id"] == 1), key=lambda r: r["start"])
    assert first["is_secret"] and [r["is_secret"] for r in got if r["doc_id"] in (6,)] == [True]
    assert not any(r["is_secret"] for r in got if r["doc_id"] in (2, 5))
    assert secret_scan.scan(df.limit(0), model).count() == 0
    held = secret_scan.with_features(secret_scan.labelled_findings(spark, 3000).where("value is not null")).withColumn("p", secret_scan.forest_column(model))
    right = held.where("(p >= 0.5) = (label = 1)").count() / held.count()
    assert right > 0.97


@pytest.mark.parametrize("name", list(registry.oracle_sql()))
def test_contract_sql(spark, data, name):
    con = duckdb.connect()
    for t in "documents benchmark conversations".split():
        con.execute(f"create view {t} as select * from '{data}/{t}.parquet'")
    df = registry.queries()[name](spark, data)
    cols = sorted(df.columns)
    cur = con.execute(registry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    assert sorted([str(r[c]) for c in cols] for r in df.collect()) == sorted([str(r[names.index(c)]) for c in cols] for r in cur.fetchall())


def test_pipeline(spark, data):
    """Each stage against a plain version of its decision."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{data}/documents.parquet")
    cols, rows = docs.columns, {r["doc_id"]: r for r in docs.collect()}
    from relaxq.llm import toxicity

    chain = toxicity.train(docs, spark.read.parquet(f"{data}/labels.parquet"), toxicity.given_categories())
    hashes = toxicity.Hashes()
    score = lambda t: chain.probabilities(sorted(chain.place[h] for h in hashes.of_text(t) if h in chain.place))[-1]
    clean = {i: r for i, r in rows.items() if score(r["text"]) < chain.threshold}
    fps = {i: simhash.fingerprint(r["text"] or "") for i, r in clean.items()}
    from tests.llm.test_llm_text import components

    comp = components(fps)
    one = {i: r for i, r in clean.items() if comp[i] == i}
    items = {r["item_id"]: r["text"] for r in spark.read.parquet(f"{data}/benchmark.parquet").collect()}
    report = plain_report({i: r["text"] for i, r in one.items()}, items)
    left = {i for i in one if not report[i][1]}
    now = docs
    for (name, stage), want in zip(p.STAGES, (set(clean), set(one), left, left, left), strict=True):
        now = spark.createDataFrame(stage(spark, now, data).toPandas()) if name != "packing" else stage(spark, now, data)
        got = now.collect()
        assert {r["doc_id"] for r in got} == want and len(got) == len(want), name
        if name != "packing":
            assert now.columns == cols
        if name == "pii":
            for r in got:
                text = rows[r["doc_id"]]["text"]
                spans = pii.base_spans(text)
                assert not pii.base_spans(r["text"])
                assert spans or r["text"] == text
    assert p.ORACLE_SQL is None and p.run(spark, data).count() == len(left)
