"""Secret scan: candidate strings by pattern, false positives removed by a random forest; DataFrame functions only.

Features of a candidate are its length, its make-up, how likely its character transitions are in the corpus's own words, how much
of it words of the corpus's dictionary cover, whether what surrounds it looks like a path or address, and which words stand beside it,
hashed. The forest is trained from labelled findings and then written out as nested conditions, so scoring stays in generated code.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, maybe_broadcast, table

# Shapes of candidates. The first group of alternatives are well-known prefixes, the last is any long run.
CANDIDATE = r"-----BEGIN [A-Z ]{0,24}PRIVATE KEY-----|\b(?:AKIA|ASIA)[0-9A-Z]{16}\b|\bgh[pousr]_[0-9A-Za-z]{36}\b|\bxox[abprs]-[0-9A-Za-z-]{10,}|\bAIza[0-9A-Za-z_-]{35}\b|\beyJ[0-9A-Za-z_-]{8,}\.[0-9A-Za-z_-]{8,}\.[0-9A-Za-z_-]*|[0-9A-Za-z+/_-]{20,}={0,2}"
KNOWN = r"^(?:-----BEGIN|AKIA|ASIA|gh[pousr]_|xox[abprs]-|AIza|eyJ)"
NAMING = r"(?i)(?:token|secret|passw(?:or)?d|pwd|api[_-]?key|access[_-]?key|auth|credential|bearer)[\s\"']{0,3}[:=]?[\s\"']{0,3}$"
HARMLESS = r"(?i)(?:sha1|sha256|md5|checksum|digest|commit|revision|uuid|guid|etag|hash|integrity|example|sample|placeholder|dummy)[\s\"'()]{0,3}[:=]?[\s\"']{0,3}$"
ASSIGNED = r"[:=]\s{0,2}[\"']?$"
PATHLIKE = r"(?:https?:|www\.|[\w.-]/)\S{0,60}$"
WORD_PARTS = "the and for with that this from tion ing ent ion ment able ness over under example sample test user name value data file path home index image config default placeholder change your here key secret token password".split()
BASE = ("length", "class_changes", "digit_share", "upper_share", "distinct_share", "word_cover", "transitions", "known_prefix", "hex_only", "in_path", "named_before", "harmless_before", "assigned")
#: Buckets of the words beside a candidate: the last and the last but one before it, the first after it.
BESIDE = {"last": 16, "before_last": 16, "next": 8}
FEATURES = (*BASE, *(f"{k}_{i}" for k, n in BESIDE.items() for i in range(n)))
#: Documents that must hold a word of the dictionary, and letters that a part of a candidate must have to count as a word.
DICTIONARY_DOCS, PART_LETTERS = 3, 3
#: Log-probability of a transition that isn't between two letters, and the one every transition has where no corpus is known.
ODD, NEUTRAL = -6.0, math.log(1 / 26)
CONTEXT = 80
TREES, DEPTH, SEED = 24, 6, 11
#: Labelled findings the forest is trained on at most.
LABELLED = 4_000


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str | None = "source") -> DataFrame:
    """(doc_id, source, start, end, value, before, after) of every candidate in every whole text.

    The gaps between matches give positions and contexts without a second pattern: all that reads a text is one test, then one
    split and one extraction on the texts that pass. Null texts have none.
    """
    source = F.col(source_col).cast("string") if source_col else F.lit(None).cast("string")
    d = docs.select(F.col(id_col).alias("doc_id"), source.alias("source"), F.col(text_col).alias("_text")).where(F.col("_text").rlike(r"[0-9A-Za-z+/_-]{20}|PRIVATE KEY|xox[abprs]-|eyJ"))
    d = d.select("doc_id", "source", F.split("_text", CANDIDATE).alias("gaps"), F.regexp_extract_all("_text", F.lit(CANDIDATE), F.lit(0)).alias("found"))
    # Offsets as running sums over (gap, match) lengths.
    sums = F.aggregate(F.arrays_zip(F.slice("gaps", 1, F.size("found")).alias("g"), F.col("found").alias("f")), F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("starts")), lambda acc, x: F.struct((acc["at"] + F.char_length(x["g"]) + F.char_length(x["f"])).alias("at"), F.array_append(acc["starts"], acc["at"] + F.char_length(x["g"])).alias("starts")), lambda acc: acc["starts"])
    d = d.where(F.size("found") > 0).withColumn("starts", sums)
    one = F.transform("found", lambda v, i: F.struct(F.get("starts", i).alias("start"), v.alias("value"), F.right(F.get("gaps", i), F.lit(CONTEXT)).alias("before"), F.left(F.get("gaps", i + 1), F.lit(CONTEXT)).alias("after")))
    return d.select("doc_id", "source", F.explode_outer(one).alias("c")).where("c is not null").select("doc_id", "source", "c.start", (F.col("c.start") + F.char_length("c.value")).alias("end"), "c.value", "c.before", "c.after")


@dataclass
class Corpus:
    """What a corpus's words say: log-probabilities of letter transitions (26 x 26), and its dictionary (word, n_docs)."""

    transitions: list[float]
    dictionary: DataFrame


def corpus_of(docs: DataFrame, text_col: str = "text") -> Corpus:
    """Counts over all documents: every word once a document. The vocabulary is one shuffle, added up by task first; letter pairs are counted
    on the vocabulary, weighted, and give a table whose size the alphabet fixes. An empty table gives neutral transitions."""
    words = F.array_distinct(F.split(F.lower(F.coalesce(F.col(text_col).cast("string"), F.lit(""))), "[^a-z]+"))
    vocabulary = cut(docs.select(F.explode_outer(words).alias("word")).where(F.length("word") >= 2).groupBy("word").agg(F.count("*").alias("n_docs")))
    pairs = _letter_pairs(F.split("word", ""))
    counted = vocabulary.select("n_docs", F.explode_outer(pairs).alias("pair")).where("pair >= 0").groupBy("pair").agg(F.sum("n_docs").alias("n")).collect()  # 676 at most
    n = [0] * 676
    for r in counted:
        n[r["pair"]] = r["n"]
    rows = [sum(n[26 * i : 26 * i + 26]) for i in range(26)]
    return Corpus([math.log((x + 1) / (rows[i // 26] + 26)) for i, x in enumerate(n)], vocabulary.where(F.col("n_docs") >= DICTIONARY_DOCS))


def word_list(spark: SparkSession, words: list[str] = WORD_PARTS) -> Corpus:
    """A dictionary without a corpus: no transition is likelier than another."""
    return Corpus([NEUTRAL] * 676, spark.createDataFrame([(w, DICTIONARY_DOCS) for w in words], "word string, n_docs bigint"))


def _letter_pairs(chars: Column) -> Column:
    """Per neighbouring characters a number below 676 if both are lower-case letters, else -1."""
    at = lambda c: F.ascii(c) - 97
    letter = lambda c: (at(c) >= 0) & (at(c) < 26)
    return F.zip_with(F.slice(chars, 1, F.greatest(F.size(chars) - 1, F.lit(0))), F.slice(chars, 2, F.greatest(F.size(chars) - 1, F.lit(0))), lambda a, b: F.when(letter(a) & letter(b), at(a) * 26 + at(b)).otherwise(-1))


def _word_cover(found: DataFrame, dictionary: DataFrame) -> DataFrame:
    """`found` with the share of each value that dictionary words cover. Equal values are looked up once, under two hashes."""
    keys = [F.xxhash64("value").alias("_h1"), F.xxhash64(F.lit(1), "value").alias("_h2")]
    parts = F.split(F.lower(F.regexp_replace("value", "([a-z])([A-Z])", "$1 $2")), "[^a-z]+")
    each = found.select(*keys, F.filter(parts, lambda w: F.length(w) >= PART_LETTERS).alias("parts")).dropDuplicates(["_h1", "_h2"])
    known = each.select("_h1", "_h2", F.explode("parts").alias("word")).join(dictionary.select("word"), "word", "left_semi")
    cover = cut(known.groupBy("_h1", "_h2").agg(F.sum(F.length("word")).alias("_covered")))
    cover = maybe_broadcast(cover, cover.count())
    hashed = found.withColumns({"_h1": keys[0], "_h2": keys[1]})
    return hashed.join(cover, ["_h1", "_h2"], "left").withColumn("word_cover", F.coalesce(F.col("_covered") / F.char_length("value"), F.lit(0.0))).drop("_h1", "_h2", "_covered")


def with_features(found: DataFrame, corpus: Corpus | None = None) -> DataFrame:
    """The FEATURES as doubles beside the columns of `found` (value, before, source, and after if there)."""
    found = _word_cover(found, (corpus or word_list(found.sparkSession)).dictionary)
    v, n = F.col("value"), F.char_length("value")
    shape = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.regexp_replace(v, "[a-z]", "a"), "[A-Z]", "A"), "[0-9]", "0"), "[^aA0]", "-")
    runs = F.char_length(F.regexp_replace(shape, r"(.)\1+", "$1"))
    share = lambda p: (n - F.char_length(F.regexp_replace(v, p, ""))) / n
    flag = lambda c: F.coalesce(c, F.lit(False)).cast("double")
    logs = F.array(*(F.lit(x) for x in (corpus.transitions if corpus else [NEUTRAL] * 676)))
    pairs = _letter_pairs(F.split(F.lower(v), ""))
    likely = F.aggregate(pairs, F.lit(0.0), lambda total, p: total + F.when(p < 0, ODD).otherwise(F.get(logs, p))) / F.greatest(n - 1, F.lit(1))
    before = F.filter(F.split(F.lower(F.coalesce("before", F.lit(""))), "[^a-z]+"), lambda w: w != "")
    after = F.filter(F.split(F.lower(F.coalesce("after", F.lit(""))), "[^a-z]+"), lambda w: w != "") if "after" in found.columns else F.array().cast("array<string>")
    beside = {"last": F.get(before, F.size(before) - 1), "before_last": F.get(before, F.size(before) - 2), "next": F.get(after, F.lit(0))}
    values = {
        "length": n.cast("double"),
        "class_changes": (runs - 1) / n,
        "digit_share": share("[0-9]"),
        "upper_share": share("[A-Z]"),
        "distinct_share": F.size(F.array_distinct(F.split(v, ""))) / n,
        "word_cover": F.col("word_cover"),
        "transitions": likely,
        "known_prefix": flag(v.rlike(KNOWN)),
        "hex_only": flag(v.rlike("^[0-9a-fA-F]+$")),
        "in_path": flag(F.col("before").rlike(PATHLIKE) | F.coalesce(F.col("source"), F.lit("")).rlike(r"(?i)test|example|fixture")),
        "named_before": flag(F.col("before").rlike(NAMING)),
        "harmless_before": flag(F.col("before").rlike(HARMLESS)),
        "assigned": flag(F.col("before").rlike(ASSIGNED)),
    } | {f"{k}_{i}": flag(F.pmod(F.xxhash64(beside[k]), F.lit(m)) == i) * F.when(beside[k].isNull(), 0.0).otherwise(1.0) for k, m in BESIDE.items() for i in range(m)}
    return found.withColumns({k: values[k].cast("double") for k in FEATURES})


#: Families of labelled findings; the first are secrets.
FAMILIES = "hex base64 cloud_key forge_token chat_token bearer password jwt digest uuid path words identifier plain_word image_data rule slug object_id".split()
N_SECRET = 8


def labelled_findings(spark: SparkSession, n: int = LABELLED, families: list[str] | None = None) -> DataFrame:
    """A deterministic set of labelled findings by rule: (value, before, after, source, label, family), about half of them secrets.

    No table holds findings that people have judged, so these stand in; a user with findings of their own passes those to `train`. Each
    family has its own form of value and its own words around it; `families` takes some only, so that others can test the forest.
    """
    r = spark.range(n).select("id", F.sha2(F.col("id").cast("string"), 256).alias("h"), F.sha2(F.concat(F.lit("x"), F.col("id").cast("string")), 256).alias("g"))
    number = lambda i, m: F.pmod(F.xxhash64("id", F.lit(i)), F.lit(m)).cast("int")
    pick = lambda i, *xs: F.get(F.array(*(F.lit(x) for x in xs)), number(i, len(xs)))
    word = lambda i: F.get(F.array(*(F.lit(w) for w in WORD_PARTS)), number(i, len(WORD_PARTS)))
    b64 = F.translate(F.base64(F.unhex(F.concat("h", "g"))), "+/=\n\r", "xyz")
    name = pick(1, 'token = "', "api_key: ", "password=", "secret = '", "access_key = ", "auth token: ", "client_secret=", 'credential: "')
    prose = pick(2, "and ", "of the ", "with ", "see ", "that is ", ". ", "in ", "found ")
    cases = {
        "hex": (F.substring("h", 1, 40), name, 1),
        "base64": (F.substring(b64, 1, 32), name, 1),
        "cloud_key": (F.concat(F.lit("AKIA"), F.upper(F.substring("h", 1, 16))), pick(3, "key ", "id = ", "use ", "aws "), 1),
        "forge_token": (F.concat(pick(3, "ghp_", "gho_", "ghs_"), F.substring(b64, 1, 36)), pick(4, " uses ", "push with ", "token "), 1),
        "chat_token": (F.concat(pick(3, "xoxb-", "xoxp-"), F.substring(F.conv(F.substring("h", 1, 12), 16, 10), 1, 11), F.lit("-"), F.substring(b64, 1, 24)), pick(4, "bot ", "hook: ", "slack = "), 1),
        "bearer": (F.substring(b64, 1, 43), F.lit("Authorization: Bearer "), 1),
        "password": (F.concat(F.substring(b64, 5, 12), F.lit("_"), F.substring(b64, 30, 10)), pick(4, "pwd: ", 'password = "', "passwd="), 1),
        "jwt": (F.concat(F.lit("eyJ"), F.substring(b64, 1, 20), F.lit(".eyJ"), F.substring(b64, 21, 30), F.lit("."), F.substring(b64, 40, 40)), pick(4, "cookie: ", "jwt ", "session="), 1),
        "digest": (F.substring("h", 1, 40), pick(1, "sha256: ", "commit ", "checksum = ", 'etag: "', "example token ", "uuid=", "md5 ", "revision "), 0),
        "uuid": (F.concat_ws("-", F.substring("h", 1, 8), F.substring("h", 9, 4), F.substring("h", 13, 4), F.substring("h", 17, 4), F.substring("h", 21, 12)), pick(4, "id ", "request ", "guid=", "order "), 0),
        "path": (F.concat(pick(3, "static/img/", "usr/lib/", "blog/posts/", "a/b/c/"), F.substring("h", 1, 20)), pick(4, "see https://host/", "at /", "www.site.com/"), 0),
        "words": (F.concat_ws("_", word(5), word(6), word(7), word(8), F.lit("placeholder")), F.when(number(9, 2) == 0, name).otherwise(prose), 0),
        "identifier": (F.concat(word(5), F.initcap(word(6)), F.initcap(word(7)), F.initcap(word(8)), F.initcap(word(9)), F.lit("Handler")), pick(4, "call ", "def ", "new ", "= "), 0),
        "plain_word": (F.concat(*(word(i) for i in range(5, 13)), F.lit("ation")), prose, 0),
        "image_data": (F.concat(F.lit("iVBORw0KGgo"), F.substring(b64, 1, 60)), F.lit("data:image/png;base64,"), 0),
        "rule": (F.repeat(pick(3, "-", "_", "-_", "/"), number(4, 40) + 20), prose, 0),
        "slug": (F.concat_ws("-", word(5), word(6), word(7), word(8), word(9), word(10)), pick(4, "title ", "https://blog.site.org/", "page "), 0),
        "object_id": (F.substring("h", 1, 24), pick(4, "row ", "object ", "_id: ", "entry "), 0),
    }
    chosen = families or FAMILIES
    secret, other = ([f for f in chosen if (FAMILIES.index(f) < N_SECRET) == want] for want in (True, False))
    half = secret and other

    def family_of(i: int, names: list[str]) -> Column:
        return pick(i, *names) if names else F.lit(None)

    r = r.withColumn("family", F.when(number(20, 2) == 0, family_of(21, secret)).otherwise(family_of(22, other)) if half else family_of(21, secret or other))

    def by_family(j: int) -> Column:
        return reduce(lambda c, f: F.when(F.col("family") == f, cases[f][j] if j < 2 else F.lit(cases[f][j])).otherwise(c), chosen, F.lit(None))

    after = pick(13, '" ', " and the ", "", "' ", " is ", ". ", "\n", " of ")
    return r.select(by_family(0).alias("value"), by_family(1).alias("before"), after.alias("after"), F.lit(None).cast("string").alias("source"), by_family(2).cast("double").alias("label"), "family")


def train(labelled: DataFrame, sample: int = LABELLED, corpus: Corpus | None = None):
    """A random forest over the features of labelled findings (value, before, source, label, after if known); at most `sample` rows, those
    of least hash. Rows without a value or label are left out, repeated ones count; an empty table can't be learned from."""
    few = labelled.where(F.col("value").isNotNull() & F.col("label").isNotNull()).orderBy(F.xxhash64("value", "before")).limit(sample)
    data = VectorAssembler(inputCols=list(FEATURES), outputCol="features").transform(with_features(few, corpus)).orderBy(F.xxhash64("value", "before")).select("features", F.col("label").cast("double").alias("label")).coalesce(1)
    model = RandomForestClassifier(numTrees=TREES, maxDepth=DEPTH, seed=SEED, featureSubsetStrategy="0.4").fit(data)
    model.corpus = corpus
    return model


def forest_column(model) -> Column:
    """The forest's probability of a secret as one expression over the feature columns."""

    def of(node) -> Column:
        if node.numDescendants() == 0:
            stats = node.impurityStats().stats()
            total = sum(stats)
            return F.lit(float(stats[1] / total if total and len(stats) > 1 else 0.0))
        split = node.split()
        return F.when(F.col(FEATURES[split.featureIndex()]) <= float(split.threshold()), of(node.leftChild())).otherwise(of(node.rightChild()))

    trees = [of(t._call_java("rootNode")) for t in model.trees]
    return reduce(lambda a, b: a + b, trees) / F.lit(float(len(trees)))


def scan(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text", source_col: str | None = "source", least: float = 0.5) -> DataFrame:
    """(doc_id, start, end, value, probability, is_secret) of every candidate, kept or cleared; positions are code points.

    Null and empty texts have none; each row of a repeated document is reported; a candidate of any length is read whole, at a cost
    that grows with its length; an empty table gives no rows; other columns are ignored, whatever their names. Texts aren't shuffled: candidates
    are written once, and their distinct values look up the dictionary.
    """
    found = cut(candidates(docs, id_col, text_col, source_col))
    scored = with_features(found, getattr(model, "corpus", None)).withColumn("probability", forest_column(model))
    return scored.select(F.col("doc_id").alias(id_col), "start", "end", "value", F.round("probability", 6).alias("probability"), (F.round("probability", 6) >= least).alias("is_secret"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Findings with the value as a digest, so the result doesn't spread the secrets."""
    docs = table(spark, sf_dir, "documents")
    out = scan(docs, train(labelled_findings(spark), corpus=corpus_of(docs)))
    return out.select("doc_id", F.col("start").cast("bigint"), F.col("end").cast("bigint"), F.sha2("value", 256).alias("value_sha256"), "probability", "is_secret")
