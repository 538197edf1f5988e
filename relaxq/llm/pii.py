"""Personal data: base patterns, and terms that disclose what they found.

Emails, addresses, cards and phone numbers are the protected entities. From the corpus, the pointwise mutual
information of a term in the documents that hold an entity and that entity, over the entity's own information content, says which share of
the entity the term reveals: log(p(e,t) / p(e)p(t)) / -log p(e). Terms above the threshold are generalised to the longest word beginning that
stays below it, or removed where none does, wherever they stand in a document that holds the entity.
Counts are of documents. The term's rate with the entity is drawn towards its rate in the corpus, the less the more
distinct texts hold the entity: one text is weak evidence but counts, and copies of it add none.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Collection, Iterable
from dataclasses import dataclass

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from relaxq.session import ship

from .common import ASCII_LOWER, cut, maybe_broadcast, shuffled, table, text_kernel, tidy, unused

# The order of kinds and the patterns of their parts.
KINDS = ("email", "ip", "card", "phone", "term")
_LOCAL = re.compile(r"[A-Za-z0-9._%+-]*")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGITS = re.compile(r"[^0-9]+")
_TERM = re.compile("[a-z\x80-\U0010ffff]+")
#: What may hold a base span, cheaply: every base pattern needs one of these.
MAY_HOLD = r"@|[0-9]\.[0-9]|\+[0-9]|[0-9](?:[ -]?[0-9]){13}"
#: Texts of the corpus's own rate that an entity's texts are weighed against.
PRIOR = 0.5
#: Disclosed share of an entity's information from which a term is generalised, or removed if all it could become discloses as much.
DISCLOSED = 0.8
#: Lengths of the word beginnings that terms are generalised to.
PREFIXES = (4, 2)
#: Share of the documents from which a term is frequent; there are at most 1 / FREQUENT times a document's mean number of terms.
FREQUENT = 0.001
#: Frequent terms that may be broadcast; beyond, all terms are shuffled.
HELD_TERMS = 400_000
#: Disclosing terms of all texts together that may be broadcast (some 20 bytes each).
TOLD_TERMS = 500_000
#: Terms that a task counts before it passes the counts on.
COUNTED_AT_ONCE = 100_000
#: Words whose ancestors a task keeps.
KNOWN_WORDS = 50_000


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (2 if i % 2 else 1)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches; read outward from each @, so a long run of address characters costs its length once."""
    out, end, at = [], 0, text.find("@")
    while at >= 0:
        m = _DOMAIN.match(text, at + 1)
        if m and at >= end:
            start = at
            while start > end and text[start - 1] in _LOCAL_CHARS:
                start -= 1
            if start < at:
                out.append((start, m.end()))
                end = m.end()
        at = text.find("@", at + 1)
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) by start, then kind; leftmost matches of each kind, failing ones dropped without retries."""
    out = [("email", a, b) for a, b in _emails(text)]
    for m in _IP.finditer(text):
        parts = [p.lstrip("0") for p in m[0].split(".")]  # int() refuses very long runs, of zeros too
        if all(len(p) <= 3 and int(p or 0) <= 255 for p in parts):
            out.append(("ip", m.start(), m.end()))
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 14:
            digits = _DIGITS.sub("", m[0])
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", m.start(), m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 10 <= len(_DIGITS.sub("", m[0])) <= 15:
                out.append(("phone", m.start(), m.end()))
    return sorted(out, key=lambda s: (s[1], KINDS.index(s[0])))


def _folded(text: str) -> str:
    """ASCII letters in lower case; as many code points as before."""
    return text.encode("utf-8", "surrogatepass").translate(ASCII_LOWER).decode("utf-8", "surrogatepass")


def _signed(h: int) -> int:
    return h - (1 << 64) if h >> 63 else h


def entities_of(text: str, spans: list[tuple[str, int, int]]) -> list[int]:
    """Distinct entities: hashes of kind and value, so values aren't passed on."""
    found = {}
    for kind, start, end in spans:
        value = _folded(text[start:end]) if kind == "email" else _DIGITS.sub("." if kind == "ip" else "", text[start:end])
        found[_signed(xxhash.xxh64_intdigest(f"{kind}:{value}"))] = None
    return list(found)


def outer_terms(text: str, spans: list[tuple[str, int, int]]) -> list[dict]:
    """Every occurrence of a term outside all spans; none in a text without spans. One sweep over terms and joined spans."""
    cover: list[list[int]] = []
    for _, a, b in sorted(spans, key=lambda s: s[1]):
        if cover and a < cover[-1][1]:
            cover[-1][1] = max(cover[-1][1], b)
        else:
            cover.append([a, b])
    out, at = [], 0
    for m in _TERM.finditer(_folded(text) if spans else ""):
        while at < len(cover) and cover[at][1] <= m.start():
            at += 1
        if at == len(cover) or cover[at][0] >= m.end():
            out.append({"term": m[0], "start": m.start(), "end": m.end()})
    return out


_SPAN = "struct<kind:string,start:int,end:int>"
_ACTION = "struct<start:int,end:int,action:string>"


def ancestors(term: str) -> list[str]:
    """What a term may be generalised to, most specific first: words that begin alike. The root, any word, is removal."""
    return [f"{term[:n]}*" for n in PREFIXES if len(term) > n]


class _Terms:
    """Distinct terms of texts with their ancestors; ancestors are kept for words met before."""

    def __init__(self) -> None:
        self.known: dict[str, list[str]] = {}

    def of(self, words: Iterable[str]) -> set[str]:
        out = set(words)
        for w in list(out):
            up = self.known.get(w)
            if up is None:
                if len(self.known) >= KNOWN_WORDS:
                    self.known.clear()
                up = self.known[w] = ancestors(w)
            out.update(up)
        return out


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text_hash, spans, entities, terms, held) of each whole text (null: empty), written once.

    Terms (with their ancestors) and the text itself, `held`, are kept of texts that hold an entity: the others can't disclose one.
    """

    def kernel(texts: list[str]) -> list[dict]:
        terms, out = _Terms(), []
        for t in texts:
            spans = base_spans(t)
            out.append({
                "text_hash": _signed(xxhash.xxh64_intdigest(t.encode("utf-8", "surrogatepass"), seed=42)),  # as Spark's own
                "spans": [{"kind": k, "start": a, "end": b} for k, a, b in spans],
                "entities": entities_of(t, spans),
                "terms": sorted(terms.of(w["term"] for w in outer_terms(t, spans))) if spans else [],
                "held": t if spans else None,
            })
        return out

    return cut(text_kernel(docs, id_col, text_col, kernel, f"text_hash bigint, spans array<{_SPAN}>, entities array<bigint>, terms array<string>, held string", ["text_hash", "spans", "entities", "terms", "held"]))


def document_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(term, n_term): documents of the whole corpus that hold each term or ancestor. Every task adds up its own first."""
    texts = docs.where(F.col(text_col).isNotNull()).select(F.col(text_col).cast("string").alias("text"))

    def counted(counts: Counter[str]) -> pa.RecordBatch:
        names = sorted(counts)
        return pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array([counts[n] for n in names], pa.int64())], names=["term", "n"])

    def run(batches):
        counts: Counter[str] = Counter()
        terms = _Terms()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                for t in batch.slice(at, 256).column(0).to_pylist():
                    counts.update(terms.of(_TERM.findall(_folded(t))))
                    if len(counts) >= COUNTED_AT_ONCE:
                        yield counted(counts)
                        counts.clear()
        yield counted(counts)

    return texts.mapInArrow(tidy(run), "term string, n bigint").groupBy("term").agg(F.sum("n").alias("n_term"))


@dataclass
class Disclosed:
    """Entities by class, classes by text, and the terms that disclose a class. Entities of the same texts are one class."""

    entities: DataFrame  # entity, cls
    texts: DataFrame  # text_hash, cls
    terms: DataFrame  # cls, term, share


def disclosed(docs: DataFrame, scanned: DataFrame, text_col: str = "text", prior: float = PRIOR, threshold: float = DISCLOSED, held_terms: int = HELD_TERMS) -> Disclosed:
    """Shares of all terms that reveal at least `threshold` of an entity, by counts over all documents.

    Entities that stand in the same texts meet the same terms, so they are one class: a list of a thousand addresses is
    counted once. What is only in one text, its copies aside, needs no joint count: each of the text's terms is there as often as the entity.
    """
    holding = scanned.where(F.size("entities") > 0)
    met = cut(holding.select("text_hash", F.explode("entities").alias("entity")).groupBy("entity", "text_hash").agg(F.count("*").alias("n")))
    by_entity = cut(met.groupBy("entity").agg(F.sum("n").alias("n_entity"), F.count("*").alias("n_texts"), F.bit_xor(F.xxhash64(F.lit(1), "text_hash")).alias("cls")))
    n_all = float(scanned.count() or 1)
    alone = met.join(shuffled(by_entity.where("n_texts = 1").select("entity", "cls", "n_entity")), "entity").groupBy("text_hash").agg(F.max("cls").alias("cls"), F.max("n_entity").alias("n_entity"))
    several = by_entity.where("n_texts > 1").select("entity", "cls", "n_entity", "n_texts")
    shared = cut(met.join(maybe_broadcast(several, several.count()), "entity").select("text_hash", "cls", "n_entity", "n_texts").distinct())
    counts = cut(document_counts(docs, text_col))
    frequent = counts.where(F.col("n_term") >= n_all * FREQUENT)

    def possible(df: DataFrame) -> DataFrame:
        """Without terms that are too frequent to disclose the class whatever the joint count; few terms are frequent, so no shuffle."""
        known = frequent.withColumnRenamed("n_term", "_n")
        df = df.join(F.broadcast(known), "term", "left")
        return df.where(F.col("_n").isNull() | (F.col("_n") / n_all <= F.pow(F.col("n_entity") / n_all, F.lit(threshold)))).drop("_n")

    prune = possible if frequent.count() <= held_terms else (lambda df: df)
    texts = holding.groupBy("text_hash").agg(F.first("terms").alias("terms"), F.count("*").alias("copies"))  # copies meet where they lie
    once = texts.join(shuffled(alone), "text_hash").select("cls", "n_entity", F.explode("terms").alias("term"))
    once = prune(once).select("cls", "term", F.col("n_entity").alias("n_joint"), "n_entity", F.lit(1).cast("bigint").alias("n_texts"))
    many = texts.join(maybe_broadcast(shared, shared.count()), "text_hash").select("cls", "n_entity", "n_texts", "copies", F.explode("terms").alias("term"))
    many = prune(many).groupBy("cls", "term").agg(F.sum("copies").alias("n_joint"), F.max("n_entity").alias("n_entity"), F.max("n_texts").alias("n_texts"))
    both = once.unionByName(many).join(shuffled(counts), "term")
    information = F.log(F.lit(n_all) / F.col("n_entity"))
    rate = F.col("n_term") / F.lit(n_all)
    smoothed = (F.col("n_texts") * F.col("n_joint") / F.col("n_entity") + F.lit(prior) * rate) / (F.col("n_texts") + F.lit(prior))
    told = both.withColumn("share", F.when(information > 0, F.log(smoothed / rate) / information).otherwise(0.0)).where(F.col("share") >= threshold)
    return Disclosed(by_entity.select("entity", "cls"), alone.select("text_hash", "cls").unionByName(shared.select("text_hash", "cls")), cut(told.select("cls", "term", "share")))


def disclosures(docs: DataFrame, scanned: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """(entity, term, share) of the terms and ancestors (`ab*`) that reveal at least the threshold of an entity."""
    d = disclosed(docs, scanned, text_col, **options)
    return d.entities.join(shuffled(d.terms), "cls").select("entity", "term", "share")


def told_texts(docs: DataFrame, scanned: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """(text_hash, told): for each text with disclosing terms, these and their disclosing ancestors."""
    d = disclosed(docs, scanned, text_col, **options)
    return cut(d.texts.join(shuffled(d.terms), "cls").groupBy("text_hash").agg(F.collect_set("term").alias("told")))


def _n_told(told: DataFrame) -> int:
    return told.agg(F.sum(F.size("told"))).first()[0] or 0


def term_spans(text: str, spans: list[tuple[str, int, int]], told: Collection[str]) -> list[dict]:
    """Where disclosing terms stand, and the most specific ancestor that discloses nothing (none: to be removed)."""
    told, actions, out = frozenset(told), {}, []
    for w in outer_terms(text, spans):
        if w["term"] in told:
            if w["term"] not in actions:
                actions[w["term"]] = next((a for a in ancestors(w["term"]) if a not in told), "")
            out.append({"start": w["start"], "end": w["end"], "action": actions[w["term"]]})
    return out


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """(doc_id, base, terms) for each row: base spans, and spans of disclosing terms with what they are generalised to.

    Null and empty texts have neither; repeated rows stay and agree; a row without id is looked at like any
    other; very long texts cost their length; an empty table gives no rows; other columns are ignored.
    """
    scanned = scan(docs, id_col, text_col)
    told = told_texts(docs, scanned, text_col, **options)
    plain = scanned.where(F.size("entities") == 0).select(F.col(id_col), F.col("spans").alias("base"), F.lit(None).cast(f"array<{_ACTION}>").alias("terms"))
    some = scanned.where(F.size("entities") > 0).join(maybe_broadcast(told, _n_told(told), TOLD_TERMS), "text_hash", "left")
    id_type = dict(scanned.dtypes)[id_col]
    full = f"{id_col} {id_type}, base array<{_SPAN}>, terms array<{_ACTION}>"
    target = to_arrow_schema(StructType.fromDDL(full))

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                rows = zip(part.column(1).to_pylist(), part.column(2).to_pylist(), part.column(3).to_pylist(), strict=True)
                terms = [term_spans(t, [(s["kind"], s["start"], s["end"]) for s in spans], told or ()) or None for spans, t, told in rows]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1).cast(target[1].type), pa.array(terms, target[2].type)], schema=target)

    return plain.unionByName(some.select(id_col, "spans", "held", "told").mapInArrow(tidy(run), full))


def redact(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with spans replaced; overlapping ones become one, named by the first. A base kind becomes its name, a term its ancestor."""
    out, at = [], 0
    for kind, start, end in sorted(spans, key=lambda s: (s[1], -s[2])):
        if start >= at:
            out += [text[at:start], f"[{kind.upper()}]" if kind in KINDS else f"[{kind}]" if kind else ""]
        at = max(at, end)
    return "".join([*out, text[at:]])


def sanitise(docs: DataFrame, **options) -> DataFrame:
    """`docs` with every base span replaced by its kind and disclosing terms generalised or removed; rows and columns stay.

    Only texts that could hold a base span are looked at again, and only they are joined with the disclosing terms (broadcast
    up to a counted size); all others pass as they are. `n_chars`, if there, follows the new text. Null and empty texts, repeated
    rows, rows without id and further columns pass through; an empty table stays empty.
    """
    ship(docs.sparkSession)
    told = told_texts(docs, scan(docs), **options)
    n_told = _n_told(told)
    key, extra = (unused(docs.columns, c) for c in ("_hash", "_told"))
    told = told.select(F.col("text_hash").alias(key), F.col("told").alias(extra))
    may = F.coalesce(F.col("text").rlike(MAY_HOLD), F.lit(False))
    wide = docs.where(may).join(maybe_broadcast(told, n_told, TOLD_TERMS), F.xxhash64(F.col("text").cast("string")) == F.col(key), "left").select(*docs.columns, extra)
    names = docs.columns
    at = names.index("text")

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                new = []
                for text, told in zip(part.column(at).to_pylist(), part.column(len(names)).to_pylist(), strict=True):
                    spans = base_spans(text)
                    terms = [(t["action"], t["start"], t["end"]) for t in term_spans(text, spans, told)] if told else []
                    new.append(redact(text, spans + terms) if spans else text)
                cols = [part.column(i) for i in range(len(names))]
                cols[at] = pa.array(new, part.schema.field(at).type)
                yield pa.RecordBatch.from_arrays(cols, schema=pa.schema([part.schema.field(i) for i in range(len(names))]))

    out = wide.mapInArrow(tidy(run), docs.schema)
    if "n_chars" in names:
        out = out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return docs.where(~may).unionByName(out)


def digests(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    def listed(c):
        return F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string")))

    base = F.array_join(listed(F.col("base")), ",")
    order = F.array(*(F.lit(k) for k in KINDS))
    every = F.concat(F.col("base"), F.transform(F.coalesce("terms", F.array().cast("array<struct<start:int,end:int,action:string>>")), lambda s: F.struct(F.lit("term").alias("kind"), s["start"].alias("start"), s["end"].alias("end"))))
    ranked = F.sort_array(F.transform(every, lambda s: F.struct(s["start"].alias("start"), F.array_position(order, s["kind"]).alias("rank"), s["end"].alias("end"), s["kind"].alias("kind"))))
    def number(kind: str):
        return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("bigint").alias(f"n_{kind}")

    counts = [number(k) for k in KINDS[:4]]
    return found.select(id_col, *counts, F.sha2(base, 256).alias("base_sha256"), F.array_join(listed(ranked), ",").alias("spans"), F.coalesce(F.size("terms"), F.lit(0)).cast("bigint").alias("n_term"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(find(table(spark, sf_dir, "documents")))


def digest_of(spans: list[tuple[str, int, int]]) -> str:
    """The digest of base spans, for tests."""
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()
