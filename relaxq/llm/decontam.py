"""Benchmark decontamination by winnowing, in DataFrame functions only.

Every 5-word gram of a text is hashed and each run of 6 neighbouring hashes keeps its least (leftmost on ties), so any
two texts that share 10 consecutive words keep a common gram at the same place in them. Kept grams of documents
and items are joined and each hit is extended word by word on both sides; a run of 10 equal words or more
is a contamination. Items of fewer than 10 words are one gram as a whole, for which every position is kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, cut, maybe_broadcast, shuffled, table, unused

SPAN = 10
GRAM = 5
#: Words are runs of ASCII letters and digits and of anything beyond ASCII.
BETWEEN_WORDS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Kept grams of the benchmark (some 0.5 kB each with their context) up to which they are broadcast.
BROADCAST_GRAMS = 100_000
_MARK = (1 << 31) - 1


def words(text: Column) -> Column:
    """The lower-cased words of a text; an empty array for null."""
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), BETWEEN_WORDS), "")


def _exploded(df: DataFrame, shapes: list[tuple[int, int]], mark: bool, *carry: str) -> DataFrame:
    """A row (h, pos) for each kept gram of every shape (words, window), beside the columns carried; with `mark` one more row a text, at h 0."""

    def whole(gram: int) -> Column:
        """Grams of whole short items, hashed apart from those of long ones."""
        return F.transform("w", lambda a, i: F.shiftleft(F.xxhash64(a, *(F.get("w", i + j) for j in range(1, gram)), F.lit(gram)), 31).bitwiseOR(i.cast("bigint")))

    # Stepwise: the windows of the first shape look at its packed grams by name.
    gram, window = shapes[0]
    df = df.select(*carry, "w", F.transform("w", lambda a, i: F.shiftleft(F.xxhash64(a, *(F.get("w", i + j) for j in range(1, gram))), 31).bitwiseOR(i.cast("bigint"))).alias("packed"))
    first = F.transform("packed", lambda a, i: F.least(a, *(F.get("packed", i + j) for j in range(1, window))))
    every = [first, *(whole(g) for g, _ in shapes[1:]), *([F.array(F.lit(_MARK).cast("bigint"))] if mark else [])]
    df = df.select(*carry, "w", (F.concat(*every) if len(every) > 1 else first).alias("kept"))
    # The inner form would have Spark test the array's size below the projections, with all of its lambdas written out.
    df = df.select(*carry, "w", F.explode_outer("kept").alias("key")).where("key is not null")
    return df.select(*carry, "w", F.shiftright("key", 31).alias("h"), F.col("key").bitwiseAND(F.lit(_MARK)).cast("int").alias("pos"))


def _context(w: Column, pos: Column, gram: Column, beyond: Column) -> Column:
    return F.transform(F.sequence(pos - beyond, pos + (gram + beyond - 1)), lambda i: F.get(w, i))


def _spans(df: DataFrame) -> DataFrame:
    """Extend hits over the equal words around them; keep runs of `need` words, as [first, last) word positions."""
    eq = df.withColumn("eq", F.zip_with("ctx", "item_ctx", lambda a, b: F.coalesce(a == b, F.lit(False))))

    def run(c: Column) -> Column:
        at = F.array_position(c, False)
        return F.when(at == 0, F.size(c)).otherwise(at.cast("int") - 1)

    eq = eq.withColumn("before", run(F.reverse(F.slice("eq", F.lit(1), F.col("beyond"))))).withColumn("after", run(F.slice("eq", F.col("beyond") + F.col("gram") + 1, F.col("beyond"))))
    whole = F.forall(F.slice("eq", F.col("beyond") + 1, F.col("gram")), lambda x: x)
    return eq.where(whole & (F.col("before") + F.col("gram") + F.col("after") >= F.col("need"))).select("doc_id", "item_id", (F.col("pos") - F.col("before")).alias("first"), (F.col("pos") + F.col("gram") + F.col("after")).alias("last"))


def _item_grams(items: DataFrame, short: list[int]) -> DataFrame:
    """(h, item_id, gram, beyond, need, item_ctx): kept grams of long items, and short items as one gram each."""
    out = None
    for words_, of in ((SPAN, items.where(F.size("w") >= SPAN)), *((n, items.where(F.size("w") == n)) for n in short)):
        gram, beyond = (GRAM, SPAN - GRAM) if words_ == SPAN else (words_, 0)
        shape = [F.lit(x).alias(n) for n, x in (("gram", gram), ("beyond", beyond), ("need", words_))]
        if words_ == SPAN:
            rows = _exploded(of, [(GRAM, SPAN - GRAM + 1)], False, "item_id")
        else:
            rows = of.select("item_id", "w", F.shiftright(F.shiftleft(F.xxhash64(*(F.get("w", F.lit(j)) for j in range(words_)), F.lit(words_)), 31), 31).alias("h"), F.lit(0).alias("pos"))
        rows = rows.select("h", "item_id", *shape, _context(F.col("w"), F.col("pos"), F.lit(gram), F.lit(beyond)).alias("item_ctx"))
        out = rows if out is None else out.unionByName(rows)
    return out.distinct()


def hits(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", broadcast_grams: int = BROADCAST_GRAMS) -> tuple[DataFrame, DataFrame]:
    """(counts, spans): counts has (doc_id, n_words) for each row of `docs`, spans has (doc_id, item_id, first, last).

    Kept grams of the benchmark are counted first. Up to `broadcast_grams` they are broadcast and documents need no
    shuffle at all; beyond, grams are shuffled without texts and only the hits go back for their words. Texts are read once, whatever
    the lengths of the items.
    """
    d = docs.select(F.col(id_col).alias("doc_id"), words(F.col(text_col)).alias("w"))
    items = cut(benchmark.select(F.col(item_col).alias("item_id"), words(F.col(item_text)).alias("w")).where(F.size("w") > 0))
    short = sorted(r[0] for r in items.where(F.size("w") < SPAN).select(F.size("w").alias("n")).distinct().collect())  # nine at most
    shapes = [(GRAM, SPAN - GRAM + 1), *((n, 1) for n in short)]
    grams = _item_grams(items, short)
    none = {f.name: F.lit(None).cast(f.dataType).alias(f.name) for f in grams.schema.fields} | {"h": F.lit(0).cast("bigint").alias("h")}
    grams = cut(grams.unionByName(grams.sparkSession.range(1).select(*none.values())))  # and what the marks of texts meet
    words_at = _context(F.col("w"), F.col("pos"), F.col("gram"), F.col("beyond"))
    found = ["doc_id", "item_id", "pos", "gram", "beyond", "need"]
    if grams.count() <= broadcast_grams:
        rows = _exploded(d.withColumn("n_words", F.size("w").cast("bigint")), shapes, True, "doc_id", "n_words")
        met = rows.join(F.broadcast(grams), "h").where(f"(item_ctx is not null and pos < {_MARK}) or (item_ctx is null and pos = {_MARK})")
        met = met.select(*found, "n_words", F.when(F.col("item_ctx").isNotNull(), F.struct(words_at.alias("ctx"), "item_ctx")).alias("c"))
        both = cut(met)  # one pass over the texts gives both: the rows of marks, and hits with their words
        counts = both.where("c is null").select("doc_id", "n_words")
        spans = _spans(both.where("c is not null").select(*found, "c.ctx", "c.item_ctx"))
    else:
        rows = _exploded(d, shapes, False, "doc_id").select("doc_id", "h", "pos").distinct()
        met = rows.join(shuffled(grams.where("item_ctx is not null")), "h")
        met = met.join(shuffled(d), met["doc_id"].eqNullSafe(d["doc_id"])).select(met["doc_id"], *found[1:], "item_ctx", words_at.alias("ctx"))
        counts, spans = d.select("doc_id", F.size("w").cast("bigint").alias("n_words")), _spans(met)
    return counts, cut(spans.distinct())


def report(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """Per row of `docs`: doc_id, n_words, n_hit, n_items, items (sorted ids as strings), contaminated.

    Null and empty texts have no words and are clean; items without words never match; repeated items count
    by their ids, an item without id under the empty id, repeated documents each get the verdict of their id; empty tables on either side work; further
    columns are ignored.
    """
    counts, spans = hits(docs, benchmark, **options)
    seen = "max(last) over (partition by doc_id order by first, last rows between unbounded preceding and 1 preceding)"
    covered = spans.select("doc_id", "first", "last").distinct().select("doc_id", F.expr(f"greatest(0, last - greatest(first, coalesce({seen}, 0)))").alias("more"))
    n_hit = covered.groupBy("doc_id").agg(F.sum("more").cast("bigint").alias("n_hit"))
    items = spans.select("doc_id", F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item")).distinct().groupBy("doc_id").agg(F.sort_array(F.collect_list("item")).alias("items"))
    per_doc = n_hit.join(items, n_hit["doc_id"].eqNullSafe(items["doc_id"])).select(n_hit["doc_id"].alias("_id"), "n_hit", "items")
    out = counts.join(per_doc, counts["doc_id"].eqNullSafe(F.col("_id")), "left")
    return out.select("doc_id", "n_words", F.coalesce("n_hit", F.lit(0).cast("bigint")).alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items"), F.col("n_hit").isNotNull().alias("contaminated"))


def decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """`docs` without contaminated rows; columns unchanged."""
    key = unused(docs.columns, "_bad")
    _, spans = hits(docs, benchmark)
    bad = cut(spans.select(F.col("doc_id").alias(key)).distinct())
    return docs.join(maybe_broadcast(bad, bad.count()), F.col("doc_id").eqNullSafe(F.col(key)), "left_anti")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), "contaminated")


_UP, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = rf"regexp_extract_all(translate(coalesce(text, ''), '{_UP}', '{_LOW}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
SQL = f"""
with d as (select doc_id, {_WORDS} as w from documents),
i as (select item_id, w, least(10, len(w)) as m from (select item_id, {_WORDS} as w from benchmark) where len(w) > 0),
iw as (select distinct item_id, m, array_to_string(w[s:s + m - 1], ' ') as g
       from (select item_id, w, m, unnest(range(1, len(w) - m + 2)) as s from i)),
dw as (select doc_id, m, s, array_to_string(w[s:s + m - 1], ' ') as g
       from (select doc_id, w, m, unnest(range(1, len(w) - m + 2)) as s
             from d cross join (select distinct m from i) where len(w) >= m)),
hit as (select doc_id, item_id, s, dw.m from dw join iw on dw.m = iw.m and dw.g = iw.g),
nh as (select doc_id, count(distinct p) as n_hit from (select doc_id, unnest(range(s, s + m)) as p from hit) group by doc_id),
ni as (select doc_id, count(*) as n_items, string_agg(item, ',' order by item) as items
       from (select distinct doc_id, cast(item_id as varchar) as item from hit) group by doc_id)
select d.doc_id, len(d.w) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items,
       sha256(coalesce(items, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join nh using (doc_id) left join ni using (doc_id)
"""
