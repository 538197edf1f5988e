"""Near-duplicate detection: SimHash fingerprints found by multi-index hashing.

A fingerprint is cut into two halves of 32 bits. Two fingerprints within three bits agree in one half up to one bit,
so each fingerprint is filed in a table per half, probes the Hamming ball of radius one around its own halves, and
full distances are verified on what the tables return. Equal fingerprints are folded before the search. Balls are
enumerated from one side only: halves at distance one differ in parity, so those of even parity probe and those of odd
parity are found.
"""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ASCII_LOWER, cut, maybe_broadcast, shuffled, table, text_kernel, unused
from .components import components

SEED = 42
RADIUS = 3
HALVES = ((0, 32), (32, 32))
#: Table entries of one half value above which its links come from shared neighbours instead of pairs.
BUCKET_PAIRS = 256


def fingerprint(text: str, width: int = 3) -> int:
    """Unsigned 64-bit SimHash of the word shingles (repeats count); 0 without words."""
    words = text.encode("utf-8", "surrogatepass").translate(ASCII_LOWER).split()
    if not words:
        return 0
    shingles = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False)) if len(words) >= width else [b" ".join(words)]
    digest = xxhash.xxh64_intdigest
    h = np.fromiter((digest(s, SEED) for s in shingles), dtype="<u8")
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(h), 1 << 14):  # bounded memory for very long texts
        ones += np.unpackbits(h[at : at + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """(doc_id, fp): the fingerprint of each whole text as a signed long. Null texts count as empty."""

    def kernel(texts: list[str]) -> list[dict]:
        return [{"fp": v - (1 << 64) if v >> 63 else v} for v in (fingerprint(t, width) for t in texts)]

    return text_kernel(docs, id_col, text_col, kernel, "fp bigint", ["fp"])


def _half(fp: Column, at: int, bits: int) -> Column:
    return F.shiftrightunsigned(fp, at).bitwiseAND(F.lit((1 << bits) - 1))


def _filed(fps: DataFrame) -> DataFrame:
    """A row (seg, half, node, fp) for each half of each distinct fingerprint."""
    return fps.select("node", "fp", F.explode(F.array(*(F.struct(F.lit(s).alias("seg"), _half(F.col("fp"), a, b).alias("half")) for s, (a, b) in enumerate(HALVES)))).alias("k")).select("k.seg", "k.half", "node", "fp")


def _probes(filed: DataFrame) -> DataFrame:
    """The halves that each fingerprint asks for: its own, and from even parity the 32 at distance one."""
    ball = F.when(F.bit_count("half") % 2 == 0, F.array(F.col("half"), *(F.col("half").bitwiseXOR(F.lit(1 << i)) for i in range(32)))).otherwise(F.array("half"))
    return filed.select("seg", "node", "fp", F.explode_outer(ball).alias("half"))


def links(fps: DataFrame, bucket_pairs: int = BUCKET_PAIRS) -> DataFrame:
    """(u, v) node pairs of distinct fingerprints (node, fp) that join everything within RADIUS bits.

    Half values with at most `bucket_pairs` entries yield their verified pairs; with over a quarter as many, only if none of the values one bit
    away is fuller, as all of that one's members probe here. Otherwise pairs would grow with the square of a value's size, so there each entry and each prober names its near neighbours in the other half
    and all that name a value in common are tied to one of them: rows in proportion to the entries, same components.
    """
    filed = cut(_filed(fps))
    full = cut(filed.groupBy("seg", "half").count().where(F.col("count") > bucket_pairs / 4))
    fuller = full.where(F.col("count") > bucket_pairs).select("seg", "half")
    probed = fuller.where(F.bit_count("half") % 2 == 0).select("seg", F.explode(F.array(*(F.col("half").bitwiseXOR(F.lit(1 << i)) for i in range(32)))).alias("half"))
    hot = cut(fuller.unionByName(full.select("seg", "half").join(probed.distinct(), ["seg", "half"], "left_semi")).distinct())
    n_hot = hot.count()
    probes = _probes(filed)
    entries = filed
    if n_hot:
        keys = maybe_broadcast(hot, n_hot)
        entries, probes_few = filed.join(keys, ["seg", "half"], "left_anti"), probes.join(keys, ["seg", "half"], "left_anti")
    else:
        probes_few = probes
    e, p = entries.alias("e"), probes_few.alias("p")
    same = _half(F.col("p.fp"), 0, 32)
    own = F.when(F.col("p.seg") == 0, same).otherwise(_half(F.col("p.fp"), 32, 32)) == F.col("p.half")
    near = (F.bit_count(F.col("e.fp").bitwiseXOR(F.col("p.fp"))) <= RADIUS) & (~own | (F.col("e.node") < F.col("p.node")))
    found = e.join(shuffled(p), (F.col("e.seg") == F.col("p.seg")) & (F.col("e.half") == F.col("p.half")) & near).select(F.col("e.node").alias("u"), F.col("p.node").alias("v"))
    if n_hot:
        found = found.unionByName(_crowded(filed.join(keys, ["seg", "half"], "left_semi"), probes.join(keys, ["seg", "half"], "left_semi")))
    return found


def _flips(c: Column, most: int) -> Column:
    """(value, steps) for the values within `most` (1 or 2) flipped bits of a 32-bit half."""
    one = [(F.lit(1 << i), 1) for i in range(32)]
    two = [(F.lit((1 << i) | (1 << j)), 2) for i in range(32) for j in range(i)] if most == 2 else []
    return F.array(*(F.struct(c.bitwiseXOR(m).alias("z"), F.lit(n).alias("steps")) for m, n in [(F.lit(0), 0), *one, *two]))


def _crowded(entries: DataFrame, probes: DataFrame) -> DataFrame:
    """Links inside over-full half values, by values z of the other half that members have in common.

    Entries agree in the first half. Two of them are within three bits iff some z is within one bit of one and two bits
    of the other; an entry and a prober (one bit apart already) are within three iff some z is within one bit of both.
    All that reach a z, entries within two bits and probers within one, are then within three bits of an entry that
    is within one bit of z, so tying everyone to the least such entry adds no false link.
    """

    def other(df: DataFrame) -> Column:
        return F.when(F.col("seg") == 0, _half(F.col("fp"), 32, 32)).otherwise(_half(F.col("fp"), 0, 32))

    def reach(df: DataFrame, most: int, is_entry: bool) -> DataFrame:
        return df.select("seg", "half", "node", F.explode(_flips(other(df), most)).alias("n")).select("seg", "half", "node", "n.z", "n.steps", F.lit(is_entry).alias("is_entry"))

    away = F.when(F.col("seg") == 0, _half(F.col("fp"), 0, 32)).otherwise(_half(F.col("fp"), 32, 32)) != F.col("half")
    key = ["seg", "half", "z"]
    all_rows = reach(entries, 2, True).unionByName(reach(probes.where(away), 1, False))
    hub = all_rows.where("is_entry and steps <= 1").groupBy(*key).agg(F.min("node").alias("hub"))
    return all_rows.join(shuffled(hub), key).where("node <> hub").select(F.col("hub").alias("u"), F.col("node").alias("v")).distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, bucket_pairs: int = BUCKET_PAIRS) -> DataFrame:
    """(doc_id, fp, component_id) for every row of `docs`.

    component_id is the least id reachable over links of at most RADIUS differing bits, a document's own id where it
    has none. Texts without words (null, empty, white space) have fingerprint 0 and are linked like any other; repeated
    rows keep their rows; a row without id is filed but never names a component unless all its kind lack one; an empty
    table gives an empty result; columns other than the two named are ignored.
    """
    each = cut(fingerprints(docs, id_col, text_col, width).withColumnRenamed(id_col, "doc_id"))
    folded = each.groupBy("fp").agg(F.min("doc_id").alias("node")).where("node is not null")
    fps = cut(folded)
    comp = components(links(fps, bucket_pairs))
    moved = cut(fps.join(shuffled(comp), "node").where("component <> node").select("fp", "component"))
    n_moved = moved.count()
    rep = fps.join(maybe_broadcast(moved, n_moved), "fp", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    n_fps = fps.count()
    return each.join(maybe_broadcast(rep, n_fps, 200_000), "fp", "left").select(F.col("doc_id").alias(id_col), "fp", "component_id")


def fp_hex(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def keep_one(docs: DataFrame) -> DataFrame:
    """`docs` without the members of each near-duplicate group but the one of least id; columns unchanged.

    Rows that repeat the kept id, and rows without id, stay.
    """
    key = unused(docs.columns, "_gone")
    gone = cut(near_duplicates(docs).where("doc_id <> component_id").select(F.col("doc_id").alias(key)).distinct())
    return docs.join(maybe_broadcast(gone, gone.count()), F.col("doc_id") == F.col(key), "left_anti")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", fp_hex(F.col("fp")).alias("fingerprint"), "component_id")

