"""Findings of round 3 on the pipeline."""

import pyarrow as pa
from pyspark.sql import functions as F

from relaxq.llm import common, components, pii, simhash, toxicity
from relaxq.storage import cut


def _plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_what_explodes_is_not_broadcast(spark):
    """A stored table of few bytes becomes many rows once its probes are enumerated; Spark still sizes it by the files."""
    rows = spark.range(400).select(F.col("id").alias("node"), F.xxhash64("id").alias("fp"))
    close = spark.range(400).select((F.col("id") + 400).alias("node"), F.xxhash64("id").bitwiseXOR(F.lit(5)).alias("fp"))
    fps = cut(rows.unionByName(close))
    found = simhash.links(fps)
    assert "BroadcastExchange" not in _plan(found)
    assert sorted((min(r), max(r)) for r in found.distinct().collect()) == [(i, i + 400) for i in range(400)]
    few = simhash.links(fps, bucket_pairs=1)  # the crowded form
    comp = components.components(few)
    assert comp.where("node <> component").count() == 400


def test_counted_rows_beyond_the_bound_are_never_broadcast(spark):
    small = cut(spark.range(50).select(F.col("id").alias("key"), F.lit("x" * 1000).alias("text")))
    big = cut(spark.range(500).select(F.col("id").alias("key")))
    beyond = big.join(common.maybe_broadcast(small, 50, 49), "key")
    assert "Broadcast" not in _plan(beyond) and beyond.count() == 50
    assert "BroadcastHashJoin" in _plan(big.join(common.maybe_broadcast(small, 50, 50), "key"))


def test_stages_bound_the_batches_that_travel_to_python(spark):
    """At most BATCH_ROWS texts at a time in JVM and worker, but a bound that the session sets stays."""
    import corpus_pipeline

    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    docs = spark.range(5000).select(F.col("id").alias("doc_id"), F.concat(F.lit("words of text "), F.col("id").cast("string")).alias("text"))

    def longest():
        def run(batches):
            for b in batches:
                yield pa.RecordBatch.from_arrays([pa.array([b.num_rows], pa.int64())], names=["n"])

        return max(r[0] for r in docs.coalesce(1).select("doc_id").mapInArrow(common.tidy(run), "n bigint").collect())

    old = spark.conf.get(key)
    try:
        spark.conf.unset(key)
        assert longest() == 5000
        assert corpus_pipeline.sanitised(spark, docs, "").count() == 5000
        assert longest() == common.BATCH_ROWS
        spark.conf.set(key, "300")
        assert corpus_pipeline.near_dedup(spark, docs.limit(10), "").count() <= 10
        assert longest() == 300
    finally:
        spark.conf.set(key, old)


def test_words_that_workers_keep_are_bounded():
    words = pii._Terms()
    words.of(f"word{i}" for i in range(2 * pii.KNOWN_WORDS))
    assert len(words.known) <= pii.KNOWN_WORDS
    hashes = toxicity.Hashes()
    for i in range(150_000):
        hashes.of(f"w{i}")
    assert len(hashes.known) <= 100_000
