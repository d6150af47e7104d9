"""The methods on streams: segmentation without state, counters and neighbours with state bounded by the candidates."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from wordmine.functions.runtime import small
from wordmine.operators import evidence, occurrences, tagger
from wordmine.sources.corpus import DOCUMENTS, clauses, pieces


def document_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(DOCUMENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def segment_stream(docs: DataFrame, weights: DataFrame) -> DataFrame:
    """Clauses with confidence and words as they arrive; no state."""
    decoded = tagger.boundary_confidence(pieces(clauses(docs)), weights)
    words = F.split(F.trim(F.array_join(F.zip_with(F.split("chars", ""), F.col("conf"), lambda c, x: F.when(x > 0, F.concat(c, F.lit(" "))).otherwise(c)), "")), " ")
    return decoded.withColumn("ws", words)


def counter_stream(docs: DataFrame, weights: DataFrame, candidates: DataFrame, thresholds: tuple[int, ...] = (0, 200)) -> DataFrame:
    """Running counters of each candidate by the tagger's cuts; state is a row a candidate. For output mode ``update`` or ``complete``.

    Clauses are decoded and hits counted in one stage as they arrive. Candidates and weights are frozen while it runs.
    """
    return tagger.counted(pieces(clauses(docs)), weights, candidates, thresholds)


def neighbor_stream(docs: DataFrame, candidates: DataFrame, codes: tuple[int, int] | None) -> DataFrame:
    """Running frequency and neighbour counts; state is two bitmaps a candidate (see ``occurrences.count_all``)."""
    uncut = clauses(docs).select("lang", "chars", F.array_repeat(F.lit(0).cast("long"), F.length("chars")).alias("conf"))
    found = occurrences.count_all(occurrences.occurrences(uncut, candidates), (), code_range=codes)
    return evidence.neighbor_variety(found)


def word_windows(docs: DataFrame, strings: DataFrame, width: str = "1 hour", slide: str | None = None, delay: str = "2 hours") -> DataFrame:
    """Occurrences of strings by event time ``ts``; rows later than the watermark are dropped."""
    timed = docs.withWatermark("ts", delay)
    words = timed.select("ts", "lang", F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("v"))
    hit = words.join(small(strings.select("lang", "v")), ["lang", "v"])
    return hit.groupBy(F.window("ts", width, slide), "lang", "v").agg(F.count("*").alias("n"))


def session_counts(events: DataFrame, gap: str = "30 minutes", delay: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def score_stream(docs: DataFrame, weights: DataFrame, candidates: DataFrame, folder: str, checkpoint: str, thresholds: tuple[int, ...] = (0, 200)) -> StreamingQuery:
    """Each batch adds its counters by the tagger to a table under ``folder`` (a file set a batch, written once however often it is retried).

    Ratios don't add up but counters do: ``merged_counters`` sums them and scores are derived from the sums.
    """

    def add(batch: DataFrame, number: int) -> None:
        tagger.counted(pieces(clauses(batch)), weights, candidates, thresholds).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return docs.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def merged_counters(spark: SparkSession, folder: str) -> DataFrame:
    rows = spark.read.parquet(folder)
    return rows.groupBy("lang", "v").agg(*[F.sum(c).alias(c) for c in rows.columns if c not in ("lang", "v", "batch")])


def streamed_ratio(spark: SparkSession, folder: str, min_sf: int = 0) -> DataFrame:
    return evidence.word_ratio(merged_counters(spark, folder), min_sf)
