"""The methods from SQL: views of scores, a vectorised function and a table function; and sinks for scores and counters."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wordmine.functions.runtime import ship
from wordmine.operators import tagger


def register_scores(spark: SparkSession, name: str = "word_scores", **scores: DataFrame) -> DataFrame:
    """A view ``(lang, v, <method> ...)`` of scores by method name, each ``(lang, v, <score>)`` with the score in its last column.

    A string that a method has no score for has null there. Columns that a query doesn't ask for are pruned, and with
    them the work behind them only where no other column needs it: an outer join keeps all strings.
    """
    out = None
    for method, frame in scores.items():
        own = frame.select("lang", "v", F.col(frame.columns[-1]).alias(method))
        out = own if out is None else out.join(own, ["lang", "v"], "full")
    out.createOrReplaceTempView(name)
    return out


def register_functions(spark: SparkSession, weights: DataFrame) -> None:
    """``boundary_conf(lang, chars)``, an array of whole numbers, and the table function ``word_spans(lang, chars)`` of ``(start, stop, word)``.

    Both decode with ``weights``; a language without weights has confidence 0, a null text no letters. Prefer
    ``tagger.boundary_confidence`` where a table is decoded as a whole.
    """
    ship(spark)
    shared = tagger.share(weights)

    def decode(langs: list, chars: list) -> list[np.ndarray]:
        batch = pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(chars, pa.string())], names=["lang", "chars"])
        _, lengths, conf, _, _ = tagger.decoded(batch, 0, 1, shared.value)
        return np.split(conf, np.cumsum(lengths)[:-1])

    @F.pandas_udf("array<bigint>")
    def boundary_conf(lang: pd.Series, chars: pd.Series) -> pd.Series:
        return pd.Series(decode(lang.tolist(), chars.tolist()), dtype=object)

    class WordSpans:
        def eval(self, lang: str, chars: str) -> Iterator[tuple]:
            if not chars:
                return
            conf, start = decode([lang], [chars])[0], 0
            for k in range(len(chars)):
                if conf[k] > 0 or k == len(chars) - 1:
                    yield start, k + 1, chars[start : k + 1]
                    start = k + 1

    spark.udf.register("boundary_conf", boundary_conf)
    spark.udtf.register("word_spans", F.udtf(WordSpans, returnType="start int, stop int, word string"))


def write_scores(scores: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Parquet, a folder a language, sorted by string: a lookup of a string reads few row groups."""
    scores.repartition("lang", F.pmod(F.hash("v"), F.lit(16))).sortWithinPartitions("lang", "v").write.mode(mode).partitionBy("lang").parquet(path)


def save_bucketed(scores: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """A table bucketed and sorted by string: score tables of as many buckets join without a shuffle."""
    writer = scores.write.mode("overwrite").bucketBy(buckets, "lang", "v").sortBy("lang", "v")
    (writer.option("path", path) if path else writer).saveAsTable(table)
