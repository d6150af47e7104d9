"""Connected components by alternating star contraction, distributed throughout."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import discard, written


def _signature(links: DataFrame) -> tuple:
    return tuple(links.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def components(links: DataFrame, rounds: int = 100) -> DataFrame:
    """``links(a, b)`` of longs to ``(node, root)``: root is the smallest node reachable; nodes without a link don't appear.

    Each round hangs the larger neighbours of a node, then the smaller ones, on the smallest node known; every
    component is a star after O(log^2) rounds. Minima are partial aggregates and joins are plain equi-joins, so a hub
    with a third of all links is combined before the shuffle or split by AQE. Each round is written, so that the next
    plan starts from its true size, and the one before is deleted.
    """
    now = written(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    before = _signature(now)
    if not before[0]:
        return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    for _ in range(rounds):
        both = now.union(now.select("b", "a").toDF("a", "b"))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        last, now = now, written(small.union(low.toDF("a", "b")).distinct(), "links")
        discard(last)
        after = _signature(now)
        if after == before:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        before = after
    raise RuntimeError(f"components did not settle in {rounds} rounds")


def join_counted(rows: DataFrame, keyed: DataFrame, key: str, copies: str) -> DataFrame:
    """``rows`` with the columns of ``keyed`` (one row a ``key``; ``copies`` counts the rows of its key, and goes).

    Keys with more rows than an eighth of an even partition are joined by broadcast: there are at most eight a partition
    of them, whatever the data. All others meet in a shuffle in which no key is large.
    """
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    total = keyed.agg(F.coalesce(F.sum(copies), F.lit(0))).first()[0]
    large = F.col(copies) * 8 * parts > total
    hot, cold = keyed.where(large).drop(copies), keyed.where(~large).drop(copies)
    return rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(cold, key).unionByName(rows.join(F.broadcast(hot), key))


def row_key(id_col: str = "doc_id", text_col: str = "text") -> list[Column]:
    """Two 64-bit hashes that stand for a row's id and text, nulls included."""
    return [F.xxhash64(id_col, text_col).alias("k1"), F.xxhash64(text_col, id_col, F.lit(1)).alias("k2")]


def _free(docs: DataFrame, name: str) -> str:
    """``name``, longer if ``docs`` has a column of it."""
    while name.lower() in {c.lower() for c in docs.columns}:
        name += "_"
    return name


def drop_rows(docs: DataFrame, gone: DataFrame, broadcast_rows: int, repeated: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the rows whose keys are in ``gone(k1, k2)``, and, if ``repeated``, with one row of each key.

    Keys are broadcast if they are at most ``broadcast_rows`` and rows don't have to meet anyway.
    """
    few = not repeated and gone.limit(broadcast_rows + 1).count() <= broadcast_rows
    own = [_free(docs, f"key_{k}") for k in (1, 2)]
    other = [_free(docs, f"gone_{k}") for k in (1, 2)]
    marked = docs.withColumns(dict(zip(own, row_key(id_col, text_col), strict=True)))
    keys = gone.select("k1", "k2").toDF(*other)
    left = marked.join(F.broadcast(keys) if few else keys, (F.col(own[0]) == F.col(other[0])) & (F.col(own[1]) == F.col(other[1])), "left_anti")
    return (left.dropDuplicates(own) if repeated else left).drop(*own)
