"""Which physical form of a method to take, from sizes that are counted first."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from wordmine.functions.runtime import BROADCAST_ROWS, cut, small
from wordmine.operators.occurrences import BITMAP_WORDS, code_range

#: Frame counts are a vector of sums up to so many frames; beyond it generated code grows too long.
VECTOR_FRAMES = 64


@dataclass(frozen=True)
class Choice:
    broadcast_candidates: bool
    neighbors: str
    frames: str
    codes: tuple[int, int] | None


def choose(clauses: DataFrame, candidates: DataFrame, m: int = 50) -> Choice:
    """Counts the candidates and looks at the alphabet; frames by their number."""
    rows = candidates.limit(BROADCAST_ROWS + 1).count()
    codes = code_range(clauses)
    fits = codes is not None and (codes[1] - codes[0]) // 64 < BITMAP_WORDS
    return Choice(rows <= BROADCAST_ROWS, "bitmap" if fits else "distinct", "vector" if m <= VECTOR_FRAMES else "rows", codes if fits else None)


def open_vocabulary(windows: DataFrame, least: int, sketch_cells: int | None = None, hashes: int = 3) -> DataFrame:
    """``(lang, v, sf)`` of all strings that occur ``least`` times or more, with no list of candidates.

    Strings are short, so partial counts before the shuffle leave few rows a task where the alphabet is small. Where it
    is large, ``sketch_cells`` (some times the number of windows over ``least``) puts a count-min sketch before, in one
    pass for all hashes: it only ever counts too high, so no frequent string is lost, and only strings all of whose cells
    reach ``least`` are counted exactly.
    """
    from pyspark.sql import functions as F

    found = windows.select("lang", "v")
    if sketch_cells:
        cell = lambda k: F.struct(F.lit(k).alias("k"), F.pmod(F.xxhash64("lang", "v", F.lit(k)), F.lit(sketch_cells)).alias("cell"))
        cells = found.select(F.inline(F.array(*map(cell, range(hashes))))).groupBy("k", "cell").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("k", "cell")
        heavy = small(cut(cells))
        for k in range(hashes):
            found = found.withColumn("at", cell(k)["cell"]).join(heavy.where(F.col("k") == k), F.col("at") == F.col("cell"), "left_semi").drop("at")
    return found.groupBy("lang", "v").agg(F.count("*").alias("sf")).where(F.col("sf") >= least)
