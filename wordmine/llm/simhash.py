"""SimHash near-duplicates: fingerprints of word shingles, linked by multi-index hashing over their segments."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from wordmine.functions.runtime import cut, ship
from wordmine.llm.buffers import SLICE_BYTES, slices
from wordmine.llm.graph import components, join_counted

SEED = 42
#: Crowded segment values that may be broadcast.
CROWDED_ROWS = 500_000
_LANES = np.uint64(0x0101010101010101)


def shingle_hashes(text: bytes, size: int = 3) -> list[int]:
    """XXH64 of each run of ``size`` words (of all words if there are fewer; none of no word), repeats included."""
    found = text.lower().split()
    if not found:
        return []
    line = b" ".join(found)
    ends = np.cumsum([len(w) + 1 for w in found]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    if len(found) > size:
        starts, ends = starts[: len(found) - size + 1], ends[size - 1 :]
    else:
        starts, ends = starts[:1], ends[-1:]
    of = xxhash.xxh64_intdigest
    return [of(line[s:e], SEED) for s, e in zip(starts.tolist(), ends.tolist(), strict=True)]


def majority(hashes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """For each run of ``sizes`` hashes, the bits set in over half of them (0 for an empty run).

    Eight bits are counted at a time in the bytes of one word, over at most 255 hashes so that no byte overflows.
    """
    out = np.zeros(len(sizes), np.uint64)
    full = np.flatnonzero(sizes)
    if not len(full):
        return out
    size = sizes[full]
    pieces = -(-size // 255)
    first = np.concatenate([[0], np.cumsum(pieces)[:-1]])
    begin = np.concatenate([[0], np.cumsum(size)[:-1]])
    at = np.repeat(begin, pieces) + 255 * (np.arange(int(pieces.sum())) - np.repeat(first, pieces))
    bits = np.zeros(len(full), np.uint64)
    for k in range(8):
        lanes = np.add.reduceat((hashes >> np.uint64(k)) & _LANES, at).astype("<u8").view(np.uint8).reshape(-1, 8)
        counts = np.add.reduceat(lanes.astype(np.int64), first, axis=0)
        over = (2 * counts > size[:, None]).astype(np.uint64)
        bits |= (over << (np.arange(8, dtype=np.uint64) * np.uint64(8) + np.uint64(k))).sum(axis=1, dtype=np.uint64)
    out[full] = bits
    return out


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 3) -> DataFrame:
    """``(doc_id, fp)``, one row per row of ``docs``; a null or wordless text has fingerprint 0. No shuffle."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for _, _, buf, at in slices(batch.column(1), SLICE_BYTES):
                hashes: list[np.ndarray] = []
                for s, e in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                    hashes.append(np.array(shingle_hashes(buf[s:e].tobytes(), size), np.uint64))
                out.append(majority(np.concatenate(hashes), np.array([len(h) for h in hashes])))
            fp = np.concatenate(out) if out else np.zeros(0, np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def segment_radii(max_distance: int, bits: int = 64) -> list[tuple[int, int, int]]:
    """Segments ``(shift, width, radius)`` such that two fingerprints within ``max_distance`` are within a radius in one of them.

    Radii are 1 or 0 and add up, with one more for each segment, to one more than the distance.
    """
    count = -(-(max_distance + 1) // 2)
    out, shift = [], bits
    for k in range(count):
        width = bits // count + (k < bits % count)
        shift -= width
        out.append((shift, width, 1 if 2 * k + 2 <= max_distance + 1 else 0))
    return out


def ball(value: Column, width: int, radius: int, upward: bool = False) -> Column:
    """The values of a segment within ``radius`` (0 or 1) of ``value``; ``upward``: only those that set a bit."""
    if not radius:
        return F.array(value)
    bits = F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), i))
    return F.concat(F.array(value), F.transform(F.filter(bits, lambda b: value.bitwiseAND(b) == 0) if upward else bits, lambda b: value.bitwiseXOR(b)))


def _whole_ball_links(prints: DataFrame, max_distance: int) -> DataFrame:
    """Links among ``prints(fp)`` by balls of half the distance around whole fingerprints: the way out of crowded segments.

    Two fingerprints share an entry if and only if they are within the distance, and an entry holds at most one ball of
    them. In an entry all link to its smallest, which keeps what is connected without all pairs.
    """
    masks = [sum(1 << f for f in flips) for r in range(max_distance // 2 + 1) for flips in combinations(range(64), r)]
    masks = F.array(*[F.lit(m - (1 << 64) if m >= 1 << 63 else m).cast("long") for m in masks])
    entries = prints.select("fp", F.explode(F.transform(masks, lambda m: F.col("fp").bitwiseXOR(m))).alias("entry"))
    met = entries.withColumn("head", F.min("fp").over(Window.partitionBy("entry")))
    return met.where(F.col("fp") != F.col("head")).select(F.col("fp").alias("a"), F.col("head").alias("b")).distinct()


def near_links(prints: DataFrame, max_distance: int = 2, crowd: int = 64) -> DataFrame:
    """Links ``(a, b)`` that join all of the distinct ``prints(fp)`` within ``max_distance`` (0, 2 or 4) bits, directly or in steps.

    Multi-index hashing: each fingerprint stands in one table a segment under the segment's value, and looks up the
    values of a small Hamming ball around its own; the complete distance of each match is verified. A ball's members
    that clear a bit need no lookup, since the other fingerprint then sets it. A value that more than ``crowd``
    fingerprints share (a large group of near copies) would match all its pairs: such values leave the tables, and the
    fingerprints at them and one bit around are linked by whole keys instead.
    """
    if max_distance % 2 or not 0 <= max_distance <= 4:
        raise ValueError("max_distance must be 0, 2 or 4")
    segments = segment_radii(max_distance)
    value = lambda shift, width: F.shiftrightunsigned("fp", shift).bitwiseAND(F.lit((1 << width) - 1)) if width < 64 else F.col("fp")
    table = prints.select("fp", F.inline(F.array(*[F.struct(F.lit(k).alias("segment"), value(s, w).alias("value")) for k, (s, w, _) in enumerate(segments)])))
    crowded = cut(table.groupBy("segment", "value").agg(F.count("*").alias("n")).where(F.col("n") > crowd).select("segment", "value"))
    links = None
    if not crowded.isEmpty():
        few = crowded.limit(CROWDED_ROWS + 1).count() <= CROWDED_ROWS
        marked = F.broadcast(crowded) if few else crowded
        around = reduce(lambda rest, k: F.when(F.col("segment") == k, ball(F.col("value"), segments[k][1], segments[k][2])).otherwise(rest), range(len(segments)), F.array(F.col("value")))
        near = crowded.select("segment", F.explode(around).alias("value")).distinct()
        links = _whole_ball_links(table.join(near, ["segment", "value"], "left_semi").select("fp").distinct(), max_distance)
        table = table.join(marked, ["segment", "value"], "left_anti")
    asked = reduce(lambda rest, k: F.when(F.col("segment") == k, ball(F.col("value"), segments[k][1], segments[k][2], upward=True)).otherwise(rest), range(len(segments)), F.array(F.col("value")))
    lookups = table.select("segment", F.col("fp").alias("a"), F.col("value").alias("own"), F.explode(asked).alias("value"))
    met = lookups.join(table.withColumnRenamed("fp", "b"), ["segment", "value"])
    close = (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= max_distance) & ((F.col("own") != F.col("value")) | (F.col("a") < F.col("b")))
    found = met.where(close).select("a", "b")
    return found if links is None else found.union(links)


def hex_fingerprint(fp: Column) -> Column:
    return F.lpad(F.lower(F.hex(fp)), 16, "0")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 3, max_distance: int = 2) -> DataFrame:
    """``(doc_id, fingerprint, component_id)``, one row per row of ``docs``.

    ``component_id`` is the smallest id among all documents reached over links. Equal texts share a fingerprint and
    meet before linking; neither a fingerprint nor a component with a large share of the rows comes together in one
    task. Repeated ids keep their rows; null ids are never a component's id unless it has no other (then null). An empty
    table gives an empty result; other columns are not looked at.
    """
    prints = cut(fingerprints(docs, id_col, text_col, size))
    distinct = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("low"), F.count("*").alias("copies")))
    roots = components(near_links(distinct.select("fp"), max_distance))
    placed = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "low", "copies", F.coalesce("root", "fp").alias("root"))
    lows = placed.groupBy("root").agg(F.min("low").alias("component_id"), F.count("*").alias("prints"))
    named = cut(join_counted(placed, lows, "root", "prints").select("fp", "component_id", "copies"))
    return join_counted(prints, named, "fp", "copies").select("doc_id", hex_fingerprint(F.col("fp")).alias("fingerprint"), "component_id")
