"""Benchmark decontamination by templates: numbers, names and units become typed slots, template windows are hash-joined,
and the slots of a match have to agree, so that questions asked again with other values are found too."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import cut, ship
from wordmine.llm.buffers import Hasher, byte_class, mix, row_of, slices, spans, windows
from wordmine.llm.graph import drop_rows, row_key

#: Tokens in a window; words in it that are no slots, at least; windows on one diagonal that make a match (13 tokens).
WINDOW, LITERALS, MATCH_WINDOWS = 8, 4, 6
#: Bits of a hash that the prefilter looks at; its bitmap has this fixed size whatever the benchmark's.
FILTER_BITS = 22
#: Rows of keys that may be broadcast; beyond it keys are joined by shuffle.
BROADCAST_ROWS = 500_000
UNITS = (
    "mm cm dm m km in inch inches ft feet foot yd yard yards mile miles mg g kg t lb lbs oz pound pounds ounce ounces gram grams "
    "ml cl l litre litres liter liters gallon gallons s sec second seconds min minute minutes h hr hrs hour hours day days week weeks month months year years "
    "usd eur gbp dollar dollars euro euros cent cents percent kb mb gb tb hz khz mhz ghz w kw v a j kj kcal degrees celsius fahrenheit mph kmh"
).split()
NUMBER, NAME, UNIT = 1, 2, 3
_PLACE = np.array([0, 0x9AE16A3B2F90404F, 0xC949D7C7509E6557, 0xFF51AFD7ED558CCD], np.uint64)
_PLAIN = np.uint64(0x5851F42D4C957F2D)
_DIGIT, _UPPER = byte_class(b"0123456789"), byte_class(bytes(range(65, 91)))
_LETTER = byte_class(bytes(range(65, 91)) + bytes(range(97, 123)) + bytes(range(128, 256)))
_STOP, _POINT = byte_class(b".!?:;"), byte_class(b".,")


@dataclass
class Template:
    """Tokens of a buffer: spans, hash of what stands in the template, hash of the lower-cased token, slot type (0: a word), first token of each text."""

    starts: np.ndarray
    ends: np.ndarray
    hashes: np.ndarray
    plain: np.ndarray
    kinds: np.ndarray
    bounds: np.ndarray
    lower: bytes


def _lower(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lower case for ASCII and the letters of Latin-1; and where upper-case letters begin."""
    upper = _UPPER[buf]
    out = buf + (upper * np.uint8(32))
    if len(buf) > 1:
        second = (buf[:-1] == 0xC3) & (buf[1:] >= 0x80) & (buf[1:] <= 0x9E) & (buf[1:] != 0x97)
        out[1:] += second * np.uint8(32)
        upper[:-1] |= second
    return out, upper


def _unit_hashes() -> np.ndarray:
    joined = np.frombuffer(" ".join(UNITS).encode(), np.uint8)
    starts, ends, _ = spans(joined != 32, np.array([0, len(joined)]))
    return np.unique(Hasher(joined)(starts, ends))


def template(buf: np.ndarray, offsets: np.ndarray) -> Template:
    """Tokens are runs of letters or of digits (with inner points and commas); all else separates and is left out.

    A number is a slot, a unit right after a number too, and so is a capitalised word that doesn't begin a sentence.
    """
    digit, letter = _DIGIT[buf], _LETTER[buf]
    if len(buf) > 2:
        digit[1:-1] |= _POINT[buf[1:-1]] & digit[:-2] & digit[2:]
    change = np.zeros(len(buf), bool)
    change[1:] = (digit[1:] & letter[:-1]) | (letter[1:] & digit[:-1])
    starts, ends, bounds = spans(digit | letter, offsets, change)
    lower, upper = _lower(buf)
    hashes = Hasher(lower)(starts, ends)
    kinds = np.zeros(len(starts), np.uint8)
    if len(starts):
        stops = np.zeros(len(buf) + 1, np.int64)
        np.cumsum(_STOP[buf], out=stops[1:])
        first = np.zeros(len(starts), bool)
        first[bounds[:-1][np.diff(bounds) > 0]] = True
        first[1:] |= stops[starts[1:]] > stops[ends[:-1]]
        kinds[upper[starts] & ~first] = NAME
        number = digit[starts]
        kinds[number] = NUMBER
        after = np.zeros(len(starts), bool)
        after[1:] = number[:-1] & ~number[1:] & (starts[1:] - ends[:-1] <= 1)
        after[bounds[:-1][np.diff(bounds) > 0]] = False
        at = np.flatnonzero(after)
        kinds[at[np.isin(hashes[at], _unit_hashes())]] = UNIT
    return Template(starts, ends, np.where(kinds > 0, _PLACE[kinds], hashes), hashes, kinds, bounds, lower.tobytes())


def template_windows(t: Template, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and first tokens of the windows that have enough words that are no slots."""
    grams, at = windows(t.hashes, t.bounds, size)
    literal = np.concatenate([[0], np.cumsum(t.kinds == 0)])
    enough = literal[at + size] - literal[at] >= min(LITERALS, size)
    return grams[enough], at[enough]


def plain_windows(t: Template, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes (apart from those of templates) and first tokens of all windows of lower-cased tokens, slots as they stand."""
    grams, at = windows(t.plain, t.bounds, size)
    return mix(grams ^ _PLAIN), at


def _slots(t: Template, at: int, size: int) -> list[str]:
    return [t.lower[t.starts[i] : t.ends[i]].decode() for i in range(at, at + size) if t.kinds[i]]


def benchmark_windows(items: DataFrame, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """``(item_id, size, n_windows, n_templates, pos, h, slots)`` of every window of every item; an item shorter than a window is one.

    Every window of tokens as they stand has a row without slots (null); those with enough words also one as a template.
    """
    ship(items.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_pylist()
            rows: list[tuple] = []
            for row, _, buf, offsets in slices(batch.column(1)):
                t = template(buf, offsets)
                counts = np.diff(t.bounds)
                for size in sorted({int(min(WINDOW, n)) for n in counts if n}):
                    fits = np.minimum(counts, WINDOW) == size
                    grams, at = template_windows(t, size)
                    own = row_of(t.bounds)[at]
                    n_own = np.bincount(own, minlength=len(counts))
                    for plain, grams, at in ((False, grams, at), (True, *plain_windows(t, size))):
                        own = row_of(t.bounds)[at]
                        keep = fits[own]
                        rows += [
                            (ids[row + d], size, int(counts[d]) - size + 1, int(n_own[d]), int(a - t.bounds[d]), int(g), None if plain else _slots(t, a, size))
                            for g, a, d in zip(grams[keep].view(np.int64).tolist(), at[keep].tolist(), own[keep].tolist(), strict=True)
                        ]
            columns = list(zip(*rows, strict=True)) if rows else [[] for _ in range(7)]
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.string())]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=["item_id", "size", "n_windows", "n_templates", "pos", "h", "slots"])

    plain = items.select(F.col(id_col).cast("long").alias("item_id"), F.col(text_col).cast("string").alias("text")).where("item_id is not null")
    return plain.mapInArrow(run, "item_id long, size int, n_windows long, n_templates long, pos long, h long, slots array<string>")


def consistent_runs(pairs: list[list[tuple[str, str]]]) -> Iterator[tuple[int, int]]:
    """Longest runs ``(first, end)`` of windows whose slots map one-to-one within the run."""
    there: dict[str, list] = {}
    back: dict[str, list] = {}
    first = 0
    for end, new in enumerate(pairs):
        start = first
        for b, d in new:
            for side, x, y in ((there, b, d), (back, d, b)):
                old = side.get(x)
                if old is not None and old[0] != y:
                    start = max(start, old[1] + 1)
        if any(b == b2 and d != d2 or d == d2 and b != b2 for i, (b, d) in enumerate(new) for b2, d2 in new[:i]):
            start = end + 1
        if start > first:
            if end > first:
                yield first, end
            first = start
        if first <= end:
            for b, d in new:
                there[b], back[d] = [d, end], [b, end]
    if first < len(pairs):
        yield first, len(pairs)


def own_runs(pairs: list[list[tuple[str, str]]]) -> Iterator[tuple[int, int]]:
    """Longest runs of windows whose slots all have the item's own values."""
    same = [all(b == d for b, d in p) for p in pairs]
    edges = np.flatnonzero(np.diff(np.concatenate([[0], np.array(same, np.int8), [0]])))
    yield from zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True)


def judge(met: list[tuple[int, list[tuple[str, str]] | None]], n_windows: int, n_templates: int) -> tuple[int, bool]:
    """Windows of the longest run on a diagonal that is a match (0: none), and whether its slots are the item's own.

    ``met`` has the place of each window and its slots in item and document, None for tokens as they stand. A run of
    other values than the item's is all of the diagonal, or most of it, or twice as long as a match has to be.
    """
    found: dict[int, list | None] = {}
    for pos, pairs in met:
        found[pos] = pairs if found.get(pos) is None else found[pos]
    places = sorted(found)
    template = np.concatenate([[0], np.cumsum([found[p] is not None for p in places])])
    pairs = [found[p] or [] for p in places]
    best = (0, False)
    for runs, own in ((consistent_runs, False), (own_runs, True)):
        for a, b in runs(pairs):
            enough = b - a >= min(MATCH_WINDOWS, n_windows) or (n_templates > 0 and template[b] - template[a] >= min(MATCH_WINDOWS, n_templates))
            if enough and (own or 2 * (b - a) > len(places) or b - a >= 2 * MATCH_WINDOWS):
                best = max(best, (b - a, all(x == y for p in pairs[a:b] for x, y in p)))
    return best


def _judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = [
            judge([(w["pos"], None if w["pairs"] is None else [(p["b"], p["d"]) for p in w["pairs"]]) for w in met], n, t)
            for n, t, met in zip(*(batch.column(i).to_pylist() for i in (4, 5, 6)), strict=True)
        ]
        yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array([n for n, _ in found], pa.int64()), pa.array([e for _, e in found], pa.bool_())], names=["doc_id", "k1", "k2", "item_id", "n_windows", "n_matched", "exact"])


def matches(docs: DataFrame, items: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """``(doc_id, k1, k2, item_id, n_matched, n_windows, coverage, exact)``: a row for each document row and item it contains.

    Windows of the documents that pass a bitmap of fixed size (one bit of the hash space a window of the benchmark) are
    joined with the benchmark's on the whole hash: windows of templates, and of lower-cased tokens with all slots as they
    stand, so that verbatim copies are found in any case and whatever the share of slots. Along a diagonal (distance of
    the places) a run of windows is a match if its slots map one-to-one, the same value in the item is always the same
    in the document and the other way round (see ``judge``), and it has ``MATCH_WINDOWS`` windows, or all of a shorter
    item. ``exact``: all slots of the run have the item's own values, else the item is re-parameterised. Null or
    wordless texts match nothing. Repeated documents and items give a row each.
    """
    spark = docs.sparkSession
    ship(spark)
    bench = cut(benchmark_windows(items))
    sizes = sorted(r[0] for r in bench.select("size").distinct().collect())
    marks = bench.select(F.shiftrightunsigned("h", 64 - FILTER_BITS).alias("b")).distinct().toPandas()["b"].to_numpy(np.int64)
    shared = spark.sparkContext.broadcast((sizes, marks))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lengths, on = shared.value
        bitmap = np.zeros(1 << FILTER_BITS, bool)
        bitmap[on] = True
        for batch in batches:
            ids = batch.columns[:3]
            for row, _, buf, offsets in slices(batch.column(3)):
                t = template(buf, offsets)
                for size in lengths:
                    for plain, grams, at in ((False, *template_windows(t, size)), (True, *plain_windows(t, size))):
                        hit = np.flatnonzero(bitmap[grams >> np.uint64(64 - FILTER_BITS)])
                        if not len(hit):
                            continue
                        own = row_of(t.bounds)[at[hit]]
                        take = pa.array(row + own)
                        slots = pa.array([None if plain else _slots(t, a, size) for a in at[hit].tolist()], pa.list_(pa.string()))
                        columns = [c.take(take) for c in ids] + [pa.array(np.full(len(hit), size, np.int32)), pa.array(at[hit] - t.bounds[own]), pa.array(grams[hit].view(np.int64)), slots]
                        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "k1", "k2", "size", "d_pos", "h", "d_slots"])

    plain = docs.select(F.col(id_col).cast("long").alias("doc_id"), *row_key(id_col, text_col), F.col(text_col).cast("string").alias("text"))
    found = plain.mapInArrow(run, "doc_id long, k1 long, k2 long, size int, d_pos long, h long, d_slots array<string>")
    met = found.join(bench, ["h", "size"]).where(F.coalesce(F.size("slots") == F.size("d_slots"), F.col("slots").isNull() == F.col("d_slots").isNull()))
    slots = F.arrays_zip(F.col("slots").alias("b"), F.col("d_slots").alias("d"))
    diagonal = met.groupBy("doc_id", "k1", "k2", "item_id", "n_windows", "n_templates", (F.col("d_pos") - F.col("pos")).alias("diagonal")).agg(
        F.countDistinct("pos").alias("n"), F.countDistinct(F.when(F.col("slots").isNotNull(), F.col("pos"))).alias("n_t"), F.collect_set(F.struct("pos", slots.alias("pairs"))).alias("met")
    )
    enough = (F.col("n") >= F.least(F.lit(MATCH_WINDOWS), "n_windows")) | ((F.col("n_templates") > 0) & (F.col("n_t") >= F.least(F.lit(MATCH_WINDOWS), "n_templates")))
    keys = ["doc_id", "k1", "k2", "item_id", "n_windows"]
    judged = diagonal.where(enough).select(*keys, "n_templates", "met").mapInArrow(_judge, ", ".join(f"{c} long" for c in [*keys, "n_matched"]) + ", exact boolean")
    good = judged.where("n_matched > 0")
    best = good.groupBy("doc_id", "k1", "k2", "item_id").agg(F.max("n_matched").alias("n_matched"), F.max("n_windows").alias("n_windows"), F.max("exact").alias("exact"))
    return best.withColumn("coverage", F.round(F.col("n_matched") / F.col("n_windows"), 6))


def report(docs: DataFrame, items: DataFrame) -> DataFrame:
    """``(doc_id, item_id, n_matched, n_windows, coverage, exact)`` of the documents that contain an item."""
    return matches(docs, items).groupBy("doc_id", "item_id").agg(*[F.max(c).alias(c) for c in ("n_matched", "n_windows", "coverage", "exact")])


def without_leaks(docs: DataFrame, items: DataFrame) -> DataFrame:
    """``docs(doc_id, text, ...)`` without the rows that contain a benchmark item; all columns and repeated rows stay.

    Keys of the rows to go are broadcast if they are few, else joined by shuffle.
    """
    return drop_rows(docs, cut(matches(docs, items).select("k1", "k2").distinct()), BROADCAST_ROWS)
