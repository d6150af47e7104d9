"""Occurrences of candidate strings and one fused count of everything the morphological and neighbour scores need."""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import gathered, ship, small
from wordmine.operators.lexicon import LENGTHS
from wordmine.sources.corpus import EDGE, gold_mask

#: Confidence at a clause's edges: above all others.
EDGE_CONFIDENCE = 1 << 40
#: Neighbour letters are counted in bitmaps of at most so many 64-bit words.
BITMAP_WORDS = 8
#: Bits of a word's number in a packed triple (a string has the rest of 64), and triples that a part of a task's rows may have.
WORD_BITS, TALLY_ROWS = 22, 1_000_000
#: Bits of a bucket's number: each string's pairs of words are first counted in so many buckets.
BUCKET_BITS = 10
#: Bits of a bucket's number where pairs of words are told apart whatever the string, buckets in a row of their sums, and what a string that a pair matches adds to its sum at least.
PAIR_BITS, SUMS, MATCHED = 17, 1 << 10, 1 << 16


def gold_confidence(clauses: DataFrame) -> DataFrame:
    """``(lang, chars, conf)``: the blanks as if a tagger had put them, +1 at a word's end and -1 elsewhere."""
    return clauses.select("lang", "chars", F.transform(F.split(gold_mask(F.col("gold")), ""), lambda c: F.when(c == "1", 1).otherwise(-1).cast("long")).alias("conf"))


def _window(letters: Column, conf: Column, k: int, forced: bool) -> Column:
    """Structs of all runs of ``k`` letters: string, confidence outside and inside, neighbours (null at an edge)."""
    n = F.size(letters)
    edge = F.lit(EDGE_CONFIDENCE).cast("long")

    def at(i: Column) -> Column:
        j = i + k - 1
        before = F.when(i == 1, edge).otherwise(F.get(conf, i - 2))
        after = F.when((j == n) & forced, edge).otherwise(F.get(conf, j - 1))
        inside = F.greatest(*[F.get(conf, i - 1 + d) for d in range(k - 1)]) if k > 2 else F.get(conf, i - 1) if k == 2 else F.lit(-EDGE_CONFIDENCE).cast("long")
        return F.struct(
            F.concat(*[F.get(letters, i - 1 + d) for d in range(k)]).alias("v"), F.least(before, after).alias("out"), inside.alias("inn"),
            F.when(i > 1, F.get(letters, i - 2)).alias("lch"), F.when(j < n, F.get(letters, j)).alias("rch"),
        )

    return F.when(n >= k, F.transform(F.sequence(F.lit(1), n - k + 1), at)).otherwise(F.array())


def occurrences(confident: DataFrame, candidates: DataFrame, lengths: tuple[int, ...] = LENGTHS, forced: bool = True, broadcast: bool | None = None) -> DataFrame:
    """One row for each place where a candidate stands: ``(lang, v, out, inn, lch, rch)``, an input of one aggregate.

    Every start counts, overlapping ones too. ``forced``: the right edge is a boundary, else the tagger's confidence there
    counts. Candidates are broadcast unless the planner, or else a count, says that they are too many.
    """
    letters = F.split("chars", "")
    split = confident.select("lang", "conf", letters.alias("letters"))
    rows = split.select("lang", F.inline(F.concat(*[_window(F.col("letters"), F.col("conf"), k, forced) for k in lengths])))
    wanted = candidates.select("lang", "v")
    return rows.join(small(wanted) if broadcast is None else F.broadcast(wanted) if broadcast else wanted, ["lang", "v"])


def cost() -> Column:
    return F.greatest(-F.col("out"), F.col("inn"))


def count_all(found: DataFrame, thresholds: tuple[int, ...] = (0, 2), require_order: bool = True, code_range: tuple[int, int] | None = None, approx: float | None = None, neighbors: bool = True) -> DataFrame:
    """All counters of each candidate in one aggregation, so one shuffle of at most a row a candidate and task.

    ``sf`` occurrences; ``wf`` those cut as a word; ``gwf_<th>`` those with cost up to th (and, unless told otherwise,
    more confidence outside than inside); ``f`` those between word boundaries; neighbour counts for both sides:
    distinct letters and edges. Neighbours go into bitmaps of fixed size when ``code_range`` (smallest and largest code
    point) allows it, into a sketch if ``approx`` gives its error, else into exact distinct counts; not at all without ``neighbors``.
    """
    one = lambda c: F.sum(F.when(c, 1).otherwise(0)).alias
    order = (F.col("out") > F.col("inn")) if require_order else F.lit(True)
    counters = [
        F.count("*").alias("sf"), one((F.col("out") > 0) & (F.col("inn") < 0))("wf"), *[one(order & (cost() <= th))(f"gwf_{th}") for th in thresholds],
        one(F.col("out") > 0)("f"), one(F.col("lch").isNull())("l_edge"), one(F.col("rch").isNull())("r_edge"),
    ]
    words = (code_range[1] - code_range[0]) // 64 + 1 if code_range else None
    if not neighbors:
        return found.groupBy("lang", "v").agg(*counters)
    if approx is not None:
        sides = [F.approx_count_distinct(s, approx).alias(f"{s[0]}_chars") for s in ("lch", "rch")]
        return found.groupBy("lang", "v").agg(*counters, *sides)
    if words is None or words > BITMAP_WORDS:
        sides = [F.count_distinct(s).alias(f"{s[0]}_chars") for s in ("lch", "rch")]
        return found.groupBy("lang", "v").agg(*counters, *sides)
    bits = []
    for s in ("lch", "rch"):
        code = F.ascii(s) - code_range[0]
        for w in range(words):
            inside = F.when(code.between(64 * w, 64 * w + 63), F.call_function("shiftleft", F.lit(1).cast("long"), (code - 64 * w).cast("int")))
            bits.append(F.bit_or(F.coalesce(inside, F.lit(0).cast("long"))).alias(f"{s[0]}_bits_{w}"))
    wide = found.groupBy("lang", "v").agg(*counters, *bits)
    sides = [sum((F.bit_count(f"{s}_bits_{w}") for w in range(words)), F.lit(0)).cast("long").alias(f"{s}_chars") for s in ("l", "r")]
    return wide.select(*[c for c in wide.columns if "_bits_" not in c], *sides)


def code_range(clauses: DataFrame) -> tuple[int, int] | None:
    """Smallest and largest code point of the corpus' letters, from one scan without a shuffle of rows."""
    codes = F.transform(F.array_distinct(F.split("chars", "")), lambda c: F.ascii(c))
    row = clauses.select(F.array_min(codes).alias("a"), F.array_max(codes).alias("b")).agg(F.min("a"), F.max("b")).first()
    return None if row[0] is None else (row[0], row[1])


def word_runs(words: DataFrame, lengths: tuple[int, ...] | None = LENGTHS, longest: int = 4) -> DataFrame:
    """``(lang, v, wl, wr)``: strings that are a word or a run of words, with the words beside them (# at an edge).

    ``words(lang, ws)``. ``lengths`` limits the strings; without it all runs of up to ``longest`` words are given.
    """
    edge = F.lit("#")
    ws, n = F.col("ws"), F.size("ws")

    def runs(r: int) -> Column:
        def at(i: Column) -> Column:
            return F.struct(F.concat(*[F.get(ws, i - 1 + d) for d in range(r)]).alias("v"), F.coalesce(F.get(ws, i - 2), edge).alias("wl"), F.coalesce(F.get(ws, i - 1 + r), edge).alias("wr"))

        found = F.transform(F.sequence(F.lit(1), n - r + 1), at)
        if lengths is not None:
            found = F.filter(found, lambda x: F.length(x["v"]).isin(*lengths))
        return F.when(n >= r, found).otherwise(F.array())

    return words.select("lang", F.inline(F.concat(*[runs(r) for r in range(1, longest + 1)])))


def _listed(strings: DataFrame, *columns: str) -> dict[str, list[tuple]]:
    """The distinct rows of ``strings`` by language, on the driver; a null language has none."""
    rows = strings.select("lang", *columns).distinct().where("lang is not null").toPandas()
    return {lang: list(part[list(columns)].itertuples(index=False, name=None)) for lang, part in rows.groupby("lang")}


#: Base of the hashes of words.
_BASE = 0x9FB21C651E98DF25


def _powers(n: int) -> np.ndarray:
    """``_BASE`` to the power of 1 up to ``n``."""
    return np.cumprod(np.full(n, _BASE, np.uint64))


def _sizes(words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Where each word's bytes begin, with the end of the last, and how many it has."""
    at = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1].astype(np.int64) if len(words) else np.zeros(1, np.int64)
    return at, np.diff(at)


def _word_hashes(words: pa.Array) -> np.ndarray:
    """64-bit numbers of the words by their bytes, the same in all tasks; that of two words put together is the first's, plus its ``_shifts`` times the second's."""
    at, size = _sizes(words)
    out, data = np.zeros(len(words), np.uint64), words.buffers()[2]
    letters = np.zeros(0, np.uint8) if data is None else np.frombuffer(data, np.uint8)[at[0] : at[-1]]
    place = np.arange(len(letters)) - np.repeat(at[:-1] - at[0], size)
    full = np.flatnonzero(size)
    if len(full):
        out[full] = np.add.reduceat((letters.astype(np.uint64) + np.uint64(1)) * _powers(int(size.max()))[place], (at[:-1] - at[0])[full])
    return out


def _shifts(words: pa.Array) -> np.ndarray:
    size = _sizes(words)[1]
    return np.concatenate([np.ones(1, np.uint64), _powers(int(size.max(initial=0)))])[size]


def _slots(hashes: np.ndarray, size: int) -> np.ndarray:
    """Places of hashes in a table of ``size`` (a power of two)."""
    x = (hashes ^ (hashes >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return (x >> np.uint64(65 - size.bit_length())).astype(np.int64)


def _sieve(known: pa.Array) -> np.ndarray:
    """A table of hashes that is True wherever one of the strings ``known`` falls, and at few other places."""
    table = np.zeros(1 << min(max(16, (64 * len(known)).bit_length()), 24), bool)
    table[_slots(_word_hashes(known), len(table))] = True
    return table


class _Hashes:
    """Strings by their ``_word_hashes``, sorted and distinct: finds the place of each hash in the list by its leading bits."""

    def __init__(self, keys: np.ndarray) -> None:
        bits = min(max(len(keys).bit_length(), 1), 22)
        self.keys, self.shift = keys, np.uint64(64 - bits)
        self.starts = np.append(np.searchsorted(keys, np.arange(1 << bits, dtype=np.uint64) << self.shift), len(keys))

    def __len__(self) -> int:
        return len(self.keys)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Places in the list; -1 for other hashes."""
        part = (h >> self.shift).astype(np.int64)
        at, end, out = self.starts[part], self.starts[part + 1], np.full(len(h), -1, np.int64)
        left = np.flatnonzero(at < end)
        at, end, h = at[left], end[left], h[left]
        while len(left):
            hit = self.keys[at] == h
            out[left[hit]] = at[hit]
            at = at + 1
            go = ~hit & (at < end)
            left, at, end, h = left[go], at[go], end[go], h[go]
        return out


def _found_runs(batches: Iterator[pa.RecordBatch], sets: dict[str, tuple[pa.Array | _Hashes, int]], longest: int) -> Iterator[tuple[str, pa.Array, np.ndarray]]:
    """``(language, words, rows)`` of batches ``(lang, words)``: a row (string, word before, word after) a run of words that is one of ``sets``.

    Strings are numbers of the language's set, words are numbers of ``words``, whose last one is the edge. Runs are spelled
    out only where a table of the strings' hashes doesn't rule them out, and not at all where the set is ``_Hashes``.
    """
    sieves = {lang: _sieve(known) for lang, (known, _) in sets.items() if not isinstance(known, _Hashes)}
    for batch in gathered(batches, 1):
        coded = batch.column(0).dictionary_encode()
        which = coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)
        for k, lang in enumerate(coded.dictionary.to_pylist()):
            if lang not in sets:
                continue
            known, most = sets[lang]
            split = pc.split_pattern(batch.column(1).filter(pa.array(which == k)).drop_null(), " ")
            words, row = pc.list_flatten(split).dictionary_encode(), pc.list_parent_indices(split).to_numpy()
            spelled, at = words.dictionary, words.indices.to_numpy()
            edge, size = len(spelled), pc.utf8_length(spelled).to_numpy(zero_copy_only=False)[at]
            # a row a place, with an edge before and after all; the letters up to each place tell a run's length
            around, rows = np.concatenate([[edge], at, [edge]]), np.concatenate([[-1], row, [-1]])
            upto, hits = np.concatenate([[0], np.cumsum(size, dtype=np.int64)]), []
            own, shift = (x[at] for x in (_word_hashes(spelled), _shifts(spelled)))
            h, moved = own, shift
            for r in range(1, min(longest, len(at)) + 1):
                if r > 1:
                    h, moved = h[:-1] + moved[:-1] * own[r - 1 :], moved[:-1] * shift[r - 1 :]
                first = np.flatnonzero((row[: len(row) - r + 1] == row[r - 1 :]) & (upto[r:] - upto[:-r] <= most))
                if r > 1 and lang in sieves:
                    first = first[sieves[lang][_slots(h[first], len(sieves[lang]))]]
                if lang not in sieves:
                    v = known.find(h[first])
                elif r == 1:
                    v = pc.index_in(spelled, known).fill_null(-1).to_numpy(zero_copy_only=False)[at[first]]
                else:
                    v = pc.index_in(pc.binary_join_element_wise(*[spelled.take(pa.array(at[first + d])) for d in range(r)], ""), known).fill_null(-1).to_numpy(zero_copy_only=False)
                first, v = first[v >= 0], v[v >= 0].astype(np.int64)
                left = np.where(rows[first] == row[first], around[first], edge)
                right = np.where(rows[first + r + 1] == row[first], around[first + r + 1], edge)
                hits.append(np.stack([v, left, right], axis=1))
            yield lang, pa.concat_arrays([spelled, pa.array([EDGE], spelled.type)]), np.concatenate(hits) if hits else np.zeros((0, 3), np.int64)


def _sets(listed: dict[str, list[tuple]]) -> dict[str, tuple[pa.Array, int]]:
    return {lang: (pa.array([v for v, *_ in found], pa.string()), max(len(v) for v, *_ in found)) for lang, found in listed.items()}


class _Tally:
    """How often each number of 64 bits was added; what is new is sorted in when it has become as much as what is there."""

    def __init__(self, rows: int = TALLY_ROWS) -> None:
        self.rows = rows
        self.keys, self.counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.new: list[tuple[np.ndarray, np.ndarray]] = []
        self.waiting = 0

    def add(self, keys: np.ndarray) -> None:
        found, n = np.unique(keys, return_counts=True)
        self.new.append((found, n))
        self.waiting += len(found)
        if self.waiting > max(self.rows // 4, len(self.keys)):
            self.settle()

    def settle(self) -> None:
        keys, counts = (np.concatenate(x) for x in zip((self.keys, self.counts), *self.new, strict=True))
        order = np.argsort(keys, kind="stable")
        keys, counts = keys[order], counts[order]
        first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
        self.keys, self.counts = keys[first], np.add.reduceat(counts, first) if len(first) else counts
        self.new, self.waiting = [], 0


def _batches(columns: dict[str, pa.Array | np.ndarray]) -> Iterator[pa.RecordBatch]:
    table = pa.table(columns)
    yield from table.to_batches(max_chunksize=100_000)


def run_counts(texts: DataFrame, strings: DataFrame, longest: int = 4, pairs: DataFrame | None = None) -> DataFrame:
    """``(lang, v, wl, wr, t)``: how often each pair of words surrounds each of ``strings(lang, v)`` as a word or a run of words; # at an edge.

    What ``word_runs`` joined with the strings gives, counted before it leaves the scan of ``texts(lang, words)``, where
    blanks part the words: one triple can have several rows. With ``pairs(lang, wl, wr)``, or one of the two words, which
    are few, only these are told apart, and all others have nulls; a row a string, pair and task then. The strings are
    broadcast: for numbers of them that have been checked.
    """
    ship(texts.sparkSession)
    context = texts.sparkSession.sparkContext
    sides = [] if pairs is None else [c for c in ("wl", "wr") if c in pairs.columns]
    listed = context.broadcast((_listed(strings, "v"), _listed(pairs, *sides) if sides else {}))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = _sets(listed.value[0])
        for lang, words, found in _found_runs(batches, sets, longest):
            order = np.lexsort(found.T[::-1])
            found = found[order]
            new = np.flatnonzero(np.concatenate([[True], (found[1:] != found[:-1]).any(axis=1)])) if len(found) else np.zeros(0, np.int64)
            triples = found[new]
            columns = [sets[lang][0].take(pa.array(triples[:, 0])), words.take(pa.array(triples[:, 1])), words.take(pa.array(triples[:, 2])), pa.array(np.diff(np.append(new, len(found))))]
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(new), pa.string()), *columns], names=["lang", "v", "wl", "wr", "t"])

    def run_named(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted, named = listed.value
        sets = _sets(wanted)
        tallies, members = {lang: _Tally() for lang in sets}, {}
        for lang in sets:
            few = sorted(named.get(lang, []))
            words = [sorted({x[k] for x in few}) for k in range(len(sides))]
            table = np.full([len(w) + 1 for w in words], len(few), np.int64)
            for k, pair in enumerate(few):
                table[tuple(w.index(x) for w, x in zip(words, pair, strict=True))] = k
            members[lang] = few, [pa.array(w, pa.string()) for w in words], table
        for lang, words, found in _found_runs(batches, sets, longest):
            few, own, table = members[lang]
            place = [pc.index_in(words, w).fill_null(len(w)).to_numpy(zero_copy_only=False)[found[:, 1 + (c == "wr")]] for w, c in zip(own, sides, strict=True)]
            tallies[lang].add((found[:, 0] * (len(few) + 1) + table[tuple(place)]).astype(np.uint64))
        for lang, tally in tallies.items():
            tally.settle()
            v, pair = np.divmod(tally.keys.astype(np.int64), len(members[lang][0]) + 1)
            named_words = {c: pa.array([*(x[k] for x in members[lang][0]), None], pa.string()).take(pa.array(pair)) for k, c in enumerate(sides)}
            around = [named_words.get(c, pa.nulls(len(v), pa.string())) for c in ("wl", "wr")]
            yield from _batches({"lang": pa.array([lang] * len(v), pa.string()), "v": sets[lang][0].take(pa.array(v)), "wl": around[0], "wr": around[1], "t": pa.array(tally.counts)})

    return texts.mapInArrow(run if pairs is None else run_named, "lang string, v string, wl string, wr string, t long")


def neighbor_sets(texts: DataFrame, strings: DataFrame, longest: int = 4) -> DataFrame:
    """``(lang, v, wl, wrs)``: for each string and word before it the distinct words after it, with a blank between; several rows of a task at most where it sees many.

    The strings are broadcast: for numbers of them that have been checked.
    """
    ship(texts.sparkSession)
    listed = texts.sparkSession.sparkContext.broadcast(_listed(strings, "v"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = _sets(listed.value)
        for lang, spelled, tally in _triples(batches, sets, longest):
            v, left, right = _unpacked(tally.keys)
            first = np.flatnonzero(np.concatenate([[True], (v[1:] != v[:-1]) | (left[1:] != left[:-1])])) if len(v) else np.zeros(0, np.int64)
            lists = pa.ListArray.from_arrays(pa.array(np.append(first, len(v)).astype(np.int32)), spelled.take(pa.array(right)))
            yield from _batches({"lang": pa.array([lang] * len(first), pa.string()), "v": sets[lang][0].take(pa.array(v[first])), "wl": spelled.take(pa.array(left[first])), "wrs": pc.binary_join(lists, " ")})

    return texts.mapInArrow(run, "lang string, v string, wl string, wrs string")


def _unpacked(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    low = np.uint64((1 << WORD_BITS) - 1)
    return tuple(x.astype(np.int64) for x in (keys >> np.uint64(2 * WORD_BITS), (keys >> np.uint64(WORD_BITS)) & low, keys & low))


def _triples(batches: Iterator[pa.RecordBatch], sets: dict[str, tuple[pa.Array, int]], longest: int, part_rows: int = TALLY_ROWS) -> Iterator[tuple[str, pa.Array, _Tally]]:
    """``(language, words, tally)`` of all triples of a task, in several parts if they are many: packed numbers of string, word before, word after."""
    numbers: dict[str, dict[str, int]] = {lang: {} for lang in sets}
    tallies = {lang: _Tally(part_rows) for lang in sets}

    def part(lang: str) -> tuple[str, pa.Array, _Tally]:
        tally, words = tallies[lang], pa.array(list(numbers[lang]), pa.string())
        tally.settle()
        tallies[lang], numbers[lang] = _Tally(part_rows), {}
        return lang, words, tally

    for lang, words, found in _found_runs(batches, sets, longest):
        if len(numbers[lang]) + len(words) >= 1 << WORD_BITS:
            yield part(lang)
        own = numbers[lang]
        used = np.unique(found[:, 1:])
        place = np.zeros(len(words), np.int64)
        place[used] = [own.setdefault(w, len(own)) for w in words.take(pa.array(used)).to_pylist()]
        v, left, right = (x.astype(np.uint64) for x in (found[:, 0], place[found[:, 1]], place[found[:, 2]]))
        tallies[lang].add((v << np.uint64(2 * WORD_BITS)) | (left << np.uint64(WORD_BITS)) | right)
        if len(tallies[lang].keys) > part_rows:
            yield part(lang)
    for lang in sets:
        yield part(lang)


def nominated(texts: DataFrame, strings: DataFrame, share: Fraction, longest: int = 4, part_rows: int = TALLY_ROWS) -> DataFrame:
    """``(lang, v, wl, wr, t, slack, f)``: in each part of the rows, the triples that have ``share`` of their string's places there, and how often.

    A triple that has the share of all places has it in one part at least, so no such triple is left out. A row without
    words gives a string's places of the part (``f``). ``slack``: how often a triple can occur in the part unnamed.
    The strings are broadcast: for numbers of them that have been checked.
    """
    ship(texts.sparkSession)
    listed = texts.sparkSession.sparkContext.broadcast(_listed(strings, "v"))
    above, below = share.numerator, share.denominator

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = _sets(listed.value)
        for lang, spelled, tally in _triples(batches, sets, longest, part_rows):
            v, left, right = _unpacked(tally.keys)
            f = np.bincount(v, weights=tally.counts, minlength=len(sets[lang][0])).astype(np.int64)
            slack = np.maximum(f * above - 1, 0) // below
            keep = np.flatnonzero(tally.counts * below >= f[v] * above)
            seen = np.flatnonzero(f)
            none, v = pa.nulls(len(seen), pa.string()), v[keep]
            take = lambda x, at: x.take(pa.array(at))
            yield from _batches({"lang": pa.array([lang] * len(seen), pa.string()), "v": take(sets[lang][0], seen), "wl": none, "wr": none, "t": pa.array(np.zeros(len(seen), np.int64)), "slack": pa.array(slack[seen]), "f": pa.array(f[seen])})
            yield from _batches({"lang": pa.array([lang] * len(v), pa.string()), "v": take(sets[lang][0], v), "wl": take(spelled, left[keep]), "wr": take(spelled, right[keep]), "t": pa.array(tally.counts[keep]), "slack": pa.array(slack[v]), "f": pa.nulls(len(v), pa.int64())})

    return texts.mapInArrow(run, "lang string, v string, wl string, wr string, t long, slack long, f long")


def triple_counts(texts: DataFrame, triples: DataFrame, longest: int = 4) -> DataFrame:
    """``(lang, v, wl, wr, t)``: how often each of ``triples(lang, v, wl, wr)`` occurs; a row a triple and task.

    The triples are broadcast: for numbers of them that have been checked.
    """
    ship(texts.sparkSession)
    listed = texts.sparkSession.sparkContext.broadcast(_listed(triples, "v", "wl", "wr"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, keyed, totals = {}, {}, {}
        for lang, rows in listed.value.items():
            columns = [pa.array(x, pa.string()).dictionary_encode() for x in zip(*rows, strict=True)]
            size = [len(c.dictionary) for c in columns]
            v, left, right = (c.indices.to_numpy().astype(np.int64) for c in columns)
            key = (v * size[1] + left) * size[2] + right
            order = np.argsort(key)
            sets[lang] = columns[0].dictionary, max(map(len, columns[0].dictionary.to_pylist()))
            keyed[lang] = key[order], order, size, columns
            totals[lang] = np.zeros(len(key), np.int64)
        for lang, words, found in _found_runs(batches, sets, longest):
            key, order, size, columns = keyed[lang]
            left, right = (pc.index_in(words, columns[k].dictionary).fill_null(-1).to_numpy(zero_copy_only=False)[found[:, k]].astype(np.int64) for k in (1, 2))
            here = (found[:, 0] * size[1] + left)[(left >= 0) & (right >= 0)] * size[2] + right[(left >= 0) & (right >= 0)]
            place = np.minimum(np.searchsorted(key, here), len(key) - 1)
            totals[lang] += np.bincount(order[place[key[place] == here]], minlength=len(key))
        for lang, total in totals.items():
            seen = np.flatnonzero(total)
            v, left, right = (c.take(pa.array(seen)).cast(pa.string()) for c in keyed[lang][3])
            yield from _batches({"lang": pa.array([lang] * len(seen), pa.string()), "v": v, "wl": left, "wr": right, "t": pa.array(total[seen])})

    return texts.mapInArrow(run, "lang string, v string, wl string, wr string, t long")


def _buckets(words: pa.Array, found: np.ndarray, bits: int = BUCKET_BITS) -> np.ndarray:
    """Buckets of the pairs of words of rows ``found(string, word before, word after)``."""
    h = _word_hashes(words)
    x = h[found[:, 1]] * np.uint64(0xD6E8FEB86659FD93) + h[found[:, 2]]
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0x94D049BB133111EB)
    return (x >> np.uint64(64 - bits)).astype(np.int64)


def _packed(counts: np.ndarray) -> bytes:
    """Whole numbers in as few bytes each as the largest needs."""
    return counts.astype(np.min_scalar_type(int(counts.max()))).tobytes()


def heavy_buckets(texts: DataFrame, strings: DataFrame, share: Fraction, longest: int = 4) -> DataFrame:
    """``(lang, v, f, buckets)``: places of each string that occurs, and a byte a bucket of pairs of words: whether it has ``share`` of them.

    A pair that has the share is in such a bucket. The strings are broadcast, with a table of all buckets in each task:
    for numbers of them that have been checked.
    """
    ship(texts.sparkSession)
    listed = texts.sparkSession.sparkContext.broadcast(_listed(strings, "v"))
    above, below, width = share.numerator, share.denominator, 1 << BUCKET_BITS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = _sets(listed.value)
        tables = {lang: np.zeros(len(known) * width, np.int64) for lang, (known, _) in sets.items()}
        for lang, words, found in _found_runs(batches, sets, longest):
            np.add.at(tables[lang], found[:, 0] * width + _buckets(words, found), 1)
        for lang, table in tables.items():
            table = table.reshape(-1, width)
            seen = np.flatnonzero(table.any(axis=1))
            for part in np.split(seen, range(500, len(seen), 500)):
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(part), pa.string()), sets[lang][0].take(pa.array(part)), pa.array([_packed(row) for row in table[part]], pa.binary())], names=["lang", "v", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[tuple[str, str], np.ndarray] = {}
        for batch in batches:
            for lang, v, counts in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                counts = np.frombuffer(counts, f"u{len(counts) // width}")
                sums[lang, v] = sums[lang, v] + counts if (lang, v) in sums else counts.astype(np.int64)
        f = {key: int(counts.sum()) for key, counts in sums.items()}
        heavy = [(counts * below >= f[key] * above).tobytes() for key, counts in sums.items()]
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in sums], pa.string()), pa.array([k[1] for k in sums], pa.string()), pa.array(list(f.values()), pa.int64()), pa.array(heavy, pa.binary())], names=["lang", "v", "f", "buckets"])

    partial = texts.mapInArrow(run, "lang string, v string, counts binary")
    return partial.repartition("lang", "v").mapInArrow(add, "lang string, v string, f long, buckets binary")


def bucket_counts(texts: DataFrame, buckets: DataFrame, longest: int = 4) -> DataFrame:
    """``(lang, v, wl, wr, t, f)``: how often pairs of words of the buckets that ``heavy_buckets`` marks surround each string; one triple can have several rows."""
    ship(texts.sparkSession)
    listed = texts.sparkSession.sparkContext.broadcast(_listed(buckets, "v", "f", "buckets"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, heavy, places = {}, {}, {}
        for lang, rows in listed.value.items():
            sets[lang] = pa.array([v for v, _, _ in rows], pa.string()), max(len(v) for v, _, _ in rows)
            places[lang] = np.array([f for _, f, _ in rows], np.int64)
            heavy[lang] = np.frombuffer(b"".join(bytes(b) for _, _, b in rows), bool)
        for lang, words, found in _found_runs(batches, sets, longest):
            found = found[heavy[lang][(found[:, 0] << BUCKET_BITS) + _buckets(words, found)]]
            keys, t = np.unique((found[:, 0] * len(words) + found[:, 1]) * len(words) + found[:, 2], return_counts=True)
            keys, right = np.divmod(keys, len(words))
            v, left = np.divmod(keys, len(words))
            columns = [sets[lang][0].take(pa.array(v)), words.take(pa.array(left)), words.take(pa.array(right)), pa.array(t), pa.array(places[lang][v])]
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(v), pa.string()), *columns], names=["lang", "v", "wl", "wr", "t", "f"])

    return texts.mapInArrow(run, "lang string, v string, wl string, wr string, t long, f long")


def hashed(strings: DataFrame) -> DataFrame:
    """``(lang, h, k)``: 64 bits that stand for each of ``strings(lang, v)``, and how many letters it has."""
    ship(strings.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(_word_hashes(batch.column(1)).view(np.int64)), batch.column(2)], names=["lang", "h", "k"])

    return strings.where("lang is not null and v is not null").select("lang", "v", F.length("v").alias("k")).mapInArrow(run, "lang string, h long, k int")


def _listed_hashes(frame: DataFrame, column: str) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Sorted distinct hashes of each language of ``frame(lang, h)`` and their ``column``, on the driver: 16 bytes a string."""
    table = frame.where("lang is not null").select("lang", "h", column).toArrow().combine_chunks()
    coded = pc.dictionary_encode(table["lang"].combine_chunks()) if len(table) else pa.array([], pa.string()).dictionary_encode()
    which, out = coded.indices.to_numpy(), {}
    for k, lang in enumerate(coded.dictionary.to_pylist()):
        keys, first = np.unique(table["h"].to_numpy()[which == k].view(np.uint64), return_index=True)
        out[lang] = keys, table[column].to_numpy()[which == k][first]
    return out


def place_counts(texts: DataFrame, strings: DataFrame, longest: int = 4) -> DataFrame:
    """``(lang, h, f, k)``: how often each of ``strings(lang, h, k)``, see ``hashed``, is a word or a run of words; ``k`` is the most letters of the language's strings.

    A row a string and task leaves the scan. The hashes are broadcast: for numbers of them that have been checked.
    """
    ship(texts.sparkSession)
    listed = texts.sparkSession.sparkContext.broadcast({lang: (keys, int(k.max())) for lang, (keys, k) in _listed_hashes(strings, "k").items()})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = {lang: (_Hashes(keys), most) for lang, (keys, most) in listed.value.items()}
        totals = {lang: np.zeros(len(known), np.int64) for lang, (known, _) in sets.items()}
        for lang, _, found in _found_runs(batches, sets, longest):
            np.add.at(totals[lang], found[:, 0], 1)
        for lang, total in totals.items():
            seen = np.flatnonzero(total)
            yield from _batches({"lang": pa.array([lang] * len(seen), pa.string()), "h": sets[lang][0].keys[seen].view(np.int64), "f": total[seen], "k": np.full(len(seen), sets[lang][1], np.int32)})

    return texts.mapInArrow(run, "lang string, h long, f long, k int").groupBy("lang", "h").agg(F.sum("f").alias("f"), F.max("k").alias("k"))


class Places:
    """Strings and how often each occurs, from ``place_counts``, broadcast: 16 bytes a string."""

    def __init__(self, counts: DataFrame) -> None:
        most = {r.lang: r.k for r in counts.where("lang is not null").groupBy("lang").agg(F.max("k").alias("k")).collect()}
        found = _listed_hashes(counts, "f")
        self.shared = counts.sparkSession.sparkContext.broadcast({lang: (keys, f, most[lang]) for lang, (keys, f) in found.items()})


def pair_buckets(texts: DataFrame, places: Places, share: Fraction, longest: int = 4, bits: int = PAIR_BITS) -> DataFrame:
    """``(lang, bucket, weight)``: an upper bound of how many strings a pair of words of the bucket has ``share`` of the places of.

    A place of a string weighs ``MATCHED``, divided by the least number of places that the share is. So a pair that has the
    share weighs ``MATCHED`` there at least, and a string no more than all pairs that can have it, however often it occurs.
    Tables of fixed size leave the scan.
    """
    ship(texts.sparkSession)
    shared, above, below, width = places.shared, share.numerator, share.denominator, min(SUMS, 1 << bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = {lang: (_Hashes(keys), most) for lang, (keys, _, most) in shared.value.items()}
        weights = {lang: -(-MATCHED // np.maximum(-(-f * above // below), 1)) for lang, (_, f, _) in shared.value.items()}
        sums = {lang: np.zeros(1 << bits, np.int64) for lang in sets}
        for lang, words, found in _found_runs(batches, sets, longest):
            sums[lang] += np.bincount(_buckets(words, found, bits), weights=weights[lang][found[:, 0]], minlength=1 << bits).astype(np.int64)
        for lang, found in sums.items():
            rows = found.reshape(-1, width)
            full = np.flatnonzero(rows.any(axis=1))
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(full), pa.string()), pa.array(full), pa.array([_packed(row) for row in rows[full]], pa.binary())], names=["lang", "part", "sums"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[tuple[str, int], np.ndarray] = {}
        for batch in batches:
            for lang, part, found in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                found = np.frombuffer(found, f"u{len(found) // width}").astype(np.int64)
                sums[lang, part] = sums[lang, part] + found if (lang, part) in sums else found
        for (lang, part), found in sums.items():
            seen = np.flatnonzero(found)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(seen), pa.string()), pa.array(part * width + seen), pa.array(found[seen])], names=["lang", "bucket", "weight"])

    partial = texts.mapInArrow(run, "lang string, part long, sums binary")
    return partial.repartition("lang", "part").mapInArrow(add, "lang string, bucket long, weight long")


def triples_of_buckets(texts: DataFrame, places: Places, buckets: DataFrame, longest: int = 4, bits: int = PAIR_BITS) -> DataFrame:
    """``(lang, h, wl, wr, t, f)``: how often pairs of words of ``buckets(lang, bucket)`` surround each string; a row a triple and task, or several where it sees many."""
    ship(texts.sparkSession)
    shared, listed = places.shared, texts.sparkSession.sparkContext.broadcast(_listed(buckets, "bucket"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = {lang: (_Hashes(keys), most) for lang, (keys, _, most) in shared.value.items() if lang in listed.value}
        tables = {lang: np.zeros(1 << bits, bool) for lang in sets}
        for lang, table in tables.items():
            table[[b for (b,) in listed.value[lang]]] = True
        pairs: dict[str, dict[tuple[str, str], int]] = {lang: {} for lang in sets}
        tallies = {lang: _Tally() for lang in sets}

        def part(lang: str) -> Iterator[pa.RecordBatch]:
            tally, (left, right) = tallies[lang], zip(*pairs[lang], strict=True) if pairs[lang] else ((), ())
            tally.settle()
            v, pair = (x.astype(np.int64) for x in np.divmod(tally.keys, np.uint64(1 << WORD_BITS)))
            wl, wr = (pa.array(x, pa.string()).take(pa.array(pair)) for x in (left, right))
            yield from _batches({"lang": pa.array([lang] * len(v), pa.string()), "h": sets[lang][0].keys[v].view(np.int64), "wl": wl, "wr": wr, "t": tally.counts, "f": shared.value[lang][1][v]})
            pairs[lang], tallies[lang] = {}, _Tally()

        for lang, words, found in _found_runs(batches, sets, longest):
            found = found[tables[lang][_buckets(words, found, bits)]]
            both, which = np.unique(found[:, 1] * len(words) + found[:, 2], return_inverse=True)
            if len(pairs[lang]) + len(both) >= 1 << WORD_BITS or len(tallies[lang].keys) > TALLY_ROWS:
                yield from part(lang)
            own, ends = pairs[lang], (words.take(pa.array(x)).to_pylist() for x in np.divmod(both, len(words)))
            place = np.array([own.setdefault(pair, len(own)) for pair in zip(*ends, strict=True)], np.int64)
            tallies[lang].add((found[:, 0].astype(np.uint64) << np.uint64(WORD_BITS)) | place[which].astype(np.uint64))
        for lang in sets:
            yield from part(lang)

    return texts.mapInArrow(run, "lang string, h long, wl string, wr string, t long, f long")


def gold_words(clauses: DataFrame) -> DataFrame:
    return clauses.select("lang", F.split("gold", " ").alias("ws"))


def words_from_confidence(confident: DataFrame) -> DataFrame:
    """``(lang, ws)``: the letters cut wherever the confidence is positive."""
    pairs = F.zip_with(F.split("chars", ""), F.col("conf"), lambda c, x: F.when(x > 0, F.concat(c, F.lit(" "))).otherwise(c))
    return confident.select("lang", F.split(F.trim(F.array_join(pairs, "")), " ").alias("ws"))
