"""The boundary tagger: feature weights by averaged perceptron or by counts, boundary confidence by max-marginals."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from wordmine.functions.runtime import cut, gathered, ship, small
from wordmine.sources.corpus import pieces as cut_pieces

TAGS = "BMES"
#: Feature templates: offsets of the letters that are looked at together with the tag; the last template is the tag before.
TEMPLATES = ((-1,), (0,), (1,), (-2, -1), (-1, 0), (0, 1), (1, 2))
BIGRAM = len(TEMPLATES)
PAD = "_"
#: Fixed-point units of a weight of one.
SCALE = 100
#: Distinct features that a task gathers before it hands them on.
GATHER = 1_000_000
#: Rows up to which a lookup by letters is a dense table.
DENSE_ROWS = 1 << 22
#: Rows up to which all features of three letters in a row are added up beforehand.
FOLDED_ROWS = 1 << 18
#: Strings times letters up to which each task has a table of the strings' neighbours.
GOLD_CELLS = 1 << 25
#: The perceptron sees at most so many letters a language.
TRAIN_LETTERS = 400_000
WEIGHTS = T.StructType([T.StructField("lang", T.StringType()), T.StructField("template", T.IntegerType()), T.StructField("key", T.StringType()), T.StructField("tag", T.StringType()), T.StructField("w", T.LongType())])


def feature_rows(pieces: DataFrame, each_letter: bool = False) -> DataFrame:
    """``(lang, template, key, tag)``: every feature of every letter of ``pieces(lang, chars, tags)``; the tag before is "-" at an edge.

    ``each_letter``: ``(lang, keys, tag)``, a row a letter with its features of letters as "template:key".
    """
    split = pieces.where("chars <> ''").select("lang", F.split(F.concat(F.lit(PAD * 2), F.col("chars"), F.lit(PAD * 2)), "").alias("letters"), F.split("tags", "").alias("own_tags"))
    letters, tags = F.col("letters"), F.col("own_tags")

    def at(i):
        own = F.get(tags, i)
        keys = [F.struct(F.lit(t).alias("template"), F.concat(*[F.get(letters, i + 2 + o) for o in offsets]).alias("key"), own.alias("tag")) for t, offsets in enumerate(TEMPLATES)]
        before = F.when(i == 0, "-").otherwise(F.get(tags, i - 1))
        return F.array(*keys, F.struct(F.lit(BIGRAM).alias("template"), before.alias("key"), own.alias("tag")))

    places = F.sequence(F.lit(0), F.size(tags) - 1)
    if each_letter:
        named = lambda x: F.concat(x["template"].cast("string"), F.lit(":"), x["key"])
        letter = F.transform(places, lambda i: F.struct(F.transform(F.slice(at(i), 1, BIGRAM), named).alias("keys"), F.get(tags, i).alias("tag")))
        return split.select("lang", F.inline(letter))
    rows = F.inline(F.flatten(F.transform(places, at)))
    return split.select("lang", rows)


def _add_features(sums: dict, lang: str | None, points: np.ndarray, own: np.ndarray, size: np.ndarray) -> None:
    """Adds the features of texts of ``size`` letters, none of them empty, that lie one after the other in ``points``; ``own``: numbers of their sorted tags."""
    used = np.zeros(int(max(points.max(initial=0), ord(PAD))) + 1, bool)
    used[points] = used[ord(PAD)] = True
    distinct, codes = np.flatnonzero(used), np.cumsum(used) - 1
    padded = np.full(int((size + 4).sum()), codes[ord(PAD)], np.int64)
    inner = runs_of(np.cumsum(size + 4) - size - 2, size)
    padded[inner] = codes[points]
    spelled, base, order = [chr(p) for p in distinct.tolist()], len(distinct), "".join(sorted(TAGS))
    before = np.append(0, own[:-1] + 1)
    before[(np.cumsum(size) - size)] = 0
    pairs: dict[tuple[int, ...], np.ndarray] = {}
    # pairs of letters first: where they are a table, single letters are its margins
    for t, offsets in sorted(enumerate([*TEMPLATES, None]), key=lambda x: -len(x[1] or ())):
        margin = next(((own_pairs, at.index(offsets[0])) for at, own_pairs in pairs.items() if offsets[0] in at), None) if offsets and len(offsets) == 1 else None
        if margin is not None:
            at = None
        elif offsets is None:
            at = before
        else:
            at = padded[inner + offsets[0]]
            for o in offsets[1:]:
                at = at * base + padded[inner + o]
        top = 4 * (len(order) + 1 if offsets is None else base ** len(offsets))
        if margin is not None:
            n = margin[0].sum(axis=1 - margin[1]).ravel()
            keys = np.flatnonzero(n)
            n = n[keys]
        elif top <= DENSE_ROWS // 4:
            n = np.bincount(at * 4 + own, minlength=top)
            if offsets is not None and len(offsets) == 2:
                pairs[offsets] = n.reshape(base, base, 4)
            keys = np.flatnonzero(n)
            n = n[keys]
        else:
            keys, n = np.unique(at * 4 + own, return_counts=True)
        total = sums.setdefault((lang, t), {})
        for key, x in zip(keys.tolist(), n.tolist(), strict=True):
            key, g = divmod(key, 4)
            if offsets is None:
                name = f"-{order}"[key]
            else:
                name = spelled[key] if len(offsets) == 1 else spelled[key // base] + spelled[key % base]
            total[name, order[g]] = total.get((name, order[g]), 0) + x


FEATURES = "lang string, template int, key string, tag string, n long"


def _summed_features(partial: DataFrame) -> DataFrame:
    return partial.groupBy("lang", "template", "key", "tag").agg(F.sum("n").alias("n"))


def feature_counts(pieces: DataFrame) -> DataFrame:
    """``(lang, template, key, tag, n)``: how often each feature stands with each tag; counted in the batch, so a row a feature and task is shuffled."""
    ship(pieces.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[tuple[str | None, int], dict[tuple[str, str], int]] = {}
        for batch in gathered(batches, 1):
            points, lengths = points_of(batch.column(1))
            tags = np.searchsorted(np.sort([ord(g) for g in TAGS]), points_of(batch.column(2))[0])
            coded = batch.column(0).dictionary_encode()
            names, which = coded.dictionary.to_pylist(), coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)
            starts = np.cumsum(lengths) - lengths
            for k in np.unique(which).tolist():
                rows = np.flatnonzero((which == k) & (lengths > 0))
                letters = runs_of(starts[rows], lengths[rows])
                _add_features(sums, names[k] if k >= 0 else None, points[letters], tags[letters], lengths[rows])
            if sum(map(len, sums.values())) > GATHER:
                yield from _feature_batches(sums)
                sums = {}
        yield from _feature_batches(sums)

    return _summed_features(pieces.where("chars <> ''").select("lang", "chars", "tags").mapInArrow(run, FEATURES))


def training_features(clauses: DataFrame, held: DataFrame, tests: DataFrame, few_rows: int = 100_000, limit: int = 512) -> DataFrame:
    """``feature_counts`` of the pieces of ``training_clauses``, tested, tagged, cut and counted in one Arrow stage on the scan of ``gold``.

    Held-out words and test sentences are broadcast: both are few, which is checked; else clauses are tested and cut before.
    """
    if held.limit(few_rows + 1).count() > few_rows or tests.limit(few_rows + 1).count() > few_rows:
        return feature_counts(cut_pieces(training_clauses(clauses, held, tests, few_rows), limit))
    ship(clauses.sparkSession)
    left_out = tests.select("doc_id", "sent_no").where("doc_id is not null and sent_no is not null").toPandas()
    listed = clauses.sparkSession.sparkContext.broadcast((_held_words(held), left_out["doc_id"].to_numpy(np.int64), set(left_out.itertuples(index=False, name=None))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, ids, pairs = listed.value
        sets, sums = {lang: pa.array(found, pa.string()) for lang, found in words.items()}, {}
        for batch in gathered(batches, 3):
            keep = ~_has_words(batch.column(2), batch.column(3), sets)
            asked = np.flatnonzero(pc.is_in(batch.column(0), pa.array(ids)).to_numpy(zero_copy_only=False))
            asked = [k for k, x, y in zip(asked.tolist(), batch.column(0).take(pa.array(asked)).to_pylist(), batch.column(1).take(pa.array(asked)).to_pylist(), strict=True) if (x, y) in pairs]
            keep[asked] = False
            batch = batch.filter(pa.array(keep))
            coded = batch.column(2).dictionary_encode()
            names, which = coded.dictionary.to_pylist(), coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)
            for k in np.unique(which).tolist():
                points, own, size = _tagged(batch.column(3).filter(pa.array(which == k)), limit)
                _add_features(sums, names[k] if k >= 0 else None, points, own, size)
            if sum(map(len, sums.values())) > GATHER:
                yield from _feature_batches(sums)
                sums = {}
        yield from _feature_batches(sums)

    return _summed_features(clauses.select("doc_id", "sent_no", "lang", "gold").mapInArrow(run, FEATURES))


def _tagged(golds: pa.Array, limit: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Letters of clauses with blanks, numbers of their sorted tags, and sizes of the pieces of at most ``limit`` letters, none of them empty."""
    points, lengths = points_of(golds)
    letter, ends = points != ord(" "), np.cumsum(lengths)
    first, last = np.ones((2, len(points)), bool)
    first[1:], last[:-1] = ~letter[:-1], ~letter[1:]
    first[(ends - lengths)[lengths > 0]] = True
    last[ends[lengths > 0] - 1] = True
    first, last = first[letter], last[letter]
    order = sorted(TAGS)
    own = np.where(first, np.where(last, order.index("S"), order.index("B")), np.where(last, order.index("E"), order.index("M")))
    upto = np.concatenate([[0], np.cumsum(letter)])
    sizes = upto[ends] - upto[ends - lengths]
    whole, rest = np.divmod(sizes, limit)
    counts = whole + (rest > 0)
    size = np.full(int(counts.sum()), limit, np.int64)
    size[(np.cumsum(counts) - 1)[rest > 0]] = rest[rest > 0]
    return points[letter], own, size


def _feature_batches(sums: dict) -> Iterator[pa.RecordBatch]:
    for (lang, t), total in sums.items():
        rows = len(total)
        keys, tags = zip(*total, strict=True) if rows else ((), ())
        yield pa.RecordBatch.from_arrays([pa.array([lang] * rows, pa.string()), pa.array([t] * rows, pa.int32()), pa.array(keys, pa.string()), pa.array(tags, pa.string()), pa.array(list(total.values()), pa.int64())], names=["lang", "template", "key", "tag", "n"])


def count_weights(counts: DataFrame, scale: int = SCALE, damp: float = 0.4) -> DataFrame:
    """Weights from counts alone: how much likelier a tag is with a feature than without, in fixed point.

    Every key seen has a weight for each tag. Templates overlap, so letter features are damped; the tag bigram is the log of its transition share. The rows for
    one language are bounded by the alphabet's square.
    """
    tagged = counts.where(F.col("template") == 1)
    tag_n = tagged.groupBy("lang", "tag").agg(F.sum("n").alias("tag_n"))
    total = tagged.groupBy("lang").agg(F.sum("n").alias("total"))
    each = [F.sum(F.when(F.col("tag") == t, F.col("n")).otherwise(0)) for t in TAGS]
    key_n = counts.groupBy("lang", "template", "key").agg(F.sum("n").alias("key_n"), F.array(*[F.struct(F.lit(t).alias("tag"), n.alias("n")) for t, n in zip(TAGS, each, strict=True)]).alias("by_tag"))
    joined = key_n.select("lang", "template", "key", "key_n", F.inline("by_tag")).join(F.broadcast(tag_n), ["lang", "tag"]).join(F.broadcast(total), "lang")
    share = (F.col("n") + 0.5) / (F.col("key_n") + 2.0)
    lift = F.log(share / ((F.col("tag_n") + 0.5) / (F.col("total") + 2.0)))
    weight = F.when(F.col("template") == BIGRAM, F.round(scale * F.log(share))).otherwise(F.round(scale * damp * lift))
    return joined.select("lang", "template", "key", "tag", weight.cast("long").alias("w"))


class Lookup:
    """Four weights a feature key: a dense table where the alphabet allows it, else sorted keys; a key unseen has ``missing``."""

    def __init__(self, keys: np.ndarray, rows: np.ndarray, size: int, missing: int = 0):
        if size <= DENSE_ROWS:
            self.keys, self.rows = None, np.full((size, 4), missing, np.int32)
            self.rows[keys] = rows
        else:
            order = np.argsort(keys)
            self.keys, self.rows = keys[order], np.concatenate([rows[order], np.full((1, 4), missing)]).astype(np.int32)

    def __call__(self, at: np.ndarray) -> np.ndarray:
        if self.keys is None:
            return self.rows.take(at, axis=0)
        place = np.searchsorted(self.keys, at)
        hit = self.keys[np.minimum(place, len(self.keys) - 1)] == at if len(self.keys) else np.zeros(at.shape, bool)
        return self.rows.take(np.where(hit, place, len(self.keys)), axis=0)


def _by_point(codes: dict[str, int]) -> np.ndarray:
    """Codes of letters by code point, up to one beyond the last; 0 for others."""
    out = np.zeros(max(map(ord, codes), default=0) + 2, np.int64)
    for letter, code in codes.items():
        out[ord(letter)] = code
    return out


@dataclass
class Model:
    """Weights of one language in whole numbers: lookups by feature key, a column a tag."""

    codes: dict[str, int]
    tables: list[Lookup]
    transitions: np.ndarray
    begin: np.ndarray

    def __post_init__(self) -> None:
        self.by_point = _by_point(self.codes)
        self.folded = self._fold()

    def _fold(self) -> tuple[np.ndarray, np.ndarray] | None:
        """A row a tag: what a letter's features add up to by it and the two before, and by it and the two after."""
        a = len(self.codes) + 1
        if len(self.tables) != BIGRAM or a**3 > FOLDED_ROWS or any(t.keys is not None for t in self.tables):
            return None
        before, after = np.zeros((a, a, a, 4), np.int32), np.zeros((a, a, a, 4), np.int32)
        for offsets, table in zip(TEMPLATES, self.tables, strict=True):
            left = max(offsets) <= 0
            shape = [a if o in offsets else 1 for o in ((-2, -1, 0) if left else (0, 1, 2))]
            out = before if left else after
            out += table.rows.reshape(*shape, 4)
        return tuple(np.ascontiguousarray(x.reshape(-1, 4).T) for x in (before, after))

    @classmethod
    def from_rows(cls, rows: pd.DataFrame, missing: int = 0, missing_transition: int = -5 * SCALE) -> "Model":
        letters = sorted({c for k in rows.loc[rows.template < BIGRAM, "key"] for c in k} | {PAD})
        codes = {c: i + 1 for i, c in enumerate(letters)}
        a = len(codes) + 1
        transitions, begin = np.full((4, 4), missing_transition, np.int64), np.full(4, missing_transition, np.int64)
        found: list[dict[int, list[int]]] = [{} for _ in TEMPLATES]
        for t, key, tag, w in rows[["template", "key", "tag", "w"]].itertuples(index=False):
            column = TAGS.index(tag)
            if t < BIGRAM:
                at = 0
                for c in key:
                    at = at * a + codes[c]
                found[t].setdefault(at, [missing] * 4)[column] = w
            elif key == "-":
                begin[column] = w
            else:
                transitions[TAGS.index(key), column] = w
        tables = [Lookup(np.array(list(f), np.int64), np.array(list(f.values()), np.int64).reshape(-1, 4), a ** len(t), missing) for f, t in zip(found, TEMPLATES, strict=True)]
        return cls(codes, tables, transitions, begin)

    def code(self, points: np.ndarray) -> np.ndarray:
        """Codes of letters; 0 for one that the model doesn't know."""
        return self.by_point.take(np.minimum(points, len(self.by_point) - 1))

    def emissions(self, grid: np.ndarray) -> np.ndarray:
        """Scores ``(letters, tags, rows)`` of the letters of ``grid(rows, letters + 4)``, two codes on each side being pads."""
        a, width = len(self.codes) + 1, grid.shape[1] - 4
        if self.folded is not None:
            turned = np.ascontiguousarray(grid.T)
            three = (turned[:-2] * a + turned[1:-1]) * a + turned[2:]
            found = np.empty((width, 4, grid.shape[0]), np.int32)
            for g, (before, after) in enumerate(zip(*self.folded, strict=True)):
                np.add(before.take(three[:-2]), after.take(three[2:]), out=found[:, g])
            return found
        out = np.zeros((grid.shape[0], width, 4), np.int32)
        for offsets, table in zip(TEMPLATES, self.tables, strict=True):
            at = grid[:, 2 + offsets[0] : 2 + offsets[0] + width]
            for o in offsets[1:]:
                at = at * a + grid[:, 2 + o : 2 + o + width]
            out += table(at)
        return np.ascontiguousarray(out.transpose(1, 2, 0))


def max_marginals(emissions: np.ndarray, lengths: np.ndarray, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """Forward plus backward best scores ``(clauses, letters, 4)`` of padded ``emissions``; and the best tags, ties in tag order."""
    n, longest = emissions.shape[:2]
    forward = np.empty_like(emissions)
    forward[:, 0] = model.begin + emissions[:, 0]
    for i in range(1, longest):
        forward[:, i] = (forward[:, i - 1, :, None] + model.transitions).max(axis=1) + emissions[:, i]
    backward = np.zeros_like(emissions)
    path = np.zeros((n, longest), np.int8)
    rows = np.arange(n)
    for i in range(longest - 1, -1, -1):
        if i < longest - 1:
            after = (model.transitions + (emissions[:, i + 1] + backward[:, i + 1])[:, None, :]).max(axis=2)
            inside = i < lengths - 1
            backward[:, i] = np.where(inside[:, None], after, 0)
            follow = (forward[:, i] + model.transitions[:, path[:, i + 1]].T).argmax(axis=1)
            path[:, i] = np.where(inside, follow, forward[rows, i].argmax(axis=1))
        else:
            path[:, i] = forward[rows, i].argmax(axis=1)
    return forward + backward, path


def runs_of(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Indexes of all elements of the runs ``starts[i] : starts[i] + sizes[i]``, one run after the other."""
    return np.repeat(starts - np.cumsum(sizes) + sizes, sizes) + np.arange(int(sizes.sum()))


def _sweep(scores: np.ndarray, lengths: np.ndarray, model: Model, path: bool) -> tuple[np.ndarray, np.ndarray | None]:
    """Confidence ``(letters, rows)`` by one sweep each way over ``scores(letters, tags, rows)``, and the best tags if asked for.

    Rows are sorted by length, so those that still have letters at a place are the last ones and no padding is worked on.
    """
    width, _, rows = scores.shape
    steps = model.transitions.astype(np.int32)
    live = np.searchsorted(lengths, np.arange(width + 1), side="right")  # the first row with a letter at a place
    forward = np.empty((width, 4, rows), np.int32)
    forward[0] = model.begin.astype(np.int32)[:, None] + scores[0]
    for i in range(1, width):
        lo = live[i]
        top = (forward[i - 1][:, None, lo:] + steps[:, :, None]).max(axis=0)
        np.add(top, scores[i][:, lo:], out=forward[i][:, lo:])
    after = np.zeros((4, rows), np.int32)
    conf = np.zeros((width, rows), np.int32)
    tags = np.zeros((width, rows), np.int8) if path else None
    for i in range(width - 1, -1, -1):
        lo, more = live[i], live[i + 1]
        if i + 1 < width:
            ahead = scores[i + 1][:, more:] + after[:, more:]
            after[:, more:] = (ahead[:, None] + steps.T[:, :, None]).max(axis=0)
        both = forward[i][:, lo:] + after[:, lo:]
        conf[i, lo:] = np.maximum(both[2], both[3]) - np.maximum(both[0], both[1])
        if path:
            tags[i, lo:more] = forward[i][:, lo:more].argmax(axis=0)
            if i + 1 < width:
                tags[i, more:] = (forward[i][:, more:] + steps[:, tags[i + 1, more:]]).argmax(axis=0)
    return conf, tags


def decode_letters(points: np.ndarray, lengths: np.ndarray, model: Model, path: bool = False, cells: int = 1 << 16) -> tuple[np.ndarray, np.ndarray | None]:
    """Confidence after each letter of clauses that lie one after the other in ``points``, and the best tags if asked for.

    Clauses are swept together in the order of their lengths, letter by letter for all of a group.
    """
    code, starts = model.code(points), np.cumsum(lengths) - lengths
    order = np.argsort(lengths, kind="stable")
    sizes = lengths[order]
    conf, tags = np.zeros(len(points), np.int64), np.zeros(len(points), np.int8) if path else None
    at = int(np.searchsorted(sizes, 0, side="right"))
    while at < len(order):
        end = at + max(1, int(np.searchsorted(sizes[at:] * np.arange(1, len(sizes) - at + 1), cells, side="right")))
        own, size = order[at:end], sizes[at:end]
        width = int(size[-1])
        inside = np.arange(width) < size[:, None]
        letters = runs_of(starts[own], size)
        grid = np.full((len(own), width + 4), model.codes.get(PAD, 0), np.int64)
        grid[:, 2:-2][inside] = code[letters]
        found, best = _sweep(model.emissions(grid), size, model, path)
        conf[letters] = found.T[inside]
        if path:
            tags[letters] = best.T[inside]
        at = end
    return conf, tags


def points_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts of a string column, one after the other, and how many each has; a null has none."""
    if column.null_count:
        column = pc.fill_null(column, "")
    lengths = pc.utf8_length(column).to_numpy(zero_copy_only=False).astype(np.int64)
    if not len(column):
        return np.zeros(0, np.int64), lengths
    wide = pa.types.is_large_string(column.type)
    at = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    text = b"" if data is None else data.slice(int(at[0]), int(at[-1] - at[0])).to_pybytes()
    return np.frombuffer(text.decode().encode("utf-32-le"), np.uint32).astype(np.int64), lengths


def decode(texts: list[str], model: Model, cells: int = 1 << 16) -> tuple[list[np.ndarray], list[str]]:
    """Confidence of a boundary after each letter, and the best tags, for each clause."""
    points, lengths = points_of(pa.array(texts, pa.string()))
    conf, tags = decode_letters(points, lengths, model, True, cells)
    cuts = np.cumsum(lengths)[:-1]
    return np.split(conf, cuts), ["".join(x) for x in np.split(np.array(list(TAGS))[tags], cuts)]


def decoded(batch: pa.RecordBatch, at_lang: int, at_chars: int, models: dict[str, Model], path: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None, np.ndarray]:
    """Letters, sizes, confidence, tags and language (a number, -1: null) of all clauses of a batch."""
    points, lengths = points_of(batch.column(at_chars))
    coded = batch.column(at_lang).dictionary_encode()
    names, which = coded.dictionary.to_pylist(), coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)
    starts = np.cumsum(lengths) - lengths
    conf, tags = np.zeros(len(points), np.int64), np.full(len(points), TAGS.index("S"), np.int8) if path else None
    for k, lang in enumerate(names):
        if lang in models:
            rows = np.flatnonzero(which == k)
            letters = runs_of(starts[rows], lengths[rows])
            conf[letters], best = decode_letters(points[letters], lengths[rows], models[lang], path)
            if path:
                tags[letters] = best
    return points, lengths, conf, tags, np.array(names + [None], object)[which]


def share(weights: DataFrame):
    """Models of all languages, broadcast: bounded by the features of a training sample or the alphabets' squares."""
    spark = weights.sparkSession
    ship(spark)
    return spark.sparkContext.broadcast({lang: Model.from_rows(part) for lang, part in weights.toPandas().groupby("lang")})


def boundary_confidence(pieces: DataFrame, weights: DataFrame, tag_path: bool = False) -> DataFrame:
    """``pieces`` with ``conf`` (one whole number a letter) and, if asked for, ``path`` (its best tags).

    One Arrow stage on top of the scan, nothing shuffled. A language without weights has confidence 0 everywhere.
    """
    shared, kept = share(weights), pieces.columns
    at = kept.index("lang"), kept.index("chars")
    extra = [T.StructField("conf", T.ArrayType(T.LongType()))] + ([T.StructField("path", T.StringType())] if tag_path else [])
    names = [*kept, *(f.name for f in extra)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in gathered(batches, at[1]):
            _, lengths, conf, tags, _ = decoded(batch, *at, shared.value, tag_path)
            offsets = pa.array(np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32))
            more = [pa.StringArray.from_buffers(len(lengths), offsets.buffers()[1], pa.py_buffer(np.frombuffer(TAGS.encode(), np.uint8)[tags].tobytes()))] if tag_path else []
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(offsets, pa.array(conf)), *more], names=names)

    return pieces.mapInArrow(run, T.StructType([*pieces.schema.fields, *extra]))


def _spaced(points: np.ndarray, lengths: np.ndarray, conf: np.ndarray) -> pa.Array:
    """The texts with a blank wherever the confidence is positive, but not at an end."""
    ends = np.cumsum(lengths)
    blank = conf > 0
    blank[ends[lengths > 0] - 1] = False
    upto = np.cumsum(blank)
    out = np.full(len(points) + (int(upto[-1]) if len(upto) else 0), 32, np.uint32)
    out[np.arange(len(points)) + upto - blank] = points
    size = np.concatenate([[0], np.cumsum(1 + (out >= 0x80) + (out >= 0x800) + (out >= 0x10000))])
    blanks = np.concatenate([[0], upto])[ends] if len(ends) else ends
    offsets = pa.array(np.concatenate([[0], size[ends + blanks]]).astype(np.int32))
    text = out.tobytes().decode("utf-32-le").encode()
    return pa.StringArray.from_buffers(len(lengths), offsets.buffers()[1], pa.py_buffer(text))


def segmented(pieces: DataFrame, weights: DataFrame) -> DataFrame:
    """``(lang, words)``: the letters with a blank wherever the confidence is positive; little more than the letters leaves the stage."""
    shared, plain = share(weights), pieces.select("lang", "chars")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in gathered(batches, 1):
            points, lengths, conf, _, _ = decoded(batch, 0, 1, shared.value)
            yield pa.RecordBatch.from_arrays([batch.column(0), _spaced(points, lengths, conf)], names=["lang", "words"])

    return plain.mapInArrow(run, "lang string, words string")


class _Strings:
    """Candidate strings of one language by the codes of their letters: finds the place in the list of each run of letters."""

    def __init__(self, strings: list[str]):
        letters = sorted({c for v in strings for c in v})
        code = {c: i + 1 for i, c in enumerate(letters)}
        self.strings, self.by_point, self.a = strings, _by_point(code), len(letters) + 1
        self.tables: dict[int, tuple[np.ndarray | None, np.ndarray]] = {}
        by_size: dict[int, list[tuple[int, int]]] = {}
        for i, v in enumerate(strings):
            key = 0
            for c in v:
                key = key * self.a + code[c]
            by_size.setdefault(len(v), []).append((key, i))
        for k, found in by_size.items():
            keys, rows = (np.array(x, np.int64) for x in zip(*sorted(found), strict=True))
            if self.a**k <= DENSE_ROWS:
                table = np.full(self.a**k, -1, np.int32)
                table[keys] = rows
                self.tables[k] = None, table
            else:
                self.tables[k] = keys, rows

    def code(self, points: np.ndarray) -> np.ndarray:
        return self.by_point.take(np.minimum(points, len(self.by_point) - 1))

    def find(self, code: np.ndarray, k: int) -> np.ndarray:
        """Places in the list of all runs of ``k`` letters; -1 for other strings. A letter that no string has is code 0, which no key has."""
        m = len(code) - k + 1
        at = code[:m]
        for d in range(1, k):
            at = at * self.a + code[d : m + d]
        keys, rows = self.tables[k]
        if keys is None:
            return rows.take(at)
        place = np.minimum(np.searchsorted(keys, at), len(keys) - 1)
        return np.where(keys[place] == at, rows[place], -1)


def _counters(thresholds: tuple[int, ...]) -> list[str]:
    return ["sf", "wf", "f", *(f"gwf_{th}" for th in thresholds)]


def counted_texts(pieces: DataFrame, weights: DataFrame, strings: DataFrame, thresholds: tuple[int, ...], words: bool = True) -> DataFrame:
    """``(lang, words, v, sf, wf, f, gwf_<th> ...)``: rows of ``segmented`` (if ``words``), and a row a string and task with its counters, from one decoding.

    What ``occurrences.count_all`` counts, but hits are looked up in the Arrow stage. The strings are broadcast: for
    numbers of them that have been checked. See ``texts_of`` and ``counters_of``.
    """
    ship(pieces.sparkSession)
    shared, plain = share(weights), pieces.select("lang", "chars")
    listed = pieces.sparkSession.sparkContext.broadcast({lang: _Strings(sorted(part["v"])) for lang, part in strings.select("lang", "v").distinct().toPandas().groupby("lang")})
    columns = _counters(thresholds)
    names = ["lang", "words", "v", *columns]
    edge = 1 << 40

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = {lang: np.zeros((len(columns), len(s.strings)), np.int64) for lang, s in listed.value.items()}
        for batch in gathered(batches, 1):
            points, lengths, conf, _, langs = decoded(batch, 0, 1, shared.value)
            if words:
                none = [pa.nulls(len(batch), pa.string()), *[pa.nulls(len(batch), pa.int64())] * len(columns)]
                yield pa.RecordBatch.from_arrays([batch.column(0), _spaced(points, lengths, conf), *none], names=names)
            starts = np.cumsum(lengths) - lengths
            for lang, wanted in listed.value.items():
                rows = np.flatnonzero(langs == lang)
                letters = runs_of(starts[rows], lengths[rows])
                size = lengths[rows]
                code, own = wanted.code(points[letters]), conf[letters]
                left = np.repeat(np.cumsum(size), size) - np.arange(len(own))  # letters from here to the clause's end
                before, behind = np.concatenate([[0], own[:-1]]), own.copy()
                before[(np.cumsum(size) - size)[size > 0]] = edge
                behind[(np.cumsum(size) - 1)[size > 0]] = edge
                for k in wanted.tables:
                    if len(own) < k:
                        continue
                    hit = wanted.find(code, k)
                    at = np.flatnonzero((hit >= 0) & (left[: len(hit)] >= k))
                    hit, out = hit[at], np.minimum(before[at], behind[at + k - 1])
                    inn = reduce(np.maximum, (own[d : len(own) - k + 1 + d] for d in range(k - 1)))[at] if k > 1 else np.full(len(at), -edge)
                    add = lambda row, found: np.add(sums[lang][row], np.bincount(found, minlength=len(wanted.strings)), out=sums[lang][row])  # noqa: B023, E731
                    add(0, hit)
                    add(1, hit[(out > 0) & (inn < 0)])
                    add(2, hit[out > 0])
                    # what a smaller cost allows is among what a larger one does
                    good = out > inn
                    cost, hit = np.maximum(-out[good], inn[good]), hit[good]
                    for row, th in sorted(enumerate(thresholds, 3), key=lambda x: -x[1]):
                        good = cost <= th
                        cost, hit = cost[good], hit[good]
                        add(row, hit)
        for lang, total in sums.items():
            seen = np.flatnonzero(total[0])
            found = [listed.value[lang].strings[i] for i in seen.tolist()]
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(found), pa.string()), pa.nulls(len(found), pa.string()), pa.array(found, pa.string()), *(pa.array(t[seen]) for t in total)], names=names)

    return plain.mapInArrow(run, ", ".join(["lang string, words string, v string", *(f"{c} long" for c in columns)]))


def texts_of(found: DataFrame) -> DataFrame:
    """``(lang, words)`` of ``counted_texts``."""
    return found.where("v is null").select("lang", "words")


def counters_of(found: DataFrame) -> DataFrame:
    """``(lang, v, sf, wf, f, gwf_<th> ...)`` of ``counted_texts``, of the strings that occur."""
    return found.where("v is not null").groupBy("lang", "v").agg(*[F.sum(c).alias(c) for c in found.columns[3:]])


def counted(pieces: DataFrame, weights: DataFrame, strings: DataFrame, thresholds: tuple[int, ...]) -> DataFrame:
    """``(lang, v, sf, wf, f, gwf_<th> ...)`` of the ``strings(lang, v)`` that occur, counted where clauses are decoded; a row a string and task leaves it."""
    return counters_of(counted_texts(pieces, weights, strings, thresholds, words=False))


def counted_gold(clauses: DataFrame, strings: DataFrame, codes: tuple[int, int], thresholds: tuple[int, ...] = (0, 2)) -> DataFrame:
    """What ``occurrences.count_all`` counts by the blanks of ``clauses(lang, gold)``, with neighbours in bitmaps of ``codes`` (smallest and largest code point).

    Hits are looked up in the scan: a row a string and task leaves it. A place's boundaries and edges are five bits, so one
    count of strings with these has all counters. The strings are broadcast, with tables of their neighbours in each task:
    for numbers of them that have been checked.
    """
    ship(clauses.sparkSession)
    listed = clauses.sparkSession.sparkContext.broadcast({lang: _Strings(sorted(part["v"])) for lang, part in strings.select("lang", "v").distinct().toPandas().groupby("lang")})
    low, width = codes[0], codes[1] - codes[0] + 1
    lanes = -(-width // 64)
    names = ["sf", "wf", *(f"gwf_{th}" for th in thresholds), "f", "l_edge", "r_edge"]
    bits = [f"{s}_bits_{w}" for s in "lr" for w in range(lanes)]

    def counters(table: np.ndarray, single: np.ndarray) -> list[np.ndarray]:
        """Counters of strings from their places by kind; ``single``: strings of one letter, which have no inside."""
        edge, kind = 1 << 40, np.arange(32)
        before, after, inside, first, last = (kind & (1 << b) > 0 for b in range(5))
        out = np.minimum(np.where(first, edge, np.where(before, 1, -1)), np.where(last, edge, np.where(after, 1, -1)))
        inn = np.where(single[:, None], -edge, np.where(inside, 1, -1))
        tolerated = [(out > inn) & (np.maximum(-out, inn) <= th) for th in thresholds]
        return [(table * which).sum(axis=1) for which in (True, (out > 0) & (inn < 0), *tolerated, out > 0, first, last)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted = listed.value
        places = {lang: np.zeros(len(s.strings) * 32, np.int64) for lang, s in wanted.items()}
        beside = {lang: [np.zeros(len(s.strings) * (width + 1), bool) for _ in "lr"] for lang, s in wanted.items()}
        for batch in gathered(batches, 1):
            points, lengths = points_of(batch.column(1))
            coded = batch.column(0).dictionary_encode()
            which, starts = coded.indices.fill_null(-1).to_numpy(zero_copy_only=False), np.cumsum(lengths) - lengths
            for number, lang in enumerate(coded.dictionary.to_pylist()):
                if lang not in wanted:
                    continue
                rows = np.flatnonzero((which == number) & (lengths > 0))
                own = points[runs_of(starts[rows], lengths[rows])]
                last = np.zeros(len(own), bool)
                last[np.cumsum(lengths[rows]) - 1] = True
                letter = own != 32
                end = (last | ~np.append(letter[1:], True))[letter]
                own, last = own[letter], last[letter]
                if not len(own):
                    continue
                begin, first = (np.concatenate([[True], x[:-1]]) for x in (end, last))
                code = wanted[lang].code(own)
                left = np.where(first, width, np.concatenate([[low], own[:-1]]) - low)
                right = np.where(last, width, np.append(own[1:], low) - low)
                opened, closed = (begin + 8 * first).astype(np.uint8), (2 * end + 16 * last).astype(np.uint8)
                for k in wanted[lang].tables:
                    m = len(own) - k + 1
                    if m <= 0:
                        continue
                    hit = wanted[lang].find(code, k)
                    keep = hit >= 0
                    for d in range(k - 1):
                        keep &= ~last[d : d + m]
                    at = np.flatnonzero(keep)
                    inside = np.zeros(m, bool)
                    for d in range(k - 1):
                        inside |= end[d : d + m]
                    hit, kind = hit[at].astype(np.int64), (opened[:m] | closed[k - 1 :] | (inside.view(np.uint8) << 2))[at]
                    places[lang] += np.bincount(hit * 32 + kind, minlength=len(places[lang]))
                    beside[lang][0][hit * (width + 1) + left[at]] = True
                    beside[lang][1][hit * (width + 1) + right[at + k - 1]] = True
        for lang, s in wanted.items():
            table = places[lang].reshape(-1, 32)
            for seen in np.split(found := np.flatnonzero(table.any(axis=1)), range(50_000, len(found), 50_000)):
                strings = [s.strings[i] for i in seen.tolist()]
                columns = counters(table[seen], np.array([len(v) == 1 for v in strings], bool))
                for side in beside[lang]:
                    wide = np.zeros((len(seen), lanes * 64), bool)
                    wide[:, :width] = side.reshape(-1, width + 1)[seen, :width]
                    columns += list(np.packbits(wide, axis=1, bitorder="little").view("<i8").T)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(seen), pa.string()), pa.array(strings, pa.string()), *(pa.array(np.ascontiguousarray(c), pa.int64()) for c in columns)], names=["lang", "v", *names, *bits])

    partial = clauses.select("lang", "gold").mapInArrow(run, ", ".join(["lang string, v string", *(f"{c} long" for c in (*names, *bits))]))
    whole = partial.groupBy("lang", "v").agg(*[F.sum(c).alias(c) for c in names], *[F.bit_or(c).alias(c) for c in bits])
    sides = [sum((F.bit_count(f"{s}_bits_{w}") for w in range(lanes)), F.lit(0)).cast("long").alias(f"{s}_chars") for s in "lr"]
    return whole.select("lang", "v", *names, *sides)


def _held_words(held: DataFrame) -> dict[str, list[str]]:
    return {lang: part["word"].tolist() for lang, part in held.select("lang", "word").where("lang is not null").toPandas().groupby("lang")}


def _has_words(langs: pa.Array, golds: pa.Array, sets: dict[str, pa.Array]) -> np.ndarray:
    """Which of the texts ``golds`` have one of the words of their language."""
    spoiled = np.zeros(len(golds), bool)
    coded = langs.dictionary_encode()
    names, which = coded.dictionary.to_pylist(), coded.indices.fill_null(-1).to_numpy(zero_copy_only=False)
    for k, lang in enumerate(names):
        if lang in sets:
            rows = np.flatnonzero(which == k)
            words = pc.split_pattern(golds.take(pa.array(rows)), " ")
            hit = pc.is_in(pc.list_flatten(words), sets[lang]).to_numpy(zero_copy_only=False)
            spoiled[rows[pc.list_parent_indices(words).to_numpy()[hit]]] = True
    return spoiled


def _without_words(clauses: DataFrame, held: DataFrame) -> DataFrame:
    """``clauses`` whose ``gold`` has none of the words ``held(lang, word)`` of its language, looked up in one Arrow stage."""
    ship(clauses.sparkSession)
    listed = clauses.sparkSession.sparkContext.broadcast(_held_words(held))
    at_lang, at_gold = clauses.columns.index("lang"), clauses.columns.index("gold")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = {lang: pa.array(found, pa.string()) for lang, found in listed.value.items()}
        for batch in batches:
            yield batch.filter(pa.array(~_has_words(batch.column(at_lang), batch.column(at_gold), sets)))

    return clauses.mapInArrow(run, clauses.schema)


def training_clauses(clauses: DataFrame, held: DataFrame, tests: DataFrame, held_rows: int = 100_000) -> DataFrame:
    """``clauses`` that the tagger may learn from: without a held-out word (which it must not know) and no test sentence.

    Each clause is tested where it is against the held-out words of its language, as long as they are few; else words
    and held-out words meet in a shuffle of their keys. Test sentences are few by construction, which is checked.
    """
    if held.limit(held_rows + 1).count() <= held_rows:
        clean = _without_words(clauses, held)
    else:
        words = clauses.select("lang", "doc_id", "sent_no", F.explode(F.array_distinct(F.split("gold", " "))).alias("word"))
        spoiled = words.join(held.select("lang", "word"), ["lang", "word"], "left_semi").select("doc_id", "sent_no").distinct()
        clean = clauses.join(spoiled, ["doc_id", "sent_no"], "left_anti")
    return clean.join(small(tests.select("doc_id", "sent_no")), ["doc_id", "sent_no"], "left_anti").select(*clauses.columns)


#: Score of a step between tags that contradict each other, or of a text's begin inside a word.
ILLEGAL = -1_000_000
LEGAL = {"-": "BS", "B": "ME", "M": "ME", "E": "BS", "S": "BS"}


def legal_only(weights: DataFrame) -> DataFrame:
    """``weights`` with all contradictory steps between tags shut."""
    step = F.col("template") == BIGRAM
    legal = reduce(lambda a, b: a | b, ((F.col("key") == k) & F.col("tag").isin(*to) for k, to in LEGAL.items()))
    return weights.withColumn("w", F.when(step & ~legal, F.lit(ILLEGAL).cast("long")).otherwise(F.col("w")))


def single_letters(weights: DataFrame) -> DataFrame:
    """Only the features of single letters, and the steps between tags."""
    return weights.where(F.col("template").isin(*[t for t, o in enumerate(TEMPLATES) if len(o) == 1], BIGRAM))


def train_local(pieces: DataFrame, scale: int = SCALE, letters: int = TRAIN_LETTERS, max_iter: int = 30, reg: float = 0.001) -> DataFrame:
    """Weights by multinomial logistic regression: the tag of each letter by the letters around it alone (maximum entropy without steps).

    Fitted by distributed gradients over the features of a bounded sample of at most ``letters`` a language.
    """
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import CountVectorizer

    spark = pieces.sparkSession
    sample = cut(_bounded(pieces, letters))
    found = []
    for lang in sorted(r.lang for r in sample.select("lang").distinct().collect() if r.lang is not None):
        rows = feature_rows(sample.where(F.col("lang") == lang).select("lang", "chars", "tags", "rank"), each_letter=True)
        counts = CountVectorizer(inputCol="keys", outputCol="features", binary=True).fit(rows)
        marked = counts.transform(rows).select("features", (F.instr(F.lit(TAGS), F.col("tag")) - 1).cast("double").alias("label"))
        fit = LogisticRegression(family="multinomial", maxIter=max_iter, regParam=reg).fit(marked)
        matrix = fit.coefficientMatrix.toArray()
        for k, name in enumerate(counts.vocabulary):
            template, key = name.split(":", 1)
            found += [(lang, int(template), key, TAGS[g], int(round(matrix[g, k] * scale))) for g in range(matrix.shape[0])]
        bias = fit.interceptVector.toArray()
        found += [(lang, BIGRAM, a, TAGS[g], int(round(bias[g] * scale))) for a in "-" + TAGS for g in range(len(bias))]
    return spark.createDataFrame(found, WEIGHTS)


def perceptron(texts: list[str], tags: list[str], epochs: int = 5, seed: int = 1) -> dict[tuple[int, str, str], float]:
    """Averaged perceptron over clauses in a seeded order; an average is kept by the time of each weight's last change."""
    letters = sorted({c for t in texts for c in t} | {PAD})
    codes = {c: i + 1 for i, c in enumerate(letters)}
    a = len(codes) + 1
    sizes = np.array([len(t) for t in texts], np.int64)
    flat = np.array([codes[c] for t in texts for c in f"{PAD * 2}{t}{PAD * 2}"], np.int64)
    inner = runs_of(np.cumsum(sizes + 4) - sizes - 2, sizes)
    # a row a feature that the sample has, so large alphabets cost no more
    seen, places = [], []
    for offsets in TEMPLATES:
        at = np.zeros(len(inner), np.int64)
        for o in offsets:
            at = at * a + flat[inner + o]
        distinct, place = np.unique(at, return_inverse=True)
        seen.append(distinct)
        places.append(np.split(place, np.cumsum(sizes)[:-1]))
    keys = list(zip(*places, strict=True))
    tables = [np.zeros((len(d), 4)) for d in seen]
    model = Model(codes, [], np.zeros((4, 4)), np.zeros(4))
    totals = [np.zeros_like(t) for t in [*tables, model.transitions, model.begin]]
    golds = [np.array([TAGS.index(x) for x in t]) for t in tags]
    rng, clock = np.random.default_rng(seed), 1
    for _ in range(epochs):
        for k in rng.permutation(len(texts)):
            gold, rows = golds[k], keys[k]
            grid = sum(t[r] for t, r in zip(tables, rows, strict=True))
            guess = _best_tags(grid, model)
            wrong = np.flatnonzero(guess != gold)
            if len(wrong):
                for table, total, row in zip(tables, totals, rows, strict=False):
                    for tag, d in ((gold, 1.0), (guess, -1.0)):
                        np.add.at(table, (row[wrong], tag[wrong]), d)
                        np.add.at(total, (row[wrong], tag[wrong]), d * clock)
                for tag, d in ((gold, 1.0), (guess, -1.0)):
                    np.add.at(model.transitions, (tag[:-1], tag[1:]), d)
                    np.add.at(totals[-2], (tag[:-1], tag[1:]), d * clock)
                    model.begin[tag[0]] += d
                    totals[-1][tag[0]] += d * clock
            clock += 1
    out: dict[tuple[int, str, str], float] = {}
    decoded = {i: c for c, i in codes.items()}
    for t, (table, total) in enumerate(zip([*tables, model.transitions, model.begin], totals, strict=True)):
        mean = table - total / clock
        for at in zip(*np.nonzero(mean), strict=True):
            if t < BIGRAM:
                key, row = "", int(seen[t][at[0]])
                for _ in TEMPLATES[t]:
                    key, row = decoded.get(row % a, "") + key, row // a
                out[t, key, TAGS[at[1]]] = float(mean[at])
            elif t == BIGRAM:
                out[BIGRAM, TAGS[at[0]], TAGS[at[1]]] = float(mean[at])
            else:
                out[BIGRAM, "-", TAGS[at[0]]] = float(mean[at])
    return out


def _best_tags(grid: np.ndarray, model: Model) -> np.ndarray:
    n = len(grid)
    score, back = model.begin + grid[0], np.zeros((n, 4), np.int8)
    for i in range(1, n):
        step = score[:, None] + model.transitions
        back[i] = step.argmax(axis=0)
        score = step.max(axis=0) + grid[i]
    out = np.empty(n, np.int64)
    out[-1] = score.argmax()
    for i in range(n - 1, 0, -1):
        out[i - 1] = back[i, out[i]]
    return out


def quantize(weights: dict[tuple[int, str, str], float], lang: str, scale: int = SCALE) -> list[tuple]:
    """Rows of ``WEIGHTS`` in fixed point; weights that round to nothing are left out."""
    return [(lang, t, key, tag, w) for (t, key, tag), x in sorted(weights.items()) if (w := round(x * scale))]


def _bounded(pieces: DataFrame, letters: int) -> DataFrame:
    """``(lang, chars, tags, rank)``: pieces of each language in the order of a hash, up to so many letters."""
    from pyspark.sql.window import Window

    sample = pieces.where("chars <> ''").select("lang", "chars", "tags", F.xxhash64("chars", "tags").alias("h"))
    total = {r.lang: r.n for r in sample.groupBy("lang").agg(F.sum(F.length("chars")).alias("n")).collect()}
    # only hashes below a bound that leaves twice the letters go to the task that counts them
    few = reduce(lambda rest, x: F.when(F.col("lang") == x[0], F.col("h") <= min((1 << 63) - 1, int(2 * letters / x[1] * (1 << 64)) - (1 << 63))).otherwise(rest), total.items(), F.lit(True))
    order = Window.partitionBy("lang").orderBy("h", "chars", "tags")
    return sample.where(few).withColumns({"rank": F.row_number().over(order), "upto": F.sum(F.length("chars")).over(order.rowsBetween(Window.unboundedPreceding, 0))}).where(F.col("upto") <= letters).select("lang", "chars", "tags", "rank")


def train_tagger(pieces: DataFrame, epochs: int = 5, scale: int = SCALE, letters: int = TRAIN_LETTERS, mode: str = "driver", seed: int = 1) -> DataFrame:
    """Weights by averaged perceptron from a bounded sample of ``pieces(lang, chars, tags)``: at most ``letters`` a language.

    ``mode="driver"`` trains there, language after language. ``mode="mixing"`` trains a language's perceptrons on
    parts of the sample in parallel and takes the mean of their weights.
    """
    spark = pieces.sparkSession
    ship(spark)
    upto = _bounded(pieces, letters)
    if mode == "driver":
        rows = upto.toPandas().sort_values(["lang", "rank"])
        found = [r for lang, part in rows.groupby("lang") for r in quantize(perceptron(part["chars"].tolist(), part["tags"].tolist(), epochs, seed), lang, scale)]
        return spark.createDataFrame(found, WEIGHTS)
    parts = 4

    def shard(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("rank")
        rows = [(frame["lang"].iloc[0], t, k, g, w) for (t, k, g), w in perceptron(frame["chars"].tolist(), frame["tags"].tolist(), epochs, seed).items()]
        return pd.DataFrame(rows, columns=["lang", "template", "key", "tag", "x"])

    shards = upto.withColumn("part", F.pmod("rank", F.lit(parts))).groupBy("lang", "part").applyInPandas(shard, "lang string, template int, key string, tag string, x double")
    mean = shards.groupBy("lang", "template", "key", "tag").agg(F.round(F.sum("x") / parts * scale).cast("long").alias("w"))
    return mean.where("w <> 0")


def agreement(decoded: DataFrame) -> DataFrame:
    """``(lang, pieces, differing)``: where words by the best tags and words by the confidence's sign differ. Needs ``conf`` and ``path``."""
    n = F.size("conf")
    by_sign = F.transform("conf", lambda x, i: (x > 0) | (i == n - 1))
    by_path = F.transform(F.split("path", ""), lambda t, i: t.isin("E", "S") | (i == n - 1))
    return decoded.groupBy("lang").agg(F.count("*").alias("pieces"), F.sum((by_sign != by_path).cast("long")).alias("differing"))


def confidence_spans(decoded: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """``(lang, id, start, stop)`` of the words that the confidence's sign cuts out."""
    n = F.size("conf")
    ends = F.filter(F.transform("conf", lambda x, i: F.when((x > 0) | (i == n - 1), i + 1)), lambda e: e.isNotNull())
    spans = F.transform(ends, lambda e, i: F.struct(F.when(i == 0, 0).otherwise(F.get(ends, i - 1)).alias("start"), e.alias("stop")))
    return decoded.where("chars <> ''").select("lang", F.concat_ws(":", *keys).alias("id"), F.inline(spans))


def save_model(weights: DataFrame, path: str, scale: int = SCALE) -> None:
    """Saves a model as Parquet, with a header of what it needs to be read: scale, templates, and a hash of its rows."""
    header = {"scale": scale, "templates": [list(t) for t in TEMPLATES], "tags": TAGS, "rows": _model_hash(weights)}
    weights.write.mode("overwrite").parquet(f"{path}/weights")
    weights.sparkSession.createDataFrame([(json.dumps(header),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/header")


def _model_hash(weights: DataFrame) -> str:
    found = weights.agg(F.count("*").alias("n"), F.sum(F.xxhash64("lang", "template", "key", "tag", "w").cast("decimal(38,0)")).alias("h")).first()
    return f"{found.n}:{found.h}"


def load_model(spark: SparkSession, path: str) -> tuple[DataFrame, int]:
    """Weights and scale of a saved model; raises if it was made for other templates or tags, or is damaged."""
    header = json.loads(spark.read.text(f"{path}/header").first().value)
    if header["templates"] != [list(t) for t in TEMPLATES] or header["tags"] != TAGS:
        raise ValueError(f"{path} holds a model of other features")
    weights = spark.read.schema(WEIGHTS).parquet(f"{path}/weights")
    if _model_hash(weights) != header["rows"]:
        raise ValueError(f"the model in {path} is damaged")
    return weights, header["scale"]
