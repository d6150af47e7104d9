"""Quality rules on repetition: characters inside duplicated n-grams and lines, by rolling hashes in numpy."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import ship
from wordmine.llm.buffers import Hasher, byte_class, row_of, slices, spans, windows, words

SYMBOLS = byte_class(b"#*$%&|<>")
#: Largest share of a text's word characters inside n-grams that repeat an earlier one, by words in the n-gram.
NGRAM_LIMITS = {5: 0.20, 6: 0.19, 7: 0.18, 8: 0.17, 9: 0.16, 10: 0.15}
#: Largest share of word characters inside lines that repeat an earlier line.
LINE_LIMIT = 0.25
MIN_WORDS, BASE_WINDOW, BASE_PERCENT = 10, 5, 20

_SCATTER = np.uint64(0x9FB21C651E98DF25)


def _repeats(hashes: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each hash: whether its text has it twice or more; whether it stands there earlier."""
    n = len(hashes)
    if n == 0:
        return np.zeros(0, bool), np.zeros(0, bool)
    keys = hashes ^ (rows.astype(np.uint64) * _SCATTER)
    order = np.argsort(keys, kind="stable")
    same = np.zeros(n + 1, bool)
    same[1:n] = keys[order][1:] == keys[order][:-1]
    again = np.empty(n, bool)
    again[order] = same[:n]
    twice = np.empty(n, bool)
    twice[order] = same[:n] | same[1:]
    return twice, again


def _covered(starts: np.ndarray, n: int, total: int) -> np.ndarray:
    """Which of ``total`` words lie in a window of ``n`` words at one of ``starts``."""
    step = np.zeros(total + 1, np.int32)
    step[starts] += 1
    np.subtract.at(step, np.minimum(starts + n, total), 1)
    return np.cumsum(step[:total]) > 0


def measure(buf: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """All counts of each text: see ``repetition``."""
    rows = len(offsets) - 1
    starts, ends, bounds = words(buf, offsets)
    total, of = len(starts), row_of(bounds)
    points = np.zeros(len(buf) + 1, np.int64)
    np.cumsum((buf & 0xC0) != 0x80, out=points[1:])
    chars = points[ends] - points[starts]

    def per_text(weights: np.ndarray, at: np.ndarray) -> np.ndarray:
        sums = np.zeros(len(weights) + 1, np.int64)
        np.cumsum(weights, out=sums[1:])
        return sums[at[1:]] - sums[at[:-1]]

    hasher = Hasher(buf)
    tokens = hasher(starts, ends)
    out = {"n_words": np.diff(bounds).astype(np.int64), "word_chars": per_text(chars, bounds), "n_symbols": per_text(SYMBOLS[buf], offsets)}

    line_starts, line_ends, line_bounds = spans(buf != 10, offsets)
    first_word = np.searchsorted(starts, line_starts)
    last_word = np.searchsorted(starts, line_ends)
    worded = last_word > first_word
    word_sums = np.zeros(total + 1, np.int64)
    np.cumsum(chars, out=word_sums[1:])
    line_chars = word_sums[last_word] - word_sums[first_word]
    _, again = _repeats(hasher(line_starts, line_ends), row_of(line_bounds))
    out["n_dup_lines"] = per_text(worded & again, line_bounds)
    out["dup_line_chars"] = per_text(np.where(again, line_chars, 0), line_bounds)

    for n in sorted({BASE_WINDOW, *NGRAM_LIMITS}):
        grams, at = windows(tokens, bounds, n)
        twice, again = _repeats(grams, of[at])
        if n == BASE_WINDOW:
            out["n_repeat_words"] = per_text(_covered(at[twice], n, total), bounds)
        if n in NGRAM_LIMITS:
            out[f"dup_{n}gram_chars"] = per_text(np.where(_covered(at[again], n, total), chars, 0), bounds)
    assert all(len(v) == rows for v in out.values())
    return out


MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "dup_line_chars", *(f"dup_{n}gram_chars" for n in NGRAM_LIMITS)]


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > BASE_PERCENT * F.col("n_words"))


def repetitive() -> Column:
    """The method's own verdict: a repetition measure over its limit. Measures are integers, so limits are compared exactly."""
    over = 100 * F.col("dup_line_chars") > round(100 * LINE_LIMIT) * F.col("word_chars")
    for n, limit in NGRAM_LIMITS.items():
        over = over | (100 * F.col(f"dup_{n}gram_chars") > round(100 * limit) * F.col("word_chars"))
    return over


def repetition(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """``docs`` (columns ``keep``, all by default) with repetition measures and verdicts; no shuffle, one pass.

    Words are maximal runs of bytes outside 0x20 and 0x09-0x0D; characters are code points. ``n_dup_lines`` counts lines
    with a word that equal an earlier line, ``dup_line_chars`` the word characters in them; ``n_repeat_words`` the words
    in 5-word windows found twice or more, the first included; ``dup_{n}gram_chars`` the characters of words in n-word
    windows that repeat an earlier one. A null or wordless text has zeros and fails the base rule. Measures replace
    columns of the same name.
    """
    ship(docs.sparkSession)
    kept = [c for c in (docs.columns if keep is None else keep) if c not in (*MEASURES, "base_failed", "kept")]
    plain = docs.select(F.col(text_col).cast("string").alias("__text"), *kept)
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields[1:]), *(f"{m} long" for m in MEASURES)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [measure(buf, at) for _, _, buf, at in slices(batch.column(0))]
            columns = [pa.array(np.concatenate([f[m] for f in found]) if found else np.zeros(0, np.int64)) for m in MEASURES]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], *columns], names=[*kept, *MEASURES])

    return plain.mapInArrow(run, fields).withColumn("base_failed", base_failed()).withColumn("kept", ~(base_failed() | repetitive()))
