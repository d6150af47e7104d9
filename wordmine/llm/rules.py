"""Quality classifier: a sparse rule ensemble. Tree paths over text statistics become rules, a lasso logistic fit weighs
them, and the rules that keep a weight are compiled into one Spark column expression."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import cut, ship
from wordmine.llm.buffers import Hasher, byte_class, row_of, slices, spans, windows, words
from wordmine.llm.repetition import SYMBOLS, _covered, _repeats

#: The classifier is fitted on at most so many labelled rows, those whose ids hash smallest.
SAMPLE_ROWS = 20_000
TREES, DEPTH, RATE, BINS, LEAF = 40, 3, 0.15, 32, 20
LASSO = 0.0015
_CLASSES = {"upper": byte_class(bytes(range(65, 91))), "digit": byte_class(b"0123456789"), "exclaim": byte_class(b"!?"), "bar": byte_class(b"|"), "symbol": SYMBOLS, "stop": byte_class(b".,;:"), "wide": byte_class(bytes(range(128, 256))), "feed": byte_class(b"\n")}
STATISTICS = ["n_words", "n_bytes", "word_bytes", "long_words", "short_words", "distinct_words", "frequent_word", "repeated_5grams", "repeated_lines", "lines_per_word", "bare_words", *(f"{c}_share" for c in _CLASSES)]


def measure(buf: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """Statistics of each text; shares and means are 0 for a text without words."""
    rows = len(offsets) - 1
    starts, ends, bounds = words(buf, offsets)
    of, total = row_of(bounds), len(starts)
    n = np.diff(bounds).astype(float)
    size = np.diff(offsets).astype(float)
    per_word, per_byte = 1 / np.maximum(n, 1), 1 / np.maximum(size, 1)
    count = lambda where: np.bincount(where, minlength=rows).astype(float)
    long = ends - starts
    hasher = Hasher(buf)
    tokens = hasher(starts, ends)
    _, again = _repeats(tokens, of)
    keys = tokens ^ (of.astype(np.uint64) * np.uint64(0x9FB21C651E98DF25))
    _, first, times = np.unique(keys, return_index=True, return_counts=True)
    most = np.zeros(rows)
    np.maximum.at(most, of[first], times)
    grams, at = windows(tokens, bounds, 5)
    twice, _ = _repeats(grams, of[at])
    line_starts, line_ends, line_bounds = spans(buf != 10, offsets)
    line_of = row_of(line_bounds)
    _, line_again = _repeats(hasher(line_starts, line_ends), line_of)
    letters = np.zeros(len(buf) + 1, np.int64)
    np.cumsum((buf >= 128) | ((buf | 32) >= 97) & ((buf | 32) <= 122), out=letters[1:])
    out = {
        "n_words": n, "n_bytes": size, "word_bytes": np.bincount(of, weights=long, minlength=rows) * per_word,
        "long_words": count(of[long > 12]) * per_word, "short_words": count(of[long < 4]) * per_word,
        "distinct_words": (n - count(of[again])) * per_word, "frequent_word": most * per_word,
        "repeated_5grams": count(of[_covered(at[twice], 5, total)]) * per_word,
        "repeated_lines": count(line_of[line_again]) / np.maximum(count(line_of), 1), "lines_per_word": count(line_of) * per_word,
        "bare_words": count(of[letters[ends] == letters[starts]]) * per_word,
    }
    for name, table in _CLASSES.items():
        sums = np.zeros(len(buf) + 1, np.int64)
        np.cumsum(table[buf], out=sums[1:])
        out[f"{name}_share"] = (sums[offsets[1:]] - sums[offsets[:-1]]) * per_byte
    return out


def statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, <STATISTICS>)``, one row per row of ``docs``, from the whole text alone; one pass, no shuffle."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [measure(buf, at) for _, _, buf, at in slices(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(np.concatenate([f[s] for f in found]) if found else np.zeros(0)) for s in STATISTICS)], names=["doc_id", *STATISTICS])

    plain = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return plain.mapInArrow(run, ", ".join(["doc_id long", *(f"{s} double" for s in STATISTICS)]))


@dataclass(frozen=True)
class Condition:
    """``statistic > border`` (or not)."""

    statistic: str
    border: float
    over: bool

    def holds(self, x: dict[str, np.ndarray]) -> np.ndarray:
        return (x[self.statistic] > self.border) == self.over

    def column(self) -> Column:
        c = F.col(self.statistic)
        return c > self.border if self.over else c <= self.border


Rule = frozenset[Condition]


@dataclass
class RuleModel:
    intercept: float
    weights: dict[Rule, float]

    def score(self) -> Column:
        """The probability of label 1 as one expression over the statistics' columns."""
        z = F.lit(float(self.intercept))
        for rule, w in self.weights.items():
            ordered = sorted(rule, key=lambda c: (c.statistic, c.border, c.over))
            held = ordered[0].column()
            for c in ordered[1:]:
                held = held & c.column()
            z = z + F.when(held, F.lit(float(w))).otherwise(F.lit(0.0))
        return 1 / (1 + F.exp(-z))

    def predict(self, x: dict[str, np.ndarray]) -> np.ndarray:
        z = np.full(len(next(iter(x.values()))), self.intercept)
        for rule, w in self.weights.items():
            z += w * np.logical_and.reduce([c.holds(x) for c in rule])
        return 1 / (1 + np.exp(-z))


def _tree(bins: np.ndarray, borders: list[np.ndarray], names: list[str], gradient: np.ndarray, hessian: np.ndarray, rows: np.ndarray, depth: int, path: tuple, out: list, step: np.ndarray) -> None:
    """Grows one node of a regression tree on gradients by histograms; each node's path is a rule."""
    g, h = gradient[rows].sum(), hessian[rows].sum()
    best = (1e-6, None, None)
    if depth and len(rows) >= 2 * LEAF:
        for f in range(bins.shape[1]):
            if not len(borders[f]):
                continue
            b = bins[rows, f]
            gs, hs = np.bincount(b, gradient[rows], BINS).cumsum(), np.bincount(b, hessian[rows], BINS).cumsum()
            ns = np.bincount(b, minlength=BINS).cumsum()
            gain = gs**2 / (hs + 1) + (g - gs) ** 2 / (h - hs + 1) - g**2 / (h + 1)
            gain[(ns < LEAF) | (len(rows) - ns < LEAF)] = 0
            k = int(gain[: len(borders[f])].argmax())
            if gain[k] > best[0]:
                best = (gain[k], f, k)
    if path:
        out.append(frozenset(path))
    if best[1] is None:
        step[rows] = g / (h + 1)
        return
    _, f, k = best
    over = bins[rows, f] > k
    for side in (False, True):
        _tree(bins, borders, names, gradient, hessian, rows[over == side], depth - 1, (*path, Condition(names[f], float(borders[f][k]), side)), out, step)


def grow_rules(x: dict[str, np.ndarray], y: np.ndarray, trees: int = TREES, depth: int = DEPTH, seed: int = 7) -> list[Rule]:
    """Rules of gradient-boosted trees, each grown on a random half of the rows."""
    names = list(x)
    borders = [np.unique(np.quantile(x[s], np.linspace(0, 1, BINS + 1)[1:-1])) for s in names]
    bins = np.stack([np.searchsorted(b, x[s], side="left") for s, b in zip(names, borders, strict=True)], axis=1)
    rng, z, rules = np.random.default_rng(seed), np.full(len(y), np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6))), {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-z))
        step, found = np.zeros(len(y)), []
        rows = np.sort(rng.permutation(len(y))[: max(1, len(y) // 2)])
        _tree(bins, borders, names, y - p, p * (1 - p), rows, depth, (), found, step)
        rules |= dict.fromkeys(found)
        # rows outside the half get the step of the leaf they fall into
        for leaf in found:
            held = np.logical_and.reduce([c.holds(x) for c in leaf])
            inside = np.zeros(len(y), bool)
            inside[rows] = True
            own = held & inside
            if own.any() and np.ptp(step[own]) == 0:
                step[held] = step[own][0]
        z += RATE * step
    return list(rules)


def fit_lasso(rules: list[Rule], x: dict[str, np.ndarray], y: np.ndarray, penalty: float = LASSO, steps: int = 400) -> RuleModel:
    """Logistic weights with an L1 penalty by accelerated proximal gradient; equal rule columns are one rule."""
    base = float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    columns: dict[bytes, tuple[Rule, np.ndarray]] = {}
    for rule in rules:
        held = np.logical_and.reduce([c.holds(x) for c in rule])
        if 0 < held.sum() < len(y):
            columns.setdefault(np.packbits(held).tobytes(), (rule, held))
    if not columns:
        return RuleModel(base, {})
    matrix = np.stack([h for _, h in columns.values()], axis=1).astype(np.float32)
    spread = matrix.std(axis=0)
    matrix /= spread
    n = len(y)
    probe = np.ones(matrix.shape[1], np.float32)
    for _ in range(20):
        probe = matrix.T @ (matrix @ probe)
        norm = float(np.linalg.norm(probe))
        probe /= norm
    rate = 1 / (0.25 * (norm / n + 1) * 1.05)
    w = v = np.zeros(matrix.shape[1])
    b = bv = base
    t = 1.0
    for _ in range(steps):
        error = 1 / (1 + np.exp(-(matrix @ v.astype(np.float32) + bv))) - y
        new = v - rate * (matrix.T @ error.astype(np.float32)) / n
        new = np.sign(new) * np.maximum(np.abs(new) - rate * penalty, 0)
        new_b = bv - rate * error.mean()
        t_new = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, bv = new + (t - 1) / t_new * (new - w), new_b + (t - 1) / t_new * (new_b - b)
        w, b, t = new, new_b, t_new
    return RuleModel(float(b), {rule: round(float(k / s), 6) for (rule, _), k, s in zip(columns.values(), w, spread, strict=True) if k})


def fit(x: dict[str, np.ndarray], y: np.ndarray) -> RuleModel:
    if not len(y):
        return RuleModel(0.0, {})
    if y.min() == y.max():
        return RuleModel(float(np.log((y.sum() + 1) / (len(y) - y.sum() + 1))), {})
    return fit_lasso(grow_rules(x, y), x, y)


def remainder(id_col: str = "doc_id") -> Column:
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(4))


def learn(stats: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> RuleModel:
    """Fits on at most ``rows`` labelled documents whose remainder isn't 2; of several labels of an id the largest holds."""
    known = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    order = F.xxhash64("doc_id")
    usable = stats.where(remainder() != 2).join(known, "doc_id")
    share = min(1.0, 3 * rows / max(1, known.count()))
    if share < 1:  # only hashes below a bound that leaves some times the sample are sorted, however many tasks there are
        below = cut(usable.where(order <= int(share * (1 << 64)) - (1 << 63)))
        usable = below if below.limit(rows).count() == rows else usable
    usable = usable.orderBy(order, *STATISTICS).limit(rows)
    sample = usable.select("quality", *STATISTICS).toPandas()
    return fit({s: sample[s].to_numpy() for s in STATISTICS}, sample["quality"].to_numpy().astype(float))


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.7, rows: int = SAMPLE_ROWS) -> DataFrame:
    """``(doc_id, held_out, score, predicted)``, one row per row of ``docs(doc_id, text)``.

    Scores depend on the text's statistics alone; null and empty texts have zeros for them. Without labels all scores
    are 0.5, with labels of one kind a constant. Statistics are kept in the shared folder between fit and scoring.
    """
    stats = cut(statistics(docs))
    model = learn(stats, labels, rows)
    scored = stats.select("doc_id", F.coalesce(remainder() == 2, F.lit(False)).alias("held_out"), model.score().alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))
