"""SentencePiece encoding and decoding: Viterbi over sorted distinct words, forward scores shared along common prefixes."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import ship
from wordmine.llm.buffers import Hasher, mix, slices

MARK = "▁"
SLICE_BYTES = 1 << 19
#: Encoded words that a worker remembers, of so many bytes at most each; it starts anew when full.
REMEMBERED, REMEMBERED_BYTES = 500_000, 32
#: An unknown character scores this much below the worst piece, in score units.
UNKNOWN_PENALTY = 10_000


@dataclass
class PieceModel:
    """Pieces of a SentencePiece model with integer scores (thousandths of a nat, so sums are exact)."""

    pieces: list[str]
    scores: dict[int, int]
    byte_ids: dict[int, int]
    unknown: int
    edges: dict[tuple[int, str], int] = field(default_factory=dict)
    ends: list[int] = field(default_factory=lambda: [-1])

    def __post_init__(self) -> None:
        for i in self.scores:
            node = 0
            for c in self.pieces[i]:
                key = (node, c)
                node = self.edges.get(key, 0)
                if not node:
                    node = self.edges[key] = len(self.ends)
                    self.ends.append(-1)
            self.ends[node] = i
        self.lowest = min(self.scores.values(), default=0) - UNKNOWN_PENALTY
        texts = [p.replace(MARK, " ").encode() for p in self.pieces]
        for b, i in self.byte_ids.items():
            texts[i] = bytes([b])
        self.data = np.frombuffer(b"".join(texts), np.uint8)
        self.sizes = np.array([len(t) for t in texts], np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.sizes)[:-1]])


def load(model_file: str) -> dict:
    """What ``PieceModel`` needs, read once on the driver.

    A piece's score is minus the log of its rank plus two: the file ranks merges, and a frequency falls about as one
    over its rank, so this is the log-probability that a unigram model would give it, up to a constant.
    """
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=model_file)
    ids = range(m.get_piece_size())
    ordinary = [i for i in ids if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i))]
    return {
        "pieces": ["" if m.is_control(i) or m.is_unknown(i) else m.id_to_piece(i) for i in ids],
        "scores": {i: -round(1000 * math.log(2 - m.get_score(i))) for i in ordinary},
        "byte_ids": {int(m.id_to_piece(i)[3:5], 16): i for i in ids if m.is_byte(i)},
        "unknown": m.unk_id(),
    }


def encode_sorted(words: list[str], model: PieceModel) -> list[list[int]]:
    """The best cut of each of ``words``, which are sorted: a depth-first walk of their trie.

    At every depth there are the best score of the prefix, its last piece, and the piece prefixes still open. A word
    keeps what it shares with the word before and goes on from there. Of equal cuts the one whose last piece starts
    first is taken.
    """
    edges, ends, scores, lowest = model.edges, model.ends, model.scores, model.lowest
    best, last, alive = [0], [(0, -1)], [[]]
    before, out = "", []
    for word in words:
        common, most = 0, min(len(before), len(word))
        while common < most and before[common] == word[common]:
            common += 1
        del best[common + 1 :], last[common + 1 :], alive[common + 1 :]
        for i in range(common, len(word)):
            c = word[i]
            top = piece = start = None
            single = False
            still = []
            for j, node in [*alive[i], (i, 0)]:
                step = edges.get((node, c))
                if step is None:
                    continue
                still.append((j, step))
                k = ends[step]
                if k >= 0:
                    single |= j == i
                    s = best[j] + scores[k]
                    if top is None or s > top:
                        top, piece, start = s, k, j
            if not single and (top is None or best[i] + lowest > top):
                top, piece, start = best[i] + lowest, -1, i
            best.append(top)
            last.append((start, piece))
            alive.append(still)
        before = word
        at, cut = len(word), []
        while at:
            start, piece = last[at]
            if piece >= 0:
                cut.append(piece)
            elif model.byte_ids:
                cut.extend(model.byte_ids[b] for b in reversed(word[start:at].encode()))
            else:
                cut.append(model.unknown)
            at = start
        cut.reverse()
        out.append(cut)
    return out


def units(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cuts texts into units no piece crosses: spaces and what follows them, line feeds alone. Starts, ends, first unit of each text."""
    n = len(buf)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    space, feed = buf == 32, buf == 10
    begins = space | feed
    begins[1:] = (space[1:] & ~space[:-1]) | feed[1:] | feed[:-1]
    begins[offsets[:-1][offsets[:-1] < n]] = True
    starts = np.flatnonzero(begins)
    return starts, np.append(starts[1:], n), np.searchsorted(starts, offsets)


def gather(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Indexes of all elements of the runs ``starts[i] : starts[i] + sizes[i]``, one run after the other."""
    total = int(sizes.sum())
    shift = np.repeat(starts - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes)
    return shift + np.arange(total)


class Memory:
    """Ids of words met before, by the words' 64-bit hashes, in flat arrays: a dictionary of as many words has ten times their size.

    Words of equal hashes would get the same ids; ``round_trip`` tells.
    """

    def __init__(self, words: int = REMEMBERED) -> None:
        self.words = words
        self.clear()

    def clear(self) -> None:
        self.keys, self.ids = np.zeros(0, np.uint64), np.zeros(0, np.int32)
        self.at, self.sizes = np.zeros(0, np.int64), np.zeros(0, np.int32)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of ``keys`` here, and which of them are."""
        place = np.minimum(np.searchsorted(self.keys, keys), max(len(self.keys) - 1, 0))
        return place, self.keys[place] == keys if len(self.keys) else np.zeros(len(keys), bool)

    def add(self, keys: np.ndarray, ids: np.ndarray, at: np.ndarray, sizes: np.ndarray) -> None:
        """Remembers new ``keys``, which are sorted, with runs of ``ids``."""
        if len(self.keys) + len(keys) > self.words:
            self.clear()
        keys, at, sizes = keys[: self.words], at[: self.words], sizes[: self.words]
        where = np.searchsorted(self.keys, keys)
        self.keys = np.insert(self.keys, where, keys)
        self.sizes = np.insert(self.sizes, where, sizes)
        self.at = np.insert(self.at, where, len(self.ids) + np.cumsum(sizes) - sizes)
        self.ids = np.concatenate([self.ids, ids[gather(at, sizes)]])


def encode(buf: np.ndarray, offsets: np.ndarray, model: PieceModel, memory: Memory) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts, and where each text's begin."""
    starts, ends, bounds = units(buf, offsets)
    if not len(starts):
        return np.zeros(0, np.int32), np.zeros(len(offsets), np.int64)
    leads = np.zeros(len(starts), bool)
    leads[bounds[:-1][np.diff(bounds) > 0]] = True
    keys = mix(Hasher(buf)(starts, ends) + leads.astype(np.uint64) * np.uint64(0xA24BAED4963EE407))
    keys, first, which = np.unique(keys, return_index=True, return_inverse=True)
    place, known = memory.find(keys)
    new = np.flatnonzero(~known)
    # only words not remembered become objects
    raw, own = buf.tobytes(), first[new]
    texts = [((b" " if lead else b"") + raw[s:e]).decode().replace(" ", MARK) for s, e, lead in zip(starts[own].tolist(), ends[own].tolist(), leads[own].tolist(), strict=True)]
    fresh = sorted(set(texts))
    coded = dict(zip(fresh, encode_sorted(fresh, model), strict=True))
    found = [coded[t] for t in texts]
    new_sizes = np.array([len(c) for c in found], np.int64)
    new_ids = np.fromiter((i for c in found for i in c), np.int32, int(new_sizes.sum()))
    new_at = np.cumsum(new_sizes) - new_sizes
    flat = np.concatenate([memory.ids, new_ids])
    at, sizes = np.empty(len(keys), np.int64), np.empty(len(keys), np.int64)
    at[known], sizes[known] = memory.at[place[known]], memory.sizes[place[known]]
    at[new], sizes[new] = len(memory.ids) + new_at, new_sizes
    brief = ends[own] - starts[own] < REMEMBERED_BYTES
    memory.add(keys[new][brief], new_ids, new_at[brief], new_sizes[brief])
    per_unit = sizes[which]
    sums = np.concatenate([[0], np.cumsum(per_unit)])
    return flat[gather(at[which], per_unit)], sums[bounds]


def decode(ids: np.ndarray, at: np.ndarray, model: PieceModel) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of the texts with these ids, without the space before each, and where each text begins."""
    sizes = model.sizes[ids]
    data = model.data[gather(model.starts[ids], sizes)]
    sums = np.concatenate([[0], np.cumsum(sizes)])[at]
    lead = sums[:-1][np.diff(sums) > 0]
    lead = lead[data[lead] == 32]
    keep = np.ones(len(data), bool)
    keep[lead] = False
    left_out = np.zeros(len(data) + 1, np.int64)
    np.cumsum(~keep, out=left_out[1:])
    return data[keep], sums - left_out[sums]


def _same(a: np.ndarray, a_at: np.ndarray, b: np.ndarray, b_at: np.ndarray) -> np.ndarray:
    """Which texts of two buffers are equal."""
    if len(a) == len(b) and np.array_equal(a_at, b_at) and np.array_equal(a, b):
        return np.ones(len(a_at) - 1, bool)
    return np.array([np.array_equal(a[i:j], b[k:m]) for i, j, k, m in zip(a_at[:-1], a_at[1:], b_at[:-1], b_at[1:], strict=True)], bool)


_loaded: dict[int, tuple[PieceModel, Memory]] = {}


def _model(shared: tuple[int, dict]) -> tuple[PieceModel, Memory]:
    digest, parts = shared
    if digest not in _loaded:
        _loaded.clear()
        _loaded[digest] = PieceModel(**parts), Memory()
    return _loaded[digest]


def _broadcast(frame: DataFrame, parts: dict):
    ship(frame.sparkSession)
    return frame.sparkSession.sparkContext.broadcast((hash((tuple(parts["pieces"]), tuple(parts["scores"].items()))), parts))


def encode_documents(docs: DataFrame, parts: dict, keep: list[str] | None = None, text_col: str = "text") -> DataFrame:
    """``docs`` (columns ``keep``, all but the text by default) with ``ids``, ``n_tokens`` and ``round_trip``; one pass, no shuffle.

    A text is encoded with one space before it, spaces as word marks and characters without a piece as bytes, so that
    decoding gives the text back: ``round_trip`` says that it did (a text with the mark character itself decodes to a
    space there). Null and empty texts have no ids. Columns of the new names are replaced.
    """
    shared = _broadcast(docs, parts)
    kept = [c for c in (docs.columns if keep is None else keep) if c not in (text_col, "ids", "n_tokens", "round_trip")]
    plain = docs.select(F.col(text_col).cast("string").alias("__text"), *kept)
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields[1:]), "ids array<int>, n_tokens long, round_trip boolean"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, memory = _model(shared.value)
        for batch in batches:
            for row, end, buf, offsets in slices(batch.column(0), SLICE_BYTES):
                ids, at = encode(buf, offsets, model, memory)
                same = _same(buf, offsets, *decode(ids, at, model))
                part = batch.slice(row, end - row)
                columns = [pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids)), pa.array(np.diff(at)), pa.array(same)]
                yield pa.RecordBatch.from_arrays([*part.columns[1:], *columns], names=[*kept, "ids", "n_tokens", "round_trip"])

    return plain.mapInArrow(run, fields)


def decode_documents(coded: DataFrame, parts: dict, ids_col: str = "ids", text_col: str = "text") -> DataFrame:
    """``coded`` with the ids turned back into texts (``ids_col`` gives way to ``text_col``); null ids give an empty text.

    Bytes that are not UTF-8 (an id list cut inside a character) become replacement characters.
    """
    shared = _broadcast(coded, parts)
    kept = [c for c in coded.columns if c not in (ids_col, text_col)]
    plain = coded.select(F.coalesce(F.col(ids_col), F.array().cast("array<int>")).alias("__ids"), *kept)
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema.fields[1:]), f"`{text_col}` string"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, _ = _model(shared.value)
        for batch in batches:
            lists = batch.column(0)
            offsets = lists.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
            ids = lists.values.to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]]
            data, at = decode(ids, offsets - offsets[0], model)
            raw = data.tobytes()
            texts = [raw[i:j].decode(errors="replace") for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(texts, pa.string())], names=[*kept, text_col])

    return plain.mapInArrow(run, fields)
