"""Token counts by greedy longest match: a trie with failure links that knows how many tokens each failure pops."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import ship
from wordmine.llm.buffers import Hasher, slices, words

MARK = "▁"
#: Words whose count a worker remembers; it starts anew when full.
REMEMBERED = 400_000


class Automaton:
    """Counts the tokens of the greedy longest-match cut of a byte string in one left-to-right scan.

    Every single byte is a token (byte fallback), so each string has a cut. A node is a prefix of a token. Where no edge
    goes on, the tokens that are then certain are popped: ``pops`` is their number and ``fail`` the node of what
    remains. Each pop shortens what remains, so a scan is linear in the string.
    """

    def __init__(self, pieces: Iterable[bytes]):
        edges: dict[int, int] = {}
        token, level = [False], [[0]]
        for piece in {*pieces, *(bytes([b]) for b in range(256))}:
            node = 0
            for depth, byte in enumerate(piece, 1):
                key = node << 8 | byte
                node = edges.get(key, -1)
                if node < 0:
                    node = edges[key] = len(token)
                    token.append(False)
                    if depth == len(level):
                        level.append([])
                    level[depth].append(key)
            token[node] = node != 0
        n = len(token)
        fail, pops, finish = [0] * n, [0] * n, [0] * n
        for keys in level[1:]:
            for key in keys:
                node, parent, byte = edges[key], key >> 8, key & 255
                if token[node]:
                    pops[node] = finish[node] = 1
                    continue
                rest, popped = fail[parent], pops[parent]
                while (step := edges.get(rest << 8 | byte)) is None:
                    popped += pops[rest]
                    rest = fail[rest]
                fail[node], pops[node] = step, popped
                finish[node] = popped + finish[step]
        self.edges, self.fail, self.pops, self.finish = edges, fail, pops, finish

    def count(self, text: bytes) -> int:
        edges, fail, pops = self.edges, self.fail, self.pops
        node = popped = 0
        for byte in text:
            while (step := edges.get(node << 8 | byte)) is None:
                popped += pops[node]
                node = fail[node]
            node = step
        return popped + self.finish[node]


_built: dict[int, tuple[Automaton, dict[bytes, int]]] = {}


def _automaton(vocabulary: tuple[int, list[bytes]]) -> tuple[Automaton, dict[bytes, int]]:
    digest, pieces = vocabulary
    if digest not in _built:
        _built.clear()
        _built[digest] = Automaton(pieces), {}
    return _built[digest]


def vocabulary(model_file: str) -> list[bytes]:
    """The ordinary pieces of a SentencePiece model file as bytes; the word mark stays in them."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_file)
    return [model.id_to_piece(i).encode() for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]


def measure(buf: np.ndarray, offsets: np.ndarray, automaton: Automaton, memory: dict[bytes, int], mark: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Words and tokens of each text. A word that stands in a slice many times is looked at once."""
    starts, ends, bounds = words(buf, offsets)
    _, first, which = np.unique(Hasher(buf)(starts, ends), return_index=True, return_inverse=True)
    raw = buf.tobytes()
    lengths = np.empty(len(first), np.int64)
    for k, (s, e) in enumerate(zip(starts[first].tolist(), ends[first].tolist(), strict=True)):
        word = raw[s:e]
        n = memory.get(word)
        if n is None:
            if len(memory) >= REMEMBERED:
                memory.clear()
            n = automaton.count(mark + word)
            if e - s <= 64:
                memory[word] = n
        lengths[k] = n
    sums = np.zeros(len(starts) + 1, np.int64)
    np.cumsum(lengths[which], out=sums[1:])
    return np.diff(bounds).astype(np.int64), sums[bounds[1:]] - sums[bounds[:-1]]


def token_counts(docs: DataFrame, pieces: list[bytes], id_col: str = "doc_id", text_col: str = "text", mark: str = MARK) -> DataFrame:
    """``(doc_id, n_words, n_tokens)``, one row per row of ``docs``; one pass, no shuffle.

    Words are runs of bytes outside 0x20 and 0x09-0x0D; each is cut with ``mark`` before it, always by the longest piece
    that fits, a byte that starts no piece being a token by itself. Null, empty and blank texts have no words and no
    tokens. The vocabulary, fixed in size, is broadcast; each worker builds the automaton once.
    """
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((hash(tuple(pieces)), pieces))
    head = mark.encode()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton, memory = _automaton(shared.value)
        for batch in batches:
            found = [measure(buf, at, automaton, memory, head) for _, _, buf, at in slices(batch.column(1))]
            both = [np.concatenate([f[k] for f in found]) if found else np.zeros(0, np.int64) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, both)], names=["doc_id", "n_words", "n_tokens"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, n_words long, n_tokens long")
