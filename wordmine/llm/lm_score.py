"""Cross-entropy difference: matched bigram models of a target and of the background over one vocabulary score each document."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wordmine.functions.runtime import cut, ship
from wordmine.llm.buffers import Hasher, byte_class, mix, row_of, slices, trim, words

#: Pseudo-occurrences by which a pair's share is drawn to its word's, and a target word's to the background's.
PRIOR = 4.0
#: Losses are whole numbers of this part of a nat, so that sums don't depend on their order.
UNITS = 10_000
#: A word with more than one in this many of a bucket's share of all words is spread over the buckets by its pairs.
HEAVY = 8
#: Bytes of text whose pairs are sorted into buckets at a time, for up to so many buckets; more of both go together up to a limit.
BLOCK_BYTES, BLOCK_BUCKETS, LARGEST_BLOCK = 2 << 20, 64, 16 << 20
#: Texts of a block; the bit of a text's number that marks its last word.
BLOCK_TEXTS, LAST = 1 << 15, 1 << 15
#: Bytes of unpacked words that a task works on at a time; target ids that may be broadcast; distinct keys that a task gathers.
PART_BYTES, BROADCAST_ROWS, GATHER = 6 << 20, 500_000, 500_000
_UPPER = byte_class(bytes(range(65, 91)))


def _words(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, A-Z in lower case, and the first word of each text."""
    starts, ends, bounds = words(buf, offsets)
    return Hasher(buf + _UPPER[buf] * np.uint8(32))(starts, ends), bounds


class _Gather:
    """Sums counts by key in a task; hands them on when there are many, so memory is bounded."""

    def __init__(self, columns: int):
        self.keys, self.sums, self.columns = [], [], columns

    def add(self, keys: np.ndarray, *counts: np.ndarray) -> Iterator[tuple]:
        distinct, which = np.unique(keys, return_inverse=True)
        self.keys.append(distinct)
        self.sums.append(np.stack([np.bincount(which, weights=c, minlength=len(distinct)).astype(np.int64) for c in counts]))
        if sum(map(len, self.keys)) > GATHER:
            yield from self.flush(GATHER // 2)

    def flush(self, most: int = 0) -> Iterator[tuple]:
        if not self.keys:
            return
        keys, sums = np.concatenate(self.keys), np.concatenate(self.sums, axis=1)
        distinct, which = np.unique(keys, return_inverse=True)
        total = np.stack([np.bincount(which, weights=c, minlength=len(distinct)).astype(np.int64) for c in sums])
        if len(distinct) > most:
            self.keys, self.sums = [], []
            yield distinct, *total
        else:
            self.keys, self.sums = [distinct], [total]


def flagged(docs: DataFrame, target: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """``(doc_id, text, wanted)``: whether the id is in ``target``; few target ids are broadcast.

    Where there are more, rows of a partition are sorted, so that a task that runs again has them in the same order.
    """
    chosen = target.select(F.col(id_col).cast("long").alias("t_id")).where("t_id is not null").distinct()
    few = chosen.limit(broadcast_rows + 1).count() <= broadcast_rows
    plain = docs.select(F.col(id_col).cast("long").alias("__id"), F.col(text_col).cast("string").alias("text"))
    both = plain.join(F.broadcast(chosen) if few else chosen, F.col("__id") == F.col("t_id"), "left").select(F.col("__id").alias("doc_id"), "text", F.col("t_id").isNotNull().alias("wanted"))
    return both if few else both.sortWithinPartitions("doc_id", "text")


def word_counts(texts: DataFrame) -> DataFrame:
    """``(h, n, n_target)``: how often each word stands in all documents, in those that are ``wanted``."""
    ship(texts.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gather = _Gather(2)
        out = lambda rows: (pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n), pa.array(t)], names=["h", "n", "n_target"]) for h, n, t in rows)
        for batch in batches:
            flags = batch.column(1).to_numpy(zero_copy_only=False)
            for row, end, buf, at in slices(batch.column(0)):
                found, bounds = _words(buf, at)
                yield from out(gather.add(found, np.ones(len(found)), np.repeat(flags[row:end], np.diff(bounds))))
        yield from out(gather.flush())

    return texts.select("text", "wanted").mapInArrow(run, "h long, n long, n_target long").groupBy("h").agg(F.sum("n").alias("n"), F.sum("n_target").alias("n_target"))


class Heavy:
    """Sorted hashes of the heavy words, their counts in both corpora, and the words in these corpora."""

    def __init__(self, counts: DataFrame, buckets: int):
        self.n, self.n_target = (int(x or 0) for x in counts.agg(F.sum("n"), F.sum("n_target")).first())
        rows = counts.where(F.col("n") > self.n / (HEAVY * buckets)).orderBy(F.col("h")).toArrow()
        hashes = rows["h"].to_numpy().view(np.uint64)
        order = np.argsort(hashes)
        self.words, self.counts = hashes[order], np.stack([rows[c].to_numpy()[order] for c in ("n", "n_target")])

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of ``hashes`` are heavy, and where."""
        if not len(self.words):
            return np.zeros(len(hashes), bool), np.zeros(len(hashes), np.int64)
        at = np.minimum(np.searchsorted(self.words, hashes), len(self.words) - 1)
        return self.words[at] == hashes, at


def _pack(*parts: np.ndarray) -> bytes:
    raw = b"".join([np.array([len(p) for p in parts], np.int64).tobytes(), *(p.tobytes() for p in parts)])
    return len(raw).to_bytes(8, "little") + pa.compress(raw, "zstd", asbytes=True)


def _unpack(packed: bytes, *kinds: str) -> list[np.ndarray]:
    raw = pa.decompress(packed[8:], int.from_bytes(packed[:8], "little"), "zstd", asbytes=True)
    at, out = 8 * len(kinds), []
    for n, kind in zip(np.frombuffer(raw, np.int64, len(kinds)).tolist(), kinds, strict=True):
        out.append(np.frombuffer(raw, kind, n, at))
        at += out[-1].nbytes
    return out


_MESSAGE = ("u8", "u4", "u4", "u1", "u2", "u1")
_HOME = ("i8", "u1", "u4")
_SUMS = ("i4", "i4")


def _blocks(batch: pa.RecordBatch, limit: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    for row, end, buf, at in slices(batch.column(1), limit):
        for first in range(row, end, BLOCK_TEXTS):
            last = min(end, first + BLOCK_TEXTS)
            own = at[first - row : last - row + 1]
            yield first, last, buf[own[0] : own[-1]], own - own[0]


def messages(texts: DataFrame, shared, buckets: int, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``(bucket, block, home, packed)``: the words of each block of texts for each bucket, and once a block its ids.

    Words go by their hash, heavy ones by that of word and word before, so equal pairs always share a bucket. A message
    has its words (sorted, with the number of occurrences of each) and for each occurrence the word before (40 bits of
    its hash, 0 at a text's begin) and the number of its text in the block.
    """
    limit = min(LARGEST_BLOCK, block_bytes * max(1, buckets // BLOCK_BUCKETS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heavy, block = shared.value, TaskContext.get().partitionId() << 32
        for batch in batches:
            for row, end, buf, at in _blocks(batch, limit):
                hashes, bounds = _words(buf, at)
                sizes = np.diff(bounds)
                before = np.zeros(len(hashes), np.uint64)
                before[1:] = hashes[:-1] >> np.uint64(24) | np.uint64(1)
                before[bounds[:-1][sizes > 0]] = 0
                text = row_of(bounds).astype(np.uint16)
                text[bounds[1:][sizes > 0] - 1] |= LAST
                is_heavy, _ = heavy.find(hashes)
                to = (mix(np.where(is_heavy, hashes ^ before * np.uint64(0x9E3779B97F4A7C15), hashes)) % np.uint64(buckets)).astype(np.int32)
                order = np.argsort(hashes)
                order = order[np.argsort(to[order], kind="stable")]
                hashes, before, text, to = hashes[order], before[order], text[order], to[order]
                flags = np.packbits(batch.column(2).slice(row, end - row).to_numpy(zero_copy_only=False))
                some, starts = np.unique(to, return_index=True)
                out = []
                for s, e in zip(starts.tolist(), [*starts[1:].tolist(), len(to)], strict=True):
                    first = np.flatnonzero(np.concatenate([[True], hashes[s + 1 : e] != hashes[s : e - 1]]))
                    out.append(_pack(hashes[s:e][first], np.diff(first, append=e - s).astype(np.uint32), before[s:e].astype(np.uint32), (before[s:e] >> np.uint64(32)).astype(np.uint8), text[s:e], flags))
                ids = batch.column(0).slice(row, end - row)
                home = _pack(ids.fill_null(0).to_numpy(), np.packbits(ids.is_null().to_numpy(zero_copy_only=False)), sizes.astype(np.uint32))
                n = len(some)
                yield pa.RecordBatch.from_arrays([pa.array(np.append(some, block % buckets).astype(np.int32)), pa.array(np.full(n + 1, block, np.int64)), pa.array(np.arange(n + 1) == n), pa.array([*out, home], pa.binary())], names=["bucket", "block", "home", "packed"])
                block += 1

    return texts.mapInArrow(run, "bucket int, block long, home boolean, packed binary").repartition(buckets, "bucket").select("block", "home", "packed")


def _logs(x: np.ndarray) -> np.ndarray:
    return np.rint(UNITS * np.log(x)).astype(np.int64)


def score_words(words: np.ndarray, before: np.ndarray, wanted: np.ndarray, last: np.ndarray, heavy: Heavy) -> list[np.ndarray]:
    """Loss of each occurrence by the target's and the background's model, in units.

    ``p(b | a) = (c(a b) + PRIOR p(b)) / (c(a) + PRIOR)``. The numerator belongs to the occurrence of ``b``. The
    denominator is added where ``a`` stands, so all counts that are needed are those of the word itself and its pairs.
    """
    distinct, word = np.unique(words, return_inverse=True)
    is_heavy, place = heavy.find(distinct)
    n, n_target = np.bincount(word, minlength=len(distinct)), np.bincount(word, weights=wanted, minlength=len(distinct))
    counts = [np.where(is_heavy, heavy.counts[k][place], c) if len(heavy.words) else c for k, c in enumerate((n, n_target))]
    share = counts[0] / max(1, heavy.n)
    share_target = (counts[1] + PRIOR * share) / (heavy.n_target + PRIOR)
    pairs, pair = np.unique(word.astype(np.uint64) << np.uint64(40) | before, return_inverse=True)
    of, begins = (pairs >> np.uint64(40)).astype(np.int64), (pairs & np.uint64((1 << 40) - 1)) == 0
    out = []
    for c, total, p in ((np.bincount(pair, weights=wanted, minlength=len(pairs)), counts[1], share_target), (np.bincount(pair, minlength=len(pairs)), counts[0], share)):
        own = np.where(begins, p[of], c + PRIOR * p[of])
        out.append(np.where(last, 0, _logs(total + PRIOR)[word]) - _logs(own)[pair])
    return out


def _judge(packed: list[bytes], heavy: Heavy, part_bytes: int) -> list[bytes]:
    """For each message the summed losses of its texts; a share of the words at a time, so that memory is bounded."""
    parts = max(1, -(-sum(int.from_bytes(p[:8], "little") for p in packed) // part_bytes))
    sums: list[list[np.ndarray]] = [[] for _ in packed]
    for part in range(parts):
        found: list[list[np.ndarray]] = [[] for _ in range(5)]
        places, first = [], 0
        for k, p in enumerate(packed):
            words, times, low, high, text, flags = _unpack(p, *_MESSAGE)
            if not part:
                sums[k] = [np.zeros(8 * len(flags), np.int64) for _ in range(2)]
            keep = np.repeat((words >> np.uint64(33)) % np.uint64(parts) == part, times)
            own = (text & (LAST - 1)).astype(np.int64)[keep]
            for column, x in zip(found, (np.repeat(words, times)[keep], (low.astype(np.uint64) | high.astype(np.uint64) << np.uint64(32))[keep], np.unpackbits(flags)[own], (text >= LAST)[keep], own + first), strict=True):
                column.append(x)
            places.append(first)
            first += 8 * len(flags)
        words, before, wanted, last, at = (np.concatenate(f) for f in found)
        del found
        for side, losses in enumerate(score_words(words, before, wanted, last, heavy)):
            total = np.bincount(at, weights=losses, minlength=first).astype(np.int64)
            for k, place in enumerate(places):
                sums[k][side] += total[place : place + len(sums[k][side])]
    return [_pack(*(x.astype(np.int32) for x in s)) for s in sums]


def judged(sent: DataFrame, shared, part_bytes: int = PART_BYTES) -> DataFrame:
    """``(block, home, packed)``: each message answered by the losses of its texts; ids go through."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks, packed = [], []
        for batch in batches:
            home = batch.column(1).to_numpy(zero_copy_only=False)
            yield batch.filter(batch.column(1))
            rest = batch.filter(pa.array(~home))
            blocks.append(rest.column(0).to_numpy())
            packed += rest.column(2).to_pylist()
        if packed:
            out = _judge(packed, shared.value, part_bytes)
            del packed
            blocks = np.concatenate(blocks)
            yield pa.RecordBatch.from_arrays([pa.array(blocks), pa.array(np.zeros(len(blocks), bool)), pa.array(out, pa.binary())], names=["block", "home", "packed"])
        trim()

    return sent.mapInArrow(run, "block long, home boolean, packed binary")


def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of each block's texts once all answers of the partition are there."""
    homes: dict[int, bytes] = {}
    sums: dict[int, list[np.ndarray]] = {}
    for batch in batches:
        for block, home, packed in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if home:
                homes[block] = packed
                continue
            found = [x.astype(np.int64) for x in _unpack(packed, *_SUMS)]
            sums[block] = [a + b for a, b in zip(sums[block], found, strict=True)] if block in sums else found
    for block, packed in homes.items():
        ids, absent, sizes = _unpack(packed, *_HOME)
        n = len(ids)
        found = sums.get(block) or [np.zeros(n, np.int64)] * 2
        yield pa.RecordBatch.from_arrays([pa.array(ids, mask=np.unpackbits(absent)[:n].astype(bool)), pa.array(sizes.astype(np.int64)), *(pa.array(x[:n]) for x in found)], names=["doc_id", "n", "t", "b"])


def cross_entropy_difference(docs: DataFrame, target: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_rows: int = BROADCAST_ROWS, block_bytes: int = BLOCK_BYTES, part_bytes: int = PART_BYTES) -> DataFrame:
    """``(doc_id, n_words, target_loss, background_loss, difference)``: nats a word, cut to millionths; a lower difference is nearer the target.

    Counts all documents for the background and those named by ``target(doc_id)`` for the target, over all words of the
    corpus, and scores all documents. Counts of words and pairs stay distributed: each bucket counts the pairs that end
    in its words and answers every block of texts with its texts' losses; the driver sees the heavy words alone, at most
    ``HEAVY`` a bucket. Buckets are the session's shuffle partitions.

    Words are runs of bytes outside 0x20 and 0x09-0x0D with A-Z in lower case. The first word of a text has its word's
    share. One row per row of ``docs``; a text without words has no loss (null). Repeated rows and ids are all counted
    and scored, and ties need no order; null ids are background only. Without a target document the target's model is
    the background's words alone.
    """
    spark = docs.sparkSession
    ship(spark)
    texts = flagged(docs, target, id_col, text_col, broadcast_rows)
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    shared = spark.sparkContext.broadcast(Heavy(cut(word_counts(texts)), buckets))
    answers = judged(messages(texts, shared, buckets, block_bytes), shared, part_bytes).repartition("block")
    found = answers.mapInArrow(_summed, "doc_id long, n long, t long, b long")
    per = lambda c: F.floor(c * (1_000_000 // UNITS) / F.col("n")) / 1_000_000
    some = F.col("n") > 0
    return found.select("doc_id", F.col("n").alias("n_words"), *[F.when(some, per(c)).alias(name) for name, c in (("target_loss", F.col("t")), ("background_loss", F.col("b")), ("difference", F.col("t") - F.col("b")))])
