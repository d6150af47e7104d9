"""Token-id files: each document a zstandard frame over one shared, trained dictionary, with an index of frames.

File: ``MAGIC``; the dictionary's SHA-256 (32 bytes); the frames one after the other; the index, a zstandard frame of
three little-endian arrays (doc_id int64 with null as the smallest, frame length uint32, tokens uint32); a footer of
index offset, index length, documents (uint64 each) and ``MAGIC``. A frame holds ids as little-endian unsigned integers of ``width`` bytes
(2 where the vocabulary allows, else 4), the width being the magic's last byte. One dictionary file, named by its hash,
serves all files of a folder.
"""

from __future__ import annotations

import hashlib
import os
import re
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from wordmine.functions.runtime import shared_dir, ship
from wordmine.llm.buffers import Hasher, byte_class, slices, words
from wordmine.llm.pieces import gather

SLICE_BYTES = 1 << 20
MAGIC = b"IDZSTD1"
FOOTER = "<QQQ8s"
NO_ID = -(1 << 63)
#: The dictionary is trained on at most so many documents, of each on a run of at most so many ids, to at most so many bytes.
SAMPLE_DOCS, RUN_IDS, DICTIONARY_BYTES = 2000, 4096, 112_640
#: Bytes of text that go into a file, about.
FILE_BYTES = 64 << 20
LEVEL = 3
#: Words and parts of words that a worker remembers; each starts anew when full.
REMEMBERED_WORDS, REMEMBERED_PARTS = 1_000_000, 400_000

#: How the tokenizer splits lower-case words of ASCII and the letters of Latin-1, for which lower case and composition act
#: letter by letter; line feeds, which part the words here, stay apart.
_PARTS = re.compile("\n|'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\n0-9a-zß-öø-ÿ]+")
_ASCII = byte_class(bytes(range(0x21, 0x7F)))


class Growing:
    """Runs of ids, one after the other in an array that doubles when full."""

    def __init__(self, dtype: np.dtype):
        self.data, self.used = np.zeros(1 << 12, dtype), 0
        self.starts, self.sizes, self.rows = np.zeros(1 << 10, np.int64), np.zeros(1 << 10, np.int64), 0

    def add(self, flat: np.ndarray, sizes: np.ndarray) -> None:
        if self.used + len(flat) > len(self.data):
            self.data = np.concatenate([self.data[: self.used], np.zeros(self.used + len(flat), self.data.dtype)])
        if self.rows + len(sizes) > len(self.starts):
            more = np.zeros(self.rows + len(sizes), np.int64)
            self.starts, self.sizes = np.concatenate([self.starts[: self.rows], more]), np.concatenate([self.sizes[: self.rows], more])
        self.data[self.used : self.used + len(flat)] = flat
        self.starts[self.rows : self.rows + len(sizes)] = self.used + np.cumsum(sizes) - sizes
        self.sizes[self.rows : self.rows + len(sizes)] = sizes
        self.used, self.rows = self.used + len(flat), self.rows + len(sizes)

    def take(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the runs ``which``, and the size of each."""
        sizes = self.sizes[which]
        return self.data[gather(self.starts[which], sizes)] if len(which) else self.data[:0], sizes


class WordEncoder:
    """Ids of single words by the tokenizers library, which never lets a token cross white space.

    Words are known by a 64-bit hash of their bytes, so a word that was seen before costs no Python object. Where the
    tokenizer splits words as ``_PARTS`` does, only new parts reach the library, and there its merges.
    """

    def __init__(self, tokenizer_file: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        os.environ.setdefault("RAYON_NUM_THREADS", "1")
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(tokenizer_file)
        self.dtype = np.dtype("<u2") if self.tokenizer.get_vocab_size() <= 1 << 16 else np.dtype("<u4")
        pattern = re.search(r"'s\|'t\|'re\|'ve\|'m\|'ll\|'d\|\[\\p\{L\}\]\+\|\[\\p\{N\}\]\|\[\^\\s\\p\{L\}\\p\{N\}\]\+", _pattern(self.tokenizer))
        self.by_part = pattern is not None
        self.model = self.tokenizer.model
        self.spell = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False).pre_tokenize_str
        self.letters: dict[str, str] = {}
        self.forget_words()
        self.forget_parts()

    def forget_words(self) -> None:
        self.hashes, self.rows, self.words = np.zeros(0, np.uint64), np.zeros(0, np.int64), Growing(self.dtype)

    def forget_parts(self) -> None:
        self.part_rows, self.parts = {"\n": 0}, Growing(self.dtype)
        self.parts.add(np.zeros(0, self.dtype), np.zeros(1, np.int64))

    def merged(self, part: str) -> list[int]:
        """Ids of one part by the library's merges alone: it is normal and whole, so nothing comes before them but its byte letters."""
        if not part.isascii():
            letters = self.letters
            for c in part:
                if c not in letters:
                    letters[c] = self.spell(c)[0][0]
            part = "".join([letters[c] for c in part])
        return [t.id for t in self.model.tokenize(part)]

    def by_parts(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """Ids and sizes of the words of ``text``, each with a line feed after it."""
        found = _PARTS.findall(text.lower())
        fresh = dict.fromkeys(found)
        new = [p for p in fresh if p not in self.part_rows]
        if len(self.part_rows) + len(new) > REMEMBERED_PARTS:
            self.forget_parts()
            new = [p for p in fresh if p != "\n"]
        if new:
            coded = [self.merged(p) for p in new]
            self.part_rows.update(zip(new, range(self.parts.rows, self.parts.rows + len(new)), strict=True))
            self.parts.add(np.fromiter((i for c in coded for i in c), self.dtype), np.fromiter(map(len, coded), np.int64, len(new)))
        which = np.fromiter(map(self.part_rows.__getitem__, found), np.int64, len(found))
        flat, sizes = self.parts.take(which)
        upto = np.cumsum(sizes)[np.flatnonzero(which == 0)]
        return flat, np.diff(upto, prepend=0)

    def new_words(self, buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids and sizes of words that lie at these places."""
        sizes = ends - starts
        at = np.cumsum(sizes + 1) - sizes - 1
        joined = np.full(int((sizes + 1).sum()), 10, np.uint8)
        joined[gather(at, sizes)] = buf[gather(starts, sizes)]
        plain = np.zeros(len(sizes), bool)
        if self.by_part:
            good = _ASCII[joined] | (joined == 10)
            if len(joined) > 1:
                letter = (joined[:-1] == 0xC3) & (joined[1:] >= 0x80) & (joined[1:] <= 0xBF) & (joined[1:] != 0x97) & (joined[1:] != 0xB7)
                good[:-1] |= letter
                good[1:] |= letter
                good[:-1] &= ~((joined[:-1] == 60) & (joined[1:] == 124))
            plain = np.add.reduceat(~good, at, dtype=np.int64) == 0
        out, long = [np.zeros(0, self.dtype)] * 2, np.zeros(len(sizes), np.int64)
        rows = np.flatnonzero(plain)
        if len(rows):
            own = joined if len(rows) == len(sizes) else joined[gather(at[rows], sizes[rows] + 1)]
            out[0], long[rows] = self.by_parts(own.tobytes().decode())
        rest = np.flatnonzero(~plain)
        if len(rest):
            raw = joined.tobytes()
            texts = [raw[a : a + n].decode() for a, n in zip(at[rest].tolist(), sizes[rest].tolist(), strict=True)]
            coded = [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
            long[rest] = [len(c) for c in coded]
            out[1] = np.fromiter((i for c in coded for i in c), self.dtype)
        order = np.concatenate([rows, rest])
        both, own = np.concatenate(out), long[order]
        place = np.empty(len(order), np.int64)
        place[order] = np.cumsum(own) - own
        return both[gather(place, long)], long

    def documents(self, buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts of a buffer, and where each text's begin."""
        starts, ends, bounds = words(buf, offsets)
        if not len(starts):
            return np.zeros(0, self.dtype), np.zeros(len(offsets), np.int64)
        distinct, first, which = np.unique(Hasher(buf)(starts, ends), return_index=True, return_inverse=True)
        at = np.searchsorted(self.hashes, distinct)
        known = np.zeros(len(distinct), bool)
        if len(self.hashes):
            known = self.hashes[np.minimum(at, len(self.hashes) - 1)] == distinct
        if len(self.hashes) + int((~known).sum()) > REMEMBERED_WORDS:
            self.forget_words()
            known[:], at = False, np.zeros(len(distinct), np.int64)
        rows = np.empty(len(distinct), np.int64)
        rows[known] = self.rows[at[known]]
        new = np.flatnonzero(~known)
        if len(new):
            rows[new] = self.words.rows + np.arange(len(new))
            self.words.add(*self.new_words(buf, starts[first[new]], ends[first[new]]))
            self.hashes, self.rows = np.insert(self.hashes, at[new], distinct[new]), np.insert(self.rows, at[new], rows[new])
        flat, sizes = self.words.take(rows[which])
        return flat, np.concatenate([[0], np.cumsum(sizes)])[bounds]


def _pattern(tokenizer) -> str:
    import json

    return " ".join(str(p) for p in re.findall(r'"Regex":\s*("(?:[^"\\]|\\.)*")', tokenizer.to_str()) for p in [json.loads(p)])


_encoders: dict[str, WordEncoder] = {}


def encoder(tokenizer_file: str) -> WordEncoder:
    if tokenizer_file not in _encoders:
        _encoders.clear()
        _encoders[tokenizer_file] = WordEncoder(tokenizer_file)
    return _encoders[tokenizer_file]


def train_dictionary(docs: DataFrame, tokenizer_file: str, rows: int, id_col: str = "doc_id", text_col: str = "text") -> bytes:
    """A dictionary from ``SAMPLE_DOCS`` documents of ``rows``, those whose ids hash smallest; empty if there are too few.

    Of a document with more than ``RUN_IDS`` ids, all of which are encoded, a run that begins at a hashed place is taken.
    Only ids are read to find the sample, and of these only hashes below a bound that leaves a few times the sample, so
    what comes together doesn't grow with the number of tasks.
    """
    order = F.xxhash64(F.col(id_col))
    share = min(1.0, 4 * SAMPLE_DOCS / max(1, rows))
    bound = (1 << 63) - 1 if share == 1 else int(share * (1 << 64)) - (1 << 63)
    hashes = docs.select(order.alias("h"))
    smallest = lambda some: some.orderBy("h").limit(SAMPLE_DOCS).agg(F.max("h").alias("edge"), F.count("*").alias("n")).first()
    found = smallest(hashes.where(F.col("h") <= bound))
    if found.n < min(rows, SAMPLE_DOCS):  # ids that repeat can leave fewer
        found = smallest(hashes)
    if found.edge is None:
        return b""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            known = encoder(tokenizer_file)
            for _, _, buf, at in slices(batch.column(0)):
                ids, cut = known.documents(buf, at)
                runs = []
                for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
                    if j - i > RUN_IDS:
                        i += zlib.crc32(ids[i:j].tobytes()) % (j - i - RUN_IDS + 1)
                        j = i + RUN_IDS
                    runs.append(ids[i:j].tobytes())
                yield pa.RecordBatch.from_arrays([pa.array(runs, pa.binary())], names=["ids"])

    sample = docs.where(order <= found.edge).select(F.col(text_col).cast("string").alias("text")).limit(SAMPLE_DOCS).mapInArrow(run, "ids binary")
    runs = sorted(bytes(r.ids) for r in sample.collect() if r.ids)
    size = min(DICTIONARY_BYTES, sum(map(len, runs)) // 10)
    if len(runs) < 20 or size < 1024:
        return b""
    try:
        return zstandard.train_dictionary(size, runs, level=LEVEL).as_bytes()
    except zstandard.ZstdError:
        return b""


def _codec(dictionary: bytes) -> dict:
    return {"dict_data": zstandard.ZstdCompressionDict(dictionary)} if dictionary else {}


def _borders(docs: DataFrame, doc_id: Column, n: int) -> np.ndarray:
    """Quantiles of the ids that part ``n`` files; an id that fills whole files is there more than once."""
    if n < 2:
        return np.zeros(0, np.int64)
    found = docs.agg(F.percentile_approx(doc_id, [k / n for k in range(1, n)], max(10_000, 4 * n)).alias("b")).first().b
    return np.array(sorted(found or []), np.int64)


def _files_of(edges: np.ndarray, ids: np.ndarray, scatter: np.ndarray) -> np.ndarray:
    """The file of each row; rows of an id that fills more than one are parted by a hash, in its order."""
    low, high = np.searchsorted(edges, ids, side="left"), np.searchsorted(edges, ids, side="right")
    return (low + (scatter.astype(np.float64) / 2**32 * (high - low + (high > low))).astype(np.int64)).astype(np.int32)


def write_files(docs: DataFrame, folder: str, tokenizer_file: str, end_id: int | None = None, id_col: str = "doc_id", text_col: str = "text", files: int | None = None) -> list[dict]:
    """Encodes all documents and writes them in ascending id order; the files' manifest, in that order.

    Texts are encoded where they are read; only compressed frames are shuffled, by ranges of ids whose borders come from
    the id column alone; a file gets the frames of about ``FILE_BYTES`` of text, however many there are. ``end_id`` is
    appended to each document. Equal ids stay together in the order of a hash of their text, and are parted by it where
    they fill more than a file; null ids come first, a null text is an empty one. Rows equal in id and text can't be told
    apart and share a file. A task writes its file under a fresh name and reports it when complete, so a lost executor
    leaves at most a file that no manifest names; such files are removed at the end.
    """
    spark = docs.sparkSession
    ship(spark)
    doc_id = F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID))
    rows, size = docs.agg(F.count("*"), F.sum(F.octet_length(F.col(text_col).cast("string")))).first()
    dictionary = train_dictionary(docs, tokenizer_file, rows, id_col, text_col)
    digest = hashlib.sha256(dictionary).digest()
    store, root = pafs.FileSystem.from_uri(folder)
    store.create_dir(root)
    with store.open_output_stream(f"{root}/{digest.hex()}.dict") as out:
        out.write(dictionary)
    n = files or max(1, -(-(size or 0) // FILE_BYTES))
    borders = _borders(docs, doc_id, n)
    n = len(borders) + 1
    shared = spark.sparkContext.broadcast(dictionary)

    def compress(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = encoder(tokenizer_file)
        codec = zstandard.ZstdCompressor(level=LEVEL, write_content_size=True, **_codec(shared.value))
        tail = np.array([] if end_id is None else [end_id], known.dtype).tobytes()
        for batch in batches:
            for row, end, buf, offsets in slices(batch.column(2), SLICE_BYTES):
                flat, at = known.documents(buf, offsets)
                raw, step = flat.tobytes(), flat.dtype.itemsize
                frames = [codec.compress(raw[step * i : step * j] + tail) for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
                own, scatter = batch.column(0).slice(row, end - row), batch.column(1).slice(row, end - row)
                file = _files_of(borders, own.to_numpy(), scatter.to_numpy())
                yield pa.RecordBatch.from_arrays([own, scatter, pa.array(file), pa.array(np.diff(at) + bool(tail)), pa.array(frames, pa.binary())], names=["doc_id", "scatter", "file", "n_tokens", "frame"])

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        width = encoder(tokenizer_file).dtype.itemsize
        files_at, base = pafs.FileSystem.from_uri(folder)
        index: list[list[np.ndarray]] = [[], [], []]
        name = out = file = None
        place = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            if out is None:
                file = batch.column(2)[0].as_py()
                name = f"part-{file:06d}-{uuid.uuid4().hex}.ids"
                out = files_at.open_output_stream(f"{base}/{name}")
                out.write(MAGIC + bytes([width]) + digest)
                place = len(MAGIC) + 1 + len(digest)
            frames = batch.column(4)
            at = np.frombuffer(frames.buffers()[1], np.int64 if pa.types.is_large_binary(frames.type) else np.int32)[frames.offset : frames.offset + len(frames) + 1]
            out.write(frames.buffers()[2].slice(int(at[0]), int(at[-1] - at[0])))
            place += int(at[-1] - at[0])
            for column, some, kind in zip(index, (batch.column(0).to_numpy(), np.diff(at), batch.column(3).to_numpy()), ("<i8", "<u4", "<u4"), strict=True):
                column.append(some.astype(kind))
        if out is not None:
            columns = [np.concatenate(c) for c in index]
            packed = zstandard.ZstdCompressor(level=LEVEL).compress(b"".join(c.tobytes() for c in columns))
            out.write(packed)
            out.write(struct.pack(FOOTER, place, len(packed), len(columns[0]), MAGIC + bytes([width])))
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array([file], pa.int32()), pa.array([name]), pa.array([len(columns[0])], pa.int64()), pa.array([int(columns[2].sum(dtype=np.int64))], pa.int64())], names=["file", "name", "n_docs", "n_tokens"])

    text = F.col(text_col).cast("string")
    scatter = F.xxhash64(text).bitwiseAND(F.lit((1 << 32) - 1))
    coded = docs.select(doc_id.alias("doc_id"), scatter.alias("scatter"), text.alias("text")).mapInArrow(compress, "doc_id long, scatter long, file int, n_tokens long, frame binary")
    dealt = coded.repartitionById(n, F.col("file")).sortWithinPartitions("doc_id", "scatter", "frame")
    manifest = sorted((r.asDict() for r in dealt.mapInArrow(write, "file int, name string, n_docs long, n_tokens long").collect()), key=lambda r: r["file"])
    named = {r["name"] for r in manifest} | {f"{digest.hex()}.dict"}
    for info in store.get_file_info(pafs.FileSelector(root)):
        if info.base_name not in named and info.base_name.startswith("part-"):
            store.delete_file(info.path)
    start = 0
    for r in manifest:
        r["start"] = start
        start += r["n_tokens"]
    return manifest


class Reader:
    """One file: its index in memory, any document's ids by position."""

    def __init__(self, folder: str, name: str, dictionaries: dict[str, bytes] | None = None):
        self.store, root = pafs.FileSystem.from_uri(folder)
        self.file = self.store.open_input_file(f"{root}/{name}")
        size = self.file.size()
        place, length, n, magic = struct.unpack(FOOTER, self.file.read_at(struct.calcsize(FOOTER), size - struct.calcsize(FOOTER)))
        head = self.file.read_at(len(MAGIC) + 33, 0)
        if magic != head[: len(MAGIC) + 1] or not magic.startswith(MAGIC):
            raise ValueError(f"{name} is not a complete file of this format")
        digest = head[len(MAGIC) + 1 :].hex()
        cache = {} if dictionaries is None else dictionaries
        if digest not in cache:
            with self.store.open_input_stream(f"{root}/{digest}.dict") as f:
                cache[digest] = f.read()
            if hashlib.sha256(cache[digest]).hexdigest() != digest:
                raise ValueError(f"the dictionary of {name} is damaged")
        self.codec = zstandard.ZstdDecompressor(**_codec(cache[digest]))
        self.dtype = np.dtype(f"<u{magic[-1]}")
        packed = zstandard.ZstdDecompressor().decompress(self.file.read_at(length, place))
        self.doc_ids = np.frombuffer(packed, "<i8", n)
        self.lengths = np.frombuffer(packed, "<u4", n, 8 * n).astype(np.int64)
        self.n_tokens = np.frombuffer(packed, "<u4", n, 12 * n).astype(np.int64)
        self.places = len(head) + np.cumsum(self.lengths) - self.lengths

    def __len__(self) -> int:
        return len(self.doc_ids)

    def find(self, doc_id: int) -> int:
        """Position of the first document with this id, by binary search; -1 if there is none."""
        k = int(np.searchsorted(self.doc_ids, doc_id))
        return k if k < len(self) and self.doc_ids[k] == doc_id else -1

    def ids(self, k: int) -> np.ndarray:
        return np.frombuffer(self.codec.decompress(self.file.read_at(int(self.lengths[k]), int(self.places[k]))), self.dtype)

    def runs(self, size: int = 1 << 22) -> Iterator[tuple[int, list[np.ndarray]]]:
        """All documents in order, read about ``size`` bytes at a time."""
        k = 0
        while k < len(self):
            end = max(k + 1, int(np.searchsorted(self.places, self.places[k] + size)))
            raw = self.file.read_at(int(self.lengths[k:end].sum()), int(self.places[k]))
            at = (self.places[k:end] - self.places[k]).tolist()
            yield k, [np.frombuffer(self.codec.decompress(raw[a : a + n]), self.dtype) for a, n in zip(at, self.lengths[k:end].tolist(), strict=True)]
            k = end


def read_digests(spark: SparkSession, folder: str, manifest: list[dict]) -> DataFrame:
    """``(doc_id, start, n_tokens, ids_crc32)`` of each document in the files, one task a file."""
    ship(spark)
    fields = "doc_id long, start long, n_tokens long, ids_crc32 long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dictionaries: dict[str, bytes] = {}
        for batch in batches:
            for name, start in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                file = Reader(folder, name, dictionaries)
                starts = start + np.cumsum(file.n_tokens) - file.n_tokens
                for k, found in file.runs():
                    own = file.doc_ids[k : k + len(found)]
                    columns = [pa.array(own, mask=own == NO_ID), pa.array(starts[k : k + len(found)]), pa.array(np.array([len(x) for x in found], np.int64)), pa.array(np.array([zlib.crc32(x.astype("<u4").tobytes()) for x in found], np.int64))]
                    yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "start", "n_tokens", "ids_crc32"])

    files = spark.createDataFrame([(r["name"], r["start"]) for r in manifest], "name string, start long")
    return files.repartition(max(1, len(manifest))).mapInArrow(run, fields)


def new_folder(spark: SparkSession) -> str:
    """A fresh folder for files, below the shared one, as a URI."""
    base = shared_dir(spark)
    return f"{base if '://' in base or base.startswith('file:') else f'file://{base}'}/token-files-{uuid.uuid4().hex}"


__all__ = ["Reader", "WordEncoder", "new_folder", "read_digests", "train_dictionary", "write_files"]
