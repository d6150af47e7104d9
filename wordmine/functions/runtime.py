"""What every operator needs from the running session: code on the workers, a shared folder, cut lineage."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
from pyspark import SparkContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PACKAGE = Path(__file__).resolve().parent.parent

#: A set of keys is broadcast up to so many rows (about 100 bytes each once hashed).
BROADCAST_ROWS = 1_000_000

#: Bytes of text that an Arrow stage works on at once.
GATHER_BYTES = 1 << 20

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Makes this package importable in Python workers, wherever the driver was started from.

    The zip is served by the driver itself (``addPyFile``), so no folder has to be shared for it.
    """
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    target = Path(tempfile.mkdtemp()) / f"{PACKAGE.name}.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(PACKAGE.rglob("*")):
            if p.is_file() and p.suffix != ".pyc":
                z.write(p, p.relative_to(PACKAGE.parent))
    sc.addPyFile(str(target))
    _shipped.add(sc.applicationId)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Only a local master, where driver and executors are one process, may fall back to a temporary folder.
    """
    sc: SparkContext = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not named:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        named = f"file://{tempfile.mkdtemp(prefix='wordmine-')}"
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(named)
    return named.rstrip("/")


def cut(frame: DataFrame) -> DataFrame:
    """Runs ``frame`` once and keeps its rows in the shared folder; later reads survive lost executors."""
    shared_dir(frame.sparkSession)
    return frame.checkpoint(eager=True)


def written(frame: DataFrame, name: str, compression: str = "snappy") -> DataFrame:
    """Writes ``frame`` as Parquet in the shared folder and reads it back: plans that go on from it know its true size."""
    path = f"{shared_dir(frame.sparkSession)}/{name}-{uuid.uuid4().hex}"
    frame.write.parquet(path, compression=compression)
    back = frame.sparkSession.read.schema(frame.schema).parquet(path)
    back._written = path
    return back


def discard(frame: DataFrame) -> None:
    """Deletes what ``written`` wrote for ``frame``, once nothing reads it any more."""
    path = getattr(frame, "_written", None)
    if path is not None:
        sc = frame.sparkSession.sparkContext
        place = sc._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(sc._jsc.hadoopConfiguration()).delete(place, True)


def small(frame: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """``frame`` marked for broadcast if a count says that it has at most ``rows`` rows, else as it is (then a join shuffles)."""
    return F.broadcast(frame) if frame.limit(rows + 1).count() <= rows else frame


def gathered(batches: Iterator[pa.RecordBatch], column: int, size: int = GATHER_BYTES) -> Iterator[pa.RecordBatch]:
    """``batches`` put together until ``column`` has ``size`` bytes, so that numpy works on long arrays whatever a batch's rows."""
    held, n = [], 0
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            n += batch.column(column).nbytes
        if n >= size:
            yield from pa.Table.from_batches(held).combine_chunks().to_batches()
            held, n = [], 0
    if held:
        yield from pa.Table.from_batches(held).combine_chunks().to_batches()
