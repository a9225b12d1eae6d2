"""Shared pieces of the training-data operators: Arrow text buffers, scratch tables."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession

from hopreach.shipping import ship

#: Text bytes that one numpy pass works on; a longer single text is one pass of its own.
PASS_BYTES = 1 << 20

#: Bytes that ASCII white space is made of (space, tab to carriage return).
ASCII_SPACE = np.zeros(256, bool)
ASCII_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True

_scratch: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one is set only where the session names none."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._conf.get("spark.checkpoint.dir")
    if not folder:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        if known.isDefined():
            return known.get()
        folder = tempfile.mkdtemp(prefix="hopreach-")
        spark.sparkContext.setCheckpointDir(folder)
        return spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return folder


def materialize(df: DataFrame) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage ends here,
    and a lost executor costs a read, not a recomputation."""
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _scratch.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def column(df: DataFrame, name: str) -> Column:
    """A column by its plain name, whatever signs that holds."""
    return df["`" + name.replace("`", "``") + "`"]


def release(df: DataFrame) -> None:
    """Delete the files of a materialized table that no later plan reads."""
    path = getattr(df, "_scratch_path", None)
    if path in _scratch:
        _scratch.remove(path)
        _delete(df.sparkSession, path)


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _release_all() -> None:
    spark = SparkSession.getActiveSession()
    if spark is None or spark.sparkContext._jsc is None:
        return
    while _scratch:
        try:
            _delete(spark, _scratch.pop())
        except Exception:  # the JVM may be gone at exit
            return


def passes(batch: pa.RecordBatch, column: str = "text", limit: int = PASS_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of about ``limit`` text bytes each."""
    sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0), np.int64)
    first, total = 0, 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield batch.slice(first, i - first)
            first, total = i, 0
        total += n
    if first < batch.num_rows:
        yield batch.slice(first)


def map_arrow(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]], schema: str, column: str = "text") -> DataFrame:
    """``mapInArrow`` over bounded runs of rows; ``make`` is called once in each task."""

    def work(batches):
        step = make()
        for batch in batches:
            for run in passes(batch, column):
                yield step(run)

    return in_arrow(df, work, schema)


def in_arrow(df: DataFrame, work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """``mapInArrow`` with this package at hand on the executors."""
    ship(df.sparkSession)
    return df.mapInArrow(work, schema)


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts (null: empty) end to end, and the offset of each text (n + 1)."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    kind = np.int64 if wide else np.int32
    if offsets is None or len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    ends = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, ends - ends[0]


class Words:
    """Words of a run of texts, found on bytes: maximal runs of bytes that ``keep`` marks.

    ``starts``/``ends`` are byte positions in ``data``; ``first[d]`` is the number of the
    first word of text ``d`` (n + 1 entries).
    """

    def __init__(self, data: np.ndarray, offsets: np.ndarray, keep: np.ndarray):
        self.data, self.offsets = data, offsets
        self.kept = kept = keep[data]
        opens, closes = kept.copy(), kept.copy()
        opens[1:] &= ~kept[:-1]
        closes[:-1] &= ~kept[1:]
        inner = offsets[1:-1]
        inner = inner[(inner > 0) & (inner < len(data))]
        opens[inner] |= kept[inner]
        closes[inner - 1] |= kept[inner - 1]
        self.starts = np.flatnonzero(opens)
        self.ends = np.flatnonzero(closes) + 1
        self.first = np.searchsorted(self.starts, offsets)

    def __len__(self) -> int:
        return len(self.starts)

    def array(self) -> pa.Array:
        """The words as an Arrow binary array."""
        ends = np.zeros(len(self) + 1, np.int32)
        np.cumsum(self.ends - self.starts, out=ends[1:])
        return pa.Array.from_buffers(pa.binary(), len(self), [None, pa.py_buffer(ends), pa.py_buffer(np.ascontiguousarray(self.data[self.kept]))])

    def encoded(self) -> tuple[np.ndarray, pa.Array]:
        """A number for each word, and the distinct words by number."""
        coded = self.array().dictionary_encode()
        return coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), coded.dictionary


def per_text(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum ``values`` between neighbouring ``bounds`` (empty stretches give 0)."""
    running = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=running[1:])
    return running[bounds[1:]] - running[bounds[:-1]]
