"""Helpers shared by the text operators: vectorised word hashing and bounded Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WORD_GAP = r"[\x20\x09-\x0D]+"
SLICE_BYTES = 4 << 20

_GAP = np.zeros(256, bool)
_GAP[[0x20, *range(0x09, 0x0E)]] = True
_rng = np.random.Generator(np.random.PCG64(20240607))
_BYTE = _rng.integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BYTE_LOWER = _BYTE.copy()
_BYTE_LOWER[65:91] = _BYTE[97:123]
_BASE = np.uint64(0x9E3779B97F4A7C15)
_POWERS = np.cumprod(np.concatenate([[np.uint64(1)], np.full(4095, _BASE)]), dtype=np.uint64)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over all 64 output bits."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(n: int) -> np.ndarray:
    global _POWERS
    if n > len(_POWERS):
        _POWERS = np.cumprod(np.concatenate([[np.uint64(1)], np.full(max(n, 2 * len(_POWERS)) - 1, _BASE)]), dtype=np.uint64)
    return _POWERS


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all rows and the n+1 byte offsets of the rows; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()).fill_null(b"")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, offsets - offsets[0]


class Words:
    """The words of a column of texts: byte spans, 64-bit hashes and the first word of each row."""

    def __init__(self, column: pa.Array, lower: bool = False):
        self.raw, self.offsets = raw, offsets = text_bytes(column)
        n = len(raw)
        gap = _GAP[raw]
        cut = np.ones(n + 1, bool)
        cut[1:n] = gap[: n - 1]
        cut[offsets] = True
        self.starts = np.flatnonzero(~gap & cut[:n])
        ends = np.flatnonzero(~gap & np.concatenate([gap[1:] | cut[1:n] & ~gap[: n - 1], [True]])) + 1 if n else self.starts
        self.ends = ends
        self.first = np.searchsorted(self.starts, offsets)
        if len(self.starts):
            lead = self.starts[0]
            spans = np.diff(np.append(self.starts, n))
            place = np.arange(lead, n) - np.repeat(self.starts, spans)
            body = gap[lead:]
            place[body] = 0
            value = (_BYTE_LOWER if lower else _BYTE)[raw[lead:]] * powers(int(place.max()) + 1)[place]
            value[body] = 0
            self.hash = mix64(np.add.reduceat(value, self.starts - lead))
        else:
            self.hash = np.zeros(0, np.uint64)
        self.rows = len(offsets) - 1

    def row_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.rows), np.diff(self.first))


def word_key(word: str) -> int:
    """The 64-bit key that a lower-cased word has in the vectorised passes."""
    raw = np.frombuffer(word.encode(), np.uint8)
    return int(mix64(np.array([(_BYTE_LOWER[raw] * powers(len(raw))[: len(raw)]).sum(dtype=np.uint64)]))[0])


_MARK = np.zeros(256, bool)
_MARK[list(b"!\"'(),.:;?*-")] = True


def trimmed_spans(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Word spans without punctuation, up to three characters of it at either end."""
    a, b, raw = words.starts.copy(), words.ends.copy(), words.raw
    for _ in range(3):
        b -= (b - a > 1) & _MARK[raw[b - 1]]
        a += (b - a > 1) & _MARK[raw[a]]
    return a, b


def span_keys(raw: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Keys of the byte spans, lower-cased."""
    if not len(a):
        return np.zeros(0, np.uint64)
    size = b - a
    first = np.cumsum(size) - size
    place = np.arange(size.sum()) - np.repeat(first, size)
    value = _BYTE_LOWER[raw[np.repeat(a, size) + place]] * powers(int(size.max()))[place]
    return mix64(np.add.reduceat(value, first))


def windows_hash(hashes: np.ndarray, width: int) -> np.ndarray:
    """Order-sensitive hash of every run of `width` consecutive word hashes, across row borders too."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(width):
        out = out * np.uint64(0xD6E8FEB86659FD93) + hashes[k : k + n]
    return mix64(out)


def byte_slices(batch: pa.RecordBatch, text: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows of about `limit` text bytes each, so that temporary arrays stay small."""
    sizes = np.diff(text_bytes(batch.column(text))[1])
    part = np.cumsum(sizes) // limit
    edges = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
    for a, b in zip(edges, edges[1:], strict=False):
        if b > a:
            yield batch.slice(a, b - a)


def small_batches(spark: SparkSession, rows: int = 2000) -> None:
    """Bound the rows of an Arrow batch: texts can be long."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(32 << 20))


def fresh_prefix(df: DataFrame, want: str = "_x") -> str:
    """A column prefix that no column of df has."""
    low = [c.lower() for c in df.columns]
    while any(c.startswith(want) for c in low):
        want += "x"
    return want


def id_remainder(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id written as text, modulo `modulus`; 0 for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus, F.lit(0)).cast("int")


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a session on one machine may do without."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        import tempfile

        folder = tempfile.mkdtemp(prefix="shared")
        spark.conf.set("spark.checkpoint.dir", folder)
    return folder.rstrip("/")


def checkpoint(df: DataFrame, eager: bool = True) -> DataFrame:
    """Cut the lineage with a copy in the shared checkpoint folder."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_root(df.sparkSession))
    return df.checkpoint(eager)


def shared_folder(spark: SparkSession) -> str:
    """A folder to make, below one in spark.checkpoint.dir that goes when the application ends."""
    import uuid

    above = f"{shared_root(spark)}/runs-{spark.sparkContext.applicationId}"
    path = spark._jvm.org.apache.hadoop.fs.Path(above)
    system = path.getFileSystem(spark._jsc.hadoopConfiguration())
    system.mkdirs(path)  # only what exists can be marked
    system.deleteOnExit(path)
    return f"{above}/run-{uuid.uuid4().hex}"
