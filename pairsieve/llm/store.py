"""Shared scratch space, written intermediate tables and packed NumPy payloads.

Lineage is cut by writing Parquet under the folder named by ``spark.checkpoint.dir``, which driver and
executors share, so a lost executor costs at most the tasks that it was running.
"""

from __future__ import annotations

import collections
import os
import tempfile
import urllib.parse
import uuid

import numpy as np
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.scratch import folder, made

def new_path(spark: SparkSession, tag: str) -> str:
    """A new path in the shared folder, swept at the process's end if nothing deletes it before."""
    path = f"{folder(spark)}/{tag}-{uuid.uuid4().hex}"
    made(path)
    return path


#: Bytes of a row group that a task holds while it writes.
ROW_GROUP = 32 << 20


def written(df: DataFrame, tag: str) -> DataFrame:
    """df, computed once and read back from a table in the shared folder."""
    spark = df.sparkSession
    path = new_path(spark, tag)
    df.write.options(**{"compression": "zstd", "parquet.block.size": ROW_GROUP}).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def forget(df: DataFrame) -> None:
    """Delete a table made by written() that no later plan reads."""
    delete(df.sparkSession, df._scratch)


def delete(spark: SparkSession, uri: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(uri)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def remove(spark: SparkSession, pattern: str) -> None:
    """Delete the files that a pattern names."""
    path = spark._jvm.org.apache.hadoop.fs.Path(pattern)
    store = path.getFileSystem(spark._jsc.hadoopConfiguration())
    for found in store.globStatus(path) or []:
        store.delete(found.getPath(), False)


#: Rows that Arrow hands a Python worker at once where rows hold whole texts.
TEXT_ROWS = 1000


def text_batches(df: DataFrame) -> DataFrame:
    """df, with the session's Arrow batches bounded to TEXT_ROWS rows (a runtime setting; a smaller one stays).

    Batches of Spark's default 10,000 texts cost executors and their workers hundreds of megabytes.
    """
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(df.sparkSession.conf.get(key)) <= TEXT_ROWS:
        df.sparkSession.conf.set(key, str(TEXT_ROWS))
    return df


#: Rows of a few numbers that are sent to every executor at most.
BROADCAST_ROWS = 1_000_000


def bounded(df: DataFrame) -> DataFrame:
    """A table of numbers marked to be broadcast where it has at most BROADCAST_ROWS rows, counted here; else as it is."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def scan_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of the input's size, a plan figure; where it has none (rows from an RDD) the strings are measured."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    if size < 1 << 60:
        return size
    strings = [c for c, t in df.dtypes if t == "string"]
    got = df.agg(F.count("*") * 16, *[F.sum(F.octet_length(c)) for c in strings]).first()
    return sum(x or 0 for x in got)


def sampled(df: DataFrame, key: str, rows: int) -> DataFrame:
    """About ``rows`` rows of df by hash of a key, 2 * rows at most. Every task sends only its share of them, however
    many tasks there are, which a top-k by hash would not do."""
    n = df.count()
    return df.where(F.pmod(F.xxhash64(key), F.lit(max(1, n))) < rows).limit(2 * rows)


def buckets(df: DataFrame, bytes_each: int, least: int = 8, most: int = 200_000) -> int:
    """How many buckets keep each at about bytes_each of the input."""
    return int(min(most, max(least, -(-scan_bytes(df) // bytes_each))))


_FAST = zstandard.ZstdCompressor(level=1)
_BACK = zstandard.ZstdDecompressor()


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of one length as one compressed payload. 8-byte columns are byte-transposed first, which helps zstd."""
    raw = []
    for a in arrays:
        a = np.ascontiguousarray(a)
        raw.append(a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T.tobytes())
    return len(arrays[0]).to_bytes(8, "little") + _FAST.compress(b"".join(raw))


def unpack(payload: bytes, *dtypes) -> list[np.ndarray]:
    n = int.from_bytes(payload[:8], "little")
    raw = np.frombuffer(_BACK.decompress(payload[8:]), np.uint8)
    out, at = [], 0
    for d in map(np.dtype, dtypes):
        part = raw[at : at + n * d.itemsize].reshape(d.itemsize, n).T
        out.append(np.ascontiguousarray(part).view(d).reshape(n))
        at += n * d.itemsize
    return out


def _filesystem(uri: str):
    """(pyarrow filesystem, path) of a shared folder: a mounted one, or any store that pyarrow knows."""
    from pyarrow import fs

    parts = urllib.parse.urlparse(uri)
    if parts.scheme in ("", "file"):
        return fs.LocalFileSystem(), urllib.parse.unquote(parts.path)
    return fs.FileSystem.from_uri(uri)


def put(uri: str, data) -> None:
    """Write a file so that readers see all of it or nothing; a repeated task overwrites the same bytes."""
    store, path = _filesystem(uri)
    store.create_dir(os.path.dirname(path), recursive=True)
    draft = f"{path}.{uuid.uuid4().hex}.tmp"
    with store.open_output_stream(draft, compression=None) as f:
        for piece in data if not isinstance(data, (bytes, memoryview)) else [data]:
            f.write(piece)
    store.move(draft, path)


def get_bytes(uri: str) -> bytes | None:
    """A whole file, or None where there is none."""
    from pyarrow import fs

    store, path = _filesystem(uri)
    if store.get_file_info(path).type == fs.FileType.NotFound:
        return None
    with store.open_input_stream(path, compression=None) as f:
        return f.read()


def get_stream(uri: str):
    store, path = _filesystem(uri)
    return store.open_input_stream(path, compression=None)


def put_arrays(uri: str, arrays: list[np.ndarray]) -> None:
    """Arrays in one file: a header with their lengths in bytes, then each from a multiple of eight bytes on."""
    head = np.array([len(arrays), *(a.nbytes for a in arrays)], np.int64)
    parts = [head.tobytes()]
    for a in arrays:
        parts += [np.ascontiguousarray(a).tobytes(), bytes(-a.nbytes % 8)]
    put(uri, parts)


_MAPPED: collections.OrderedDict[str, np.ndarray] = collections.OrderedDict()
#: Files that a worker keeps mapped at a time.
MOST_MAPPED = 4096


def mapped(uri: str, dtypes: tuple) -> list[np.ndarray]:
    """The arrays of a file by put_arrays, as read-only views of one memory map; one that no task had reason to write is empty.

    A mounted folder is mapped in place; from another store the file is first copied to the worker's own
    temporary folder, unlinked at once, and mapped there.
    """
    if uri not in _MAPPED:
        store, path = _filesystem(uri)
        from pyarrow import fs

        if store.get_file_info(path).type == fs.FileType.NotFound:
            return [np.zeros(0, t) for t in dtypes]
        if type(store).__name__ != "LocalFileSystem":
            with tempfile.NamedTemporaryFile() as f, store.open_input_stream(path, compression=None) as src:
                while piece := src.read(1 << 24):
                    f.write(piece)
                f.flush()
                _MAPPED[uri] = np.memmap(f.name, np.uint8, "r")
        else:
            _MAPPED[uri] = np.memmap(path, np.uint8, "r")
        while len(_MAPPED) > MOST_MAPPED:
            _MAPPED.popitem(last=False)
    raw = _MAPPED[uri]
    _MAPPED.move_to_end(uri)
    sizes, at, out = raw[8 : 8 + 8 * len(dtypes)].view(np.int64), 8 + 8 * len(dtypes), []
    for size, t in zip(sizes.tolist(), dtypes, strict=True):
        out.append(np.asarray(raw[at : at + size]).view(t))
        at += size + -size % 8
    return out
