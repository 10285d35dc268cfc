"""Numpy kernels and Spark helpers that several corpus operators share.

Texts are handled as one concatenated byte buffer with offsets, so that hashing and word splitting are whole-array
operations. Large intermediate data moves between stages in *blocks*: one row carries a binary payload with the
entries of one batch for one shard, which costs a few bytes an entry instead of a JVM row.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the polynomial hash: any odd multiplier serves.
BASE = 0x9E3779B97F4A7C15 | 1
BASE_INVERSE = pow(BASE, -1, 1 << 64)
#: Bytes hashed in one go: eight-byte arrays of this length are what a worker holds.
CHUNK_BYTES = 1 << 20
NO_ID = np.iinfo(np.int64).max
#: Bytes of an Arrow batch between the JVM and a Python worker, unless the session has set fewer.
BATCH_BYTES = 4 << 20
BATCH_SETTING = "spark.sql.execution.arrow.maxBytesPerBatch"

_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0..n of the multiplier and of its inverse, modulo 2^64."""
    if "up" not in _powers or len(_powers["up"]) <= n:
        size = max(n + 1, CHUNK_BYTES + (1 << 18))
        for name, base in (("up", BASE), ("down", BASE_INVERSE)):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            _powers[name] = np.multiply.accumulate(steps)
    return _powers["up"], _powers["down"]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser, so that high and low bits are equally good."""
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """H with H[j] - H[i] standing for data[i:j], up to a power of the multiplier."""
    out = np.empty(len(data) + 1, dtype=np.uint64)
    out[0] = 0
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * powers(len(data))[0][: len(data)], out=out[1:])
    return out


def span_hash(h: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of data[start:end], equal for equal bytes wherever they stand."""
    return mix((h[end] - h[start]) * powers(len(h))[1][start] + (end - start).astype(np.uint64))


def text_buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of an Arrow string or binary column, and len + 1 offsets; a null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if offsets is None or not len(column):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    at = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    whole = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return whole[at[0] : at[-1]], at - at[0]


def chunks(offsets: np.ndarray, most: int = CHUNK_BYTES):
    """Ranges (first, last) of rows of at most that many bytes, or of one row."""
    first = 0
    while first < len(offsets) - 1:
        last = int(np.searchsorted(offsets, offsets[first] + most, side="right")) - 1
        last = min(max(last, first + 1), len(offsets) - 1)
        yield first, last
        first = last


def ids_of(column: pa.Array) -> np.ndarray:
    """An integer id column; null becomes the greatest value."""
    return column.cast(pa.int64()).fill_null(int(NO_ID)).to_numpy(zero_copy_only=False)


def id_array(ids: np.ndarray) -> pa.Array:
    return pa.array(ids, type=pa.int64(), mask=ids == NO_ID)


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenated aranges starts[i] .. starts[i] + lengths[i] - 1."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total, dtype=np.int64) - np.repeat(ends - lengths, lengths) + np.repeat(starts, lengths)


def pack(entries: np.ndarray) -> bytes:
    """A structured array as byte planes: the constant high bytes compress away in the shuffle."""
    if not len(entries):
        return b""
    return np.ascontiguousarray(entries.view(np.uint8).reshape(len(entries), -1).T).tobytes()


def unpack(payload: bytes, dtype: np.dtype) -> np.ndarray:
    """The inverse of pack."""
    if not payload:
        return np.zeros(0, dtype)
    planes = np.frombuffer(payload, np.uint8).reshape(dtype.itemsize, -1)
    return np.ascontiguousarray(planes.T).reshape(-1).view(dtype)


def release() -> None:
    """Gives freed memory back to the system: workers are kept between tasks, and allocators keep what they had."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


#: What a worker keeps between tasks, by name, and how it is dropped.
_kept: dict[str, Callable[[], None]] = {}


def keep(name: str, drop: Callable[[], None]) -> None:
    """This worker keeps something under a name until a lean task begins that has no use for it."""
    _kept[name] = drop


def forget(but: str | None = None) -> None:
    """Drops all that the worker keeps but what has that name."""
    for name in [n for n in _kept if n != but]:
        _kept.pop(name)()


def lean(over, keeps: str | None = None):
    """A task over batches that leaves no freed memory behind, and first drops what the worker keeps for other operators. keeps: the name of what this one uses."""

    def run(batches):
        forget(keeps)
        yield from over(batches)
        release()

    return run


def by_shard(shard: np.ndarray, entries: np.ndarray):
    """(shard, entries of it in their order)."""
    order = np.argsort(shard, kind="stable")
    shard, entries = shard[order], entries[order]
    cuts = np.flatnonzero(np.diff(shard)) + 1
    for first, last in zip([0, *cuts], [*cuts, len(shard)], strict=True):
        if last > first:
            yield int(shard[first]), entries[first:last]


def blocks(shard: np.ndarray, entries: np.ndarray, **fixed: object) -> pa.RecordBatch:
    """One row for each shard with its packed entries."""
    got = list(by_shard(shard, entries))
    columns = {k: pa.array([v] * len(got), type=pa.int32()) for k, v in fixed.items()}
    return pa.RecordBatch.from_pydict({"shard": pa.array([s for s, _ in got], type=pa.int32()), **columns, "payload": pa.array([pack(e) for _, e in got], type=pa.binary())})


def gather(batches, dtype: np.dtype) -> np.ndarray:
    """All entries of the payloads that a task reads."""
    parts = [unpack(p, dtype) for b in batches for p in b.column(b.schema.get_field_index("payload")).to_pylist() if p]
    return np.concatenate(parts) if parts else np.zeros(0, dtype)


def starts_of(sorted_values: np.ndarray) -> np.ndarray:
    """Where each run of equal values begins."""
    if not len(sorted_values):
        return np.zeros(0, np.int64)
    return np.flatnonzero(np.concatenate(([True], sorted_values[1:] != sorted_values[:-1])))


def runs(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and lengths of the runs of true values."""
    edge = np.diff(np.concatenate(([0], flags.view(np.int8) if flags.dtype == bool else flags, [0])))
    start = np.flatnonzero(edge == 1)
    return start, np.flatnonzero(edge == -1) - start


def bound_batches(spark: SparkSession) -> None:
    """Bounds the memory of Python workers by bytes: rows of texts differ too much for a bound by rows. A runtime setting of the session, which stays."""
    now = spark.conf.get(BATCH_SETTING, None)
    if now is None or not now.isdigit() or int(now) > BATCH_BYTES:
        spark.conf.set(BATCH_SETTING, str(BATCH_BYTES))


def partitions(spark: SparkSession) -> int:
    """Shuffle partitions of the session: the number of shards of a block exchange."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def to_shards(df: DataFrame, count: int) -> DataFrame:
    """Rows of shard s in partition s: one shard a task."""
    return df.repartitionById(count, F.col("shard"))


def _own_folder(spark: SparkSession) -> str:
    """Where no checkpoint folder is named: beside the session's tables, or in a local session a temporary one."""
    if spark.sparkContext.master.split("[")[0] == "local":
        import tempfile

        return tempfile.mkdtemp(prefix="abbrjoin-")
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/abbrjoin-checkpoints"


def _checkpoint_folder(spark: SparkSession) -> str:
    """The folder set for checkpoints, after setting the one that the session names if none is."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or _own_folder(spark))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """A checkpoint in the shared folder that the session names, or in the one set for it before; a folder of our own only where neither is set."""
    _checkpoint_folder(df.sparkSession)
    return df.checkpoint()


def shared_folder(spark: SparkSession) -> str:
    """The URI of the folder that driver and executors share, with the scheme of the cluster's filesystem where it names none."""
    where = spark.conf.get("spark.checkpoint.dir", None) or _checkpoint_folder(spark)
    if ":/" not in where:
        path = spark._jvm.org.apache.hadoop.fs.Path(where)
        where = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(path).toString()
    return "file:///" + where[len("file:/") :].lstrip("/") if where.startswith("file:/") else where


def clean_ids(docs: DataFrame, *columns: str) -> DataFrame:
    """Only the columns an operator needs, whatever else the table carries; ids as long, texts as string."""
    bound_batches(docs.sparkSession)
    kinds = {"doc_id": "long", "item_id": "long"}
    return docs.select(*[F.col(f"`{c}`").cast(kinds.get(c, "string")).alias(c) for c in columns])


def crc32_rows(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    view = memoryview(data)
    return np.fromiter((zlib.crc32(view[a:b]) for a, b in zip(offsets[:-1], offsets[1:], strict=True)), dtype=np.uint32, count=len(offsets) - 1)


#: Bytes that split words, lower-casing included: fixed tables of two word definitions.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
WHITE = np.zeros(256, bool)
WHITE[[0x20, 9, 10, 11, 12, 13]] = True


def words(data: np.ndarray, offsets: np.ndarray, splits: np.ndarray = WHITE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words of all rows, and for each row the number of words before it (rows + 1 values)."""
    n = len(data)
    inside = np.zeros(n + 1, dtype=bool)
    inside[:n] = ~splits[data]
    first = inside[:n].copy()
    first[1:] &= ~inside[: n - 1]
    begins = offsets[:-1][offsets[:-1] < offsets[1:]]
    first[begins] = inside[begins]
    last = inside[:n].copy()
    last[:-1] &= ~inside[1:n]
    stops = offsets[1:][offsets[:-1] < offsets[1:]] - 1
    last[stops] = inside[stops]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(start, offsets)
