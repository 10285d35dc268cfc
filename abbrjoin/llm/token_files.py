"""Token files: concatenated ids with Elias-Fano encoded document boundaries.

A data set is a folder of shard files in ascending order of document ids and a manifest. A shard file holds the ids as
little-endian integers of two or four bytes, then the documents' ids and the boundaries as Elias-Fano sequences, then a
JSON footer, its length, and a magic word. An Elias-Fano sequence of n values up to u stores the low log2(u/n) bits of
each value as they are and the high parts in unary, about 2 + log2(u/n) bits a value; every 256th one's place in the
unary part is kept, so that a value is found by reading a few bytes.

Shards are written to a temporary name and renamed, so that a repeated task gives the same file. Rows without an id come
first; rows of one id stand in the order of their texts; a null text is empty. An empty table gives a manifest without
shards.
"""

from __future__ import annotations

import json
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K
from abbrjoin.llm.tokenids import default_path, encoder

END_ID = 2
MAGIC = b"EFIDS001"
STEP = 256
#: Values whose low bits are laid out in one go; a multiple of 8, so that each part ends with a byte.
CODED_AT_ONCE = 1 << 15


class EliasFano:
    """A non-decreasing sequence of integers from 0 in near-minimal space."""

    def __init__(self, n: int, low_bits: int, low: bytes, high: bytes, samples: bytes):
        self.n, self.low_bits = n, low_bits
        self.low, self.high = np.frombuffer(low, np.uint8), np.frombuffer(high, np.uint8)
        self.samples = np.frombuffer(samples, "<u8")

    @classmethod
    def of(cls, values: np.ndarray) -> EliasFano:
        values = np.asarray(values, np.uint64)
        n = len(values)
        top = int(values[-1]) if n else 0
        low_bits = max(0, (top // n).bit_length() - 1) if n else 0
        shifts = np.arange(low_bits, dtype=np.uint64)
        low = [np.packbits(((values[i : i + CODED_AT_ONCE, None] >> shifts) & np.uint64(1)).astype(np.uint8).reshape(-1), bitorder="little").tobytes() for i in range(0, n, CODED_AT_ONCE)]
        ones = (values >> np.uint64(low_bits)).astype(np.int64) + np.arange(n)
        high = np.zeros((int(ones[-1]) + 1) if n else 0, np.uint8)
        high[ones] = 1
        return cls(n, low_bits, b"".join(low), np.packbits(high, bitorder="little").tobytes(), ones[::STEP].astype("<u8").tobytes())

    def parts(self) -> tuple[bytes, bytes, bytes]:
        return self.low.tobytes(), self.high.tobytes(), self.samples.tobytes()

    def size_bytes(self) -> int:
        return len(self.low) + len(self.high) + 8 * len(self.samples)

    def _lows(self, first: int, last: int) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(last - first, np.uint64)
        a, b = first * self.low_bits, last * self.low_bits
        bits = np.unpackbits(self.low[a // 8 : -(-b // 8)], bitorder="little")[a % 8 : a % 8 + b - a]
        return (bits.reshape(-1, self.low_bits).astype(np.uint64) << np.arange(self.low_bits, dtype=np.uint64)).sum(axis=1, dtype=np.uint64)

    def slice(self, first: int, last: int) -> np.ndarray:
        """Values first .. last - 1: the samples say where their ones are."""
        if first >= last:
            return np.zeros(0, np.int64)
        known = first // STEP
        begin = int(self.samples[known]) // 8
        stop = int(self.samples[-(-last // STEP)]) // 8 + 1 if -(-last // STEP) < len(self.samples) else len(self.high)
        ones = np.flatnonzero(np.unpackbits(self.high[begin:stop], bitorder="little")) + begin * 8
        ones = ones[ones >= int(self.samples[known])][first - known * STEP : last - known * STEP]
        return (((ones - np.arange(first, last)).astype(np.uint64) << np.uint64(self.low_bits)) | self._lows(first, last)).astype(np.int64)

    def select(self, i: int) -> int:
        return int(self.slice(i, i + 1)[0])


def filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


class ShardWriter:
    """Appends documents' ids; close() adds boundaries and footer and puts the file in its place."""

    def __init__(self, folder: str, name: str, width: int):
        self.fs, base = filesystem(folder)
        self.path, self.temporary = f"{base}/{name}", f"{base}/.{name}-{uuid.uuid4().hex}"
        self.fs.create_dir(base, recursive=True)
        self.out = self.fs.open_output_stream(self.temporary)
        self.width, self.n_ids = width, 0
        self.docs: list[np.ndarray] = []
        self.counts: list[np.ndarray] = []

    def add(self, docs: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> None:
        """docs: ids of documents in ascending order, the least integer for none."""
        self.out.write(ids.astype(f"<u{self.width}").tobytes())
        self.docs.append(docs)
        self.counts.append(counts)
        self.n_ids += len(ids)

    def close(self) -> tuple[int, int]:
        docs = np.concatenate(self.docs)
        none = int((docs == np.iinfo(np.int64).min).sum())
        real = docs[none:]
        base = int(real[0]) if len(real) else 0
        footer: dict = {"width": self.width, "n_ids": self.n_ids, "n_docs": len(docs), "without_id": none, "first_id": base, "at": self.n_ids * self.width}
        ends = np.cumsum(np.concatenate(self.counts))
        for name, values in (("doc_ids", real.astype(np.uint64) - np.uint64(base % (1 << 64))), ("ends", ends)):
            coded = EliasFano.of(values)
            footer[name] = {"n": coded.n, "low_bits": coded.low_bits, "sizes": [len(p) for p in coded.parts()]}
            for part in coded.parts():
                self.out.write(part)
        text = json.dumps(footer).encode()
        self.out.write(text + len(text).to_bytes(8, "little") + MAGIC)
        self.out.close()
        self._place()
        return len(docs), self.n_ids


    def _place(self) -> None:
        """A repeated task writes the same bytes, so a shard that is there already stays; not all filesystems move over one."""
        from pyarrow import fs

        try:
            if self.fs.get_file_info(self.path).type == fs.FileType.NotFound:
                self.fs.move(self.temporary, self.path)
                return
        except OSError:
            if self.fs.get_file_info(self.path).type == fs.FileType.NotFound:
                raise
        self.fs.delete_file(self.temporary)


class ShardReader:
    """Documents of one shard file; reads only what is asked for."""

    def __init__(self, folder: str, name: str):
        self.fs, base = filesystem(folder)
        self.file = self.fs.open_input_file(f"{base}/{name}")
        size = self.file.size()
        tail = self._read(size - 16, 16)
        if tail[8:] != MAGIC:
            raise ValueError(f"{name} is no token file")
        length = int.from_bytes(tail[:8], "little")
        self.footer = json.loads(self._read(size - 16 - length, length))
        at = self.footer["at"]
        self.coded: dict[str, EliasFano] = {}
        for part in ("doc_ids", "ends"):
            raw = []
            for n in self.footer[part]["sizes"]:
                raw.append(self._read(at, n))
                at += n
            self.coded[part] = EliasFano(self.footer[part]["n"], self.footer[part]["low_bits"], *raw)

    def _read(self, at: int, n: int) -> bytes:
        self.file.seek(at)
        return self.file.read(n)

    def __len__(self) -> int:
        return self.footer["n_docs"]

    def bounds(self, first: int, last: int) -> np.ndarray:
        """Starts of documents first .. last - 1 and the end of the last."""
        ends = self.coded["ends"].slice(max(first - 1, 0), last)
        return ends if first else np.concatenate(([0], ends))

    def doc_ids(self, first: int, last: int) -> list[int | None]:
        none = self.footer["without_id"]
        real = self.coded["doc_ids"].slice(max(first - none, 0), max(last - none, 0))
        return [None] * (last - first - len(real)) + [int(v) + self.footer["first_id"] for v in real]

    def ids(self, start: int, end: int) -> np.ndarray:
        width = self.footer["width"]
        return np.frombuffer(self._read(start * width, (end - start) * width), f"<u{width}")

    def document(self, i: int) -> np.ndarray:
        start, end = self.bounds(i, i + 1)
        return self.ids(int(start), int(end))


def write(docs: DataFrame, folder: str, path: str | None = None, end_id: int = END_ID) -> list[dict]:
    """Writes the files of docs; returns and writes the manifest: name, n_docs, n_ids and start of each shard, in order."""
    spark, path = docs.sparkSession, path or default_path()

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        tool, out, part = encoder(path), None, TaskContext.get().partitionId()
        name = f"ids-{part:06d}.bin"
        for batch in batches:
            doc = batch.column("doc_id").fill_null(int(np.iinfo(np.int64).min)).to_numpy(zero_copy_only=False)
            data, offsets = K.text_buffer(batch.column("text"))
            for a, b in K.chunks(offsets):
                ids, count = tool.encode(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
                whole = np.insert(ids, np.cumsum(count), end_id)
                out = out or ShardWriter(folder, name, np.dtype(tool.kind).itemsize)
                out.add(doc[a:b], whole, count + 1)
        if out:
            n_docs, n_ids = out.close()
            yield pa.RecordBatch.from_pydict({"name": [name], "n_docs": [n_docs], "n_ids": [n_ids]})

    ordered = K.clean_ids(docs, "doc_id", "text").repartitionByRange(K.partitions(spark), "doc_id").sortWithinPartitions("doc_id", "text")
    shards = sorted(ordered.mapInArrow(over, "name string, n_docs long, n_ids long").collect(), key=lambda r: r.name)  # one row a shard
    manifest, start = [], 0
    for r in shards:
        manifest.append({"name": r.name, "n_docs": r.n_docs, "n_ids": r.n_ids, "start": start})
        start += r.n_ids
    fs, base = filesystem(folder)
    fs.create_dir(base, recursive=True)
    with fs.open_output_stream(f"{base}/manifest.json") as f:
        f.write(json.dumps(manifest).encode())
    return manifest


def read(spark: SparkSession, folder: str, most_ids: int = 1 << 22) -> DataFrame:
    """doc_id, start, n_tokens, ids (binary, little-endian unsigned 32 bits) of every document of a data set; at most about most_ids ids are held at a time."""
    fs, base = filesystem(folder)
    manifest = json.loads(fs.open_input_file(f"{base}/manifest.json").readall())

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, base_start in zip(batch.column("name").to_pylist(), batch.column("start").to_pylist(), strict=True):
                shard = ShardReader(folder, name)
                step = max(1, int(len(shard) * most_ids / max(1, shard.footer["n_ids"])))
                for first in range(0, len(shard), step):
                    last = min(len(shard), first + step)
                    at = shard.bounds(first, last)
                    raw = shard.ids(int(at[0]), int(at[-1])).astype("<u4").tobytes()
                    cut = ((at - at[0]) * 4).astype(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(shard.doc_ids(first, last), pa.int64()), pa.array(at[:-1] + base_start), pa.array(np.diff(at)), pa.array([raw[x:y] for x, y in zip(cut[:-1], cut[1:], strict=True)], pa.binary())], names=["doc_id", "start", "n_tokens", "ids"])

    rows = spark.createDataFrame([(i, m["name"], m["start"]) for i, m in enumerate(manifest)], "shard int, name string, start long")
    return rows.repartitionById(max(1, len(manifest)), F.col("shard")).mapInArrow(over, "doc_id long, start long, n_tokens long, ids binary")


def new_folder(spark: SparkSession) -> str:
    return f"{K.shared_folder(spark).rstrip('/')}/token-ids-{uuid.uuid4().hex}"


def crc32(raw: bytes) -> int:
    return zlib.crc32(raw)
