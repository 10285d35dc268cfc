"""Packing of documents into training sequences by best-two-fit.

A document is its token ids and an end id. One longer than a sequence is cut into whole sequences behind a first, shorter
piece. Bins are filled greedily, largest piece first and then the largest that still fits; a bin with a gap then gives up
its smallest piece where two unpacked pieces together fill the place better.

Packing works on lengths by size class within shards of about ``bins_a_shard`` sequences, of which each leaves about one
sequence part filled. Lengths are cut from the lineage first, so texts are encoded once. Defined results: a null text is
empty and makes a piece of the end id alone; each row of documents is packed by itself, rows of one id included; an empty
table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K
from abbrjoin.llm.tokenids import KEPT, default_path, encoder

CAPACITY, END_ID = 2048, 0
BINS_A_SHARD = 4000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def piece_lengths(n: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the pieces of a document of n ids."""
    first = n % capacity
    return ([first] if first else []) + [capacity] * (n // capacity)


def pieces(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece."""
    path = path or default_path()

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = encoder(path)
        for batch in batches:
            doc = batch.column("doc_id").to_pylist()
            out: list[tuple] = []
            data, offsets = K.text_buffer(batch.column("text"))
            for a, b in K.chunks(offsets):
                ids, count = tool.encode(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
                stop = np.cumsum(count)
                for row, n, e in zip(doc[a:b], count, stop, strict=True):
                    own = np.append(ids[e - n : e], end_id).astype("<u4")
                    at = 0
                    for k, length in enumerate(piece_lengths(int(n) + 1, capacity)):
                        out.append((row, k, at, length, zlib.crc32(own[at : at + length].tobytes())))
                        at += length
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return K.clean_ids(docs, "doc_id", "text").mapInArrow(K.lean(over, KEPT), PIECES)


def best_two_fit(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset in it) of every piece."""
    order = np.argsort(-lengths, kind="stable")
    left = np.bincount(lengths, minlength=capacity + 1)
    by_size = {int(s): list(order[x]) for s, x in _classes(lengths[order])}
    bins: list[list[int]] = []
    sizes = np.flatnonzero(left)  # ascending; sizes that have run out are dropped now and then

    def largest(most: int) -> int:
        """The largest size on hand of at most that; 0: none."""
        at = int(np.searchsorted(sizes, most, side="right")) - 1
        while at >= 0 and not left[sizes[at]]:
            at -= 1
        return int(sizes[at]) if at >= 0 else 0

    stale = 0
    while True:
        size = largest(capacity)
        if not size:
            break
        held, gap = [], capacity
        while size:
            held.append(size)
            left[size] -= 1
            stale += not left[size]
            gap -= size
            size = largest(gap) if gap else 0
        if gap and len(held) > 1:
            room = gap + held[-1]
            left[held[-1]] += 1
            a = sizes[(sizes < room) & (left[sizes] > 0)]
            if len(a):
                # For each first piece the largest second one that fits beside it.
                at = np.searchsorted(a, room - a, side="right") - 1
                at -= (at >= 0) & (a[np.maximum(at, 0)] == a) & (left[a] < 2)
                total = np.where(at >= 0, a + a[np.maximum(at, 0)], 0)
                best = int(np.argmax(total))
            if len(a) and total[best] > held[-1]:
                first, second = int(a[best]), int(a[at[best]])
                held[-1:] = [first, second]
                left[first] -= 1
                left[second] -= 1
            else:
                left[held[-1]] -= 1
        bins.append(held)
        if stale > 64:
            sizes, stale = np.flatnonzero(left), 0
    bin_of, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    for k, held in enumerate(bins):
        at = 0
        for size in held:
            i = by_size[size].pop()
            bin_of[i], offset[i] = k, at
            at += size
    return bin_of, offset


def _classes(sorted_lengths: np.ndarray):
    new = K.starts_of(sorted_lengths)
    for a, b in zip(new, [*new[1:], len(sorted_lengths)], strict=True):
        yield sorted_lengths[a], slice(a, b)


def pack(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID, bins_a_shard: int = BINS_A_SHARD) -> DataFrame:
    """The pieces with sequence_id and offset."""
    cut = K.cut(pieces(docs, path, capacity, end_id))
    total = cut.agg(F.sum("length").alias("n")).first().n or 0
    shards = max(1, round(total / (capacity * bins_a_shard)))

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Packs one shard after the other: rows come ordered by shard."""
        held: list[pa.RecordBatch] = []

        def packed() -> Iterator[pa.RecordBatch]:
            whole = pa.Table.from_batches(held)
            held.clear()
            shard = whole.column("shard")[0].as_py()
            bin_of, offset = best_two_fit(whole.column("length").to_numpy(), capacity)
            whole = whole.drop_columns(["shard"]).append_column("sequence_id", pa.array((np.int64(shard) << 32) + bin_of)).append_column("offset", pa.array(offset))
            yield from whole.to_batches(max_chunksize=50_000)

        for batch in batches:
            shard = batch.column("shard").to_numpy()
            cuts = [*K.starts_of(shard), len(shard)]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if held and held[0].column("shard")[0].as_py() != shard[a]:
                    yield from packed()
                held.append(batch.slice(a, b - a))
        if held:
            yield from packed()

    dealt = cut.withColumn("shard", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(shards)).cast("int"))
    parts = min(shards, K.partitions(docs.sparkSession))
    return dealt.withColumn("part", F.pmod("shard", F.lit(parts)).cast("int")).repartitionById(parts, F.col("part")).drop("part").sortWithinPartitions("shard").mapInArrow(K.lean(over, KEPT), f"{PIECES}, sequence_id long, offset long")


def sequences(docs: DataFrame, packed: DataFrame, path: str | None = None, end_id: int = END_ID) -> DataFrame:
    """sequence_id and ids (array of int) of every sequence: the packed pieces' ids in their order. Needs unique ids of documents."""
    path = path or default_path()

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = encoder(path)
        for batch in batches:
            ids, count = tool.encode(*K.text_buffer(batch.column("text")))
            cut = np.cumsum(count)
            rows = [np.append(ids[e - n : e], end_id).astype(np.int32) for n, e in zip(count, cut, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(rows, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    ids = K.clean_ids(docs, "doc_id", "text").mapInArrow(K.lean(over, KEPT), "doc_id long, ids array<int>")
    placed = packed.select("doc_id", "start", "length", "sequence_id", "offset").join(ids, "doc_id")
    part = F.struct("offset", F.slice("ids", F.col("start").cast("int") + 1, F.col("length").cast("int")).alias("ids"))
    return placed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(part)).alias("parts")).select("sequence_id", F.flatten("parts.ids").alias("ids"))
