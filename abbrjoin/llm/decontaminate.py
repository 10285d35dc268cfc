"""Benchmark decontamination: one automaton over the normalised windows of test items, one pass over every text.

Words are runs of digits, ASCII letters (lower-cased) and all characters beyond ASCII. A window is ``width``
consecutive words of an item; an item of fewer words, but not none, is one window. Each text is normalised to words with
single spaces around them and scanned once; matches map back to words and to code points of the original text. A
document is contaminated where the words inside matches are ``share`` of all or more.

The windows are broadcast in groups of at most ``group_bytes``; a larger benchmark makes several passes, chained so that
each adds to the matches of the one before. Defined results: a null text or one without words has no hits and is clean;
a null item has no window; repeated items count once by id; each row of documents gives one row.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K

WIDTH, SHARE = 13, 20
GROUP_BYTES = 32 << 20

#: ASCII bytes that are no part of a word: 00-2F, 3A-40, 5B-60, 7B-7F (upper case counts as lower case).
SPLITS = np.zeros(256, bool)
for _a, _b in ((0x00, 0x2F), (0x3A, 0x40), (0x5B, 0x60), (0x7B, 0x7F)):
    SPLITS[_a : _b + 1] = True
NORMAL = bytes(32 if SPLITS[b] else int(K.LOWER[b]) for b in range(256))


def normalised(text: bytes) -> list[bytes]:
    return text.translate(NORMAL).split()


def windows_of(items: list[tuple[str, str | None]], width: int = WIDTH) -> dict[str, tuple[int, list[str]]]:
    """Each window, as one string, with its number of words and the items that have it."""
    out: dict[str, tuple[int, set[str]]] = {}
    for item, text in items:
        words = normalised((text or "").encode())
        for i in range(max(1, len(words) - width + 1) if words else 0):
            part = words[i : i + width]
            key = (b" " + b" ".join(part) + b" ").decode("latin-1")
            out.setdefault(key, (len(part), set()))[1].add(item)
    return {k: (n, sorted(ids)) for k, (n, ids) in out.items()}


@lru_cache(maxsize=2)
def _automaton(digest: str, holder: _Group):
    import ahocorasick

    machine = ahocorasick.Automaton()
    for key, value in holder.windows.value.items():
        machine.add_word(key, value)
    machine.make_automaton()
    return machine


class _Group:
    """A broadcast group of windows; equal by digest, so that a worker builds its automaton once."""

    def __init__(self, windows, digest: str):
        self.windows, self.digest = windows, digest

    def __hash__(self) -> int:
        return hash(self.digest)

    def __eq__(self, other: object) -> bool:
        return isinstance(other, _Group) and other.digest == self.digest

    def machine(self):
        return _automaton(self.digest, self)


def scan(machine, text: bytes) -> tuple[int, np.ndarray | None, set[str]]:
    """Number of words, which words are inside a window (None: none), items with a window in the text."""
    words = normalised(text)
    if not words:
        return 0, None, set()
    if not len(machine):  # no item has a word
        return len(words), None, set()
    line = b" " + b" ".join(words) + b" "
    ends, sizes, items = [], [], set()
    for end, (size, ids) in machine.iter(line.decode("latin-1")):
        ends.append(end)
        sizes.append(size)
        items.update(ids)
    if not ends:
        return len(words), None, items
    last = np.searchsorted(np.flatnonzero(np.frombuffer(line, np.uint8) == 32), np.array(ends))
    edge = np.zeros(len(words) + 1, np.int64)
    np.add.at(edge, last - np.array(sizes), 1)
    np.add.at(edge, last, -1)
    return len(words), np.cumsum(edge[:-1]) > 0, items


def _pass(group: _Group):
    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = None
        for batch in batches:
            machine = machine or group.machine()
            data, offsets = K.text_buffer(batch.column("text"))
            data = data.tobytes()
            hits, items, counts = [], [], []
            for old_hits, old_items, a, b in zip(batch.column("hits").to_pylist(), batch.column("items").to_pylist(), offsets[:-1], offsets[1:], strict=True):
                n, hit, found = scan(machine, data[a:b])
                counts.append(n)
                if old_hits:
                    old = np.unpackbits(np.frombuffer(old_hits, np.uint8), count=n).astype(bool)
                    hit = old if hit is None else hit | old
                hits.append(b"" if hit is None else np.packbits(hit).tobytes())
                items.append(sorted(found | set(old_items or ())))
            put = {"hits": pa.array(hits, pa.binary()), "items": pa.array(items, pa.list_(pa.string())), "n_words": pa.array(counts, pa.int64())}
            yield pa.RecordBatch.from_arrays([put.get(c, batch.column(i)) for i, c in enumerate(batch.schema.names)], names=batch.schema.names)

    return over


def _spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Matches as words and as code points of the original text, and the text no longer."""
    for batch in batches:
        data, offsets = K.text_buffer(batch.column("text"))
        counts, spans = [], []
        for hits, n, a, b in zip(batch.column("hits").to_pylist(), batch.column("n_words").to_pylist(), offsets[:-1], offsets[1:], strict=True):
            if not hits:
                counts.append(0)
                spans.append([])
                continue
            hit = np.unpackbits(np.frombuffer(hits, np.uint8), count=n).astype(bool)
            own = data[a:b]
            start, end, _ = K.words(own, np.array([0, len(own)]), SPLITS)
            point = np.concatenate(([0], np.cumsum((own & 0xC0) != 0x80)))
            first, length = K.runs(hit)
            counts.append(int(hit.sum()))
            spans.append([{"start": int(point[start[x]]), "end": int(point[end[x + m - 1]])} for x, m in zip(first, length, strict=True)])
        kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        put = {"n_hit": pa.array(counts, pa.int64()), "spans": pa.array(spans, kind)}
        names = [c for c in batch.schema.names if c not in ("text", "hits")] + list(put)
        yield pa.RecordBatch.from_arrays([put[c] if c in put else batch.column(batch.schema.get_field_index(c)) for c in names], names=names)


def decontaminate(docs: DataFrame, items: DataFrame, width: int = WIDTH, share: int = SHARE, group_bytes: int = GROUP_BYTES, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_words, n_hit, items (sorted ids as strings), spans (code points), contaminated; with carry, also a struct of those columns.

    contaminated: n_hit > 0 and share * n_hit >= n_words.
    """
    spark = docs.sparkSession
    K.bound_batches(spark)
    state = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *([F.struct(*[F.col(f"`{c}`") for c in carry]).alias("carried")] if carry else []),
        F.lit(0).cast("long").alias("n_words"), F.lit(b"").alias("hits"), F.array().cast("array<string>").alias("items"),
    )
    group: list[tuple[str, str | None]] = []
    held, passes = 0, 0

    def add(state: DataFrame) -> DataFrame:
        windows = windows_of(group, width)
        digest = hashlib.sha256(repr(sorted(windows.items())).encode()).hexdigest()
        return state.mapInArrow(K.lean(_pass(_Group(spark.sparkContext.broadcast(windows), digest))), state.schema)

    for row in items.select(F.col("item_id").cast("string"), F.col("text").cast("string")).filter("item_id is not null").toLocalIterator():
        group.append((row[0], row[1]))
        held += (len(row[1] or "") + 20) * width
        if held > group_bytes:
            state, group, held, passes = add(state), [], 0, passes + 1
    if group or not passes:
        state = add(state)
    kept = "".join(f", {f.name} {f.dataType.simpleString()}" for f in state.schema if f.name == "carried")
    out = state.mapInArrow(K.lean(_spans), f"doc_id long{kept}, n_words long, items array<string>, n_hit long, spans array<struct<start: long, end: long>>")
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (F.col("n_hit") * share >= F.col("n_words")))
