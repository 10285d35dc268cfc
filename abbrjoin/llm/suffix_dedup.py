"""Removal of repeated passages by longest-previous-factor arrays.

A byte goes if it lies in a stretch of ``match`` bytes that also starts in a document with a smaller id. Suffix arrays
are global objects, so the corpus is first cut into parts that can be sorted apart without losing a match:

1. Every window of ``match`` bytes has one anchor, its smallest k-gram by hash. Equal windows have equal anchors, so
   windows with one anchor meet in one shard, and an anchor that a single document has needs no more work.
2. For an anchor that several documents have, windows whose whole surroundings agree by hash with those of an earlier
   document have an earlier factor of ``match`` bytes at once, and no suffix is ordered for them. Where surroundings
   differ, their bytes go to the anchor's shard.
3. There a suffix array orders the window starts of each anchor by prefix doubling. The previous and the next smaller
   document in suffix order are the two places where the longest earlier factor can be; a start whose longest previous
   factor, counted up to ``match``, reaches it is a later copy.
4. The marks return to the documents, which drop what they cover. The first copy stays.

Defined results: a null text is empty and keeps nothing; a null id counts as the greatest; rows that share an id never
match each other, and each gets its own result; columns other than those named are left out, or come back untouched in
``carried``. Texts of any length work: long ones are hashed in overlapping pieces.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K

MATCH, GRAM = 50, 16
#: Documents' shards for each shuffle partition: a shard is held in memory by one task.
SHARDS_A_PARTITION = 2
ENTRY = np.dtype([("h1", "<u4"), ("h2", "<u2"), ("c", "<u4"), ("doc", "<i8"), ("copy", "<u4"), ("home", "<u4"), ("at", "<u4"), ("n", "u1")])
MARK = np.dtype([("doc", "<i8"), ("copy", "<u4"), ("at", "<u4"), ("n", "<u4"), ("key", "<u4")])
PLACE = np.dtype([("key", "<u4"), ("doc", "<i8"), ("copy", "<u4"), ("home", "<u4"), ("at", "<u4"), ("n", "u1")])
#: Bytes of surroundings whose suffixes are ordered in one go, or those of one anchor.
ORDERED_BYTES = 1 << 19


def window_anchors(data: np.ndarray, offsets: np.ndarray, match: int = MATCH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """For each run of neighbouring windows with one anchor: its row, first window, number of windows, the anchor's hash and a hash of all bytes of the run."""
    width, n = match - gram + 1, len(data)
    none = np.zeros(0, np.int64)
    if n < match:
        return none, none, none, none.astype(np.uint64), none.astype(np.uint32)
    prefix = K.prefix_hash(data)
    h = (prefix[gram:] - prefix[:-gram]) * K.powers(n)[1][: n - gram + 1]
    h = K.mix(h)
    bits = np.uint64(28)
    least = ((h >> bits) << bits) | np.arange(len(h), dtype=np.uint64)
    size = 1
    while size * 2 <= width:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    if size < width:
        least = np.minimum(least[: -(width - size)], least[width - size :])
    at = (least & np.uint64((1 << 28) - 1)).astype(np.int64)
    whole = np.ones(len(at), dtype=bool)
    inner = offsets[1:-1]
    begin = np.maximum(inner - match + 1, 0)
    stop = np.minimum(inner, len(at))
    whole[K.ranges(begin, np.maximum(stop - begin, 0))] = False
    start = np.flatnonzero(whole)
    if not len(start):
        return none, none, none, none.astype(np.uint64), none.astype(np.uint32)
    at = at[start]
    new = np.concatenate(([0], np.flatnonzero((at[1:] != at[:-1]) | (start[1:] != start[:-1] + 1)) + 1))
    count = np.diff(np.concatenate((new, [len(at)])))
    first = start[new]
    return np.searchsorted(offsets, first, side="right") - 1, first, count, h[at[new]], (K.span_hash(prefix, first, first + count - 1 + match) >> np.uint64(32)).astype(np.uint32)


def previous_smaller(values: np.ndarray) -> np.ndarray:
    """For each place the nearest place before it with a smaller value, or -1, by pointer jumping."""
    to = np.arange(-1, len(values) - 1)
    todo = np.arange(len(values))
    while len(todo):
        todo = todo[to[todo] >= 0]
        todo = todo[values[to[todo]] >= values[todo]]
        to[todo] = to[to[todo]]
    return to


def prefix_ranks(data: np.ndarray, starts: np.ndarray, lengths: np.ndarray, match: int) -> np.ndarray:
    """Ranks, by their first ``match`` bytes, of the suffixes at starts[i] .. starts[i] + lengths[i] - 1, by prefix doubling."""
    steps, size = [], 8
    while size * 2 <= match:
        steps.append((size, size * 2))
        size *= 2
    if size < match:
        steps.append((match - size, match))
    word = np.zeros(max(len(data), 0) + 8, np.uint64)
    word[: len(data)] = data
    for shift in (1, 2, 4):
        word[:-shift] = (word[:-shift] << np.uint64(8 * shift)) | word[shift:]
    reach = sum(step for step, _ in steps)
    places = K.ranges(starts, lengths + reach)
    rank = np.zeros(len(data) + 8, np.uint64)
    _, inverse = np.unique(word[places], return_inverse=True)
    rank[places] = inverse
    for step, _ in steps:
        reach -= step
        places = K.ranges(starts, lengths + reach)
        _, inverse = np.unique((rank[places] << np.uint64(32)) | rank[places + step], return_inverse=True)
        rank[places] = inverse
    return rank[K.ranges(starts, lengths)].astype(np.int64)


def longest_previous_factors(data: np.ndarray, starts: np.ndarray, lengths: np.ndarray, docs: np.ndarray, match: int = MATCH) -> np.ndarray:
    """For each of the suffixes the length, ``match`` at most, of its longest factor in an earlier document. docs: of each start, any order of the starts."""
    if match < 8:
        raise ValueError("match must be 8 or more")
    rank, doc = prefix_ranks(data, starts, lengths, match), np.repeat(docs, lengths)
    place = K.ranges(starts, lengths)
    order = np.lexsort((doc, rank))
    value, place, rank = doc[order], place[order], rank[order]
    longest = np.zeros(len(order), np.int64)
    for flip in (slice(None), slice(None, None, -1)):
        v, p, r = value[flip], place[flip], rank[flip]
        smaller = previous_smaller(v)
        found = np.flatnonzero(smaller >= 0)
        length = np.full(len(found), match)
        apart = np.flatnonzero(r[smaller[found]] != r[found])  # equal ranks agree in all of match
        length[apart] = _common(data, p[found[apart]], p[smaller[found[apart]]], match)
        at = order[flip][found]
        longest[at] = np.maximum(longest[at], length)
    return longest


def _common(data: np.ndarray, a: np.ndarray, b: np.ndarray, most: int) -> np.ndarray:
    """How many bytes, up to ``most``, the suffixes at a and b share."""
    out, todo = np.zeros(len(a), np.int64), np.arange(len(a))
    for k in range(most):
        todo = todo[data[a[todo] + k] == data[b[todo] + k]]
        if not len(todo):
            break
        out[todo] += 1
    return out


def _sorted_rows(table: pa.Table) -> tuple[pa.Table, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """A shard's rows by id and text, with ids, the running number among rows of one id, bytes and offsets."""
    table = table.sort_by([("doc_id", "ascending"), ("text", "ascending")])
    ids = K.ids_of(table.column("doc_id").combine_chunks())
    new = K.starts_of(ids)
    copy = np.arange(len(ids)) - np.repeat(new, np.diff(np.concatenate((new, [len(ids)]))))
    data, offsets = K.text_buffer(table.column("text").cast(pa.large_string()))
    return table, ids, copy, data, offsets


def _pieces(offsets: np.ndarray, match: int) -> Iterator[tuple[int, int, int, int]]:
    """(first row, last row, first byte, last byte): some whole rows, or a part of a long one."""
    for a, b in K.chunks(offsets):
        lo, hi = int(offsets[a]), int(offsets[b])
        if b - a > 1 or hi - lo <= 2 * K.CHUNK_BYTES:
            yield a, b, lo, hi
        else:
            for x in range(lo, hi, K.CHUNK_BYTES):
                yield a, b, x, min(hi, x + K.CHUNK_BYTES + match - 1)


def _entries(ids: np.ndarray, copy: np.ndarray, home: np.ndarray, data: np.ndarray, offsets: np.ndarray, shards: int, match: int, gram: int) -> pa.RecordBatch:
    """The anchors of some rows, for the anchors' shards."""
    parts = []
    for a, b, lo, hi in _pieces(offsets, match):
        own = np.clip(offsets[a : b + 1], lo, hi) - lo
        row, first, count, h, c = window_anchors(data[lo:hi], own, match, gram)
        out = np.empty(len(row), ENTRY)
        out["h1"], out["h2"] = h >> np.uint64(32), (h >> np.uint64(16)) & np.uint64(0xFFFF)
        out["c"], out["doc"], out["copy"], out["home"], out["n"] = c, ids[row + a], copy[row + a], home[row + a], count
        out["at"] = first + lo - offsets[row + a]
        parts.append(out)
    found = np.concatenate(parts) if parts else np.zeros(0, ENTRY)
    return K.blocks((found["h1"] % np.uint32(shards)).astype(np.int64), found)


def _entries_of_batches(shards: int, match: int, gram: int):
    """For ids that no other row has: rows as they are scanned."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = K.ids_of(batch.column("doc_id"))
            data, offsets = K.text_buffer(batch.column("text"))
            yield _entries(ids, np.zeros(len(ids), np.int64), batch.column("shard").to_numpy(), data, offsets, shards, match, gram)

    return over


def _entries_of_shard(table: pa.Table, shards: int, match: int, gram: int) -> pa.Table:
    """For ids that several rows have: they are in one shard, where they are numbered."""
    table, ids, copy, data, offsets = _sorted_rows(table)
    return pa.Table.from_batches([_entries(ids, copy, table.column("shard").to_numpy(), data, offsets, shards, match, gram)])


def _repeated(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of a shard's anchors those that several documents have: kind 0 has an earlier match, kind 1 must be compared by its bytes."""
    found = K.gather(batches, ENTRY)
    h = (found["h1"].astype(np.uint64) << np.uint64(16)) | found["h2"]
    order = np.argsort(h)
    h = h[order]
    again = np.zeros(len(h), dtype=bool)
    again[1:] = h[1:] == h[:-1]
    again[:-1] |= again[1:]
    order = order[again]
    found, h = found[order], h[again]
    order = np.lexsort((found["doc"], found["c"], h))
    found, h = found[order], h[order]
    if not len(found):
        return
    group = K.starts_of(h)
    size = np.diff(np.concatenate((group, [len(h)])))
    low, high = np.minimum.reduceat(found["doc"], group), np.maximum.reduceat(found["doc"], group)
    own_new = np.concatenate(([True], (h[1:] != h[:-1]) | (found["c"][1:] != found["c"][:-1])))
    own = np.flatnonzero(own_new)
    first = np.repeat(found["doc"][own], np.diff(np.concatenate((own, [len(h)]))))
    forms = np.repeat(np.add.reduceat(own_new.astype(np.int64), group), size)
    several = np.repeat(high > low, size)
    later = found["doc"] > first
    for kind, which in ((0, later & several), (1, ~later & several & (forms > 1))):
        got = found[which]
        marks = np.empty(len(got), MARK)
        for k in ("doc", "copy", "at", "n"):
            marks[k] = got[k]
        marks["key"] = got["h1"] if kind else 0
        if len(got):
            yield K.blocks(got["home"].astype(np.int64), marks, kind=kind)


def _lookup(ids: np.ndarray, copy: np.ndarray, marks: np.ndarray) -> np.ndarray:
    """The row of each mark: rows are sorted by id, and copies of an id are numbered."""
    return np.searchsorted(ids, marks["doc"]) + marks["copy"].astype(np.int64)


def _surroundings(table: pa.Table, needs: pa.Table, shards: int, match: int) -> pa.Table:
    """The bytes around the anchors that must be compared, for the anchors' shards."""
    schema = pa.schema([("shard", pa.int32()), ("head", pa.binary()), ("payload", pa.binary())])
    marks = K.gather(needs.to_batches(), MARK)
    if not len(marks) or not len(table):
        return schema.empty_table()
    home = table.column("shard")[0].as_py()
    _, ids, copy, data, offsets = _sorted_rows(table)
    marks = marks[np.argsort(marks["key"] % np.uint32(shards), kind="stable")]
    row = _lookup(ids, copy, marks)
    begin, length = offsets[row] + marks["at"], marks["n"].astype(np.int64) + match - 1
    place = np.empty(len(marks), PLACE)
    for k in ("key", "doc", "copy", "at", "n"):
        place[k] = marks[k]
    place["home"] = home
    shard = (marks["key"] % np.uint32(shards)).astype(np.int64)
    cuts = [*K.starts_of(shard), len(shard)]
    rows = [(int(shard[a]), K.pack(place[a:b]), data[K.ranges(begin[a:b], length[a:b])].tobytes()) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
    return pa.Table.from_pydict(dict(zip(schema.names, map(list, zip(*rows, strict=True)), strict=True)), schema=schema)


def _factored(batches: Iterator[pa.RecordBatch], match: int) -> Iterator[pa.RecordBatch]:
    """Runs of window starts with an earlier factor of ``match`` bytes, for the documents' shards."""
    heads, texts = [], []
    for b in batches:
        heads += [K.unpack(x, PLACE) for x in b.column(1).to_pylist()]
        texts += [np.frombuffer(x, np.uint8) for x in b.column(2).to_pylist()]
    if not heads:
        return
    place, data = np.concatenate(heads), np.concatenate(texts)
    heads.clear()
    texts.clear()
    length = place["n"].astype(np.int64) + match - 1
    begin = np.cumsum(length) - length
    order = np.argsort(place["key"], kind="stable")  # windows of one anchor are compared, and no others
    place, begin, length = place[order], begin[order], length[order]
    new = K.starts_of(place["key"])
    stop = np.append(new[1:], len(place))
    size = np.cumsum(np.add.reduceat(length, new))
    x = 0
    while x < len(new):
        y = max(x + 1, int(np.searchsorted(size, (size[x - 1] if x else 0) + ORDERED_BYTES, side="right")))
        own = slice(int(new[x]), int(stop[y - 1]))
        yield _runs_of(place[own], data[K.ranges(begin[own], length[own])], match)
        x = y


def _runs_of(place: np.ndarray, data: np.ndarray, match: int) -> pa.RecordBatch:
    n = place["n"].astype(np.int64)
    begin = np.cumsum(n + match - 1) - (n + match - 1)
    found = longest_previous_factors(data, begin, n, place["doc"], match) >= match
    inside = np.zeros(len(found) + len(n), dtype=bool)  # a gap after each stretch, so that runs end there
    inside[np.arange(len(found)) + np.repeat(np.arange(len(n)), n)] = found
    start, length = K.runs(inside)
    edge = np.concatenate(([0], np.cumsum(n + 1)))
    which = np.searchsorted(edge, start, side="right") - 1
    marks = np.zeros(len(start), MARK)
    for k in ("doc", "copy"):
        marks[k] = place[k][which]
    marks["at"], marks["n"] = place["at"][which] + (start - edge[which]), length
    return K.blocks(place["home"][which].astype(np.int64), marks, kind=0)


def _removed(table: pa.Table, marks: pa.Table, match: int, schema: pa.Schema) -> pa.Table:
    """Rows with their removed spans and what is left, as bytes or, less characters cut in two, as text."""
    if not len(table):
        return schema.empty_table()
    table, ids, copy, data, offsets = _sorted_rows(table)
    got = K.gather(marks.to_batches(), MARK)
    row = _lookup(ids, copy, got)
    order = np.argsort(row, kind="stable")
    got, row = got[order], row[order]
    parts = []
    for a, b in K.chunks(offsets):
        own = slice(*np.searchsorted(row, [a, b]))
        columns = _left(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], row[own] - a, got[own], match, "kept_text" in schema.names)
        columns |= {k: table.column(k).slice(a, b - a) for k in ("doc_id", "carried") if k in table.column_names}
        parts.append(pa.table([columns[k].cast(schema.field(k).type) for k in schema.names], schema=schema))
    return pa.concat_tables(parts)


def _left(data: np.ndarray, offsets: np.ndarray, row: np.ndarray, marks: np.ndarray, match: int, as_text: bool) -> dict[str, pa.Array]:
    """What is left of some rows, and the spans that go. row: of each mark."""
    rows = len(offsets) - 1
    edge = np.zeros(len(data) + 1, np.int32)
    begin = offsets[row] + marks["at"]
    np.add.at(edge, begin, 1)
    np.add.at(edge, begin + marks["n"].astype(np.int64) + match - 1, -1)
    gone = np.cumsum(edge[:-1], dtype=np.int32) > 0
    del edge
    padded = np.zeros(len(data) + rows, dtype=bool)  # a gap after each row
    wide = offsets + np.arange(len(offsets))
    inner = np.ones(len(padded), dtype=bool)
    inner[wide[1:] - 1] = False
    padded[inner] = gone
    start, length = K.runs(padded)
    row = np.searchsorted(wide, start, side="right") - 1
    gone_before = np.concatenate(([0], np.cumsum(gone, dtype=np.int64)))[offsets] if len(data) else np.zeros(rows + 1, np.int64)
    kept = offsets - gone_before
    spans = pa.StructArray.from_arrays([pa.array(start - wide[row]), pa.array(start - wide[row] + length)], names=["start", "end"])
    rest = data[~gone].tobytes()
    columns = {
        "n_bytes": pa.array(np.diff(offsets)),
        "n_removed": pa.array(np.diff(gone_before)),
        "spans": pa.ListArray.from_arrays(pa.array(np.searchsorted(row, np.arange(rows + 1)).astype(np.int32)), spans),
    }
    if as_text:
        columns["kept_text"] = pa.array([rest[a:b].decode("utf-8", "ignore") for a, b in zip(kept[:-1].tolist(), kept[1:].tolist(), strict=True)], pa.large_string())
    else:
        columns["kept"] = pa.LargeBinaryArray.from_buffers(pa.large_binary(), rows, [None, pa.py_buffer(kept.astype(np.int64).tobytes()), pa.py_buffer(rest)])
    return columns


def _released(table: pa.Table) -> pa.Table:
    K.release()
    return table


def dedup(docs: DataFrame, match: int = MATCH, gram: int = GRAM, carry: tuple[str, ...] = (), as_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, spans (array of start and end in bytes), kept (binary); with carry, also a struct of those columns as they came.

    as_text: kept_text (string) in place of kept; a character of which only some bytes are left goes.

    docs: doc_id (integer), text (string). An empty table gives no rows.
    """
    spark = docs.sparkSession
    K.bound_batches(spark)
    shards = K.partitions(spark)
    homes = shards * SHARDS_A_PARTITION
    own = K.clean_ids(docs, "doc_id", "text") if not carry else docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"), F.struct(*[F.col(f"`{c}`") for c in carry]).alias("carried"))
    own = own.withColumn("shard", F.pmod(F.xxhash64("doc_id"), F.lit(homes)).cast("int"))
    plain = own.drop("carried")
    block = "shard int, payload binary"
    if plain.groupBy("doc_id").count().filter("count > 1").limit(1).count():
        entries = plain.groupBy("shard").applyInArrow(lambda t: _entries_of_shard(t, shards, match, gram), block)
    else:
        entries = plain.mapInArrow(K.lean(_entries_of_batches(shards, match, gram)), block)
    marks = K.cut(K.to_shards(entries, shards).mapInArrow(K.lean(_repeated), "shard int, kind int, payload binary"))
    around = plain.groupBy("shard").cogroup(marks.filter("kind = 1").groupBy("shard")).applyInArrow(lambda t, m: _released(_surroundings(t, m, shards, match)), "shard int, head binary, payload binary")
    factored = K.to_shards(around, shards).mapInArrow(K.lean(lambda b: _factored(b, match)), "shard int, kind int, payload binary")
    every = marks.filter("kind = 0").unionByName(factored)
    out = "doc_id long, n_bytes long, n_removed long, spans array<struct<start: long, end: long>>, " + ("kept_text string" if as_text else "kept binary")
    fields = [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), ("kept_text", pa.string()) if as_text else ("kept", pa.binary())]
    if carry:
        from pyspark.sql.pandas.types import to_arrow_type

        kind = own.schema["carried"].dataType
        out += f", carried {kind.simpleString()}"
        fields.append(("carried", to_arrow_type(kind)))
    schema = pa.schema(fields)
    return own.groupBy("shard").cogroup(every.groupBy("shard")).applyInArrow(lambda t, m: _released(_removed(t, m, match, schema)), out)
