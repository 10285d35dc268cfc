"""Self-join of documents by Jaccard similarity of their word shingles, with token-combination prefixes.

A set of n shingles can reach the threshold only with partners that share ``need(n)`` of them, so it is found by its
prefix: its first tokens in an order shared by all sets, all but ``need(n) - 1`` of them. The order is rarest first:

1. Tokens of one set only come first and match nothing. A set with fewer other tokens than it needs has no partner and
   is done; the tokens of such sets never reach the join.
2. Of the rest, rare tokens are indexed one by one. Frequent ones come last in the order. A set whose prefix reaches
   them extends it, so that similar sets share g + 1 tokens of their extended prefixes: a rare one, or, since frequent
   tokens are dealt into g classes, two of one class. So rare tokens index singly and frequent ones as pairs in a class.
3. Sets that share an index key are candidates. First each set meets only its hub: of the pivots of its keys' lists, the
   sets of about its size with the smallest share of tokens of their own, the one it shares most keys with. Most of a
   group of near copies is joined so. What is not goes to the hub's group: each set is its difference to the hub there,
   so that all intersections come from a small matrix product and no pair is written. A large group is dealt into
   parts, of which two meet in a task. Only pairs of different components and different hubs are then counted over all
   keys, cut by the positional bound, and verified.

Equal sets are one node from the start, so copies cost nothing after the first pass. The result is the components of the
links, exact up to collisions of 64-bit hashes. Defined results: a text without words, or none, has an empty set and is
linked with nothing; fewer words than a shingle make one shingle; rows of one id are rows of their own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K

WORDS = 5
#: The threshold, NUM / DEN.
NUM, DEN = 3, 4
#: A token with this many sets in a batch is passed on without asking the shard that counts it.
LOCAL_HOT = 8
#: Tokens that a task holds before it passes them on.
TOKENS_AT_ONCE = 400_000
#: Tokens of at least this many remaining sets are frequent; the most frequent ones are broadcast, at most this many.
FREQUENT, MOST_FREQUENT = 256, 200_000
#: (least n, first n beyond, classes): neighbouring ranges overlap so that any two similar sets share one.
TIERS = ((1, 32, 2), (24, 1366, 16), (1024, 1 << 62, 512))
TOKEN = np.dtype([("tok", "V6"), ("row", "<i8"), ("count", "<u4")])
HELD = np.dtype([("tok", "<i8"), ("row", "<i8")])
COUNT = np.dtype([("tok", "<i8"), ("count", "<u4")])
HEAD = np.dtype([("row", "<i8"), ("s1", "<i8"), ("s2", "<i8"), ("n", "<u4")])
KEY = np.dtype([("key", "<u8"), ("node", "<i8"), ("label", "<i8"), ("hub", "<i8"), ("n", "<u4"), ("own", "<u4"), ("open", "u1")])
#: Tokens of a hub's group in one part: two parts are compared in a task.
TOKENS_A_PART = 1 << 20
#: Cells of a matrix of differences that a task holds, four of which meet at once, and rows of it at most.
CELLS, STEP = 1 << 21, 512
FOLD = np.uint64(0x2545F4914F6CDD1D)


def need(n: np.ndarray | int) -> np.ndarray | int:
    """How many tokens a set of n must share with any similar one."""
    return -(-NUM * n // DEN)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, size: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(row, token) of the distinct shingles of all rows, ordered by row and token."""
    own = K.LOWER[data]
    start, end, before = K.words(own, offsets)
    w = K.span_hash(K.prefix_hash(own), start, end)
    count = np.diff(before)
    rows = np.arange(len(count))
    many = np.maximum(count - size + 1, 0)
    at = K.ranges(before[:-1], many)
    fold = np.zeros(len(at), np.uint64)
    for k in range(size):
        fold = fold * FOLD + w[at + k]
    row, tok = np.repeat(rows, many), K.mix(fold + np.uint64(size))
    short = np.flatnonzero((count > 0) & (count < size))
    if len(short):
        fold = np.zeros(len(short), np.uint64)
        for k in range(size - 1):
            there = count[short] > k
            fold = np.where(there, fold * FOLD + w[np.minimum(before[short] + k, len(w) - 1)], fold)
        row, tok = np.concatenate([row, short]), np.concatenate([tok, K.mix(fold + count[short].astype(np.uint64))])
    order = np.lexsort((tok, row))
    row, tok = row[order], tok[order]
    keep = np.ones(len(row), dtype=bool)
    keep[1:] = (row[1:] != row[:-1]) | (tok[1:] != tok[:-1])
    return row[keep], tok[keep]


def signatures(row: np.ndarray, tok: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Size and two 64-bit hashes of each row's set."""
    cut = np.searchsorted(row, np.arange(rows + 1))
    out = []
    for salt in (0x1B873593, 0xCC9E2D51):
        total = np.concatenate(([np.uint64(0)], np.cumsum(K.mix(tok ^ np.uint64(salt * 0x9E3779B9)), dtype=np.uint64)))
        out.append(K.mix(total[cut[1:]] - total[cut[:-1]]).view(np.int64))
    return np.diff(cut), *out


def _chunked(batch: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    data, offsets = K.text_buffer(batch.column("text"))
    for a, b in K.chunks(offsets):
        yield (a, b, *shingle_sets(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]))


def _heads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        parts = [signatures(row, tok, b - a) for a, b, row, tok in _chunked(batch)]
        n, s1, s2 = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64),) * 3
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n.astype(np.int64)), pa.array(s1, mask=n == 0), pa.array(s2, mask=n == 0)], names=["doc_id", "n", "s1", "s2"])


def _short(tok: np.ndarray, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """A token's shard, and the 48 bits that tell it from others there."""
    return (tok & np.uint64(0xFFFF)).astype(np.int64) * shards >> 16, tok >> np.uint64(16)


def _bucket(row: np.ndarray, shards: int) -> np.ndarray:
    return (K.mix(row.astype(np.uint64)) % np.uint64(shards)).astype(np.int64)


def _told(part: list[tuple[int, np.ndarray, np.ndarray]], running: int, shards: int) -> Iterator[pa.RecordBatch]:
    """The blocks of some chunks of rows, each (number of rows, row, token), numbered from running."""
    heads, rows, toks, at = [], [], [], running
    for count, row, tok in part:
        n, s1, s2 = signatures(row, tok, count)
        head = np.empty(count, HEAD)
        head["row"], head["s1"], head["s2"], head["n"] = at + np.arange(count), s1, s2, n
        heads.append(head)
        rows.append(row + (at - running))
        toks.append(tok)
        at += count
    head, row, tok = np.concatenate(heads), np.concatenate(rows), np.concatenate(toks)
    _, first = np.unique(head[["s1", "s2"]], return_index=True)  # of equal sets the first speaks
    speaks = np.zeros(len(head), dtype=bool)
    speaks[first] = True
    speaks &= head["n"] > 0
    use = speaks[row]
    row, tok = row[use], tok[use]
    order = np.argsort(tok, kind="stable")
    new = K.starts_of(tok[order])
    count = np.diff(np.append(new, len(order)))
    times = np.empty(len(order), np.int64)
    times[order] = np.repeat(count, count)
    hot = times >= LOCAL_HOT
    asks = ~hot
    asks[order[new]] = True
    times[~hot] = 1
    shard, low = _short(tok, shards)
    ask = np.empty(int(asks.sum()), TOKEN)
    ask["tok"] = np.ascontiguousarray(low[asks].view(np.uint8).reshape(-1, 8)[:, :6]).view("V6").reshape(-1)
    ask["row"], ask["count"] = row[asks] + running, times[asks]
    yield K.blocks(shard[asks], ask, kind=0)
    if hot.any():
        held = np.empty(int(hot.sum()), HELD)
        held["tok"], held["row"] = (shard[hot] << 48) | low[hot].astype(np.int64), row[hot] + running
        yield K.blocks(_bucket(held["row"], shards), held, kind=1)
    yield K.blocks(_bucket(head["row"][speaks], shards), head[speaks], kind=2)


def _tokens(shards: int):
    """kind 0: tokens for the shards that count them; 1: tokens known to be shared; 2: the sets' sizes and hashes."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        running, part, tokens = TaskContext.get().partitionId() << 36, [], 0
        for batch in batches:
            for a, b, row, tok in _chunked(batch):
                part.append((b - a, row, tok))
                tokens += len(tok)
                if tokens >= TOKENS_AT_ONCE:
                    yield from _told(part, running, shards)
                    running += sum(n for n, _, _ in part)
                    part, tokens = [], 0
        if part:
            yield from _told(part, running, shards)

    return over


def _shared(shards: int):
    """Tokens of more than one set go on to the sets' shards; what was known before passes."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, here = [], 0
        for b in batches:
            kind = b.column("kind").to_numpy()
            other = b.filter(pa.array(kind != 0))
            if other.num_rows:
                yield other
            for s, p in zip(b.filter(pa.array(kind == 0)).column("shard").to_pylist(), b.filter(pa.array(kind == 0)).column("payload").to_pylist(), strict=True):
                here = s
                parts.append(K.unpack(p, TOKEN))
        if not parts:
            return
        got = np.concatenate(parts)
        parts.clear()
        low = np.zeros((len(got), 8), np.uint8)
        low[:, :6] = np.ascontiguousarray(got["tok"]).view(np.uint8).reshape(-1, 6)
        tok = low.reshape(-1).view("<u8")
        order = np.argsort(tok)
        new = K.starts_of(tok[order])
        size = np.diff(np.append(new, len(order)))
        shared = np.repeat((size > 1), size)
        order = order[shared]
        order = order[got["count"][order] == 1]  # those counted more often have been passed on
        held = np.empty(len(order), HELD)
        held["tok"], held["row"] = (np.int64(here) << 48) | tok[order].astype(np.int64), got["row"][order]
        if len(held):
            yield K.blocks(_bucket(held["row"], shards), held, kind=1)

    return over


def _partnered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sets that have as many shared tokens as a partner needs: s1, s2, n, toks."""
    held, heads = [], []
    for b in batches:
        for kind, p in zip(b.column("kind").to_pylist(), b.column("payload").to_pylist(), strict=True):
            (held if kind == 1 else heads).append(K.unpack(p, HELD if kind == 1 else HEAD))
    if not heads:
        return
    head = np.concatenate(heads)
    head = head[np.argsort(head["row"])]
    got = np.concatenate(held) if held else np.zeros(0, HELD)
    got = got[np.lexsort((got["tok"], got["row"]))]
    cut = np.searchsorted(got["row"], np.append(head["row"], np.iinfo(np.int64).max))
    enough = np.flatnonzero(np.diff(cut) >= need(head["n"].astype(np.int64)))
    for x in range(0, len(enough), 500):
        part = enough[x : x + 500]
        yield pa.RecordBatch.from_arrays([pa.array(head["s1"][part]), pa.array(head["s2"][part]), pa.array(head["n"][part].astype(np.int64)), pa.array([got["tok"][cut[i] : cut[i + 1]] for i in part], pa.list_(pa.int64()))], names=["s1", "s2", "n", "toks"])


def _counts(shards: int):
    """How many sets hold each token, summed over a task's sets, for the shards that add them up."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, tokens = [], 0

        def summed() -> pa.RecordBatch:
            tok, count = np.unique(np.concatenate(held), return_counts=True)
            out = np.empty(len(tok), COUNT)
            out["tok"], out["count"] = tok, count
            return K.blocks((K.mix(tok.view(np.uint64)) % np.uint64(shards)).astype(np.int64), out)

        for batch in batches:
            held.append(batch.column("toks").flatten().to_numpy())
            tokens += len(held[-1])
            if tokens >= TOKENS_AT_ONCE:
                yield summed()
                held, tokens = [], 0
        if tokens:
            yield summed()

    return over


def _frequent(least: int):
    """Of a shard's tokens the frequent ones, by their exact counts."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = K.gather(batches, COUNT)
        got = got[np.argsort(got["tok"])]
        new = K.starts_of(got["tok"])
        if len(new):
            count = np.add.reduceat(got["count"].astype(np.int64), new)
            often = count >= least
            yield pa.RecordBatch.from_arrays([pa.array(got["tok"][new[often]]), pa.array(count[often])], names=["tok", "count"])

    return over


def index_keys(toks: np.ndarray, n: int, heavy: np.ndarray) -> tuple[np.ndarray, bool]:
    """Index keys of a set, and whether its prefix reaches frequent tokens. toks: its shared tokens, sorted; heavy: the frequent ones, most frequent last, sorted by token in the second row's order."""
    by_token, rank = heavy
    at = np.minimum(np.searchsorted(by_token, toks), max(len(by_token) - 1, 0))
    frequent = by_token[at] == toks if len(by_token) else np.zeros(len(toks), bool)
    if frequent.any():
        order = np.lexsort((toks, np.where(frequent, rank[at] if len(by_token) else 0, -1)))
        toks, frequent = toks[order], frequent[order]
    base = len(toks) - int(need(n)) + 1
    if not frequent[:base].any():
        return toks[:base].astype(np.uint64), False
    keys = []
    for least, beyond, classes in TIERS:
        if not least <= n < beyond:
            continue
        own, often = toks[: base + classes], frequent[: base + classes]
        keys.append(own[~often].astype(np.uint64))
        common = own[often].astype(np.uint64)
        group = K.mix(common + np.uint64(classes)) % np.uint64(classes)
        order = np.lexsort((common, group))
        common, group = common[order], group[order]
        new = K.starts_of(group)
        for a, b in zip(new, [*new[1:], len(group)], strict=True):
            i, j = np.triu_indices(b - a, 1)
            keys.append(K.mix(common[a:b][i] * FOLD + common[a:b][j] + np.uint64(classes)))
    return np.unique(np.concatenate(keys)), True


def _index(heavy, shards: int):
    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("toks")
            cut, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
            parts = []
            for i, (node, label, hub, n) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("s1", "label", "hub", "n")), strict=True)):
                keys, reaches = index_keys(np.sort(flat[cut[i] : cut[i + 1]]), n, heavy.value)
                out = np.empty(len(keys), KEY)
                out["key"], out["node"], out["label"], out["hub"], out["n"], out["open"] = keys, node, label, hub, n, reaches
                out["own"] = (n - int(cut[i + 1] - cut[i])) * 10_000 // n  # the share of tokens that no other set has
                parts.append(out)
            if parts:
                every = np.concatenate(parts)
                yield K.blocks((K.mix(every["key"]) % np.uint64(shards)).astype(np.int64), every)

    return over


def _lists(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entries of keys with several nodes, by key and node; each list's start and length."""
    got = K.gather(batches, KEY)
    got = got[np.lexsort((got["node"], got["key"]))]
    new = K.starts_of(got["key"])
    size = np.diff(np.append(new, len(got)))
    got = got[np.repeat(size > 1, size)]
    size = size[size > 1]
    return got, np.cumsum(size) - size, size


def _similar_size(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    a, b = a.astype(np.int64), b.astype(np.int64)
    return DEN * np.minimum(a, b) >= NUM * np.maximum(a, b)


def _pivots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(x, y, count, own): y is a pivot of x's lists, own its share of tokens of its own.

    Each list is cut into bands of about one size; a band's pivot has the least share. A set meets the pivots of its own
    and of the two bands beside it, where sizes allow a link.
    """
    got, _, _ = _lists(batches)
    if not len(got):
        return
    band = np.floor(np.log(got["n"]) / np.log(DEN / NUM)).astype(np.int64)
    order = np.lexsort((got["node"], got["own"], band, got["key"]))
    got, band = got[order], band[order]
    new = np.flatnonzero(np.concatenate(([True], (got["key"][1:] != got["key"][:-1]) | (band[1:] != band[:-1]))))
    run = np.repeat(np.arange(len(new)), np.diff(np.append(new, len(got))))
    found = []
    for step in (-1, 0, 1):
        other = run + step
        there = (other >= 0) & (other < len(new))
        pivot = new[np.clip(other, 0, len(new) - 1)]
        there &= (got["key"][pivot] == got["key"]) & (np.abs(band[pivot] - band) <= 1) & (got["node"][pivot] != got["node"]) & _similar_size(got["n"], got["n"][pivot])
        found.append(np.stack([got["node"][there], got["node"][pivot[there]], got["own"][pivot[there]].astype(np.int64)], axis=1))
    pair, count = np.unique(np.concatenate(found), axis=0, return_counts=True)
    if len(pair):
        yield pa.RecordBatch.from_arrays([pa.array(pair[:, 0]), pa.array(pair[:, 1]), pa.array(count.astype(np.int64)), pa.array(pair[:, 2])], names=["x", "y", "count", "own"])


def links_of_group(nodes: np.ndarray, n: np.ndarray, labels: np.ndarray, hub_size: int, lacks: list[np.ndarray], adds: list[np.ndarray], apart: np.ndarray, every: np.ndarray) -> list[tuple[int, int]]:
    """Links between the rows ``apart`` and ``every`` that join components, from the sets' differences to their hub.

    A shared token is one that neither lacks, or one that both add.
    """
    up = {int(v): int(v) for v in labels}

    def find(v: int) -> int:
        while up[v] != v:
            up[v] = up[up[v]]
            v = up[v]
        return v

    columns: list[tuple[np.ndarray, np.ndarray, np.ndarray, int]] = []
    for lists in (lacks, adds):
        flat, row = np.concatenate([np.zeros(0, np.int64), *lists]), np.repeat(np.arange(len(lists)), [len(x) for x in lists])
        tok, col, times = np.unique(flat, return_inverse=True, return_counts=True)
        shared = times[col] > 1
        _, col = np.unique(col[shared], return_inverse=True)
        held = np.bincount(row[shared], minlength=len(lists))
        columns.append((np.cumsum(held) - held, held, col, int(col.max()) + 1 if len(col) else 1))
    n, lack = n.astype(np.int32), np.array([len(x) for x in lacks], np.int32)
    step = min(STEP, max(1, CELLS // max(width for *_, width in columns)))

    def rows(which: np.ndarray, k: int) -> np.ndarray:
        start, held, col, width = columns[k]
        out = np.zeros((len(which), width), np.float32)
        out[np.repeat(np.arange(len(which)), held[which]), col[K.ranges(start[which], held[which])]] = 1
        return out

    links = []
    for a in range(0, len(apart), step):
        own = apart[a : a + step]
        own_rows = [rows(own, k) for k in (0, 1)]
        for b in range(0, len(every), step):
            other = every[b : b + step]
            both = sum((own_rows[k] @ rows(other, k).T for k in (0, 1)), np.zeros(1, np.float32))
            common = np.rint(both).astype(np.int32) + np.int32(hub_size) - lack[own][:, None] - lack[other][None, :]
            good = (DEN * common >= NUM * (n[own][:, None] + n[other][None, :] - common)) & (labels[own][:, None] != labels[other][None, :])
            for i, j in zip(*np.nonzero(good), strict=True):
                x, y = find(int(labels[own[i]])), find(int(labels[other[j]]))
                if x != y:
                    up[max(x, y)] = min(x, y)
                    links.append((int(nodes[own[i]]), int(nodes[other[j]])))
    return links


def _hub_links(table: pa.Table) -> pa.Table:
    lacks, adds = ([np.asarray(x, np.int64) for x in table.column(c).to_pylist()] for c in ("lacks", "adds"))
    node, n, label, apart = (table.column(c).to_numpy() for c in ("x", "n", "label", "apart"))
    links = links_of_group(node, n, label, table.column("hub_size")[0].as_py(), lacks, adds, np.flatnonzero(apart == 1), np.flatnonzero(apart == 0))
    out = pa.table({"x": pa.array([a for a, _ in links], pa.int64()), "y": pa.array([b for _, b in links], pa.int64())})
    K.release()
    return out


PAIR = np.dtype([("x", "<i8"), ("y", "<i8"), ("nx", "<u4"), ("ny", "<u4"), ("open", "u1")])


def _between(batches: Iterator[pa.RecordBatch], at_once: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """(x, y, count, nx, ny, open) of nodes that share keys and are of different components and hubs."""
    got, start, size = _lists(batches)
    if not len(got):
        return
    low, high = np.minimum.reduceat(got["label"], start), np.maximum.reduceat(got["label"], start)
    start, size = start[low != high], size[low != high]
    held: list[np.ndarray] = []
    total = 0

    def add(i: np.ndarray, j: np.ndarray) -> None:
        nonlocal total
        a, b = got[i], got[j]
        keep = (a["label"] != b["label"]) & (a["hub"] != b["hub"]) & _similar_size(a["n"], b["n"])
        # Tokens of one set alone are in no intersection: what the smaller rest allows at most.
        most = np.minimum(*(x["n"].astype(np.int64) * (10_000 - x["own"].astype(np.int64)) // 10_000 for x in (a, b)))
        keep &= DEN * most >= NUM * (a["n"].astype(np.int64) + b["n"] - most)
        out = np.empty(int(keep.sum()), PAIR)
        out["x"], out["y"], out["nx"], out["ny"], out["open"] = a["node"][keep], b["node"][keep], a["n"][keep], b["n"][keep], (a["open"] | b["open"])[keep]
        held.append(out)
        total += len(out)

    def flush() -> Iterator[pa.RecordBatch]:
        nonlocal total
        every = np.concatenate(held) if held else np.zeros(0, PAIR)
        held.clear()
        total = 0
        every = every[np.lexsort((every["y"], every["x"]))]
        new = np.flatnonzero(np.concatenate(([True], (every["x"][1:] != every["x"][:-1]) | (every["y"][1:] != every["y"][:-1])))) if len(every) else np.zeros(0, np.int64)
        one = every[new]
        if len(one):
            yield pa.RecordBatch.from_arrays([pa.array(one["x"]), pa.array(one["y"]), pa.array(np.diff(np.append(new, len(every)))), *[pa.array(one[c].astype(np.int64)) for c in ("nx", "ny", "open")]], names=["x", "y", "count", "nx", "ny", "open"])

    for m in np.unique(size):
        own = start[size == m]
        for i in range(m - 1):
            step = max(1, at_once // int(m - 1 - i))
            for k in range(0, len(own), step):
                first = own[k : k + step]
                add(np.repeat(first + i, m - 1 - i), (first[:, None] + np.arange(i + 1, m)).reshape(-1))
                if total > 4 * at_once:
                    yield from flush()
    yield from flush()


def components(edges: DataFrame) -> DataFrame:
    """node, label of every node of the edges (x, y): the least node of its component. Labels spread to neighbours and jump to their label's label."""
    both = K.cut(edges.select("x", "y").union(edges.select("y", "x")).distinct())
    labels = K.cut(both.groupBy("x").agg(F.min("y").alias("low")).select(F.col("x").alias("node"), F.least("x", "low").alias("label")))
    while True:
        near = both.join(labels, both.y == labels.node).groupBy("x").agg(F.min("label").alias("low"))
        spread = labels.join(near, labels.node == near.x).select("node", F.least("label", "low").alias("label"), F.col("label").alias("old"))
        jump = labels.select(F.col("node").alias("via"), F.col("label").alias("to"))
        moved = K.cut(spread.join(jump, spread.label == jump.via, "left").select("node", F.least("label", F.coalesce("to", "label")).alias("label"), "old"))
        labels = moved.select("node", "label")
        if not moved.filter("label != old").limit(1).count():
            return labels


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (x, y) whose whole sets reach the threshold."""
    a = sets.select(F.col("s1").alias("x"), F.col("n").alias("a_n"), F.col("toks").alias("a_toks"))
    b = sets.select(F.col("s1").alias("y"), F.col("n").alias("b_n"), F.col("toks").alias("b_toks"))
    both = pairs.join(a, "x").join(b, "y")
    common = F.size(F.array_intersect("a_toks", "b_toks")).cast("long")
    return both.select("x", "y", "a_n", "b_n", common.alias("common")).filter(DEN * F.col("common") >= NUM * (F.col("a_n") + F.col("b_n") - F.col("common"))).select("x", "y")


def similar_sets(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(rows: doc_id, n, s1, s2; links: x, y of sets' hashes s1, enough to connect every component)."""
    spark: SparkSession = docs.sparkSession
    shards = K.partitions(spark)
    own = K.clean_ids(docs, "doc_id", "text")
    rows = K.cut(own.mapInArrow(K.lean(_heads), "doc_id long, n long, s1 long, s2 long"))
    block = "shard int, kind int, payload binary"
    told = K.to_shards(own.select("text").mapInArrow(K.lean(_tokens(shards)), block), shards).mapInArrow(K.lean(_shared(shards)), block)
    found = K.to_shards(told, shards).mapInArrow(K.lean(_partnered), "s1 long, s2 long, n long, toks array<long>")
    sets = K.cut(found.dropDuplicates(["s1", "s2"]))
    often = K.to_shards(sets.select("toks").mapInArrow(K.lean(_counts(shards)), "shard int, payload binary"), shards).mapInArrow(K.lean(_frequent(FREQUENT)), "tok long, count long")
    top = often.orderBy(F.desc("count"), "tok").limit(MOST_FREQUENT).collect()  # bounded: an order of tokens only
    tok = np.array([r.tok for r in top], np.int64)
    by_token = np.argsort(tok)
    heavy = spark.sparkContext.broadcast((tok[by_token], (len(tok) - by_token).astype(np.int64)))

    def keyed(labelled: DataFrame) -> DataFrame:
        return K.to_shards(labelled.select("s1", "label", "hub", "n", "toks").mapInArrow(K.lean(_index(heavy, shards)), "shard int, payload binary"), shards)

    tried = keyed(sets.withColumn("label", F.col("s1")).withColumn("hub", F.col("s1"))).mapInArrow(K.lean(_pivots), "x long, y long, count long, own long")
    met = tried.groupBy("x", "y").agg(F.sum("count").alias("count"), F.min("own").alias("own"))
    best = K.cut(met.groupBy("x").agg(F.max_by("y", F.struct("count", F.negative("own"), F.negative("y"))).alias("y")))
    stars = K.cut(_verified(best, sets))
    first = components(stars)
    grouped = best.union(best.select(F.col("y").alias("x"), "y")).groupBy("x", "y").agg(F.lit(1).alias("one")).select("x", F.col("y").alias("hub"))
    known = first.select(F.col("node").alias("x"), "label")
    member = grouped.join(known, "x", "left").select("x", "hub", F.coalesce("label", "x").alias("label"))
    size = member.join(sets.select(F.col("s1").alias("x"), "n"), "x").groupBy("hub").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.sum("n").alias("tokens"))
    split = size.filter("low <> high").select("hub", F.ceil(F.col("tokens") / TOKENS_A_PART).cast("int").alias("parts"))
    a = sets.select(F.col("s1").alias("x"), "n", F.col("toks").alias("x_toks"))
    h = sets.select(F.col("s1").alias("hub"), F.col("toks").alias("hub_toks")).join(first.select(F.col("node").alias("hub"), F.col("label").alias("hl")), "hub", "left")
    apart = member.join(split, "hub").join(a, "x").join(h, "hub")
    own = F.pmod(F.xxhash64("x"), F.col("parts")).cast("int")
    diff = apart.select("hub", "parts", own.alias("own"), "x", "n", "label", (F.col("label") != F.coalesce("hl", "hub")).alias("outside"), F.size("hub_toks").cast("long").alias("hub_size"), F.array_except("hub_toks", "x_toks").alias("lacks"), F.array_except("x_toks", "hub_toks").alias("adds"))
    # Parts of a group meet in pairs: the sets outside the hub's component in one, all sets in the other.
    numbers = F.sequence(F.lit(0), F.col("parts") - 1)
    met = F.transform(numbers, lambda i: F.struct(i.alias("i"), F.col("own").alias("j"), F.lit(0).alias("apart")))
    also = F.transform(numbers, lambda j: F.struct(F.col("own").alias("i"), j.alias("j"), F.lit(1).alias("apart")))
    dealt = diff.withColumn("place", F.explode(F.when(F.col("outside"), F.concat(met, also)).otherwise(met))).select("hub", "place.*", "x", "n", "label", "hub_size", "lacks", "adds")
    joined = K.cut(stars.union(dealt.groupBy("hub", "i", "j").applyInArrow(_hub_links, "x long, y long")))
    labels = components(joined)
    hubs = best.select(F.col("x").alias("s1"), F.col("y").alias("hub"))
    labelled = sets.join(labels, sets.s1 == labels.node, "left").join(hubs, "s1", "left").select("s1", "n", "toks", F.coalesce("label", "s1").alias("label"), F.coalesce("hub", "s1").alias("hub"))
    pairs = keyed(labelled).mapInArrow(K.lean(_between), "x long, y long, count long, nx long, ny long, open long")
    met = pairs.groupBy("x", "y").agg(F.sum("count").alias("count"), F.max("nx").alias("nx"), F.max("ny").alias("ny"), F.max("open").alias("open"))
    # Behind the prefix that ends first, a set has need(n) - 1 tokens left.
    least = F.ceil(F.lit(NUM) * (F.col("nx") + F.col("ny")) / F.lit(NUM + DEN))
    most = F.col("count") + F.ceil(F.lit(NUM) * F.greatest("nx", "ny") / F.lit(DEN)) - 1
    rest = met.filter((F.col("open") == 1) | (most >= least)).select("x", "y")
    return rows, K.cut(joined.union(_verified(rest, sets)))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id (the least doc_id of the component) of every row."""
    rows, links = similar_sets(docs)
    sets = rows.filter("n > 0").groupBy("s1", "s2").agg(F.min("doc_id").alias("first"))
    labels = components(links)
    joined = labels.join(sets, labels.node == sets.s1)
    group = K.cut(joined.join(joined.groupBy("label").agg(F.min("first").alias("least")), "label").select("s1", "s2", "least"))
    named = sets.join(group, ["s1", "s2"], "left").select(F.col("s1").alias("c1"), F.col("s2").alias("c2"), F.coalesce("least", "first").alias("component"))
    return rows.join(named, (rows.s1 == named.c1) & (rows.s2 == named.c2), "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))
