"""Language-model scoring by masked pseudo-likelihood.

A network sees the ``side`` words before and after a place, not the word itself, and predicts it. The sum over all places
of the log probability of the word there scores a document; per word it tells fluent text from noise.

Vocabulary: the ``classes`` * ``members`` - 1 most frequent words of the whole corpus by exact counts have ids of their
own, and one id stands for all others; position 0 pads. This list grows with the root of the number of distinct words.
The output is a two-step softmax, first the word's class and then the word in it, so a place costs classes + members
outputs. Words go to classes by the rank of their frequency.

A word outside the list has the probability of the common id times its exact share among the occurrences of such words;
all words that the corpus lacks count as one further occurrence. Shares of the ``direct`` most frequent words are
broadcast, those of rarer ones that repeat are joined by hash, and a word that occurs once needs no count.

Training starts from output biases at the logs of the exact shares. Each partition trains a copy of the network with
Adam; the copies are averaged, weighted by the places they saw, parameter block by parameter block. Rounds repeat this, and
all rounds together see every place of every text: a round takes those whose number in the text leaves its own number,
divided by the rounds. A partition of few places goes over all of its own again until it has ``batches`` batches. What is
gathered grows with the number of partitions, what comes to the driver is one network.

Defined results: a null text or one without words has no places, a sum of 0 and a null mean; each row of documents gives
one row.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K
from abbrjoin.llm.decontaminate import SPLITS

#: Classes, and members of a class, that the network has at least.
CLASSES, MEMBERS, WIDTH, SIDE = 80, 80, 16, 2
#: Rounds, batches of a partition in a round at least, places of a batch.
ROUNDS, BATCHES, BATCH = 2, 8, 8192
PLACES_AT_ONCE = 1 << 15
#: Rows of a matrix of outputs that is held at once, so that it stays in a core's cache.
ROWS_AT_ONCE = 1 << 10
#: Words that a task sums before it passes their counts on.
WORDS_AT_ONCE = 1 << 22
#: Words whose counts are broadcast; the counts of others are joined.
DIRECT = 1 << 18


@dataclass
class Network:
    """embedding: ids + 1 by width; hidden: 2 * side * width by width; to_class: width + 1 by classes; to_word: classes by width + 1 by members."""

    embedding: np.ndarray
    hidden: np.ndarray
    to_class: np.ndarray
    to_word: np.ndarray

    @classmethod
    def new(cls, classes: int = CLASSES, members: int = MEMBERS, width: int = WIDTH, side: int = SIDE, seed: int = 1) -> Network:
        rng = np.random.default_rng(seed)
        size = lambda *s: (rng.standard_normal(s) * 0.1).astype(np.float32)
        return cls(size(classes * members + 1, width), size(2 * side * width, width), np.zeros((width + 1, classes), np.float32), np.zeros((classes, width + 1, members), np.float32))

    def blocks(self) -> list[np.ndarray]:
        return [self.embedding, self.hidden, self.to_class, self.to_word]

    @property
    def side(self) -> int:
        return len(self.hidden) // (2 * self.embedding.shape[1])

    @property
    def members(self) -> int:
        return self.to_word.shape[2]


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of the words of all rows, and the number of words before each row."""
    own = K.LOWER[data]
    start, end, before = K.words(own, offsets, SPLITS)
    return K.span_hash(K.prefix_hash(own), start, end), before


def looked_up(h: np.ndarray, known: np.ndarray, values: np.ndarray, missing: float) -> np.ndarray:
    """The value of each hash, ``missing`` for hashes that are not known. known: sorted hashes."""
    out = np.full(len(h), missing, values.dtype)
    if not len(known) or not len(h):
        return out
    # Hashes are even, so a table by their first bits leaves few places to look at.
    bits = np.uint64(64 - min(20, max(1, 2 + len(known).bit_length())))
    first = np.searchsorted(known >> bits, np.arange((1 << (64 - int(bits))) + 1, dtype=np.uint64)).astype(np.int32)
    bucket = (h >> bits).astype(np.int32)
    at = first[bucket]
    todo = np.flatnonzero(at < first[bucket + 1])
    at, stop, h = at[todo], first[bucket[todo] + 1], h[todo]
    while len(todo):
        hit = known[at] == h
        out[todo[hit]] = values[at[hit]]
        at += 1
        left = np.flatnonzero(~hit & (at < stop))
        todo, at, stop, h = todo[left], at[left], stop[left], h[left]
    return out


def vocabulary_ids(data: np.ndarray, offsets: np.ndarray, known: np.ndarray, id_of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The word ids of all rows, 1 for words outside the vocabulary, and the number of words before each row. known: sorted hashes."""
    h, before = word_hashes(data, offsets)
    return looked_up(h, known, id_of, 1), before


def padded(ids: np.ndarray, before: np.ndarray, side: int) -> tuple[np.ndarray, np.ndarray]:
    """The ids with side zeros before, between and behind the rows, and by place where the ids around it begin there."""
    begin = np.arange(len(ids)) + side * np.repeat(np.arange(len(before) - 1), np.diff(before))
    out = np.zeros(len(ids) + side * len(before), np.int32)
    out[begin + side] = ids
    return out, begin


def contexts(ids: np.ndarray, begin: np.ndarray, side: int) -> np.ndarray:
    """The 2 * side ids around places that begin there in padded ids, 0 beyond the row."""
    return ids[begin[:, None] + np.array([*range(side), *range(side + 1, 2 * side + 1)])]


def _exp(z: np.ndarray, bound: float) -> tuple[np.ndarray, np.ndarray]:
    """exp(z - shift), in place of z, and shift by row; 0 where logits, at most ``bound`` in size, are safe as they are."""
    if bound < 40:
        return np.exp(z, out=z), np.zeros(1, z.dtype)
    shift = z.max(axis=1)
    z -= shift[:, None]
    return np.exp(z, out=z), shift


def _bound(weights: np.ndarray) -> float:
    """The greatest size of a logit: activations are within -1 and 1."""
    return float(np.abs(weights).sum(axis=-2).max())


def _hidden(net: Network, around: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    x = net.embedding[around].reshape(len(around), -1)
    h = np.empty((len(x), net.hidden.shape[1] + 1), x.dtype)
    np.tanh(x @ net.hidden, out=h[:, :-1])
    h[:, -1] = 1
    return x, h


def _log_chosen(h: np.ndarray, weights: np.ndarray, chosen: np.ndarray, bound: float) -> np.ndarray:
    """log of the softmax of h @ weights at one column of each row."""
    out, ones = np.empty(len(h), h.dtype), np.ones(weights.shape[1], h.dtype)
    for a in range(0, len(h), ROWS_AT_ONCE):
        z = h[a : a + ROWS_AT_ONCE] @ weights
        own = z[np.arange(len(z)), chosen[a : a + ROWS_AT_ONCE]]
        e, shift = _exp(z, bound)
        out[a : a + ROWS_AT_ONCE] = own - shift - np.log(e @ ones)
    return out


def log_probabilities(net: Network, around: np.ndarray, target: np.ndarray) -> np.ndarray:
    """log P(target | around) of each place; targets from 1."""
    _, h = _hidden(net, around)
    group, member = np.divmod(target - 1, net.members)
    out = _log_chosen(h, net.to_class, group, _bound(net.to_class)).astype(np.float64)
    bound = _bound(net.to_word)
    order = np.argsort(_short(group, net.to_class.shape[1]), kind="stable")
    new = K.starts_of(group[order])
    h, member = h[order], member[order]
    within = np.empty(len(order))
    for a, b in zip(new, [*new[1:], len(order)], strict=True):
        within[a:b] = _log_chosen(h[a:b], net.to_word[group[order[a]]], member[a:b], bound)
    out[order] += within
    return out


def _short(x: np.ndarray, n: int) -> np.ndarray:
    """Numbers below n in as few bytes as they take, of which the shortest are sorted fastest."""
    return x.astype(np.min_scalar_type(n))


def _slopes(h: np.ndarray, weights: np.ndarray, chosen: np.ndarray, bound: float) -> np.ndarray:
    """Softmax of h @ weights, less one at the chosen column of each row."""
    p, _ = _exp(h @ weights, bound)
    p *= (1 / (p @ np.ones(p.shape[1], p.dtype)))[:, None]
    p[np.arange(len(p)), chosen] -= 1
    return p


def gradients(net: Network, around: np.ndarray, target: np.ndarray) -> list[np.ndarray]:
    """Of the mean negative log probability, by block of parameters."""
    n = len(target)
    group, member = np.divmod(target - 1, net.members)
    order = np.argsort(_short(group, net.to_class.shape[1]), kind="stable")
    around, group, member = around[order], group[order], member[order]
    x, h = _hidden(net, around)
    to_class, dh, bound = np.zeros_like(net.to_class), np.empty_like(h), _bound(net.to_class)
    for a in range(0, n, ROWS_AT_ONCE):
        rows = slice(a, a + ROWS_AT_ONCE)
        p = _slopes(h[rows], net.to_class, group[rows], bound)
        to_class += h[rows].T @ p
        dh[rows] = p @ net.to_class.T
    to_word = np.zeros_like(net.to_word)
    bound = _bound(net.to_word)
    new = K.starts_of(group)
    for a, b in zip(new, [*new[1:], n], strict=True):
        g = group[a]
        q = _slopes(h[a:b], net.to_word[g], member[a:b], bound)
        to_word[g] = h[a:b].T @ q
        dh[a:b] += q @ net.to_word[g].T
    da = dh[:, :-1] * (1 - h[:, :-1] ** 2)
    dx = (da @ net.hidden.T).reshape(around.size, -1)
    embedding, ids = np.empty_like(net.embedding), around.reshape(-1)
    for k, column in enumerate(np.ascontiguousarray(dx.T)):
        embedding[:, k] = np.bincount(ids, column, len(embedding))
    found = [embedding, x.T @ da, to_class, to_word]
    for g in found:
        g /= max(n, 1)
    return found


def adam(net: Network, batches: Iterator[tuple[np.ndarray, np.ndarray]], rate: float = 0.01) -> int:
    """Trains the network in place; the number of places seen."""
    first, second = [np.zeros_like(b) for b in net.blocks()], [np.zeros_like(b) for b in net.blocks()]
    seen = 0
    for t, (around, target) in enumerate(batches, 1):
        for block, m, v, g in zip(net.blocks(), first, second, gradients(net, around, target), strict=True):
            m *= 0.9
            m += 0.1 * g
            np.square(g, out=g)
            g *= 0.001
            v *= 0.999
            v += g
            np.divide(v, 1 - 0.999**t, out=g)
            np.sqrt(g, out=g)
            g += 1e-7
            np.divide(m, g, out=g)
            g *= rate / (1 - 0.9**t)
            block -= g
        seen += len(target)
    return seen


@dataclass
class Model:
    """known, id_of: the list, occurrences: its words' counts by id. others, log_count: broadcast words outside it, by sorted hash. rest: occurrences of all words outside it. tail: h, log_count of further ones that repeat."""

    known: np.ndarray
    id_of: np.ndarray
    net: Network
    others: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint64))
    log_count: np.ndarray = field(default_factory=lambda: np.zeros(0))
    rest: int = 0
    tail: DataFrame | None = None
    occurrences: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))

    def with_shares(self) -> Model:
        """The network with output biases at the logs of the words' shares, where training starts."""
        classes, _, members = self.net.to_word.shape
        n = np.ones(classes * members)
        n[: 1 + len(self.occurrences)] += [self.rest, *self.occurrences]
        n = n.reshape(classes, members)
        to_class, to_word = self.net.to_class.copy(), self.net.to_word.copy()
        to_class[-1] = np.log(n.sum(axis=1) / n.sum())
        to_word[:, -1, :] = np.log(n / n.sum(axis=1, keepdims=True))
        return replace(self, net=replace(self.net, to_class=to_class, to_word=to_word))


def count_words(docs: DataFrame) -> DataFrame:
    """h, n: hash and exact number of occurrences of every word of the corpus; each task sums its own first."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: list[np.ndarray] = []
        held = 0

        def summed() -> pa.RecordBatch:
            h, n = np.unique(np.concatenate([np.zeros(0, np.uint64), *found]), return_counts=True)
            return pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], names=["h", "n"])

        for batch in batches:
            data, offsets = K.text_buffer(batch.column("text"))
            for a, b in K.chunks(offsets):
                own = K.LOWER[data[offsets[a] : offsets[b]]]
                start, end, _ = K.words(own, offsets[a : b + 1] - offsets[a], SPLITS)
                found.append(K.span_hash(K.prefix_hash(own), start, end))
                held += len(start)
                if held >= WORDS_AT_ONCE:
                    yield summed()
                    found, held = [], 0
        if held:
            yield summed()

    return docs.select(F.col("text").cast("string").alias("text")).mapInArrow(over, "h long, n long").groupBy("h").agg(F.sum("n").alias("n"))


def _spread(batches: Iterator[pa.RecordBatch], model: Model, least: int, turn: int, rounds: int, size: int, seed: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Training batches of every place of the partition that is this round's, shuffled in pieces of about a megabyte; all of them again, as often as it takes to have the least number of batches."""
    rng, side = np.random.default_rng(seed), model.net.side
    around, target = np.zeros((0, 2 * side), np.int32), np.zeros(0, np.int64)
    first, n = [], 0
    for batch in batches:
        data, offsets = K.text_buffer(batch.column("text"))
        for a, b in K.chunks(offsets):
            ids, before = vocabulary_ids(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], model.known, model.id_of)
            number = np.arange(len(ids)) - np.repeat(before[:-1], np.diff(before))
            places = rng.permutation(np.flatnonzero(number % rounds == turn))
            flat, begin = padded(ids, before, side)
            for x in range(0, len(places), size):
                own = places[x : x + size]
                # What does not fill a batch goes with the next piece, so that all places weigh the same.
                around, target = np.concatenate([around, contexts(flat, begin[own], side)]), np.concatenate([target, ids[own]])
                if len(target) >= size:
                    if n < least:
                        first.append((around[:size], target[:size]))
                    yield around[:size], target[:size]
                    around, target, n = around[size:], target[size:], n + 1
    if len(target):
        first.append((around, target))
        yield around, target
        n += 1
    for _ in range(-(-least // n) - 1 if n else 0):
        yield from first


def sides(words: int, least: int) -> int:
    """Classes, and members of a class, for so many distinct words: the list grows with their root."""
    return max(least, int(np.ceil(np.sqrt(8 * np.sqrt(words)))))


def counted(docs: DataFrame, classes: int | None, members: int | None, width: int, side: int, direct: int) -> Model:
    """The untrained model with the exact counts of all words."""
    counts = K.cut(count_words(docs))
    # A row for each distinct count, of which there are at most the root of twice the words.
    steps = sorted(((r.n, r.words) for r in counts.groupBy("n").agg(F.count("*").alias("words")).collect()), reverse=True)
    distinct, occurrences = sum(w for _, w in steps), sum(n * w for n, w in steps)
    classes, members = classes or sides(distinct, CLASSES), members or sides(distinct, MEMBERS)
    size = classes * members - 1
    least, have = (steps[0][0] if steps else 0) + 1, 0
    for n, words in steps:
        have += words
        if have > max(direct, size):
            break
        least = n
    got = counts.filter(F.col("n") >= least).select("h", "n").toArrow()
    h, n = (got.column(c).to_numpy() for c in ("h", "n"))
    order = np.lexsort((h, -n))
    h, n = h[order].view(np.uint64), n[order]
    rank, other = np.argsort(h[:size]), np.argsort(h[size:])
    tail = counts.filter((F.col("n") > 1) & (F.col("n") < least)).select("h", F.log(F.col("n").cast("double")).alias("log_count")) if least > 2 else None
    return Model(h[:size][rank], rank + 2, Network.new(classes, members, width, side), h[size:][other], np.log(n[size:][other]), int(occurrences - n[:size].sum()), tail, n[:size])


def fit(docs: DataFrame, rounds: int = ROUNDS, batches: int = BATCHES, classes: int | None = None, members: int | None = None, width: int = WIDTH, side: int = SIDE, direct: int = DIRECT) -> Model:
    """Counts the corpus's words, then trains rounds of averaged copies over all partitions. classes, members: by the number of distinct words if not given."""
    K.bound_batches(docs.sparkSession)
    spark, own = docs.sparkSession, docs.select(F.col("text").cast("string").alias("text"))
    model = counted(own, classes, members, width, side, direct)
    model = model.with_shares() if rounds else model
    shapes = [b.shape for b in model.net.blocks()]
    for turn in range(rounds):
        held = spark.sparkContext.broadcast(Model(model.known, model.id_of, model.net))

        def local(parts: Iterator[pa.RecordBatch], held=held, turn=turn) -> Iterator[pa.RecordBatch]:
            from pyspark import TaskContext

            start = held.value
            mine = Model(start.known, start.id_of, Network(*[b.copy() for b in start.net.blocks()]))
            n = adam(mine.net, _spread(parts, mine, batches, turn, rounds, BATCH, 1000 * turn + TaskContext.get().partitionId()))
            if n:
                yield pa.RecordBatch.from_arrays([pa.array(range(4), pa.int32()), pa.array([n] * 4, pa.int64()), pa.array([(b.astype(np.float64) * n).astype(np.float32).tobytes() for b in mine.net.blocks()], pa.binary())], names=["block", "n", "payload"])

        def summed(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total: dict[int, list] = {}
            for batch in parts:
                for k, n, raw in zip(*(batch.column(c).to_pylist() for c in ("block", "n", "payload")), strict=True):
                    have = total.setdefault(k, [0, 0.0])
                    have[0] += n
                    have[1] = have[1] + np.frombuffer(raw, np.float32).astype(np.float64)
            if total:
                yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([v[0] for v in total.values()], pa.int64()), pa.array([v[1].astype(np.float32).tobytes() for v in total.values()], pa.binary())], names=["block", "n", "payload"])

        schema = "block int, n long, payload binary"
        copies = own.mapInArrow(K.lean(local), schema)
        # Sums of some copies first, so that no task reads all of them.
        some = copies.repartition(K.partitions(spark)).mapInArrow(summed, schema)
        got = some.repartitionById(4, F.col("block")).mapInArrow(summed, schema).collect()
        if len(got) == 4:
            mean = {r.block: np.frombuffer(r.payload, np.float32) / r.n for r in got}
            model = replace(model, net=Network(*[mean[k].reshape(s).astype(np.float32) for k, s in enumerate(shapes)]))
    return model


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, n_words, log_likelihood (sum over all places), mean_log_likelihood."""
    held, joined = docs.sparkSession.sparkContext.broadcast(replace(model, tail=None)), model.tail is not None

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        own, done = held.value, TaskContext.get().partitionId() << 33
        for batch in batches:
            data, offsets = K.text_buffer(batch.column("text"))
            sums, counts, far_rows, far = [np.zeros(0)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)]
            for a, b in K.chunks(offsets):
                h, before = word_hashes(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
                ids = looked_up(h, own.known, own.id_of, 1)
                got, (flat, begin) = [np.zeros(0)], padded(ids, before, own.net.side)
                for x in range(0, len(ids), PLACES_AT_ONCE):
                    y = x + PLACES_AT_ONCE
                    got.append(log_probabilities(own.net, contexts(flat, begin[x:y], own.net.side), ids[x:y]))
                found, row, outside = np.concatenate(got), np.repeat(np.arange(b - a), np.diff(before)), np.flatnonzero(ids == 1)
                share = looked_up(h[outside], own.others, own.log_count, -1.0)
                found[outside] += np.maximum(share, 0) - np.log(own.rest + 1)
                far_rows.append(row[outside[share < 0]] + a)
                far.append(h[outside[share < 0]])
                sums.append(np.bincount(row, weights=found, minlength=b - a))
                counts.append(np.diff(before))
            n, total = np.concatenate(counts), np.concatenate(sums)
            if not joined:
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n), pa.array(total), pa.array(total / np.maximum(n, 1), mask=n == 0)], names=["doc_id", "n_words", "log_likelihood", "mean_log_likelihood"])
                continue
            # A row of the text under a hash of its own, with its sum, and a row for each of its words whose count is to be joined.
            rows, words, key = len(n), np.concatenate(far), done + np.arange(len(n))
            done += rows
            text, empty = np.arange(rows + len(words)) < rows, np.zeros(len(words), np.int64)
            at = np.concatenate([key, key[np.concatenate(far_rows)]])
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(np.concatenate([K.mix(key.astype(np.uint64)), words]).view(np.int64)), pa.array(~text), pa.concat_arrays([batch.column("doc_id"), pa.nulls(len(words), pa.int64())]), pa.array(np.concatenate([n, empty])), pa.array(np.concatenate([total, empty]))], names=["key", "h", "word", "doc_id", "n_words", "log_likelihood"])

    rows = K.clean_ids(docs, "doc_id", "text")
    if not joined:
        return rows.mapInArrow(over, "doc_id long, n_words long, log_likelihood double, mean_log_likelihood double")
    parts = rows.mapInArrow(over, "key long, h long, word boolean, doc_id long, n_words long, log_likelihood double").join(model.tail, "h", "left")
    gain = F.when(F.col("word"), F.coalesce("log_count", F.lit(0.0))).otherwise(F.col("log_likelihood"))
    summed = parts.groupBy("key").agg(F.max("doc_id").alias("doc_id"), F.sum("n_words").alias("n_words"), F.sum(gain).alias("log_likelihood"))
    return summed.select("doc_id", "n_words", "log_likelihood", F.when(F.col("n_words") > 0, F.col("log_likelihood") / F.col("n_words")).alias("mean_log_likelihood"))
