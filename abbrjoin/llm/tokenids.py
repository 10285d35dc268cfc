"""Whole texts to token ids with the tokenizers library, encoding each distinct piece of text once for each worker.

A byte-level BPE vocabulary with the usual pre-tokenising pattern never merges across the boundary before a space that
follows a visible character or precedes one. Texts are cut at those spaces, the pieces are hashed as whole arrays, and
only pieces not seen before go to the library; the others' ids come from a bounded cache. The ids equal those of the
whole text, which the tests hold against the library on every text of a table.
"""

from __future__ import annotations

from functools import lru_cache
from itertools import chain

import numpy as np

from abbrjoin.llm import kernels as K

CACHE_PIECES = 1 << 19
#: The name under which a worker keeps its encoders.
KEPT = "encoder"
#: The tokenizer file that the public package names.
VOCABULARY = "byte_bpe_50k.json"


def default_path() -> str:
    from abbrjoin import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


class Encoder:
    """ids of batches of texts; memory is bounded by the cache and by the batch.

    special_as_text: the strings of special tokens in a text are ordinary text; by default they get the special ids, as
    the library gives them.
    """

    def __init__(self, path: str, most: int = CACHE_PIECES, special_as_text: bool = False):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = special_as_text
        self.most = most
        self.kind = np.uint16 if self.library.get_vocab_size() <= 1 << 16 else np.uint32
        self._clear()

    def _clear(self) -> None:
        self.key = np.zeros(0, np.uint64)
        self.at = np.zeros(0, np.int64)
        self.size = np.zeros(0, np.int64)
        self.flat = np.zeros(0, self.kind)
        self.met = np.zeros(0, bool)

    def _make_room(self, more: int) -> None:
        """Before the cache would overflow, pieces go that were not met again since they were learnt or kept; all if that is too few."""
        keep = np.flatnonzero(self.met)
        if 2 * len(keep) + more > self.most:
            self._clear()
            return
        size = self.size[keep]
        self.flat = self.flat[K.ranges(self.at[keep], size)]
        self.key, self.at, self.size, self.met = self.key[keep], np.cumsum(size) - size, size, np.zeros(len(keep), bool)

    def _learn(self, key: np.ndarray, texts: list[str]) -> None:
        """key: sorted, none of them known."""
        got = [e.ids for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]
        size = np.fromiter(map(len, got), np.int64, len(got))
        at = len(self.flat) + np.cumsum(size) - size
        self.flat = np.concatenate([self.flat, np.fromiter(chain.from_iterable(got), self.kind, int(size.sum()))])
        where = np.searchsorted(self.key, key)
        self.key, self.at, self.size, self.met = np.insert(self.key, where, key), np.insert(self.at, where, at), np.insert(self.size, where, size), np.insert(self.met, where, False)

    def _known(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.key):
            return np.zeros(len(key), bool), np.zeros(len(key), np.int64)
        where = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        return self.key[where] == key, where

    @staticmethod
    def cuts(data: np.ndarray) -> np.ndarray:
        """Places of spaces before which the text can be cut. Bytes C3 to DF lead two-byte letters, none of them white."""
        visible = (data > 0x20) & (data < 0x7F)
        at = np.flatnonzero(data[1:-1] == 0x20) + 1
        lead = (data >= 0xC3) & (data <= 0xDF)
        before = visible[at - 1] | ((data[at - 1] >= 0x80) & lead[np.maximum(at - 2, 0)] & (at >= 2))
        after = visible[at + 1] | lead[at + 1]
        return at[before | after]

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all rows, and for each row how many it has."""
        ids, counts = [np.zeros(0, self.kind)], np.zeros(len(offsets) - 1, np.int64)
        for a, b in K.chunks(offsets):
            lo, hi = int(offsets[a]), int(offsets[b])
            stops = [lo, hi]
            if b - a == 1 and hi - lo > 2 * K.CHUNK_BYTES:  # a long text, cut where it can be
                places = self.cuts(data[lo:hi]) + lo
                stops = sorted({lo, hi, *(int(places[min(np.searchsorted(places, x), len(places) - 1)]) for x in range(lo + K.CHUNK_BYTES, hi, K.CHUNK_BYTES) if len(places))})
            for x, y in zip(stops[:-1], stops[1:], strict=True):
                own = np.clip(offsets[a : b + 1], x, y) - x
                got, n = self._chunk(data[x:y], own)
                ids.append(got)
                counts[a:b] += n
        return np.concatenate(ids), counts

    def _chunk(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(data):
            return np.zeros(0, self.kind), np.zeros(len(offsets) - 1, np.int64)
        mark = np.zeros(len(data), dtype=bool)
        mark[self.cuts(data)] = True
        begins = offsets[:-1]
        mark[begins[begins < offsets[1:]]] = True
        start = np.flatnonzero(mark)
        end = np.append(start[1:], len(data))
        key, first, of = np.unique(K.span_hash(K.prefix_hash(data), start, end), return_index=True, return_inverse=True)
        known, where = self._known(key)
        self.met[where[known]] = True
        if not known.all():
            if len(self.key) + int((~known).sum()) > self.most:
                self._make_room(len(key))
                known, _ = self._known(key)
            new = first[~known]
            raw = data.tobytes()
            self._learn(key[~known], [raw[s:e].decode("utf-8", "replace") for s, e in zip(start[new], end[new], strict=True)])
        _, where = self._known(key)
        at, size = self.at[where][of], self.size[where][of]
        total = np.concatenate(([0], np.cumsum(size)))
        return self.flat[K.ranges(at, size)], np.diff(total[np.searchsorted(start, offsets)])


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    """One for each worker process and vocabulary, kept between tasks."""
    K.keep(KEPT, encoder.cache_clear)
    return Encoder(path)
