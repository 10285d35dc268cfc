"""Quality classifier by compression: two zstandard dictionaries, one from good and one from bad labelled text.

A text is cut into blocks; each block is compressed with both dictionaries. The score's feature is the difference of
the two compressed sizes, divided by their sum; the size with each dictionary relative to the text goes with it, since
a repetitive text compresses well with either. A logistic calibration turns the features into a probability.

Fitted on a bounded sample of labelled rows (``samples`` rows a class for the dictionaries, one block of each at a place
drawn from the id's hash; ``calibration`` rows for the calibration). Every row is scored over its whole text. Defined
results: a null or empty text has all features zero and gets the calibration's score for that; rows without labels, or
with a label other than 0 and 1, teach nothing; with labels of one class only, the score is that class's share.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from abbrjoin.llm import kernels as K

BLOCK, DICTIONARY, LEVEL = 4096, 65536, 3


def held_out(modulus: int, rest: int, column: str = "doc_id") -> Column:
    """Whether a row is held out: crc32 of the id as text. A null id is not."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % modulus == rest, F.lit(False))


@dataclass
class Model:
    good: bytes
    bad: bytes
    weights: np.ndarray
    block: int = BLOCK


def features(data: bytes, tools: list[zstandard.ZstdCompressor], block: int = BLOCK) -> tuple[float, float, float]:
    """(bad - good) / (bad + good) of the compressed sizes of all blocks, and good, bad sizes relative to the text."""
    if not data:
        return 0.0, 0.0, 0.0
    good = bad = 0
    for i in range(0, len(data), block):
        piece = data[i : i + block]
        good += len(tools[0].compress(piece))
        bad += len(tools[1].compress(piece))
    return (bad - good) / (bad + good), good / len(data), bad / len(data)


def _tools(good: bytes, bad: bytes) -> list[zstandard.ZstdCompressor]:
    made = []
    for raw in (good, bad):
        book = zstandard.ZstdCompressionDict(raw)
        book.precompute_compress(level=LEVEL)
        made.append(zstandard.ZstdCompressor(dict_data=book, write_content_size=False, write_dict_id=False))
    return made


def _measured(good: bytes, bad: bytes, block: int):
    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tools = None
        for batch in batches:
            tools = tools or _tools(good, bad)
            data, offsets = K.text_buffer(batch.column("text"))
            data = data.tobytes()
            x = np.array([features(data[a:b], tools, block) for a, b in zip(offsets[:-1], offsets[1:], strict=True)]).reshape(-1, 3)
            kept = [(c, batch.column(i)) for i, c in enumerate(batch.schema.names) if c != "text"]
            yield pa.RecordBatch.from_arrays([*[v for _, v in kept], pa.array(x[:, 0]), pa.array(x[:, 1]), pa.array(x[:, 2])], names=[*[c for c, _ in kept], "margin", "as_good", "as_bad"])

    return over


def measure(df: DataFrame, good: bytes, bad: bytes, block: int = BLOCK) -> DataFrame:
    """The features of every row beside its other columns."""
    K.bound_batches(df.sparkSession)
    rest = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema if f.name != "text")
    return df.mapInArrow(K.lean(_measured(good, bad, block)), f"{rest}, margin double, as_good double, as_bad double")


def _design(x: np.ndarray) -> np.ndarray:
    return np.column_stack([np.ones(len(x)), x[:, 0] * 20, x[:, 0] * np.abs(x[:, 0]) * 100, x[:, 1], x[:, 2]])


def calibrated(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, steps: int = 30) -> np.ndarray:
    """Logistic regression by Newton steps, classes weighted as they come."""
    a, w = _design(x), np.zeros(5)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        hess = (a * (p * (1 - p))[:, None]).T @ a + ridge * len(a) * np.eye(5)
        step = np.linalg.solve(hess, a.T @ (y - p) - ridge * len(a) * w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    return w


def _dictionary(samples: list[bytes]) -> bytes:
    """A trained dictionary; too few samples to train on serve as a raw one."""
    samples = [s for s in samples if len(s) >= 8]
    try:
        return zstandard.train_dictionary(min(DICTIONARY, max(1024, sum(map(len, samples)) // 8)), samples, k=256, d=8).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b"".join(samples)[-DICTIONARY:] or b"\n"


def fit(docs: DataFrame, labels: DataFrame, train: Column | None = None, label: str = "quality", samples: int = 2500, calibration: int = 24000, block: int = BLOCK) -> Model:
    """Dictionaries and calibration from labelled rows; train: which rows of docs may teach."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(f"`{label}`").cast("int").alias("label")).filter("label in (0, 1)").dropDuplicates(["doc_id"])
    if train is not None:
        rows, known = rows.filter(train), known.filter(train)
    order = F.xxhash64("doc_id")
    picked = [known.filter(F.col("label") == value).orderBy(order, "doc_id").limit(samples).select("doc_id", "label") for value in (1, 0)]
    joined = rows.join(F.broadcast(picked[0].unionByName(picked[1])), "doc_id")  # at most 2 * samples rows
    place = F.greatest(F.lit(1), F.pmod(order, F.greatest(F.length("text") - block, F.lit(1))).cast("int"))
    got = joined.select("label", F.substring("text", place, F.lit(block)).alias("piece")).filter("piece is not null").collect()
    good, bad = (_dictionary(sorted(r.piece.encode() for r in got if r.label == v)) for v in (1, 0))
    # Drawn from all labelled rows alike, so that classes keep their proportion and scores are probabilities.
    chosen = known.orderBy(F.xxhash64("doc_id", F.lit("calibration")), "doc_id").limit(calibration)
    seen = measure(rows.join(F.broadcast(chosen), "doc_id").select("label", "text"), good, bad, block).collect()
    y = np.array([r.label for r in seen], float)
    if len(set(y)) < 2:
        p = (y.sum() + 0.5) / (len(y) + 1)
        return Model(good, bad, np.array([np.log(p / (1 - p)), 0, 0, 0, 0]), block)
    return Model(good, bad, calibrated(np.array([[r.margin, r.as_good, r.as_bad] for r in seen]), y), block)


def score(docs: DataFrame, model: Model, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, margin, score (0 to 1, higher: better text); with carry, also a struct of those columns."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *([F.struct(*[F.col(f"`{c}`") for c in carry]).alias("carried")] if carry else []))
    w = [float(v) for v in model.weights]
    m = F.col("margin")
    z = w[0] + w[1] * 20 * m + w[2] * 100 * m * F.abs(m) + w[3] * F.col("as_good") + w[4] * F.col("as_bad")
    return measure(own, model.good, model.bad, model.block).select("doc_id", *(["carried"] if carry else []), "margin", (1 / (1 + F.exp(-F.greatest(F.least(z, F.lit(30.0)), F.lit(-30.0))))).alias("score"))


def crc(doc_id: int) -> int:
    return zlib.crc32(str(doc_id).encode())
