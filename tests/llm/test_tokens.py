import zlib
from collections import defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from abbrjoin.llm import kernels as K
from abbrjoin.llm import packing, token_files
from abbrjoin.llm.queries import op5_best_two_fit, op8_token_files
from abbrjoin.llm.tokenids import Encoder, default_path


@pytest.fixture(scope="module")
def tool():
    return Encoder(default_path())


LIBRARY = Tokenizer.from_file(default_path())


def plain(tool, text):
    """By a tokenizer of the library's own, loaded apart."""
    return LIBRARY.encode(text or "", add_special_tokens=False).ids


def encode(tool, texts):
    import pyarrow as pa

    ids, n = tool.encode(*K.text_buffer(pa.array(texts, pa.string())))
    return [x.tolist() for x in np.split(ids, np.cumsum(n)[:-1])]


HARD = ["", " ", "  ", "a  b", "a \n b", "\n \n x", "é à  ü   x", "a　 b  c", "x <|endoftext|> y", "don't  it's 12 3", " lead", "trail ", "\t\t a", "日本 語 \U0001f600 z", "a\x1c b", "ß ñ. Ñ", "\u0085 \u0085a"]


def test_equals_the_library(tool):
    assert encode(tool, HARD) == [plain(tool, t) for t in HARD]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.text(alphabet=" \n\t 　abéñ'!1\U0001f600\u0085", max_size=25), min_size=1, max_size=4))
def test_random_texts(tool, texts):
    assert encode(tool, texts) == [plain(tool, t) for t in texts]


@settings(max_examples=200, deadline=None)
@given(st.lists(st.lists(st.sampled_from(["<|endoftext|>", "<|endoftext", "|>", " ", "  ", "a", "é", "!", "\n"]), max_size=9).map("".join), min_size=1, max_size=3))
def test_special_tokens_in_texts(tool, texts):
    assert encode(tool, texts) == [plain(tool, t) for t in texts]


def test_special_tokens_as_text():
    ids = encode(Encoder(default_path(), special_as_text=True), ["a <|endoftext|> b"])[0]
    assert 50256 not in ids and 50256 in plain(None, "a <|endoftext|> b")


def test_long_text_and_small_cache(monkeypatch):
    small = Encoder(default_path(), most=50)
    monkeypatch.setattr(K, "CHUNK_BYTES", 500)
    text = " ".join(f"word{i % 97} é{i}" for i in range(2000)) + "x" * 3000
    assert encode(small, [text, "a b"]) == [plain(small, text), plain(small, "a b")]


def test_whole_table_tokens(tool, spark, sf):
    texts = [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    assert encode(tool, texts) == [plain(tool, t) for t in texts]


def check_packed(rows, texts, tool):
    """Every document's ids, cut by the rule, once; sequences without gaps."""
    want = defaultdict(list)
    for i, t in texts:
        ids = [*plain(tool, t), 0]
        at = 0
        for k, n in enumerate(packing.piece_lengths(len(ids))):
            want[i].append((k, at, n, zlib.crc32(np.array(ids[at : at + n], "<u4").tobytes())))
            at += n
    got, places = defaultdict(list), defaultdict(list)
    for r in rows:
        got[r.doc_id].append((r.piece, r.start, r.length, r.ids_crc32))
        places[r.sequence_id].append((r.offset, r.length))
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}
    for held in places.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= 2048
    return len(places), sum(r.length for r in rows)


def test_packing_whole_table(spark, sf, tool):
    texts = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    n, total = check_packed(op5_best_two_fit(spark, sf).collect(), texts, tool)
    assert n <= -(-total // 2048) * 1.01 + 1


def test_packing_edges(spark, tool):
    texts = [(1, None), (1, ""), (None, "a b c"), (3, "word " * 5000), (4, "x " * 2047), (4, "x " * 2047)]
    df = spark.createDataFrame([(*t, 7) for t in texts], "doc_id long, text string, shard int")
    packed = packing.pack(df)
    check_packed(packed.collect(), texts, tool)
    assert packing.pack(df.limit(0)).count() == 0
    whole = packing.sequences(df.filter("doc_id = 3"), packing.pack(df.filter("doc_id = 3"))).collect()
    assert sum(len(r.ids) for r in whole) == len(plain(tool, texts[3][1])) + 1


def test_best_two_fit_beats_greedy():
    # Greedy takes 6, then 3: a gap of 1. Two pieces of 2 fit the place of the 3 exactly.
    bins, offsets = packing.best_two_fit(np.array([6, 3, 2, 2, 3]), 10)
    first = sorted(np.array([6, 3, 2, 2, 3])[bins == bins[0]].tolist())
    assert first == [2, 2, 6]
    assert bins.max() == 1


def test_elias_fano():
    rng = np.random.default_rng(3)
    for values in ([], [0], [5], [0, 0, 0], np.sort(rng.integers(0, 1 << 40, 2000)), np.cumsum(rng.integers(0, 3, 5000))):
        coded = token_files.EliasFano.of(np.array(values, dtype=np.uint64))
        again = token_files.EliasFano(coded.n, coded.low_bits, *coded.parts())
        assert again.slice(0, len(values)).tolist() == list(map(int, values))
        for i in range(0, len(values), 97):
            assert again.select(i) == int(values[i])
    ends = np.cumsum(rng.integers(100, 2000, 100_000))
    assert token_files.EliasFano.of(ends).size_bytes() * 8 < 14 * len(ends)


def check_files(rows, texts, tool):
    texts = sorted(texts, key=lambda r: (r[0] is not None, r[0], r[1] is not None, r[1] or ""))
    at, want = 0, []
    for i, t in texts:
        ids = [*plain(tool, t), 2]
        want.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert sorted(map(tuple, rows), key=lambda r: r[1]) == want


def test_files_whole_table(spark, sf, tool):
    texts = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    check_files(op8_token_files(spark, sf).select("doc_id", "start", "n_tokens", "ids_crc32").collect(), texts, tool)


def test_low_bits_in_chunks(monkeypatch):
    values = np.sort(np.random.default_rng(8).integers(0, 1 << 30, 3000)).astype(np.uint64)
    whole = token_files.EliasFano.of(values).parts()
    monkeypatch.setattr(token_files, "CODED_AT_ONCE", 64)
    assert token_files.EliasFano.of(values).parts() == whole


def test_a_repeated_task_finds_its_shard(spark, tmp_path):
    for _ in range(2):
        out = token_files.ShardWriter(f"file://{tmp_path}", "ids-000000.bin", 2)
        out.add(np.array([3, 5]), np.array([7, 2, 2]), np.array([2, 1]))
        assert out.close() == (2, 3)
    assert [p.name for p in tmp_path.iterdir()] == ["ids-000000.bin"]
    assert token_files.ShardReader(f"file://{tmp_path}", "ids-000000.bin").document(0).tolist() == [7, 2]


def test_files_edges(spark, tool):
    from pyspark.sql import functions as F

    texts = [(5, "b"), (5, "a"), (5, "a"), (None, "n"), (-7, None), (9, ""), (2**50, "w " * 3000)]
    df = spark.createDataFrame([(*t, "q") for t in texts], "doc_id long, text string, name string")
    folder = token_files.new_folder(spark)
    token_files.write(df, folder)
    check_files(token_files.read(spark, folder, most_ids=10).select("doc_id", "start", "n_tokens", F.crc32("ids")).collect(), texts, tool)
    (only,) = token_files.write(df.filter("doc_id = 5"), folder + "-one")
    shard = token_files.ShardReader(folder + "-one", only["name"])
    assert shard.document(2).tolist() == [*plain(tool, "b"), 2] and shard.doc_ids(1, 3) == [5, 5]
    empty = token_files.new_folder(spark)
    assert token_files.write(df.limit(0), empty) == []
    assert token_files.read(spark, empty).count() == 0


def test_a_lean_task_of_another_operator_drops_the_encoder():
    from abbrjoin.llm import kernels as K
    from abbrjoin.llm import tokenids

    tokenids.encoder(tokenids.default_path())
    assert list(K.lean(iter, tokenids.KEPT)([1])) == [1]
    assert tokenids.encoder.cache_info().currsize == 1
    assert list(K.lean(iter)([1])) == [1]
    assert tokenids.encoder.cache_info().currsize == 0
    tokenids.encoder(tokenids.default_path())
    K.forget()
    assert tokenids.encoder.cache_info().currsize == 0
