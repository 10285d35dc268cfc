import hashlib
import re

from abbrjoin.llm import decontaminate as D
from abbrjoin.llm.queries import op2_decontaminate

WORD = re.compile("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+")


def words(text):
    return WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


def brute(docs, items, width=13):
    out = []
    for i, t in docs:
        w = words(t)
        hit, found = [False] * len(w), set()
        for item, text in items:
            v = words(text)
            for k in range(max(1, len(v) - width + 1) if v else 0):
                part = v[k : k + width]
                for p in range(len(w) - len(part) + 1):
                    if w[p : p + len(part)] == part:
                        hit[p : p + len(part)] = [True] * len(part)
                        found.add(str(item))
        n = sum(hit)
        out.append((i, len(w), n, len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), n > 0 and 20 * n >= len(w)))
    return sorted(out, key=repr)


PASSAGE = "One two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen"
DOCS = [(1, None), (2, ""), (3, "!!!"), (4, f"x {PASSAGE.upper()}. y"), (5, PASSAGE.replace(" ", " -- ")), (6, "one two three"), (6, "Äb cd!"), (None, PASSAGE + " " + PASSAGE), (8, "tail " * 400 + PASSAGE)]
ITEMS = [(10, PASSAGE), (11, "Äb CD"), (12, None), (13, "..."), (14, "two three"), (14, "two three"), (9, PASSAGE[4:])]


def frames(spark):
    return spark.createDataFrame([(i, t, "z") for i, t in DOCS], "doc_id long, text string, hits string"), spark.createDataFrame(ITEMS, "item_id long, text string")


def digest(df):
    return sorted(((r.doc_id, r.n_words, r.n_hit, len(r["items"]), hashlib.sha256(",".join(r["items"]).encode()).hexdigest(), r.contaminated) for r in df.collect()), key=repr)


def test_edges(spark):
    docs, items = frames(spark)
    assert digest(D.decontaminate(docs, items)) == brute(DOCS, ITEMS)


def test_several_passes(spark):
    docs, items = frames(spark)
    assert digest(D.decontaminate(docs, items, group_bytes=300)) == brute(DOCS, ITEMS)


def test_spans_are_code_points(spark):
    text = "Écru: " + PASSAGE + "!"
    docs = spark.createDataFrame([(1, text)], "doc_id long, text string")
    items = spark.createDataFrame([(1, PASSAGE)], "item_id long, text string")
    (span,) = D.decontaminate(docs, items).first().spans
    assert text[span.start : span.end] == PASSAGE


def test_empty_tables(spark):
    docs, items = frames(spark)
    assert D.decontaminate(docs.limit(0), items).count() == 0
    assert all(r.n_hit == 0 and not r.contaminated for r in D.decontaminate(docs, items.limit(0)).collect())


def test_whole_table(spark, sf):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    got = op2_decontaminate(spark, sf).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated").collect()
    assert sorted(map(tuple, got), key=repr) == brute(docs, items)
