"""Registered queries against brute force in the other engine, and properties of the Spark plans."""

import datetime

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from abbrjoin.functions import measures as M
from abbrjoin.functions.strings import tokenize
from abbrjoin.operators import applicable, candidates, learn, refine, results, signatures
from abbrjoin.operators import rules as R
from abbrjoin.plans import baselines, join, metrics
from abbrjoin.sources import views as V

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: A few of each family; the driver compares them all.
SAMPLE = ["m1_tokenize_catalog", "m2_spans", "m3_rules_directed", "m4_applicable", "m5_derived_strings", "m7b_osd_dice", "m8b_prefix_len", "m8c_prefix_signature", "m9a_union_signature_enumerated", "m10c_candidates_prefix", "m13c_b1_jaccard_join", "m15a_learn_naive", "m15b_learn_trie", "m15c_learn_delta_1", "m15d_learn_sharded", "m16a_refine_default", "b2_rewrite_both", "b3_expand_both_exact", "c2_c3_dictionary_stats", "c8_search_space", "j11_interval_join", "a4_cube", "n3_neighbours", "o5_except_all", "e2_arrays", "t9_sessions", "d1_sql_functions", "d3_table_functions", "u1_clusters", "s2_dictionary_csv", "t6_stream_token_counts", "t1_stream_match", "t2_stream_windows", "t3_stream_sessions", "u3_deduplicated", "u6_lookup", "m9g_sequence_mode"]


def value(x):
    if isinstance(x, float):
        return f"{x:.6g}"
    if isinstance(x, (list, tuple)):
        return "[" + ",".join(map(value, x)) + "]"
    if isinstance(x, datetime.datetime):
        return x.replace(tzinfo=None).isoformat()
    return str(x)


def canonical(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(tuple(value(r[i]) for i in order) for r in rows), sorted(columns)


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    c.execute("set timezone = 'UTC'")
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", SAMPLE)
def test_oracle(spark, sf, duck, name):
    df = entry.queries()[name](spark, sf)
    got = duck.execute(entry.oracle_sql()[name])
    assert canonical(df.collect(), df.columns) == canonical(got.fetchall(), [d[0] for d in got.description])


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).columns == ["s1", "s2", "sim"]


def test_edges(spark):
    """Null, empty and punctuation-only strings are no members; equal strings are one; an empty dictionary gives Jaccard; a threshold of 1 works."""
    df = spark.createDataFrame([(None,), ("",), ("...",), ("One  two",), ("one two",), ("two one",), ("x",)], "s string")
    s = tokenize(df, "s")
    assert sorted(r.norm for r in s.collect()) == ["one two", "two one", "x"]
    none = R.from_pairs(spark, [])
    assert [(r.s1, r.s2, r.sim) for r in join.named(join.self_join(s, "1", none), s).collect()] == [("one two", "two one", 1.0)]
    assert join.self_join(s.limit(0), "0.7", none).count() == 0
    assert metrics.prf(s.select(F.col("str_id").alias("id1"), F.col("str_id").alias("id2")), spark.createDataFrame([], "id1 long, id2 long")).first()[3:] == (0.0, 0.0, 0.0)
    with pytest.raises(ValueError, match="needs"):
        join.self_join(df, "0.7", none)


def test_filter_loses_nothing(spark):
    s, rules = V.examples(spark), R.from_pairs(spark, V.EXAMPLE_RULES)
    for theta in ("0.5", "0.7", "0.9"):
        a = join.self_join(s, theta, rules, "exact").select("id1", "id2", "sim")
        b = baselines.exact_join(s, rules, theta).select("id1", "id2", "sim")
        assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_synonyms_of_several_tokens(spark):
    s = tokenize(spark.createDataFrame([("new york city hall",), ("big apple city hall",), ("city hall",)], "s string"), "s")
    got = join.named(join.self_join(s, "0.9", R.from_pairs(spark, [("new york", "big apple")])), s).collect()
    assert [(r.s1, r.s2, r.sim) for r in got] == [("big apple city hall", "new york city hall", 1.0)]


def test_refiner_examples(spark):
    pairs = [("te", "database"), ("ia", "information"), ("ay", "dictionary"), ("daper", "dept of athletics phys ed recreation"), ("hst", "health sciences technology"), ("harvd", "harvard"), ("us", "urban studies"), ("mgmt", "management"), ("activ", "activities"), ("of", "dept of")]
    got = {r.abbr for r in refine.apply(R.from_pairs(spark, pairs)).collect()}
    assert got == {"daper", "hst", "harvd", "us", "mgmt", "activ"}


def test_learned_rules_join_the_examples(spark):
    """Rules learned from the strings themselves join pairs that plain Jaccard does not."""
    s = V.examples(spark)
    found = {(r.s1, r.s2) for r in join.named(join.self_join(s, "0.7", "lcs"), s).collect()}
    want = {("camp activ compl", "campus activities complex"), ("us and p", "urban studies and planning"), ("harvard mit division of hst", "mit harvd division of health sciences technology"), ("daper", "dept of athletics phys ed recreation")}
    assert {tuple(sorted(p)) for p in want} <= found
    assert baselines.jaccard_join(s, "0.7").count() == 0


def test_explain_and_lookup(spark):
    got = results.explain_pair("us and p", "urban studies and planning", [("us", "urban studies"), ("p", "planning")])
    assert (got["inter"], got["uni"], len(got["applied"])) == (4, 4, 2)
    s, rules = V.examples(spark), R.from_pairs(spark, V.EXAMPLE_RULES)
    held = applicable.prepare(s, rules).cache()
    pf, u = signatures.prefix(held, "0.7"), signatures.union_sig(held, "0.7")
    got = {r.norm: r.sim for r in results.match_one("us and p", held, pf, u, rules).collect()}
    assert got["urban studies and planning"] == got["us and p"] == 1.0


def random_case(seed):
    import random

    rng = random.Random(seed)
    words = [f"w{i}" for i in range(12)]
    rules = [(f"a{i}", " ".join(rng.sample(words + ["x1 y1", "x2"], rng.randint(1, 4)))) for i in range(6)] + [("abc", "p1 q1 r1 s1 t1")]
    strings = {" ".join(rng.sample(words + [r[0] for r in rules], rng.randint(1, 5))) for _ in range(30)} | {"abc", "abc w1"}
    texts = {" ".join(rng.sample(words + [r[0] for r in rules], rng.randint(1, 5))) for _ in range(8)} | {"p1 q1 r1 s1", "p1 q1 r1 s1 t1 w1", "abc"}
    return rules, sorted(strings), sorted(texts)


def best_sim(a, b, rules):
    from abbrjoin.kernels import derive, greedy

    x, y = a.split(), b.split()
    ways = [greedy.verify(p, derive.occurrences(p, rules), q, tuple(greedy.TIES), floor=True) for p, q in ((x, y), (y, x))]
    return max(i / u for i, u in ways)


@pytest.mark.parametrize("seed", [1, 2])
def test_lookup_and_stream_match_lose_nothing(spark, seed):
    """Every pair that verification accepts, both ways, is found: also where only the reference is rewritten, and in part."""
    from abbrjoin.streaming.match import matched

    pairs, strings, texts = random_case(seed)
    rules, s = R.from_pairs(spark, pairs), tokenize(spark.createDataFrame([(x,) for x in strings], "s string"), "s")
    want = {(t, r): round(best_sim(t, r, pairs), 6) for t in texts for r in strings}
    want = {k: v for k, v in want.items() if v >= 0.7 - 1e-9}
    assert ("p1 q1 r1 s1", "abc") in want
    rows = spark.createDataFrame(list(enumerate(texts)), "event_id long, s string")
    got = [((r.norm, r.reference), round(r.sim, 6)) for r in matched(rows, "s", s, rules, keep=("event_id",)).collect()]
    assert len(got) == len(dict(got)) and dict(got) == want
    held = applicable.prepare(s, rules).cache()
    pf, u = signatures.prefix(held, "0.7").cache(), signatures.union_sig(held, "0.7").cache()
    for t in ("p1 q1 r1 s1", texts[0], "abc"):
        assert {(t, r.norm): round(r.sim, 6) for r in results.match_one(t, held, pf, u, rules).collect()} == {k: v for k, v in want.items() if k[0] == t}


@pytest.mark.parametrize("seed", [3, 4])
def test_bound_before_verification_loses_nothing(spark, seed):
    """Pairs that the reach of the first string rules out are no matches."""
    from abbrjoin.operators import candidates, verify

    pairs, strings, _ = random_case(seed)
    s = tokenize(spark.createDataFrame([(x,) for x in strings], "s string"), "s")
    held = applicable.prepare(s, R.from_pairs(spark, pairs)).cache()
    every = candidates.every_pair(held)
    ways = every.select(F.col("id1").alias("derive_id"), F.col("id2").alias("plain_id")).union(every.select("id2", "id1")).cache()
    near = candidates.within_reach(ways, held, "0.7").cache()
    whole, cut_down = ({tuple(r) for r in verify.folded(verify.exactly(p, held), "0.7").collect()} for p in (ways, near))
    assert whole == cut_down and near.count() < ways.count()


def test_plans(spark, sf):
    """Joins on tokens and ids are equi-joins, scans read only what is used, and the Jaccard join runs no Python."""
    s = V.catalog(spark, sf)
    plan = baselines.jaccard_join(s, "0.7")._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan and "NestedLoop" not in plan
    assert "p_retailprice" not in plan
    scan = entry.queries()["s1_pruned_scan"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_orderdate)" in scan and "o_orderpriority" not in scan


def test_lcs_column_equals_kernel(spark):
    import random

    from abbrjoin.kernels.trie import lcs

    rng = random.Random(4)
    rows = [("".join(rng.choice("abc") for _ in range(rng.randint(0, 6))), "".join(rng.choice("abc") for _ in range(rng.randint(0, 8)))) for _ in range(60)]
    df = spark.createDataFrame(rows, "a string, b string").select("a", "b", M.lcs_length(F.col("a"), F.col("b")).alias("n"))
    assert all(r.n == lcs(r.a, r.b) for r in df.collect())


def test_strategies_agree(spark):
    s = V.examples(spark)
    sets = [{(r.abbr, r.full) for r in f.collect()} for f in (learn.trie(s, 1, max_full_tokens=2), learn.trie(s, 1, "sharded", max_full_tokens=2), learn.naive(s, 1, max_full_tokens=2))]
    assert sets[0] == sets[1] == sets[2]


def test_frequent_tokens_are_dealt_in_parts(spark):
    """Lists of a token longer than a part meet whole, each pair once."""
    a = spark.createDataFrame([(i, "hot") for i in range(50)] + [(1, "cold"), (2, "left")], "a long, tok string")
    b = spark.createDataFrame([(i, "hot") for i in range(30)] + [(1, "cold"), (2, "right"), (3, None)], "b long, tok string")
    for part in (1, 7, 40, 1000):
        got = [tuple(r) for r in candidates._met(a, "a", b, "b", part).select("a", "b", "tok").collect()]
        assert sorted(got) == sorted([(i, j, "hot") for i in range(50) for j in range(30)] + [(1, 1, "cold")])
    assert candidates._met(a.limit(0), "a", b, "b", 3).count() == 0


@pytest.mark.parametrize("seed", [5, 6])
def test_bound_as_tokens_meet_keeps_the_same_pairs(spark, seed):
    """The bound by bits before pairs are distinct leaves what the bound by tokens behind them leaves, and all pairs lose none."""
    from fractions import Fraction

    from abbrjoin.operators import verify

    pairs, strings, _ = random_case(seed)
    s = tokenize(spark.createDataFrame([(x,) for x in strings], "s string"), "s")
    held = applicable.prepare(s, R.from_pairs(spark, pairs)).cache()
    got = lambda df: sorted(map(tuple, df.collect()))
    for t in (Fraction(1, 2), Fraction(7, 10), Fraction(9, 10)):
        late = candidates.within_reach(join.directed_candidates(held, held, t), held, t)
        early = join.directed_candidates(held, held, t, reach=True)
        assert got(early) == got(late) != []
        every = candidates.every_pair(held)
        ways = every.select(F.col("id1").alias("derive_id"), F.col("id2").alias("plain_id")).union(every.select("id2", "id1"))
        assert got(candidates.every_pair_within_reach(held, t)) == got(candidates.within_reach(ways, held, t))
        assert got(verify.folded(verify.exactly(ways, held), t)) == got(baselines.exact_join(s, R.from_pairs(spark, pairs), t))
