"""Queries do the whole job that their names promise."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from abbrjoin.functions.strings import tokenize
from abbrjoin.operators import applicable, candidates, learn, signatures, verify
from abbrjoin.plans import baselines, experiments, join, metrics
from abbrjoin.plans.lineage import cut
from abbrjoin.sources import views as V
from tests.test_spark_methods import canonical, duck  # noqa: F401

WHOLE = ["m1_tokenize_sentences_whole", "m1_tokenize_lines_whole", "m8a_token_order_whole", "m8c_prefix_signature_whole", "m8c_prefix_signature_window_whole", "m13b_two_set_join_whole", "u2_best_match_whole", "c13_profile_sentences_whole"]


def test_example_dictionaries_are_whole(spark):
    sf = "/root/testdata/sf0.01"
    strings = cut(V.catalog(spark, sf, True))
    whole = learn.from_examples(baselines.jaccard_join(strings, "0.6"), strings).count()
    assert experiments._dictionaries(spark, sf, strings)["examples_0.6"].count() == whole > 200


@pytest.mark.parametrize("name", WHOLE)
def test_long_strings_are_not_dropped(spark, sf, duck, name):  # noqa: F811
    df, got = entry.queries()[name](spark, sf), duck.execute(entry.oracle_sql()[name])
    assert canonical(df.collect(), df.columns) == canonical(got.fetchall(), [d[0] for d in got.description])


def test_views_hold_long_strings(spark, sf):
    left, right = V.bench_doc(spark, sf)
    for strings in (V.sentences(spark, sf), V.turns(spark, sf), V.lines(spark, sf), left, right):
        assert strings.filter("n_tok > 17").count() > 0


def test_plain_jaccard_joins_the_sentences(spark, sf):
    texts = [r.norm for r in V.sentences(spark, sf).collect()]
    by = [(t, frozenset(t.split(" "))) for t in sorted(texts)]
    want = sorted(tuple(sorted((a, b))) for i, (a, x) in enumerate(by) for b, y in by[i + 1 :] if 10 * min(len(x), len(y)) >= 9 * max(len(x), len(y)) and 10 * len(x & y) >= 9 * len(x | y))
    got = entry.queries()["b1_jaccard_sentences_09_whole"](spark, sf).collect()
    assert sorted(tuple(sorted((r.s1, r.s2))) for r in got) == want != []


def test_rules_are_counted_over_all_spans(spark, sf):
    n = [r.n_tok for r in V.titles(spark, sf).collect()]
    got = experiments.rule_counts(spark, sf, ("titles",)).collect()
    bounded = experiments.rule_counts(spark, sf, ("titles",), 2, 2).collect()
    print([tuple(r) for r in got], [tuple(r) for r in bounded])
    assert {r.search_space for r in got} == {sum(n) * sum(k * (k + 1) // 2 for k in n)}
    assert all(a.l_rules > b.l_rules for a, b in zip(sorted(got), sorted(bounded), strict=True))


def test_time_ranges_round_seconds_as_sql_does(spark, tmp_path):
    """Events 3600.9 and 3599.2 s before another, where cutting seconds off and rounding them differ."""
    import duckdb

    c = duckdb.connect()
    c.execute("set timezone = 'UTC'")
    c.execute(f"copy (select * from (values (1, timestamp '2024-01-01 00:00:00.4'), (2, timestamp '2024-01-01 01:00:00.6'), (3, timestamp '2024-01-01 01:00:01.5'), (4, timestamp '2024-01-01 02:00:01.5')) v(event_id, ts), (select 1 as user_id)) to '{tmp_path}/events.parquet'")
    c.execute(f"create view events as from '{tmp_path}/events.parquet'")
    got = entry.queries()["n5_time_range"](spark, str(tmp_path)).collect()
    assert sorted((r.event_id, r.n) for r in got) == sorted(c.execute(entry.oracle_sql()["n5_time_range"]).fetchall())


def test_recursion_has_no_row_limit(spark):
    from abbrjoin.operators import applicable
    from abbrjoin.operators import rules as R

    strings, rules = V.examples(spark), R.from_pairs(spark, V.EXAMPLE_RULES)
    own = applicable.with_occurrences(strings, rules)
    spark.conf.set("spark.sql.cteRecursionRowLimit", "20")
    try:
        got = experiments.derived_by_recursion(own).collect()
        assert spark.conf.get("spark.sql.cteRecursionRowLimit") == "20"
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")
    assert sorted(map(tuple, got)) == sorted(set(map(tuple, experiments.derived(strings, rules).collect())))


def test_rows_of_appending_streams_stand_in_files(spark, sf):
    for name in ("t3_stream_sessions", "t4_stream_deduplicated"):
        assert entry.queries()[name](spark, sf).inputFiles()


@pytest.mark.parametrize("name", ["b12_exact_all_pairs", "b2_rewrite_both", "b2_rewrite_both_by_derivation", "b2s_rewrite_both_enumerated_signatures"])
def test_two_sided_baselines_read_a_table(name):
    assert "from part)" in entry.oracle_sql()[name]


def test_general_dictionary_counts_strings_of_a_table(spark, sf):
    got = entry.queries()["b10_general_dictionary"](spark, sf)
    assert got.inputFiles() and got.columns == ["abbr", "full", "strings"]


def test_similarity_function_reads_a_table(spark, sf):
    got = entry.queries()["d2_osd_function"](spark, sf)
    assert got.inputFiles() and {r.a for r in got.collect()} == {1.0}


@pytest.mark.parametrize("theta", ["0.4", "0.7", "0.9"])
@pytest.mark.parametrize("frequent", [1, 64])
def test_close_join_finds_the_pairs_of_the_plain_join(spark, sf, monkeypatch, theta, frequent):
    from abbrjoin.operators import close_sets

    monkeypatch.setattr(close_sets, "FREQUENT", frequent)
    strings = V.sentences(spark, sf).unionByName(tokenize(spark.createDataFrame([(x,) for x in ("qa", "qa qa", "qa qb", "qb qa", "qb", "qa qb qc", "qc qb qa qa", " ".join(f"w{i}" for i in range(400)), " ".join(f"w{i}" for i in range(30, 390)))], "s string"), "s")).dropDuplicates(["str_id"])
    plain = join.named(baselines.jaccard_join(strings, theta), strings).select("s1", "s2", "sim")
    close = baselines.close_join(strings, theta)
    assert sorted(map(tuple, plain.collect())) == sorted(map(tuple, close.collect()))


def test_close_sets_have_no_key_of_one_frequent_token():
    import numpy as np

    from abbrjoin.operators import close_sets

    tok, size = np.array([5, 6, 7, 8, 5, 6, 9]), np.array([4, 3])
    row, key = close_sets.keys(tok, size, np.array([5, 6]), np.array([1, 2]), close_sets.ratio("0.7"))
    assert not {5, 6} & set(key.tolist())
    assert len(set(key[row == 0]) & set(key[row == 1])) <= 1


def test_sampled_accuracy_joins_the_sampled_strings(spark, sf, monkeypatch):
    monkeypatch.setattr(baselines, "jaccard_join", None)
    strings = metrics.part(V.sentences(spark, sf), "str_id", 50).collect()
    by = [(r.norm, frozenset(r.uniq)) for r in strings]
    met = [(len(a & b), len(a | b)) for i, (_, a) in enumerate(by) for _, b in by[i + 1 :]]
    n_out, n_truth = (sum(10 * i >= t * u for i, u in met) for t in (7, 8))
    assert entry.queries()["c1s_accuracy_sampled"](spark, sf).first()[:3] == (n_out, n_truth, n_truth)


def test_expanded_pairs_out_of_reach_are_no_candidates(spark, sf):
    strings, rules = cut(V.catalog(spark, sf)), cut(V.planted(spark, sf))
    prepared = cut(applicable.prepare(strings, rules))
    sig = cut(signatures.union_sig(prepared, "0.7", "expand_dp"))
    every, near = candidates.two_sided(sig), candidates.two_sided_within_reach(sig, prepared, "0.7")
    assert near.exceptAll(every).count() == 0 and near.count() < every.count() / 4
    way = lambda df: df.sample(0.05, 3).select(F.col("id1").alias("derive_id"), F.col("id2").alias("plain_id"))
    lost = verify.expand_both(way(every.exceptAll(near)), prepared, True)
    assert lost.filter("10 * inter >= 7 * uni").count() == 0 < lost.count()


def test_two_sided_rewriting_of_the_catalog_is_whole(spark, sf):
    strings, rules = cut(V.catalog(spark, sf)), cut(V.planted(spark, sf))
    want = join.named(baselines.rewrite_both_join(strings, rules, "0.7"), strings).select("s1", "s2", "sim")
    plan = entry.queries()["b2_rewrite_both_catalog"](spark, sf)
    assert sorted(map(tuple, plan.collect())) == sorted(map(tuple, want.collect())) != []
    assert "mapInPandas" not in plan._jdf.queryExecution().toString()


@pytest.mark.parametrize("name", ["b3_expand_both_exact", "b3_expand_both_greedy", "b3s_expand_both_enumerated_signatures", "b4_append_one_sided"])
def test_expansions_read_a_table(spark, sf, duck, name):  # noqa: F811
    # Cuts hide the files, so the strings themselves tell: they are labels of the given tables.
    sql = entry.oracle_sql().get(name, entry.oracle_sql()["b3_expand_both_exact"])
    own = {r[0] for r in duck.execute("select distinct lower(p_type) from part").fetchall()}
    got = entry.queries()[name](spark, sf)
    assert "from part)" in sql and own & {x for r in got.collect() for x in (r.s1, r.s2)}


def test_example_rules_need_no_ids(spark, sf):
    from abbrjoin.operators import close_sets

    strings = cut(V.catalog(spark, sf))
    plain = learn.from_examples(baselines.jaccard_join(strings, "0.4"), strings).select("abbr", "full", "support")
    own = learn.from_examples(close_sets.close(strings, "0.4")).select("abbr", "full", "support")
    assert sorted(map(tuple, own.collect())) == sorted(map(tuple, plain.collect())) != []


@pytest.mark.parametrize("verifier", ["greedy", "exact"])
@pytest.mark.parametrize(("few", "told"), [(256, 1_000_000), (0, 1_000_000), (256, 0)])
def test_two_sets_match_as_all_pairs_do(spark, monkeypatch, verifier, few, told):
    import random

    from abbrjoin.kernels import derive, greedy
    from abbrjoin.operators import close_sets
    from abbrjoin.operators import rules as R

    monkeypatch.setattr(join, "DERIVED_OF_ONE", few)
    monkeypatch.setattr(close_sets, "TOLD_KEYS", told)
    monkeypatch.setattr(close_sets, "FREQUENT", 3)
    rnd, pairs = random.Random(2), [("st", "street"), ("ny", "new york"), ("new york", "big apple")]
    words = ["st", "street", "ny", "new", "york", "big", "apple", *"abcdef"]
    texts = [sorted({" ".join(rnd.choice(words) for _ in range(rnd.randint(1, 5))) for _ in range(60)}) for _ in "12"]
    left, right = (cut(tokenize(spark.createDataFrame([(x,) for x in own], "s string"), "s")) for own in texts)
    ways = {"greedy": lambda a, b: greedy.greedy(a, derive.occurrences(a, pairs), b)[:2], "exact": lambda a, b: derive.osd_directed(a, derive.occurrences(a, pairs), b)}
    want = {}
    for x in texts[0]:
        for y in texts[1]:
            sims = [1.0] if x == y else [i / u for i, u in (ways[verifier](x.split(), y.split()), ways[verifier](y.split(), x.split()))]
            if max(sims) >= 0.7:
                want[x, y] = round(max(sims), 6)
    got = join.two_set_join(left, right, "0.7", R.from_pairs(spark, pairs), verifier)
    names = {r.str_id: r.norm for r in left.union(right).collect()}
    assert {(names[r.left_id], names[r.right_id]): r.sim for r in got.collect()} == want != {}


def test_two_set_join_sends_no_signatures_where_no_rule_applies(spark, sf, monkeypatch):
    from abbrjoin.operators import rules as R

    monkeypatch.setattr(join, "directed_candidates", None)
    left, right = (join.slim(x) for x in V.bench_doc(spark, sf))
    assert join.two_set_join(left, right, "0.7", R.general(spark)).count() > 0


@pytest.mark.parametrize("held", [50_000, 40])
def test_greedy_loss_counts_every_candidate(spark, sf, monkeypatch, held):
    monkeypatch.setattr(experiments, "HELD", held, raising=False)
    monkeypatch.setattr(verify, "_payload", None)  # no pair travels
    strings = cut(V.catalog(spark, sf))
    prepared = cut(applicable.prepare(strings, V.planted(spark, sf)))
    pairs = join.directed_candidates(prepared, prepared, experiments.ratio("0.7")).count()
    got = {r.policy: r[1:] for r in experiments.greedy_loss(spark, sf).collect()}
    assert {n for n, _, _ in got.values()} == {pairs} and len(got) == 5
    monkeypatch.undo()
    ways = cut(join.directed_candidates(prepared, prepared, experiments.ratio("0.7")))
    sims = lambda df: {(r.derive_id, r.plain_id): r.inter / r.uni for r in df.collect()}
    exact, multi = sims(verify.exactly(ways, prepared)), sims(verify.VERIFIERS["greedy_multi"](ways, prepared))
    loss = [exact[k] - multi[k] for k in exact]
    assert got["greedy_multi"] == (pairs, sum(x > 1e-9 for x in loss), round(max(loss), 6))


def test_exact_join_keeps_strings_that_derive_too_many(spark):
    """Twelve places with four rewrites each derive 244 million strings."""
    from abbrjoin.operators import rules as R

    long, full = " ".join(f"w{i}" for i in range(12)), " ".join(f"q{i}" for i in range(12))
    s = tokenize(spark.createDataFrame([(long,), (full,), ("other words",)], "s string"), "s")
    prepared = cut(applicable.prepare(s, R.from_pairs(spark, [(f"w{i}", f"{c}{i}") for i in range(12) for c in "pqrs"])))
    every = candidates.every_pair(prepared)
    ways = every.select(F.col("id1").alias("derive_id"), F.col("id2").alias("plain_id")).union(every.select("id2", "id1"))
    got = verify.exactly(ways, prepared, 1000).collect()
    assert {r.status for r in got} == {"ok"} and max(r.inter / r.uni for r in got) == 1
    assert verify.folded(verify.exactly(ways, prepared, 1000), "0.7").count() == 1


def test_directed_query_joins_strings_that_derive_too_many(spark, sf, monkeypatch):
    """With a budget of two strings nearly all titles of parts are over it, and the rows are the same."""
    want = sorted(map(tuple, entry.queries()["m7a_osd_one_direction"](spark, sf).collect()))
    monkeypatch.setattr(verify.exactly, "__defaults__", (2, "jaccard"))
    assert sorted(map(tuple, entry.queries()["m7a_osd_one_direction"](spark, sf).collect())) == want and want
