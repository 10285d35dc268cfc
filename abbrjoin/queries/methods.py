"""One query for each method, variant, baseline, measure and workload; results name strings, not ids."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.functions import measures as M
from abbrjoin.functions.strings import spans
from abbrjoin.operators import applicable, candidates, close_sets, learn, refine, signatures, verify
from abbrjoin.operators import rules as R
from abbrjoin.plans import baselines, experiments, join, metrics
from abbrjoin.plans.lineage import cut
from abbrjoin.queries import sql as Q
from abbrjoin.sources import views as V

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def _pairs(pairs: DataFrame, strings: DataFrame) -> DataFrame:
    return join.named(pairs, strings).select("s1", "s2", "sim")


def _example_rules(spark: SparkSession) -> DataFrame:
    return R.from_pairs(spark, V.EXAMPLE_RULES)


#: Tokens of a string that the SQL of queries without _whole in their names admits at most; those with it take all strings.
BOUND = {"sentences": 10, "lines": 10, "bench_doc": 10}


def whole(sql: str) -> str:
    """The SQL without its bound on tokens."""
    return sql.replace(" where len(toks) <= 10", "")


def _view(spark: SparkSession, sf: str, name: str, bounded: bool = True) -> DataFrame:
    return V.VIEWS[name](spark, sf, **({"max_tokens": BOUND[name]} if bounded and name in BOUND else {}))


STR = "select norm, n_tok::int as n_tok, n_uniq::int as n_uniq from strs"
for _name, _text in (("catalog", Q.catalog()), ("titles", Q.TITLES), ("sentences", Q.SENTENCES), ("lines", Q.LINES), ("codes", Q.CODES)):
    query(f"m1_tokenize_{_name}", Q.with_(_text) + STR)(lambda s, d, v=_name: _view(s, d, v).select("norm", "n_tok", "n_uniq"))
    if _name in BOUND:
        query(f"m1_tokenize_{_name}_whole", whole(Q.with_(_text) + STR))(lambda s, d, v=_name: _view(s, d, v, False).select("norm", "n_tok", "n_uniq"))
query("m1_tokenize_turns", whole(Q.with_(Q.TURNS) + STR))(lambda s, d: V.turns(s, d).select("norm", "n_tok", "n_uniq"))


@query("m2_spans", Q.with_(Q.catalog(), "sp0 as (select norm, toks, n_tok, unnest(range(1, n_tok + 1)) as s from strs), sp as (select norm, toks, s, unnest(range(s, least(n_tok, s + 2) + 1)) as e from sp0)") + "select norm, s::int as \"start\", e::int as \"end\", array_to_string(toks[s:e], ' ') as span from sp")
def m2(spark, sf):
    strings = V.catalog(spark, sf)
    return spans(strings, 3).join(strings.select("str_id", "norm"), "str_id").select("norm", "start", "end", "span")


RULE = "select abbr, \"full\", len(string_split(abbr, ' '))::int as abbr_len, len(string_split(\"full\", ' '))::int as full_len from rules"
query("m3_rules", Q.with_(Q.catalog(), Q.PLANTED) + RULE)(lambda s, d: V.planted(s, d).select("abbr", "full", "abbr_len", "full_len"))
query("m3_rules_directed", Q.with_(Q.catalog(), Q.PLANTED) + 'select abbr as app, "full" as rw from rules union all select "full", abbr from rules')(lambda s, d: R.directed(V.planted(s, d)).select("app", F.array_join("rw", " ").alias("rw")))
query("m3_rules_union", Q.with_(Q.catalog(), Q.PLANTED, Q.inline_rules(R.GENERAL).replace("rules as", "gen as")) + 'select distinct abbr, "full" from (select * from rules union all select * from gen)')(lambda s, d: R.union(V.planted(s, d), R.general(s)).select("abbr", "full"))


@query("m4_applicable", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES) + "select norm, s::int as \"start\", e::int as \"end\", array_to_string(rw, ' ') as rw from occ")
def m4(spark, sf):
    strings = V.catalog(spark, sf)
    return applicable.find(strings, V.planted(spark, sf)).join(strings.select("str_id", "norm"), "str_id").select("norm", "start", "end", F.array_join("rw", " ").alias("rw"))


@query("m5_derived_strings", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED) + "select norm, array_to_string(made, ' ') as derived from derived")
def m5(spark, sf):
    return experiments.derived(V.catalog(spark, sf), V.planted(spark, sf))


@query("m5_derived_recursive_sql", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED) + "select norm, count(*) as n from derived group by norm")
def m5r(spark, sf):
    own = applicable.with_occurrences(V.catalog(spark, sf), V.planted(spark, sf))
    return experiments.derived_by_recursion(own).groupBy("norm").agg(F.count("*").alias("n"))


ALL_PAIRS = "select a.norm as s1, b.norm as s2, len(list_intersect(a.uniq, b.uniq))::int as i, (a.n_uniq + b.n_uniq)::int - len(list_intersect(a.uniq, b.uniq))::int as u, a.n_uniq as n1, b.n_uniq as n2 from strs a, strs b where a.norm < b.norm"


@query("m6_token_measures", Q.with_(Q.CODES, f"p as ({ALL_PAIRS})") + "select s1, s2, round(i / u, 6) as jaccard, round(2 * i / (n1 + n2), 6) as dice, round(i / sqrt(n1 * n2), 6) as cosine, round(i / least(n1, n2), 6) as overlap, round(1 - levenshtein(s1, s2) / greatest(length(s1), length(s2)), 6) as edit from p")
def m6(spark, sf):
    s = V.codes(spark, sf)
    a, b = s.select(F.col("norm").alias("s1"), F.col("uniq").alias("a")), s.select(F.col("norm").alias("s2"), F.col("uniq").alias("b"))
    x, y = F.col("a"), F.col("b")
    named = {"jaccard": M.jaccard(x, y), "dice": M.dice(x, y), "cosine": M.cosine(x, y), "overlap": M.overlap(x, y), "edit": M.edit_similarity(F.col("s1"), F.col("s2"))}
    return a.join(b, F.col("s1") < F.col("s2")).select("s1", "s2", *[F.round(v, 6).alias(k) for k, v in named.items()])


EXACT = Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, Q.osd_join(7, 10)) + "select s1, s2, round(best, 6) as sim from matched"


def _catalog_join(verifier: str, theta: str = "0.7", **options) -> Query:
    def run(spark, sf):
        strings = cut(V.catalog(spark, sf))
        return _pairs(join.self_join(strings, theta, cut(V.planted(spark, sf)), verifier, **options), strings)

    return run


def _within_exact(spark: SparkSession, sf: str, verifier: str) -> DataFrame:
    """How many pairs of a greedy join the exact one lacks: both verify the same candidates, which are found once."""
    prepared = cut(applicable.prepare(V.catalog(spark, sf), V.planted(spark, sf)))
    near = cut(join.directed_candidates(prepared, prepared, M.ratio("0.7"), reach=True))
    greedy, exact = (verify.folded(verify.VERIFIERS[v](near, prepared), "0.7").select("id1", "id2") for v in (verifier, "exact"))
    return greedy.exceptAll(exact).agg(F.count("*").alias("outside"))


query("m7_osd_exact_join", EXACT)(_catalog_join("exact"))
query("m7_osd_exact_join_09", EXACT.replace("10 * i >= 7 *", "10 * i >= 9 *"))(_catalog_join("exact", "0.9"))
query("m13a_self_join")(_catalog_join("greedy_multi"))
query("m13a_self_join_enumerated_signatures", EXACT)(_catalog_join("exact", algo="enumerate"))
query("m13a_self_join_uncompressed", EXACT)(_catalog_join("exact", algo="dp"))
# No string of the catalog derives a repeated token, so this mode loses nothing here.
query("m13a_self_join_sequence_mode", EXACT)(_catalog_join("exact", mode="sequence"))
query("m13a_self_join_no_length_filter", EXACT)(_catalog_join("exact", length_filter=False))
query("m8a_order_lexical_same_result", EXACT)(_catalog_join("exact", by="lexical"))
query("m8a_order_random_same_result", EXACT)(_catalog_join("exact", by="random"))
for _v in ("greedy", "greedy_floor", "greedy_larger_c", "greedy_leftmost", "greedy_multi"):
    query(f"m12_{_v}")(_catalog_join(_v))
    query(f"m12_{_v}_within_exact", "select 0::bigint as outside")(lambda s, d, v=_v: _within_exact(s, d, v))


@query("m7a_osd_one_direction", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, Q.osd_join(7, 10)) + "select a as derived_from, b as plain, round(max(i / u), 6) as sim from ways group by all")
def m7a(spark, sf):
    strings = cut(V.catalog(spark, sf))
    prepared = cut(applicable.prepare(strings, V.planted(spark, sf)))
    got = verify.exactly(cut(join.directed_candidates(prepared, prepared, M.ratio("0.7"), reach=True)), prepared).filter(M.reaches(F.col("inter"), F.col("uni"), "0.7"))
    a, b = strings.select(F.col("str_id").alias("derive_id"), F.col("norm").alias("derived_from")), strings.select(F.col("str_id").alias("plain_id"), F.col("norm").alias("plain"))
    return got.join(a, "derive_id").join(b, "plain_id").select("derived_from", "plain", F.round(F.col("inter") / F.col("uni"), 6).alias("sim"))


def _inline(condition: str, *given: str) -> str:
    return Q.with_(*(given or (Q.inline_strings(V.EXAMPLES), Q.inline_rules(V.EXAMPLE_RULES))), Q.OCCURRENCES, Q.DERIVED, "ds as (select distinct norm, list_distinct(made) as d from derived), w as (select a.norm as x, b.norm as y, len(list_intersect(d, uniq)) as i, len(d) as n1, n_uniq as n2 from ds a, strs b where a.norm <> b.norm)") + f"select least(x, y) as s1, greatest(x, y) as s2, round(max({condition}), 6) as sim from w group by all"


for _f, _e in (("jaccard", "i / (n1 + n2 - i)"), ("dice", "2 * i / (n1 + n2)"), ("cosine", "i * i / (n1 * n2)")):

    def _other(spark, sf, f=_f):
        strings = cut(V.examples(spark))
        return _pairs(baselines.exact_join(strings, _example_rules(spark), "0.6", f), strings)

    query(f"m7b_osd_{_f}", f"select * from ({_inline(_e)}) where sim >= 0.6")(_other)

ORDER = Q.with_(Q.SENTENCES) + "select tok, count(*) as df from (select unnest(uniq) as tok from strs) group by tok"
query("m8a_token_order", ORDER)(lambda s, d: applicable.token_order(_view(s, d, "sentences")).select("tok", "df"))
query("m8a_token_order_whole", whole(ORDER))(lambda s, d: applicable.token_order(V.sentences(s, d)).select("tok", "df"))
query("m8a_dense_rank", Q.with_(Q.catalog(), Q.prefixes(7, 10)) + "select tok, df, row_number() over (order by df, tok)::int as rank from voc")(lambda s, d: applicable.dense_rank(applicable.token_order(V.catalog(s, d))))


@query("m8b_prefix_len", "select l::int as l, (3 * l // 10 + 1)::int as p7, (2 * l // 10 + 1)::int as p8, (l // 10 + 1)::int as p9, 1::int as p10 from range(1, 31) t(l)")
def m8b(spark, sf):
    return spark.range(1, 31).select(F.col("id").cast("int").alias("l")).select("l", *[M.prefix_len(F.col("l"), t).alias(n) for n, t in (("p7", "0.7"), ("p8", "0.8"), ("p9", "0.9"), ("p10", "1"))])


PF = Q.with_(Q.SENTENCES, Q.prefixes(7, 10)) + "select norm, tok from pf"


def _prefix(spark, sf, by, bounded=True):
    strings = _view(spark, sf, "sentences", bounded)
    return by(applicable.prepare(strings, None), "0.7").select("str_id", "tok").join(strings.select("str_id", "norm"), "str_id").select("norm", "tok")


query("m8c_prefix_signature", PF)(lambda s, d: _prefix(s, d, signatures.prefix))
query("m8c_prefix_signature_window", PF)(lambda s, d: _prefix(s, d, signatures.prefix_by_window))
query("m8c_prefix_signature_whole", whole(PF))(lambda s, d: _prefix(s, d, signatures.prefix, False))
query("m8c_prefix_signature_window_whole", whole(PF))(lambda s, d: _prefix(s, d, signatures.prefix_by_window, False))

ENUM = """der as (select distinct norm, list_distinct(made) as d from derived),
dtoks as (select norm, d, unnest(d) as tok from der), voc2 as (select tok, count(*) as df from (select unnest(uniq) as tok from strs) group by tok),
drank as (select norm, tok, len(d) as n, row_number() over (partition by norm, d order by coalesce(df, 0), tok) as rn from dtoks left join voc2 using (tok)),
sigu as (select distinct norm, tok from drank where rn <= 3 * n // 10 + 1)"""


def _union_sig(spark, sf, algo, mode="repeat_safe"):
    strings = cut(V.catalog(spark, sf))
    prepared = applicable.prepare(strings, V.planted(spark, sf))
    return signatures.union_sig(prepared, "0.7", algo, mode).join(strings.select("str_id", "norm"), "str_id").select("norm", "tok")


query("m9a_union_signature_enumerated", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, ENUM) + "select norm, tok from sigu")(lambda s, d: _union_sig(s, d, "enumerate"))
for _a in ("dp", "dp_compressed"):
    # No string of the catalog derives a repeated token, so signatures that are safe for repeats are the enumerated ones.
    query(f"m9_union_signature_{_a}", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, ENUM) + "select norm, tok from sigu")(lambda s, d, a=_a: _union_sig(s, d, a))
    query(f"m9_{_a}_misses_nothing", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, ENUM) + "select count(*) as needed, 0::bigint as missed from sigu")(lambda s, d, a=_a: _union_sig(s, d, "enumerate").agg(F.count("*").alias("needed")).crossJoin(_union_sig(s, d, "enumerate").exceptAll(_union_sig(s, d, a)).agg(F.count("*").alias("missed"))))
query("m9c_compression_changes_nothing", "select 0::bigint as different")(lambda s, d: _union_sig(s, d, "dp").exceptAll(_union_sig(s, d, "dp_compressed")).union(_union_sig(s, d, "dp_compressed").exceptAll(_union_sig(s, d, "dp"))).agg(F.count("*").alias("different")))
#: Over sequences, repeats included: the tokens of the first places of every derived string.
SEQUENCES = """der as (select distinct norm, made from derived), dtoks as (select norm, made, unnest(made) as tok from der),
voc2 as (select tok, count(*) as df from (select unnest(uniq) as tok from strs) group by tok),
drank as (select norm, tok, len(made) as n, row_number() over (partition by norm, made order by coalesce(df, 0), tok) as rn from dtoks left join voc2 using (tok)),
sigs as (select distinct norm, tok from drank where rn <= 3 * n // 10 + 1)"""
query("m9g_sequence_mode", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, SEQUENCES) + "select norm, tok from sigs")(lambda s, d: _union_sig(s, d, "dp_compressed", "sequence"))


@query("m9_theta_free_signatures", "select 0::bigint as different")
def m9t(spark, sf):
    """The table for 0.7, cut at 0.9, is the table for 0.9."""
    prepared = cut(applicable.prepare(V.catalog(spark, sf), V.planted(spark, sf)))
    a = signatures.at_threshold(signatures.union_sig(prepared, "0.7"), "0.9").select("str_id", "tok")
    b = signatures.union_sig(prepared, "0.9").select("str_id", "tok")
    return a.exceptAll(b).union(b.exceptAll(a)).agg(F.count("*").alias("different"))


def _candidates(spark, sf, how, algo="dp_compressed"):
    strings = cut(V.catalog(spark, sf))
    prepared = cut(applicable.prepare(strings, V.planted(spark, sf)))
    pairs = candidates.unordered(join.directed_candidates(prepared, prepared, M.ratio("0.7"), algo, length_filter=how == "length")) if how in ("one", "length") else candidates.two_sided(signatures.union_sig(prepared, "0.7", algo))
    return join.named(pairs, strings).select("s1", "s2")


MET = Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, ENUM, Q.prefixes(7, 10))
ONE_SIDED = MET + "select distinct least(s.norm, p.norm) as s1, greatest(s.norm, p.norm) as s2 from sigu s join pf p using (tok) where s.norm <> p.norm"
TWO_SIDED = MET + "select distinct s.norm as s1, p.norm as s2 from sigu s join sigu p using (tok) where s.norm < p.norm"
WITHIN = MET + ", longest as (select norm, tok, max(n) as lmax from drank where rn <= 3 * n // 10 + 1 group by all) select distinct least(s.norm, p.norm) as s1, greatest(s.norm, p.norm) as s2 from longest s join pf p using (tok) join strs on strs.norm = p.norm where s.norm <> p.norm and 7 * n_uniq <= 10 * lmax"
query("m10a_candidates_one_sided", ONE_SIDED)(lambda s, d: _candidates(s, d, "one"))
query("m10b_candidates_two_sided", TWO_SIDED)(lambda s, d: _candidates(s, d, "two"))
query("m10a_candidates_one_sided_enumerated", ONE_SIDED)(lambda s, d: _candidates(s, d, "one", "enumerate"))
query("m10b_candidates_two_sided_enumerated", TWO_SIDED)(lambda s, d: _candidates(s, d, "two", "enumerate"))
query("m11_candidates_length_filter", WITHIN)(lambda s, d: _candidates(s, d, "length"))


def _titles_learned(spark, sf, verifier, refined):
    """The titles joined under a dictionary learned from themselves, refined or as it was found."""
    strings = cut(V.titles(spark, sf))
    return _pairs(join.self_join(strings, "0.7", "lcs", verifier, refined=refined, max_full_tokens=2, min_abbr_chars=2), strings)


query("m16c_join_refined")(lambda s, d: _titles_learned(s, d, "greedy", True))
query("m16c_join_unrefined")(lambda s, d: _titles_learned(s, d, "greedy", False))
query("m10_one_sided_within_two_sided", "select 0::bigint as outside")(lambda s, d: _candidates(s, d, "one").exceptAll(_candidates(s, d, "two")).agg(F.count("*").alias("outside")))


@query("m10c_candidates_prefix", Q.with_(Q.catalog(), Q.prefixes(7, 10)) + "select distinct a.norm as s1, b.norm as s2 from pf a join pf b using (tok) where a.norm < b.norm")
def m10c(spark, sf):
    strings = V.catalog(spark, sf)
    return join.named(candidates.prefix(signatures.prefix(applicable.prepare(strings, None), "0.7")), strings).select("s1", "s2")


query("m10d_candidates_all", Q.with_(Q.CODES) + "select a.norm as s1, b.norm as s2 from strs a, strs b where a.norm < b.norm")(lambda s, d: join.named(candidates.every_pair(V.codes(s, d)), V.codes(s, d)).select("s1", "s2"))


@query("j12_salted_candidates", Q.with_(Q.catalog(), Q.prefixes(7, 10)) + "select distinct a.norm as s1, b.norm as s2 from pf a join pf b using (tok) where a.norm < b.norm")
def j12(spark, sf):
    strings = V.catalog(spark, sf)
    pf = signatures.prefix(applicable.prepare(strings, None), "0.7")
    return join.named(candidates.unordered(candidates.salted(pf, pf, 4)), strings).select("s1", "s2")


def _two_sets(spark, sf, verifier, bound=BOUND["bench_doc"]):
    left, right = (join.slim(x) for x in V.bench_doc(spark, sf, bound))
    got = join.told(join.two_set_join(left, right, "0.7", R.general(spark), verifier))
    a, b = left.select(F.col("str_id").alias("left_id"), F.col("norm").alias("l")), right.select(F.col("str_id").alias("right_id"), F.col("norm").alias("r"))
    return got.join(b, "right_id").join(a, "left_id").select("l", "r", "sim")


BENCH = Q.with_("lb as (select unnest(regexp_split_to_array(text, '[.\\n]')) as s from benchmark)", Q.strings("lb", max_tokens=10, name="lefts"), "rb as (select unnest(regexp_split_to_array(text, '[.\\n]')) as s from documents where lang = 'en')", Q.strings("rb", max_tokens=10, name="rights"), "tl as (select norm, n_uniq, unnest(uniq) as tok from lefts), tr as (select norm, n_uniq, unnest(uniq) as tok from rights), m as (select tl.norm as l, tr.norm as r, count(*) as i, any_value(tl.n_uniq + tr.n_uniq) as n from tl join tr using (tok) group by all)") + "select l, r, round(i / (n - i), 6) as sim from m where 10 * i >= 7 * (n - i)"
# No word of the everyday dictionary stands in these invented sentences, so the values are those of plain Jaccard.
query("m13b_two_set_join", BENCH)(lambda s, d: _two_sets(s, d, "greedy_multi"))
query("m13b_two_set_join_whole", whole(BENCH))(lambda s, d: _two_sets(s, d, "greedy_multi", None))

JAC = Q.with_(Q.catalog(), Q.jaccard_pairs(7, 10)) + "select s1, s2, round(inter / uni, 6) as sim from jac"
query("m13c_b1_jaccard_join", JAC)(lambda s, d: _pairs(baselines.jaccard_join(V.catalog(s, d), "0.7"), V.catalog(s, d)))
for _t, _n in (("0.7", 7), ("0.8", 8), ("0.9", 9)):
    query(f"b1_jaccard_sentences_0{_n}", Q.with_(Q.TITLES, Q.jaccard_pairs(_n, 10)) + "select s1, s2, round(inter / uni, 6) as sim from jac")(lambda s, d, t=_t: _pairs(baselines.jaccard_join(V.titles(s, d), t), V.titles(s, d)))
    # Over the sentences themselves; the SQL filters by prefixes too, and a test compares with all pairs.
    query(f"b1_jaccard_sentences_0{_n}_whole", whole(Q.with_(Q.SENTENCES, Q.prefixes(_n, 10), Q.filtered_pairs(_n, 10))) + "select s1, s2, round(inter / uni, 6) as sim from jac")(lambda s, d, t=_t: baselines.close_join(V.sentences(s, d), t))

#: Pairs whose longest common subsequences are known.
LCS_PAIRS = [("bill", "william", 3), ("te", "database", 2), ("newyork", "new york", 7), ("manuver", "maneuver", 7), ("daper", "athletics phys ed recreation", 4), ("mgmt", "management", 4), ("hst", "health sciences technology", 3)]


@query("m14_lcs_length", "select * from (values " + ", ".join(f"('{a}', '{b}', {n}::int)" for a, b, n in LCS_PAIRS) + ') as v(abbr, "full", lcs)')
def m14(spark, sf):
    df = spark.createDataFrame([p[:2] for p in LCS_PAIRS], "abbr string, full string")
    return df.select("abbr", "full", M.lcs_length(F.col("abbr"), F.regexp_replace("full", " ", "")).cast("int").alias("lcs"))


def _learned(view, method, **options):
    return lambda s, d: method(view(s, d), **options).select("abbr", "full")


L3 = Q.with_(Q.catalog(), Q.learned(3)) + 'select abbr, "full" from learnt'
query("m15a_learn_naive", L3)(_learned(V.catalog, learn.naive, max_full_tokens=3))
query("m15b_learn_trie", L3)(_learned(V.catalog, learn.trie, max_full_tokens=3))
query("m15d_learn_sharded", L3)(_learned(V.catalog, learn.trie, strategy="sharded", max_full_tokens=3))
query("m15e_learn_relational", Q.with_(Q.CODES, Q.learned(2)) + 'select abbr, "full" from learnt')(_learned(V.codes, learn.relational, max_full_tokens=2))
query("m15c_learn_delta_1", Q.with_(Q.CODES, Q.learned(2, 1)) + 'select abbr, "full" from learnt')(_learned(V.codes, learn.trie, delta=1, max_full_tokens=2))
query("m15c_learn_delta_1_sharded", Q.with_(Q.CODES, Q.learned(2, 1)) + 'select abbr, "full" from learnt')(_learned(V.codes, learn.trie, delta=1, max_full_tokens=2, strategy="sharded"))
query("m15a_learn_naive_delta_1", Q.with_(Q.CODES, Q.learned(2, 1)) + 'select abbr, "full" from learnt')(_learned(V.codes, learn.naive, delta=1, max_full_tokens=2))
query("m15f_learn_bounded", Q.with_(Q.TITLES, Q.learned(2, 0, 2)) + 'select abbr, "full" from learnt')(_learned(V.titles, learn.trie, max_full_tokens=2, min_abbr_chars=2))

_TESTS = {
    "vowel_consonant": Q.vowel_test(), "no_self_token": "not list_contains(string_split(\"full\", ' '), abbr)", "first_letter": 'substr(abbr, 1, 1) = substr("full", 1, 1)', "min_chars": "length(abbr) >= 2",
    "initials": "abbr like array_to_string(list_transform(string_split(\"full\", ' '), lambda w: substr(w, 1, 1)), '%') || '%'", "max_tokens_ratio": "len(string_split(\"full\", ' ')) <= length(abbr)",
}
for _p, _c in _TESTS.items():
    query(f"m16_refine_{_p}", L3 + f" where {_c}")(lambda s, d, p=_p: refine.apply(learn.trie(V.catalog(s, d), max_full_tokens=3), (p,)).select("abbr", "full"))
query("m16a_refine_default", L3 + f" where {_TESTS['vowel_consonant']} and {_TESTS['no_self_token']}")(lambda s, d: refine.apply(learn.trie(V.catalog(s, d), max_full_tokens=3)).select("abbr", "full"))

query("m16d_fused_walk", L3 + f" where {_TESTS['vowel_consonant']}")(_learned(V.catalog, learn.trie, max_full_tokens=3, fuse=True))
query("m16e_fused_walk_delta_1", Q.with_(Q.CODES, Q.learned(2, 1)) + f"select distinct abbr, \"full\" from forms, fulls where v <> '' and abbr <> \"full\" and {Q.vowel_test('v')}")(_learned(V.codes, learn.trie, delta=1, max_full_tokens=2, fuse=True))
query("p1_token_bounds", Q.with_(Q.SENTENCES) + "select norm, n_tok::int as n_tok from strs where n_tok between 3 and 6")(lambda s, d: V.sentences(s, d).filter("n_tok between 3 and 6").select("norm", "n_tok"))

WORKLOAD_PATTERNS = ("vowel_consonant", "no_self_token", "initials")


@query("m18_w11_workflow")
def m18(spark, sf):
    """Learn, refine, join, on the catalog; the dictionary is bounded as prose-like labels need it."""
    strings = cut(V.catalog(spark, sf))
    return _pairs(join.self_join(strings, "0.7", "lcs", patterns=WORKLOAD_PATTERNS, max_full_tokens=3, min_abbr_chars=2), strings)


def _coded(join_of) -> Query:
    """A baseline over the labels of the given tables and their first letters."""
    def run(spark, sf):
        strings = cut(V.codes(spark, sf))
        return join.named(join_of(strings, cut(V.code_rules(spark, sf))), strings).select("s1", "s2", "sim")

    return run


def _clipped(join_of) -> Query:
    """A baseline over the labels of the given tables and the same with words cut short."""
    def run(spark, sf):
        strings = cut(V.clipped(spark, sf))
        return join.named(join_of(strings, cut(V.clip_rules(spark, sf))), strings).select("s1", "s2", "sim")

    return run


def _both(pair: str, extra: str = "") -> str:
    # Expanded strings are all subsets of rewrites, too many for codes that many labels begin with: here each word has its own.
    given = (Q.CLIPPED, Q.CLIP_RULES) if extra else (Q.CODES, Q.CODE_RULES)
    return Q.with_(*given, Q.OCCURRENCES, Q.DERIVED, extra or "sets as (select distinct norm, list_distinct(made) as d from derived)") + f"select a.norm as s1, b.norm as s2, round(max(len(list_intersect(a.d, b.d)) / (len(a.d) + len(b.d) - len(list_intersect(a.d, b.d)))), 6) as sim from sets a join sets b on a.norm < b.norm group by all having sim >= {pair}"


GROWN = "news as (select distinct norm, rw from occ), num as (select norm, rw, row_number() over (partition by norm order by rw) - 1 as k from news), cnt as (select norm, count(*) as n from num group by norm), masks as (select norm, unnest(range(0, (1 << n)::bigint)) as m from cnt), picked as (select masks.norm, m, flatten(list(rw)) as extra from masks join num on num.norm = masks.norm and (m >> k) & 1 = 1 group by masks.norm, m), sets as (select norm, list_distinct(toks) as d from strs union select norm, list_sort(list_distinct(list_concat(toks, extra))) from picked join strs using (norm))"
query("b2_rewrite_both", _both("0.7"))(_coded(lambda s, r: baselines.rewrite_both_join(s, r, "0.7")))
query("b2_rewrite_both_by_derivation", _both("0.7"))(_coded(lambda s, r: baselines.rewrite_both_by_derivation(s, r, "0.7")))
query("b2s_rewrite_both_enumerated_signatures", _both("0.7"))(_coded(lambda s, r: baselines.rewrite_both_join(s, r, "0.7", "enumerate")))
query("b3_expand_both_exact", _both("0.7", GROWN))(_clipped(lambda s, r: baselines.expand_both_join(s, r, "0.7", True)))
query("b3s_expand_both_enumerated_signatures", _both("0.7", GROWN))(_clipped(lambda s, r: baselines.expand_both_join(s, r, "0.7", True, "expand_enumerate")))
query("b3_expand_both_greedy")(_clipped(lambda s, r: baselines.expand_both_join(s, r, "0.7")))
query("b12_exact_all_pairs", f"select * from ({_inline('i / (n1 + n2 - i)', Q.CODES, Q.CODE_RULES)}) where sim >= 0.7")(_coded(lambda s, r: baselines.exact_join(s, r, "0.7")))


def _catalog(join_of) -> Query:
    """A baseline over the whole catalog with its planted rules."""
    def run(spark: SparkSession, sf: str) -> DataFrame:
        strings, rules = cut(V.catalog(spark, sf)), cut(V.planted(spark, sf))
        return _pairs(join_of(strings, rules), strings)

    return run


query("b2_rewrite_both_catalog")(_catalog(lambda s, r: baselines.rewrite_both_by_derivation(s, r, "0.7")))
query("b3_expand_both_exact_catalog")(_catalog(lambda s, r: baselines.expand_both_join(s, r, "0.7", True)))
query("b3_expand_both_greedy_catalog")(_catalog(lambda s, r: baselines.expand_both_join(s, r, "0.7")))
query("b12_exact_all_pairs_catalog", EXACT)(_catalog(lambda s, r: baselines.exact_join(s, r, "0.7")))
query("b4_append_one_sided", Q.with_(Q.CLIPPED, Q.CLIP_RULES, Q.OCCURRENCES, GROWN, "one as (select sets.norm as x, strs.norm as y, len(list_intersect(d, uniq)) as i, len(d) + n_uniq as n from sets, strs where sets.norm <> strs.norm)") + "select least(x, y) as s1, greatest(x, y) as s2, round(max(i / (n - i)), 6) as sim from one group by all")(lambda s, d: experiments.appended_sims(cut(V.clipped(s, d)), cut(V.clip_rules(s, d))))



for _t in ("0.4", "0.6", "0.8"):

    @query(f"b8_example_dictionary_{_t.replace('.', '')}", Q.with_(Q.catalog(), Q.jaccard_pairs(int(_t[2:]), 10), Q.FROM_EXAMPLES) + 'select abbr, "full", support from exemplified')
    def b8(spark, sf, t=_t):
        strings = V.catalog(spark, sf)
        return learn.from_examples(close_sets.close(strings, t)).select("abbr", "full", "support")


@query("b10_general_dictionary", Q.with_(Q.catalog(), Q.inline_rules(R.GENERAL), "held as (select norm, ' ' || norm || ' ' as t from strs)") + "select abbr, \"full\", count(norm) as strings from rules left join held on contains(t, ' ' || abbr || ' ') or contains(t, ' ' || \"full\" || ' ') group by all")
def b10(spark, sf):
    """Every everyday rule, and in how many strings of the catalog a side of it stands."""
    rules = R.general(spark)
    per = applicable.find(V.catalog(spark, sf), rules).groupBy("rule_id").agg(F.countDistinct("str_id").alias("strings"))
    return rules.join(per, "rule_id", "left").select("abbr", "full", F.coalesce("strings", F.lit(0).cast("long")).alias("strings"))

TRUTH = "truth as (select distinct least(clean, messy) as s1, greatest(clean, messy) as s2 from twins where clean <> messy)"
SCORES = "n as (select (select count(*) from outs) as n_out, (select count(*) from truth) as n_truth, (select count(*) from outs join truth using (s1, s2)) as n_hit), pr as (select *, case when n_out = 0 then 0 else n_hit / n_out end as p, case when n_truth = 0 then 0 else n_hit / n_truth end as r from n)"
PRF = "select n_out, n_truth, n_hit, round(p, 6)::double as p, round(r, 6)::double as r, round(case when p + r = 0 then 0 else 2 * p * r / (p + r) end, 6)::double as f from pr"


@query("c1_accuracy", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, Q.osd_join(7, 10), "outs as (select s1, s2 from matched)", TRUTH, SCORES) + PRF)
def c1(spark, sf):
    strings = cut(V.catalog(spark, sf))
    return metrics.prf(join.self_join(strings, "0.7", cut(V.planted(spark, sf)), "exact"), V.catalog_truth(spark, sf))


query("c1_accuracy_jaccard", Q.with_(Q.catalog(), Q.jaccard_pairs(7, 10), "outs as (select s1, s2 from jac)", TRUTH, SCORES) + PRF)(lambda s, d: metrics.prf(baselines.jaccard_join(V.catalog(s, d), "0.7"), V.catalog_truth(s, d)))


@query("c1s_accuracy_sampled")
def c1s(spark, sf):
    """Pairs with both ends in the sample are the pairs of the sampled strings, and those at 0.8 are among those at 0.7."""
    pairs = cut(close_sets.close(metrics.part(V.sentences(spark, sf), "str_id", 50), "0.7").select("id1", "id2", "inter", "uni"))
    return metrics.prf(pairs, pairs.filter(M.reaches(F.col("inter"), F.col("uni"), "0.8")))



query("c2_c3_dictionary_stats", Q.with_(Q.catalog(), Q.PLANTED, Q.OCCURRENCES, """ro as (select distinct spans.norm as norm, least(array_to_string(o.rw, ' '), span) as x, greatest(array_to_string(o.rw, ' '), span) as y from spans join sides on span = app join occ o on o.norm = spans.norm and o.s = spans.s and o.e = spans.e and array_to_string(o.rw, ' ') = sides.rw), per as (select norm, count(*) as n from ro group by norm), often as (select abbr from rules group by abbr having count(*) > 5), tk as (select unnest(toks) as tok from strs)""") + "select (select max(n) from per) as max_n, (select round(sum(n) / (select count(*) from strs), 6) from per) as avg_n, (select round(count(abbr) / count(*), 6) from tk left join often on tok = abbr) as f_share")(lambda s, d: metrics.dictionary_stats(V.catalog(s, d), V.planted(s, d)))
query("c8_search_space", Q.with_(Q.catalog()) + "select (select sum(n_tok) from strs)::bigint * (select sum(n_tok + (n_tok - 1) + (n_tok - 2)) from strs)::bigint as search_space")(lambda s, d: metrics.search_space(V.catalog(s, d), 3))
# A walk sees the root and every prefix of a token that is a subsequence of the span.
NODES = Q.with_(Q.catalog(), Q.learned(3), "heads as (select distinct substr(abbr, 1, k) as h from (select abbr, unnest(range(1, length(abbr) + 1)) as k from vocab)), likes as (select regexp_replace(h, '(.)', '%\\1', 'g') || '%' as p from heads), walks as (select \"full\", 1 + count(*) as nodes from fulls join likes on replace(\"full\", ' ', '') like p group by \"full\")")
query("c11_trie_nodes", NODES + "select count(*) as spans, max(nodes)::int as most, round(avg(nodes), 6) as mean from walks")(lambda s, d: learn.walked(V.catalog(s, d), max_full_tokens=3).groupBy("full").agg(F.max("nodes").alias("nodes")).agg(F.count("*").alias("spans"), F.max("nodes").alias("most"), F.round(F.avg("nodes"), 6).alias("mean")))
PROFILE = "select count(*) as n_strings, round(avg(n_tok), 6) as avg_tokens, max(n_tok)::int as max_tokens from strs"
for _name, _text in (("catalog", Q.catalog()), ("titles", Q.TITLES), ("sentences", Q.SENTENCES)):
    query(f"c13_profile_{_name}", Q.with_(_text) + PROFILE)(lambda s, d, v=_name: metrics.profile(_view(s, d, v)))
query("c13_profile_sentences_whole", whole(Q.with_(Q.SENTENCES) + PROFILE))(lambda s, d: metrics.profile(V.sentences(s, d)))

query("w1_accuracy_by_measure")(experiments.accuracy)
query("w1_accuracy_by_measure_two_sided")(lambda s, d: experiments.accuracy(s, d, rewriting=True))
query("w1_accuracy_by_measure_hard")(lambda s, d: experiments.accuracy(s, d, hard=True))
query("w2_dictionary_profile")(experiments.dictionary_profile)
query("w3_signature_time")(experiments.signature_time)
query("w4_candidate_counts")(experiments.candidate_counts)
query("w5_verification_time")(experiments.verification_time)
#: Titles under a dictionary learned without any bound on spans or abbreviations: hundreds of rules apply to a string.
DENSE = {"view": "titles", "bounds": {}, "patterns": ("vowel_consonant", "no_self_token")}
query("w2_dictionary_profile_dense")(experiments.rule_density)
query("w3_signature_time_dense")(lambda s, d: experiments.signature_time(s, d, ("0.7",), **DENSE))
query("w4_candidate_counts_titles")(lambda s, d: experiments.candidate_counts(s, d, view="titles"))
query("w5_verification_time_titles")(lambda s, d: experiments.verification_time(s, d, view="titles"))
query("w6_join_scale")(experiments.join_scale)
query("w7_rule_counts")(experiments.rule_counts)
# Examples at 0.4 give hundreds of rules a string, so that every pair is verified: a query of its own.
SPARSE = ("examples_0.6", "examples_0.8", "general", "handcrafted", "learned_0", "learned_1")
query("w8_dictionary_accuracy")(lambda s, d: experiments.dictionary_accuracy(s, d, names=SPARSE))
query("w8_dictionary_accuracy_examples_04")(lambda s, d: experiments.dictionary_accuracy(s, d, names=("examples_0.4",)))
query("w9_learn_scale")(experiments.learn_scale)
query("w10_samples")(experiments.samples)
query("w12_error_report")(experiments.error_report)
query("c12_greedy_loss")(experiments.greedy_loss)
