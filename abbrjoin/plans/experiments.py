"""The experiments, on the given tables. Each returns a frame of result rows; times are seconds of the step alone."""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.functions.strings import tokenize
from abbrjoin.kernels import derive, greedy
from abbrjoin.operators import applicable, candidates, learn, refine, signatures, verify
from abbrjoin.operators import rules as dictionaries
from abbrjoin.plans import baselines, join, metrics
from abbrjoin.plans.lineage import cut
from abbrjoin.schemas import ratio
from abbrjoin.sources import views as V

THETAS = ("0.7", "0.8", "0.9")
#: Bounds of learned dictionaries on these tables' invented words.
LEARNING = {"max_full_tokens": 3, "min_abbr_chars": 2}
PATTERNS = ("vowel_consonant", "no_self_token", "initials")


#: Rows of all steps of a recursive query together at which it fails; -1 is none.
RECURSION_ROWS = "spark.sql.cteRecursionRowLimit"


def _union(frames: list[DataFrame]) -> DataFrame:
    return functools.reduce(DataFrame.unionByName, frames)


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def derived(strings: DataFrame, rules: DataFrame, limit: int = 100_000) -> DataFrame:
    """norm, derived: all derived strings of every string."""
    def over(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = [(n, " ".join(d)) for n, toks, occ in zip(part["norm"], part["toks"], part["occ"], strict=True) for d in derive.derive(list(toks), signatures.occurrences_of(occ), limit)]
            yield pd.DataFrame(rows, columns=["norm", "derived"])

    return applicable.with_occurrences(strings, rules).select("norm", "toks", "occ").mapInPandas(over, "norm string, derived string")


def derived_by_recursion(own: DataFrame) -> DataFrame:
    """The same from strings with occurrences, by a recursive query over (string, position, tokens made).

    The session's limit on a recursion's rows, a million by default, is off while this one runs, and set back behind it.
    """
    spark = own.sparkSession
    before = spark.conf.get(RECURSION_ROWS, None)
    spark.conf.set(RECURSION_ROWS, "-1")
    try:
        return cut(_recursion(own))
    finally:
        spark.conf.set(RECURSION_ROWS, before) if before is not None else spark.conf.unset(RECURSION_ROWS)


def _recursion(own: DataFrame) -> DataFrame:
    spark = own.sparkSession
    own.select("norm", "toks", "n_tok", "occ").createOrReplaceTempView("abbrjoin_own")
    return spark.sql("""
        with recursive made(norm, toks, n_tok, occ, pos, text) max recursion level 200 as (
            select norm, toks, n_tok, occ, 1, '' from abbrjoin_own
            union all
            select m.norm, m.toks, m.n_tok, m.occ, step.to, concat(m.text, ' ', step.text)
            from made m lateral view explode(concat(
                array(named_struct('to', m.pos + 1, 'text', get(m.toks, m.pos - 1))),
                transform(filter(m.occ, o -> o.start = m.pos), o -> named_struct('to', o.end + 1, 'text', array_join(o.rw, ' '))))) s as step
            where m.pos <= m.n_tok)
        select distinct norm, trim(text) as derived from made where pos = n_tok + 1""")


def appended_sims(strings: DataFrame, rules: DataFrame) -> DataFrame:
    """s1, s2, sim of all pairs when one string is expanded and the other is as it is."""
    own = applicable.with_occurrences(strings, rules)
    both = candidates.every_pair(own).select(F.col("id1").alias("derive_id"), F.col("id2").alias("plain_id"))
    got = verify.append_one_sided(both, own)
    return join.named(got.select(F.col("derive_id").alias("id1"), F.col("plain_id").alias("id2"), F.round(F.col("inter") / F.col("uni"), 6).alias("sim")), strings)


def accuracy(spark: SparkSession, sf_dir: str, hard: bool = False, thetas: tuple[str, ...] = THETAS, rewriting: bool = False) -> DataFrame:
    """method, theta, n_out, n_truth, n_hit, p, r, f of the join under each tie policy, plain Jaccard and two-sided expansion.

    rewriting: two-sided rewriting as well, which joins all derived strings and takes minutes even on small tables.
    """
    strings, rules, truth = cut(V.catalog(spark, sf_dir, hard)), cut(V.planted(spark, sf_dir)), cut(V.catalog_truth(spark, sf_dir, hard))
    prepared = cut(applicable.prepare(strings, rules))
    lowest = ratio(thetas[0])
    ways = cut(join.directed_candidates(prepared, prepared, lowest, reach=True))
    found = {f"osd_{v}": cut(verify.folded(verify.VERIFIERS[v](ways, prepared), lowest)) for v in ("greedy", "greedy_larger_c", "greedy_leftmost", "greedy_multi", "exact")}
    found["jaccard"] = cut(baselines.jaccard_join(strings, lowest))
    found["expand_both"] = cut(baselines.expand_both_join(strings, rules, lowest))
    if rewriting:
        found["rewrite_both"] = cut(baselines.rewrite_both_by_derivation(strings, rules, lowest))
    out = []
    for method, pairs in found.items():
        for t in thetas:
            x = ratio(t)
            good = pairs.filter(F.col("inter").cast("long") * x.denominator >= F.col("uni").cast("long") * x.numerator)
            out.append(metrics.prf(good, truth).select(F.lit(method).alias("method"), F.lit(t).alias("theta"), "*"))
    return _union(out)


def _dictionaries(spark: SparkSession, sf_dir: str, strings: DataFrame) -> dict[str, DataFrame]:
    learned = {d: refine.apply(learn.trie(strings, d, **LEARNING), PATTERNS) for d in (0, 1)}
    examples = {f"examples_{t}": learn.from_examples(baselines.jaccard_join(strings, t), strings) for t in ("0.4", "0.6", "0.8")}
    return examples | {"general": dictionaries.general(spark), "handcrafted": V.planted(spark, sf_dir), "learned_0": learned[0], "learned_1": learned[1]}


def dictionary_accuracy(spark: SparkSession, sf_dir: str, theta: str = "0.7", names: tuple[str, ...] | None = None) -> DataFrame:
    """The same join, verified greedily under one tie policy, under different dictionaries: those named, or all."""
    strings, truth = cut(V.catalog(spark, sf_dir, True)), cut(V.catalog_truth(spark, sf_dir, True))
    out = []
    for name, rules in _dictionaries(spark, sf_dir, strings).items():
        if names is not None and name not in names:
            continue
        pairs = join.self_join(strings, theta, cut(rules), "greedy")
        out.append(metrics.prf(cut(pairs), truth).select(F.lit(name).alias("dictionary"), "*"))
    return _union(out)


def dictionary_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """view, max_n, avg_n, f_share under the view's own learned dictionary."""
    out = []
    for view in ("catalog", "titles", "codes"):
        strings = cut(V.VIEWS[view](spark, sf_dir))
        rules = cut(refine.apply(learn.trie(strings, 0, **LEARNING), PATTERNS))
        out.append(metrics.dictionary_stats(strings, rules).select(F.lit(view).alias("view"), "*"))
    return _union(out)


def _bench_strings(spark: SparkSession, sf_dir: str, view: str = "catalog", bounds: dict | None = None, patterns: tuple[str, ...] = PATTERNS) -> tuple[DataFrame, DataFrame]:
    """A view and the refined dictionary learned from it; bounds: of the learner, those of these tables' invented words if not given."""
    strings = cut(V.VIEWS[view](spark, sf_dir))
    return strings, cut(refine.apply(learn.trie(strings, 0, **(LEARNING if bounds is None else bounds)), patterns))


def signature_time(spark: SparkSession, sf_dir: str, thetas: tuple[str, ...] = THETAS, **of) -> DataFrame:
    """algo, theta, seconds of the signature step over a view and its learned dictionary."""
    strings, rules = _bench_strings(spark, sf_dir, **of)
    prepared = cut(applicable.prepare(strings, rules))
    metrics.timed(signatures.union_sig(prepared, thetas[0], "dp_compressed"))  # workers start
    rows = [(algo, t, metrics.timed(signatures.union_sig(prepared, t, algo, "sequence"))) for algo in ("dp", "dp_compressed") for t in thetas]
    return _rows(spark, rows, "algo string, theta string, seconds double")


def candidate_counts(spark: SparkSession, sf_dir: str, thetas: tuple[str, ...] = THETAS, **of) -> DataFrame:
    """method, theta, pairs after the filter; one table of signatures serves all thresholds."""
    prepared = cut(applicable.prepare(*_bench_strings(spark, sf_dir, **of)))
    low = thetas[0]
    sig_u, sig_e = cut(signatures.union_sig(prepared, low)), cut(signatures.union_sig(prepared, low, "expand_dp"))
    out = []
    for t in thetas:
        u, e, pf = signatures.at_threshold(sig_u, t), signatures.at_threshold(sig_e, t), signatures.prefix(prepared, t)
        for method, pairs in (("osd", candidates.unordered(candidates.one_sided(u, pf, t))), ("rewrite_both", candidates.two_sided(u)), ("expand_both", candidates.two_sided(e)), ("jaccard", candidates.prefix(pf))):
            out.append(pairs.agg(F.count("*").alias("pairs")).select(F.lit(method).alias("method"), F.lit(t).alias("theta"), "pairs"))
    return _union(out)


def verification_time(spark: SparkSession, sf_dir: str, theta: str = "0.7", **of) -> DataFrame:
    """method, candidates, mean seconds a pair, over the candidates of a whole view."""
    strings, rules = _bench_strings(spark, sf_dir, **of)
    prepared = cut(applicable.prepare(strings, rules))
    ways = cut(join.directed_candidates(prepared, prepared, ratio(theta)))
    out = []
    for method, got in (("osd", verify.greedily(ways, prepared)), ("expand_both", verify.expand_both(ways, prepared))):
        out.append(got.agg(F.lit(method).alias("method"), F.count("*").alias("candidates"), F.avg(F.col("ns") / 1e9).alias("seconds_a_pair")))
    return _union(out)


def rule_density(spark: SparkSession, sf_dir: str, view: str = "titles", bounds: dict | None = None) -> DataFrame:
    """strings, rules, max_n, avg_n: how many rules apply to a string under a dictionary learned without bounds."""
    strings, rules = _bench_strings(spark, sf_dir, view, bounds or {}, refine.DEFAULT)
    return metrics.dictionary_stats(strings, rules).crossJoin(rules.agg(F.count("*").alias("rules"))).crossJoin(strings.agg(F.count("*").alias("strings")))


def join_scale(spark: SparkSession, sf_dir: str, fractions: tuple[int, ...] = (25, 50, 75, 100)) -> DataFrame:
    """percent, strings, seconds of the whole join on shares of the sentences, everyday rules and those planted in the catalog."""
    strings = cut(V.sentences(spark, sf_dir))
    rules = cut(dictionaries.union(dictionaries.general(spark), V.planted(spark, sf_dir)))
    rows = []
    for p in fractions:
        own = metrics.part(strings, "str_id", p)
        rows.append((p, own.count(), metrics.timed(join.self_join(own, "0.7", rules))))
    return _rows(spark, rows, "percent int, strings long, seconds double")


def learn_scale(spark: SparkSession, sf_dir: str, fractions: tuple[int, ...] = (25, 50, 75, 100)) -> DataFrame:
    """percent, strings, seconds of rule generation on shares of the sentences."""
    strings = cut(V.sentences(spark, sf_dir))
    rows = []
    for p in fractions:
        own = metrics.part(strings, "str_id", p)
        rows.append((p, own.count(), metrics.timed(refine.apply(learn.trie(own, 0, max_full_tokens=2, min_abbr_chars=3), PATTERNS))))
    return _rows(spark, rows, "percent int, strings long, seconds double")


def rule_counts(spark: SparkSession, sf_dir: str, views: tuple[str, ...] = ("catalog", "titles", "codes"), max_full_tokens: int | None = None, min_abbr_chars: int = 1) -> DataFrame:
    """view, delta, search_space, l_rules, r_rules."""
    out = []
    for view in views:
        strings = cut(V.VIEWS[view](spark, sf_dir))
        space = metrics.search_space(strings, max_full_tokens)
        for delta in (0, 1):
            raw = cut(learn.trie(strings, delta, max_full_tokens=max_full_tokens, min_abbr_chars=min_abbr_chars))
            n = raw.agg(F.count("*").alias("l_rules")).crossJoin(refine.apply(raw).agg(F.count("*").alias("r_rules")))
            out.append(space.crossJoin(n).select(F.lit(view).alias("view"), F.lit(delta).alias("delta"), "search_space", "l_rules", "r_rules"))
    return _union(out)


def samples(spark: SparkSession, sf_dir: str, k: int = 20) -> DataFrame:
    """The k most similar pairs of the catalog that plain Jaccard does not find; a top-k report."""
    strings = cut(V.catalog(spark, sf_dir))
    found = cut(join.self_join(strings, "0.7", cut(V.planted(spark, sf_dir))))
    only = found.join(baselines.jaccard_join(strings, "0.7").select("id1", "id2"), ["id1", "id2"], "left_anti")
    return join.named(only, strings).select("s1", "s2", "sim").orderBy(F.desc("sim"), "s1", "s2").limit(k)


def error_report(spark: SparkSession, sf_dir: str, theta: str = "0.7") -> DataFrame:
    """cause, pairs: misses by whether a token is left over, false hits by whether an abbreviation has several full forms."""
    strings, rules, truth = cut(V.catalog(spark, sf_dir, True)), cut(V.planted(spark, sf_dir)), cut(V.catalog_truth(spark, sf_dir, True))
    found = cut(join.self_join(strings, "0.9", rules))
    texts = lambda df: join.named(df.select("id1", "id2"), strings)
    missed = texts(truth.join(found, ["id1", "id2"], "left_anti"))
    size = lambda c: F.size(F.split(c, " "))
    dangling = missed.select(F.when(F.col("s1").contains(" brand ") != F.col("s2").contains(" brand "), "miss: dangling token").otherwise("miss: other").alias("cause"))
    many = rules.groupBy("abbr").agg(F.count("*").alias("n")).filter("n > 1").select("abbr")
    wrong = texts(found.join(truth, ["id1", "id2"], "left_anti"))
    marked = wrong.withColumn("tok", F.explode(F.array_union(F.split("s1", " "), F.split("s2", " ")))).join(F.broadcast(many.limit(100_000)), F.col("tok") == F.col("abbr"), "left").groupBy("s1", "s2").agg(F.count("abbr").alias("n"))
    false_hits = marked.select(F.when(F.col("n") > 0, "false hit: ambiguous abbreviation").when(size(F.col("s1")) == size(F.col("s2")), "false hit: two twins of one form").otherwise("false hit: other").alias("cause"))
    return dangling.unionByName(false_hits).groupBy("cause").agg(F.count("*").alias("pairs"))


#: Plain strings that one task holds at once.
HELD = 50_000
#: Tie policies of each verifier in greedy_loss, and whether plain Jaccard is its floor: as in verify.VERIFIERS.
VALUES = (("greedy", ("balanced",), False), ("greedy_floor", ("balanced",), True), ("greedy_larger_c", ("larger_c",), False), ("greedy_leftmost", ("leftmost",), False), ("greedy_multi", tuple(greedy.TIES), True))

def greedy_loss(spark: SparkSession, sf_dir: str, theta: str = "0.7") -> DataFrame:
    """policy, pairs, below, worst: how many directed candidates the greedy value falls short of the exact one, and by how much at most.

    All values of a pair follow from the first string, what the second holds of its tokens and rewrites, and how many
    tokens the second has. So candidates are counted by these, and each such kind is verified once.
    """
    strings = cut(V.catalog(spark, sf_dir))
    prepared = cut(applicable.prepare(strings, V.planted(spark, sf_dir)))
    t, parts = ratio(theta), int(spark.conf.get("spark.sql.shuffle.partitions"))
    sig_u, sig_pf = cut(signatures.union_sig(prepared, t)), signatures.prefix(prepared, t)
    n = strings.count()
    blocks, deals = -(-n // HELD) or 1, max(parts, -(-n // HELD))
    by_id = lambda k: F.pmod(F.xxhash64("str_id"), F.lit(k)).cast("int")
    every = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    left = prepared.join(sig_u.groupBy("str_id").agg(F.collect_list("tok").alias("sig"), F.collect_list("lmax").alias("lmax")), "str_id").select("str_id", "toks", "occ", "sig", "lmax", by_id(deals).alias("deal"), every(blocks).alias("block"))
    right = prepared.join(sig_pf.groupBy("str_id").agg(F.collect_list("tok").alias("pf")), "str_id").select(*[F.col(c).alias(f"{c}2") for c in ("str_id", "uniq", "n_uniq", "pf")], by_id(blocks).alias("block"), every(deals).alias("deal"))

    def tally(ours: pd.DataFrame, theirs: pd.DataFrame) -> pd.DataFrame:
        sums = {p: [0, 0, None] for p, _, _ in VALUES}
        if len(theirs):
            size, ids = theirs["n_uniq2"].to_numpy(np.int64), theirs["str_id2"].to_numpy(np.int64)
            holders, prefixes = _postings(theirs["uniq2"]), _postings(theirs["pf2"])
            for i, toks, occ, sig, lmax in zip(ours["str_id"], ours["toks"], ours["occ"], ours["sig"], ours["lmax"], strict=True):
                met = np.zeros(len(theirs), bool)
                for tok, most in zip(sig, lmax, strict=True):
                    own = prefixes.get(tok)
                    if own is not None:
                        met[own[size[own] * t.numerator <= int(most) * t.denominator]] = True
                met &= ids != i
                places = signatures.occurrences_of(occ)
                reach = sorted({*toks, *(x for o in places for x in o[2])})
                held = np.zeros((len(reach), len(theirs)), np.uint8)
                for k, tok in enumerate(reach):
                    if tok in holders:
                        held[k, holders[tok]] = 1
                kinds, count = np.unique(np.concatenate([np.packbits(held[:, met], axis=0), size[met].astype("<u4").view(np.uint8).reshape(-1, 4).T]).T.copy().view(f"V{-(-len(reach) // 8) + 4}").ravel(), return_counts=True)
                sets = list({frozenset(d) for d in derive.derive(list(toks), places, 1_000_000)})
                makers = {p: (greedy.Rewriter(list(toks), places, ties), floor) for p, ties, floor in VALUES}
                for kind, m in zip(kinds, count.tolist(), strict=True):
                    raw = np.frombuffer(kind.tobytes(), np.uint8)
                    other = [reach[k] for k in np.flatnonzero(np.unpackbits(raw[:-4])[: len(reach)])]
                    # The tokens that the first string never has count, whatever they are.
                    other += [f" {k}" for k in range(int(raw[-4:].view("<u4")[0]) - len(other))]
                    plain = set(other)
                    a, b = derive.best(derive.parts("jaccard", d, plain) for d in sets)
                    for p, (maker, floor) in makers.items():
                        x, y = maker.verify(other, floor)
                        loss, own = a / b - x / y, sums[p]
                        own[0] += m
                        own[1] += m * (loss > 1e-9)
                        own[2] = loss if own[2] is None else max(own[2], loss)
        return pd.DataFrame([(p, *v) for p, v in sums.items()], columns=["policy", "pairs", "below", "worst"])

    found = left.groupBy("deal", "block").cogroup(right.groupBy("deal", "block")).applyInPandas(tally, "policy string, pairs long, below long, worst double")
    none = _rows(spark, [(p, 0, 0, None) for p, _, _ in VALUES], "policy string, pairs long, below long, worst double")
    return found.unionByName(none).groupBy("policy").agg(F.sum("pairs").alias("pairs"), F.sum("below").alias("below"), F.round(F.max("worst"), 6).alias("worst"))


def _postings(lists: pd.Series) -> dict[str, np.ndarray]:
    """The rows that hold each token."""
    rows: dict[str, list[int]] = {}
    for k, own in enumerate(lists):
        for tok in own:
            rows.setdefault(tok, []).append(k)
    return {tok: np.array(own) for tok, own in rows.items()}


def tokenized(spark: SparkSession, values: list[str]) -> DataFrame:
    return tokenize(spark.createDataFrame([(v,) for v in values], "s string"), "s")
