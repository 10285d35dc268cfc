"""Queries of the SQL surface, the user operators, the sinks and the streams."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from abbrjoin.functions.sql import register
from abbrjoin.operators import applicable, results, signatures
from abbrjoin.operators import rules as R
from abbrjoin.plans import baselines, join
from abbrjoin.plans.lineage import cut
from abbrjoin.queries import sql as Q
from abbrjoin.queries.methods import BENCH, BOUND, LCS_PAIRS, whole
from abbrjoin.sources import tables
from abbrjoin.sources import views as V
from abbrjoin.streaming import match as S

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def shared(spark: SparkSession, name: str) -> str:
    """A new place in the folder that driver and executors share."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not where:
        cut(spark.range(1))
        where = spark.sparkContext.getCheckpointDir()
    return f"{where.rstrip('/')}/abbrjoin-{name}-{uuid.uuid4().hex}"


for _f in ("csv", "json", "orc", "parquet"):

    @query(f"s2_dictionary_{_f}", Q.with_(Q.catalog(), Q.PLANTED) + 'select abbr, "full" from rules')
    def s2(spark, sf, f=_f):
        path = shared(spark, f)
        R.save(V.planted(spark, sf), path, f)
        return R.load(path, spark, f).select("abbr", "full")


@query("s6_partitioned_sink", "select lang, count(*) as n from documents group by lang")
def s6(spark, sf):
    path = shared(spark, "documents")
    tables.write(tables.read(spark, sf, "documents", ("doc_id", "lang")), path, ("lang",))
    return spark.read.parquet(path).groupBy("lang").agg(F.count("*").alias("n"))


@query("s6_bucketed_signatures", Q.with_(Q.catalog(), Q.prefixes(7, 10)) + "select tok, count(*) as n from pf group by tok")
def s6b(spark, sf):
    pf = signatures.prefix(applicable.prepare(V.catalog(spark, sf), None), "0.7")
    return tables.write_bucketed(pf, f"signatures_{uuid.uuid4().hex}", "tok", 8).groupBy("tok").agg(F.count("*").alias("n"))


@query("d1_sql_functions", Q.with_(Q.catalog(), Q.PLANTED) + f'select abbr, "full", (3 * length(abbr) // 10 + 1)::int as p, {Q.vowel_test()} as keep from rules')
def d1(spark, sf):
    register(spark)
    return V.planted(spark, sf).select("abbr", "full", F.expr("prefix_len(length(abbr), 7, 10)").alias("p"), F.expr("abbr_keep(abbr, full)").alias("keep"))


@query("d2_vectorised_functions", "select * from (values " + ", ".join(f"('{a}', '{b.replace(' ', '')}', {n}::int)" for a, b, n in LCS_PAIRS) + ") as v(a, b, lcs)")
def d2(spark, sf):
    register(spark)
    return spark.createDataFrame([(a, b.replace(" ", "")) for a, b, _ in LCS_PAIRS], "a string, b string").select("a", "b", F.expr("lcs_len(a, b)").alias("lcs"))


@query("d2_osd_function", Q.with_(Q.CODES, Q.CODE_RULES, "cut as (select abbr, \"full\", list_distinct(string_split(abbr, ' ')) as x, list_distinct(string_split(\"full\", ' ')) as y from rules)") + "select abbr, \"full\", 1.0::double as a, round(len(list_intersect(x, y)) / (len(x) + len(y) - len(list_intersect(x, y))), 6) as b from cut")
def d2o(spark, sf):
    """Labels of the given tables and their first letters, under the rules of those letters and under a rule that stands nowhere."""
    register(spark)
    rules = V.code_rules(spark, sf)
    rules.join(rules.groupBy("abbr").agg(F.array_sort(F.collect_list(F.concat_ws("=", "abbr", "full"))).alias("r")), "abbr").createOrReplaceTempView("abbrjoin_code_rules")
    return spark.sql("select abbr, full, osd_text(abbr, full, r) as a, round(osd_text(abbr, full, array('qqq=zzz')), 6) as b from abbrjoin_code_rules")


@query("d3_table_functions", Q.with_(Q.CODES, "g0 as (select norm, toks, n_tok, unnest(range(1, n_tok + 1)) as s from strs), g as (select norm, toks, s, unnest(range(s, least(n_tok, s + 1) + 1)) as e from g0)") + "select norm, array_to_string(toks[s:e], ' ') as span from g")
def d3(spark, sf):
    register(spark)
    V.codes(spark, sf).createOrReplaceTempView("abbrjoin_codes")
    return spark.sql("select c.norm, t.span from abbrjoin_codes c, lateral token_spans(c.toks, 2) t")


@query("d3_derived_function", "select * from (values ('us and p'), ('us and planning'), ('urban studies and p'), ('urban studies and planning')) as v(derived)")
def d3d(spark, sf):
    register(spark)
    return spark.sql("select derived from abbr_derive(array('us', 'and', 'p'), array('us=urban studies', 'p=planning'), 100)")


@query("d4_grouped_aggregate", "select round(2.0 / 3, 6)::double as f")
def d4(spark, sf):
    register(spark)
    return spark.sql("select round(prf_f(h, o, t), 6) as f from values (1L, 2L, 1L), (1L, 1L, 2L) as v(h, o, t)")


EDGES = "edges as (select s1 as a, s2 as b from jac union select s2, s1 from jac), reach as (select a as node, a as r from edges union select reach.node, edges.b from reach join edges on edges.a = reach.r)"


def _titles_pairs(spark, sf, theta="0.4"):
    strings = cut(V.titles(spark, sf))
    return strings, cut(join.named(baselines.jaccard_join(strings, theta), strings))


@query("u1_clusters", Q.with_(Q.TITLES, Q.jaccard_pairs(4, 10), EDGES) + "select node, min(r) as cluster from reach group by node")
def u1(spark, sf):
    _, pairs = _titles_pairs(spark, sf)
    return results.cluster(pairs, "s1", "s2")


BEST = f"select l, r, sim from (select *, row_number() over (partition by l order by sim desc, r) as k from ({BENCH})) where k = 1"


def _best(spark, sf, bound):
    left, right = (join.slim(x) for x in V.bench_doc(spark, sf, bound))
    got = join.told(join.two_set_join(left, right, "0.7", R.general(spark)))
    named = got.join(right.select(F.col("str_id").alias("right_id"), F.col("norm").alias("r")), "right_id").join(left.select(F.col("str_id").alias("left_id"), F.col("norm").alias("l")), "left_id")
    return results.best_match(named.select(F.col("l").alias("left_id"), F.col("r").alias("right_id"), "sim")).select(F.col("left_id").alias("l"), F.col("right_id").alias("r"), "sim")


query("u2_best_match", BEST)(lambda s, d: _best(s, d, BOUND["bench_doc"]))
query("u2_best_match_whole", whole(BEST))(lambda s, d: _best(s, d, None))


@query("u3_deduplicated", Q.with_(Q.TITLES, Q.jaccard_pairs(4, 10), EDGES, "groups as (select node, min(r) as cluster from reach group by node)") + "select norm, count(*) over (partition by coalesce(cluster, norm)) as copies from strs left join groups on norm = node")
def u3(spark, sf):
    """Every title with the size of its group; representatives are ids, which SQL does not have."""
    strings = cut(V.titles(spark, sf))
    found = cut(results.dedup(strings, baselines.jaccard_join(strings, "0.4")))
    return found.join(found.groupBy("representative").agg(F.count("*").alias("copies")), "representative").select("norm", "copies")


@query("u4_explained_pair", "select 'first' as direction, 4::int as inter, 4::int as uni, 'us=urban studies,p=planning' as applied")
def u4(spark, sf):
    got = results.explain_pair("us and p", "urban studies and planning", V.EXAMPLE_RULES)
    return spark.createDataFrame([(got["direction"], got["inter"], got["uni"], ",".join(f"{a}={b}" for a, b in got["applied"]))], "direction string, inter int, uni int, applied string")


query("u5_ambiguous", Q.with_(Q.catalog(), Q.PLANTED) + "select abbr, count(*) as forms from rules group by abbr having count(*) > 1")(lambda s, d: results.ambiguous(V.planted(s, d), 1))


LOOKUP = Q.catalog().replace("select messy from twins)", "select messy from twins union select s from asked)").replace("twins as (", "twins as (", 1)
ASKED = "asked as (select min(messy) as s from twins where clean <> messy)"
LOOKUP = LOOKUP.replace(",\nboth_forms as", f",\n{ASKED},\nboth_forms as")


@query("u6_lookup", Q.with_(LOOKUP, Q.PLANTED, Q.OCCURRENCES, Q.DERIVED, Q.osd_join(7, 10)) + "select case when s1 = s then s2 else s1 end as norm, round(best, 6) as sim from matched join asked on s1 = s or s2 = s union all select s, 1.0 from asked")
def u6(spark, sf):
    """The least messy label against the whole catalog, itself included."""
    strings, rules = cut(V.catalog(spark, sf)), cut(V.planted(spark, sf))
    prepared = cut(applicable.prepare(strings, rules))
    asked = V.catalog_pairs(spark, sf).filter("clean <> messy").agg(F.min("messy")).first()[0]
    return results.match_one(asked, prepared, signatures.prefix(prepared, "0.7"), signatures.union_sig(prepared, "0.7"), rules, "0.7", "exact").select("norm", "sim")


def _stream(spark: SparkSession, sf_dir: str, files: int = 4) -> str:
    """The events, dealt by time into some files of a new folder, written one after the other: a stream reads files by their age."""
    path = shared(spark, "events")
    own = tables.read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    ends = own.agg(F.percentile_approx(F.col("ts").cast("double"), [i / files for i in range(1, files)], 10_000).alias("e")).first().e or []
    place = F.lit(0)
    for e in ends:
        place = place + (F.col("ts").cast("double") > e).cast("int")
    for i in range(files):
        own.filter(place == i).coalesce(1).write.mode("append").parquet(path)
    return path


def _run(spark, frame, mode="append"):
    """The stream's rows: files where it only appends, a table in memory where it updates rows."""
    if mode == "append":
        return S.run_to_files(frame, shared(spark, "rows"), shared(spark, "state"))
    name = f"stream_{uuid.uuid4().hex}"
    return S.run_once(frame, name, mode, shared(spark, "state"))


PLAIN_CODES = "em as (select event_id, norm as reference, len(list_intersect(string_split(e, ' '), uniq)) as i, len(list_distinct(string_split(e, ' '))) + n_uniq as n from (select event_id, " + Q.norm("event_type") + " as e from events) ev, strs)"


@query("t1_stream_match", Q.with_(Q.CODES, PLAIN_CODES) + "select event_id, reference, round(i / (n - i), 6) as sim from em where 10 * i >= 7 * (n - i)")
def t1(spark, sf):
    """Event types against the codes. No word of the everyday dictionary stands in them, so the values are those of plain Jaccard."""
    reference = cut(V.codes(spark, sf))
    got = S.matched(S.events(spark, _stream(spark, sf)), "event_type", reference, R.general(spark))
    return _run(spark, got).select("event_id", "reference", F.round("sim", 6).alias("sim"))


#: Append mode tells a window once the watermark, an hour behind the last event, has passed its end.
CLOSED = "(select max(ts)::timestamp from events) - interval 1 hour"


def _windows(starts: str) -> str:
    return f'select s as "start", count(*) as n from (select {starts} as s from events) group by s having s + interval 10 minute <= {CLOSED}'


WINDOWS = _windows("time_bucket(interval 10 minute, ts::timestamp)")
SLIDING = _windows("unnest([time_bucket(interval 5 minute, ts::timestamp), time_bucket(interval 5 minute, ts::timestamp) - interval 5 minute])")
SESSIONS = f"""with marked as (select user_id, ts::timestamp as ts, case when ts::timestamp - lag(ts::timestamp) over (partition by user_id order by ts) <= interval 30 minute then 0 else 1 end as fresh from events),
numbered as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from marked)
select user_id, min(ts) as "start", count(*) as n from numbered group by user_id, k having max(ts) + interval 30 minute <= {CLOSED}"""
query("t2_stream_windows", WINDOWS)(lambda s, d: _run(s, S.tumbling(S.events(s, _stream(s, d)))))
query("t2_stream_sliding", SLIDING)(lambda s, d: _run(s, S.tumbling(S.events(s, _stream(s, d)), step="5 minutes")))
query("t3_stream_sessions", SESSIONS)(lambda s, d: _run(s, S.sessions(S.events(s, _stream(s, d)))))
query("t4_stream_deduplicated", "select count(*) as n from events")(lambda s, d: _run(s, S.deduplicated(S.events(s, _stream(s, d)), ("event_id",), "3650 days")).agg(F.count("*").alias("n")))


@query("t5_late_rows")
def t5(spark, sf):
    """All but the last file in order, then rows two hours old: windows that the watermark had closed one batch before do not change, younger ones still count them."""
    path = _stream(spark, sf, 3)
    e = tables.read(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    e.filter("event_id % 50 = 0").withColumn("ts", F.col("ts") - F.expr("interval 2 hours")).coalesce(1).write.mode("append").parquet(path)
    return _run(spark, S.tumbling(S.events(spark, path)))


@query("t6_stream_token_counts", "select event_type as tok, count(*) as n from events group by event_type")
def t6(spark, sf):
    got = _run(spark, S.token_counts(S.events(spark, _stream(spark, sf))), "update")
    return got.groupBy("tok").agg(F.max("n").alias("n"))


@query("t7_dictionary_refresh", "select distinct substr(event_type, 1, 3) as abbr, event_type as \"full\" from events")
def t7(spark, sf):
    path = shared(spark, "dictionary")
    learn = lambda batch: batch.select(F.substring("event_type", 1, 3).alias("abbr"), F.col("event_type").alias("full")).distinct()
    S.refreshed(S.events(spark, _stream(spark, sf)), path, "event_type", shared(spark, "state"), learn).awaitTermination()
    return spark.read.parquet(path).select("abbr", "full").distinct()


@query("t8_stream_interval_join", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 10 minute")
def t8(spark, sf):
    path = _stream(spark, sf)
    return _run(spark, S.interval_join(S.events(spark, path), S.events(spark, path)))
