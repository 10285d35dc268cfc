"""Relational operators around the joins: scans, predicates, joins, aggregations, windows, set operations, functions.

Each query is a frame built here and, beside it, the same in SQL for the other engine. Where both engines read the same
text, it is given once.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from abbrjoin.functions.strings import normalised
from abbrjoin.sources.tables import read

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def _views(spark: SparkSession, sf_dir: str, text: str) -> None:
    for t in TABLES:
        if t in text:
            spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)


def both(name: str, text: str, other: str | None = None) -> None:
    """A query in SQL; other: its form for the other engine where that differs."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _views(spark, sf_dir, text)
        return spark.sql(text)

    QUERIES[name] = run
    ORACLES[name] = other or text


# Scans and sources.
query("s1_pruned_scan", "select o_orderkey, o_totalprice from orders where o_orderdate >= date '1995-01-01' and o_totalprice > 100000")(lambda s, d: read(s, d, "orders", ("o_orderkey", "o_totalprice", "o_orderdate")).filter("o_orderdate >= date'1995-01-01' and o_totalprice > 100000").select("o_orderkey", "o_totalprice"))
query("s3_inline_rows", "select * from (values (1::int, 'st', 'street'), (2::int, 'ave', 'avenue')) as v(id, abbr, \"full\")")(lambda s, d: s.createDataFrame([(1, "st", "street"), (2, "ave", "avenue")], "id int, abbr string, full string"))
query("s4_declared_schema", "select event_id, event_type from events")(lambda s, d: read(s, d, "events", schema="event_id long, event_type string"))


@query("s8_python_source", "select count(*) as n, min(id) as low, max(id) as high from range(1000) t(id)")
def s8(spark, sf):
    from abbrjoin.sources.tables import TwinSource

    spark.dataSource.register(TwinSource)
    return spark.read.format("twins").option("rows", "1000").load().agg(F.count("*").alias("n"), F.min("id").alias("low"), F.max("id").alias("high"))


# Predicates.
both("p2_in_and_not_in", "select doc_id, lang from documents where lang in ('en', 'fr') and source not in ('src1', 'src2')")
both("p5_null_safe_equality", "select count(*) as n from documents where lang is not distinct from 'en' and text is not null", None)
QUERIES["p5_null_safe_equality"] = lambda s, d: read(s, d, "documents", ("lang", "text")).filter(F.col("lang").eqNullSafe("en") & F.col("text").isNotNull()).agg(F.count("*").alias("n"))
both("p6_case_projection", "select p_partkey, case p_partkey % 4 when 0 then 'prefix' when 1 then 'skeleton' when 2 then 'initials' else 'same' end as way from part")
query("p8_array_predicates", "select p_partkey, list_contains(string_split(lower(p_name), ' '), 'red') as any_red, len(list_filter(string_split(lower(p_name), ' '), lambda w: length(w) >= 3)) = len(string_split(p_name, ' ')) as all_long from part")(lambda s, d: read(s, d, "part", ("p_partkey", "p_name")).select("p_partkey", F.exists(F.split(F.lower("p_name"), " "), lambda w: w == "red").alias("any_red"), F.forall(F.split("p_name", " "), lambda w: F.length(w) >= 3).alias("all_long")))
both("p9_scalar_subquery", "select count(*) as n from orders where o_totalprice > (select avg(o_totalprice) from orders)")
both("p9_correlated_subquery", "select o_orderkey from orders o where o_totalprice = (select max(x.o_totalprice) from orders x where x.o_custkey = o.o_custkey)")
both("p9_exists", "select c_custkey from customer c where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 200000)")

# Joins.
query("j1_broadcast_join", "select n_name, r_name from nation join region on n_regionkey = r_regionkey")(lambda s, d: read(s, d, "nation").join(F.broadcast(read(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name"))
query("j2_shuffled_hash_join", "select c_custkey, count(*) as n from customer join orders on c_custkey = o_custkey group by c_custkey")(lambda s, d: read(s, d, "orders", ("o_custkey",)).join(read(s, d, "customer", ("c_custkey",)).hint("shuffle_hash"), F.col("c_custkey") == F.col("o_custkey")).groupBy("c_custkey").agg(F.count("*").alias("n")))
query("j3_sort_merge_join", "select o_orderkey, sum(l_quantity) as q from orders join lineitem on o_orderkey = l_orderkey group by o_orderkey")(lambda s, d: read(s, d, "orders", ("o_orderkey",)).hint("merge").join(read(s, d, "lineitem", ("l_orderkey", "l_quantity")), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.sum("l_quantity").alias("q")))
both("j4_theta_join", "select a.n_name as a, b.n_name as b from nation a join nation b on a.n_nationkey < b.n_nationkey and a.n_regionkey = b.n_regionkey")
both("j5_range_join", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.value between a.value and a.value + 1 and a.event_id < b.event_id")
both("j6_left_join", "select c_custkey, count(o_orderkey) as n from customer left join orders on c_custkey = o_custkey group by c_custkey")
both("j6_right_join", "select c_custkey, o_orderkey from customer right join orders on c_custkey = o_custkey and c_acctbal > 5000")
both("j6_full_join", "select count(*) as n, count(doc_id) as docs, count(l_id) as labelled from (select d.doc_id, l.doc_id as l_id from documents d full join labels l on d.doc_id = l.doc_id) x")
both("j7_semi_join", "select doc_id, lang from documents left semi join labels using (doc_id)", "select doc_id, lang from documents semi join labels using (doc_id)")
both("j8_anti_join", "select doc_id, lang from documents left anti join labels using (doc_id)", "select doc_id, lang from documents anti join labels using (doc_id)")
both("j9_self_join", "select a.s_suppkey as a, b.s_suppkey as b from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey")
both("j13_null_safe_join", "select a.event_type as t, count(*) as n from (select distinct event_type from events) a join events b on a.event_type is not distinct from b.event_type group by a.event_type")
both("j14_lateral_join", "select n_name, w from nation, lateral (select explode(split(n_name, ' ')) as w)", "select n_name, unnest(string_split(n_name, ' ')) as w from nation")


@query("j10_as_of_join", "with p as (select user_id, ts, event_id, value from events where event_type = (select min(event_type) from events)) select e.event_id, max_by(p.event_id, (p.ts, p.event_id)) as last_id from events e left join p on p.user_id = e.user_id and p.ts <= e.ts group by e.event_id")
def j10(spark, sf):
    """The last event of one type at or before each event of the user: one window, no pairs."""
    e = read(spark, sf, "events", ("event_id", "user_id", "ts", "event_type"))
    first = e.agg(F.min("event_type")).first()[0]
    marked = e.withColumn("mark", F.when(F.col("event_type") == first, F.col("event_id")))
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    return marked.select("event_id", F.max_by("mark", F.when(F.col("mark").isNotNull(), F.struct("ts", "event_id"))).over(w).alias("last_id"))


@query("j11_interval_join", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 10 minute")
def j11(spark, sf):
    """Time buckets as wide as the interval make it an equi-join with two buckets a row."""
    e = read(spark, sf, "events", ("event_id", "user_id", "ts")).withColumn("k", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 600_000_000))
    a = e.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("t"), F.explode(F.array("k", F.col("k") + 1)).alias("k"))
    return a.join(e, ["user_id", "k"]).filter((F.col("ts") > F.col("t")) & (F.col("ts") <= F.col("t") + F.expr("interval 10 minutes"))).select("a", F.col("event_id").alias("b"))


# Aggregations.
both("a1_frequency", "select event_type, count(*) as n from events group by event_type")
both("a2_distinct", "select count(distinct user_id) as users, count(distinct event_type) as types from events")
query("a2_approximate_distinct")(lambda s, d: read(s, d, "events", ("user_id",)).agg(F.approx_count_distinct("user_id").alias("users")))
query("a3_collect", "select n_regionkey, list_sort(list(n_name)) as names from nation group by n_regionkey")(lambda s, d: read(s, d, "nation").groupBy("n_regionkey").agg(F.array_sort(F.collect_list("n_name")).alias("names")))
both("a4_grouping_sets", "select lang, source, count(*) as n, grouping(lang) as g from documents group by grouping sets ((lang, source), (lang), ())")
both("a4_cube", "select o_orderstatus, o_orderpriority, count(*) as n from orders group by cube (o_orderstatus, o_orderpriority)")
both("a4_rollup", "select lang, source, sum(n_chars)::bigint as chars from documents group by rollup (lang, source)".replace("::bigint", ""), "select lang, source, sum(n_chars)::bigint as chars from documents group by rollup (lang, source)")
query("a5_pivot", "select lang, count(*) filter (where source = 'src0') as src0, count(*) filter (where source = 'src1') as src1 from documents group by lang")(lambda s, d: read(s, d, "documents", ("lang", "source")).groupBy("lang").pivot("source", ["src0", "src1"]).count().na.fill(0))
query("a5_unpivot", "select s_suppkey, 'a' as k, s_acctbal as v from supplier union all select s_suppkey, 'b', -s_acctbal from supplier")(lambda s, d: read(s, d, "supplier").select("s_suppkey", F.col("s_acctbal").alias("a"), (-F.col("s_acctbal")).alias("b")).unpivot("s_suppkey", ["a", "b"], "k", "v"))
query("a6_quantiles", "select event_type, round(quantile_cont(value, 0.5), 6) as median, round(quantile_cont(value, 0.9), 6) as p90 from events group by event_type")(lambda s, d: read(s, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median"), F.round(F.percentile("value", 0.9), 6).alias("p90")))
both("a7_max_by", "select o_custkey, max_by(o_orderkey, struct(o_totalprice, o_orderkey)) as top from orders group by o_custkey", "select o_custkey, max_by(o_orderkey, (o_totalprice, o_orderkey)) as top from orders group by o_custkey")
both("a8_filtered", "select count(*) filter (where quality = 1) as good, count(*) filter (where toxic = 1) as toxic from labels")
query("a9_statistics", "select round(stddev_samp(n_chars), 4) as sd, round(corr(n_chars, doc_id), 6) as c from documents")(lambda s, d: read(s, d, "documents", ("n_chars", "doc_id")).agg(F.round(F.stddev("n_chars"), 4).alias("sd"), F.round(F.corr("n_chars", "doc_id"), 6).alias("c")))
query("a10_string_agg", "select n_regionkey, string_agg(n_name, ',' order by n_name) as names from nation group by n_regionkey")(lambda s, d: read(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names")))


@query("a11_pandas_aggregate", "select lang, round(avg(n_chars), 4) as mean from documents group by lang")
def a11(spark, sf):
    @F.pandas_udf("double")
    def mean(v: pd.Series) -> float:
        return float(v.mean())

    return read(spark, sf, "documents", ("lang", "n_chars")).groupBy("lang").agg(mean("n_chars").alias("m")).select("lang", F.round("m", 4).alias("mean"))


# Windows and sorts.
def _epoch(column: str):
    """Seconds since 1970, rounded as the other engine casts them: to the nearest, halves to the even one."""
    return F.rint(F.unix_micros(F.col(column).cast("timestamp")) / 1e6).cast("long")


both("n2_ranking", "select n_nationkey, rank() over (partition by n_regionkey order by length(n_name)) as r, dense_rank() over (partition by n_regionkey order by length(n_name)) as d, ntile(3) over (partition by n_regionkey order by n_name) as t, round(percent_rank() over (partition by n_regionkey order by n_name), 6) as p, round(cume_dist() over (partition by n_regionkey order by n_name), 6) as c from nation")
both("n3_neighbours", "select event_id, lag(event_id) over w as before, lead(event_id) over w as after, first_value(event_id) over w as first_id, nth_value(event_id, 2) over w as second_id from events window w as (partition by user_id order by ts, event_id)")
both("n4_running", "select event_id, round(sum(value) over (partition by user_id order by ts, event_id rows unbounded preceding), 4) as total, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 4) as mean from events")
query("n5_time_range", "select event_id, count(*) over (partition by user_id order by epoch(ts)::bigint range between 3600 preceding and current row) as n from events")(lambda s, d: read(s, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(_epoch("ts")).rangeBetween(-3600, 0)).alias("n")))
both("n6_sorted", "select p_partkey, p_name from part order by p_name, p_partkey")
both("n7_top_k", "select doc_id, n_chars from documents order by n_chars desc, doc_id limit 10")
both("n7_offset", "select doc_id from documents order by doc_id limit 10 offset 5")
both("n8_top_k_per_group", "select lang, doc_id from (select lang, doc_id, row_number() over (partition by lang order by n_chars desc, doc_id) as r from documents) x where r <= 3")

# Set operations.
both("o1_union_all", "select r_name as name from region union all select n_name from nation")
both("o2_union_distinct", "select c_nationkey as k from customer union select s_nationkey from supplier")
both("o3_intersect", "select c_nationkey as k from customer intersect select s_nationkey from supplier")
both("o4_except", "select n_nationkey as k from nation except select s_nationkey from supplier")
both("o5_intersect_all", "select c_nationkey as k from customer intersect all select s_nationkey from supplier")
both("o5_except_all", "select c_nationkey as k from customer except all select s_nationkey from supplier")

# Functions.
both("e1_strings", "select n_nationkey, lower(n_name) as a, upper(n_name) as b, trim(n_name) as c, substring(n_name, 2, 3) as d, left(n_name, 2) as e, right(n_name, 2) as f, split_part(n_name, ' ', 1) as g, concat_ws('-', n_name, 'x') as h, translate(n_name, 'AEIOU', 'aeiou') as i, reverse(n_name) as j, repeat('ab', 2) as k, lpad(n_name, 20, '*') as m, levenshtein(n_name, 'FRANCE') as o, length(n_name) as p, ascii(n_name) as q from nation")
query("e1_regular_expressions", "select p_partkey, regexp_replace(p_brand, '[^0-9]', '', 'g') as digits, regexp_extract(p_brand, '([0-9]+)', 1) as first_digits, regexp_extract_all(lower(p_name), '[aeiou]') as vowels from part")(lambda s, d: read(s, d, "part").select("p_partkey", F.regexp_replace("p_brand", "[^0-9]", "").alias("digits"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("first_digits"), F.regexp_extract_all(F.lower("p_name"), F.lit("[aeiou]"), 0).alias("vowels")))
query("e2_arrays", "select p_partkey, list_sort(list_distinct(w)) as d, list_sort(list_intersect(w, ['red', 'ring'])) as i, array_to_string(w, '|') as j, coalesce(list_position(w, 'red'), 0)::bigint as p, w[1:1] as s, list_transform(w, lambda x: length(x)) as t, list_reverse(w) as r from (select p_partkey, string_split(lower(p_name), ' ') as w from part)")(lambda s, d: read(s, d, "part").select("p_partkey", F.split(F.lower("p_name"), " ").alias("w")).select("p_partkey", F.array_sort(F.array_distinct("w")).alias("d"), F.array_sort(F.array_intersect("w", F.array(F.lit("red"), F.lit("ring")))).alias("i"), F.array_join("w", "|").alias("j"), F.array_position("w", "red").alias("p"), F.slice("w", 1, 1).alias("s"), F.transform("w", F.length).alias("t"), F.reverse("w").alias("r")))
query("e3_maps", "select n_regionkey, count(*) as n, min(n_name) as low from nation group by n_regionkey")(lambda s, d: read(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("n_name", "n_nationkey")))).alias("m")).select("n_regionkey", F.size(F.map_keys("m")).cast("long").alias("n"), F.array_min(F.map_keys(F.map_filter("m", lambda k, v: v >= 0))).alias("low")))
query("e4_json", "select event_id, (props::json ->> 'k')::bigint as k from events")(lambda s, d: read(s, d, "events", ("event_id", "props")).select("event_id", F.from_json("props", "k long")["k"].alias("k")))
query("e4_variant", "select event_id, (props::json ->> 'k')::bigint as k from events")(lambda s, d: read(s, d, "events", ("event_id", "props")).select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k")))
query("e5_dates", "select o_orderkey, date_trunc('month', o_orderdate)::date as month, year(o_orderdate)::int as y, datediff('day', date '1992-01-01', o_orderdate::date)::int as days, strftime(o_orderdate, '%Y-%m') as text from orders")(lambda s, d: read(s, d, "orders", ("o_orderkey", "o_orderdate")).select("o_orderkey", F.trunc("o_orderdate", "month").alias("month"), F.year("o_orderdate").alias("y"), F.date_diff("o_orderdate", F.lit("1992-01-01").cast("date")).alias("days"), F.date_format("o_orderdate", "yyyy-MM").alias("text")))
both("e6_math", "select event_id, floor(value) as f, event_id % 7 as m, round(value, 2) as r, greatest(value, 10.0) as g, least(value, 10.0) as l, round(sqrt(abs(value)), 6) as s, round(ln(abs(value) + 1), 6) as n, round(power(value, 2), 4) as p from events")
query("e7_hashes", "select n_nationkey, md5(n_name) as m, sha256(n_name) as s from nation")(lambda s, d: read(s, d, "nation").select("n_nationkey", F.md5("n_name").alias("m"), F.sha2("n_name", 256).alias("s")))
both("e8_null_handling", "select n_nationkey, coalesce(nullif(n_regionkey, 0), -1) as c, case when n_regionkey = 0 then null else n_regionkey end as w from nation")
both("e9_decimals", "select cast('0.7' as decimal(3, 2)) * 10 as x, cast(l as int) as l, cast(floor(l * cast('0.2' as decimal(3, 2))) as int) as p from (select n_nationkey as l from nation) t")
query("e10_normalised", "select doc_id, length(trim(regexp_replace(lower(text), '[^a-z0-9]+', ' ', 'g'))) as n from documents where lang = 'en'")(lambda s, d: read(s, d, "documents", ("doc_id", "text", "lang")).filter("lang = 'en'").select("doc_id", F.length(normalised(F.col("text"), "[^a-z0-9]+")).alias("n")))

# Batch twins of the streaming queries.
query("t9_tumbling", "select time_bucket(interval 10 minute, ts) as start, count(*) as n from events group by 1")(lambda s, d: read(s, d, "events").groupBy(F.window("ts", "10 minutes")).agg(F.count("*").alias("n")).select("window.start", "n"))
query("t9_sliding", "with e as (select unnest([time_bucket(interval 5 minute, ts), time_bucket(interval 5 minute, ts) - interval 5 minute]) as start from events) select start, count(*) as n from e group by start")(lambda s, d: read(s, d, "events").groupBy(F.window("ts", "10 minutes", "5 minutes")).agg(F.count("*").alias("n")).select("window.start", "n"))
query("t9_sessions", "with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as new from events), k as (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) as sid from g) select user_id, min(ts) as start, count(*) as n from k group by user_id, sid")(lambda s, d: read(s, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n")).select("user_id", "session_window.start", "n"))
both("t9_deduplicated", "select user_id, event_type, min(event_id) as first_id from events group by user_id, event_type")

# Headline plans on the star schema.
both("q1_pricing", "select l_returnflag, l_linestatus, round(sum(l_quantity), 2) as sum_qty, round(sum(l_extendedprice), 2) as sum_price, count(*) as n from lineitem group by l_returnflag, l_linestatus")
