"""Registered queries of the operators, functions, sources and sinks that a user of the index meets around it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from packdex.functions import codes as C
from packdex.operators.joins import asof_join, interval_join, range_join
from packdex.operators.search import union_all
from packdex.plans import registry as R
from packdex.plans.registry import one, query
from packdex.sources import formats
from packdex.sources.storage import kept
from packdex.sources.tables import read

# --- scans and formats -------------------------------------------------------


@query("scan_filter_project", "select doc_id, lang, n_chars from documents where lang = 'en' and n_chars >= 500")
def scan_filter_project(spark, sf_dir):
    return read(spark, sf_dir, "documents").filter("lang = 'en' and n_chars >= 500").select("doc_id", "lang", "n_chars")


def _round_trip(kind: str):
    @query(f"format_roundtrip_{kind}", "select conv_id, turn, role, text from conversations")
    def run(spark, sf_dir):
        return formats.round_trip(read(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text"), kind)


for _kind in ("csv", "json", "orc", "text"):
    _round_trip(_kind)


@query("sink_partitioned", "select o_orderkey, o_orderstatus, cast(round(o_totalprice * 100) as bigint) as cents from orders where o_orderstatus = 'F'")
def sink_partitioned(spark, sf_dir):
    """Written in a folder for each status and sorted within files; one status is read back, the others' folders are not."""
    cents = F.round(F.col("o_totalprice") * 100).cast("bigint").alias("cents")
    rows = read(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", cents)
    return formats.partitioned(rows, "o_orderstatus", "o_orderkey").filter("o_orderstatus = 'F'").select("o_orderkey", "o_orderstatus", "cents")


@query("sink_bucketed", "select c_custkey, count(*) as n_orders from customer join orders on c_custkey = o_custkey group by c_custkey")
def sink_bucketed(spark, sf_dir):
    """Two tables bucketed and sorted by the join's key: they meet without an exchange."""
    left = formats.bucketed(read(spark, sf_dir, "customer", "c_custkey"), "c_custkey")
    right = formats.bucketed(read(spark, sf_dir, "orders", "o_custkey"), "o_custkey")
    return left.join(right, F.col("c_custkey") == F.col("o_custkey")).groupBy("c_custkey").agg(F.count("*").alias("n_orders"))


# --- projection and predicates -----------------------------------------------


@query("project_cast", "select o_orderkey as id, cast(o_orderkey as varchar) as key_text, cast(o_totalprice as bigint) as whole, case when o_totalprice >= 200000 then 'large' when o_totalprice >= 100000 then 'middle' else 'small' end as size from (select o_orderkey, floor(o_totalprice) as o_totalprice from orders)")
def project_cast(spark, sf_dir):
    price = F.floor("o_totalprice")
    size = F.when(price >= 200000, "large").when(price >= 100000, "middle").otherwise("small")
    return read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_orderkey").cast("string").alias("key_text"), price.cast("bigint").alias("whole"), size.alias("size"))


@query("predicates", "select p_partkey from part where (p_size between 10 and 20 or p_brand in ('Brand#11', 'Brand#22')) and p_name like '%a%' and regexp_matches(p_type, '[A-Z]') and p_type is not distinct from p_type and not (p_partkey <> p_partkey)")
def predicates(spark, sf_dir):
    c = F.col
    wanted = (c("p_size").between(10, 20) | c("p_brand").isin("Brand#11", "Brand#22")) & c("p_name").like("%a%") & c("p_type").rlike("[A-Z]") & c("p_type").eqNullSafe(c("p_type")) & ~(c("p_partkey") != c("p_partkey"))
    return read(spark, sf_dir, "part").filter(wanted).select("p_partkey")


@query("null_semantics", "select doc_id, n_chars, nullif(lang, 'en') as not_en, coalesce(nullif(lang, 'en'), 'none') as filled, nullif(lang, 'en') = 'en' as compared, nullif(lang, 'en') is null as missing, cast(len(regexp_extract_all(case when doc_id % 5 = 0 then '' else substr(text, 1, 40) end, '[\\p{L}\\p{N}]+')) as bigint) as n_words from documents".replace("\\\\", "\\"))
def null_semantics(spark, sf_dir):
    """Nulls compare as unknown, and an empty text has no words."""
    lang = F.nullif(F.col("lang"), F.lit("en"))
    text = F.when(F.col("doc_id") % 5 == 0, "").otherwise(F.substring("text", 1, 40))
    n = F.size(F.regexp_extract_all(text, F.lit(r"[\p{L}\p{N}]+"), F.lit(0))).cast("bigint")
    return read(spark, sf_dir, "documents").select("doc_id", "n_chars", lang.alias("not_en"), F.coalesce(lang, F.lit("none")).alias("filled"), (lang == "en").alias("compared"), lang.isNull().alias("missing"), n.alias("n_words"))


# --- joins -------------------------------------------------------------------


@query("join_broadcast", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by n_name")
def join_broadcast(spark, sf_dir):
    nations = F.broadcast(read(spark, sf_dir, "nation", "n_nationkey", "n_name"))
    return read(spark, sf_dir, "customer", "c_nationkey").join(nations, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


_LINES = "select o_orderkey, count(*) as n_lines, cast(sum(l_quantity) as bigint) as quantity from orders join lineitem on o_orderkey = l_orderkey where o_orderstatus = 'O' group by o_orderkey"


def _line_join(name: str, hint: str):
    @query(name, _LINES)
    def run(spark, sf_dir):
        orders = read(spark, sf_dir, "orders").filter("o_orderstatus = 'O'").select("o_orderkey")
        lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_quantity")
        met = lines.join(orders.hint(hint), F.col("o_orderkey") == F.col("l_orderkey"))
        return met.groupBy("o_orderkey").agg(F.count("*").alias("n_lines"), F.sum("l_quantity").cast("bigint").alias("quantity"))


_line_join("join_sort_merge", "merge")
_line_join("join_shuffle_hash", "shuffle_hash")


@query("join_outer", " union all ".join(f"select '{how}' as how, c_custkey, o_orderkey from (select c_custkey from customer where c_custkey % 3 = 0) {how} join (select o_orderkey, o_custkey from orders where o_orderkey % 2 = 0) on c_custkey = o_custkey" for how in ("left", "right", "full")))
def join_outer(spark, sf_dir):
    left = read(spark, sf_dir, "customer", "c_custkey").filter("c_custkey % 3 = 0")
    right = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey").filter("o_orderkey % 2 = 0")
    return union_all([left.join(right, F.col("c_custkey") == F.col("o_custkey"), how).select(F.lit(how).alias("how"), "c_custkey", "o_orderkey") for how in ("left", "right", "full")])


def _side(name: str, how: str, sql: str):
    @query(name, f"select c_custkey from customer where c_custkey {sql} (select o_custkey from orders where o_totalprice > 150000)")
    def run(spark, sf_dir):
        rich = read(spark, sf_dir, "orders").filter("o_totalprice > 150000").select(F.col("o_custkey").alias("c_custkey"))
        return read(spark, sf_dir, "customer", "c_custkey").join(rich, "c_custkey", how)


_side("join_semi", "left_semi", "in")
_side("join_anti", "left_anti", "not in")


@query("join_theta", "select n.n_nationkey, count(*) as n from part p join nation n on contains(p.p_name, chr(97 + n.n_nationkey)) group by n.n_nationkey")
def join_theta(spark, sf_dir):
    """A condition without equality: each row meets a stated small set of patterns."""
    letters = F.broadcast(read(spark, sf_dir, "nation", "n_nationkey"))
    fits = F.contains("p_name", F.char(F.col("n_nationkey") + 97))
    return read(spark, sf_dir, "part", "p_name").join(letters, fits).groupBy("n_nationkey").agg(F.count("*").alias("n"))


@query("join_range", "select e.event_id, d.doc_id from events e join (select doc_id, doc_id * 10 as low, doc_id * 10 + 4 as high from documents) d on e.event_id between d.low and d.high")
def join_range(spark, sf_dir):
    spans = read(spark, sf_dir, "documents", "doc_id").select("doc_id", (F.col("doc_id") * 10).alias("low"), (F.col("doc_id") * 10 + 4).alias("high"))
    return range_join(read(spark, sf_dir, "events", "event_id"), spans, "event_id", "low", "high", 64).select("event_id", "doc_id")


def _events(spark, sf_dir) -> DataFrame:
    """Events with their time as a timestamp with a zone (UTC), which watermarks need."""
    return read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@query("join_asof", "select l.event_id, (select max(r.event_id) from events r where r.user_id = l.user_id and r.event_type = 'view' and r.ts = (select max(q.ts) from events q where q.user_id = l.user_id and q.event_type = 'view' and q.ts <= l.ts)) as last_view from events l where l.event_type = 'purchase'".replace("'view'", "(select min(event_type) from events)").replace("'purchase'", "(select max(event_type) from events)"))
def join_asof(spark, sf_dir):
    """Each event of the last type with the latest one of the first type of its user."""
    ev = _events(spark, sf_dir).select("event_id", "user_id", "event_type", "ts")
    kinds = F.broadcast(ev.agg(F.min("event_type").alias("lo"), F.max("event_type").alias("hi")))
    typed = ev.crossJoin(kinds)
    left = typed.filter("event_type = hi").select("event_id", "user_id", "ts")
    right = typed.filter("event_type = lo").select(F.col("event_id").alias("seen"), "user_id", "ts")
    return asof_join(left, right, ["user_id"], "ts", "seen", "last_view").select("event_id", "last_view")


@query("join_interval", "select a.event_id as first_id, b.event_id as next_id from events a join events b on a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour and a.event_id <> b.event_id")
def join_interval(spark, sf_dir):
    ev = _events(spark, sf_dir)
    a = ev.select(F.col("event_id").alias("first_id"), "user_id", F.col("ts").alias("at"))
    b = ev.select(F.col("event_id").alias("next_id"), "user_id", F.col("ts").alias("then"))
    return interval_join(a, b, ["user_id"], "at", "then", 3600).filter("first_id <> next_id").select("first_id", "next_id")


# --- aggregates --------------------------------------------------------------


@query("agg_hash", "select l_returnflag, l_linestatus, count(*) as n, cast(sum(l_quantity) as bigint) as quantity, min(l_partkey) as least, max(l_partkey) as largest from lineitem group by 1, 2")
def agg_hash(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("quantity"), F.min("l_partkey").alias("least"), F.max("l_partkey").alias("largest"))


@query("agg_distinct", "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers from lineitem group by 1")
def agg_distinct(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("agg_approx_distinct", "select 'within 5 %' as state, count(*) as groups from (select l_returnflag from lineitem group by 1)")
def agg_approx_distinct(spark, sf_dir):
    """A sketch's count of distinct parts against the exact one, by flag; sketches of parts merge into that of the whole."""
    lines = read(spark, sf_dir, "lineitem", "l_returnflag", "l_linestatus", "l_partkey")
    parts = lines.groupBy("l_returnflag", "l_linestatus").agg(F.hll_sketch_agg("l_partkey", F.lit(14)).alias("s"))
    merged = parts.groupBy("l_returnflag").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("about"))
    exact = lines.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("exact"))
    off = merged.join(exact, "l_returnflag").withColumn("state", F.when(F.abs(F.col("about") - F.col("exact")) * 20 <= F.col("exact"), "within 5 %").otherwise("beyond 5 %"))
    return off.groupBy("state").agg(F.count("*").alias("groups"))


@query("agg_median", "select p_brand, cast(quantile_disc(p_size, 0.5) as bigint) as median, cast(quantile_disc(p_size, 0.9) as bigint) as high from part group by p_brand")
def agg_median(spark, sf_dir):
    disc = lambda q: F.expr(f"percentile_disc({q}) within group (order by p_size)").cast("bigint")
    return read(spark, sf_dir, "part").groupBy("p_brand").agg(disc(0.5).alias("median"), disc(0.9).alias("high"))


def _grouping(name: str, spark_how: str, sql_how: str):
    @query(name, f"select lang, source, count(*) as n, cast(sum(n_chars) as bigint) as chars, cast(grouping(lang) * 2 + grouping(source) as bigint) as level from documents group by {sql_how}")
    def run(spark, sf_dir):
        read(spark, sf_dir, "documents", "lang", "source", "n_chars").createOrReplaceTempView("packdex_docs")
        return spark.sql(f"select lang, source, count(*) as n, sum(n_chars) as chars, cast(grouping_id(lang, source) as bigint) as level from packdex_docs group by {spark_how}")


_grouping("agg_rollup", "rollup(lang, source)", "rollup(lang, source)")
_grouping("agg_cube", "cube(lang, source)", "cube(lang, source)")
_grouping("agg_grouping_sets", "grouping sets ((lang), (source), ())", "grouping sets ((lang), (source), ())")


@query("report_pivot", "select lang, count(*) filter (where n_chars < 500) as short, count(*) filter (where n_chars >= 500 and n_chars < 5000) as middle, count(*) filter (where n_chars >= 5000) as long from documents group by lang")
def report_pivot(spark, sf_dir):
    size = F.when(F.col("n_chars") < 500, "short").when(F.col("n_chars") < 5000, "middle").otherwise("long")
    wide = read(spark, sf_dir, "documents", "lang", "n_chars").withColumn("size", size).groupBy("lang").pivot("size", ["short", "middle", "long"])
    return wide.agg(F.count("lang")).na.fill(0)


@query("report_unpivot", "select r_regionkey, 'keys' as what, cast(count(n_nationkey) as bigint) as value from region left join nation on r_regionkey = n_regionkey group by 1 union all select r_regionkey, 'letters', cast(sum(length(n_name)) as bigint) from region left join nation on r_regionkey = n_regionkey group by 1")
def report_unpivot(spark, sf_dir):
    both = read(spark, sf_dir, "region", "r_regionkey").join(read(spark, sf_dir, "nation"), F.col("r_regionkey") == F.col("n_regionkey"), "left")
    wide = both.groupBy("r_regionkey").agg(F.count("n_nationkey").alias("keys"), F.sum(F.length("n_name")).cast("bigint").alias("letters"))
    return wide.unpivot("r_regionkey", ["keys", "letters"], "what", "value")


# --- windows, order, sets ----------------------------------------------------


@query("win_ranking", "select o_orderkey, row_number() over w as rn, rank() over v as rk, dense_rank() over v as dr, ntile(4) over w as quarter, cast(round(percent_rank() over v * 1000000) as bigint) as pr, cast(round(cume_dist() over v * 1000000) as bigint) as cd from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey), v as (partition by o_orderpriority order by o_orderdate)")
def win_ranking(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    v = Window.partitionBy("o_orderpriority").orderBy("o_orderdate")
    micro = lambda c: F.round(c * 1_000_000).cast("bigint")
    wide = {"rn": F.row_number().over(w), "rk": F.rank().over(v), "dr": F.dense_rank().over(v), "quarter": F.ntile(4).over(w), "pr": micro(F.percent_rank().over(v)), "cd": micro(F.cume_dist().over(v))}
    return read(spark, sf_dir, "orders").select("o_orderkey", *(c.alias(n) for n, c in wide.items()))


@query("win_analytic", "select o_orderkey, lag(o_orderkey) over w as before, lead(o_orderkey, 2) over w as after, first_value(o_orderkey) over w as first, last_value(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following) as last, nth_value(o_orderkey, 2) over w as second from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)")
def win_analytic(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    k = "o_orderkey"
    return read(spark, sf_dir, "orders").select(k, F.lag(k).over(w).alias("before"), F.lead(k, 2).over(w).alias("after"), F.first(k).over(w).alias("first"), F.last(k).over(whole).alias("last"), F.nth_value(k, 2).over(w).alias("second"))


@query("win_frames", "select l_orderkey, l_linenumber, cast(sum(l_quantity) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_quantity rows between unbounded preceding and current row) as bigint) as running, cast(sum(l_quantity) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_quantity rows between 1 preceding and 1 following) as bigint) as sliding, count(*) over (partition by l_suppkey order by l_partkey range between 50 preceding and 50 following) as near from lineitem")
def win_frames(spark, sf_dir):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    running, sliding = F.sum("l_quantity").over(w.rowsBetween(Window.unboundedPreceding, 0)), F.sum("l_quantity").over(w.rowsBetween(-1, 1))
    near = F.count("*").over(Window.partitionBy("l_suppkey").orderBy("l_partkey").rangeBetween(-50, 50))
    return read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", running.cast("bigint").alias("running"), sliding.cast("bigint").alias("sliding"), near.alias("near"))


@query("sort_topk", "select o_orderkey, cast(round(o_totalprice * 100) as bigint) as cents from orders order by cents desc, o_orderkey limit 20 offset 5")
def sort_topk(spark, sf_dir):
    """A report of the largest, after the first five."""
    return read(spark, sf_dir, "orders").select("o_orderkey", F.round(F.col("o_totalprice") * 100).cast("bigint").alias("cents")).orderBy(F.col("cents").desc(), "o_orderkey").offset(5).limit(20)


def _keys(spark, sf_dir):
    left = read(spark, sf_dir, "lineitem").filter("l_returnflag = 'R'").select(F.col("l_partkey").alias("k"))
    return left, read(spark, sf_dir, "lineitem").filter("l_linestatus = 'O'").select(F.col("l_partkey").alias("k"))


_A, _B = "select l_partkey as k from lineitem where l_returnflag = 'R'", "select l_partkey as k from lineitem where l_linestatus = 'O'"


def _set_op(name: str, sql: str, one_each: str, all_rows: str):
    @query(name, f"select 'set' as how, k, count(*) as n from (({_A}) {sql} ({_B})) group by k union all select 'all', k, count(*) from (({_A}) {sql} all ({_B})) group by k")
    def run(spark, sf_dir):
        a, b = _keys(spark, sf_dir)
        distinct = getattr(a, one_each)(b)
        parts = [("set", distinct.distinct() if one_each == "union" else distinct), ("all", getattr(a, all_rows)(b))]
        return union_all([df.groupBy("k").agg(F.count("*").alias("n")).select(F.lit(how).alias("how"), "k", "n") for how, df in parts])


_set_op("setop_union", "union", "union", "unionByName")
_set_op("setop_intersect", "intersect", "intersect", "intersectAll")
_set_op("setop_except", "except", "subtract", "exceptAll")


@query("dedup", "select distinct l_suppkey, l_returnflag from lineitem")
def dedup(spark, sf_dir):
    return read(spark, sf_dir, "lineitem", "l_suppkey", "l_returnflag").dropDuplicates(["l_suppkey", "l_returnflag"])


# --- SQL surface -------------------------------------------------------------


def _views(spark, sf_dir, *names: str) -> None:
    for n in names:
        read(spark, sf_dir, n).createOrReplaceTempView(f"packdex_{n}")


_EXISTS = "select c_custkey from {p}customer c where exists (select 1 from {p}orders o where o.o_custkey = c.c_custkey and o.o_orderstatus = 'P') and c_nationkey in (select n_nationkey from {p}nation where n_regionkey < 3)"
_SCALAR = "select o_orderkey, (select max(c_nationkey) from {p}customer c where c.c_custkey = o.o_custkey) as nation from {p}orders o where o_totalprice > (select avg(o_totalprice) from {p}orders)"
_CTE = "with per as (select o_custkey, count(*) as n from {p}orders group by o_custkey), tops as (select n, count(*) as customers from per group by n) select n, customers, sum(customers) over (order by n) as so_far from tops"


def _sql_key(name: str, text: str, *tables: str):
    @query(name, text.format(p="").replace("sum(customers) over", "cast(sum(customers) over").replace("(order by n) as", "(order by n) as bigint) as") if "so_far" in text else text.format(p=""))
    def run(spark, sf_dir):
        _views(spark, sf_dir, *tables)
        return spark.sql(text.format(p="packdex_"))


_sql_key("subquery_exists", _EXISTS, "customer", "orders", "nation")
_sql_key("subquery_scalar", _SCALAR, "customer", "orders")
_sql_key("sql_cte", _CTE, "orders")


@query("sql_udf_bits", f"select cast(x as bigint) as x, cast({R.gamma('x')} as bigint) as gamma, cast({R.delta('x')} as bigint) as delta from range(1, 3000) t(x)")
def sql_udf_bits(spark, sf_dir):
    """Code lengths as SQL functions, which the optimiser inlines."""
    spark.sql("create or replace temporary function gamma_bits(x bigint) returns bigint return 2 * (length(bin(x)) - 1) + 1")
    spark.sql("create or replace temporary function delta_bits(x bigint) returns bigint return length(bin(x)) - 1 + gamma_bits(cast(length(bin(x)) as bigint))")
    return spark.sql("select id as x, gamma_bits(id) as gamma, delta_bits(id) as delta from range(1, 3000)")


# --- functions ---------------------------------------------------------------


@query("fn_string", "select p_partkey, upper(p_name) as up, substr(p_name, 2, 5) as part, split(p_name, ' ')[1] as first, regexp_replace(p_type, '[aeiou]', '', 'g') as thin, repeat('x', 3) || lpad(cast(p_size as varchar), 4, '0') as padded, concat_ws('/', p_brand, p_type) as path, translate(p_brand, '#0123456789', '-abcdefghij') as coded, levenshtein(p_brand, 'Brand#11') as far, strlen(p_name) as bytes from part".replace("split(p_name, ' ')[1]", "string_split(p_name, ' ')[1]"))
def fn_string(spark, sf_dir):
    c = F.col
    return read(spark, sf_dir, "part").select(
        "p_partkey", F.upper("p_name").alias("up"), F.substring("p_name", 2, 5).alias("part"), F.split("p_name", " ")[0].alias("first"), F.regexp_replace("p_type", "[aeiou]", "").alias("thin"),
        F.concat(F.repeat(F.lit("x"), 3), F.lpad(c("p_size").cast("string"), 4, "0")).alias("padded"), F.concat_ws("/", "p_brand", "p_type").alias("path"), F.translate("p_brand", "#0123456789", "-abcdefghij").alias("coded"),
        F.levenshtein("p_brand", F.lit("Brand#11")).cast("bigint").alias("far"), F.octet_length("p_name").cast("bigint").alias("bytes"),
    )


@query("fn_date", "select o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as month, datediff('day', date '1992-01-01', cast(o_orderdate as date)) as days, extract(year from o_orderdate) as y, extract(quarter from o_orderdate) as q, strftime(o_orderdate + interval 45 day, '%Y-%m-%d') as due, strftime(last_day(cast(o_orderdate as date)), '%d') as last from orders")
def fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    return read(spark, sf_dir, "orders").select(
        "o_orderkey", F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("month"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"), F.year(d).cast("bigint").alias("y"), F.quarter(d).cast("bigint").alias("q"),
        F.date_format(F.date_add(d.cast("date"), 45), "yyyy-MM-dd").alias("due"), F.date_format(F.last_day(d.cast("date")), "dd").alias("last"),
    )


@query("fn_math_bits", "select x, bin(x) as b, (x << 3) as shifted, (x & 255) as low, bit_count(x) as ones, cast(ceil(sqrt(x)) as bigint) as up, x // 7 as q, x % 7 as r, cast(floor(ln(x) * 1000) as bigint) as l, xor(x, 12345) as mixed from (select cast(x as bigint) as x from range(1, 5000) t(x))".replace("bit_count(x)", "cast(bit_count(x) as integer)"))
def fn_math_bits(spark, sf_dir):
    x = F.col("id")
    return spark.range(1, 5000).select(
        x.alias("x"), F.bin(x).alias("b"), F.shiftleft(x, 3).alias("shifted"), x.bitwiseAND(255).alias("low"), F.bit_count(x).alias("ones"), F.ceil(F.sqrt(x)).cast("bigint").alias("up"), C.div(x, F.lit(7)).alias("q"), (x % 7).alias("r"),
        F.floor(F.ln(x) * 1000).cast("bigint").alias("l"), x.bitwiseXOR(12345).alias("mixed"),
    )


_W = r"regexp_extract_all(text, '[\p{L}\p{N}]+')"


@query("fn_array", f"select doc_id, cast(len(w) as bigint) as n, cast(list_sum(list_transform(w, lambda x: length(x))) as bigint) as letters, cast(len(list_filter(w, lambda x: length(x) > 6)) as bigint) as long, list_contains(w, 'the') as has, w[2] as second, array_to_string(w[1:3], '-') as head, cast(len(list_distinct(w)) as bigint) as kinds from (select doc_id, {_W} as w from documents where text <> '') where len(w) > 0")
def fn_array(spark, sf_dir):
    docs = read(spark, sf_dir, "documents", "doc_id", "text").filter("text <> ''").select("doc_id", F.regexp_extract_all("text", F.lit(r"[\p{L}\p{N}]+"), F.lit(0)).alias("w")).filter(F.size("w") > 0)
    letters = F.aggregate(F.transform("w", lambda x: F.length(x).cast("bigint")), F.lit(0).cast("bigint"), lambda a, x: a + x)
    big = lambda c: c.cast("bigint")
    return docs.select("doc_id", big(F.size("w")).alias("n"), letters.alias("letters"), big(F.size(F.filter("w", lambda x: F.length(x) > 6))).alias("long"), F.array_contains("w", "the").alias("has"), F.get("w", F.lit(1)).alias("second"), F.array_join(F.slice("w", 1, 3), "-").alias("head"), big(F.size(F.array_distinct("w"))).alias("kinds"))


@query("fn_map", "select p_brand, cast(count(*) as bigint) as kinds, cast(max(n) as bigint) as most, cast(count(*) filter (where n > 2) as bigint) as often from (select p_brand, p_type, count(*) as n from part group by 1, 2) group by 1")
def fn_map(spark, sf_dir):
    """A map from type to count for each brand, and what its functions say of it."""
    counts = read(spark, sf_dir, "part", "p_brand", "p_type").groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))
    held = counts.groupBy("p_brand").agg(F.map_from_entries(F.collect_list(F.struct("p_type", "n"))).alias("m"))
    return held.select("p_brand", F.size("m").cast("bigint").alias("kinds"), F.array_max(F.map_values("m")).alias("most"), F.size(F.map_filter("m", lambda k, v: v > 2)).cast("bigint").alias("often"))


@query("fn_json", "select event_id, key, json_extract_string(props, '$.' || key) as value from (select event_id, props, unnest(json_keys(props)) as key from events)")
def fn_json(spark, sf_dir):
    """Keys and values of each event's JSON object, as a map and by path."""
    pairs = read(spark, sf_dir, "events", "event_id", "props").select("event_id", F.explode(F.from_json("props", "map<string,string>")).alias("key", "value"))
    return pairs


@query("fn_hash", "select doc_id, md5(text) as m, sha256(text) as s, cast(('0x' || substr(md5(text), 1, 8)) as bigint) % 64 as shard from documents where text is not null")
def fn_hash(spark, sf_dir):
    raw = F.col("text").cast("binary")
    shard = F.conv(F.substring(F.md5(raw), 1, 8), 16, 10).cast("bigint") % 64
    return read(spark, sf_dir, "documents", "doc_id", "text").filter("text is not null").select("doc_id", F.md5(raw).alias("m"), F.sha2(raw, 256).alias("s"), shard.alias("shard"))


@query("sample_hash", "select doc_id from documents where cast(('0x' || substr(md5(cast(doc_id as varchar)), 1, 8)) as bigint) % 10 < 3")
def sample_hash(spark, sf_dir):
    """A sample by a hash of the key: the same rows whatever the partitions, 30 % of all."""
    h = F.conv(F.substring(F.md5(F.col("doc_id").cast("string").cast("binary")), 1, 8), 16, 10).cast("bigint")
    return read(spark, sf_dir, "documents", "doc_id").filter(h % 10 < 3)


@query("bitmap_counts", "select l_returnflag, count(distinct l_partkey) as parts from lineitem group by 1")
def bitmap_counts(spark, sf_dir):
    """Distinct numbers by bitmaps: a vector for each bucket, and their bits counted."""
    at = [F.call_function("bitmap_bucket_number", "l_partkey").alias("bucket"), F.call_function("bitmap_bit_position", "l_partkey").alias("bit")]
    vectors = read(spark, sf_dir, "lineitem", "l_returnflag", "l_partkey").select("l_returnflag", *at).groupBy("l_returnflag", "bucket").agg(F.call_function("bitmap_construct_agg", "bit").alias("bits"))
    return vectors.groupBy("l_returnflag").agg(F.sum(F.call_function("bitmap_count", "bits")).cast("bigint").alias("parts"))


# --- own functions over payloads ---------------------------------------------


@query("udf_codec", one("R-BENCH", R.GAPS, f"select term, count(*) as n_post, ({R.big('sum(' + R.gamma('gap') + ')')} + 7) // 8 as nbytes from gap group by term"))
def udf_codec(spark, sf_dir):
    """An entry's gaps packed by a function over Arrow batches; the payload's bytes."""
    from packdex.functions.udfs import pack_gamma
    from packdex.plans.size_queries import gaps_of

    gaps = gaps_of(spark, sf_dir, "R-BENCH").groupBy("term").agg(F.count("*").alias("n_post"), F.sort_array(F.collect_list(F.struct("rec", "gap"))).alias("g"))
    return gaps.select("term", "n_post", F.octet_length(pack_gamma()(F.col("g.gap"))).cast("bigint").alias("nbytes"))


@query("udaf_entry", one("R-BENCH", R.GAPS, f"select term, ({R.big('sum(' + R.gamma('gap') + ')')} + 7) // 8 as nbytes, count(*) as n_post from gap group by term"))
def udaf_entry(spark, sf_dir):
    """Entries made by an aggregate over each term's postings."""
    from packdex.functions.udfs import entry_of
    from packdex.operators import invert as I
    from packdex.plans.size_queries import toks

    post = I.invert(toks(spark, sf_dir, "R-BENCH"), "record")
    return post.groupBy("term").applyInArrow(entry_of, "term string, n_post bigint, payload binary").select("term", F.octet_length("payload").cast("bigint").alias("nbytes"), "n_post")


@query("udtf_decode", one("R-BENCH", R.POST, "select term, rec from post"))
def udtf_decode(spark, sf_dir):
    """Payloads turned to rows by a table function that SQL calls sideways."""
    from packdex.functions.udfs import DecodeGamma, entry_of
    from packdex.operators import invert as I
    from packdex.plans.size_queries import toks

    spark.udtf.register("decode_gamma", DecodeGamma)
    I.invert(toks(spark, sf_dir, "R-BENCH"), "record").groupBy("term").applyInArrow(entry_of, "term string, n_post bigint, payload binary").createOrReplaceTempView("packdex_entries")
    return spark.sql("select term, d.rec from packdex_entries, lateral decode_gamma(payload, n_post) d")


@query("codec_roundtrip", one("R-CONV", R.POST, "select term, rec, f, (select string_agg(pos, ',' order by pos) from tok t where t.term = post.term and t.rec = post.rec) as positions from post"))
def codec_roundtrip(spark, sf_dir):
    """Postings with positions, encoded, written, read and decoded."""
    from packdex.sources.index_store import index_of

    x = index_of(spark, sf_dir, "R-CONV")
    return x.decoded(x.entries, positions=True).select("term", "rec", F.col("f").cast("bigint").alias("f"), F.concat_ws(",", F.col("positions").cast("array<string>")).alias("positions"))


@query("payload_bits", " union all ".join(f"select '{code}' as code, * from (" + one("R-CONV", R.GAPS, f"select (select count(distinct term) from gap) as entries, {R.big('sum(' + fn('gap') + ')')} as bits, {R.big('sum(' + R.gamma('f') + ')')} as freq_bits from gap") + ")" for code, fn in (("gamma", R.gamma), ("delta", R.delta))))
def payload_bits(spark, sf_dir):
    """Bits that the encoder wrote, which the code lengths give without it."""
    from packdex.sources.index_store import index_of

    rows = [index_of(spark, sf_dir, "R-CONV", code=c, shift=62).entries.agg(F.count("*").alias("entries"), F.sum("nbits").alias("bits"), F.sum("freq_bits").alias("freq_bits")).select(F.lit(c).alias("code"), "*") for c in ("gamma", "delta")]
    return union_all(rows)


@query("address_lookup", one("R-P88", "", "select rec, src_id, sub_id, n_words from (select dense_rank() over (order by src_id, (p - 1) // 88) as rec, src_id, cast((p - 1) // 88 as integer) as sub_id, count(*) as n_words from (select src_id, unnest(range(1, len(w) + 1)) as p from (select *, regexp_extract_all(text, '[\\p{L}\\p{N}]+') as w from src)) group by src_id, (p - 1) // 88) where rec % 97 = 5".replace("\\\\", "\\")).replace("dense_rank() over (order by src_id, (p - 1) // 88) as rec, src_id, cast", "row_number() over (order by src_id, (p - 1) // 88) as rec, src_id, cast"))
def address_lookup(spark, sf_dir):
    """Records fetched by their numbers: files are in order of them, so that a fetch reads the row groups that may hold one."""
    from packdex.operators.records import words
    from packdex.sources.index_store import index_of

    x = index_of(spark, sf_dir, "R-P88")
    wanted = spark.range(1, x.n_records + 1).filter("id % 97 = 5").select(F.col("id").alias("rec"))
    return x.records.join(F.broadcast(wanted) if x.n_records < 10_000_000 else wanted, "rec", "left_semi").select("rec", "src_id", "sub_id", F.size(words(F.col("text"))).cast("bigint").alias("n_words"))


@query("source_index_table", one("R-CONV", R.POST + R.VOCAB, "select term, f_t, cf from vocab"))
def source_index_table(spark, sf_dir):
    """The index folder read as a table through a data source written in Python."""
    from packdex.sources.index_source import IndexSource
    from packdex.sources.index_store import index_of

    spark.dataSource.register(IndexSource)
    x = index_of(spark, sf_dir, "R-CONV")
    table = spark.read.format("packdex_index").option("table", "entries").load(x.path)
    return table.groupBy("term").agg(F.sum("n_post").alias("f_t"), F.sum("n_occ").alias("cf"))


@query("checkpointed_postings", one("R-CONV", R.POST, "select term, rec, f from post"))
def checkpointed_postings(spark, sf_dir):
    """Postings used twice: written once to the shared folder, and read from there."""
    from packdex.operators import invert as I
    from packdex.plans.size_queries import toks

    held = kept(I.invert(toks(spark, sf_dir, "R-CONV"), "freq"), "postings")
    often = held.groupBy("term").agg(F.count("*").alias("f_t"))
    return held.join(often, "term").select("term", "rec", F.col("f").cast("bigint").alias("f"))
