"""The operators, sources and functions around the methods, as queries over the given tables, each with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from reclink.operators import temporal
from reclink.sources.flat import read_table as table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


# ---------------------------------------------------------------------------------------------- scan, project, filter


@add("scan_filter_project", "select o_orderkey, o_custkey, cast(o_totalprice as double) as price from orders where o_orderdate >= date '2000-01-01' and o_orderdate < date '2001-01-01' and o_totalprice > 100000")
def _(s, d):
    o = table(s, d, "orders").where((F.col("o_orderdate") >= F.lit("2000-01-01").cast("date")) & (F.col("o_orderdate") < F.lit("2001-01-01").cast("date")) & (F.col("o_totalprice") > 100000))
    return o.select("o_orderkey", "o_custkey", F.col("o_totalprice").cast("double").alias("price"))


@add("predicates", "select c_custkey from customer where (c_mktsegment in ('BUILDING', 'MACHINERY') and c_acctbal between 0 and 5000) or c_name like '%99' or regexp_matches(c_name, '7{2}')")
def _(s, d):
    return table(s, d, "customer").where((F.col("c_mktsegment").isin("BUILDING", "MACHINERY") & F.col("c_acctbal").between(0, 5000)) | F.col("c_name").like("%99") | F.col("c_name").rlike("7{2}")).select("c_custkey")


@add("json_fields", "select event_id, json_extract_string(props, '$.k') as k from events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@add("page_fields", "select page_id, regexp_extract(url, '^https?://([^/]+)', 1) as host, regexp_extract(html, '<title>([^<]*)</title>', 1) as title, length(html) as size from pages")
def _(s, d):
    return table(s, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.length("html").cast("long").alias("size"))


# ---------------------------------------------------------------------------------------------- joins


@add("join_inner", "select c_custkey, o_orderkey from customer join orders on c_custkey = o_custkey where c_acctbal > 5000")
def _(s, d):
    return table(s, d, "customer").where("c_acctbal > 5000").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@add("join_left_outer", "select c_custkey, o_orderkey from customer left join (select * from orders where o_totalprice > 300000) o on c_custkey = o_custkey")
def _(s, d):
    return table(s, d, "customer").join(table(s, d, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", "o_orderkey")


@add("join_full_outer", "select n_name, s_suppkey from nation full join (select * from supplier where s_suppkey % 3 = 0) s on n_nationkey = s_nationkey")
def _(s, d):
    return table(s, d, "nation").join(table(s, d, "supplier").where("s_suppkey % 3 = 0"), F.col("n_nationkey") == F.col("s_nationkey"), "full").select("n_name", "s_suppkey")


@add("join_semi", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and year(o_orderdate) = 2000)")
def _(s, d):
    return table(s, d, "customer").join(table(s, d, "orders").where(F.year("o_orderdate") == 2000), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@add("join_anti", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey and year(o_orderdate) = 2000)")
def _(s, d):
    return table(s, d, "customer").join(table(s, d, "orders").where(F.year("o_orderdate") == 2000), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@add("join_theta", "select r_name, n_name from region join nation on r_regionkey < n_regionkey")
def _(s, d):
    return table(s, d, "nation").join(F.broadcast(table(s, d, "region")), F.col("r_regionkey") < F.col("n_regionkey")).select("r_name", "n_name")


@add("join_null_safe", "select a.doc_id, b.quality from documents a join labels b on a.doc_id is not distinct from b.doc_id")
def _(s, d):
    a, b = table(s, d, "documents").select("doc_id"), table(s, d, "labels")
    return a.join(b, a["doc_id"].eqNullSafe(b["doc_id"])).select(a["doc_id"], "quality")


@add("join_salted", "select o_orderkey, l_linenumber from orders join lineitem on o_orderkey = l_orderkey where o_totalprice > 200000")
def _(s, d):
    return temporal.salted_join(table(s, d, "lineitem"), table(s, d, "orders").where("o_totalprice > 200000"), "l_orderkey", "o_orderkey", 8).select("o_orderkey", "l_linenumber")


@add("join_as_of", """select e.event_id, max(cast(o.o_orderdate as date)) as paid_on from events e left join orders o on o.o_custkey = e.user_id and cast(o.o_orderdate as date) <= cast(cast(e.ts as date) - interval 288 month as date) group by e.event_id""")
def _(s, d):
    e = table(s, d, "events").select("event_id", F.col("user_id").alias("k"), F.add_months(F.col("ts").cast("date"), -288).alias("at"))
    o = table(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").cast("date").alias("at"), F.col("o_orderdate").cast("date").alias("paid_on"))
    return temporal.as_of(e, o, "k", "at", ["paid_on"]).select("event_id", "paid_on")


@add("join_interval", """select e.event_id, o.o_orderkey from events e join orders o on o.o_custkey = e.user_id and abs(date_diff('day', cast(o.o_orderdate as date), cast(cast(e.ts as date) - interval 288 month as date))) <= 7""")
def _(s, d):
    e = table(s, d, "events").select("event_id", F.col("user_id").alias("k"), F.add_months(F.col("ts").cast("date"), -288).alias("at"))
    o = table(s, d, "orders").select("o_orderkey", F.col("o_custkey").alias("k"), F.col("o_orderdate").cast("date").alias("at"))
    return temporal.within_days(e, o, "k", "at", 7).select("event_id", "o_orderkey")


@add("join_range", "select s_suppkey, c_custkey from supplier join customer on abs(s_acctbal - c_acctbal) <= 5")
def _(s, d):
    return temporal.range_join(table(s, d, "supplier"), table(s, d, "customer"), "s_acctbal", "c_acctbal", 5.0).select("s_suppkey", "c_custkey")


# ---------------------------------------------------------------------------------------------- aggregates


@add("aggregate_basic", "select o_custkey, count(*) as n, sum(cast(o_totalprice as decimal(18,2))) as total, min(o_totalprice) as lo, max(o_totalprice) as hi, round(avg(o_totalprice), 4) as mean, count(*) filter (where o_totalprice > 100000) as large from orders group by o_custkey")
def _(s, d):
    p = F.col("o_totalprice")
    return table(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum(p.cast("decimal(18,2)")).alias("total"), F.min(p).alias("lo"), F.max(p).alias("hi"), F.round(F.avg(p), 4).alias("mean"), F.count_if(p > 100000).alias("large"))


@add("aggregate_spread", "select c_mktsegment, round(stddev_samp(c_acctbal), 6) as sd, count(distinct c_nationkey) as nations, round(quantile_cont(c_acctbal, 0.5), 6) as median from customer group by c_mktsegment")
def _(s, d):
    b = F.col("c_acctbal").cast("double")
    return table(s, d, "customer").groupBy("c_mktsegment").agg(F.round(F.stddev_samp(b), 6).alias("sd"), F.count_distinct("c_nationkey").alias("nations"), F.round(F.percentile(b, 0.5), 6).alias("median"))


@add("aggregate_sketches")
def _(s, d):
    return table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.9).alias("p90"))


@add("aggregate_rollup", "select r_name, n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup (r_name, n_name)")
def _(s, d):
    j = table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@add("aggregate_cube", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")
def _(s, d):
    return table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@add("aggregate_grouping_sets", "select c_mktsegment, c_nationkey, count(*) as n from customer group by grouping sets ((c_mktsegment), (c_nationkey), ())")
def _(s, d):
    table(s, d, "customer").createOrReplaceTempView("gs_customer")
    return s.sql("select c_mktsegment, c_nationkey, count(*) as n from gs_customer group by grouping sets ((c_mktsegment), (c_nationkey), ())")


@add("aggregate_collect", "select s_nationkey, array_to_string(list_sort(list(s_suppkey)), ',') as keys, arg_max(s_name, s_acctbal) as richest from supplier group by s_nationkey")
def _(s, d):
    return table(s, d, "supplier").groupBy("s_nationkey").agg(F.array_join(F.sort_array(F.collect_list("s_suppkey")), ",").alias("keys"), F.max_by("s_name", "s_acctbal").alias("richest"))


@add("aggregate_pivot", "select user_id, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'error') as error from events group by user_id")
def _(s, d):
    return table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "error"]).count().na.fill(0)


@add("aggregate_bits", "select c_nationkey, bit_or(c_custkey) as any_bits, bit_and(c_custkey) as all_bits from customer group by c_nationkey")
def _(s, d):
    return table(s, d, "customer").groupBy("c_nationkey").agg(F.bit_or("c_custkey").alias("any_bits"), F.bit_and("c_custkey").alias("all_bits"))


# ---------------------------------------------------------------------------------------------- windows, sorts, sets

_BY = "over (partition by c_nationkey order by c_acctbal desc, c_custkey)"


@add("window_ranks", f"select c_custkey, cast(row_number() {_BY} as integer) as rn, cast(rank() {_BY} as integer) as rk, cast(dense_rank() {_BY} as integer) as dr, cast(ntile(4) {_BY} as integer) as nt, percent_rank() {_BY} as pr, cume_dist() {_BY} as cd from customer")
def _(s, d):
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(s, d, "customer").select("c_custkey", *(f.over(w).alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "nt"), (F.percent_rank(), "pr"), (F.cume_dist(), "cd"))))


@add("window_neighbours", "select o_orderkey, lag(o_orderkey) over w as before, lead(o_orderkey) over w as after, first_value(o_orderkey) over w as first from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)")
def _(s, d):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"))


@add("window_frames", "select o_orderkey, sum(cast(o_totalprice as decimal(18,2))) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding) as running, count(*) over (partition by o_custkey order by date_diff('day', date '1970-01-01', cast(o_orderdate as date)) range between 90 preceding and current row) as last90 from orders")
def _(s, d):
    o = table(s, d, "orders").withColumn("day", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1970-01-01").cast("date")))
    a = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, 0)
    b = W.partitionBy("o_custkey").orderBy("day").rangeBetween(-90, 0)
    return o.select("o_orderkey", F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(a).alias("running"), F.count("*").over(b).alias("last90"))


@add("top_k", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def _(s, d):
    return table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@add("top_k_per_group", "select o_custkey, o_orderkey from (select *, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as n from orders) z where n <= 2")
def _(s, d):
    w = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(s, d, "orders").withColumn("n", F.row_number().over(w)).where("n <= 2").select("o_custkey", "o_orderkey")


def _sets(s, d):
    o = table(s, d, "orders")
    return o.where(F.year("o_orderdate") == 1999).select("o_custkey"), o.where(F.year("o_orderdate") == 2000).select("o_custkey")


_A, _B = "select o_custkey from orders where year(o_orderdate) = 1999", "select o_custkey from orders where year(o_orderdate) = 2000"


@add("set_union", f"{_A} union {_B}")
def _(s, d):
    a, b = _sets(s, d)
    return a.union(b).distinct()


@add("set_union_all", f"{_A} union all {_B}")
def _(s, d):
    a, b = _sets(s, d)
    return a.unionByName(b)


@add("set_intersect", f"{_A} intersect {_B}")
def _(s, d):
    a, b = _sets(s, d)
    return a.intersect(b)


@add("set_intersect_all", f"{_A} intersect all {_B}")
def _(s, d):
    a, b = _sets(s, d)
    return a.intersectAll(b)


@add("set_except", f"{_A} except {_B}")
def _(s, d):
    a, b = _sets(s, d)
    return a.subtract(b)


@add("set_except_all", f"{_A} except all {_B}")
def _(s, d):
    a, b = _sets(s, d)
    return a.exceptAll(b)


# ---------------------------------------------------------------------------------------------- scalars


@add("scalar_strings", "select c_custkey, upper(c_name) as u, lower(c_name) as l, trim('  ' || c_name || ' ') as t, replace(c_name, '#', '-') as r, substr(c_name, 3, 4) as s, length(c_name) as n, lpad(cast(c_custkey as varchar), 8, '0') as p, reverse(c_name) as v, split_part(c_name, '#', 1) as w from customer")
def _(s, d):
    n = F.col("c_name")
    return table(s, d, "customer").select("c_custkey", F.upper(n).alias("u"), F.lower(n).alias("l"), F.trim(F.concat(F.lit("  "), n, F.lit(" "))).alias("t"), F.replace(n, F.lit("#"), F.lit("-")).alias("r"), F.substring(n, 3, 4).alias("s"), F.length(n).cast("long").alias("n"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("p"), F.reverse(n).alias("v"), F.split_part(n, F.lit("#"), F.lit(1)).alias("w"))


@add("scalar_dates", "select o_orderkey, cast(year(o_orderdate) as bigint) as y, cast(o_orderdate + interval 24 month as date) as renew, date_diff('day', cast(o_orderdate as date), date '2002-01-01') as age, strftime(o_orderdate, '%Y%m%d') as ymd, cast(date_trunc('month', o_orderdate) as date) as m from orders")
def _(s, d):
    o = F.col("o_orderdate").cast("date")
    return table(s, d, "orders").select("o_orderkey", F.year(o).cast("long").alias("y"), F.add_months(o, 24).alias("renew"), F.datediff(F.lit("2002-01-01").cast("date"), o).cast("long").alias("age"), F.date_format(o, "yyyyMMdd").alias("ymd"), F.trunc(o, "month").alias("m"))


@add("scalar_bits_math", "select c_custkey, c_custkey & 255 as a, c_custkey | 256 as o, xor(c_custkey, 7) as x, c_custkey << 2 as l, c_custkey >> 1 as r, cast(bit_count(c_custkey) as bigint) as n, c_custkey // 7 as q, c_custkey % 7 as m, greatest(c_custkey, 100) as g, round(log2(c_custkey + 1), 9) as lg from customer")
def _(s, d):
    k = F.col("c_custkey").cast("long")
    return table(s, d, "customer").select("c_custkey", k.bitwiseAND(F.lit(255)).alias("a"), k.bitwiseOR(F.lit(256)).alias("o"), k.bitwiseXOR(F.lit(7)).alias("x"), F.shiftleft(k, 2).alias("l"), F.shiftright(k, 1).alias("r"), F.bit_count(k).cast("long").alias("n"), F.expr("cast(c_custkey as bigint) div 7").alias("q"), (k % 7).alias("m"), F.greatest(k, F.lit(100).cast("long")).alias("g"), F.round(F.log2(k + 1), 9).alias("lg"))


@add("scalar_hashes", "select doc_id, md5(text) as m, sha256(text) as s from documents")
def _(s, d):
    return table(s, d, "documents").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"))


@add("scalar_arrays", "select vec_id, list_sum(list_filter(list_transform(embedding, lambda x: cast(round(x * 100) as bigint)), lambda x: x > 5)) as s, length(list_filter(embedding, lambda x: x > 0)) as pos from embeddings")
def _(s, d):
    e = F.col("embedding")
    # a float product, as in SQL: times an int it would be a double, which rounds otherwise near a half
    scaled = F.filter(F.transform(e, lambda x: F.round(x * F.lit(100).cast("float")).cast("long")), lambda x: x > 5)
    return table(s, d, "embeddings").select("vec_id", F.when(F.size(scaled) > 0, F.aggregate(scaled, F.lit(0).cast("long"), lambda a, x: a + x)).alias("s"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"))


@add("scalar_explode", "select conv_id, turn, word from (select conv_id, turn, unnest(string_split(text, ' ')) as word from conversations) z where length(word) > 6")
def _(s, d):
    return table(s, d, "conversations").select("conv_id", "turn", F.explode(F.split("text", " ")).alias("word")).where(F.length("word") > 6)


@add("scalar_maps", "select r_regionkey, 'key' as k, upper(r_name) as v from region")
def _(s, d):
    m = F.transform_values(F.map_from_arrays(F.array(F.lit("key")), F.array("r_name")), lambda k, v: F.upper(v))
    return table(s, d, "region").select("r_regionkey", F.explode(m).alias("k", "v"))


@add("scalar_structs", "select n_nationkey, '{\"name\":\"' || n_name || '\",\"region\":' || n_regionkey || '}' as j from nation")
def _(s, d):
    return table(s, d, "nation").select("n_nationkey", F.to_json(F.struct(F.col("n_name").alias("name"), F.col("n_regionkey").alias("region"))).alias("j"))


@add("scalar_conditionals", "select o_orderkey, case when o_totalprice > 200000 then 'high' when o_totalprice > 50000 then 'mid' else 'low' end as band, coalesce(nullif(o_orderstatus, 'O'), 'open') as status from orders")
def _(s, d):
    p = F.col("o_totalprice")
    return table(s, d, "orders").select("o_orderkey", F.when(p > 200000, "high").when(p > 50000, "mid").otherwise("low").alias("band"), F.coalesce(F.nullif("o_orderstatus", F.lit("O")), F.lit("open")).alias("status"))


@add("conversation_dedupe", "select min(conv_id * 1000 + turn) as first, text from conversations group by text")
def _(s, d):
    return table(s, d, "conversations").groupBy("text").agg(F.min(F.col("conv_id") * 1000 + F.col("turn")).alias("first"))


@add("label_rates", "select d.lang, count(*) as n, sum(l.quality) as good, sum(l.toxic) as toxic from documents d join labels l using (doc_id) group by d.lang")
def _(s, d):
    return table(s, d, "documents").join(table(s, d, "labels"), "doc_id").groupBy("lang").agg(F.count("*").alias("n"), F.sum("quality").alias("good"), F.sum("toxic").alias("toxic"))


# ---------------------------------------------------------------------------------------------- functions in SQL and Python


@add("sql_function_dice", "select l_orderkey, l_linenumber, (20000 * l_linenumber) // (l_linenumber + 10) as score from lineitem")
def _(s, d):
    from reclink.functions.sqlfuncs import register

    register(s)
    table(s, d, "lineitem").createOrReplaceTempView("sf_lineitem")
    return s.sql("select l_orderkey, l_linenumber, dice10k(cast(l_linenumber as int), cast(l_linenumber as int), 10) as score from sf_lineitem")


@add("pandas_function", "select p_partkey, length(p_name) * 2 as twice from part")
def _(s, d):
    @F.pandas_udf("long")
    def twice(x):
        return x.str.len() * 2

    return table(s, d, "part").select("p_partkey", twice("p_name").alias("twice"))


@add("table_function_ngrams", "select r_regionkey, substr(r_name, i, 2) as gram from (select r_regionkey, r_name, unnest(range(1, length(r_name))) as i from region) z")
def _(s, d):
    from reclink.functions.sqlfuncs import Ngrams

    return table(s, d, "region").lateralJoin(Ngrams(F.col("r_name").outer(), F.lit(2))).select("r_regionkey", "gram")
