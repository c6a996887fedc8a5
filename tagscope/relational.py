"""Relational operators around the search methods, on the star tables and on search results."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tagscope.operators.search import search
from tagscope.plans.pages_sql import PAGES, STAR
from tagscope.sources.corpora import pages_corpus, star_corpus, xml_corpus
from tagscope.sources.store import cut, new_path

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


class Tables:
    """The given tables by name, read on first use."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")


def on_tables(sql: str | None = None):
    def add(function: Callable[[Tables], DataFrame]) -> Callable[[Tables], DataFrame]:
        name = function.__name__
        QUERIES[name] = lambda spark, sf_dir: function(Tables(spark, sf_dir))
        if sql:
            ORACLES[name] = sql
        return function

    return add


def _sum(column: str):
    """Money adds up in decimals, so the order of rows cannot show."""
    return F.sum(F.col(column).cast("decimal(18,2)")).cast("double")


# --- joins

@on_tables("select n_name, r_name from nation join region on n_regionkey = r_regionkey")
def join_broadcast(t: Tables) -> DataFrame:
    return t.nation.join(F.broadcast(t.region), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@on_tables("select o_orderkey, count(*) as n from orders join lineitem on o_orderkey = l_orderkey group by 1")
def join_sort_merge(t: Tables) -> DataFrame:
    return t.orders.hint("merge").join(t.lineitem, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n"))


@on_tables("select c_mktsegment, count(*) as n from customer join orders on c_custkey = o_custkey group by 1")
def join_shuffle_hash(t: Tables) -> DataFrame:
    return t.orders.join(t.customer.hint("shuffle_hash"), F.col("c_custkey") == F.col("o_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@on_tables("select c_custkey from customer where c_custkey in (select o_custkey from orders where o_orderstatus = 'F')")
def join_semi(t: Tables) -> DataFrame:
    return t.customer.join(t.orders.where("o_orderstatus = 'F'"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@on_tables("select doc_id from documents where doc_id not in (select doc_id from labels)")
def join_anti(t: Tables) -> DataFrame:
    return t.documents.join(t.labels, "doc_id", "left_anti").select("doc_id")


@on_tables("select doc_id, lang, quality, toxic from documents left join labels using (doc_id)")
def join_left(t: Tables) -> DataFrame:
    return t.documents.join(t.labels, "doc_id", "left").select("doc_id", "lang", "quality", "toxic")


@on_tables("select coalesce(a.k, b.k) as nationkey, a.n as customers, b.n as suppliers from (select c_nationkey as k, "
    "count(*) as n from customer group by 1) a full join (select s_nationkey as k, count(*) as n from supplier group "
    "by 1) b on a.k = b.k")
def join_full_outer(t: Tables) -> DataFrame:
    a = t.customer.groupBy(F.col("c_nationkey").alias("nationkey")).agg(F.count("*").alias("customers"))
    return a.join(t.supplier.groupBy(F.col("s_nationkey").alias("nationkey")).agg(F.count("*").alias("suppliers")), "nationkey", "full")


@on_tables("select a.c_custkey as a, b.c_custkey as b from customer a join customer b on a.c_nationkey = b.c_nationkey and "
    "a.c_mktsegment = b.c_mktsegment and a.c_custkey < b.c_custkey where a.c_acctbal > 9000 and b.c_acctbal > 9000")
def join_self(t: Tables) -> DataFrame:
    rich = t.customer.where("c_acctbal > 9000")
    a, b = rich.alias("a"), rich.alias("b")
    return a.join(b, (F.col("a.c_nationkey") == F.col("b.c_nationkey")) & (F.col("a.c_mktsegment") == F.col("b.c_mktsegment")) & (F.col("a.c_custkey") < F.col("b.c_custkey"))).select(F.col("a.c_custkey").alias("a"),
        F.col("b.c_custkey").alias("b"))


@on_tables("select p.event_id, count(*) as n from events p join events v on p.user_id = v.user_id and v.ts between p.ts - "
    "interval '1 day' and p.ts where p.event_type = 'purchase' and v.event_type = 'view' group by 1")
def join_interval(t: Tables) -> DataFrame:
    bought = t.events.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    seen = t.events.where("event_type = 'view'").select(F.col("user_id").alias("viewer"), F.col("ts").alias("seen"))
    near = bought.join(seen, (F.col("user_id") == F.col("viewer")) & F.col("seen").between(F.col("ts") - F.expr("interval 1 day"), F.col("ts")))
    return near.groupBy("event_id").agg(F.count("*").alias("n"))


@on_tables("select p.event_id, max(v.ts) as last_view from events p join events v on p.user_id = v.user_id and v.event_type = 'view' and v.ts <= p.ts where p.event_type = 'purchase' group by 1")
def join_as_of(t: Tables) -> DataFrame:
    """The last view before each purchase: one sweep of both sides together, no comparison of pairs."""
    both = t.events.where("event_type in ('purchase', 'view')")
    before = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") == "purchase").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    swept = both.withColumn("last_view", F.last(F.when(F.col("event_type") == "view", F.col("ts")), ignorenulls=True).over(before))
    return swept.where("event_type = 'purchase' and last_view is not null").select("event_id", "last_view")


@on_tables(PAGES + "select path, expr from ctx join (values ('//b', '^(?:/[^/]+)*/b$'), ('//article', '^(?:/[^/]+)*/article$'), "
    "('//p', '^(?:/[^/]+)*/p$')) e(expr, pattern) on regexp_matches(path, pattern)")
def join_theta_expressions(t: Tables) -> DataFrame:
    """Which saved expressions match which contexts: both sides are dictionaries."""
    saved = t.spark.createDataFrame([("//b", "^(?:/[^/]+)*/b$"), ("//article", "^(?:/[^/]+)*/article$"), ("//p", "^(?:/[^/]+)*/p$")], "expr string, pattern string")
    contexts = pages_corpus(t.spark, t.sf_dir).contexts.select("path")
    return contexts.join(F.broadcast(saved), F.expr("path rlike pattern")).select("path", "expr")


@on_tables("select c_custkey, o_orderkey, o_totalprice from customer, lateral (select o_orderkey, o_totalprice from orders where o_custkey = c_custkey order by o_totalprice desc, o_orderkey limit 1)")
def join_lateral_top(t: Tables) -> DataFrame:
    best = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t.orders.withColumn("k", F.row_number().over(best)).where("k = 1").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey", "o_totalprice")


# --- aggregates

@on_tables("select l_returnflag, l_linestatus, sum(l_quantity)::double as sum_qty, "
    "sum(l_extendedprice::decimal(18,2))::double as sum_price, count(*) as n from lineitem where l_shipdate <= "
    "timestamp '1998-09-02' group by 1, 2")
def agg_pricing_summary(t: Tables) -> DataFrame:
    rows = t.lineitem.where(F.col("l_shipdate") <= F.lit("1998-09-02").cast("timestamp"))
    return rows.groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("sum_qty"), _sum("l_extendedprice").alias("sum_price"), F.count("*").alias("n"))


@on_tables("select n_name, sum(o_totalprice::decimal(18,2))::double as revenue from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by 1")
def agg_revenue_by_nation(t: Tables) -> DataFrame:
    return t.orders.join(t.customer, F.col("o_custkey") == F.col("c_custkey")).join(t.nation, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(_sum("o_totalprice").alias("revenue"))


@on_tables("select lang, source, grouping_id(lang, source) as g, count(*) as n from documents group by cube (lang, source)")
def agg_cube(t: Tables) -> DataFrame:
    return t.documents.cube("lang", "source").agg(F.grouping_id().alias("g"), F.count("*").alias("n"))


@on_tables(PAGES + "select t1, t2, t3, count(*) as n from (select string_split(path, '/')[2] as t1, string_split(path, '/')[3] as "
    "t2, string_split(path, '/')[4] as t3 from inst) group by rollup (t1, t2, t3)")
def agg_rollup_contexts(t: Tables) -> DataFrame:
    """Instances under the first tags of their contexts: an uncompressed tree of fixed depth."""
    tag = lambda k: F.get(F.split("path", "/"), F.lit(k)).alias(f"t{k}")
    return pages_corpus(t.spark, t.sf_dir).instances.select(tag(1), tag(2), tag(3)).rollup("t1", "t2", "t3").agg(F.count("*").alias("n"))


@on_tables("select c_mktsegment, count(*) filter (where c_acctbal < 0) as owing, count(distinct c_nationkey) as nations, count(distinct c_custkey) as customers from customer group by 1")
def agg_distinct_and_filter(t: Tables) -> DataFrame:
    return t.customer.groupBy("c_mktsegment").agg(F.count(F.when(F.col("c_acctbal") < 0, 1)).alias("owing"), F.countDistinct("c_nationkey").alias("nations"),
        F.countDistinct("c_custkey").alias("customers"))


@on_tables("select user_id % 10 as g, round(corr(value, event_id), 6) as r, round(stddev_samp(value), 6) as s, min(event_type) as first_type from events group by 1")
def agg_statistics(t: Tables) -> DataFrame:
    return t.events.groupBy((F.col("user_id") % 10).alias("g")).agg(F.round(F.corr("value", "event_id"), 6).alias("r"),
        F.round(F.stddev_samp("value"), 6).alias("s"), F.min("event_type").alias("first_type"))


@on_tables("select * from (pivot (select source, lang from documents) on lang in ('de', 'en', 'es', 'fr') using count(*) group by source)")
def agg_pivot(t: Tables) -> DataFrame:
    return t.documents.groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count("source")).fillna(0)


@on_tables("select p_brand, string_agg(p_name, ',' order by p_name, p_partkey) as names, count(*) as n from part where p_size = 1 group by 1")
def agg_list(t: Tables) -> DataFrame:
    rows = t.part.where("p_size = 1").groupBy("p_brand").agg(F.sort_array(F.collect_list(F.struct("p_name", "p_partkey"))).alias("l"), F.count("*").alias("n"))
    return rows.select("p_brand", F.array_join(F.transform("l", lambda x: x["p_name"]), ",").alias("names"), "n")


@on_tables()
def agg_sketches(t: Tables) -> DataFrame:
    """Estimates that stand in for exact distinct counts only where asked for."""
    return pages_corpus(t.spark, t.sf_dir).instances.groupBy("path").agg(F.hll_sketch_estimate(F.hll_sketch_agg("word")).alias("words"), F.approx_count_distinct("doc_id").alias("docs"))


# --- windows, order, sets

@on_tables("select o_custkey, o_orderkey, rank() over w as rk, sum(o_totalprice::decimal(18,2)) over (w rows unbounded "
    "preceding)::double as running, lag(o_orderkey) over w as earlier from orders window w as (partition by "
    "o_custkey order by o_orderdate, o_orderkey)")
def win_running(t: Tables) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    running = F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)).cast("double")
    return t.orders.select("o_custkey", "o_orderkey", F.rank().over(w).cast("long").alias("rk"), running.alias("running"), F.lag("o_orderkey").over(w).alias("earlier"))


@on_tables("select event_id, count(*) over (partition by user_id order by ts range between interval '1 hour' preceding and current row) as recent from events")
def win_time_range(t: Tables) -> DataFrame:
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    return t.events.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(micros).rangeBetween(-3_600_000_000, 0)).alias("recent"))


@on_tables(PAGES + ", n as (select path, word, count(*) as n from inst group by 1, 2) select path, word, n from n qualify row_number() over (partition by path order by n desc, word) <= 3")
def win_top_words(t: Tables) -> DataFrame:
    counts = pages_corpus(t.spark, t.sf_dir).instances.groupBy("path", "word").agg(F.count("*").alias("n"))
    return counts.withColumn("k", F.row_number().over(Window.partitionBy("path").orderBy(F.desc("n"), "word"))).where("k <= 3").drop("k")


@on_tables("select s_suppkey, ntile(4) over (order by s_acctbal, s_suppkey) as quarter from supplier")
def win_ntile(t: Tables) -> DataFrame:
    return t.supplier.select("s_suppkey", F.ntile(4).over(Window.orderBy("s_acctbal", "s_suppkey")).cast("long").alias("quarter"))


@on_tables("select c_custkey, c_acctbal from customer order by c_acctbal desc, c_custkey limit 20 offset 5")
def sort_top_offset(t: Tables) -> DataFrame:
    return t.customer.orderBy(F.desc("c_acctbal"), "c_custkey").offset(5).limit(20).select("c_custkey", "c_acctbal")


@on_tables("select c_nationkey as k from customer intersect select s_nationkey from supplier")
def set_intersect(t: Tables) -> DataFrame:
    return t.customer.select(F.col("c_nationkey").alias("k")).intersect(t.supplier.select("s_nationkey"))


@on_tables("select c_nationkey as k from customer except all select s_nationkey from supplier")
def set_except_all(t: Tables) -> DataFrame:
    return t.customer.select(F.col("c_nationkey").alias("k")).exceptAll(t.supplier.select("s_nationkey"))


@on_tables("select c_nationkey as k from customer union select s_nationkey from supplier")
def set_union(t: Tables) -> DataFrame:
    return t.customer.select(F.col("c_nationkey").alias("k")).union(t.supplier.select("s_nationkey")).distinct()


@on_tables("select min(doc_id) as doc_id, count(*) as copies from documents group by sha256(text)")
def dedup_exact(t: Tables) -> DataFrame:
    return t.documents.groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).drop("h")


# --- functions

@on_tables("select page_id, regexp_extract(url, '://([^/]+)', 1) as host, strlen(html) as bytes, length(html) as chars from pages")
def fn_strings(t: Tables) -> DataFrame:
    return t.pages.select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.octet_length("html").cast("long").alias("bytes"), F.char_length("html").cast("long").alias("chars"))


@on_tables("select date_trunc('month', o_orderdate)::timestamp as month, count(*) as n, max(datediff('day', o_orderdate, timestamp '2000-01-01')) as age from orders group by 1")
def fn_dates(t: Tables) -> DataFrame:
    month = F.date_trunc("month", F.col("o_orderdate")).cast("timestamp_ntz")
    return t.orders.groupBy(month.alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(F.lit("2000-01-01").cast("date"), "o_orderdate")).cast("long").alias("age"))


@on_tables("select json_extract_string(props, '$.k') as k, count(*) as n from events group by 1")
def fn_json(t: Tables) -> DataFrame:
    return t.events.groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"))


@on_tables("select vec_id, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 4) as norm, len(embedding) as dims from embeddings")
def fn_arrays(t: Tables) -> DataFrame:
    square = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return t.embeddings.select("vec_id", F.round(square, 4).alias("norm"), F.size("embedding").cast("long").alias("dims"))


@on_tables("with recursive bought as (select o_custkey as c, count(*) as n_orders from orders group by 1), up(k, n, n_orders) as "
    "(select 1::bigint, c, n_orders from bought where c = 1 union all select k + 1, c, b.n_orders from up join bought b on c = n * 2 "
    "where k < 12) select k, n, n_orders from up")
def sql_recursive(t: Tables) -> DataFrame:
    """From customer 1 on to the one of twice the key, as long as there are orders, twelve at most."""
    bought = cut(t.orders.groupBy(F.col("o_custkey").alias("c")).agg(F.count("*").alias("n_orders")), "bought")  # each step reads it again
    return t.spark.sql("with recursive up(k, n, n_orders) as (select 1L, c, n_orders from {b} where c = 1 union all select k + 1, b.c, b.n_orders "
        "from up join {b} b on b.c = n * 2 where k < 12) select k, n, n_orders from up", b=bought)


@on_tables("select o_orderkey from orders o where o_totalprice > (select avg(o_totalprice) * 1.8 from orders) and exists "
    "(select 1 from lineitem where l_orderkey = o.o_orderkey and l_returnflag = 'R')")
def sql_subqueries(t: Tables) -> DataFrame:
    return t.spark.sql("select o_orderkey from {o} o where o_totalprice > (select avg(o_totalprice) * 1.8 from {o}) and exists (select "
        "1 from {l} l where l.l_orderkey = o.o_orderkey and l.l_returnflag = 'R')", o=t.orders, l=t.lineitem)


@on_tables("select json_extract_string(props, '$.k') as k, count(*) as n, sum(length(props))::bigint as chars from events group by 1")
def fn_variant(t: Tables) -> DataFrame:
    parsed = t.events.select(F.parse_json("props").alias("v"), F.length("props").alias("c"))
    return parsed.groupBy(F.variant_get("v", "$.k", "string").alias("k")).agg(F.count("*").alias("n"), F.sum("c").cast("long").alias("chars"))


@on_tables("select n_nationkey, n_name, n_regionkey::bigint as n_regionkey from nation")
def fn_xml(t: Tables) -> DataFrame:
    """Rows to XML and back: by a schema, and by paths."""
    written = t.nation.select("n_nationkey", F.to_xml(F.struct("n_name", "n_regionkey")).alias("x"))
    read = F.from_xml("x", "n_name string, n_regionkey int")
    return written.select("n_nationkey", read["n_name"].alias("n_name"), F.xpath_long("x", F.lit("//n_regionkey")).alias("n_regionkey"))


# --- sources and sinks: each writes into the shared folder and reads back

_SUPPLIERS = "select s_suppkey, s_name, s_nationkey, s_acctbal from supplier"


def _there_and_back(t: Tables, kind: str, **options) -> DataFrame:
    path = new_path(t.spark, f"io-{kind}")
    t.supplier.select("s_suppkey", "s_name", "s_nationkey", "s_acctbal").write.format(kind).options(**options).save(path)
    return t.spark.read.format(kind).schema("s_suppkey long, s_name string, s_nationkey int, s_acctbal double").options(**options).load(path)


for _kind, _options in (("csv", {"header": "true"}), ("json", {}), ("orc", {}), ("parquet", {"compression": "zstd"}), ("xml", {"rowTag": "supplier"})):
    QUERIES[f"io_{_kind}"] = lambda s, d, k=_kind, o=_options: _there_and_back(Tables(s, d), k, **o)
    ORACLES[f"io_{_kind}"] = _SUPPLIERS


@on_tables("select o_orderpriority, count(*) as n, sum(o_totalprice::decimal(18,2))::double as total from orders where o_orderstatus = 'F' group by 1")
def io_partitioned(t: Tables) -> DataFrame:
    """Partitioned files: a filter on the partition reads its folder only."""
    path = new_path(t.spark, "io-partitioned")
    t.orders.write.partitionBy("o_orderstatus").parquet(path)
    return t.spark.read.parquet(path).where("o_orderstatus = 'F'").groupBy("o_orderpriority").agg(F.count("*").alias("n"), _sum("o_totalprice").alias("total"))


@on_tables(r"select n_nationkey as doc_id, '/nation/n_name' as path, unnest(regexp_extract_all(lower(n_name), "
    r"'[\p{L}\p{N}]+')) as word from nation union all select n_nationkey, '/nation/n_regionkey', n_regionkey::varchar "
    r"from nation")
def io_xml_corpus(t: Tables) -> DataFrame:
    """XML files as a corpus: an element of the row tag is a document."""
    path = new_path(t.spark, "io-xml-corpus")
    t.nation.select("n_nationkey", "n_name", "n_regionkey").write.format("xml").option("rowTag", "nation").save(path)
    found = xml_corpus(t.spark, path, "nation")
    key = found.instances.where("path = '/nation/n_nationkey'").select("doc_id", F.col("word").cast("int").alias("key"))
    return found.instances.where("path <> '/nation/n_nationkey'").join(key, "doc_id").select(F.col("key").alias("doc_id"), "path", "word")


# --- estimates, caching, hints

@on_tables("select true as words_near, true as median_near")
def agg_approximate(t: Tables) -> DataFrame:
    """Estimates within their stated errors of the exact values."""
    prices = t.lineitem.select("l_extendedprice", "l_partkey")
    told = prices.agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.countDistinct("l_partkey").alias("e"),
        F.percentile_approx("l_extendedprice", 0.5, 10000).alias("m"), F.expr("percentile(l_extendedprice, array(0.49, 0.51))").alias("p"))
    return told.select((F.abs(F.col("a") - F.col("e")) <= 0.08 * F.col("e")).alias("words_near"), F.col("m").between(F.col("p")[0], F.col("p")[1]).alias("median_near"))


@on_tables("select l_returnflag, count(*) as n, (select count(*) from lineitem where l_quantity > 45) as whole from lineitem where l_quantity > 45 group by 1")
def cached_twice(t: Tables) -> DataFrame:
    """A table that two branches read, kept in memory or on disk for both."""
    large = t.lineitem.where("l_quantity > 45").select("l_returnflag").persist()
    return large.groupBy("l_returnflag").agg(F.count("*").alias("n")).join(F.broadcast(large.agg(F.count("*").alias("whole"))))


@on_tables("select c_mktsegment, count(*) as n from customer group by 1")
def hints(t: Tables) -> DataFrame:
    return t.customer.hint("rebalance", "c_mktsegment").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


# --- search results joined to facts

@on_tables(STAR + ", d as (select distinct doc_id from inst where word = 'ring' and contains(path, '/returned/')) select r_name, "
    "sum(o_totalprice::decimal(18,2))::double as revenue, count(*) as n from orders join d on o_orderkey = doc_id "
    "join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = "
    "r_regionkey group by 1")
def facts_of_a_search(t: Tables) -> DataFrame:
    docs = search(star_corpus(t.spark, t.sf_dir), "ring IN //returned").docs
    rows = t.orders.join(docs, F.col("o_orderkey") == F.col("doc_id")).join(t.customer, F.col("o_custkey") == F.col("c_custkey"))
    return rows.join(t.nation, F.col("c_nationkey") == F.col("n_nationkey")).join(t.region, F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(_sum("o_totalprice").alias("revenue"),
        F.count("*").alias("n"))


@on_tables("select l_linenumber, round(avg(case when l_returnflag = 'R' then 1.0 else 0.0 end), 6) as share from lineitem group by 1")
def agg_return_share(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_linenumber").agg(F.round(F.avg(F.when(F.col("l_returnflag") == "R", 1.0).otherwise(0.0)), 6).alias("share"))
