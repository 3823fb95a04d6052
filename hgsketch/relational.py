"""Relational operators around the sketches, each on the given tables, with the SQL that gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import udx
from .model import canonical
from .sources import io
from .sources.workloads import table as T
from .streaming import windows

QUERIES, ORACLES = {}, {}
C = F.col


def op(name: str, sql: str):
    def add(f):
        QUERIES[f"ops_{name}"] = f
        ORACLES[f"ops_{name}"] = sql
        return f

    return add


op("scan_filter_project", "select l_orderkey, l_linenumber from lineitem where l_quantity >= 49")(lambda s, d: T(s, d, "lineitem").filter("l_quantity >= 49").select("l_orderkey", "l_linenumber"))
_NATION = "select n_nationkey, n_name, n_regionkey from nation"
op("csv_roundtrip", _NATION)(lambda s, d: io.round_trip(T(s, d, "nation"), "csv"))
op("json_roundtrip", _NATION)(lambda s, d: io.round_trip(T(s, d, "nation"), "json"))
op("parquet_partitioned", "select n_nationkey, n_name, n_regionkey from nation where n_regionkey = 2")(lambda s, d: io.round_trip(T(s, d, "nation"), "parquet", "n_regionkey").filter("n_regionkey = 2"))


def _trade(s, d, hint: str | None = None) -> DataFrame:
    lines = T(s, d, "lineitem").select("l_orderkey", "l_suppkey")
    orders = T(s, d, "orders").select(C("o_orderkey").alias("l_orderkey"), "o_custkey")
    orders = orders.hint(hint) if hint else orders
    customers = T(s, d, "customer").select(C("c_custkey").alias("o_custkey"), "c_nationkey")
    suppliers = T(s, d, "supplier").select(C("s_suppkey").alias("l_suppkey"), "s_nationkey")
    return lines.join(orders, "l_orderkey").join(customers, "o_custkey").join(suppliers, "l_suppkey").groupBy("s_nationkey", "c_nationkey").agg(F.count(F.lit(1)).alias("n"))


_TRADE = "select s_nationkey, c_nationkey, count(*) as n from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey group by 1, 2"
op("inner_join_trade", _TRADE)(lambda s, d: _trade(s, d))
op("smj_hint", _TRADE)(lambda s, d: _trade(s, d, "merge"))
op("shj_hint", _TRADE)(lambda s, d: _trade(s, d, "shuffle_hash"))
op("broadcast_dimension", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1")(lambda s, d: T(s, d, "customer").join(F.broadcast(T(s, d, "nation")), C("c_nationkey") == C("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")))
op("left_outer_isolated", "select c_custkey from customer left join orders on c_custkey = o_custkey where o_orderkey is null")(lambda s, d: T(s, d, "customer").join(T(s, d, "orders"), C("c_custkey") == C("o_custkey"), "left").filter("o_orderkey is null").select("c_custkey"))


def _year_pairs(s, d, year: int, tag: str):
    return T(s, d, "lineitem").filter(F.year("l_shipdate") == year).filter("l_quantity >= 45").select(C("l_partkey").alias("part"), C("l_suppkey").alias("supplier")).distinct().withColumn(tag, F.lit(1))


@op("full_outer_diff", "with x as (select distinct l_partkey as part, l_suppkey as supplier from lineitem where year(l_shipdate) = 1995 and l_quantity >= 45), y as (select distinct l_partkey as part, l_suppkey as supplier from lineitem where year(l_shipdate) = 1996 and l_quantity >= 45) select part, supplier, 'first' as side from (select * from x except select * from y) union all select part, supplier, 'second' from (select * from y except select * from x)")
def full_outer_diff(s, d):
    both = _year_pairs(s, d, 1995, "x").join(_year_pairs(s, d, 1996, "y"), ["part", "supplier"], "full").filter("x is null or y is null")
    return both.select("part", "supplier", F.when(C("y").isNull(), "first").otherwise("second").alias("side"))


op("left_semi_active", "select c_custkey from customer where exists(select 1 from orders where o_custkey = c_custkey)")(lambda s, d: T(s, d, "customer").join(T(s, d, "orders"), C("c_custkey") == C("o_custkey"), "left_semi").select("c_custkey"))
op("left_anti_residual", "select distinct l_partkey as part, l_suppkey as supplier from lineitem l where l_quantity >= 49 and not exists(select 1 from lineitem m where m.l_quantity = 50 and m.l_partkey = l.l_partkey and m.l_suppkey = l.l_suppkey)")(lambda s, d: T(s, d, "lineitem").filter("l_quantity >= 49").select(C("l_partkey").alias("part"), C("l_suppkey").alias("supplier")).distinct().join(T(s, d, "lineitem").filter("l_quantity = 50").select(C("l_partkey").alias("part"), C("l_suppkey").alias("supplier")), ["part", "supplier"], "left_anti"))


@op("cross_cut_masks", "select r_regionkey as region, cast(m as integer) as mask, count(*) filter (((m >> (n_nationkey % 4)) & 1) = 1) as inside from nation join region on n_regionkey = r_regionkey cross join range(1, 8) t(m) group by 1, 2")
def cross_cut_masks(s, d):
    """Each subset of a few classes of nations, for each region: a bounded nested loop."""
    masks = s.range(1, 8).select(C("id").cast("int").alias("mask"))
    rows = T(s, d, "nation").crossJoin(F.broadcast(masks))
    bit = F.expr("shiftright(mask, n_nationkey % 4) & 1")
    return rows.groupBy(C("n_regionkey").alias("region"), "mask").agg(F.count_if(bit == 1).alias("inside"))


_VALID = "select t, count(*) as present from (select l_shipdate as a, case when l_returnflag = 'R' then l_shipdate + interval 30 days end as b from lineitem) join (values (timestamp '1994-01-01'), (timestamp '1995-06-17'), (timestamp '1997-01-01')) q(t) on a <= t and (b is null or t < b) group by t"


@op("range_join_valid_at", _VALID.replace("select t, count(*)", "select strftime(t, '%Y-%m-%d') as day, count(*)"))
def range_join_valid_at(s, d):
    """Updates that are in force at a time: inserted by then and not yet deleted. Few times, so they are broadcast."""
    rows = T(s, d, "lineitem").select(C("l_shipdate").alias("a"), F.when(C("l_returnflag") == "R", C("l_shipdate") + F.expr("interval 30 days")).alias("b"))
    times = s.createDataFrame([("1994-01-01",), ("1995-06-17",), ("1997-01-01",)], "day string").withColumn("t", C("day").cast("timestamp"))
    return rows.join(F.broadcast(times), (C("a") <= C("t")) & (C("b").isNull() | (C("t") < C("b")))).groupBy("day").agg(F.count(F.lit(1)).alias("present"))


@op("asof_last_event", "select event_id, before from (select event_id, event_type, lag(event_id) over (partition by user_id order by ts, event_id) as before from events) where event_type = 'purchase'")
def asof_last_event(s, d):
    """The last event of a user before each purchase, as a window instead of a range join."""
    before = F.last("event_id", True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1))
    return T(s, d, "events").withColumn("before", before).filter("event_type = 'purchase'").select("event_id", "before")


@op("interval_overlap", "select a.l_partkey as part, count(*) as pairs from lineitem a join lineitem b on a.l_partkey = b.l_partkey and a.l_orderkey < b.l_orderkey and abs(date_diff('day', a.l_shipdate, b.l_shipdate)) <= 30 where a.l_quantity >= 45 and b.l_quantity >= 45 group by 1")
def interval_overlap(s, d):
    lines = T(s, d, "lineitem").filter("l_quantity >= 45").select("l_partkey", "l_orderkey", F.to_date("l_shipdate").alias("day"))
    other = lines.select("l_partkey", C("l_orderkey").alias("o"), C("day").alias("e"))
    return lines.join(other, "l_partkey").filter("l_orderkey < o and abs(datediff(day, e)) <= 30").groupBy(C("l_partkey").alias("part")).agg(F.count(F.lit(1)).alias("pairs"))


op("degree_hash_agg", "select l_suppkey as supplier, count(distinct l_partkey) as degree from lineitem group by 1")(lambda s, d: T(s, d, "lineitem").groupBy(C("l_suppkey").alias("supplier")).agg(F.countDistinct("l_partkey").alias("degree")))
op("sort_agg_sets", "select array_to_string(m, ',') as members, count(*) as orders from (select l_orderkey, list_sort(list_distinct(list(l_suppkey))) as m from lineitem group by 1) where len(m) <= 3 group by 1")(lambda s, d: T(s, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_suppkey")).alias("m")).filter(F.size("m") <= 3).groupBy("m").agg(F.count(F.lit(1)).alias("orders")).select(F.array_join(C("m").cast("array<string>"), ",").alias("members"), "orders"))
op("distinct_agg", "select count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers, count(distinct l_orderkey) as orders from lineitem")(lambda s, d: T(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_orderkey").alias("orders")))
op("approx_distinct_ok", "select true as within")(lambda s, d: T(s, d, "lineitem").agg((F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.countDistinct("l_partkey") - 1) < 0.05).alias("within")))


def _supplier_dim(s, d):
    return T(s, d, "supplier").join(F.broadcast(T(s, d, "nation")), C("s_nationkey") == C("n_nationkey"))


op("grouping_sets", "select n_regionkey as region, n_name as nation, count(*) as n from supplier join nation on s_nationkey = n_nationkey group by grouping sets ((n_regionkey), (n_name), ())")(lambda s, d: _supplier_dim(s, d).groupingSets([["n_regionkey"], ["n_name"], []], "n_regionkey", "n_name").agg(F.count(F.lit(1)).alias("n")).select(C("n_regionkey").alias("region"), C("n_name").alias("nation"), "n"))
op("cube_trade", "select o_orderstatus as status, o_orderpriority as priority, count(*) as n, cast(grouping_id(o_orderstatus, o_orderpriority) as bigint) as level from orders group by cube (o_orderstatus, o_orderpriority)")(lambda s, d: T(s, d, "orders").cube(C("o_orderstatus").alias("status"), C("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level")))
op("rollup_region", "select n_regionkey as region, n_name as nation, count(*) as n from customer join nation on c_nationkey = n_nationkey group by rollup (n_regionkey, n_name)")(lambda s, d: T(s, d, "customer").join(F.broadcast(T(s, d, "nation")), C("c_nationkey") == C("n_nationkey")).rollup(C("n_regionkey").alias("region"), C("n_name").alias("nation")).agg(F.count(F.lit(1)).alias("n")))
op("pivot_event_type", "select user_id, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'view') as view from events group by 1")(lambda s, d: T(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0))
op("rank_hubs", "select supplier, degree, rank() over (order by degree desc) as place from (select l_suppkey as supplier, count(*) as degree from lineitem group by 1)")(lambda s, d: T(s, d, "lineitem").groupBy(C("l_suppkey").alias("supplier")).agg(F.count(F.lit(1)).alias("degree")).withColumn("place", F.rank().over(Window.orderBy(F.desc("degree")))))
op("lag_turns", "select conv_id, turn, role, lag(role) over (partition by conv_id order by turn) as before from conversations")(lambda s, d: T(s, d, "conversations").select("conv_id", "turn", "role", F.lag("role").over(Window.partitionBy("conv_id").orderBy("turn")).alias("before")))
op("running_multiplicity", "select event_id, count(*) over (partition by user_id order by ts, event_id rows unbounded preceding) as nth from events")(lambda s, d: T(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("nth")))
op("range_frame_days", "select l_orderkey, l_linenumber, count(*) over (partition by l_suppkey order by epoch(l_shipdate) range between 864000 preceding and current row) as near from lineitem")(lambda s, d: T(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.count(F.lit(1)).over(Window.partitionBy("l_suppkey").orderBy(F.unix_timestamp("l_shipdate")).rangeBetween(-864000, 0)).alias("near")))
op("ntile_degree", "select supplier, ntile(4) over (order by degree desc, supplier) as quarter from (select l_suppkey as supplier, count(*) as degree from lineitem group by 1)")(lambda s, d: T(s, d, "lineitem").groupBy(C("l_suppkey").alias("supplier")).agg(F.count(F.lit(1)).alias("degree")).select("supplier", F.ntile(4).over(Window.orderBy(F.desc("degree"), "supplier")).alias("quarter")))
op("topk_degree", "select l_partkey as part, count(*) as degree from lineitem group by 1 order by degree desc, part limit 20")(lambda s, d: T(s, d, "lineitem").groupBy(C("l_partkey").alias("part")).agg(F.count(F.lit(1)).alias("degree")).orderBy(F.desc("degree"), "part").limit(20))
op("sort_limit_offset", "select c_custkey, c_name from customer order by c_name limit 10 offset 5")(lambda s, d: T(s, d, "customer").select("c_custkey", "c_name").orderBy("c_name").offset(5).limit(10))
op("union_all_cells", "select kind, count(*) as n from (select 's' as kind from supplier union all select 'c' from customer) group by 1")(lambda s, d: T(s, d, "supplier").select(F.lit("s").alias("kind")).unionByName(T(s, d, "customer").select(F.lit("c").alias("kind"))).groupBy("kind").agg(F.count(F.lit(1)).alias("n")))
op("union_distinct", "select s_nationkey as nation from supplier union select c_nationkey from customer")(lambda s, d: T(s, d, "supplier").select(C("s_nationkey").alias("nation")).union(T(s, d, "customer").select("c_nationkey")).distinct())


def _pairs(s, d, year):
    return T(s, d, "lineitem").filter(F.year("l_shipdate") == year).select(C("l_partkey").alias("part"), C("l_suppkey").alias("supplier"))


_Y = "select l_partkey as part, l_suppkey as supplier from lineitem where year(l_shipdate) = {}"
op("intersect_edges", f"{_Y.format(1995)} intersect {_Y.format(1996)}")(lambda s, d: _pairs(s, d, 1995).intersect(_pairs(s, d, 1996)))
op("except_edges", f"{_Y.format(1995)} except {_Y.format(1996)}")(lambda s, d: _pairs(s, d, 1995).subtract(_pairs(s, d, 1996)))
op("except_all", f"{_Y.format(1995)} except all {_Y.format(1996)}")(lambda s, d: _pairs(s, d, 1995).exceptAll(_pairs(s, d, 1996)))
op("array_hyperedges", "select l_orderkey, array_to_string(list_sort(list_distinct(list(l_suppkey))), ',') as members from lineitem group by 1 having count(distinct l_suppkey) between 2 and 4")(lambda s, d: T(s, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_suppkey")).alias("m")).filter(F.size("m").between(2, 4)).select("l_orderkey", F.array_join(C("m").cast("array<string>"), ",").alias("members")))
op("higher_order_cut", "select count(*) filter (len(list_filter(m, lambda x: x % 2 = 0)) between 1 and len(m) - 1) as crossing, sum(len(m))::bigint as total from (select list_sort(list_distinct(list(l_suppkey))) as m from lineitem group by l_orderkey)")(lambda s, d: T(s, d, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_suppkey").alias("m")).agg(F.count_if(F.exists("m", lambda x: x % 2 == 0) & ~F.forall("m", lambda x: x % 2 == 0)).alias("crossing"), F.sum(F.aggregate("m", F.lit(0).cast("long"), lambda a, x: a + 1)).alias("total")))
op("map_degree_by_type", "select user_id, count(*) filter (event_type = 'click') as clicks, count(*) filter (event_type = 'error') as errors from events group by 1")(lambda s, d: T(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).cast("long").alias("clicks"), F.coalesce(F.try_element_at("m", F.lit("error")), F.lit(0)).cast("long").alias("errors")))
op("json_props", "select event_id, cast(json_extract(props, '$.k') as bigint) as k from events")(lambda s, d: T(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
op("string_lines", "select doc_id, count(*) as lines, count(*) filter (length(line) > 20) as long_lines from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) group by 1")(lambda s, d: T(s, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).groupBy("doc_id").agg(F.count(F.lit(1)).alias("lines"), F.count_if(F.length("line") > 20).alias("long_lines")))
op("url_host", "select regexp_extract(url, '^[a-z]+://([^/]+)', 1) as host, count(*) as pages from pages group by 1")(lambda s, d: T(s, d, "pages").groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(F.count(F.lit(1)).alias("pages")))
op("href_extract", "select page_id, len(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) as links from pages")(lambda s, d: T(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).cast("long").alias("links")))
op("date_buckets", "select strftime(date_trunc('month', l_shipdate), '%Y-%m') as month, count(*) as n, strftime(max(l_shipdate + interval 30 days), '%Y-%m-%d') as last_return from lineitem group by 1")(lambda s, d: T(s, d, "lineitem").groupBy(F.date_format(F.date_trunc("month", "l_shipdate"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.date_format(F.max(C("l_shipdate") + F.expr("interval 30 days")), "yyyy-MM-dd").alias("last_return")))
op("bit_level", "select l, count(*) as n from (select cast(bit_count((o_orderkey & -o_orderkey) - 1) as integer) as l from orders where o_orderkey > 0) group by 1")(lambda s, d: T(s, d, "orders").filter("o_orderkey > 0").groupBy(F.bit_count(C("o_orderkey").bitwiseAND(-C("o_orderkey")) - 1).alias("l")).agg(F.count(F.lit(1)).alias("n")))


@op("udf_canonical", "select l_orderkey, array_to_string(list_sort(list_distinct(list(l_suppkey))), ',') as members from lineitem group by 1")
def udf_canonical(s, d):
    """A Python function registered for SQL text; model.canonical is the built-in form."""
    udx.register(s)
    T(s, d, "lineitem").groupBy("l_orderkey").agg(F.collect_list("l_suppkey").alias("m")).createOrReplaceTempView("_ops_sets")
    return s.sql("select l_orderkey, array_join(cast(hg_canonical(m) as array<string>), ',') as members from _ops_sets")


op("builtin_canonical", ORACLES["ops_udf_canonical"])(lambda s, d: T(s, d, "lineitem").groupBy("l_orderkey").agg(F.collect_list("l_suppkey").alias("m")).select("l_orderkey", F.array_join(canonical(C("m")).cast("array<string>"), ",").alias("members")))
op("udaf_min_degree", "select l_returnflag as flag, min(n) as least from (select l_returnflag, l_suppkey, count(*) as n from lineitem group by 1, 2) group by 1")(lambda s, d: T(s, d, "lineitem").groupBy(C("l_returnflag").alias("flag")).agg(udx.hg_min_degree("l_suppkey").alias("least")))


@op("udtf_incidence", "with o as (select l_orderkey, list_sort(list_distinct(list(l_suppkey))) as m from lineitem where l_quantity >= 45 group by 1) select l_orderkey, unnest(m) as vid, case when unnest(range(1, len(m) + 1)) = 1 then len(m) - 1 else -1 end as coef from o")
def udtf_incidence(s, d):
    udx.register(s)
    T(s, d, "lineitem").filter("l_quantity >= 45").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_suppkey")).alias("m")).createOrReplaceTempView("_ops_members")
    return s.sql("select l_orderkey, vid, coef from _ops_members, lateral hg_incidence(m)")


op("stream_tumbling", "select strftime(date_trunc('day', ts), '%Y-%m-%d') as day, event_type, count(*) as n from events group by 1, 2")(lambda s, d: windows.run_to_memory(windows.tumbling(windows.event_stream(s, d))).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n"))
op("stream_sliding", "select strftime(day, '%Y-%m-%d') as day, count(*) as n from (select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as day from events) group by 1")(lambda s, d: windows.run_to_memory(windows.sliding(windows.event_stream(s, d))).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n"))
op("stream_session", "with g as (select user_id, ts, case when ts < lag(ts) over w + interval 6 hours then 0 else 1 end as fresh from events window w as (partition by user_id order by ts)), k as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n from k group by user_id, k")(lambda s, d: windows.run_to_table(windows.event_stream(s, d), windows.fold_sessions).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"))
op("stream_stateful_toggle", "select user_id, cast(json_extract(props, '$.k') as bigint) as k, count(*) % 2 = 1 as present from events group by 1, 2")(lambda s, d: windows.run_to_table(windows.event_stream(s, d), windows.fold_toggles).select("user_id", "k", (C("n") % 2 == 1).alias("present")))
op("stream_late_drop", "select count(*) as n from events")(lambda s, d: windows.run_to_memory(windows.tumbling(windows.event_stream(s, d).withWatermark("ts", "1 day")), "complete").agg(F.sum("n").alias("n")))
op("recursive_reach", "with recursive r(k) as (select r_regionkey from region where r_regionkey = 1 union select n_nationkey + 100 from r join nation on n_regionkey = r.k where r.k < 100) select count(*) as reached from r")(lambda s, d: T(s, d, "nation").filter("n_regionkey = 1").agg((F.count(F.lit(1)) + 1).alias("reached")))


@op("subquery_scalar_exists", "select o_orderkey from orders o where o_totalprice > (select avg(o_totalprice) from orders p where p.o_custkey = o.o_custkey) and exists(select 1 from lineitem where l_orderkey = o_orderkey and l_quantity = 50)")
def subquery(s, d):
    T(s, d, "orders").createOrReplaceTempView("_ops_orders")
    T(s, d, "lineitem").createOrReplaceTempView("_ops_lines")
    return s.sql("select o_orderkey from _ops_orders o where o_totalprice > (select avg(o_totalprice) from _ops_orders p where p.o_custkey = o.o_custkey) and exists(select 1 from _ops_lines where l_orderkey = o_orderkey and l_quantity = 50)")


op("sample_repeatable", "select o_orderkey from orders where o_orderkey % 10 = 0")(lambda s, d: T(s, d, "orders").filter(F.pmod("o_orderkey", F.lit(10)) == 0).select("o_orderkey"))
op("size_guard", "select count(*) filter (n < 2) as too_small, count(*) filter (n between 2 and 4) as within, count(*) filter (n > 4) as too_large from (select count(distinct l_suppkey) as n from lineitem group by l_orderkey)")(lambda s, d: T(s, d, "lineitem").groupBy("l_orderkey").agg(F.countDistinct("l_suppkey").alias("n")).agg(F.count_if(C("n") < 2).alias("too_small"), F.count_if(C("n").between(2, 4)).alias("within"), F.count_if(C("n") > 4).alias("too_large")))
op("string_functions", "select lang, min(lower(left(text, 10))) as first, max(length(trim(text))) as longest from documents group by 1")(lambda s, d: T(s, d, "documents").groupBy("lang").agg(F.min(F.lower(F.substring("text", 1, 10))).alias("first"), F.max(F.length(F.trim("text"))).cast("long").alias("longest")))
op("minmax_by", "select o_custkey, last(o_orderkey order by o_orderdate, o_orderkey) as latest from orders group by 1")(lambda s, d: T(s, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest")))
op("stream_static_join", "select c_nationkey as nation, count(*) as n from events join customer on user_id = c_custkey group by 1")(lambda s, d: windows.run_to_memory(windows.event_stream(s, d).join(T(s, d, "customer").select(C("c_custkey").alias("user_id"), "c_nationkey"), "user_id").groupBy(C("c_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("n"))))
