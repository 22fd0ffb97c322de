"""The operators around the methods, each as one query over the given tables."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators import relational as R
from ..sources import catalogue as C
from ..sources.tables import GOLD_SCHEMA, read_delimited, scratch, table, write_delimited, write_partitioned, year_spine
from .registry import query


def _t(spark, sf_dir, *names):
    found = [table(spark, sf_dir, n) for n in names]
    return found[0] if len(found) == 1 else found


# --- scans, sources, sinks ------------------------------------------------------------------------------


@query("select o_orderkey, o_totalprice from orders")
def o01_scan_pruned(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")


@query("select l_orderkey, l_quantity from lineitem where l_quantity >= 45 and l_returnflag = 'R'")
def o02_scan_pushdown(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").where("l_quantity >= 45 and l_returnflag = 'R'").select("l_orderkey", "l_quantity")


@query(r"""with t as (select source, lang, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}]+') as ws from documents), u as (select 1 as n, lang, unnest(ws) as ngram from t union all select 2, lang, unnest(list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1])) from t)
select ngram, lang, count(*) as cnt from u where n = 2 group by all having count(*) >= 20""")
def o03_partition_prune(spark, sf_dir):
    """n-grams written in a folder for each order; only one folder is read again."""
    from ..operators import ngrams

    rows = _t(spark, sf_dir, "documents").select("lang", C.words_of("text").alias("tokens"))
    counts = ngrams.build(rows, year="lang", n_max=2).withColumnRenamed("year", "lang")
    path = scratch(spark)
    write_partitioned(counts, path, ["n"], ["ngram"])
    return spark.read.parquet(path).where("n = 2 and cnt >= 20").select("ngram", "lang", "cnt")


@query("select p_partkey as work_id, date '1800-01-01' + cast(p_size as int) as gold, p_name as note from part")
def o05_csv_roundtrip(spark, sf_dir):
    """Gold labels written as delimited text and read with their schema."""
    gold = _t(spark, sf_dir, "part").select(F.col("p_partkey").alias("work_id"), F.date_add(F.lit("1800-01-01").cast("date"), F.col("p_size")).alias("gold"), F.col("p_name").alias("note"))
    path = scratch(spark)
    write_delimited(gold, path)
    return read_delimited(spark, path, GOLD_SCHEMA)


@query("select event_id, user_id, event_type from events where event_type <> 'view'")
def o05_json_roundtrip(spark, sf_dir):
    rows = _t(spark, sf_dir, "events").where("event_type <> 'view'").select("event_id", "user_id", "event_type")
    path = scratch(spark)
    rows.write.json(path)
    return spark.read.schema(rows.schema).json(path)


@query("select event_id, try_cast(json_extract_string(props, '$.' || k) as varchar) as first_value from events, (select min(j) as k from (select unnest(json_keys(props)) as j from events))")
def o06_json_props(spark, sf_dir):
    """The first field of a JSON column, parsed as a map."""
    rows = _t(spark, sf_dir, "events").select("event_id", F.from_json("props", "map<string,string>").alias("m"))
    first = F.broadcast(rows.select(F.explode(F.map_keys("m")).alias("k")).agg(F.min("k").alias("k")))
    return rows.crossJoin(first).select("event_id", F.try_element_at("m", F.col("k")).alias("first_value"))


@query("""with o as (select cast(1700 + floor(222 * date_diff('day', date '1995-01-01', o_orderdate::date) / 2405) as int) as year from orders), years as (select cast(unnest(range(1700, 1923)) as int) as year)
select year, count(o.year) as n from years left join o using (year) group by year""")
def o09_year_spine(spark, sf_dir):
    """Rival years of the orders on a spine, so that years without an order are there too."""
    found = _t(spark, sf_dir, "orders").select(C.rival_year(F.col("o_orderdate").cast("date")).alias("year")).groupBy("year").agg(F.count("*").alias("n"))
    return year_spine(spark).join(found, "year", "left").select("year", F.coalesce("n", F.lit(0)).alias("n"))


# --- projection, filter ---------------------------------------------------------------------------------


@query("select l_orderkey as k, l_extendedprice * (1 - l_discount) as net, cast(l_quantity as int) as q, l_linestatus as status from lineitem")
def o10_project(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k"), (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net"), F.col("l_quantity").cast("int").alias("q"), F.col("l_linestatus").alias("status"))


@query("select p_partkey, p_name from part where p_size between 10 and 20 and p_brand in ('Brand#11', 'Brand#12', 'Brand#13') and p_name like '%a%' and regexp_matches(p_type, '^[A-M]') and p_name is not distinct from p_name")
def o11_filter(spark, sf_dir):
    return _t(spark, sf_dir, "part").where(F.col("p_size").between(10, 20) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#13") & F.col("p_name").like("%a%") & F.col("p_type").rlike("^[A-M]") & F.col("p_name").eqNullSafe(F.col("p_name"))).select("p_partkey", "p_name")


@query("select o_orderkey, case when o_totalprice > 300000 then 'high' when o_totalprice > 100000 then 'middle' else 'low' end as class, coalesce(nullif(o_orderstatus, 'F'), 'closed') as status from orders")
def o12_case(spark, sf_dir):
    price = F.col("o_totalprice")
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.when(price > 300000, "high").when(price > 100000, "middle").otherwise("low").alias("class"), F.coalesce(F.nullif(F.col("o_orderstatus"), F.lit("F")), F.lit("closed")).alias("status"))


@query("select distinct p_brand, p_type from part")
def o13_distinct(spark, sf_dir):
    return _t(spark, sf_dir, "part").select("p_brand", "p_type").distinct()


@query("select doc_id, cast(i - 1 as int) as page, block from (select doc_id, unnest(string_split(text, chr(10))) as block, generate_subscripts(string_split(text, chr(10)), 1) as i from documents)")
def o14_explode(spark, sf_dir):
    return _t(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("page", "block"))


@query("select l_returnflag, cast(count(*) filter (l_linestatus = 'F') as bigint) as \"F\", count(*) filter (l_linestatus = 'O') as \"O\" from lineitem group by l_returnflag")
def o15_pivot(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("select p_partkey, 'p_brand' as field, p_brand as value from part union all select p_partkey, 'p_type', p_type from part")
def o15_unpivot(spark, sf_dir):
    return _t(spark, sf_dir, "part").unpivot("p_partkey", ["p_brand", "p_type"], "field", "value")


# --- joins ----------------------------------------------------------------------------------------------

_JOINED = "select o_orderkey, l_linenumber, l_quantity from orders join lineitem on o_orderkey = l_orderkey where o_orderstatus = 'F'"


def _orders_lines(spark, sf_dir, hint=None):
    o, li = _t(spark, sf_dir, "orders", "lineitem")
    o = o.where("o_orderstatus = 'F'").select("o_orderkey")
    return li.join(o.hint(hint) if hint else o, F.col("l_orderkey") == F.col("o_orderkey")).select("o_orderkey", "l_linenumber", "l_quantity")


@query(_JOINED)
def o16_sort_merge(spark, sf_dir):
    return _orders_lines(spark, sf_dir, "merge")


@query("select c_custkey, n_name, r_name from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def o17_broadcast(spark, sf_dir):
    c, n, r = _t(spark, sf_dir, "customer", "nation", "region")
    return c.join(F.broadcast(n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")


@query(_JOINED)
def o18_shuffle_hash(spark, sf_dir):
    return _orders_lines(spark, sf_dir, "shuffle_hash")


def _outer(spark, sf_dir, how):
    c, o = _t(spark, sf_dir, "customer", "orders")
    c = c.where("c_custkey % 3 = 0").select("c_custkey")
    o = o.where("o_custkey % 2 = 0").groupBy("o_custkey").agg(F.count("*").alias("n"))
    return c.join(o, F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey", "o_custkey", "n")


_OUTER = "with c as (select c_custkey from customer where c_custkey % 3 = 0), o as (select o_custkey, count(*) as n from orders where o_custkey % 2 = 0 group by all) select c_custkey, o_custkey, n from c {how} join o on c_custkey = o_custkey"


@query(_OUTER.format(how="left"))
def o19_left(spark, sf_dir):
    return _outer(spark, sf_dir, "left")


@query(_OUTER.format(how="right"))
def o19_right(spark, sf_dir):
    return _outer(spark, sf_dir, "right")


@query(_OUTER.format(how="full"))
def o19_full(spark, sf_dir):
    return _outer(spark, sf_dir, "full")


@query("select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000)")
def o20_semi(spark, sf_dir):
    c, o = _t(spark, sf_dir, "customer", "orders")
    return c.join(o.where("o_totalprice > 200000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey and o_orderdate >= date '2001-01-01')")
def o21_anti(spark, sf_dir):
    """Customers without a late order."""
    c, o = _t(spark, sf_dir, "customer", "orders")
    late = o.where(F.col("o_orderdate") >= F.lit("2001-01-01").cast("date"))
    return c.join(late, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("select r_name, k from region, (select unnest([1, 5, 11]) as k)")
def o22_cross_grid(spark, sf_dir):
    return _t(spark, sf_dir, "region").select("r_name").crossJoin(F.broadcast(spark.range(1).select(F.explode(F.array(F.lit(1), F.lit(5), F.lit(11))).alias("k"))))


@query("select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_id < b.event_id and abs(epoch_us(b.ts) // 1000000 - epoch_us(a.ts) // 1000000) <= 7200")
def o23_range(spark, sf_dir):
    """Pairs of a user's events within two hours, by bins."""
    e = _t(spark, sf_dir, "events").select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("s"))
    left, right = e.toDF("a", "user_id", "sa"), e.toDF("b", "user_id", "sb")
    return R.range_join(left, right, "sa", "sb", 7200, ["user_id"]).where("a < b").select("a", "b")


@query("""with p as (select *, row_number() over (partition by user_id, ts order by value desc, event_id desc) as k from events where event_type = 'purchase'), v as (select event_id as view_id, user_id, ts from events where event_type = 'view')
select view_id, value as last_value from v asof left join (select user_id, ts, value from p where k = 1) q on v.user_id = q.user_id and v.ts >= q.ts""")
def o24_asof(spark, sf_dir):
    """Each view with the user's latest purchase until then."""
    e = _t(spark, sf_dir, "events")
    views = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", "ts")
    buys = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("at"), "value")
    return R.asof_join(views, buys, "user_id", "ts", "at", ["value"]).select("view_id", F.col("value").alias("last_value"))


_SPANS = "select p_partkey, cast(p_size * 10 as int) as lo, cast(p_size * 10 + p_partkey % 25 as int) as hi from part"


@query(f"with s as ({_SPANS}) select a.p_partkey as a, b.p_partkey as b from s a join s b on a.lo <= b.hi and b.lo <= a.hi and a.p_partkey < b.p_partkey")
def o25_interval(spark, sf_dir):
    """Overlapping label ranges."""
    s = _t(spark, sf_dir, "part").select("p_partkey", (F.col("p_size") * 10).cast("int").alias("lo"), (F.col("p_size") * 10 + F.col("p_partkey") % 25).cast("int").alias("hi"))
    return R.interval_join(s.toDF("a", "lo", "hi"), s.toDF("b", "lo2", "hi2"), "lo", "hi", "lo2", "hi2", 25).where("a < b").select("a", "b")


@query("select a.p_partkey as a, b.p_partkey as b from part a join part b on a.p_name = b.p_name and a.p_brand = b.p_brand and a.p_partkey < b.p_partkey")
def o26_self(spark, sf_dir):
    p = _t(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand")
    return p.withColumnRenamed("p_partkey", "a").join(p.withColumnRenamed("p_partkey", "b"), ["p_name", "p_brand"]).where("a < b").select("a", "b")


@query("select l_orderkey, l_linenumber, r_name from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def o27_salted(spark, sf_dir):
    """A join whose keys are spread over several tasks."""
    li, s, n, r = _t(spark, sf_dir, "lineitem", "supplier", "nation", "region")
    places = s.join(n, F.col("s_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("s_suppkey").alias("l_suppkey"), "r_name")
    return R.salted_join(li.select("l_orderkey", "l_linenumber", "l_suppkey"), places, "l_suppkey", 4).select("l_orderkey", "l_linenumber", "r_name")


@query("with a as (select doc_id, case when doc_id % 10 = 0 then null else source end as s from documents), b as (select s, count(*) as n from a group by s) select doc_id, n from a join b on a.s is not distinct from b.s")
def o28_nullsafe(spark, sf_dir):
    a = _t(spark, sf_dir, "documents").select("doc_id", F.when(F.col("doc_id") % 10 != 0, F.col("source")).alias("s"))
    b = a.groupBy(F.col("s").alias("s2")).agg(F.count("*").alias("n"))
    return a.join(b, F.col("s").eqNullSafe(F.col("s2"))).select("doc_id", "n")


# --- aggregation ----------------------------------------------------------------------------------------


@query("select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as q, min(l_shipdate)::date as first_ship from lineitem group by all")
def o29_hash_agg(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.min("l_shipdate").cast("date").alias("first_ship"))


@query("select p_brand, min(p_name) as least, array_to_string(list_sort(list_distinct(list(p_type))), ',') as types from part group by p_brand")
def o30_sort_agg(spark, sf_dir):
    return _t(spark, sf_dir, "part").groupBy("p_brand").agg(F.min("p_name").alias("least"), F.array_join(F.array_sort(F.collect_set("p_type")), ",").alias("types"))


@query("select count(distinct l_partkey) as works, count(distinct l_suppkey) as holders, count(distinct (l_partkey, l_suppkey)) as expressions from lineitem")
def o31_distinct(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").agg(F.count_distinct("l_partkey").alias("works"), F.count_distinct("l_suppkey").alias("holders"), F.count_distinct("l_partkey", "l_suppkey").alias("expressions"))


@query()
def o31_approx(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("works"))


_SETS = "select l_returnflag, l_linestatus, year(l_shipdate) as y, count(*) as n from lineitem group by {how}"


def _cubed(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").withColumn("y", F.year("l_shipdate"))


@query("select l_returnflag, l_linestatus, y, count(*) as n from (select *, year(l_shipdate) as y from lineitem) group by grouping sets ((l_returnflag, y), (l_linestatus), ())")
def o32_sets(spark, sf_dir):
    rows = _cubed(spark, sf_dir)
    return rows.groupingSets([["l_returnflag", "y"], ["l_linestatus"], []], "l_returnflag", "l_linestatus", "y").agg(F.count("*").alias("n"))


@query("select l_returnflag, y, count(*) as n, cast(grouping(l_returnflag, y) as bigint) as g from (select *, year(l_shipdate) as y from lineitem) group by cube (l_returnflag, y)")
def o32_cube(spark, sf_dir):
    return _cubed(spark, sf_dir).cube("l_returnflag", "y").agg(F.count("*").alias("n"), F.grouping_id().alias("g"))


@query("select l_returnflag, y, count(*) as n from (select *, year(l_shipdate) as y from lineitem) group by rollup (l_returnflag, y)")
def o32_rollup(spark, sf_dir):
    return _cubed(spark, sf_dir).rollup("l_returnflag", "y").agg(F.count("*").alias("n"))


@query("select l_returnflag, count(*) filter (l_quantity > 25) as large, round(avg(case when l_discount > 0.05 then 1 else 0 end), 6) as share from lineitem group by l_returnflag")
def o33_filter_agg(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_quantity") > 25).alias("large"), F.round(F.avg((F.col("l_discount") > 0.05).cast("int")), 6).alias("share"))


@query("select l_partkey, s.k as first_supplier from (select l_partkey, min({'d': l_shipdate, 'k': l_suppkey}) as s from lineitem group by l_partkey)")
def o34_min_by(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.min_by("l_suppkey", F.struct("l_shipdate", "l_suppkey")).alias("first_supplier"))


@query("select l_returnflag, quantile_cont(l_quantity, 0.5) as median, quantile_cont(l_quantity, 0.975) as hi from lineitem group by l_returnflag")
def o35_percentile(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", F.lit(0.5)).alias("median"), F.percentile("l_quantity", F.lit(0.975)).alias("hi"))


@query()
def o35_sketch(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_quantity", 0.5).alias("median"))


@query("select l_returnflag, round(stddev_samp(l_quantity), 6) as sd, round(corr(l_quantity, l_extendedprice), 6) as r, round(regr_slope(l_extendedprice, l_quantity), 4) as slope from lineitem group by l_returnflag")
def o36_stats(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"))


@query("select p_name, p_brand, count(*) as n from part group by all having count(*) > 1")
def o37_having(spark, sf_dir):
    return _t(spark, sf_dir, "part").groupBy("p_name", "p_brand").agg(F.count("*").alias("n")).where("n > 1")


@query("select p_brand, bool_or(p_size > 48) as any_large, bool_and(p_size > 1) as all_large, bit_xor(p_partkey) as x, median(p_size) as m from part group by p_brand")
def o38_misc_agg(spark, sf_dir):
    return _t(spark, sf_dir, "part").groupBy("p_brand").agg(F.bool_or(F.col("p_size") > 48).alias("any_large"), F.bool_and(F.col("p_size") > 1).alias("all_large"), F.bit_xor("p_partkey").alias("x"), F.median("p_size").alias("m"))


@query("select cast(floor(o_totalprice / 25000) as bigint) as bin, count(*) as n from orders group by 1")
def o39_hist(spark, sf_dir):
    return _t(spark, sf_dir, "orders").groupBy(F.floor(F.col("o_totalprice") / 25000).alias("bin")).agg(F.count("*").alias("n"))


# --- windows --------------------------------------------------------------------------------------------


@query("select p_partkey, row_number() over w as rn, rank() over (partition by p_brand order by p_size) as rk, dense_rank() over (partition by p_brand order by p_size) as dr, ntile(4) over w as q, round(percent_rank() over (partition by p_brand order by p_size), 6) as pr, round(cume_dist() over (partition by p_brand order by p_size), 6) as cd from part window w as (partition by p_brand order by p_size, p_partkey)")
def o40_rank(spark, sf_dir):
    w, v = W.partitionBy("p_brand").orderBy("p_size", "p_partkey"), W.partitionBy("p_brand").orderBy("p_size")
    return _t(spark, sf_dir, "part").select("p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("q"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


@query("select event_id, lag(value) over w as before, lead(value) over w as after, first_value(value) over w as first, nth_value(value, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as second from events window w as (partition by user_id order by ts, event_id)")
def o41_offset(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return _t(spark, sf_dir, "events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.first("value").over(w).alias("first"), F.nth_value("value", 2).over(w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("second"))


@query("select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and 2 following), 6) as m from events")
def o42_rows(spark, sf_dir):
    return _t(spark, sf_dir, "events").select("event_id", F.round(F.avg("value").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 2)), 6).alias("m"))


@query("with y as (select p_brand, p_size, count(*) as n from part group by all) select p_brand, p_size, cast(sum(n) over (partition by p_brand order by p_size range between 2 preceding and 2 following) as bigint) as near from y")
def o43_range_frame(spark, sf_dir):
    y = _t(spark, sf_dir, "part").groupBy("p_brand", "p_size").agg(F.count("*").alias("n"))
    return y.select("p_brand", "p_size", F.sum("n").over(W.partitionBy("p_brand").orderBy("p_size").rangeBetween(-2, 2)).alias("near"))


@query("select o_orderkey, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding), 2) as total from orders")
def o44_cumsum(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, 0)), 2).alias("total"))


@query("select p_brand, p_partkey, p_retailprice from part qualify row_number() over (partition by p_brand order by p_retailprice desc, p_partkey) <= 3")
def o45_topk_group(spark, sf_dir):
    w = W.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return _t(spark, sf_dir, "part").withColumn("r", F.row_number().over(w)).where("r <= 3").select("p_brand", "p_partkey", "p_retailprice")


@query("select l_partkey, l_orderkey, l_linenumber, l_suppkey, min(l_shipdate) over (partition by l_partkey order by l_orderkey, l_linenumber, l_suppkey, l_shipdate rows unbounded preceding)::date as first_so_far from lineitem")
def o46_running_min(spark, sf_dir):
    w = W.partitionBy("l_partkey").orderBy("l_orderkey", "l_linenumber", "l_suppkey", "l_shipdate").rowsBetween(W.unboundedPreceding, 0)
    return _t(spark, sf_dir, "lineitem").select("l_partkey", "l_orderkey", "l_linenumber", "l_suppkey", F.min("l_shipdate").over(w).cast("date").alias("first_so_far"))


# --- sort, limit, sets ----------------------------------------------------------------------------------


@query("select p_partkey, p_size, row_number() over (order by nullif(p_size, 10) desc nulls last, p_partkey) as place from part")
def o47_sort(spark, sf_dir):
    """Places in a global sort with nulls last, from sorted range partitions and their offsets, without one task for all rows."""
    p = _t(spark, sf_dir, "part").select("p_partkey", "p_size", F.nullif(F.col("p_size"), F.lit(10)).alias("s"))
    order = [F.desc_nulls_last("s"), F.asc("p_partkey")]
    ranged = p.repartitionByRange(8, *order).sortWithinPartitions(*order).withColumn("part", F.spark_partition_id()).withColumn("id", F.monotonically_increasing_id())
    from ..sources.tables import stored

    ranged = stored(ranged)
    sizes = ranged.groupBy("part").agg(F.count("*").alias("n"))
    offsets = sizes.withColumn("before", F.coalesce(F.sum("n").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).select("part", "before")
    return ranged.join(F.broadcast(offsets), "part").select("p_partkey", "p_size", (F.col("before") + (F.col("id") - F.col("part").cast("long") * (1 << 33)) + 1).alias("place"))


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 5")
def o48_topk(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query()
def o49_local_sort(spark, sf_dir):
    return _t(spark, sf_dir, "part").repartitionByRange(4, "p_size").sortWithinPartitions("p_size", "p_partkey").select("p_partkey", "p_size")


@query("select doc_id from documents where ('0x' || substr(md5('k' || doc_id), 1, 7))::bigint % 10 < 3")
def o50_sample(spark, sf_dir):
    """Three tenths by hash, the same in any engine."""
    u = F.conv(F.substring(F.md5(F.concat(F.lit("k"), F.col("doc_id").cast("string"))), 1, 7), 16, 10).cast("long")
    return _t(spark, sf_dir, "documents").where(u % 10 < 3).select("doc_id")


@query()
def o50_random_sample(spark, sf_dir):
    """A seeded tenth, and a share by language."""
    docs = _t(spark, sf_dir, "documents").select("doc_id", "lang")
    return docs.sample(0.1, seed=7).unionByName(docs.sampleBy("lang", {"en": 0.05, "de": 0.2}, seed=7))


@query("select s_suppkey as k, s_name as name, null::double as x from supplier union all select c_custkey, c_name, c_acctbal from customer")
def o51_union(spark, sf_dir):
    s, c = _t(spark, sf_dir, "supplier", "customer")
    return s.select(F.col("s_suppkey").alias("k"), F.col("s_name").alias("name")).unionByName(c.select(F.col("c_custkey").alias("k"), F.col("c_name").alias("name"), F.col("c_acctbal").alias("x")), allowMissingColumns=True)


@query("select c_nationkey as k from customer intersect all select s_nationkey from supplier")
def o52_intersect(spark, sf_dir):
    s, c = _t(spark, sf_dir, "supplier", "customer")
    return c.select(F.col("c_nationkey").alias("k")).intersectAll(s.select("s_nationkey"))


@query("select c_nationkey as k from customer except all select s_nationkey from supplier")
def o52_except(spark, sf_dir):
    s, c = _t(spark, sf_dir, "supplier", "customer")
    return c.select(F.col("c_nationkey").alias("k")).exceptAll(s.select("s_nationkey"))


_SUB = "select o_orderkey, o_totalprice from orders o where o_totalprice > (select avg(o_totalprice) * 1.5 from orders) and o_custkey in (select c_custkey from customer where c_mktsegment = 'BUILDING') and o_totalprice >= (select max(i.o_totalprice) from orders i where i.o_custkey = o.o_custkey)"


@query(_SUB)
def o53_subquery(spark, sf_dir):
    """Scalar, IN and correlated subqueries in SQL."""
    o, c = _t(spark, sf_dir, "orders", "customer")
    return spark.sql(_SUB.replace("from orders", "from {orders}").replace("from customer", "from {customer}"), orders=o, customer=c)


_DECADES = """with recursive y(d, n) as (select 1700, 1 union all select d + 10, n + 1 from y where d < 1920),
o as (select cast(1700 + floor(222 * {days} / 2405) as int) as year from {orders})
select cast(d as int) as decade, cast(n as int) as n, count(year) as orders from y left join o on year - year % 10 = d group by d, n"""


@query(_DECADES.format(days="date_diff('day', date '1995-01-01', o_orderdate::date)", orders="orders"))
def o53_cte(spark, sf_dir):
    """Decades by a recursive expression, with the orders whose rival year lies in each."""
    return spark.sql(_DECADES.replace("{days}", "datediff(cast(o_orderdate as date), date '1995-01-01')"), orders=_t(spark, sf_dir, "orders"))


# --- functions ------------------------------------------------------------------------------------------


@query(r"""select p_partkey, left(p_name, 5) as l, substr(p_name, 2, 3) as s, upper(p_name) as u, trim('  ' || p_brand || ' ') as t, length(p_name) as n, concat_ws('|', p_brand, p_type) as c, regexp_extract(p_brand, '#(\d+)', 1) as d, regexp_replace(p_brand, '\d', 'x', 'g') as r,
  string_split(p_name, ' ')[1] as w, levenshtein(p_brand, p_type) as lev, translate(p_brand, '#1', '_i') as tr, lpad(p_partkey::varchar, 8, '0') as lp, instr(p_name, 'a') as i, md5(p_name) as m, sha256(p_name) as h from part""")
def o54_string(spark, sf_dir):
    c = F.col
    return _t(spark, sf_dir, "part").select("p_partkey", F.left(c("p_name"), F.lit(5)).alias("l"), F.substring("p_name", 2, 3).alias("s"), F.upper("p_name").alias("u"), F.trim(F.concat(F.lit("  "), c("p_brand"), F.lit(" "))).alias("t"), F.length("p_name").alias("n"), F.concat_ws("|", "p_brand", "p_type").alias("c"), F.regexp_extract("p_brand", r"#(\d+)", 1).alias("d"), F.regexp_replace("p_brand", r"\d", "x").alias("r"), F.split("p_name", " ").getItem(0).alias("w"), F.levenshtein("p_brand", "p_type").alias("lev"), F.translate("p_brand", "#1", "_i").alias("tr"), F.lpad(c("p_partkey").cast("string"), 8, "0").alias("lp"), F.instr("p_name", "a").alias("i"), F.md5("p_name").alias("m"), F.sha2("p_name", 256).alias("h"))


@query("""select o_orderkey, year(d) as y, month(d) as m, quarter(d) as q, date_trunc('month', d)::date as t, date_diff('day', date '1995-01-01', d) as n, (d + interval 2 month)::date as a, (d + 30)::date as p, last_day(d) as l, make_date(year(d), 1, 1) as j from (select o_orderkey, o_orderdate::date as d from orders)""")
def o55_date(spark, sf_dir):
    d = F.col("d")
    rows = _t(spark, sf_dir, "orders").select("o_orderkey", F.col("o_orderdate").cast("date").alias("d"))
    return rows.select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.quarter(d).alias("q"), F.trunc(d, "month").alias("t"), F.datediff(d, F.lit("1995-01-01").cast("date")).alias("n"), F.add_months(d, 2).alias("a"), F.date_add(d, 30).alias("p"), F.last_day(d).alias("l"), F.make_date(F.year(d), F.lit(1), F.lit(1)).alias("j"))


@query("select p_partkey, abs(p_size - 25) as a, cast(floor(p_retailprice) as bigint) as f, cast(ceil(p_retailprice) as bigint) as c, round(ln(p_size), 6) as l, round(exp(p_size / 50.0), 6) as e, round(pow(p_size, 1.5), 6) as p, round(sqrt(p_size), 6) as s, greatest(p_size, 25) as g, least(p_size, 25) as m, cast((p_partkey % 7 + 7) % 7 as bigint) as r from part")
def o56_math(spark, sf_dir):
    s = F.col("p_size")
    return _t(spark, sf_dir, "part").select("p_partkey", F.abs(s - 25).alias("a"), F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.round(F.log(s), 6).alias("l"), F.round(F.exp(s / 50.0), 6).alias("e"), F.round(F.pow(s, F.lit(1.5)), 6).alias("p"), F.round(F.sqrt(s), 6).alias("s"), F.greatest(s, F.lit(25)).alias("g"), F.least(s, F.lit(25)).alias("m"), F.pmod("p_partkey", F.lit(7)).cast("long").alias("r"))


@query("""with a as (select doc_id, string_split(text, ' ') as w from documents)
select doc_id, array_to_string(list_transform(w, lambda x: lower(x)), ' ') as low, len(list_filter(w, lambda x: length(x) > 4)) as long_words, cast(list_sum(list_transform(w, lambda x: length(x))) as bigint) as chars, array_to_string(w[1:2], ' ') as head, len(list_distinct(w)) as kinds, list_min(w) as least, array_to_string(list_sort(list_distinct(w)), ' ') as sorted, list_has_any(w, ['the', 'der', 'la']) as has from a""")
def o57_array(spark, sf_dir):
    rows = _t(spark, sf_dir, "documents").select("doc_id", F.split(F.col("text"), " ").alias("w"))
    return rows.select("doc_id", F.array_join(F.transform("w", F.lower), " ").alias("low"), F.size(F.filter("w", lambda x: F.length(x) > 4)).cast("long").alias("long_words"), F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("chars"), F.array_join(F.slice("w", 1, 2), " ").alias("head"), F.size(F.array_distinct("w")).cast("long").alias("kinds"), F.array_min("w").alias("least"), F.array_join(F.array_sort(F.array_distinct("w")), " ").alias("sorted"), F.arrays_overlap("w", F.array(F.lit("the"), F.lit("der"), F.lit("la"))).alias("has"))


@query("select doc_id, m['lang'] as lang, len(map_keys(m)) as n, m['source'] || '!' as source from (select doc_id, map {'lang': lang, 'source': source} as m from documents)")
def o58_map(spark, sf_dir):
    m = F.map_from_entries(F.array(*[F.struct(F.lit(c).alias("k"), F.col(c).alias("v")) for c in ("lang", "source")]))
    rows = _t(spark, sf_dir, "documents").select("doc_id", m.alias("m"))
    return rows.select("doc_id", F.element_at("m", "lang").alias("lang"), F.size(F.map_keys("m")).cast("long").alias("n"), F.element_at(F.transform_values("m", lambda k, v: F.concat(v, F.lit("!"))), "source").alias("source"))


@query("select event_id, json_object('t', event_type, 'u', user_id)::varchar as j, json_extract_string(json_object('t', event_type), '$.t') as t from events")
def o59_json(spark, sf_dir):
    return _t(spark, sf_dir, "events").select("event_id", F.to_json(F.struct(F.col("event_type").alias("t"), F.col("user_id").alias("u"))).alias("j"), F.get_json_object(F.to_json(F.struct(F.col("event_type").alias("t"))), "$.t").alias("t"))


@query("select doc_id, ('0x' || substr(md5(text), 1, 7))::bigint as h, bit_count(doc_id)::int as bits, doc_id & 255 as low, (doc_id << 3) as up from documents")
def o60_hash(spark, sf_dir):
    from ..operators.textops import small_hash

    return _t(spark, sf_dir, "documents").select("doc_id", small_hash(F.col("text")).alias("h"), F.bit_count("doc_id").cast("int").alias("bits"), F.col("doc_id").bitwiseAND(255).alias("low"), F.shiftleft("doc_id", 3).alias("up"))


# --- Arrow, table and SQL functions ---------------------------------------------------------------------


def _signatures() -> str:
    from .dating import _DOC_TOKENS, _TRIGRAMS

    return f"""with {_DOC_TOKENS}, {_TRIGRAMS.format(t='docs')}, family as (select i, 1 + ('0x' || substr(md5('a' || i), 1, 7))::bigint as a, ('0x' || substr(md5('b' || i), 1, 7))::bigint as b from range(16) r(i)),
sig as (select record_id, list(v order by i) as sig from (select record_id, i, min((a * h + b) % 2147483647) as v from tri, family group by record_id, i) group by record_id)
select docs.record_id, sig from docs left join sig using (record_id)"""


@query(_signatures())
def o70_arrow_signature(spark, sf_dir):
    """The sets are written first: a Python function cannot take an expression of lambdas as its argument."""
    from ..functions.arrow import signature
    from ..sources.tables import stored
    from .dating import document_shingles

    rows = stored(document_shingles(spark, sf_dir))
    return rows.select("record_id", signature(16)("shingles").alias("sig"))


@query("""with x as (select o_orderpriority as p, o_totalprice as v, row_number() over (partition by o_orderpriority order by o_totalprice) - 1 as i, count(*) over (partition by o_orderpriority) as n from orders),
m as (select d.p, b, avg(v) as m from (select p, b, (b * 2654435761 + i * 40503 + b * i * 97) % 2147483647 % n as i from x, range(50) r(b)) d join x on x.p = d.p and x.i = d.i group by all)
select p as o_orderpriority, round(quantile_cont(m, 0.025), 2) as lo, round(quantile_cont(m, 0.975), 2) as hi from m group by p""")
def o71_arrow_interval(spark, sf_dir):
    from ..functions.arrow import mean_interval

    rows = _t(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(mean_interval(50)("o_totalprice").alias("i"))
    return rows.select("o_orderpriority", F.round(F.col("i")[0], 2).alias("lo"), F.round(F.col("i")[1], 2).alias("hi"))


@query(r"select doc_id, count(*) as n, max(p) as pages from (select doc_id, len(regexp_extract_all(lower(block), '[\p{L}]+')) as k, i - 1 as p, unnest(regexp_extract_all(lower(block), '[\p{L}]+')) as w from (select doc_id, unnest(string_split(text, chr(10))) as block, generate_subscripts(string_split(text, chr(10)), 1) as i from documents)) group by doc_id")
def o72_table_function(spark, sf_dir):
    from ..functions.arrow import positions

    spark.udtf.register("word_positions", positions())
    docs = _t(spark, sf_dir, "documents")
    return spark.sql("select doc_id, count(*) as n, cast(max(page) as bigint) as pages from {d}, lateral word_positions(text) group by doc_id", d=docs)


@query()
def o73_grouped_ridge(spark, sf_dir):
    from ..functions.arrow import group_ridge

    return group_ridge(_t(spark, sf_dir, "embeddings").withColumn("g", (F.col("vec_id") % 4).cast("long")).select("g", "embedding", "label"), "g", "embedding", "label")


@query("""with v as (select user_id, count(*) as n from events where event_type = 'view' group by user_id), p as (select user_id, count(*) as n, sum(value) as s from events where event_type = 'purchase' group by user_id)
select coalesce(v.user_id, p.user_id) as user_id, coalesce(v.n, 0) as n_left, coalesce(p.n, 0) as n_right, round(coalesce(s, 0), 4) as total from v full join p on v.user_id = p.user_id""")
def o73_cogroup(spark, sf_dir):
    """Views and purchases of each user side by side."""
    from ..functions.arrow import compared

    e = _t(spark, sf_dir, "events").select("user_id", "event_type", F.col("value").cast("double").alias("value"))
    return compared(e.where("event_type = 'view'"), e.where("event_type = 'purchase'"), "user_id", "value")


@query("select p_partkey, left(p_name, 25) as k, cast(floor(p_size / 10) * 10 as int) as b from part")
def o74_sql_functions(spark, sf_dir):
    from ..functions.arrow import register_sql

    register_sql(spark)
    return spark.sql("select p_partkey, first25(p_name) as k, year_bucket(p_size, 10) as b from {p}", p=_t(spark, sf_dir, "part"))
