"""The relational surface around the methods: scans, joins, aggregates, windows, sets, functions; a twin for each."""

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from jobdag.catalog.base import query
from jobdag.value import before_each


@query("select l_orderkey, l_quantity from lineitem where l_quantity between 10 and 12 and l_shipdate >= timestamp '1998-01-01'")
def scan_pruned(s):
    return s.table("lineitem").filter(F.col("l_quantity").between(10, 12) & (F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_quantity")


@query("select l_orderkey, l_extendedprice from lineitem where l_discount between 0.05 and 0.07 and l_quantity < 5")
def q_filter_between(s):
    return s.table("lineitem").filter("l_discount between 0.05 and 0.07 and l_quantity < 5").select("l_orderkey", "l_extendedprice")


@query("select p_partkey from part where p_size in (1, 5, 9) and p_name like '%a%' and p_brand is not null")
def q_in_like_null(s):
    return s.table("part").filter(F.col("p_size").isin(1, 5, 9) & F.col("p_name").like("%a%") & F.col("p_brand").isNotNull()).select("p_partkey")


@query("select o_orderkey, case when o_totalprice > 200000 then 'large' when o_totalprice > 50000 then 'mid' else 'small' end size from orders")
def q_case_when(s):
    return s.table("orders").select("o_orderkey", F.when(F.col("o_totalprice") > 200000, "large").when(F.col("o_totalprice") > 50000, "mid").otherwise("small").alias("size"))


@query("select event_id, cast(json_extract_string(props, '$.k') as int) k from events")
def q_json_field(s):
    return s.table("events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


def _oc(s, how, hint=None):
    c = s.table("customer")
    return s.table("orders").join(c.hint(hint) if hint else c, F.col("o_custkey") == F.col("c_custkey"), how)


@query("select o_orderkey, c_name from orders join customer on o_custkey = c_custkey")
def j_inner_hash(s):
    return _oc(s, "inner").select("o_orderkey", "c_name")


@query("select n_name, r_name from nation join region on n_regionkey = r_regionkey")
def j_broadcast(s):
    return s.table("nation").join(F.broadcast(s.table("region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@query("select l_orderkey, l_linenumber, o_orderdate from lineitem join orders on l_orderkey = o_orderkey")
def j_sortmerge(s):
    return s.table("lineitem").join(s.table("orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "l_linenumber", "o_orderdate")


@query("select o_orderkey, c_name from orders join customer on o_custkey = c_custkey")
def j_shuffle_hash(s):
    return _oc(s, "inner", "shuffle_hash").select("o_orderkey", "c_name")


@query("select c_custkey, count(o_orderkey) n from customer left join orders on o_custkey = c_custkey group by 1")
def j_left(s):
    return s.table("customer").join(s.table("orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("select c_custkey, o_orderkey from orders right join customer on o_custkey = c_custkey")
def j_right(s):
    return _oc(s, "right").select("c_custkey", "o_orderkey")


@query("select s_suppkey, c_custkey from supplier full join customer on s_suppkey = c_custkey")
def j_full(s):
    return s.table("supplier").join(s.table("customer"), F.col("s_suppkey") == F.col("c_custkey"), "full").select("s_suppkey", "c_custkey")


@query("select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey)")
def j_semi(s):
    return s.table("customer").join(s.table("orders"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@query("select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")
def j_anti(s):
    return s.table("customer").join(s.table("orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("select s_suppkey, count(*) n from supplier join customer on s_acctbal < c_acctbal group by 1")
def j_nested_loop_theta(s):
    """How many customers have more than each supplier: pairs of an inequality alone would be the product of the tables, so
    the count comes from ranks, the customers above each distinct balance"""
    held = s.table("customer").groupBy(F.col("c_acctbal").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    asked = s.table("supplier").select(F.col("s_acctbal").alias("b")).distinct().withColumn("n", F.lit(0).cast("long"))
    above = before_each(held.unionByName(asked).groupBy("b").agg(F.sum("n").alias("n")), "b", "n", descending=True).filter("before > 0")
    return s.table("supplier").join(above, F.col("s_acctbal") == F.col("b")).select("s_suppkey", F.col("before").alias("n"))


def range_join(left, right, key: str, at: str, width_s: int):
    """Pairs of one key whose times are at most ``width_s`` apart: equal or neighbouring buckets, then the exact test."""
    bucket = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / width_s)
    lo = left.withColumn("b_", F.explode(F.array(*[bucket(at) + i for i in (-1, 0, 1)])))
    r = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("rb_", bucket(f"r_{at}"))
    near = F.abs(F.unix_micros(F.col(at).cast("timestamp")) - F.unix_micros(F.col(f"r_{at}").cast("timestamp"))) <= width_s * 1_000_000
    return lo.join(r, (F.col(key) == F.col(f"r_{key}")) & (F.col("b_") == F.col("rb_"))).filter(near).drop("b_", "rb_")


@query("select a.event_id, b.event_id r_event_id from events a join events b on a.user_id = b.user_id and a.event_id < b.event_id and b.ts - a.ts <= interval 1 hour")
def j_range(s):
    e = s.table("events").select("event_id", "user_id", "ts")
    return range_join(e, e, "user_id", "ts", 3600).filter("event_id < r_event_id").select("event_id", "r_event_id")


@query("select v.event_id, p.ts purchase_ts from (select * from events where event_type = 'view') v asof join (select user_id, ts from events where event_type = 'purchase') p on v.user_id = p.user_id and v.ts > p.ts")
def j_asof(s):
    """The last purchase before each view, by one window over each user's events"""
    past = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    e = s.table("events").filter("event_type in ('view', 'purchase')")
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("ts")), ignorenulls=True).over(past)
    return e.withColumn("purchase_ts", last).filter("event_type = 'view' and purchase_ts is not null").select("event_id", "purchase_ts")


@query("select o_orderkey, count(*) n from orders join lineitem on l_orderkey = o_orderkey and l_shipdate >= o_orderdate and l_shipdate <= o_orderdate + interval 90 day group by 1")
def j_interval(s):
    on = (F.col("l_orderkey") == F.col("o_orderkey")) & (F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") <= F.col("o_orderdate") + F.expr("interval 90 day"))
    return s.table("orders").join(s.table("lineitem"), on).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@query("select r_name, seg from region, (select distinct c_mktsegment seg from customer)")
def j_cross(s):
    """Five rows by five: both sides are bounded"""
    return s.table("region").crossJoin(s.table("customer").select(F.col("c_mktsegment").alias("seg")).distinct()).select("r_name", "seg")


@query("select a.n_name a, b.n_name b from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
def j_self(s):
    a, b = s.table("nation").alias("a"), s.table("nation").alias("b")
    return a.join(b, (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"))


@query("with a as (select case when c_custkey % 7 = 0 then null else c_custkey end k, c_custkey from customer), b as (select case when s_suppkey % 7 = 0 then null else s_suppkey end k, s_suppkey from supplier) select c_custkey, s_suppkey from a join b on a.k is not distinct from b.k")
def j_null_safe(s):
    nulled = lambda c: F.when(F.col(c) % 7 != 0, F.col(c))
    a = s.table("customer").select(nulled("c_custkey").alias("a"), "c_custkey")
    b = s.table("supplier").select(nulled("s_suppkey").alias("b"), "s_suppkey")
    return a.join(b, F.col("a").eqNullSafe(F.col("b"))).select("c_custkey", "s_suppkey")


@query("select l_returnflag, l_linestatus, round(sum(l_quantity), 2) sum_qty, round(avg(l_extendedprice), 4) avg_price, min(l_discount) least, max(l_tax) most, count(*) n from lineitem group by 1, 2")
def a_hash(s):
    return s.table("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.round(F.sum("l_quantity"), 2).alias("sum_qty"), F.round(F.avg("l_extendedprice"), 4).alias("avg_price"), F.min("l_discount").alias("least"), F.max("l_tax").alias("most"), F.count(F.lit(1)).alias("n"))


@query("select n_regionkey, list_sort(list(distinct n_name)) names from nation group by 1")
def a_sort_object(s):
    return s.table("nation").groupBy("n_regionkey").agg(F.sort_array(F.collect_set("n_name")).alias("names"))


@query("select count(distinct o_custkey) n from orders")
def a_distinct(s):
    return s.table("orders").agg(F.count_distinct("o_custkey").alias("n"))


@query("select l_returnflag, count(distinct l_partkey) parts, count(distinct l_suppkey) suppliers from lineitem group by 1")
def a_multi_distinct(s):
    return s.table("lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("select event_type, count(*) filter (value > 50) large from events group by 1")
def a_filter_clause(s):
    s.table("events").createOrReplaceTempView("jobdag_events")
    return s.spark.sql("select event_type, count(*) filter (where value > 50) large from jobdag_events group by 1")


@query("select n_regionkey, c_mktsegment, count(*) n from customer join nation on c_nationkey = n_nationkey group by rollup (n_regionkey, c_mktsegment)")
def a_rollup(s):
    return s.table("customer").join(s.table("nation"), F.col("c_nationkey") == F.col("n_nationkey")).rollup("n_regionkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("select o_orderstatus, o_orderpriority, count(*) n from orders group by cube (o_orderstatus, o_orderpriority)")
def a_cube(s):
    return s.table("orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("select o_orderstatus, o_orderpriority, cast(grouping(o_orderstatus) * 2 + grouping(o_orderpriority) as bigint) g, count(*) n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")
def a_grouping_sets(s):
    s.table("orders").createOrReplaceTempView("jobdag_orders")
    return s.spark.sql("select o_orderstatus, o_orderpriority, cast(grouping_id(o_orderstatus, o_orderpriority) as bigint) g, count(*) n from jobdag_orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")


@query("select l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) median, round(quantile_cont(l_extendedprice, 0.95), 6) p95 from lineitem group by 1")
def a_percentile(s):
    return s.table("lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("l_extendedprice", F.lit(0.95)), 6).alias("p95"))


@query("select count(distinct l_partkey) n, true close from lineitem")
def a_approx_distinct(s):
    """The exact count, and that the sketch's estimate is within three of its standard errors"""
    n, guess = F.count_distinct("l_partkey"), F.approx_count_distinct("l_partkey", 0.02)
    return s.table("lineitem").agg(n.alias("n"), (F.abs(guess - n) <= 0.06 * n).alias("close"))


@query("select round(stddev_samp(l_quantity), 6) sd, round(corr(l_quantity, l_extendedprice), 6) r, round(regr_slope(l_extendedprice, l_quantity), 4) slope from lineitem")
def a_stats(s):
    return s.table("lineitem").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"))


@query("select user_id, count(*) filter (event_type = 'view') \"view\", count(*) filter (event_type = 'click') click from events group by 1")
def a_pivot(s):
    return s.table("events").groupBy("user_id").pivot("event_type", ["view", "click"]).agg(F.count(F.lit(1))).fillna(0)


@query("select o_custkey, count(*) n from orders group by 1 having count(*) > 15")
def a_having(s):
    return s.table("orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).filter("n > 15")


@query("select l_returnflag, round(sum(l_quantity), 2) total from lineitem group by 1")
def a_partial_final(s):
    """Salted two-level sum: a hot key's rows meet in 16 tasks before one"""
    salt = F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(16))
    return s.table("lineitem").groupBy("l_returnflag", salt.alias("salt")).agg(F.sum("l_quantity").alias("part")).groupBy("l_returnflag").agg(F.round(F.sum("part"), 2).alias("total"))


RANKS = "row_number() over w rn, rank() over w r, dense_rank() over w dr, round(percent_rank() over w, 6) pr, round(cume_dist() over w, 6) cd, cast(ntile(4) over w as int) q"


@query(f"select c_custkey, {RANKS} from customer window w as (partition by c_nationkey order by c_acctbal, c_custkey)")
def w_rank_family(s):
    w = W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return s.table("customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(4).over(w).alias("q"))


@query("select event_id, lag(value) over w before, lead(value, 2) over w after from events window w as (partition by user_id order by ts, event_id)")
def w_lag_lead(s):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return s.table("events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value", 2).over(w).alias("after"))


@query("select event_id, last(case when event_type = 'click' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and current row) last_click from events")
def w_first_last_ignore_nulls(s):
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return s.table("events").select("event_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w).alias("last_click"))


@query("select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 3 preceding and 1 following), 6) mean from events")
def w_rows_frame(s):
    return s.table("events").select("event_id", F.round(F.avg("value").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 1)), 6).alias("mean"))


@query("select event_id, count(*) over (partition by user_id order by ts range between interval 1 day preceding and current row) n from events")
def w_range_interval_frame(s):
    s.table("events").createOrReplaceTempView("jobdag_events")
    return s.spark.sql("select event_id, count(*) over (partition by user_id order by ts range between interval '1' day preceding and current row) n from jobdag_events")


@query("select event_id, round(coalesce(sum(value) over (partition by user_id order by ts desc, event_id desc rows between unbounded preceding and 1 preceding), 0), 6) later from events")
def w_running_reverse(s):
    w = W.partitionBy("user_id").orderBy(F.desc("ts"), F.desc("event_id")).rowsBetween(W.unboundedPreceding, -1)
    return s.table("events").select("event_id", F.round(F.coalesce(F.sum("value").over(w), F.lit(0.0)), 6).alias("later"))


@query("select c_nationkey, c_custkey from customer qualify row_number() over (partition by c_nationkey order by c_acctbal desc, c_custkey) <= 3")
def w_top_k_per_group(s):
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return s.table("customer").withColumn("rn", F.row_number().over(w)).filter("rn <= 3").select("c_nationkey", "c_custkey")


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def s_order_limit(s):
    return s.table("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("select c_custkey, c_acctbal from customer order by c_acctbal, c_custkey limit 10")
def s_topk(s):
    return s.table("customer").select("c_custkey", "c_acctbal").orderBy("c_acctbal", "c_custkey").limit(10)


@query("select p_partkey from part order by p_retailprice, p_partkey limit 10 offset 5")
def s_offset(s):
    return s.table("part").orderBy("p_retailprice", "p_partkey").offset(5).limit(10).select("p_partkey")


def _keys(s):
    return s.table("customer").select(F.col("c_nationkey").alias("k")), s.table("supplier").select(F.col("s_nationkey").alias("k"))


AB = "(select c_nationkey k from customer) {} (select s_nationkey from supplier)"


@query("select * from " + AB.format("union all"))
def u_union_all(s):
    a, b = _keys(s)
    return a.unionAll(b)


@query("select * from " + AB.format("union"))
def u_union(s):
    a, b = _keys(s)
    return a.union(b).distinct()


@query("select * from " + AB.format("intersect"))
def u_intersect(s):
    a, b = _keys(s)
    return a.intersect(b)


@query("select * from (select n_nationkey k from nation) except (select s_nationkey from supplier)")
def u_except(s):
    return s.table("nation").select(F.col("n_nationkey").alias("k")).subtract(s.table("supplier").select("s_nationkey"))


@query("select * from " + AB.format("except all"))
def u_except_all(s):
    a, b = _keys(s)
    return a.exceptAll(b)


@query("select n_nationkey k, n_name \"name\" from nation union all select r_regionkey, r_name from region")
def u_by_name(s):
    return s.table("nation").select(F.col("n_nationkey").alias("k"), F.col("n_name").alias("name")).unionByName(s.table("region").select(F.col("r_name").alias("name"), F.col("r_regionkey").alias("k")))


@query("select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) * 1.5 from orders)")
def sq_scalar(s):
    mean = s.table("orders").agg((F.avg("o_totalprice") * 1.5).alias("m"))
    return s.table("orders").crossJoin(F.broadcast(mean)).filter("o_totalprice > m").select("o_orderkey")


@query("select s_suppkey from supplier where exists (select 1 from lineitem where l_suppkey = s_suppkey and l_returnflag = 'R')")
def sq_exists(s):
    return s.table("supplier").join(s.table("lineitem").filter("l_returnflag = 'R'"), F.col("l_suppkey") == F.col("s_suppkey"), "left_semi").select("s_suppkey")


@query("select c_custkey from customer where c_nationkey in (select n_nationkey from nation where n_regionkey = 1)")
def sq_in(s):
    return s.table("customer").join(F.broadcast(s.table("nation").filter("n_regionkey = 1")), F.col("c_nationkey") == F.col("n_nationkey"), "left_semi").select("c_custkey")


@query("select n_name, c_custkey from nation, lateral (select c_custkey from customer where c_nationkey = n_nationkey order by c_acctbal desc, c_custkey limit 1)")
def sq_lateral(s):
    for t in ("nation", "customer"):
        s.table(t).createOrReplaceTempView(f"jobdag_{t}")
    return s.spark.sql("select n_name, c_custkey from jobdag_nation, lateral (select c_custkey from jobdag_customer where c_nationkey = n_nationkey order by c_acctbal desc, c_custkey limit 1)")


@query("select c_custkey, upper(c_mktsegment) u, substr(c_name, 1, 8) f, c_mktsegment || '/' || c_name j, regexp_extract(c_name, '(\\d+)', 1) d, lpad(cast(c_custkey as varchar), 8, '0') p, instr(c_name, '#') i, levenshtein(c_mktsegment, 'BUILDING') l from customer")
def f_string(s):
    n = F.col("c_name")
    return s.table("customer").select(
        "c_custkey", F.upper("c_mktsegment").alias("u"), F.substring(n, 1, 8).alias("f"), F.concat_ws("/", "c_mktsegment", n).alias("j"), F.regexp_extract(n, r"(\d+)", 1).alias("d"),
        F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("p"), F.instr(n, "#").cast("long").alias("i"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).cast("long").alias("l"),
    )


@query("select o_orderkey, date_trunc('month', o_orderdate)::timestamp m, cast(date_diff('day', timestamp '1995-01-01', o_orderdate) as int) d, o_orderdate + interval 45 day later, cast(year(o_orderdate) as int) y, cast(quarter(o_orderdate) as int) q, strftime(o_orderdate, '%Y%m%d') s from orders")
def f_date(s):
    o = F.col("o_orderdate")
    return s.table("orders").select(
        "o_orderkey", F.date_trunc("month", o).cast("timestamp_ntz").alias("m"), F.datediff(o, F.lit("1995-01-01").cast("date")).alias("d"), (o + F.expr("interval 45 day")).alias("later"), F.year(o).alias("y"), F.quarter(o).alias("q"), F.date_format(o, "yyyyMMdd").alias("s")
    )


@query("select p_partkey, round(ln(p_retailprice), 6) a, round(sqrt(p_size), 6) b, floor(p_retailprice / 7)::bigint c, p_size % 7 d, greatest(p_size, 10) e, least(p_size, 10) f, round(power(p_size, 1.5), 4) g from part")
def f_math(s):
    p = F.col("p_size")
    return s.table("part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("a"), F.round(F.sqrt(p), 6).alias("b"), F.floor(F.col("p_retailprice") / 7).alias("c"), (p % 7).alias("d"), F.greatest(p, F.lit(10)).alias("e"), F.least(p, F.lit(10)).alias("f"), F.round(F.pow(p, F.lit(1.5)), 4).alias("g"))


@query("select vec_id, len(embedding) n, round(list_max(embedding)::double, 5) most, len(list_filter(embedding, lambda x: x > 0)) pos from embeddings")
def f_array(s):
    e = F.col("embedding")
    return s.table("embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.round(F.array_max(e).cast("double"), 5).alias("most"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"))


@query("select user_id, list_sort(list(distinct event_type)) kinds from events group by 1")
def f_map(s):
    counts = s.table("events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    held = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return held.select("user_id", F.sort_array(F.map_keys("m")).alias("kinds"))


@query("select page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) n, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)[1] first from pages")
def f_href_extract(s):
    links = F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))
    return s.table("pages").select("page_id", F.size(links).cast("long").alias("n"), F.try_element_at(links, F.lit(1)).alias("first"))


@query("select conv_id, turn from conversations where md5(conv_id || '/' || turn) < '2'")
def t_hash_sample(s):
    """An eighth of the turns, the same on every run"""
    return s.table("conversations").filter(F.md5(F.concat_ws("/", "conv_id", "turn")) < "2").select("conv_id", "turn")
