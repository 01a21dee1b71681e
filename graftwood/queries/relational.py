"""Projections, joins, aggregates, windows, sorts and set operations over edge tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.scalars import mix, mix_sql
from ..sources import generated as gen
from ..sources import tables
from ..sources.tables import cents, load
from .registry import query

PRICE = tables.PRICE
PS = tables.GRAPHS["part_supplier"][1]
CS = tables.GRAPHS["cust_supplier"][1]
COP = "select l_partkey as a, lead(l_partkey) over (partition by l_orderkey order by l_linenumber, l_partkey, l_extendedprice) as b from lineitem"


def lines(spark, d, *columns: str) -> DataFrame:
    return load(spark, d, "lineitem").select(*columns)


def pairs(df: DataFrame) -> DataFrame:
    return df.filter("u <> v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), "w").groupBy("u", "v").agg(F.min("w").alias("w"))


def ps_edges(spark, d) -> DataFrame:
    return pairs(tables.part_supplier(spark, d))


@query("op_canonical_edges", PS)
def op_canonical_edges(spark, d):
    return ps_edges(spark, d)


@query("op_drop_loops", f"select count(*)::bigint as n_rows, count(*) filter (a <> b)::bigint as n_kept from ({COP}) where b is not null")
def op_drop_loops(spark, d):
    return tables.copurchase(spark, d).agg(F.count("*").alias("n_rows"), F.count_if(F.col("u") != F.col("v")).alias("n_kept"))


@query("op_both_directions", f"with g as ({PS}) select u as src, v as dst, w from g union all select v, u, w from g")
def op_both_directions(spark, d):
    s = lambda a, b: F.struct(F.col(a).alias("src"), F.col(b).alias("dst"))
    return ps_edges(spark, d).select(F.explode(F.array(s("u", "v"), s("v", "u"))).alias("x"), "w").select("x.src", "x.dst", "w")


@query("op_induced_subgraph", f"with g as ({CS}), keep as (select c_custkey * 2 as id from customer where c_acctbal > 0 union all select s_suppkey * 2 + 1 from supplier where s_acctbal > 0) select u, v, w from g where u in (select id from keep) and v in (select id from keep)")
def op_induced_subgraph(spark, d):
    keep = load(spark, d, "customer").filter("c_acctbal > 0").select((F.col("c_custkey") * 2).alias("id")).unionAll(load(spark, d, "supplier").filter("s_acctbal > 0").select((F.col("s_suppkey") * 2 + 1).alias("id")))
    g = pairs(tables.cust_supplier(spark, d))
    return g.join(keep.withColumnRenamed("id", "u"), "u", "left_semi").join(keep.withColumnRenamed("id", "v"), "v", "left_semi").select("u", "v", "w")


for _percent in (60, 40):
    _family = gen.mesh2d(30, keep=_percent)
    query(f"op_thin_{_percent}", gen.edges_sql(_family))(lambda spark, d, f=_family: gen.edges_of(spark, gen.id_frame(spark, d, f), f))


@query("op_sample_edges", f"with g as ({PS}) select u, v, w from g where {mix_sql('u', 'v', 11)} % 100 < 50")
def op_sample_edges(spark, d):
    return ps_edges(spark, d).filter(mix(F.col("u"), F.col("v"), 11) % 100 < 50)


@query("op_case_band", f"select case when {PRICE} < 1000000 then 'light' when {PRICE} between 1000000 and 5000000 then 'middle' else 'heavy' end as band, count(*)::bigint as n, count(*) filter (l_returnflag in ('A', 'R'))::bigint as returned from lineitem group by 1")
def op_case_band(spark, d):
    w = cents("l_extendedprice")
    band = F.when(w < 1000000, "light").when(w.between(1000000, 5000000), "middle").otherwise("heavy")
    return lines(spark, d, "l_extendedprice", "l_returnflag").groupBy(band.alias("band")).agg(F.count("*").alias("n"), F.count_if(F.col("l_returnflag").isin("A", "R")).alias("returned"))


@query("op_null_safe", "select event_type, count(*) filter (nullif(event_type, 'error') is not distinct from null)::bigint as errors, sum(coalesce(case when value > 50 then 1 end, 0))::bigint as high from events group by event_type")
def op_null_safe(spark, d):
    none = F.nullif(F.col("event_type"), F.lit("error")).eqNullSafe(F.lit(None))
    return load(spark, d, "events").groupBy("event_type").agg(F.count_if(none).alias("errors"), F.sum(F.coalesce(F.when(F.col("value") > 50, 1), F.lit(0))).alias("high"))


@query("op_like_rlike", "select count(*) filter (p_type like '%a%')::bigint as liked, count(*) filter (regexp_matches(p_name, '[0-9]+$'))::bigint as matched, count(*)::bigint as n from part")
def op_like_rlike(spark, d):
    return load(spark, d, "part").agg(F.count_if(F.col("p_type").like("%a%")).alias("liked"), F.count_if(F.col("p_name").rlike("[0-9]+$")).alias("matched"), F.count("*").alias("n"))


@query("op_prune_pushdown", f"select l_partkey as u, l_suppkey as v, {PRICE} as w from lineitem where l_quantity > 45")
def op_prune_pushdown(spark, d):
    return load(spark, d, "lineitem").filter("l_quantity > 45").select(F.col("l_partkey").alias("u"), F.col("l_suppkey").alias("v"), cents("l_extendedprice").alias("w"))


# joins

LOOK = "select s_suppkey * 2 + 1 as id, s_nationkey as super from supplier"


def look(spark, d) -> DataFrame:
    return load(spark, d, "supplier").select((F.col("s_suppkey") * 2 + 1).alias("id"), F.col("s_nationkey").alias("super"))


for _kind in ("broadcast", "shuffle_hash", "merge"):
    query(f"join_{_kind}", f"with g as ({PS}), k as ({LOOK}) select super, count(*)::bigint as n, min(w) as w from g join k on v = id group by super")(
        lambda spark, d, kind=_kind: ps_edges(spark, d).join(look(spark, d).hint(kind), F.col("v") == F.col("id")).groupBy("super").agg(F.count("*").alias("n"), F.min("w").alias("w")))


@query("join_self_pointer", "with p as (select c_custkey as id, c_custkey // 2 as ptr from customer) select a.id, b.ptr from p a join p b on a.ptr = b.id")
def join_self_pointer(spark, d):
    p = load(spark, d, "customer").select(F.col("c_custkey").alias("id"), F.floor(F.col("c_custkey") / 2).alias("ptr"))
    return p.join(p.select(F.col("id").alias("ptr"), F.col("ptr").alias("next")), "ptr").select("id", F.col("next").alias("ptr"))


@query("join_semi", "select o_orderkey from orders where o_orderkey in (select l_orderkey from lineitem where l_quantity > 49)")
def join_semi(spark, d):
    return load(spark, d, "orders").join(load(spark, d, "lineitem").filter("l_quantity > 49"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")


@query("join_anti", "select c_custkey from customer where c_custkey not in (select o_custkey from orders)")
def join_anti(spark, d):
    return load(spark, d, "customer").join(load(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("join_left_outer", "select c_custkey, count(o_orderkey)::bigint as n from customer left join orders on c_custkey = o_custkey group by 1")
def join_left_outer(spark, d):
    return load(spark, d, "customer").join(load(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("join_right_outer", "select r_name, count(n_nationkey)::bigint as n from (select * from nation where n_nationkey < 3) right join region on n_regionkey = r_regionkey group by 1")
def join_right_outer(spark, d):
    return load(spark, d, "nation").filter("n_nationkey < 3").join(load(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"), "right").groupBy("r_name").agg(F.count("n_nationkey").alias("n"))


@query("join_full_outer", "with a as (select distinct l_partkey k from lineitem where l_quantity > 45), b as (select distinct l_partkey k from lineitem where l_discount > 0.05) select count(*)::bigint as n, count(a.k)::bigint as in_a, count(b.k)::bigint as in_b from a full join b on a.k = b.k")
def join_full_outer(spark, d):
    a = lines(spark, d, "l_partkey", "l_quantity").filter("l_quantity > 45").select(F.col("l_partkey").alias("a")).distinct()
    b = lines(spark, d, "l_partkey", "l_discount").filter("l_discount > 0.05").select(F.col("l_partkey").alias("b")).distinct()
    return a.join(b, F.col("a") == F.col("b"), "full").agg(F.count("*").alias("n"), F.count("a").alias("in_a"), F.count("b").alias("in_b"))


@query("join_cross_nested", "select a.n_nationkey as u, b.n_nationkey as v from nation a, nation b where a.n_nationkey < b.n_nationkey and a.n_regionkey <> b.n_regionkey")
def join_cross_nested(spark, d):
    """Twenty-five rows a side: the one place for a nested loop."""
    n = load(spark, d, "nation")
    return n.select(F.col("n_nationkey").alias("u"), F.col("n_regionkey").alias("x")).join(n.select(F.col("n_nationkey").alias("v"), F.col("n_regionkey").alias("y")), F.expr("u < v and x <> y")).select("u", "v")


@query("join_range_band", "select a.p_partkey as u, b.p_partkey as v from part a join part b on a.p_partkey < b.p_partkey and abs(a.p_retailprice - b.p_retailprice) <= 0.5 and a.p_size = b.p_size")
def join_range_band(spark, d):
    """A band join by cells of its width: a cell meets itself and the two beside it."""
    p = load(spark, d, "part").select("p_partkey", "p_size", "p_retailprice", F.floor(F.col("p_retailprice") / 0.5).alias("cell"))
    left = p.select(F.col("p_partkey").alias("u"), "p_size", F.col("p_retailprice").alias("x"), F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)).alias("cell"))
    right = p.select(F.col("p_partkey").alias("v"), "p_size", F.col("p_retailprice").alias("y"), "cell")
    return left.join(right, ["cell", "p_size"]).filter("u < v and abs(x - y) <= 0.5").select("u", "v")


AS_OF = "select e.event_id, o.o_orderkey as last_order from (select event_id, user_id, ts from events) e asof left join (select o_custkey, max(o_orderkey) as o_orderkey, o_orderdate::timestamp as at from orders group by o_custkey, o_orderdate) o on e.user_id = o.o_custkey and e.ts >= o.at"


@query("join_as_of", AS_OF)
def join_as_of(spark, d):
    return last_orders(spark, d, load(spark, d, "events"))


def last_orders(spark, d, events: DataFrame) -> DataFrame:
    """The last order of a user before each event: both sorted by time in one partition of the user, and the last one seen."""
    e = events.select(F.col("user_id").alias("k"), F.col("ts").cast("timestamp").alias("at"), F.lit(1).alias("side"), "event_id", F.lit(None).cast("long").alias("o"))
    o = load(spark, d, "orders").groupBy(F.col("o_custkey").alias("k"), F.col("o_orderdate").cast("timestamp").alias("at")).agg(F.max("o_orderkey").alias("o")).select("k", "at", F.lit(0).alias("side"), F.lit(None).cast("long").alias("event_id"), "o")
    seen = W.partitionBy("k").orderBy("at", "side").rowsBetween(W.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("last_order", F.last("o", ignorenulls=True).over(seen)).filter("side = 1").select("event_id", "last_order")


@query("join_interval", "select a.event_id as u, b.event_id as v from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 6 hours")
def join_interval(spark, d):
    """Pairs within six hours: time in slices of that width, each meeting itself and the next."""
    e = load(spark, d, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 21600).alias("slice"))
    a = e.select("user_id", F.col("event_id").alias("u"), F.col("ts").alias("x"), F.explode(F.array("slice", F.col("slice") + 1)).alias("slice"))
    b = e.select("user_id", F.col("event_id").alias("v"), F.col("ts").alias("y"), "slice")
    return a.join(b, ["user_id", "slice"]).filter(F.expr("y > x and y <= x + interval 6 hours")).select("u", "v")


@query("join_salted_hot", "select l_returnflag, count(*)::bigint as n, sum(k)::bigint as k from lineitem join (select 'N' as f, 1 as k union all select 'A', 2 union all select 'R', 3) on l_returnflag = f group by 1")
def join_salted_hot(spark, d):
    """A join on three keys, dealt out by salt: the small side is repeated for each grain."""
    salts = 8
    big = lines(spark, d, "l_returnflag", "l_orderkey", "l_linenumber").withColumn("salt", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(salts)).cast("int"))
    small = spark.createDataFrame([("N", 1), ("A", 2), ("R", 3)], "l_returnflag string, k int").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return big.join(small.hint("shuffle_hash"), ["l_returnflag", "salt"]).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("k").alias("k"))


# aggregates


def arcs(spark, d) -> DataFrame:
    return op_both_directions(spark, d)


ARCS = f"(with g as ({PS}) select u as src, v as dst, w from g union all select v, u, w from g)"


@query("agg_lightest_incident", f"select src, w, dst from (select *, row_number() over (partition by src order by w, dst) as r from {ARCS}) where r = 1")
def agg_lightest_incident(spark, d):
    """On one packed number a vertex: weight, then far end."""
    key = F.col("w").cast("decimal(19,0)") * F.lit("10000000000000000000").cast("decimal(20,0)") + F.col("dst").cast("decimal(19,0)")
    best = arcs(spark, d).withColumn("key", key.cast("decimal(38,0)")).groupBy("src").agg(F.min("key").alias("key"), F.min_by("dst", "key").alias("dst"), F.min_by("w", "key").alias("w"))
    return best.select("src", "w", "dst")


@query("agg_lightest_struct", f"select src, w, dst from (select *, row_number() over (partition by src order by w, dst) as r from {ARCS}) where r = 1")
def agg_lightest_struct(spark, d):
    return arcs(spark, d).groupBy("src").agg(F.min(F.struct("w", "dst")).alias("m")).select("src", "m.w", "m.dst")


@query("agg_parallel_edges", f"select l_partkey as p, l_suppkey as s, min({PRICE}) as w, count(*)::bigint as n from lineitem group by 1, 2")
def agg_parallel_edges(spark, d):
    return lines(spark, d, "l_partkey", "l_suppkey", "l_extendedprice").groupBy(F.col("l_partkey").alias("p"), F.col("l_suppkey").alias("s")).agg(F.min(cents("l_extendedprice")).alias("w"), F.count("*").alias("n"))


@query("agg_adjacency_build", f"select src, string_agg(dst::varchar, ',' order by dst) as nbrs from {ARCS} group by src")
def agg_adjacency_build(spark, d):
    return arcs(spark, d).groupBy("src").agg(F.array_join(F.array_sort(F.collect_list("dst")), ",").alias("nbrs"))


@query("agg_degree", f"select src as id, count(*)::bigint as degree, min(w) as least, max(w) as most from {ARCS} group by src")
def agg_degree(spark, d):
    return arcs(spark, d).groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"), F.min("w").alias("least"), F.max("w").alias("most"))


@query("agg_degree_hist", f"select least(floor((degree - 1) / 20), 9)::bigint as bucket, count(*)::bigint as n from (select src, count(*) as degree from {ARCS} group by src) group by 1")
def agg_degree_hist(spark, d):
    return agg_degree(spark, d).groupBy(F.least(F.floor((F.col("degree") - 1) / 20), F.lit(9)).alias("bucket")).agg(F.count("*").alias("n"))


@query("agg_percentile", f"select quantile_cont(degree, 0.8) as p80, median(degree) as mid from (select src, count(*) as degree from {ARCS} group by src)")
def agg_percentile(spark, d):
    return agg_degree(spark, d).agg(F.percentile("degree", 0.8).alias("p80"), F.median("degree").alias("mid"))


@query("agg_distinct", "select count(distinct l_partkey)::bigint as parts, count(distinct l_suppkey)::bigint as suppliers from lineitem")
def agg_distinct(spark, d):
    return lines(spark, d, "l_partkey", "l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("agg_approx_distinct", "select true as near from (select count(distinct l_partkey) from lineitem)")
def agg_approx_distinct(spark, d):
    both = lines(spark, d, "l_partkey").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.countDistinct("l_partkey").alias("b"))
    return both.select((F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")).alias("near"))


GEO = "customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey join orders on o_custkey = c_custkey"


def geo(spark, d) -> DataFrame:
    n = F.broadcast(load(spark, d, "nation"))  # 25 rows
    r = F.broadcast(load(spark, d, "region"))  # 5 rows
    c = load(spark, d, "customer").join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return c.join(load(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"))


@query("agg_rollup", f"select r_name, n_name, count(*)::bigint as n from {GEO} group by rollup (r_name, n_name)")
def agg_rollup(spark, d):
    return geo(spark, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("agg_cube", f"select r_name, c_mktsegment, count(*)::bigint as n, grouping_id(r_name, c_mktsegment)::bigint as g from {GEO} group by cube (r_name, c_mktsegment)")
def agg_cube(spark, d):
    return geo(spark, d).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n"), F.grouping_id().alias("g"))


@query("agg_grouping_sets", f"select r_name, c_mktsegment, count(*)::bigint as n from {GEO} group by grouping sets ((r_name), (c_mktsegment), ())")
def agg_grouping_sets(spark, d):
    return geo(spark, d).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.count("*").alias("n"))


TYPES = ("view", "signup", "purchase", "error", "click")


@query("agg_pivot", "select dayofweek(ts)::int as day, " + ", ".join(f"count(*) filter (event_type = '{t}')::bigint as {t}" for t in TYPES) + " from events group by 1")
def agg_pivot(spark, d):
    p = load(spark, d, "events").groupBy((F.dayofweek("ts") - 1).alias("day")).pivot("event_type", list(TYPES)).agg(F.count(F.lit(1)))
    return p.select("day", *[F.coalesce(t, F.lit(0)).alias(t) for t in TYPES])


@query("agg_having", "select l_suppkey, count(*)::bigint as n from lineitem group by 1 having count(*) > 590")
def agg_having(spark, d):
    return lines(spark, d, "l_suppkey").groupBy("l_suppkey").agg(F.count("*").alias("n")).filter("n > 590")


@query("agg_filter_clause", f"select l_returnflag, count(*) filter (l_linestatus = 'O')::bigint as open, sum({PRICE}) filter (l_quantity > 25)::bigint as w from lineitem group by 1")
def agg_filter_clause(spark, d):
    return lines(spark, d, "l_returnflag", "l_linestatus", "l_extendedprice", "l_quantity").groupBy("l_returnflag").agg(F.count_if(F.col("l_linestatus") == "O").alias("open"), F.sum(F.when(F.col("l_quantity") > 25, cents("l_extendedprice"))).alias("w"))


@query("agg_stats", "select round(stddev_samp(l_quantity), 6) as sd, round(corr(l_quantity, l_extendedprice), 6) as r, round(var_pop(l_quantity), 6) as v from lineitem")
def agg_stats(spark, d):
    return lines(spark, d, "l_quantity", "l_extendedprice").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.var_pop("l_quantity"), 6).alias("v"))


# windows


@query("win_squeeze_lag", f"select * from ({PS})")
def win_squeeze_lag(spark, d):
    run = W.partitionBy("u", "v").orderBy("w")
    rows = tables.part_supplier(spark, d).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), "w")
    return rows.withColumn("before", F.lag("w").over(run)).filter("before is null").select("u", "v", "w")


@query("win_prefix_sum", f"select l_suppkey, l_orderkey, l_linenumber, sum({PRICE}) over (partition by l_suppkey order by l_orderkey, l_linenumber, l_partkey rows between unbounded preceding and current row)::bigint as total from lineitem")
def win_prefix_sum(spark, d):
    run = W.partitionBy("l_suppkey").orderBy("l_orderkey", "l_linenumber", "l_partkey").rowsBetween(W.unboundedPreceding, 0)
    return lines(spark, d, "l_suppkey", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice").select("l_suppkey", "l_orderkey", "l_linenumber", F.sum(cents("l_extendedprice")).over(run).alias("total"))


#: Two published runs, doubled edges by iteration.
@query("win_shrink", """
with t as (select o_orderpriority as graph, (year(o_orderdate) - 1991)::int as iteration, (2 * count(*))::bigint as two_m from orders group by 1, 2)
select graph, iteration, two_m, lag(two_m) over w - two_m as decrease, round((lag(two_m) over w - two_m) * 100.0::double / lag(two_m) over w, 1) as pct_dec from t window w as (partition by graph order by iteration)""")
def win_shrink(spark, d):
    """How the arcs of orders shrink or grow from a year to the next, by priority."""
    sizes = load(spark, d, "orders").groupBy(F.col("o_orderpriority").alias("graph"), (F.year("o_orderdate") - 1991).alias("iteration")).agg((F.count(F.lit(1)) * 2).alias("two_m"))
    w = W.partitionBy("graph").orderBy("iteration")
    drop = F.lag("two_m").over(w) - F.col("two_m")
    return sizes.select("graph", "iteration", "two_m", drop.alias("decrease"), F.round(drop * 100.0 / F.lag("two_m").over(w), 1).alias("pct_dec"))


@query("win_knn_topk", tables.GRAPHS["geo6"][1].replace("min(w) as w", "round(min(w), 9) as w"))
def win_knn_topk(spark, d):
    return pairs(tables.geo6(spark, d)).select("u", "v", F.round("w", 9).alias("w"))


@query("win_weight_rank", "select l_suppkey, l_orderkey, l_linenumber, rank() over w::int as r, dense_rank() over w::int as dr from lineitem window w as (partition by l_suppkey order by l_quantity)".replace("rank() over w::int", "(rank() over w)::int").replace("dense_(rank() over w)::int", "(dense_rank() over w)::int"))
def win_weight_rank(spark, d):
    w = W.partitionBy("l_suppkey").orderBy("l_quantity")
    return lines(spark, d, "l_suppkey", "l_orderkey", "l_linenumber", "l_quantity").select("l_suppkey", "l_orderkey", "l_linenumber", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"))


@query("win_event_chain", "select event_id as u, lead(event_id) over (partition by user_id order by ts, event_id) as v from events")
def win_event_chain(spark, d):
    return load(spark, d, "events").select(F.col("event_id").alias("u"), F.lead("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id")).alias("v"))


ORDERED = "partition by o_custkey order by o_orderdate, o_orderkey"


def by_customer():
    return W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


@query("win_ntile", f"select o_orderkey, (ntile(3) over ({ORDERED}))::int as t from orders")
def win_ntile(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.ntile(3).over(by_customer()).alias("t"))


@query("win_percent_rank", f"select o_orderkey, round(percent_rank() over ({ORDERED}), 9) as p from orders")
def win_percent_rank(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.round(F.percent_rank().over(by_customer()), 9).alias("p"))


@query("win_cume_dist", f"select o_orderkey, round(cume_dist() over ({ORDERED}), 9) as p from orders")
def win_cume_dist(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.round(F.cume_dist().over(by_customer()), 9).alias("p"))


@query("win_first_last_nth", f"select o_orderkey, first_value(o_orderkey) over w as f, last_value(o_orderkey) over w as l, nth_value(o_orderkey, 2) over w as n from orders window w as ({ORDERED} rows between unbounded preceding and unbounded following)")
def win_first_last_nth(spark, d):
    w = by_customer().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return load(spark, d, "orders").select("o_orderkey", F.first_value("o_orderkey").over(w).alias("f"), F.last_value("o_orderkey").over(w).alias("l"), F.nth_value("o_orderkey", 2).over(w).alias("n"))


@query("win_range_frame", "select l_suppkey, l_orderkey, l_linenumber, count(*) over (partition by l_suppkey order by l_quantity::bigint range between 1 preceding and 1 following)::bigint as near from lineitem")
def win_range_frame(spark, d):
    q = F.col("l_quantity").cast("long")
    return lines(spark, d, "l_suppkey", "l_orderkey", "l_linenumber", "l_quantity").select("l_suppkey", "l_orderkey", "l_linenumber", F.count("*").over(W.partitionBy("l_suppkey").orderBy(q).rangeBetween(-1, 1)).alias("near"))


@query("win_moving_avg", "select event_id, round(avg(round(value * 100)) over (partition by user_id order by ts, event_id rows between 2 preceding and 2 following), 4) as mean from events")
def win_moving_avg(spark, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 2)
    return load(spark, d, "events").select("event_id", F.round(F.avg(F.round(F.col("value") * 100)).over(w), 4).alias("mean"))


# sorts, limits, sets


@query("sort_global", f"select u, v, w from ({PS}) order by u, v, w")
def sort_global(spark, d):
    return ps_edges(spark, d).orderBy("u", "v", "w")


@query("sort_within")
def sort_within(spark, d):
    return ps_edges(spark, d).repartition(4, "u").sortWithinPartitions("u", "w")


@query("topk_heaviest", f"select u, v, w from ({PS}) order by w desc, u, v limit 10")
def topk_heaviest(spark, d):
    return ps_edges(spark, d).orderBy(F.desc("w"), "u", "v").limit(10)


@query("limit_offset", f"select u, v, w from ({PS}) order by w, u, v limit 10 offset 20")
def limit_offset(spark, d):
    return ps_edges(spark, d).orderBy("w", "u", "v").offset(20).limit(10)


HALF = {"a": "l_quantity > 30", "b": "l_discount > 0.04"}


def half(spark, d, name: str) -> DataFrame:
    return load(spark, d, "lineitem").filter(HALF[name]).select(F.col("l_partkey").alias("u"), F.col("l_suppkey").alias("v"))


for _name, _word, _how in (("union_distinct", "union", lambda a, b: a.union(b).distinct()), ("union_all", "union all", lambda a, b: a.unionAll(b)), ("intersect", "intersect", lambda a, b: a.intersect(b)), ("intersect_all", "intersect all", lambda a, b: a.intersectAll(b)), ("except", "except", lambda a, b: a.subtract(b)), ("except_all", "except all", lambda a, b: a.exceptAll(b))):
    query(f"set_{_name}", " {} ".format(_word).join(f"select l_partkey as u, l_suppkey as v from lineitem where {HALF[x]}" for x in "ab"))(lambda spark, d, how=_how: how(half(spark, d, "a"), half(spark, d, "b")))
