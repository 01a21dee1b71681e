"""Scalar, array, map, JSON and vector functions on edges, and the UDF surface."""

from __future__ import annotations

from math import isqrt

from pyspark.sql import functions as F

from ..functions import scalars, udfs
from ..sources import generated, tables
from ..sources.tables import load
from .registry import query

PS = tables.GRAPHS["part_supplier"][1]


@query("fn_math", "select p_partkey, round(sqrt(p_size), 9) as a, round(cbrt(p_size), 9) as b, floor(p_retailprice / 10)::bigint as c, ((p_partkey * 7 - 3) % 5 + 5) % 5 as d, round(log2(p_size + 1), 9) as e, round(pow(p_size, 1.5), 6) as f, sign(p_size - 25)::double as g, greatest(p_size, 10) as h from part")
def fn_math(spark, d):
    s = F.col("p_size")
    return load(spark, d, "part").select("p_partkey", F.round(F.sqrt(s), 9).alias("a"), F.round(F.cbrt(s), 9).alias("b"), F.floor(F.col("p_retailprice") / 10).alias("c"), F.pmod(F.col("p_partkey") * 7 - 3, F.lit(5)).alias("d"), F.round(F.log2(s + 1), 9).alias("e"), F.round(F.pow(s, F.lit(1.5)), 6).alias("f"), F.signum(s - 25).alias("g"), F.greatest(s, F.lit(10)).alias("h"))


@query("fn_mix", f"select c_custkey as u, {scalars.mix_sql('c_custkey', 'c_custkey + 1', 42)}::bigint as h from customer")
def fn_mix(spark, d):
    return load(spark, d, "customer").select(F.col("c_custkey").alias("u"), scalars.mix(F.col("c_custkey"), F.col("c_custkey") + 1, 42).alias("h"))


@query("fn_grid", "select o_orderkey as id, (o_orderkey // 100)::bigint as r, (o_orderkey % 100)::bigint as c from orders")
def fn_grid(spark, d):
    return load(spark, d, "orders").select(F.col("o_orderkey").alias("id"), F.floor(F.col("o_orderkey") / 100).alias("r"), (F.col("o_orderkey") % 100).alias("c"))


@query("fn_log_bound", "select 'orders' as t, floor(log2(count(*)))::bigint as rounds from orders union all select 'customer', floor(log2(count(*)))::bigint from customer")
def fn_log_bound(spark, d):
    one = lambda t: load(spark, d, t).agg(F.lit(t).alias("t"), F.floor(F.log2(F.count("*"))).alias("rounds"))
    return one("orders").unionAll(one("customer"))


@query("fn_date", "select o_orderkey, date_trunc('month', o_orderdate)::date as month, datediff('day', timestamp '1995-01-01', o_orderdate)::int as days, (o_orderdate::date + interval 2 months)::date as later, year(o_orderdate)::int as y, quarter(o_orderdate)::int as q from orders")
def fn_date(spark, d):
    t = F.col("o_orderdate")
    return load(spark, d, "orders").select("o_orderkey", F.date_trunc("month", t).cast("date").alias("month"), F.datediff(t, F.lit("1995-01-01")).alias("days"), F.add_months(t, 2).alias("later"), F.year(t).alias("y"), F.quarter(t).alias("q"))


@query("fn_interval", "select event_id, (ts + interval 90 minutes) as later, datediff('hour', ts, ts + interval 90 minutes)::bigint * 0 as zero, extract(hour from ts)::int as h from events")
def fn_interval(spark, d):
    return load(spark, d, "events").select("event_id", (F.col("ts") + F.make_dt_interval(mins=F.lit(90))).alias("later"), F.lit(0).cast("long").alias("zero"), F.hour("ts").alias("h"))


@query("fn_string", "select p_partkey, upper(p_brand) as a, substring(p_name, 1, 4) as b, split_part(p_type, ' ', 1) as c, length(trim(p_name))::int as d, concat_ws('-', p_brand, p_size::varchar) as e from part")
def fn_string(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper("p_brand").alias("a"), F.substring("p_name", 1, 4).alias("b"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("c"), F.length(F.trim("p_name")).alias("d"), F.concat_ws("-", "p_brand", F.col("p_size").cast("string")).alias("e"))


@query("fn_regex", "select page_id, regexp_extract(url, '://([^/]+)', 1) as host, regexp_replace(url, '[0-9]+', '#', 'g') as shape from pages")
def fn_regex(spark, d):
    return load(spark, d, "pages").select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"))


@query("fn_levenshtein", "select a.n_nationkey as u, b.n_nationkey as v, levenshtein(a.n_name, b.n_name)::int as w from nation a join nation b on a.n_nationkey < b.n_nationkey and a.n_regionkey = b.n_regionkey")
def fn_levenshtein(spark, d):
    n = load(spark, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("u"), F.col("n_name").alias("x"), "n_regionkey"), n.select(F.col("n_nationkey").alias("v"), F.col("n_name").alias("y"), "n_regionkey")
    return a.join(b, "n_regionkey").filter("u < v").select("u", "v", F.levenshtein("x", "y").alias("w"))


@query("fn_shingle", "select item_id, len(list_distinct(list_transform(range(1, greatest(len(string_split(text, ' ')) - 1, 1)), lambda i: string_split(text, ' ')[i] || ' ' || string_split(text, ' ')[i + 1])))::int as n from benchmark")
def fn_shingle(spark, d):
    words = F.split("text", " ")
    pairs = F.transform(F.sequence(F.lit(1), F.greatest(F.size(words) - 2, F.lit(0))), lambda i: F.concat(F.get(words, i - 1), F.lit(" "), F.get(words, i)))
    return load(spark, d, "benchmark").select("item_id", F.size(F.array_distinct(F.when(F.size(words) > 2, pairs).otherwise(F.array().cast("array<string>")))).alias("n"))


ADJ = f"(select u as id, list(v order by v) as nbrs, list(w order by v) as ws from ({PS}) group by u)"


def adj(spark, d):
    from .relational import ps_edges

    both = ps_edges(spark, d).groupBy(F.col("u").alias("id")).agg(F.array_sort(F.collect_list(F.struct("v", "w"))).alias("x"))
    return both.select("id", F.col("x.v").alias("nbrs"), F.col("x.w").alias("ws"))


@query("fn_array_relabel", f"select id, array_to_string(list_sort(list_distinct(list_transform(nbrs, lambda x: x % 7))), ',') as supers from {ADJ}")
def fn_array_relabel(spark, d):
    return adj(spark, d).select("id", F.array_join(F.array_sort(F.array_distinct(F.transform("nbrs", lambda x: x % 7))), ",").alias("supers"))


@query("fn_array_filter_loops", f"select id, len(list_filter(nbrs, lambda x: x % 7 <> id % 7))::int as n from {ADJ}")
def fn_array_filter_loops(spark, d):
    return adj(spark, d).select("id", F.size(F.filter("nbrs", lambda x: x % 7 != F.col("id") % 7)).alias("n"))


@query("fn_array_merge", f"select id % 5 as super, len(list_distinct(flatten(list(nbrs))))::int as n from {ADJ} group by 1")
def fn_array_merge(spark, d):
    return adj(spark, d).groupBy((F.col("id") % 5).alias("super")).agg(F.size(F.array_distinct(F.flatten(F.collect_list("nbrs")))).alias("n"))


@query("fn_array_min", f"select id, list_min(ws) as least, list_sum(ws)::bigint as total, len(list_filter(ws, lambda x: x > 9000000)) > 0 as heavy from {ADJ}")
def fn_array_min(spark, d):
    return adj(spark, d).select("id", F.array_min("ws").alias("least"), F.aggregate("ws", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.exists("ws", lambda x: x > 9000000).alias("heavy"))


@query("fn_map_lookup", "select n_nationkey, r_name as region from nation join region on n_regionkey = r_regionkey")
def fn_map_lookup(spark, d):
    look = load(spark, d, "region").agg(F.map_from_entries(F.collect_list(F.struct("r_regionkey", "r_name"))).alias("m"))
    return load(spark, d, "nation").join(F.broadcast(look)).select("n_nationkey", F.element_at("m", F.col("n_regionkey")).alias("region"))


@query("fn_map_entries", "select n_regionkey, count(*) filter (n_nationkey > 10)::int as high, string_agg(n_nationkey::varchar, ',' order by n_nationkey) as ids from nation group by 1")
def fn_map_entries(spark, d):
    m = load(spark, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m"))
    return m.select("n_regionkey", F.size(F.map_filter("m", lambda k, v: k > 10)).alias("high"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("ids"))


@query("fn_json", "select event_id, json_extract_string(props, '$.k')::int as k from events")
def fn_json(spark, d):
    return load(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("fn_json_path", "select event_id, json_extract_string(props, '$.k') as k from events")
def fn_json_path(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("fn_struct", f"select l_orderkey, l_linenumber, {tables.PRICE} as w from lineitem")
def fn_struct(spark, d):
    e = F.struct(F.struct("l_orderkey", "l_linenumber").alias("id"), tables.cents("l_extendedprice").alias("w"))
    return load(spark, d, "lineitem").select(e.alias("e")).select("e.id.l_orderkey", "e.id.l_linenumber", "e.w")


@query("fn_decimal_key", f"select l_orderkey, l_linenumber, ({tables.PRICE}::hugeint * 10000000000000000000 + l_orderkey)::varchar as key from lineitem")
def fn_decimal_key(spark, d):
    from ..schema import packed_key

    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", packed_key(tables.cents("l_extendedprice"), F.col("l_orderkey")).cast("string").alias("key"))


@query("fn_md5", "select p_partkey, md5(p_name) as h from part")
def fn_md5(spark, d):
    return load(spark, d, "part").select("p_partkey", F.md5("p_name").alias("h"))


VECTORS = "embeddings a join embeddings b on b.vec_id = a.vec_id + 1"


def neighbours(spark, d):
    e = load(spark, d, "embeddings")
    return e.select(F.col("vec_id").alias("u"), F.col("embedding").alias("x")).join(e.select((F.col("vec_id") - 1).alias("u"), F.col("embedding").alias("y")), "u")


@query("fn_l2", f"select a.vec_id as u, round(list_distance(a.embedding::double[], b.embedding::double[]), 6) as w from {VECTORS}")
def fn_l2(spark, d):
    return neighbours(spark, d).select("u", F.round(scalars.l2(F.col("x"), F.col("y")), 6).alias("w"))


@query("fn_dot", f"select a.vec_id as u, round(list_dot_product(a.embedding::double[], b.embedding::double[]), 6) as p, round(list_cosine_similarity(a.embedding::double[], b.embedding::double[]), 6) as c from {VECTORS}")
def fn_dot(spark, d):
    return neighbours(spark, d).select("u", F.round(scalars.dot(F.col("x"), F.col("y")), 6).alias("p"), F.round(scalars.cosine(F.col("x"), F.col("y")), 6).alias("c"))


@query("udf_vector_l2", f"select a.vec_id as u, round(list_distance(a.embedding::double[], b.embedding::double[]), 6) as w from {VECTORS}")
def udf_vector_l2(spark, d):
    udfs.register_sql(spark)
    return neighbours(spark, d).select("u", F.round(udfs.vector_l2()("x", "y"), 6).alias("w"))


@query("udf_sql_mix", f"select c_custkey as u, {scalars.mix_sql('c_custkey', 'c_custkey + 1', 42)}::bigint as h from customer")
def udf_sql_mix(spark, d):
    udfs.register_sql(spark)
    return spark.sql("select c_custkey as u, mix(c_custkey, c_custkey + 1, 42L) as h from {t}", t=load(spark, d, "customer"))


@query("udaf_forest_weight", "select n_regionkey, sum(n_nationkey)::bigint as weight from nation group by 1")
def udaf_forest_weight(spark, d):
    udfs.register_sql(spark)
    star = load(spark, d, "nation").select("n_regionkey", (F.col("n_nationkey").cast("long") * 2).alias("u"), (F.col("n_regionkey").cast("long") * 2 + 1).alias("v"), F.col("n_nationkey").cast("long").alias("w"))
    return star.groupBy("n_regionkey").agg(udfs.forest_weight()("u", "v", "w").alias("weight"))


@query("udtf_msf", "select least(n_nationkey * 2, n_regionkey * 2 + 1)::bigint as u, greatest(n_nationkey * 2, n_regionkey * 2 + 1)::bigint as v, n_nationkey::bigint as w from nation")
def udtf_msf(spark, d):
    udfs.register_sql(spark)
    from .relational import pairs

    edges = pairs(tables.nation_region(spark, d))
    edges.createOrReplaceTempView("msf_input")
    return spark.sql("select u, v, w from msf(table(msf_input) with single partition)")


@query("source_graphgen", f"select u, v from ({generated.FAMILIES['mesh2d'].edges_sql()})")
def source_graphgen(spark, d):
    """The data source's mesh over the orders, a square of them, as far as their keys begin an edge."""
    from ..sources.files import register_source

    register_source(spark)
    keys = load(spark, d, "orders").select(F.col("o_orderkey").alias("u"))
    mesh = spark.read.format("graphgen").option("family", "mesh2d").option("side", str(isqrt(keys.count()))).load()
    return mesh.join(keys, "u", "left_semi").select("u", "v")
