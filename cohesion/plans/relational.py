"""Relational, window, set and streaming operators around the methods, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import cliques, graph, lister
from ..functions.shared import keep as files_keep
from ..sources import files
from ..streaming import events as stream
from .catalogue import NAV, TRI, USER, _edges, nav_link, user_coactive


def _t(spark, d, name):
    return spark.read.parquet(f"{d}/{name}.parquet")


def _price(x="l_extendedprice"):
    return F.col(x) * (1 - F.col("l_discount"))


def _grouped(spark, d, how):
    x = _t(spark, d, "nation").join(_t(spark, d, "customer"), F.col("n_nationkey") == F.col("c_nationkey"))
    g = getattr(x, how)("n_regionkey", "c_mktsegment")
    return g.agg(F.grouping_id().cast("long").alias("gid"), F.count(F.lit(1)).alias("customers"))


def _asof(spark, d):
    """The last error (event) of the user before each purchase: one sort by user and time, no range join."""
    e = _t(spark, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("before", F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "before")


def _range_join(spark, d):
    """Events of a user within ten minutes after an error, by ten-minute buckets."""
    e = _t(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "event_type")
    size = 600_000_000
    a = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", F.col("at").alias("t0")).withColumn("bin", F.explode(F.array(F.floor(F.col("t0") / size), F.floor(F.col("t0") / size) + 1)))
    b = e.withColumn("bin", F.floor(F.col("at") / size))
    return b.join(a, ["user_id", "bin"]).where((F.col("at") > F.col("t0")) & (F.col("at") <= F.col("t0") + size)).select("error_id", "event_id")


def _sink(spark, d, how):
    """Orders by priority written in a layout, partly replaced or joined, and counted back."""
    x = _t(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    if how == "bucketed":
        name = f"orders_by_customer_{files.fresh(spark, 'b')[-32:]}"
        y = files.write_bucketed(x, name, "o_custkey", 8)
        return y.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("orders"))
    path = files.fresh(spark, "by-priority")
    files.write_partitioned(x, path, "o_orderpriority")
    if how == "overwrite":
        files.overwrite_partitions(x.where("o_orderpriority = '1-URGENT' and o_orderkey % 2 = 0"), path, "o_orderpriority")
    return spark.read.parquet(path).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("o_orderkey").alias("keys"))


def _lateral(spark, d):
    """The two most expensive lines of each order, by a lateral join."""
    o = _t(spark, d, "orders").where("o_orderkey <= 500").select("o_orderkey").distinct()
    li = _t(spark, d, "lineitem").groupBy("l_orderkey", "l_partkey").agg(F.max("l_extendedprice").alias("price"))
    top = li.where(F.col("l_orderkey") == F.col("o_orderkey").outer()).orderBy(F.desc("price"), "l_partkey").limit(2)
    return o.lateralJoin(top).select("o_orderkey", "l_partkey", "price")


def _outer(spark, d, how):
    c, o = _t(spark, d, "customer").select("c_custkey", "c_mktsegment").where("c_custkey % 3 > 0"), _t(spark, d, "orders").select("o_orderkey", "o_custkey").where("o_custkey % 3 < 2")
    return c.join(o, c.c_custkey == o.o_custkey, how).groupBy("c_mktsegment").agg(F.count("o_orderkey").alias("orders"), F.count("c_custkey").alias("customers"), F.count(F.lit(1)).alias("n"))


def _grouping_sets(spark, d):
    x = _t(spark, d, "nation").join(_t(spark, d, "customer"), F.col("n_nationkey") == F.col("c_nationkey"))
    g = x.groupingSets([[F.col("n_regionkey")], [F.col("c_mktsegment")], []], F.col("n_regionkey"), F.col("c_mktsegment"))
    return g.agg(F.grouping_id().cast("long").alias("gid"), F.count(F.lit(1)).alias("customers"))


def _cosine(spark, d, arrow):
    """Cosine of each vector with itself turned by one place, by a row-wise or an Arrow function."""
    import pandas as pd

    def one(v):
        n = sum(float(x) * float(x) for x in v)
        return round(sum(float(a) * float(b) for a, b in zip(v, [*v[1:], v[0]])) / n, 4)

    f = F.pandas_udf(lambda s: pd.Series([one(v.tolist()) for v in s]), "double") if arrow else F.udf(one, "double")
    return _t(spark, d, "embeddings").select("vec_id", f("embedding").alias("cosine"))


def _kernel_group(spark, d):
    """Sum and count of a customer's orders by a grouped kernel."""
    import pandas as pd

    def run(f):
        return pd.DataFrame({"o_custkey": [int(f["o_custkey"].iloc[0])], "n": [len(f)], "total": [round(float(f["o_totalprice"].sum()), 2)]})

    return _t(spark, d, "orders").select("o_custkey", "o_totalprice").groupBy("o_custkey").applyInPandas(run, "o_custkey long, n long, total double")


def clique_function(k: int):
    """A table function that lists the k-cliques of one root from its row of cliques.egos."""

    @F.udtf(returnType="members array<long>")
    class Cliques:
        def eval(self, u, outs, inner):
            if u is not None and len(outs) >= k - 1:
                for path in lister.each(lister.masks(list(outs), [list(n) for n in inner]), k - 1, lister.picks("forward")):
                    yield (sorted([u, *(outs[j] for j in path)]),)

    return Cliques


def _by_function(spark, d):
    cliques.egos(nav_link(spark, d)).createOrReplaceTempView("ego_rows")
    spark.udtf.register("cliques3", clique_function(3))
    return spark.sql("SELECT c.members[0] AS m1, c.members[1] AS m2, c.members[2] AS m3 FROM ego_rows r, LATERAL cliques3(r.u, r.outs, r.inner) c")


def _reach(spark, d):
    """Vertices that the first one reaches, by a loop over the newly reached."""
    e = nav_link(spark, d)
    both = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    seen = new = spark.createDataFrame([(1,)], "v long")
    while not new.isEmpty():
        new = files_keep(both.join(new, F.col("src") == F.col("v"), "left_semi").select(F.col("dst").alias("v")).distinct().join(seen, "v", "left_anti"))
        seen = files_keep(seen.unionByName(new))
    return seen


QUERIES = {
    "proj_filter": lambda s, d: _t(s, d, "lineitem").where("l_quantity > 45 and l_returnflag in ('A', 'R')").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(_price()), 2).alias("revenue")),
    "case_bucket": lambda s, d: _t(s, d, "customer").groupBy(F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "small").otherwise("large").alias("class")).agg(F.count(F.lit(1)).alias("n")),
    "join_inner": lambda s, d: _t(s, d, "orders").join(_t(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")),
    "join_sortmerge": lambda s, d: _t(s, d, "lineitem").hint("merge").join(_t(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n")),
    "join_shuffle_hash": lambda s, d: _t(s, d, "lineitem").join(_t(s, d, "part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")),
    "join_left": lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders")),
    "join_semi": lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey"),
    "join_anti": lambda s, d: _t(s, d, "orders").join(_t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"),
    "join_asof": _asof,
    "join_range": _range_join,
    "agg_distinct": lambda s, d: _t(s, d, "lineitem").groupBy("l_orderkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers")),
    "agg_minby": lambda s, d: _t(s, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest")),
    "agg_cube": lambda s, d: _grouped(s, d, "cube"),
    "agg_rollup": lambda s, d: _grouped(s, d, "rollup"),
    "agg_pivot": lambda s, d: _t(s, d, "events").groupBy("user_id").pivot("event_type", ["error", "purchase"]).agg(F.count(F.lit(1))).na.fill(0),
    "win_rank": lambda s, d: _t(s, d, "customer").select("c_custkey", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")).cast("long").alias("rn"), F.rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).cast("long").alias("rk")),
    "win_lag": lambda s, d: _t(s, d, "events").select("event_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("previous")),
    "topk_group": lambda s, d: _t(s, d, "orders").withColumn("rn", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")).cast("long")).where("rn <= 3").select("o_orderpriority", "o_orderkey", "rn"),
    "set_except": lambda s, d: _t(s, d, "part").select(F.col("p_partkey").alias("k")).exceptAll(_t(s, d, "lineitem").select(F.col("l_partkey").alias("k")).distinct()),
    "set_intersect": lambda s, d: _t(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(_t(s, d, "supplier").select(F.col("s_nationkey").alias("k"))),
    "json_field": lambda s, d: _t(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n")),
    "stream_hourly": stream.hourly,
    "stream_sliding": stream.sliding,
    "stream_session": stream.sessions,
    "stream_dedup": stream.deduplicated,
    "stream_edges": stream.coactive_edges,
    "stream_user_state": stream.user_totals,
    "stream_levelling": stream.levelled,
    "src_csv_edges": lambda s, d: files.through(user_coactive(s, d), "csv"),
    "src_json_lines": lambda s, d: files.through(user_coactive(s, d), "json"),
    "src_orc": lambda s, d: files.through(user_coactive(s, d), "orc"),
    "src_text": lambda s, d: files.through(user_coactive(s, d), "text"),
    "src_inline": lambda s, d: cliques.count(graph.project(_t(s, d, "lineitem").join(s.createDataFrame([(1,), (2,), (3,), (4,)], "l_linenumber int"), "l_linenumber"), "l_orderkey", "l_partkey", 1).select("src", "dst"), 3),
    "sink_partitioned": lambda s, d: _sink(s, d, "partitioned"),
    "sink_bucketed": lambda s, d: _sink(s, d, "bucketed"),
    "sink_overwrite_partition": lambda s, d: _sink(s, d, "overwrite"),
    "join_nested_loop": lambda s, d: _t(s, d, "nation").select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("r")).join(F.broadcast(_t(s, d, "nation").select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("q"))), F.expr("a < b AND r < q")).select("a", "b"),
    "join_interval": lambda s, d: _t(s, d, "orders").join(_t(s, d, "lineitem"), F.expr("o_orderkey = l_orderkey AND l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 30 DAYS")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n")),
    "join_self_lt": lambda s, d: graph.project(_t(s, d, "lineitem"), "l_orderkey", "l_suppkey", 3),
    "join_right": lambda s, d: _outer(s, d, "right"),
    "join_full": lambda s, d: _outer(s, d, "full"),
    "join_lateral": _lateral,
    "agg_hash": lambda s, d: _t(s, d, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity")),
    "agg_sort": lambda s, d: _t(s, d, "customer").groupBy("c_nationkey").agg(F.min("c_name").alias("first"), F.max("c_name").alias("last")),
    "agg_multi_distinct": lambda s, d: _t(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey", "l_returnflag").alias("pairs")),
    "agg_approx_distinct": lambda s, d: _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")),
    "agg_collect": lambda s, d: user_coactive(s, d).groupBy("src").agg(F.array_join(F.sort_array(F.collect_set("dst")), ",").alias("outs")),
    "agg_bool": lambda s, d: _t(s, d, "orders").groupBy("o_custkey").agg(F.bool_and(F.col("o_totalprice") > 1000).alias("all_large"), F.bool_or(F.col("o_orderstatus") == "O").alias("any_open")),
    "agg_stats": lambda s, d: _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.expr("percentile(l_quantity, 0.9)"), 6).alias("p90")),
    "agg_grouping_sets": _grouping_sets,
    "agg_filter_clause": lambda s, d: _t(s, d, "events").groupBy("user_id").agg(F.expr("count(*) FILTER (WHERE event_type = 'error')").alias("errors"), F.expr("count_if(value > 50)").alias("high")),
    "win_dist": lambda s, d: _t(s, d, "supplier").select("s_suppkey", F.round(F.percent_rank().over(Window.partitionBy("s_nationkey").orderBy("s_acctbal")), 6).alias("p"), F.round(F.cume_dist().over(Window.partitionBy("s_nationkey").orderBy("s_acctbal")), 6).alias("c"), F.ntile(4).over(Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")).cast("long").alias("q")),
    "win_running": lambda s, d: _t(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)), 2).alias("so_far")),
    "win_range_frame": lambda s, d: _t(s, d, "events").select("event_id", F.round(F.sum("value").over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)), 4).alias("last_hour")),
    "win_first_last": lambda s, d: _t(s, d, "orders").select("o_custkey", *[f("o_orderstatus").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias(n) for f, n in ((F.first_value, "first"), (F.last_value, "last"))]).distinct(),
    "topk_global": lambda s, d: graph.degrees(user_coactive(s, d)).orderBy(F.desc("deg"), "v").limit(10),
    "offset_page": lambda s, d: _t(s, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").offset(20).limit(10).select("p_partkey"),
    "set_union": lambda s, d: _t(s, d, "customer").select(F.col("c_nationkey").alias("k")).union(_t(s, d, "supplier").select(F.col("s_nationkey").alias("k"))).distinct(),
    "set_intersect_all": lambda s, d: _t(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersectAll(_t(s, d, "supplier").select(F.col("s_nationkey").alias("k"))),
    "str_functions": lambda s, d: _t(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "//([^/?#]+)", 1)).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"), F.substring("url", 1, 8).alias("head"), F.levenshtein(F.substring("url", 1, 12), F.lit("http://www.a")).alias("far"), F.size(F.split("url", "/")).alias("parts"), F.concat_ws("-", F.lit("p"), F.col("page_id").cast("string")).alias("name")),
    "date_functions": lambda s, d: _t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("start"), F.datediff(F.lit("2000-01-01").cast("date"), F.col("o_orderdate").cast("date")).cast("long").alias("days"), F.date_format(F.col("o_orderdate") + F.expr("INTERVAL 36 HOURS"), "yyyy-MM-dd HH").alias("later")),
    "math_functions": lambda s, d: _t(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.least("l_quantity", F.lit(10.0)).alias("low"), F.greatest("l_discount", "l_tax").alias("high"), F.ceil("l_quantity").cast("long").alias("up"), F.round(F.sqrt("l_quantity"), 6).alias("root"), F.round(F.log("l_quantity"), 6).alias("ln"), F.pmod("l_partkey", F.lit(7)).cast("long").alias("mod"), F.expr("aggregate(sequence(0, 2), 1D, (a, j) -> a * (l_linenumber - j) / (j + 1))").alias("over3")),
    "arr_functions": lambda s, d: _t(s, d, "embeddings").select("vec_id", F.expr("slice(embedding, 1, 4)").alias("x")).select("vec_id", F.expr("size(filter(x, e -> e > 0))").alias("positive"), F.expr("round(aggregate(transform(x, e -> double(e) * e), 0D, (a, e) -> a + e), 6)").alias("sum2"), F.expr("round(aggregate(zip_with(x, reverse(x), (a, b) -> double(a) * b), 0D, (a, e) -> a + e), 6)").alias("turned"), F.expr("size(array_intersect(sequence(1, 10), sequence(5, cast(5 + vec_id % 9 as int))))").alias("both"), F.expr("array_join(array_except(sequence(1, 4), array(2, cast(vec_id % 4 as int))), ',')").alias("rest")),
    "arr_explode": lambda s, d: _t(s, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "x")).groupBy("pos").agg(F.count_if(F.col("x") > 0).alias("positive")),
    "map_json": lambda s, d: _t(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"), F.map_from_entries(F.array(*[F.struct(F.lit(k).alias("k"), F.col(c).alias("v")) for k, c in (("a", "user_id"), ("b", "event_id"))]))["b"].alias("b"), F.to_json(F.struct(F.col("user_id").alias("u"))).alias("j")),
    "udf_scalar": lambda s, d: _cosine(s, d, False),
    "udf_arrow": lambda s, d: _cosine(s, d, True),
    "udaf_grouped": _kernel_group,
    "udtf_cliques": _by_function,
    "recursive_reach": _reach,
}

_COS = "SELECT vec_id, round(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(list_concat(embedding[2:], [embedding[1]]) AS DOUBLE[])) / list_dot_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[])), 4) AS cosine FROM embeddings"
_CUBE = "SELECT n_regionkey, c_mktsegment, CAST(grouping(n_regionkey, c_mktsegment) AS BIGINT) AS gid, count(*) AS customers FROM nation JOIN customer ON n_nationkey = c_nationkey GROUP BY {}(n_regionkey, c_mktsegment)"

SQL = {
    "proj_filter": "SELECT l_returnflag, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem WHERE l_quantity > 45 AND l_returnflag IN ('A', 'R') GROUP BY l_returnflag",
    "case_bucket": "SELECT CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'small' ELSE 'large' END AS class, count(*) AS n FROM customer GROUP BY 1",
    "join_inner": "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment",
    "join_sortmerge": "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority",
    "join_shuffle_hash": "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand",
    "join_left": "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey",
    "join_semi": "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)",
    "join_anti": "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)",
    "join_asof": "SELECT event_id, before FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'error' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM events) WHERE event_type = 'purchase'",
    "join_range": "SELECT a.event_id AS error_id, b.event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE WHERE a.event_type = 'error'",
    "agg_distinct": "SELECT l_orderkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_orderkey",
    "agg_minby": "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest FROM orders GROUP BY o_custkey",
    "agg_cube": _CUBE.format("CUBE"),
    "agg_rollup": _CUBE.format("ROLLUP"),
    "agg_pivot": "SELECT user_id, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY user_id",
    "win_rank": "SELECT c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS rn, rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS rk FROM customer",
    "win_lag": "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS previous FROM events",
    "topk_group": "SELECT o_orderpriority, o_orderkey, rn FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3",
    "set_except": "SELECT p_partkey AS k FROM part EXCEPT ALL SELECT DISTINCT l_partkey FROM lineitem",
    "set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "json_field": "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1",
    "stream_hourly": "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') AS hour, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT strftime(w, '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS w FROM events) GROUP BY ALL",
    "stream_session": "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS f FROM events)) GROUP BY user_id, g",
    "stream_dedup": "SELECT DISTINCT user_id, event_type FROM events",
    "stream_edges": USER.replace(">= 3)", ">= 1)") + " SELECT src, dst, w FROM raw",
    "stream_user_state": "SELECT user_id, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY user_id",
    "src_csv_edges": USER + " SELECT src, dst FROM e",
    "src_json_lines": USER + " SELECT src, dst FROM e",
    "src_orc": USER + " SELECT src, dst FROM e",
    "src_text": USER + " SELECT src, dst FROM e",
    "src_inline": _edges("SELECT l_orderkey AS g, l_partkey AS m FROM lineitem JOIN (VALUES (1), (2), (3), (4)) x(n) ON l_linenumber = n", 1) + TRI + " SELECT count(*) AS cliques FROM t",
    "sink_partitioned": "SELECT o_orderpriority, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders GROUP BY 1",
    "sink_bucketed": "SELECT o_custkey, count(*) AS orders FROM orders GROUP BY 1",
    "sink_overwrite_partition": "SELECT o_orderpriority, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders WHERE o_orderpriority <> '1-URGENT' OR o_orderkey % 2 = 0 GROUP BY 1",
    "join_nested_loop": "SELECT x.n_nationkey AS a, y.n_nationkey AS b FROM nation x JOIN nation y ON x.n_nationkey < y.n_nationkey AND x.n_regionkey < y.n_regionkey",
    "join_interval": "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 30 DAY GROUP BY 1",
    "join_self_lt": "WITH g AS (SELECT DISTINCT l_orderkey AS g, l_suppkey AS m FROM lineitem) SELECT a.m AS src, b.m AS dst, count(*) AS w FROM g a JOIN g b ON a.g = b.g AND a.m < b.m GROUP BY 1, 2 HAVING count(*) >= 3",
    **{f"join_{h}": f"SELECT c_mktsegment, count(o_orderkey) AS orders, count(c_custkey) AS customers, count(*) AS n FROM (SELECT * FROM customer WHERE c_custkey % 3 > 0) {h} JOIN (SELECT * FROM orders WHERE o_custkey % 3 < 2) ON c_custkey = o_custkey GROUP BY 1" for h in ("right", "full")},
    "join_lateral": "SELECT o_orderkey, l_partkey, price FROM (SELECT DISTINCT o_orderkey FROM orders WHERE o_orderkey <= 500), LATERAL (SELECT l_partkey, max(l_extendedprice) AS price FROM lineitem WHERE l_orderkey = o_orderkey GROUP BY l_partkey ORDER BY price DESC, l_partkey LIMIT 2)",
    "agg_hash": "SELECT l_suppkey, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY 1",
    "agg_sort": "SELECT c_nationkey, min(c_name) AS first, max(c_name) AS last FROM customer GROUP BY 1",
    "agg_multi_distinct": "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT (l_suppkey, l_returnflag)) AS pairs FROM lineitem",
    "agg_collect": USER + " SELECT src, array_to_string(list_sort(list(DISTINCT dst)), ',') AS outs FROM e GROUP BY src",
    "agg_bool": "SELECT o_custkey, bool_and(o_totalprice > 1000) AS all_large, bool_or(o_orderstatus = 'O') AS any_open FROM orders GROUP BY 1",
    "agg_stats": "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, round(quantile_cont(l_quantity, 0.9), 6) AS p90 FROM lineitem GROUP BY 1",
    "agg_grouping_sets": "SELECT n_regionkey, c_mktsegment, CAST(grouping(n_regionkey, c_mktsegment) AS BIGINT) AS gid, count(*) AS customers FROM nation JOIN customer ON n_nationkey = c_nationkey GROUP BY GROUPING SETS ((n_regionkey), (c_mktsegment), ())",
    "agg_filter_clause": "SELECT user_id, count(*) FILTER (event_type = 'error') AS errors, count(*) FILTER (value > 50) AS high FROM events GROUP BY 1",
    "win_dist": "SELECT s_suppkey, round(percent_rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal), 6) AS p, round(cume_dist() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal), 6) AS c, ntile(4) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey) AS q FROM supplier",
    "win_running": "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS so_far FROM orders",
    "win_range_frame": "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW), 4) AS last_hour FROM events",
    "win_first_last": "SELECT DISTINCT o_custkey, first_value(o_orderstatus) OVER w AS first, last_value(o_orderstatus) OVER w AS last FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "topk_global": USER + " SELECT v, count(*) AS deg FROM (SELECT src AS v FROM e UNION ALL SELECT dst FROM e) GROUP BY v ORDER BY deg DESC, v LIMIT 10",
    "offset_page": "SELECT p_partkey FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10 OFFSET 20",
    "set_union": "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier",
    "set_intersect_all": "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier",
    "str_functions": "SELECT page_id, lower(regexp_extract(url, '//([^/?#]+)', 1)) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS shape, substring(url, 1, 8) AS head, CAST(levenshtein(substring(url, 1, 12), 'http://www.a') AS INTEGER) AS far, CAST(len(string_split(url, '/')) AS INTEGER) AS parts, concat_ws('-', 'p', CAST(page_id AS VARCHAR)) AS name FROM pages",
    "date_functions": "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS start, date_diff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01') AS days, strftime(o_orderdate + INTERVAL 36 HOUR, '%Y-%m-%d %H') AS later FROM orders",
    "math_functions": "SELECT l_orderkey, l_linenumber, least(l_quantity, 10.0) AS low, greatest(l_discount, l_tax) AS high, CAST(ceil(l_quantity) AS BIGINT) AS up, round(sqrt(l_quantity), 6) AS root, round(ln(l_quantity), 6) AS ln, CAST(l_partkey % 7 AS BIGINT) AS mod, l_linenumber * (l_linenumber - 1) / CAST(2 AS DOUBLE) * (l_linenumber - 2) / 3 AS over3 FROM lineitem",
    "arr_functions": "SELECT vec_id, CAST(len(list_filter(x, lambda e: e > 0)) AS INTEGER) AS positive, round(list_sum(list_transform(x, lambda e: CAST(e AS DOUBLE) * e)), 6) AS sum2, round(2 * (CAST(x[1] AS DOUBLE) * x[4] + CAST(x[2] AS DOUBLE) * x[3]), 6) AS turned, CAST(len(list_intersect(range(1, 11), range(5, 6 + vec_id % 9))) AS INTEGER) AS both, array_to_string(list_filter([1, 2, 3, 4], lambda i: i <> 2 AND i <> vec_id % 4), ',') AS rest FROM (SELECT vec_id, embedding[1:4] AS x FROM embeddings)",
    "arr_explode": "SELECT CAST(pos - 1 AS INTEGER) AS pos, count(*) FILTER (x > 0) AS positive FROM (SELECT unnest(embedding) AS x, generate_subscripts(embedding, 1) AS pos FROM embeddings) GROUP BY 1",
    "map_json": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, event_id AS b, '{\"u\":' || user_id || '}' AS j FROM events",
    "udf_scalar": _COS, "udf_arrow": _COS,
    "udaf_grouped": "SELECT o_custkey, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1",
    "udtf_cliques": NAV + TRI + " SELECT a AS m1, b AS m2, c AS m3 FROM t",
    "recursive_reach": NAV.replace("WITH", "WITH RECURSIVE", 1) + ", nb AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e), rc AS (SELECT CAST(1 AS BIGINT) AS v UNION SELECT nb.dst FROM rc JOIN nb ON nb.src = rc.v) SELECT v FROM rc",
}
