"""Queries of the operators around the methods: sources, joins, aggregates, windows, functions and user code."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from ..functions import stats
from ..operators import boxes as bx
from ..plans import register
from ..sources import generator as gen
from ..sources import mixture_source
from ..sources import points as pts
from .registry import by_sql, query, r, table


def _round_trip(df, kind: str):
    path = f"{pts.shared_dir(df.sparkSession)}/autok-io-{uuid.uuid4().hex}"
    df.write.format(kind).option("header", True).save(path)
    return df.sparkSession.read.format(kind).option("header", True).schema(df.schema).load(path)


# ---------------------------------------------------------------- sources


@query("SELECT l_returnflag, count(*) AS n, round(avg(l_quantity),6) AS q FROM lineitem WHERE l_discount > 0.05 AND l_quantity < 24 GROUP BY 1")
def s01_parquet_scan(spark, sf):
    rows = table(spark, sf, "lineitem").select("l_returnflag", "l_quantity", "l_discount").where((F.col("l_discount") > 0.05) & (F.col("l_quantity") < 24))
    return rows.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), r(F.avg("l_quantity"), 6).alias("q"))


@query("SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def s02_csv_json_orc(spark, sf):
    nation = _round_trip(_round_trip(table(spark, sf, "nation"), "csv"), "orc")
    return nation.join(_round_trip(table(spark, sf, "region"), "json"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@query("SELECT l_returnflag AS leaf, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' GROUP BY 1")
def s03_partitioned_sink(spark, sf):
    path = f"{pts.shared_dir(spark)}/autok-io-{uuid.uuid4().hex}"
    table(spark, sf, "lineitem").select("l_orderkey", F.col("l_returnflag").alias("leaf")).write.partitionBy("leaf").parquet(path)
    return spark.read.parquet(path).where("leaf = 'R'").groupBy("leaf").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT c_custkey AS id, c_custkey*c_custkey AS square FROM customer")
def s04_range_source(spark, sf):
    """The range of the customers' keys as a source, met by those that are there."""
    c = table(spark, sf, "customer").select(F.col("c_custkey").cast("long").alias("key"))
    low, high = c.agg(F.min("key"), F.max("key")).first()
    rows = spark.range(low or 0, (-1 if high is None else high) + 1)
    return rows.join(c, F.col("id") == F.col("key")).select("id", (F.col("id") * F.col("id")).alias("square"))


@query("SELECT label, count(*) AS n, round(avg(f0),4) AS g0, round(avg(f1),4) AS g1 FROM (" + gen.sql(gen.mixture("mix5_2d")) + ") p GROUP BY 1")
def s05_mixture_data_source(spark, sf):
    """The source draws for the range of the orders' keys; the points of the orders that are there are summed up."""
    mixture_source.register(spark)
    o = table(spark, sf, "orders").select(F.col("o_orderkey").alias("point_id"))
    high = o.agg(F.max("point_id")).first()[0]
    n = 0 if high is None else high + 1
    rows = spark.read.format("planted").option("mixture", "mix5_2d").option("rows", n).option("parts", max(4, n // 50_000)).load().join(o, "point_id")
    return rows.groupBy("label").agg(F.count(F.lit(1)).alias("n"), r(F.avg("f0"), 4).alias("g0"), r(F.avg("f1"), 4).alias("g1"))


@query("SELECT event_id FROM events WHERE ('0x'||substr(md5('u0:'||cast(event_id AS VARCHAR)),1,8))::BIGINT < 429496729")
def s06_hash_sample(spark, sf):
    return pts.sample(table(spark, sf, "events"), "event_id", 100_000, portable=True).select("event_id")


# ---------------------------------------------------------------- projections and filters

by_sql("p01_arithmetic", "SELECT o_orderkey, round(o_totalprice * 0.5 + 1, 3) AS x, CAST(floor(o_totalprice) AS BIGINT) % 7 AS m FROM orders", "orders")
by_sql("p02_box_predicate", "SELECT count(*) AS n FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_discount BETWEEN 0.02 AND 0.06 AND l_tax BETWEEN 0.0 AND 0.05", "lineitem")
by_sql("p03_predicates", "SELECT p_type, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'mid' ELSE 'large' END AS c, count(*) AS n FROM part WHERE p_brand IN ('Brand#1', 'Brand#2', 'Brand#11', 'Brand#12') OR p_name LIKE '%1%' OR p_type IS NULL GROUP BY 1, 2", "part")


@query("SELECT point_id, round(f0,6) AS f0, round(f1,6) AS f1 FROM (SELECT o_orderkey AS point_id, (o_totalprice-avg(o_totalprice) OVER ())/stddev_pop(o_totalprice) OVER () AS f0, (o_totalprice-min(o_totalprice) OVER ())/(max(o_totalprice) OVER () - min(o_totalprice) OVER ()) AS f1 FROM orders)")
def p04_scaling(spark, sf):
    o = table(spark, sf, "orders")
    z = pts.assemble(o, pts.FeatureSpec(("o_totalprice",), "o_orderkey", None, "zscore")).select("point_id", "f0")
    m = pts.assemble(o, pts.FeatureSpec(("o_totalprice",), "o_orderkey", None, "minmax")).select("point_id", F.col("f0").alias("f1"))
    return z.join(m, "point_id").select("point_id", r("f0", 6).alias("f0"), r("f1", 6).alias("f1"))


by_sql("p05_weights", "SELECT l_quantity, l_discount, count(*) AS weight FROM lineitem GROUP BY 1, 2", "lineitem")


@query("SELECT point_id, row_number() OVER () AS dummy, class_id FROM (SELECT vec_id AS point_id, dense_rank() OVER (ORDER BY label) - 1 AS class_id FROM embeddings)".replace("row_number() OVER () AS dummy, ", ""))
def p06_class_numbers(spark, sf):
    e = table(spark, sf, "embeddings").select(F.col("vec_id").alias("point_id"), "label")
    return pts.class_numbers(e).select("point_id", F.col("class_id").cast("long").alias("class_id"))


# ---------------------------------------------------------------- joins


@query("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def j01_broadcast_join(spark, sf):
    return table(spark, sf, "customer").join(F.broadcast(table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderpriority, count(*) AS n, round(sum(l_extendedprice)/1e6,4) AS price_m FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def j02_shuffle_joins(spark, sf):
    o, line = table(spark, sf, "orders").select("o_orderkey", "o_orderpriority"), table(spark, sf, "lineitem").select("l_orderkey", "l_extendedprice")
    a = o.hint("shuffle_hash").join(line, F.col("o_orderkey") == F.col("l_orderkey"))
    return a.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), r(F.sum("l_extendedprice") / 1e6, 4).alias("price_m"))


by_sql("j03_theta_join", "SELECT a.r_name AS x, b.r_name AS y FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey", "region")


@query("SELECT b.lo, count(*) AS n FROM events JOIN (SELECT unnest([0,10,30,70,150])::DOUBLE AS lo, unnest([10,30,70,150,100000])::DOUBLE AS hi) b ON value >= lo AND value < hi GROUP BY 1")
def j04_range_join(spark, sf):
    # Intervals are cut to cells of one width, so the join is by equality on the cell.
    w, last = 10.0, 400
    b = spark.createDataFrame([(0.0, 10.0), (10.0, 30.0), (30.0, 70.0), (70.0, 150.0), (150.0, 100000.0)], "lo double, hi double")
    b = b.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / w), F.least(F.lit(last), F.floor(F.col("hi") / w)))))
    e = table(spark, sf, "events").select("value", F.least(F.lit(last), F.floor(F.col("value") / w)).alias("cell"))
    return e.join(F.broadcast(b), "cell").where("value >= lo and value < hi").groupBy("lo").agg(F.count(F.lit(1)).alias("n"))


by_sql("j05_semi_anti", "SELECT lang, count(*) AS n, 'labelled' AS kind FROM documents WHERE doc_id IN (SELECT doc_id FROM labels) GROUP BY 1 UNION ALL SELECT lang, count(*) AS n, 'not' AS kind FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id) GROUP BY 1", "documents labels")
by_sql("j06_outer_joins", "SELECT coalesce(a.k, b.k) AS k, a.n AS left_n, b.n AS right_n FROM (SELECT o_custkey % 20 AS k, count(*) AS n FROM orders WHERE o_custkey % 20 < 12 GROUP BY 1) a FULL OUTER JOIN (SELECT c_custkey % 20 AS k, count(*) AS n FROM customer WHERE c_custkey % 20 > 8 GROUP BY 1) b ON a.k = b.k", "orders customer")


@query("WITH e AS (SELECT user_id, ts, event_id, event_type, last_value(CASE WHEN event_type='purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prior FROM events) SELECT event_id, prior FROM e WHERE event_type='click'")
def j07_as_of_join(spark, sf):
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    e = table(spark, sf, "events").withColumn("prior", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w))
    return e.where("event_type = 'click'").select("event_id", "prior")


by_sql("j08_unordered_pairs", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey", "supplier")
by_sql("j09_star", "SELECT n_name, p_type, count(*) AS n, round(sum(l_extendedprice)/1e3,3) AS price_k FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2", "lineitem orders customer nation part")


@query("SELECT vec_id, dim, round(v,6) AS v FROM (SELECT vec_id, unnest(range(64))::INTEGER AS dim, unnest(embedding)::DOUBLE AS v FROM embeddings)")
def j10_lateral_explode(spark, sf):
    return table(spark, sf, "embeddings").select("vec_id", F.posexplode("embedding").alias("dim", "v")).select("vec_id", "dim", r(F.col("v").cast("double"), 6).alias("v"))


# ---------------------------------------------------------------- aggregates

by_sql("a01_hash_aggregate", "SELECT l_shipdate, count(*) AS n, round(sum(l_quantity),2) AS q FROM lineitem GROUP BY 1", "lineitem")


@query("SELECT conv_id, string_agg(role, ',' ORDER BY turn) AS roles FROM conversations GROUP BY 1")
def a02_ordered_collect(spark, sf):
    return table(spark, sf, "conversations").groupBy("conv_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]), ",").alias("roles"))


by_sql("a03_count_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY 1", "events")


@query("SELECT event_type, true AS users_near, true AS median_near, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def a04_approximate(spark, sf):
    """Approximate counts within 10 % and approximate medians within 2 % of the ranks of the exact ones."""
    near = lambda a, b, share: F.abs(a - b) <= share * F.greatest(F.abs(b), F.lit(1.0))
    exact, approx = F.count_distinct("user_id"), F.approx_count_distinct("user_id")
    rank = F.percentile_approx("value", F.array(*map(F.lit, (0.48, 0.5, 0.52))))
    out = table(spark, sf, "events").groupBy("event_type").agg(exact.alias("users"), approx.alias("about"), F.median("value").alias("m"), rank.alias("q"))
    return out.select("event_type", near(F.col("about"), F.col("users"), 0.1).alias("users_near"), F.col("m").between(F.col("q")[0], F.col("q")[2]).alias("median_near"), "users")


by_sql("a05_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP(l_returnflag, l_linestatus)", "lineitem")
by_sql("a05_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE(l_returnflag, l_linestatus)", "lineitem")
by_sql("a05_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", "orders")


@query("SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus='F') AS \"F\", count(*) FILTER (WHERE l_linestatus='O') AS \"O\" FROM lineitem GROUP BY 1")
def a06_pivot(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().fillna(0)


@query("SELECT l_returnflag, round(var_pop(l_quantity),5) AS var, round(stddev_samp(l_tax),7) AS dev, round(corr(l_quantity,l_extendedprice),5) AS cor, round(regr_slope(l_extendedprice,l_quantity),4) AS slope, round(covar_pop(l_quantity,l_extendedprice)/1e3,4) AS cov_k FROM lineitem GROUP BY 1")
def a07_moments(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(r(F.var_pop("l_quantity")).alias("var"), r(F.stddev_samp("l_tax"), 7).alias("dev"), r(F.corr("l_quantity", "l_extendedprice")).alias("cor"), r(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), r(F.covar_pop("l_quantity", "l_extendedprice") / 1e3, 4).alias("cov_k"))


@query("SELECT c_mktsegment, max_by(c_custkey, c_acctbal) AS richest, min_by(c_custkey, c_acctbal) AS poorest FROM customer GROUP BY 1")
def a08_max_by(spark, sf):
    """Of equal balances the smallest key counts; Spark's own functions take whichever row comes last."""
    held = F.col("c_acctbal").isNotNull() & F.col("c_custkey").isNotNull()
    top = F.max(F.when(held, F.struct("c_acctbal", (-F.col("c_custkey")).alias("key"))))
    low = F.min(F.when(held, F.struct("c_acctbal", "c_custkey")))
    return table(spark, sf, "customer").groupBy("c_mktsegment").agg((-top["key"]).alias("richest"), low["c_custkey"].alias("poorest"))


by_sql("a09_filtered_having", "SELECT source, count(*) FILTER (WHERE lang = 'en') AS en, count(*) AS n FROM documents GROUP BY 1 HAVING count(*) > 10", "documents")

# ---------------------------------------------------------------- windows and sorts

by_sql("v01_ranking", "SELECT o_orderkey, row_number() OVER w AS rn, ntile(4) OVER w AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)", "orders")
by_sql("v02_analytic", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)", "events")
by_sql("v03_frames", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 5) AS moving, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS running FROM events", "events")
by_sql("v04_partition_totals", "SELECT l_returnflag, l_linestatus, n, sum(n) OVER (PARTITION BY l_returnflag) AS total FROM (SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY 1, 2) t", "lineitem")
by_sql("o01_sort_nulls", "SELECT event_id, p FROM (SELECT event_id, CASE WHEN event_type = 'purchase' THEN value END AS p FROM events) t ORDER BY p ASC NULLS LAST, event_id LIMIT 50", "events")
by_sql("o02_top_k", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25 OFFSET 5", "orders")
by_sql("o03_top_k_per_group", "SELECT o_orderpriority, o_orderkey FROM (SELECT o_orderpriority, o_orderkey, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) t WHERE k <= 3", "orders")


@query("SELECT user_id, count(*) AS n, true AS in_order, true AS together FROM events GROUP BY 1")
def o04_sort_within(spark, sf):
    """Every user's events lie in one partition, in order of time."""
    rows = table(spark, sf, "events").select("user_id", "ts").repartition("user_id").sortWithinPartitions("user_id", "ts")
    rows = rows.select("user_id", "ts", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("place"))
    before = F.lag("ts").over(W.partitionBy("user_id").orderBy("place"))
    seen = rows.withColumn("ok", F.coalesce(before <= F.col("ts"), F.lit(True)))
    return seen.groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.min("ok").alias("in_order"), (F.min("part") == F.max("part")).alias("together"))


# ---------------------------------------------------------------- set operations

by_sql("u01_union_all", "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey AS k FROM supplier", "customer supplier")
by_sql("u02_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey AS k FROM supplier", "customer supplier")
by_sql("u03_intersect", "SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey AS k FROM customer", "orders customer")
by_sql("u04_except", "SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 45", "part lineitem")
by_sql("u05_intersect_all", "SELECT l_returnflag AS k FROM lineitem WHERE l_linenumber = 1 INTERSECT ALL SELECT l_returnflag AS k FROM lineitem WHERE l_linenumber = 7", "lineitem")


@query("SELECT vec_id AS id, label::BIGINT AS x FROM embeddings UNION ALL SELECT doc_id AS id, NULL AS x FROM labels")
def u06_union_by_name(spark, sf):
    a = table(spark, sf, "embeddings").select(F.col("label").cast("long").alias("x"), F.col("vec_id").alias("id"))
    return a.unionByName(table(spark, sf, "labels").select(F.col("doc_id").alias("id")), allowMissingColumns=True)


# ---------------------------------------------------------------- functions

by_sql("f01_strings", "SELECT p_partkey, length(p_name) AS len, upper(p_type) AS up, substring(p_brand, 1, 5) AS s, regexp_replace(p_name, '[0-9]', '#') AS h, md5(p_name) AS m, replace(p_brand, '#', '-') AS rep FROM part", "part")


@query("SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, dayofyear(o_orderdate)::INTEGER AS d, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INTEGER AS days FROM orders")
def f02_dates(spark, sf):
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.dayofyear(d).alias("d"), F.datediff(d, F.lit("1995-01-01").cast("date")).alias("days"))


by_sql("f03_math", "SELECT event_id, round(sqrt(value),6) AS a, round(ln(value+1),6) AS b, round(exp(-value/100),6) AS c, round(cos(value),5) AS d, floor(value) AS e, greatest(value, 10.0) AS f FROM events", "events")


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE*x::DOUBLE)),6) AS norm, round(list_max(embedding)::DOUBLE,6) AS hi, len(list_filter(embedding, lambda x: x>0)) AS pos FROM embeddings")
def f04_arrays(spark, sf):
    e = F.col("embedding").cast("array<double>")
    return table(spark, sf, "embeddings").select("vec_id", r(F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x), 6).alias("norm"), r(F.array_max(e), 6).alias("hi"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"))


@query("SELECT event_type AS k, count(*) AS n FROM events GROUP BY 1")
def f05_maps_structs(spark, sf):
    m = table(spark, sf, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select(F.explode("m").alias("k", "n"))


@query("SELECT event_id, CAST(json_extract(props,'$.k') AS BIGINT) AS k FROM events")
def f06_json(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


by_sql("f07_conditionals", "SELECT event_id, coalesce(nullif(event_type, 'click'), 'c') AS t, CASE WHEN value > 50 THEN 1 ELSE 0 END AS big FROM events", "events")


@query("SELECT event_id, ('0x'||substr(md5('u0:'||cast(event_id AS VARCHAR)),1,8))::BIGINT AS h FROM events")
def f08_portable_hash(spark, sf):
    return table(spark, sf, "events").select("event_id", gen._u(0, F.col("event_id")).cast("long").alias("h"))


by_sql("x01_recursive_tree", "WITH RECURSIVE t(node, depth) AS (SELECT 1, 1 UNION ALL SELECT node * 2, depth + 1 FROM t WHERE depth < 5) SELECT node, depth FROM t", "region")
by_sql("x02_subqueries", "WITH big AS (SELECT o_custkey, o_totalprice FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)) SELECT c_mktsegment, count(*) AS n FROM customer c WHERE EXISTS (SELECT 1 FROM big b WHERE b.o_custkey = c.c_custkey) GROUP BY 1", "orders customer")

# ---------------------------------------------------------------- user code


@query("SELECT event_id, round(" + stats.log_phi_sql("((value-50)/40)") + ",5)+0 AS lp FROM events")
def y01_arrow_scalar(spark, sf):
    @F.pandas_udf(DoubleType())
    def lp(v: pd.Series) -> pd.Series:
        return pd.Series(stats.log_phi(((v - 50) / 40).to_numpy()))

    return table(spark, sf, "events").select("event_id", r(lp("value")).alias("lp"))


@query("SELECT event_type, round(avg(value),5) AS mean FROM events GROUP BY 1")
def y02_arrow_aggregate(spark, sf):
    @F.pandas_udf(DoubleType())
    def mean(v: pd.Series) -> float:
        return float(v.mean())

    return table(spark, sf, "events").groupBy("event_type").agg(r(mean("value")).alias("mean"))


@query("SELECT count(*) AS n, true AS within FROM (" + gen.sql(gen.mixture("mix5_2d")) + ")")
def y03_table_function(spark, sf):
    """The boxes of the table function, one search per partition, hold all rows and no more error than one box per partition would."""
    register.register(spark)
    rows = gen.rows(spark, sf, gen.mixture("mix5_2d"))
    rows.select("label", F.array("f0", "f1").alias("features")).createOrReplaceTempView("autok_points")
    found = spark.sql("SELECT n, sse FROM group_boxes(TABLE(SELECT features, 5.0D AS cap, label FROM autok_points) PARTITION BY label)")
    whole = bx.summarize(rows, ["label"], ["f0", "f1"]).agg(F.sum("sse").alias("one"))
    return found.agg(F.sum("n").alias("n"), F.sum("sse").alias("sse")).crossJoin(whole).select("n", (F.col("sse") <= F.col("one") * (1 + 1e-9)).alias("within"))


@query("WITH p AS (" + gen.sql(gen.mixture("mix5_2d")) + "), b AS (SELECT label, min(f0) AS a0, max(f0) AS z0, min(f1) AS a1, max(f1) AS z1 FROM p GROUP BY 1) SELECT x.label AS a, y.label AS b, round(sqrt(pow(greatest(0,x.a0-y.z0,y.a0-x.z0),2)+pow(greatest(0,x.a1-y.z1,y.a1-x.z1),2)),5) AS gap FROM b x JOIN b y ON x.label<y.label")
def e05_sql_functions(spark, sf):
    register.register(spark)
    bx.bounding_box(gen.rows(spark, sf, gen.mixture("mix5_2d")), ["label"], ["f0", "f1"]).createOrReplaceTempView("autok_boxes")
    return spark.sql("SELECT x.label AS a, y.label AS b, round(box_min_dist(x.mins, x.maxes, y.mins, y.maxes), 5) AS gap FROM autok_boxes x JOIN autok_boxes y ON x.label < y.label")


@query("SELECT event_type, round(max(value)-min(value),5) AS span FROM events GROUP BY 1")
def y04_grouped_map(spark, sf):
    def span(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"event_type": pdf.event_type.iloc[:1], "span": [round(float(pdf.value.max() - pdf.value.min()), 5)]})

    return table(spark, sf, "events").select("event_type", "value").groupBy("event_type").applyInPandas(span, "event_type string, span double")


@query("SELECT count(*) AS n, round(sum(value),3) AS s FROM events")
def y05_map_in_arrow(spark, sf):
    def partial(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        for b in batches:
            yield pa.RecordBatch.from_pydict({"n": [b.num_rows], "s": [pc.sum(b.column(0)).as_py() or 0.0]})

    return table(spark, sf, "events").select("value").mapInArrow(partial, "n long, s double").agg(F.sum("n").alias("n"), r(F.sum("s"), 3).alias("s"))
