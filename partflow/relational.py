"""Relational operators, functions and windows that users of the partitioners need, as checked queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partflow.functions import udf as functions
from partflow.functions.hashing import edge_mix, edge_mix_sql, mix, mix_sql, register
from partflow.sources.edgelist import read_edges, ring, write_edges
from partflow.sources.graphs import Tables, graph, synthetic
from partflow.storage import Workspace

QUERIES: dict = {}
SQL: dict[str, str] = {}
K = 8
E = "(SELECT DISTINCT l_partkey * 16 + 2 AS u, l_suppkey * 16 + 1 AS v FROM lineitem)"
EG = "(SELECT least(u, v) AS u, greatest(u, v) AS v FROM " + E + ")"
EP = f"(SELECT u, v, CAST({edge_mix_sql()} % {K} + 1 AS INTEGER) AS part FROM {EG})"
VP = f"(SELECT v, CAST({mix_sql('v')} % {K} + 1 AS INTEGER) AS part FROM (SELECT u AS v FROM {EG} UNION SELECT v FROM {EG}))"


def q(name: str, sql: str | None):
    def put(make):
        QUERIES[name] = lambda spark, folder: make(Tables(spark, folder))
        if sql:
            SQL[name] = sql
        return make

    return put


def supply(t: Tables) -> DataFrame:
    return graph(t.spark, t.folder, "supply")


def parts(t: Tables) -> DataFrame:
    return supply(t).withColumn("part", (edge_mix() % K + 1).cast("int"))


def vparts(t: Tables) -> DataFrame:
    from partflow.operators.updates import vertices

    return vertices(supply(t)).withColumn("part", (mix("v") % K + 1).cast("int"))


q("op_select_cast", "SELECT o_orderkey * 16 + 3 AS v, CAST(o_totalprice AS BIGINT) AS weight, CASE WHEN o_orderstatus = 'F' THEN 'closed' ELSE 'open' END AS state FROM orders")(
    lambda t: t.orders.select((F.col("o_orderkey") * 16 + 3).alias("v"), F.round("o_totalprice").cast("long").alias("weight"), F.when(F.col("o_orderstatus") == "F", "closed").otherwise("open").alias("state")))
SQL["op_select_cast"] = SQL["op_select_cast"].replace("CAST(o_totalprice AS BIGINT)", "CAST(round(o_totalprice) AS BIGINT)")
q("op_filter_between", "SELECT event_id FROM events WHERE user_id BETWEEN 3 AND 9 AND event_type IN ('view', 'click') AND event_type LIKE 'c%' AND props IS NOT NULL")(
    lambda t: t.events.where(F.col("user_id").between(3, 9) & F.col("event_type").isin("view", "click") & F.col("event_type").like("c%") & F.col("props").isNotNull()).select("event_id"))
q("op_join_inner", f"SELECT e.u, e.v, a.part AS pu, b.part AS pv FROM {EG} e JOIN {VP} a ON a.v = e.u JOIN {VP} b ON b.v = e.v")(
    lambda t: supply(t).join(vparts(t).select(F.col("v").alias("u"), F.col("part").alias("pu")), "u").join(vparts(t).select("v", F.col("part").alias("pv")), "v").select("u", "v", "pu", "pv"))
q("op_join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")(
    lambda t: t.customer.join(t.orders, F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")))
q("op_join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS n_low, b.n AS n_high FROM (SELECT o_custkey AS k, count(*) AS n FROM orders WHERE o_totalprice < 150000 GROUP BY 1) a FULL JOIN (SELECT o_custkey AS k, count(*) AS n FROM orders WHERE o_totalprice >= 150000 GROUP BY 1) b ON a.k = b.k")(
    lambda t: t.orders.where("o_totalprice < 150000").groupBy(F.col("o_custkey").alias("k")).agg(F.count("*").alias("n_low")).join(t.orders.where("o_totalprice >= 150000").groupBy(F.col("o_custkey").alias("k")).agg(F.count("*").alias("n_high")), "k", "full").select("k", "n_low", "n_high"))
q("op_join_semi", "SELECT u, v FROM " + EG + " e WHERE EXISTS (SELECT 1 FROM part WHERE p_size < 5 AND p_partkey * 16 + 2 IN (e.u, e.v))")(
    lambda t: supply(t).withColumn("p", F.when(F.col("u") % 16 == 2, F.col("u")).otherwise(F.col("v"))).join(t.part.where("p_size < 5").select((F.col("p_partkey") * 16 + 2).alias("p")), "p", "left_semi").select("u", "v"))
q("op_join_anti", "SELECT o_orderkey FROM orders ANTI JOIN lineitem ON o_orderkey = l_orderkey")(
    lambda t: t.orders.join(t.lineitem, F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"))
q("op_join_self", "SELECT x.l_suppkey AS a, y.l_suppkey AS b, count(*) AS n FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_suppkey < y.l_suppkey GROUP BY 1, 2")(
    lambda t: t.lineitem.select("l_orderkey", F.col("l_suppkey").alias("a")).join(t.lineitem.select("l_orderkey", F.col("l_suppkey").alias("b")), "l_orderkey").where("a < b").groupBy("a", "b").agg(F.count("*").alias("n")))
q("op_join_range", "SELECT w.d, count(*) AS n FROM (SELECT range AS d FROM range(30)) w JOIN events ON ts >= TIMESTAMP '2024-01-01' + to_days(CAST(d AS INTEGER)) AND ts < TIMESTAMP '2024-01-01' + to_days(CAST(d AS INTEGER) + 2) GROUP BY 1")(
    # A range join by bins: an event meets the windows of its own day and of the day before.
    lambda t: t.events.select(F.explode(F.expr("sequence(datediff(ts, date'2024-01-01') - 1, datediff(ts, date'2024-01-01'))")).alias("d")).where("d BETWEEN 0 AND 29").groupBy(F.col("d").cast("long").alias("d")).agg(F.count("*").alias("n")))
q("op_join_asof", "SELECT o.o_orderkey, max_by(e.event_id, (e.ts, e.event_id)) AS event_id FROM (SELECT o_orderkey, o_custkey % 15 AS user_id, TIMESTAMP '2024-01-10' + to_hours(CAST(o_orderkey % 200 AS INTEGER)) AS at_ts FROM orders) o JOIN events e ON e.user_id = o.user_id AND e.ts <= o.at_ts GROUP BY 1")(
    lambda t: _asof(t))
q("op_agg_distinct", f"SELECT part, count(*) AS edges, count(DISTINCT u) AS us, count(*) FILTER (u % 3 = 0) AS thirds, min_by(v, u * 1000000 + v) AS first_v FROM {EP} GROUP BY 1")(
    lambda t: parts(t).groupBy("part").agg(F.count("*").alias("edges"), F.countDistinct("u").alias("us"), F.count_if(F.col("u") % 3 == 0).alias("thirds"), F.min_by("v", F.col("u") * 1000000 + F.col("v")).alias("first_v")))
q("op_rollup", "SELECT r_name, n_name, count(*) AS n FROM region JOIN nation ON n_regionkey = r_regionkey JOIN supplier ON s_nationkey = n_nationkey GROUP BY ROLLUP (r_name, n_name)")(
    lambda t: t.region.join(t.nation, F.col("n_regionkey") == F.col("r_regionkey")).join(t.supplier, F.col("s_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n")))
q("op_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")(
    lambda t: t.orders.cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
q("op_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")(
    lambda t: t.lineitem.groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
q("op_pivot", f"SELECT part, count(*) FILTER (u % 16 = 1) AS supplier, count(*) FILTER (u % 16 = 2) AS item FROM {EP} GROUP BY 1")(
    lambda t: parts(t).withColumn("kind", F.when(F.col("u") % 16 == 1, "supplier").otherwise("item")).groupBy("part").pivot("kind", ["supplier", "item"]).count().na.fill(0))
q("op_collect", "SELECT n_regionkey, array_to_string(list_sort(list(n_name)), ',') AS names FROM nation GROUP BY 1")(
    lambda t: t.nation.groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names")))
q("op_win_rank", "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_suppkey)")(
    lambda t: t.supplier.select("s_suppkey", *[f.over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")).cast("long").alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "q"))]))
q("op_win_leadlag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS next FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(
    lambda t: t.events.select("event_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("next")))
q("op_win_running", "SELECT o_orderkey, CAST(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto, CAST(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS near FROM orders")(
    lambda t: t.orders.select("o_orderkey", F.sum("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"), F.sum("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-1, 1)).alias("near")))
q("op_topk_global", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")(lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey"))
q("op_topk_per_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")(
    lambda t: t.orders.withColumn("r", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 2").select("o_custkey", "o_orderkey"))
q("op_offset", "SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 7 OFFSET 5")(lambda t: t.customer.select("c_custkey").orderBy("c_custkey").offset(5).limit(7))
q("op_union_distinct", f"SELECT u AS v FROM {EG} UNION SELECT v FROM {EG}")(lambda t: supply(t).select(F.col("u").alias("v")).union(supply(t).select("v")).distinct())
q("op_intersect", "SELECT l_suppkey AS k FROM lineitem INTERSECT SELECT c_custkey FROM customer")(lambda t: t.lineitem.select(F.col("l_suppkey").alias("k")).intersect(t.customer.select("c_custkey")))
q("op_except", "SELECT o_orderkey AS k FROM orders EXCEPT SELECT l_orderkey FROM lineitem")(lambda t: t.orders.select(F.col("o_orderkey").alias("k")).subtract(t.lineitem.select("l_orderkey")))
q("op_except_all", "SELECT l_suppkey AS k FROM lineitem EXCEPT ALL SELECT s_suppkey FROM supplier")(lambda t: t.lineitem.select(F.col("l_suppkey").alias("k")).exceptAll(t.supplier.select("s_suppkey")))
q("op_hash_sample", f"SELECT u, v FROM {EG} WHERE {edge_mix_sql()} % 10 = 0")(lambda t: supply(t).where(edge_mix() % 10 == 0))
q("op_unpivot", "SELECT r_regionkey AS k, 'name' AS what, r_name AS value FROM region")(lambda t: t.region.select(F.col("r_regionkey").alias("k"), F.col("r_name").alias("name")).unpivot("k", ["name"], "what", "value"))
q("op_scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT max(o_totalprice) - 1000 FROM orders)")(
    lambda t: _view(t, "orders").sql("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT max(o_totalprice) - 1000 FROM orders)"))
q("op_recursive_cte", "WITH RECURSIVE r(n) AS (SELECT o_orderkey FROM orders WHERE o_orderkey = 1 UNION ALL SELECT o_orderkey FROM r JOIN orders ON o_orderkey = n * 2) SELECT n FROM r")(
    lambda t: _view(t, "orders").sql("WITH RECURSIVE r(n) AS (SELECT o_orderkey FROM orders WHERE o_orderkey = 1 UNION ALL SELECT o_orderkey FROM r JOIN orders ON o_orderkey = n * 2) SELECT n FROM r"))
q("fn_hash", "SELECT c_custkey, " + mix_sql("c_custkey") + " AS h, md5(CAST(c_custkey AS VARCHAR)) AS m, sha256(c_name) AS s FROM customer")(
    lambda t: t.customer.select("c_custkey", mix("c_custkey").alias("h"), F.md5(F.col("c_custkey").cast("string")).alias("m"), F.sha2("c_name", 256).alias("s")))
q("fn_sql_functions", "SELECT " + mix_sql("o_orderkey", 7) + " AS h, least(o_orderkey, o_custkey) AS lo, (o_orderkey * 1100000 + 7999999) // 8000000 AS cap FROM orders")(
    lambda t: (register(t.spark), t.orders.selectExpr("mix(o_orderkey, 7) AS h", "canon_low(o_orderkey, o_custkey) AS lo", "part_cap(o_orderkey, 8, 100000) AS cap"))[1])
q("fn_string", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, upper(substr(url, 1, 4)) AS s, length(html) AS n FROM pages")(
    lambda t: t.pages.select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.upper(F.substring("url", 1, 4)).alias("s"), F.length("html").cast("long").alias("n")))
q("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(datediff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS d FROM orders")(
    lambda t: t.orders.select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.date_trunc("month", "o_orderdate").cast("date").alias("m"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).alias("d")))
q("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")(lambda t: t.events.select("event_id", F.from_json("props", "k int")["k"].alias("k")))
q("fn_array", "SELECT vec_id, len(embedding) AS n, list_contains([1, 2, 3], label) AS low FROM embeddings")(
    lambda t: t.embeddings.select("vec_id", F.size("embedding").cast("long").alias("n"), F.array_contains(F.array(F.lit(1), F.lit(2), F.lit(3)), F.col("label")).alias("low")))
q("fn_map", f"SELECT v, count(*) AS parts, max(cnt) AS most FROM (SELECT v, part, count(*) AS cnt FROM (SELECT u AS v, part FROM {EP} UNION ALL SELECT v, part FROM {EP}) GROUP BY 1, 2) GROUP BY 1")(lambda t: _map_view(t))
q("fn_null", "SELECT c_custkey, coalesce(nullif(c_nationkey, 3), -1) AS k, c_nationkey IS NOT DISTINCT FROM 3 AS is3 FROM customer")(
    lambda t: t.customer.select("c_custkey", F.coalesce(F.nullif("c_nationkey", F.lit(3)), F.lit(-1)).alias("k"), F.col("c_nationkey").eqNullSafe(3).alias("is3")))
q("fn_math", "SELECT o_orderkey, CAST(floor(sqrt(o_orderkey)) AS BIGINT) AS r, o_orderkey % 7 AS m, abs(5 - o_orderkey) AS a, greatest(o_orderkey, o_custkey) AS g FROM orders")(
    lambda t: t.orders.select("o_orderkey", F.floor(F.sqrt("o_orderkey")).alias("r"), F.pmod("o_orderkey", F.lit(7)).alias("m"), F.abs(5 - F.col("o_orderkey")).alias("a"), F.greatest("o_orderkey", "o_custkey").alias("g")))
q("win_tumbling", "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1")(lambda t: t.events.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n"))
q("win_sliding", "SELECT start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start FROM events) GROUP BY 1")(lambda t: t.events.groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n"))
q("win_session", "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, s")(
    lambda t: t.events.groupBy("user_id", F.session_window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n"))
q("edge_lifetime", "SELECT user_id, event_id, ts AS born, least(coalesce(lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id), ts + INTERVAL 1 DAY), ts + INTERVAL 1 DAY) AS died FROM events")(
    lambda t: t.events.select("user_id", "event_id", F.col("ts").alias("born"), F.least(F.coalesce(F.lead("ts").over(Window.partitionBy("user_id").orderBy("ts", "event_id")), F.expr("ts + INTERVAL 1 DAY")), F.expr("ts + INTERVAL 1 DAY")).alias("died")))
q("late_rows", "SELECT count(*) AS late FROM (SELECT ts, max(ts) OVER (ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS seen FROM events) WHERE ts < seen - INTERVAL 1 DAY")(lambda t: _late(t))


q("op_filter_in_like_null", "SELECT part_key, label FROM (SELECT p_partkey AS part_key, CASE WHEN p_size >= 40 THEN 'hub' WHEN p_size < 5 THEN 'leaf' END AS label, p_type FROM part) WHERE part_key % 7 IN (1, 3) AND p_type LIKE '%E%' AND (label IS NULL OR label <> 'leaf')")(
    lambda t: t.part.select(F.col("p_partkey").alias("part_key"), F.when(F.col("p_size") >= 40, "hub").when(F.col("p_size") < 5, "leaf").alias("label"), "p_type").where((F.col("part_key") % 7).isin(1, 3) & F.col("p_type").like("%E%") & (F.col("label").isNull() | (F.col("label") != "leaf"))).select("part_key", "label"))
q("op_join_right", "SELECT c_custkey, o_orderkey FROM orders RIGHT JOIN customer ON o_custkey = c_custkey AND o_totalprice > 400000")(
    lambda t: t.orders.where("o_totalprice > 400000").join(t.customer, F.col("o_custkey") == F.col("c_custkey"), "right").select("c_custkey", "o_orderkey"))
q("op_join_theta", f"SELECT a.part AS a, b.part AS b FROM (SELECT part, count(*) AS n FROM {EP} GROUP BY 1) a JOIN (SELECT part, count(*) AS n FROM {EP} GROUP BY 1) b ON a.n > b.n AND a.part <> b.part")(lambda t: _theta(t))
q("op_join_cross", f"SELECT v, p.part, CASE WHEN o.part = p.part THEN 1 ELSE 0 END AS own FROM {VP} o CROSS JOIN (SELECT CAST(range AS INTEGER) AS part FROM range(1, 4)) p")(
    # Every vertex against a few parts: the small side is a constant.
    lambda t: vparts(t).withColumnRenamed("part", "own_part").crossJoin(F.broadcast(t.spark.range(1, 4).select(F.col("id").cast("int").alias("part")))).select("v", "part", F.when(F.col("own_part") == F.col("part"), 1).otherwise(0).alias("own")))
q("op_join_nested_loop", "SELECT x.r_name AS a, y.r_name AS b FROM region x JOIN region y ON length(x.r_name) < length(y.r_name) OR x.r_name > y.r_name")(
    lambda t: t.region.select(F.col("r_name").alias("a")).join(F.broadcast(t.region.select(F.col("r_name").alias("b"))), F.expr("length(a) < length(b) OR a > b")))
q("op_join_interval", "SELECT w.d, count(*) AS alive FROM (SELECT user_id, min(ts) AS born, max(ts) AS died FROM events GROUP BY 1) u JOIN (SELECT range AS d FROM range(30)) w ON born < TIMESTAMP '2024-01-01' + to_days(CAST(d AS INTEGER) + 1) AND died >= TIMESTAMP '2024-01-01' + to_days(CAST(d AS INTEGER)) GROUP BY 1")(
    # Lives that overlap a day: a life meets the days that it spans, by equality.
    lambda t: t.events.groupBy("user_id").agg(F.min("ts").alias("born"), F.max("ts").alias("died")).select(F.explode(F.expr("sequence(datediff(born, date'2024-01-01'), datediff(died, date'2024-01-01'))")).alias("d")).where("d BETWEEN 0 AND 29").groupBy(F.col("d").cast("long").alias("d")).agg(F.count("*").alias("alive")))
q("op_agg_filter", "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS many, CAST(sum(l_linenumber) FILTER (l_linestatus = 'O') AS BIGINT) AS open FROM lineitem GROUP BY 1")(
    lambda t: _view(t, "lineitem").sql("SELECT l_returnflag, count(*) FILTER (WHERE l_quantity > 25) AS many, sum(l_linenumber) FILTER (WHERE l_linestatus = 'O') AS open FROM lineitem GROUP BY 1"))
q("op_agg_minmaxby", "SELECT o_custkey, arg_min(o_orderkey, (o_orderdate, o_orderkey)) AS first, arg_max(o_orderkey, (o_orderdate, o_orderkey)) AS last FROM orders GROUP BY 1")(
    lambda t: t.orders.groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("first"), F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("last")))
q("op_agg_stats", "SELECT l_linestatus, CAST(round(stddev_samp(l_quantity), 4) * 10000 AS BIGINT) AS sd, CAST(quantile_cont(l_quantity, 0.5) * 2 AS BIGINT) AS median2, CAST(round(corr(l_quantity, l_linenumber), 4) * 10000 AS BIGINT) AS r FROM lineitem GROUP BY 1")(
    # A cast to long cuts in Spark and rounds in SQL: 0.0029 * 10000 is a little less than 29.
    lambda t: t.lineitem.groupBy("l_linestatus").agg(F.rint(F.round(F.stddev("l_quantity"), 4) * 10000).cast("long").alias("sd"), F.rint(F.percentile("l_quantity", F.lit(0.5)) * 2).cast("long").alias("median2"), F.rint(F.round(F.corr("l_quantity", "l_linenumber"), 4) * 10000).cast("long").alias("r")))
q("op_agg_approx", "SELECT true AS distinct_near, true AS median_near")(lambda t: _approximate(t))
q("op_win_rows_frame", "SELECT event_id, CAST(sum(user_id) OVER (PARTITION BY event_type ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS s FROM events")(
    lambda t: t.events.select("event_id", F.sum("user_id").over(Window.partitionBy("event_type").orderBy("event_id").rowsBetween(-3, 1)).alias("s")))
q("op_win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS near FROM events")(
    lambda t: t.events.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-100, 100)).alias("near")))
q("op_win_firstlast", "SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda t: t.events.select("event_id", *[f.over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias(n) for f, n in ((F.first("event_id"), "first"), (F.last("event_id"), "last"), (F.nth_value("event_id", 2), "second"))]))
q("op_win_percent_rank", "SELECT s_suppkey, CAST(round(percent_rank() OVER w * 10000) AS BIGINT) AS pr, CAST(round(cume_dist() OVER w * 10000) AS BIGINT) AS cd FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_suppkey)")(
    lambda t: t.supplier.select("s_suppkey", *[F.round(f.over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")) * 10000).cast("long").alias(n) for f, n in ((F.percent_rank(), "pr"), (F.cume_dist(), "cd"))]))
q("op_sort_nulls", "SELECT k, row_number() OVER (ORDER BY m ASC NULLS FIRST, k DESC) AS place FROM (SELECT n_nationkey AS k, nullif(n_regionkey, 2) AS m FROM nation)")(
    lambda t: t.nation.select(F.col("n_nationkey").alias("k"), F.nullif("n_regionkey", F.lit(2)).alias("m")).select("k", F.row_number().over(Window.orderBy(F.asc_nulls_first("m"), F.desc("k"))).cast("long").alias("place")))
q("op_union_all", f"SELECT u AS v FROM {EG} UNION ALL SELECT v FROM {EG}")(lambda t: supply(t).select(F.col("u").alias("v")).unionAll(supply(t).select("v")))
q("op_intersect_all", "SELECT l_suppkey AS k FROM lineitem INTERSECT ALL SELECT o_custkey FROM orders")(lambda t: t.lineitem.select(F.col("l_suppkey").alias("k")).intersectAll(t.orders.select("o_custkey")))
q("op_exists", "SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 48) AND NOT EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity < 10)")(
    lambda t: _view(t, "orders", "lineitem").sql("SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 48) AND NOT EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity < 10)"))
q("op_in_subquery", "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1) AND s_suppkey NOT IN (SELECT l_suppkey FROM lineitem WHERE l_quantity > 49 AND l_suppkey IS NOT NULL)")(
    lambda t: _view(t, "supplier", "nation", "lineitem").sql("SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1) AND s_suppkey NOT IN (SELECT l_suppkey FROM lineitem WHERE l_quantity > 49 AND l_suppkey IS NOT NULL)"))
q("op_lateral", "SELECT c_custkey, o.n, o.most FROM customer c, LATERAL (SELECT count(*) AS n, max(o_orderkey) AS most FROM orders WHERE o_custkey = c.c_custkey) o")(
    lambda t: _view(t, "customer", "orders").sql("SELECT c_custkey, o.n, o.most FROM customer c, LATERAL (SELECT count(*) AS n, max(o_orderkey) AS most FROM orders WHERE o_custkey = c.c_custkey) o"))
q("op_explode", "SELECT v, count(*) AS n FROM (SELECT unnest([u, v]) AS v FROM " + EG + ") GROUP BY 1")(lambda t: supply(t).select(F.explode(F.array("u", "v")).alias("v")).groupBy("v").agg(F.count("*").alias("n")))
q("op_stack", "SELECT r_regionkey AS k, unnest(['name', 'size']) AS what, unnest([r_name, CAST(length(r_name) AS VARCHAR)]) AS value FROM region")(
    lambda t: t.region.select(F.col("r_regionkey").alias("k"), F.stack(F.lit(2), F.lit("name"), F.col("r_name"), F.lit("size"), F.length("r_name").cast("string")).alias("what", "value")))
q("op_view_sql", f"SELECT count(*) AS edges, count(*) FILTER (a.part <> b.part) AS cut FROM {EG} e JOIN {VP} a ON a.v = e.u JOIN {VP} b ON b.v = e.v")(lambda t: _sql_surface(t))
q("fn_udtf", "SELECT src, count(*) AS n FROM (SELECT CAST(n_nationkey AS BIGINT) AS src FROM nation UNION ALL SELECT n_regionkey + 100 FROM nation) GROUP BY 1")(lambda t: _table_functions(t))
q("fn_updates_json", "SELECT o_custkey * 1000 + row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus = 'O', o_orderkey) - 1 AS seq, CASE WHEN o_orderstatus = 'O' THEN 'insert' ELSE 'delete' END AS op, o_custkey AS u, o_orderkey AS v FROM orders")(lambda t: _expanded(t))
q("fn_power_draw", "SELECT c_custkey AS k, CAST(floor(pow(" + mix_sql("c_custkey", 5) + " / 2147483647.0, 2) * 100) AS BIGINT) AS x FROM customer")(lambda t: _drawn(t))
q("fn_cosine", "SELECT vec_id, CAST(round(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[])) / (sqrt(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[]))) * sqrt(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[])))) * 1000) AS BIGINT) AS c FROM embeddings WHERE embedding IS NOT NULL")(lambda t: _self_cosine(t))
q("fn_math_more", "SELECT o_orderkey, CAST(ceil(o_totalprice / 1000) AS BIGINT) AS c, CAST(floor(ln(o_orderkey + 1) * 1000) AS BIGINT) AS l, CAST(round(o_totalprice) AS BIGINT) AS r, o_orderkey << 3 AS s, CAST(pow(o_orderkey % 9, 2) AS BIGINT) AS p FROM orders")(
    lambda t: t.orders.select("o_orderkey", F.ceil(F.col("o_totalprice") / 1000).alias("c"), F.floor(F.log(F.col("o_orderkey") + 1.0) * 1000).alias("l"), F.round("o_totalprice").cast("long").alias("r"), F.shiftleft("o_orderkey", 3).alias("s"), F.pow(F.col("o_orderkey") % 9, F.lit(2)).cast("long").alias("p")))
q("fn_string_more", "SELECT p_partkey, lower(trim(p_brand)) AS b, concat_ws('-', p_brand, p_type) AS j, lpad(CAST(p_size AS VARCHAR), 4, '0') AS z, replace(p_brand, '#', '') AS r, split_part(p_type, ' ', 1) AS w, levenshtein(p_brand, 'Brand#11') AS d, translate(p_brand, 'Bd', 'bD') AS t FROM part")(
    lambda t: t.part.select("p_partkey", F.lower(F.trim("p_brand")).alias("b"), F.concat_ws("-", "p_brand", "p_type").alias("j"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("z"), F.regexp_replace("p_brand", "#", "").alias("r"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("w"), F.levenshtein("p_brand", F.lit("Brand#11")).cast("long").alias("d"), F.translate("p_brand", "Bd", "bD").alias("t")))
q("fn_array_more", "SELECT v, len(parts) AS n, list_sort(list_intersect(parts, [1, 3, 5])) AS odd, list_sum(list_transform(parts, lambda x: x * x)) AS s, len(list_filter(parts, lambda x: x > 4)) AS high FROM (SELECT v, list_sort(list(DISTINCT part)) AS parts FROM (SELECT u AS v, part FROM " + EP + " UNION ALL SELECT v, part FROM " + EP + ") GROUP BY 1)")(lambda t: _arrays(t))
q("fn_map_more", f"SELECT v, max(cnt) FILTER (part = 2) AS two, count(*) FILTER (cnt > 3) AS busy FROM (SELECT v, part, count(*) AS cnt FROM (SELECT u AS v, part FROM {EP} UNION ALL SELECT v, part FROM {EP}) GROUP BY 1, 2) GROUP BY 1")(lambda t: _maps(t))
q("fn_json_more", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, '{\"id\":' || event_id || '}' AS doc FROM events")(
    lambda t: t.events.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.to_json(F.struct(F.col("event_id").alias("id"))).alias("doc")))
q("fn_date_more", "SELECT o_orderkey, CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS later, CAST(epoch(o_orderdate) AS BIGINT) AS s, strftime(o_orderdate, '%Y-%m') AS ym, CAST(extract('quarter' FROM o_orderdate) AS BIGINT) AS q FROM orders".replace("CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH", "CAST(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS DATE)"))(
    lambda t: t.orders.select("o_orderkey", F.add_months(F.col("o_orderdate").cast("date"), 2).alias("later"), F.unix_seconds(F.col("o_orderdate").cast("timestamp")).alias("s"), F.date_format("o_orderdate", "yyyy-MM").alias("ym"), F.quarter("o_orderdate").cast("long").alias("q")))
for _format in ("text", "csv", "json", "orc", "parquet"):
    q(f"src_{_format}", f"SELECT u, v FROM {EG}")(lambda t, f=_format: _through_files(t, f))
q("src_edgelist", "WITH x AS (SELECT range AS i FROM range(500)), d AS (SELECT i AS a, (i + 1) % 500 AS b FROM x UNION ALL SELECT i, " + mix_sql("i", 42) + " % 500 FROM x UNION ALL SELECT i, " + mix_sql("i", 43) + " % 500 FROM x) SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v FROM d WHERE a <> b")(lambda t: ring(t.spark, 500))
q("src_edgelist_pruned", "SELECT CAST(3 AS INTEGER) AS bkt, count(*) > 0 AS any")(lambda t: _pruned(t))
q("src_synthetic", "SELECT CAST(20000 AS BIGINT) AS edges, true AS skewed")(lambda t: _generated(t))


def _theta(t: Tables) -> DataFrame:
    """Parts larger than others: the compared sides have a row a part."""
    n = parts(t).groupBy("part").agg(F.count("*").alias("n"))
    a, b = n.select(F.col("part").alias("a"), F.col("n").alias("an")), n.select(F.col("part").alias("b"), F.col("n").alias("bn"))
    return a.join(F.broadcast(b), (F.col("an") > F.col("bn")) & (F.col("a") != F.col("b"))).select("a", "b")


def _approximate(t: Tables) -> DataFrame:
    """Approximate aggregates within their stated error of the exact ones."""
    got = t.lineitem.agg(F.approx_count_distinct("l_partkey", 0.02).alias("d"), F.countDistinct("l_partkey").alias("n"), F.percentile_approx("l_extendedprice", 0.5, 1000).alias("p"), F.percentile("l_extendedprice", F.lit(0.5)).alias("m"))
    return got.select((F.abs(F.col("d") - F.col("n")) <= 0.1 * F.col("n")).alias("distinct_near"), (F.abs(F.col("p") - F.col("m")) <= 0.02 * F.col("m")).alias("median_near"))


def _sql_surface(t: Tables) -> DataFrame:
    """A measure in SQL over the views edges and assign, with a parameter."""
    supply(t).createOrReplaceTempView("edges")
    vparts(t).createOrReplaceTempView("assign")
    return t.spark.sql("SELECT count(*) AS edges, count_if(a.part <> b.part) AS cut FROM edges e JOIN assign a ON a.v = e.u JOIN assign b ON b.v = e.v WHERE e.u >= :low", args={"low": 0})


def _table_functions(t: Tables) -> DataFrame:
    functions.register(t.spark)
    t.nation.select(F.col("n_nationkey").cast("long").alias("u"), (F.col("n_regionkey") + 100).cast("long").alias("v")).createOrReplaceTempView("links")
    return t.spark.sql("SELECT a.src, count(*) AS n FROM links, LATERAL arcs(links.u, links.v) a GROUP BY 1")


def _expanded(t: Tables) -> DataFrame:
    """A batch a customer: open orders are inserted, all others deleted."""
    functions.register(t.spark)
    opened = F.col("o_orderstatus").eqNullSafe("O")
    links = lambda rows: F.transform(F.array_sort(F.collect_list(F.when(rows, F.col("o_orderkey")))), lambda k: F.array(F.col("o_custkey"), k))
    batches = t.orders.groupBy("o_custkey").agg(links(~opened).alias("delete"), links(opened).alias("insert"))
    batches.select(F.to_json(F.struct((F.col("o_custkey") * 1000).alias("seq"), "insert", "delete")).alias("batch")).createOrReplaceTempView("batches")
    return t.spark.sql("SELECT x.* FROM batches, LATERAL expand_update(batches.batch) x")


def _drawn(t: Tables) -> DataFrame:
    u = mix("c_custkey", 5) / 2147483647.0
    return t.customer.select(F.col("c_custkey").alias("k"), functions.power_draw(u, F.lit(100).cast("long"), F.lit(1.0)).alias("x"))


def _self_cosine(t: Tables) -> DataFrame:
    return t.embeddings.where("embedding IS NOT NULL").select("vec_id", F.round(functions.cosine(F.col("embedding"), F.col("embedding")) * 1000).cast("long").alias("c"))


def _covering(t: Tables) -> DataFrame:
    from partflow.operators.measures import cover

    return cover(parts(t))


def _arrays(t: Tables) -> DataFrame:
    sets = _covering(t).groupBy("v").agg(F.sort_array(F.collect_set("part")).alias("parts"))
    return sets.select("v", F.size("parts").cast("long").alias("n"), F.sort_array(F.array_intersect("parts", F.array(F.lit(1), F.lit(3), F.lit(5)))).alias("odd"), F.aggregate("parts", F.lit(0).cast("long"), lambda s, x: s + x * x).alias("s"), F.size(F.filter("parts", lambda x: x > 4)).cast("long").alias("high"))


def _maps(t: Tables) -> DataFrame:
    maps = _covering(t).groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("part", "cnt"))).alias("m"))
    return maps.select("v", F.try_element_at("m", F.lit(2)).alias("two"), F.size(F.map_keys(F.map_filter("m", lambda k, n: n > 3))).cast("long").alias("busy"))


def _through_files(t: Tables, format: str) -> DataFrame:
    """An edge list written in a format and read back."""
    path = Workspace(t.spark, "edges").path(format)
    write_edges(supply(t), path, format)
    return read_edges(t.spark, path, format)


def _pruned(t: Tables) -> DataFrame:
    ring(t.spark, 10)
    rows = t.spark.read.format("edgelist").option("vertices", 500).option("only", "3").load()
    return rows.groupBy("bkt").agg((F.count("*") > 0).alias("any"))


def _generated(t: Tables) -> DataFrame:
    """A generated graph has the edges asked for, and with a power its largest degree is far above the mean."""
    g = synthetic(t.spark, 20_000, 4_000, 1.0)
    by = g.select(F.explode(F.array("u", "v")).alias("v")).groupBy("v").agg(F.count("*").alias("d"))
    return g.agg(F.count("*").alias("edges")).crossJoin(by.agg((F.max("d") > 8 * F.avg("d")).alias("skewed")))


def _late(t: Tables) -> DataFrame:
    """Events more than a day behind the latest one seen before them, in arrival order: running maxima by two levels of slices."""
    rows = t.events.select("event_id", "ts").withColumn("slice", F.floor(F.col("event_id") / 1000)).withColumn("block", F.floor(F.col("slice") / 1000))
    tops = rows.groupBy("block", "slice").agg(F.max("ts").alias("top"))
    blocks = tops.groupBy("block").agg(F.max("top").alias("top"))
    before = lambda by: Window.partitionBy(*by[:-1]).orderBy(by[-1]).rowsBetween(Window.unboundedPreceding, -1)
    # A row for each million events.
    far = blocks.select("block", F.max("top").over(before(["block"])).alias("far"))
    near = tops.select("block", "slice", F.max("top").over(before(["block", "slice"])).alias("near"))
    inside = F.max("ts").over(Window.partitionBy("slice").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0))
    seen = rows.withColumn("own", inside).join(near, ["block", "slice"], "left").join(far, "block", "left").withColumn("seen", F.greatest("own", "near", "far"))
    return seen.agg(F.count_if(F.expr("ts < seen - INTERVAL 1 DAY")).alias("late"))


def _asof(t: Tables) -> DataFrame:
    """As-of join by one sort: both sides in one sequence for each key, the last event carried forward."""
    asked = t.orders.select((F.col("o_custkey") % 15).alias("user_id"), (F.expr("timestamp_ntz'2024-01-10 00:00:00'") + F.make_dt_interval(hours=(F.col("o_orderkey") % 200).cast("int"))).alias("ts"), F.lit(None).cast("long").alias("event_id"), "o_orderkey")
    told = t.events.select("user_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "event_id", F.lit(None).cast("long").alias("o_orderkey"))
    order = Window.partitionBy("user_id").orderBy("ts", F.col("event_id").isNull(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return asked.unionByName(told).withColumn("last", F.last("event_id", ignorenulls=True).over(order)).where("o_orderkey IS NOT NULL AND last IS NOT NULL").select("o_orderkey", F.col("last").alias("event_id"))


def _map_view(t: Tables) -> DataFrame:
    from partflow.operators.measures import cover

    maps = cover(parts(t)).groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("part", "cnt"))).alias("m"))
    return maps.select("v", F.size(F.map_keys("m")).cast("long").alias("parts"), F.array_max(F.map_values("m")).alias("most"))


def _view(t: Tables, *names: str) -> SparkSession:
    for name in names:
        getattr(t, name).createOrReplaceTempView(name)
    return t.spark
