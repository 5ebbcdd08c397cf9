"""The ordinary operators that users of the joins need, each a thin function over the DataFrame API, and one query each."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.grid import SERVER, local_join, route
from ..plans.hypercube import Instance, shares_for
from ..query import JoinQuery
from ..sources.files import table

Surround = dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]]


def project_head(df: DataFrame, head: list[str]) -> DataFrame:
    """Some variables of a full join, as a set; the bound on the load no longer says it is optimal."""
    return df.select(*head).distinct()


def count_join(q: JoinQuery, inst: Instance, p: int) -> DataFrame:
    """How many results there are: each server counts its own, so none is sent."""
    shares = shares_for(q, p, "half")
    return local_join([(route(inst[a.name], a.vars, shares), a.vars) for a in q.atoms], [SERVER], p).agg(F.count(F.lit(1)).alias("n"))


def range_join(left: DataFrame, right: DataFrame, x: str, low: str, high: str, width: int) -> DataFrame:
    """Rows whose whole number x lies within [low, high]: ranges are spread over bins of a width, points meet them there."""
    bins = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width)))
    return left.withColumn("_bin", F.floor(F.col(x) / width)).join(right.withColumn("_bin", bins), "_bin").where(F.col(x).between(F.col(low), F.col(high))).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """Each left row with the latest right value at or before it in its group: one union and one window."""
    both = left.select(by, at, *[c for c in left.columns if c not in (by, at)], F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side"))
    both = both.unionByName(right.select(by, at, F.col(value).alias("_v"), F.lit(0).alias("_side")), allowMissingColumns=True)
    upto = Window.partitionBy(by).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("latest", F.last("_v", ignorenulls=True).over(upto)).where("_side = 1").drop("_v", "_side")


def topk(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def _q(run: Callable[[Callable[[str], DataFrame]], DataFrame], sql: str | None) -> tuple:
    return lambda spark, sf_dir: run(lambda name: table(spark, sf_dir, name)), sql


def _n() -> Column:
    return F.count(F.lit(1)).alias("n")


SURROUND: Surround = {
    "proj_bind": _q(lambda t: t("customer").select(F.col("c_custkey").alias("c"), F.col("c_nationkey").cast("long").alias("n")), "SELECT c_custkey AS c, CAST(c_nationkey AS BIGINT) AS n FROM customer"),
    "filter_basic": _q(lambda t: t("orders").where((F.col("o_totalprice").between(1000, 200000)) & F.col("o_orderstatus").isin("F", "O")).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus IN ('F', 'O')"),
    "filter_like": _q(lambda t: t("part").where(F.col("p_type").like("%A%") | F.col("p_name").rlike("^[a-m]")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_type LIKE '%A%' OR regexp_matches(p_name, '^[a-m]')"),
    "filter_nulls": _q(lambda t: t("documents").select("doc_id", F.nullif(F.col("source"), F.lit("src0")).alias("s")).where("s is null").select("doc_id"), "SELECT doc_id FROM documents WHERE nullif(source, 'src0') IS NULL"),
    "join_hash": _q(lambda t: t("orders").join(t("customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_nationkey"), "SELECT o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey"),
    "join_merge": _q(lambda t: t("orders").join(t("customer").hint("merge"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_nationkey"), "SELECT o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey"),
    "join_broadcast": _q(lambda t: t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"), "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey"),
    "join_semi": _q(lambda t: t("customer").join(t("orders"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)"),
    "join_anti": _q(lambda t: t("customer").join(t("orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)"),
    "join_outer": _q(lambda t: t("nation").select("n_nationkey").join(t("supplier").where("s_nationkey < 10 and s_suppkey < 50").select("s_suppkey", "s_nationkey"), F.col("n_nationkey") == F.col("s_nationkey"), "full").select("n_nationkey", "s_suppkey"), "SELECT n_nationkey, s_suppkey FROM nation FULL JOIN (SELECT * FROM supplier WHERE s_nationkey < 10 AND s_suppkey < 50) ON n_nationkey = s_nationkey"),
    "join_cross": _q(lambda t: t("region").select("r_name").crossJoin(F.broadcast(t("nation").select("n_name"))), "SELECT r_name, n_name FROM region, nation"),
    "join_theta": _q(lambda t: t("nation").alias("a").join(F.broadcast(t("nation").alias("b")), F.expr("a.n_nationkey < b.n_nationkey and a.n_regionkey = b.n_regionkey")).select(F.col("a.n_nationkey").alias("x"), F.col("b.n_nationkey").alias("y")), "SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey"),
    "join_range": _q(lambda t: range_join(t("part").select("p_partkey", F.col("p_size").cast("long").alias("x")), t("nation").select("n_nationkey", (F.col("n_nationkey") * 2).cast("long").alias("low"), (F.col("n_nationkey") * 2 + 3).cast("long").alias("high")), "x", "low", "high", 5).select("p_partkey", "n_nationkey"), "SELECT p_partkey, n_nationkey FROM part JOIN nation ON p_size BETWEEN n_nationkey * 2 AND n_nationkey * 2 + 3"),
    "join_asof": _q(lambda t: asof_join(t("events").where("event_type = 'purchase'").select("user_id", "ts", "event_id"), t("events").where("event_type <> 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("e")), "user_id", "ts", "e").select("event_id", "latest"), "SELECT p.event_id, o.e AS latest FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS e FROM events WHERE event_type <> 'purchase' GROUP BY user_id, ts) o ON p.user_id = o.user_id AND p.ts >= o.ts"),
    "join_nullsafe": _q(lambda t: t("region").select(F.nullif("r_regionkey", F.lit(0)).alias("a")).join(t("nation").select("n_nationkey", F.nullif("n_regionkey", F.lit(0)).alias("b")), F.col("a").eqNullSafe(F.col("b"))).select("n_nationkey", "a"), "SELECT n_nationkey, a FROM (SELECT nullif(r_regionkey, 0) AS a FROM region) JOIN (SELECT n_nationkey, nullif(n_regionkey, 0) AS b FROM nation) ON a IS NOT DISTINCT FROM b"),
    "agg_basic": _q(lambda t: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(_n(), F.max("l_suppkey").alias("most"), F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.avg("l_quantity"), 4).alias("mean")), "SELECT l_returnflag, l_linestatus, count(*) AS n, max(l_suppkey) AS most, round(sum(l_quantity), 2) AS q, round(avg(l_quantity), 4) AS mean FROM lineitem GROUP BY ALL"),
    "agg_distinct": _q(lambda t: t("lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_orderkey").alias("n")), "SELECT l_returnflag, count(DISTINCT l_orderkey) AS n FROM lineitem GROUP BY ALL"),
    "agg_approx_distinct": _q(lambda t: t("lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_orderkey").alias("n")), None),
    "agg_cube": _q(lambda t: t("lineitem").cube("l_returnflag", "l_linestatus").agg(_n()), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)"),
    "agg_rollup": _q(lambda t: t("lineitem").rollup("l_returnflag", "l_linestatus").agg(_n()), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)"),
    "agg_grouping_sets": _q(lambda t: t("orders").groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")]], "o_orderstatus", "o_orderpriority").agg(_n()), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))"),
    "agg_pivot": _q(lambda t: t("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS \"F\", count(*) FILTER (o_orderstatus = 'O') AS \"O\", count(*) FILTER (o_orderstatus = 'P') AS \"P\" FROM orders GROUP BY 1"),
    "agg_collect": _q(lambda t: t("nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_set("n_name")), ",").alias("names")), "SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1"),
    "agg_percentile": _q(lambda t: t("lineitem").groupBy("l_returnflag").agg(F.percentile("l_suppkey", 0.5).alias("median")), "SELECT l_returnflag, quantile_cont(l_suppkey, 0.5) AS median FROM lineitem GROUP BY 1"),
    "win_rank": _q(lambda t: t("supplier").select("s_suppkey", *(f.over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")).alias(n) for n, f in (("rn", F.row_number()), ("r", F.rank()), ("d", F.dense_rank()), ("q", F.ntile(4))))), "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER w AS q FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_suppkey)"),
    "win_offset": _q(lambda t: t("orders").select("o_orderkey", F.lag("o_orderkey").over(w := Window.partitionBy("o_custkey").orderBy("o_orderkey")).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.first("o_orderkey").over(w).alias("first")), "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)"),
    "win_frame": _q(lambda t: t("orders").select("o_orderkey", F.count("*").over((w := Window.partitionBy("o_custkey").orderBy("o_orderkey")).rowsBetween(-2, 0)).alias("near"), F.sum("o_orderkey").over(w.rangeBetween(-500, 0)).cast("long").alias("run")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS near, CAST(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS BIGINT) AS run FROM orders"),
    "topk_heavy": _q(lambda t: topk(t("lineitem").groupBy("l_returnflag", "l_partkey").agg(_n()), ["l_returnflag"], [F.desc("n"), F.col("l_partkey")], 5).select("l_returnflag", "l_partkey", "n"), "SELECT l_returnflag, l_partkey, n FROM (SELECT l_returnflag, l_partkey, count(*) AS n FROM lineitem GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY l_returnflag ORDER BY n DESC, l_partkey) <= 5"),
    "sort_limit": _q(lambda t: t("orders").orderBy(F.desc("o_orderkey")).limit(10).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_orderkey DESC LIMIT 10"),
    "set_union": _q(lambda t: t("customer").select(F.col("c_nationkey").alias("n")).union(t("supplier").select("s_nationkey")).distinct(), "SELECT c_nationkey AS n FROM customer UNION SELECT s_nationkey FROM supplier"),
    "set_intersect": _q(lambda t: t("customer").select(F.col("c_nationkey").alias("n")).intersect(t("supplier").select("s_nationkey")), "SELECT c_nationkey AS n FROM customer INTERSECT SELECT s_nationkey FROM supplier"),
    "set_except": _q(lambda t: t("part").select(F.col("p_size").cast("long").alias("n")).exceptAll(t("nation").select(F.col("n_nationkey").cast("long"))), "SELECT CAST(p_size AS BIGINT) AS n FROM part EXCEPT ALL SELECT CAST(n_nationkey AS BIGINT) FROM nation"),
    "fn_string": _q(lambda t: t("part").select("p_partkey", F.lower(F.substring("p_name", 1, 4)).alias("a"), F.concat_ws("-", "p_brand", "p_type").alias("b"), F.length("p_name").alias("c"), F.regexp_extract("p_brand", r"(\d+)", 1).alias("d"), F.element_at(F.split("p_name", " "), 1).alias("e")), "SELECT p_partkey, lower(substr(p_name, 1, 4)) AS a, concat_ws('-', p_brand, p_type) AS b, CAST(length(p_name) AS INT) AS c, regexp_extract(p_brand, '(\\d+)', 1) AS d, string_split(p_name, ' ')[1] AS e FROM part"),
    "fn_date": _q(lambda t: t("events").select("event_id", F.date_trunc("hour", "ts").alias("h"), F.year("ts").alias("y"), F.datediff("ts", F.lit("2024-01-01")).alias("d"), F.unix_timestamp("ts").alias("u")), "SELECT event_id, date_trunc('hour', ts) AS h, CAST(year(ts) AS INT) AS y, CAST(date_diff('day', DATE '2024-01-01', ts::DATE) AS INT) AS d, CAST(floor(epoch(ts)) AS BIGINT) AS u FROM events"),
    "fn_math": _q(lambda t: t("lineitem").select("l_orderkey", "l_linenumber", F.floor("l_quantity").alias("f"), F.round(F.pow("l_quantity", F.lit(0.5)), 6).alias("r"), F.pmod("l_suppkey", F.lit(7)).alias("m"), F.greatest("l_orderkey", "l_partkey").alias("g"), F.ceil("l_tax").alias("c")), "SELECT l_orderkey, l_linenumber, CAST(floor(l_quantity) AS BIGINT) AS f, round(pow(l_quantity, 0.5), 6) AS r, l_suppkey % 7 AS m, greatest(l_orderkey, l_partkey) AS g, CAST(ceil(l_tax) AS BIGINT) AS c FROM lineitem"),
    "fn_array": _q(lambda t: t("nation").select("n_nationkey", F.array_join(F.transform(F.filter(F.sequence(F.lit(0), F.col("n_nationkey")), lambda x: x % 3 == 0), lambda x: x * 2), ",").alias("a"), F.size(F.array_intersect(F.sequence(F.lit(0), F.col("n_nationkey")), F.array(F.lit(3), F.lit(5)))).alias("b")), "SELECT n_nationkey, array_to_string([x * 2 for x in range(0, n_nationkey + 1) if x % 3 = 0], ',') AS a, CAST(len(list_intersect(range(0, n_nationkey + 1), [3, 5])) AS INT) AS b FROM nation"),
    "fn_map": _q(lambda t: t("nation").select("n_nationkey", F.element_at(m := F.map_from_arrays(F.array(F.lit("a"), F.lit("b")), F.array(F.col("n_nationkey"), F.col("n_regionkey"))), "b").alias("b"), F.array_join(F.map_keys(m), ",").alias("k")), "SELECT n_nationkey, n_regionkey AS b, 'a,b' AS k FROM nation"),
    "fn_json": _q(lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").alias("k")), "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events"),
    "fn_cond": _q(lambda t: t("customer").select("c_custkey", F.when(F.col("c_acctbal") > 5000, "rich").when(F.col("c_acctbal") > 0, "some").otherwise("none").alias("c"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("-")).alias("s")), "SELECT c_custkey, CASE WHEN c_acctbal > 5000 THEN 'rich' WHEN c_acctbal > 0 THEN 'some' ELSE 'none' END AS c, coalesce(nullif(c_mktsegment, 'BUILDING'), '-') AS s FROM customer"),
    "sample_degrees": _q(lambda t: t("lineitem").sample(0.1, seed=1).groupBy("l_returnflag").agg(_n()), None),
    "edges_vec_bucket": _q(lambda t: t("embeddings").select("vec_id", F.array_position("embedding", F.array_max("embedding")).alias("bucket")), "SELECT vec_id, CAST(list_position(embedding, list_max(embedding)) AS BIGINT) AS bucket FROM embeddings"),
}
