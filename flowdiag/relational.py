"""General operators around the methods: sources, predicates, joins, aggregates, windows, functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowdiag import storage
from flowdiag.registry import Registry, Tables

relational = Registry()
query = relational.query
c, lit = F.col, F.lit


def money(name: str):
    """Exact sums: doubles with two decimals as decimals."""
    return F.col(name).cast("decimal(18,2)")


M = "{}::DECIMAL(18,2)".format

# ---- sources and sinks -------------------------------------------------------------------------


@query("scan_parquet_pruned", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1997-01-01'")
def scan_parquet_pruned(t: Tables) -> DataFrame:
    return t.lineitem.where("l_shipdate >= timestamp_ntz'1996-01-01' and l_shipdate < timestamp_ntz'1997-01-01'").select("l_orderkey", "l_quantity")


def _roundtrip(name: str, kind: str, table: str, sql: str, columns: str) -> None:
    @query(name, sql)
    def body(t: Tables) -> DataFrame:
        df = getattr(t, table).select(*columns.split(","))
        path = storage.shared_folder(t.spark)
        df.write.format(kind).save(path)
        return t.spark.read.schema(df.schema).format(kind).load(path)


_roundtrip("scan_csv_roundtrip", "csv", "nation", "SELECT n_nationkey, n_name, n_regionkey FROM nation", "n_nationkey,n_name,n_regionkey")
_roundtrip("scan_json_roundtrip", "json", "part", "SELECT p_partkey, p_name, p_retailprice FROM part", "p_partkey,p_name,p_retailprice")
_roundtrip("scan_orc_roundtrip", "orc", "events", "SELECT event_id, event_type, value FROM events", "event_id,event_type,value")


@query("scan_text_lines", "SELECT p_name AS value FROM part")
def scan_text_lines(t: Tables) -> DataFrame:
    path = storage.shared_folder(t.spark)
    t.part.select(c("p_name").alias("value")).write.text(path)
    return t.spark.read.text(path)


@query("scan_partition_prune", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_returnflag = 'R'")
def scan_partition_prune(t: Tables) -> DataFrame:
    path = storage.shared_folder(t.spark)
    # Rows of a flag are gathered first, so a task doesn't open a file for every flag.
    t.lineitem.select("l_orderkey", "l_quantity", "l_returnflag").repartition("l_returnflag", c("l_orderkey") % 4).write.partitionBy("l_returnflag").parquet(path)
    return t.spark.read.parquet(path).where("l_returnflag = 'R'").select("l_orderkey", "l_quantity")


@query("sink_bucketed", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def sink_bucketed(t: Tables) -> DataFrame:
    """Both sides bucketed by order key: the join and the count need no exchange."""
    import uuid

    names = [f"flowdiag_{side}_{uuid.uuid4().hex[:12]}" for side in "ol"]
    for name, df, key in ((names[0], t.orders.select("o_orderkey"), "o_orderkey"), (names[1], t.lineitem.select("l_orderkey"), "l_orderkey")):
        df.write.bucketBy(8, key).sortBy(key).format("parquet").saveAsTable(name)
    o, li = (t.spark.table(n) for n in names)
    return o.hint("merge").join(li, c("o_orderkey") == c("l_orderkey")).groupBy("o_orderkey").agg(F.count(lit(1)).alias("n"))


@query("sink_noop", "SELECT count(*) AS n FROM orders")
def sink_noop(t: Tables) -> DataFrame:
    """The bench sink runs the plan and keeps nothing; the count comes from an observation on the way."""
    from pyspark.sql import Observation

    seen = Observation()
    t.orders.observe(seen, F.count(lit(1)).alias("n")).write.format("noop").mode("overwrite").save()
    return t.spark.createDataFrame([(seen.get["n"],)], "n long")


@query("sink_itemsets", "SELECT p_brand AS itemset, count(*) AS support FROM part GROUP BY 1")
def sink_itemsets(t: Tables) -> DataFrame:
    return storage.keep(t.part.groupBy(c("p_brand").alias("itemset")).agg(F.count(lit(1)).alias("support")))


# ---- projections and predicates -----------------------------------------------------------------


@query("project_expr", f"SELECT l_orderkey, l_linenumber, ({M('l_extendedprice')} * (1 - {M('l_discount')}))::DOUBLE AS net, l_quantity::BIGINT AS qty FROM lineitem")
def project_expr(t: Tables) -> DataFrame:
    return t.lineitem.select("l_orderkey", "l_linenumber", (money("l_extendedprice") * (1 - money("l_discount"))).cast("double").alias("net"), c("l_quantity").cast("long").alias("qty"))


def _where(name: str, table: str, key: str, condition: str, spark: str | None = None) -> None:
    @query(name, f"SELECT {key} FROM {table} WHERE {condition}")
    def body(t: Tables) -> DataFrame:
        return getattr(t, table).where(spark or condition).select(*key.split(", "))


_where("filter_conj", "lineitem", "l_orderkey, l_linenumber", "l_quantity < 10 AND l_discount > 0.05 AND l_returnflag = 'A'")
_where("filter_disj_not", "lineitem", "l_orderkey, l_linenumber", "NOT (l_quantity < 40 OR l_returnflag = 'N')")
_where("filter_in", "orders", "o_orderkey", "o_orderstatus IN ('F', 'P')")
_where("filter_between", "part", "p_partkey", "p_size BETWEEN 10 AND 20")
_where("filter_like", "part", "p_partkey", "p_brand LIKE '%#1%'")
_where("filter_rlike", "orders", "o_orderkey", "regexp_matches(o_orderpriority, '^[12]-')", "o_orderpriority rlike '^[12]-'")


@query("filter_null_safe", "SELECT o_orderkey FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON o_orderkey = l_orderkey WHERE l_orderkey IS NULL")
def filter_null_safe(t: Tables) -> DataFrame:
    both = t.orders.join(t.lineitem.select("l_orderkey").distinct(), c("o_orderkey") == c("l_orderkey"), "left")
    return both.where(c("l_orderkey").eqNullSafe(lit(None).cast("long"))).select("o_orderkey")


@query("case_bucket", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS band FROM part")
def case_bucket(t: Tables) -> DataFrame:
    return t.part.select("p_partkey", F.when(c("p_size") < 10, "small").when(c("p_size") < 30, "medium").otherwise("large").alias("band"))


@query("distinct_rows", "SELECT DISTINCT l_returnflag, l_linestatus, l_linenumber FROM lineitem")
def distinct_rows(t: Tables) -> DataFrame:
    return t.lineitem.select("l_returnflag", "l_linestatus", "l_linenumber").distinct()


@query("drop_duplicates_key", "SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem")
def drop_duplicates_key(t: Tables) -> DataFrame:
    return t.lineitem.dropDuplicates(["l_orderkey", "l_linenumber"]).select("l_orderkey", "l_linenumber")


@query("sample_hash", "SELECT o_orderkey FROM orders WHERE o_orderkey % 10 = 3")
def sample_hash(t: Tables) -> DataFrame:
    """A repeatable sample operator: every tenth key class."""
    return t.orders.where(F.pmod("o_orderkey", lit(10)) == 3).select("o_orderkey")


# ---- joins --------------------------------------------------------------------------------------


@query("join_broadcast", f"SELECT p_brand, sum({M('l_extendedprice')})::DOUBLE AS total FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_broadcast(t: Tables) -> DataFrame:
    # Left to the size threshold: a part table beyond it is shuffled.
    return t.lineitem.join(t.part, c("l_partkey") == c("p_partkey")).groupBy("p_brand").agg(F.sum(money("l_extendedprice")).cast("double").alias("total"))


_STATUS = "SELECT o_orderstatus, count(*) AS n, sum(l_quantity) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"


def _strategy(name: str, hint: str) -> None:
    @query(name, _STATUS)
    def body(t: Tables) -> DataFrame:
        return t.lineitem.join(t.orders.hint(hint), c("o_orderkey") == c("l_orderkey")).groupBy("o_orderstatus").agg(F.count(lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))


_strategy("join_shuffle_hash", "shuffle_hash")
_strategy("join_sort_merge", "merge")


def _outer(name: str, how: str) -> None:
    @query(name, f"SELECT c_custkey, count(o_orderkey) AS n FROM customer {how.upper()} JOIN orders ON c_custkey = o_custkey GROUP BY 1")
    def body(t: Tables) -> DataFrame:
        return t.customer.join(t.orders, c("c_custkey") == c("o_custkey"), how).groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


for _how in ("left", "right", "full"):
    _outer(f"join_{_how}", _how)
    _outer(f"join_{_how}_whole", _how)


@query("join_semi", "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
def join_semi(t: Tables) -> DataFrame:
    return t.orders.join(t.lineitem, c("o_orderkey") == c("l_orderkey"), "left_semi").select("o_orderkey")


@query("join_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(t: Tables) -> DataFrame:
    return t.orders.join(t.lineitem, c("o_orderkey") == c("l_orderkey"), "left_anti").select("o_orderkey")


@query("join_cross", "SELECT r_name, n_name FROM region, nation")
def join_cross(t: Tables) -> DataFrame:
    """The operator itself, on two tables of fixed size (5 and 25 rows)."""
    return t.region.select("r_name").crossJoin(t.nation.select("n_name"))


@query("join_self_pairs", "WITH b AS (SELECT DISTINCT l_orderkey AS k, l_suppkey AS s FROM lineitem) SELECT x.s AS a, y.s AS b, count(*) AS n FROM b x JOIN b y ON x.k = y.k AND x.s < y.s GROUP BY 1, 2")
def join_self_pairs(t: Tables) -> DataFrame:
    b = t.lineitem.select(c("l_orderkey").alias("k"), c("l_suppkey").alias("a")).distinct()
    return b.join(b.withColumnRenamed("a", "b"), "k").where("a < b").groupBy("a", "b").agg(F.count(lit(1)).alias("n"))


@query("join_nested_loop", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey <> b.n_regionkey")
def join_nested_loop(t: Tables) -> DataFrame:
    x = t.nation.select(c("n_nationkey").alias("k"), c("n_regionkey").alias("r"), c("n_name").alias("a"))
    y = t.nation.select(c("n_nationkey").alias("k2"), c("n_regionkey").alias("r2"), c("n_name").alias("b"))
    return x.join(F.broadcast(y), (c("k") < c("k2")) & (c("r") != c("r2"))).select("a", "b")


@query("join_range_bucketed", "WITH bands AS (SELECT p_size AS band, 900.0 + 20 * p_size AS lo, 900.0 + 20 * p_size + 37 AS hi FROM part GROUP BY p_size) SELECT band, count(*) AS n FROM part JOIN bands ON p_retailprice >= lo AND p_retailprice < hi GROUP BY band")
def join_range_bucketed(t: Tables) -> DataFrame:
    """Bands are copied into every bin of width 50 that they touch, so the join has an equality."""
    size = c("p_size").cast("double")
    bands = t.part.select("p_size").distinct().select(c("p_size").alias("band"), (900 + 20 * size).alias("lo"), (900 + 20 * size + 37).alias("hi"))
    bands = bands.withColumn("bin", F.explode(F.sequence(F.floor(c("lo") / 50), F.floor(c("hi") / 50))))
    parts = t.part.select("p_retailprice", F.floor(c("p_retailprice") / 50).alias("bin"))
    return parts.join(bands, "bin").where("p_retailprice >= lo and p_retailprice < hi").groupBy("band").agg(F.count(lit(1)).alias("n"))


@query("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 1 HOUR")
def join_interval(t: Tables) -> DataFrame:
    """Hours as an equality: a view looks into its own and the next hour."""
    e = t.events.withColumn("hour", F.floor(F.expr("timestampdiff(SECOND, timestamp_ntz'1970-01-01 00:00:00', ts)") / 3600))
    a = e.where("event_type = 'view'").select("user_id", c("event_id").alias("a"), c("ts").alias("at"), F.explode(F.array("hour", c("hour") + 1)).alias("hour"))
    b = e.where("event_type = 'purchase'").select("user_id", c("event_id").alias("b"), c("ts").alias("bt"), "hour")
    return a.join(b, ["user_id", "hour"]).where("bt >= at and bt < at + interval 1 hour").select("a", "b")


@query("join_asof", "SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def join_asof(t: Tables) -> DataFrame:
    """Latest view before each purchase, by one window over both kinds."""
    w = Window.partitionBy("user_id").orderBy("ts", F.when(c("event_type") == "view", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, 0)
    seen = t.events.where("event_type in ('view', 'purchase')").withColumn("view_id", F.last(F.when(c("event_type") == "view", c("event_id")), ignorenulls=True).over(w))
    return seen.where("event_type = 'purchase'").select("event_id", "view_id")


@query("join_multiway", f"SELECT r_name, s_name, sum({M('l_extendedprice')})::DOUBLE AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def join_multiway(t: Tables) -> DataFrame:
    star = t.lineitem.join(t.orders, c("l_orderkey") == c("o_orderkey")).join(t.customer, c("o_custkey") == c("c_custkey")).join(t.supplier, c("l_suppkey") == c("s_suppkey"))
    star = star.join(t.nation, c("c_nationkey") == c("n_nationkey")).join(t.region, c("n_regionkey") == c("r_regionkey"))
    return star.groupBy("r_name", "s_name").agg(F.sum(money("l_extendedprice")).cast("double").alias("total"))


@query("join_salted", "SELECT flag, n AS flag_rows, count(*) AS rows FROM lineitem JOIN (SELECT l_returnflag AS flag, count(*) AS n FROM lineitem GROUP BY 1) ON l_returnflag = flag GROUP BY 1, 2")
def join_salted(t: Tables) -> DataFrame:
    """A few heavy keys: the large side is salted by its rows' own hash, the small side copied to each salt."""
    salts = 8
    small = t.lineitem.groupBy(c("l_returnflag").alias("flag")).agg(F.count(lit(1)).alias("n")).withColumn("salt", F.explode(F.sequence(lit(0), lit(salts - 1))))
    large = t.lineitem.select("l_returnflag", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), lit(salts)).cast("int").alias("s"))
    return large.join(small.hint("merge"), (c("l_returnflag") == c("flag")) & (c("s") == c("salt"))).groupBy("flag", c("n").alias("flag_rows")).agg(F.count(lit(1)).alias("rows"))


@query("join_lateral_topn", "SELECT o_orderkey, l_extendedprice FROM orders, LATERAL (SELECT DISTINCT l_extendedprice FROM lineitem WHERE l_orderkey = o_orderkey ORDER BY 1 DESC LIMIT 2)")
def join_lateral_topn(t: Tables) -> DataFrame:
    top = "SELECT DISTINCT l_extendedprice FROM {lineitem} WHERE l_orderkey = o_orderkey ORDER BY l_extendedprice DESC LIMIT 2"
    return t.spark.sql(f"SELECT o_orderkey, x.l_extendedprice FROM {{orders}}, LATERAL ({top}) x", orders=t.orders, lineitem=t.lineitem)


# ---- aggregates ---------------------------------------------------------------------------------


@query("agg_hash", f"SELECT l_returnflag, l_linestatus, sum({M('l_quantity')})::DOUBLE AS qty, count(*) AS n, round(avg(l_discount), 6) AS disc, min(l_tax) AS low, max(l_tax) AS high FROM lineitem GROUP BY 1, 2")
def agg_hash(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(F.sum(money("l_quantity")).cast("double").alias("qty"), F.count(lit(1)).alias("n"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_tax").alias("low"), F.max("l_tax").alias("high"))


@query("agg_sort_objects", "SELECT l_orderkey, string_agg(l_partkey::VARCHAR, ',' ORDER BY l_partkey) AS parts FROM lineitem GROUP BY 1")
def agg_sort_objects(t: Tables) -> DataFrame:
    parts = F.transform(F.sort_array(F.collect_list("l_partkey")), lambda x: x.cast("string"))
    return t.lineitem.groupBy("l_orderkey").agg(F.array_join(parts, ",").alias("parts"))


@query("agg_two_level", "SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY 1")
def agg_two_level(t: Tables) -> DataFrame:
    local = t.lineitem.groupBy("l_returnflag", F.pmod("l_orderkey", lit(16)).alias("part")).agg(F.count(lit(1)).alias("local"))
    return local.groupBy("l_returnflag").agg(F.sum("local").alias("n"))


@query("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
def agg_distinct(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"))


@query("agg_multi_distinct", "SELECT l_linestatus, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, count(*) AS n FROM lineitem GROUP BY 1")
def agg_multi_distinct(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_linestatus").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"), F.count(lit(1)).alias("n"))


@query("agg_filtered", "SELECT user_id, count(*) FILTER (event_type = 'view') AS views, count(*) FILTER (value > 50) AS large FROM events GROUP BY 1")
def agg_filtered(t: Tables) -> DataFrame:
    return t.events.groupBy("user_id").agg(F.count_if(c("event_type") == "view").alias("views"), F.expr("count(*) filter (where value > 50)").alias("large"))


@query("agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 30")
def agg_having(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_partkey").agg(F.count(lit(1)).alias("n")).where("n > 30")


@query("agg_global", f"SELECT count(*) AS n, sum({M('l_extendedprice')})::DOUBLE AS total FROM lineitem")
def agg_global(t: Tables) -> DataFrame:
    return t.lineitem.agg(F.count(lit(1)).alias("n"), F.sum(money("l_extendedprice")).cast("double").alias("total"))


@query("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n, GROUPING(l_returnflag)::INTEGER AS g FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus), ())")
def agg_grouping_sets(t: Tables) -> DataFrame:
    f, s = c("l_returnflag"), c("l_linestatus")
    return t.lineitem.groupingSets([[f, s], [s], []], f, s).agg(F.count(lit(1)).alias("n"), F.grouping("l_returnflag").cast("int").alias("g"))


@query("agg_cube", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)")
def agg_cube(t: Tables) -> DataFrame:
    return t.part.cube("p_brand", "p_type").agg(F.count(lit(1)).alias("n"))


@query("agg_rollup", "SELECT p_type, p_size, count(*) AS n FROM part GROUP BY ROLLUP (p_type, p_size)")
def agg_rollup(t: Tables) -> DataFrame:
    return t.part.rollup("p_type", "p_size").agg(F.count(lit(1)).alias("n"))


@query("agg_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'O') AS \"O\", count(*) FILTER (l_linestatus = 'F') AS \"F\" FROM lineitem GROUP BY 1")
def agg_pivot(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).agg(F.count(lit(1))).na.fill(0)


@query("unpivot", "SELECT event_id, 'value' AS metric, value AS x FROM events UNION ALL SELECT event_id, 'user', user_id::DOUBLE FROM events")
def unpivot(t: Tables) -> DataFrame:
    return t.events.select("event_id", "value", c("user_id").cast("double").alias("user")).unpivot("event_id", ["value", "user"], "metric", "x")


@query("agg_percentiles", "SELECT l_returnflag, " + ", ".join(f"round(quantile_cont(l_quantity, {p / 100}), 6) AS p{p}" for p in (25, 50, 75, 95)) + " FROM lineitem GROUP BY 1")
def agg_percentiles(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_returnflag").agg(*[F.round(F.percentile("l_quantity", p / 100), 6).alias(f"p{p}") for p in (25, 50, 75, 95)])


@query("agg_moments", "WITH m AS (SELECT *, avg(l_quantity) OVER (PARTITION BY l_returnflag) AS m FROM lineitem) SELECT l_returnflag, round(var_pop(l_quantity), 6) AS var, round(stddev_samp(l_quantity), 6) AS sd, round(avg(pow(l_quantity - m, 3)) / pow(avg(pow(l_quantity - m, 2)), 1.5), 6) AS skew FROM m GROUP BY 1")
def agg_moments(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_returnflag").agg(F.round(F.var_pop("l_quantity"), 6).alias("var"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.skewness("l_quantity"), 6).alias("skew"))


@query("agg_corr_regr", "SELECT l_returnflag, round(corr(l_extendedprice, l_quantity), 6) AS r, round(covar_samp(l_extendedprice, l_quantity), 3) AS cov, round(regr_slope(l_extendedprice, l_quantity), 5) AS slope, round(regr_r2(l_extendedprice, l_quantity), 6) AS r2 FROM lineitem GROUP BY 1")
def agg_corr_regr(t: Tables) -> DataFrame:
    y, x = "l_extendedprice", "l_quantity"
    return t.lineitem.groupBy("l_returnflag").agg(F.round(F.corr(y, x), 6).alias("r"), F.round(F.covar_samp(y, x), 3).alias("cov"), F.round(F.regr_slope(y, x), 5).alias("slope"), F.round(F.regr_r2(y, x), 6).alias("r2"))


@query("agg_arg_extreme", "SELECT o_custkey, arg_max(o_orderkey, o_totalprice) AS dearest, arg_min(o_orderkey, o_totalprice) AS cheapest FROM orders GROUP BY 1")
def agg_arg_extreme(t: Tables) -> DataFrame:
    return t.orders.groupBy("o_custkey").agg(F.max_by("o_orderkey", "o_totalprice").alias("dearest"), F.min_by("o_orderkey", "o_totalprice").alias("cheapest"))


@query("agg_bool", "SELECT l_returnflag, bool_and(l_quantity > 0) AS every, bool_or(l_quantity > 49) AS some FROM lineitem GROUP BY 1")
def agg_bool(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_returnflag").agg(F.bool_and(c("l_quantity") > 0).alias("every"), F.bool_or(c("l_quantity") > 49).alias("some"))


@query("agg_string", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def agg_string(t: Tables) -> DataFrame:
    return t.nation.groupBy("n_regionkey").agg(F.expr("listagg(n_name, ',') within group (order by n_name)").alias("names"))


@query("agg_histogram", "SELECT least(floor(value / 10), 20)::BIGINT AS bucket, count(*) AS n FROM events GROUP BY 1")
def agg_histogram(t: Tables) -> DataFrame:
    return t.events.groupBy((F.width_bucket("value", lit(0.0), lit(200.0), lit(20)) - 1).alias("bucket")).agg(F.count(lit(1)).alias("n"))


@query("approx_distinct", "SELECT count(DISTINCT l_partkey) AS exact, true AS hll_near, true AS sketch_near FROM lineitem")
def approx_distinct(t: Tables) -> DataFrame:
    """Exact count, and whether HyperLogLog (2 % aimed at) and the mergeable sketch (2^12 registers) come within
    four standard errors of it."""
    found = t.lineitem.agg(F.count_distinct("l_partkey").alias("exact"), F.approx_count_distinct("l_partkey", 0.02).alias("hll"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("sketch"))
    near = lambda x, bound: F.abs(c(x) - c("exact")) <= bound * c("exact")
    return found.select("exact", near("hll", 0.08).alias("hll_near"), near("sketch", 0.065).alias("sketch_near"))


@query("approx_percentile", "SELECT l_returnflag, count(*) AS n, true AS near FROM lineitem GROUP BY 1")
def approx_percentile(t: Tables) -> DataFrame:
    """Whether the sketched 90th percentile's rank is within its bound, a 10,000th of the rows and one row."""
    sketched = t.lineitem.groupBy("l_returnflag").agg(F.percentile_approx("l_extendedprice", 0.9, 10_000).alias("x"), F.count(lit(1)).alias("n"))
    x = c("l_extendedprice")
    ranks = t.lineitem.join(F.broadcast(sketched), "l_returnflag").groupBy("l_returnflag", "n").agg(F.sum((x < c("x")).cast("long")).alias("below"), F.sum((x <= c("x")).cast("long")).alias("upto"))
    slack = c("n") / 10_000 + 1
    return ranks.select("l_returnflag", "n", ((c("below") <= 0.9 * c("n") + slack) & (c("upto") >= 0.9 * c("n") - slack)).alias("near"))


@query("approx_heavy_hitters", "SELECT least(20, count(DISTINCT w)) AS words, true AS near FROM (SELECT unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS w FROM documents)")
def approx_heavy_hitters(t: Tables) -> DataFrame:
    """Most frequent words by a bounded sketch: how many, and whether each count is within its bound, total / 10,000,
    and no word that is left out is more frequent than that allows."""
    words = t.documents.select(F.explode(F.regexp_extract_all(F.lower("text"), lit("\\p{L}+"), lit(0))).alias("word"))
    top = words.agg(F.expr("approx_top_k(word, 20, 10000)").alias("k"), F.count(lit(1)).alias("total")).select("total", F.explode("k").alias("k")).select("total", c("k.item").alias("word"), c("k.count").alias("n"))
    exact = words.groupBy("word").agg(F.count(lit(1)).alias("exact"))
    # Twenty rows against all words.
    both = exact.join(F.broadcast(top), "word", "left")
    found = both.agg(F.count("n").alias("words"), F.max(F.abs(c("n") - c("exact"))).alias("off"), F.max(F.when(c("n").isNull(), c("exact"))).alias("missed"), F.min("n").alias("least"), F.max("total").alias("total"))
    bound = c("total") / 10_000
    return found.select("words", ((c("off") <= bound) & (F.coalesce("missed", lit(0)) <= c("least") + bound)).alias("near"))


# ---- windows ------------------------------------------------------------------------------------


@query("win_row_number", "SELECT l_partkey, (row_number() OVER (PARTITION BY l_partkey % 10 ORDER BY count(*) DESC, l_partkey))::INTEGER AS code FROM lineitem GROUP BY l_partkey")
def win_row_number(t: Tables) -> DataFrame:
    w = Window.partitionBy(c("l_partkey") % 10).orderBy(F.desc("n"), "l_partkey")
    return t.lineitem.groupBy("l_partkey").agg(F.count(lit(1)).alias("n")).select("l_partkey", F.row_number().over(w).alias("code"))


@query("win_ranks", "SELECT p_partkey, (rank() OVER w)::INTEGER AS r, (dense_rank() OVER w)::INTEGER AS d, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS cd, (ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey))::INTEGER AS q FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def win_ranks(t: Tables) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return t.part.select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")).alias("q"))


def _by_user() -> Window:
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


_US = "(PARTITION BY user_id ORDER BY ts, event_id"


@query("win_lag_lead", f"SELECT event_id, lag(value) OVER {_US}) AS before, lead(value, 2, 0) OVER {_US}) AS later FROM events")
def win_lag_lead(t: Tables) -> DataFrame:
    return t.events.select("event_id", F.lag("value").over(_by_user()).alias("before"), F.lead("value", 2, 0.0).over(_by_user()).alias("later"))


@query("win_first_last_nth", f"SELECT event_id, first_value(value) OVER {_US} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS f, last_value(value) OVER {_US} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS l, nth_value(value, 2) OVER {_US} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS s FROM events")
def win_first_last_nth(t: Tables) -> DataFrame:
    w = _by_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t.events.select("event_id", F.first("value").over(w).alias("f"), F.last("value").over(w).alias("l"), F.nth_value("value", 2).over(w).alias("s"))


@query("win_running_sum", f"SELECT event_id, (sum({M('value')}) OVER {_US} ROWS UNBOUNDED PRECEDING))::DOUBLE AS s FROM events")
def win_running_sum(t: Tables) -> DataFrame:
    return t.events.select("event_id", F.sum(money("value")).over(_by_user().rowsBetween(Window.unboundedPreceding, 0)).cast("double").alias("s"))


@query("win_moving_avg", f"SELECT event_id, round(avg(value) OVER {_US} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS a FROM events")
def win_moving_avg(t: Tables) -> DataFrame:
    return t.events.select("event_id", F.round(F.avg("value").over(_by_user().rowsBetween(-2, 0)), 6).alias("a"))


@query("win_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_interval(t: Tables) -> DataFrame:
    at = F.expr("timestampdiff(SECOND, timestamp_ntz'1970-01-01 00:00:00', ts)")
    return t.events.select("event_id", F.count(lit(1)).over(Window.partitionBy("user_id").orderBy(at).rangeBetween(-3600, 0)).alias("n"))


@query("win_share", "SELECT p_brand, p_type, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY p_brand), 6) AS share FROM part GROUP BY 1, 2")
def win_share(t: Tables) -> DataFrame:
    return t.part.groupBy("p_brand", "p_type").agg(F.count(lit(1)).alias("n")).withColumn("share", F.round(c("n") / F.sum("n").over(Window.partitionBy("p_brand")), 6))


@query("win_gaps_islands", f"SELECT user_id, g, count(*) AS n FROM (SELECT user_id, sum(CASE WHEN gap > INTERVAL 1 DAY THEN 1 ELSE 0 END) OVER {_US} ROWS UNBOUNDED PRECEDING)::BIGINT AS g FROM (SELECT *, ts - lag(ts) OVER {_US}) AS gap FROM events)) GROUP BY 1, 2")
def win_gaps_islands(t: Tables) -> DataFrame:
    gap = c("ts") - F.lag("ts").over(_by_user())
    marked = t.events.withColumn("new", F.coalesce((gap > F.expr("interval 1 day")).cast("int"), lit(0)))
    return marked.withColumn("g", F.sum("new").over(_by_user().rowsBetween(Window.unboundedPreceding, 0))).groupBy("user_id", "g").agg(F.count(lit(1)).alias("n"))


@query("win_topk_per_group", "SELECT l_suppkey, l_extendedprice FROM (SELECT l_suppkey, l_extendedprice, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC) AS r FROM lineitem) WHERE r <= 3")
def win_topk_per_group(t: Tables) -> DataFrame:
    w = Window.partitionBy("l_suppkey").orderBy(F.desc("l_extendedprice"))
    return t.lineitem.select("l_suppkey", "l_extendedprice", F.row_number().over(w).alias("r")).where("r <= 3").drop("r")


# ---- sort, limit, sets --------------------------------------------------------------------------


@query("sort_multi_nulls", "SELECT c_custkey, max(o_totalprice) AS top FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1 ORDER BY top DESC NULLS LAST, c_custkey")
def sort_multi_nulls(t: Tables) -> DataFrame:
    best = t.customer.join(t.orders, c("c_custkey") == c("o_custkey"), "left").groupBy("c_custkey").agg(F.max("o_totalprice").alias("top"))
    return best.orderBy(F.desc_nulls_last("top"), "c_custkey")


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50")
def topk_global(t: Tables) -> DataFrame:
    return t.orders.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(50)


@query("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 30")
def limit_offset(t: Tables) -> DataFrame:
    return t.orders.select("o_orderkey").orderBy("o_orderkey").offset(30).limit(20)


@query("sort_range_partition", "SELECT o_orderkey, o_totalprice FROM orders")
def sort_range_partition(t: Tables) -> DataFrame:
    return t.orders.select("o_orderkey", "o_totalprice").repartitionByRange("o_totalprice").sortWithinPartitions("o_totalprice")


_CN, _SN = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"


def _sets(name: str, word: str, combine) -> None:
    @query(name, f"{_CN} {word} {_SN}")
    def body(t: Tables) -> DataFrame:
        return combine(t.customer.select(c("c_nationkey").alias("k")), t.supplier.select(c("s_nationkey").alias("k")))


_sets("set_union_all", "UNION ALL", lambda a, b: a.union(b))
_sets("set_union_distinct", "UNION", lambda a, b: a.union(b).distinct())
_sets("set_intersect", "INTERSECT", lambda a, b: a.intersect(b))
_sets("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b))
_sets("set_except", "EXCEPT", lambda a, b: a.subtract(b))
_sets("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))


@query("set_union_by_name", "SELECT c_custkey AS id, c_name AS name, NULL::DOUBLE AS bal FROM customer UNION ALL SELECT s_suppkey, NULL, s_acctbal FROM supplier")
def set_union_by_name(t: Tables) -> DataFrame:
    a = t.customer.select(c("c_custkey").alias("id"), c("c_name").alias("name"))
    return a.unionByName(t.supplier.select(c("s_acctbal").alias("bal"), c("s_suppkey").alias("id")), allowMissingColumns=True)


# ---- functions ----------------------------------------------------------------------------------


@query("fn_string", "SELECT p_partkey, lower(p_name) AS lo, upper(p_brand) AS up, trim('  ' || p_type || ' ') AS tr, substr(p_name, 2, 3) AS su, p_brand || '-' || p_type AS cw, length(p_name)::INTEGER AS le, lpad(p_size::VARCHAR, 4, '0') AS lp, replace(p_brand, '#', '/') AS re, instr(p_name, 'a')::INTEGER AS ins, split_part(p_brand, '#', 2) AS sp FROM part")
def fn_string(t: Tables) -> DataFrame:
    return t.part.select(
        "p_partkey", F.lower("p_name").alias("lo"), F.upper("p_brand").alias("up"), F.trim(F.concat(lit("  "), "p_type", lit(" "))).alias("tr"), F.substring("p_name", 2, 3).alias("su"), F.concat_ws("-", "p_brand", "p_type").alias("cw"),
        F.length("p_name").alias("le"), F.lpad(c("p_size").cast("string"), 4, "0").alias("lp"), F.replace("p_brand", lit("#"), lit("/")).alias("re"), F.instr("p_name", "a").alias("ins"), F.split_part("p_brand", lit("#"), lit(2)).alias("sp"),
    )


@query("fn_regex_tokens", "SELECT doc_id, len(string_split_regex(text, '[.\n!?]+'))::INTEGER AS sentences, len(regexp_extract_all(lower(text), '\\p{L}+'))::INTEGER AS tokens, length(regexp_replace(text, '[^\\p{L}]+', ' ', 'g'))::INTEGER AS plain FROM documents")
def fn_regex_tokens(t: Tables) -> DataFrame:
    return t.documents.select("doc_id", F.size(F.split("text", "[.\\n!?]+")).alias("sentences"), F.size(F.regexp_extract_all(F.lower("text"), lit("\\p{L}+"), lit(0))).alias("tokens"), F.length(F.regexp_replace("text", "[^\\p{L}]+", " ")).alias("plain"))


@query("fn_url_parts", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/]+(/.*)$', 1) AS path FROM pages")
def fn_url_parts(t: Tables) -> DataFrame:
    return t.pages.select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.regexp_extract("url", "^[a-z]+://[^/]+(/.*)$", 1).alias("path"))


@query("fn_html_links", "SELECT page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::INTEGER AS n FROM pages")
def fn_html_links(t: Tables) -> DataFrame:
    return t.pages.select("page_id", F.size(F.regexp_extract_all("html", lit('href="([^"]*)"'), lit(1))).alias("n"))


@query("fn_levenshtein", "SELECT a.n_name AS a, b.n_name AS b, levenshtein(a.n_name, b.n_name)::INTEGER AS d FROM nation a JOIN nation b USING (n_regionkey)")
def fn_levenshtein(t: Tables) -> DataFrame:
    a = t.nation.select("n_regionkey", c("n_name").alias("a"))
    return a.join(a.withColumnRenamed("a", "b"), "n_regionkey").select("a", "b", F.levenshtein("a", "b").alias("d"))


@query("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS mo, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, (dayofweek(o_orderdate) + 1)::INTEGER AS dow, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INTEGER AS dd, (o_orderdate::DATE + INTERVAL 2 MONTH)::DATE AS am, last_day(o_orderdate) AS ld, strftime(o_orderdate, '%Y/%m') AS f FROM orders")
def fn_date(t: Tables) -> DataFrame:
    d = c("o_orderdate").cast("date")
    return t.orders.select(
        "o_orderkey", F.trunc(d, "month").alias("mo"), F.year(d).alias("y"), F.month(d).alias("m"), F.dayofweek(d).alias("dow"), F.datediff(d, lit("1992-01-01").cast("date")).alias("dd"), F.add_months(d, 2).alias("am"), F.last_day(d).alias("ld"), F.date_format(d, "yyyy/MM").alias("f")
    )


@query("fn_timestamp", "SELECT event_id, epoch_us(ts) // 1000 AS ms, strftime(ts + INTERVAL 90 MINUTE, '%Y-%m-%d %H:%M:%S') AS later FROM events")
def fn_timestamp(t: Tables) -> DataFrame:
    return t.events.select("event_id", F.expr("timestampdiff(MILLISECOND, timestamp_ntz'1970-01-01 00:00:00', ts)").alias("ms"), F.date_format(c("ts") + F.expr("interval 90 minutes"), "yyyy-MM-dd HH:mm:ss").alias("later"))


@query("fn_math", "SELECT l_orderkey, l_linenumber, ceil(l_quantity / 7)::BIGINT AS c, floor(l_quantity / 7)::BIGINT AS f, greatest(l_quantity, 25) AS g, least(l_discount, l_tax) AS le, round(ln(l_quantity), 6) AS lg, round(pow(l_discount, 2), 6) AS p, round(sqrt(l_quantity), 6) AS s, (l_orderkey % 7) AS m, CASE WHEN l_tax = 0 THEN NULL ELSE round(l_discount / l_tax, 6) END AS d FROM lineitem")
def fn_math(t: Tables) -> DataFrame:
    q = c("l_quantity")
    return t.lineitem.select(
        "l_orderkey", "l_linenumber", F.ceil(q / 7).alias("c"), F.floor(q / 7).alias("f"), F.greatest(q, lit(25.0)).alias("g"), F.least("l_discount", "l_tax").alias("le"), F.round(F.ln(q), 6).alias("lg"), F.round(F.pow("l_discount", lit(2)), 6).alias("p"), F.round(F.sqrt(q), 6).alias("s"),
        F.pmod("l_orderkey", lit(7)).alias("m"), F.round(F.try_divide("l_discount", "l_tax"), 6).alias("d"),
    )


_BASKET = "WITH b AS (SELECT l_orderkey AS k, list(l_suppkey ORDER BY l_suppkey) AS s, list(l_linenumber ORDER BY l_linenumber) AS n FROM lineitem GROUP BY 1)"
_S = "array_to_string({}, ',')".format


def _basket(t: Tables) -> DataFrame:
    return t.lineitem.groupBy(c("l_orderkey").alias("k")).agg(F.sort_array(F.collect_list("l_suppkey")).alias("s"), F.sort_array(F.collect_list(c("l_linenumber").cast("long"))).alias("n"))


def text(array):
    return F.array_join(F.transform(array, lambda x: x.cast("string")), ",")


@query("fn_array", f"{_BASKET} SELECT k, {_S('list_sort(list_distinct(s))')} AS d, {_S('list_sort(list_intersect(s, n))')} AS i, {_S('list_sort(list_distinct(list_concat(s, n)))')} AS u, {_S('list_sort(list_filter(list_distinct(s), lambda x: NOT list_contains(n, x)))')} AS e, list_contains(s, 1) AS c, list_has_any(s, n) AS o, len(s)::INTEGER AS z, {_S('s[1:2]')} AS h, coalesce(list_position(n, 2), 0)::BIGINT AS p FROM b")
def fn_array(t: Tables) -> DataFrame:
    return _basket(t).select(
        "k", text(F.sort_array(F.array_distinct("s"))).alias("d"), text(F.sort_array(F.array_intersect("s", "n"))).alias("i"), text(F.sort_array(F.array_union("s", "n"))).alias("u"), text(F.sort_array(F.array_except("s", "n"))).alias("e"),
        F.array_contains("s", 1).alias("c"), F.arrays_overlap("s", "n").alias("o"), F.size("s").alias("z"), text(F.slice("s", 1, 2)).alias("h"), F.array_position("n", 2).alias("p"),
    )


@query("fn_array_hof", f"{_BASKET} SELECT k, {_S('list_transform(s, lambda x: x * 2)')} AS t, {_S('list_filter(s, lambda x: x % 2 = 0)')} AS f, list_sum(s)::BIGINT AS a, len(list_filter(s, lambda x: x > 90)) > 0 AS e, len(list_filter(s, lambda x: x > 0)) = len(s) AS al FROM b")
def fn_array_hof(t: Tables) -> DataFrame:
    return _basket(t).select(
        "k", text(F.transform("s", lambda x: x * 2)).alias("t"), text(F.filter("s", lambda x: x % 2 == 0)).alias("f"), F.aggregate("s", lit(0).cast("long"), lambda a, x: a + x).alias("a"), F.exists("s", lambda x: x > 90).alias("e"), F.forall("s", lambda x: x > 0).alias("al")
    )


@query("fn_dot_product", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm FROM embeddings")
def fn_dot_product(t: Tables) -> DataFrame:
    v = c("embedding").cast("array<double>")
    return t.embeddings.select("vec_id", F.round(F.aggregate(F.zip_with(v, v, lambda a, b: a * b), lit(0.0), lambda a, x: a + x), 6).alias("norm"))


@query("fn_explode", f"{_BASKET} SELECT k, unnest(s) AS s, generate_subscripts(s, 1)::INTEGER - 1 AS i FROM b")
def fn_explode(t: Tables) -> DataFrame:
    return _basket(t).select("k", F.posexplode("s").alias("i", "s"))


@query("fn_inline_flatten", f"{_BASKET}, f AS (SELECT k, list_concat(s, n) AS x FROM b) SELECT k, unnest(x) AS v FROM f")
def fn_inline_flatten(t: Tables) -> DataFrame:
    rows = F.transform(F.flatten(F.array("s", "n")), lambda x: F.struct(x.alias("v")))
    return _basket(t).select("k", F.inline(rows))


@query("fn_map", "SELECT p_type, string_agg(p_brand || '=' || n, ',' ORDER BY p_brand) AS m, max(n) FILTER (p_brand = 'Brand#11') AS one, count(*) FILTER (n > 5)::INTEGER AS big FROM (SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY 1, 2) GROUP BY 1")
def fn_map(t: Tables) -> DataFrame:
    m = t.part.groupBy("p_type", "p_brand").agg(F.count(lit(1)).alias("n")).groupBy("p_type").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("p_brand", "n")))).alias("m"))
    return m.select("p_type", F.array_join(F.transform(F.map_entries("m"), lambda e: F.concat_ws("=", e["key"], e["value"])), ",").alias("m"), F.try_element_at("m", lit("Brand#11")).alias("one"), F.size(F.map_filter("m", lambda k, v: v > 5)).alias("big"))


@query("fn_struct", "SELECT l_orderkey, arg_min(l_partkey, (l_extendedprice, l_partkey)) AS part, min(l_extendedprice) AS price FROM lineitem GROUP BY 1")
def fn_struct(t: Tables) -> DataFrame:
    return t.lineitem.groupBy("l_orderkey").agg(F.min(F.struct("l_extendedprice", "l_partkey")).alias("x")).select("l_orderkey", c("x").getField("l_partkey").alias("part"), c("x.l_extendedprice").alias("price"))


@query("fn_json", "SELECT event_id, (props::JSON ->> '$.k')::BIGINT AS k FROM events")
def fn_json(t: Tables) -> DataFrame:
    return t.events.select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("fn_variant", "SELECT event_id, (props::JSON ->> '$.k')::BIGINT AS k, true AS same FROM events")
def fn_variant(t: Tables) -> DataFrame:
    v = F.variant_get(F.parse_json("props"), "$.k", "long")
    return t.events.select("event_id", v.alias("k"), (F.get_json_object("props", "$.k").cast("long") == v).alias("same"))


@query("fn_conditional", "SELECT c_custkey, coalesce(o.n, 0) AS n, nullif(o.n, 10) AS x, CASE WHEN o.n IS NOT NULL THEN 'some' ELSE 'none' END AS w FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) o ON c_custkey = o_custkey")
def fn_conditional(t: Tables) -> DataFrame:
    o = t.orders.groupBy("o_custkey").agg(F.count(lit(1)).alias("cnt"))
    return t.customer.join(o, c("c_custkey") == c("o_custkey"), "left").select("c_custkey", F.coalesce("cnt", lit(0)).alias("n"), F.nullif("cnt", lit(10)).alias("x"), F.nvl2("cnt", lit("some"), lit("none")).alias("w"))


@query("fn_cast", "SELECT o_orderkey, o_orderkey::INTEGER AS i, o_totalprice::DECIMAL(18,1)::DOUBLE AS d, o_orderkey::VARCHAR AS s, o_orderdate::DATE AS dt, try_cast(o_orderpriority AS INTEGER) AS bad FROM orders")
def fn_cast(t: Tables) -> DataFrame:
    return t.orders.select("o_orderkey", c("o_orderkey").cast("int").alias("i"), c("o_totalprice").cast("decimal(18,1)").cast("double").alias("d"), c("o_orderkey").cast("string").alias("s"), c("o_orderdate").cast("date").alias("dt"), c("o_orderpriority").try_cast("int").alias("bad"))


@query("fn_hash_bitmap", "SELECT l_suppkey, count(DISTINCT l_orderkey) AS orders, true AS hashed FROM lineitem GROUP BY 1")
def fn_hash_bitmap(t: Tables) -> DataFrame:
    """Exact distinct counts by bitmaps; hashes of equal keys agree."""
    bits = t.lineitem.groupBy("l_suppkey", F.bitmap_bucket_number("l_orderkey").alias("b")).agg(
        F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("l_orderkey"))).alias("n"), F.count_distinct(F.xxhash64("l_suppkey"), F.crc32(c("l_suppkey").cast("string").cast("binary"))).alias("h")
    )
    return bits.groupBy("l_suppkey").agg(F.sum("n").alias("orders"), (F.max("h") == 1).alias("hashed"))


# ---- subqueries and recursion -------------------------------------------------------------------


def _sql(name: str, sql: str, oracle: str | None = None) -> None:
    """Spark SQL over views of the tables, decorrelated by the optimizer."""

    @query(name, oracle or sql)
    def body(t: Tables) -> DataFrame:
        return t.spark.sql(sql, orders=t.orders, lineitem=t.lineitem, customer=t.customer, nation=t.nation) if "{" in sql else t.spark.sql(sql)


_sql("sq_scalar", "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM {orders})", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders)")
_sql("sq_in", "SELECT c_custkey FROM {customer} WHERE c_custkey IN (SELECT o_custkey FROM {orders} WHERE o_orderstatus = 'P')", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')")
_sql("sq_exists", "SELECT o_orderkey FROM {orders} WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey AND l_quantity > 49)", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49)")
_sql("sq_correlated", "SELECT l_orderkey, l_quantity FROM {lineitem} l WHERE l_quantity > (SELECT 1.2 * avg(l_quantity) FROM {lineitem} m WHERE m.l_partkey = l.l_partkey)", "SELECT l_orderkey, l_quantity FROM lineitem l WHERE l_quantity > (SELECT 1.2 * avg(l_quantity) FROM lineitem m WHERE m.l_partkey = l.l_partkey)")
# Lines shipped in each year, and as many as there were if they doubled eleven times.
_sql("cte_recursive", "WITH RECURSIVE r(y, n, f) AS (SELECT year(l_shipdate), 1L, count(*) FROM {lineitem} GROUP BY 1 UNION ALL SELECT y, n + 1, f * 2 FROM r WHERE n < 12) SELECT y, n, f FROM r", "WITH RECURSIVE r(y, n, f) AS (SELECT year(l_shipdate)::INTEGER, 1::BIGINT, count(*) FROM lineitem GROUP BY 1 UNION ALL SELECT y, n + 1, f * 2 FROM r WHERE n < 12) SELECT y, n, f FROM r")


# ---- star-schema subjects -----------------------------------------------------------------------


@query("wl_pricing_summary", f"SELECT l_returnflag, l_linestatus, sum({M('l_quantity')})::DOUBLE AS qty, sum({M('l_extendedprice')} * (1 - {M('l_discount')}))::DOUBLE AS net, count(*) AS n FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY 1, 2")
def wl_pricing_summary(t: Tables) -> DataFrame:
    return t.lineitem.where("l_shipdate <= timestamp_ntz'1998-09-02'").groupBy("l_returnflag", "l_linestatus").agg(F.sum(money("l_quantity")).cast("double").alias("qty"), F.sum(money("l_extendedprice") * (1 - money("l_discount"))).cast("double").alias("net"), F.count(lit(1)).alias("n"))


@query("wl_top_unshipped", f"SELECT l_orderkey, sum({M('l_extendedprice')} * (1 - {M('l_discount')}))::DOUBLE AS net FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING' AND l_shipdate > o_orderdate GROUP BY 1 ORDER BY net DESC, l_orderkey LIMIT 10")
def wl_top_unshipped(t: Tables) -> DataFrame:
    rows = t.lineitem.join(t.orders, c("l_orderkey") == c("o_orderkey")).join(t.customer.where("c_mktsegment = 'BUILDING'"), c("o_custkey") == c("c_custkey")).where("l_shipdate > o_orderdate")
    return rows.groupBy("l_orderkey").agg(F.sum(money("l_extendedprice") * (1 - money("l_discount"))).cast("double").alias("net")).orderBy(F.desc("net"), "l_orderkey").limit(10)


@query("wl_region_revenue", f"SELECT n_name, sum({M('l_extendedprice')} * (1 - {M('l_discount')}))::DOUBLE AS net FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey AND c_nationkey = s_nationkey JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
def wl_region_revenue(t: Tables) -> DataFrame:
    rows = t.lineitem.join(t.orders, c("l_orderkey") == c("o_orderkey")).join(t.customer, c("o_custkey") == c("c_custkey")).join(t.supplier, (c("l_suppkey") == c("s_suppkey")) & (c("c_nationkey") == c("s_nationkey"))).join(t.nation, c("s_nationkey") == c("n_nationkey"))
    return rows.groupBy("n_name").agg(F.sum(money("l_extendedprice") * (1 - money("l_discount"))).cast("double").alias("net"))


@query("wl_discount_sum", f"SELECT sum({M('l_extendedprice')} * {M('l_discount')})::DOUBLE AS gain FROM lineitem WHERE l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24")
def wl_discount_sum(t: Tables) -> DataFrame:
    return t.lineitem.where("l_discount between 0.05 and 0.07 and l_quantity < 24").agg(F.sum(money("l_extendedprice") * money("l_discount")).cast("double").alias("gain"))


@query("wl_returned_items", f"SELECT o_custkey, sum({M('l_extendedprice')})::DOUBLE AS lost FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' GROUP BY 1")
def wl_returned_items(t: Tables) -> DataFrame:
    return t.lineitem.where("l_returnflag = 'R'").join(t.orders, c("l_orderkey") == c("o_orderkey")).groupBy("o_custkey").agg(F.sum(money("l_extendedprice")).cast("double").alias("lost"))


@query("wl_priority_count", "SELECT o_orderpriority, count(*) AS n FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') GROUP BY 1")
def wl_priority_count(t: Tables) -> DataFrame:
    return t.orders.join(t.lineitem.where("l_returnflag = 'R'"), c("l_orderkey") == c("o_orderkey"), "left_semi").groupBy("o_orderpriority").agg(F.count(lit(1)).alias("n"))


@query("wl_promo_share", f"SELECT round(100.0 * sum({M('l_extendedprice')}) FILTER (p_type LIKE 'PROMO%')::DOUBLE / sum({M('l_extendedprice')})::DOUBLE, 6) AS share FROM lineitem JOIN part ON l_partkey = p_partkey")
def wl_promo_share(t: Tables) -> DataFrame:
    rows = t.lineitem.join(t.part, c("l_partkey") == c("p_partkey"))
    promo = F.sum(F.when(c("p_type").startswith("PROMO"), money("l_extendedprice"))).cast("double")
    return rows.agg(F.round(100.0 * promo / F.sum(money("l_extendedprice")).cast("double"), 6).alias("share"))


@query("wl_large_orders", "SELECT o_orderkey, sum(l_quantity) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1 HAVING sum(l_quantity) > 200")
def wl_large_orders(t: Tables) -> DataFrame:
    return t.orders.join(t.lineitem, c("o_orderkey") == c("l_orderkey")).groupBy("o_orderkey").agg(F.sum("l_quantity").alias("qty")).where("qty > 200")


# ---- user functions -----------------------------------------------------------------------------


@query("udf_scalar_arrow", "SELECT p_partkey, p_brand || '/' || p_size AS code FROM part")
def udf_scalar_arrow(t: Tables) -> DataFrame:
    @F.pandas_udf("string")
    def code(brand: pd.Series, size: pd.Series) -> pd.Series:
        return brand + "/" + size.astype(str)

    return t.part.select("p_partkey", code("p_brand", "p_size").alias("code"))


@query("udaf_weighted_median", "SELECT l_suppkey, min(x) AS median FROM (SELECT l_suppkey, l_extendedprice AS x, sum(l_quantity) OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice) AS s, sum(l_quantity) OVER (PARTITION BY l_suppkey) AS total FROM lineitem) WHERE s >= total / 2 GROUP BY 1")
def udaf_weighted_median(t: Tables) -> DataFrame:
    """Per supplier key, a bounded group: at most a supplier's lines."""

    @F.pandas_udf("double")
    def median(x: pd.Series, w: pd.Series) -> float:
        o = x.argsort()
        s = w.iloc[o].cumsum()
        return float(x.iloc[o].iloc[int((s >= s.iloc[-1] / 2).to_numpy().argmax())])

    return t.lineitem.groupBy("l_suppkey").agg(median("l_extendedprice", "l_quantity").alias("median"))


@query("udf_map_arrow", "SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY 1")
def udf_map_arrow(t: Tables) -> DataFrame:
    """Local combine in Arrow batches, merged after."""

    def combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            counts = b.column(0).value_counts()
            yield pa.RecordBatch.from_arrays([counts.field("values"), counts.field("counts")], ["l_returnflag", "n"])

    return t.lineitem.select("l_returnflag").mapInArrow(combine, "l_returnflag string, n long").groupBy("l_returnflag").agg(F.sum("n").alias("n"))


@query("udf_cogroup", "SELECT coalesce(a.k, b.k) AS key, coalesce(a.n, 0) AS best, coalesce(b.n, 0) AS worst FROM (SELECT l_suppkey AS k, count(*) AS n FROM lineitem WHERE l_linenumber = 1 GROUP BY 1) a FULL JOIN (SELECT l_suppkey AS k, count(*) AS n FROM lineitem WHERE l_linenumber = 2 GROUP BY 1) b ON a.k = b.k")
def udf_cogroup(t: Tables) -> DataFrame:
    """Two runs of one stage side by side, on summaries by key."""
    side = lambda i: t.lineitem.where(c("l_linenumber") == i).groupBy(c("l_suppkey").alias("key")).agg(F.count(lit(1)).alias("n"))

    def both(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        key = (a if len(a) else b)["key"].iloc[0]
        return pd.DataFrame({"key": [key], "best": [a["n"].sum()], "worst": [b["n"].sum()]})

    return side(1).groupBy("key").cogroup(side(2).groupBy("key")).applyInPandas(both, "key long, best long, worst long")


@query("udtf_subsets", "WITH b AS (SELECT l_orderkey AS k, list(DISTINCT l_suppkey) AS s FROM lineitem GROUP BY 1) SELECT a.x AS a, b.x AS b, count(*) AS n FROM (SELECT k, unnest(s) AS x FROM b) a JOIN (SELECT k, unnest(s) AS x FROM b) b ON a.k = b.k AND a.x < b.x GROUP BY 1, 2")
def udtf_subsets(t: Tables) -> DataFrame:
    """All pairs of a bounded array, by a table function: the brute-force miner's generator."""
    from itertools import combinations

    @F.udtf(returnType="a long, b long")
    class Pairs:
        def eval(self, items: list):
            yield from combinations(sorted(items), 2)

    t.spark.udtf.register("flowdiag_pairs", Pairs)
    b = t.lineitem.groupBy("l_orderkey").agg(F.collect_set("l_suppkey").alias("s"))
    return t.spark.sql("SELECT p.a, p.b FROM {b}, LATERAL flowdiag_pairs(s) p", b=b).groupBy("a", "b").agg(F.count(lit(1)).alias("n"))


@query("sql_udf_elastic", "SELECT l_suppkey, greatest(ceil(64 * count(*) / sum(l_quantity)), 4)::INTEGER AS n FROM lineitem GROUP BY 1")
def sql_udf_elastic(t: Tables) -> DataFrame:
    """The first partition count of the elastic policy as a SQL function."""
    t.spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION flowdiag_first(p INT, i DOUBLE, w DOUBLE, cores INT) RETURNS INT RETURN CASE WHEN i <= 0 THEN greatest(p, cores) ELSE greatest(cast(ceil(p * w / i) as int), cores) END")
    g = t.lineitem.groupBy("l_suppkey").agg(F.sum("l_quantity").alias("i"), F.count(lit(1)).cast("double").alias("w"))
    return g.select("l_suppkey", F.expr("flowdiag_first(64, i, w, 4)").alias("n"))


# ---- physical controls --------------------------------------------------------------------------


def _physical(name: str, change) -> None:
    @query(name, "SELECT o_orderkey, o_custkey FROM orders")
    def body(t: Tables) -> DataFrame:
        return change(t.orders.select("o_orderkey", "o_custkey"))


_physical("phys_repartition", lambda df: df.repartition(13, "o_custkey"))
_physical("phys_range", lambda df: df.repartitionByRange(7, "o_orderkey"))
_physical("phys_coalesce", lambda df: df.coalesce(2))
_physical("phys_rebalance", lambda df: df.hint("rebalance"))
_physical("phys_cache", lambda df: df.persist())
_physical("phys_checkpoint", storage.keep)

