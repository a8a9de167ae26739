"""The given tables, transactions for the miners and links for the ranker."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A sentence's tid is doc_id * SPREAD + its position.
SPREAD = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(table: DataFrame, key: str) -> DataFrame:
    """A stored table in fewer pieces than there are cores, dealt anew by key; a larger one as it is.

    For heavy work on each row: one small file would otherwise keep a single core busy.
    """
    cores = table.sparkSession.sparkContext.defaultParallelism
    return table if table.rdd.getNumPartitions() >= cores else table.repartition(cores, key)


def letter_runs(text: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit("\\p{L}+"), F.lit(0)))


def sentences(docs: DataFrame) -> DataFrame:
    """(tid, items): one transaction a sentence with letters; narrow, and counting it forms no items."""
    parts = docs.select("doc_id", F.posexplode(F.split("text", "[.\\n!?]+")).alias("pos", "sentence")).where(has_letter("sentence"))
    return parts.select((F.col("doc_id") * SPREAD + F.col("pos")).alias("tid"), letter_runs(F.col("sentence")).alias("items"))


def has_letter(text: str) -> Column:
    return F.col(text).rlike("\\p{L}")


def whole_documents(docs: DataFrame) -> DataFrame:
    return docs.where(has_letter("text")).select(F.col("doc_id").alias("tid"), letter_runs(F.col("text")).alias("items"))


def turns(conversations: DataFrame) -> DataFrame:
    return conversations.where(has_letter("text")).select((F.col("conv_id") * SPREAD + F.col("turn")).alias("tid"), letter_runs(F.col("text")).alias("items"))


def baskets(rows: DataFrame, tid: str, item: str) -> DataFrame:
    """(tid, items) from one row an item; collect_set combines before the shuffle."""
    named = rows.select(F.col(tid).cast("long").alias("tid"), F.col(item).cast("string").alias("item")).where("tid is not null and item is not null")
    return named.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def brand_baskets(lineitem: DataFrame, part: DataFrame) -> DataFrame:
    return baskets(lineitem.join(part, F.col("l_partkey") == F.col("p_partkey")), "l_orderkey", "p_brand")


def customer_brands(orders: DataFrame, lineitem: DataFrame, part: DataFrame) -> DataFrame:
    rows = lineitem.join(part, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return baskets(rows, "o_custkey", "p_brand")


def event_days(events: DataFrame) -> DataFrame:
    """(tid, items): what one user did on one day, event types and the ``k`` values of props."""
    tid = F.col("user_id") * 100_000 + F.datediff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date"))
    k = F.get_json_object("props", "$.k")
    both = events.select(tid.alias("tid"), F.explode(F.array(F.col("event_type"), F.concat(F.lit("k"), k))).alias("item"))
    return baskets(both, "tid", "item")


def links(pairs: DataFrame) -> DataFrame:
    """Distinct (src, dst) without null ends."""
    return pairs.select("src", "dst").where("src is not null and dst is not null").distinct()


def order_parts(lineitem: DataFrame) -> DataFrame:
    """(parts): the distinct parts of each order; lines move once."""
    lines = lineitem.select("l_orderkey", "l_partkey").where("l_orderkey is not null and l_partkey is not null").repartition("l_orderkey")
    return lines.groupBy("l_orderkey").agg(F.collect_set("l_partkey").alias("parts")).select("parts")


def pairs_of(orders: DataFrame) -> DataFrame:
    """(src, dst) of ``order_parts``, a narrow pass."""
    return orders.select(F.explode("parts").alias("src"), "parts").select("src", F.explode("parts").alias("dst")).where("src <> dst")


def co_purchase_pairs(lineitem: DataFrame) -> DataFrame:
    """(src, dst) of each order, a pair as often as orders have it."""
    return pairs_of(order_parts(lineitem))


def co_purchase(lineitem: DataFrame) -> DataFrame:
    return links(co_purchase_pairs(lineitem))


def customer_supplier(orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    pairs = orders.join(lineitem, F.col("o_orderkey") == F.col("l_orderkey")).select((F.col("o_custkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst")).distinct()
    return pairs.unionByName(pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


def page_links(pages: DataFrame) -> DataFrame:
    hrefs = F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))
    return links(pages.select(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("src"), F.explode(hrefs).alias("dst")))


def nation_trade(customer: DataFrame, orders: DataFrame, lineitem: DataFrame, supplier: DataFrame) -> DataFrame:
    rows = customer.join(orders, F.col("c_custkey") == F.col("o_custkey")).join(lineitem, F.col("o_orderkey") == F.col("l_orderkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return links(rows.select(F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst")))


def event_steps(events: DataFrame) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return links(events.select(F.col("event_type").alias("src"), F.lead("event_type").over(w).alias("dst")))
