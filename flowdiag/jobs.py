"""Queries of the three jobs, step by step, on the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowdiag import storage
from flowdiag.operators import encode, forest, layout, levelwise, ranker
from flowdiag.plans import measure
from flowdiag.plans.policy import ElasticSimilar, Fixed, LearnedEqual, Static
from flowdiag.registry import Registry, Tables
from flowdiag.sources import tables as src

jobs = Registry()
query = jobs.query

FRACTION, PARTS = 0.01, 16


def joined(array: str | Column) -> Column:
    return F.array_join(F.transform(F.col(array) if isinstance(array, str) else array, lambda x: x.cast("string")), ",")


def sentences(t: Tables) -> DataFrame:
    return src.sentences(src.spread(t.documents, "doc_id"))


def threshold(tx: DataFrame, fraction: float = FRACTION) -> int:
    return encode.from_fraction(fraction, tx.count())


def coded(t: Tables) -> tuple[DataFrame, DataFrame, int]:
    """(dictionary, paths, threshold) of the sentences."""
    tx = sentences(t)
    n = threshold(tx)
    items = storage.keep(encode.frequent_items(tx, n))
    return items, encode.encode(tx, items), n


def by_document(tid: str = "tid") -> Column:
    """The partition used where SQL has to repeat it: documents, modulo PARTS."""
    return F.floor(F.col(tid) / src.SPREAD) % PARTS


SENTENCES = f"""
tx AS (SELECT doc_id * {src.SPREAD} + pos AS tid, list_distinct(regexp_extract_all(lower(s), '\\p{{L}}+')) AS items
  FROM (SELECT doc_id, unnest(parts) AS s, generate_subscripts(parts, 1) - 1 AS pos FROM (SELECT doc_id, string_split_regex(text, '[.\\n!?]+') AS parts FROM documents))),
occ AS (SELECT tid, unnest(items) AS item FROM tx WHERE len(items) > 0),
lim AS (SELECT floor({FRACTION} * count(*))::BIGINT AS m FROM tx WHERE len(items) > 0),
f1 AS (SELECT item, count(*) AS support, row_number() OVER (ORDER BY count(*) DESC, item) - 1 AS code FROM occ GROUP BY item HAVING count(*) > (SELECT m FROM lim)),
o AS MATERIALIZED (SELECT tid, code FROM occ JOIN f1 USING (item)),
paths AS MATERIALIZED (SELECT tid, list(code ORDER BY code) AS path FROM o GROUP BY tid)"""


def _levels(occurrences: str, limit: str, last: int) -> str:
    """Frequent sets level by level: rows (tid, codes) of frequent sets, extended by a later item."""
    ctes = [f"r1 AS MATERIALIZED (SELECT tid, [code] AS s, code AS z FROM {occurrences})"]
    for k in range(2, last + 1):
        ctes.append(f"c{k} AS MATERIALIZED (SELECT r.tid, list_append(r.s, o.code) AS s, o.code AS z FROM r{k - 1} r JOIN {occurrences} o ON r.tid = o.tid AND o.code > r.z)")
        ctes.append(f"l{k} AS MATERIALIZED (SELECT s, count(*) AS support FROM c{k} GROUP BY s HAVING count(*) > {limit})")
        ctes.append(f"r{k} AS MATERIALIZED (SELECT c.* FROM c{k} c SEMI JOIN l{k} l ON c.s = l.s)")
    return ", ".join(ctes)


def itemset_sql(ctes: str, limit: str = "(SELECT m FROM lim)", last: int = 6) -> str:
    every = " UNION ALL ".join(["SELECT [code] AS s, support FROM f1", *[f"SELECT s, support FROM l{k}" for k in range(2, last + 1)]])
    return f"""WITH {ctes}, {_levels('o', limit, last)}, found AS (SELECT row_number() OVER () AS i, * FROM ({every}))
SELECT string_agg(item, ',' ORDER BY item) AS itemset, count(*)::INTEGER AS size, any_value(found.support)::BIGINT AS support
FROM (SELECT i, support, unnest(s) AS code FROM found) found JOIN f1 USING (code) GROUP BY i"""


MINED = itemset_sql(SENTENCES)


# ---- transactions and coding -------------------------------------------------------------------


@query("tx_sentences", f"WITH {SENTENCES} SELECT tid, array_to_string(list_sort(items), ',') AS items FROM tx WHERE len(items) > 0")
def tx_sentences(t: Tables) -> DataFrame:
    return sentences(t).select("tid", F.array_join(F.array_sort("items"), ",").alias("items"))


BRANDS = "tx AS (SELECT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL)"


@query("tx_brand_baskets", f"WITH {BRANDS} SELECT tid, string_agg(item, ',' ORDER BY item) AS items FROM tx GROUP BY tid")
def tx_brand_baskets(t: Tables) -> DataFrame:
    return src.brand_baskets(t.lineitem, t.part).select("tid", F.array_join("items", ",").alias("items"))


@query("tx_customer_brands", "SELECT o_custkey AS tid, string_agg(DISTINCT p_brand, ',' ORDER BY p_brand) AS items FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def tx_customer_brands(t: Tables) -> DataFrame:
    return src.customer_brands(t.orders, t.lineitem, t.part).select("tid", F.array_join("items", ",").alias("items"))


@query(
    "tx_event_days",
    "SELECT tid, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM (SELECT user_id * 100000 + date_diff('day', DATE '1970-01-01', ts::DATE) AS tid, unnest([event_type, 'k' || (props::JSON ->> '$.k')]) AS item FROM events) WHERE item IS NOT NULL GROUP BY tid",
)
def tx_event_days(t: Tables) -> DataFrame:
    return src.event_days(t.events).select("tid", F.array_join("items", ",").alias("items"))


@query("tx_turns", f"SELECT tid, array_to_string(list_sort(items), ',') AS items FROM (SELECT conv_id * {src.SPREAD} + turn AS tid, list_distinct(regexp_extract_all(lower(text), '\\p{{L}}+')) AS items FROM conversations) WHERE len(items) > 0")
def tx_turns(t: Tables) -> DataFrame:
    return src.turns(t.conversations).select("tid", F.array_join(F.array_sort("items"), ",").alias("items"))


@query("frequent_items", f"WITH {SENTENCES} SELECT item, support, code::INTEGER AS code FROM f1")
def frequent_items(t: Tables) -> DataFrame:
    tx = sentences(t)
    return encode.frequent_items(tx, threshold(tx))


@query("encoded_paths", f"WITH {SENTENCES} SELECT tid, array_to_string(path, ',') AS path FROM paths")
def encoded_paths(t: Tables) -> DataFrame:
    return coded(t)[1].select("tid", joined("path").alias("path"))


# ---- prefix-tree miner ---------------------------------------------------------------------------


@query("local_trees", f"WITH {SENTENCES} SELECT array_to_string(path, ',') AS path, count(*) AS cnt FROM paths GROUP BY 1")
def local_trees(t: Tables) -> DataFrame:
    """Local trees of the input partitions, merged."""
    return forest.local(coded(t)[1]).groupBy("path").agg(F.sum("cnt").alias("cnt")).select(joined("path").alias("path"), "cnt")


@query("mu_keys", f"WITH {SENTENCES} SELECT array_to_string(path[1:2], ',') AS mu_key, count(*) AS n FROM paths GROUP BY 1")
def mu_keys(t: Tables) -> DataFrame:
    return forest.split_by_prefix(forest.counted(coded(t)[1]), 2).groupBy("mu_key").agg(F.sum("cnt").alias("n")).select(joined("mu_key").alias("mu_key"), "n")


@query(
    "mu_replication",
    f"WITH {SENTENCES}, keys AS (SELECT DISTINCT path[1:2] AS k FROM paths), nodes AS (SELECT k[1:i] AS node FROM (SELECT k, unnest(range(1, len(k) + 1)) AS i FROM keys)) "
    "SELECT count(*) AS nodes, count(DISTINCT node) AS distinct_nodes, count(*) - count(DISTINCT node) AS copies FROM nodes",
)
def mu_replication(t: Tables) -> DataFrame:
    return forest.replication(forest.counted(coded(t)[1]), 2)


_MERGED = f"WITH {SENTENCES} SELECT array_to_string(path[1:2], ',') AS mu_key, array_to_string(path, ',') AS path, count(*) AS cnt FROM paths GROUP BY 1, 2"


@query("mu_merge", _MERGED)
def mu_merge(t: Tables) -> DataFrame:
    """Path-hashed merge."""
    return forest.merge(forest.split_by_prefix(forest.counted(coded(t)[1]), 2)).select(joined("mu_key").alias("mu_key"), joined("path").alias("path"), "cnt")


@query("mu_merge_clustered", _MERGED)
def mu_merge_clustered(t: Tables) -> DataFrame:
    """Prefix-clustered merge of explicit local trees: one exchange, on the key."""
    return forest.merge(forest.split_by_prefix(forest.local(coded(t)[1]), 2), clustered=True).select(joined("mu_key").alias("mu_key"), joined("path").alias("path"), "cnt")


def _conditioned(t: Tables, rho: int) -> DataFrame:
    merged = forest.merge(forest.split_by_prefix(forest.counted(coded(t)[1]), 2))
    return forest.condition(merged, rho).groupBy("cond", "path").agg(F.sum("cnt").alias("cnt")).select(joined("cond").alias("cond"), joined("path").alias("path"), "cnt")


_COND1 = f"{SENTENCES}, c1 AS (SELECT [path[i]] AS cond, path[1:i - 1] AS path FROM (SELECT path, unnest(range(1, len(path) + 1)) AS i FROM paths))"
_SHOW = "array_to_string(cond, ',') AS cond, array_to_string(path, ',') AS path, count(*) AS cnt"


@query("cond_rho1", f"WITH {_COND1} SELECT {_SHOW} FROM c1 GROUP BY 1, 2")
def cond_rho1(t: Tables) -> DataFrame:
    return _conditioned(t, 1)


@query("cond_rho2", f"WITH {_COND1}, c2 AS (SELECT list_prepend(path[i], cond) AS cond, path[1:i - 1] AS path FROM (SELECT cond, path, unnest(range(1, len(path) + 1)) AS i FROM c1)) SELECT {_SHOW} FROM c2 GROUP BY 1, 2")
def cond_rho2(t: Tables) -> DataFrame:
    return _conditioned(t, 2)


@query("cond_merged", f"WITH {_COND1} SELECT {_SHOW} FROM c1 WHERE len(path) > 0 AND cond IN (SELECT cond FROM c1 GROUP BY cond HAVING count(*) > (SELECT m FROM lim)) GROUP BY 1, 2")
def cond_merged(t: Tables) -> DataFrame:
    _, paths, n = coded(t)
    merged = forest.merge(forest.split_by_prefix(forest.counted(paths), 2))
    return forest.merge_conditioned(forest.condition(merged, 1), n).select(joined("cond").alias("cond"), joined("path").alias("path"), "cnt")


def _tree(name: str, **options) -> None:
    @query(name, MINED)
    def body(t: Tables) -> DataFrame:
        tx = sentences(t)
        return forest.mine_tree(tx, threshold(tx), **options)


@query("udf_grouped_map", f"WITH {SENTENCES}, {_levels('o', '(SELECT m FROM lim)', 6)} " + " UNION ALL ".join(f"SELECT array_to_string(s, ',') AS itemset, support FROM l{k}" for k in range(2, 7)))
def udf_grouped_map(t: Tables) -> DataFrame:
    """Projection of each conditioned tree in one Python group."""
    _, paths, n = coded(t)
    merged = forest.merge(forest.split_by_prefix(forest.counted(paths), 2))
    trees = forest.merge_conditioned(forest.condition(merged, 1), n)
    return forest.project(trees, n).select(joined("itemset").alias("itemset"), "support")


_tree("tree_miner")
_tree("tree_miner_mu1", mu=1)
_tree("tree_miner_mu3_rho2", mu=3, rho=2)
_tree("tree_miner_unbalanced", mu=0, rho=0)
_tree("tree_miner_clustered", clustered=True, n_merge=8, n_project=8)
_tree("tree_miner_relational", strategy="relational")

_BRAND_LIMIT = "(SELECT floor(0.005 * count(DISTINCT tid))::BIGINT FROM tx)"
_BRAND_SQL = itemset_sql(f"{BRANDS}, f1 AS (SELECT item, count(*) AS support, row_number() OVER (ORDER BY count(*) DESC, item) - 1 AS code FROM tx GROUP BY item HAVING count(*) > {_BRAND_LIMIT}), o AS MATERIALIZED (SELECT tid, code FROM tx JOIN f1 USING (item))", _BRAND_LIMIT, 6)


@query("tree_miner_brands", _BRAND_SQL)
def tree_miner_brands(t: Tables) -> DataFrame:
    tx = src.brand_baskets(t.lineitem, t.part)
    return forest.mine_tree(tx, threshold(tx, 0.005))


@query("sink_mined", _BRAND_SQL)
def sink_mined(t: Tables) -> DataFrame:
    """Mined itemsets written to the shared folder and read back."""
    tx = src.brand_baskets(t.lineitem, t.part)
    return storage.keep(forest.mine_tree(tx, threshold(tx, 0.005)))


# ---- level-wise miner ----------------------------------------------------------------------------

VERTICAL = f"{SENTENCES}, v AS MATERIALIZED (SELECT (tid // {src.SPREAD}) % {PARTS} AS part, code, tid FROM o)"
_PAIRS = f"{VERTICAL}, c2 AS (SELECT a.part, a.code AS x, b.code AS y, a.tid FROM v a JOIN v b ON a.part = b.part AND a.tid = b.tid AND a.code < b.code)"


def lists_of(t: Tables) -> tuple[DataFrame, int]:
    _, paths, n = coded(t)
    return levelwise.verticalise(levelwise.partitioned(paths, PARTS, by_document())), n


@query("vertical_db", f"WITH {VERTICAL} SELECT part::INTEGER AS part, code::VARCHAR AS itemset, string_agg(tid::VARCHAR, ',' ORDER BY tid) AS tids FROM v GROUP BY 1, 2")
def vertical_db(t: Tables) -> DataFrame:
    return lists_of(t)[0].select("part", joined("itemset").alias("itemset"), joined("tids").alias("tids"))


@query("eclat_candidates_2", f"WITH {_PAIRS} SELECT part::INTEGER AS part, x || ',' || y AS itemset, count(*) AS n FROM c2 GROUP BY 1, 2")
def eclat_candidates_2(t: Tables) -> DataFrame:
    return levelwise.extend(lists_of(t)[0]).select("part", joined("itemset").alias("itemset"), F.size("tids").cast("long").alias("n"))


@query("eclat_bitmap_2", f"WITH {BRANDS}, f1 AS (SELECT item, row_number() OVER (ORDER BY count(*) DESC, item) - 1 AS code FROM tx GROUP BY item), o AS (SELECT tid, code FROM tx JOIN f1 USING (item)) SELECT (a.tid % 4)::INTEGER AS part, a.code || ',' || b.code AS itemset, count(*) AS n FROM o a JOIN o b ON a.tid = b.tid AND a.code < b.code GROUP BY 1, 2")
def eclat_bitmap_2(t: Tables) -> DataFrame:
    """Candidates of the second level from bitmap lists of the dense brand baskets."""
    tx = src.brand_baskets(t.lineitem, t.part)
    paths = encode.encode(tx, encode.frequent_items(tx, 0))
    lists = levelwise.verticalise(levelwise.partitioned(paths, 4, F.col("tid") % 4))
    met = levelwise.extend_bitmaps(levelwise.bitmap_lists(lists))
    return met.groupBy("part", "itemset").agg(F.sum(F.bitmap_count("bits")).alias("n")).select("part", joined("itemset").alias("itemset"), "n")


@query("eclat_level_2", f"WITH {_PAIRS} SELECT x || ',' || y AS itemset, count(*) AS support FROM c2 GROUP BY 1 HAVING count(*) > (SELECT m FROM lim)")
def eclat_level_2(t: Tables) -> DataFrame:
    lists, n = lists_of(t)
    return levelwise.global_counts(levelwise.count_candidates(lists), PARTS).where(F.col("support") > n).select(joined("itemset").alias("itemset"), "support")


@query("eclat_level_3", f"WITH {SENTENCES}, {_levels('o', '(SELECT m FROM lim)', 3)} SELECT array_to_string(s, ',') AS itemset, support FROM l3")
def eclat_level_3(t: Tables) -> DataFrame:
    lists, n = lists_of(t)
    lists = storage.cut(lists)
    frequent = storage.keep(levelwise.global_counts(levelwise.count_candidates(lists)).where(F.col("support") > n))
    threes = levelwise.extend(levelwise.survivors(lists, frequent, PARTS))
    return levelwise.global_counts(levelwise.local_counts(threes)).where(F.col("support") > n).select(joined("itemset").alias("itemset"), "support")


def _eclat(name: str, n_input: int | None, policy, tids: str = "array") -> None:
    @query(name, MINED)
    def body(t: Tables) -> DataFrame:
        tx = sentences(t)
        return levelwise.mine_levelwise(tx, threshold(tx), n_input, policy, read_bytes=measure.text_bytes(t.documents), tids=tids)


_eclat("eclat", 16, None)
_eclat("eclat_static", 64, Static(64))
_eclat("eclat_elastic", 64, ElasticSimilar(cores=4))
_eclat("eclat_as_read", None, None)
_eclat("eclat_bitmap", 16, None, "bitmap")
_eclat("eclat_difference", 16, None, "difference")


@query("tlist_replication", f"WITH {VERTICAL} SELECT count(*) AS lists, count(DISTINCT code) AS itemsets, sum(n)::BIGINT AS entries FROM (SELECT part, code, count(*) AS n FROM v GROUP BY 1, 2)")
def tlist_replication(t: Tables) -> DataFrame:
    return levelwise.replication(lists_of(t)[0])


@query(
    "layout_counts",
    f"""WITH {VERTICAL}, w AS (SELECT array_to_string(path, ',') AS p, any_value(len(path)) AS n FROM paths GROUP BY 1)
SELECT 'strings' AS layout, count(*) AS rows, sum(len(items))::BIGINT AS entries, sum(list_sum(list_transform(items, lambda x: strlen(x))))::BIGINT AS bytes FROM tx WHERE len(items) > 0
UNION ALL SELECT 'codes', count(*), sum(len(path))::BIGINT, sum(4 * len(path))::BIGINT FROM paths
UNION ALL SELECT 'tree_paths', count(*), sum(n)::BIGINT, sum(4 * n + 8)::BIGINT FROM w
UNION ALL SELECT 'tid_lists', count(*), sum(n)::BIGINT, sum(8 * n)::BIGINT FROM (SELECT part, code, count(*) AS n FROM v GROUP BY 1, 2)
UNION ALL SELECT 'bitmaps', count(*), sum(n)::BIGINT, sum(4096)::BIGINT FROM (SELECT part, code, (CASE WHEN tid > 0 THEN 1 + (tid - 1) // 32768 ELSE 0 END) AS bucket, count(*) AS n FROM v GROUP BY 1, 2, 3)""",
)
def layout_counts(t: Tables) -> DataFrame:
    tx = sentences(t)
    _, paths, _ = coded(t)
    return layout.compare(tx, paths, PARTS, by_document())


# ---- link ranker ---------------------------------------------------------------------------------

COP = "e AS MATERIALIZED (SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey), deg AS MATERIALIZED (SELECT src, count(*) AS deg FROM e GROUP BY src), r0 AS (SELECT src AS node, 1.0::DOUBLE AS rank FROM deg)"


def _round_sql(i: int) -> str:
    return f"r{i} AS MATERIALIZED (SELECT e.dst AS node, sum(r.rank / d.deg) AS rank FROM e JOIN deg d USING (src) JOIN r{i - 1} r ON r.node = e.src GROUP BY 1)"


def ranks_sql(n: int, edges: str = COP) -> str:
    return f"WITH {edges}" + "".join(f", {_round_sql(i)}" for i in range(1, n + 1))


def rounded(ranks: DataFrame) -> DataFrame:
    return ranks.select("node", F.round("rank", 6).alias("rank"))


@query("graph_co_purchase", f"WITH {COP} SELECT src, dst FROM e")
def graph_co_purchase(t: Tables) -> DataFrame:
    return src.co_purchase(t.lineitem)


@query("graph_customer_supplier", "WITH p AS (SELECT DISTINCT o_custkey * 2 AS src, l_suppkey * 2 + 1 AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey) SELECT src, dst FROM p UNION SELECT dst, src FROM p")
def graph_customer_supplier(t: Tables) -> DataFrame:
    return src.customer_supplier(t.orders, t.lineitem)


@query("graph_pages", "SELECT DISTINCT src, dst FROM (SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS dst FROM pages)")
def graph_pages(t: Tables) -> DataFrame:
    return src.page_links(t.pages)


@query("graph_nations", "SELECT DISTINCT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey")
def graph_nations(t: Tables) -> DataFrame:
    return src.nation_trade(t.customer, t.orders, t.lineitem, t.supplier)


@query("graph_event_steps", "SELECT DISTINCT src, dst FROM (SELECT event_type AS src, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL")
def graph_event_steps(t: Tables) -> DataFrame:
    return src.event_steps(t.events)


@query("adjacency", f"WITH {COP} SELECT src, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS nbrs, count(*)::INTEGER AS deg FROM e GROUP BY src")
def adjacency(t: Tables) -> DataFrame:
    return ranker.adjacency(src.co_purchase(t.lineitem)).select("src", joined(F.array_sort("nbrs")).alias("nbrs"), "deg")


@query("rank_iter_0", f"WITH {COP} SELECT node, rank FROM r0")
def rank_iter_0(t: Tables) -> DataFrame:
    return ranker.initial(ranker.adjacency(src.co_purchase(t.lineitem)))


@query("rank_contrib_1", f"WITH {COP} SELECT dst, round(1.0 / deg, 9) AS share, count(*) AS n FROM e JOIN deg USING (src) GROUP BY 1, 2")
def rank_contrib_1(t: Tables) -> DataFrame:
    adj = ranker.adjacency(src.co_purchase(t.lineitem))
    return ranker.contributions(ranker.initial(adj), adj).groupBy("dst", F.round("share", 9).alias("share")).agg(F.count(F.lit(1)).alias("n"))


@query("rank_iter_1", f"{ranks_sql(1)} SELECT node, round(rank, 6) AS rank FROM r1")
def rank_iter_1(t: Tables) -> DataFrame:
    return rounded(ranker.rank_links(src.co_purchase(t.lineitem), 1))


def _ranks(name: str, policy, n_input: int | None = None) -> None:
    @query(name, f"{ranks_sql(5)} SELECT node, round(rank, 6) AS rank FROM r5")
    def body(t: Tables) -> DataFrame:
        return rounded(ranker.rank_links(src.co_purchase(t.lineitem), 5, n_input, policy))


_ranks("rank_iter_5", None)
_ranks("rank_static", Static(16), 16)
_ranks("rank_fixed", Fixed(8), 16)
_ranks("rank_learned", LearnedEqual((4, 8, 16)), 16)

_PAGES = "e AS (SELECT DISTINCT src, dst FROM (SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS dst FROM pages)), deg AS (SELECT src, count(*) AS deg FROM e GROUP BY src), n AS (SELECT src AS node FROM e UNION SELECT dst FROM e), r0 AS (SELECT node, 1.0::DOUBLE AS rank FROM n)"


def _damped_sql(n: int, d: float) -> str:
    out = f"WITH {_PAGES}"
    for i in range(1, n + 1):
        out += f", s{i} AS (SELECT e.dst AS node, sum(r.rank / deg.deg) AS rank FROM e JOIN deg USING (src) JOIN r{i - 1} r ON r.node = e.src GROUP BY 1)"
        out += f", k{i} AS (SELECT node, coalesce(s.rank, 0) AS rank FROM n LEFT JOIN s{i} s USING (node))"
        out += f", r{i} AS (SELECT node, {1 - d} + {d} * (rank + (SELECT ((SELECT count(*) FROM n) - sum(rank)) / (SELECT count(*) FROM n) FROM k{i})) AS rank FROM k{i})"
    return f"{out} SELECT node, round(rank, 6) AS rank FROM r{n}"


@query("rank_damped", _damped_sql(4, 0.85))
def rank_damped(t: Tables) -> DataFrame:
    """Damping with lost mass redistributed, on page links where every target is dangling."""
    return rounded(ranker.rank_links(src.page_links(t.pages), 4, damping=0.85, keep_all_nodes=True, dangling="redistribute"))


def _tolerance_sql(most: int, d: float, tol: float) -> str:
    """Rounds one after another; the first that moves no node by more than tol, or the last."""
    out = f"WITH {COP}"
    for i in range(1, most + 1):
        out += f", s{i} AS (SELECT e.dst AS node, sum(r.rank / d.deg) AS rank FROM e JOIN deg d USING (src) JOIN r{i - 1} r ON r.node = e.src GROUP BY 1)"
        out += f", r{i} AS MATERIALIZED (SELECT node, {1 - d} + {d} * coalesce(s.rank, 0) AS rank FROM r0 LEFT JOIN s{i} s USING (node))"
    moves = " UNION ALL ".join(f"SELECT {i} AS i, max(abs(a.rank - b.rank)) AS moved FROM r{i} a JOIN r{i - 1} b USING (node)" for i in range(1, most + 1))
    rows = " UNION ALL ".join(f"SELECT {i} AS i, node, rank FROM r{i}" for i in range(1, most + 1))
    return f"{out}, stop AS (SELECT coalesce(min(i) FILTER (moved <= {tol}), {most}) AS i FROM ({moves})) SELECT node, round(rank, 6) AS rank FROM ({rows}) SEMI JOIN stop USING (i)"


@query("rank_tolerance", _tolerance_sql(16, 0.5, 1e-4))
def rank_tolerance(t: Tables) -> DataFrame:
    """Damped ranks until no node moves by more than 1e-4."""
    return rounded(ranker.rank_links(src.co_purchase(t.lineitem), 16, damping=0.5, tol=1e-4))


@query("rank_mass", f"{ranks_sql(3)} SELECT round(sum(rank), 6) AS mass, count(*) AS nodes FROM r3")
def rank_mass(t: Tables) -> DataFrame:
    return ranker.mass(ranker.rank_links(src.co_purchase(t.lineitem), 3)).select(F.round("mass", 6).alias("mass"), "nodes")


@query("rank_top", f"{ranks_sql(3)} SELECT node, round(rank, 6) AS rank FROM r3 ORDER BY round(rank, 9) DESC, node LIMIT 20")
def rank_top(t: Tables) -> DataFrame:
    return rounded(ranker.top(ranker.rank_links(src.co_purchase(t.lineitem), 3), 20))
