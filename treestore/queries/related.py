"""Related indexes and codecs on the tree views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treestore import measures
from treestore.baselines import indexes, item
from treestore.operators.restore import restore_store
from treestore.plans.language import parse
from treestore.queries import paths
from treestore.store import index_of, store_of

QUERIES, ORACLES = {}, {}


def blocks_of(make, corpus: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = make(store_of(spark, sf_dir, corpus).nodes)
        key = "block" if "block" in df.columns else "sig"
        return df.agg(F.count_distinct(key).alias("blocks"))

    return run


for corpus in ("geo", "dialogue", "web", "feed"):
    QUERIES[f"one_index_{corpus}"] = blocks_of(indexes.one_index, corpus)
    QUERIES[f"fb_index_{corpus}"] = lambda s, d, c=corpus: indexes.fb_of_index(index_of(s, d, c)).agg(F.count_distinct("block").alias("blocks"))
    QUERIES[f"shared_dag_{corpus}"] = blocks_of(indexes.shared_dag, corpus)
ORACLES["one_index_feed"] = ORACLES["fb_index_feed"] = "SELECT 6 * count(DISTINCT event_type) + 1 AS blocks FROM events"
ORACLES["shared_dag_feed"] = "SELECT count(DISTINCT event_type) + 6 AS blocks FROM events"
ORACLES["one_index_geo"] = "SELECT CAST(11 AS BIGINT) AS blocks"
ORACLES["one_index_dialogue"] = "SELECT CAST(6 AS BIGINT) AS blocks"
QUERIES["path_summary_trade"] = lambda s, d: item.path_summary(store_of(s, d, "trade")).select("path", "n")


def interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Elements of suffix paths, by containment of intervals."""
    s, out = store_of(spark, sf_dir, "trade"), None
    for suffix in ("item/price", "order/total", "customer/@id", "order/@id", "price"):
        part = item.interval_query(s, suffix).agg(F.count(F.lit(1)).alias("n")).select(F.lit(suffix).alias("suffix"), "n")
        out = part if out is None else out.union(part)
    return out


QUERIES["interval_paths_trade"] = interval
ORACLES["interval_paths_trade"] = "SELECT 'item/price' AS suffix, count(*) AS n FROM lineitem UNION ALL SELECT 'price', count(*) FROM lineitem UNION ALL SELECT 'order/total', count(*) FROM orders UNION ALL SELECT 'order/@id', count(*) FROM orders UNION ALL SELECT 'customer/@id', count(*) FROM customer"


def codec(corpus: str, text: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = store_of(spark, sf_dir, corpus)
        tables = item.code_tables(s.nodes)
        return item.item_query(s, item.item_encode(s.nodes, tables), tables, parse(text)).select("name", "value")

    return run


for corpus, texts in {"library": ("//doc/chars", '//doc/@lang[. = "fr"]', "//doc/chars[. > 10000]"), "feed": ("/feed/purchase/value", "/feed/*/user[. = 8]", "/feed/click/value[(. ≥ 100) and (. < 200)]")}.items():
    for k, text in enumerate(texts, 1):
        QUERIES[f"item_codec_q{k}_{corpus}"], ORACLES[f"item_codec_q{k}_{corpus}"] = codec(corpus, text), paths.ORACLES[f"q{k}_{corpus}"]


def edges(corpus: str, text: str):
    return lambda s, d: indexes.edge_table(indexes.read_of(store_of(s, d, corpus)), parse(text)).select("name", "value")


QUERIES["edge_table_q5_trade"] = edges("trade", '//customer[(segment = "BUILDING") and orders/order[(total > 400000) and item[(qty ≥ 45) or (discount = 0.1)]]]/@id')
ORACLES["edge_table_q5_trade"] = paths.ORACLES["q5_trade"]
QUERIES["edge_table_q3_feed"], ORACLES["edge_table_q3_feed"] = edges("feed", "/feed/click/value[(. ≥ 100) and (. < 200)]"), paths.ORACLES["q3_feed"]


def xpath(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spark's XPath on restored records."""
    docs = restore_store(store_of(spark, sf_dir, "geo"))
    return indexes.raw_xpath(docs, "//supplier[acctbal > 5000]/name/text()").select(F.lit("name").alias("name"), "value")


QUERIES["raw_xpath_geo"] = xpath
ORACLES["raw_xpath_geo"] = paths.rows("name", "s_name", "supplier", "CAST(s_acctbal AS DECIMAL(18,2)) > 5000")
VIEWS = ("line_table", "order_book", "order_book_sparse", "trade", "trade_sparse", "library", "feed", "dialogue", "web", "web_plain", "geo", "vectors", "passages", "prose")
for corpus in VIEWS:
    QUERIES[f"ratio_{corpus}"] = lambda s, d, c=corpus: measures.compression(store_of(s, d, c))
QUERIES["acceleration"] = lambda s, d: measures.acceleration(s, d, ("geo", "feed", "dialogue", "web", "library", "order_book"))
QUERIES["query_growth"] = lambda s, d: measures.growth(s, d)
QUERIES["query_cost"] = lambda s, d: measures.query_costs(s, d, "library")
QUERIES["index_size"] = lambda s, d: measures.index_sizes(s, d, ("geo", "feed", "dialogue", "web", "web_plain"))
QUERIES["group_saving"] = lambda s, d: measures.group_saving(s, d)
QUERIES["repetition"] = lambda s, d: measures.repetition(s, d)
ORACLES["repetition"] = "WITH n AS (SELECT (SELECT count(*) FROM region) * 3 + (SELECT count(*) FROM nation) * 3 + (SELECT count(*) FROM supplier) * 4 AS n) SELECT CAST(k AS BIGINT) AS copies, CAST(1 + k * n AS BIGINT) AS nodes, true AS same_index FROM n, (SELECT unnest([1, 2, 5]) AS k)"
QUERIES["block_vs_item"] = lambda s, d: measures.block_vs_item(s, d)
for corpus in ("library", "order_book", "trade_sparse"):
    QUERIES[f"block_size_{corpus}"] = lambda s, d, c=corpus: measures.block_sizes(s, d, c)
QUERIES["block_size_by_index_node"] = lambda s, d: measures.block_sizes(s, d, "order_book_sparse", "index_node")
QUERIES["fold_counters"] = lambda s, d: measures.fold_counters(store_of(s, d, "order_book"))
ORACLES["fold_counters"] = "WITH o AS (SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1) SELECT CAST(sum(6 + 10 * n) AS BIGINT) AS nodes, CAST(sum(greatest(n - 1, 0)) AS BIGINT) AS merges, CAST(sum(5 + 10 * n) AS BIGINT) AS lookups, CAST(3 AS BIGINT) AS max_stack FROM o"
QUERIES["path_methods"] = measures.path_methods
for corpus in ("dialogue", "library", "feed", "web"):
    QUERIES[f"phase_times_{corpus}"] = lambda s, d, c=corpus: measures.phase_times(s, d, c)
for corpus in ("line_table", "library", "feed"):
    QUERIES[f"query_table_{corpus}"] = lambda s, d, c=corpus: measures.query_table(s, d, c)
for corpus, name in (("line_table", "price"), ("order_book", "total"), ("library", "chars")):
    QUERIES[f"block_size_times_{corpus}"] = lambda s, d, c=corpus, n=name: measures.block_size_times(s, d, c, n)
QUERIES["item_codec_answers"] = lambda s, d: measures.answered(s, d, ("line_table", "trade", "order_book", "library", "feed", "dialogue"))
ORACLES["item_codec_answers"] = "SELECT corpus, 'Q' || q AS query, q <= 3 AS item_codec FROM (SELECT unnest(['line_table', 'trade', 'order_book', 'library', 'feed', 'dialogue']) AS corpus), (SELECT unnest(range(1, 6)) AS q)"
QUERIES["item_path_lists_trade"] = lambda s, d: item.item_with_paths(store_of(s, d, "trade")).select("path", "items")
QUERIES["space"] = lambda s, d: measures.space(store_of(s, d, "order_book"))
