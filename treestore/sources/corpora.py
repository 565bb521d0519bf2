"""Tree views of the given tables, built by expressions: one row for each record, its nodes in document order."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treestore.functions.values import money, plain, stamp
from treestore.io import table
from treestore.sources.markup import TREE, markup_trees

#: Longest chain of words in the prose views, and how much of the documents the sample takes.
PROSE_CAP, PROSE_CHARS, PROSE_DOCS = 30, 4000, 200


@dataclass
class Records:
    """df has the key columns, in document order, and `tree`; spine lists (name, parent position, value) above the records.

    Where `tree` is given, it makes the trees from df's columns: rows are laid out as they came, trees are made where they are written.
    """

    name: str
    df: DataFrame
    keys: list[str]
    spine: list[tuple[str, int | None, str | None]]
    tree: Column | None = None

    def with_trees(self, laid: DataFrame | None = None) -> DataFrame:
        """The keys and `tree` of df, or of df laid out anew."""
        return (self.df if laid is None else laid).select(*self.keys, *(["tree"] if self.tree is None else [self.tree.alias("tree")]))

    @property
    def above(self) -> int:
        """Position in the spine of the records' parent."""
        return max(k for k, (n, _, _) in enumerate(self.spine) if not n.startswith("@"))


def node(depth: int, name: str | Column, value: Column | None = None) -> Column:
    """A one-node list; no node where the value is given and null."""
    label = F.lit(name) if isinstance(name, str) else name
    text = F.lit(None).cast("string") if value is None else value
    made = F.array(F.struct(F.lit(depth).alias("d"), label.alias("name"), text.alias("v")))
    return made if value is None else F.when(text.isNotNull(), made).otherwise(F.array().cast(TREE))


def row(depth: int, name: str | Column, fields: dict[str, Column], *inside: Column) -> Column:
    """An element with leaf children (those with a value), then further lists of nodes. Every value is worked out once."""
    label = F.lit(name) if isinstance(name, str) else name
    leaves = [(depth + 1, F.lit(k), v) for k, v in fields.items()]
    listed = F.array(*[F.struct(F.lit(d).alias("d"), n.alias("name"), v.alias("v")) for d, n, v in ((depth, label, F.lit(None).cast("string")), *leaves)])
    made = F.filter(listed, lambda x: (x["d"] == depth) | x["v"].isNotNull())
    return F.concat(made, *inside) if inside else made


ITEM_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")


ITEM_FIELDS = ("l_quantity", "l_discount", "l_tax", "l_returnflag", "l_shipdate")
ORDER_FIELDS = ("o_orderkey", "o_orderstatus", "o_orderdate", "o_orderpriority", "o_totalprice")


def _item(x: Column, depth: int, sparse: bool) -> Column:
    """The element of one row of lineitem, a struct."""
    keep = lambda c: F.when(x[c] != 0, money(x[c])) if sparse else money(x[c])
    fields = {
        "@line": plain(x["l_linenumber"]),
        "@part": plain(x["l_partkey"]),
        "@supp": plain(x["l_suppkey"]),
        "qty": money(x["l_quantity"]),
        "price": money(x["l_extendedprice"]),
        "discount": keep("l_discount"),
        "tax": keep("l_tax"),
        "flag": x["l_returnflag"],
        "shipdate": stamp(x["l_shipdate"]),
    }
    return row(depth, "item", fields)


def _order(x: Column, items: Column, depth: int, sparse: bool) -> Column:
    """The element of one order, a struct of its fields, with its items."""
    fields = {
        "@id": plain(x["o_orderkey"]),
        "@status": x["o_orderstatus"],
        "date": stamp(x["o_orderdate"]),
        "priority": x["o_orderpriority"],
        "total": money(x["o_totalprice"]),
    }
    inner = F.flatten(F.transform(F.sort_array(items), lambda i: _item(i, depth + 1, sparse)))
    return row(depth, "order", fields, F.coalesce(inner, F.array().cast(TREE)))


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """o_orderkey, o_custkey, fields (a struct) and items (of structs, null if none) of each order: as given, since trees are many times as long."""
    li = table(spark, sf_dir, "lineitem", "l_orderkey", *ITEM_ORDER, *ITEM_FIELDS)
    items = li.groupBy("l_orderkey").agg(F.collect_list(F.struct(*ITEM_ORDER, *ITEM_FIELDS)).alias("items"))
    orders = table(spark, sf_dir, "orders")
    joined = orders.join(items, orders.o_orderkey == items.l_orderkey, "left")
    return joined.select("o_orderkey", "o_custkey", F.struct(*ORDER_FIELDS).alias("fields"), "items")


def line_table(spark: SparkSession, sf_dir: str) -> Records:
    fields = {
        "orderkey": plain(F.col("l_orderkey")),
        "partkey": plain(F.col("l_partkey")),
        "suppkey": plain(F.col("l_suppkey")),
        "linenumber": plain(F.col("l_linenumber")),
        "qty": money(F.col("l_quantity")),
        "price": money(F.col("l_extendedprice")),
        "discount": money(F.col("l_discount")),
        "tax": money(F.col("l_tax")),
        "flag": F.col("l_returnflag"),
        "status": F.col("l_linestatus"),
        "shipdate": stamp(F.col("l_shipdate")),
    }
    keys = ["l_orderkey", *ITEM_ORDER]
    df = table(spark, sf_dir, "lineitem")
    return Records("line_table", df, keys, [("table", None, None), ("@ID", 0, "lineitem")], row(0, "T", fields))


def order_book(spark: SparkSession, sf_dir: str, sparse: bool = False) -> Records:
    df = _orders(spark, sf_dir).drop("o_custkey")
    tree = _order(F.col("fields"), F.col("items"), 0, sparse)
    return Records("order_book_sparse" if sparse else "order_book", df, ["o_orderkey"], [("orders", None, None)], tree)


def trade(spark: SparkSession, sf_dir: str, sparse: bool = False) -> Records:
    held = _orders(spark, sf_dir).groupBy("o_custkey").agg(F.collect_list(F.struct("o_orderkey", "fields", "items")).alias("held"))
    cust = table(spark, sf_dir, "customer")
    df = cust.join(held, cust.c_custkey == held.o_custkey, "left").drop("o_custkey")
    fields = {
        "@id": plain(F.col("c_custkey")),
        "@nation": plain(F.col("c_nationkey")),
        "name": F.col("c_name"),
        "acctbal": money(F.col("c_acctbal")),
        "segment": F.col("c_mktsegment"),
    }
    orders = F.flatten(F.transform(F.sort_array("held"), lambda o: _order(o["fields"], o["items"], 2, sparse)))
    inner = F.when(F.col("held").isNotNull(), F.concat(node(1, "orders"), orders)).otherwise(F.array().cast(TREE))
    tree = row(0, "customer", fields, inner)
    return Records("trade_sparse" if sparse else "trade", df, ["c_custkey"], [("trade", None, None), ("customers", 0, None)], tree)


def library(spark: SparkSession, sf_dir: str) -> Records:
    docs = table(spark, sf_dir, "documents")
    labels = table(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    fields = {
        "@id": plain(F.col("doc_id")),
        "@lang": F.col("lang"),
        "@source": F.col("source"),
        "text": F.col("text"),
        "chars": plain(F.col("n_chars")),
        "quality": plain(F.col("quality")),
        "toxic": plain(F.col("toxic")),
    }
    df = docs.join(labels, "doc_id", "left").select("doc_id", row(0, "doc", fields).alias("tree"))
    return Records("library", df, ["doc_id"], [("library", None, None)])


def feed(spark: SparkSession, sf_dir: str) -> Records:
    fields = {
        "@id": plain(F.col("event_id")),
        "ts": stamp(F.col("ts")),
        "user": plain(F.col("user_id")),
        "value": money(F.col("value")),
        "k": F.get_json_object("props", "$.k"),
    }
    df = table(spark, sf_dir, "events")
    return Records("feed", df, ["ts", "event_id"], [("feed", None, None)], row(0, F.col("event_type"), fields))


def dialogue(spark: SparkSession, sf_dir: str) -> Records:
    conv = table(spark, sf_dir, "conversations")
    lines = F.filter(F.split(F.coalesce("text", F.lit("")), "\n", -1), lambda x: F.trim(x) != "")
    turn = F.concat(node(1, "turn"), node(2, "speaker", F.col("role")), F.flatten(F.transform(lines, lambda x: node(2, "line", x))))
    turns = conv.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text", turn.alias("tree")))).alias("held"))
    tree = F.concat(node(0, "conv"), node(1, "@id", plain(F.col("conv_id"))), F.flatten(F.transform("held", lambda x: x["tree"])))
    return Records("dialogue", turns.select("conv_id", tree.alias("tree")), ["conv_id"], [("dialogues", None, None)])


def _prose(name: str, docs: DataFrame, chain: Callable[[Column], Column]) -> Records:
    """Every word hangs under the one before it in its clause; chain gives a clause's words with their places in it."""

    def clause(text: Column) -> Column:
        words = chain(F.regexp_extract_all(F.lower(text), F.lit("([a-z]+)")))
        return F.transform(words, lambda w, i: F.struct((i % PROSE_CAP + 2).cast("int").alias("d"), F.concat(F.lit("w"), F.substring(w, 1, 1)).alias("name"), F.lit(None).cast("string").alias("v")))

    def sentence(text: Column) -> Column:
        inner = F.flatten(F.transform(F.split(text, ","), clause))
        return F.when(F.trim(text) != "", F.concat(node(1, "s"), inner)).otherwise(F.array().cast(TREE))

    tree = F.concat(node(0, "doc"), F.flatten(F.transform(F.split(F.coalesce("text", F.lit("")), r"[\n.]"), sentence)))
    return Records(name, docs.select("doc_id", "text"), ["doc_id"], [("corpus", None, None)], tree)


def prose(spark: SparkSession, sf_dir: str) -> Records:
    """All English documents with all their words; after each PROSE_CAP words of a clause a new chain begins below its sentence."""
    return _prose("prose", table(spark, sf_dir, "documents").where("lang = 'en'"), lambda words: words)


def prose_tree(spark: SparkSession, sf_dir: str) -> Records:
    """A small sample for tests: the first short English documents, and of every clause only the first PROSE_CAP words."""
    docs = table(spark, sf_dir, "documents").where((F.col("lang") == "en") & (F.col("n_chars") <= PROSE_CHARS)).orderBy("doc_id").limit(PROSE_DOCS)
    return _prose("prose_tree", docs, lambda words: F.slice(words, 1, PROSE_CAP))


def web(spark: SparkSession, sf_dir: str, presentation_tags=()) -> Records:
    pages = table(spark, sf_dir, "pages", "page_id", "html")
    df = markup_trees(pages, "html", "lenient", presentation_tags, under="page")
    return Records("web_plain" if presentation_tags else "web", df, ["page_id"], [("web", None, None)])


def geo(spark: SparkSession, sf_dir: str) -> Records:
    region, nation = table(spark, sf_dir, "region"), table(spark, sf_dir, "nation")
    supp = table(spark, sf_dir, "supplier")
    fields = {"@id": plain(F.col("s_suppkey")), "name": F.col("s_name"), "acctbal": money(F.col("s_acctbal"))}
    held = supp.groupBy("s_nationkey").agg(F.sort_array(F.collect_list(F.struct("s_suppkey", row(2, "supplier", fields).alias("tree")))).alias("supp"))
    empty = F.array().cast(TREE)
    n = nation.join(held, nation.n_nationkey == held.s_nationkey, "left")
    inner = F.coalesce(F.flatten(F.transform("supp", lambda x: x["tree"])), empty)
    n = n.select("n_nationkey", "n_regionkey", row(1, "nation", {"@id": plain(F.col("n_nationkey")), "name": F.col("n_name")}, inner).alias("tree"))
    n = n.groupBy("n_regionkey").agg(F.sort_array(F.collect_list(F.struct("n_nationkey", "tree"))).alias("held"))
    r = region.join(n, region.r_regionkey == n.n_regionkey, "left")
    inner = F.coalesce(F.flatten(F.transform("held", lambda x: x["tree"])), empty)
    r = r.select("r_regionkey", row(0, "region", {"@id": plain(F.col("r_regionkey")), "name": F.col("r_name")}, inner).alias("tree"))
    return Records("geo", r, ["r_regionkey"], [("world", None, None)])


def vectors(spark: SparkSession, sf_dir: str) -> Records:
    emb = table(spark, sf_dir, "embeddings")
    xs = F.flatten(F.transform("embedding", lambda x: node(1, "x", x.cast("string"))))
    df = emb.select("vec_id", row(0, "vec", {"@id": plain(F.col("vec_id")), "@label": plain(F.col("label"))}, xs).alias("tree"))
    return Records("vectors", df, ["vec_id"], [("set", None, None)])


def passages(spark: SparkSession, sf_dir: str) -> Records:
    df = table(spark, sf_dir, "benchmark").select("item_id", row(0, "item", {"@id": plain(F.col("item_id")), "text": F.col("text")}).alias("tree"))
    return Records("passages", df, ["item_id"], [("bench", None, None)])


CORPORA: dict[str, Callable[[SparkSession, str], Records]] = {
    "line_table": line_table,
    "order_book": order_book,
    "order_book_sparse": lambda s, d: order_book(s, d, True),
    "trade": trade,
    "trade_sparse": lambda s, d: trade(s, d, True),
    "library": library,
    "feed": feed,
    "dialogue": dialogue,
    "prose": prose,
    "prose_tree": prose_tree,
    "web": web,
    "web_plain": lambda s, d: web(s, d, ("b", "br")),
    "geo": geo,
    "vectors": vectors,
    "passages": passages,
}


def repeated(records: Records, times: int) -> Records:
    """The same records `times` over, in order."""
    df = records.df.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(times))))
    return Records(f"{records.name}_x{times}", df, ["copy", *records.keys], records.spine, records.tree)


def from_documents(df: DataFrame, root: str = "forest", text_col: str = "xml", id_col: str = "doc_id", mode: str = "strict", presentation_tags=()) -> Records:
    """Markup documents, each a record under one root."""
    trees = markup_trees(df.select(id_col, text_col), text_col, mode, presentation_tags)
    return Records(root, trees, [id_col], [(root, None, None)])


def from_json(df: DataFrame, json_col: str, id_col: str, root: str = "objects") -> Records:
    """JSON objects of one level as records: an element for every key, in key order."""
    pairs = F.from_json(json_col, "map<string,string>")
    keys = F.sort_array(F.map_keys(pairs))
    inner = F.flatten(F.transform(keys, lambda k: node(1, k, F.element_at(pairs, k))))
    tree = F.concat(node(0, "object"), node(1, "@id", df[id_col].cast("string")), F.coalesce(inner, F.array().cast(TREE)))
    return Records(root, df.select(F.col(id_col), tree.alias("tree")), [id_col], [(root, None, None)])
