"""Texts of the experiment's query classes on the tree views (path, exact match, range, and two mixed ones each), and its selectivities."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treestore.io import drop_tables, materialize

CLASSES: dict[str, tuple[str, ...]] = {
    "line_table": ("/table/T/price", "/table/T/qty[. = 17]", "/table/T/price[(. ≥ 1000) and (. ≤ 2000)]", "//T[(discount ≥ 0.02) and (discount ≤ 0.05)]/(qty + price + flag)", 'sum(//T[(flag = "R") and not(tax > 0.04)]/qty)'),
    "trade": ("//customer/name", '//order/priority[. = "1-URGENT"]', "//item/price[. < 1000]", "//customer[orders/order[count(item) ≥ 5]]/(@id + name)", '//customer[(segment = "BUILDING") and orders/order[(total > 400000) and item[(qty ≥ 45) or (discount = 0.1)]]]/@id'),
    "order_book": ("//order/date", '//order/@status[. = "F"]', "//order/total[. > 450000]", "//order[not(item/discount)]/@id", "avg(//order[(sum(item/qty) > 150)]/total)"),
    "library": ("//doc/chars", '//doc/@lang[. = "fr"]', "//doc/chars[. > 10000]", '//doc[contains(text, "the") and (quality = 1) and not(toxic = 1)]/@id', 'count(//doc[starts-with(@source, "src1") and (chars < 500)])'),
    "feed": ("/feed/purchase/value", "/feed/*/user[. = 8]", "/feed/click/value[(. ≥ 100) and (. < 200)]", "//purchase[(value > 300) or (k = 69)]/(value + user)", "max(//error[k < 10]/value)"),
    "dialogue": ("//turn/speaker", '//speaker[. = "system"]', "//conv/@id[. < 10]", '//conv[turn[(speaker = "system")] and (count(turn) > 3)]/@id', '[//turn[contains(line, "the")]]'),
    "prose_tree": ("//wt/wh", "//s[wt/wh]", "//wo//wt\\\\s", "//doc[count(s) > 20]/s/*", "//wa[not(descendant::wt)]"),
    "web": ("//a/@href", '//html/@lang[. = "en"]', '//p[. ≥ "T"]', "//article[h1 and not(p/b)]", "count(//li/a)"),
}
CLASSES["order_book_sparse"] = CLASSES["order_book"]
CLASSES["trade_sparse"] = CLASSES["trade"]
#: Shares of a stream's records that a range selects, in the groups low, medium and high.
SHARES = {"L": (0.0001, 0.0003, 0.0005, 0.0008, 0.001), "M": (0.003, 0.005, 0.007, 0.01, 0.03), "H": (0.05, 0.2, 0.5, 0.8, 1.0)}


def cut_points(values: DataFrame) -> dict[str, list]:
    """For each group the numbers up to which its shares of the records lie, exactly (percentile_disc over column x).

    Equal numbers are counted, the counts lie in ranges; sums of ranges tell on the driver which range a share ends in, running sums
    inside it find the number. No task holds more than its range.
    """
    n = int(values.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counted = values.where("x is not null").groupBy("x").agg(F.count(F.lit(1)).alias("n"))
    held = materialize(counted.repartitionByRange(n, "x").withColumn("part", F.spark_partition_id()), "counts")
    sums = sorted(tuple(r) for r in held.groupBy("part").agg(F.sum("n")).collect())
    total, found, before = sum(m for _, m in sums), {}, 0
    wanted = {q: max(1, math.ceil(total * q)) for qs in SHARES.values() for q in qs}
    for part, m in sums:
        found |= {q: (part, rank - before) for q, rank in wanted.items() if before < rank <= before + m}
        before += m
    marks = dict.fromkeys(wanted)
    if found:
        run = F.sum("n").over(Window.partitionBy("part").orderBy("x"))
        ranked = held.where(F.col("part").isin(*{p for p, _ in found.values()})).withColumn("upto", run)
        row = ranked.agg(*[F.min(F.when((F.col("part") == p) & (F.col("upto") >= rank), F.col("x"))).alias(f"q{k}") for k, (p, rank) in enumerate(found.values())]).first()
        marks |= dict(zip(found, row, strict=True))
    drop_tables(values.sparkSession, held.inputFiles())
    return {g: [marks[q] for q in qs] for g, qs in SHARES.items()}
