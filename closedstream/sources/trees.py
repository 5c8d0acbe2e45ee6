"""Tree sources on the given tables: each has the columns of a transaction, tid (or its keys) and code."""

from __future__ import annotations

from html.parser import HTMLParser

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from closedstream.functions import trees
from closedstream.functions.storage import importable

LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice", "l_returnflag"]
#: Elements without content (fixed value, the public HTML list).
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    importable(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def order_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S1: a walk over an order's lines: returned goes down, accepted stays, none goes up."""
    step = F.when(F.col("l_returnflag") == "R", 1).when(F.col("l_returnflag") == "A", 0).otherwise(-1)
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", *LINE_ORDER)
    return trees.encode(lines, ["l_orderkey"], LINE_ORDER, step).withColumnRenamed("l_orderkey", "tid")


def _event_step():
    return F.when(F.col("event_type").isin("view", "click"), 1).when(F.col("event_type") == "purchase", 0).otherwise(-1)


def session_trees(spark: SparkSession, sf_dir: str, days: int = 1) -> DataFrame:
    """S2 (a day) and S3 (``days`` = 5): a walk over a user's events in a bucket of days. Columns user_id, day, code."""
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type")
    first = F.to_date(F.lit("2024-01-01"))
    day = F.date_add(first, (F.floor(F.datediff(F.to_date("ts"), first) / days) * days).cast("int"))
    return trees.encode(e.withColumn("day", day.cast("string")), ["user_id", "day"], ["ts", "event_id"], _event_step())


def visit_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return session_trees(spark, sf_dir, 5)


class _Page(HTMLParser):
    def __init__(self):
        super().__init__()
        self.depth, self.code, self.labels, self.open = 0, [], [], []

    def handle_starttag(self, tag, attrs):
        self.code.append(min(self.depth, self.code[-1] + 1) if self.code else 0)
        self.labels.append(tag)
        if tag not in VOID:
            self.open.append(tag)
            self.depth = len(self.open)

    def handle_endtag(self, tag):
        if tag in self.open:
            while self.open.pop() != tag:
                pass
            self.depth = len(self.open)


def page_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S4: page_id, code and tag names of each page's elements."""

    def run(batches):
        import pandas as pd

        for b in batches:
            out = []
            for i, html in zip(b["page_id"], b["html"]):
                p = _Page()
                p.feed(html or "")
                code = [0] + [max(1, d) for d in p.code[1:]]
                out.append((i, code if p.code else [0], p.labels or [""]))
            yield pd.DataFrame(out, columns=["tid", "code", "labels"])

    return table(spark, sf_dir, "pages").select("page_id", "html").mapInPandas(run, "tid long, code array<int>, labels array<string>")


def thread_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S5: turns of a conversation; answers hang below the last question."""
    t = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    turns = F.array_sort(F.collect_list(F.struct("turn", "role")))
    asked = lambda acc: F.exists(F.slice(acc, F.lit(2), F.size(acc)), lambda d: d == 1)
    code = F.aggregate(turns, F.array(F.lit(0)), lambda acc, e: F.array_append(acc, F.when((e["role"] == "assistant") & asked(acc), 2).otherwise(1)))
    return t.groupBy("conv_id").agg(code.alias("code")).withColumnRenamed("conv_id", "tid")


def hierarchy_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S6: customer, orders, lines."""
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderkey")
    n = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count(F.lit(1)).cast("int").alias("n"))
    parts = F.array_sort(F.collect_list(F.struct("o_orderdate", "o_orderkey", F.coalesce("n", F.lit(0)).alias("n"))))
    return o.join(n, "o_orderkey", "left").groupBy(F.col("o_custkey").alias("tid")).agg(F.concat(F.array(F.lit(0)), F.flatten(F.transform(parts, lambda p: F.concat(F.array(F.lit(1)), F.array_repeat(F.lit(2), p["n"]))))).alias("code"))


def dense_tid(df: DataFrame, *order: str) -> DataFrame:
    """Sequential tids from 0 in global order: range partitions, their sizes, then offsets. No window over all rows."""
    from closedstream.functions.storage import saved

    parts = saved(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_p", F.spark_partition_id()))
    sizes = parts.groupBy("_p").agg(F.count(F.lit(1)).alias("n"))  # one row for each partition
    offset = sizes.select("_p", F.coalesce(F.sum("n").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("offset"))
    inside = F.row_number().over(Window.partitionBy("_p").orderBy(*order)) - 1
    return parts.withColumn("_i", inside).join(F.broadcast(offset), "_p").withColumn("tid", F.col("offset") + F.col("_i")).drop("_p", "_i", "offset")


def pools() -> tuple[list[tuple[int, ...]], list[tuple[int, ...]]]:
    """Twenty chains, and twenty stars: only the single edge, which is in both, outlives the change."""
    return [tuple(range(k)) for k in range(2, 22)], [(0, *[1] * k) for k in range(2, 22)]


def scripted_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S7: dense tids of the orders; chains in the first half, stars in the second."""
    o = dense_tid(table(spark, sf_dir, "orders").select("o_orderkey"), "o_orderkey")
    n = o.count()
    a, b = (F.array(*[F.array(*map(F.lit, c)) for c in p]) for p in pools())
    k = (F.col("tid") % 20 + 1).cast("int")
    return o.select("tid", F.when(F.col("tid") < n // 2, F.element_at(a, k)).otherwise(F.element_at(b, k)).alias("code"), (F.col("tid") < n // 2).alias("first"))


def itemsets(spark: SparkSession, sf_dir: str, modulus: int = 8) -> DataFrame:
    """Orders as sets of suppliers modulo a number."""
    l = table(spark, sf_dir, "lineitem").select("l_orderkey", (F.col("l_suppkey") % modulus).cast("int").alias("i"))
    return l.groupBy(F.col("l_orderkey").alias("tid")).agg(F.array_sort(F.collect_set("i")).alias("code"))


def sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User-days as sequences of sets of event types, one set an hour; sets are parted by -1."""
    kinds = F.array(*map(F.lit, ["view", "click", "purchase", "signup", "error"]))
    e = table(spark, sf_dir, "events").select("user_id", F.to_date("ts").cast("string").alias("day"), F.hour("ts").alias("h"), F.array_position(kinds, F.col("event_type")).cast("int").alias("k"))
    hours = e.groupBy("user_id", "day", "h").agg(F.array_sort(F.collect_set("k")).alias("s"))
    flat = F.aggregate(F.array_sort(F.collect_list(F.struct("h", "s"))), F.array().cast("array<int>"), lambda acc, x: F.when(F.size(acc) == 0, x["s"]).otherwise(F.concat(acc, F.array(F.lit(-1)), x["s"])))
    return hours.groupBy("user_id", "day").agg(flat.alias("code"))
