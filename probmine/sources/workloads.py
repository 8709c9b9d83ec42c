"""Uncertain-transaction views of the given tables: cells (tid, item, p), one for each pair."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.probability import sixteenths, term_count
from . import model


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _line_key():
    return F.col("l_orderkey") * 7 + F.col("l_partkey") * 13 + F.col("l_suppkey") * 5 + F.col("l_linenumber") * 3


def _cells(df: DataFrame, tid, item, p) -> DataFrame:
    return model.dedupe(df.select(tid.cast("bigint").alias("tid"), item.cast("string").alias("item"), p.cast("double").alias("p")))


def cust_brand(spark, d):
    lines = table(spark, d, "lineitem").join(table(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    lines = lines.join(table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return _cells(lines, F.col("o_custkey"), F.col("p_brand"), sixteenths(_line_key()))


def cust_supp(spark, d):
    lines = table(spark, d, "lineitem").join(table(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return _cells(lines, F.col("o_custkey"), F.col("l_suppkey"), sixteenths(_line_key()))


def vec_dim(spark, d):
    cells = table(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v")).where("v > 0.0625")
    p = F.ceil(F.lit(16.0) * F.least(F.lit(4.0) * F.col("v").cast("double"), F.lit(1.0))).cast("double") / 16.0
    return _cells(cells, F.col("vec_id"), F.col("pos") + 1, p)


def text_cells(df: DataFrame, tid: str, text: str) -> DataFrame:
    """Lower-case words of two letters or more; four or more occurrences are certain."""
    words = df.select(F.col(tid).alias("tid"), F.explode(F.split(F.lower(text), "[^a-zà-ÿ]+")).alias("item")).where(F.length("item") >= 2)
    counts = words.groupBy("tid", "item").agg(F.count(F.lit(1)).alias("n"))
    return counts.select(F.col("tid").cast("bigint").alias("tid"), "item", term_count(F.col("n")).alias("p"))


def doc_word(spark, d):
    return text_cells(table(spark, d, "documents"), "doc_id", "text")


def _market(spark, d, domain: int):
    return _cells(table(spark, d, "lineitem"), F.floor(F.col("l_orderkey") * 2 / 5), F.col("l_partkey") % domain, sixteenths(_line_key()))


def market_50(spark, d):
    return _market(spark, d, 50)


def market_1k(spark, d):
    return _market(spark, d, 1000)


def order_brand(spark, d):
    lines = table(spark, d, "lineitem").join(table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return _cells(lines, F.col("l_orderkey"), F.col("p_brand"), sixteenths(_line_key()))


def user_evt(spark, d):
    item = F.concat_ws("@", "event_type", F.floor(F.hour("ts") / 6).cast("string"))
    return _cells(table(spark, d, "events"), F.col("user_id"), item, sixteenths(F.col("event_id") * 7 + F.col("user_id") * 3))


def label_doc(spark, d):
    both = table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels"), "doc_id")
    cell = lambda item, p: F.struct(item.alias("item"), F.lit(p).alias("p"))
    items = F.array(
        cell(F.concat(F.lit("lang="), "lang"), 1.0),
        cell(F.when(F.col("quality") == 1, F.lit("quality=1")), 0.75),
        cell(F.when(F.col("toxic") == 1, F.lit("toxic=1")), 0.875),
    )
    return both.select(F.col("doc_id").cast("bigint").alias("tid"), F.inline(items)).where("item is not null")


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (cust_brand, cust_supp, vec_dim, doc_word, market_50, market_1k, order_brand, user_evt, label_doc)
}

#: Relative thresholds at which the views are mined.
THRESHOLDS = {"cust_brand": 0.15, "cust_supp": 0.028, "vec_dim": 0.02, "doc_word": 0.30, "market_50": 0.01, "market_1k": 0.00025, "order_brand": 0.0055, "user_evt": 0.5, "label_doc": 0.01}


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return VIEWS[name](spark, sf_dir)


def precise(cells: DataFrame) -> DataFrame:
    """The same transactions with every item certain."""
    return cells.withColumn("p", F.lit(1.0))


#: Two worked examples. Their thresholds are 1.0 and 3.
TAB1 = [(1, "a", 0.5), (1, "b", 0.5), (1, "c", 1.0), (1, "d", 1.0), (1, "u", 0.5), (2, "a", 0.5), (2, "b", 0.5), (2, "p", 0.5)]
TAB3 = {1: "abcd", 2: "ab", 3: "abcd", 4: "ab", 5: "abc", 6: "acqtuwd", 7: "aqtuw", 8: "bcqtuw"}
TAB3_ORDER = "abcqtuwd"


def tab1(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TAB1, model.CELLS)


def tab3(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(t, i, 1.0) for t, items in TAB3.items() for i in items], model.CELLS)
