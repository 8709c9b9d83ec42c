"""Other formats, sinks and a basket generator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.probability import uniform_hash
from . import model


def load(spark: SparkSession, path: str, form: str = "parquet", columns: list[str] | None = None, **options) -> DataFrame:
    """Parquet, ORC, CSV or JSON, with only the columns asked for."""
    df = spark.read.format(form).options(**options).load(path)
    return df.select(*columns) if columns else df


def read_basket_text(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """Cells of a text file with one transaction a line, items as `item` (certain) or `item:probability`."""
    lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.explode(F.split(F.trim("value"), separator)).alias("token")).where("token != ''")
    p = F.coalesce(F.try_element_at(F.split("token", ":"), F.lit(2)).try_cast("double"), F.lit(1.0))
    return lines.select("tid", F.element_at(F.split("token", ":"), 1).alias("item"), p.alias("p"))


def write_basket_text(cells: DataFrame, path: str) -> None:
    token = F.concat_ws(":", "item", F.col("p").cast("string"))
    cells.groupBy("tid").agg(F.array_join(F.array_sort(F.collect_list(token)), " ").alias("value")).select("value").write.mode("overwrite").text(path)


def write_patterns(patterns: DataFrame, path: str, form: str = "parquet") -> None:
    """Parquet in one folder for each length, or flat JSON or CSV."""
    writer = patterns.write.mode("overwrite").format(form)
    (writer.partitionBy("k") if form in ("parquet", "orc") else writer).save(path)


def generate_baskets(spark: SparkSession, n: int, length: int = 10, domain: int = 1000, seed: int = 1) -> DataFrame:
    """Cells of n transactions of about `length` items each from a domain with a skewed popularity, p in (0, 1]."""
    return baskets_of(spark.range(n).select(F.col("id").alias("tid")), length, domain, seed)


def baskets_of(ids: DataFrame, length: int = 10, domain: int = 1000, seed: int = 1) -> DataFrame:
    """The generator's cells for given transactions (column tid): a basket depends on its tid alone."""
    rows = ids.select("tid", F.explode(F.sequence(F.lit(1), F.lit(2 * length - 1))).alias("slot"))
    u = uniform_hash(seed, "tid", "slot")
    rows = rows.where(uniform_hash(seed + 1, "tid", "slot") * (2 * length - 1) <= length)
    rows = rows.select("tid", F.floor(F.lit(domain) * u * u).cast("string").alias("item"), uniform_hash(seed + 2, "tid", "slot").alias("p"))
    return model.dedupe(rows)
