"""Which engine, from sizes; and checks of physical plans."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.grouping import GROUP_CELLS


@dataclass(frozen=True)
class Choice:
    engine: str
    split_items: bool
    largest_group_cells: int
    reason: str


def group_sizes(paths: DataFrame) -> DataFrame:
    """group_id, prefixes, cells: what each group would get, without building the prefixes."""
    gids = F.transform("path", lambda c: c["group_id"])
    spread = paths.select(gids.alias("gids")).select("gids", F.explode(F.array_distinct("gids")).alias("group_id"))
    length = F.size("gids") - F.array_position(F.reverse("gids"), F.col("group_id")).cast("int") + 1
    return spread.groupBy("group_id").agg(F.count(F.lit(1)).alias("prefixes"), F.sum(length).cast("bigint").alias("cells"))


def item_sizes(paths: DataFrame) -> DataFrame:
    """rank, cells: what a task for each item would get."""
    return paths.select(F.posexplode("path").alias("pos", "c")).groupBy("c.rank").agg(F.sum(F.col("pos") + 1).alias("cells"))


def largest(e, split_items: bool = False) -> int:
    """Prefix cells of the largest task."""
    return (item_sizes if split_items else group_sizes)(e.paths).agg(F.max("cells")).first()[0] or 0


def choose(e, budget: int = GROUP_CELLS) -> Choice:
    """Trees while the largest group fits a task, one task per item while the largest item does, else relational."""
    most = largest(e)
    if most <= budget:
        return Choice("tree", False, most, "every group fits a task")
    most = largest(e, True)
    if most <= budget:
        return Choice("tree", True, most, "a group is too large, single items fit a task")
    return Choice("relational", False, most, "an item alone is too large for a task")


def formatted(df: DataFrame, mode: str = "formatted") -> str:
    """The text of explain()."""
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), mode)


def uses(df: DataFrame, *operators: str) -> dict[str, int]:
    """How often each operator name stands in the simple plan."""
    text = formatted(df, "simple")
    return {name: text.count(name) for name in operators}
