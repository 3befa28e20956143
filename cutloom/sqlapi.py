"""For SQL users: a table function that shows plans, and counts over an edge view."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from cutloom.functions.shipping import ship
from cutloom.operators.engine import EngineOptions, build_graph, count_subgraphs, enumerate_subgraphs
from cutloom.sources.tables import edges_from


def register(spark: SparkSession) -> None:
    """SELECT * FROM pattern_plan('a-b, b-c, a-c'): the plan's rows, from the driver's planner, not an execution path."""
    ship(spark)

    @udtf(returnType="phase string, group_id int, anchor string, match_order array<int>, representative boolean, level int, back_positions array<int>, cost double")
    class PatternPlan:
        def eval(self, text: str):
            from cutloom.plans.cost import GraphStats
            from cutloom.plans.pattern import pattern
            from cutloom.plans.planner import plan_rows

            for row in plan_rows(pattern(text), GraphStats()):
                yield row[1:]

    spark.udtf.register("pattern_plan", PatternPlan)


def count_in_view(spark: SparkSession, view: str, text: str, k: int = 4, src: str = "src", dst: str = "dst") -> DataFrame:
    """Instances of a pattern in the edges of a view or table."""
    return count_subgraphs(build_graph(edges_from(spark.table(view), src, dst), k), text)


def instances_view(spark: SparkSession, view: str, text: str, name: str, k: int = 4) -> None:
    """A temporary view of all instances."""
    enumerate_subgraphs(build_graph(edges_from(spark.table(view)), k), text, EngineOptions()).createOrReplaceTempView(name)
