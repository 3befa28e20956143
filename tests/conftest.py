import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "2").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("shared"))).config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .config("spark.driver.memory", "4g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def tiny(spark):
    """The worked-example graph: nine edges, vertices 3 and 4 in a partition of their own."""
    from cutloom.functions.durable import stored
    from cutloom.operators.stats import moment
    from cutloom.sources.graph import DataGraph
    from cutloom.sources.tables import edges_from

    edges = [(0, 1), (0, 2), (0, 3), (0, 5), (1, 2), (2, 3), (2, 4), (2, 5), (3, 4)]
    e = stored(edges_from(spark.createDataFrame(edges, "src long, dst long")).coalesce(1), "e")
    parts = stored(spark.createDataFrame([(v, int(v in (3, 4))) for v in range(6)], "v long, r int").coalesce(1), "p")
    g = DataGraph(e, parts)
    g.rows = stored(g.adj_rows.coalesce(1), "a")
    g.lists = stored(g.adj_lists.coalesce(1), "l")
    g.stats = moment(g)
    return g
