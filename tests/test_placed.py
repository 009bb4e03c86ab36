"""The graph of many labels comes from the given tables."""

from rulegrove.plans import graph_queries
from rulegrove.sources.graph import PropertyGraph
from tests.conftest import SMALL


def test_reads_tables(spark):
    g = PropertyGraph.from_tables(spark, SMALL, "placed")
    files = {f.rsplit("/", 1)[-1].split(".")[0] for f in graph_queries.QUERIES["g_synthetic"](spark, SMALL).inputFiles()}
    assert files == {"orders", "customer"}
    assert g.nodes.select("label").distinct().count() > 20
    even, every = sorted(graph_queries.QUERIES["w_vary_synthetic"](spark, SMALL).collect(), key=lambda r: r.setting != "even customers")
    assert even.generated > 0 and every.generated > 0
