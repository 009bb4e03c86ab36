"""Every registered graph, relational and streaming query with SQL, against that SQL."""

import pytest

from rulegrove.plans import graph_oracles, graph_queries, relational_queries
from rulegrove.streaming import stream
from tests.conftest import SMALL, duck, rows, same

QUERIES = {**graph_queries.QUERIES, **relational_queries.QUERIES, **stream.QUERIES}
ORACLES = {**graph_oracles.ORACLES, **relational_queries.ORACLES, **stream.ORACLES}


@pytest.fixture(scope="module")
def con():
    return duck(SMALL)


def test_every_query_is_callable():
    assert set(ORACLES) <= set(QUERIES)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_sql(spark, con, name):
    got, want = QUERIES[name](spark, SMALL).toPandas(), con.execute(ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert same(rows(got), rows(want))


def test_late_rows_are_dropped(spark, tmp_path):
    """Two files: the second one holds a row older than the watermark, which the windows leave out."""
    from datetime import datetime

    make = lambda k, *rs: spark.createDataFrame(rs, stream.EVENTS).coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet" / str(k)))
    at = lambda d, h=0: datetime(2024, 1, d, h)
    make(0, (1, at(1), 1, "view", 1.0, "{}"), (2, at(10), 1, "view", 1.0, "{}"))
    src = spark.readStream.schema(stream.EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "events.parquet")).withWatermark("ts", "1 day")
    base = str(tmp_path / "out")

    def run():
        q = stream.tumbling(src).writeStream.outputMode("append").format("parquet").option("path", base).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        q.awaitTermination()
        return q

    run()
    make(1, (3, at(2), 1, "view", 1.0, "{}"), (4, at(20), 1, "view", 1.0, "{}"))
    q = run()
    dropped = sum(s.get("numRowsDroppedByWatermark", 0) for p in q.recentProgress for s in p["stateOperators"])
    got = {r.start: r.n for r in spark.read.parquet(base).collect()}
    assert dropped == 1 and got.get(at(1)) == 1 and at(2) not in got
