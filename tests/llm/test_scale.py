"""Components of few links stay in few partitions."""

from rulegrove.llm.components import components


def test_few_links_in_few_partitions(spark):
    kept = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    try:
        spark.conf.set("spark.sql.shuffle.partitions", "50")
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        out = components(spark.createDataFrame([(i, i + 1) for i in range(0, 40)] + [(100, 101)], "a bigint, b bigint"))
        assert {(r.node, r.label) for r in out.collect()} == {(i, 0) for i in range(41)} | {(100, 100), (101, 100)}
        assert out.rdd.getNumPartitions() < 60
    finally:
        for k, v in kept.items():
            spark.conf.set(k, v)
