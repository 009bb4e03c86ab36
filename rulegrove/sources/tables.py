"""Reading and writing of tables, edge stores and rule catalogues."""

from __future__ import annotations

import json
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.patterns import Rule, pattern_from_dict, pattern_to_dict

EDGE_SCHEMA = T.StructType([T.StructField("src", T.LongType()), T.StructField("elabel", T.StringType()), T.StructField("dst", T.LongType()), T.StructField("src_label", T.StringType()), T.StructField("dst_label", T.StringType())])
NODE_SCHEMA = T.StructType([T.StructField("id", T.LongType()), T.StructField("label", T.StringType()), T.StructField("value", T.StringType())])
RULE_SCHEMA = "name string, elabel string, pattern string"


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Edges in the fixed schema from parquet, orc, csv, json lines, or text with tab-separated fields."""
    if kind == "text":
        part = lambda i, t: F.get(F.split("value", "\t"), F.lit(i)).cast(t)
        return spark.read.text(path).select(*[part(i, f.dataType).alias(f.name) for i, f in enumerate(EDGE_SCHEMA)])
    return spark.read.schema(EDGE_SCHEMA).format(kind).load(path)


def write_edges(edges: DataFrame, path: str, kind: str = "parquet", mode: str = "error") -> None:
    """Edges partitioned by relation, so that a plan reads only the relations it names.

    With mode "overwrite" only the relations that are written are replaced."""
    if kind == "text":
        edges.select(F.concat_ws("\t", *EDGE_SCHEMA.fieldNames())).write.mode(mode).text(path)
        return
    edges.repartition("elabel", F.pmod(F.xxhash64("src"), F.lit(16))).write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("elabel").format(kind).save(path)


def save_edge_tables(edges: DataFrame, name: str, buckets: int = 64) -> None:
    """Two bucketed tables, by source and by target: joins on either end need no exchange of edges."""
    for end in ("src", "dst"):
        edges.write.mode("overwrite").bucketBy(buckets, end).sortBy(end).format("parquet").saveAsTable(f"{name}_by_{end}")


def save_rules(spark: SparkSession, rules: Iterable[Rule], path: str) -> None:
    rows = [(r.name, r.elabel, json.dumps(pattern_to_dict(r.antecedent))) for r in rules]
    spark.createDataFrame(rows, RULE_SCHEMA).coalesce(1).write.mode("overwrite").parquet(path)


def load_rules(spark: SparkSession, path: str) -> list[Rule]:
    """The catalogue is small by nature: a set of rules that people read."""
    rows = spark.read.schema(RULE_SCHEMA).parquet(path).orderBy("name").collect()
    return [Rule(r["name"], pattern_from_dict(json.loads(r["pattern"])), r["elabel"]) for r in rows]
