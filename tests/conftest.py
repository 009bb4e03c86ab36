import os
import sys

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
SMALL = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    out = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "6g").config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse"))).config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("checkpoints"))).getOrCreate()
    )
    out.sparkContext.setLogLevel("ERROR")
    yield out
    out.stop()


def rows(df, columns=None):
    """Rows of a DataFrame (Spark or pandas) as a sorted list of plain tuples, floats rounded."""
    import pandas as pd

    pdf = df if hasattr(df, "iloc") else df.toPandas()
    pdf, out = pdf.astype(object).where(pdf.notna(), None), []
    for r in pdf[columns or sorted(pdf.columns)].itertuples(index=False, name=None):
        out.append(tuple(None if v is None or v is pd.NA or (isinstance(v, float) and v != v) else round(float(v), 6) if isinstance(v, float) else bool(v) if type(v).__name__ in ("bool", "bool_") else int(v) if type(v).__name__.startswith(("int", "uint")) else str(v) for v in r))
    return sorted(out, key=str)


def duck(folder):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        p = f"{folder}/{t}.parquet"
        con.execute(f"create view {t} as from '{p}{'/*.parquet' if os.path.isdir(p) else ''}'")
    return con


def same(a, b):
    """Equal row lists; whole floats and integers count as equal."""
    return len(a) == len(b) and all(len(p) == len(q) and all(x == y or str(x) == str(y) for x, y in zip(p, q, strict=True)) for p, q in zip(a, b, strict=True))
