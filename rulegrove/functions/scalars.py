"""Column functions and user-defined functions around the graph methods."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from .patterns import canonical_code, pattern_from_dict


def jaccard(a: Column, b: Column) -> Column:
    """Jaccard similarity of two small arrays as sets; 0 for two empty ones."""
    return F.coalesce(F.try_divide(F.size(F.array_intersect(a, b)).cast("double"), F.size(F.array_union(a, b)).cast("double")), F.lit(0.0))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    return F.try_divide(dot(a, b), norm(a) * norm(b))


def similar(text: Column, other: str, most: int) -> Column:
    """Edit distance of at most ``most``; a similarity predicate for pattern nodes."""
    return F.levenshtein(text, F.lit(other)) <= most


@pandas_udf(T.StringType())
def canonical_code_udf(patterns: pd.Series) -> pd.Series:
    """Canonical codes of patterns in JSON."""
    import json

    return patterns.map(lambda p: None if p is None else canonical_code(pattern_from_dict(json.loads(p))))


@pandas_udf(T.DoubleType())
def jaccard_agg(side: pd.Series, key: pd.Series) -> float:
    """Jaccard similarity of the keys of a group's sides 0 and 1."""
    a, b = set(key[side == 0]), set(key[side == 1])
    return len(a & b) / len(a | b) if a | b else 0.0


@udtf(returnType=T.StructType().add("src", T.StringType()).add("elabel", T.StringType()).add("dst", T.StringType()))
class ExpandPattern:
    """The edges of a pattern in JSON, one row each."""

    def eval(self, pattern: str) -> Iterator[tuple[str, str, str]]:
        import json

        for s, e, d in json.loads(pattern)["edges"] if pattern else []:
            yield s, e, d


@udtf(returnType=T.StructType().add("hop", T.IntegerType()).add("label", T.StringType()).add("cnt", T.LongType()))
class KHop:
    """Cumulative label counts from a list of label lists, one for each hop."""

    def eval(self, labels: list) -> Iterator[tuple[int, str, int]]:
        seen: dict[str, int] = {}
        for hop, own in enumerate(labels or [], 1):
            for label in own or []:
                seen[label] = seen.get(label, 0) + 1
            for label in sorted(seen):
                yield hop, label, seen[label]
