"""Functions on arrays of nodes, in built-in expressions; Arrow and table-function twins."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def erase_loops(nodes: Column | str) -> Column:
    """A walk with each cycle cut out: a node that comes again takes the walk back to
    where it was first."""
    nodes = _col(nodes)

    def step(acc: Column, x: Column) -> Column:
        at = F.array_position(acc, x)
        return F.when(at > 0, F.slice(acc, F.lit(1), at.cast("int"))).otherwise(F.concat(acc, F.array(x)))

    return F.aggregate(nodes, F.slice(nodes, 1, 0), step)


def is_simple(nodes: Column | str) -> Column:
    nodes = _col(nodes)
    return F.size(F.array_distinct(nodes)) == F.size(nodes)


def path_overlap(a: Column | str, b: Column | str) -> Column:
    """Number of nodes that two paths share."""
    return F.size(F.array_intersect(_col(a), _col(b)))


def render_path(nodes: Column | str) -> Column:
    return F.array_join(F.transform(_col(nodes), lambda x: x.cast("string")), ",")


def hops(nodes: Column | str) -> Column:
    """(u, v) structs of a walk's transitions."""
    nodes = _col(nodes)
    inner = F.slice(nodes, F.lit(1), F.greatest(F.size(nodes) - 1, F.lit(0)))
    return F.transform(inner, lambda x, i: F.struct(x.alias("u"), F.get(nodes, i + 1).alias("v")))


@F.pandas_udf(T.IntegerType())
def path_overlap_py(a: pd.Series, b: pd.Series) -> pd.Series:
    """Arrow twin of path_overlap."""
    return pd.Series([len(set(x) & set(y)) for x, y in zip(a, b, strict=True)])


@F.pandas_udf(T.LongType())
def pages_model(list_bytes: pd.Series) -> int:
    """Pages of 4096 bytes that a set of lists takes, each list read on its own."""
    return int((-(-list_bytes // 4096)).sum())


@F.udtf(returnType=T.StructType([T.StructField("pos", T.IntegerType()), T.StructField("node", T.StringType())]))
class AnswerSteps:
    """A rendered path 'a,b,c' as rows (pos, node)."""

    def eval(self, path: str) -> Iterator[tuple]:
        for i, node in enumerate((path or "").split(",") if path else []):
            yield i + 1, node


def register(spark: SparkSession) -> None:
    spark.udtf.register("answer_steps", AnswerSteps)
    spark.udf.register("path_overlap_py", path_overlap_py)
