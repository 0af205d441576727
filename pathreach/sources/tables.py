"""Scans and collections."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import build_steps, steps_of
from .recipes import RECIPES


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def raw_steps(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    r = RECIPES[name]
    return spark.sql(r.text(), **{t: load_table(spark, sf_dir, t) for t in r.tables})


def collection(spark: SparkSession, sf_dir: str, name: str, on_repeat: str = "first") -> DataFrame:
    """Steps of a collection of the catalogue."""
    r = RECIPES[name]
    rows = raw_steps(spark, sf_dir, name)
    return build_steps(rows.repartition("path_id") if r.dealt else rows, "path_id", "node", [f"o{i + 1}" for i in range(r.order)], on_repeat)


def paths_from_arrays(df: DataFrame, path_id: str, nodes: str) -> DataFrame:
    return steps_of(df.select(F.col(path_id).alias("path_id"), F.col(nodes).alias("nodes")))


def paths_from_text(df: DataFrame, path_id: str, text: str, max_len: int = 0) -> DataFrame:
    words = df.select(F.col(path_id).alias("path_id"), F.posexplode(F.split(F.lower(text), " ")).alias("o1", "node")).filter("node <> ''")
    return build_steps(words.filter(F.col("o1") < max_len) if max_len else words, "path_id", "node", ["o1"])


def paths_from_pages(pages: DataFrame) -> DataFrame:
    links = pages.select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("o1", "node"))
    return build_steps(links, "page_id", "node", ["o1"])


def paths_from_events(events: DataFrame, field: str = "k") -> DataFrame:
    rows = events.select("user_id", F.get_json_object("props", f"$.{field}").alias("node"), "ts", "event_id")
    return build_steps(rows, "user_id", "node", ["ts", "event_id"])


def read_pathlines(spark: SparkSession, path: str, sep: str = ",") -> DataFrame:
    """Text lines 'path_id<sep>node<sep>node...' -> steps."""
    parts = spark.read.text(path).select(F.split("value", sep).alias("p")).filter(F.size("p") > 1)
    return steps_of(parts.select(F.get("p", F.lit(0)).cast("long").alias("path_id"), F.expr("slice(p, 2, size(p) - 1)").alias("nodes")))


def write_pathlines(steps: DataFrame, path: str, sep: str = ",") -> None:
    from ..model import paths_of

    paths_of(steps).select(F.concat_ws(sep, F.col("path_id").cast("string"), F.array_join(F.transform("nodes", lambda x: x.cast("string")), sep)).alias("value")).write.text(path)


def write_answers(answers: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Answers with a walk in `path`; formats without lists get it as 'a,b,c'."""
    if fmt in ("csv", "text"):
        from ..functions.paths import render_path

        answers = answers.withColumn("path", render_path("path"))
    answers.write.format(fmt).option("header", "true").save(path)


STEP_SCHEMA = "path_id long, pos int, node string, len int"


def read_steps(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = STEP_SCHEMA) -> DataFrame:
    """Steps from parquet, orc, csv or json files, with a fixed schema."""
    return spark.read.schema(schema).format(fmt).load(path)


def write_steps(steps: DataFrame, path: str, fmt: str = "parquet") -> None:
    steps.write.format(fmt).save(path)
