"""Batches of new paths: delta indexes, merges, and search over both before merging."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..components import fresh_path
from .index import build_links, build_postings, links_across, transition_edges

STRATEGIES = ("rebuild", "merge", "lazy")


def next_path_ids(new_steps: DataFrame, highest: int) -> DataFrame:
    """Ids of new paths moved above all old ones, so that lists stay sorted by appending."""
    return new_steps.withColumn("path_id", F.col("path_id") + highest + 1)


def delta_postings(new_steps: DataFrame) -> DataFrame:
    return build_postings(new_steps)


def merge_postings(base: DataFrame, delta: DataFrame) -> DataFrame:
    return base.unionByName(delta)


def delta_links(delta: DataFrame, base: DataFrame) -> DataFrame:
    """Link entries that new paths bring: among themselves, and with old paths both ways.
    Of the old lists only those of nodes on new paths are read."""
    nodes = delta.select("node").distinct()
    old = base.join(nodes, "node", "left_semi")
    return build_links(delta).unionByName(links_across(delta, old)).unionByName(links_across(old, delta))


def merge_links(base: DataFrame, delta: DataFrame) -> DataFrame:
    return base.unionByName(delta)


def merge_packed(base: DataFrame, delta: DataFrame, key: str = "node") -> DataFrame:
    """Packed lists (key, entries) of an index and of its delta, merged list by list. A list
    is one row here, as in the packed form itself; the long form has no such bound."""
    kind = base.schema

    def one(_, a, b):
        import pandas as pd

        rows = [dict(e) if isinstance(e, dict) else e.asDict() for part in (a, b) for entries in part["entries"] for e in entries]
        of = (a if len(a) else b)[key].iloc[0]
        return pd.DataFrame({key: [of], "entries": [sorted(rows, key=lambda e: tuple(e.values()))]})

    return base.groupBy(key).cogroup(delta.groupBy(key)).applyInPandas(one, kind)


def delta_edges(new_steps: DataFrame) -> DataFrame:
    """Transitions of new paths, repeats and known ones included: they go at the merge."""
    return transition_edges(new_steps, keep_multiplicity=True).select("u", "v")


def merge_edges(base: DataFrame, delta: DataFrame) -> DataFrame:
    return base.unionByName(delta).distinct()


@dataclass
class LayeredIndex:
    """Base and delta steps under one view, searched together before any merge."""

    base: DataFrame
    delta: DataFrame

    @property
    def steps(self) -> DataFrame:
        return self.base.unionByName(self.delta)

    def search(self, queries: DataFrame, method: str = "posting") -> DataFrame:
        from .frontier import reach

        return reach(queries, self.steps, method)


class IndexStore:
    """An index in the shared folder, in buckets by its key (postings by node, links by source
    path), and a manifest that says which version of each bucket is live, which deltas wait,
    and which batches are in. A
    merge writes new versions of the touched buckets only and then one new manifest;
    readers of the old one are not disturbed. The manifest is a numbered JSON file that is
    renamed into place, so another session opens what the last complete one says."""

    def __init__(self, spark: SparkSession, path: str | None = None, buckets: int = 64, key: str = "node"):
        self.spark, self.buckets, self.key = spark, buckets, key
        self.path = path or fresh_path(spark, "index")
        self.manifest: dict[int, str] = {}
        self.waiting: list[str] = []  # folders of deltas
        self.batches: set[int] = set()
        self.version = -1

    def _files(self):
        jvm, at = self.spark.sparkContext._jvm, f"{self.path}/manifest"
        make = jvm.org.apache.hadoop.fs.Path
        return make(at).getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), make, at

    def commit(self) -> None:
        """Write the next manifest."""
        files, make, at = self._files()
        self.version += 1
        state = {"buckets": self.buckets, "key": self.key, "schema": self._schema.json(), "manifest": sorted(self.manifest.items()), "waiting": self.waiting, "batches": sorted(self.batches)}
        draft = make(f"{at}/.{self.version}")
        out = files.create(draft, True)
        out.write(bytearray(json.dumps(state).encode()))
        out.close()
        if not files.rename(draft, make(f"{at}/{self.version}.json")):
            raise RuntimeError(f"manifest {self.version} of {self.path} is there already: another writer is at work")

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> IndexStore:
        """The store as its last manifest says."""
        store = cls(spark, path)
        files, make, at = store._files()
        names = [f.getPath().getName() for f in files.listStatus(make(at))]
        store.version = max(int(n[:-5]) for n in names if n.endswith(".json"))
        state = json.loads(spark.read.text(f"{at}/{store.version}.json", wholetext=True).first()[0])
        store.buckets, store.key, store._schema = state["buckets"], state["key"], StructType.fromJson(json.loads(state["schema"]))
        store.manifest, store.waiting, store.batches = {int(b): p for b, p in state["manifest"]}, state["waiting"], set(state["batches"])
        return store

    @property
    def pending(self) -> list[DataFrame]:
        return [self.spark.read.schema(self._schema).parquet(p) for p in self.waiting]

    def _bucketed(self, rows: DataFrame) -> DataFrame:
        return rows.withColumn("bucket", F.pmod(F.xxhash64(self.key), F.lit(self.buckets)).cast("int"))

    def _buckets_of(self, keys: DataFrame) -> set[int]:
        """Buckets of the keys in a one-column table: at most `buckets` numbers."""
        return {r[0] for r in self._bucketed(keys.select(F.col(keys.columns[0]).alias(self.key))).select("bucket").distinct().collect()}

    def _write(self, rows: DataFrame, version: str) -> set[int]:
        out = f"{self.path}/{version}"
        rows.repartition("bucket").sortWithinPartitions("bucket", self.key, *[c for c in self._schema.names if c != self.key]).write.partitionBy("bucket").parquet(out)
        touched = {r[0] for r in self.spark.read.schema(rows.schema).parquet(out).select("bucket").distinct().collect()}  # at most `buckets` numbers
        self.manifest |= {b: f"{out}/bucket={b}" for b in touched}
        return touched

    def build(self, postings: DataFrame) -> None:
        self._schema = postings.schema
        self._write(self._bucketed(postings), "v0")
        self.commit()

    def base(self) -> DataFrame:
        if not self.manifest:
            return self.spark.createDataFrame([], self._schema)
        return self.spark.read.schema(self._schema).parquet(*[self.manifest[b] for b in sorted(self.manifest)])

    def read(self) -> DataFrame:
        """Base and what waits, as one table."""
        out = self.base()
        for d in self.pending:
            out = out.unionByName(d)
        return out

    def lists_of(self, keys: DataFrame) -> DataFrame:
        """Entries of the keys in a one-column table. Of the base only the buckets of these
        keys are read; in them, sorted by key, statistics of row groups leave most out."""
        keys = keys.select(F.col(keys.columns[0]).alias(self.key)).distinct()
        live = [self.manifest[b] for b in sorted(self._buckets_of(keys) & set(self.manifest))]
        out = self.spark.read.schema(self._schema).parquet(*live) if live else self.spark.createDataFrame([], self._schema)
        for d in self.pending:
            out = out.unionByName(d)
        return out.join(keys, self.key, "left_semi").select(*self._schema.names)

    def add(self, postings: DataFrame, batch: int | None = None) -> bool:
        """Write a delta beside the index; a batch number that is in already adds nothing."""
        if batch is not None and batch in self.batches:
            return False
        at = fresh_path(self.spark, "delta")
        postings.select(*self._schema.names).write.parquet(at)
        self.waiting.append(at)
        self.batches |= set() if batch is None else {batch}
        self.commit()
        return True

    def merge(self, only: set[int] | None = None) -> set[int]:
        """Merge what waits; with `only`, the touched buckets among these (what else
        waits goes on waiting)."""
        if not self.waiting:
            return set()
        waits = self.spark.read.schema(self._schema).parquet(*self.waiting)
        waits = self._bucketed(waits)
        if only is not None:
            rest = waits.filter(~F.col("bucket").isin(sorted(only))).drop("bucket")
            waits = waits.filter(F.col("bucket").isin(sorted(only)))
        touched = {r[0] for r in waits.select("bucket").distinct().collect()}
        old = [self.manifest[b] for b in sorted(touched & set(self.manifest))]
        rows = waits
        if old:
            rows = rows.unionByName(self._bucketed(self.spark.read.schema(self._schema).parquet(*old)))
        self._write(rows, f"v{fresh_path(self.spark, 'x').rsplit('-', 1)[-1]}")
        self.waiting = []
        if only is not None:
            self.waiting = [fresh_path(self.spark, "delta")]
            rest.write.parquet(self.waiting[0])
        self.commit()
        return touched


def maintain(store: IndexStore, new_postings: DataFrame, strategy: str = "merge", asked: DataFrame | None = None) -> DataFrame:
    """Add new posting (or link) entries by a strategy and give the index to read.

    rebuild: write all lists anew. merge: rewrite the touched buckets. lazy: leave the
    entries beside the index; only buckets of the keys in `asked` are merged.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy is one of {STRATEGIES}")
    if strategy == "rebuild":
        everything = store.read().unionByName(new_postings)
        fresh = IndexStore(store.spark, buckets=store.buckets, key=store.key)
        fresh.build(everything)
        store.manifest, store.waiting = fresh.manifest, []
        store.commit()
        return store.read()
    store.add(new_postings)
    if strategy == "merge":
        store.merge()
    elif asked is not None:
        store.merge(store._buckets_of(asked))
    return store.read()
