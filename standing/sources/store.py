"""Versioned intermediates: signed change sets as immutable Parquet folders under a manifest that is replaced as a whole.

A relation is the sum of its parts' rows, each with a weight `_w`; a merge appends one folder, and compaction
folds the log once it has grown to a share of the live rows. A source may be named by the folder it lies in: then its
first part is that folder, which is never copied. Changes are made on a draft of the manifest: what fails leaves the
one before in force, in memory as in storage. Readers of an older manifest keep their folders until expire() removes
what no manifest names.
"""

from __future__ import annotations

import copy
import json
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.delta import WEIGHT, consolidate, live


class Store:
    def __init__(self, spark: SparkSession, root: str) -> None:
        self.spark, self.root = spark, root.rstrip("/")
        jvm = spark.sparkContext._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        self._fs.mkdirs(self._path(self.root))
        self.manifest: dict = {"number": 0, "relations": {}, "events": [], "marks": {}, "registry": None}
        numbers = self._numbers()
        if numbers:
            self.manifest |= json.loads("".join(r[0] for r in spark.read.text(f"{self.root}/manifest-{max(numbers)}.json").collect()))

    def _numbers(self) -> list[int]:
        names = [s.getPath().getName() for s in self._fs.listStatus(self._path(self.root))]
        return [int(n[9:-5]) for n in names if n.startswith("manifest-")]

    @contextmanager
    def draft(self) -> Iterator[None]:
        """Changes inside that raise are undone: a retry starts from the state before them."""
        before = copy.deepcopy(self.manifest)
        try:
            yield
        except BaseException:
            self.manifest = before
            raise

    def commit(self, event_id: str | None = None, *, mark: tuple[str, int] | None = None, keep: int = 10) -> int:
        """Publish the manifest: written beside and renamed, so readers see the old one or the new one.

        event_id marks an event as applied; mark (a stream's name and batch number) does so for all batches of the
        stream up to it, in one entry. Of older manifests the last `keep` stay.
        """
        with self.draft():
            self.manifest["number"] += 1
            if mark is not None:
                self.manifest["marks"][mark[0]] = mark[1]
            elif event_id is not None:
                self.manifest["events"].append(event_id)
            there = self._path(f"{self.root}/.{uuid.uuid4().hex}")
            out = self._fs.create(there)
            out.write(bytearray(json.dumps(self.manifest).encode()))
            out.close()
            if not self._fs.rename(there, self._path(f"{self.root}/manifest-{self.manifest['number']}.json")):
                raise RuntimeError("another writer has published this manifest")
        for n in self._numbers():
            if n <= self.manifest["number"] - keep:
                self._fs.delete(self._path(f"{self.root}/manifest-{n}.json"), False)
        return self.manifest["number"]

    def applied(self, event_id: str, mark: tuple[str, int] | None = None) -> bool:
        if mark is not None:
            return mark[1] <= self.manifest["marks"].get(mark[0], -1)
        return event_id in self.manifest["events"]

    def __contains__(self, name: str) -> bool:
        return name in self.manifest["relations"]

    def version(self, name: str) -> int:
        return self.manifest["relations"][name]["version"]

    def _part(self, name: str, df: DataFrame, cluster_by: tuple[str, ...]) -> dict:
        path = f"{self.root}/{name}/{uuid.uuid4().hex}"
        if cluster_by:
            df = df.sortWithinPartitions(*cluster_by)
        df.write.parquet(path)
        n = self.spark.read.schema(df.schema).parquet(path).count()
        return {"path": path, "rows": n}

    def put(self, name: str, df: DataFrame, *, cluster_by: tuple[str, ...] = ()) -> None:
        """A new relation, or new contents for one. cluster_by orders rows in files, so that row groups can be skipped."""
        plain = WEIGHT not in df.columns
        df = df.withColumn(WEIGHT, F.lit(1)) if plain else df
        old = self.manifest["relations"].get(name, {"version": 0})
        part = self._part(name, df, cluster_by)
        self.manifest["relations"][name] = {"version": old["version"] + 1, "schema": df.schema.json(), "cluster_by": list(cluster_by), "parts": [part], "folded": plain}

    def put_folder(self, name: str, path: str) -> None:
        """A relation whose first part is a Parquet folder of rows without weights, left where it is."""
        df = self.spark.read.parquet(path)
        schema = df.withColumn(WEIGHT, F.lit(1)).schema
        self.manifest["relations"][name] = {"version": 1, "schema": schema.json(), "cluster_by": [], "parts": [{"path": path, "rows": df.count(), "outside": True}], "folded": True}

    def merge(self, name: str, delta: DataFrame, *, compact_share: float = 0.5) -> None:
        """Append signed changes; fold the log when it holds more than compact_share of the first part's rows."""
        r = self.manifest["relations"][name]
        part = self._part(name, delta.select(*[f.name for f in self.schema(name)]), tuple(r["cluster_by"]))
        if not part["rows"]:
            return
        r["parts"].append(part)
        r["version"] += 1
        r["folded"] = False
        if sum(p["rows"] for p in r["parts"][1:]) > compact_share * max(1, r["parts"][0]["rows"]):
            self.compact(name)

    def compact(self, name: str) -> None:
        r = self.manifest["relations"][name]
        r["parts"] = [self._part(name, consolidate(self.log(name)), tuple(r["cluster_by"]))]
        r["version"] += 1
        r["folded"] = True

    def schema(self, name: str) -> T.StructType:
        return T.StructType.fromJson(json.loads(self.manifest["relations"][name]["schema"]))

    def log(self, name: str) -> DataFrame:
        """The signed rows as they were appended."""
        parts, schema = self.manifest["relations"][name]["parts"], self.schema(name)
        own, outside = [p["path"] for p in parts if not p.get("outside")], [p["path"] for p in parts if p.get("outside")]
        found = [self.spark.read.schema(schema).parquet(*own)] if own else []
        bare = T.StructType([f for f in schema if f.name != WEIGHT])
        found += [self.spark.read.schema(bare).parquet(p).withColumn(WEIGHT, F.lit(1)) for p in outside]
        return found[0] if len(found) == 1 else found[0].unionByName(found[1])

    def read(self, name: str) -> DataFrame:
        """Live rows as a bag, without weights."""
        return live(self.log(name), consolidated=self.manifest["relations"][name].get("folded", False))

    def drop(self, name: str) -> None:
        self.manifest["relations"].pop(name, None)

    def expire(self) -> int:
        """Delete folders that the manifest doesn't name; how many went."""
        named = {p["path"] for r in self.manifest["relations"].values() for p in r["parts"]}
        gone = 0
        for rel in self._fs.listStatus(self._path(self.root)):
            if rel.isDirectory():
                for part in self._fs.listStatus(rel.getPath()):
                    name = f"{self.root}/{rel.getPath().getName()}/{part.getPath().getName()}"
                    if name not in named and self._fs.delete(part.getPath(), True):
                        gone += 1
        return gone
