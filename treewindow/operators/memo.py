"""The memo: states of nodes, in tables of the shared folder (durable) and, if wanted, in the executors' memory."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterable
from functools import reduce

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from treewindow.sources import storage


class MemoStore:
    """Each commit is a version: a Parquet folder with the rows of new nodes, then the index that names it.

    Data goes first and the index last, so a crash between them leaves the old index and a folder that the next commit
    of that number replaces. memory: versions are kept in executor memory too; lost blocks are read from the table again.
    gc: "window" frees nodes that the window has left, an int keeps so many versions longer, a function gets
    (node, version, now) and says whether to free. tidy: after each commit, shuffle files of jobs that are over go.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, memory: bool = False, gc: str | int | Callable[[str, int, int], bool] = "window", compact_every: int = 64, digest: str = "", tidy: bool = False):
        self.spark, self.memory, self.policy, self.compact_every, self.digest, self.tidy = spark, memory, gc, compact_every, digest, tidy
        self.path = path or storage.fresh_path(spark, "memo")
        self.index: dict[str, int] = {}
        self.stale: dict[str, int] = {}
        self.pinned: set[str] = set()
        self.versions: dict[int, DataFrame] = {}
        self.schema: T.StructType | None = None
        self.now = 0
        self.nodes_read = 0

    def _folder(self, version: int) -> str:
        return f"{self.path}/v{version}"

    def commit(self, rows: DataFrame, nodes: Iterable[str]) -> int:
        version = self.now + 1
        rows.write.mode("overwrite").parquet(self._folder(version))
        self.schema = self.schema or rows.schema
        self.now = version
        for n in nodes:
            self.index[n] = version
            self.stale.pop(n, None)
        self._save()
        if self.tidy:
            storage.free_shuffles(self.spark)
        return version

    def _save(self) -> None:
        storage.put_text(self.spark, f"{self.path}/index.json", json.dumps({"now": self.now, "index": self.index, "stale": self.stale, "pinned": sorted(self.pinned), "digest": self.digest, "schema": self.schema.json() if self.schema else None}))

    @classmethod
    def recover(cls, spark: SparkSession, path: str, digest: str = "", **options) -> MemoStore | None:
        """The memo as its last index says; None if there is none, or it was made by another algebra."""
        text = storage.get_text(spark, f"{path}/index.json")
        if text is None or (found := json.loads(text))["digest"] != digest:
            return None
        out = cls(spark, path, digest=digest, **options)
        out.now, out.index, out.stale, out.pinned = found["now"], found["index"], found["stale"], set(found["pinned"])
        out.schema = T.StructType.fromJson(json.loads(found["schema"])) if found["schema"] else None
        return out

    def _version(self, version: int) -> DataFrame:
        if version not in self.versions:
            rows = self.spark.read.schema(self.schema).parquet(self._folder(version))
            self.versions[version] = rows.persist(StorageLevel.MEMORY_AND_DISK) if self.memory else rows
        return self.versions[version]

    def read(self, nodes: Iterable[str]) -> DataFrame | None:
        """Rows of the nodes; one scan for each version that has some of them."""
        by: dict[int, list[str]] = {}
        for n in nodes:
            by.setdefault(self.index.get(n, self.stale.get(n)), []).append(n)
        if None in by:
            raise KeyError(f"not in the memo: {by[None][:5]}")
        self.nodes_read += sum(map(len, by.values()))
        if not by:
            return None
        if not self.memory:  # the same number of nodes, one scan
            rows = self.spark.read.schema(self.schema).parquet(*[self._folder(v) for v in by])
            if len(by) == 1:
                return rows.filter(F.col("node").isin(*by[next(iter(by))]))
            at = F.regexp_extract(F.input_file_name(), r"/v(\d+)/[^/]*$", 1).cast("long")
            table = ", ".join(f"'{n}', {v}L" for v, ns in by.items() for n in ns)
            return rows.filter(F.col("node").isin(*[n for ns in by.values() for n in ns])).filter(at == F.expr(f"try_element_at(map({table}), node)"))
        return reduce(DataFrame.unionByName, [self._version(v).filter(F.col("node").isin(*ns)) for v, ns in by.items()])

    def pin(self, node: str) -> None:
        """Keeps a node until unpin(), wherever the window goes."""
        self.pinned.add(node)

    def unpin(self, node: str) -> None:
        self.pinned.discard(node)

    def _frees(self, node: str, version: int) -> bool:
        if callable(self.policy):
            return self.policy(node, version, self.now)
        return self.policy == "window" or self.now - version >= self.policy

    def collect_garbage(self, dropped: Iterable[str]) -> int:
        """Frees what the policy lets go of; a version without live nodes is deleted. Returns how many were."""
        for n in dropped:
            if n in self.index:
                self.stale[n] = self.index.pop(n)
        for n in [n for n, v in self.stale.items() if n not in self.pinned and self._frees(n, v)]:
            del self.stale[n]
        used = set(self.index.values()) | set(self.stale.values())
        gone = [v for v in range(1, self.now) if v not in used and v not in getattr(self, "_gone", set())]
        self._save()
        for v in gone:
            if v in self.versions:
                self.versions.pop(v).unpersist()
            storage.delete(self.spark, self._folder(v))
        self._gone = getattr(self, "_gone", set()) | set(gone)
        if len(used) > self.compact_every:
            self.compact()
        return len(gone)

    def compact(self) -> None:
        """All live nodes in one version, so a slide reads few folders."""
        live = [*self.index, *self.stale]
        if live:
            rows = self.read(live)
            stale = set(self.stale)
            self.commit(rows, live)
            self.stale = {n: self.index.pop(n) for n in stale}
            self.collect_garbage([])

    def drop_memory(self) -> None:
        for rows in self.versions.values():
            rows.unpersist()
        self.versions.clear()

    def bytes(self) -> int:
        return storage.size_of(self.spark, self.path)

    def close(self) -> None:
        self.drop_memory()
        storage.delete(self.spark, self.path)


class BucketedMemo:
    """Nodes in one table, a partition for each node, bucketed by key. New leaves are landed in it first; then a merge
    reads one scan of it and, as buckets hold whole keys, needs no exchange. Freed nodes are dropped as partitions.

    tidy: as for MemoStore; the table's files go at exit too.
    """

    landing = True

    def __init__(self, spark: SparkSession, name: str, keys: list[str], buckets: int = 8, digest: str = "", tidy: bool = False):
        if not keys:
            raise ValueError("buckets go by key")
        self.spark, self.name, self.keys, self.buckets, self.digest, self.tidy = spark, name, list(keys), buckets, digest, tidy
        self.index: dict[str, int] = {}
        self.pinned: set[str] = set()
        self.now = 0
        self.path = name

    def commit(self, rows: DataFrame, nodes: Iterable[str]) -> int:
        rows, nodes = rows.select(*[c for c in rows.columns if c != "node"], "node"), list(nodes)
        if not self.now:
            if self.tidy:
                storage.kept_until_exit(self.spark, f"{self.spark.conf.get('spark.sql.warehouse.dir')}/{self.name}")
            rows.write.partitionBy("node").bucketBy(self.buckets, *self.keys).format("parquet").saveAsTable(self.name)
        else:
            self._drop([n for n in nodes if n in self.index])  # made again: late rows, or a commit that runs twice
            rows.write.insertInto(self.name)
        self.now += 1
        for n in nodes:
            self.index[n] = self.now
        if self.tidy:
            storage.free_shuffles(self.spark)
        return self.now

    def read(self, nodes: Iterable[str]) -> DataFrame | None:
        nodes = list(nodes)
        missing = [n for n in nodes if n not in self.index]
        if missing:
            raise KeyError(f"not in the memo: {missing[:5]}")
        return self.spark.table(self.name).filter(F.col("node").isin(nodes)) if nodes else None

    def pin(self, node: str) -> None:
        self.pinned.add(node)

    def unpin(self, node: str) -> None:
        self.pinned.discard(node)

    def collect_garbage(self, dropped: Iterable[str]) -> int:
        gone = [n for n in dropped if n in self.index and n not in self.pinned]
        for n in gone:
            del self.index[n]
        self._drop(gone)
        return len(gone)

    def _drop(self, nodes: list[str]) -> None:
        if nodes:
            parts = ", ".join(f"PARTITION (node='{n}')" for n in nodes)
            self.spark.sql(f"ALTER TABLE {self.name} DROP IF EXISTS {parts}")

    def close(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")
