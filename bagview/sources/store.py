"""Versioned storage of stored bags and views.

A bag lives in one directory: immutable data files by version, and small manifests that name what a version
consists of: a *base* (counted bag, partitioned by a hash bucket of the tuple) and *logs* (signed changes). A commit of
a change writes one log and one manifest; readers add base and logs up per tuple. When logs are many, ``compact``
rewrites the base. Several bags change together by one manifest for all (``Store.commit``): the
appearance of the manifest's file is the only step that makes a transaction visible. Its number is one more than that of the
manifest the change was made from, and a number is given once, so of two writers that started from
the same version the second gets an error and nothing of it is seen. This needs a file system whose rename does not
replace a file (HDFS; on local files a hard link is used).
"""

from __future__ import annotations

import json
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.change import ChangePair, State, Transaction
from bagview.operators import bag
from bagview.operators.bag import quoted
from bagview.plans.ir import MULT, BagError, Node
from bagview.plans.net import NetEngine

BUCKET = "__b"


class CommitConflict(BagError):
    """Another commit came first; nothing was changed."""


class Files:
    """The few file operations the store needs, through Hadoop's file systems."""

    def __init__(self, spark: SparkSession, root: str) -> None:
        self.spark, self.root = spark, root.rstrip("/")
        self.jvm = spark.sparkContext._jvm
        self.path = lambda p: self.jvm.org.apache.hadoop.fs.Path(f"{self.root}/{p}")
        self.fs = self.jvm.org.apache.hadoop.fs.Path(self.root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def read(self, name: str) -> str | None:
        if not self.fs.exists(self.path(name)):
            return None
        stream = self.fs.open(self.path(name))
        try:
            return self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()

    def publish(self, name: str, text: str) -> bool:
        """Write under another name, then give it this one: all or nothing; False if the name is taken."""
        draft = self.path(f"_draft-{uuid.uuid4().hex}")
        out = self.fs.create(draft, False)
        out.write(bytearray(text.encode()))
        out.close()
        try:
            if self.fs.getScheme() == "file":
                local = lambda p: self.jvm.java.nio.file.Paths.get(p.toUri().getPath(), self.spark.sparkContext._gateway.new_array(self.jvm.java.lang.String, 0))
                try:
                    self.jvm.java.nio.file.Files.createLink(local(self.path(name)), local(draft))
                except Py4JJavaError as e:
                    if "FileAlreadyExists" not in str(e.java_exception):
                        raise
                    return False
                return True
            return not self.fs.exists(self.path(name)) and self.fs.rename(draft, self.path(name))
        finally:
            self.fs.delete(draft, False)

    def names(self) -> list[str]:
        if not self.fs.exists(self.jvm.org.apache.hadoop.fs.Path(self.root)):
            return []
        return [s.getPath().getName() for s in self.fs.listStatus(self.jvm.org.apache.hadoop.fs.Path(self.root))]


class Store:
    def __init__(self, spark: SparkSession, root: str, buckets: int = 16) -> None:
        self.spark, self.root, self.buckets, self.files = spark, root.rstrip("/"), buckets, Files(spark, root)
        self.files.fs.mkdirs(self.files.jvm.org.apache.hadoop.fs.Path(self.root))

    def version(self) -> int:
        return max((int(n[9:-5]) for n in self.files.names() if n.startswith("manifest-")), default=0)

    def manifest(self, version: int | None = None) -> dict:
        """What a version consists of; ``version`` in it is the one that was read."""
        version = self.version() if version is None else version
        held = json.loads(self.files.read(f"manifest-{version:09d}.json") or "{}") if version else {}
        return {"bags": {}, "ledger": {}} | held | {"version": version}

    def _bucket(self, df: DataFrame) -> DataFrame:
        cols = [c for c in df.columns if c not in (MULT, "__net")]
        # -0.0 and 0.0 are one tuple, so they must share a bucket
        plain = [F.when(quoted(c) == 0, F.lit(0.0)).otherwise(quoted(c)) if t in ("double", "float") else F.to_json(F.struct(quoted(c))) if t.startswith("map") else quoted(c) for c, t in df.dtypes if c in cols]
        return df.withColumn(BUCKET, F.pmod(F.xxhash64(*plain), F.lit(self.buckets)).cast("int") if plain else F.lit(0))

    def _write(self, df: DataFrame, name: str) -> str:
        path = f"{name}/{uuid.uuid4().hex}"
        self._bucket(df).write.partitionBy(BUCKET).parquet(f"{self.root}/{path}")
        return path

    def create(self, bags: dict[str, DataFrame]) -> int:
        """Add or replace bags."""
        now = self.manifest()
        for name, df in bags.items():
            exact = bag.exact(bag.counted(df))
            now["bags"][name] = {"schema": exact.schema.json(), "base": self._write(exact, name), "logs": []}
        return self._publish(now)

    def _publish(self, now: dict) -> int:
        version = now["version"] + 1
        if not self.files.publish(f"manifest-{version:09d}.json", json.dumps(now)):
            raise CommitConflict(f"version {version} was made by another commit")
        return version

    def _entry(self, name: str, version: int | None) -> dict:
        found = self.manifest(version)["bags"].get(name)
        if found is None:
            raise BagError(f"the store has no bag named {name}")
        return found

    def read(self, name: str, version: int | None = None, buckets: list[int] | None = None) -> DataFrame:
        """A counted bag; with ``buckets`` only their files are read."""
        from pyspark.sql import types as T

        entry = self._entry(name, version)
        schema = T.StructType.fromJson(json.loads(entry["schema"]))
        cols = [quoted(f.name) for f in schema if f.name != MULT]
        part = lambda path, field: self.spark.read.schema(T.StructType([*[f for f in schema if f.name != MULT], T.StructField(field, T.LongType()), T.StructField(BUCKET, T.IntegerType())])).parquet(f"{self.root}/{path}")
        only = (lambda df: df.where(F.col(BUCKET).isin(buckets))) if buckets is not None else (lambda df: df)
        out = only(part(entry["base"], MULT)).select(*cols, MULT)
        if not entry["logs"]:
            return out
        for path in entry["logs"]:
            out = out.unionAll(only(part(path, "__net")).select(*cols, F.col("__net").alias(MULT)))
        return bag.exact(out)

    def state(self, version: int | None = None, names: list[str] | None = None) -> State:
        version = self.version() if version is None else version
        return State({n: self.read(n, version) for n in names or self.manifest(version)["bags"]}, version)

    def touched_buckets(self, pair: ChangePair) -> list[int]:
        """Buckets that a change falls in (at most ``buckets`` numbers)."""
        return sorted(r[BUCKET] for r in self._bucket(pair.signed()).select(BUCKET).distinct().collect())

    def applied(self, batch: tuple[str, int], now: dict | None = None) -> bool:
        """Whether a batch (feed, number) was committed; a feed's numbers grow, so its last one tells."""
        return batch[1] <= (now or self.manifest())["ledger"].get(batch[0], -1)

    def commit(self, t: Transaction, views: dict[str, Node], batch: tuple[str, int] | None = None, engine: NetEngine | None = None) -> int | None:
        """Apply a normalized transaction to its bags and carry the views along, all in one version.

        Everything is evaluated and written against the old version before the manifest appears. A state that came from
        the store must still be its last version. A ``batch`` that was committed before is not applied again (None is returned).
        """
        now = self.manifest()
        if batch is not None and self.applied(batch, now):
            return None
        if t.state.version and t.state.version != now["version"]:
            raise CommitConflict(f"the transaction was made from version {t.state.version}, the store is at {now['version']}")
        engine = engine or NetEngine(t)
        for name in t.pairs:
            now["bags"][name]["logs"].append(self._write(engine.pair(t.state.bag(name)).signed(), name))
        for name, e in views.items():
            now["bags"][name]["logs"].append(self._write(engine.pair(e).signed(), name))
        if batch is not None:
            now["ledger"][batch[0]] = batch[1]
        return self._publish(now)

    def compact(self, name: str) -> int:
        """Fold the logs of a bag into a new base."""
        now = self.manifest()
        now["bags"][name] |= {"base": self._write(self.read(name, now["version"]), name), "logs": []}
        return self._publish(now)
