"""Versions of metadata in a shared folder, switched by one pointer file; a lock that dedup and gc runs take in turn.

A version is a list of parts for each dataset. A run writes its parts into a directory of its own; datasets that it
appends to go on with the parts of older versions by reference, and those that it does not name are taken over whole. The
pointer file holds the list, so that a version is there in one step or not at all. A run that dies leaves the valid
version as it was; what it wrote is removed by cleanup(). Paths go through Hadoop's file systems, so that a store may be
anywhere that Spark reads.
"""

from __future__ import annotations

import hashlib
import json
import time
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession


class LockedError(RuntimeError):
    """Another run holds the lock, or has taken it over."""


class MetaStore:
    """Datasets by name and version under a root path. lock_seconds: after so long a lock counts as left by a run that died."""

    def __init__(self, spark: SparkSession, root: str, lock_seconds: float = 86_400.0):
        self.spark, self.root, self.lock_seconds = spark, root.rstrip("/"), lock_seconds
        self._path = spark._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark._jsc.hadoopConfiguration())
        self._fs.mkdirs(self._path(self.root))
        self._draft: dict[int, dict[str, list[dict]]] = {}
        self._held: int | None = None
        self._owner = uuid.uuid4().hex

    def _at(self, *parts: str):
        return self._path("/".join([self.root, *parts]))

    def _read(self, name: str) -> dict | None:
        if not self._fs.exists(self._at(name)):
            return None
        stream = self._fs.open(self._at(name))
        try:
            return json.loads(bytes(stream.readAllBytes()).decode())
        finally:
            stream.close()

    def _create(self, name: str, value: dict, overwrite: bool = False) -> None:
        out = self._fs.create(self._at(name), overwrite)  # without overwrite it fails if the file is there
        try:
            out.write(bytearray(json.dumps(value).encode()))
        finally:
            out.close()

    def _numbers(self, prefix: str) -> list[int]:
        names = [s.getPath().getName() for s in self._fs.listStatus(self._at(""))]
        return sorted(int(n.removeprefix(prefix)) for n in names if n.startswith(prefix) and n.removeprefix(prefix).isdigit())

    # The lock is the highest _lock-n without _free-n. Whoever creates _lock-(n+1) has it, so that of two runs that find a
    # lock of a dead run only one takes over, and none deletes what another has just taken.
    def _holder(self) -> tuple[int, dict | None]:
        last = max(self._numbers("_lock-"), default=0)
        if not last or self._fs.exists(self._at(f"_free-{last}")):
            return last, None
        return last, self._read(f"_lock-{last}") or {"kind": "starting", "until": time.time() + self.lock_seconds}

    def lock(self, kind: str) -> None:
        """Take the lock for a run of this kind (dedup or gc). Restores need none. A lock past its time is taken over."""
        last, held = self._holder()
        if held and held["until"] > time.time():
            raise LockedError(f"a {held['kind']} run holds the lock")
        try:
            self._create(f"_lock-{last + 1}", {"kind": kind, "owner": self._owner, "until": time.time() + self.lock_seconds})
        except Exception as e:
            if self._fs.exists(self._at(f"_lock-{last + 1}")):
                raise LockedError("another run took the lock just now") from e
            raise
        self._held = last + 1
        for n in self._numbers("_lock-"):
            if n <= last:
                self._fs.delete(self._at(f"_lock-{n}"), False)
                self._fs.delete(self._at(f"_free-{n}"), False)

    def renew(self) -> None:
        """Hold the lock for another lock_seconds; long runs call it between their steps."""
        self.check_lock()
        held = self._read(f"_lock-{self._held}")
        self._create(f"_lock-{self._held}", held | {"until": time.time() + self.lock_seconds}, True)

    def check_lock(self) -> None:
        """Raise if the lock of this run has been taken over."""
        if self._held is None:
            return
        last, held = self._holder()
        if last != self._held or not held or held.get("owner") != self._owner:
            raise LockedError("another run has taken over the lock of this one")

    def unlock(self) -> None:
        if self._held is not None:
            if self._fs.exists(self._at(f"_lock-{self._held}")):
                self._create(f"_free-{self._held}", {}, True)
            self._held = None

    def current(self) -> int:
        """The valid version: the highest whose pointer is in place; 0 for none."""
        return max(self._numbers("_current-"), default=0)

    def begin(self) -> int:
        """The number of a new version; leftovers of a run that died with the same number are removed."""
        version = self.current() + 1
        self._fs.delete(self._at(f"v{version}"), True)
        self._draft[version] = {}
        return version

    def datasets(self, version: int | None = None) -> dict[str, list[dict]]:
        """The parts of each dataset of a version, one that is being written included."""
        v = self.current() if version is None else version
        found = (self._read(f"_current-{self.current() if v in self._draft else v}") or {"datasets": {}})["datasets"]
        if v not in self._draft:
            return found
        return {name: parts for name, parts in found.items() if not any(p.get("own") for p in parts)} | self._draft[v]

    def _write(self, path: str, df: DataFrame, bucket: str | None, buckets: int, codec: str) -> dict:
        writer = df.write.mode("overwrite").option("compression", codec)
        if bucket is None:
            writer.parquet(f"{self.root}/{path}")
            return {"path": path}
        table = self._table(path)
        self.spark.sql(f"DROP TABLE IF EXISTS {table}")
        writer.bucketBy(buckets, bucket).sortBy(bucket).format("parquet").option("path", f"{self.root}/{path}").saveAsTable(table)
        return {"path": path, "bucket": bucket, "buckets": buckets, "columns": [[f.name, f.dataType.simpleString()] for f in df.schema]}

    def write(self, version: int, name: str, df: DataFrame, bucket: str | None = None, buckets: int = 16, codec: str = "zstd", own: bool = False) -> None:
        """Make df the whole of a dataset in a version, compressed; with bucket, in that many buckets of the column's hash.
        With own, later versions do not take it over."""
        self._draft.setdefault(version, {})[name] = [self._write(f"v{version}/{name}", df, bucket, buckets, codec) | ({"own": True} if own else {})]

    def append(self, version: int, name: str, df: DataFrame, bucket: str | None = None, buckets: int = 16, codec: str = "zstd") -> None:
        """Add df to what the dataset holds: older parts stay where they are and are not read."""
        before = self.datasets(version).get(name, [])
        made = sum(p["path"].startswith(f"v{version}/") for p in before)
        part = self._write(f"v{version}/{name}" + (f"-{made}" if made else ""), df, bucket, buckets, codec)
        self._draft.setdefault(version, {})[name] = [*before, part]

    def commit(self, version: int, note: dict | None = None) -> None:
        """Make a version the valid one: its pointer appears at once or not at all. Fails if the run's lock was taken over."""
        self.check_lock()
        self._create(f"_current-{version}", {"version": version, "datasets": self.datasets(version), "note": note or {}})
        self._draft.pop(version, None)

    def note(self, version: int | None = None) -> dict:
        """What the run that made a version noted."""
        return (self._read(f"_current-{self.current() if version is None else version}") or {}).get("note", {})

    def has(self, name: str, version: int | None = None) -> bool:
        return bool(self.datasets(version).get(name))

    def parts(self, name: str, version: int | None = None) -> list[str]:
        return [p["path"] for p in self.datasets(version).get(name, [])]

    def _table(self, path: str) -> str:
        return "tierfold_" + hashlib.sha256(f"{self.root}/{path}".encode()).hexdigest()[:24]

    def _load(self, part: dict) -> DataFrame:
        if "bucket" not in part:
            return self.spark.read.parquet(f"{self.root}/{part['path']}")
        table = self._table(part["path"])
        if not self.spark.catalog.tableExists(table):  # another session wrote it: its buckets hold for this one too
            columns = ", ".join(f"`{n}` {t}" for n, t in part["columns"])
            self.spark.sql(f"CREATE TABLE {table} ({columns}) USING parquet CLUSTERED BY (`{part['bucket']}`) SORTED BY (`{part['bucket']}`) INTO {part['buckets']} BUCKETS LOCATION '{self.root}/{part['path']}'")
        return self.spark.table(table)

    def read_parts(self, name: str, version: int | None = None) -> list[DataFrame]:
        """A DataFrame for each bucketed part and one for all others. A join by the bucket column with each moves none of them,
        which a join with their union would."""
        parts = self.datasets(version).get(name, [])
        plain = [f"{self.root}/{p['path']}" for p in parts if "bucket" not in p]
        return ([self.spark.read.parquet(*plain)] if plain else []) + [self._load(p) for p in parts if "bucket" in p]

    def read(self, name: str, version: int | None = None) -> DataFrame:
        """A dataset of the valid version, or of a pinned one that a later run does not change."""
        parts = self.read_parts(name, version)
        if not parts:
            raise KeyError(f"no dataset {name} in version {self.current() if version is None else version}")
        return reduce(DataFrame.unionByName, parts)

    def sizes(self, version: int | None = None) -> dict[str, tuple[int, int]]:
        """(files, bytes) of each dataset's Parquet files, from a listing."""
        out = {}
        for name, parts in self.datasets(version).items():
            found = [s for p in parts for s in self._fs.listStatus(self._at(p["path"])) if s.getPath().getName().endswith(".parquet")]
            out[name] = (len(found), sum(s.getLen() for s in found))
        return out

    def cleanup(self, keep_last: int = 2) -> list[str]:
        """Remove the parts that none of the last versions uses, and what no commit made valid. Returns what went."""
        current = self.current()
        kept = [v for v in self._numbers("_current-") if v > current - keep_last]
        used = {p["path"] for v in kept for parts in self.datasets(v).values() for p in parts}
        gone = []
        for v in self._numbers("v"):
            for s in self._fs.listStatus(self._at(f"v{v}")):
                path = f"v{v}/{s.getPath().getName()}"
                if path not in used:
                    self.spark.sql(f"DROP TABLE IF EXISTS {self._table(path)}")
                    self._fs.delete(s.getPath(), True)
                    gone.append(path)
            if not self._fs.listStatus(self._at(f"v{v}")):
                self._fs.delete(self._at(f"v{v}"), True)
        for v in self._numbers("_current-"):
            if v not in kept:
                self._fs.delete(self._at(f"_current-{v}"), False)
        return sorted(gone)
