"""Containers as objects: a Spark data source that writes one object for each container and reads ranges back.

Paths go through pyarrow's file systems, so that a folder may be local, on HDFS or in an object store.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage


def opened(path: str):
    """(file system, path in it)."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)


def container_names(path: str) -> list[str]:
    """Ids of the containers in a folder, in order; none where there is no folder."""
    from pyarrow import fs

    system, root = opened(path)
    found = system.get_file_info(fs.FileSelector(root, allow_not_found=True))
    return sorted(f.base_name.removesuffix(".container") for f in found if f.base_name.endswith(".container"))


@dataclass
class Written(WriterCommitMessage):
    names: list[str]


@dataclass
class Objects(InputPartition):
    names: list[str]


class ContainerWriter(DataSourceWriter):
    """Rows (container_id, offset, payload), all of a container in one task and in order, become files; each appears whole."""

    def __init__(self, root: str):
        self.root = root

    def write(self, rows: Iterator) -> Written:
        from pyspark import TaskContext

        system, root = opened(self.root)
        system.create_dir(root, recursive=True)
        attempt = TaskContext.get().taskAttemptId()
        names, out, current = [], None, None

        def close() -> None:
            if out:
                out.close()
                system.move(f"{root}/.{current}.{attempt}", f"{root}/{current}.container")

        for r in rows:
            if r["container_id"] != current:
                close()
                current = r["container_id"]
                names.append(current)
                out = system.open_output_stream(f"{root}/.{current}.{attempt}")
            out.write(r["payload"])
        close()
        return Written(names)

    def commit(self, messages: list[Written]) -> None:
        pass

    def abort(self, messages: list[Written]) -> None:
        """Objects of a job that failed stay: their names come from the run and place, so that the repeated job writes them again."""


class ContainerReader(DataSourceReader):
    def __init__(self, root: str, per_task: int):
        self.root, self.per_task = root, per_task

    def partitions(self) -> list[Objects]:
        names = container_names(self.root)
        return [Objects(names[i : i + self.per_task]) for i in range(0, len(names), self.per_task)] or [Objects([])]

    def read(self, partition: Objects) -> Iterator[tuple]:
        system, root = opened(self.root)
        for n in partition.names:
            with system.open_input_file(f"{root}/{n}.container") as f:
                yield n, f.read()


class ContainerSource(DataSource):
    """format("containers"): option path is a folder that all executors share."""

    @classmethod
    def name(cls) -> str:
        return "containers"

    def schema(self) -> str:
        return "container_id string, content binary"

    def reader(self, schema) -> ContainerReader:
        return ContainerReader(self.options["path"], int(self.options.get("pertask", "16")))

    def writer(self, schema, overwrite: bool) -> ContainerWriter:
        return ContainerWriter(self.options["path"])


def write_rows(rows: DataFrame, path: str, n_tasks: int | None = None) -> None:
    """Write containers from rows (container_id, offset, payload)."""
    rows.sparkSession.dataSource.register(ContainerSource)
    keyed = rows.select("container_id", "offset", F.col("payload").cast("binary").alias("payload"))
    dealt = keyed.repartition(n_tasks, "container_id") if n_tasks else keyed.repartition("container_id")
    dealt.sortWithinPartitions("container_id", "offset").write.format("containers").option("path", path).mode("append").save()


def write_containers(placed: DataFrame, payloads: DataFrame, path: str, n_tasks: int | None = None) -> None:
    """Write the containers of placed (container_id, offset, fp) with payloads (fp, payload)."""
    write_rows(placed.select("container_id", "offset", "fp").join(payloads.select("fp", "payload"), "fp"), path, n_tasks)


def read_blocks(spark: SparkSession, path: str, addresses: DataFrame) -> DataFrame:
    """addresses (container_id, offset, n_bytes, ...) with the payload of each: ranges of the containers that are named, no others."""
    dealt = addresses.repartition("container_id").sortWithinPartitions("container_id", "offset")
    at = [addresses.columns.index(c) for c in ("container_id", "offset", "n_bytes")]

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, root = opened(path)
        name, source = None, None
        for batch in batches:
            payloads = []
            for container, offset, n in zip(*(batch.column(k).to_pylist() for k in at), strict=True):
                if container != name:
                    if source:
                        source.close()
                    name, source = container, system.open_input_file(f"{root}/{container}.container")
                source.seek(offset)
                payloads.append(source.read(n))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(payloads, pa.binary())], [*batch.schema.names, "payload"])
        if source:
            source.close()

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in addresses.schema)
    return dealt.mapInArrow(fetch, f"{fields}, payload binary")


def delete_containers(path: str, names: DataFrame) -> int:
    """Delete the objects of containers (container_id); those that are gone already do no harm. Returns how many went."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, root = opened(path)
        for batch in batches:
            gone = 0
            for name in batch.column(0).to_pylist():
                try:
                    system.delete_file(f"{root}/{name}.container")
                    gone += 1
                except FileNotFoundError:
                    pass
            yield pa.RecordBatch.from_arrays([pa.array([gone])], ["n"])

    return names.select("container_id").mapInArrow(run, "n bigint").agg(F.sum("n")).first()[0] or 0
