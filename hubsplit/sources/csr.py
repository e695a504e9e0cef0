"""Binary index arrays as a data source: 8-byte offsets and 4-byte ids, in files that a manifest lists.

    spark.dataSource.register(IndexArrays); write_csr(edges, path); spark.read.format("hubsplit_csr").load(path)

Files go through pyarrow's file systems, so the path may be of any store they open; on a cluster it must be one that all
executors share. Task attempts write files of their own names; only those of committed tasks enter the manifest, so lost
executors leave nothing that is read. A file holds a bounded number of edges, whatever the partition holds.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

from ..session import ship

#: Marker of a file and name of the list of files.
MAGIC, MANIFEST = b"HSPCSR01", "_files.json"
EDGES_PER_FILE = 4_000_000
SCHEMA = "src long, dst long"


def _store(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


def packed(src: np.ndarray, dst: np.ndarray) -> bytes:
    """Edges sorted by dst -> marker, numbers of vertices and edges, offsets, destinations, sources."""
    if len(src) and (min(src.min(), dst.min()) < 0 or max(src.max(), dst.max()) >= 1 << 32):
        raise ValueError("ids must lie in 32 bits: renumber vertices first")
    heads, first = np.unique(dst, return_index=True)
    offsets = np.append(first, len(src)).astype("<u8")
    return MAGIC + np.array([len(heads), len(src)], "<u8").tobytes() + offsets.tobytes() + heads.astype("<u4").tobytes() + src.astype("<u4").tobytes()


def unpacked(body: bytes) -> tuple[np.ndarray, np.ndarray]:
    if body[:8] != MAGIC:
        raise ValueError("not a file of index arrays")
    n, m = (int(x) for x in np.frombuffer(body, "<u8", 2, 8))
    offsets = np.frombuffer(body, "<u8", n + 1, 24)
    heads = np.frombuffer(body, "<u4", n, 32 + 8 * n)
    src = np.frombuffer(body, "<u4", m, 32 + 12 * n)
    return src.astype("int64"), np.repeat(heads.astype("int64"), np.diff(offsets.astype("int64")))


@dataclass
class FilePart(InputPartition):
    name: str

    def __init__(self, name: str):
        super().__init__(name)
        self.name = name


@dataclass
class Written(WriterCommitMessage):
    files: list


class Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        store, root = _store(self.path)
        with store.open_input_stream(f"{root}/{MANIFEST}") as f:
            return [FilePart(x["name"]) for x in json.loads(f.read())["files"]] or [FilePart("")]

    def read(self, partition) -> Iterator[pa.RecordBatch]:
        if not partition.name:
            return
        store, root = _store(self.path)
        with store.open_input_stream(f"{root}/{partition.name}") as f:
            src, dst = unpacked(f.read())
        for at in range(0, len(src), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(src[at : at + 100_000]), pa.array(dst[at : at + 100_000])], names=["src", "dst"])


class Writer(DataSourceArrowWriter):
    def __init__(self, path: str, overwrite: bool):
        self.path, self.overwrite = path, overwrite

    def write(self, batches: Iterator[pa.RecordBatch]) -> Written:
        store, root = _store(self.path)
        store.create_dir(root, recursive=True)
        files, held, n = [], [], 0

        def flush() -> None:
            table = pa.Table.from_batches(held)
            name = f"part-{uuid.uuid4().hex}.csr"
            with store.open_output_stream(f"{root}/{name}") as f:
                f.write(packed(table["src"].to_numpy(), table["dst"].to_numpy()))
            files.append({"name": name, "edges": table.num_rows})

        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= EDGES_PER_FILE:
                flush()
                held, n = [], 0
        if n:
            flush()
        return Written(files)

    def commit(self, messages: list) -> None:
        store, root = _store(self.path)
        store.create_dir(root, recursive=True)
        files, listed = [x for m in messages if m for x in m.files], f"{root}/{MANIFEST}"
        if store.get_file_info(listed).type == fs.FileType.File and not self.overwrite:
            with store.open_input_stream(listed) as f:
                files = json.loads(f.read())["files"] + files
        with store.open_output_stream(listed) as f:
            f.write(json.dumps({"edges": sum(x["edges"] for x in files), "files": files}).encode())

    def abort(self, messages: list) -> None:
        store, root = _store(self.path)
        for x in (x for m in messages if m for x in m.files):
            store.delete_file(f"{root}/{x['name']}")


class IndexArrays(DataSource):
    @classmethod
    def name(cls) -> str:
        return "hubsplit_csr"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> Reader:
        return Reader(self.options["path"])

    def writer(self, schema, overwrite: bool) -> Writer:
        return Writer(self.options["path"], overwrite)


def write_csr(edges: DataFrame, path: str, partitions: int | None = None) -> None:
    """Edges with whole-number ids, dealt into ranges of destinations of about equal numbers of edges."""
    ship(edges.sparkSession)
    edges.sparkSession.dataSource.register(IndexArrays)
    e = edges.select(*(edges[c].cast("long") for c in ("src", "dst")))
    e = e.repartitionByRange(partitions, "dst") if partitions else e.repartitionByRange("dst")
    e.sortWithinPartitions("dst", "src").write.format("hubsplit_csr").mode("overwrite").save(path)


def read_csr(spark, path: str) -> DataFrame:
    ship(spark)
    spark.dataSource.register(IndexArrays)
    return spark.read.format("hubsplit_csr").load(path)
