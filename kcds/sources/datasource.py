"""Python data sources: edge-list text files and synthetic graphs, for ``spark.read.format(...)``."""

from __future__ import annotations

import posixpath
import uuid
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

CHUNK = 32 << 20
EDGES = "src long, dst long"


@dataclass
class _Range(InputPartition):
    file: str
    start: int
    end: int


class EdgeListReader(DataSourceReader):
    """Byte ranges of text files: a line belongs to the range it starts in; ``#`` and ``%`` lines are comments."""

    def __init__(self, options: dict):
        self.path = options["path"]

    def partitions(self):
        fs, root = pafs.FileSystem.from_uri(self.path)
        info = fs.get_file_info(root)
        files = fs.get_file_info(pafs.FileSelector(root, recursive=True)) if info.type == pafs.FileType.Directory else [info]
        out = [
            _Range(f.path, at, min(at + CHUNK, f.size))
            for f in files
            if f.type == pafs.FileType.File and not posixpath.basename(f.path).startswith((".", "_"))
            for at in range(0, f.size, CHUNK)
        ]
        return out or [_Range("", 0, 0)]

    def read(self, partition):
        if not partition.file:
            return
        fs, _ = pafs.FileSystem.from_uri(self.path)
        with fs.open_input_file(partition.file) as f:
            f.seek(max(0, partition.start - 1))
            data = f.read(partition.end - max(0, partition.start - 1))
            while not data.endswith(b"\n") and (more := f.read(1 << 12)):
                head, newline, _ = more.partition(b"\n")
                data += head + newline
        if partition.start:  # the line that began before this range is its predecessor's
            data = data.partition(b"\n")[2] if data[:1] != b"\n" else data[1:]
        pairs = []
        for line in data.split(b"\n"):
            words = line.replace(b",", b" ").split()
            if len(words) >= 2 and not words[0].startswith((b"#", b"%")):
                pairs.append((int(words[0]), int(words[1])))
        a = np.array(pairs, np.int64).reshape(-1, 2)
        yield pa.RecordBatch.from_arrays([pa.array(a[:, 0]), pa.array(a[:, 1])], names=["src", "dst"])


@dataclass
class _Files(WriterCommitMessage):
    names: list[str]


class EdgeListWriter(DataSourceWriter):
    """One text file a task, moved into place on commit."""

    def __init__(self, options: dict):
        self.path, self.staging = options["path"], f".staging-{uuid.uuid4().hex}"

    def write(self, iterator):
        fs, root = pafs.FileSystem.from_uri(self.path)
        fs.create_dir(f"{root}/{self.staging}", recursive=True)
        name = f"part-{uuid.uuid4().hex}.txt"
        with fs.open_output_stream(f"{root}/{self.staging}/{name}") as out:
            for row in iterator:
                out.write(b"%d\t%d\n" % (row.src, row.dst))
        return _Files([name])

    def commit(self, messages):
        fs, root = pafs.FileSystem.from_uri(self.path)
        for m in messages:
            for name in m.names if m else ():
                fs.move(f"{root}/{self.staging}/{name}", f"{root}/{name}")
        self.abort(messages)

    def abort(self, messages):
        fs, root = pafs.FileSystem.from_uri(self.path)
        if fs.get_file_info(f"{root}/{self.staging}").type == pafs.FileType.Directory:
            fs.delete_dir(f"{root}/{self.staging}")


class EdgeListSource(DataSource):
    @classmethod
    def name(cls):
        return "kcds_edgelist"

    def schema(self):
        return EDGES

    def reader(self, schema):
        return EdgeListReader(dict(self.options))

    def writer(self, schema, overwrite):
        return EdgeListWriter(dict(self.options))


@dataclass
class _Draws(InputPartition):
    part: int
    n: int


class SynthReader(DataSourceReader):
    """Options: kind (er or rmat), n or scale, m, seed, parts."""

    def __init__(self, options: dict):
        self.o = options

    def partitions(self):
        m, parts = int(self.o["m"]), int(self.o.get("parts", 8))
        return [_Draws(i, m * (i + 1) // parts - m * i // parts) for i in range(parts)]

    def read(self, partition):
        rng = np.random.default_rng([int(self.o.get("seed", 0)), partition.part])
        if self.o.get("kind", "er") == "er":
            ends = rng.integers(0, int(self.o["n"]), (partition.n, 2))
        else:
            ends = np.zeros((partition.n, 2), np.int64)
            for _ in range(int(self.o["scale"])):
                u = rng.random(partition.n)
                ends = ends * 2 + np.stack([u >= 0.76, ((u >= 0.57) & (u < 0.76)) | (u >= 0.95)], 1)
        ends = np.sort(ends[ends[:, 0] != ends[:, 1]], axis=1)
        yield pa.RecordBatch.from_arrays([pa.array(ends[:, 0]), pa.array(ends[:, 1])], names=["src", "dst"])


class SynthSource(DataSource):
    @classmethod
    def name(cls):
        return "kcds_synth"

    def schema(self):
        return EDGES

    def reader(self, schema):
        return SynthReader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)
    spark.dataSource.register(SynthSource)
