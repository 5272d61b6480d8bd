"""Index exchange files as a Spark data source.

A file is a run of length-prefixed records: feature, number of entries, then gap and tf of each,
all as variable-length integers.  ``df.write.format("bisect_index")`` writes one file a task,
``spark.read.format("bisect_index")`` reads one file a task.  Files are opened by the tasks
themselves, so the folder must be one that all executors mount.
"""

from __future__ import annotations

import os
from dataclasses import dataclass

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

SCHEMA = "feature BIGINT, df BIGINT, positions ARRAY<BIGINT>, tfs ARRAY<INT>"
MAGIC = b"BXI1"


def put_number(out: bytearray, x: int) -> None:
    while x >= 128:
        out.append(x & 127 | 128)
        x >>= 7
    out.append(x)


def take_number(data: bytes, at: int) -> tuple[int, int]:
    x = shift = 0
    while True:
        b = data[at]
        at += 1
        x |= (b & 127) << shift
        if b < 128:
            return x, at
        shift += 7


def encode_list(feature: int, positions: list[int], tfs: list[int]) -> bytes:
    body = bytearray()
    put_number(body, feature)
    put_number(body, len(positions))
    before = -1
    for p, t in zip(positions, tfs, strict=True):
        put_number(body, p - before)
        put_number(body, t)
        before = p
    head = bytearray()
    put_number(head, len(body))
    return bytes(head + body)


def decode_lists(data: bytes):
    at = len(MAGIC)
    while at < len(data):
        _, at = take_number(data, at)
        feature, at = take_number(data, at)
        n, at = take_number(data, at)
        positions, tfs, before = [], [], -1
        for _ in range(n):
            gap, at = take_number(data, at)
            tf, at = take_number(data, at)
            before += gap
            positions.append(before)
            tfs.append(tf)
        yield feature, n, positions, tfs


@dataclass
class FilePart(InputPartition):
    path: str


@dataclass
class Written(WriterCommitMessage):
    name: str


class IndexReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        return [FilePart(os.path.join(self.path, f)) for f in sorted(os.listdir(self.path)) if f.endswith(".bxi")]

    def read(self, partition):
        with open(partition.path, "rb") as f:
            data = f.read()
        if data[: len(MAGIC)] != MAGIC:
            raise ValueError("not an index file")
        yield from decode_lists(data)


class IndexWriter(DataSourceWriter):
    def __init__(self, path: str):
        self.path = path

    def write(self, iterator):
        from pyspark import TaskContext

        t = TaskContext.get()
        name = f"part-{t.partitionId():05d}-{t.taskAttemptId()}.bxi"
        os.makedirs(self.path, exist_ok=True)
        with open(os.path.join(self.path, "." + name), "wb") as f:
            f.write(MAGIC)
            for row in iterator:
                f.write(encode_list(row["feature"], list(row["positions"]), list(row["tfs"])))
        return Written(name)

    def commit(self, messages):
        # only files of tasks that committed get their visible name
        for m in messages:
            os.rename(os.path.join(self.path, "." + m.name), os.path.join(self.path, m.name))

    def abort(self, messages):
        for m in messages:
            if m is not None and os.path.exists(p := os.path.join(self.path, "." + m.name)):
                os.remove(p)


class IndexSource(DataSource):
    @classmethod
    def name(cls):
        return "bisect_index"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return IndexReader(self.options["path"])

    def writer(self, schema, overwrite):
        return IndexWriter(self.options["path"])


def write_index_file(inverted, path: str) -> None:
    """``inverted(feature, df, list)`` with numeric features."""
    inverted.sparkSession.dataSource.register(IndexSource)
    rows = inverted.selectExpr("feature", "df", "transform(list, x -> x.pos) AS positions", "transform(list, x -> x.tf) AS tfs")
    rows.write.format("bisect_index").mode("append").option("path", path).save()


def read_index_file(spark, path: str):
    spark.dataSource.register(IndexSource)
    return spark.read.format("bisect_index").option("path", path).load()
