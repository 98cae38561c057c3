"""Raw postings files with true byte offsets, as a Spark data source.

A file holds packed lists one after another, each in one or more blocks; a directory
beside it, a Parquet file sorted by term, says of each block where it starts and how long
it is. Reading with a filter on term looks the terms up and seeks; nothing else is read.

Files are read and written through Arrow's file systems, so a path may be a URI of any
that Arrow knows (hdfs, s3, gs, file), or a folder that all machines see.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, In, InputPartition, WriterCommitMessage

SCHEMA = "term string, block long, n int, first_docno long, last_docno long, b int, payload binary"
_LISTS = pa.schema([
    ("term", pa.string()), ("block", pa.int64()), ("n", pa.int32()), ("first_docno", pa.int64()), ("last_docno", pa.int64()), ("b", pa.int32()), ("payload", pa.binary()),
])
_DIRECTORY = pa.schema([f for f in _LISTS if f.name != "payload"] + [pa.field("at", pa.int64()), pa.field("size", pa.int64())])


def file_system(path: str) -> tuple[fs.FileSystem, str]:
    """The file system of a path and the path in it."""
    if path.startswith("file:"):
        path = "/" + path.removeprefix("file:").lstrip("/")
    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)


@dataclass
class FileWritten(WriterCommitMessage):
    name: str


@dataclass
class FilePart(InputPartition):
    path: str
    name: str
    terms: tuple[str, ...] | None


class PostingsSource(DataSource):
    """format("postings"): option path is a folder or URI that the driver and all executors reach."""

    @classmethod
    def name(cls) -> str:
        return "postings"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema):
        return PostingsReader(self.options["path"])

    def writer(self, schema, overwrite):
        return PostingsWriter(self.options["path"])


class PostingsWriter(DataSourceArrowWriter):
    """Files become part of the index when the list of files is written, last of all."""

    def __init__(self, path: str):
        self.path = path

    def write(self, iterator):
        store, root = file_system(self.path)
        store.create_dir(root, recursive=True)
        name, at = uuid.uuid4().hex, 0
        with store.open_output_stream(f"{root}/{name}.lists") as out, pq.ParquetWriter(f"{root}/{name}.directory", _DIRECTORY, filesystem=store) as directory:
            for batch in iterator:
                if not batch.num_rows:
                    continue
                payload = [p.as_buffer() for p in batch.column("payload")]
                sizes = [len(p) for p in payload]
                starts = [at]
                for s in sizes[:-1]:
                    starts.append(starts[-1] + s)
                for p in payload:
                    out.write(p)
                at += sum(sizes)
                columns = [batch.column(f.name).cast(f.type) for f in _LISTS if f.name != "payload"]
                directory.write_batch(pa.RecordBatch.from_arrays([*columns, pa.array(starts, pa.int64()), pa.array(sizes, pa.int64())], schema=_DIRECTORY), row_group_size=1 << 16)
        return FileWritten(name)

    def commit(self, messages):
        store, root = file_system(self.path)
        with store.open_output_stream(f"{root}/_files") as out:
            out.write(json.dumps([m.name for m in messages if m]).encode())

    def abort(self, messages):
        store, root = file_system(self.path)
        for m in messages:
            for end in ("lists", "directory"):
                if m and store.get_file_info(p := f"{root}/{m.name}.{end}").type == fs.FileType.File:
                    store.delete_file(p)


def file_names(path: str) -> list[str]:
    store, root = file_system(path)
    with store.open_input_stream(f"{root}/_files") as f:
        return json.loads(f.read())


def directory_of(path: str, name: str, terms: tuple[str, ...] | None = None) -> pa.Table:
    """A file's directory, or its rows for a few terms: row groups that can't hold them aren't read."""
    store, root = file_system(path)
    return pq.read_table(f"{root}/{name}.directory", filesystem=store, schema=_DIRECTORY, filters=None if terms is None else [("term", "in", list(terms))])


def read_blocks(path: str, name: str, terms: tuple[str, ...] | None, held: int = 1 << 24):
    """Record batches of the blocks of a file's lists, or of a few terms' lists, about `held` bytes at a time."""
    store, root = file_system(path)
    if terms is not None and not terms:
        return
    directory = directory_of(path, name, terms)
    if not directory.num_rows:
        return
    places = list(zip(directory.column("at").to_pylist(), directory.column("size").to_pylist()))
    with store.open_input_file(f"{root}/{name}.lists") as f:
        first, size, payload = 0, 0, []
        for i, (at, n) in enumerate(places):
            f.seek(at)
            payload.append(f.read(n))
            size += n
            if size >= held or i == len(places) - 1:
                rows = directory.slice(first, len(payload))
                yield from rows.drop_columns(["at", "size"]).append_column("payload", pa.array(payload, pa.binary())).cast(_LISTS).combine_chunks().to_batches()
                first, size, payload = i + 1, 0, []


class PostingsReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.terms = path, None

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("term",):
                self.terms = tuple({f.value} if self.terms is None else {f.value} & set(self.terms))
            elif isinstance(f, In) and f.attribute == ("term",):
                self.terms = tuple(set(f.value) if self.terms is None else set(f.value) & set(self.terms))
            else:
                yield f

    def partitions(self):
        return [FilePart(self.path, n, self.terms) for n in file_names(self.path)] or [FilePart(self.path, "", ())]

    def read(self, partition):
        if partition.name:
            yield from read_blocks(partition.path, partition.name, partition.terms)


def write_lists(packed: DataFrame, path: str) -> None:
    """Packed lists, sorted by term in each partition, as files with directories."""
    packed.sparkSession.dataSource.register(PostingsSource)
    packed.select(*[x.split()[0] for x in SCHEMA.split(", ")]).write.format("postings").option("path", path).mode("append").save()


def read_lists(spark: SparkSession, path: str) -> DataFrame:
    """Packed lists; a filter on term becomes seeks."""
    spark.dataSource.register(PostingsSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    return spark.read.format("postings").option("path", path).load()


def directory(spark: SparkSession, path: str) -> DataFrame:
    """(file, term, block, n, first_docno, last_docno, b, at, size) of all files: one row a block."""
    def run(batches):
        for b in batches:
            for name in b.column("file").to_pylist():
                t = directory_of(path, name)
                yield from t.add_column(0, "file", pa.array([name] * t.num_rows, pa.string())).combine_chunks().to_batches()

    names = file_names(path)
    files = spark.createDataFrame([(n,) for n in names], "file string").repartition(max(1, len(names)))
    return files.mapInArrow(run, "file string, term string, block long, n int, first_docno long, last_docno long, b int, at long, size long")
