"""A Python data source for striped files: one write over all members, committed by a manifest, and reads of what it lists."""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

#: The column that says which member a row goes to, and the file under the first member that lists the files of all.
MEMBER, MANIFEST = "_member", "_members.json"


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


def listed(roots: list[str]) -> list[list[str]]:
    """The files of each member, by the manifest; without one there are none."""
    where, base = opened(roots[0])
    path = f"{base}/{MANIFEST}"
    if where.get_file_info(path).type == fs.FileType.NotFound:
        return [[] for _ in roots]
    with where.open_input_file(path) as f:
        return json.loads(f.read())["files"]


class StripedFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class StripedReader(DataSourceReader):
    def __init__(self, roots: list[str], names: list[str]):
        self.roots, self.names = roots, names

    def partitions(self):
        return [StripedFile(p) for files in listed(self.roots) for p in files] or [StripedFile("")]

    def read(self, partition):
        if not partition.path:
            return
        where, name = opened(partition.path)
        with where.open_input_file(name) as f:
            yield from pq.ParquetFile(f).iter_batches(columns=self.names)


@dataclass
class Written(WriterCommitMessage):
    files: list[tuple[int, str]]


class StripedWriter(DataSourceArrowWriter):
    """Each task writes its rows to files under the members that they belong to; the manifest names them once all tasks are done."""

    def __init__(self, roots: list[str]):
        self.roots = roots

    def write(self, iterator):
        name, open_, files = f"part-{uuid.uuid4().hex}.parquet", {}, []
        for batch in iterator:
            table = pa.Table.from_batches([batch])
            member = table.column(MEMBER).to_numpy()
            rows = table.drop_columns([MEMBER])
            for i in sorted(set(member.tolist())):
                if i not in open_:
                    where, base = opened(self.roots[i])
                    where.create_dir(base, recursive=True)
                    open_[i] = pq.ParquetWriter(f"{base}/{name}", rows.schema, filesystem=where)
                    files.append((i, f"{self.roots[i]}/{name}"))
                open_[i].write_table(rows.filter(pa.array(member == i)))
        for w in open_.values():
            w.close()
        return Written(files)

    def commit(self, messages):
        before = listed(self.roots)
        where, base = opened(self.roots[0])
        where.create_dir(base, recursive=True)
        files = [sorted(p for m in messages if m for j, p in m.files if j == i) for i in range(len(self.roots))]
        with where.open_output_stream(f"{base}/{MANIFEST}.new") as f:
            f.write(json.dumps({"files": files}).encode())
        where.move(f"{base}/{MANIFEST}.new", f"{base}/{MANIFEST}")
        remove(p for old in before for p in old)

    def abort(self, messages):
        remove(p for m in messages if m for _, p in m.files)


def remove(files) -> None:
    for p in files:
        where, name = opened(p)
        if where.get_file_info(name).type != fs.FileType.NotFound:
            where.delete_file(name)


class StripedSource(DataSource):
    """Options: ``roots`` (a JSON list of URIs); the schema is the user's. Rows to be written have ``MEMBER`` besides."""

    @classmethod
    def name(cls):
        return "striped"

    def schema(self):
        raise ValueError("state the schema of the striped rows")

    def reader(self, schema):
        return StripedReader(json.loads(self.options["roots"]), schema.names)

    def writer(self, schema, overwrite):
        return StripedWriter(json.loads(self.options["roots"]))
