"""A data source for adjacency text: each line is "src: dst=weight dst=weight ..."; a weight left out is 1, and a node may have several lines."""

from __future__ import annotations

import io
import os
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

COLUMNS = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("weight", pa.float64())])
BATCH_ARCS = 65_536
SPLIT_BYTES = 32 << 20


def _opened(path: str) -> tuple[fs.FileSystem, str]:
    """The file system of a path, and the path inside it; Arrow has those of file, hdfs, viewfs, s3, gs and abfs."""
    if re.match(r"(?!file:)[A-Za-z][A-Za-z0-9+.-]*:/", path):
        return fs.FileSystem.from_uri(path)
    return fs.LocalFileSystem(), os.path.abspath(re.sub("^file:/+", "/", path))


def spans(path: str, size: int) -> list[tuple[str, int, int]]:
    """(file, start, end) of ``size`` bytes or fewer that cover the file or all files of the folder; names that start with _ or . are none."""
    store, inner = _opened(path)
    found = [store.get_file_info(inner)]
    if found[0].type == fs.FileType.NotFound:
        raise FileNotFoundError(path)
    if found[0].type == fs.FileType.Directory:
        found = [x for x in store.get_file_info(fs.FileSelector(inner)) if x.type == fs.FileType.File and x.base_name[0] not in "_."]
    return [(x.path, at, min(at + size, x.size)) for x in sorted(found, key=lambda x: x.path) for at in range(0, x.size, size)]


def lines_of(store: fs.FileSystem, name: str, start: int, end: int) -> Iterator[bytes]:
    """The lines that begin at ``start`` or later and before ``end``, each whole; so every line of a file lies in one of its spans."""
    with io.BufferedReader(store.open_input_file(name), 1 << 20) as f:
        at = start
        if start:
            f.seek(start - 1)
            at += len(f.readline()) - 1
        while at < end and (line := f.readline()):
            at += len(line)
            yield line


def arcs_of(lines: Iterable[bytes]) -> Iterator[pa.RecordBatch]:
    src, dst, weight = held = [], [], []
    for line in lines:
        if not line.strip():
            continue
        node, _, rest = line.partition(b":")
        node = int(node)
        for item in rest.split():
            end, _, own = item.partition(b"=")
            src.append(node)
            dst.append(int(end))
            weight.append(float(own or 1))
            if len(src) >= BATCH_ARCS:
                yield pa.RecordBatch.from_arrays(list(map(pa.array, held, COLUMNS.types)), schema=COLUMNS)
                for x in held:
                    x.clear()
    if src:
        yield pa.RecordBatch.from_arrays(list(map(pa.array, held, COLUMNS.types)), schema=COLUMNS)


class _Reader(DataSourceReader):
    def __init__(self, lines: list[str], parts: int):
        self.lines, self.parts = lines, parts

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        return arcs_of(x.encode() for x in self.lines[partition.value :: self.parts])


class _FileReader(DataSourceReader):
    def __init__(self, path: str, size: int):
        self.path, self.size = path, size

    def partitions(self):
        return [InputPartition(x) for x in spans(self.path, self.size) or [None]]

    def read(self, partition):
        return arcs_of(lines_of(_opened(self.path)[0], *partition.value) if partition.value else [])


class AdjacencyText(DataSource):
    """Options: ``path`` (a file or folder, read in spans of ``split`` bytes by the tasks), or ``lines`` (the text itself, for graphs that come from a configuration) and ``parts``."""

    @classmethod
    def name(cls):
        return "walkcover_adjacency"

    def schema(self):
        return "src bigint, dst bigint, weight double"

    def reader(self, schema):
        if "path" in self.options:
            return _FileReader(self.options["path"], max(1, int(self.options.get("split", SPLIT_BYTES))))
        lines = [x for x in self.options.get("lines", "").splitlines() if x.strip()]
        return _Reader(lines, max(1, min(int(self.options.get("parts", "1")), len(lines) or 1)))
