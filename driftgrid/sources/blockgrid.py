"""Native simulation files as a Spark source: raw binary grids, many files, many variables, read by block.

A file holds one member and slab: five little-endian int32 (nx, ny, nz, nt, nvar), then float64 data ordered by variable, slice,
layer, row, column.  `spark.read.format("blockgrid")` lists files through Spark's own file source, so any store that Spark
reads will do; variables that are not asked for are not decoded."""

from __future__ import annotations

import re
import struct

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual

HEAD = struct.Struct("<5i")


def encode_grid(arrays: np.ndarray) -> bytes:
    """(variables, slices, nz, ny, nx) as one file's bytes."""
    nvar, nt, nz, ny, nx = arrays.shape
    return HEAD.pack(nx, ny, nz, nt, nvar) + np.ascontiguousarray(arrays, "<f8").tobytes()


def decode_grid(raw: bytes) -> np.ndarray:
    nx, ny, nz, nt, nvar = HEAD.unpack_from(raw)
    return np.frombuffer(raw, "<f8", nvar * nt * nz * ny * nx, HEAD.size).reshape(nvar, nt, nz, ny, nx)


def read_grids(spark: SparkSession, path: str, variables: tuple[str, ...], wanted: tuple[str, ...] | None = None, slab: int = 24) -> DataFrame:
    """(member, t, z, y, x, variables...) of files named member=M/slab=S.grid below a folder."""
    import pyarrow as pa

    wanted = wanted or variables
    files = spark.read.format("binaryFile").option("recursiveFileLookup", True).option("pathGlobFilter", "*.grid").load(path).select("path", "content")

    def run(batches):
        for b in batches:
            for name, raw in zip(b.column(0).to_pylist(), b.column(1)):
                member, s = (int(name.rsplit(k, 1)[1].split("/")[0].split(".")[0]) for k in ("member=", "slab="))
                a = decode_grid(raw.as_py())
                t, z, y, x = (i.ravel().astype(np.int32) for i in np.indices(a.shape[1:]))
                cols = [np.full(t.shape, member, np.int32), t + s * slab, z, y, x] + [a[variables.index(v)].ravel() for v in wanted]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["member", "t", "z", "y", "x", *wanted])

    out = files.mapInArrow(run, "member int, t int, z int, y int, x int, " + ", ".join(f"{v} double" for v in wanted))
    return out.withColumn("t", F.col("t").cast("int"))


NAME = re.compile(r"member=(\d+)/slab=(\d+)\.grid$")


def _store(path: str):
    """(file system, path on it): whatever pyarrow can open, or a folder that all nodes mount."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path.removeprefix("file:"))


class GridFile(InputPartition):
    def __init__(self, path: str, member: int, slab: int):
        self.path, self.member, self.slab = path, member, slab


class GridReader(DataSourceReader):
    """One partition a file.  Filters on member and t choose files before any is opened; Spark applies them again to rows."""

    def __init__(self, options: dict):
        self.path, self.variables = options["path"], tuple(options["variables"].split(","))
        self.wanted = tuple(options.get("wanted", options["variables"]).split(","))
        self.slices = int(options.get("slab", "24"))
        self.limits: list = []

    def pushFilters(self, filters):
        for f in filters:
            column = getattr(f, "attribute", None)
            if column in (("member",), ("t",)) and isinstance(f, (EqualTo, In, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)):
                self.limits.append(f)
            yield f

    def _may_hold(self, f, member: int, slab: int) -> bool:
        lo, hi = (member, member) if f.attribute == ("member",) else (slab * self.slices, (slab + 1) * self.slices - 1)
        v = f.value
        return (lo <= v <= hi if isinstance(f, EqualTo) else any(lo <= x <= hi for x in v if x is not None) if isinstance(f, In) else
                hi > v if isinstance(f, GreaterThan) else hi >= v if isinstance(f, GreaterThanOrEqual) else lo < v if isinstance(f, LessThan) else lo <= v)

    def partitions(self):
        from pyarrow import fs

        store, root = _store(self.path)
        out = []
        for info in store.get_file_info(fs.FileSelector(root, recursive=True)):
            found = NAME.search(info.path)
            if found:
                member, slab = map(int, found.groups())
                if all(self._may_hold(f, member, slab) for f in self.limits):
                    out.append(GridFile(info.path, member, slab))
        return sorted(out, key=lambda p: (p.member, p.slab))

    def read(self, partition: GridFile):
        import pyarrow as pa

        store, _ = _store(self.path)
        with store.open_input_file(partition.path) as f:
            nx, ny, nz, nt, _ = HEAD.unpack(f.read(HEAD.size))
            size, cells = nt * nz * ny * nx, np.indices((nt, nz, ny, nx))
            t, z, y, x = (i.ravel().astype(np.int32) for i in cells)
            columns = [np.full(size, partition.member, np.int32), (t + partition.slab * self.slices).astype(np.int32), z, y, x]
            for v in self.wanted:  # only the variables asked for are read
                f.seek(HEAD.size + 8 * size * self.variables.index(v))
                columns.append(np.frombuffer(f.read(8 * size), "<f8"))
        yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["member", "t", "z", "y", "x", *self.wanted])


class GridSource(DataSource):
    """spark.dataSource.register(GridSource); spark.read.format("native_grid").option("variables", "u,v").option("wanted", "u").load(path).

    Filters reach the reader when spark.sql.python.filterPushdown.enabled is set."""

    @classmethod
    def name(cls) -> str:
        return "native_grid"

    def schema(self) -> str:
        return "member int, t int, z int, y int, x int, " + ", ".join(f"{v} double" for v in self.options.get("wanted", self.options["variables"]).split(","))

    def reader(self, schema):
        return GridReader(dict(self.options))
