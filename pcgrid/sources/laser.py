"""A reader of uncompressed airborne-laser files (public LAS 1.2 layout, point formats 0 to 3).

One task per range of records. Files are opened through the local or mounted file
system of each executor.
"""

from __future__ import annotations

import glob
import os
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "x long, y long, z long, intensity int, classification int"
#: Where the public header keeps what the reader needs: (offset, struct format).
FIELDS = {"header_size": (94, "<H"), "points_at": (96, "<I"), "format": (104, "<B"), "record": (105, "<H"), "points": (107, "<I"), "scale": (131, "<3d"), "offset": (155, "<3d")}


def read_header(raw: bytes) -> dict:
    if raw[:4] != b"LASF":
        raise ValueError("not a laser point file")
    out = {}
    for name, (at, fmt) in FIELDS.items():
        values = struct.unpack_from(fmt, raw, at)
        out[name] = values[0] if len(values) == 1 else values
    return out


def write_laser_file(path: str, x, y, z, intensity=None, classification=None, scale=(0.01, 0.01, 0.01)) -> None:
    """A minimal file of point format 0, for fixtures."""
    n = len(x)
    head = bytearray(227)
    head[:4] = b"LASF"
    head[24:26] = bytes((1, 2))
    for name, value in {"header_size": (227,), "points_at": (227,), "format": (0,), "record": (20,), "points": (n,), "scale": scale, "offset": (0.0, 0.0, 0.0)}.items():
        struct.pack_into(FIELDS[name][1], head, FIELDS[name][0], *value)
    rows = np.zeros(n, _record(20))
    rows["x"], rows["y"], rows["z"] = x, y, z
    rows["intensity"] = 0 if intensity is None else intensity
    rows["classification"] = 0 if classification is None else classification
    with open(path, "wb") as f:
        f.write(bytes(head) + rows.tobytes())


def _record(size: int) -> np.dtype:
    return np.dtype({"names": ["x", "y", "z", "intensity", "classification"], "formats": ["<i4", "<i4", "<i4", "<u2", "u1"], "offsets": [0, 4, 8, 12, 15], "itemsize": size})


class _Part(InputPartition):
    def __init__(self, path: str, start: int, count: int):
        self.path, self.start, self.count = path, start, count


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.rows = options["path"], int(options.get("rowspersplit", 1_000_000))

    def partitions(self) -> list[_Part]:
        files = sorted(glob.glob(os.path.join(self.path, "*.las"))) if os.path.isdir(self.path) else [self.path]
        out = []
        for name in files:
            with open(name, "rb") as f:
                n = read_header(f.read(227))["points"]
            out += [_Part(name, at, min(self.rows, n - at)) for at in range(0, n, self.rows)]
        return out

    def read(self, part: _Part) -> Iterator[pa.RecordBatch]:
        with open(part.path, "rb") as f:
            head = read_header(f.read(227))
            f.seek(head["points_at"] + part.start * head["record"])
            rows = np.frombuffer(f.read(part.count * head["record"]), _record(head["record"]))
        yield pa.RecordBatch.from_arrays(
            [pa.array(rows[c].astype(np.int64)) for c in ("x", "y", "z")] + [pa.array(rows["intensity"].astype(np.int32)), pa.array((rows["classification"] & 31).astype(np.int32))],
            names=["x", "y", "z", "intensity", "classification"])


class LaserFileSource(DataSource):
    """spark.dataSource.register(LaserFileSource); spark.read.format("laser").load(path)."""

    @classmethod
    def name(cls) -> str:
        return "laser"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> _Reader:
        return _Reader(self.options)
