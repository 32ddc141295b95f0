"""Road maps and polygons in shapefiles: a Spark data source for polylines and polygons with their attributes, and a writer.

`spark.read.format("shapefile").load(path)` after `register(spark)`: path is a .shp file or a folder of them in a place that all executors
share; each file is one partition. Columns: record (long, from 0), parts (array of arrays of x, y), and the attributes of the .dbf beside
it as strings, without trailing blanks. Null shapes have null parts; a missing .dbf gives no attributes.
"""

from __future__ import annotations

import os
import struct

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

#: Fixed values of the format.
FILE_CODE, VERSION, NULL, POLYLINE, POLYGON = 9994, 1000, 0, 3, 5
PARTS = "parts array<array<struct<x:double,y:double>>>"


def fields_of(path: str) -> list[tuple[str, int]]:
    """Names and widths of the .dbf's fields."""
    name = path[:-4] + ".dbf"
    if not os.path.exists(name):
        return []
    with open(name, "rb") as file:
        head = file.read(32)
        size = struct.unpack_from("<H", head, 8)[0]
        rows = file.read(size - 33)
    return [(rows[i : i + 11].split(b"\0")[0].decode(), rows[i + 16]) for i in range(0, len(rows), 32)]


def shapes(path: str):
    """The parts of each record, in file order."""
    with open(path, "rb") as file:
        if struct.unpack(">i", file.read(4))[0] != FILE_CODE:
            raise ValueError(f"not a shapefile: {path}")
        file.seek(100)
        while head := file.read(8):
            body = file.read(2 * struct.unpack(">ii", head)[1])
            kind = struct.unpack_from("<i", body)[0]
            if kind == NULL:
                yield None
                continue
            if kind not in (POLYLINE, POLYGON):
                raise ValueError(f"shape type {kind} is neither a polyline nor a polygon")
            n, total = struct.unpack_from("<ii", body, 36)
            starts = [*struct.unpack_from(f"<{n}i", body, 44), total]
            flat = struct.unpack_from(f"<{2 * total}d", body, 44 + 4 * n)
            yield [[(flat[2 * i], flat[2 * i + 1]) for i in range(a, b)] for a, b in zip(starts, starts[1:])]


def attributes(path: str):
    fields = fields_of(path)
    if not fields:
        return
    with open(path[:-4] + ".dbf", "rb") as file:
        _, count, size, width = struct.unpack("<4sIHH", file.read(12))
        file.seek(size)
        for _ in range(count):
            row, at, out = file.read(width), 1, []
            for _, n in fields:
                out.append(row[at : at + n].decode().rstrip())
                at += n
            yield out


class _Reader(DataSourceReader):
    def __init__(self, files: list[str], names: list[str]):
        self.files, self.names = files, names

    def partitions(self):
        return [InputPartition(f) for f in self.files]

    def read(self, partition):
        path = partition.value
        told = attributes(path)
        own = [n for n, _ in fields_of(path)]
        for i, parts in enumerate(shapes(path)):
            values = dict(zip(own, next(told))) if own else {}
            yield (i, parts, *(values.get(n) for n in self.names))


class ShapefileSource(DataSource):
    @classmethod
    def name(cls):
        return "shapefile"

    def files(self) -> list[str]:
        path = self.options["path"].removeprefix("file://")
        if not os.path.isdir(path):
            return [path]
        return sorted(os.path.join(path, f) for f in os.listdir(path) if f.endswith(".shp"))

    def schema(self):
        names = list(dict.fromkeys(n for f in self.files() for n, _ in fields_of(f)))
        return ", ".join(["record long", PARTS, *(f"`{n}` string" for n in names)])

    def reader(self, schema: StructType):
        return _Reader(self.files(), [f.name for f in schema.fields[2:]])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ShapefileSource)


def write_shapefile(path: str, records, fields: list[tuple[str, int]], kind: int = POLYLINE) -> None:
    """One .shp and .dbf from an iterable of (parts, attribute values); a record at a time, so a task can write its own file."""
    count, boxes = 0, []
    with open(path, "wb") as shp, open(path[:-4] + ".dbf", "wb") as dbf:
        shp.write(b"\0" * 100)
        size, width = 33 + 32 * len(fields), 1 + sum(n for _, n in fields)
        dbf.write(b"\0" * 32 + b"".join(struct.pack("<11sc4xBB14x", n.encode()[:10], b"C", w, 0) for n, w in fields) + b"\r")
        for parts, values in records:
            count += 1
            if parts is None:
                body = struct.pack("<i", NULL)
            else:
                points = [p for part in parts for p in part]
                xs, ys = [p[0] for p in points] or [0.0], [p[1] for p in points] or [0.0]
                box = (min(xs), min(ys), max(xs), max(ys))
                boxes = [*(min(a, b) for a, b in zip(boxes[:2], box[:2])), *(max(a, b) for a, b in zip(boxes[2:], box[2:]))] if boxes else list(box)
                starts = [sum(len(p) for p in parts[:i]) for i in range(len(parts))]
                body = struct.pack("<i4dii", kind, *box, len(parts), len(points)) + struct.pack(f"<{len(parts)}i", *starts) + b"".join(struct.pack("<2d", *p) for p in points)
            shp.write(struct.pack(">ii", count, len(body) // 2) + body)
            dbf.write(b" " + b"".join(str(v).encode()[:w].ljust(w) for v, (_, w) in zip(values, fields)))
        end = shp.tell()
        shp.seek(0)
        shp.write(struct.pack(">i20xi", FILE_CODE, end // 2) + struct.pack("<ii4d32x", VERSION, kind, *(boxes or [0.0] * 4)))
        dbf.seek(0)
        dbf.write(struct.pack("<B3xIHH20x", 3, count, size, width))
