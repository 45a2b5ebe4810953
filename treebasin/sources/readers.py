"""Readers and writers of clouds and inventories; every text reader gets its schema."""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

POINT = T.StructType([T.StructField("area_id", T.IntegerType()), *[T.StructField(c, T.LongType()) for c in ("pid", "x", "y", "z")]])
TREE = T.StructType([T.StructField("area_id", T.IntegerType()), *[T.StructField(c, T.LongType()) for c in ("tree_id", "x", "y", "height")], T.StructField("dbh", T.DoubleType())])


def validate_cloud(pts: DataFrame) -> DataFrame:
    """The cloud with the columns and types the methods ask for; rows without a position leave."""
    missing = {f.name for f in POINT} - set(pts.columns)
    if missing:
        raise ValueError(f"the cloud lacks {sorted(missing)}")
    cast = pts.withColumns({f.name: F.col(f.name).cast(f.dataType) for f in POINT})
    return cast.where("x is not null and y is not null and z is not null and pid is not null")


def read_xyz(spark: SparkSession, path: str, sep: str = ",") -> DataFrame:
    """Text clouds in metres; lines that cannot be read are kept aside in ``_bad``."""
    text = T.StructType([T.StructField("area_id", T.IntegerType()), T.StructField("pid", T.LongType()), *[T.StructField(c, T.DoubleType()) for c in "xyz"], T.StructField("_bad", T.StringType())])
    raw = spark.read.schema(text).option("sep", sep).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad").csv(path)
    return raw.select("area_id", "pid", *[F.floor(F.col(c) * 1000 + 0.5).cast("long").alias(c) for c in "xyz"], "_bad")


def read_inventory(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(TREE).json(path)


# Fixed layout of the public uncompressed laser format: header size, offset of the point data, record length, record count, scales and offsets.
_HEADER = 227
_RECORD = np.dtype([("x", "<i4"), ("y", "<i4"), ("z", "<i4"), ("intensity", "<u2"), ("flags", "u1"), ("cls", "u1"), ("angle", "i1"), ("user", "u1"), ("source", "<u2")])


def laser_header(head: bytes) -> tuple[int, int, int, tuple[float, ...], tuple[float, ...]]:
    """(data offset, record length, records, scales, offsets)."""
    if head[:4] != b"LASF":
        raise ValueError("not a laser point file")
    (offset,) = struct.unpack_from("<I", head, 96)
    kind, length, count = struct.unpack_from("<BHI", head, 104)
    if kind != 0:
        raise ValueError(f"point format {kind} is not read")
    return offset, length, count, struct.unpack_from("<3d", head, 131), struct.unpack_from("<3d", head, 155)


def laser_bytes(x: np.ndarray, y: np.ndarray, z: np.ndarray, cls: np.ndarray, scale: float = 0.001) -> bytes:
    """A small point file of millimetre coordinates, for tests and exchange."""
    head = bytearray(_HEADER)
    head[:4] = b"LASF"
    head[24:26] = bytes((1, 2))
    struct.pack_into("<HI", head, 94, _HEADER, _HEADER)
    struct.pack_into("<BHI", head, 104, 0, _RECORD.itemsize, len(x))
    struct.pack_into("<3d", head, 131, scale, scale, scale)
    rows = np.zeros(len(x), _RECORD)
    rows["x"], rows["y"], rows["z"], rows["cls"] = x, y, z, cls
    return bytes(head) + rows.tobytes()


def _to_mm(rows: np.ndarray, scales, offsets) -> list[np.ndarray]:
    return [np.floor((rows[c] * s + o) * 1000 + 0.5).astype(np.int64) for c, s, o in zip("xyz", scales, offsets, strict=True)]


#: Bits of a point's number within its file; the file's number lies above them.
FILE_BITS = 40
_LASER = "area_id int, pid long, x long, y long, z long, cls int"


def _laser_batch(raw: bytes, first: int, file: int, length: int, scales, offsets) -> pa.RecordBatch:
    rows = np.frombuffer(raw, np.uint8).reshape(-1, length)[:, : _RECORD.itemsize].copy().view(_RECORD).ravel()
    x, y, z = _to_mm(rows, scales, offsets)
    pid = np.arange(first, first + len(rows), dtype=np.int64) + (file << FILE_BITS)
    cols = [pa.array(np.full(len(rows), file, np.int32)), pa.array(pid), pa.array(x), pa.array(y), pa.array(z), pa.array(rows["cls"].astype(np.int32))]
    return pa.record_batch(cols, ["area_id", "pid", "x", "y", "z", "cls"])


class _Range(InputPartition):
    def __init__(self, first: int, count: int) -> None:
        self.first, self.count = first, count


class _LaserReader(DataSourceReader):
    def __init__(self, path: str, step: int, file: int) -> None:
        self.path, self.step, self.file = path, step, file

    def partitions(self):
        with open(self.path, "rb") as f:
            count = laser_header(f.read(_HEADER))[2]
        return [_Range(a, min(self.step, count - a)) for a in range(0, count, self.step)] or [_Range(0, 0)]

    def read(self, partition: _Range) -> Iterator[pa.RecordBatch]:
        with open(self.path, "rb") as f:
            offset, length, _, scales, offsets = laser_header(f.read(_HEADER))
            f.seek(offset + partition.first * length)
            raw = f.read(partition.count * length)
        yield _laser_batch(raw, partition.first, self.file, length, scales, offsets)


class LaserSource(DataSource):
    """``spark.read.format("laser").option("area", n).load(path)``: a file on a mount that all executors share, split by records.

    Point ids are unique over files whose ``area`` differs.
    """

    @classmethod
    def name(cls) -> str:
        return "laser"

    def schema(self) -> str:
        return _LASER

    def reader(self, schema) -> _LaserReader:
        return _LaserReader(self.options["path"].removeprefix("file:"), int(self.options.get("records", 1_000_000)), int(self.options.get("area", 0)))


def read_laser_store(spark: SparkSession, path: str) -> DataFrame:
    """The same files from any store that Spark reads, a file per task. Files are numbered by path; a file is an area, and its number is part of the point ids."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                raw = raw.as_py()
                offset, length, count, scales, offsets = laser_header(raw)
                yield _laser_batch(raw[offset : offset + count * length], 0, file, length, scales, offsets)

    files = spark.read.format("binaryFile").load(path)
    numbered = files.select(F.col("path").alias("at"), (F.row_number().over(W.orderBy("path")) - 1).alias("file"))  # a row a file
    return files.select("path", "content").join(F.broadcast(numbered), F.col("path") == F.col("at")).select("file", "content").mapInArrow(parse, _LASER)


def write_cloud(pts: DataFrame, path: str, tile: int = 100_000) -> None:
    """Parquet by area, rows along a space-filling key, so that rectangles skip row groups by their bounds."""
    from treebasin.functions.columns import cell, zkey

    keyed = pts.withColumn("_cx", cell("x", F.lit(tile // 100))).withColumn("_cy", cell("y", F.lit(tile // 100))).withColumn("_z", zkey("_cx", "_cy"))
    keyed.repartitionByRange("area_id", "_z").sortWithinPartitions("area_id", "_z").drop("_cx", "_cy", "_z").write.mode("overwrite").partitionBy("area_id").parquet(path)


def write_trees(trees: DataFrame, path: str) -> None:
    """One JSON feature per line, coordinates in metres."""
    point = F.struct(F.lit("Point").alias("type"), F.array(F.col("x") / 1000, F.col("y") / 1000).alias("coordinates"))
    rest = F.struct(*[c for c in trees.columns if c not in ("x", "y")])
    trees.select(F.to_json(F.struct(F.lit("Feature").alias("type"), point.alias("geometry"), rest.alias("properties"))).alias("value")).write.mode("overwrite").text(path)


def write_bucketed(pts: DataFrame, name: str, buckets: int = 8) -> None:
    """A table in buckets of point ids: later joins on pid need no exchange."""
    pts.write.mode("overwrite").bucketBy(buckets, "pid").sortBy("pid").saveAsTable(name)
