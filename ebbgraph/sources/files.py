"""Edge files: text, CSV, JSON, raw binary with a description file, bucketed tables; and sinks."""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.store import get_text, put_text

EDGE_SCHEMA = "src bigint, dst bigint"


def read_edge_text(spark: SparkSession, path: str) -> DataFrame:
    """Two numbers a line, set apart by blanks or tabs; lines with ``#`` first, and lines that do not parse, are skipped."""
    parts = F.split(F.trim("value"), r"[\s,]+")
    lines = spark.read.text(path).where(~F.col("value").startswith("#"))
    got = lines.select(parts.alias("parts")).select(F.expr("try_cast(get(parts, 0) as bigint)").alias("src"), F.expr("try_cast(get(parts, 1) as bigint)").alias("dst"))
    return got.where("src is not null and dst is not null")


def read_edges_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    return spark.read.schema(EDGE_SCHEMA).option("header", header).option("mode", "DROPMALFORMED").csv(path)


def read_edges_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(EDGE_SCHEMA).option("mode", "DROPMALFORMED").json(path)


def write_edge_binary(edges: DataFrame, path: str, id_bytes: int = 4, records_per_file: int = 4_000_000) -> None:
    """Pairs of little-endian ids in files, and ``graph.json`` with the counts.

    Spark's text sink lays the bytes down, so file systems, retries and commits
    are Spark's. Each packed batch has its length in eight bytes before it and a
    line end behind it.
    """
    kind = {4: "<u4", 8: "<i8"}[id_bytes]

    def pack(parts):
        for part in parts:
            pairs = np.stack([part.column(0).to_numpy(), part.column(1).to_numpy()], axis=1).astype(kind)
            yield pa.RecordBatch.from_arrays([pa.array([pairs.tobytes()], pa.binary())], names=["value"])

    packed = edges.select("src", "dst").mapInArrow(pack, "value binary")
    framed = packed.select(F.concat(F.unhex(F.lpad(F.hex(F.octet_length("value")), 16, "0")), F.col("value")).cast("string").alias("value"))
    framed.write.mode("overwrite").option("lineSep", "\n").option("maxRecordsPerFile", max(1, records_per_file // 10_000)).text(path)
    n = edges.agg(F.count("*"), F.max(F.greatest("src", "dst"))).first()
    put_text(edges.sparkSession, f"{path}/graph.json", json.dumps({"edges": n[0], "largest_id": n[1], "id_bytes": id_bytes}))


def read_edge_binary(spark: SparkSession, path: str) -> DataFrame:
    """The edges of ``write_edge_binary``; the width of ids comes from the description file."""
    told = json.loads(get_text(spark, f"{path}/graph.json"))
    kind = {4: "<u4", 8: "<i8"}[told["id_bytes"]]

    def unpack(parts):
        for part in parts:
            for k in range(part.num_rows):
                data, at = part.column(0)[k].as_py(), 0
                while at < len(data):
                    size = int.from_bytes(data[at : at + 8], "big")
                    pairs = np.frombuffer(data, kind, size // np.dtype(kind).itemsize, at + 8).reshape(-1, 2).astype(np.int64)
                    at += 8 + size + 1
                    yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["src", "dst"])

    return spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("content").mapInArrow(unpack, EDGE_SCHEMA)


def save_bucketed(edges: DataFrame, name: str, buckets: int, path: str | None = None, key: str = "src") -> DataFrame:
    """A table bucketed and sorted by ``key``: joins on it need no exchange; with ``path`` its files lie there."""
    out = edges.write.mode("overwrite").format("parquet")
    if path:
        out = out.option("path", path)
    out.bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return edges.sparkSession.table(name)


def write_levels(vertices: DataFrame, path: str) -> None:
    """Parquet, a folder per level."""
    vertices.write.mode("overwrite").partitionBy("level").parquet(path)


def write_ledger(ledger: DataFrame, path: str) -> None:
    ledger.write.mode("overwrite").json(path)
