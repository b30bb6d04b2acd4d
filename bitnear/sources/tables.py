"""Reading tables and keeping code tables and indexes."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitnear.functions.codes import gray_rank, unsigned_key
from bitnear.operators.index import CodeIndex

FORMATS = ("parquet", "orc", "json", "csv")


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    """A table of a directory; columns are pruned in the scan.  CSV and JSON need their schema given."""
    if fmt not in FORMATS:
        raise ValueError(f"format is one of {FORMATS}")
    if fmt in ("csv", "json") and schema is None:
        raise ValueError("text formats are read by a declared schema")
    reader = spark.read.format(fmt)
    if schema:
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", "true")
    df = reader.load(f"{sf_dir}/{name}.{fmt}")
    return df.select(*columns) if columns else df


def write_codes(codes: DataFrame, path: str, parts: int) -> None:
    """Codes as Parquet in ranges of the Gray order, sorted inside: row groups are skipped by ``gray_key``."""
    keyed = codes.withColumn("gray_key", unsigned_key(gray_rank("code")))
    keyed.repartitionByRange(parts, "gray_key").sortWithinPartitions("gray_key").write.parquet(path)


def write_index(index: CodeIndex, path: str, version: int) -> str:
    """Writes one immutable version; its description is written last, so a half-written version is never found."""
    at = f"{path}/v{version}-{uuid.uuid4().hex}"
    for name in ("nodes", "edges", "roots", "codes", *(["leaves"] if index.leafy else []), *(["walks"] if index.walks is not None else [])):
        getattr(index, name).write.parquet(f"{at}/{name}")
    meta = {"kind": index.kind, "bits": index.bits, "depth": index.depth, "leafy": index.leafy, "walks": index.walks is not None, "version": version}
    index.nodes.sparkSession.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.parquet(f"{at}/meta")
    return at


def read_index(spark: SparkSession, at: str) -> CodeIndex:
    meta = json.loads(spark.read.schema("meta string").parquet(f"{at}/meta").first()["meta"])

    def part(name: str, schema: str) -> DataFrame:
        return spark.read.schema(schema).parquet(f"{at}/{name}")

    return CodeIndex(
        meta["kind"], meta["bits"], meta["depth"],
        part("nodes", "node_id long, level int, mask long, value long, freq long"),
        part("edges", "parent_id long, child_id long, mask long, value long"),
        part("roots", "node_id long, mask long, value long"),
        part("codes", "code long"),
        part("leaves", "code long, id long") if meta["leafy"] else None,
        walks=part("walks", "code long, level int, node_id long, parent_id long") if meta.get("walks") else None,
    )


def count_nulls(codes: DataFrame) -> DataFrame:
    """``rows, null_codes`` of an encoded table."""
    return codes.agg(F.count(F.lit(1)).alias("rows"), F.count_if(F.col("code").isNull()).alias("null_codes"))
