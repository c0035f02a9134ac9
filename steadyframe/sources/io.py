"""Sources and sinks around the operators: whole-file scans, and steady output files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.layout import POS, SteadyTable


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str | Column) -> DataFrame:
    """A table's columns. Only asked-for columns are read; no predicate is pushed by this call."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_any(spark: SparkSession, path: str, kind: str, schema: str | None = None, **options) -> DataFrame:
    """csv, json, orc, parquet or text; with a schema nothing is inferred."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def cents(c: str | Column) -> Column:
    """Money as exact integers."""
    return F.round(F.col(c) * 100 if isinstance(c, str) else c * 100).cast("long")


def write_steady(t: SteadyTable, path: str) -> None:
    """One file per block with equal row counts and no compression, dummies included: file sizes follow from the schema and sizes."""
    t.df.drop(POS).write.option("compression", "none").parquet(path)


def pack_text(column: str, width: int, overflow: str = "error") -> Column:
    """Text as a block of fixed width in bytes, its length in front; too long a text is an error or is cut at the width."""
    raw = F.col(column).cast("binary")
    size = F.octet_length(column)
    body = F.rpad(F.substring(raw, 1, width) if overflow == "truncate" else raw, width, F.lit(b"\x00"))
    block = F.concat(F.unhex(F.lpad(F.hex(F.least(size, F.lit(width)).cast("long")), 8, "0")), body)
    if overflow == "truncate":
        return block
    return F.when(size > width, F.raise_error(F.lit(f"{column} is wider than {width} bytes"))).otherwise(block)


def unpack_text(column: str) -> Column:
    size = F.conv(F.hex(F.substring(F.col(column), 1, 4)), 16, 10).cast("int")
    return F.substring(F.col(column), F.lit(5), size).cast("string")
