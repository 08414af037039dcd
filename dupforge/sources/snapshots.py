"""Snapshot files and other formats in and out."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def read_snapshots(spark: SparkSession, paths: list[str], columns: list[str], encoding_by_path: Mapping[str, str] | None = None) -> DataFrame:
    """Tab-separated snapshot files of several encodings as strings; blanks are kept, an empty field is null.

    One reader per encoding. UTF-16 files are read whole, one task each, and should be transcoded once.
    """
    schema, by_encoding = T.StructType([T.StructField(c, T.StringType()) for c in columns]), {}
    for p in paths:
        by_encoding.setdefault((encoding_by_path or {}).get(p, "UTF-8"), []).append(p)
    out = None
    for encoding, group in sorted(by_encoding.items()):
        reader = spark.read.schema(schema).option("sep", "\t").option("header", "true").option("encoding", encoding).option("quote", "").option("ignoreLeadingWhiteSpace", "false").option("ignoreTrailingWhiteSpace", "false")
        if encoding.upper().startswith("UTF-16"):
            reader = reader.option("multiLine", "true")
        part = reader.csv(group)
        out = part if out is None else out.unionByName(part)
    return out


def write_snapshot(df: DataFrame, path: str, encoding: str = "UTF-8") -> None:
    df.select(*(F.col(c).cast("string") for c in df.columns)).write.mode("overwrite").option("sep", "\t").option("header", "true").option("encoding", encoding).option("quote", "").option("emptyValue", "").option("ignoreLeadingWhiteSpace", "false").option("ignoreTrailingWhiteSpace", "false").csv(path)


def conform(df: DataFrame, columns: list[str]) -> tuple[DataFrame, list[str]]:
    """(df with exactly ``columns``, missing ones null; names of unknown columns): schemas vary between snapshots."""
    unknown = [c for c in df.columns if c not in columns]
    return df.select(*(F.col(c) if c in df.columns else F.lit(None).cast("string").alias(c) for c in columns)), unknown


def read_documents(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    return spark.read.schema(schema).json(path)


def write_documents(docs: DataFrame, path: str) -> None:
    docs.write.mode("overwrite").json(path)


def write_pair_list(pairs: DataFrame, path: str) -> None:
    """A gold standard as CSV of record pairs."""
    pairs.write.mode("overwrite").option("header", "true").csv(path)
