"""Streams and results in exchange formats; types come from the frame, never from the files."""

from __future__ import annotations

from pyspark.sql import DataFrame

#: What a format needs so that nulls, empty strings and line breaks come back as they were.
OPTIONS = {"csv": {"nullValue": "\\N", "escape": '"', "multiLine": "true"}, "json": {"ignoreNullFields": "false"}, "orc": {}, "parquet": {}}


def written(df: DataFrame, path: str, kind: str) -> None:
    df.write.format(kind).options(**OPTIONS[kind]).mode("overwrite").save(path)


def exchanged(df: DataFrame, path: str, kind: str) -> DataFrame:
    """df, written in a format and read back with its own schema."""
    written(df, path, kind)
    return df.sparkSession.read.schema(df.schema).format(kind).options(**OPTIONS[kind]).load(path)
