"""Writers and readers around a search, and a Python data source for postings."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def scratch(spark: SparkSession) -> str:
    """A fresh folder: below spark.checkpoint.dir where it is set (shared by all
    executors), else a local one, for local runs."""
    import uuid

    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return f"{base.rstrip('/')}/kwtrees-{uuid.uuid4().hex}"
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return tempfile.mkdtemp(prefix="kwtrees-") + "/t"


def roundtrip(df: DataFrame, kind: str) -> DataFrame:
    """df written in a format and read back under its schema."""
    path = scratch(df.sparkSession)
    writer = df.write.format(kind)
    reader = df.sparkSession.read.format(kind).schema(df.schema)
    if kind == "csv":
        writer, reader = writer.option("header", True).option("escape", '"'), reader.option("header", True).option("escape", '"')
    writer.save(path)
    return reader.load(path)


def register_terms_source(spark: SparkSession) -> None:
    """``spark.read.format("kwtrees_terms").option("text", ...)``: the tokens of a
    literal text as rows, for trying out queries."""
    from pyspark.sql.datasource import DataSource, DataSourceReader

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.text = options.get("text", "")

        def read(self, partition):
            import re

            for i, w in enumerate(re.findall(r"[^\W_]+", self.text.lower())):
                yield (i, w)

    class Terms(DataSource):
        @classmethod
        def name(cls):
            return "kwtrees_terms"

        def schema(self):
            return "position int, term string"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Terms)
