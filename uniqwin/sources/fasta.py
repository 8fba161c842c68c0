"""Reader of header-and-lines sequence files as a Python data source: spark.read.format("fasta").load(path)."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_fasta(spark: SparkSession, path: str) -> DataFrame:
    """(seq_id, header, text): records that begin with ">"; line breaks inside of a record go. Any path that Spark reads."""
    records = spark.read.option("lineSep", ">").text(path).filter("trim(value) <> ''")
    header = F.regexp_extract("value", r"^([^\r\n]*)", 1)
    body = F.regexp_replace(F.regexp_replace("value", r"^[^\r\n]*", ""), r"\s+", "")
    return records.select(F.xxhash64("value").alias("seq_id"), F.trim(header).alias("header"), body.alias("text"))


def register(spark: SparkSession) -> None:
    """Register the format "fasta" for files on a file system that all workers see."""
    from pyspark.sql.datasource import DataSource, DataSourceReader

    class Reader(DataSourceReader):
        def __init__(self, path: str):
            self.path = path

        def read(self, partition) -> Iterator[tuple]:
            header, parts, k = None, [], 0
            with open(self.path, encoding="utf-8") as f:
                for line in f:
                    if line.startswith(">"):
                        if header is not None:
                            yield k, header, "".join(parts)
                            k += 1
                        header, parts = line[1:].strip(), []
                    else:
                        parts.append(line.strip())
            if header is not None:
                yield k, header, "".join(parts)

    class Fasta(DataSource):
        @classmethod
        def name(cls) -> str:
            return "fasta"

        def schema(self) -> str:
            return "seq_id bigint, header string, text string"

        def reader(self, schema) -> Reader:
            return Reader(self.options["path"])

    spark.dataSource.register(Fasta)
