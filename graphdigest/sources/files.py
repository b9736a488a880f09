"""Reading and writing tables and triples."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

TRIPLE = r'^<([^>]*)>\s+<([^>]*)>\s+<([^>]*)>\s*\.\s*$'
#: fixed values: characters of names that are written with a percent sign and their code, as in URLs; and an absent name
ESCAPED, ABSENT = "%<>\n\r", "%00"


def _escaped(name: str):
    out = F.col(name)
    for c in ESCAPED:
        out = F.replace(out, F.lit(c), F.lit(f"%{ord(c):02X}"))
    return F.coalesce(out, F.lit(ABSENT))


def _plain(text):
    out = text
    for c in reversed(ESCAPED):
        out = F.replace(out, F.lit(f"%{ord(c):02X}"), F.lit(c))
    return F.when(text != ABSENT, out)


def write(df: DataFrame, fmt: str, path: str) -> None:
    """parquet, csv, json, orc, or triples: lines of three bracketed names, from columns s, p, o."""
    if fmt == "triples":
        df.select(F.concat(F.lit("<"), _escaped("s"), F.lit("> <"), _escaped("p"), F.lit("> <"), _escaped("o"), F.lit("> ."))).write.text(path)
    elif fmt == "csv":
        df.write.csv(path, header=True)
    else:
        df.write.format(fmt).save(path)


def read(spark: SparkSession, fmt: str, path: str, schema=None) -> DataFrame:
    """The same formats; a schema is asked for where files have none. Lines that are no triple are left out."""
    if fmt == "triples":
        lines = spark.read.text(path).where(F.col("value").rlike(TRIPLE))
        return lines.select(*[_plain(F.regexp_extract("value", TRIPLE, i)).alias(c) for i, c in enumerate("spo", 1)])
    reader = spark.read if schema is None else spark.read.schema(schema)
    return reader.csv(path, header=True) if fmt == "csv" else reader.format(fmt).load(path)


def round_trip(df: DataFrame, fmt: str, path: str) -> DataFrame:
    write(df, fmt, path)
    return read(df.sparkSession, fmt, path, df.schema).select(*df.columns)


class _Slice(InputPartition):
    def __init__(self, start: int, end: int):
        super().__init__((start, end))


class _GridReader(DataSourceReader):
    def __init__(self, n: int, parts: int):
        self.n, self.parts = n, parts

    def partitions(self):
        return [_Slice(self.n * i // self.parts, self.n * (i + 1) // self.parts) for i in range(self.parts)]

    def read(self, partition):
        start, end = partition.value
        for i in range(start, end):
            yield (i, "next", (i + 1) % self.n)


class RingSource(DataSource):
    """A generated edge table for trials: format("graphdigest_ring") with options n and parts gives a ring of n vertices."""

    @classmethod
    def name(cls):
        return "graphdigest_ring"

    def schema(self):
        return "src long, elabel string, dst long"

    def reader(self, schema):
        return _GridReader(int(self.options.get("n", 1000)), int(self.options.get("parts", 4)))
