"""Helpers shared by the corpus operators: table reading, durable lineage cuts, bounded caches, sized broadcasts."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from graphdigest.plans.lineage import BROADCAST_NARROW_ROWS, BROADCAST_ROWS, durable, shared_folder, sized  # noqa: F401

#: Texts turned into Python objects at one time, by rows and by UTF-8 bytes.
SLICE_ROWS, SLICE_BYTES = 256, 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def slices(batches: Iterator[pa.RecordBatch], text: str) -> Iterator[tuple[pa.RecordBatch, list[str | None]]]:
    """Parts of each batch with their texts as strings, small enough that a batch of long texts stays bounded."""
    for batch in batches:
        at = batch.schema.get_field_index(text)
        while batch.num_rows:
            n = min(SLICE_ROWS, batch.num_rows)
            while n > 1 and batch.column(at).slice(0, n).nbytes > SLICE_BYTES:
                n //= 2
            yield batch.slice(0, n), batch.column(at).slice(0, n).to_pylist()
            batch = batch.slice(n)


class Memo(dict):
    """A dict that fills itself from ``make`` and starts again when ``most`` keys are held."""

    def __init__(self, make: Callable, most: int = 200_000):
        super().__init__()
        self.make, self.most = make, most

    def __missing__(self, key):
        if len(self) >= self.most:
            self.clear()
        value = self[key] = self.make(key)
        return value


def fresh_name(df: DataFrame, wish: str) -> str:
    """A column name that ``df`` doesn't have, so that callers' extra columns never clash."""
    taken = {c.lower() for c in df.columns}
    while wish.lower() in taken:
        wish = f"_{wish}"
    return wish
