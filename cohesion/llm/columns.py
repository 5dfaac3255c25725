"""Arrow map steps that add columns to a frame and keep the others."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import StructField, StructType


#: Rows of an Arrow batch at most, so that a Python worker holds a few MB of text at a time.
BATCH_ROWS = 1000


def arrow_map(df: DataFrame, step: Callable, schema: StructType | str) -> DataFrame:
    """``mapInArrow`` with batches of at most BATCH_ROWS rows, a session setting that may change at run time."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(name)) <= BATCH_ROWS:
        conf.set(name, str(BATCH_ROWS))
    return df.mapInArrow(step, schema)


def unused_name(df: DataFrame, name: str) -> str:
    """A column name that df does not have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def kept_names(df: DataFrame, added: list[str]) -> list[str]:
    """Columns that stay beside the added ones; one of the same name (any case) is replaced."""
    taken = {name.lower() for name in added}
    return [name for name in df.columns if name.lower() not in taken]


def add_columns(df: DataFrame, added: StructType, make: Callable[[], Callable[[pa.RecordBatch], list[pa.Array]]]) -> DataFrame:
    """Append the columns that ``make()(batch)`` returns for each Arrow batch; narrow, no shuffle.

    ``make`` runs once in each task, so models and tables are built there once.
    """
    names = kept_names(df, added.names)
    fields = [StructField(f.name, f.dataType, True) for f in df.select(*[f"`{n}`" for n in names]).schema.fields]
    schema = StructType(fields + list(added.fields))
    old = list(df.columns)
    picked = [old.index(name) for name in names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            if not batch.num_rows:
                continue
            arrays = [batch.column(i) for i in picked] + step(batch)
            yield pa.RecordBatch.from_arrays(arrays, names=names + added.names)

    return arrow_map(df, run, schema)
