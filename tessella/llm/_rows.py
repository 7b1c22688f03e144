"""Columns made by Python tasks beside those that rows have."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from tessella.llm._words import pieces


def with_columns(rows: DataFrame, column: str, added: list[StructField], piece: int, make: Callable[[pa.Array], list[pa.Array]]) -> DataFrame:
    """``rows`` with the columns ``added`` that ``make`` makes of pieces (of about ``piece`` bytes) of ``column``; other columns
    of these names, in any case, give way."""
    new = {f.name.lower() for f in added}
    kept = [f for f in rows.schema.fields if f.name.lower() not in new or f.name == column]
    if clash := [f.name for f in kept if f.name.lower() in new]:
        raise ValueError(f"the column {clash} has a result's name")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in pieces(batches, column, piece):
            yield pa.RecordBatch.from_arrays([*b.columns, *make(b.column(column))], [f.name for f in (*kept, *added)])

    names = [F.col(f"`{f.name.replace('`', '``')}`") for f in kept]
    return rows.select(*names).mapInArrow(run, StructType([*kept, *added]))
