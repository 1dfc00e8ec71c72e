"""Whole texts in Python a little at a time, whatever the session's batches are.

Arrow hands a batch over as it is; only a slice of it becomes Python objects, and what is made of the
slice goes back before the next. So memory follows from the slice and not from a setting.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

#: Rows and bytes of a slice; a row of more bytes is a slice by itself.
ROWS, BYTES = 1000, 4 << 20
_WHOLE = {pa.int64(): pd.Int64Dtype(), pa.int32(): pd.Int32Dtype()}


def cuts(batch: pa.RecordBatch, rows: int = ROWS, most: int = BYTES) -> Iterator[tuple[int, int]]:
    """First row and number of rows of each slice."""
    lengths = [pa.compute.fill_null(pa.compute.binary_length(c), 0) for c in batch.columns if pa.types.is_string(c.type) or pa.types.is_binary(c.type)]
    wide = [[0, *pa.compute.cumulative_sum(x.cast(pa.int64())).to_pylist()] for x in lengths]
    lo = 0
    while lo < len(batch):
        hi = min(lo + rows, len(batch))
        while hi - lo > 1 and sum(w[hi] - w[lo] for w in wide) > most:
            hi = lo + (hi - lo) // 2
        yield lo, hi - lo
        lo = hi


def frames(batches: Iterator[pa.RecordBatch]) -> Iterator[pd.DataFrame]:
    for b in batches:
        for lo, n in cuts(b):
            part = b.slice(lo, n)
            # Whole numbers with nulls stay whole.
            yield part.to_pandas(types_mapper=_WHOLE.get if any(c.null_count for c in part.columns if pa.types.is_integer(c.type)) else None)


def mapped(df: DataFrame, run: Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]], schema: str) -> DataFrame:
    """Like mapInPandas, with slices for batches."""
    kind = to_arrow_schema(StructType.fromDDL(schema))

    def arrow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for out in run(frames(batches)):
            yield pa.RecordBatch.from_pandas(out[kind.names], schema=kind, preserve_index=False)

    return df.mapInArrow(arrow, schema)
