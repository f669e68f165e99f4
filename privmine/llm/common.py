"""Arrow plumbing that the Python-backed operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: ASCII capitals to small letters; everything else stays (str.lower would also fold other scripts).
LOWER_ASCII = {i: i + 32 for i in range(65, 91)}

#: Rows that are turned into Python objects at a time, so that batches of long texts stay bounded.
SLICE = 256

#: What workers remember of words; emptied at the end of every task.
CACHES: list[dict] = []


def slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, SLICE):
            yield batch.slice(at, SLICE)


def tidy(run: Callable) -> Callable:
    """``run`` for mapInArrow, after which the worker gives memory back: it lives on for other stages."""

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            import ctypes

            for cache in CACHES:
                cache.clear()
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):  # another C library
                pass

    return whole


def map_columns(df: DataFrame, columns: list[str], schema: str, fn: Callable[..., dict[str, list]]) -> DataFrame:
    """``fn`` gets a list for each of ``columns`` and returns lists for the columns of ``schema``."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            out = fn(*(part.column(i).to_pylist() for i in range(len(columns))))
            yield pa.RecordBatch.from_arrays([pa.array(out[f.name], f.type) for f in arrow], schema=arrow)

    return df.select(*columns).mapInArrow(tidy(run), schema)


def text_or_empty(name: str = "text"):
    return F.coalesce(F.col(name), F.lit(""))
