"""Small helpers for kernels that work on Arrow record batches."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa

#: Rows are handed back once so many bytes have gathered: a bound on a worker's memory that does
#: not depend on the length of a batch.
CHUNK_BYTES = 4 << 20


class RowBuffer:
    """Gathers rows and turns them into record batches of about ``CHUNK_BYTES``."""

    def __init__(self, schema: pa.Schema):
        self.schema = schema
        self.columns: list[list] = [[] for _ in schema]
        self.bytes = 0

    def add(self, row: tuple, weight: int = 64) -> None:
        for column, value in zip(self.columns, row, strict=True):
            column.append(value)
        self.bytes += weight

    @property
    def full(self) -> bool:
        return self.bytes >= CHUNK_BYTES

    def take(self) -> pa.RecordBatch:
        arrays = [pa.array(c, type=f.type) for c, f in zip(self.columns, self.schema, strict=True)]
        self.columns = [[] for _ in self.schema]
        self.bytes = 0
        return pa.RecordBatch.from_arrays(arrays, schema=self.schema)


def pieces(batch: pa.RecordBatch, column: str, limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows whose ``column`` holds about ``limit`` bytes at most, one row at least."""
    values = batch.column(batch.schema.get_field_index(column))
    if values.nbytes <= limit or batch.num_rows <= 1:
        yield batch
        return
    half = batch.num_rows // 2
    yield from pieces(batch.slice(0, half), column, limit)
    yield from pieces(batch.slice(half), column, limit)
