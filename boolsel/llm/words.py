"""Words between the six ASCII white-space characters, in Python and as a pattern for SQL."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa

#: A word in the regular expressions of Spark, DuckDB and Python alike.
WORD = r"[^\x20\x09-\x0D]+"
BLANK = " \t\n\x0b\x0c\r"


def byte_words(text: str, lower: bool = False) -> list[bytes]:
    """The words in UTF-8; bytes split and change case at ASCII characters alone."""
    raw = text.encode("utf-8", "surrogatepass")
    return (raw.lower() if lower else raw).split()


def slices(rows: pa.RecordBatch | pa.Array, size: int = 1_000_000) -> Iterator[pa.RecordBatch | pa.Array]:
    """Cut a batch or a column so that a piece holds about ``size`` bytes, however long its rows are."""
    n = max(1, len(rows) if isinstance(rows, pa.Array) else rows.num_rows)
    step = max(1, min(n, size * n // max(1, rows.nbytes)))
    for at in range(0, n, step):
        yield rows.slice(at, step)
