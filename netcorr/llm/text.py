"""What the text operators share: Arrow batches in, bytes out, words by the six ASCII spaces.

``bytes.split()`` splits on exactly 0x20 and 0x09-0x0D and ``bytes.lower()`` lowers exactly A-Z, which
is the definition of a word used throughout this subpackage.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column
from pyspark.sql import functions as F


def held_out(doc_id: Column | str, modulus: int, remainder: int) -> Column:
    """True for rows whose crc32 of the id as text leaves ``remainder``; a null id is held out."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.coalesce(F.crc32(c.cast("string")) % modulus == remainder, F.lit(True))


def texts(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """UTF-8 bytes of a string column; null is empty."""
    col = batch.column(batch.schema.get_field_index(name))
    return [x or b"" for x in col.cast(pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary()).to_pylist()]


def pieces(batches: Iterator[pa.RecordBatch], name: str = "text", most_bytes: int = 8 << 20, most_rows: int = 4096):
    """Slices of the batches with at most so many rows, and not many more bytes of text, each."""
    for batch in batches:
        col = batch.column(batch.schema.get_field_index(name))
        sizes = pa.compute.fill_null(pa.compute.binary_length(col), 0).to_pylist()
        lo = held = 0
        for i, n in enumerate(sizes):
            if i > lo and (held + n > most_bytes or i - lo >= most_rows):
                yield batch.slice(lo, i - lo)
                lo, held = i, 0
            held += n
        if lo < batch.num_rows:
            yield batch.slice(lo)
