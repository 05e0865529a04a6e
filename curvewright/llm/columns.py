"""Arrow helpers shared by the operators of this subpackage."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def narrowed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Just the key and the text, as ``doc_id`` and ``text``; other columns, whatever their names, go."""
    return docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"))


def utf8(column: pa.Array) -> list[bytes]:
    """The column's values as bytes; null is empty."""
    return [b"" if v is None else v for v in column.cast(pa.binary()).to_pylist()]


def parts(batches, rows: int = 1024):
    """The batches cut into smaller ones, so that what a task holds as Python objects stays small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def fold(key, modulus: int):
    """The cross-validation fold of a row: crc32 of its key column as text."""
    return F.crc32(key.cast("string")) % modulus
