"""Helpers that several operators share."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, SparkSession, functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(c: Column) -> Column:
    """A-Z to a-z, nothing else."""
    return F.translate(c, UPPER, LOWER)


def n_words(c: Column) -> Column:
    """Runs of anything but ASCII white space; 0 for null."""
    spaced = F.translate(c, "\t\n\x0b\x0c\r", " " * 5)
    return F.coalesce(F.size(F.array_remove(F.split(spaced, " "), "")), F.lit(0)).cast("long")


def held_out(c: Column, folds: int = 5) -> Column:
    """True where crc32 of the id as text leaves remainder 0."""
    return F.coalesce(F.pmod(F.crc32(c.cast("string")), F.lit(folds)) == 0, F.lit(False))


def held_out_id(doc_id: int | None, folds: int = 5) -> bool:
    """The same as :func:`held_out` on the driver."""
    return doc_id is not None and zlib.crc32(str(doc_id).encode()) % folds == 0


def text_slices(texts: pa.Array, most: int = 2 << 20) -> Iterator[tuple[int, list[bytes]]]:
    """(first row, the rows' UTF-8) for runs of rows of about ``most`` bytes together.

    A batch is cut so that the arrays made from it stay small; one text is never cut.
    """
    rows, size, first = [], 0, 0
    for i, x in enumerate(texts.cast(pa.large_binary())):
        b = x.as_py() or b""
        if rows and size + len(b) > most:
            yield first, rows
            rows, size, first = [], 0, i
        rows.append(b)
        size += len(b)
    if rows:
        yield first, rows


#: Bytes of an Arrow batch, and the setting of the session for it.
BATCH_BYTES, BATCH_SETTING = 4 << 20, "spark.sql.execution.arrow.maxBytesPerBatch"


def small_batches(spark: SparkSession) -> None:
    """Lowers the session's limit of bytes in an Arrow batch to BATCH_BYTES.

    Otherwise a batch of long texts takes up to 64 MB several times over: in the executor's buffers, which it
    keeps, and in its Python workers.
    """
    now = spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch()
    if not 0 < now <= BATCH_BYTES:
        spark.conf.set(BATCH_SETTING, str(BATCH_BYTES))


def run_starts(sorted_keys: np.ndarray) -> np.ndarray:
    """Where a new value starts in a sorted array."""
    return np.flatnonzero(np.r_[True, sorted_keys[1:] != sorted_keys[:-1]]) if len(sorted_keys) else np.empty(0, np.int64)
