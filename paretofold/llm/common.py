"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

#: Bytes of text that one in-memory slice of an Arrow batch may hold.
SLICE_BYTES = 4 << 20
#: A-Z to a-z; 0-9, a-z and every byte of a longer code point stay; all else parts words.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
_FOLDED = np.frombuffer(FOLD, dtype=np.uint8)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def materialise(df: DataFrame) -> DataFrame:
    """Cut the lineage in the shared checkpoint folder.

    The folder comes from ``spark.checkpoint.dir``; one of our own is set only
    where the session has none (tests on one machine).  Checkpoints survive the
    loss of executors and fix the partitioning of what later reads see.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(spark))
    return df.checkpoint(eager=True)


def shared_folder(spark: SparkSession) -> str:
    """A folder that driver and executors share: ``spark.checkpoint.dir`` or the checkpoint folder already set.

    Only where all run on one machine a temporary folder will do.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if folder:
        return folder
    if not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return tempfile.mkdtemp(prefix="checkpoints-")


def tidy() -> None:
    """Give freed memory back to the system; Python workers live on from task to task and share a machine with the JVM."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not on every libc
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def tidied(work: Callable) -> Callable:
    """A task's generator that tidies up when the task ends."""

    @wraps(work)
    def run(*args) -> Iterator[pa.RecordBatch]:
        try:
            yield from work(*args)
        finally:
            tidy()

    return run


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that the texts of a slice stay under ``most`` bytes.

    A single longer text is a slice of its own; no row is lost or cut.
    """
    for batch in batches:
        column = batch.column(batch.schema.get_field_index(text))
        if column.nbytes <= most:
            if batch.num_rows:
                yield batch
            continue
        start = size = 0
        lengths = pc.binary_length(column).fill_null(0).to_numpy(zero_copy_only=False)
        for i, n in enumerate(lengths):
            if size and size + n > most:
                yield batch.slice(start, i - start)
                start, size = i, 0
            size += int(n)
        if start < batch.num_rows:
            yield batch.slice(start)


def released(work: Callable, cogrouped: bool = False) -> Callable:
    """The same for a function of whole groups, or pairs of groups; Spark tells them by their arguments."""

    def of_group(group: pa.Table) -> pa.Table:
        try:
            return work(group)
        finally:
            tidy()

    def of_pair(left: pa.Table, right: pa.Table) -> pa.Table:
        try:
            return work(left, right)
        finally:
            tidy()

    return of_pair if cogrouped else of_group


def folded_words(column: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(distinct words, which of them stands at each place, bounds of each text) of a string column; null counts as empty.

    Words are lower-cased (A-Z) runs of letters, digits and anything beyond
    ASCII.  Folding works on the column's bytes, and no word is an object twice.
    """
    column = column.fill_null("").cast(pa.large_string())
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    folded = pa.LargeStringArray.from_buffers(len(column), pa.py_buffer((at - at[0]).tobytes()), pa.py_buffer(_FOLDED[raw].tobytes()))
    split = pc.ascii_split_whitespace(folded)
    coded = split.flatten().dictionary_encode()
    words, which, offsets = coded.dictionary.to_pylist(), coded.indices.to_numpy(), split.offsets.to_numpy()
    real = np.fromiter(map(bool, words), dtype=bool, count=len(words))[which]  # splitting leaves empty ends
    bounds = np.concatenate(([0], np.cumsum(real)))[offsets - offsets[0]]
    return words, which[real], bounds


def texts_of(batch: pa.RecordBatch, text: str = "text") -> list[str]:
    """Whole texts; null counts as empty."""
    return [t or "" for t in batch.column(batch.schema.get_field_index(text)).to_pylist()]


def bytes_of(batch: pa.RecordBatch, text: str = "text") -> list[bytes]:
    """UTF-8 of whole texts; null counts as empty."""
    return [t or b"" for t in batch.column(batch.schema.get_field_index(text)).cast(pa.binary()).to_pylist()]


def held_out(doc_id, modulus: int, remainder: int):
    """The fold of a document: crc32 of its id written as text."""
    from pyspark.sql import functions as F

    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus == remainder, F.lit(False))
