"""Helpers that the corpus operators share.

Conventions: a word is a run of ``[^\\x20\\x09-\\x0D]``; a null text counts as empty; operators
select the columns they need first, so extra columns with any name are ignored.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from flowdiag import storage
from flowdiag.ship import ship
from flowdiag.sources.tables import spread

#: The six ASCII white-space characters that end a word.
WHITE = "[\\x20\\x09-\\x0D]"
BLANKS = " \t\n\x0b\x0c\r"
WORD = "[^\\x20\\x09-\\x0D]+"

#: The C library's call for that; None where the platform has none.
_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)

DOC_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the folder; the documents in at least as many pieces as there are cores."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return spread(df, "doc_id") if name == "documents" else df


def texts(docs: DataFrame) -> DataFrame:
    """``(doc_id, text)`` with null texts made empty; the package reaches the executors with it."""
    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))


def fold(col: str, n: int) -> Column:
    """crc32 of the id's decimal text, modulo n."""
    return F.pmod(F.crc32(F.col(col).cast("string").cast("binary")), F.lit(n))


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with value evaluated once a row, however often body mentions it.

    A lambda over a one-element array is the only binding that Catalyst never inlines.
    """
    return F.element_at(F.transform(F.array(value), body), 1)


def words(text: Column) -> Column:
    """The words as an array; an empty array if there are none."""
    spaced = F.btrim(text, F.lit(BLANKS))
    return F.when(spaced == "", F.expr("array()").cast("array<string>")).otherwise(F.split(spaced, f"{WHITE}+"))


#: df written to the shared folder and read back: lineage ends here, any executor may be lost.
stored = storage.keep


def tidy() -> None:
    """Give idle memory of Arrow and of the allocator back; workers live on between tasks and stages."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def class_sample(df: DataFrame, key: str, label: str, per_class: int) -> DataFrame:
    """About ``per_class`` rows of each label, chosen by a hash of the key: a bounded, repeatable sample.

    One aggregation counts the labels; a row stays if its hash lies below its label's share, so no
    label's rows meet in one task.  Null labels are left out.
    """
    df = df.where(F.col(label).isNotNull())
    shares = df.groupBy(label).agg(F.count(F.lit(1)).alias("_n"))
    span = 1 << 20
    rank = F.pmod(F.xxhash64(F.col(key), F.lit(20)), F.lit(span))
    return df.join(F.broadcast(shares), label).where(rank < F.ceil(F.lit(float(span)) * per_class / F.col("_n"))).drop("_n")


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that one holds about ``limit`` bytes of text: a Python worker's memory
    depends on this and the longest single text, not on the number of rows."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        block = np.cumsum(size) // limit
        cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:]):
            if b > a:
                yield batch.slice(a, b - a)


def coded_words(column: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Distinct words, the word number at each position, and each text's first position (n + 1 entries).

    Splitting and dictionary coding run in Arrow's kernels, so Python handles distinct words only.
    """
    column = pc.fill_null(column, "")
    lists = pc.ascii_split_whitespace(column)
    flat, offsets = lists.flatten(), np.asarray(lists.offsets)
    offsets = offsets - offsets[0]
    coded = flat.dictionary_encode()
    names = coded.dictionary.to_pylist()
    codes = coded.indices.to_numpy(zero_copy_only=False)
    if "" in names:  # white space at an end of a text leaves an empty piece
        real = codes != names.index("")
        offsets = np.concatenate([[0], np.cumsum(real)])[offsets]
        codes = codes[real]
    return names, codes, offsets


def segment_sums(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sums of rows ``offsets[i]:offsets[i+1]``; zero where there are none."""
    total = np.concatenate([np.zeros((1, *values.shape[1:])), np.cumsum(values, axis=0, dtype=np.float64)])
    return total[offsets[1:]] - total[offsets[:-1]]
