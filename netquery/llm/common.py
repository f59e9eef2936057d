"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netquery.sources.shared import settled, shared_dir

__all__ = ["ascii_lower", "lean", "partitions", "release", "remainder_is", "row_key", "row_mark", "scratch_path", "settled", "shared_dir", "table", "utf8"]

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()
#: the white space of the contracts: \x20 and \x09-\x0D; bytes.split() and bytes.strip() use the same set
BLANKS = " \t\n\x0b\f\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lean(work: Callable) -> Callable:
    """work over batches, after which the worker hands the memory it no longer uses back; workers live on between tasks."""

    def run(batches: Iterator) -> Iterator:
        yield from work(batches)
        gc.collect()
        with contextlib.suppress(OSError, AttributeError):  # only where the C library can
            ctypes.CDLL(None).malloc_trim(0)

    return run


def release(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of plans that nothing refers to any more; else they stay until the driver's
    memory happens to be collected."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def scratch_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


def ascii_lower(text: Column) -> Column:
    """A-Z to a-z, all other characters as they are."""
    return F.translate(text, UPPER, LOWER)


def remainder_is(doc_id: Column, modulus: int, value: int) -> Column:
    """crc32(doc_id as text) mod modulus == value; null ids give false."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus == value, F.lit(False))


def row_key() -> Column:
    """A hash of a document's text and id: the same wherever a row is read, equal only for repeated rows."""
    return F.xxhash64(F.col("text").cast("string"), F.col("doc_id").cast("long"))


def row_mark() -> Column:
    """Another 32 bits of hash of a row; with row_key they tell rows of any corpus apart."""
    return F.hash(F.col("doc_id").cast("long"), F.col("text").cast("string"))


def utf8(column: pa.Array) -> list[bytes | None]:
    """A batch's string column as UTF-8 bytes, without decoding."""
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return column.cast(kind).to_pylist()


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
