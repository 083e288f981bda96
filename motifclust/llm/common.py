"""What the text operators share: byte-level word rules and batch slicing."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word of the white-space kind: a run without space, tab, LF, VT, FF, CR.
BLANK_CLASS = r"[\x20\x09-\x0D]"

#: Bytes that ``bytes.split()`` separates at are exactly those of BLANK_CLASS.
LOWER_ASCII = bytes(
    b + 32 if 0x41 <= b <= 0x5A else b for b in range(256)
)

#: For words of letters, digits and any byte of a non-ASCII character: the rest becomes a space.
ALNUM_OR_SPACE = bytes(
    b + 32 if 0x41 <= b <= 0x5A else b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else 0x20
    for b in range(256)
)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def give_back() -> None:
    """Return what this worker has freed to the system: a worker that is used again, or waits, else keeps its largest task's memory."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc only
        trim(0)


def slices(
    batches: Iterator[pa.RecordBatch], column: str, most_bytes: int = 4 << 20
) -> Iterator[pa.RecordBatch]:
    """Cut batches so that ``column`` holds about ``most_bytes`` in each slice.

    A single longer value makes a slice of its own, so memory follows the
    longest text, never the batch size that Spark happens to use.
    """
    give_back()  # of the task before
    for batch in batches:
        at = batch.schema.get_field_index(column)
        sizes = [n or 0 for n in pc.binary_length(batch.column(at)).to_pylist()]
        begin = held = 0
        for k, n in enumerate(sizes):
            if held and held + n > most_bytes:
                yield batch.slice(begin, k - begin)
                begin, held = k, 0
            held += n
        if begin < len(sizes):
            yield batch.slice(begin)
    batch = None
    give_back()


#: Rows of the marks that ``perhaps_in`` broadcasts at most: 64 bits each, whatever the data.
MARK_ROWS = 1 << 18


#: Bits of the marks that ``marked`` broadcasts, 16 MB, in blocks of 64 words.
MARK_BITS = 1 << 27


def marked(rows: DataFrame, keys: DataFrame, *cols: str) -> DataFrame:
    """``rows`` with ``met``: true wherever ``cols`` are in ``keys``, false for most others."""
    place = F.pmod(F.xxhash64(*cols), F.lit(MARK_BITS))
    one: Column = F.call_function("shiftleft", F.lit(1).cast("long"), place.bitwiseAND(F.lit(63).cast("long")).cast("int"))
    word = F.shiftright(place, 6)
    slot = lambda w: w.bitwiseAND(F.lit(63).cast("long")).cast("int")
    words = keys.select(word.alias("__word"), one.alias("__bit")).groupBy("__word").agg(F.bit_or("__bit").alias("__bits"))
    held = words.groupBy(F.shiftright("__word", 6).alias("__block")).agg(F.map_from_entries(F.collect_list(F.struct(slot(F.col("__word")), "__bits"))).alias("__held"))
    blocks = held.select("__block", F.transform(F.sequence(F.lit(0), F.lit(63)), lambda k: F.coalesce(F.try_element_at("__held", k), F.lit(0).cast("long"))).alias("__words"))
    met = rows.withColumn("__block", F.shiftright(place, 12)).join(F.broadcast(blocks), "__block", "left")
    return met.select(*rows.columns, F.coalesce(F.get("__words", slot(word)).bitwiseAND(one) != 0, F.lit(False)).alias("met"))


def perhaps_in(rows: DataFrame, keys: DataFrame, *cols: str, bits: bool = False) -> DataFrame:
    """``rows`` without most of those whose ``cols`` are not in ``keys``, before anything is shuffled.

    Every key sets one bit of a table of bounded size; a row whose bit is not set is in no
    key. None that is goes; the caller must stand the others. A semi-join right behind it
    would be moved before it by the optimizer. With ``bits`` the table is that of ``marked``,
    larger and of one size for keys of any number.
    """
    if bits:
        return marked(rows, keys, *cols).filter("met").drop("met")
    place = F.pmod(F.xxhash64(*cols), F.lit(64 * MARK_ROWS))
    word, bit = F.floor(place / 64).cast("int"), F.pmod(place, F.lit(64)).cast("int")
    one: Column = F.call_function("shiftleft", F.lit(1).cast("long"), bit)
    marks = keys.select(word.alias("__word"), one.alias("__bit")).groupBy("__word").agg(F.bit_or("__bit").alias("__bits"))
    met = rows.withColumn("__word", word).join(F.broadcast(marks), "__word").filter(F.col("__bits").bitwiseAND(one) != 0)
    return met.select(*rows.columns)
