"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from topsieve.session import discard, drop_tables, fresh, materialise, shared_folder, staging_path  # noqa: F401

#: The words "[^\x00-\x2F\x3A-\x60\x7B-\x7F]+" of a text whose A-Z are lower-cased: every byte outside 0-9, a-z and UTF-8 sequences parts words.
_KEEP = {*b"0123456789abcdefghijklmnopqrstuvwxyz", *range(0x80, 0x100)}
ALNUM_TABLE = bytes((c + 32 if 0x41 <= c <= 0x5A else c) if (c in _KEEP or 0x41 <= c <= 0x5A) else 0x20 for c in range(256))


def alnum_words(text: bytes | None) -> list[bytes]:
    """Lower-cased words of digits, letters and non-ASCII code points; none for null."""
    return text.translate(ALNUM_TABLE).split() if text else []


def blank_words(text: bytes | None) -> list[bytes]:
    """Words between ASCII white space (space and \\x09-\\x0D), A-Z lower-cased; none for null."""
    return text.lower().split() if text else []


def slices(batch, column: int, most: int = 2 << 20):
    """Parts of a record batch with about `most` bytes of text in a column (or one row), so that few texts are Python objects at a time."""
    import pyarrow.compute as pc

    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist()
    at = total = 0
    for i, n in enumerate(size):
        if total and total + n > most:
            yield batch.slice(at, i - at)
            at, total = i, 0
        total += n
    if at < len(size):
        yield batch.slice(at)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
