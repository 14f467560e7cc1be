"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file."""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import slices

#: Texts of more code points than this are cut into pieces before they are encoded.
PIECE = 1 << 16
_SAFE = re.compile(r"(?<=\S)(?=\s)")


@lru_cache(maxsize=4)
def encoding(rank_path: str, pattern: str):
    """The tiktoken encoding of a local rank file (base64 token, blank, rank on each line); no special tokens."""
    import tiktoken

    with open(rank_path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def pieces(text: str, size: int = PIECE) -> Iterator[str]:
    """Cuts a long text where white space follows something else: no match of the pre-splitting pattern spans such a place,
    and none looks behind it, so the pieces' tokens are the text's tokens. A stretch without such a place stays whole."""
    at = 0
    while len(text) - at > size:
        cut = _SAFE.search(text, at + size)
        if not cut:
            break
        yield text[at : cut.start()]
        at = cut.start()
    yield text[at:]


def encode(text: str | None, enc) -> list[int]:
    if not text:
        return []
    if len(text) <= PIECE:
        return enc.encode_ordinary(text)
    ids: list[int] = []
    for piece in pieces(text):
        ids += enc.encode_ordinary(piece)
    return ids


def decode(ids, enc) -> bytes:
    """Raw bytes: a sequence that ends inside a code point is given back as it is."""
    return enc.decode_bytes(ids)


def encode_documents(docs: DataFrame, rank_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """One row per input row: the id, n_tokens, ids (if with_ids), ids_sha256 of the ids as little-endian unsigned 32-bit integers,
    decoded_sha256 of the bytes that the ids decode to.

    Null and empty texts have no ids (both digests are of nothing). Repeated rows give repeated results, null ids stay null, other
    columns are not looked at. Rows go through in Arrow batches; a long text is encoded in pieces, so memory is bounded by one text."""
    kind = docs.schema[id_col].dataType
    fields = [T.StructField(id_col, kind), T.StructField("n_tokens", T.LongType()), *([T.StructField("ids", T.ArrayType(T.IntegerType()))] if with_ids else []), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        enc = encoding(rank_path, pattern)
        for batch in (part for whole in batches for part in slices(whole, 1)):
            counts, lists, digests, back = [], [], [], []
            for text in batch.column(1).to_pylist():
                ids = encode(text, enc)
                counts.append(len(ids))
                if with_ids:
                    lists.append(ids)
                digests.append(hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
                back.append(hashlib.sha256(decode(ids, enc)).hexdigest())
            cols = [batch.column(0), pa.array(counts, pa.int64()), *([pa.array(lists, pa.list_(pa.int32()))] if with_ids else []), pa.array(digests, pa.string()), pa.array(back, pa.string())]
            yield pa.RecordBatch.from_arrays(cols, [f.name for f in fields])

    return docs.select(id_col, text_col).mapInArrow(run, T.StructType(fields))


def decode_documents(encoded: DataFrame, rank_path: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """The inverse: one row per input row with the id and the raw bytes as `decoded`. Null ids give null."""
    schema = T.StructType([T.StructField(id_col, encoded.schema[id_col].dataType), T.StructField("decoded", T.BinaryType())])

    def run(batches):
        enc = encoding(rank_path, pattern)
        for batch in batches:
            out = [None if ids is None else decode(ids, enc) for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], [id_col, "decoded"])

    return encoded.select(id_col, ids_col).mapInArrow(run, schema)
