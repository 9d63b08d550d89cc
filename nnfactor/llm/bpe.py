"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file.

Long texts are cut at safe boundaries before they are encoded: between a
character that no definition counts as white space and a following blank or
line end. No match of the splitting pattern crosses such a place (white space
only ever opens a match) and no look-ahead reads over it, so the pieces' ids,
joined, are the whole text's ids.

Cases: a null text counts as empty (no ids, digests of zero bytes); repeated
rows and ties are encoded each on its own; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import re
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame, SparkSession

from nnfactor.llm.durable import load
from nnfactor.llm.text_arrays import slices

#: A blank or line end after what is white space by no definition.
_SAFE = re.compile(r"(?<=\S)(?=[ \n])")
#: Texts of more characters are encoded in parts of about this size.
LONG_TEXT = 16_384

SCHEMA = "doc_id long, n_tokens long, ids binary, ids_sha256 string, decoded_sha256 string"


def rank_file() -> str:
    from nnfactor import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


def pattern() -> str:
    from nnfactor import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def read_ranks(path: str) -> dict[bytes, int]:
    lines = (x.split() for x in Path(path).read_bytes().splitlines() if x.strip())
    return {base64.b64decode(token): int(rank) for token, rank in lines}


def pieces(text: str, size: int = LONG_TEXT) -> list[str]:
    """Parts of about `size` characters whose ids, joined, are the ids of the text."""
    out, at = [], 0
    while len(text) - at > size and (cut := _SAFE.search(text, at + size)):
        out.append(text[at : cut.start()])
        at = cut.start()
    return [*out, text[at:]]


class Codec:
    """Encodes to little-endian unsigned 32-bit ids, and decodes them to bytes."""

    def __init__(self, path: str, pat_str: str):
        self.library = tiktoken.Encoding("local", pat_str=pat_str, mergeable_ranks=read_ranks(path), special_tokens={})

    def encode(self, text: str) -> bytes:
        parts = [text] if len(text) <= LONG_TEXT else pieces(text)
        return b"".join([np.array(self.library.encode_ordinary(p), "<u4").tobytes() for p in parts])

    def decode(self, ids: bytes) -> bytes:
        return self.library.decode_bytes(np.frombuffer(ids, "<u4").tolist())


@functools.cache
def codec_of(path: str, pat_str: str) -> Codec:
    """The codec of a rank file, made once in each worker process."""
    return Codec(path, pat_str)


def encode_decode(docs: DataFrame, path: str | None = None, pat_str: str | None = None) -> DataFrame:
    """Per row: doc_id, n_tokens, ids (binary, 4 bytes each), ids_sha256, decoded_sha256.

    The rank file has to be readable at `path` on every executor.
    """
    path, pat_str = path or rank_file(), pat_str or pattern()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_of(path, pat_str)
        for whole in batches:
            for batch in slices(whole):
                ids = [codec.encode(x or "") for x in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0),
                        pa.array([len(x) // 4 for x in ids], pa.int64()),
                        pa.array(ids, pa.binary()),
                        pa.array([hashlib.sha256(x).hexdigest() for x in ids]),
                        pa.array([hashlib.sha256(codec.decode(x)).hexdigest() for x in ids]),
                    ],
                    names=["doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256"],
                )

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, SCHEMA)


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(load(spark, sf_dir, "documents")).drop("ids")
