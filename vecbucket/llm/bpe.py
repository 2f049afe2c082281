"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file.

Texts longer than a bound are cut at safe boundaries before encoding. A position between an ASCII letter and an ASCII
character that is no letter always ends one match of the pre-split pattern and starts another, and no alternative of the
pattern looks past it, so the pieces' ids joined are the ids of the whole text. A text without such a position is encoded whole.

Defined results: null text counts as empty (no ids); repeated rows and repeated ids are kept as they are; an empty table
gives an empty result; extra columns are passed through, and those named like an output column are replaced.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vecbucket.llm.common import table

PIECE_CHARS = 1 << 16
_SAFE = re.compile(r"[A-Za-z](?=[\x00-@\[-`{-\x7f])")


@lru_cache(maxsize=4)
def load_encoding(rank_file: str, pattern: str):
    """The tiktoken encoding of a rank file, once per Python worker; no special tokens."""
    import tiktoken

    with open(rank_file, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def default_files() -> tuple[str, str]:
    from vecbucket import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def safe_pieces(text: str, limit: int = PIECE_CHARS) -> Iterator[str]:
    """Cut a text into pieces of about `limit` characters without changing its ids."""
    start = 0
    while len(text) - start > limit:
        found = _SAFE.search(text, start + limit - 1)
        if found is None:
            break
        yield text[start : found.end()]
        start = found.end()
    yield text[start:] if start else text


def encode_text(encoding, text: str | None, limit: int = PIECE_CHARS) -> bytes:
    """Ids as little-endian unsigned 32-bit integers."""
    if not text:
        return b""
    return b"".join(encoding.encode_to_numpy(piece, disallowed_special=()).astype("<u4").tobytes() for piece in safe_pieces(text, limit))


def _with_column(df: DataFrame, source: str, target: str, make) -> DataFrame:
    """Append a binary column computed from another one, batch by batch in Arrow."""
    base = df.select([c for c in df.columns if c != target])
    schema = T.StructType([*base.schema.fields, T.StructField(target, T.BinaryType(), False)])

    def run(batches):
        convert = make()
        for batch in batches:
            values = batch.column(batch.schema.get_field_index(source))
            out = pa.array([convert(v.as_py()) for v in values], pa.binary())
            yield pa.RecordBatch.from_arrays([*batch.columns, out], names=[*batch.schema.names, target])

    return base.mapInArrow(run, schema)


def encode(df: DataFrame, text: str = "text", ids: str = "ids", rank_file: str | None = None, pattern: str | None = None, limit: int = PIECE_CHARS) -> DataFrame:
    """Add `ids`: the text's token ids as little-endian unsigned 32-bit integers."""
    own_file, own_pattern = default_files()
    rank_file, pattern = rank_file or own_file, pattern or own_pattern

    def make():
        encoding = load_encoding(rank_file, pattern)
        return lambda value: encode_text(encoding, value, limit)

    return _with_column(df, text, ids, make)


def decode(df: DataFrame, ids: str = "ids", decoded: str = "decoded", rank_file: str | None = None, pattern: str | None = None) -> DataFrame:
    """Add `decoded`: the raw bytes of the ids, also where they are no valid UTF-8."""
    own_file, own_pattern = default_files()
    rank_file, pattern = rank_file or own_file, pattern or own_pattern

    def make():
        import numpy as np

        encoding = load_encoding(rank_file, pattern)
        return lambda value: encoding.decode_bytes(np.frombuffer(value or b"", "<u4").tolist())

    return _with_column(df, ids, decoded, make)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded = decode(encode(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text"))
    return coded.select(
        "doc_id",
        (F.octet_length("ids") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )
