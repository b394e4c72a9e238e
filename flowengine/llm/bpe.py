"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file.

Long texts are cut first, at places where no match of the pre-splitting pattern can reach across: before a
white-space character that follows another character, and between a letter and a digit. Encoding the
pieces one by one gives the same ids as encoding the whole, with bounded work in each call.

Defined results: a null text counts as empty and gives no tokens; equal rows give equal rows; an empty table
gives an empty result; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowengine.llm.common import only, slices

#: Characters of a piece from which the next safe boundary is taken.
PIECE_CHARS = 32_768
_SAFE = regex.compile(r"(?<=\S)(?=\s)|(?<=\p{L})(?=\p{N})|(?<=\p{N})(?=\p{L})")


def default_ranks() -> str:
    from flowengine import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


@lru_cache(maxsize=4)
def encoding(path: str, pattern: str):
    """The tiktoken encoding of a rank file (lines of base64 token and rank), without special tokens."""
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def pieces(text: str, most: int = PIECE_CHARS) -> Iterator[str]:
    """Cut a long text at the first safe boundary after every `most` characters."""
    at = 0
    while len(text) - at > most:
        cut = _SAFE.search(text, at + most)
        if cut is None:
            break
        yield text[at : cut.start()]
        at = cut.start()
    yield text[at:] if at else text


def encode(text: str, enc, most: int = PIECE_CHARS) -> list[int]:
    if len(text) <= most:
        return enc.encode_ordinary(text)
    out: list[int] = []
    for piece in pieces(text, most):
        out += enc.encode_ordinary(piece)
    return out


def tokenise(docs: DataFrame, ranks: str | None = None, pattern: str | None = None, with_ids: bool = False, with_decoded: bool = False, position: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and, on request, the ids, the decoded bytes and a column of positions."""
    from flowengine import _tokenizer_assets

    path, pattern = ranks or default_ranks(), pattern or _tokenizer_assets.PATTERN

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(path, pattern)
        names = [str(i) for i in range(enc.max_token_value + 1)]
        for batch in slices(batches, "text", 2 << 20):
            n, ids_sha, raw_sha, all_ids, all_raw = [], [], [], [], []
            for text in batch.column(1).to_pylist():
                ids = encode(text, enc) if text else []
                raw = enc.decode_bytes(ids)
                n.append(len(ids))
                ids_sha.append(hashlib.sha256(",".join(map(names.__getitem__, ids)).encode()).hexdigest())
                raw_sha.append(hashlib.sha256(raw).hexdigest())
                if with_ids:
                    all_ids.append(np.array(ids, np.int32))
                if with_decoded:
                    all_raw.append(raw)
            columns = [batch.column(0), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(raw_sha, pa.string())]
            fields = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                columns.append(pa.array(all_ids, pa.list_(pa.int32())))
                fields.append("ids")
            if with_decoded:
                columns.append(pa.array(all_raw, pa.binary()))
                fields.append("decoded")
            if position:
                columns.append(batch.column(2))
                fields.append("position")
            yield pa.RecordBatch.from_arrays(columns, names=fields)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids + ", decoded binary" * with_decoded + ", position long" * bool(position)
    places = [position] if position else []
    return only(docs, "doc_id", "text", *places).select(F.col("doc_id").cast("long"), "text", *[F.col(f"`{p}`").cast("long") for p in places]).mapInArrow(run, schema)
