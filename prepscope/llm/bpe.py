"""Byte-level BPE with a local rank file.

Texts longer than ``piece`` characters are cut before white space that follows something else: no match of the
split pattern crosses such a place, so the parts' ids in a row are the whole text's ids.  Decoding joins the
bytes of each id, so it also restores texts whose tokens cut a character in two.

Defined results: null text counts as empty; an empty text has no ids, and digests of the empty string.  Special
tokens are never made: their strings are ordinary text.  Repeated rows each get a row; an empty table gives an
empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import annotated, cached, map_rows

PIECE = 1 << 16
_CUT = re.compile(r"(?<=\S)[ \n]")


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f) if a}


def encoding(path: str, pattern: str):
    """The encoder of a rank file, kept by the worker."""
    import tiktoken

    return cached(("bpe", path, pattern), lambda: tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=load_ranks(path), special_tokens={}))


def pieces(text: str, size: int = PIECE) -> Iterator[str]:
    at = 0
    while len(text) - at > size:
        m = _CUT.search(text, at + size)
        if m is None:
            break
        yield text[at : m.start()]
        at = m.start()
    yield text[at:]


def encode(enc, text: str | None, size: int = PIECE) -> list[int]:
    text = text or ""
    if len(text) <= size:
        return enc.encode_ordinary(text)
    ids: list[int] = []
    for part in pieces(text, size):
        ids += enc.encode_ordinary(part)
    return ids


def decode(enc, ids: list[int]) -> bytes:
    return enc.decode_bytes(ids)


def encode_table(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, ids array<int>): the ids themselves."""
    kind = docs.schema[id_col].dataType.simpleString()

    def fn(i, t):
        enc = encoding(path, pattern)
        return {"_id": i, "ids": [encode(enc, x) for x in t]}

    return map_rows(docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")), ["_id", "_text"], f"_id {kind}, ids array<int>", fn).withColumnRenamed("_id", id_col)


def count_table(docs: DataFrame, path: str, pattern: str, text_col: str = "text") -> DataFrame:
    """All columns but the text, and n_tokens."""

    def fn(texts):
        enc = encoding(path, pattern)
        return {"n_tokens": [len(encode(enc, x)) for x in texts]}

    return annotated(docs, text_col, "n_tokens long", fn).drop(text_col)


def decode_table(ids: DataFrame, path: str, pattern: str, id_col: str = "doc_id") -> DataFrame:
    """(id_col, data binary): the bytes of each row's ids; null ids give null."""
    kind = ids.schema[id_col].dataType.simpleString()

    def fn(i, t):
        enc = encoding(path, pattern)
        return {"_id": i, "data": [None if x is None else decode(enc, x) for x in t]}

    return map_rows(ids.select(F.col(id_col).alias("_id"), F.col("ids").alias("_ids")), ["_id", "_ids"], f"_id {kind}, data binary", fn).withColumnRenamed("_id", id_col)


def round_trip(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_tokens, ids_sha256, decoded_sha256): encoding and decoding in one pass, so that ids need not travel."""
    kind = docs.schema[id_col].dataType.simpleString()

    def fn(i, t):
        enc = encoding(path, pattern)
        names = cached(("decimal", path), lambda: [str(x) for x in range(enc.max_token_value + 1)])
        n, a, b = [], [], []
        for x in t:
            ids = encode(enc, x)
            n.append(len(ids))
            a.append(hashlib.sha256(" ".join(map(names.__getitem__, ids)).encode()).hexdigest())
            b.append(hashlib.sha256(decode(enc, ids)).hexdigest())
        return {"_id": i, "n_tokens": n, "ids_sha256": a, "decoded_sha256": b}

    src = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    return map_rows(src, ["_id", "_text"], f"_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string", fn).withColumnRenamed("_id", id_col)
