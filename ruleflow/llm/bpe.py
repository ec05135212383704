"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file.

Defined results: a null text encodes as the empty text (no ids); the empty text has no ids;
texts of any length are encoded whole, in pieces cut where no match of the split pattern can
cross; repeated rows give repeated results; other columns of the input are not looked at.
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

#: Rank file the query uses; any file of the same form can be passed instead.
DEFAULT_RANKS = "byte_bpe_multi_50k.tiktoken"
#: A text above this many characters is encoded piece by piece.
PIECE_CHARS = 100_000
#: A non-space character followed by white space always ends one match and starts another:
#: in the split pattern only the first character of a match can be a space before other text.
_SAFE = regex.compile(r"(?<=[\p{L}\p{N}])(?= )")


def default_ranks() -> str:
    from ruleflow import _tokenizer_assets

    return _tokenizer_assets.path(DEFAULT_RANKS)


def default_pattern() -> str:
    from ruleflow import _tokenizer_assets

    return _tokenizer_assets.PATTERN


@lru_cache(maxsize=4)
def encoding(ranks_path: str, pattern: str):
    """The encoder for one rank file; loaded once in each worker."""
    import tiktoken

    with open(ranks_path, "rb") as lines:
        ranks = {base64.b64decode(tok): int(rank) for tok, rank in (ln.split() for ln in lines if ln.strip())}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def pieces(text: str, limit: int = PIECE_CHARS) -> Iterator[str]:
    """Cut a long text at safe boundaries, the first one after each `limit` characters."""
    start = 0
    while len(text) - start > limit:
        hit = _SAFE.search(text, start + limit)
        if hit is None:
            break
        yield text[start : hit.start()]
        start = hit.start()
    yield text[start:]


def encode_text(enc, text: str | None, limit: int = PIECE_CHARS) -> np.ndarray:
    if not text:
        return np.empty(0, np.uint32)
    if len(text) <= limit:
        return np.array(enc.encode_ordinary(text), np.uint32)
    return np.concatenate([np.array(enc.encode_ordinary(part), np.uint32) for part in pieces(text, limit)])


def decode_ids(enc, ids) -> bytes:
    """The raw bytes of the ids; they need not be valid UTF-8 for arbitrary ids."""
    return enc.decode_bytes([int(i) for i in ids])


def encode_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, ranks_path: str | None = None,
                     pattern: str | None = None, keep_ids: bool = True) -> DataFrame:
    """Rows (id, n_tokens, token_ids, ids_sha256, decoded_sha256); narrow, one pass, no shuffle."""
    ranks_path, pattern = ranks_path or default_ranks(), pattern or default_pattern()
    src = docs.select(F.col(id_col).alias("rid"), F.col(text_col).alias("body"))
    rid_type = src.schema["rid"].dataType.simpleString()
    ids_field = ", token_ids array<int>" if keep_ids else ""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(ranks_path, pattern)
        for batch in batches:
            counts, digests, back, all_ids = [], [], [], []
            for text in batch.column(1):
                ids = encode_text(enc, text.as_py())
                counts.append(len(ids))
                digests.append(hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest())
                back.append(hashlib.sha256(enc.decode_bytes(ids.tolist())).hexdigest())
                if keep_ids:
                    all_ids.append(ids.astype(np.int32))
            cols = [batch.column(0), pa.array(counts, pa.int64()), pa.array(digests, pa.string()), pa.array(back, pa.string())]
            names = ["rid", "n_tokens", "ids_sha256", "decoded_sha256"]
            if keep_ids:
                cols.append(pa.array(all_ids, pa.list_(pa.int32())))
                names.append("token_ids")
            yield pa.RecordBatch.from_arrays(cols, names)

    out = src.mapInArrow(run, f"rid {rid_type}, n_tokens bigint, ids_sha256 string, decoded_sha256 string{ids_field}")
    return out.withColumnRenamed("rid", id_col)


def decode_documents(encoded: DataFrame, id_col: str = "doc_id", ids_col: str = "token_ids", *, ranks_path: str | None = None,
                     pattern: str | None = None) -> DataFrame:
    """Rows (id, decoded binary) from rows of token ids; null ids decode to no bytes."""
    ranks_path, pattern = ranks_path or default_ranks(), pattern or default_pattern()
    src = encoded.select(F.col(id_col).alias("rid"), F.col(ids_col).alias("ids"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(ranks_path, pattern)
        for batch in batches:
            raw = [enc.decode_bytes(x.as_py() or []) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(raw, pa.binary())], ["rid", "decoded"])

    return src.mapInArrow(run, f"rid {src.schema['rid'].dataType.simpleString()}, decoded binary").withColumnRenamed("rid", id_col)
