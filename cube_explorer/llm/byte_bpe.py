"""Byte-level BPE: encoding by the tokenizers library from a file of ranks, decoding back to bytes and texts."""

from __future__ import annotations

import base64
import hashlib
import os
from collections.abc import Iterator

import numpy as np
from cube_explorer import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import as_texts, slices

_codecs: dict[str, Codec] = {}


def byte_characters() -> list[str]:
    """The printable character that stands for each byte: itself where it's printable Latin-1, else the next from U+0100."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table, spare = [""] * 256, 256
    for b in range(256):
        if b in plain:
            table[b] = chr(b)
        else:
            table[b], spare = chr(spare), spare + 1
    return table


class Codec:
    """Encodes texts to ids and decodes ids to bytes, for one file of base64 tokens and ranks."""

    def __init__(self, path: str, pattern: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Regex, Tokenizer, models, pre_tokenizers

        with open(path, "rb") as f:
            ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}
        self.tokens: list[bytes] = [b""] * (max(ranks.values()) + 1)
        for token, rank in ranks.items():
            self.tokens[rank] = token
        table = byte_characters()
        self.to_byte = {c: b for b, c in enumerate(table)}
        shown = lambda token: "".join(table[b] for b in token)
        merges = [tuple(map(shown, self._parts(token, rank, ranks))) for token, rank in sorted(ranks.items(), key=lambda x: x[1]) if len(token) > 1]
        own = Tokenizer(models.BPE({shown(t): r for t, r in ranks.items()}, merges))
        if pattern == _tokenizer_assets.PATTERN:
            own.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=True)
        else:
            own.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.Split(Regex(pattern), "isolated"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.own = own

    @staticmethod
    def _parts(token: bytes, rank: int, ranks: dict[bytes, int]) -> tuple[bytes, bytes]:
        """The two tokens whose merge gives ``token``: what merging by rank leaves of it just before its own rank."""
        parts = [token[i : i + 1] for i in range(len(token))]
        while len(parts) > 2:
            best = min(range(len(parts) - 1), key=lambda i: ranks.get(parts[i] + parts[i + 1], 1 << 60))
            if ranks.get(parts[best] + parts[best + 1], 1 << 60) >= rank:
                raise ValueError(f"token {rank} can't be made by merges")
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        return parts[0], parts[1]

    def encode(self, texts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.own.encode_batch_fast(texts, add_special_tokens=False)]

    def decode_bytes(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))

    def decode_shown(self, shown: list[str]) -> bytes:
        """The bytes behind tokens written in the byte characters."""
        return bytes(self.to_byte[c] for token in shown for c in token)

    def byte_offsets(self, ids: list[int]) -> np.ndarray:
        """Where each token begins in the UTF-8 bytes, and at last their length."""
        return np.concatenate(([0], np.cumsum([len(self.tokens[i]) for i in ids]))).astype(np.int64)

    def character_offsets(self, ids: list[int]) -> list[tuple[int, int]]:
        """Start and end (exclusive) in code points of the characters that each token holds a byte of.

        A token that ends inside a character counts it whole, and so does the token that goes on with it.
        """
        raw = np.frombuffer(self.decode_bytes(ids), np.uint8)
        begins = (raw & 0xC0) != 0x80
        upto = np.concatenate(([0], np.cumsum(begins)))
        at = self.byte_offsets(ids)
        return [(int(upto[s] - (s < len(raw) and not begins[s])), int(upto[e])) for s, e in zip(at[:-1], at[1:], strict=True)]

    def decode_stream(self, chunks: Iterator[list[int]]) -> Iterator[str]:
        """Texts of chunks of ids; a character split between chunks comes with the chunk that ends it."""
        import codecs

        own = codecs.getincrementaldecoder("utf-8")("replace")
        for ids in chunks:
            yield own.decode(self.decode_bytes(ids))
        if rest := own.decode(b"", True):
            yield rest


def codec(name: str = "byte_bpe_50k.tiktoken", pattern: str = _tokenizer_assets.PATTERN) -> Codec:
    if name not in _codecs:
        _codecs[name] = Codec(_tokenizer_assets.path(name), pattern)
    return _codecs[name]


ROUND_TRIP = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def round_trip(docs: DataFrame, name: str = "byte_bpe_50k.tiktoken", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encodes every whole text, decodes the ids, and returns ``doc_id, n_tokens, ids_sha256, decoded_sha256``.

    Null and empty texts: no token, the digests of no bytes. One row for each row, null ids stay; an empty table gives
    none; other columns are ignored. No special token is added or known: its string is text like any other.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(name)
        for batch in slices(batches, "t", 1 << 20):
            n, hashed, back = [], [], []
            for ids in own.encode(as_texts(batch.column("t"))):
                n.append(len(ids))
                hashed.append(hashlib.sha256(np.asarray(ids, "<u4").tobytes()).hexdigest())
                back.append(hashlib.sha256(own.decode_bytes(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(hashed, pa.string()), pa.array(back, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{text_col}` t").mapInArrow(run, ROUND_TRIP)


def encode(docs: DataFrame, name: str = "byte_bpe_50k.tiktoken", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, ids`` (array of int) of every whole text; null as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "t", 1 << 20):
            ids = codec(name).encode(as_texts(batch.column("t")))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{text_col}` t").mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, name: str = "byte_bpe_50k.tiktoken") -> DataFrame:
    """``doc_id, text`` of ``encoded(doc_id, ids)``; bytes that aren't UTF-8 become replacement characters; null ids give a null text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "ids", 1 << 20):
            texts = [None if ids is None else codec(name).decode_bytes(ids).decode("utf-8", "replace") for ids in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")
