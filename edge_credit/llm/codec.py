"""Byte-level BPE with forced-boundary splitting.

A merge can only build a token of the vocabulary, so a place between two bytes that never stand side by
side inside any token is crossed by no merge, whatever surrounds it. Those places are certain cuts. The
codec splits every word piece of the pre-tokeniser there, merges each fragment on its own and joins the
results: exactly what the tokenizers library returns, from fragments that are short, repeat often and can
be remembered. Memory is bounded: a table of remembered chunks holds two generations of at most ``remember``.

Edge cases: a null or empty text has no ids and decodes to the empty text; special tokens in a text become
their own id, as the library does when it isn't told otherwise; a fragment of any length is merged in
one call of compiled code; rows keep their order and their number.
"""

from __future__ import annotations

import json
import re
import sys
from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import regex
import tiktoken
from pyspark.sql import DataFrame

# Fixed value: the public pattern by which byte-level BPE splits a text before any merge.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

UNSURE_SPACE = re.compile(r" (?!\S)(?<!\S )").search  # begins with the blank, which a search finds fast
#: Chunks of text whose ids a codec remembers, in each of two generations; some 160 bytes each.
REMEMBER = 1 << 19
LITTLE = sys.byteorder == "little" and array("I").itemsize == 4


def byte_letters() -> dict[str, int]:
    """The public one-to-one map between bytes and printable letters that the vocabulary file is written in."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Remembered(dict):
    """A chunk of text -> its ids, worked out once. At ``limit`` chunks a new generation begins; chunks of the one
    before are taken over when they are met again, so what is frequent stays and memory is bounded."""

    def __init__(self, prefix: str, encode: Callable[[str], bytes], limit: int):
        super().__init__()
        self.prefix, self.encode, self.limit = prefix, encode, limit
        self.before: dict[str, bytes] = {}

    def __missing__(self, chunk: str) -> bytes:
        packed = self.before.get(chunk)
        if packed is None:
            packed = self.encode(self.prefix + chunk)
        if len(chunk) <= 64:
            if len(self) >= self.limit:
                self.before = dict(self)
                self.clear()
            self[chunk] = packed
        return packed


class FragmentCodec:
    """Encoder and decoder of one vocabulary file; ids are little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str, forced: bool = True, remember: int = REMEMBER):
        self.forced = forced
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        vocab = {bytes(letters[c] for c in token): i for token, i in spec["model"]["vocab"].items() if all(c in letters for c in token)}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token_bytes: list[bytes] = [b""] * (max([*vocab.values(), *self.special.values()], default=-1) + 1)
        for token, i in [*vocab.items(), *((t.encode(), i) for t, i in self.special.items())]:
            self.token_bytes[i] = token
        inside = np.zeros(65536, np.uint8)
        for token in vocab:
            b = np.frombuffer(token, np.uint8).astype(np.uint32)
            inside[b[:-1] * 256 + b[1:]] = 1
        self.inside = inside.tobytes()
        self.vocab = vocab
        self.merge = tiktoken.Encoding("fragments", pat_str=PIECES, mergeable_ranks=vocab, special_tokens={})._core_bpe.encode_single_piece
        self.pieces = regex.compile(PIECES).findall
        self.split_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")").split if self.special else None
        self.first = Remembered("", self.encode_chunk, remember >> 4)
        self.spaced = Remembered(" ", self.encode_chunk, remember)

    def fragments(self, piece: bytes) -> list[bytes]:
        """``piece`` cut at every byte pair that no token of the vocabulary holds."""
        inside = self.inside
        ends = [i for i in range(1, len(piece)) if not inside[piece[i - 1] << 8 | piece[i]]]
        return [piece[i:j] for i, j in zip([0, *ends], [*ends, len(piece)], strict=True)] if ends else [piece]

    def encode_piece(self, piece: str) -> bytes:
        """Ids of one word piece, cut at its forced boundaries, each fragment merged alone."""
        raw = piece.encode()
        if (known := self.vocab.get(raw)) is not None:
            ids = [known]  # merges of a token's own bytes end in that token
        elif self.forced:
            ids = [i for fragment in self.fragments(raw) for i in self.merge(fragment)]
        else:
            ids = self.merge(raw)
        return array("I", ids).tobytes() if LITTLE else np.array(ids, "<u4").tobytes()

    def encode_chunk(self, chunk: str) -> bytes:
        """Ids of a text by its word pieces; where it has more than one, they are remembered too."""
        word = chunk[1:] if chunk[0] == " " else chunk
        if word.isascii() and word.isalpha():
            return self.encode_piece(chunk)
        pieces = self.pieces(chunk)
        if len(pieces) == 1:
            return self.encode_piece(chunk)
        return b"".join([self.spaced[p[1:]] if p[0] == " " else self.first[p] for p in pieces])

    def encode(self, text: str | None) -> bytes:
        """Ids of a whole text."""
        if not text:
            return b""
        if self.split_special and any(s in text for s in self.special):
            return b"".join(np.array([self.special[part]], "<u4").tobytes() if part in self.special else self.encode_plain(part) for part in self.split_special(text) if part)
        return self.encode_plain(text)

    def encode_plain(self, text: str) -> bytes:
        """A word piece always ends before a space, unless white space stands on both its sides: chunks between
        such spaces are independent of each other and repeat often."""
        if UNSURE_SPACE(text):
            return self.encode_chunk(text)
        chunks = text.split(" ")
        first = self.first[chunks[0]] if chunks[0] else b""
        return first + b"".join(map(self.spaced.__getitem__, chunks[1:]))

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.token_bytes.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


_CODECS: dict[tuple[str, bool, int], FragmentCodec] = {}


def codec(path: str, forced: bool = True, remember: int = REMEMBER) -> FragmentCodec:
    """The codec of a vocabulary file, built once for each Python worker. Without ``forced``, word pieces are
    merged whole; the ids are the same, whatever is remembered."""
    if (path, forced, remember) not in _CODECS:
        _CODECS[path, forced, remember] = FragmentCodec(path, forced, remember)
    return _CODECS[path, forced, remember]


def encode_documents(documents: DataFrame, vocabulary: str, decode: bool = True, rows_at_once: int = 256) -> DataFrame:
    """``doc_id``, ``ids`` (binary, little-endian unsigned 32-bit) and, with ``decode``, ``decoded`` for every row.

    ``vocabulary`` is the path of a tokenizers file that every worker can read. A narrow map: no shuffle,
    a lost task only repeats its own split. Texts go through in slices of ``rows_at_once`` rows.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(vocabulary)
        for batch in batches:
            for at in range(0, batch.num_rows, rows_at_once):
                part = batch.slice(at, rows_at_once)
                ids = [own.encode(t) for t in part.column(1).to_pylist()]
                columns = [part.column(0), pa.array(ids, pa.binary())]
                if decode:
                    columns.append(pa.array([own.decode(i) for i in ids], pa.string()))
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "ids", "decoded"][: len(columns)])

    shape = f"doc_id {documents.schema['doc_id'].dataType.simpleString()}, ids binary" + ", decoded string" * decode
    return documents.selectExpr("doc_id", "cast(text as string) as text").mapInArrow(work, shape)
