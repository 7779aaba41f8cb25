"""Byte-level BPE over Arrow batches with the tokenizers library.

The text is cut by the pattern, and each distinct piece is encoded once (a bounded table of pieces is kept by each
worker).  Rank files give no merge list; it is rebuilt as every split of a token into two tokens, in rank order.

Defined cases: a null text is the empty text and has no ids; very long texts and pieces are encoded whole; repeated rows
give equal rows; a null doc_id stays null; an empty table gives an empty result; only doc_id and text are read.
"""

from __future__ import annotations

import base64
import hashlib
import os
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import table

#: A worker's table keeps so many pieces, none of more than LONG characters.
KEPT_PIECES, LONG = 400_000, 64
_loaded: dict = {}


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte: itself where it is a visible Latin-1 character, else 256 and up in order."""
    plain = {*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(rest)) for b in range(256)]


class ByteBPE:
    def __init__(self, path: str, pattern: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks are the parallelism
        from tokenizers import Tokenizer, models, pre_tokenizers

        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.pattern = regex.compile(pattern)
        self.token = dict(map(reversed, self.ranks.items()))
        alphabet = byte_alphabet()
        shown = {t: "".join(alphabet[b] for b in t) for t in self.ranks}
        self.byte_of = {c: b for b, c in enumerate(alphabet)}
        merges = []
        for t, _ in sorted(self.ranks.items(), key=lambda x: x[1]):
            halves = [(t[:i], t[i:]) for i in range(1, len(t)) if t[:i] in self.ranks and t[i:] in self.ranks]
            halves.sort(key=lambda h: (self.ranks[h[0]], self.ranks[h[1]]))
            merges += [(shown[a], shown[b]) for a, b in halves]
        model = models.BPE(vocab={shown[t]: r for t, r in self.ranks.items()}, merges=merges, ignore_merges=True, cache_capacity=0)
        self.tokenizer = Tokenizer(model)
        self.tokenizer.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        self.known: dict[str, bytes] = {}

    def packed(self, text: str) -> bytes:
        """The ids of a whole text as little-endian unsigned 32-bit integers."""
        pieces = self.pattern.findall(text)
        known = self.known
        new = [p for p in dict.fromkeys(pieces) if p not in known]
        if new:
            if len(known) + len(new) > KEPT_PIECES:
                known.clear()
                new = list(dict.fromkeys(pieces))
            for i in range(0, len(new), 20_000):
                some = new[i : i + 20_000]
                for p, e in zip(some, self.tokenizer.encode_batch_fast(some, add_special_tokens=False)):
                    known[p] = array("I", e.ids).tobytes()
        out = b"".join(map(known.__getitem__, pieces))
        for p in new:
            if len(p) > LONG:
                del known[p]  # long ones seldom come again, and the table is to be bounded in bytes as well
        return out

    def encode(self, text: str) -> np.ndarray:
        return np.frombuffer(self.packed(text), "<u4")

    def spans(self, text: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """ids, and for each the first character it touches and the character after the last one it touches."""
        ids = self.encode(text)
        lengths = np.array([len(self.token[i]) for i in ids.tolist()], np.int64)
        ends = np.cumsum(lengths)
        raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
        char = np.cumsum((raw & 0xC0) != 0x80) - 1  # of each byte
        return ids, char[ends - lengths] if len(ids) else ends, char[ends - 1] + 1 if len(ids) else ends

    def decode_bytes(self, ids) -> bytes:
        return b"".join(map(self.token.__getitem__, np.asarray(ids).tolist()))

    def decode_shown(self, symbols: list[str]) -> bytes:
        """Reverses the byte table on the tokens' printable forms."""
        return bytes(self.byte_of[c] for s in symbols for c in s)

    def decode_stream(self, chunks) -> Iterator[str]:
        """Text of id chunks as they come; the bytes of a split character wait for the rest of it."""
        import codecs

        d = codecs.getincrementaldecoder("utf-8")("replace")
        for ids in chunks:
            yield d.decode(self.decode_bytes(ids))
        yield d.decode(b"", True)


def bpe(path: str | None = None, pattern: str | None = None) -> ByteBPE:
    from pagesections import _tokenizer_assets

    key = (path or _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), pattern or _tokenizer_assets.PATTERN)
    if key not in _loaded:
        _loaded[key] = ByteBPE(*key)
    return _loaded[key]


def texts_of(batch: pa.RecordBatch, name: str = "text") -> Iterator[str]:
    """Texts one by one; the batch is never a list of Python strings as a whole."""
    for x in batch.column(batch.schema.get_field_index(name)):
        yield x.as_py() or ""


def encoded(docs: DataFrame, path: str | None = None, pattern: str | None = None, offsets: bool = False) -> DataFrame:
    """doc_id, ids array<int>, and with ``offsets`` the character spans of the tokens."""

    def run(batches):
        t = bpe(path, pattern)
        for b in batches:
            for doc, text in zip(b.column(0), texts_of(b)):
                cols = [pa.array([doc.as_py()], pa.int64())]
                parts = t.spans(text) if offsets else (t.encode(text),)
                cols += [pa.array([p.astype(np.int32)], pa.list_(pa.int32())) for p in parts]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "ids", "starts", "ends"][: len(cols)])

    schema = "doc_id long, ids array<int>" + ", starts array<int>, ends array<int>" * offsets
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, schema)


def decoded(ids: DataFrame, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, text from doc_id, ids."""

    def run(batches):
        t = bpe(path, pattern)
        for b in batches:
            out = [t.decode_bytes(x.as_py() or []).decode("utf-8", "replace") for x in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string())], ["doc_id", "text"])

    return ids.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: digests of the encoding and of what decodes from it."""

    def run(batches):
        t = bpe(path, pattern)
        for b in batches:
            n, enc, dec = [], [], []
            for text in texts_of(b):
                ids = t.packed(text)
                n.append(len(ids) // 4)
                enc.append(hashlib.sha256(ids).hexdigest())
                dec.append(hashlib.sha256(t.decode_bytes(np.frombuffer(ids, "<u4"))).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(enc, pa.string()), pa.array(dec, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op2_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(table(spark, sf_dir, "documents"))
