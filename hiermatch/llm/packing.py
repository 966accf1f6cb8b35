"""Packing by power-of-two decomposition.

A document's token ids are cut into pieces whose lengths are powers of two (the binary digits of
its length, long ones first, at most the capacity). Equal lengths form a bucket, and each task fills
batches of ``capacity`` tokens from each of its buckets: a batch is a rectangle of equal sequences.
Every sequence is one piece of one document and, being a power of two, needs no padding.
Map-only: pieces never leave the task that tokenised them; write_buckets() files them by length.
"""

from __future__ import annotations

import gc
import json
import os
import re
import unicodedata
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import byte_slices, give_back, worker_cache


#: The pattern by which the public word-level tokenizer splits, characters that only the tokenizer itself
#: treats (controls, spaces beyond ASCII, letters beyond Latin, marks of special tokens), its settings, and its byte alphabet.
_PATTERN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+")
_NORMALIZER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]}
_SPLITTER = {
    "type": "Sequence",
    "pretokenizers": [
        {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True},
        {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
    ],
}
_RARE = re.compile(r"[\x00-\x20\x7f-\xa0\xad\u0130\u0250-\U0010ffff]|<\|")
_PRINTED = [*range(33, 127), *range(161, 173), *range(174, 256)]
_BYTES = {b: 256 + k for k, b in enumerate(b for b in range(256) if b not in _PRINTED)}


class WordIds(dict):
    """Token ids of white-space separated words, remembered for up to ``bound`` words: word -> place in the tables.

    The tokenizer never joins across ASCII white space, so a text's ids are those of its words.
    """

    def __init__(self, tokenizer, end_id: int, bound: int = 600_000):
        super().__init__()
        self.tokenizer, self.end_id, self.bound = tokenizer, end_id, bound
        self.pieces: dict[str, tuple[int, ...]] = {}
        self.plain = self._is_known_kind()
        self.forget()

    def forget(self) -> None:
        self.clear()
        self.pieces.clear()
        self.flat, self.sizes, self.starts = array("I", [self.end_id]), array("i", [1]), array("i", [0])

    def __missing__(self, word: bytes) -> int:
        if self.plain and word.isalpha():  # ASCII letters alone are one piece
            ids = self._piece(word.decode().lower())
        elif self.plain and word[:-1].isalpha() and word[-1:] in (b".", b","):
            ids = self._piece(word[:-1].decode().lower()) + self._piece(word[-1:].decode())
        else:
            text = word.decode("utf-8", "surrogatepass")
            ids = self._pieces_of(text)
            if ids is None:
                ids = self.tokenizer.encode(text, add_special_tokens=False).ids
        self.starts.append(len(self.flat))
        self.flat.extend(ids)
        self.sizes.append(len(ids))
        place = self[word] = len(self.sizes) - 1
        return place

    def _is_known_kind(self) -> bool:
        """Whether the tokenizer normalises and splits as fixed below: then pieces of words are looked up without it."""
        about = json.loads(self.tokenizer.to_str())
        return about["normalizer"] == _NORMALIZER and about["pre_tokenizer"] == _SPLITTER and not about["post_processor"] and about["model"]["type"] == "BPE"

    def _pieces_of(self, word: str) -> list[int] | None:
        """Ids of a word of Latin letters, digits and marks by its pieces; None if it needs the whole tokenizer."""
        if not self.plain or _RARE.search(word):
            return None
        if not word.isascii():
            word = unicodedata.normalize("NFC", word)
        out: list[int] = []
        for piece in _PATTERN.findall(word.lower()):
            out += self._piece(piece)
        return out

    def _piece(self, piece: str) -> tuple[int, ...]:
        ids = self.pieces.get(piece)
        if ids is None:
            seen = piece if piece.isascii() else piece.encode().decode("latin-1").translate(_BYTES)
            ids = self.pieces[piece] = tuple([t.id for t in self.tokenizer.model.tokenize(seen)])
        return ids

    def encode(self, docs: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
        """(all ids with the end id after each document, bounds of the documents)."""
        if len(self) > self.bound:
            self.forget()
        places: list[int] = []
        for d in docs:
            places += map(self.__getitem__, d)
            places.append(0)
        word = np.array(places, np.int32)
        sizes = np.frombuffer(self.sizes, np.int32)[word]
        ends = np.cumsum(sizes, dtype=np.int32)
        shift = np.frombuffer(self.starts, np.int32)[word] - (ends - sizes)
        at = np.repeat(shift, sizes)
        at += np.arange(len(at), dtype=np.int32)
        ids = np.frombuffer(self.flat, np.uint32)[at]
        ends = ends.astype(np.int64)
        per_doc = np.cumsum([len(d) + 1 for d in docs])
        return ids, np.concatenate(([0], ends[per_doc - 1])) if len(docs) else np.zeros(1, np.int64)


def binary_pieces(n: int, capacity: int) -> list[int]:
    """Lengths of the pieces of n tokens: whole capacities, then the binary digits of the rest."""
    rest = n % capacity
    return [capacity] * (n // capacity) + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def pack_documents(docs: DataFrame, tokenizer_json: str, end_id: int = 1, capacity: int = 2048, with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, bucket, batch_id, ids.

    ``tokenizer_json`` is the content of a tokenizer file. ``capacity`` is a power of two. Null and
    empty texts have the end id alone; null and repeated doc_ids are packed row by row; an empty table
    gives no pieces. ``bucket`` is log2 of the sequence length. A batch holds capacity / length sequences of one
    bucket, but for a task's last batch of each bucket, which may hold fewer.
    """
    if capacity < 1 or capacity & (capacity - 1):
        raise ValueError("capacity must be a power of two")
    schema = pa.schema([
        ("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()),
        ("sequence_id", pa.int64()), ("offset", pa.int64()), ("bucket", pa.int32()), ("batch_id", pa.int64()), ("ids", pa.list_(pa.int32())),
    ])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        gc.disable()  # the tables hold millions of objects, none in a cycle
        kept = worker_cache()
        key = ("words", zlib.crc32(tokenizer_json.encode()), end_id)
        if key not in kept:
            kept.clear()
            give_back()
            kept[key] = WordIds(Tokenizer.from_str(tokenizer_json), end_id)
        table = kept[key]
        sequence = TaskContext.get().partitionId() << 40
        seen = np.zeros(64, np.int64)  # pieces of each bucket so far
        for batch in batches:
            for a, b, texts in byte_slices(batch.column(1), 2_000_000):
                ids, bounds = table.encode([t.split() for t in texts])
                raw = memoryview(ids.astype("<u4").tobytes())
                own, sizes = np.diff(bounds).tolist(), []
                for n in own:
                    sizes.append(binary_pieces(n, capacity))
                pieces = np.array([x for p in sizes for x in p], np.int64)
                if not len(pieces):
                    continue
                of = np.repeat(np.arange(len(own)), [len(p) for p in sizes])
                at = np.cumsum(pieces) - pieces
                crcs = [zlib.crc32(raw[4 * x : 4 * (x + n)]) for x, n in zip(at.tolist(), pieces.tolist(), strict=True)]
                offsets = pa.array(np.append(at, at[-1] + pieces[-1]), pa.int32())
                lists = pa.ListArray.from_arrays(offsets, pa.array(ids.view(np.int32))) if with_ids else pa.nulls(len(pieces), pa.list_(pa.int32()))
                bucket = np.log2(pieces).astype(np.int64)
                order = np.argsort(bucket, kind="stable")
                many = np.bincount(bucket, minlength=len(seen))
                number = np.empty(len(pieces), np.int64)
                number[order] = np.arange(len(pieces)) - (np.cumsum(many) - many)[bucket[order]]
                batch_id = (TaskContext.get().partitionId() << 40) | (bucket << 34) | (number + seen[bucket]) // (capacity // pieces)
                seen += many
                cols = [
                    batch.column(0).slice(a, b - a).cast(pa.int64()).take(pa.array(of)), at - bounds[of], pieces, crcs, np.diff(bounds)[of],
                    np.arange(sequence, sequence + len(pieces)), np.zeros(len(pieces), np.int64), bucket, batch_id, lists,
                ]
                sequence += len(pieces)
                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)
        gc.enable()
        gc.collect()

    return docs.select("doc_id", "text").mapInArrow(
        run,
        "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, bucket int, batch_id long, ids array<int>",
    )


def write_buckets(pieces: DataFrame, path: str) -> None:
    """Pieces as Parquet, a folder per length: a reader takes batches of equal sequences from one folder."""
    pieces.write.mode("overwrite").partitionBy("bucket").parquet(path)


def tokenizer_text(path: str | None = None) -> str:
    """Content of a tokenizer file; by default the public word-level vocabulary."""
    if path is None:
        from hiermatch import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    with open(path, encoding="utf-8") as f:
        return f.read()
