"""Byte-level BPE encoding and decoding with contiguous rank arrays.

A word is held as two parallel arrays: the start of each part and the rank of joining that part with the next one. The
smallest rank is found by scanning, its boundary deleted, and the two neighbouring ranks refreshed, until nothing can
be joined. Words beyond `LONG` bytes use a heap over linked parts, so that one endless word costs n log n and not n^2.
Merged words are remembered in two bounded generations. Special tokens in a text become their ids, as the reference
tokenizer does by default. Decoding joins the tokens' bytes and replaces invalid UTF-8.

Null texts count as empty, and an empty text has no ids. Every row is encoded by itself, so repeated rows, repeated ids
and rows without a doc_id are too; an empty table gives an empty result. Other columns are not read, whatever their
names.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import byte_rows, id_and_text

LONG = 256
NONE = 1 << 60
#: Fixed value: the public pattern that splits text before merging.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_symbols() -> dict[str, int]:
    """The printable stand-in of each byte in vocabulary files of this kind."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b]
    table = {chr(b): b for b in shown}
    for k, b in enumerate(b for b in range(256) if b not in set(shown)):
        table[chr(256 + k)] = b
    return table


class BytePairEncoder:
    """Encoder and decoder for one vocabulary file (tokenizers JSON, byte level)."""

    def __init__(self, path: str, max_words: int = 100_000):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        to_byte = byte_symbols()
        raw = lambda s: bytes(to_byte[c] for c in s)
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.ids = {raw(s): i for s, i in spec["model"]["vocab"].items() if s not in special}
        pairs = (m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"])
        self.rank: dict[tuple[bytes, bytes], int] = {(raw(a), raw(b)): r for r, (a, b) in enumerate(pairs)}
        self.special = special
        self.bytes_of = [b""] * (max([*self.ids.values(), *special.values()]) + 1)
        for s, i in self.ids.items():
            self.bytes_of[i] = s
        for s, i in special.items():
            self.bytes_of[i] = s.encode()
        self.split = regex.compile(PATTERN).findall
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(special, key=len, reverse=True))) + ")").split
        self.words = _Remembered(self, max_words)

    def merge(self, word: bytes) -> list[int]:
        if (one := self.ids.get(word)) is not None and len(word) <= 1:
            return [one]
        return self._merge_long(word) if len(word) > LONG else self._merge_short(word)

    def _merge_short(self, word: bytes) -> list[int]:
        rank = self.rank.get
        parts = [word[i : i + 1] for i in range(len(word))]
        ranks = [rank(p, NONE) for p in zip(parts, parts[1:])]
        while ranks and (low := min(ranks)) < NONE:
            k = ranks.index(low)
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
            del ranks[k]
            if k:
                ranks[k - 1] = rank((parts[k - 1], parts[k]), NONE)
            if k < len(ranks):
                ranks[k] = rank((parts[k], parts[k + 1]), NONE)
        return [self.ids[p] for p in parts]

    def _merge_long(self, word: bytes) -> list[int]:
        n = len(word)
        end = list(range(1, n + 1))
        before = list(range(-1, n - 1))
        alive = bytearray(b"\x01") * n
        at = lambda i: word[i : end[i]]
        heap = [(r, i, i + 1, i + 2) for i in range(n - 1) if (r := self.rank.get((at(i), at(i + 1)), NONE)) < NONE]
        heapq.heapify(heap)
        while heap:
            _, i, j, stop = heapq.heappop(heap)
            if not alive[i] or end[i] != j or j >= n or not alive[j] or end[j] != stop:
                continue
            end[i], alive[j] = stop, 0
            if stop < n:
                before[stop] = i
            for a in (before[i], i):
                if a >= 0 and (b := end[a]) < n and (r := self.rank.get((at(a), at(b)), NONE)) < NONE:
                    heapq.heappush(heap, (r, a, b, end[b]))
        return [self.ids[at(i)] for i in range(n) if alive[i]]

    def encode_packed(self, text: str) -> bytes:
        """Ids of a text as little-endian unsigned 32-bit integers."""
        words, found = self.words, []
        for k, piece in enumerate(self.cut(text)) if self.special else ((0, text),):
            if k % 2:
                found.append(self.special[piece].to_bytes(4, "little"))
            elif piece:
                found.extend(map(words.__getitem__, self.split(piece)))
        words.turn()
        return b"".join(found)

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.encode_packed(text), "<u4").tolist()

    def decode_bytes(self, ids: list[int]) -> bytes:
        """Bytes of the decoded text, valid UTF-8."""
        raw = b"".join(map(self.bytes_of.__getitem__, ids))
        return raw.decode("utf-8", "replace").encode() if not raw.isascii() else raw


class _Remembered(dict):
    """Merged words. When the young generation is full it becomes the old one, and the old one is dropped."""

    def __init__(self, encoder: BytePairEncoder, most: int):
        super().__init__()
        self.encoder, self.most, self.old = encoder, most, {}

    def __missing__(self, word: str) -> bytes:
        got = self.old.get(word)
        if got is None:
            got = np.array(self.encoder.merge(word.encode()), "<u4").tobytes()
        if len(word) <= 64:
            self[word] = got
        return got

    def turn(self) -> None:
        if len(self) > self.most:
            self.old = dict(self)
            self.clear()


_ENCODERS: dict[tuple[str, int], BytePairEncoder] = {}


def encoder_for(path: str, max_words: int = 100_000) -> BytePairEncoder:
    """One encoder for each worker process and vocabulary; later tasks of the worker find its words merged."""
    key = (path, max_words)
    if key not in _ENCODERS:
        _ENCODERS[key] = BytePairEncoder(path, max_words)
    return _ENCODERS[key]


SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encode_and_decode(docs: DataFrame, vocabulary: str) -> DataFrame:
    """One row per document: doc_id, n_tokens and digests of its ids and of the text decoded from them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder_for(vocabulary)
        for ids, texts in byte_rows(batches, 4 << 20):
            packed = [bpe.encode_packed(t.decode("utf-8", "replace")) for t in texts]
            decoded = [bpe.decode_bytes(np.frombuffer(p, "<u4").tolist()) for p in packed]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(ids, pa.int64()),
                    pa.array([len(p) // 4 for p in packed], pa.int64()),
                    pa.array([hashlib.sha256(p).hexdigest() for p in packed], pa.string()),
                    pa.array([hashlib.sha256(d).hexdigest() for d in decoded], pa.string()),
                ],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return id_and_text(docs).mapInArrow(run, SCHEMA)


IDS_SCHEMA = "doc_id long, n_tokens long, ids array<int>, same_text boolean"


def encoded(docs: DataFrame, vocabulary: str) -> DataFrame:
    """One row per document: doc_id, n_tokens, its ids, and whether decoding them gives the text again."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder_for(vocabulary)
        for ids, texts in byte_rows(batches, 4 << 20):
            got = [np.frombuffer(bpe.encode_packed(t.decode("utf-8", "replace")), "<i4") for t in texts]
            sizes = list(map(len, got))
            lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *sizes]), pa.int32()), pa.array(np.concatenate(got)))
            same = [bpe.decode_bytes(g.tolist()) == t for g, t in zip(got, texts)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(sizes, pa.int64()), lists, pa.array(same, pa.bool_())],
                names=["doc_id", "n_tokens", "ids", "same_text"],
            )

    return id_and_text(docs).mapInArrow(run, IDS_SCHEMA)
