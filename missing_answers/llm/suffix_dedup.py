"""Substring dedup: bytes covered by a 50-byte string that also starts in a document with a smaller doc_id.

1. Anchors: in every window of 50 bytes, the k-gram with the smallest hash (all of them, if several). Equal windows
   have equal anchors at equal places, so a string that two documents share shows in an anchor that they share.
   Anchors are exchanged, packed; a map task settles what repeats inside a block and sends each anchor once.
2. Around every anchor that two documents hold, the snippet of all windows that have it as their anchor is cut.
   Snippets of one content (by 96 bits) collapse onto the smallest doc_id, in the block and then in their shard; the
   others are covered whole.
3. A shard is the anchors of some buckets. Where an anchor has several contents, those of which no window has the hash
   of another document's window are put aside; the others are laid end to end and their suffixes sorted externally by
   induction, common prefixes carried along (induced_sort). Runs of suffixes that share 50 bytes or more give, by their
   smallest doc_id, the windows that are covered. A shard's text, queues and order go to files of the task when they
   are larger than `memory`, so a hot anchor only makes a shard long.
4. Covered ranges are gathered per document and cut from its bytes.

Everything is judged on the input. Null counts as empty. Rows without a doc_id take no part and lose nothing. Where
doc_ids repeat, rows are documents in the order of (doc_id, hash of their text), and rows that repeat both are one. An
empty table gives an empty result. Other columns are not read, whatever their names.
"""

from __future__ import annotations

import hashlib
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import buckets_for, byte_rows, discard, give_back, id_and_text, written
from .hashing import BASE, U, eight_bytes, mix, pieces, range_hashes
from .induced_sort import Scratch, sort_suffixes

GRAM = 16
MARKS = "kind int, bucket int, blob binary"
ARROW = pa.schema([("kind", pa.int32()), ("bucket", pa.int32()), ("blob", pa.binary())])
BY_CONTENT, BY_DOCUMENT = 0, 1
SHARD_BYTES = 4 << 20
MEMORY = 64 << 20
IN_BUCKET = 400  # anchors of a block in each bucket, where documents suffice
SNIPPET_BYTES = 4 << 20
KEPT_BITS = U((1 << 48) - 1)


def gram_hashes(buf: np.ndarray) -> np.ndarray:
    """Hash of the 16 bytes at each position, from two words of eight."""
    w = eight_bytes(buf)
    return mix(w[:-8] * U(0x9E3779B97F4A7C15) + mix(w[8:]))


def window_hashes(buf: np.ndarray, width: int) -> np.ndarray:
    """Hash of the `width` bytes at each position, from words of eight of which the last may overlap."""
    w, n = eight_bytes(buf), len(buf) - width + 1
    total = np.zeros(max(0, n), U)
    for k, at in enumerate((*range(0, width - 8, 8), width - 8)):
        total += w[at : at + n] * U(pow(BASE, 2 * k + 1, 1 << 64))
    return mix(total)


def _sliding(f, x: np.ndarray, w: int) -> np.ndarray:
    """f over each window of w, by doubling."""
    n = 1
    while 2 * n <= w:
        x = f(x[:-n], x[n:])
        n *= 2
    return f(x[: len(x) - (w - n)], x[w - n :]) if w > n else x


def anchors(text: bytes, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Positions and hashes (48 bits) of the anchors of all windows; all k-grams' hashes and all windows' smallest."""
    if len(text) < width:
        return np.zeros(0, np.int64), np.zeros(0, U), np.zeros(0, U), np.zeros(0, U)
    h = gram_hashes(np.frombuffer(text, np.uint8))
    w = width - GRAM + 1
    low = _sliding(np.minimum, h, w)
    edge = np.zeros(w - 1, U)
    top = _sliding(np.maximum, np.concatenate([edge, low, edge]), w)
    at = np.flatnonzero(h == top)
    return at, h[at] & KEPT_BITS, h, low


def snippet_edges(at: np.ndarray, h: np.ndarray, low: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Where the first window of each anchor begins and the last one ends: its windows are those that have its hash
    as their smallest, and they follow one another."""
    reach = width - GRAM
    starts = at[:, None] + np.arange(-reach, 1)
    own = (low[np.clip(starts, 0, len(low) - 1)] == h[at][:, None]) & (starts >= 0) & (starts < len(low))
    return at - reach + own.argmax(axis=1), at - own[:, ::-1].argmax(axis=1) + width


def _pack(buckets: int, tokens: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, list[bytes]]:
    bucket = (tokens % U(buckets)).astype(np.int32)
    order = np.lexsort((docs, bucket))
    tokens, docs, bucket = tokens[order], docs[order], bucket[order]
    edge = np.searchsorted(bucket, np.arange(buckets + 1))
    here = np.flatnonzero(np.diff(edge))
    new = np.append(True, (docs[1:] != docs[:-1]) | (bucket[1:] != bucket[:-1]))[: len(docs)]
    upto = np.append(0, np.cumsum(new))  # documents before a row
    ids, to_id = docs[new], upto[edge].tolist()
    which = (upto[1:] - 1 - np.repeat(upto[edge[:-1]], np.diff(edge))).astype(np.uint16)
    high, low = (tokens >> U(16)).astype(np.uint32), (tokens & U(0xFFFF)).astype(np.uint16)
    blobs = []
    for k, a, b in zip(here.tolist(), edge[here].tolist(), edge[here + 1].tolist()):
        i, j = to_id[k], to_id[k + 1]
        blobs.append(np.array([j - i, b - a], np.int32).tobytes() + ids[i:j].tobytes() + which[a:b].tobytes() + high[a:b].tobytes() + low[a:b].tobytes())
    return here.astype(np.int32), blobs


def _unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    n, m = np.frombuffer(blob, np.int32, 2).tolist()
    ids = np.frombuffer(blob, np.int64, n, 8)
    at = 8 + 8 * n
    which = np.frombuffer(blob, np.uint16, m, at)
    high = np.frombuffer(blob, np.uint32, m, at + 2 * m).astype(U)
    low = np.frombuffer(blob, np.uint16, m, at + 6 * m).astype(U)
    return (high << U(16)) | low, ids[which]


def _rows(kind: int, buckets: list | np.ndarray, blobs: list[bytes]) -> pa.RecordBatch:
    columns = [pa.array([kind] * len(blobs), pa.int32()), pa.array(buckets, pa.int32()), pa.array(blobs, pa.binary())]
    return pa.RecordBatch.from_arrays(columns, schema=ARROW)


def _runs(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the runs of equal values begin and end."""
    begins = np.flatnonzero(np.append(True, x[1:] != x[:-1])) if len(x) else np.zeros(0, np.int64)
    return begins, np.append(begins[1:], len(x)).astype(np.int64) if len(x) else begins


def _marks(docs: np.ndarray, values: np.ndarray, buckets: int) -> pa.RecordBatch:
    """Values by document, packed for each bucket of documents: number of documents, ids, counts, values."""
    order = np.lexsort((docs, np.mod(docs, buckets)))
    docs, values = docs[order], values[order]
    home = np.mod(docs, buckets)
    begins, ends = _runs(home)
    blobs = []
    for a, b in zip(begins.tolist(), ends.tolist()):
        first, stop = _runs(docs[a:b])
        counts = (stop - first).astype(np.int32)
        blobs.append(np.int32(len(first)).tobytes() + docs[a:b][first].tobytes() + counts.tobytes() + values[a:b].tobytes())
    return _rows(BY_DOCUMENT, home[begins].astype(np.int32), blobs)


def _anchor_marks(docs: np.ndarray, tokens: np.ndarray, buckets: int) -> pa.RecordBatch:
    """Marks of anchors by 32 bits of their hashes; one that is equal by chance only adds a snippet."""
    codes = tokens.astype(np.uint32)
    order = np.lexsort((codes, docs))
    docs, codes = docs[order], codes[order]
    new = np.ones(len(docs), bool)
    new[1:] = (docs[1:] != docs[:-1]) | (codes[1:] != codes[:-1])
    return _marks(docs[new], codes[new], buckets)


def _gathered(marks: DataFrame, kind) -> DataFrame:
    """(doc_id, blob): a document's marks from all tasks, one row each."""

    def unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
        n = int(np.frombuffer(blob, np.int32, 1)[0])
        ids, counts = np.frombuffer(blob, np.int64, n, 4), np.frombuffer(blob, np.int32, n, 4 + 8 * n)
        return np.repeat(ids, counts), np.frombuffer(blob, kind, -1, 4 + 12 * n)

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_bucket: dict[int, list[bytes]] = {}
        for b in batches:
            for bucket, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                by_bucket.setdefault(bucket, []).append(blob)
        while by_bucket:
            docs, values = (np.concatenate(x) for x in zip(*map(unpack, by_bucket.popitem()[1])))
            order = np.argsort(docs, kind="stable")
            docs, values = docs[order], values[order]
            begins, ends = _runs(docs)
            for k in range(0, len(begins), 1000):
                part = list(zip(begins[k : k + 1000].tolist(), ends[k : k + 1000].tolist()))
                blobs = [values[a:b].tobytes() for a, b in part]
                yield pa.RecordBatch.from_arrays([pa.array(docs[begins[k : k + 1000]], pa.int64()), pa.array(blobs, pa.binary())], names=["doc_id", "blob"])

    dealt = marks.select("bucket", "blob").repartition(buckets_for(marks.sparkSession), "bucket")
    return dealt.mapInArrow(gather, "doc_id long, blob binary")


def _several(values: np.ndarray, docs: np.ndarray) -> np.ndarray:
    """Whether a value, among values in order, has several docs."""
    begins, ends = _runs(values)
    if not len(begins):
        return np.zeros(0, bool)
    return np.repeat(np.minimum.reduceat(docs, begins) != np.maximum.reduceat(docs, begins), ends - begins)


def _groups(tokens: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Tokens in order with their docs, whether a token has several docs, and the first of each token."""
    order = np.argsort(tokens)
    tokens, docs = tokens[order], docs[order]
    first = np.zeros(len(tokens), bool)
    first[_runs(tokens)[0]] = True
    return tokens, docs, _several(tokens, docs), first


def repeated_anchors(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, blob): hashes of anchors that another document holds too, one row per document."""
    spark = docs.sparkSession
    buckets = 2 * buckets_for(spark)

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, got, held = [], [], 0

        def block() -> Iterator[pa.RecordBatch]:
            tokens = np.concatenate(got)
            owner = np.repeat(np.array(ids, np.int64), list(map(len, got)))
            tokens, owner, several, first = _groups(tokens, owner)
            if several.any():
                yield _anchor_marks(owner[several], tokens[several], buckets)
            where, blobs = _pack(buckets, tokens[first], owner[first])
            yield _rows(BY_CONTENT, where, blobs)

        for more, texts in byte_rows(batches, 1 << 20):
            ids += more
            got += [anchors(t, width)[1] for t in texts]
            held += sum(map(len, got[-len(texts) :]))
            if held >= IN_BUCKET * buckets or len(ids) >= 60_000:  # a bucket numbers a block's documents in 16 bits
                yield from block()
                ids, got, held = [], [], 0
        if ids:
            yield from block()

    def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_bucket: dict[int, list[bytes]] = {}
        for b in batches:
            packed = pa.compute.equal(b.column(0), BY_CONTENT)
            yield b.filter(pa.compute.invert(packed))
            part = b.filter(packed)
            for bucket, blob in zip(part.column(1).to_pylist(), part.column(2).to_pylist()):
                by_bucket.setdefault(bucket, []).append(blob)
        found, held = [], 0
        while by_bucket:
            tokens, owner = (np.concatenate(x) for x in zip(*map(_unpack, by_bucket.popitem()[1])))
            tokens, owner, several, _ = _groups(tokens, owner)
            found.append((owner[several], tokens[several]))
            held += len(found[-1][0])
            if held >= 500_000 or not by_bucket:  # marks of many buckets share their rows
                yield _anchor_marks(*(np.concatenate(x) for x in zip(*found)), buckets)
                found, held = [], 0

    return _gathered(id_and_text(docs).mapInArrow(send, MARKS).repartition(buckets_for(spark), "bucket").mapInArrow(settle, MARKS), np.uint32)


RANGE = np.dtype([("start", "<i4"), ("stop", "<i4")])


def _ranges(docs: np.ndarray, starts: np.ndarray, stops: np.ndarray, buckets: int) -> Iterator[pa.RecordBatch]:
    for k in range(0, len(docs), 500_000):
        values = np.zeros(len(docs[k : k + 500_000]), RANGE)
        values["start"], values["stop"] = starts[k : k + 500_000], stops[k : k + 500_000]
        yield _marks(docs[k : k + 500_000], values, buckets)


class Snippets:
    """Contents with the documents that hold them and where: parallel arrays, and starts and bytes end to end."""

    def __init__(self, token: np.ndarray, doc: np.ndarray, size: np.ndarray, n_starts: np.ndarray, starts: np.ndarray, text: np.ndarray):
        self.token, self.doc, self.size, self.n_starts, self.starts, self.text = token, doc, size, n_starts, starts, text

    @staticmethod
    def joined(parts: list["Snippets"]) -> "Snippets":
        names = ("token", "doc", "size", "n_starts", "starts", "text")
        return Snippets(*(np.concatenate([getattr(p, c) for p in parts]) for c in names)) if len(parts) > 1 else parts[0]

    def pack(self, rows: slice, starts: slice, text: slice) -> bytes:
        head = np.array([rows.stop - rows.start, starts.stop - starts.start, text.stop - text.start], np.int32)
        parts = (head, self.token[rows], self.doc[rows], self.size[rows].astype(np.uint16), self.n_starts[rows].astype(np.int32), self.starts[starts].astype(np.int32), self.text[text])
        return b"".join(p.tobytes() for p in parts)

    def by_bucket(self, buckets: int) -> tuple[np.ndarray, list[bytes]]:
        """The snippets, packed by bucket of their anchors."""
        bucket = (self.token % U(buckets)).astype(np.int32)
        order = np.argsort(bucket, kind="stable")
        dealt, bucket = self.take(order), bucket[order]
        begins, ends = _runs(bucket)
        to_start, to_text = (np.append(0, np.cumsum(x)).tolist() for x in (dealt.n_starts, dealt.size))
        blobs = [dealt.pack(slice(a, b), slice(to_start[a], to_start[b]), slice(to_text[a], to_text[b])) for a, b in zip(begins.tolist(), ends.tolist())]
        return bucket[begins], blobs

    @staticmethod
    def unpack(blobs: list[bytes]) -> "Snippets":
        columns: list[list] = [[] for _ in range(6)]
        for blob in blobs:
            n, m, size = np.frombuffer(blob, np.int32, 3).tolist()
            at = 12
            for column, kind, k in zip(columns, (U, np.int64, np.uint16, np.int32, np.int32, np.uint8), (n, n, n, n, m, size)):
                column.append(np.frombuffer(blob, kind, k, at))
                at += column[-1].nbytes
        token, doc, sizes, n_starts, starts, text = (np.concatenate(c) for c in columns)
        return Snippets(token, doc, sizes.astype(np.int64), n_starts.astype(np.int64), starts, text)

    def take(self, rows: np.ndarray) -> "Snippets":
        to_start, to_text = np.cumsum(self.n_starts) - self.n_starts, np.cumsum(self.size) - self.size
        starts, text = pieces(self.starts, to_start[rows], self.n_starts[rows]), pieces(self.text, to_text[rows], self.size[rows])
        return Snippets(self.token[rows], self.doc[rows], self.size[rows], self.n_starts[rows], starts, text)

    def sharing(self, width: int) -> "Snippets":
        """The snippets that may share a window with another document's, by 64 bits of its hash, from the first such
        window to the last. Equal windows have equal hashes, so what is left out covers nothing and is not covered."""
        n = self.size - width + 1
        to_window, to_text = np.cumsum(n) - n, np.cumsum(self.size) - self.size
        at = np.arange(n.sum()) - np.repeat(to_window, n)
        row = np.repeat(np.arange(len(n)), n)
        order = np.argsort(h := window_hashes(self.text, width)[at + to_text[row]])
        several = np.zeros(len(order), bool)
        several[order] = _several(h[order], self.doc[row[order]])
        row, at = row[several], at[several]
        begins, ends = _runs(row)
        row, begin, size = row[begins], at[begins], at[ends - 1] - at[begins] + width
        starts = pieces(self.starts, (np.cumsum(self.n_starts) - self.n_starts)[row], self.n_starts[row])
        starts = starts + np.repeat(begin, self.n_starts[row])
        return Snippets(self.token[row], self.doc[row], size, self.n_starts[row], starts, pieces(self.text, to_text[row] + begin, size))

    def settled(self) -> tuple["Snippets", tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Each content once per document that may be its smallest, and the ranges of all others, covered whole."""
        high, low = range_hashes(self.text, np.cumsum(self.size) - self.size, self.size)
        order = np.argsort(high)
        h, w, docs = high[order], low[order], self.doc[order]
        new = np.ones(len(order), bool)
        new[1:] = (h[1:] != h[:-1]) | (w[1:] != w[:-1])
        group = np.cumsum(new) - 1
        stays = docs == np.minimum.reduceat(docs, np.flatnonzero(new))[group] if len(docs) else new
        gone = order[~stays]
        sizes = self.n_starts[gone]
        starts = pieces(self.starts, (np.cumsum(self.n_starts) - self.n_starts)[gone], sizes)
        covered = (np.repeat(self.doc[gone], sizes), starts, starts + np.repeat(self.size[gone], sizes))
        kept, group = order[stays], group[stays]
        if not len(kept):
            return self, covered
        first = _runs(group)[0]
        to_start, to_text = np.cumsum(self.n_starts) - self.n_starts, np.cumsum(self.size) - self.size
        one = kept[first]  # of a document's rows of one content the first carries the text, and all starts stay
        starts = pieces(self.starts, to_start[kept], self.n_starts[kept])
        text = pieces(self.text, to_text[one], self.size[one])
        return Snippets(self.token[one], self.doc[one], self.size[one], np.add.reduceat(self.n_starts[kept], first), starts, text), covered


def cut_snippets(ids: np.ndarray, texts: list[bytes], wanted: list[bytes], width: int) -> Snippets:
    """The snippets of a block's documents around the anchors whose codes are wanted."""
    tokens, docs, starts, stops = [], [], [], []
    offset = 0
    for doc_id, text, blob in zip(ids.tolist(), texts, wanted):
        codes = np.unique(np.frombuffer(blob, np.uint32))
        at, token, h, low = anchors(text, width)
        mine = token.astype(np.uint32)
        inside = codes[np.minimum(np.searchsorted(codes, mine), len(codes) - 1)] == mine
        at, token = at[inside], token[inside]
        if len(at):
            start, stop = snippet_edges(at, h, low, width)
            tokens.append(token), docs.append(np.full(len(at), doc_id)), starts.append(start + offset), stops.append(stop + offset)
        offset += len(text)
    if not tokens:
        none = np.zeros(0, np.int64)
        return Snippets(none.astype(U), none, none, none, none, none.astype(np.uint8))
    token, doc, start, stop = (np.concatenate(x) for x in (tokens, docs, starts, stops))
    buf = np.frombuffer(b"".join(texts), np.uint8)
    begins = np.cumsum([0, *map(len, texts)])
    inner = start - begins[np.searchsorted(begins, start, side="right") - 1]
    return Snippets(token, doc, stop - start, np.ones(len(token), np.int64), inner, pieces(buf, start, stop - start))


def covered_ranges(docs: DataFrame, marked: DataFrame, width: int, memory: int) -> DataFrame:
    """(doc_id, blob): byte ranges covered by strings that start in a smaller doc_id, one row per document."""
    spark = docs.sparkSession
    buckets = 4 * buckets_for(spark)
    both = id_and_text(docs).join(marked, "doc_id")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: list[Snippets] = []
        for whole in batches:
            for b in (whole.slice(k, 300) for k in range(0, len(whole), 300)):
                ids, texts = b.column(0).to_numpy(zero_copy_only=False), b.column(1).cast(pa.binary()).to_pylist()
                rest, covered = cut_snippets(ids, texts, b.column(2).to_pylist(), width).settled()
                yield from _ranges(*covered, buckets)
                parts.append(rest)
                if sum(len(x.text) for x in parts) >= min(SNIPPET_BYTES, 1500 * buckets):
                    yield _rows(BY_CONTENT, *Snippets.joined(parts).by_bucket(buckets))
                    parts = []
        if any(len(x.doc) for x in parts):
            yield _rows(BY_CONTENT, *Snippets.joined(parts).by_bucket(buckets))

    def shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_bucket: dict[int, list[bytes]] = {}
        for b in batches:
            packed = pa.compute.equal(b.column(0), BY_CONTENT)
            yield b.filter(pa.compute.invert(packed))
            part = b.filter(packed)
            for bucket, blob in zip(part.column(1).to_pylist(), part.column(2).to_pylist()):
                by_bucket.setdefault(bucket, []).append(blob)
        several: list[Snippets] = []
        found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        while by_bucket or several:
            if by_bucket:
                rest, covered = Snippets.unpack(by_bucket.popitem()[1]).settled()
                found.append(covered)
                order = np.argsort(rest.token, kind="stable")
                begins, ends = _runs(rest.token[order])
                shared = order[np.repeat(ends - begins > 1, ends - begins)]
                if len(shared):
                    several.append(rest.take(np.sort(shared)).sharing(width))
            if several and (not by_bucket or sum(len(x.text) for x in several) >= SHARD_BYTES):
                if any(len(x.doc) for x in several):
                    found += ranges_of_shard(several, width, memory)
                several = []
            if sum(len(x[0]) for x in found) >= 500_000:  # marks of many buckets share their rows
                yield from _ranges(*(np.concatenate(x) for x in zip(*found)), buckets)
                found = []
        if found:
            yield from _ranges(*(np.concatenate(x) for x in zip(*found)), buckets)
        give_back()

    return _gathered(both.mapInArrow(cut, MARKS).repartition(buckets_for(spark), "bucket").mapInArrow(shard, MARKS), RANGE)


def ranges_of_shard(parts: list[Snippets], width: int, memory: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The ranges (document, start, stop) that a shard's snippets cover in one another."""
    doc, size, n_starts, starts, text = (np.concatenate([getattr(p, c) for p in parts]) for c in ("doc", "size", "n_starts", "starts", "text"))
    to_start = np.cumsum(n_starts) - n_starts
    for row, a, b in sorted_ranges(doc, size, text, width, memory):
        times = n_starts[row]
        at = pieces(starts, to_start[row], times)
        yield np.repeat(doc[row], times), at + np.repeat(a, times), at + np.repeat(b, times)


def sorted_ranges(doc: np.ndarray, size: np.ndarray, text: np.ndarray, width: int, memory: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Covered (row, start, stop) among snippets, from the sorted suffixes of their contents laid end to end; what
    several blocks of the order find of one snippet may overlap."""
    begins = np.cumsum(size + 1) - (size + 1)
    with tempfile.TemporaryDirectory(prefix="induced-") as folder:
        scratch = Scratch(folder, memory)
        t = scratch.array(int(begins[-1] + size[-1] + 1), np.uint8)
        t[:] = 255  # a byte that UTF-8 never has parts them
        inner = np.cumsum(size) - size
        for k in range(0, len(size), 100_000):
            rows = slice(k, k + 100_000)
            places = np.repeat(begins[rows] - inner[rows], size[rows]) + np.arange(inner[k], inner[k] + size[rows].sum())
            t[places] = text[inner[k] : inner[k] + size[rows].sum()]
        order, shared = sort_suffixes(t, 256, width, scratch)
        owners = np.repeat(np.arange(len(size), dtype=np.int32), size + 1) if len(t) * 4 <= memory else None
        owner_of = lambda at: np.searchsorted(begins, at, side="right") - 1 if owners is None else owners[at]
        a, n = 0, len(order)
        while a < n:
            b = min(n, a + (4 << 20))
            while b < n and shared[b] >= width:  # a run stays whole
                more = np.flatnonzero(np.asarray(shared[b : b + (1 << 16)]) < width)
                b += int(more[0]) if len(more) else len(shared[b : b + (1 << 16)])
            at, run = np.asarray(order[a:b]), np.cumsum(np.asarray(shared[a:b]) < width)
            alone = np.append(run[1:] != run[:-1], True) & np.append(True, run[1:] != run[:-1])
            at, run = at[~alone], run[~alone]
            a = b
            owner = owner_of(at)
            fits = at - begins[owner] + width <= size[owner]  # a window that leaves its snippet matches nothing here
            at, run, owner = at[fits], run[fits], owner[fits]
            if not len(at):
                continue
            docs = doc[owner]
            edge, ends = _runs(run)
            late = docs > np.repeat(np.minimum.reduceat(docs, edge), ends - edge)
            place = np.sort(at[late])  # by snippet, then by place
            if not len(place):
                continue
            row = owner_of(place)
            start = place - begins[row]
            first = np.ones(len(row), bool)
            first[1:] = (row[1:] != row[:-1]) | (start[1:] > start[:-1] + width)
            head = np.flatnonzero(first)
            tail = np.append(head[1:], len(row)) - 1
            yield row[head], start[head], start[tail] + width


def in_order(docs: DataFrame) -> DataFrame | None:
    """(doc_id, text_key, number) where doc_ids repeat: distinct rows numbered in order. None where none does."""
    ids = docs.where(F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.count("*").alias("n"))
    if not ids.where("n > 1").limit(1).count():
        return None
    spark = docs.sparkSession
    keys = id_and_text(docs).where("doc_id IS NOT NULL").select("doc_id", F.xxhash64("text").alias("text_key")).distinct()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, part = 0, TaskContext.get().partitionId()
        for b in batches:
            columns = [*b.columns, pa.array([part] * len(b), pa.int32()), pa.array(range(at, at + len(b)), pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "text_key", "part", "place"])
            at += len(b)

    dealt = keys.repartitionByRange(buckets_for(spark), "doc_id", "text_key").sortWithinPartitions("doc_id", "text_key")
    placed = written(dealt.mapInArrow(count, "doc_id long, text_key long, part int, place long"), "places")
    base, bases = 0, []
    for r in placed.groupBy("part").agg(F.count("*").alias("n")).orderBy("part").collect():  # a row for each task
        bases.append((r["part"], base))
        base += r["n"]
    based = placed.join(F.broadcast(spark.createDataFrame(bases, "part int, base long")), "part")
    return based.select("doc_id", "text_key", (F.col("base") + F.col("place")).alias("number"))


def _numbered(docs: DataFrame) -> DataFrame:
    """(doc_id, text, number): the number stands for the document below; the doc_id itself, unless doc_ids repeat."""
    rows = id_and_text(docs)
    numbers = in_order(docs)
    if numbers is None:
        return rows.withColumn("number", F.col("doc_id"))
    return rows.withColumn("text_key", F.xxhash64("text")).join(numbers, ["doc_id", "text_key"], "left").select("doc_id", "text", "number")


def substring_dedup(docs: DataFrame, width: int = 50, with_text: bool = True, memory: int = MEMORY) -> DataFrame:
    """One row per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept, the remaining bytes)."""
    rows = _numbered(docs)
    known = rows.where("number IS NOT NULL").select(F.col("number").alias("doc_id"), "text")
    marked = written(repeated_anchors(known, width), "anchors")
    ranges = written(covered_ranges(known, marked, width, memory), "ranges")
    discard(marked)
    both = rows.join(ranges.withColumnRenamed("doc_id", "number"), "number", "left").select("doc_id", "text", "blob")
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: 5 + with_text]
    kinds = [pa.int64()] * 4 + [pa.string(), pa.binary()][: 1 + with_text]

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for doc_id, text, blob in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist(), b.column(2).to_pylist()):
                kept, n_spans = text, 0
                if blob:
                    r = np.frombuffer(blob, RANGE)
                    step = np.bincount(r["start"], minlength=len(text) + 1) - np.bincount(r["stop"], minlength=len(text) + 1)
                    gone = np.cumsum(step[:-1]) > 0
                    n_spans = int(np.count_nonzero(gone & ~np.append(False, gone[:-1])))
                    kept = np.frombuffer(text, np.uint8)[~gone].tobytes()
                row = (doc_id, len(text), len(text) - len(kept), n_spans, hashlib.sha256(kept).hexdigest())
                out.append((*row, kept) if with_text else row)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names=names)

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_text
    return both.mapInArrow(remove, schema)
