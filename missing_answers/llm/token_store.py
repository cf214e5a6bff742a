"""Token-ID output as a content-addressed store.

File format (four Parquet datasets under one path):
  body      kind=chunk: one row per distinct chunk, key (16-byte BLAKE2b of its bytes), n (ids), payload (ids,
            little-endian, 2 bytes each if the vocabulary has at most 65,536 ids, else 4); kind=recipe: a document's
            recipe as the encoding tasks made it
  recipes   one row per document in ascending doc_id order inside each part: part, local_start (ids before it in the
            part), n, chunk keys with their lengths, and a Merkle leaf
  manifest  one row per part: base (ids before the part), n, documents, Merkle root of its leaves
  root      one row: width of an id, number of parts, and the Merkle root of the parts' roots

A rolling hash over the last eight ids cuts a document where its low bits are zero, so equal runs of ids give equal
chunks wherever they stand; `max_chunk` bounds a chunk. Map tasks store a chunk once, then an exchange by key stores
it once globally. Reading checks every chunk's key, every recipe's leaf, and all roots, so a lost, changed or swapped
chunk, recipe or part is an error.

Null texts count as empty; each document ends with the end id, so none is empty. Rows that repeat a doc_id are all
stored, in the order of their recipes; rows without a doc_id come first. An empty table gives an empty store. Other
columns are not read, whatever their names.
"""

from __future__ import annotations

import hashlib
import os
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import byte_symbols
from .common import buckets_for, byte_rows, fresh_path, id_and_text
from .hashing import U, pieces, range_hashes

WINDOW = 8
KEY = 16
ENTRY = KEY + 4


LONGEST = 64


class SegmentMemory:
    """Numbers by 96-bit hashes, in arrays with open addressing; at most five eighths of the slots are used."""

    def __init__(self, bits: int):
        self.bits, self.most, self.n = bits, 5 << (bits - 3), 0
        self.high, self.low = np.zeros(1 << bits, U), np.zeros(1 << bits, np.uint32)
        self.value = np.full(1 << bits, -1, np.int32)

    def find(self, high: np.ndarray, low: np.ndarray) -> np.ndarray:
        """The number of each hash, -1 where it has none."""
        out = np.full(len(high), -1, np.int64)
        left, slot = np.arange(len(high)), (high >> U(64 - self.bits)).astype(np.int64)
        while len(left):
            value = self.value[slot]
            same = (self.high[slot] == high[left]) & (self.low[slot] == low[left])
            out[left] = np.where(same, value, -1)
            on = (value >= 0) & ~same
            left, slot = left[on], (slot[on] + 1) & ((1 << self.bits) - 1)
        return out

    def put(self, high: np.ndarray, low: np.ndarray, value: np.ndarray) -> None:
        """Hashes that are not in yet, each once."""
        self.n += len(high)
        left, slot = np.arange(len(high)), (high >> U(64 - self.bits)).astype(np.int64)
        while len(left):
            free = np.flatnonzero(self.value[slot] < 0)
            free = free[np.unique(slot[free], return_index=True)[1]]
            at, who = slot[free], left[free]
            self.high[at], self.low[at], self.value[at] = high[who], low[who], value[who]
            on = np.ones(len(left), bool)
            on[free] = False
            left, slot = left[on], (slot[on] + 1) & ((1 << self.bits) - 1)


def blank_before(buf: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Whether white space of any script, in UTF-8, ends before each place."""
    one, two, three = (buf[np.maximum(at - k, 0)] for k in (1, 2, 3))
    found = ((one >= 9) & (one <= 13)) | ((one >= 28) & (one <= 32))
    found |= (two == 0xC2) & ((one == 0x85) | (one == 0xA0))
    found |= (three == 0xE1) & (two == 0x9A) & (one == 0x80)
    found |= (three == 0xE2) & (two == 0x80) & (((one >= 0x80) & (one <= 0x8A)) | (one == 0xA8) | (one == 0xA9) | (one == 0xAF))
    found |= (three == 0xE2) & (two == 0x81) & (one == 0x9F)
    return found | ((three == 0xE3) & (two == 0x80) & (one == 0x80))


class SegmentTokenizer:
    """The tokenizers library with a memory. Texts are cut before spaces that follow other than white space, where
    this kind of pre-tokenizer always cuts, and segments are looked up by hash, all of a block at once. Segments not
    remembered are laid end to end and go to the library as one text; its ids are told apart by the tokens that begin
    with a space, which only a segment's first does. First segments of a text, and segments over LONGEST bytes, which
    are not remembered, go to the library one by one; texts with white space before a space, or with a special token,
    go there whole. When its slots are used up, the memory starts anew, with more of them if a block needs them."""

    def __init__(self, path: str, width: int, bits: int = 22):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        added = self.library.get_added_tokens_decoder()
        self.special = re.compile(b"|".join(re.escape(t.content.encode()) for t in added.values()) or b"(?!)").search
        space = next(c for c, b in byte_symbols().items() if b == 32)
        vocabulary = self.library.get_vocab(with_added_tokens=True)
        self.begins_word = np.zeros(max(vocabulary.values()) + 1, bool)
        self.begins_word[[i for t, i in vocabulary.items() if t.startswith(space) and i not in added]] = True
        self.kind, self.bits = np.dtype(f"<u{width}"), bits
        self._forget()

    def _forget(self, room: int = 0) -> None:
        self.memory = SegmentMemory(max(self.bits, (2 * room).bit_length()))
        self.ids, self.edges, self.n = np.zeros(1 << 16, self.kind), np.zeros(1 << 16, np.int64), 1  # number 0: no ids

    def _encode(self, text: bytes) -> np.ndarray:
        return np.array(self.library.encode(text.decode("utf-8", "replace"), add_special_tokens=False).ids, self.kind)

    def _keep(self, ids: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Store the ids of some segments, end to end; their numbers."""
        used = int(self.edges[self.n])
        while used + len(ids) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        while self.n + len(sizes) >= len(self.edges):
            self.edges = np.concatenate([self.edges, np.zeros_like(self.edges)])
        self.ids[used : used + len(ids)] = ids
        self.edges[self.n + 1 : self.n + 1 + len(sizes)] = used + np.cumsum(sizes)
        self.n += len(sizes)
        return np.arange(self.n - len(sizes), self.n)

    def _one_by_one(self, buf: np.ndarray, begins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        found = [self._encode(buf[b : b + n].tobytes()) for b, n in zip(begins.tolist(), sizes.tolist())]
        return self._keep(np.concatenate([*found, np.zeros(0, self.kind)]), np.array([len(x) for x in found], np.int64))

    def _learn(self, buf: np.ndarray, begins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Numbers of segments that the memory lacks: those that begin with a space together, the others one by one."""
        out = np.zeros(len(begins), np.int64)
        spaced = buf[begins] == 32
        if spaced.any():
            ids = self._encode(pieces(buf, begins[spaced], sizes[spaced]).tobytes())
            starts = np.flatnonzero(self.begins_word[ids])
            if len(starts) == np.count_nonzero(spaced) and starts[0] == 0:
                out[spaced] = self._keep(ids, np.diff(np.append(starts, len(ids))))
            else:
                out[spaced] = self._one_by_one(buf, begins[spaced], sizes[spaced])
        out[~spaced] = self._one_by_one(buf, begins[~spaced], sizes[~spaced])
        return out

    def _whole(self, texts: list[bytes], buf: np.ndarray, starts: np.ndarray, spaces: np.ndarray) -> list[int]:
        """Texts that the library gets as they are."""
        inner = spaces[~np.isin(spaces, starts)] if len(spaces) else spaces
        found = set((np.searchsorted(starts, inner[blank_before(buf, inner)], side="right") - 1).tolist())
        if self.special(b"\n".join(texts)):
            found |= {k for k, t in enumerate(texts) if self.special(t)}
        return sorted(found)

    def encode_block(self, texts: list[bytes], end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts end to end, each followed by `end`, and the number of ids of each."""
        buf = np.frombuffer(b"".join(texts), np.uint8)
        starts = np.cumsum([0, *map(len, texts)])[:-1]
        spaces = np.flatnonzero(buf == 32)
        whole = self._whole(texts, buf, starts, spaces)
        if whole:
            spaces = spaces[~np.isin(np.searchsorted(starts, spaces, side="right") - 1, whole)]
        before = np.searchsorted(spaces, starts)
        begins = np.insert(spaces, before, starts)
        heads = before + np.arange(len(texts))
        sizes = np.diff(np.append(begins, len(buf)))
        number = np.zeros(len(begins), np.int64)
        known = (sizes > 0) & (sizes <= LONGEST)
        known[heads[whole]] = False
        wanted = np.flatnonzero(known)
        high, low = range_hashes(buf, begins[wanted], sizes[wanted])
        if self.memory.n + len(wanted) > self.memory.most:  # all that a block may add must have room
            room = len(np.unique(high))
            if self.memory.n + room > self.memory.most:
                self._forget(room)
        got = self.memory.find(high, low)
        while (new := np.flatnonzero(got < 0)).size:
            new = new[np.unique(high[new], return_index=True)[1]]
            self.memory.put(high[new], low[new], self._learn(buf, begins[wanted[new]], sizes[wanted[new]]).astype(np.int32))
            left = np.flatnonzero(got < 0)
            got[left] = self.memory.find(high[left], low[left])
        number[wanted] = got
        alone = np.flatnonzero((sizes > LONGEST) & ~known)
        extra = [self._encode(buf[b : b + n].tobytes()) for b, n in zip(begins[alone].tolist(), sizes[alone].tolist())]
        short = heads[whole][sizes[heads[whole]] <= LONGEST]
        extra += [self._encode(buf[b : b + n].tobytes()) for b, n in zip(begins[short].tolist(), sizes[short].tolist())]
        extra.append(end)
        edges = self.edges[: self.n + 1]
        number[alone], number[short] = self.n + np.arange(len(alone)), self.n + len(alone) + np.arange(len(short))
        number = np.insert(number, np.append(heads[1:], len(begins)), self.n + len(extra) - 1)
        pool = np.concatenate([self.ids[: edges[-1]], *extra])
        places = np.append(edges[:-1], edges[-1] + np.cumsum([0, *map(len, extra)])[:-1])
        lengths = np.append(np.diff(edges), [len(x) for x in extra])
        n = lengths[number]
        stops = np.cumsum(n)
        last = np.append(heads[1:], len(begins)) + np.arange(len(texts))
        return pieces(pool, places[number], n), np.diff(np.r_[0, stops[last]])


_TOKENIZERS: dict[tuple[str, int], SegmentTokenizer] = {}


def tokenizer_for(path: str, width: int) -> SegmentTokenizer:
    if (path, width) not in _TOKENIZERS:
        _TOKENIZERS[path, width] = SegmentTokenizer(path, width)
    return _TOKENIZERS[path, width]


def cut_points(ids: np.ndarray, sizes: np.ndarray, mean_bits: int, max_chunk: int) -> list[np.ndarray]:
    """For documents laid end to end, the ends of each document's chunks (relative to its start)."""
    mixed = (ids.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    mixed ^= mixed >> np.uint64(29)
    rolling = mixed.copy()
    for k in range(1, WINDOW):  # the weight of an id falls with its age, so that order counts
        rolling[k:] += mixed[:-k] * np.uint64(0x5851F42D4C957F2D * (2 * k + 1) & (2**64 - 1))
    rolling ^= rolling >> np.uint64(32)
    starts = np.cumsum(sizes) - sizes
    marks = np.flatnonzero((rolling & np.uint64((1 << mean_bits) - 1)) == 0)
    owner = np.searchsorted(starts, marks, side="right") - 1
    marks_in = marks - starts[owner] + 1
    good = (marks_in >= WINDOW) & (marks_in < sizes[owner])
    owner, marks_in = owner[good], marks_in[good]
    first = np.searchsorted(owner, np.arange(len(sizes) + 1))
    ends = []
    for k, n in enumerate(sizes.tolist()):
        cuts = [*marks_in[first[k] : first[k + 1]].tolist(), n]
        if max(np.diff([0, *cuts])) > max_chunk:
            cuts = [e for a, b in zip([0, *cuts], cuts) for e in [*range(a + max_chunk, b, max_chunk), b]]
        ends.append(cuts)
    return ends


def merkle(leaves: Iterator[bytes]) -> tuple[bytes, int]:
    """Root and number of leaves; holds one node per level."""
    levels: list[bytes | None] = []
    n = 0
    for node in leaves:
        n += 1
        for k, held in enumerate(levels):
            if held is None:
                levels[k] = node
                break
            node, levels[k] = hashlib.sha256(b"\x01" + held + node).digest(), None
        else:
            levels.append(node)
    root = b""
    for held in levels:
        if held is not None:
            root = hashlib.sha256(b"\x01" + held + root).digest() if root else held
    return root, n


def leaf_of(doc_id: int | None, n: int, recipe: bytes) -> bytes:
    return hashlib.sha256(b"\x00" + repr(doc_id).encode() + b"," + str(n).encode() + b"," + recipe).digest()


@dataclass(frozen=True)
class TokenStore:
    path: str
    width: int

    def chunks(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema(BODY).parquet(f"{self.path}/body").where("kind = 'chunk'").select("key", "n", "payload")

    def recipes(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema(RECIPES).parquet(f"{self.path}/recipes").where("entry = 'doc'")

    def manifest(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema(MANIFEST).parquet(f"{self.path}/manifest")


def open_store(spark: SparkSession, path: str) -> TokenStore:
    return TokenStore(path, spark.read.schema(ROOT).parquet(f"{path}/root").first()["width"])


MANIFEST = "part int, base long, n long, documents long, root binary"
ROOT = "width int, parts int, root binary"
BODY = "kind string, key binary, doc_id long, n long, payload binary"
RECIPES = "entry string, part int, doc_id long, local_start long, n long, recipe binary, leaf binary"


def write_store(
    docs: DataFrame,
    vocabulary: str,
    path: str | None = None,
    end_id: int = 2,
    mean_bits: int = 9,
    max_chunk: int = 4096,
    vocabulary_size: int = 50_257,
) -> TokenStore:
    spark = docs.sparkSession
    path = path or fresh_path(spark, "token-store")
    width = 2 if vocabulary_size <= 1 << 16 else 4

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok, seen = tokenizer_for(vocabulary, width), set()
        end = np.array([end_id], tok.kind)
        for ids, texts in byte_rows(batches, 12 << 20):
            flat, sizes = tok.encode_block(texts, end)
            stops = np.cumsum(sizes)
            kinds, keys, owners, counts, payloads = [], [], [], [], []
            for i, n, stop, ends in zip(ids, sizes.tolist(), stops.tolist(), cut_points(flat, sizes, mean_bits, max_chunk)):
                recipe, p = [], flat[stop - n : stop].tobytes()
                for a, b in zip([0, *ends], ends):
                    part = p[a * width : b * width]
                    key = hashlib.blake2b(part, digest_size=KEY).digest()
                    recipe.append(key + (b - a).to_bytes(4, "little"))
                    if key not in seen:
                        seen.add(key)
                        kinds.append("chunk"), keys.append(key), owners.append(None), counts.append(b - a), payloads.append(part)
                kinds.append("recipe"), owners.append(i), counts.append(n), payloads.append(b"".join(recipe))
                keys.append(hashlib.blake2b(repr(i).encode() + payloads[-1], digest_size=KEY).digest())
            yield pa.RecordBatch.from_arrays(
                [pa.array(kinds, pa.string()), pa.array(keys, pa.binary()), pa.array(owners, pa.int64()), pa.array(counts, pa.int64()), pa.array(payloads, pa.binary())],
                names=["kind", "key", "doc_id", "n", "payload"],
            )

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None
        for b in batches:
            keep = []
            for kind, key in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                keep.append(kind != "chunk" or key != last)
                last = key if kind == "chunk" else last
            yield b.filter(pa.array(keep, pa.bool_()))

    body = id_and_text(docs).mapInArrow(encode, BODY)
    (
        body.repartition(buckets_for(spark), "key")
        .sortWithinPartitions("kind", "key")
        .mapInArrow(once, BODY)
        .write.partitionBy("kind")
        .parquet(f"{path}/body")
    )
    recipes = spark.read.schema(BODY).parquet(f"{path}/body").where("kind = 'recipe'").select("doc_id", "n", "payload")

    def order(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, start = TaskContext.get().partitionId(), 0
        leaves: list[bytes] = []
        for b in batches:
            ids, ns, payloads = (c.to_pylist() for c in b.columns)
            mine = [leaf_of(*x) for x in zip(ids, ns, payloads)]
            leaves += mine
            starts = np.cumsum([start, *ns])
            start = int(starts[-1])
            yield _recipe_rows("doc", part, ids, starts[:-1].tolist(), ns, payloads, mine)
        if leaves:
            root, n = merkle(iter(leaves))
            yield _recipe_rows("part", part, [None], [start], [n], [b""], [root])

    (
        recipes.repartitionByRange(buckets_for(spark), F.col("doc_id").asc_nulls_first())
        .sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "payload")
        .mapInArrow(order, RECIPES)
        .write.parquet(f"{path}/recipes")
    )
    parts = (  # one row for each part, so as many as the exchange has tasks
        spark.read.schema(RECIPES).parquet(f"{path}/recipes").where("entry = 'part'").orderBy("part").collect()
    )
    base, rows = 0, []
    for p in parts:
        rows.append((p["part"], base, p["local_start"], p["n"], bytes(p["leaf"])))
        base += p["local_start"]
    spark.createDataFrame(rows, MANIFEST).coalesce(1).write.parquet(f"{path}/manifest")
    top = [(width, len(rows), merkle(r[4] for r in rows)[0])]
    spark.createDataFrame(top, ROOT).coalesce(1).write.parquet(f"{path}/root")
    return TokenStore(path, width)


def _recipe_rows(entry, part, ids, starts, ns, payloads, leaves) -> pa.RecordBatch:
    k = len(ids)
    return pa.RecordBatch.from_arrays(
        [pa.array([entry] * k), pa.array([part] * k, pa.int32()), pa.array(ids, pa.int64()), pa.array(starts, pa.int64()), pa.array(ns, pa.int64()), pa.array(payloads, pa.binary()), pa.array(leaves, pa.binary())],
        names=["entry", "part", "doc_id", "local_start", "n", "recipe", "leaf"],
    )


# ---- reading -------------------------------------------------------------------------------------------------------


def crc_shift(n_bytes: int) -> list[int]:
    """The linear map that n_bytes zero bytes apply to a crc32 register, as the images of its 32 bits."""
    if n_bytes not in _SHIFTS:
        if n_bytes == 1:
            step = []
            for bit in range(32):
                c = 1 << bit
                for _ in range(8):
                    c = (c >> 1) ^ (0xEDB88320 if c & 1 else 0)
                step.append(c)
            _SHIFTS[1] = step
        else:
            a, b = crc_shift(n_bytes // 2), crc_shift(n_bytes - n_bytes // 2)
            if len(_SHIFTS) > 50_000:
                _SHIFTS.clear()
            _SHIFTS[n_bytes] = [_apply(b, x) for x in a]
    return _SHIFTS[n_bytes]


_SHIFTS: dict[int, list[int]] = {}


def _apply(images: list[int], x: int) -> int:
    out, k = 0, 0
    while x:
        if x & 1:
            out ^= images[k]
        x >>= 1
        k += 1
    return out


def crc_join(first: int, second: int, second_bytes: int) -> int:
    return _apply(crc_shift(second_bytes), first) ^ second if second_bytes else first


def _places(store: TokenStore, spark: SparkSession) -> DataFrame:
    """(part, local_start, doc_id, n, k, key, chunk_n): every chunk of every recipe, leaves checked."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols: list[list] = [[] for _ in range(7)]
            for part, doc_id, start, n, recipe, leaf in zip(*(c.to_pylist() for c in b.columns)):
                if leaf != leaf_of(doc_id, n, recipe):
                    raise ValueError(f"the recipe of document {doc_id} does not match its leaf")
                for k in range(0, len(recipe), ENTRY):
                    row = (part, start, doc_id, n, k // ENTRY, recipe[k : k + KEY], int.from_bytes(recipe[k + KEY : k + ENTRY], "little"))
                    for c, v in zip(cols, row):
                        c.append(v)
            kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=["part", "local_start", "doc_id", "n", "k", "key", "chunk_n"])

    return store.recipes(spark).select("part", "doc_id", "local_start", "n", "recipe", "leaf").mapInArrow(
        run, "part int, local_start long, doc_id long, n long, k int, key binary, chunk_n long"
    )


def _checked_chunks(store: TokenStore, spark: SparkSession) -> DataFrame:
    """(key, crc): each stored chunk is read once, its key checked, its ids summed as 4-byte integers."""
    kind = f"<u{store.width}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys, payloads = b.column(0).to_pylist(), b.column(1).to_pylist()
            for k, p in zip(keys, payloads):
                if hashlib.blake2b(p, digest_size=KEY).digest() != k:
                    raise ValueError("a stored chunk does not match its key")
            crcs = [zlib.crc32(np.frombuffer(p, kind).astype("<u4").tobytes()) for p in payloads]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(crcs, pa.int64())], names=["key", "crc"])

    return store.chunks(spark).select("key", "payload").mapInArrow(run, "key binary, crc long")


def read_back(store: TokenStore, spark: SparkSession) -> DataFrame:
    """Per document, from the files alone: doc_id, start, n_tokens, ids_crc32.

    The roots are checked first. Each distinct chunk is read and summed once; a document's sum is joined from those of
    its chunks, so no ids move.
    """
    require_roots(store, spark)
    found = _places(store, spark).join(_checked_chunks(store, spark), "key", "left")
    grouped = found.groupBy("part", "local_start", "doc_id", "n").agg(
        F.sort_array(F.collect_list(F.struct("k", "crc", "chunk_n"))).alias("got")
    )
    based = grouped.join(F.broadcast(store.manifest(spark).select("part", "base")), "part").select(
        "doc_id", (F.col("base") + F.col("local_start")).alias("start"), "n", "got.crc", "got.chunk_n"
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sums = []
            for doc_id, n, crcs, ns in zip(*(b.column(i).to_pylist() for i in (0, 2, 3, 4))):
                if sum(ns) != n or None in crcs:
                    raise ValueError(f"document {doc_id} cannot be rebuilt from the store")
                total = crcs[0]
                for c, m in zip(crcs[1:], ns[1:]):
                    total = crc_join(total, c, 4 * m)
                sums.append(total)
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return based.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def reconstruct(store: TokenStore, spark: SparkSession) -> DataFrame:
    """(doc_id, start, ids): the ids themselves, rebuilt from recipes and chunks."""
    require_roots(store, spark)
    found = _places(store, spark).join(store.chunks(spark).select("key", "payload"), "key")
    grouped = found.groupBy("part", "local_start", "doc_id").agg(F.sort_array(F.collect_list(F.struct("k", "payload"))).alias("got"))
    based = grouped.join(F.broadcast(store.manifest(spark).select("part", "base")), "part").select(
        "doc_id", (F.col("base") + F.col("local_start")).alias("start"), "got.payload"
    )
    kind = f"<u{store.width}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = [np.frombuffer(b"".join(p), kind).tolist() for p in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[:2], pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "start", "ids"])

    return based.mapInArrow(run, "doc_id long, start long, ids array<int>")


def require_roots(store: TokenStore, spark: SparkSession) -> None:
    if not verify_roots(store, spark):
        raise ValueError(f"the recipes or parts of {store.path} do not match their Merkle roots")


def verify_roots(store: TokenStore, spark: SparkSession) -> bool:
    """Whether the leaves give every part's root, number of documents and ids, and the parts the store's root."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, total = None, 0
        levels: list[bytes] = []

        def row() -> pa.RecordBatch:
            root, leaves = merkle(iter(levels))
            kinds = (pa.int32(), pa.int64(), pa.int64(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip((part, total, leaves, root), kinds)], names=["part", "total", "leaves", "found"])

        for b in batches:
            for name, leaf, n in zip(*(c.to_pylist() for c in b.columns)):
                if name != part and levels:
                    yield row()
                    levels, total = [], 0
                part = name
                levels.append(leaf)
                total += n
        if levels:
            yield row()

    ordered = store.recipes(spark).select("part", "leaf", "n", "local_start").repartition(buckets_for(spark), "part")
    ordered = ordered.sortWithinPartitions("part", "local_start").select("part", "leaf", "n")
    found = ordered.mapInArrow(run, "part int, total long, leaves long, found binary")
    rows = store.manifest(spark).join(found, "part", "full").orderBy("part").collect()  # one row for each part
    base = 0
    for r in rows:
        if r["root"] is None or r["root"] != r["found"] or (r["n"], r["documents"], r["base"]) != (r["total"], r["leaves"], base):
            return False
        base += r["n"]
    top = spark.read.schema(ROOT).parquet(f"{store.path}/root").first()
    return top is not None and top["parts"] == len(rows) and merkle(bytes(r["root"]) for r in rows)[0] == bytes(top["root"])
