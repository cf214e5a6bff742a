"""Benchmark decontamination with one Aho-Corasick automaton.

Every window of ten consecutive words of a normalised test item (or the whole item, if shorter) is a pattern; the
automaton, over numbers of words, reads each normalised document once. Matches are runs of word numbers and, for
documents with hits, spans of character offsets in the original text. A worker builds the automaton once and keeps it.

The items are broadcast, and their size is checked first: `max_bytes` bounds the texts of one automaton. A test set
beyond that is cut into parts of that size; the documents pass the parts' automata one after the other, written in
between, so that a worker never holds more than one, and each adds its hits to those found before.

Null or wordless texts and items have no words and match nothing. Repeated items all count, as one if they share an
item_id; items without an id are left out. Repeated rows, and rows without a doc_id, are each reported. Empty tables
give empty results (no documents) or documents without hits (no items). Other columns of docs are not read by the
report, and kept as they are by without_contaminated, whatever their names.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator
from itertools import repeat

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD_BYTES, id_and_text, small, written

MAX_BYTES = 64 << 20
WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")
SCHEMA = "doc_id long, n_words long, hit_words array<int>, item_ids array<string>, spans array<struct<start:int,stop:int>>"
BETWEEN = "doc_id long, text string, hit_words array<int>, item_ids array<string>"
ARROW = pa.schema(
    [
        ("doc_id", pa.int64()),
        ("n_words", pa.int64()),
        ("hit_words", pa.list_(pa.int32())),
        ("item_ids", pa.list_(pa.string())),
        ("spans", pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))),
    ]
)


def normalised(text: bytes) -> list[bytes]:
    return text.translate(WORD_BYTES).split()


class Matcher:
    """One Aho-Corasick automaton over the numbers of the items' words; a word that no item holds has the number 0."""

    def __init__(self, items: list[tuple[str, bytes]], width: int):
        import ahocorasick

        self.numbers: dict[bytes, int] = {}
        found: dict[tuple[int, ...], list[str]] = {}
        for item_id, text in items:
            words = [self.numbers.setdefault(w, len(self.numbers) + 1) for w in normalised(text)]
            n = min(width, len(words))
            for i in range(len(words) - n + 1) if n else ():
                held = found.setdefault(tuple(words[i : i + n]), [])
                if not held or held[-1] != item_id:
                    held.append(item_id)
        self.automaton = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
        for key, ids in found.items():
            self.automaton.add_word(key, (len(key), ids))
        self.empty = not found
        if found:
            self.automaton.make_automaton()

    def scan(self, words: list[bytes]) -> tuple[set[int], set[str]]:
        """Word numbers inside any occurrence, and the items that occur, from one pass over the words."""
        hit: set[int] = set()
        items: set[str] = set()
        get = self.numbers.get
        for end, (n, ids) in self.automaton.iter(tuple(map(get, words, repeat(0)))) if words and not self.empty else ():
            hit.update(range(end + 1 - n, end + 1))
            items.update(ids)
        return hit, items


def original_spans(text: bytes, hit: list[int]) -> list[dict]:
    """Character offsets in the original text of each maximal run of hit words."""
    wanted, spans, last = set(hit), [], -2
    chars = byte = 0
    for k, m in enumerate(WORD.finditer(text)):
        if k in wanted:
            chars += len(text[byte : m.start()].decode("utf-8", "replace"))
            start, byte = chars, m.start()
            chars += len(text[byte : m.end()].decode("utf-8", "replace"))
            byte = m.end()
            if k == last + 1:
                spans[-1]["stop"] = chars
            else:
                spans.append({"start": start, "stop": chars})
            last = k
    return spans


def parts_of(benchmark: DataFrame, max_bytes: int) -> list[list[tuple[str, bytes]]]:
    """The items in parts of bounded size: one part, unless the test set is larger than max_bytes."""
    parts: list[list[tuple[str, bytes]]] = [[]]
    held = 0
    rows = benchmark.where(F.col("text").isNotNull() & F.col("item_id").isNotNull()).select(
        F.col("item_id").cast("string"), F.encode("text", "utf-8")
    )
    for item_id, text in rows.orderBy("item_id").toLocalIterator():  # a test set, part by part of its table
        if held + len(text) > max_bytes and parts[-1]:
            parts.append([])
            held = 0
        parts[-1].append((item_id, bytes(text)))
        held += len(text)
    return parts


_MACHINES: dict[tuple[str, int], Matcher] = {}


class SharedItems:
    """A broadcast part of the items, with a name of its own by which a worker keeps the automaton it has built."""

    def __init__(self, spark: SparkSession, part: list[tuple[str, bytes]], width: int):
        self.items, self.key = spark.sparkContext.broadcast(part), (uuid.uuid4().hex, width)

    def machine(self) -> Matcher:
        if self.key not in _MACHINES:
            _MACHINES.clear()
            _MACHINES[self.key] = Matcher(self.items.value, self.key[1])
        return _MACHINES[self.key]


def find_hits(docs: DataFrame, benchmark: DataFrame, width: int = 10, max_bytes: int = MAX_BYTES) -> DataFrame:
    """doc_id, n_words, hit_words, item_ids, spans (in the original text) for every document row."""
    spark = docs.sparkSession
    rows = id_and_text(docs)
    parts = parts_of(benchmark, max_bytes)
    for k, part in enumerate(parts):
        last = k == len(parts) - 1
        rows = rows.mapInArrow(_reader(SharedItems(spark, part, width), last), SCHEMA if last else BETWEEN)
        rows = rows if last else written(rows, "hits")
    return rows


def _reader(shared: SharedItems, last: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = shared.machine()
        for whole in batches:
            for b in small([whole]):
                ids, texts = b.column(0), b.column(1).cast(pa.binary()).to_pylist()
                before = [c.to_pylist() for c in b.columns[2:4]] if b.num_columns > 2 else [[()] * len(b)] * 2
                words = [normalised(t) for t in texts]
                found = [machine.scan(w) for w in words]
                hits, items = ([sorted({*old, *new[at]}) for old, new in zip(before[at], found)] for at in (0, 1))
                columns = [pa.array(hits, ARROW.field(2).type), pa.array(items, ARROW.field(3).type)]
                if last:
                    spans = pa.array([original_spans(t, h) if h else [] for t, h in zip(texts, hits)], ARROW.field(4).type)
                    yield pa.RecordBatch.from_arrays([ids, pa.array(map(len, words), pa.int64()), *columns, spans], schema=ARROW)
                else:
                    yield pa.RecordBatch.from_arrays([ids, b.column(1), *columns], names=["doc_id", "text", "hit_words", "item_ids"])

    return run


def decontaminate(docs: DataFrame, benchmark: DataFrame, width: int = 10) -> DataFrame:
    """The report of each document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, spans."""
    return find_hits(docs, benchmark, width).select(
        "doc_id",
        "n_words",
        F.size("hit_words").cast("long").alias("n_hit"),
        F.size("item_ids").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "item_ids"), 256).alias("items_sha256"),
        (F.size("hit_words") > 0).alias("contaminated"),
        "spans",
    )


def without_contaminated(docs: DataFrame, benchmark: DataFrame, width: int = 10, max_bytes: int = MAX_BYTES) -> DataFrame:
    """The rows of docs, with all their columns, that hold no window of any item."""
    spark = docs.sparkSession
    at = docs.columns.index("text")
    parts = parts_of(benchmark, max_bytes)

    def filtering(shared: SharedItems):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            machine = shared.machine()
            for batch in small(batches):
                words = (normalised(t or b"") for t in batch.column(at).cast(pa.binary()).to_pylist())
                clean = [not machine.scan(w)[0] for w in words]
                yield batch.filter(pa.array(clean, pa.bool_()))

        return run

    for k, part in enumerate(parts):
        docs = docs.mapInArrow(filtering(SharedItems(spark, part, width)), docs.schema)
        docs = docs if k == len(parts) - 1 else written(docs, "clean")
    return docs
