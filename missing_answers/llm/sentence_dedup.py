"""Substring dedup over sliding sentence spans.

A text is cut after the ends of sentences and clauses and at line breaks, without losing a byte; pieces of fewer than
`LEAST` words go with the next, and such a piece is a sentence below. Every run of `run` consecutive sentences is hashed
to 64 bits. Occurrences are ordered by (doc_id, text hash, sentence number); all but the first of a repeated
run lose their sentences. Map tasks keep the first occurrence of a run in a block and settle the others at once, so a
run of any frequency reaches the exchange once per block.

Null counts as empty, and an empty text has no sentences. Rows that repeat a doc_id are documents of their own, told
apart by their texts; rows that repeat id and text are one document. Rows without a doc_id take no part and lose
nothing. Documents never leave; other columns are not read, whatever their names.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import buckets_for, id_and_text, keyed_rows
from .hashing import BASE, U, mix

RUN = 3
LEAST = 4  # sentences of a word or two often stand side by side by chance
CUT = re.compile(rb"[.!?,;:]+[ \t]+|[ \t]*\n\s*")
SCHEMA = "bucket int, doc_id long, text_key long, blob binary"
ARROW = pa.schema([("bucket", pa.int32()), ("doc_id", pa.int64()), ("text_key", pa.int64()), ("blob", pa.binary())])
ENTRY = np.dtype([("hash", "<u8"), ("doc_id", "<i8"), ("text_key", "<i8"), ("at", "<i4")])
PLACE = ["doc_id", "text_key", "at"]


def sentences(text: bytes) -> list[bytes]:
    """Pieces that join to the text; each ends with what separates it from the next."""
    out, start, at, words = [], 0, 0, 0
    for m in CUT.finditer(text):
        words += len(text[at : m.end()].split())
        at = m.end()
        if words >= LEAST:
            out.append(text[start:at])
            start, words = at, 0
    if start < len(text):
        out.append(text[start:])
    return out


def _sentence_hash(s: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(b" ".join(s.split()), digest_size=8).digest(), "little")


def run_hashes(text: bytes, run: int) -> np.ndarray:
    """Hash of the run that begins at each sentence but the last few."""
    pieces = sentences(text)
    if len(pieces) < run:
        return np.zeros(0, U)
    one = np.array([_sentence_hash(p) for p in pieces], U)
    n = len(pieces) - run + 1
    total = np.zeros(n, U)
    for k in range(run):
        total += one[k : k + n] * U(pow(BASE, 2 * k + 1, 1 << 64))
    return mix(total)


def _first_of(found: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The occurrences that are first of their run, and the others."""
    found = found[np.lexsort((found["at"], found["text_key"], found["doc_id"], found["hash"]))]
    first = np.append(True, found["hash"][1:] != found["hash"][:-1])[: len(found)]
    return found[first], found[~first]


def _marks(later: np.ndarray, buckets: int) -> pa.RecordBatch:
    """Settled occurrences as rows: a document and the packed numbers of the sentences that begin a repeated run."""
    later = later[np.lexsort((later["at"], later["text_key"], later["doc_id"]))]
    docs, keys, at = (later[c].copy() for c in PLACE)
    new = np.ones(len(docs), bool)
    new[1:] = (docs[1:] != docs[:-1]) | (keys[1:] != keys[:-1])
    starts = np.flatnonzero(new)
    stops = np.append(starts[1:], len(docs)).astype(np.int64)[: len(starts)]
    blobs = [at[a:b].tobytes() for a, b in zip(starts.tolist(), stops.tolist())]
    columns = [pa.array((docs[starts] % buckets).astype(np.int32)), pa.array(docs[starts]), pa.array(keys[starts]), pa.array(blobs, pa.binary())]
    return pa.RecordBatch.from_arrays(columns, schema=ARROW)


def _keyed(docs: DataFrame) -> DataFrame:
    return id_and_text(docs).withColumn("text_key", F.xxhash64("text"))


def repeated_runs(docs: DataFrame, run: int = RUN) -> DataFrame:
    """(doc_id, text_key, blob): sentence numbers at which a non-first repeated run begins, several rows per document."""
    spark = docs.sparkSession
    buckets = 4 * buckets_for(spark)

    def spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, keys, texts in keyed_rows(batches):
            got = [run_hashes(t, run) for t in texts]
            sizes = [len(g) for g in got]
            found = np.zeros(sum(sizes), ENTRY)
            found["hash"] = np.concatenate(got)
            found["doc_id"], found["text_key"] = np.repeat(np.array(ids, np.int64), sizes), np.repeat(np.array(keys, np.int64), sizes)
            found["at"] = np.concatenate([np.arange(n, dtype=np.int32) for n in sizes])
            found, later = _first_of(found)
            if len(later):
                yield _marks(later, buckets)
            bucket = (found["hash"] % U(buckets)).astype(np.int32)
            order = np.argsort(bucket, kind="stable")
            found, bucket = found[order], bucket[order]
            edge = np.searchsorted(bucket, np.arange(buckets + 1))
            here = np.flatnonzero(np.diff(edge))
            blobs = [found[a:b].tobytes() for a, b in zip(edge[here], edge[here + 1])]
            none = pa.nulls(len(here), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(here.astype(np.int32)), none, none, pa.array(blobs, pa.binary())], schema=ARROW)

    def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: list[np.ndarray] = []
        for b in batches:
            packed = b.column(1).is_null()
            settled = b.filter(pa.compute.invert(packed))
            if len(settled):
                yield settled
            parts += [np.frombuffer(blob, ENTRY) for blob in b.filter(packed).column(3).to_pylist()]
        if parts:
            later = _first_of(np.concatenate(parts))[1]
            for k in range(0, len(later), 200_000):
                yield _marks(later[k : k + 200_000], buckets)

    named = _keyed(docs).where("doc_id IS NOT NULL").select("doc_id", "text", "text_key")
    exchanged = named.mapInArrow(spans, SCHEMA).repartition(buckets_for(spark), "bucket")
    return exchanged.mapInArrow(settle, SCHEMA).select("doc_id", "text_key", "blob")


def sentence_dedup(docs: DataFrame, run: int = RUN, with_text: bool = True) -> DataFrame:
    """One row per document: doc_id, n_sentences, n_removed (sentences), n_spans, removed_bytes, kept_sha256, kept_text."""
    gone = repeated_runs(docs, run).groupBy("doc_id", "text_key").agg(F.collect_list("blob").alias("blobs"))
    both = _keyed(docs).join(gone, ["doc_id", "text_key"], "left").select("doc_id", "text", "blobs")
    schema = "doc_id long, n_sentences long, n_removed long, n_spans long, removed_bytes long, kept_sha256 string" + ", kept_text string" * with_text

    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for doc_id, text, blobs in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist(), b.column(2).to_pylist()):
                pieces = sentences(text)
                drop = np.zeros(len(pieces) + run, bool)
                for blob in blobs or ():
                    for k in range(run):
                        drop[np.frombuffer(blob, np.int32) + k] = True
                drop = drop[: len(pieces)]
                kept = b"".join(p for p, d in zip(pieces, drop.tolist()) if not d) if drop.any() else text
                spans = int(np.count_nonzero(drop & ~np.r_[False, drop[:-1]])) if len(drop) else 0
                row = (doc_id, len(pieces), int(drop.sum()), spans, len(text) - len(kept), hashlib.sha256(kept).hexdigest())
                rows.append((*row, kept.decode("utf-8", "replace")) if with_text else row)
            kinds = [pa.int64()] * 5 + [pa.string()] * (1 + with_text)
            if rows:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=[x.split()[0] for x in schema.split(", ")]
                )

    return both.mapInArrow(remove, schema)
