"""Licence scan by template-markup matching.

A template is licence wording with marked regions: `<<beginOptional>> ... <<endOptional>>` may be left out, and
`<<var;name=X;min=A;max=B>>` may be replaced by A to B words of any kind. Each template becomes a token automaton
(states over words; optional regions are skips, replaceable ones are bounded chains of any-word steps). A text is
accepted where the mandatory wording stands word for word.

Null and wordless texts have no matches. Matches may overlap; every start counts once for a template. Every row is
reported by itself, so repeated rows, repeated ids and rows without a doc_id are too; an empty table gives an empty
result. Other columns are not read, whatever their names.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import WORD_BYTES, byte_rows, id_and_text

#: The base phrases and their labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}

#: Labels of the method's own and their templates.
TEMPLATES = {
    "apache-2.0": "licensed under the apache license <<beginOptional>> version <<endOptional>> 2.0",
    "bsd": "redistribution and use in source and binary forms <<beginOptional>> with or without modification <<endOptional>> are permitted",
    "cc-by-nc": "<<beginOptional>> licensed under <<endOptional>> cc by nc",
    "cc-by-sa": "<<beginOptional>> licensed under <<endOptional>> cc by sa",
    "copyright-notice": "copyright <<var;name=holder;min=1;max=8>> all rights reserved",
    "gpl-3.0": "licensed under the <<beginOptional>> gnu <<endOptional>> general public license"
    " <<beginOptional>> as published by the free software foundation <<endOptional>> version 3",
    "mit": "<<beginOptional>> released <<endOptional>> under the mit license",
    "mit-text": "permission is hereby granted free of charge to any person obtaining a copy of"
    " <<var;name=software;min=1;max=12>> to deal in the software without restriction",
}

SCHEMA = (
    "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string,"
    " score double, matches array<struct<label:string,start:int,stop:int>>"
)
ARROW = pa.schema(
    [
        ("doc_id", pa.int64()),
        ("n_words", pa.int64()),
        ("n_base", pa.int64()),
        ("first_word", pa.int64()),
        ("last_word", pa.int64()),
        ("base_labels", pa.string()),
        ("labels", pa.string()),
        ("score", pa.float64()),
        ("matches", pa.list_(pa.struct([("label", pa.string()), ("start", pa.int32()), ("stop", pa.int32())]))),
    ]
)
MARK = re.compile(r"<<([^>]*)>>")


class TokenAutomaton:
    """States 0..n; `word[s]` maps a word to the next state, `any_word[s]` takes any word, `skip[s]` needs none."""

    def __init__(self, markup: str):
        self.word: list[dict[bytes, int]] = [{}]
        self.any_word: list[int | None] = [None]
        self.skip: list[list[int]] = [[]]
        self.mandatory = 0
        at, opened, last = 0, [], 0
        for m in [*MARK.finditer(markup), None]:
            for w in markup[last : m.start() if m else None].encode().translate(WORD_BYTES).split():
                nxt = self._state()
                self.word[at][w] = nxt
                self.mandatory += not opened
                at = nxt
            if m is None:
                break
            last, kind = m.end(), m[1].split(";")
            if kind[0] == "beginOptional":
                opened.append(at)
            elif kind[0] == "endOptional":
                end = self._state()
                self.skip[at].append(end)
                self.skip[opened.pop()].append(end)
                at = end
            elif kind[0] == "var":
                given = dict(x.split("=", 1) for x in kind[1:])
                low, high = int(given.get("min", 1)), int(given.get("max", 1))
                steps = [at]
                for _ in range(high):
                    nxt = self._state()
                    self.any_word[steps[-1]] = nxt
                    steps.append(nxt)
                end = self._state()
                for s in steps[low:]:
                    self.skip[s].append(end)
                at = end
            else:
                raise ValueError(f"unknown mark {kind[0]}")
        if opened:
            raise ValueError("an optional region is not closed")
        if not self.mandatory:
            raise ValueError("a template needs mandatory wording")
        self.final = at
        self.closed = [self._closure(s) for s in range(len(self.word))]
        self.starts = {w for s in self.closed[0] for w in self.word[s]}
        if any(self.any_word[s] is not None for s in self.closed[0]):
            raise ValueError("a template must not begin with a replaceable region")

    def _state(self) -> int:
        self.word.append({})
        self.any_word.append(None)
        self.skip.append([])
        return len(self.word) - 1

    def _closure(self, s: int) -> frozenset[int]:
        found, todo = {s}, [s]
        while todo:
            for t in self.skip[todo.pop()]:
                if t not in found:
                    found.add(t)
                    todo.append(t)
        return frozenset(found)

    def accept(self, words: list[bytes], at: int) -> int | None:
        """End of the shortest match that starts with the word at `at`, or None."""
        now = self.closed[0]
        for k in range(at, len(words)):
            after: set[int] = set()
            for s in now:
                if (t := self.word[s].get(words[k])) is not None:
                    after |= self.closed[t]
                if (t := self.any_word[s]) is not None:
                    after |= self.closed[t]
            if self.final in after:
                return k + 1
            if not after:
                return None
            now = after
        return None


class LicenceMatcher:
    def __init__(self, base: dict[str, str] = BASE, templates: dict[str, str] = TEMPLATES):
        self.machines = [(label, True, TokenAutomaton(p)) for p, label in base.items()]
        self.machines += [(label, False, TokenAutomaton(t)) for label, t in templates.items()]
        self.by_start: dict[bytes, list[int]] = {}
        for k, (_, _, a) in enumerate(self.machines):
            for w in a.starts:
                self.by_start.setdefault(w, []).append(k)

    def row(self, doc_id: int, text: bytes) -> tuple:
        words = text.translate(WORD_BYTES).split()
        begins = self.by_start
        base_at: list[int] = []
        base_labels: set[str] = set()
        labels: set[str] = set()
        matches: list[dict] = []
        best = 0
        for i in [i for i, w in enumerate(words) if w in begins]:
            for k in begins[words[i]]:
                label, is_base, machine = self.machines[k]
                if (stop := machine.accept(words, i)) is not None:
                    if is_base:
                        base_at.append(i)
                        base_labels.add(label)
                    labels.add(label)
                    matches.append({"label": label, "start": i, "stop": stop})
                    best = max(best, machine.mandatory)
        return (
            doc_id,
            len(words),
            len(base_at),
            min(base_at, default=None),
            max(base_at, default=None),
            ",".join(sorted(base_labels)),
            ",".join(sorted(labels)),
            best / (best + 2.0),
            matches,
        )


def license_scan(docs: DataFrame, base: dict[str, str] = BASE, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """One row per document: words, places of the base phrases, labels, score and all matches as word ranges.

    The score is m / (m + 2) for the longest matched wording of m mandatory words, 0 without a match.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = LicenceMatcher(base, templates)
        for ids, texts in byte_rows(batches):
            rows = [matcher.row(i, t) for i, t in zip(ids, texts)]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), ARROW)], schema=ARROW)

    return id_and_text(docs).mapInArrow(run, SCHEMA)
