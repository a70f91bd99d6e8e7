"""License scans by template markup compiled to token automata.

A template is wording with two kinds of marked regions: `{? ... ?}` may be left out, `{*n}` stands for up
to n words of any kind, and `{a|b|c}` for one of the words listed. It is compiled to an automaton over
words; a text is accepted where all mandatory words stand in order with nothing but such regions between.
The automaton runs only from words that can begin a template, and only in texts that hold the template's
longest run of mandatory words, so an ordinary text costs one byte translation and one split.

Words: the text's UTF-8 bytes with A-Z lower-cased; 0-9, a-z and all bytes from 0x80 on make words.

Defined results: a null or empty text has no words, no label and score 0; ties and repeated rows get equal
results; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The base phrases and their labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}

#: Public licence notices and licence texts as templates; a label may have several, told apart by what stands behind `#`.
TEMPLATES = {
    "apache-2.0": "{licensed|released|distributed|available} under the apache license {? version ?} 2 0",
    "cc-by-4.0": "licensed under {? a creative commons attribution ?} cc by 4 0",
    "cc-by-nc-4.0": "licensed under {? a creative commons attribution noncommercial ?} cc by nc 4 0",
    "gpl-3.0": "licensed under {? the terms of ?} the gnu general public license {? as published by the free software foundation ?} {? either ?} version 3",
    "gpl-3.0#header": "under the terms of the gnu general public license as published by the free software foundation {? either ?} version 3 {? of the license ?} {? or {? at your option ?} any later version ?}",
    "gpl-2.0#header": "under the terms of the gnu general public license as published by the free software foundation {? either ?} version 2 {? of the license ?} {? or {? at your option ?} any later version ?}",
    "lgpl#header": "under the terms of the gnu {lesser|library} general public license as published by the free software foundation",
    "cc-by-4.0#notice": "licensed under {a|the} creative commons attribution 4 0 {? international ?} {license|licence}",
    "cc-by-nc-4.0#notice": "licensed under {a|the} creative commons attribution {noncommercial|non} {? commercial ?} 4 0 {? international ?} {license|licence}",
    "cc-by-sa-4.0#notice": "licensed under {a|the} creative commons attribution {sharealike|share} {? alike ?} 4 0 {? international ?} {license|licence}",
    "apache-2.0#header": "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license",
    "mpl-2.0#header": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "mit-notice": "{licensed|released|distributed|available} under the {? terms of the ?} mit license",
    "mit": "permission is hereby granted free of charge to any person obtaining a copy of this {*6} and associated documentation files {? the {*3} ?} to deal in the {*3} without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the {*3} and to permit persons to whom the {*3} is furnished to do so subject to the following conditions",
    "isc": "permission to use copy modify and {? or ?} distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "bsd": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met {*2} redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
}

_WORD_BYTES = bytes(b if 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 else b + 32 if 0x41 <= b <= 0x5A else 0x20 for b in range(256))
_MARK = re.compile(r"\{\?|\?\}|\{\*(\d+)\}|\{([^{}?*]+)\}|([^\s{}]+)")


@dataclass
class Automaton:
    """States are positions between items; an item is a set of words, or None for any word."""

    items: list[frozenset[bytes] | None] = field(default_factory=list)
    skips: dict[int, set[int]] = field(default_factory=dict)
    anchor: bytes = b""

    def closure(self, states: set[int]) -> set[int]:
        todo, seen = list(states), set(states)
        while todo:
            for nxt in self.skips.get(todo.pop(), ()):
                if nxt not in seen:
                    seen.add(nxt)
                    todo.append(nxt)
        return seen

    @property
    def first_words(self) -> frozenset[bytes]:
        return frozenset().union(*(self.items[s] or () for s in self.closure({0}) if s < len(self.items)))

    def ends(self, words: list[bytes], start: int) -> int | None:
        """Where the shortest match that begins at start ends, else None."""
        now, final = self.closure({0}), len(self.items)
        for at in range(start, len(words) + 1):
            if final in now:
                return at
            if at == len(words) or not now:
                return None
            now = self.closure({s + 1 for s in now if s < final and (self.items[s] is None or words[at] in self.items[s])})
        return None


def compile_template(markup: str) -> Automaton:
    made, opened, run, best, depth = Automaton(), [], [], [], 0
    for m in _MARK.finditer(markup):
        here = len(made.items)
        if m[0] == "{?":
            opened.append(here)
        elif m[0] == "?}":
            made.skips.setdefault(opened.pop(), set()).add(here)
        elif m[1]:
            for k in range(int(m[1])):
                made.items.append(None)
                made.skips.setdefault(here + k, set()).add(here + int(m[1]))
        else:
            made.items.append(frozenset(w.strip().encode() for w in (m[2] or m[3]).split("|")))
        if m[3] and not opened:
            run.append(m[3].encode())
            best = max(best, run, key=len).copy()
        else:
            run = []
    if opened:
        raise ValueError("an optional region isn't closed")
    if not made.items or None in (made.items[s] for s in made.closure({0}) if s < len(made.items)) or len(made.items) in made.closure({0}):
        raise ValueError("a template begins with words that it names, and has mandatory ones")
    made.anchor = b" " + b" ".join(best) + b" " if best else b""
    return made


def template_regex(markup: str) -> str:
    """The same language as a regular expression over words that each have a space behind them."""
    out = ""
    for m in _MARK.finditer(markup):
        out += "(?:" if m[0] == "{?" else ")?" if m[0] == "?}" else f"(?:[^ ]+ ){{0,{m[1]}}}" if m[1] else f"(?:{m[2]}) " if m[2] else f"{m[3]} "
    return out


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(_WORD_BYTES).split()


class Scanner:
    def __init__(self, templates: dict[str, str]):
        self.automata = [(name.partition("#")[0], compile_template(t)) for name, t in sorted(templates.items())]
        self.base = [(f" {p} ".encode(), label) for p, label in BASE.items()]

    def scan(self, text: str | None) -> dict:
        words = words_of(text)
        line = b" " + b" ".join(words) + b" "
        starts, base, labels, spans = [], set(), set(), []
        for phrase, label in self.base:
            at = line.find(phrase)
            if at >= 0:
                base.add(label)
            place = line.count(b" ", 0, max(at, 0))
            while at >= 0:
                starts.append(place)
                last, at = at, line.find(phrase, at + 1)
                place += line.count(b" ", last, max(at, last))  # from the last place on: linear in the text
        for label, auto in self.automata:
            if auto.anchor in line:
                first = auto.first_words
                for at, word in enumerate(words):
                    if word in first and (end := auto.ends(words, at)) is not None:
                        labels.add(label)
                        spans.append({"label": label, "first": at, "end": end})
        return {
            "n_words": len(words), "n_base": len(starts), "first_word": min(starts, default=None), "last_word": max(starts, default=None),
            "base_labels": ",".join(sorted(base)), "labels": ",".join(sorted(base | labels)), "score": 1.0 if labels else 0.5 if base else 0.0, "spans": spans,
        }


_SCHEMA = "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans array<struct<label: string, first: long, end: long>>"
_ARROW = pa.schema([
    ("doc_id", pa.int64()), *((c, pa.int64()) for c in ("n_words", "n_base", "first_word", "last_word")), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()),
    ("spans", pa.list_(pa.struct([("label", pa.string()), ("first", pa.int64()), ("end", pa.int64())]))),
])


def scan_documents(docs: DataFrame, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """A row per document: word count, places of the base phrases, labels, score and the spans that templates accepted. Narrow: nothing is shuffled."""

    def scan_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(templates)
        for batch in batches:
            ids = batch.column(0).to_pylist()
            yield pa.RecordBatch.from_pylist([{"doc_id": d} | scanner.scan(batch.column(1)[i].as_py()) for i, d in enumerate(ids)], _ARROW)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(scan_batches, _SCHEMA)


def oracle_sql() -> str:
    """DuckDB: the base places by lists, the templates by regular expressions."""
    phrases = {p: p.split() for p in BASE}
    hits = {p: " AND ".join(f"w[i + {k + 1}] = '{x}'" for k, x in enumerate(ws)) for p, ws in phrases.items()}
    any_hit = " OR ".join(f"({h})" for h in hits.values())
    base = ", ".join(f"CASE WHEN len(list_filter(spots, lambda i: {hits[p]})) > 0 THEN '{BASE[p]}' END" for p in BASE)
    more = ", ".join(f"CASE WHEN regexp_matches(line, ' {template_regex(t)}') THEN '{name.partition('#')[0]}' END" for name, t in TEMPLATES.items())
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return rf"""
WITH tokens AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{upper}', '{upper.lower()}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), lines AS (SELECT doc_id, w, ' ' || array_to_string(w, ' ') || ' ' AS line, range(len(w)) AS spots FROM tokens),
found AS (SELECT doc_id, w, list_filter(spots, lambda i: {any_hit}) AS places, [{base}] AS base, [{more}] AS more,
  {' + '.join(f'len(list_filter(spots, lambda i: {h}))' for h in hits.values())} AS n_base FROM lines)
SELECT doc_id, len(w) AS n_words, n_base, list_min(places) AS first_word, list_max(places) AS last_word,
  coalesce(array_to_string(list_sort(list_filter(base, lambda x: x IS NOT NULL)), ','), '') AS base_labels,
  coalesce(array_to_string(list_sort(list_distinct(list_filter(list_concat(base, more), lambda x: x IS NOT NULL))), ','), '') AS labels,
  CASE WHEN len(list_filter(more, lambda x: x IS NOT NULL)) > 0 THEN 1.0::DOUBLE WHEN n_base > 0 THEN 0.5::DOUBLE ELSE 0.0::DOUBLE END AS score
FROM found"""
