"""Short licence notices in texts, found with a bounded number of edits.

A notice that may have e edits is split into e + 1 pieces: one of them must occur exactly (pigeonhole principle). One
Aho-Corasick automaton looks for the pieces of all notices in a single pass over each text. Around every hit lies
the window in which the whole notice would be; the windows of a notice that overlap are one, and in
each the regex library matches the notice with at most e errors. It gives the span and the edits.
"""

from __future__ import annotations

from bisect import bisect
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents

#: Public one-line notices; matched without regard to case.
NOTICES = {
    "apache-2.0": "licensed under the apache license, version 2.0",
    "mit": "released under the mit license",
    "mit-grant": "permission is hereby granted, free of charge, to any person obtaining a copy",
    "gpl-3.0": "licensed under the gnu general public license, version 3",
    "gpl-2.0": "licensed under the gnu general public license, version 2",
    "lgpl": "gnu lesser general public license",
    "agpl-3.0": "gnu affero general public license",
    "mpl-2.0": "subject to the terms of the mozilla public license, v. 2.0",
    "bsd": "redistribution and use in source and binary forms",
    "cc-by-nc-4.0": "licensed under cc by-nc 4.0",
    "cc-by-sa-4.0": "licensed under cc by-sa 4.0",
    "cc-by-4.0": "licensed under cc by 4.0",
    "cc0": "to the extent possible under law, the author has waived all copyright",
    "all-rights-reserved": "all rights reserved",
    "spdx": "spdx-license-identifier:",
}
SPAN = "doc_id long, notice string, begin_char int, end_char int, edits int"


def allowed_edits(notice: str) -> int:
    """One edit for each 12 characters."""
    return len(notice) // 12


def split_seeds(notice: str, edits: int) -> list[tuple[int, str]]:
    """edits + 1 pieces of nearly equal length, with their offsets."""
    cuts = [len(notice) * i // (edits + 1) for i in range(edits + 2)]
    return [(a, notice[a:b]) for a, b in zip(cuts, cuts[1:])]


def lowered(text: str) -> str:
    """Lower case of equal length, so that places stay."""
    low = text.lower()
    return low if len(low) == len(text) else "".join(c.lower() if len(c.lower()) == 1 else c for c in text)


class NoticeFinder:
    def __init__(self, notices: dict[str, str]):
        self.notices = {name: (lowered(n), allowed_edits(n)) for name, n in notices.items()}
        self.patterns = {name: regex.compile(rf"(?e)(?:{regex.escape(n)}){{e<={e}}}" if e else regex.escape(n)) for name, (n, e) in self.notices.items()}
        found: dict[str, list[tuple[str, int]]] = {}
        for name, (n, e) in self.notices.items():
            for offset, seed in split_seeds(n, e):
                found.setdefault(seed, []).append((name, offset))
        self.seeds = ahocorasick.Automaton()
        for seed, where in found.items():
            self.seeds.add_word(seed, (len(seed), where))
        self.seeds.make_automaton()

    def windows(self, low: str) -> dict[str, list[list[int]]]:
        out: dict[str, list[list[int]]] = {}
        for last, (size, where) in self.seeds.iter(low):
            for name, offset in where:
                n, e = self.notices[name]
                start = last + 1 - size - offset
                out.setdefault(name, []).append([max(0, start - e), min(len(low), start + len(n) + e)])
        for name, spans in out.items():
            spans.sort()
            merged = [spans[0]]
            for s in spans[1:]:
                if s[0] <= merged[-1][1]:
                    merged[-1][1] = max(merged[-1][1], s[1])
                else:
                    merged.append(s)
            out[name] = merged
        return out

    def find(self, text: str) -> list[tuple[str, int, int, int]]:
        """(notice, begin, end, edits), in order. Of overlapping ones that with fewest edits stays, then the longer, then the first by name."""
        low = lowered(text)
        found = []
        for name, spans in self.windows(low).items():
            for begin, end in spans:
                for m in self.patterns[name].finditer(low, begin, end):
                    found.append((sum(m.fuzzy_counts), m.start() - m.end(), name, m.start(), m.end()))
        found.sort()
        kept: list[tuple[int, int, str, int]] = []  # by place, and so without overlaps
        for edits, _, name, begin, end in found:
            at = bisect(kept, (begin,))
            if (at == len(kept) or end <= kept[at][0]) and (at == 0 or kept[at - 1][1] <= begin):
                kept.insert(at, (begin, end, name, edits))
        return [(name, begin, end, edits) for begin, end, name, edits in kept]


def scan(docs: DataFrame, notices: dict[str, str] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, notice, begin_char, end_char, edits) of every notice found in the texts; places count characters from 0.

    Empty and null texts have none; repeated rows repeat their finds; a null id stays null; an empty table gives an
    empty result; other columns are not looked at. Texts are searched whole.
    """
    notices = notices or NOTICES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finder = NoticeFinder(notices)
        for batch in batches:
            rows = [(i, *hit) for i, text in zip(batch.column("doc_id").to_pylist(), batch.column("text")) for hit in finder.find(text.as_py())]
            columns = list(zip(*rows)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.string(), pa.int32(), pa.int32(), pa.int32()))], names=[x.split()[0] for x in SPAN.split(", ")])

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return own.where("text IS NOT NULL").mapInArrow(run, SPAN)


def op4_license_notices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir))
