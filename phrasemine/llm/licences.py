"""Licence texts in documents, by conditional compression.

Every cue of licence wording gives a candidate: for each template a window of the text around the cue in which the whole
template has room on both sides, whatever lines it is wrapped over and whatever stands beside it. The window is compressed
alone and with the template as a raw zstandard dictionary; templates that save enough are guesses, and the exact differences
of their words to the window's confirm them: the one with most words in place is taken, then the one that saves most. Text away from cues is never compressed.
"""

from __future__ import annotations

import difflib
import functools
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Short public notices; a name may have several.
TEMPLATES = {
    "Apache-2.0": ("Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License."),
    "MIT": ("Released under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction."),
    "GPL-3.0": ("This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation."),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under the Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under the Creative Commons Attribution 4.0 International License."),
    "BSD-3-Clause": ("Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.",),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",),
}
CUE = re.compile(r"licen[sc]|copyright|warrant|redistribut|permission\s+is\s+hereby|creative\s+commons|\bCC\s+BY", re.IGNORECASE)
_QUICK = ("licen", "copyright", "warrant", "redistribut", "permission", "creative", "cc by", "cc\n", "cc\r", "cc\t", "cc  ")
_WORD = re.compile(r"[A-Za-z0-9]+(?:[.-][A-Za-z0-9]+)*")


@dataclass(frozen=True)
class Scan:
    """saving: least share of the template's own compressed size that it must save of the window. wording: least share of
    a template's words that must stand in the window, in order. room: characters that a window has on each side of the cue
    for each of the template's, and `more` beside that, for line ends and comment marks."""

    saving: float = 0.25
    wording: float = 0.85
    room: float = 1.3
    more: int = 40
    level: int = 9


@functools.lru_cache(maxsize=4)
def _packers(scan: Scan) -> tuple[tuple[str, str, zstandard.ZstdCompressor, int], ...]:
    plain = {"write_content_size": False, "write_checksum": False, "write_dict_id": False}
    size = lambda text: len(_alone(scan).compress(text.encode()))
    return tuple((name, text, zstandard.ZstdCompressor(level=scan.level, dict_data=zstandard.ZstdCompressionDict(text.encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT), **plain), size(text)) for name, texts in TEMPLATES.items() for text in texts)


@functools.lru_cache(maxsize=4)
def _alone(scan: Scan) -> zstandard.ZstdCompressor:
    return zstandard.ZstdCompressor(level=scan.level, write_content_size=False, write_checksum=False)


def wording(template: str, block: str) -> tuple[float, int, int]:
    """Share of the template's words found in the block in order, about as close together as in the template, and where the
    first of them begins and the last ends."""
    at = list(_WORD.finditer(block))
    a, b = [w.lower() for w in _WORD.findall(template)], [m[0].lower() for m in at]
    best = difflib.SequenceMatcher(None, a, b, autojunk=False).find_longest_match()
    slack = len(a) // 5 + 2
    low, high = max(0, best.b - best.a - slack), best.b - best.a + len(a) + slack
    found = [m for m in difflib.SequenceMatcher(None, a, b[low:high], autojunk=False).get_matching_blocks() if m.size]
    if not found:
        return 0.0, 0, 0
    return sum(m.size for m in found) / len(a), at[low + found[0].b].start(), at[low + found[-1].b + found[-1].size - 1].end()


def judged(text: str, cue: int, begin: int, scan: Scan) -> tuple[str, float, float, int, int] | None:
    """(licence, saving, share of wording, start, end) of the best template around the cue that the words confirm; nothing
    before `begin` is read."""
    best, most = None, (0.0, 0)
    for name, template, packer, size in _packers(scan):
        reach = int(len(template) * scan.room) + scan.more
        low = max(begin, cue - reach)
        window = text[low : cue + reach]
        raw = window.encode()
        saved = len(_alone(scan).compress(raw)) - len(packer.compress(raw))
        if saved >= scan.saving * size:
            share, start, end = wording(template, window)
            rank = (share * len(_WORD.findall(template)), saved)
            if share >= scan.wording and low + start <= cue < low + end and rank > most:
                best, most = (name, saved / size, share, low + start, low + end), rank
    return best


def notices(text: str, scan: Scan) -> tuple[int, list[tuple[str, float, float, int, int]]]:
    """Candidates (cues outside the notices before them), and the notices in order."""
    small = text.lower()
    if not any(q in small for q in _QUICK):
        return 0, []
    seen, found, done = 0, [], 0
    for m in CUE.finditer(text):
        if m.start() >= done:
            seen += 1
            if best := judged(text, m.start(), done, scan):
                found.append(best)
                done = best[4]
    return seen, found


def find_licences(docs: DataFrame, scan: Scan = Scan()) -> DataFrame:
    """doc_id, n_blocks (candidates), n_confirmed, licences (names in order, once each) and matches (name:start:saving:wording) for every row.

    Null texts count as empty; rows without candidates have zero counts and empty strings. Other columns are ignored;
    repeated rows give repeated results. Starts are in characters, of the
    first word of the notice.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: dict[str, list] = {"n_blocks": [], "n_confirmed": [], "licences": [], "matches": []}
            for text in batch.column(1).to_pylist():
                seen, sure = notices(text or "", scan)
                out["n_blocks"].append(seen)
                out["n_confirmed"].append(len(sure))
                out["licences"].append(",".join(sorted({m[0] for m in sure})))
                out["matches"].append(",".join(f"{m[0]}:{m[3]}:{m[1]:.3f}:{m[2]:.3f}" for m in sure))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out["n_blocks"], pa.int64()), pa.array(out["n_confirmed"], pa.int64()), pa.array(out["licences"], pa.string()), pa.array(out["matches"], pa.string())], names=["doc_id", *out])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_blocks long, n_confirmed long, licences string, matches string")
