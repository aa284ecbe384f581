"""License scans: ordered signature rules behind a keyword prefilter.

Clauses of license texts are written one by one; what names a license is matched by hundreds of regexes that
families, versions and phrasings give. A text is searched for the rules' keywords first; only rules whose keyword
occurs run. Overlapping detections are
resolved in rule order: a detection is suppressed if its interval is contained in that of a detection of
higher priority (equal intervals: the earlier rule).

Texts are lower-cased (A-Z only) and seen as words ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+`` joined by one space,
so a signature matches over line breaks and punctuation. Defined results: null text as empty, no words
gives zero counts, null word places, empty labels and score 0; rows are judged independently.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.llm import textbuf

#: Base phrases and their labels.
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOWER = str.maketrans({c: chr(c + 32) for c in range(65, 91)})

#: Label, names, versions, keywords of the license families.
FAMILIES = [
    ("agpl", ["affero general public license", "agpl"], ["1", "3"], ["affero", "agpl"]),
    ("lgpl", ["lesser general public license", "library general public license", "lgpl"], ["2", "2 1", "3"], ["lesser", "library general", "lgpl"]),
    ("gpl", ["general public license", "gpl"], ["1", "2", "3"], ["general public", "gpl"]),
    ("apache", ["apache license", "apache software license"], ["1 0", "1 1", "2 0"], ["apache"]),
    ("mit", ["mit license", "expat license", "x11 license"], [], ["mit license", "expat license", "x11 license", "permission is hereby granted"]),
    ("bsd", ["bsd license", "bsd 2 clause license", "bsd 3 clause license", "bsd 4 clause license", "berkeley software distribution"], [], ["bsd", "berkeley software"]),
    ("mpl", ["mozilla public license", "mpl"], ["1 0", "1 1", "2 0"], ["mozilla", "mpl"]),
    ("epl", ["eclipse public license", "epl"], ["1 0", "2 0"], ["eclipse public", "epl"]),
    ("cddl", ["common development and distribution license", "cddl"], ["1 0", "1 1"], ["common development", "cddl"]),
    ("artistic", ["artistic license"], ["1 0", "2 0"], ["artistic license"]),
    ("boost", ["boost software license"], ["1 0"], ["boost software"]),
    ("isc", ["isc license"], [], ["isc license"]),
    ("zlib", ["zlib license"], [], ["zlib license"]),
    ("unlicense", ["unlicense"], [], ["unlicense"]),
    ("cc0", ["cc0", "creative commons zero"], ["1 0"], ["cc0", "creative commons zero"]),
    ("cc_by_nc_nd", ["cc by nc nd", "attribution noncommercial noderivs", "attribution noncommercial noderivatives"], ["2 0", "2 5", "3 0", "4 0"], ["by nc nd", "noncommercial"]),
    ("cc_by_nc_sa", ["cc by nc sa", "attribution noncommercial sharealike"], ["2 0", "2 5", "3 0", "4 0"], ["by nc sa", "noncommercial"]),
    ("cc_by_nc", ["cc by nc", "attribution noncommercial"], ["2 0", "2 5", "3 0", "4 0"], ["by nc", "noncommercial"]),
    ("cc_by_nd", ["cc by nd", "attribution noderivs", "attribution noderivatives"], ["2 0", "2 5", "3 0", "4 0"], ["by nd", "attribution no"]),
    ("cc_by_sa", ["cc by sa", "attribution sharealike"], ["2 0", "2 5", "3 0", "4 0"], ["by sa", "attribution share"]),
    ("cc_by", ["cc by", "creative commons attribution"], ["2 0", "2 5", "3 0", "4 0"], ["cc by", "commons attribution"]),
    ("odbl", ["open database license", "odbl"], ["1 0"], ["open database", "odbl"]),
    ("eupl", ["european union public license", "eupl"], ["1 1", "1 2"], ["european union public", "eupl"]),
    ("proprietary", ["all rights reserved", "proprietary and confidential"], [], ["all rights reserved", "proprietary and"]),
]
#: Phrasings around a family's name: (priority, confidence, template). Lower priority numbers win.
PHRASINGS = [
    (0, 1.0, r"(?:is |are )?(?:licensed|released|distributed|available|published) under (?:the )?(?:terms of )?(?:the )?(?:gnu )?{name}{version}"),
    (1, 0.95, r"(?:subject to|governed by|in accordance with|in compliance with|according to) (?:the )?(?:terms of )?(?:the )?(?:gnu )?{name}{version}"),
    (2, 0.9, r"spdx license identifier {name}{version}"),
    (3, 0.85, r"(?:copy of|text of|see) the (?:gnu )?{name}{version}"),
    (4, 0.8, r"(?:the )?(?:gnu )?{name}{version}"),
]
#: Clauses of license texts as (label, keyword, regex) over words joined by a blank.
SENTENCES = [
    ("mit", "permission is hereby granted", r"permission is hereby granted free of charge to any person obtaining a copy"),
    ("mit", "above copyright notice and this permission", r"the above copyright notice and this permission notice (?:including the next paragraph )?shall be included in all copies"),
    ("mit", "to deal in the software without restriction", r"to deal in the software without restriction including without limitation the rights"),
    ("isc", "permission to use copy modify", r"permission to use copy modify and or distribute this software for any purpose"),
    ("isc", "author disclaims all warranties", r"the author disclaims all warranties with regard to this software"),
    ("bsd", "redistribution and use", r"redistribution and use in source and binary forms with or without modification"),
    ("bsd", "redistributions of source code", r"redistributions of source code must retain the (?:above )?copyright notice"),
    ("bsd", "redistributions in binary form", r"redistributions in binary form must reproduce the (?:above )?copyright notice"),
    ("bsd", "neither the name of", r"neither the name of (?:\S+ ){1,12}nor the names of (?:its|their|the) contributors may be used to endorse"),
    ("bsd", "mentioning features or use", r"all advertising materials mentioning features or use of this software must display"),
    ("zlib", "without any express", r"this software is provided as is without any express or implied warranty"),
    ("zlib", "must not be misrepresented", r"the origin of this software must not be misrepresented"),
    ("zlib", "altered source versions", r"altered source versions must be plainly marked as such"),
    ("unlicense", "public domain", r"free and unencumbered software released into the public domain"),
    ("unlicense", "dedicate any and all copyright", r"dedicate any and all copyright interest in the software to the public domain"),
    ("apache", "except in compliance with the license", r"you may not use this file except in compliance with the license"),
    ("apache", "basis without warranties", r"distributed on an as is basis without warranties or conditions of any kind"),
    ("apache", "patent license to make", r"royalty free irrevocable (?:except as stated in this section )?patent license to make have made use"),
    ("apache", "foundation asf under one or more", r"licensed to the \S+ software foundation asf under one or more contributor license agreements"),
    ("gpl", "is free software", r"is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("gpl", "you should have received a copy", r"you should have received a copy of the gnu general public license"),
    ("gpl", "copyleft license for software", r"is a free copyleft license for software and other kinds of works"),
    ("lgpl", "lesser general public license", r"modify it under the terms of the gnu lesser general public license"),
    ("lgpl", "work that uses the library", r"(?:called )?a work that uses the library"),
    ("agpl", "affero general public license", r"modify it under the terms of the gnu affero general public license"),
    ("agpl", "interacting with it remotely", r"all users interacting with it remotely through a computer network"),
    ("mpl", "source code form is subject", r"this source code form is subject to the terms of the mozilla public license"),
    ("mpl", "incompatible with secondary licenses", r"this source code form is incompatible with secondary licenses"),
    ("epl", "accompanying materials are made available", r"this program and the accompanying materials are made available under the terms of the eclipse public license"),
    ("cddl", "contents of this file are subject", r"the contents of this file are subject to the terms of the common development and distribution license"),
    ("boost", "machine executable object code", r"solely in the form of machine executable object code generated by a source language processor"),
    ("artistic", "standard version", r"you may (?:make and give away|distribute) verbatim copies of the (?:source form of the )?standard version"),
    ("cc0", "rights to the work worldwide", r"waiving all of (?:his or her|their) rights to the work worldwide"),
    ("cc_by", "give appropriate credit", r"you must give appropriate credit provide a link to the license and indicate if changes were made"),
    ("cc_by_sa", "distribute your contributions under the same", r"you must distribute your contributions under the same license as the original"),
    ("cc_by_nc", "may not use the material for commercial", r"you may not use the material for commercial purposes"),
    ("cc_by_nd", "may not distribute the modified", r"if you remix transform or build upon the material you may not distribute the modified material"),
    ("odbl", "produced work", r"you may publicly use (?:this|the) database in a produced work"),
    ("proprietary", "unauthorized copying of this", r"unauthorized copying of this (?:file|software|document) via any medium is strictly prohibited"),
    ("proprietary", "trade secret", r"contains (?:confidential information and )?trade secrets? of"),
    ("proprietary", "no part of this", r"no part of this (?:publication|book|work|document) may be reproduced"),
]


@dataclass(frozen=True)
class Rule:
    priority: int
    label: str
    confidence: float
    keywords: tuple[str, ...]
    pattern: re.Pattern


@lru_cache(maxsize=1)
def rules() -> tuple[Rule, ...]:
    """All signature rules in priority order; versioned forms come before the bare name."""
    out = []
    for rank, confidence, template in PHRASINGS:
        for label, names, versions, keywords in FAMILIES:
            for name in names:
                for v in [*sorted(versions, key=len, reverse=True), ""]:
                    version = rf"(?: v| version)? ?{v}(?: 0)?(?: or later)?" if v else ""
                    text = r"(?<![^ ])" + template.format(name=name, version=version) + r"(?![^ ])"
                    out.append(Rule(2 * rank + (not v), label, confidence if v or not versions else confidence - 0.05, tuple(keywords), re.compile(text)))
    out += [Rule(0, label, 1.0, (keyword,), re.compile(text)) for label, keyword, text in SENTENCES]
    return tuple(sorted(out, key=lambda r: r.priority))


@lru_cache(maxsize=1)
def _gates() -> tuple[re.Pattern, dict[str, list[int]]]:
    by: dict[str, list[int]] = {}
    for k, r in enumerate(rules()):
        for w in r.keywords:
            by.setdefault(w, []).append(k)
    return re.compile("|".join(map(re.escape, sorted(by, key=len, reverse=True)))), by


def detect(joined: str) -> list[tuple[int, int, str, float]]:
    """Surviving detections (start, end, label, confidence) over words joined by single spaces."""
    any_keyword, by = _gates()
    if not any_keyword.search(joined):
        return []
    active = sorted({k for w, ks in by.items() if w in joined for k in ks})
    kept: list[tuple[int, int, str, float]] = []
    for k in active:
        rule = rules()[k]
        for m in rule.pattern.finditer(joined):
            s, e = m.span()
            if not any(a <= s and e <= b for a, b, *_ in kept):
                kept.append((s, e, rule.label, rule.confidence))
    return sorted(kept)


def scan(text: str | None) -> dict:
    """n_words, base places and all labels of one text."""
    words = WORD.findall((text or "").translate(LOWER))
    return {"n_words": len(words)} | _labels(words)


def _labels(words: list[str]) -> dict:
    joined = " ".join(words)
    places, base = [], set()
    if "license" in joined:
        starts = np.cumsum([0, *(len(w) + 1 for w in words)]).tolist()
        for phrase, label in BASE.items():
            for m in re.finditer(rf"(?<![^ ]){phrase}(?![^ ])", joined):
                places.append(bisect_left(starts, m.start()))
                base.add(label)
    found = detect(joined)
    labels = base | {x[2] for x in found}
    score = max([1.0 if base else 0.0, *(x[3] for x in found)])
    return {"n_base": len(places), "first_word": min(places, default=None), "last_word": max(places, default=None), "base_labels": ",".join(sorted(base)), "labels": ",".join(sorted(labels)), "score": float(score)}


#: Bytes that belong to words once A-Z are lowered: digits, letters, and all of non-ASCII characters.
IN_WORD = np.zeros(256, bool)
IN_WORD[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
NOTHING = {"n_base": 0, "first_word": None, "last_word": None, "base_labels": "", "labels": "", "score": 0.0}
FIELDS = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double"


@lru_cache(maxsize=1)
def _gate_words() -> tuple[bytes, ...]:
    """All keywords and what base phrases share, without those that hold another one."""
    words = {w.encode() for w in [*_gates()[1], "license"]}
    return tuple(sorted(w for w in words if not any(x != w and x in w for x in words)))


def _joined(raw: np.ndarray, offsets: np.ndarray) -> tuple[bytes, np.ndarray]:
    """All texts lower-cased with one blank for each run of other bytes, and where each text begins."""
    inside = IN_WORD[raw]
    keep = inside.copy()
    keep[1:] |= inside[:-1]
    out = np.where(inside, textbuf.LOWER[raw], np.uint8(32))[keep]
    return out.tobytes(), np.concatenate([[0], np.cumsum(keep)])[offsets]


def _candidates(joined: bytes, offsets: np.ndarray) -> list[int]:
    """Documents that hold a keyword, by plain searches over the chunk; after a hit the search goes on behind its document."""
    hits: set[int] = set()
    for w in _gate_words():
        at = joined.find(w)
        while at >= 0:
            d = int(np.searchsorted(offsets, at, "right")) - 1
            hits.add(d)
            at = joined.find(w, max(at + 1, int(offsets[d + 1]) - len(w) + 1))
    return sorted(hits)


def scan_table(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per input row: key and FIELDS."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            raw, offsets = textbuf.buffer(part.column("t"))
            _, _, at = textbuf.spans_of(IN_WORD[raw], offsets)
            data, begin = _joined(raw, offsets)
            rows = [NOTHING] * part.num_rows
            for d in _candidates(data, begin):
                rows[d] = _labels([w for w in data[begin[d] : begin[d + 1]].decode().split(" ") if w])
            cols = [part.column("k"), pa.array(np.diff(at), pa.int64())]
            types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.float64()]
            cols += [pa.array([r[n] for r in rows], t) for n, t in zip(NOTHING, types, strict=True)]
            yield pa.RecordBatch.from_arrays(cols, [key, "n_words", *NOTHING])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"`{key}` {kind}, {FIELDS}")
