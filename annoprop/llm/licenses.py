"""License scans by ordered signature rules.

Signatures of four kinds: sentences of the licenses' own texts and notices and
names that belong to one license, written by hand; identifiers and the ways in
which a license is named in a grant or a title, made from each license's names
and versions. A rule runs only where its keyword stands in the text. Detections
are taken by priority, then length, then place; one that lies inside another
that comes before it is suppressed. Three plain phrases are always reported,
suppressed or not.

Texts are compared as words: A-Z lower-cased, every other ASCII character that
is no digit cuts words, and one blank joins them.

Edge cases: null and empty texts have no words, no labels and score 0; a text
may hold any number of detections, the time for them grows as their number
times its logarithm; rows repeat as often as the input repeats them; an empty
table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annoprop.llm import arrow

# Phrases that are always reported, and their labels.
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

# Label, names in texts, versions (empty: unversioned).
FAMILIES = [
    ("mit", ["mit", "expat", "x11"], []),
    ("apache", ["apache", "apache software", "asl"], ["1.0", "1.1", "2.0"]),
    ("gpl", ["gpl", "gnu gpl", "gnu general public", "general public"], ["1.0", "2.0", "3.0"]),
    ("lgpl", ["lgpl", "gnu lgpl", "gnu lesser general public", "lesser general public", "library general public"], ["2.0", "2.1", "3.0"]),
    ("agpl", ["agpl", "gnu agpl", "gnu affero general public", "affero general public"], ["1.0", "3.0"]),
    ("bsd", ["bsd", "berkeley software distribution", "new bsd", "modified bsd", "simplified bsd"], []),
    ("mpl", ["mpl", "mozilla public"], ["1.0", "1.1", "2.0"]),
    ("epl", ["epl", "eclipse public"], ["1.0", "2.0"]),
    ("cddl", ["cddl", "common development and distribution"], ["1.0", "1.1"]),
    ("cc-by", ["cc by", "creative commons attribution"], ["2.0", "3.0", "4.0"]),
    ("cc-by-sa", ["cc by sa", "creative commons attribution sharealike", "creative commons attribution share alike"], ["2.0", "3.0", "4.0"]),
    ("cc-by-nc", ["cc by nc", "creative commons attribution noncommercial", "creative commons attribution non commercial"], ["2.0", "3.0", "4.0"]),
    ("cc-by-nd", ["cc by nd", "creative commons attribution noderivatives", "creative commons attribution no derivatives"], ["2.0", "3.0", "4.0"]),
    ("cc0", ["cc0", "creative commons zero"], ["1.0"]),
    ("isc", ["isc", "internet systems consortium"], []),
    ("unlicense", ["unlicense", "the unlicense"], []),
    ("zlib", ["zlib", "zlib libpng"], []),
    ("artistic", ["artistic", "perl artistic"], ["1.0", "2.0"]),
    ("boost", ["boost software", "bsl"], ["1.0"]),
    ("eupl", ["eupl", "european union public"], ["1.1", "1.2"]),
    ("ofl", ["ofl", "sil open font", "open font"], ["1.0", "1.1"]),
    ("odbl", ["odbl", "open database"], ["1.0"]),
    ("wtfpl", ["wtfpl"], ["2.0"]),
    ("python", ["python software foundation", "psf"], ["2.0"]),
    ("ms-pl", ["ms pl", "microsoft public"], []),
    ("ms-rl", ["ms rl", "microsoft reciprocal"], []),
    ("cpl", ["common public", "cpl"], ["1.0"]),
    ("ipl", ["ibm public"], ["1.0"]),
    ("osl", ["open software", "osl"], ["2.1", "3.0"]),
    ("afl", ["academic free", "afl"], ["2.1", "3.0"]),
    ("fdl", ["gnu free documentation", "free documentation", "gfdl"], ["1.1", "1.2", "1.3"]),
    ("ecl", ["educational community"], ["1.0", "2.0"]),
    ("ncsa", ["university of illinois ncsa", "ncsa"], []),
    ("postgresql", ["postgresql"], []),
    ("php", ["php"], ["3.0", "3.01"]),
    ("openssl", ["openssl"], []),
    ("busl", ["business source", "busl"], ["1.1"]),
    ("sspl", ["server side public", "sspl"], ["1.0"]),
    ("elastic", ["elastic"], ["2.0"]),
    ("json", ["json"], []),
    ("curl", ["curl"], []),
    ("vim", ["vim"], []),
    ("ruby", ["ruby"], []),
    ("upl", ["universal permissive", "upl"], ["1.0"]),
]
# Sentences and notices that belong to one license whatever is named, as words.
SENTENCES = [
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions"),
    ("mit", "to deal in the software without restriction including without limitation the rights"),
    ("mit-0", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so the software is provided"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted"),
    ("bsd", "redistributions of source code must retain the above copyright notice"),
    ("bsd", "redistributions in binary form must reproduce the above copyright notice"),
    ("bsd-3-clause", "neither the name of .{1,80} nor the names of its contributors may be used to endorse or promote products"),
    ("bsd-4-clause", "all advertising materials mentioning features or use of this software must display the following acknowledgement"),
    ("bsd-2-clause-patent", "subject to the terms and conditions of this license each copyright holder and contributor hereby grants to those receiving rights"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose"),
    ("0bsd", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted the software is provided"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors"),
    ("zlib", "altered source versions must be plainly marked as such and must not be misrepresented as being the original software"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("gpl", "this program is free software you can redistribute it and or modify it"),
    ("gpl", "under the terms of the gnu general public license as published by the free software foundation"),
    ("gpl-2.0", "either version 2 of the license or at your option any later version"),
    ("gpl-3.0", "either version 3 of the license or at your option any later version"),
    ("gpl", "you should have received a copy of the gnu general public license along with"),
    ("lgpl", "under the terms of the gnu (?:lesser|library) general public license as published by the free software foundation"),
    ("lgpl-2.1", "either version 2 1 of the license or at your option any later version"),
    ("lgpl", "you should have received a copy of the gnu (?:lesser|library) general public license along with"),
    ("agpl", "under the terms of the gnu affero general public license as published by the free software foundation"),
    ("agpl-3.0", "if your software can interact with users remotely through a computer network"),
    ("fdl", "permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("fdl", "with no invariant sections no front cover texts and no back cover texts"),
    ("apache-2.0", "you may obtain a copy of the license at (?:http|https) www apache org licenses license 2 0"),
    ("apache-2.0", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis"),
    ("apache-1.1", "this product includes software developed by the apache software foundation"),
    ("apache-2.0", "each contributor hereby grants to you a perpetual worldwide non exclusive no charge royalty free irrevocable copyright license"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("mpl-1.1", "the contents of this file are subject to the mozilla public license version 1 1"),
    ("mpl-2.0", "if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("epl-1.0", "this program and the accompanying materials are made available under the terms of the eclipse public license v1 0"),
    ("epl-2.0", "this program and the accompanying materials are made available under the terms of the eclipse public license 2 0"),
    ("cddl", "the contents of this file are subject to the terms of the common development and distribution license"),
    ("cpl-1.0", "the accompanying program is provided under the terms of this common public license"),
    ("ipl-1.0", "the accompanying program is provided under the terms of this ibm public license"),
    ("eupl", "licensed under the eupl version 1 (?:1|2) or as soon as they will be approved by the european commission"),
    ("artistic-2.0", "this package is free software you can redistribute it and or modify it under the terms of the artistic license 2 0"),
    ("artistic-1.0", "the intent of this document is to state the conditions under which a package may be copied"),
    ("perl", "you may distribute under the terms of either the gnu general public license or the artistic license"),
    ("perl", "this library is free software you can redistribute it and or modify it under the same terms as perl itself"),
    ("boost-1.0", "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license"),
    ("wtfpl", "everyone is permitted to copy and distribute verbatim or modified copies of this license document and changing it is allowed as long as the name is changed"),
    ("cc0-1.0", "to the extent possible under law .{1,80} has waived all copyright and related or neighboring rights"),
    ("cc0-1.0", "the person who associated a work with this deed has dedicated the work to the public domain"),
    ("cc-by", "you are free to share copy and redistribute the material in any medium or format"),
    ("cc-by", "you must give appropriate credit provide a link to the license and indicate if changes were made"),
    ("cc-by-nc", "you may not use the material for commercial purposes"),
    ("cc-by-nd", "if you remix transform or build upon the material you may not distribute the modified material"),
    ("cc-by-sa", "if you remix transform or build upon the material you must distribute your contributions under the same license"),
    ("ofl", "this font software is licensed under the sil open font license"),
    ("odbl", "the open database license odbl is a license agreement intended to allow users to freely share modify and use this database"),
    ("pddl", "the public domain dedication and license is a document intended to allow you to freely share modify and use this work"),
    ("python", "this license agreement is between the python software foundation"),
    ("python", "psf hereby grants licensee a nonexclusive royalty free world wide license"),
    ("php", "redistribution and use in source and binary forms .{0,60} php freely available from"),
    ("php", "this product includes php software freely available from"),
    ("openssl", "this product includes software developed by the openssl project for use in the openssl toolkit"),
    ("ssleay", "this product includes cryptographic software written by eric young"),
    ("curl", "permission to use copy modify and distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice"),
    ("ijg", "this software is based in part on the work of the independent jpeg group"),
    ("libpng", "this copy of the libpng notices is provided for your convenience"),
    ("freetype", "portions of this software are copyright .{1,40} the freetype project"),
    ("bzip2", "the origin of this software must not be misrepresented you must not claim that you wrote the original software"),
    ("ntp", "permission to use copy modify and distribute this software and its documentation for any purpose with or without fee is hereby granted"),
    ("x11", "except as contained in this notice the name of .{1,60} shall not be used in advertising or otherwise to promote the sale"),
    ("json", "the software shall be used for good not evil"),
    ("beerware", "if we meet some day and you think this stuff is worth it you can buy me a beer in return"),
    ("postgresql", "permission to use copy modify and distribute this software and its documentation for any purpose without fee and without a written agreement is hereby granted"),
    ("ncsa", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal with the software without restriction"),
    ("ms-pl", "this license governs use of the accompanying software if you use the software you accept this license"),
    ("busl-1.1", "the licensor hereby grants you the right to copy modify create derivative works redistribute and make non production use of the licensed work"),
    ("sspl-1.0", "if you make the functionality of the program or a modified version available to third parties as a service"),
    ("elastic-2.0", "you may not provide the software to third parties as a hosted or managed service"),
    ("commons-clause", "the grant of rights under the license will not include and the license does not grant to you the right to sell the software"),
    ("unicode", "unicode inc grants .{0,60} permission is hereby granted free of charge to any person obtaining a copy of the unicode data files"),
    ("proprietary", "all rights reserved"),
    ("proprietary", "no part of this (?:publication|document|book|work) may be reproduced"),
    ("proprietary", "unauthorized (?:copying|reproduction|distribution) of this (?:file|material|document) .{0,40} is (?:strictly )?prohibited"),
    ("proprietary", "this software is the confidential and proprietary information of"),
    ("public-domain", "dedicated to the public domain"),
    ("public-domain", "(?:is|are|has been|have been) (?:placed|released) (?:in|into|in to) the public domain"),
    ("public-domain", "this work is in the public domain"),
]
GRANT = r"(?:licensed|released|distributed|available|provided|published|offered) under (?:the )?(?:terms of (?:the )?)?"


@dataclass(frozen=True)
class Rule:
    label: str
    keyword: str
    pattern: re.Pattern[bytes]
    priority: int
    score: float


def _version(v: str) -> str:
    whole, _, part = v.partition(".")
    return rf"{whole} {part}" if part.strip("0") else rf"{whole}(?: {part})?"


@lru_cache(1)
def rules() -> tuple[Rule, ...]:
    """All signatures, in the order they are taken."""
    made: list[Rule] = []

    def add(label: str, keyword: str, pattern: str, priority: int, score: float) -> None:
        made.append(Rule(label, keyword, re.compile(rf" (?:{pattern})(?= )".encode()), priority, score))

    for label, names, versions in FAMILIES:
        for name in names:
            licence = r" licen[cs]e"
            add(label, name, rf"spdx licen[cs]e identifier {name}(?: only| or later)?", 90, 0.97)
            add(label, name, rf"{GRANT}{name}(?:{licence})?", 60, 0.9)
            add(label, name, rf"{name}{licence}", 40, 0.75)
            for v in versions:
                full = f"{label}-{v}"
                add(full, name, rf"spdx licen[cs]e identifier {name} {_version(v)}(?: only| or later)?", 100, 0.99)
                add(full, name, rf"{GRANT}{name}(?:{licence})?(?: version| v)? v?{_version(v)}", 80, 0.95)
                add(full, name, rf"{name}{licence}(?: version| v)? v?{_version(v)}", 70, 0.9)
    for label, sentence in SENTENCES:
        # the longest run of plain words is the keyword; the longer a sentence the surer it is
        add(label, max(re.split(r" ?(?:\(\?:[^)]*\)|\.\{[^}]*\}) ?", sentence), key=len), sentence, 50, 0.85 if sentence.count(" ") < 10 else 0.95)
    return tuple(sorted(made, key=lambda r: (-r.priority, r.label, r.pattern.pattern)))


#: Lower-cases A-Z and turns what cuts words into blanks.
WORDS = bytes(c + 32 if 0x41 <= c <= 0x5A else c if c >= 0x80 or 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A else 0x20 for c in range(256))


def standing(start: np.ndarray, end: np.ndarray, priority: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Which detections aren't inside another that is taken before them.

    What lies inside a suppressed one lies inside what suppressed that, so it
    is enough to look at all detections of the same or a higher priority: in
    the order of their starts, the furthest end so far.
    """
    stands = np.zeros(len(start), bool)
    for level in np.unique(priority):
        some = np.flatnonzero(priority >= level)
        # of equal intervals the one that is taken first comes first
        some = some[np.lexsort((order[some], -priority[some], -end[some], start[some]))]
        furthest = np.maximum.accumulate(np.concatenate(([-1], end[some][:-1])))
        free = some[furthest < end[some]]
        stands[free[priority[free] == level]] = True
    return stands


def detections(joined: bytes) -> list[tuple[int, int, str, int, float]]:
    """(first word, end word, label, priority, score) that stand, by place.

    ``joined`` holds the words with one blank before, between and after.
    """
    found: list[tuple[int, int, int]] = []
    have: dict[str, bool] = {}
    signatures = rules()
    for order, r in enumerate(signatures):
        if r.keyword not in have:
            have[r.keyword] = r.keyword.encode() in joined
        if have[r.keyword]:
            found += [(m.start(), m.end(), order) for m in r.pattern.finditer(joined)]
    if not found:
        return []
    start, end, order = np.array(found, np.int64).T
    priority = np.array([signatures[o].priority for o in order.tolist()])
    kept = standing(start, end, priority, order)
    blanks = np.flatnonzero(np.frombuffer(joined, np.uint8) == 0x20)
    first, last = np.searchsorted(blanks, start[kept]), np.searchsorted(blanks, end[kept])
    out = [(a, b, signatures[o].label, signatures[o].priority, signatures[o].score) for a, b, o in zip(first.tolist(), last.tolist(), order[kept].tolist())]
    return sorted(out)


def places(joined: bytes) -> list[tuple[int, str]]:
    """Word positions where a plain phrase stands, with its label."""
    out = []
    for phrase, label in PHRASES.items():
        needle = f" {phrase} ".encode()
        at, word, seen = joined.find(needle), 0, 0
        while at >= 0:
            word += joined.count(b" ", seen, at)
            seen = at
            out.append((word, label))
            at = joined.find(needle, at + 1)
    return sorted(out)


def scan_text(text: bytes | None) -> tuple[int, list[tuple[int, str]], list[tuple[int, int, str, int, float]]]:
    """Number of words, plain phrases and standing detections of a text."""
    low = (text or b"").translate(WORDS)
    words = low.split()
    if not any(g in low for g in _gates()):
        return len(words), [], []
    joined = b" " + b" ".join(words) + b" "
    return len(words), places(joined), detections(joined)


@lru_cache(1)
def _gates() -> tuple[bytes, ...]:
    """Parts of words of which every signature and phrase holds at least one."""
    return (b"licen", b"under", b"permi", b"redistribut", b"software", b"reserved", b"public", b"publication", b"copy", b"prohibited", b"material", b"document", b"product", b"buy me a beer", b"warrant", b"cover texts", b"notice", b"available")


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row of ``docs``: doc_id, n_words, phrases and detections.

    ``phrases``: array of (word, label); ``found``: array of (first_word,
    end_word, label, priority, score).
    """
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    phrase = pa.list_(pa.struct([("word", pa.int64()), ("label", pa.string())]))
    place = pa.list_(pa.struct([("first_word", pa.int64()), ("end_word", pa.int64()), ("label", pa.string()), ("priority", pa.int32()), ("score", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in arrow.slices(batch, "text"):
                got = [scan_text(t) for t in arrow.utf8(part, "text")]
                yield pa.RecordBatch.from_arrays(
                    [
                        part.column("doc_id"), pa.array([g[0] for g in got], pa.int64()),
                        pa.array([[dict(zip(("word", "label"), p)) for p in g[1]] for g in got], phrase),
                        pa.array([[dict(zip(("first_word", "end_word", "label", "priority", "score"), p)) for p in g[2]] for g in got], place),
                    ],
                    ["doc_id", "n_words", "phrases", "found"],
                )

    return rows.mapInArrow(
        run,
        f"doc_id {kind}, n_words long, phrases array<struct<word: long, label: string>>, "
        "found array<struct<first_word: long, end_word: long, label: string, priority: int, score: double>>",
    )
