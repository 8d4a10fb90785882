"""License scans by ordered signature rules over word sequences.

A rule is a label, a priority, keywords and a pattern over the text's words joined by blanks. Rules are tried only where one
of their keywords occurs. Detections are intervals of words; one that lies inside another of a higher tier, or of its own tier and greater
length or, at equal length, higher priority, is suppressed. The rules come from a table of licenses and the phrasings in which they are named.

Defined results: null and empty texts have no words, no labels and score 0; whole texts are scanned, whatever their length;
equal texts have equal results; an empty table gives an empty result. Only the id and the text are read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map

#: Phrases that give a label wherever their words stand consecutively.
BASE = {"mit": "under the mit license", "apache-2": "apache license version 2", "cc-by-nc": "cc by nc"}

#: Label, keywords (each name contains one), names (patterns over words), version patterns by label suffix. An empty suffix needs no version.
LICENSES = [
    ("mit", "mit expat", ["mit", "mit x11", "expat"], {"": ""}),
    ("apache", "apache", ["apache", "apache software"], {"-2": "2(?: 0)?", "-1.1": "1 1", "": ""}),
    ("gpl", "general gpl", ["gnu general public", "gnu gpl", "general public"], {"-3": "v?3(?: 0)?", "-2": "v?2(?: 0)?", "": ""}),
    ("gpl", "gpl", ["gpl"], {"-3": "v?3(?: 0)?", "-2": "v?2(?: 0)?", "": ""}),
    ("lgpl", "lesser", ["gnu lesser general public", "lesser general public"], {"-3": "v?3(?: 0)?", "-2.1": "v?2 1", "": ""}),
    ("lgpl", "lgpl", ["lgpl", "gnu lgpl"], {"-3": "v?3(?: 0)?", "-2.1": "v?2 1", "": ""}),
    ("agpl", "affero", ["gnu affero general public", "affero general public"], {"-3": "v?3(?: 0)?", "": ""}),
    ("agpl", "agpl", ["agpl", "gnu agpl"], {"-3": "v?3(?: 0)?", "": ""}),
    ("gfdl", "documentation", ["gnu free documentation", "free documentation"], {"-1.3": "1 3", "-1.2": "1 2", "": ""}),
    ("bsd-3-clause", "bsd", ["bsd 3 clause", "3 clause bsd", "new bsd", "modified bsd", "revised bsd"], {"": ""}),
    ("bsd-2-clause", "bsd", ["bsd 2 clause", "2 clause bsd", "simplified bsd", "freebsd"], {"": ""}),
    ("bsd", "bsd", ["bsd"], {"": ""}),
    ("mpl", "mozilla", ["mozilla public"], {"-2": "2(?: 0)?", "-1.1": "1 1", "": ""}),
    ("epl", "eclipse", ["eclipse public"], {"-2": "2(?: 0)?", "-1": "1(?: 0)?", "": ""}),
    ("cddl", "development", ["common development and distribution"], {"-1": "1(?: 0)?", "": ""}),
    ("eupl", "european", ["european union public"], {"-1.2": "1 2", "-1.1": "1 1", "": ""}),
    ("artistic", "artistic", ["artistic"], {"-2": "2(?: 0)?", "-1": "1(?: 0)?", "": ""}),
    ("isc", "isc", ["isc"], {"": ""}),
    ("zlib", "zlib", ["zlib", "zlib libpng"], {"": ""}),
    ("boost", "boost", ["boost software"], {"-1": "1(?: 0)?", "": ""}),
    ("unlicense", "unlicense", ["unlicense"], {"": ""}),
    ("wtfpl", "wtfpl", ["wtfpl"], {"": ""}),
    ("ofl", "font", ["sil open font", "open font"], {"-1.1": "1 1", "": ""}),
    ("odbl", "database", ["open database"], {"-1": "1(?: 0)?", "": ""}),
    ("psf", "python psf", ["python software foundation", "psf"], {"-2": "2(?: 0)?", "": ""}),
    ("php", "php", ["php"], {"-3": "3(?: 0)?", "": ""}),
    ("ruby", "ruby", ["ruby"], {"": ""}),
    ("openssl", "openssl", ["openssl"], {"": ""}),
    ("ms-pl", "microsoft", ["microsoft public"], {"": ""}),
    ("ms-rl", "microsoft", ["microsoft reciprocal"], {"": ""}),
]
#: Terms of the share licenses, longest first, and their wordings.
SHARE = {
    "by-nc-nd": ["by nc nd", "attribution (?:noncommercial|non commercial) no ?derivatives"],
    "by-nc-sa": ["by nc sa", "attribution (?:noncommercial|non commercial) share ?alike"],
    "by-nc": ["by nc", "attribution (?:noncommercial|non commercial)"],
    "by-nd": ["by nd", "attribution no ?derivatives"],
    "by-sa": ["by sa", "attribution share ?alike"],
    "by": ["by", "attribution"],
}
#: Phrasings around a name, and whether they need the word license after it.
PHRASINGS = [
    r"(?:licensed|released|distributed|published|available|provided|covered) under (?:the )?(?:terms of )?(?:the )?{name}(?: licen[sc]e)?",
    r"(?:subject to|governed by|according to|in accordance with) (?:the )?(?:terms of )?(?:the )?{name} licen[sc]e",
    r"(?:the )?{name} licen[sc]e",
    r"(?:spdx )?licen[sc]e identifier {name}",
]
#: Label, keyword (in every string that the pattern matches), pattern of a wording that stands for the license without its usual name.
WORDINGS = [
    ("proprietary", "reserved", r"all rights reserved"),
    ("proprietary", "proprietary", r"proprietary and confidential"),
    ("proprietary", "permission", r"may not be (?:copied|reproduced|redistributed) without (?:prior )?(?:written )?permission"),
    ("proprietary", "prohibited", r"(?:unauthorized|unauthorised) (?:copying|use|reproduction|distribution)(?: \w+){0,8} is (?:strictly )?prohibited"),
    ("proprietary", "trade", r"(?:contains|constitutes) (?:the )?(?:confidential and )?(?:proprietary )?trade secrets"),
    ("proprietary", "confidential", r"confidential and proprietary"),
    ("proprietary", "evaluation", r"for (?:internal )?evaluation purposes only"),
    ("proprietary", "reverse", r"(?:may|shall|must) not reverse engineer"),
    ("proprietary", "eula", r"end user licen[sc]e agreement eula"),
    ("non-commercial", "commercial", r"for non ?commercial (?:use|purposes) only"),
    ("non-commercial", "personal", r"for personal use only"),
    ("research-only", "research", r"for (?:academic|research|academic and research|research and educational) purposes only"),
    ("public-domain", "domain", r"(?:in|into|to) the public domain"),
    ("public-domain", "domain", r"public domain dedication"),
    ("public-domain", "domain", r"no rights reserved public domain"),
    ("public-domain", "copyright", r"no (?:known )?copyright restrictions"),
    ("public-domain", "disclaims", r"the author (?:hereby )?disclaims copyright to this source code"),
    ("unlicense", "unencumbered", r"this is free and unencumbered software released into the public domain"),
    ("unlicense", "anyone", r"anyone is free to copy modify publish use compile sell or distribute this software"),
    ("unlicense", "unlicense", r"unlicense org"),
    ("wtfpl", "public", r"do what the fuck you want to public licen[sc]e"),
    ("wtfpl", "want", r"you just do what the fuck you want to"),
    ("cc0", "cc0", r"cc0(?: 1 0)?(?: universal)?"),
    ("cc0", "zero", r"creative commons zero"),
    ("cc0", "zero", r"publicdomain zero 1 0"),
    ("cc0", "waived", r"has waived all copyright and related or neighboring rights"),
    ("cc-by-4", "creativecommons", r"creativecommons org licenses by 4 0"),
    ("cc-by-3", "creativecommons", r"creativecommons org licenses by 3 0"),
    ("cc-by-sa-4", "creativecommons", r"creativecommons org licenses by sa 4 0"),
    ("cc-by-sa-3", "creativecommons", r"creativecommons org licenses by sa 3 0"),
    ("cc-by-nc-4", "creativecommons", r"creativecommons org licenses by nc 4 0"),
    ("cc-by-nd-4", "creativecommons", r"creativecommons org licenses by nd 4 0"),
    ("cc-by-nc-sa-4", "creativecommons", r"creativecommons org licenses by nc sa 4 0"),
    ("cc-by-nc-nd-4", "creativecommons", r"creativecommons org licenses by nc nd 4 0"),
    ("mit", "permission", r"permission is hereby granted free of charge to any person obtaining a copy"),
    ("mit", "sublicense", r"rights to use copy modify merge publish distribute sublicense and or sell copies"),
    ("mit", "notice", r"the above copyright notice and this permission notice shall be included in all copies"),
    ("mit", "noninfringement", r"merchantability fitness for a particular purpose and noninfringement"),
    ("mit", "opensource", r"opensource org licenses mit"),
    ("mit-0", "attribution", r"mit no attribution"),
    ("isc", "permission", r"permission to use copy modify and or distribute this software for any purpose"),
    ("isc", "permission", r"permission to use copy modify and distribute this software for any purpose with or without fee"),
    ("isc", "internet", r"internet (?:systems|software) consortium licen[sc]e"),
    ("bsd", "redistribution", r"redistribution and use in source and binary forms with or without modification are permitted"),
    ("bsd", "redistributions", r"redistributions of source code must retain the above copyright notice"),
    ("bsd", "redistributions", r"redistributions in binary form must reproduce the above copyright notice"),
    ("bsd-3-clause", "endorse", r"neither the names? of(?: the)?(?: \w+){1,12} may be used to endorse or promote products"),
    ("bsd-4-clause", "advertising", r"all advertising materials mentioning features or use of this software must display"),
    ("bsd-2-clause", "freebsd", r"views and conclusions(?: \w+){1,20} freebsd project"),
    ("0bsd", "0bsd", r"0bsd"),
    ("0bsd", "zero", r"zero clause bsd"),
    ("zlib", "warranty", r"this software is provided as is without any express or implied warranty"),
    ("zlib", "misrepresented", r"the origin of this software must not be misrepresented"),
    ("zlib", "altered", r"altered source versions must be plainly marked as such"),
    ("boost-1", "boost", r"boost org license 1 0 txt"),
    ("boost", "executable", r"machine executable object code generated by a source language processor"),
    ("apache-2", "apache", r"apache org licenses license 2 0"),
    ("apache-2", "compliance", r"you may not use this file except in compliance with the license"),
    ("apache-2", "governing", r"see the license for the specific language governing permissions and limitations under the license"),
    ("apache", "developed", r"this product includes software developed by the apache software foundation"),
    ("gpl", "redistribute", r"this program is free software you can redistribute it and or modify it"),
    ("gpl-2", "version", r"either version 2 of the license or at your option any later version"),
    ("gpl-3", "version", r"either version 3 of the license or at your option any later version"),
    ("gpl", "merchantability", r"without even the implied warranty of merchantability or fitness for a particular purpose"),
    ("gpl", "copyleft", r"copyleft licen[sc]e"),
    ("gpl", "received", r"you should have received a copy of the gnu general public license"),
    ("lgpl", "library", r"this library is free software you can redistribute it and or modify it"),
    ("lgpl", "received", r"you should have received a copy of the gnu lesser general public license"),
    ("lgpl-2", "library", r"gnu library general public licen[sc]e"),
    ("agpl", "received", r"you should have received a copy of the gnu affero general public license"),
    ("agpl-3", "remote", r"remote network interaction use with the gnu general public license"),
    ("gpl-classpath", "exception", r"classpath exception"),
    ("gfdl", "invariant", r"with no invariant sections no front cover texts and no back cover texts"),
    ("mpl-2", "mozilla", r"mozilla org mpl 2 0"),
    ("mpl-2", "mpl", r"mpl v?2(?: 0)?"),
    ("mpl", "mozilla", r"this source code form is subject to the terms of the mozilla public license"),
    ("mpl-2", "incompatible", r"incompatible with secondary licenses"),
    ("epl", "eclipse", r"this program and the accompanying materials are made available under the terms of the eclipse public license"),
    ("epl-2", "epl", r"epl v?2(?: 0)?"),
    ("epl-1", "epl", r"epl v?1(?: 0)?"),
    ("cddl-1", "cddl", r"cddl v?1(?: 0)?"),
    ("cpl-1", "common", r"common public licen[sc]e(?: version)?(?: v)? 1(?: 0)?"),
    ("ibm-pl", "ibm", r"ibm public licen[sc]e"),
    ("eupl", "eupl", r"eupl"),
    ("artistic", "perl", r"(?:under )?the same terms as perl(?: itself)?"),
    ("ofl-1.1", "sil", r"scripts sil org ofl"),
    ("ofl", "font", r"reserved font names?"),
    ("odc-by", "commons", r"open data commons attribution licen[sc]e"),
    ("pddl", "commons", r"open data commons public domain dedication"),
    ("odbl", "odbl", r"odbl"),
    ("psf", "python", r"psf is making python available to licensee"),
    ("openssl", "openssl", r"this product includes software developed by the openssl project"),
    ("x11", "consortium", r"except as contained in this notice the name of the x consortium"),
    ("ncsa", "ncsa", r"university of illinois ncsa open source licen[sc]e"),
    ("postgresql", "postgresql", r"postgresql licen[sc]e"),
    ("afl", "academic", r"academic free licen[sc]e"),
    ("osl", "open", r"open software licen[sc]e"),
    ("qpl", "public", r"q public licen[sc]e"),
    ("sspl-1", "server", r"server side public licen[sc]e"),
    ("bsl-1.1", "business", r"business source licen[sc]e(?: 1 1)?"),
    ("elastic-2", "elastic", r"elastic licen[sc]e(?: 2 0)?"),
    ("commons-clause", "clause", r"commons clause"),
    ("json", "evil", r"shall be used for good not evil"),
    ("beerware", "beer", r"beer ?ware licen[sc]e"),
    ("upl", "universal", r"universal permissive licen[sc]e"),
    ("vim", "vim", r"vim licen[sc]e"),
    ("latex", "latex", r"latex project public licen[sc]e"),
    ("openrail", "openrail", r"(?:creativeml )?openrail(?: m)?"),
    ("gov-open", "government", r"open government licen[sc]e"),
    ("w3c", "w3c", r"w3c (?:software|document)(?: notice and)? licen[sc]e"),
]


#: Tiers of rules: see ``Rule.tier``.
TIERS = 3


@dataclass(frozen=True)
class Rule:
    label: str
    priority: int
    keywords: tuple[str, ...]
    pattern: str

    @property
    def tier(self) -> int:
        """Fixed phrases, then rules with versions or share terms, then bare names and wordings."""
        return 2 if self.priority >= 1000 else int(self.priority >= 600)


def rules() -> list[Rule]:
    """All rules, highest priority first: versions before bare names, whole phrasings before short ones."""
    made = [Rule(label, 1000, (phrase.split()[-2 if label != "cc-by-nc" else -1],), phrase) for label, phrase in BASE.items()]
    for rank, (label, keywords, names, versions) in enumerate(LICENSES):
        name = "(?:" + "|".join(sorted(names, key=len, reverse=True)) + ")"
        for suffix, version in versions.items():
            for k, phrasing in enumerate(PHRASINGS):
                pattern = phrasing.format(name=name) + (rf"(?: version| v)? {version}" if version else "")
                made.append(Rule(label + suffix, 500 + 200 * bool(version) - 10 * k - (rank + 1) % 10, tuple(keywords.split()), pattern))
    for order, (terms, wordings) in enumerate(SHARE.items()):
        for suffix, version in (("-4", "4 0"), ("-3", "3 0"), ("", "")):
            for head, keyword in (("cc", "cc"), ("creative commons", "commons")):
                pattern = rf"{head} (?:{'|'.join(wordings)})(?: licen[sc]e)?" + (f" {version}" if version else "")
                made.append(Rule(f"cc-{terms}{suffix}", 700 + 50 * bool(version) - order, (keyword,), pattern))
    for k, (label, keyword, pattern) in enumerate(WORDINGS):
        made.append(Rule(label, 400 - k, (keyword,), pattern))
    return sorted(made, key=lambda r: -r.priority)


#: Bytes that separate words become blanks: ASCII other than letters and digits.
SEPARATED = bytes(b if b >= 128 or chr(b).isalnum() else 32 for b in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return (text or b"").lower().translate(SEPARATED).split()


class Scanner:
    def __init__(self):
        self.rules = [(r, re.compile(f"(?<= ){r.pattern}(?= )".encode())) for r in rules()]
        self.keys = {r: {k.encode() for k in r.keywords} for r, _ in self.rules}
        self.keywords = sorted({k.encode() for r, _ in self.rules for k in r.keywords})
        self.base = {label: f" {phrase} ".encode() for label, phrase in BASE.items()}

    def base_places(self, line: bytes) -> list[tuple[int, str]]:
        """(offset, label) of all places of the base phrases in a line of words with a blank before and after each."""
        found = []
        for label, phrase in self.base.items():
            at = line.find(phrase)
            while at >= 0:
                found.append((at, label))
                at = line.find(phrase, at + 1)
        return found

    def detections(self, line: bytes, present: set[bytes]) -> list[tuple[int, int, Rule]]:
        """Intervals that no better one contains, by place."""
        found = [
            (m.start(), m.end(), rule) for rule, pattern in self.rules if not present.isdisjoint(self.keys[rule]) for m in pattern.finditer(line)
        ]
        found.sort(key=lambda d: (d[0], -d[1], -d[2].tier, -d[2].priority))
        furthest = [-1] * TIERS  # by tier: the furthest end of an interval of that tier or a higher one, among those so far
        kept = []
        for start, end, rule in found:
            if furthest[rule.tier] >= end:
                continue  # it lies inside another
            kept.append((start, end, rule))
            for tier in range(rule.tier + 1):
                furthest[tier] = max(furthest[tier], end)
        return kept

    def scan(self, text: bytes | None) -> tuple:
        """(n_words, n_base, first_word, last_word, base_labels, labels, score, spans); spans are (label, first word, end word)."""
        words = words_of(text)
        present = {k for k in self.keywords if k in (text or b"").lower()}
        if not present:
            return len(words), 0, None, None, "", "", 0.0, []
        line = b" " + b" ".join(words) + b" "
        places = self.base_places(line)
        found = self.detections(line, present)
        blanks = np.flatnonzero(np.frombuffer(line, dtype=np.uint8) == ord(" ")) if places or found else np.zeros(0, dtype=np.int64)
        word_at = lambda offset: int(blanks.searchsorted(offset))
        base = {label for _, label in places}
        starts = [word_at(at) for at in (min(places)[0], max(places)[0])] if places else [None, None]
        labels = base | {r.label for _, _, r in found}
        missed = 1.0
        for _, _, rule in found:
            missed *= 1 - min(0.95, rule.priority / 1000)
        score = max(1 - missed, 0.95 * bool(base))
        spans = [(r.label, word_at(a - 1), word_at(b)) for a, b, r in found]
        return len(words), len(places), *starts, ",".join(sorted(base)), ",".join(sorted(labels)), score, spans


_scanner: list[Scanner] = []


def scanner() -> Scanner:
    if not _scanner:
        _scanner.append(Scanner())
    return _scanner[0]


def license_scan(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans) of each row."""

    def batch(texts):
        scan = scanner().scan
        out = list(zip(*map(scan, texts))) or [[]] * 8
        out[7] = [[{"label": a, "first": b, "end": c} for a, b, c in row] for row in out[7]]
        return out

    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("raw"))
    made = (
        "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double,"
        " spans array<struct<label: string, first: long, end: long>>"
    )
    return arrow_map(source, batch, ["raw"], made, keep=["id"]).withColumnRenamed("id", id_col)
