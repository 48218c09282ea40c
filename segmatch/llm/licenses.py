"""Licence detection by ordered signature rules.

A text is read as its lower-cased words, one space apart. Every rule is a regex with a keyword that must stand in the
text before the regex is tried, a label, a priority and a confidence. Detections are ordered by priority, then length,
then place; one whose interval lies within that of an earlier one is suppressed, so "general public license version 3"
inside "lesser general public license version 3" says nothing of its own. Base phrases are counted apart and always stay.
"""

from __future__ import annotations

import re
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame

from segmatch.llm.common import texts_of

# The base phrases and their labels.
BASE = {b"cc by": "cc-by", b"general public license": "gpl", b"all rights reserved": "reserved"}

LOWER = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))

V = r"(?: version| ver| v)? v?"
LATER = r"(?: or| and)?(?: at your option)?(?: any)? (?:later|newer)(?: versions?)?"
LIC = r"licen[cs]e"

# A keyword is a whole word of every match; "*" stands for the rest of the word where that varies.
# Each licence: label, keyword, and regexes of its name over normalised words. "{V} " is an optional word for version.
NAMES: list[tuple[str, str, list[str]]] = [
    ("agpl-1.0", "affero", ["affero general public {L}{V} 1(?: 0)?"]),
    ("agpl-1.0", "agpl", ["agpl{V} 1(?: 0)?"]),
    ("agpl-3.0", "affero", ["(?:gnu )?affero general public {L}(?: as published by the free software foundation(?: either)?)?{V} 3(?: 0)?", "(?:gnu )?affero gpl{V} 3"]),
    ("agpl-3.0", "agpl*", ["agpl ?v?3(?: 0)?"]),
    ("lgpl-2.0", "library", ["(?:gnu )?library general public {L}(?: as published by the free software foundation(?: either)?)?{V} 2(?: 0)?"]),
    ("lgpl-2.1", "lesser", ["(?:gnu )?lesser general public {L}(?: as published by the free software foundation(?: either)?)?{V} 2 1"]),
    ("lgpl-3.0", "lesser", ["(?:gnu )?lesser general public {L}(?: as published by the free software foundation(?: either)?)?{V} 3(?: 0)?"]),
    ("lgpl", "lesser", ["(?:gnu )?lesser general public {L}"]),
    ("lgpl-2.1", "lgpl*", ["lgpl ?v?2 1"]),
    ("lgpl-3.0", "lgpl*", ["lgpl ?v?3(?: 0)?"]),
    ("lgpl", "lgpl", ["lgpl"]),
    ("gpl-1.0", "general", ["(?:gnu )?general public {L}(?: as published by the free software foundation(?: either)?)?{V} 1(?: 0)?"]),
    ("gpl-2.0", "general", ["(?:gnu )?general public {L}(?: as published by the free software foundation(?: either)?)?{V} 2(?: 0)?"]),
    ("gpl-3.0", "general", ["(?:gnu )?general public {L}(?: as published by the free software foundation(?: either)?)?{V} 3(?: 0)?"]),
    ("gpl", "general", ["gnu general public {L}"]),
    ("gpl-2.0", "gpl*", ["gpl ?v?2(?: 0)?", "gplv2"]),
    ("gpl-3.0", "gpl*", ["gpl ?v?3(?: 0)?"]),
    ("gpl-3.0", "gplv3", ["gplv3"]),
    ("gpl", "gnu", ["gnu gpl"]),
    ("gfdl-1.1", "documentation", ["(?:gnu )?free documentation {L}{V} 1 1"]),
    ("gfdl-1.2", "documentation", ["(?:gnu )?free documentation {L}{V} 1 2"]),
    ("gfdl-1.3", "documentation", ["(?:gnu )?free documentation {L}{V} 1 3"]),
    ("gfdl", "documentation", ["(?:gnu )?free documentation {L}"]),
    ("apache-1.0", "apache", ["apache {L}{V} 1 0"]),
    ("apache-1.1", "apache", ["apache(?: software)? {L}{V} 1 1"]),
    ("apache-2.0", "apache", ["apache(?: software)? {L}{V} 2(?: 0)?", "apache 2(?: 0)?(?: {L})?", "apache org licenses license 2 0"]),
    ("apache", "apache", ["apache(?: software)? {L}"]),
    ("mit", "mit", ["mit {L}", "mit style {L}", "mit expat {L}"]),
    ("mit", "expat", ["expat {L}"]),
    ("mit-0", "attribution", ["mit no attribution"]),
    ("x11", "x11", ["x11 {L}"]),
    ("bsd-0-clause", "clause", ["(?:zero|0) clause bsd(?: {L})?", "bsd (?:zero|0) clause(?: {L})?"]),
    ("bsd-1-clause", "clause", ["(?:one|1) clause bsd(?: {L})?", "bsd (?:one|1) clause(?: {L})?"]),
    ("bsd-2-clause", "clause", ["(?:two|2) clause bsd(?: {L})?", "bsd (?:two|2) clause(?: {L})?"]),
    ("bsd-3-clause", "clause", ["(?:three|3) clause bsd(?: {L})?", "bsd (?:three|3) clause(?: {L})?"]),
    ("bsd-4-clause", "clause", ["(?:four|4) clause bsd(?: {L})?", "bsd (?:four|4) clause(?: {L})?"]),
    ("bsd-2-clause", "simplified", ["simplified bsd(?: {L})?"]),
    ("bsd-2-clause", "freebsd", ["freebsd {L}"]),
    ("bsd-3-clause", "revised", ["revised bsd(?: {L})?"]),
    ("bsd-3-clause", "modified", ["modified bsd(?: {L})?"]),
    ("bsd-3-clause", "new", ["new bsd(?: {L})?"]),
    ("bsd", "bsd", ["bsd {L}", "bsd style {L}"]),
    ("isc", "isc", ["isc {L}"]),
    ("mpl-1.0", "mozilla", ["mozilla public {L}{V} 1 0"]),
    ("mpl-1.1", "mozilla", ["mozilla public {L}{V} 1 1"]),
    ("mpl-2.0", "mozilla", ["mozilla public {L}{V} 2(?: 0)?"]),
    ("mpl", "mozilla", ["mozilla public {L}"]),
    ("mpl-2.0", "mpl*", ["mpl ?v?2(?: 0)?"]),
    ("epl-1.0", "eclipse", ["eclipse public {L}{V} 1(?: 0)?"]),
    ("epl-2.0", "eclipse", ["eclipse public {L}{V} 2(?: 0)?"]),
    ("epl", "eclipse", ["eclipse public {L}"]),
    ("edl-1.0", "eclipse", ["eclipse distribution {L}{V} 1(?: 0)?"]),
    ("cddl-1.0", "cddl", ["cddl{V} 1(?: 0)?"]),
    ("cddl-1.1", "cddl", ["cddl{V} 1 1"]),
    ("cddl", "distribution", ["common development and distribution {L}"]),
    ("cpl-1.0", "common", ["common public {L}(?:{V} 1(?: 0)?)?"]),
    ("cpal-1.0", "attribution", ["common public attribution {L}(?:{V} 1(?: 0)?)?"]),
    ("artistic-1.0", "artistic", ["artistic {L}{V} 1(?: 0)?"]),
    ("artistic-2.0", "artistic", ["artistic {L}{V} 2(?: 0)?"]),
    ("artistic", "artistic", ["artistic {L}"]),
    ("perl", "perl", ["same terms as perl(?: itself)?"]),
    ("python-2.0", "python", ["python(?: software foundation)? {L}(?:{V} 2(?: 0)?)?"]),
    ("php-3.01", "php", ["php {L}{V} 3 0?1"]),
    ("php", "php", ["php {L}"]),
    ("ruby", "ruby", ["ruby s? ?{L}"]),
    ("zlib", "zlib", ["zlib(?: libpng)? {L}"]),
    ("libpng", "libpng", ["libpng {L}"]),
    ("bsl-1.0", "boost", ["boost software {L}(?:{V} 1(?: 0)?)?"]),
    ("busl-1.1", "business", ["business source {L}(?:{V} 1 1)?"]),
    ("elastic-2.0", "elastic", ["elastic {L}(?:{V} 2(?: 0)?)?"]),
    ("sspl-1.0", "server", ["server side public {L}(?:{V} 1(?: 0)?)?"]),
    ("eupl-1.1", "union", ["european union public licen[cs]e{V} 1 1"]),
    ("eupl-1.2", "union", ["european union public licen[cs]e{V} 1 2"]),
    ("eupl", "union", ["european union public licen[cs]e"]),
    ("cecill-2.1", "cecill", ["cecill{V} 2 1"]),
    ("cecill", "cecill", ["cecill(?: b| c)?(?: {L})?"]),
    ("osl-3.0", "open", ["open software {L}(?:{V} 3(?: 0)?)?"]),
    ("afl-3.0", "academic", ["academic free {L}(?:{V} 3(?: 0)?)?"]),
    ("ofl-1.1", "font", ["(?:sil )?open font {L}(?:{V} 1 1)?"]),
    ("odbl-1.0", "database", ["open (?:data commons open )?database {L}(?:{V} 1(?: 0)?)?"]),
    ("odc-by-1.0", "commons", ["open data commons attribution {L}"]),
    ("pddl-1.0", "dedication", ["public domain dedication and {L}"]),
    ("ms-pl", "microsoft", ["microsoft public {L}"]),
    ("ms-rl", "microsoft", ["microsoft reciprocal {L}"]),
    ("intel", "intel", ["intel open source {L}"]),
    ("ibm-pl", "ibm", ["ibm public {L}"]),
    ("apsl-2.0", "apple", ["apple public source {L}(?:{V} 2(?: 0)?)?"]),
    ("nasa-1.3", "nasa", ["nasa open source agreement(?:{V} 1 3)?"]),
    ("ncsa", "ncsa", ["(?:university of illinois )?ncsa(?: open source)? {L}"]),
    ("postgresql", "postgresql", ["postgresql {L}"]),
    ("openssl", "openssl", ["openssl {L}"]),
    ("curl", "curl", ["curl {L}"]),
    ("json", "evil", ["shall be used for good not evil"]),
    ("beerware", "beer*", ["beer ware {L}", "beerware {L}?"]),
    ("wtfpl", "wtfpl", ["wtfpl"]),
    ("unlicense", "unlicense", ["(?:the )?unlicense"]),
    ("zpl-2.1", "zope", ["zope public {L}(?:{V} 2 1)?"]),
    ("upl-1.0", "universal", ["universal permissive {L}(?:{V} 1(?: 0)?)?"]),
    ("w3c", "w3c", ["w3c software(?: notice and)? {L}"]),
    ("unicode", "unicode", ["unicode(?: data files and software)? {L}"]),
    ("cc0-1.0", "cc0", ["cc0(?: 1 0)?(?: universal)?"]),
    ("cc0-1.0", "zero", ["creative commons zero(?: v?1 0)?(?: universal)?"]),
    ("cc-pdm", "mark", ["public domain mark(?: 1 0)?"]),
    ("cc-sampling", "sampling", ["creative commons sampling(?: plus)?"]),
]

# Licences by elements: Creative Commons combinations, with and without a version.
CC = {"by": "attribution", "by sa": "attribution share ?alike", "by nd": "attribution no ?deriv(?:ative|atives|s)(?: works)?", "by nc": "attribution non ?commercial", "by nc sa": "attribution non ?commercial share ?alike", "by nc nd": "attribution non ?commercial no ?deriv(?:ative|atives|s)(?: works)?"}
CC_VERSIONS = ["1 0", "2 0", "2 5", "3 0", "4 0"]

# Texts that are typical of a licence, or of no licence at all.
PHRASES: list[tuple[str, str, str]] = [
    ("mit", "hereby", "permission is hereby granted free of charge to any person obtaining a copy of this software"),
    ("mit", "substantial", "the above copyright notice and this permission notice shall be included in all copies or substantial portions"),
    ("isc", "fee", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("bsd", "redistribution*", "redistributions? of source code must retain the above copyright notice"),
    ("bsd-3-clause", "endorse", "neither the name of .{1,80}? may be used to endorse or promote products"),
    ("bsd-4-clause", "advertising", "all advertising materials mentioning features or use of this software"),
    ("gpl", "redistribute", "you can redistribute it and or modify it under the terms of the gnu general public {L}"),
    ("gpl", "merchantability", "without even the implied warranty of merchantability or fitness for a particular purpose see the gnu general public {L}"),
    ("apache-2.0", "compliance", "you may not use this file except in compliance with the {L}"),
    ("mpl-2.0", "mozilla", "this source code form is subject to the terms of the mozilla public {L}"),
    ("unlicense", "unencumbered", "this is free and unencumbered software released into the public domain"),
    ("unlicense", "unencumbered", "free and unencumbered software"),
    ("zlib", "misrepresented", "altered source versions must be plainly marked as such and must not be misrepresented"),
    ("bsl-1.0", "boost", "distributed under the boost software {L}"),
    ("wtfpl", "want", "do what the (?:fuck|f ?\\w*) you want to public {L}"),
    ("public-domain", "domain", "(?:released|dedicated|placed|put) (?:in|in ?to|to) the public domain"),
    ("public-domain", "domain", "this (?:work|file|text|software|page) is (?:in|part of) the public domain"),
    ("proprietary", "proprietary", "(?:confidential and proprietary|proprietary and confidential)(?: information)?"),
    ("proprietary", "unauthori*", "unauthori[sz]ed (?:copying|reproduction|use|distribution)(?: or \\w+)? (?:of this \\w+|is|prohibited)"),
    ("proprietary", "part", "no part of this (?:publication|document|work|book|text) may be (?:reproduced|copied|distributed)"),
    ("proprietary", "written", "without (?:the )?(?:prior |express )*written (?:permission|consent) of"),
    ("proprietary", "trade", "contains trade secrets"),
    ("copyright", "copyright", "copyright(?: c| ©)?(?: by)? (?:19|20)\\d\\d(?: (?:19|20)\\d\\d)?"),
    ("copyright", "copyrighted", "this (?:work|material|document) is copyrighted"),
    ("terms-of-use", "terms", "subject to (?:the|our) terms (?:of (?:use|service)|and conditions)"),
    ("non-commercial", "*commercial", "for non ?commercial (?:use|purposes)(?: only)?"),
    ("non-commercial", "personal", "for personal use only"),
    ("evaluation", "evaluation", "for evaluation purposes only"),
    ("eula", "agreement", "end user licen[cs]e agreement"),
    ("fair-use", "fair", "fair (?:use|dealing) (?:doctrine|provisions?|act)"),
]

# A name in such a context is surer than a bare name.
CONTEXTS: list[tuple[str, str, float]] = [
    ("under", "(?:is |are )?(?:licen[cs]ed|released|distributed|available|provided|published|made available|covered|issued) under (?:the )?(?:terms of )?(?:the )?(?:gnu )?", 1.0),
    ("spdx", "spdx {L} identifier ", 1.0),
    ("terms", "(?:under|subject to) the terms of (?:the )?(?:gnu )?", 0.95),
    ("see", "see (?:the )?(?:file )?(?:gnu )?", 0.8),
    ("agree", "(?:you )?agree to (?:the )?", 0.8),
    ("", "", 0.7),
]


@dataclass(frozen=True)
class Rule:
    label: str
    keyword: bytes
    priority: int
    confidence: float
    regex: re.Pattern


def _filled(x: str) -> str:
    return x.replace("{V} ", V).replace("{V}", "").replace("{L}", LIC)


def _rule(label: str, keyword: str, priority: int, confidence: float, body: str) -> Rule:
    gate = f" {keyword} ".replace(" *", "").replace("* ", "")
    return Rule(label, gate.encode(), priority, confidence, re.compile(f"(?<= ){_filled(body)}(?= )".encode()))


def build_rules() -> list[Rule]:
    """All signature rules, in order of priority: characteristic texts, names in a context, names with "or later", bare names."""
    out = [_rule(label, word, 0, 0.95, body) for label, word, body in PHRASES]
    names = [(label, word, body) for label, word, bodies in NAMES for body in bodies]
    for parts, words in CC.items():
        short = parts.replace(" ", "-")
        for v in CC_VERSIONS:
            label = f"cc-{short}-{v.replace(' ', '.')}"
            names += [(label, "cc", f"cc {parts} {v}"), (label, "commons", f"creative commons {words}(?: {v}| (?:international|unported|generic))?(?: {{L}})?{{V}} {v}")]
        names += [(f"cc-{short}", "cc", f"cc {parts}"), (f"cc-{short}", "commons", f"creative commons {words}")]
    for label, word, body in names:
        for k, (_, before, sure) in enumerate(CONTEXTS):
            out.append(_rule(label, word, 1 + k, sure, before + body))
        if re.match("a?l?gpl", label) and label[-1].isdigit():
            out.append(_rule(f"{label}+", word, 0, 1.0, f"{body}{LATER}"))
    return sorted(out, key=lambda r: r.priority)


class Scanner:
    """Rules by keyword, and the scan of one text."""

    def __init__(self, rules: list[Rule] | None = None):
        self.by_word: dict[bytes, list[Rule]] = {}
        for r in rules if rules is not None else build_rules():
            self.by_word.setdefault(r.keyword, []).append(r)

    def detections(self, padded: bytes) -> list[tuple[int, int, Rule]]:
        """Kept (start, end, rule), by place; contained ones of later order are suppressed."""
        found = [(m.start(), m.end(), r) for word, rules in self.by_word.items() if word in padded for r in rules for m in r.regex.finditer(padded)]
        found.sort(key=lambda d: (d[2].priority, d[0] - d[1], d[0], d[2].label))
        kept: list[tuple[int, int, Rule]] = []
        # Kept spans that no other kept span contains have rising starts and rising ends.
        starts: list[int] = []
        ends: list[int] = []
        for d in found:
            at = bisect_right(starts, d[0])
            if at and ends[at - 1] >= d[1]:
                continue
            kept.append(d)
            at = bisect_left(starts, d[0])
            to = bisect_right(ends, d[1], at)
            starts[at:to], ends[at:to] = [d[0]], [d[1]]
        return sorted(kept, key=lambda d: d[:2])

    def scan(self, text: str) -> tuple:
        """n_words, n_base, first_word, last_word, base_labels, labels, score."""
        words = text.encode("utf-8", "surrogatepass").translate(LOWER).split()
        padded = b" %s " % b" ".join(words)
        n_base, places, base = 0, [], set()
        for phrase, label in BASE.items():
            at = padded.find(b" %s " % phrase)
            while at >= 0:
                n_base += 1
                base.add(label)
                places.append(at)
                at = padded.find(b" %s " % phrase, at + 1)
        kept = self.detections(padded)
        index = lambda at: padded.count(b" ", 0, at)
        score = max([r.confidence for _, _, r in kept] + [0.5] * bool(base), default=0.0)
        return (len(words), n_base, index(min(places)) if places else None, index(max(places)) if places else None, ",".join(sorted(base)), ",".join(sorted(base | {r.label for _, _, r in kept})), float(score))


def scan_licenses(docs: DataFrame) -> DataFrame:
    """One row for each row of ``docs``: counts and places of base phrases, labels, score; a null text counts as empty.

    first_word and last_word are null without a base phrase; labels are empty strings if none. Whole texts are read;
    repeated rows get a row each; other columns aren't read.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner()
        for b in batches:
            cols = list(zip(*map(scanner.scan, texts_of(b.column(1))), strict=True)) or [()] * 7
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, t) for c, t in zip(cols, [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64()], strict=True))], names=NAMES_OUT)

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text")).mapInArrow(run, "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")


NAMES_OUT = ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"]
