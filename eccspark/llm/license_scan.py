"""License scans by ordered signature rules.

A rule is a regular expression with a priority, a label and the keywords of which a text must hold all before the
expression is tried; one automaton finds all keywords in a single pass.  Rules see a text whose runs of white space, with the
comment marks that begin a line, are one space each, so a notice may be wrapped; spans are those of the text as it stands.
Detections are taken by priority, then length, then place; one that lies inside a detection already taken is suppressed.
"""

from __future__ import annotations

import re
from bisect import bisect_right, insort
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import TO_LOWER, documents, pick, worker_cache

# The phrases and labels of the base detections.
BASE = {("mit", "license"): "mit", ("apache", "license"): "apache", ("general", "public", "license"): "gpl"}

# Label, pattern of the name, keyword, versions ("" for none), identifier.
FAMILIES = [
    ("mit", "mit", "mit", [""], "mit"),
    ("mit-0", "mit no attribution", "no attribution", [""], "mit-0"),
    ("x11", "x11", "x11", [""], "x11"),
    ("isc", "isc", "isc", [""], "isc"),
    ("apache", "apache(?: software)?", "apache", ["1.0", "1.1", "2.0"], "apache"),
    ("bsd-2-clause", "(?:2-clause|two-clause|simplified|freebsd) bsd", "bsd", [""], "bsd-2-clause"),
    ("bsd-3-clause", "(?:3-clause|three-clause|new|modified|revised) bsd", "bsd", [""], "bsd-3-clause"),
    ("bsd-4-clause", "(?:4-clause|four-clause|original|old) bsd", "bsd", [""], "bsd-4-clause"),
    ("gpl", "gnu general public", "general public", ["1.0", "2.0", "3.0"], "gpl"),
    ("lgpl", "gnu (?:lesser|library) general public", "general public", ["2.0", "2.1", "3.0"], "lgpl"),
    ("agpl", "gnu affero general public", "affero", ["1.0", "3.0"], "agpl"),
    ("gfdl", "gnu free documentation", "free documentation", ["1.1", "1.2", "1.3"], "gfdl"),
    ("mpl", "mozilla public", "mozilla", ["1.0", "1.1", "2.0"], "mpl"),
    ("epl", "eclipse public", "eclipse", ["1.0", "2.0"], "epl"),
    ("cddl", "common development and distribution", "common development", ["1.0", "1.1"], "cddl"),
    ("cpl", "common public", "common public", ["1.0"], "cpl"),
    ("eupl", "european union public", "european union", ["1.0", "1.1", "1.2"], "eupl"),
    ("artistic", "artistic", "artistic", ["1.0", "2.0"], "artistic"),
    ("afl", "academic free", "academic free", ["2.1", "3.0"], "afl"),
    ("osl", "open software", "open software", ["2.1", "3.0"], "osl"),
    ("bsl", "boost software", "boost", ["1.0"], "bsl"),
    ("busl", "business source", "business source", ["1.1"], "busl"),
    ("sspl", "server side public", "server side", ["1.0"], "sspl"),
    ("zlib", "zlib", "zlib", [""], "zlib"),
    ("libpng", "libpng", "libpng", ["", "2.0"], "libpng"),
    ("openssl", "openssl", "openssl", [""], "openssl"),
    ("php", "php", "php", ["3.0", "3.01"], "php"),
    ("python", "python software foundation", "python software", ["2.0"], "psf"),
    ("ruby", "ruby", "ruby", [""], "ruby"),
    ("ofl", "sil open font", "open font", ["1.0", "1.1"], "ofl"),
    ("odbl", "open (?:data commons open )?database", "database", ["1.0"], "odbl"),
    ("unlicense", "unlicense", "unlicense", [""], "unlicense"),
    ("wtfpl", "wtfpl", "wtfpl", ["", "2.0"], "wtfpl"),
    ("ms-pl", "microsoft public", "microsoft", [""], "ms-pl"),
    ("ms-rl", "microsoft reciprocal", "microsoft", [""], "ms-rl"),
    ("cecill", "cecill", "cecill", ["1.0", "2.0", "2.1"], "cecill"),
    ("eiffel", "eiffel forum", "eiffel", ["1.0", "2.0"], "efl"),
    ("lppl", "latex project public", "latex", ["1.0", "1.3c"], "lppl"),
    ("ncsa", "university of illinois(?:/ncsa)?(?: open source)?", "illinois", [""], "ncsa"),
    ("upl", "universal permissive", "universal permissive", ["1.0"], "upl"),
    ("vim", "vim", "vim", [""], "vim"),
    ("w3c", "w3c software", "w3c", [""], "w3c"),
    ("openrail", "(?:creativeml )?open rail(?:\\+\\+)?-m", "rail", [""], "openrail"),
]
# Forms of the attribution licenses.
CREATIVE = ["by", "by-sa", "by-nc", "by-nd", "by-nc-sa", "by-nc-nd"]
CREATIVE_VERSIONS = ["1.0", "2.0", "2.5", "3.0", "4.0"]
# Rules that belong to no family; priority, label, keywords, pattern.
SINGLE = [
    (70, "mit", ("permission is hereby granted",), r"permission is hereby granted,? free of charge,? to any person obtaining a copy"),
    (70, "bsd", ("redistribution and use",), r"redistribution and use in source and binary forms,? with or without modification"),
    (70, "isc", ("permission to use, copy",), r"permission to use, copy, modify,? and(?:/or)? distribute this software for any purpose"),
    (70, "zlib", ("in no event will the authors",), r"this software is provided 'as-is', without any express or implied warranty\. in no event will the authors"),
    (70, "unlicense", ("unencumbered software",), r"this is free and unencumbered software released into the public domain"),
    (72, "gpl", ("this program is free software",), r"this program is free software[;:,]? you can redistribute it and/or modify it under the terms of the gnu general public licen[cs]e"),
    (72, "lgpl", ("this library is free software",), r"this library is free software[;:,]? you can redistribute it and/or modify it under the terms of the gnu (?:lesser|library) general public licen[cs]e"),
    (72, "gpl", ("received a copy of the gnu",), r"received a copy of the gnu general public licen[cs]e"),
    (72, "lgpl", ("received a copy of the gnu",), r"received a copy of the gnu (?:lesser|library) general public licen[cs]e"),
    (72, "agpl", ("received a copy of the gnu",), r"received a copy of the gnu affero general public licen[cs]e"),
    (74, "gpl-2.0-or-later", ("any later version", "version 2"), r"general public licen[cs]e as published by the free software foundation[;,] either version 2 of the licen[cs]e, or \(at your option\) any later version"),
    (74, "gpl-3.0-or-later", ("any later version", "version 3"), r"general public licen[cs]e as published by the free software foundation[;,] either version 3 of the licen[cs]e, or \(at your option\) any later version"),
    (74, "mpl-2.0", ("this source code form",), r"this source code form is subject to the terms of the mozilla public licen[cs]e, v\. 2\.0"),
    (72, "mpl", ("contents of this file are subject",), r"the contents of this file are subject to the mozilla public licen[cs]e"),
    (72, "cddl", ("contents of this file are subject",), r"the contents of this file are subject to the terms of the common development and distribution licen[cs]e"),
    (72, "epl", ("accompanying materials",), r"this program and the accompanying materials are made available under the terms of the eclipse public licen[cs]e"),
    (72, "bsd-3-clause", ("neither the name of", "endorse or promote"), r"neither the name of [^.]{1,200}? nor the names of its contributors may be used to endorse or promote"),
    (73, "bsd-4-clause", ("all advertising materials",), r"all advertising materials mentioning features or use of this software must display"),
    (72, "bsl-1.0", ("any person or organization",), r"permission is hereby granted,? free of charge,? to any person or organization obtaining a copy of the software and accompanying documentation"),
    (70, "zlib", ("altered source versions",), r"altered source versions must be plainly marked as such"),
    (70, "unlicense", ("anyone is free to copy",), r"anyone is free to copy, modify, publish, use, compile, sell,? or distribute this software"),
    (70, "cc0", ("extent possible under law",), r"to the extent possible under law, [^.]{1,200}? waived all copyright"),
    (70, "apache-1.1", ("developed by the apache",), r"includes software developed by the apache software foundation"),
    (70, "openssl", ("developed by the openssl",), r"includes software developed by the openssl project"),
    (70, "php", ("includes php",), r"this product includes php software"),
    (70, "json", ("good, not evil",), r"the software shall be used for good, not evil"),
    (70, "perl", ("as perl itself",), r"under the same terms as perl itself"),
    (70, "beerware", ("beer",), r"\bbeer-?ware licen[cs]e\b"),
    (70, "npl", ("netscape public",), r"\bnetscape public licen[cs]e\b"),
    (55, "eula", ("license agreement",), r"\bend[- ]user license agreement\b"),
    (55, "research-only", ("only",), r"\bfor (?:research|academic|educational)(?: and (?:research|academic|educational))? (?:use|purposes) only\b"),
    (55, "noncommercial", ("commercial use",), r"\bfor (?:personal and )?non-?commercial use only\b"),
    (52, "proprietary", ("rights not expressly granted",), r"\brights not expressly granted\b"),
    (35, "warranty-disclaimer", ("without warranty of any kind",), r"\bthe software is provided [\"'“]?as is[\"'”]?, without warranty of any kind"),
    (35, "warranty-disclaimer", ("copyright holders and contributors",), r"\bthis software is provided by the copyright holders and contributors [\"'“]?as is"),
    (35, "warranty-disclaimer", ("implied warranty of",), r"\bwithout even the implied warranty of merchantability or fitness\b"),
    (20, "license-mention", ("licensed under",), r"\b(?:dual|tri)[- ]?licensed under\b"),
    (15, "license-reference", ("full text of the license",), r"\bthe full text of the license\b"),
    (15, "license-reference", ("copying",), r"\bcopying\.(?:txt|lesser|lib)\b"),
    (65, "cc0", ("cc0",), r"\bcc0(?:[- ]1\.0)?\b"),
    (60, "public-domain", ("public domain",), r"\b(?:released|placed|dedicated)? ?(?:in|into|to) the public domain\b"),
    (50, "proprietary", ("all rights reserved",), r"\ball rights reserved\b"),
    (50, "proprietary", ("proprietary", "confidential"), r"\bproprietary and confidential\b"),
    (40, "copyright-notice", ("copyright",), r"\bcopyright (?:\(c\)|©)? ?(?:19|20)[0-9]{2}\b"),
    (20, "license-mention", ("licensed under",), r"\blicensed under\b"),
    (20, "license-mention", ("released under",), r"\breleased under\b"),
    (15, "license-reference", ("see the license",), r"\bsee the license\b"),
    (15, "license-reference", ("license.txt",), r"\blicense\.txt\b"),
    (15, "license-reference", ("license.md",), r"\blicense\.md\b"),
]
# Short names that stand for nothing else, so they count without a version.
SHORT = ["gpl", "lgpl", "agpl", "gfdl", "mpl", "epl", "cddl", "eupl", "wtfpl", "cecill", "openrail"]
#: White space that is not one plain space, and the comment marks of a line's beginning.
GAP = re.compile(r"\s\s+|[^\S ]")
LEAD = re.compile(r"(?:(?:/?\*+/?|//+|#+|;+|--+|%+|<!--)\s+)*")


class Rule(NamedTuple):
    priority: int
    label: str
    keywords: tuple[str, ...]
    pattern: str


def rules() -> list[Rule]:
    """All rules, by falling priority.  Each family gives an identifier rule, and for each version a grant, a title and
    a short form; then come names without a version."""
    out = [Rule(*x) for x in SINGLE]
    word = r"licen[cs]e"
    for label, name, key, versions, ident in FAMILIES:
        for v in versions:
            tag = f"{label}-{v}" if v else label
            number = re.escape(v).replace(r"\.0", r"(?:\.0)?") if v else ""
            ver = rf",? (?:v|version )\.?{number}(?![0-9]|\.[0-9])" if v else ""
            grant = r"(?:licensed|released|distributed|available|published|provided) under (?:the terms of )?(?:the )?"
            out.append(Rule(90, tag, (key, "under"), rf"\b{grant}{name}(?: {word})?{ver}"))
            out.append(Rule(80, tag, (key,), rf"\b{name} {word}{ver}\b"))
            out.append(Rule(95, tag, ("spdx", ident), rf"\bspdx-license-identifier: ?{re.escape(ident)}{'-' + re.escape(v) if v else ''}(?:-only|-or-later|\+)?(?![\w.-])"))
            if v:
                out.append(Rule(60, tag, (ident,), rf"\b{re.escape(ident)}[- ]?v?{number}(?![\w]|\.[0-9])"))
        out.append(Rule(30, label, (key,), rf"\b{name} {word}\b"))
    for form in CREATIVE:
        spoken = form.replace("by", "attribution").replace("-nc", "[- ]?noncommercial").replace("-nd", "[- ]?noderiv(?:ative)?s").replace("-sa", "[- ]?sharealike")
        for v in CREATIVE_VERSIONS:
            tag, number = f"cc-{form}-{v}", re.escape(v)
            out.append(Rule(85, tag, (f"cc {form}",), rf"\bcc {form}(?:,? v?| version ){number}\b"))
            out.append(Rule(86, tag, ("cc-",), rf"\bcc-{form}-{number}\b"))
            out.append(Rule(88, tag, ("creative commons",), rf"\bcreative commons {spoken} {number}\b"))
            out.append(Rule(87, tag, ("creativecommons.org",), rf"creativecommons\.org/licenses/{form}/{number}"))
    out += [Rule(25, name, (name,), rf"\b{name}\b") for name in SHORT]
    return sorted(out, key=lambda r: (-r.priority, r.label, r.pattern))


def flattened(text: str) -> tuple[str, list[int], list[int]]:
    """The text with one space for each gap, and where the stretches between gaps begin: in it, and in the text given."""
    parts, new, old, length, at = [], [0], [0], 0, 0
    while gap := GAP.search(text, at):
        end = LEAD.match(text, gap.end()).end() if "\n" in gap[0] else gap.end()
        parts += (text[at : gap.start()], " ")
        length += gap.start() - at + 1
        at = end
        new.append(length)
        old.append(at)
    return "".join([*parts, text[at:]]), new, old


class Scanner:
    def __init__(self) -> None:
        import ahocorasick

        self.rules = rules()
        self.patterns = [re.compile(r.pattern) for r in self.rules]
        self.automaton = ahocorasick.Automaton()
        for k in sorted({k for r in self.rules for k in r.keywords}):
            self.automaton.add_word(k, k)
        self.automaton.make_automaton()
        self.words = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+").findall

    def detections(self, lower: str) -> list[tuple[int, int, int, str]]:
        """(start, end, priority, label) of what is left after suppression, in order of place."""
        flat, new, old = flattened(lower)
        held = {k for _, k in self.automaton.iter(flat)}
        if not held:
            return []

        def place(i: int) -> int:
            k = bisect_right(new, i) - 1
            return old[k] + i - new[k]

        found = []
        for rule, pattern in zip(self.rules, self.patterns, strict=True):
            if held.issuperset(rule.keywords):
                found += [(place(m.start()), place(m.end() - 1) + 1, rule.priority, rule.label) for m in pattern.finditer(flat)]
        taken: list[tuple[int, int, int, str]] = []
        ends: list[tuple[int, int]] = []  # of taken spans: by start, with the furthest end so far, none inside another
        for d in sorted(set(found), key=lambda d: (-d[2], d[0] - d[1], d[0], d[3])):
            at = bisect_right(ends, (d[0], 1 << 62))
            if at and ends[at - 1][1] >= d[1]:
                continue
            taken.append(d)
            inside = at
            while inside < len(ends) and ends[inside][1] <= d[1]:
                inside += 1
            ends[at:inside] = []
            insort(ends, (d[0], d[1]))
        return sorted(taken)

    def base(self, words: list[str]) -> tuple[list[int], set[str]]:
        starts, labels = [], set()
        for i, w in enumerate(words):
            if w == "license" and i:
                for phrase, label in BASE.items():
                    at = i - len(phrase) + 1
                    if at >= 0 and tuple(words[at : i + 1]) == phrase:
                        starts.append(at)
                        labels.add(label)
        return starts, labels

    def scan(self, text: str) -> dict:
        lower = text.translate(TO_LOWER)
        words = self.words(lower)
        starts, labels = self.base(words) if "license" in lower else ([], set())
        kept = self.detections(lower)
        every = labels | {d[3] for d in kept}
        # A rule's priority is its trust; a base phrase alone is as good as a bare name.
        score = max([d[2] / 100 for d in kept], default=0.3 if labels else 0.0)
        return {"n_words": len(words), "n_base": len(starts), "first_word": min(starts, default=None), "last_word": max(starts, default=None), "base_labels": ",".join(sorted(labels)), "labels": ",".join(sorted(every)), "score": score, "spans": [{"start": s, "end": e, "priority": p, "label": x} for s, e, p, x in kept]}


SPANS = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("priority", T.IntegerType()), T.StructField("label", T.StringType())]))
FIELDS = [("n_words", T.LongType()), ("n_base", T.LongType()), ("first_word", T.LongType()), ("last_word", T.LongType()), ("base_labels", T.StringType()), ("labels", T.StringType()), ("score", T.DoubleType()), ("spans", SPANS)]


def _scan(batches):
    cache = worker_cache("license_scan")
    if "licenses" not in cache:
        cache["licenses"] = Scanner()
    scan = cache["licenses"].scan
    span = pa.struct([("start", pa.int64()), ("end", pa.int64()), ("priority", pa.int32()), ("label", pa.string())])
    kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), pa.list_(span)]
    for batch in batches:
        rows = [scan(t.as_py()) for t in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array([r[f] for r in rows], k) for (f, _), k in zip(FIELDS, kinds, strict=True)]], names=["doc_id", *[f for f, _ in FIELDS]])


def license_scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans.

    Spans are code points of the text, end exclusive.  Null and empty texts have no words, labels '' and score 0;
    first_word and last_word are null where no base phrase stands.  Long texts are scanned whole.  Null ids and
    repeated rows come back as they are; other columns of docs are not read; an empty table gives an empty result.
    """
    rows = pick(docs, id_col, text_col)
    return rows.mapInArrow(_scan, T.StructType([T.StructField("doc_id", rows.schema["doc_id"].dataType), *[T.StructField(*f) for f in FIELDS]]))


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan(documents(spark, sf_dir)).withColumn("spans", F.to_json("spans"))
