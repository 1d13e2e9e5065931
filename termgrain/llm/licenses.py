"""License scans by ordered signature rules, in DataFrame functions only.

Every rule is a regular expression with a label, a priority, a weight and a keyword that each of its matches
holds.  A document is looked at only if it holds one of a few stems, and a rule is tried only if its keyword
stands in the document.  Between the words of a phrase any white space may stand, with comment marks at the
beginnings of lines, so that wrapped headers match.
All places where a rule matches are detections; a detection that lies inside another is suppressed if the
other has the better priority, or the same one and is longer, or the same length and an earlier rule.  What
is left gives the labels; the score is the greatest weight among them.

Besides, the base phrases (three, in words) are counted and placed; their labels always stay.

Everything happens inside a row, so a document with any number of detections needs no shuffle.

Cases: null texts count as empty (no words, no labels, score 0); only A-Z are lower-cased; texts are read
whole; repeated rows alike; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_ANY_CASE_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: Base phrases and their labels (fixed values).
BASE = ((("mit", "license"), "mit"), (("apache", "license"), "apache"), (("general", "public", "license"), "gpl"))
BASE_SCORE = 0.5
#: Each keyword of a rule holds one of these.
STEMS = ("licen", "copyright", "spdx", "permission", "redistribut", "warrant", "domain", "reserved", "creative", "cc0", "1.0", "2.0", "2.5", "3.0", "4.0", "opensource", "copyleft", "proprietary")

#: White space, with the marks that begin a line of a comment; stands for each space of the patterns below.
_GAP = r"[\x09-\x0D\x20]+(?:(?:[*#;%>!|]+|//+|--+)[\x09-\x0D\x20]+)*"
_VERSION = r",? ?(?:version|ver\.?|v\.?) ?"
#: A bare digit on a new line may be a list's number: beyond a space it needs the word or its decimal.
_V = rf"(?:{_VERSION}|\x20?)"
#: SPDX identifier | how the title is written | keyword of the title.
_LICENSES = r"""
MIT | mit licen[sc]e | licen
MIT-0 | mit no attribution licen[sc]e | licen
X11 | x11 licen[sc]e | licen
ISC | isc licen[sc]e | licen
0BSD | (?:zero[- ]clause|0-clause) bsd licen[sc]e | licen
BSD-1-Clause | (?:1|one)[- ]clause bsd licen[sc]e | licen
BSD-2-Clause | (?:(?:2|two)[- ]clause bsd|simplified bsd|freebsd) licen[sc]e | licen
BSD-3-Clause | (?:(?:3|three)[- ]clause bsd|new bsd|modified bsd) licen[sc]e | licen
BSD-4-Clause | (?:(?:4|four)[- ]clause bsd|original bsd) licen[sc]e | licen
BSD | bsd(?:-style)? licen[sc]e | licen
Apache-1.0 | apache(?: software)? licen[sc]e{v}1\.0 | licen
Apache-1.1 | apache(?: software)? licen[sc]e{v}1\.1 | licen
Apache-2.0 | apache(?: software)? licen[sc]e{v}2(?:\.0)? | licen
GPL-1.0 | (?:gnu )?general public licen[sc]e{v}1(?:\.0)? | licen
GPL-2.0 | (?:gnu )?general public licen[sc]e{v}2(?:\.0)? | licen
GPL-3.0 | (?:gnu )?general public licen[sc]e{v}3(?:\.0)? | licen
LGPL-2.0 | (?:gnu )?(?:lesser|library) general public licen[sc]e{v}2(?:\.0)? | licen
LGPL-2.1 | (?:gnu )?lesser general public licen[sc]e{v}2\.1 | licen
LGPL-3.0 | (?:gnu )?lesser general public licen[sc]e{v}3(?:\.0)? | licen
LGPL | (?:gnu )?(?:lesser|library) general public licen[sc]e | licen
AGPL-3.0 | (?:gnu )?affero general public licen[sc]e{v}3(?:\.0)? | licen
AGPL | (?:gnu )?affero general public licen[sc]e | licen
GFDL-1.1 | (?:gnu )?free documentation licen[sc]e{v}1\.1 | licen
GFDL-1.2 | (?:gnu )?free documentation licen[sc]e{v}1\.2 | licen
GFDL-1.3 | (?:gnu )?free documentation licen[sc]e{v}1\.3 | licen
MPL-1.0 | mozilla public licen[sc]e{v}1\.0 | licen
MPL-1.1 | mozilla public licen[sc]e{v}1\.1 | licen
MPL-2.0 | mozilla public licen[sc]e{v}2(?:\.0)? | licen
EPL-1.0 | eclipse public licen[sc]e{v}1(?:\.0)? | licen
EPL-2.0 | eclipse public licen[sc]e{v}2(?:\.0)? | licen
CDDL-1.0 | common development and distribution licen[sc]e{v}1\.0 | licen
CDDL-1.1 | common development and distribution licen[sc]e{v}1\.1 | licen
CPL-1.0 | common public licen[sc]e{v}1(?:\.0)? | licen
IPL-1.0 | ibm public licen[sc]e{v}1(?:\.0)? | licen
EUPL-1.1 | european union public licen[sc]e{v}1\.1 | licen
EUPL-1.2 | european union public licen[sc]e{v}1\.2 | licen
OSL-3.0 | open software licen[sc]e{v}3(?:\.0)? | licen
AFL-3.0 | academic free licen[sc]e{v}3(?:\.0)? | licen
Artistic-1.0 | artistic licen[sc]e{v}1(?:\.0)? | licen
Artistic-2.0 | artistic licen[sc]e{v}2(?:\.0)? | licen
Zlib | (?:zlib|zlib/libpng) licen[sc]e | licen
Libpng | libpng licen[sc]e | licen
BSL-1.0 | boost software licen[sc]e{v}1(?:\.0)? | licen
BUSL-1.1 | business source licen[sc]e{v}1\.1 | licen
SSPL-1.0 | server side public licen[sc]e{v}1?(?:\.0)? | licen
Elastic-2.0 | elastic licen[sc]e{v}2(?:\.0)? | licen
Unlicense | the unlicense | licen
WTFPL | do what the f\S* you want to public licen[sc]e | licen
PostgreSQL | postgresql licen[sc]e | licen
Python-2.0 | (?:python software foundation|psf) licen[sc]e{v}2? | licen
PHP-3.01 | php licen[sc]e{v}3\.01 | licen
Ruby | ruby licen[sc]e | licen
NCSA | (?:university of illinois/)?ncsa open source licen[sc]e | licen
OpenSSL | openssl licen[sc]e | licen
Vim | vim licen[sc]e | licen
Zend-2.0 | zend licen[sc]e{v}2(?:\.0)? | licen
MS-PL | microsoft public licen[sc]e | licen
MS-RL | microsoft reciprocal licen[sc]e | licen
OFL-1.1 | sil open font licen[sc]e{v}1\.1 | licen
OFL-1.0 | sil open font licen[sc]e{v}1\.0 | licen
Beerware | beer-?ware licen[sc]e | licen
CeCILL-2.1 | cecill licen[sc]e{v}2\.1 | licen
CeCILL-B | cecill-b licen[sc]e | licen
ODbL-1.0 | open (?:data commons open )?database licen[sc]e{v}1?(?:\.0)? | licen
ODC-By-1.0 | open data commons attribution licen[sc]e{v}1?(?:\.0)? | licen
CDLA-Permissive-2.0 | community data licen[sc]e agreement,? permissive{v}2(?:\.0)? | licen
OGL-UK-3.0 | open government licen[sc]e{v}3(?:\.0)? | licen
RAIL-M | (?:open|creativeml open) rail(?:\+\+)?-m licen[sc]e | licen
Llama-Community | llama \S* ?community licen[sc]e | licen
JSON | json licen[sc]e | licen
W3C | w3c software(?: notice and)? licen[sc]e | licen
CPAL-1.0 | common public attribution licen[sc]e{v}1?(?:\.0)? | licen
QPL-1.0 | q public licen[sc]e{v}1?(?:\.0)? | licen
SISSL | sun industry standards source licen[sc]e | licen
Unicode-3.0 | unicode licen[sc]e{v}3(?:\.0)? | licen
"""
#: Creative Commons: element codes and how they are spelt out.
_ELEMENTS = {
    "by": r"attribution", "by-sa": r"attribution[- ]share-?\s?alike", "by-nc": r"attribution[- ]non-?commercial", "by-nd": r"attribution[- ]no-?\s?deriv\w*",
    "by-nc-sa": r"attribution[- ]non-?commercial[- ]share-?\s?alike", "by-nc-nd": r"attribution[- ]non-?commercial[- ]no-?\s?deriv\w*",
}
#: Phrases of license texts and notices: label | weight | keyword | pattern.
_TEXTS = r"""
mit | 0.95 | permission | permission is hereby granted,? free of charge,? to any person obtaining a copy
isc | 0.9 | permission | permission to use,? copy,? modify,? and(?:/or)? distribute this software for any purpose
bsd | 0.95 | redistribution | redistribution and use in source and binary forms
apache-2.0 | 0.95 | copyright | hereby grants to you a perpetual,? worldwide,? non-exclusive,? no-charge,? royalty-free,? irrevocable copyright licen[sc]e
apache-2.0 | 0.9 | warrant | unless required by applicable law or agreed to in writing,? software distributed under the licen[sc]e is distributed on an "?as is"? basis,? without warrant
gpl | 0.9 | redistribut | this program is free software[:;,]? you can redistribute it
gpl | 0.7 | warrant | without even the implied warranty of merchantability
mpl-2.0 | 0.95 | licen | this source code form is subject to the terms of the mozilla public licen[sc]e
public-domain | 0.9 | domain | (?:released|placed|dedicated|is|are) (?:in|into|to) the public domain
public-domain | 0.5 | domain | public domain
copyright-notice | 0.6 | copyright | copyright (?:\(c\)|©)? ?[12][0-9]{3}
copyright-notice | 0.4 | copyright | (?:\(c\)|©) copyright
all-rights-reserved | 0.8 | reserved | all rights reserved
proprietary | 0.7 | proprietary | proprietary (?:and confidential|licen[sc]e|software)
copyleft | 0.3 | copyleft | copyleft
warranty-disclaimer | 0.5 | warrant | without warrant(?:y|ies) (?:of any kind|or conditions)
license-file | 0.4 | licen | see (?:the )?(?:accompanying |included )?licen[sc]e(?:\.txt|\.md)?(?: file)? for (?:more )?(?:details|information)
gpl | 0.5 | licen | general public licen[sc]e
apache | 0.5 | licen | apache licen[sc]e
creative-commons | 0.5 | licen | creative commons licen[sc]e
permissive | 0.3 | licen | permissive licen[sc]e
commercial | 0.5 | licen | commercial licen[sc]e
license-mention | 0.2 | licensed | licensed under
license-mention | 0.1 | license | license
"""
#: Detections of a text that a fold gathers at a time.
_BLOCK = 256
_UNDER = r"(?:licen[sc]ed|released|distributed|available|published|provided|covered|governed) (?:under|by) (?:the )?(?:terms (?:and conditions )?of (?:the )?)?"


@dataclass(frozen=True)
class Rule:
    label: str
    priority: int
    weight: float
    keyword: str
    pattern: str


def _spaced(pattern: str) -> str:
    for old, new in (("[- ]", "(?:-|\0)"), (r"\s?", "(?:\0)?"), (" ?", "(?:\0)?"), (" ", "\0"), ("\0", _GAP)):
        pattern = pattern.replace(old, new)
    return pattern


def _title(pattern: str) -> str:
    pattern = re.sub(r"\{v\}(\d)\(\?:\\\.0\)\?", lambda m: rf"(?:{_V}{m[1]}(?:\.0)?| {m[1]}\.0)", pattern)
    pattern = re.sub(r"\{v\}(?=\d\\\.)", lambda _: f"(?:{_VERSION}| ?)", pattern)
    return pattern.replace("{v}", _V)


def rules() -> list[Rule]:
    """The rules in order: identifiers, links, grants, titles, then phrases of texts and mentions."""
    rows = [tuple(x.strip() for x in line.split(" | ")) for line in _LICENSES.strip().splitlines()]
    titles = [(spdx, _title(title), keyword) for spdx, title, keyword in rows]
    for code, words in _ELEMENTS.items():
        for version in ("1.0", "2.0", "2.5", "3.0", "4.0"):
            v = version.replace(".", r"\.")
            titles.append((f"CC-{code.upper()}-{version}", rf"(?:cc[- ]{code}[- ]{v}|creative commons {words} {v}(?: international)?(?: licen[sc]e)?)", version))
    titles += [("CC0-1.0", r"cc0(?:[- ]1\.0)?", "cc0"), ("CC0-1.0", r"creative commons zero", "creative")]
    escape = lambda x: "".join("\\" + c if c in ".+" else c for c in x.lower())
    out = [Rule(spdx.lower(), 0, 1.0, "spdx-license-identifier", rf"spdx-license-identifier:\s*{escape(spdx)}(?:-only|-or-later)?\b") for spdx in dict.fromkeys(spdx for spdx, _, _ in titles)]
    out += [Rule(f"cc-{code}-{v}", 1, 0.95, f"creativecommons.org/licenses/{code}/{v}", rf"creativecommons\.org/licenses/{code}/{escape(v)}") for code in _ELEMENTS for v in ("1.0", "2.0", "2.5", "3.0", "4.0")]
    links = {"apache-2.0": "apache.org/licenses/license-2.0", "mit": "opensource.org/licenses/mit", "gpl-3.0": "gnu.org/licenses/gpl-3.0", "gpl-2.0": "gnu.org/licenses/gpl-2.0", "lgpl-3.0": "gnu.org/licenses/lgpl-3.0", "agpl-3.0": "gnu.org/licenses/agpl-3.0", "mpl-2.0": "mozilla.org/mpl/2.0/license", "bsd-3-clause": "opensource.org/licenses/bsd-3-clause", "bsd-2-clause": "opensource.org/licenses/bsd-2-clause", "cc0-1.0": "creativecommons.org/publicdomain/zero/1.0"}
    out += [Rule(label, 1, 0.95, link, escape(link)) for label, link in links.items()]
    out += [Rule(spdx.lower(), 2, 0.9, keyword, r"\b" + _spaced(_UNDER + title) + r"\b") for spdx, title, keyword in titles]
    out += [Rule(spdx.lower(), 3, 0.7, keyword, r"\b" + _spaced(title) + r"\b") for spdx, title, keyword in titles]
    for line in _TEXTS.strip().splitlines():
        label, weight, keyword, pattern = (x.strip() for x in line.split(" | "))
        out.append(Rule(label, 4 if float(weight) > 0.5 else 5, float(weight), keyword, _spaced(pattern)))
    return out


def lowered(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def _detections() -> Column:
    """All detections in column ``low``: (rule, label, priority, weight, begin, end), begin and end in characters."""
    table = F.array(*(F.struct(F.lit(i).alias("rule"), F.lit(r.label).alias("label"), F.lit(r.priority).alias("priority"), F.lit(r.weight).alias("weight"), F.lit(r.keyword).alias("keyword"), F.lit(r.pattern).alias("pattern")) for i, r in enumerate(rules())))
    tried = F.filter(table, lambda r: F.contains(F.col("low"), r["keyword"]) & F.regexp_like("low", r["pattern"]))
    def places(r):
        # what stands between the matches, and the matches, give every match its place
        matches = F.regexp_extract_all("low", r["pattern"], F.lit(0))
        steps = F.zip_with(F.split("low", r["pattern"], -1), matches, lambda gap, match: F.struct(F.length(gap).alias("gap"), F.length(match).alias("len")))
        ends = lambda at, s: at + s["gap"] + s["len"]
        spans = _scan(F.filter(steps, lambda s: s["len"].isNotNull()), F.lit(0), ends, lambda at, s: F.struct((at + s["gap"]).alias("begin"), ends(at, s).alias("end")), "array<struct<begin:int,end:int>>")
        return F.transform(spans, lambda x: F.struct(r["rule"].alias("rule"), r["label"].alias("label"), r["priority"].alias("priority"), r["weight"].alias("weight"), x["begin"].alias("begin"), x["end"].alias("end")))

    return F.flatten(F.transform(tried, places))


def _scan(items: Column, start: Column, step, result, kind: str) -> Column:
    """``result`` of every item and the state before it, where ``step`` gives the state after it.

    Results are gathered in blocks, since an array grown by one item is copied each time."""
    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(items) - 1) / _BLOCK).cast("int")), lambda i: F.slice(items, i * _BLOCK + 1, F.lit(_BLOCK)))
    state = lambda at, out, t: F.struct(at.alias("at"), out.cast(t).alias("out"))

    def block(a, own):
        inner = F.aggregate(own, state(a["at"], F.array(), kind), lambda b, x: state(step(b["at"], x), F.concat(b["out"], F.array(result(b["at"], x))), kind))
        bound = F.transform(F.array(inner), lambda i: state(i["at"], F.concat(a["out"], F.array(i["out"])), f"array<{kind}>"))
        return bound[0]

    return F.when(F.size(items) == 0, F.array().cast(kind)).otherwise(F.aggregate(blocks, state(start, F.array(), f"array<{kind}>"), block, lambda a: F.flatten(a["out"])))


def _kept(found: Column) -> Column:
    """Sweeps the detections from left to right, longer ones first where they begin together, and keeps for every
    priority how far its detections reach: a detection is suppressed if one of its own priority or a better one
    reaches its end."""
    levels = F.sequence(F.lit(0), F.lit(max(r.priority for r in rules())))
    keyed = F.array_sort(F.transform(found, lambda d: F.struct(d["begin"].alias("begin"), (-d["end"]).alias("back"), d["priority"].alias("priority"), d["rule"].alias("rule"), d["label"].alias("label"), d["weight"].alias("weight"))))
    reach = F.transform(levels, lambda _: F.lit(-1))
    after = lambda at, d: F.transform(at, lambda e, p: F.when(p == d["priority"], F.greatest(e, -d["back"])).otherwise(e))
    free = lambda at, d: F.array_max(F.slice(at, F.lit(1), d["priority"] + 1)) < -d["back"]
    flags = _scan(keyed, reach, after, free, "array<boolean>")
    kept = F.filter(F.arrays_zip(keyed.alias("d"), flags.alias("free")), lambda x: x["free"])
    return F.transform(kept, lambda x: F.struct(x["d"]["label"].alias("label"), x["d"]["weight"].alias("weight"), x["d"]["begin"].alias("begin"), (-x["d"]["back"]).alias("end")))


def _base_places() -> Column:
    """(start, label) of all base phrases among the words of column ``words``."""

    def places(phrase, label):
        def stands(i):
            return F.coalesce(reduce(and_, (F.get("words", i + k) == w for k, w in enumerate(phrase))), F.lit(False))

        return F.transform(F.filter(F.sequence(F.lit(0), F.size("words")), stands), lambda i: F.struct(i.cast("long").alias("start"), F.lit(label).alias("label")))

    return F.concat(*(places(phrase, label) for phrase, label in BASE))


def license_scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, detections (label, begin, end)."""
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    df = df.select("doc_id", F.regexp_count("text", F.lit(_ANY_CASE_WORD)).cast("long").alias("n_words"), lowered(F.col("text")).alias("low"))
    gate = F.contains(F.col("low"), F.lit(STEMS[0]))
    for stem in STEMS[1:]:
        gate = gate | F.contains(F.col("low"), F.lit(stem))
    df = df.withColumn("gate", gate)
    kind = "array<struct<rule:int,label:string,priority:int,weight:double,begin:int,end:int>>"
    df = df.select(
        "doc_id", "n_words",
        F.when(F.col("gate"), _detections()).otherwise(F.array().cast(kind)).alias("found"),
        F.when(F.col("gate") & F.contains(F.col("low"), F.lit("license")), F.regexp_extract_all("low", F.lit(WORD), F.lit(0))).otherwise(F.array().cast("array<string>")).alias("words"),
    )
    df = df.select("doc_id", "n_words", _kept(F.col("found")).alias("kept"), _base_places().alias("base"))
    starts = F.transform("base", lambda b: b["start"])
    base_labels = F.array_sort(F.array_distinct(F.transform("base", lambda b: b["label"])))
    labels = F.array_sort(F.array_distinct(F.concat(F.transform("base", lambda b: b["label"]), F.transform("kept", lambda k: k["label"]))))
    weight = F.coalesce(F.array_max(F.transform("kept", lambda k: k["weight"])), F.lit(0.0))
    return df.select(
        "doc_id", "n_words", F.size("base").cast("long").alias("n_base"), F.array_min(starts).alias("first_word"), F.array_max(starts).alias("last_word"),
        F.array_join(base_labels, ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"),
        F.greatest(weight, F.when(F.size("base") > 0, BASE_SCORE).otherwise(0.0)).alias("score"),
        F.transform("kept", lambda k: F.struct(k["label"], k["begin"], k["end"])).alias("detections"),
    )
