"""License scans: ordered signature rules over normalised words.

A rule has a label, a priority, a keyword and a regular expression, all made
from the tables below. Texts are words, each in its own pair of spaces, so a
rule is a row of word alternatives. A rule runs only where its keyword occurs,
and rules run at all only where one of a few gate words occurs. A detection
inside another one (or of equal extent and later priority) is suppressed.

Defined results: null texts are empty and have no words; repeated rows are each
reported; an empty table gives no row; other columns take no part. Everything
is done within a row, so neither hot licenses nor copies meet in one task.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import GAP, ascii_lower, text_of

# Phrases that the scan always reports, with their labels.
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

# License families: keyword, names as word alternatives, versions.
FAMILIES = {
    "gpl": ("general public license|gpl", ["gnu general public license", "general public license", "gnu gpl", "gpl"], ["1", "2", "3"]),
    "lgpl": ("lesser general public|library general public|lgpl", ["gnu lesser general public license", "lesser general public license", "gnu library general public license", "gnu lgpl", "lgpl"], ["2", "2 1", "3"]),
    "agpl": ("affero|agpl", ["gnu affero general public license", "affero general public license", "gnu agpl", "agpl"], ["1", "3"]),
    "fdl": ("free documentation license|gfdl", ["gnu free documentation license", "free documentation license", "gfdl"], ["1 1", "1 2", "1 3"]),
    "apache": ("apache", ["apache license", "apache software license"], ["1", "1 1", "2"]),
    "mpl": ("mozilla|mpl", ["mozilla public license", "mpl"], ["1", "1 1", "2"]),
    "epl": ("eclipse public|epl", ["eclipse public license", "epl"], ["1", "2"]),
    "cddl": ("common development|cddl", ["common development and distribution license", "cddl"], ["1", "1 1"]),
    "eupl": ("european union public|eupl", ["european union public licence", "european union public license", "eupl"], ["1 1", "1 2"]),
    "osl": ("open software license", ["open software license"], ["2", "2 1", "3"]),
    "afl": ("academic free license", ["academic free license"], ["2", "2 1", "3"]),
    "artistic": ("artistic license", ["artistic license"], ["1", "2"]),
    "bsl": ("boost software", ["boost software license"], ["1"]),
    "python": ("python software foundation", ["python software foundation license"], ["2"]),
    "zpl": ("zope public", ["zope public license"], ["2", "2 1"]),
    "ofl": ("open font license", ["sil open font license", "open font license"], ["1", "1 1"]),
    "odbl": ("open database license", ["open database license"], ["1"]),
}
# Licenses that have no version: keyword and phrases.
PLAIN = {
    "mit": ("mit license|mit licence|x11 license|expat license", ["mit license", "mit licence", "x11 license", "expat license"]),
    "isc": ("isc license", ["isc license"]),
    "bsd-2": ("bsd", ["2 clause bsd license", "two clause bsd license", "simplified bsd license", "bsd 2 clause"]),
    "bsd-3": ("bsd", ["3 clause bsd license", "three clause bsd license", "new bsd license", "modified bsd license", "bsd 3 clause"]),
    "bsd-4": ("bsd", ["4 clause bsd license", "original bsd license", "bsd 4 clause"]),
    "bsd": ("bsd", ["bsd license", "bsd style license"]),
    "zlib": ("zlib", ["zlib license", "zlib libpng license"]),
    "unlicense": ("unlicense", ["the unlicense", "unlicense license"]),
    "wtfpl": ("wtfpl", ["wtfpl"]),
    "cc0": ("cc0", ["cc0", "cc0 1 0 universal"]),
    "public-domain": ("public domain", ["released into the public domain", "dedicated to the public domain", "in the public domain"]),
    "all-rights-reserved": ("all rights reserved", ["all rights reserved"]),
    "openssl": ("openssl license", ["openssl license"]),
    "postgresql": ("postgresql license", ["postgresql license"]),
}
# The parts of attribution-family licenses, short and long, and their versions.
CC_PARTS = {"by": "attribution", "by sa": "attribution sharealike", "by nc": "attribution noncommercial", "by nd": "attribution noderivatives", "by nc sa": "attribution noncommercial sharealike", "by nc nd": "attribution noncommercial noderivatives"}
CC_VERSIONS = ["1", "2", "2 5", "3", "4"]
# Words that stand before a license name where a text is under it.
LEADS = ["under the terms of the", "under the terms of", "under the", "under"]
NUMBERS = {"1": "one", "2": "two", "3": "three", "4": "four"}


#: The label of rules that speak against a license: what they overlap is no detection, whatever its length.
AGAINST = "-"
# Hand-written signatures: label, keyword, words (a|b: one of them; a?: it may be missing), confidence.
SIGNATURES = """
mit; granted; permission is hereby granted free of charge to any person obtaining a copy of this software; 0.99
mit; copies; the above copyright notice and this permission notice shall be included in all copies; 0.9
mit; noninfringement; merchantability fitness for a particular purpose and noninfringement; 0.7
boost-1.0; granted; permission is hereby granted free of charge to any person or organization obtaining a copy of the software; 0.99
isc; granted; permission to use copy modify and or? distribute this software for any purpose with or without fee is hereby granted; 0.98
hpnd; permission; permission to use copy modify and distribute this software and its documentation for any purpose; 0.9
bsd; redistributions; redistributions of source code must retain the above copyright notice; 0.9
bsd; redistributions; redistributions in binary form must reproduce the above copyright notice; 0.9
bsd-3; endorse; may be used to endorse or promote products derived from this software; 0.95
bsd-4; advertising; all advertising materials mentioning features or use of this software; 0.97
bsd; warranties; any express or implied warranties including but not limited to the implied warranties of merchantability; 0.6
apache-2; license; you may not use this file except in compliance with the license; 0.95
apache-2; license; unless required by applicable law or agreed to in writing software distributed under the license; 0.95
apache-2; license; you may obtain a copy of the license at; 0.8
gpl; redistribute; this program is free software you can redistribute it and or? modify it under the terms of the gnu general public license; 0.98
gpl; license; see the gnu general public license for more details; 0.9
gpl; license; you should have received a copy of the gnu general public license; 0.95
gpl-2-or-later; license; either version 2 of the license or at your option any later version; 0.97
gpl-3-or-later; license; either version 3 of the license or at your option any later version; 0.97
gpl-3-only; license; version 3 of the license only; 0.9
lgpl; redistribute; this library is free software you can redistribute it and or? modify it; 0.97
lgpl; license; you should have received a copy of the gnu lesser|library general public license; 0.95
agpl; remotely; must prominently offer all users interacting with it remotely; 0.97
agpl; license; see the gnu affero general public license for more details; 0.95
mpl-2; license; this source code form is subject to the terms of the mozilla public license; 0.98
mpl-1.1; license; the contents of this file are subject to the mozilla public license version 1 1; 0.98
cddl; license; the contents of this file are subject to the terms of the common development and distribution license; 0.98
epl; license; are made available under the terms of the eclipse public license; 0.98
eupl; license; licensed under the european union public licence|license; 0.95
ofl-1.1; license; this font software is licensed under the sil open font license; 0.98
zlib; warranty; this software is provided as is without any express or implied warranty in no event will the authors be held liable; 0.95
zlib; marked; altered source versions must be plainly marked as such; 0.97
unlicense; domain; this is free and unencumbered software released into the public domain; 0.99
cc0; rights; has waived all copyright and related or neighboring rights to; 0.97
cc0; domain; creative commons public domain dedication; 0.9
public-domain; domain; dedicated|released|placed into|in|to the public domain; 0.85
artistic; license; under the terms of the artistic license; 0.95
python; license; the python software foundation license agreement|version; 0.9
openssl; openssl; this product includes software developed by the openssl project; 0.95
cc-by; license; licensed under a creative commons attribution international? license; 0.9
cc-by-sa; license; licensed under a creative commons attribution share alike license; 0.95
cc-by-nc; license; licensed under a creative commons attribution noncommercial license; 0.95
gfdl; license; copy distribute and or? modify this document under the terms of the gnu free documentation license; 0.98
proprietary; prohibited; unauthorized copying of this file via any medium is strictly prohibited; 0.95
proprietary; confidential; proprietary and confidential; 0.7
proprietary; license; this software is furnished under a license agreement; 0.8
mit; spdx; spdx license identifier mit; 0.99
isc; spdx; spdx license identifier isc; 0.99
zlib; spdx; spdx license identifier zlib; 0.99
unlicense; spdx; spdx license identifier unlicense; 0.99
apache-2; spdx; spdx license identifier apache 2 0; 0.99
bsd-2; spdx; spdx license identifier bsd 2 clause; 0.99
bsd-3; spdx; spdx license identifier bsd 3 clause; 0.99
gpl-2-only; spdx; spdx license identifier gpl 2 0 only; 0.99
gpl-2-or-later; spdx; spdx license identifier gpl 2 0 or later; 0.99
gpl-3-only; spdx; spdx license identifier gpl 3 0 only; 0.99
gpl-3-or-later; spdx; spdx license identifier gpl 3 0 or later; 0.99
lgpl-2.1-only; spdx; spdx license identifier lgpl 2 1 only; 0.99
lgpl-3-or-later; spdx; spdx license identifier lgpl 3 0 or later; 0.99
agpl-3-only; spdx; spdx license identifier agpl 3 0 only; 0.99
mpl-2; spdx; spdx license identifier mpl 2 0; 0.99
epl-2; spdx; spdx license identifier epl 2 0; 0.99
boost-1.0; spdx; spdx license identifier bsl 1 0; 0.99
cc0; spdx; spdx license identifier cc0 1 0; 0.99
cc-by-4; spdx; spdx license identifier cc by 4 0; 0.99
cc-by-sa-4; spdx; spdx license identifier cc by sa 4 0; 0.99
-; license; not|never licensed|released|available|covered? under|by the? terms? of? the? mit|x11|apache|bsd|isc license; 1
-; license; not|never licensed|released|available|covered? under|by the? terms? of? the? gnu lesser|affero? general public license; 1
-; gpl; not|never licensed|released|available|covered? under|by the? gnu? gpl; 1
-; license; unlike|beside|besides the? mit|x11|apache|bsd|isc license; 1
-; license; incompatible with the? mit|apache|bsd|isc license; 1
-; license; incompatible with the? gnu general public license; 1
-; gpl; incompatible with the? gnu? gpl; 1
-; license; no longer under the? mit|apache|bsd|isc license; 1
"""


@dataclass(frozen=True)
class Rule:
    label: str
    priority: int
    keyword: str
    regex: str
    confidence: float


def wrapped(phrase: str) -> str:
    return "".join(f" {w} " for w in phrase.split())


def signature(text: str) -> str:
    """The expression of a hand-written signature over words in their own pairs of spaces."""
    out = ""
    for w in text.split():
        one = "|".join(wrapped(x) for x in w.rstrip("?").split("|"))
        out += f"(?:{one})?" if w.endswith("?") else f"(?:{one})" if "|" in w else one
    return out


def signatures() -> list[tuple[str, str, str, float]]:
    """(label, keyword, expression, confidence) of the hand-written rules."""
    rows = [[x.strip() for x in line.split(";")] for line in SIGNATURES.strip().split("\n")]
    return [(label, wrapped(key), signature(text), float(sure)) for label, key, text, sure in rows]


def rules() -> list[Rule]:
    """A few hundred rules: the hand-written signatures, then names by version, the more specific first."""
    found = signatures()

    def add(label: str, keywords: str, body: str, confidence: float) -> None:
        for k in keywords.split("|"):
            if wrapped(k) in body:
                found.append((label, wrapped(k), body, confidence))

    lead = "(?:" + "|".join(wrapped(x) for x in LEADS) + ")"
    for family, (keys, names, versions) in FAMILIES.items():
        for name in names:
            for v in sorted(versions, key=len, reverse=True):
                tag = f"{family}-{v.replace(' ', '.')}"
                end = "(?: version | v )?" + wrapped(v) + ("(?: 0 )?" if " " not in v else "")
                short = "(?: version )?" + f" v{v.split()[0]} " + "".join(wrapped(x) for x in v.split()[1:])
                later = "(?: or )(?: at )?(?:(?: any )? later (?: version )?|(?: your )? option )"
                add(f"{tag}-or-later", keys, wrapped(name) + end + later, 0.98)
                add(tag, keys, lead + wrapped(name) + end, 0.97)
                add(tag, keys, wrapped(name) + end, 0.95)
                add(tag, keys, wrapped(name) + short, 0.9)
            add(family, keys, lead + wrapped(name), 0.8)
    for label, (keys, names) in PLAIN.items():
        for name in names:
            add(label, keys, lead + wrapped(name), 0.95)
            add(label, keys, wrapped(name), 0.85)
    for short, long in CC_PARTS.items():
        tag = "cc-" + short.replace(" ", "-")
        for v in CC_VERSIONS:
            end = wrapped(v) + ("(?: 0 )?" if " " not in v else "")
            add(f"{tag}-{v.replace(' ', '.')}", "cc", wrapped("cc " + short) + end, 0.97)
            add(f"{tag}-{v.replace(' ', '.')}", "creative", wrapped("creative commons " + long) + end, 0.97)
        add(tag, "cc", wrapped("cc " + short), 0.85)
        add(tag, "creative", wrapped("creative commons " + long), 0.9)
    for n, word in NUMBERS.items():
        add(f"bsd-{n}", "clause", f"(?: {n} | {word} )" + wrapped("clause license"), 0.6)
    return [Rule(label, i, key, body, conf) for i, (label, key, body, conf) in enumerate(dict.fromkeys(found))]


def gates(all_rules: list[Rule]) -> list[str]:
    """Strings of which every rule's keyword contains one: without them no rule can match."""
    out = [wrapped("license"), wrapped("licence")]
    for r in sorted(all_rules, key=lambda r: len(r.keyword)):
        if not any(g in r.keyword for g in out):
            out.append(r.keyword)
    return out


def normal(text: str) -> Column:
    """Each word in its own pair of spaces, or an empty string."""
    one = F.trim(F.regexp_replace(ascii_lower(text_of(text)), GAP, " "))
    return F.when(one == "", one).otherwise(F.concat(F.lit(" "), F.replace(one, F.lit(" "), F.lit("  ")), F.lit(" ")))


def spaces(col: Column) -> Column:
    return F.length(col) - F.length(F.replace(col, F.lit(" "), F.lit("")))


def places(norm: Column, regex: Column) -> Column:
    """array<struct<start,stop>> in words, stop excluded: the matches of a rule, left to right."""
    gaps, hits = F.split(norm, regex, -1), F.regexp_extract_all(norm, regex, F.lit(0))
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,stop:bigint>>").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        # the last gap has no match after it
        return F.when(x["hit"].isNull(), acc).otherwise(counted(acc, x))

    def counted(acc: Column, x: Column) -> Column:
        start = acc["at"] + (spaces(x["gap"]) / 2).cast("long")
        stop = start + (spaces(x["hit"]) / 2).cast("long")
        return F.struct(stop.alias("at"), F.concat(acc["out"], F.array(F.struct(start.alias("start"), stop.alias("stop")))).alias("out"))

    pairs = F.zip_with(gaps, hits, lambda g, h: F.struct(g.alias("gap"), h.alias("hit")))
    return F.aggregate(pairs, zero, step, lambda acc: acc["out"])


def stretch(regex: str) -> str:
    """The longest run of plain words of a rule, outside its groups: without it the rule can't match."""
    runs, depth = [""], 0
    for at, c in enumerate(regex):
        if c == "(":
            depth += 1
            runs.append("")
        elif c == ")":
            depth -= 1
        elif not depth and not (c == "?" and regex[at - 1] == ")"):
            runs[-1] += c
    return max(runs, key=len)


def once(value: Column, then) -> Column:
    """``then`` of a value that is worked out one time, however often ``then`` names it."""
    return F.element_at(F.transform(F.array(value), then), 1)


def _table(all_rules: list[Rule]) -> Column:
    """Rules by keyword, so that a keyword is looked for once, however many rules it has."""
    groups: dict[str, list[Column]] = {}
    for r in all_rules:
        groups.setdefault(r.keyword, []).append(F.struct(F.lit(r.label).alias("label"), F.lit(r.priority).alias("priority"), F.lit(stretch(r.regex)).alias("stretch"), F.lit(r.regex).alias("regex"), F.lit(r.confidence).alias("confidence")))
    return F.array(*[F.struct(F.lit(k).alias("keyword"), F.array(*g).alias("rules")) for k, g in groups.items()])


DETECTION = "struct<start:bigint,back:bigint,priority:int,label:string,confidence:double>"


def detect(norm: Column, all_rules: list[Rule]) -> Column:
    """Detections that no other one contains, by start: array<struct<start,back,priority,label,confidence>>; back is minus the stop."""
    groups = F.filter(_table(all_rules), lambda g: F.contains(norm, g["keyword"]))
    # most rules of a keyword that occurs lack their other words: those are looked for before the expression is run
    table = F.flatten(F.transform(groups, lambda g: F.filter(g["rules"], lambda r: F.contains(norm, r["stretch"]))))
    each = F.transform(table, lambda r: F.transform(places(norm, r["regex"]), lambda p: F.struct(p["start"].alias("start"), (-p["stop"]).alias("back"), r["priority"].alias("priority"), r["label"].alias("label"), r["confidence"].alias("confidence"))))
    # by start, the longest first, then by priority: one within an earlier one ends no later
    # what a rule against a license overlaps goes first, however long it is
    hit = lambda x, against: F.exists(against, lambda y: (y["start"] < -x["back"]) & (x["start"] < -y["back"]))
    rest = lambda found, against: F.filter(found, lambda x: (x["label"] != AGAINST) & ~hit(x, against))
    left = once(F.flatten(each), lambda found: once(F.filter(found, lambda x: x["label"] == AGAINST), lambda against: rest(found, against)))
    zero = F.struct(F.lit(0).cast("long").alias("stop"), F.array().cast(f"array<{DETECTION}>").alias("kept"))
    step = lambda acc, x: F.when(-x["back"] <= acc["stop"], acc).otherwise(F.struct((-x["back"]).alias("stop"), F.concat(acc["kept"], F.array(x)).alias("kept")))
    return F.aggregate(F.array_sort(left), zero, step, lambda acc: acc["kept"])


def scan(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", all_rules: list[Rule] | None = None) -> DataFrame:
    """One row per document row: doc_id, n_words, base array<struct<start,label>>, found (see detect), score.

    score is the confidence of the surest kept detection, 1 for a base phrase and 0 without any.
    """
    n = docs.select(F.col(doc_id), normal(text).alias("norm"))
    none = F.array().cast("array<struct<start:bigint,label:string>>")
    all_rules = rules() if all_rules is None else all_rules
    gate = F.lit(False)
    for g in dict.fromkeys([*gates(all_rules), *map(wrapped, BASE)]):
        gate = gate | F.contains("norm", F.lit(g))
    n = n.withColumn("gate", gate)

    def labelled(phrase: str, label: str) -> Column:
        mark = F.lit(wrapped(phrase))
        return F.when(F.contains("norm", mark), F.transform(places(F.col("norm"), mark), lambda x: F.struct(x["start"].alias("start"), F.lit(label).alias("label")))).otherwise(none)

    base = [labelled(p, tag) for p, tag in BASE.items()]
    n = n.select(
        doc_id,
        (spaces(F.col("norm")) / 2).cast("long").alias("n_words"),
        F.when(F.col("gate"), F.concat(*base)).otherwise(none).alias("base"),
        F.when(F.col("gate"), detect(F.col("norm"), all_rules)).otherwise(F.array().cast(f"array<{DETECTION}>")).alias("found"),
    )
    sure = F.greatest(F.coalesce(F.array_max(F.transform("found", lambda x: x["confidence"])), F.lit(0.0)), F.when(F.size("base") > 0, 1.0).otherwise(0.0))
    return n.withColumn("score", sure)
