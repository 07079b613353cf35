"""Licence scans by sentence rules, in SQL expressions only.

A text is normalised (letters and digits in lower case, blanks, dots inside numbers kept) with two kinds of
marks: a stop after a full stop, at a blank line and at the ends; a break at a line end, after a colon or a
semicolon, at a URL and after the number of a list item. A known licence sentence is found where it stands
between two marks of any kind and runs over breaks only, so a wrapped sentence is found as well as a notice on
a line of its own; a notice may be followed by a definition such as (the "License"). The
identifiers found, in the order of the text, are then matched against the rules: a rule is an ordered
sequence of identifiers, and holds where the sequence occurs without another known sentence in between.
Of the rules that hold, one whose sequence lies within a longer rule that holds too is not reported.

Defined results: a null or empty text has no sentences and no licence; repeated rows have equal results;
an empty table gives no rows; columns of the input pass through, but for those the scan adds.
"""

from __future__ import annotations

import re
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quartets.llm.common import fresh

#: Sentences of public licence texts, normalised, by identifier.
TEXTS = {
    "mit.grant": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions",
    "mit.notice": "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    "mit.warranty": "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement",
    "bsd.grant": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "bsd.source": "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "bsd.binary": "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "bsd.endorse": "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    "apache.use": "you may not use this file except in compliance with the license",
    "apache.copy": "you may obtain a copy of the license at",
    "gpl.free": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "gpl.hope": "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose",
}
#: Names in notices of one sentence, with the licence they stand for.
NAMES = {
    "the mit license": "MIT", "the apache license version 2.0": "Apache-2.0", "the bsd license": "BSD", "the mozilla public license version 2.0": "MPL-2.0",
    **{f"the gnu {kind}general public license version {v}": f"{short}-{v}.0" for (kind, short), v in product((("", "GPL"), ("lesser ", "LGPL"), ("affero ", "AGPL")), (2, 3))},
    **{f"cc {kind} {v}": f"CC-{kind.upper().replace(' ', '-')}-{v}" for kind, v in product(("by", "by sa", "by nc", "by nd", "by nc sa", "by nc nd"), ("2.0", "2.5", "3.0", "4.0"))},
}
LEADS = ("licensed under ", "released under ", "distributed under ", "this work is licensed under ", "this software is licensed under ", "this project is licensed under ", "available under ")
SENTENCES = {**{v: k for k, v in TEXTS.items()}, **{lead + name: "notice." + spdx for lead, (name, spdx) in product(LEADS, NAMES.items())}}
#: Rules: a licence and the ordered sentences that declare it.
RULES = [
    *((spdx, ("notice." + spdx,)) for spdx in dict.fromkeys(NAMES.values())),
    ("MIT", ("mit.grant", "mit.notice", "mit.warranty")), ("MIT", ("mit.grant", "mit.notice")),
    ("BSD-2-Clause", ("bsd.grant", "bsd.source", "bsd.binary")), ("BSD-3-Clause", ("bsd.grant", "bsd.source", "bsd.binary", "bsd.endorse")),
    ("Apache-2.0", ("notice.Apache-2.0", "apache.use", "apache.copy")), ("GPL-3.0-or-later", ("gpl.free", "gpl.hope")), ("GPL-3.0-or-later", ("gpl.free",)),
]
#: Marks, which no normalised text has: a sentence runs over breaks, not over stops.
BREAK, STOP = "\u0001", "\u0002"
STOPS = r"[.!?]+[\"'\u201d\u2019)\]]*(?=\s)|(?:\r\n?|\n)[^a-z0-9\r\n]*(?=[\r\n])(?!(?<=\r)\n)"
BREAKS = r"[\r\n]+(?:[^a-z0-9\r\n\u0001\u0002]*(?:[0-9]{1,2}|[a-z]|[ivx]{1,4})\))?|[:;]+(?=\s)|https?://\S*"
OTHER = r"[^a-z0-9.\u0001\u0002]+|\.(?![0-9])"


def normalised(text: Column) -> Column:
    """Words and marks of a text."""
    out = F.translate(F.lower(text), BREAK + STOP, "  ")
    for pattern, by in ((STOPS, STOP), (BREAKS, BREAK), (OTHER, " ")):
        out = F.regexp_replace(out, pattern, by)
    return F.concat(F.lit(STOP), out, F.lit(STOP))


def _pattern() -> str:
    """A known sentence, as group 1, between marks."""
    gap, mark = f"[ {BREAK}]+", f"[{BREAK}{STOP}]"

    def any_of(sentences):
        return "(?:" + "|".join(re.escape(s.strip()).replace(r"\ ", gap) for s in sentences) + ")"

    notice = any_of(LEADS) + gap + any_of(NAMES)
    definition = f"(?={gap}(?:the{gap})?license *{mark}| *{mark})"
    return f"{mark} *({any_of(TEXTS.values())}(?= *{mark})|{notice}{definition})"


def identifiers(text: Column) -> Column:
    """Identifiers of the known sentences of a text, in order."""
    known = F.create_map(*[F.lit(x) for pair in SENTENCES.items() for x in pair])
    found = F.regexp_extract_all(normalised(F.coalesce(text, F.lit(""))), F.lit(_pattern()), F.lit(1))
    return F.transform(found, lambda s: F.element_at(known, F.regexp_replace(s, f"[ {BREAK}]+", " ")))


def _contains(inner: tuple, outer: tuple) -> bool:
    return inner != outer and any(outer[i : i + len(inner)] == inner for i in range(len(outer)))


def scan(docs: DataFrame, *, text: str = "text") -> DataFrame:
    """docs with licence_sentences (array), licences (array, sorted) and licensed (boolean)."""
    names = [c for c in docs.columns if c not in ("licence_sentences", "licences", "licensed")]
    (line,) = fresh([*names, "licence_sentences", "licences", "licensed"], "_line")
    hint = F.coalesce(F.lower(F.col(text)).rlike("licen[sc]e|under[^a-z0-9]|permission is hereby|redistribution|software"), F.lit(False))
    rows = docs.select(*names, F.when(hint, identifiers(F.col(text))).otherwise(F.array().cast("array<string>")).alias("licence_sentences"))
    rows = rows.withColumn(line, F.concat(F.lit(" "), F.array_join("licence_sentences", " "), F.lit(" ")))

    def holds(sequence):
        return F.contains(F.col(line), F.lit(" " + " ".join(sequence) + " "))

    found = []
    for spdx, sequence in RULES:
        longer = [s for _, s in RULES if _contains(sequence, s)]
        yes = holds(sequence)
        for s in longer:
            yes = yes & ~holds(s)
        found.append(F.when(yes, F.lit(spdx)))
    some = F.sort_array(F.array_distinct(F.array_compact(F.array(*found))))
    licences = F.when(F.size("licence_sentences") > 0, some).otherwise(F.array().cast("array<string>"))
    return rows.withColumn("licences", licences).withColumn("licensed", F.size("licences") > 0).drop(line)
