"""License scans by ordered signature rules, in DataFrame functions only.

A rule is a regex over a text's normalised words (A-Z lower-cased, each with its number in the text), a keyword that must occur
before the regex is tried, a label and a priority. Only texts that hold one of a few letter strings, of which every match of every rule holds one,
are normalised. Keywords and those strings are derived from the rules, so that they never lose a place. Words carry their numbers, so a match says itself
where it stands, and the work is linear in a text's length. Detections are ordered by start, longest first; one inside the interval of a
detection of the same or a better priority is suppressed. The labels of the base phrases always stay.

Rules come from a table of license names and the forms in which a license is named: an identifier tag, a grant
sentence, a title with version, a web address, a plain mention; and from sentences of license texts.

Cases: null and empty texts have no words, no labels and score 0; repeated rows each give a row; extra columns are ignored.
"""

from __future__ import annotations

import json
import re
from functools import reduce
from itertools import count
from re import _constants as constants
from re import _parser as parser

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import documents

#: Phrases and labels of the base count.
BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}

#: Label, identifier words, regex of the name as words (LIC: license or licence).
NAMES = [
    ("gpl-1.0", "gpl 1 0", "(?:gnu )?(?:general public LIC|gpl)(?: v| version)? ?1(?: 0)?"),
    ("gpl-2.0", "gpl 2 0", "(?:gnu )?(?:general public LIC|gpl)(?: v| version)? ?2(?: 0)?"),
    ("gpl-3.0", "gpl 3 0", "(?:gnu )?(?:general public LIC|gpl)(?: v| version)? ?3(?: 0)?"),
    ("gpl", "gpl", "gnu (?:general public LIC|gpl)"),
    ("lgpl-2.0", "lgpl 2 0", "(?:gnu )?(?:library|lesser) general public LIC(?: v| version)? ?2(?: 0)?"),
    ("lgpl-2.1", "lgpl 2 1", "(?:gnu )?lesser general public LIC(?: v| version)? ?2 1"),
    ("lgpl-3.0", "lgpl 3 0", "(?:gnu )?lesser general public LIC(?: v| version)? ?3(?: 0)?"),
    ("lgpl", "lgpl", "(?:gnu )?(?:lesser|library) general public LIC"),
    ("agpl-3.0", "agpl 3 0", "(?:gnu )?affero general public LIC(?: v| version)? ?3(?: 0)?"),
    ("agpl", "agpl", "(?:gnu )?affero general public LIC"),
    ("gfdl", "gfdl 1 3", "gnu free documentation LIC"),
    ("apache-1.0", "apache 1 0", "apache (?:software )?LIC(?: version)? 1 0"),
    ("apache-1.1", "apache 1 1", "apache (?:software )?LIC(?: version)? 1 1"),
    ("apache-2.0", "apache 2 0", "apache (?:software )?LIC(?: v| version)? ?2(?: 0)?"),
    ("apache", "apache", "apache (?:software )?LIC"),
    ("mit", "mit", "(?:mit|expat) LIC"),
    ("mit-0", "mit 0", "mit no attribution LIC"),
    ("x11", "x11", "x11 LIC"),
    ("isc", "isc", "isc LIC"),
    ("0bsd", "0bsd", "(?:zero clause|0 clause) bsd LIC"),
    ("bsd-1-clause", "bsd 1 clause", "(?:bsd )?(?:1|one) clause (?:bsd )?LIC"),
    ("bsd-2-clause", "bsd 2 clause", "(?:(?:2|two) clause bsd|(?:simplified|freebsd)(?: bsd)?|bsd (?:2|two) clause) LIC"),
    ("bsd-3-clause", "bsd 3 clause", "(?:(?:3|three) clause bsd|(?:new|modified|revised) bsd|bsd (?:3|three) clause) LIC"),
    ("bsd-4-clause", "bsd 4 clause", "(?:(?:4|four) clause bsd|original bsd|bsd (?:4|four) clause) LIC"),
    ("bsd", "bsd", "bsd (?:style )?LIC"),
    ("mpl-1.0", "mpl 1 0", "mozilla public LIC(?: v| version)? ?1 0"),
    ("mpl-1.1", "mpl 1 1", "mozilla public LIC(?: v| version)? ?1 1"),
    ("mpl-2.0", "mpl 2 0", "mozilla public LIC(?: v| version)? ?2(?: 0)?"),
    ("mpl", "mpl", "mozilla public LIC"),
    ("epl-1.0", "epl 1 0", "eclipse public LIC(?: v| version)? ?1(?: 0)?"),
    ("epl-2.0", "epl 2 0", "eclipse public LIC(?: v| version)? ?2(?: 0)?"),
    ("epl", "epl", "eclipse public LIC"),
    ("cddl-1.0", "cddl 1 0", "common development and distribution LIC"),
    ("cpl-1.0", "cpl 1 0", "common public LIC"),
    ("ipl-1.0", "ipl 1 0", "ibm public LIC"),
    ("eupl-1.2", "eupl 1 2", "european union public LIC"),
    ("artistic-1.0", "artistic 1 0", "artistic LIC(?: version)? 1(?: 0)?"),
    ("artistic-2.0", "artistic 2 0", "artistic LIC(?: version)? 2(?: 0)?"),
    ("artistic", "artistic", "artistic LIC"),
    ("bsl-1.0", "bsl 1 0", "boost software LIC"),
    ("zlib", "zlib", "zlib(?: libpng)? LIC"),
    ("libpng", "libpng", "libpng LIC"),
    ("wtfpl", "wtfpl", "do what the fuck you want to public LIC"),
    ("unlicense", "unlicense", "the unlicense"),
    ("python-2.0", "python 2 0", "(?:python software foundation|psf) LIC"),
    ("php-3.01", "php 3 01", "php LIC"),
    ("ruby", "ruby", "ruby LIC"),
    ("openssl", "openssl", "openssl LIC"),
    ("postgresql", "postgresql", "postgresql LIC"),
    ("ncsa", "ncsa", "(?:university of illinois )?ncsa open source LIC"),
    ("afl-3.0", "afl 3 0", "academic free LIC"),
    ("osl-3.0", "osl 3 0", "open software LIC"),
    ("ms-pl", "ms pl", "microsoft public LIC"),
    ("ms-rl", "ms rl", "microsoft reciprocal LIC"),
    ("ofl-1.1", "ofl 1 1", "sil open font LIC"),
    ("odbl-1.0", "odbl 1 0", "open database LIC"),
    ("odc-by-1.0", "odc by 1 0", "open data commons attribution LIC"),
    ("pddl-1.0", "pddl 1 0", "public domain dedication and LIC"),
    ("cecill-2.1", "cecill 2 1", "cecill(?: free software)? LIC"),
    ("mulanpsl-2.0", "mulanpsl 2 0", "mulan (?:permissive software|psl) LIC"),
    ("sspl-1.0", "sspl 1 0", "server side public LIC"),
    ("busl-1.1", "busl 1 1", "business source LIC"),
    ("elastic-2.0", "elastic 2 0", "elastic LIC"),
    ("cc0-1.0", "cc0 1 0", "(?:cc0|creative commons zero)(?: 1 0)?"),
    *((f"cc-by{s}-{v}.0", f"cc by{s.replace('-', ' ')} {v} 0", f"(?:cc by{s.replace('-', ' ')}|creative commons attribution{long}(?: LIC)?)(?: {v} 0| version {v})")
      for s, long in (("", ""), ("-sa", " share ?alike"), ("-nc", " non ?commercial"), ("-nd", " no ?deriv(?:ative)?s"), ("-nc-sa", " non ?commercial share ?alike"), ("-nc-nd", " non ?commercial no ?deriv(?:ative)?s")) for v in (2, 3, 4)),
]

#: Label, sentence of the license text or of its notice as words.
SENTENCES = [
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("mit", "use of this source code is governed by an mit style license"),
    ("x11", "except as contained in this notice the name of(?: \\S+){1,6} shall not be used in advertising or otherwise to promote the sale use or other dealings in this software"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("isc", "the software is provided as is and the author disclaims all warranties with regard to this software"),
    ("hpnd", "permission to use copy modify distribute and sell this software and its documentation for any purpose is hereby granted without fee"),
    ("postgresql", "permission to use copy modify and distribute this software and its documentation for any purpose without fee and without a written agreement is hereby granted"),
    ("ncsa", "to deal with the software without restriction including without limitation the rights to use copy modify merge publish distribute"),
    ("icu", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction provided that"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted"),
    ("bsd", "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"),
    ("bsd", "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer"),
    ("bsd", "use of this source code is governed by a bsd style license"),
    ("bsd-3-clause", "neither the names? of(?: \\S+){1,8} nor the names of (?:its|their) contributors may be used to endorse or promote products derived from this software"),
    ("bsd-4-clause", "all advertising materials mentioning features or use of this software must display the following acknowledge?ment"),
    ("bsd-3-clause-clear", "no express or implied licenses to any party s patent rights are granted by this license"),
    ("0bsd", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted the software is provided as is"),
    ("apache-2.0", "you may not use this file except in compliance with the license"),
    ("apache-2.0", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis"),
    ("apache-2.0", "see the license for the specific language governing permissions and limitations under the license"),
    ("apache-2.0", "each contributor hereby grants to you a perpetual worldwide non exclusive no charge royalty free irrevocable copyright license"),
    ("apache-1.1", "the end user documentation included with the redistribution if any must include the following acknowledgment"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("gpl", "you should have received a copy of the gnu general public license along with"),
    ("gpl", "the licenses for most software are designed to take away your freedom to share and change it"),
    ("gpl", "everyone is permitted to copy and distribute verbatim copies of this license document but changing it is not allowed"),
    ("gpl-2.0", "published by the free software foundation either version 2 of the license or at your option any later version"),
    ("gpl-3.0", "published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl-exception", "as a special exception the copyright holders of this library give you permission to link this library with independent modules"),
    ("lgpl", "this library is free software you can redistribute it and or modify it under the terms of the gnu (?:lesser|library) general public license"),
    ("lgpl", "you should have received a copy of the gnu (?:lesser|library) general public license along with"),
    ("agpl", "you should have received a copy of the gnu affero general public license along with"),
    ("agpl-3.0", "your modified version must prominently offer all users interacting with it remotely through a computer network"),
    ("gfdl", "permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license"),
    ("mpl-2.0", "if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("mpl-1.1", "the contents of this file are subject to the mozilla public license version 1 1"),
    ("epl", "this program and the accompanying materials are made available under the terms of the eclipse public license"),
    ("cddl-1.0", "the contents of this file are subject to the terms of the common development and distribution license"),
    ("cpl-1.0", "the accompanying program is provided under the terms of this common public license"),
    ("eupl-1.2", "licensed under the eupl(?: version)?(?: v)? ?1 2"),
    ("cecill-2.1", "this software is governed by the cecill(?: \\S+)? license under french law"),
    ("artistic", "you may copy or redistribute it only under the terms of the artistic license"),
    ("artistic", "you can redistribute it and or modify it under the same terms as perl itself"),
    ("bsl-1.0", "permission is hereby granted free of charge to any person or organization obtaining a copy of the software"),
    ("zlib", "in no event will the authors be held liable for any damages arising from the use of this software"),
    ("zlib", "altered source versions must be plainly marked as such and must not be misrepresented as being the original software"),
    ("zlib", "the origin of this software must not be misrepresented you must not claim that you wrote the original software"),
    ("libpng", "the png reference library is supplied as is"),
    ("ijg", "this software is based in part on the work of the independent jpeg group"),
    ("ftl", "portions of this software are copyright(?: c)?(?: [0-9]+)* the freetype project"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("unlicense", "anyone is free to copy modify publish use compile sell or distribute this software"),
    ("cc0-1.0", "the person who associated a work with this deed has dedicated the work to the public domain"),
    ("cc0-1.0", "to the extent possible under law(?: \\S+){1,8} waived all copyright and related or neighboring rights"),
    ("cc", "this work is licensed under (?:a|the) creative commons"),
    ("cc", "you are free to share copy and redistribute the material in any medium or format"),
    ("public-domain", "this (?:file|work|software|code) is in the public domain"),
    ("public-domain", "(?:is|are|been) (?:hereby )?placed in the public domain"),
    ("public-domain", "the author disclaims copyright to this source code"),
    ("public-domain", "this is a work of the u ?s government and is not subject to copyright protection"),
    ("wtfpl", "you just do what the fuck you want to"),
    ("beerware", "if we meet some day and you think this stuff is worth it you can buy me a beer in return"),
    ("json", "the software shall be used for good not evil"),
    ("ofl-1.1", "this font software is licensed under the sil open font license"),
    ("ofl-1.1", "the font software may be modified altered or added to and in particular the designs of glyphs"),
    ("python-2.0", "psf is making python available to licensee on an as is basis"),
    ("php-3.01", "this product includes php software freely available from"),
    ("openssl", "this product includes software developed by the openssl project for use in the openssl toolkit"),
    ("ruby", "you may distribute the software in object code or binary form provided that you do at least one of the following"),
    ("vim", "vim is charityware you can use and copy it as much as you like"),
    ("lppl", "this work may be distributed and or modified under the conditions of the latex project public license"),
    ("zpl", "this software is subject to the provisions of the zope public license"),
    ("qpl", "permission is granted to use copy modify and distribute this software under the q public license"),
    ("ms-pl", "this license governs use of the accompanying software if you use the software you accept this license"),
    ("odbl-1.0", "this(?: \\S+){0,4} is made available under the open database license"),
    ("afl-3.0", "licensed under the academic free license"),
    ("sspl-1.0", "make the functionality of the program or a modified version available to third parties as a service"),
    ("elastic-2.0", "you may not provide the software to third parties as a hosted or managed service"),
    ("busl-1.1", "the licensor hereby grants you the right to copy modify create derivative works redistribute and make non production use of the licensed work"),
    ("commons-clause", "the license does not grant to you the right to sell the software"),
    ("proprietary", "copyright(?: c)?(?: [0-9]+)*(?: \\S+){1,6} all rights reserved"),
    ("proprietary", "unauthorized copying of this file via any medium is strictly prohibited"),
    ("proprietary", "this software is the confidential and proprietary information of"),
]

#: Web addresses of license texts as words.
ADDRESSES = [
    ("apache-2.0", "apache org licenses license 2 0"),
    ("gpl", "gnu org licenses(?: gpl(?: [0-9] 0)?)?"),
    ("mit", "opensource org licenses? mit"),
    ("bsd-3-clause", "opensource org licenses? bsd 3 clause"),
    ("mpl-2.0", "mozilla org (?:en us )?mpl 2 0"),
    *((f"cc-{k.replace(' ', '-')}-{v}.0", f"creativecommons org licenses {k} {v} 0") for k in ("by", "by sa", "by nc", "by nd", "by nc sa", "by nc nd") for v in (2, 3, 4)),
]

#: Fixed value: a word, before A-Z is lower-cased.
WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: Fixed value: what lies between words, before A-Z is lower-cased.
GAP = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
APART = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
FORMS = {1: 0.99, 2: 0.95, 3: 0.9, 4: 0.8, 5: 0.6}


def ways(regex: str) -> list[list[str]]:
    """Ways through a regex, each as the literal strings that all of its matches hold."""

    def walk(items) -> list[list[str]]:
        open_ends = [[""]]  # the last string of a way may still grow
        for op, arg in items:
            if op is constants.LITERAL:
                open_ends = [[*w[:-1], w[-1] + chr(arg)] for w in open_ends]
            elif op is constants.SUBPATTERN or op is constants.BRANCH:
                more = walk(arg[3]) if op is constants.SUBPATTERN else [w for part in arg[1] for w in walk(part)]
                open_ends = [[*w[:-1], w[-1] + m[0], *m[1:]] for w in open_ends for m in more]
            else:
                open_ends = [[*w, ""] for w in open_ends]
        return open_ends

    return walk(parser.parse(regex))


def keyword(regex: str) -> str:
    """The longest string that all ways hold; most words of three letters are rarer than that of license."""
    first, *others = ways(regex)
    parts = {x[i:j] for x in first for i in range(len(x)) for j in range(i + 1, len(x) + 1)} if others else set(first)
    return max((x for x in parts if all(any(x in y for y in w) for w in others)), key=lambda x: (len(x.strip()) > 2 and x.strip() not in "licen", len(x.strip()), len(x), x), default="")


def needed_words(regex: str) -> list[str]:
    """Whole words, one of which is in every match: the longest of each way. Empty if some way has none for certain."""
    found = [max((t for x in way for t in x.split(" ")[1:-1]), key=lambda t: (len(t), t), default="") for way in ways(regex)]
    return sorted(set(found)) if all(found) else []


def rules() -> list[dict]:
    """All rules in order: number, words (see needed_words), keyword (what every match holds), regex, label and priority (1 best)."""
    number, made = count(), []

    def rule(label: str, regex: str, priority: int) -> None:
        whole = f" (?:{regex.replace('LIC', 'licen[sc]e')})(?= )"
        made.append({"n": next(number), "words": needed_words(whole), "kw": keyword(whole), "re": whole, "label": label, "prio": priority})

    for label, tag, _ in NAMES:
        rule(label, f"spdx licen[sc]e identifier {tag}(?: only| or later)?", 1)
    for label, sentence in SENTENCES:
        rule(label, sentence, 2)
    for label, address in ADDRESSES:
        rule(label, f"(?:www )?{address}", 2)
    for label, _, name in NAMES:
        rule(label, f"(?:licensed|released|distributed|published|available|provided|covered)(?: by| under| subject to)(?: the)?(?: terms of)?(?: the| an| a)? {name}", 3)
    for label, _, name in NAMES:
        rule(label, f"{name}(?: or(?: at your option)?(?: any)? later(?: version)?| only)", 4)
    for label, _, name in NAMES:
        rule(label, name, 5)
    return made


def gate() -> list[str]:
    """Letter strings, one of which is in every detection and base phrase. The words of the trade come first, then a way's longest word."""
    left = [w for regex in [*BASE, *(r["re"] for r in rules())] for w in ways(regex)]
    terms = [t for t in TRADE if any(t in x for way in left for x in way)]
    left = [way for way in left if not any(t in x for t in terms for x in way)]
    while left:
        terms.append(max(" ".join(left[0]).split(), key=lambda t: (len(t), t)))
        left = [way for way in left if not any(terms[-1] in x for x in way)]
    return terms


TRADE = ["licen", "gpl", "creative", "cc0", "cc by", "mozilla", "copyright", "permission", "redistribut", "reserved", "domain", "software", "fuck", "beer"]
GATE = gate()


def numbered(regex: str) -> str:
    """The rule over words that are followed by # and their numbers."""
    body = regex.removeprefix(" ").removesuffix("(?= )").replace("\\S", "[^ #]")
    return " " + re.sub(r" (\??)", lambda m: "(?:#[0-9]+ )?" if m[1] else "#[0-9]+ ", body) + "#[0-9]+"


def blanks(text: str) -> str:
    return f"(length({text}) - length(replace({text}, ' ', '')))"


def scan(docs: DataFrame) -> DataFrame:
    """doc_id and the base and method results for every row of docs (doc_id, text). One scan, no shuffle, no Python."""
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    # lower() changes other letters too, but leaves none of a-z out; a column of its own, it is made once for all strings of the gate
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    docs = docs.select("doc_id", "text", F.lower("text").alias("low"))
    # of what lower() makes into ASCII letters, the Kelvin sign alone may make a word that rules know
    small = F.when(F.col("text").contains("\u212a"), F.translate("text", upper, lower)).otherwise(F.col("low"))
    normal = F.concat(F.lit(" "), F.trim(F.regexp_replace(small, APART, " ")), F.lit(" "))
    # cc is in many words, so the next one is looked for as well
    may = reduce(lambda a, b: a | b, (F.col("low").contains(t.split()[0]) & F.col("low").rlike(t.replace(" ", GAP)) if " " in t else F.col("low").contains(t) for t in GATE))
    cur = docs.select("doc_id", F.regexp_count("text", F.lit(WORD)).cast("long").alias("n_words"), F.when(may, normal).alias("norm"))
    # base phrases: what lies between their places, and the word numbers of the first and last place
    cur = cur.withColumns({f"p{i}": F.when(F.col("norm").contains(f" {phrase} "), F.split("norm", f" {phrase}(?= )", -1)) for i, phrase in enumerate(BASE)})
    places, first, last, own = [], [], [], []
    for i, (phrase, label) in enumerate(BASE.items()):
        places.append(F.expr(f"coalesce(size(p{i}) - 1, 0)").cast("long"))
        first.append(F.expr(f"cast({blanks(f'p{i}[0]')} as long)"))
        last.append(F.expr(f"cast(n_words - ({blanks(f'element_at(p{i}, -1)')} - 1) - {len(phrase.split())} as long)"))
        own.append(F.when(F.col(f"p{i}").isNotNull(), F.lit(label)))
    table = json.dumps([r | {"re": numbered(r["re"])} for r in rules()])
    cur = cur.withColumn("spans", F.when(F.col("norm").isNotNull(), detections(table)))
    found = F.expr("""
        aggregate(array_sort(spans), struct(0 as e1, 0 as e2, 0 as e3, 0 as e4, 0 as e5, cast(array() as array<string>) as labels, 6 as best), (a, d) ->
            case when a.e1 >= d.e or (d.prio >= 2 and a.e2 >= d.e) or (d.prio >= 3 and a.e3 >= d.e) or (d.prio >= 4 and a.e4 >= d.e) or (d.prio >= 5 and a.e5 >= d.e)
                 then a
                 else struct(if(d.prio = 1, greatest(a.e1, d.e), a.e1) as e1, if(d.prio = 2, greatest(a.e2, d.e), a.e2) as e2, if(d.prio = 3, greatest(a.e3, d.e), a.e3) as e3,
                             if(d.prio = 4, greatest(a.e4, d.e), a.e4) as e4, if(d.prio = 5, greatest(a.e5, d.e), a.e5) as e5,
                             array_union(a.labels, array(d.label)) as labels, least(a.best, d.prio) as best) end)
    """)
    base = F.array_sort(F.array_compact(F.array(*own)))
    cur = cur.select("doc_id", "n_words", sum(places[1:], places[0]).alias("n_base"), F.least(*first).alias("first_word"), F.greatest(*last).alias("last_word"), base.alias("base"), found.alias("found"))
    weight = F.coalesce(*(F.when(F.col("found.best") == k, F.lit(v)) for k, v in FORMS.items()), F.when(F.col("n_base") > 0, F.lit(0.5)), F.lit(0.0))
    labels = F.array_sort(F.array_union("base", F.coalesce("found.labels", F.array().cast("array<string>"))))
    return cur.select("doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base", ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"), weight.alias("score"))


def detections(table: str) -> Column:
    """Array of (first word, -end, end, priority, number, label) of every place of every rule whose keyword occurs; words from 0, ends exclusive."""
    kind = "array<struct<n:int,words:array<string>,kw:string,re:string,label:string,prio:int>>"
    quoted = table.replace("\\", "\\\\").replace("'", "\\'")
    asked = ", ".join(f"'{w}'" for w in sorted({w for r in json.loads(table) for w in r["words"]}))
    there = f"array_intersect(split(trim(norm), ' '), array({asked}))"
    words = "concat(' ', array_join(transform(split(trim(norm), ' '), (w, i) -> concat(w, '#', i)), ' '), ' ')"
    return F.expr(f"""
        transform(array(struct({words} as text, {there} as there)), x -> flatten(transform(filter(from_json('{quoted}', '{kind}'), r ->
            (size(r.words) = 0 or arrays_overlap(r.words, x.there)) and contains(norm, r.kw)), r ->
            transform(regexp_extract_all(x.text, r.re, 0), m -> struct(
                cast(regexp_extract(m, '#([0-9]+)', 1) as int) as s, -1 - cast(regexp_extract(m, '#([0-9]+)$', 1) as int) as down,
                1 + cast(regexp_extract(m, '#([0-9]+)$', 1) as int) as e, r.prio as prio, r.n as n, r.label as label)))))[0]
    """)


def op7_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir).select("doc_id", "text"))
