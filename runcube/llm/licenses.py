"""License scans: ordered signature rules over a text's words, with DataFrame functions only.

Words are lower-cased ASCII letters, digits and everything beyond ASCII. A rule
is a pattern over words joined by single blanks, with a label, a priority and a
keyword that any match of it must hold. One pass over a text asks for keywords
at word starts; only texts that have one are lower-cased, and only rules whose
keyword and longest plain word are there are tried, each a fixed pattern that is
compiled once a task. Matches become word intervals. An interval that lies
inside a longer one, or equals one of higher priority, is suppressed: one sweep
from left to right over the sorted intervals. What is left gives the labels. All
of this happens inside the row, in time proportional to its length and matches:
nothing is shuffled, joined or grouped, so no source or group can be hot.

Rows: a null text is an empty one and has no words, no labels and score 0. A
very long text is one row like any other. Ties: of rules of equal priority the
earlier one counts. Repeated rows get equal results, an empty table an empty
result. Only doc_id
and text are read.
"""

from __future__ import annotations

import re
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm.common import let, running, table

#: Phrases of the base, with their labels.
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
NOT_WORD = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
_LIC = "licen[cs]ed?s?"

#: Rules written by hand: label, keyword, pattern over words.
HAND = [
    ("mit", "licen", f"(?:the )?mit {_LIC}"), ("mit", "licen", f"mit x11 {_LIC}"), ("mit", "licen", "expat license"),
    ("mit", "permission", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("mit", "licen", "opensource org licenses mit"), ("mit", "spdx", "spdx license identifier mit"),
    ("isc", "licen", "isc license"), ("isc", "permission", "permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee is hereby granted"),
    ("bsd", "bsd", f"bsd(?: style)? {_LIC}"), ("bsd", "redistribution", "redistribution and use in source and binary forms with or without modification are permitted"),
    ("bsd-3-clause", "neither", "neither the names? of"),
    ("apache", "licen", "apache(?: software)? license"), ("apache-2", "licen", "(?:the )?apache license(?: version)? 2(?: 0)?"),
    ("apache-2", "licen", "licensed under the apache license version 2 0"), ("apache-2", "apache", "apache 2 0 license"),
    ("apache-2", "licen", "www apache org licenses license 2 0"), ("apache-2", "spdx", "spdx license identifier apache 2 0"),
    ("gpl", "licen", "gnu general public licen[cs]e"), ("lgpl", "licen", "gnu (?:lesser|library) general public licen[cs]e"), ("agpl", "licen", "gnu affero general public licen[cs]e"),
    ("gpl", "licen", "terms of the gnu general public license as published by the free software foundation"),
    ("fdl", "licen", "gnu free documentation license"), ("unlicense", "unlicense", "unlicense(?: org)?"),
    ("unlicense", "free", "free and unencumbered software released into the public domain"),
    ("public-domain", "public", "(?:released|dedicated|placed) (?:in|into|to) the public domain"), ("public-domain", "public", "public domain dedication"),
    ("wtfpl", "wtfpl", "wtfpl"), ("wtfpl", "licen", "do what the fuck you want to public license"),
    ("zlib", "licen", "zlib(?: libpng)? license"), ("boost", "licen", "boost software license(?: version 1 0)?"),
    ("artistic", "licen", "artistic license(?: 2 0)?"), ("psf", "licen", "python software foundation license"),
    ("ofl", "licen", "(?:sil )?open font license(?: version 1 1)?"), ("odbl", "licen", "open (?:data commons open )?database license"),
    ("ms-pl", "licen", "microsoft public license"), ("ms-rl", "licen", "microsoft reciprocal license"),
    ("cc0", "cc0", "cc0(?: 1 0)?(?: universal)?"), ("cc0", "creativecommons", "creativecommons org publicdomain zero 1 0"),
    ("cc", "licen", "creative commons licen[cs]e"), ("cc", "creative", "licensed under (?:a )?creative commons"),
    ("proprietary", "rights", "all rights reserved"), ("proprietary", "licen", "commercial license"),
    ("proprietary", "confidential", "proprietary and confidential"), ("proprietary", "copying", "unauthorized copying of this (?:file|work|document)"),
    ("openssl", "licen", "openssl license"), ("php", "licen", "php license version 3 01?"), ("ruby", "licen", "ruby license"),
    ("postgresql", "licen", "postgresql license"), ("vim", "licen", "vim license"), ("w3c", "licen", "w3c software (?:notice and )?license"),
    ("mit", "released", "released under (?:the )?mit"), ("mit", "licen", "licensed under (?:the )?mit"), ("mit", "licen", "mit style licen[cs]e"), ("mit-0", "licen", "mit no attribution(?: license)?"), ("mit-0", "spdx", "spdx license identifier mit 0"),
    ("mit", "above", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("mit", "as", "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability"),
    ("isc", "spdx", "spdx license identifier isc"), ("isc", "as", "the software is provided as is and the author disclaims all warranties with regard to this software"),
    ("bsd", "this", "this software is provided by the (?:copyright holders|regents|author) and contributors as is"), ("bsd", "berkeley", "berkeley software distribution"), ("bsd", "redistributions", "redistributions of source code must retain the above copyright notice this list of conditions"),
    ("bsd", "redistributions", "redistributions in binary form must reproduce the above copyright notice"), ("bsd-3-clause", "contributors", "nor the names? of (?:its|the|their) contributors may be used"), ("bsd-4-clause", "all", "all advertising materials mentioning features or use of this software must display"),
    ("bsd", "bsd", "(?:new|revised|modified|simplified|original) bsd license"), ("bsd", "spdx", "spdx license identifier bsd"), ("bsd-2-clause", "spdx", "spdx license identifier bsd 2 clause"), ("bsd-3-clause", "spdx", "spdx license identifier bsd 3 clause"), ("0bsd", "spdx", "spdx license identifier 0bsd"),
    ("bsd-protection", "bsd", "bsd protection license"), ("bsd-zero", "bsd", "zero clause bsd"),
    ("apache", "apache", "apache licen[cs]ed"), ("apache-2", "licen", "licensed under apache 2(?: 0)?"), ("apache-2", "licen", "you may not use this file except in compliance with the license"), ("apache-2", "licen", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis"),
    ("apache-2", "asl", "asl 2 0"), ("apache", "apache", "the apache software foundation licenses this file to you"), ("apache-2", "licen", "licensed to the apache software foundation asf under one or more contributor license agreements"),
    ("gpl", "this", "this program is free software you can redistribute it and or modify it under the terms of"), ("gpl", "gnu", "gnu gpl"), ("lgpl", "gnu", "gnu lgpl"), ("agpl", "gnu", "gnu agpl"), ("gpl", "free", "free software foundation inc 51 franklin street"),
    ("gpl", "free", "free software foundation inc 59 temple place"), ("gpl", "you", "you should have received a copy of the gnu general public license"), ("lgpl", "you", "you should have received a copy of the gnu (?:lesser|library) general public license"), ("agpl", "you", "you should have received a copy of the gnu affero general public license"),
    ("gpl", "this", "this program is distributed in the hope that it will be useful but without any warranty"), ("lgpl", "this", "this library is free software you can redistribute it and or modify it"), ("gpl", "www", "www gnu org licenses"), ("gpl", "www", "www gnu org copyleft gpl html"), ("gpl-classpath", "classpath", "classpath exception"), ("gpl-linking", "linking", "linking exception"), ("gpl-font", "font", "gpl font exception"),
    ("fdl", "gnu", "gnu free documentation licen[cs]e version 1 [123]"), ("fdl", "gfdl", "gfdl(?: 1 [123])?"), ("fdl", "permission", "permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("unlicense", "unlicense", "the unlicense"), ("unlicense", "anyone", "anyone is free to copy modify publish use compile sell or distribute this software"), ("unlicense", "spdx", "spdx license identifier unlicense"), ("unlicense", "unlicense", "unlicense org"),
    ("public-domain", "public", "(?:is|are) (?:hereby )?in the public domain"), ("public-domain", "public", "public domain mark(?: 1 0)?"), ("public-domain", "no", "no rights reserved"), ("public-domain", "no", "no known copyright restrictions"), ("public-domain", "creativecommons", "creativecommons org publicdomain mark 1 0"), ("pddl", "public", "public domain dedication and license"), ("pddl", "pddl", "pddl(?: 1 0)?"),
    ("wtfpl", "spdx", "spdx license identifier wtfpl"), ("wtfpl", "fuck", "you just do what the fuck you want to"), ("zlib", "spdx", "spdx license identifier zlib"), ("zlib", "this", "this software is provided as is without any express or implied warranty in no event will the authors be held liable"), ("libpng", "libpng", "libpng license"), ("zlib", "altered", "altered source versions must be plainly marked as such"),
    ("boost", "boost", "boost org license 1 0"), ("boost", "spdx", "spdx license identifier bsl 1 0"), ("boost", "distributed", "distributed under the boost software license"), ("artistic", "artistic", "the clarified artistic license"), ("artistic-2", "spdx", "spdx license identifier artistic 2 0"), ("artistic", "perl", "same terms as perl itself"),
    ("psf", "psf", "psf license(?: agreement)?"), ("psf", "spdx", "spdx license identifier psf 2 0"), ("python", "python", "python license 2 0"), ("ofl", "ofl", "ofl 1 1"), ("ofl", "spdx", "spdx license identifier ofl 1 1"), ("ofl", "scripts", "scripts sil org ofl"), ("odbl", "odbl", "odbl(?: 1 0)?"), ("odc-by", "open", "open data commons attribution license"), ("odc-by", "odc", "odc by(?: 1 0)?"), ("odbl", "opendatacommons", "opendatacommons org licenses odbl"), ("odc-by", "opendatacommons", "opendatacommons org licenses by"),
    ("ms-pl", "ms", "ms pl"), ("ms-rl", "ms", "ms rl"), ("ms-pl", "spdx", "spdx license identifier ms pl"), ("ms-eula", "microsoft", "microsoft software license terms"), ("cc0", "spdx", "spdx license identifier cc0 1 0"), ("cc0", "waived", "waived all copyright and related or neighboring rights"), ("cc0", "creative", "creative commons zero"), ("cc", "some", "some rights reserved"), ("cc", "licensed", "licensed under cc"), ("cc-by", "creative", "creative commons attribution"), ("cc-sampling", "creative", "creative commons sampling plus"),
    ("proprietary", "licen", "proprietary licen[cs]e"), ("proprietary", "licen", "end user licen[cs]e agreement"), ("proprietary", "eula", "eula"), ("proprietary", "no", "no part of this (?:publication|document|work|book) may be reproduced"), ("proprietary", "trade", "trade secret of"), ("proprietary", "for", "for internal use only"), ("proprietary", "redistribution", "not for redistribution"), ("proprietary", "resale", "not for resale"), ("proprietary", "reproduction", "reproduction (?:in whole or in part )?(?:is )?prohibited"), ("proprietary", "do", "do not (?:copy|distribute|redistribute) without permission"), ("proprietary", "licen", "licensed for personal use only"),
    ("non-commercial", "non", "non commercial use only"), ("non-commercial", "commercial", "for (?:personal and )?non commercial use"), ("non-commercial", "noncommercial", "for (?:personal and )?noncommercial use"), ("non-commercial", "noncommercial", "noncommercial use only"), ("research-only", "for", "for research (?:purposes|use) only"), ("research-only", "for", "for academic use only"), ("evaluation", "for", "for evaluation purposes only"), ("shareware", "shareware", "shareware"), ("freeware", "freeware", "freeware"),
    ("openssl", "this", "this product includes software developed by the openssl project"), ("ssleay", "licen", "original ssleay license"), ("php", "this", "this product includes php software"), ("php", "spdx", "spdx license identifier php 3 01"), ("ruby", "ruby", "ruby s license"), ("postgresql", "spdx", "spdx license identifier postgresql"), ("vim", "spdx", "spdx license identifier vim"), ("w3c", "spdx", "spdx license identifier w3c"), ("w3c", "w3c", "w3c document license"), ("ntp", "licen", "ntp license"), ("curl", "licen", "curl license"), ("x11", "licen", "x11 license"), ("icu", "licen", "icu license"), ("unicode", "unicode", "unicode license agreement"), ("unicode", "unicode", "unicode data files and software"), ("hpnd", "historical", "historical permission notice and disclaimer"), ("ncsa", "licen", "university of illinois ncsa open source license"), ("ncsa", "spdx", "spdx license identifier ncsa"), ("naist", "licen", "naist license"), ("imagemagick", "licen", "imagemagick license"), ("freetype", "freetype", "freetype (?:project )?license"), ("ijg", "independent", "independent jpeg group"), ("libtiff", "licen", "libtiff license"), ("tcl", "licen", "tcl tk license"), ("beerware", "beer", "beer ?ware(?: license)?"), ("beerware", "beer", "you can buy me a beer in return"), ("jsonlic", "the", "the software shall be used for good not evil"), ("jsonlic", "licen", "json license"),
    ("sspl", "server", "server side public license"), ("sspl", "sspl", "sspl(?: 1 0)?"), ("busl", "business", "business source license(?: 1 1)?"), ("busl", "busl", "busl 1 1"), ("elastic", "elastic", "elastic license(?: 2 0)?"), ("commons-clause", "commons", "commons clause(?: license condition)?"), ("polyform", "polyform", "polyform (?:noncommercial|small business|strict|shield|perimeter) license"), ("confluent", "confluent", "confluent community license"), ("redis", "redis", "redis source available license"), ("timescale", "timescale", "timescale license"), ("rail", "responsible", "responsible ai license"), ("openrail", "openrail", "openrail(?: m)?"), ("openrail", "rail", "open rail(?: m)?"), ("llama", "llama", "llama [234] community license"), ("gemma", "gemma", "gemma terms of use"), ("apple-sample", "apple", "apple sample code license"), ("oracle-tech", "oracle", "oracle technology network license"), ("sun-binary", "sun", "sun binary code license"), ("nvidia", "nvidia", "nvidia (?:source code|software) license"), ("intel", "intel", "intel simplified software license"), ("cuda", "cuda", "cuda toolkit end user license"), ("sleepycat", "sleepycat", "sleepycat (?:software )?license"), ("watcom", "sybase", "sybase open watcom public license"), ("ibm-public", "ibm", "ibm public license"), ("nokia", "nokia", "nokia open source license"), ("sissl", "sun", "sun industry standards source license"), ("spl", "sun", "sun public license"), ("npl", "netscape", "netscape public license"), ("rpsl", "realnetworks", "realnetworks public source license"), ("ipa-font", "ipa", "ipa font license"), ("arphic", "arphic", "arphic public license"), ("bitstream", "bitstream", "bitstream vera fonts copyright"), ("ubuntu-font", "ubuntu", "ubuntu font licen[cs]e"),
    ("etalab", "ouverte", "licence ouverte(?: open licence)?"), ("ogl-uk", "open", "open government licen[cs]e"), ("ogl-ca", "open", "open government licence canada"), ("dl-de", "datenlizenz", "datenlizenz deutschland(?: namensnennung)?"), ("eupl", "licen", "licensed under the eupl"), ("kopimi", "kopimi", "kopimi"), ("copyleft-next", "copyleft", "copyleft next"), ("free-art", "free", "free art license"), ("dsl", "design", "design science license"), ("opl", "open", "open publication license"), ("ocl", "open", "open content license"), ("against-drm", "against", "against drm"), ("oca", "creativecommons", "creativecommons org licenses sampling"), ("mulan", "mulan", "mulan (?:psl|permissive software license)(?: v?2)?"), ("wxwindows", "wxwindows", "wxwindows library licen[cs]e"), ("upl", "universal", "universal permissive license"), ("blueoak", "blue", "blue oak model license"), ("zpl", "zope", "zope public license"), ("ecl", "educational", "educational community license"), ("nasa", "nasa", "nasa open source agreement"), ("rpl", "reciprocal", "reciprocal public license"), ("cua", "cua", "cua office public license"), ("vovida", "vovida", "vovida software license"), ("simpl", "simple", "simple public license"), ("oset", "oset", "oset (?:foundation )?public license"), ("oclc", "oclc", "oclc research public license"), ("lucent", "lucent", "lucent public license"), ("motosoto", "motosoto", "motosoto open source license"), ("naumen", "naumen", "naumen public license"), ("frameworx", "frameworx", "frameworx open license"), ("fair", "fair", "fair license"), ("entessa", "entessa", "entessa public license"), ("eiffel", "eiffel", "eiffel forum license"), ("attribution-assurance", "attribution", "attribution assurance license"), ("adaptive", "adaptive", "adaptive public license"), ("catosl", "computer", "computer associates trusted open source license"),
]


#: Words too common to tell that a rule may match: its longest word does so instead.
COMMON = set("above all altered anyone as distributed do font for free general if ms no non not open permission public same some sun the this trade waived you".split())


def rules() -> list[tuple[str, str, str, int, float]]:
    """(label, keyword, pattern, priority, weight), in order; later families come from their versions and forms."""
    out = [(label, literal(p) or key if key in COMMON else key, p, 2, 0.9) for label, key, p in HAND]
    out += [(label, "cc" if phrase.startswith("cc") else "licen", phrase, 3, 1.0) for phrase, label in BASE.items()]
    free = {"gpl": "gnu general public", "lgpl": "gnu (?:lesser|library) general public", "agpl": "gnu affero general public"}
    for (short, long), v in product(free.items(), ("1", "2", "2 1", "3")):
        name = f"{short}-{v.replace(' ', '.')}"
        later = "(?: of the license)? or(?: at your option)?(?: any)? later(?: version)?"
        out += [
            (name, "licen", f"{long} licen[cs]e(?: as published by the free software foundation)?(?: either)? (?:version|v) ?{v}(?: 0)?", 4, 1.0),
            (f"{name}-or-later", "licen", f"{long} licen[cs]e(?: as published by the free software foundation)?(?: either)? (?:version|v) ?{v}(?: 0)?{later}", 5, 1.0),
            (name, short, f"{short} ?v?{v}(?: 0)?(?: only)?", 3, 0.8), (f"{name}-or-later", short, f"{short} ?v?{v}(?: 0)? or later", 4, 0.8),
            (name, "spdx", f"spdx license identifier {short} {v}(?: 0)?(?: only)?", 5, 1.0),
        ]
    parts = {"by": "attribution", "by sa": "attribution share ?alike", "by nd": "attribution no ?deriv(?:ative)?s", "by nc": "attribution non ?commercial", "by nc sa": "attribution non ?commercial share ?alike", "by nc nd": "attribution non ?commercial no ?deriv(?:ative)?s"}
    for (short, long), v in product(parts.items(), ("", "1 0", "2 0", "2 5", "3 0", "4 0")):
        name = "-".join(["cc", *short.split(), *([v.replace(" ", ".")] if v else [])])
        end = f" {v}" if v else ""
        out += [
            (name, "cc", f"cc {short}{end}", 3 + bool(v), 0.9), (name, "creative", f"creative commons {long}{end}(?: (?:international|unported|generic))?(?: public)?(?: license)?", 4 + bool(v), 1.0),
            (name, "creativecommons", f"creativecommons org licenses {short}{end}", 5, 1.0),
        ]
    for label, long, versions in (
        ("mpl", "mozilla public", ("1 0", "1 1", "2 0")), ("epl", "eclipse public", ("1 0", "2 0")), ("cddl", "common development and distribution", ("1 0", "1 1")),
        ("eupl", "european union public", ("1 0", "1 1", "1 2")), ("osl", "open software", ("1 0", "2 1", "3 0")), ("afl", "academic free", ("2 1", "3 0")), ("cpl", "common public", ("1 0",)),
        ("lppl", "latex project public", ("1 2", "1 3")), ("apsl", "apple public source", ("1 2", "2 0")), ("qpl", "q public", ("1 0",)), ("cecill", "cecill free software", ("2 0", "2 1")),
    ):
        out.append((label, "licen", f"{long} licen[cs]e", 2, 0.8))
        for v in versions:
            name = f"{label}-{v.replace(' ', '.')}"
            out += [(name, "licen", f"{long} licen[cs]e(?: version| v)? {v}", 4, 1.0), (name, label, f"{label} ?v?{v}", 3, 0.8), (name, "spdx", f"spdx license identifier {label} {v}", 5, 1.0)]
    for n, word in (("0", "zero"), ("1", "one"), ("2", "two"), ("3", "three"), ("4", "four")):
        out += [(f"bsd-{n}-clause", "bsd", f"(?:{n}|{word}) clause bsd(?: license)?", 4, 1.0), (f"bsd-{n}-clause", "bsd", f"bsd (?:{n}|{word}) clause(?: license)?", 4, 1.0)]
    for v in ("1 0", "1 1"):
        out += [(f"apache-{v.replace(' ', '.')}", "licen", f"apache(?: software)? license(?: version)? {v}", 4, 1.0)]
    return out


def _blanks(x: str) -> str:
    return f"(length({x}) - length(replace({x}, ' ', '')))"


def _spans(pattern: str, more: str, kind: str) -> str:
    """SQL for the word intervals of a pattern in ``words``; every match begins with a blank."""
    bound = f"named_struct('gap', split(words, {pattern}, -1), 'hit', regexp_extract_all(words, {pattern}, 0))"
    items = f"transform(x.hit, (h, i) -> named_struct('g', {_blanks('x.gap[i]')}, 'n', {_blanks('h')}))"
    return let("x", bound, let("places", items, running("places", "0", "s + z.g + z.n", f"named_struct('a', s + z.g, 'n', z.n{more})", f"struct<a:int,n:int{kind}>")))


def literal(pattern: str) -> str:
    """The longest plain word that every match of a pattern holds ('': none)."""
    def star(m):
        return " " * m[1].startswith(" ") + "*" + " " * m[1].endswith(" ")

    while (less := re.sub(r"\(\?:([^()]*)\)\??", star, pattern)) != pattern:
        pattern = less
    return max((w for w in re.split(" ", pattern) if re.fullmatch("[a-z0-9]+", w)), key=len, default="")


def _either(words: list[tuple[str, str]]) -> str:
    """A pattern for any of some words, each with what follows it, that reads common beginnings once."""
    heads: dict[str, list] = {}
    for w, end in words:
        heads.setdefault(w[:1], []).append((w[1:], end))
    parts = [own[0][1] if not c else c + _either(own) if len(own) > 1 else c + own[0][0] + own[0][1] for c, own in heads.items()]
    return f"(?:{'|'.join(sorted(parts, key=lambda x: x == ''))})" if len(parts) > 1 else parts[0]


def _quote(x: str) -> str:
    return "'" + x.replace("'", "''") + "'"


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, the base columns, labels, score, and ``found``: the intervals that were kept."""
    all_rules = rules()
    keys = sorted({k for _, k, *_ in all_rules})
    body = F.trim(F.regexp_replace(F.coalesce("text", F.lit("")), NOT_WORD, " "))
    out = docs.select("doc_id", F.concat(F.lit(" "), body, F.lit(" ")).alias("plain"))
    out = out.withColumn("n_words", F.when(F.length("plain") <= 2, F.lit(0)).otherwise(F.expr(_blanks("plain")) - 1).cast("long"))
    # Short keywords count as whole words, with a version number at most, longer ones as beginnings.
    gate = F.col("plain").rlike(f"(?i) {_either([(k, '' if len(k) > 4 else 'v?[0-9]*(?= )') for k in keys])}")
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    out = out.withColumn("lowered", F.when(gate, F.translate("plain", upper, upper.lower()))).drop("plain")
    empty = "cast(array() as array<int>)"
    tests = [
        f"if(contains(words, {_quote(' ' + k)}), filter(array(" + ", ".join(
            f"if({f'contains(words, {_quote(chr(32) + own)}) and ' if (own := literal(p)) else ''}words rlike {_quote(f' (?:{p})(?= )')}, {i + 1}, null)"
            for i, (_, key, p, *_) in enumerate(all_rules) if key == k) + f"), k -> k is not null), {empty})"
        for k in keys]
    book = "array(" + ", ".join(
        f"named_struct('label', {_quote(label)}, 'p', {_quote(f' (?:{p})(?= )')}, 'rank', {rank * 1000 - i}, 'weight', {weight}D)"
        for i, (label, _, p, rank, weight) in enumerate(all_rules)) + ")"
    base = _quote(f" (?:{'|'.join(BASE)})(?= )")
    labelled = "case " + " ".join(f"when contains(z, {_quote(k)}) then {_quote(v)}" for k, v in BASE.items()) + " end"
    more, kind = ", 'label', r.label, 'rank', r.rank, 'weight', r.weight", ",label:string,rank:int,weight:double"
    hits = f"flatten(transform(concat({', '.join(tests)}), i -> {let('r', f'element_at({book}, i)', _spans('r.p', more, kind))}))"
    # from left to right, longer and higher ones first: one that ends no later than any before it lies inside that one
    order = "array_sort(transform(hits, t -> named_struct('a', t.a, 'less', -t.n, 'low', -t.rank, 't', t)))"
    left = running("sorted", "-1", "greatest(s, z.a - z.less)", "if(z.a - z.less > s, z.t, null)", f"struct<a:int,n:int{kind}>")
    found = let("hits", hits, let("sorted", order, f"filter({left}, t -> t is not null)"))
    both = f"named_struct('base', {_spans(base, '', '')}, 'names', array_distinct(transform(regexp_extract_all(words, {base}, 0), z -> {labelled})), 'found', {found})"
    out = out.withColumn("scan", F.expr(f"if(lowered is null, null, {let('words', 'lowered', both)})"))
    none = "cast(array() as array<string>)"
    spans, names, found = F.col("scan.base"), F.expr(f"coalesce(scan.names, {none})"), F.col("scan.found")
    size = F.coalesce(F.size(spans), F.lit(0))
    starts = F.transform(spans, lambda s: s["a"])
    return out.select(
        "doc_id", "n_words", F.when(size > 0, size).otherwise(0).cast("long").alias("n_base"),
        F.array_min(starts).cast("long").alias("first_word"), F.array_max(starts).cast("long").alias("last_word"),
        F.array_join(F.array_sort(names), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_union(names, F.coalesce(F.transform(found, lambda s: s["label"]), F.expr(none)))), ",").alias("labels"),
        F.coalesce(F.array_max(F.transform(found, lambda s: s["weight"])), F.lit(0.0)).alias("score"), found.alias("found"),
    )


def op3_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents")).drop("found")
