"""Licence scan with ordered signature rules, in built-in functions only.

A text passes a keyword prefilter before any signature is tried, and each signature has a keyword of
its own. Texts are reduced to words (runs of ASCII letters and digits and of all other non-ASCII
characters, A-Z lowered) joined by single spaces, so signatures are plain expressions over words.
A detection is an interval of words. An interval contained in one of higher priority, or in a longer
one of the same priority, is suppressed.

``SIGNATURES`` are written by hand, a line each, from the wording of single licences; beside them stand the
versions of twenty licence families in the forms in which a licence is named. A higher number is a higher
priority.

Defined cases: a null text has no words; a text without detections has empty labels and score 0.
"""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bind

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
OPEN, CLOSE = "\x01", "\x02"  # marks of a match's first and last word; no word holds them
RUN = 128  # items that one fold over a list carries

BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}

#: (label, spelling of the name, versions, keyword that any text naming it holds)
FAMILIES = [
    ("gpl", "gnu general public licen[cs]e|gnu gpl|gpl", ["1", "2", "3"], ("gpl", "general public")),
    ("lgpl", "gnu (?:lesser|library) general public licen[cs]e|gnu lgpl|lgpl", ["2", "2 1", "3"], ("lgpl", "general public")),
    ("agpl", "gnu affero general public licen[cs]e|gnu agpl|agpl", ["1", "3"], ("agpl", "affero")),
    ("gfdl", "gnu free documentation licen[cs]e|gfdl", ["1 1", "1 2", "1 3"], ("gfdl", "free documentation")),
    ("apache", "apache(?: software)? licen[cs]e|apache", ["1 0", "1 1", "2", "2 0"], ("apache",)),
    ("mpl", "mozilla public licen[cs]e|mpl", ["1 0", "1 1", "2 0"], ("mozilla", "mpl")),
    ("epl", "eclipse public licen[cs]e|epl", ["1 0", "2 0"], ("eclipse", "epl")),
    ("cddl", "common development and distribution licen[cs]e|cddl", ["1 0", "1 1"], ("cddl", "common development")),
    ("cpl", "common public licen[cs]e", ["1 0"], ("common public",)),
    ("eupl", "european union public licen[cs]e|eupl", ["1 0", "1 1", "1 2"], ("eupl", "european union public")),
    ("artistic", "artistic licen[cs]e", ["1 0", "2 0"], ("artistic",)),
    ("bsl", "boost software licen[cs]e", ["1 0"], ("boost",)),
    ("osl", "open software licen[cs]e", ["1 0", "2 0", "2 1", "3 0"], ("open software",)),
    ("afl", "academic free licen[cs]e", ["1 1", "2 0", "2 1", "3 0"], ("academic free",)),
    ("python", "python software foundation licen[cs]e|psf licen[cs]e", ["2", "2 0"], ("python", "psf")),
    ("ofl", "sil open font licen[cs]e|open font licen[cs]e", ["1 0", "1 1"], ("open font",)),
    ("ms-pl", "microsoft public licen[cs]e", ["1 0"], ("microsoft",)),
    ("cecill", "cecill(?: free software)?(?: licen[cs]e)?", ["1 0", "2 0", "2 1"], ("cecill",)),
    ("odbl", "open (?:data commons open )?database licen[cs]e|odbl", ["1 0"], ("odbl", "database licen")),
    ("zpl", "zope public licen[cs]e", ["1 1", "2 0", "2 1"], ("zope",)),
]

#: Forms in which a family is named, with the word interval's priority; {n} name, {v} version.
FORMS = [
    (60, "spdx license identifier (?:{n}) {v}(?: 0)?(?: only| or later)?"),
    (50, "(?:licen[cs]ed|released|distributed|available|provided|published) under (?:the )?(?:terms of (?:the )?)?(?:{n})(?: version| v)? v?{v}"),
    (40, "(?:{n}) (?:version |v )?v?{v}(?: or (?:any )?later)?(?: version)?"),
    (35, "(?:{n})(?: as published by the free software foundation)? either version {v} of the licen[cs]e"),
]
UNVERSIONED = [
    (30, "(?:licen[cs]ed|released|distributed|available|provided|published) under (?:the )?(?:terms of (?:the )?)?(?:{n})"),
    (25, "(?:subject to|terms of|governed by|covered by|see) (?:the )?(?:{n})"),
    (20, "(?:{n}) (?:notice|text|file|terms|header)"),
]
CC_PARTS = ["by", "by sa", "by nd", "by nc", "by nc sa", "by nc nd"]
CC_VERSIONS = ["1 0", "2 0", "2 5", "3 0", "4 0"]
CC_LONG = {"by": "attribution", "by sa": "attribution sharealike", "by nd": "attribution noderiv(?:s|atives)", "by nc": "attribution noncommercial", "by nc sa": "attribution noncommercial sharealike", "by nc nd": "attribution noncommercial noderiv(?:s|atives)"}

#: Signatures of single licences, written by hand: label | priority | keywords, one of which every match
#: holds | expression over words.
SIGNATURES = r"""
mit | 45 | hereby granted | permission is hereby granted free of charge to any person obtaining a copy
mit | 44 | permission notice shall | the above copyright notice and this permission notice shall be included in all copies
mit | 43 | copyright holders be liable | in no event shall the authors or copyright holders be liable for any claim
mit | 40 | without warranty of any kind express | the software is provided as is without warranty of any kind express or implied
mit | 30 | mit, expat, x11 | (?:licen[cs]ed|released|distributed|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:mit|expat|x11)(?: licen[cs]e)?
mit | 25 | mit style, mit like | mit (?:style|like) licen[cs]e
mit | 20 | expat, x11 | (?:expat|x11) licen[cs]e
mit | 60 | spdx | spdx license identifier mit
mit-0 | 41 | no attribution, mit 0 | mit no attribution|mit 0 licen[cs]e
x11 | 45 | except as contained in this notice | except as contained in this notice the names? of (?:\S+ ){1,15}?shall not be used in advertising
isc | 45 | permission to use | permission to use copy modify and(?: or)? distribute this software for any purpose
isc | 30 | isc lic | isc licen[cs]e
isc | 60 | spdx | spdx license identifier isc
hpnd | 43 | permission to use | permission to use copy modify and distribute this software and its documentation
hpnd | 40 | historical permission | historical permission notice and disclaimer
ntp | 35 | ntp licen | ntp licen[cs]e
bsd | 45 | source and binary | redistributions? (?:and use )?in source and binary forms
bsd | 44 | must retain the above | redistributions of source code must retain the above copyright notice
bsd | 44 | must reproduce the above | redistributions in binary form must reproduce the above copyright notice
bsd | 40 | as is and any express | this software is provided by (?:\S+ ){1,12}?as is and any express or implied warranties
bsd | 30 | bsd | bsd(?: style| like| type)? licen[cs]e
bsd-2-clause | 41 | bsd | (?:simplified bsd|freebsd|2 clause bsd|bsd 2 clause) ?(?:licen[cs]e)?
bsd-2-clause | 60 | spdx | spdx license identifier bsd 2 clause
bsd-2-clause-views | 46 | views and conclusions | the views and conclusions contained in the software and documentation are those of the authors
bsd-3-clause | 41 | bsd | (?:new bsd|modified bsd|revised bsd|3 clause bsd|bsd 3 clause) ?(?:licen[cs]e)?
bsd-3-clause | 46 | neither the name | neither the names? of (?:\S+ ){1,20}?may be used to endorse or promote products
bsd-3-clause | 60 | spdx | spdx license identifier bsd 3 clause
bsd-4-clause | 46 | all advertising materials | all advertising materials mentioning features or use of this software must display
bsd-4-clause | 41 | bsd | (?:original bsd|old bsd|4 clause bsd|bsd 4 clause) ?(?:licen[cs]e)?
0bsd | 42 | zero clause, 0bsd | (?:zero clause bsd|bsd zero clause|0bsd)(?: licen[cs]e)?
bsd-2-clause-patent | 47 | patent | bsd (?:2 clause )?plus patent(?: licen[cs]e)?
apache | 47 | asf under one or more | licensed to the apache software foundation asf under one or more contributor licen[cs]e agreements
apache-2.0 | 46 | except in compliance | you may not use this file except in compliance with the licen[cs]e
apache-2.0 | 45 | applicable law or agreed | unless required by applicable law or agreed to in writing software distributed under the licen[cs]e
apache-2.0 | 48 | apache org | (?:www )?apache org licen[cs]es licen[cs]e 2 0
apache-1.1 | 45 | developed by the apache | this product includes software developed by the apache (?:software foundation|group)
gpl | 47 | is free software | this (?:program|library|file) is free software you can redistribute it and or modify it under the terms of the gnu general public licen[cs]e
gpl | 40 | in the hope that it | is distributed in the hope that it will be useful but without any warranty
gpl | 46 | received a copy of the gnu | you should have received a copy of the gnu general public licen[cs]e
gpl-2 | 40 | gplv2 | gplv2(?: only| or later)?
gpl-3 | 40 | gplv3 | gplv3(?: only| or later)?
gpl-classpath | 50 | classpath exception | classpath exception
gpl-gcc-exception | 50 | runtime library exception | (?:gcc )?runtime library exception
gpl-font-exception | 50 | font exception | (?:gpl )?font exception
lgpl | 48 | received a copy of the gnu | you should have received a copy of the gnu (?:lesser|library) general public licen[cs]e
lgpl | 48 | is free software | this (?:program|library|file) is free software you can redistribute it and or modify it under the terms of the gnu (?:lesser|library) general public licen[cs]e
lgpl-2.1 | 41 | lgplv2 | lgplv2(?: 1)?(?: only| or later)?
lgpl-3 | 41 | lgplv3 | lgplv3(?: only| or later)?
agpl | 48 | received a copy of the gnu | you should have received a copy of the gnu affero general public licen[cs]e
agpl-3 | 41 | agplv3 | agplv3(?: only| or later)?
gfdl | 48 | granted to copy distribute | permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation licen[cs]e
gfdl | 40 | invariant sections | with no invariant sections no front cover texts and no back cover texts
mpl-2.0 | 48 | source code form | this source code form is subject to the terms of the mozilla public licen[cs]e
mpl-2.0 | 46 | mozilla org | (?:www )?mozilla org mpl 2 0
mpl-2.0 | 45 | secondary licen | incompatible with secondary licen[cs]es
mpl-1.1 | 46 | subject to the mozilla | the contents of this file are subject to the mozilla public licen[cs]e
npl | 40 | netscape | netscape public licen[cs]e
epl | 48 | accompanying materials | this program and the accompanying materials are made available under the terms of the eclipse public licen[cs]e
edl | 40 | eclipse distribution | eclipse distribution licen[cs]e
cddl | 48 | contents of this file | the contents of this file are subject to the terms of the common development and distribution licen[cs]e
cecill-b | 42 | cecill b | cecill b(?: free software)?(?: licen[cs]e)?
cecill-c | 42 | cecill c | cecill c(?: free software)?(?: licen[cs]e)?
eupl | 40 | eupl | licen[cs]ed under the eupl
spl | 40 | sun public | sun public licen[cs]e
sissl | 40 | sun industry | sun industry standards source licen[cs]e
ipl | 40 | ibm public | ibm public licen[cs]e
apsl | 40 | apple public | apple public source licen[cs]e
qpl | 40 | q public | q public licen[cs]e
openssl | 42 | openssl | openssl licen[cs]e|this product includes software developed by the openssl project
ssleay | 42 | ssleay | original ssleay licen[cs]e
php | 40 | php | php licen[cs]e(?: version)?(?: 3 0| 3 01)?|this product includes php software
ruby | 40 | ruby | ruby(?: s)? licen[cs]e|same terms as ruby
perl | 40 | same terms as | same terms as (?:the )?perl(?: 5)?(?: programming language)?(?: system)?(?: itself)?
python | 38 | python licen | python licen[cs]e
cnri-python | 42 | cnri | cnri (?:open source )?licen[cs]e agreement
tcl | 38 | tcl | tcl(?: tk)? licen[cs]e
vim | 38 | vim licen | vim licen[cs]e
curl | 38 | curl licen | curl licen[cs]e
libpng | 40 | libpng, png reference | libpng licen[cs]e|png reference library
libtiff | 40 | libtiff | libtiff licen[cs]e
ijg | 42 | independent jpeg | based in part on the work of the independent jpeg group
freetype | 40 | freetype | freetype (?:project )?licen[cs]e
icu | 38 | icu licen | icu licen[cs]e
unicode | 40 | unicode | unicode (?:inc |data files and software )?licen[cs]e(?: agreement)?
w3c | 40 | w3c | w3c (?:software |document )?(?:notice and )?licen[cs]e
zlib | 45 | express or implied warranty | this software is provided as is without any express or implied warranty
zlib | 46 | must not be misrepresented | the origin of this software must not be misrepresented
zlib | 46 | altered source | altered source versions must be plainly marked as such
zlib | 30 | zlib | zlib(?: libpng)? licen[cs]e
zlib | 60 | spdx | spdx license identifier zlib
bsl | 48 | person or organization | permission is hereby granted free of charge to any person or organization obtaining a copy of the software
ncsa | 40 | ncsa | (?:university of illinois )?ncsa open source licen[cs]e
ecl | 40 | educational community | educational community licen[cs]e
postgresql | 40 | postgresql licen | postgresql licen[cs]e
upl | 40 | universal permissive | universal permissive licen[cs]e
mulan | 40 | mulan | mulan (?:permissive software licen[cs]e|psl|public licen[cs]e)
blueoak | 40 | blue oak | blue oak model licen[cs]e
artistic-clarified | 42 | clarified artistic | clarified artistic licen[cs]e
beerware | 40 | beerware, beer ware | (?:the )?(?:beer ware|beerware) licen[cs]e
json | 42 | good not evil, json licen | the software shall be used for good not evil|json licen[cs]e
sleepycat | 40 | sleepycat | sleepycat licen[cs]e
intel | 40 | intel | intel (?:open source|simplified software) licen[cs]e
ms-rl | 40 | reciprocal | microsoft reciprocal licen[cs]e
ms-lpl | 40 | limited public | microsoft limited public licen[cs]e
ms-eula | 40 | microsoft software licen | microsoft software licen[cs]e terms
rpl | 40 | reciprocal public | reciprocal public licen[cs]e
sspl | 42 | server side | server side public licen[cs]e
busl | 42 | business source | business source licen[cs]e
elastic | 42 | elastic licen | elastic licen[cs]e(?: 2 0| version 2)?
commons-clause | 42 | commons clause | commons clause(?: licen[cs]e condition)?
confluent | 42 | confluent | confluent community licen[cs]e
polyform | 42 | polyform | polyform (?:noncommercial|small business|shield|perimeter|strict|free trial) licen[cs]e
parity | 42 | parity public | parity public licen[cs]e
prosperity | 42 | prosperity | prosperity public licen[cs]e
hippocratic | 42 | hippocratic | hippocratic licen[cs]e
anti-996 | 42 | 996 | anti 996 licen[cs]e
open-rail | 42 | rail | (?:open rail|openrail|responsible ai) (?:m |licen[cs]e)
unlicense | 45 | unencumbered | this is free and unencumbered software released into the public domain
unlicense | 30 | unlicense | the unlicense
unlicense | 60 | spdx | spdx license identifier unlicense
public-domain | 20 | public domain | (?:released|dedicated|placed|is) (?:in|in ?to|to) the public domain
public-domain | 25 | public domain | this (?:work|file|code|software|document|text) is in the public domain
public-domain | 25 | no known copyright | no known copyright restrictions
public-domain | 25 | government | works? of the (?:united states|u s|us) government
public-domain | 30 | publicdomain mark | creativecommons org publicdomain mark
wtfpl | 30 | wtfpl, do what the | wtfpl|do what the f\w+ you want to public licen[cs]e
wtfpl | 60 | spdx | spdx license identifier wtfpl
cc0 | 40 | cc0, cc zero, commons zero | (?:cc0|cc zero|creative commons zero)(?: 1 0)?(?: universal)?
cc0 | 45 | publicdomain zero | creativecommons org publicdomain zero
cc0 | 60 | spdx | spdx license identifier cc0 1 0
cc-by | 41 | creativecommons org | creativecommons org licen[cs]es by(?: \d \d)?
cc-by-sa | 43 | creativecommons org | creativecommons org licen[cs]es by sa(?: \d \d)?
cc-by-nd | 43 | creativecommons org | creativecommons org licen[cs]es by nd(?: \d \d)?
cc-by-nc | 43 | creativecommons org | creativecommons org licen[cs]es by nc(?: \d \d)?
cc-by-nc-sa | 44 | creativecommons org | creativecommons org licen[cs]es by nc sa(?: \d \d)?
cc-by-nc-nd | 44 | creativecommons org | creativecommons org licen[cs]es by nc nd(?: \d \d)?
some-rights-reserved | 15 | some rights reserved | some rights reserved
odc-by | 42 | open data commons, odc by | open data commons attribution licen[cs]e|odc by(?: 1 0)?
pddl | 42 | pddl, dedication and licen | pddl|public domain dedication and licen[cs]e
cdla | 42 | community data | community data licen[cs]e agreement
ogl | 40 | open government licen | open government licen[cs]e(?: v\d(?: \d)?| \d \d)?
open-game | 40 | open game | open game licen[cs]e
etalab | 40 | etalab, licence ouverte | etalab|licence ouverte
dl-de | 40 | datenlizenz | datenlizenz deutschland
nlod | 40 | norwegian | norwegian licen[cs]e for open government data
free-art | 40 | free art, art libre | free art licen[cs]e|licence art libre
ofl | 45 | reserved font | (?:with )?reserved font name
ubuntu-font | 42 | ubuntu font | ubuntu font licen[cs]e
bitstream-vera | 42 | bitstream vera | bitstream vera(?: fonts?)?(?: copyright| licen[cs]e)
arphic | 42 | arphic | arphic public licen[cs]e
gust-font | 42 | gust font | gust font licen[cs]e
lppl | 42 | latex project, lppl | latex project public licen[cs]e|lppl
smlnj | 40 | standard ml of | standard ml of new jersey(?: copyright| licen[cs]e)
naist | 40 | naist | naist(?: 2003)? licen[cs]e
nasa | 40 | nasa open | nasa open source agreement
oclc | 40 | oclc | oclc research public licen[cs]e
lucent | 40 | lucent | lucent public licen[cs]e
nokia | 40 | nokia | nokia open source licen[cs]e
realnetworks | 40 | realnetworks | realnetworks public source licen[cs]e
sgi | 40 | sgi free | sgi free software licen[cs]e
watcom | 40 | watcom | (?:sybase )?open watcom public licen[cs]e
vovida | 40 | vovida | vovida software licen[cs]e
wxwindows | 40 | wxwindows, wxwidgets | (?:wxwindows|wxwidgets)(?: library)? licen[cs]e
zend | 40 | zend | zend (?:engine )?licen[cs]e
zimbra | 40 | zimbra | zimbra public licen[cs]e
cua | 40 | cua office | cua office public licen[cs]e
frameworx | 40 | frameworx | frameworx open licen[cs]e
fair | 25 | fair licen | the fair licen[cs]e
simple-public | 40 | simple public | simple public licen[cs]e
eiffel | 40 | eiffel | eiffel forum licen[cs]e
attribution-assurance | 40 | attribution assurance | attribution assurance licen[cs]e
adaptive | 40 | adaptive public | adaptive public licen[cs]e
catosl | 40 | trusted open | computer associates trusted open source licen[cs]e
noncommercial | 20 | commercial | (?:for )?non ?commercial (?:use|purposes) only
noncommercial | 20 | free for | free for (?:personal|non commercial|noncommercial|educational|academic) use
freeware | 15 | freeware | (?:this (?:software|program) is )?freeware
shareware | 15 | shareware | (?:this (?:software|program) is )?shareware
proprietary | 30 | all rights reserved | all rights reserved
proprietary | 20 | proprietary, unauthori | (?:proprietary and confidential|unauthori[sz]ed (?:copying|reproduction|distribution))
proprietary | 30 | may be reproduced | no part of this (?:publication|book|work|document|text) may be reproduced
proprietary | 30 | end user licen | end user licen[cs]e agreement
proprietary | 25 | not sold | licen[cs]ed not sold
proprietary | 25 | without permission, without written, without prior | may not be (?:copied|reproduced|redistributed|distributed) without (?:prior |written |express )*permission
proprietary | 20 | use only | for (?:internal|evaluation) use only
proprietary | 20 | commercial licen | (?:under a|requires a|purchase a) commercial licen[cs]e
"""


def _signature(line: str) -> tuple[str, int, str, tuple[str, ...]]:
    label, priority, keys, pattern = line.split(" | ", 3)
    return label, int(priority), pattern, tuple(k.strip() for k in keys.split(","))


#: (label, priority, expression, keywords)
SINGLE = [_signature(line) for line in SIGNATURES.strip().splitlines()]


@dataclass(frozen=True)
class Rule:
    label: str
    priority: int
    pattern: str
    keywords: tuple[str, ...]


def rules() -> list[Rule]:
    """All signatures, highest priority first: a few hundred."""
    found = [Rule(label, 10, phrase, (phrase,)) for phrase, label in BASE.items()]
    for label, name, versions, keys in FAMILIES:
        for v in versions:
            tag = f"{label}-{v.replace(' ', '.')}"
            found += [Rule(tag, p, form.format(n=name, v=v), keys) for p, form in FORMS]
        found += [Rule(label, p, form.format(n=name), keys) for p, form in UNVERSIONED]
    for part in CC_PARTS:
        tag = "cc-" + part.replace(" ", "-")
        for v in CC_VERSIONS:
            end = f"{tag}-{v.replace(' ', '.')}"
            found.append(Rule(end, 42 + len(part), f"cc {part} {v}", ("cc by",)))
            found.append(Rule(end, 42 + len(part), f"creative commons {CC_LONG[part]} {v}(?: international| generic| unported)?", ("creative commons",)))
        found.append(Rule(tag, 22 + len(part), f"cc {part}(?! n[cd] | sa )", ("cc by",)))
        found.append(Rule(tag, 22 + len(part), f"creative commons {CC_LONG[part]}", ("creative commons",)))
    found += [Rule(*x) for x in SINGLE]
    return sorted(set(found), key=lambda r: (-r.priority, r.label, r.pattern))


INTERVALS = "array<struct<b:int,e:int,p:int,l:string>>"


def word_line(text: Column) -> Column:
    """`` w0 w1 ... `` of a text: one space before and after every word."""
    lowered = F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)
    words = F.trim(F.regexp_replace(lowered, r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", " "))
    return F.concat(F.lit(" "), F.ltrim(F.concat(words, F.lit(" "))))  # one space where there is no word


def spaces(c: Column) -> Column:
    return (F.octet_length(c) - F.octet_length(F.replace(c, F.lit(" "), F.lit("")))).cast("int")


def places(line: Column, rule: Column) -> Column:
    """Intervals (first word, word after the last) of a rule's matches in a word line.

    Matches are marked in the line, so that one pass over its words finds where they begin and end.
    """
    whole = F.concat(F.lit("(?<= )(?:"), rule["r"], F.lit(")(?= )"))

    def found(marked):
        words = F.split(marked, " ")  # the first is empty: the line begins with a space

        def at(hit, shift):
            return F.filter(F.transform(words, lambda w, i: F.when(hit(w), (i + shift).cast("int"))), lambda x: x.isNotNull())

        begin, end = at(lambda w: w.startswith(OPEN), -1), at(lambda w: w.endswith(CLOSE), 0)
        one = F.zip_with(begin, end, lambda b, e: F.struct(b.alias("b"), e.alias("e"), rule["p"].alias("p"), rule["l"].alias("l")))
        return F.when(marked == line, F.array().cast(INTERVALS)).otherwise(one)

    return bind(F.regexp_replace(line, whole, F.lit(f"{OPEN}$0{CLOSE}")), found)


def detect(line: Column, rule_set: list[Rule]) -> Column:
    """All rules' intervals. Only rules one of whose keywords the line holds are tried."""
    keys = sorted({k for r in rule_set for k in r.keywords})
    # one literal each, which the optimiser folds: an expression for every rule costs seconds of planning
    table = F.from_json(F.lit(json.dumps([{"l": r.label, "p": r.priority, "r": r.pattern, "k": r.keywords} for r in rule_set])), "array<struct<l:string,p:int,r:string,k:array<string>>>")
    listed = F.from_json(F.lit(json.dumps(keys)), "array<string>")

    def tried(held):
        wanted = F.filter(table, lambda r: F.arrays_overlap(r["k"], held))
        return F.when(F.size(held) == 0, F.array().cast(INTERVALS)).otherwise(F.flatten(F.transform(wanted, lambda r: places(line, r))))

    return bind(F.filter(listed, lambda k: line.contains(k)), tried)


def suppress(found: Column) -> Column:
    """Drop an interval that lies in one of higher priority or in a longer one of its own.

    One sweep in order of start, longest first: whatever can contain an interval comes before it, and
    only intervals that reach this far are kept open (at most a few per rule). The sweep goes in runs of
    ``RUN`` intervals, whose results are joined at the end, so its cost does not follow the square of their
    number.
    """
    ordered = F.array_sort(F.transform(found, lambda d: F.struct(d["b"].alias("b"), (-d["e"]).alias("x"), (-d["p"]).alias("q"), d["l"].alias("l"))))
    kind = "array<struct<b:int,x:int,q:int,l:string>>"
    none = lambda of: F.array().cast(of)

    def sweep(acc, d):
        live = F.filter(acc["open"], lambda o: -o["x"] > d["b"])
        lost = F.exists(live, lambda o: (o["x"] <= d["x"]) & ((o["q"] < d["q"]) | ((o["q"] == d["q"]) & ((o["b"] < d["b"]) | (o["x"] < d["x"])))))
        return F.struct(F.concat(live, F.array(d)).alias("open"), F.when(lost, acc["out"]).otherwise(F.concat(acc["out"], F.array(d))).alias("out"))

    def run(acc, part):
        swept = F.aggregate(part, F.struct(acc["open"].alias("open"), none(kind).alias("out")), sweep)
        return bind(swept, lambda r: F.struct(r["open"].alias("open"), F.concat(acc["outs"], F.array(r["out"])).alias("outs")))

    def in_runs(rows):
        parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(rows) - 1) / RUN).cast("int")), lambda i: F.slice(rows, i * RUN + 1, RUN))
        start = F.struct(none(kind).alias("open"), none(f"array<{kind}>").alias("outs"))
        swept = F.flatten(F.aggregate(parts, start, run, lambda a: a["outs"]))
        return F.when(F.size(rows) == 0, none(kind)).otherwise(swept)

    fresh = bind(ordered, lambda rows: F.filter(rows, lambda d, i: (i == 0) | (d != F.get(rows, i - 1))))
    return F.transform(bind(fresh, in_runs), lambda d: F.struct(d["b"].alias("b"), (-d["x"]).alias("e"), (-d["q"]).alias("p"), d["l"].alias("l")))


def scan(docs: DataFrame, rule_set: list[Rule] | None = None, base: dict[str, str] | None = None) -> DataFrame:
    """Per row of ``docs(doc_id, text)``: the contract's columns and the surviving ``detections``.

    Base phrases are counted at every place; the others' labels come from surviving intervals.
    ``score`` is 1 - 2^-n for n surviving intervals.
    """
    rule_set, base = rules() if rule_set is None else rule_set, BASE if base is None else base
    phrases = [Rule(label, 10, phrase, (phrase,)) for phrase, label in base.items()]

    def row(line):
        return F.struct((spaces(line) - 1).cast("long").alias("n"), detect(line, phrases).alias("base"), detect(line, rule_set).alias("all"))

    def kept(found):
        return F.struct(found["n"].alias("n"), found["base"].alias("base"), suppress(found["all"]).alias("left"))

    def columns(f):
        starts = F.transform(f["base"], lambda d: d["b"])
        base_labels = F.array_sort(F.array_distinct(F.transform(f["base"], lambda d: d["l"])))
        labels = F.array_sort(F.array_distinct(F.concat(base_labels, F.transform(f["left"], lambda d: d["l"]))))
        return F.struct(
            F.greatest(f["n"], F.lit(0)).alias("n_words"), F.size(f["base"]).cast("long").alias("n_base"),
            F.array_min(starts).cast("long").alias("first_word"), F.array_max(starts).cast("long").alias("last_word"),
            F.array_join(base_labels, ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"),
            (F.lit(1.0) - F.pow(F.lit(0.5), F.size(f["left"]).cast("double"))).alias("score"), f["left"].alias("detections"),
        )

    # bound step by step inside one projection, so nothing is computed twice
    found = bind(bind(bind(word_line(F.col("text")), row), kept), columns)
    return docs.select("doc_id", found.alias("found")).select("doc_id", "found.*")
