"""License scans by ordered signature rules.

A text becomes its words, one space apart. Rules are regexes over that, each with keywords, parted by |, of which every match
has one; a text with no keyword is done, and of the others only the rules with a keyword in it are tried. Each match is an interval of
words. An interval inside another one is dropped; of equal intervals the rule of higher priority stays, and of equal
priority the earlier rule. Of the others, from left to right, one that overlaps the last that stays takes its place if its rule
is the better one in that order, and is dropped if not. All of it happens inside the row, with SQL functions.
"""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ampstate.llm.common import NOT_ALNUM, ascii_lower

#: Fixed phrases of the contract and their labels.
BASE = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))

#: What may stand between a license's name and its version.
SINCE = "(?: as published by the free software foundation)?(?: either)?(?: version| v)? ?v?"

#: Licenses: label, keywords, names as a regex over words, identifier as its words.
FAMILIES = (
    ("mit", " mit | expat ", "(?:mit|expat)(?: x11)?(?: licen[cs]e)", "mit"),
    ("x11", " x11 ", "x11 licen[cs]e", "x11"),
    ("apache-2", " apache ", "apache(?: software)?(?: licen[cs]e)?(?: version)?(?: v)? v?2(?: 0)?", "apache 2 0"),
    ("apache-1.1", " apache ", "apache(?: software)?(?: licen[cs]e)?(?: version)? v?1 1", "apache 1 1"),
    ("apache-1.0", " apache ", "apache(?: software)?(?: licen[cs]e)?(?: version)? v?1 0", "apache 1 0"),
    ("apache", " apache ", "apache(?: software)? licen[cs]e", "apache"),
    ("gpl-1", "general public| gpl", "(?:gnu )?(?:general public licen[cs]e(?: gpl)?|gpl)" + SINCE + "1(?: 0)?", "gpl 1 0"),
    ("gpl-2", "general public| gpl", "(?:gnu )?(?:general public licen[cs]e(?: gpl)?|gpl)" + SINCE + "2(?: 0)?", "gpl 2 0"),
    ("gpl-3", "general public| gpl", "(?:gnu )?(?:general public licen[cs]e(?: gpl)?|gpl)" + SINCE + "3(?: 0)?", "gpl 3 0"),
    ("gpl", "general public| gpl ", "gnu (?:general public licen[cs]e|gpl)", "gpl"),
    ("lgpl-2", "general public", "gnu library general public licen[cs]e(?: lgpl)?" + SINCE + "2(?: 0)?", "lgpl 2 0"),
    ("lgpl-2.1", "general public| lgpl", "(?:(?:gnu )?lesser general public licen[cs]e(?: lgpl)?|(?:gnu )?lgpl)" + SINCE + "2 1", "lgpl 2 1"),
    ("lgpl-3", "general public| lgpl", "(?:(?:gnu )?lesser general public licen[cs]e(?: lgpl)?|(?:gnu )?lgpl)" + SINCE + "3(?: 0)?", "lgpl 3 0"),
    ("lgpl", "general public| lgpl ", "(?:gnu (?:lesser|library) general public licen[cs]e|gnu lgpl)", "lgpl"),
    ("agpl-3", "general public| agpl", "(?:(?:gnu )?affero general public licen[cs]e(?: agpl)?|(?:gnu )?agpl)" + SINCE + "3(?: 0)?", "agpl 3 0"),
    ("agpl", "general public", "(?:gnu )?affero general public licen[cs]e", "agpl"),
    ("gfdl", "free documentation", "gnu free documentation licen[cs]e(?: version 1 [123])?", "gfdl 1 3"),
    ("bsd-2-clause", " bsd | freebsd ", "(?:(?:two|2) clause bsd|bsd (?:two|2) clause|simplified bsd|freebsd)(?: licen[cs]e)?", "bsd 2 clause"),
    ("bsd-3-clause", " bsd ", "(?:(?:three|3) clause bsd|bsd (?:three|3) clause|(?:new|modified|revised) bsd)(?: licen[cs]e)?", "bsd 3 clause"),
    ("bsd-4-clause", " bsd ", "(?:(?:four|4) clause bsd|bsd (?:four|4) clause|(?:old|original) bsd)(?: licen[cs]e)?", "bsd 4 clause"),
    ("0bsd", " bsd ", "zero clause bsd(?: licen[cs]e)?", "0bsd"),
    ("bsd", " bsd ", "bsd(?: style)? licen[cs]e", "bsd"),
    ("isc", " isc ", "isc licen[cs]e", "isc"),
    ("mpl-2", " mozilla ", "mozilla public licen[cs]e(?: mpl)?(?: version| v)? v?2(?: 0)?", "mpl 2 0"),
    ("mpl-1.1", " mozilla ", "mozilla public licen[cs]e(?: mpl)?(?: version| v)? v?1 1", "mpl 1 1"),
    ("mpl", " mozilla ", "mozilla public licen[cs]e", "mpl"),
    ("epl-2", " eclipse ", "eclipse public licen[cs]e(?: version)? v?2(?: 0)?", "epl 2 0"),
    ("epl-1", " eclipse ", "eclipse public licen[cs]e(?: version)? v?1(?: 0)?", "epl 1 0"),
    ("edl-1", " eclipse ", "eclipse distribution licen[cs]e(?: version)?(?: v?1(?: 0)?)?", "edl 1 0"),
    ("cddl-1", "common development", "common development and distribution licen[cs]e(?: version)?(?: v?1 [01])?", "cddl 1 0"),
    ("cpl-1", "common public", "common public licen[cs]e(?: version)?(?: v?1(?: 0)?)?", "cpl 1 0"),
    ("eupl-1.2", "european union", "european union public licen[cs]e(?: eupl)?(?: version)?(?: v?1 [12])?", "eupl 1 2"),
    ("artistic-2", " artistic ", "artistic licen[cs]e(?: version)? v?2(?: 0)?", "artistic 2 0"),
    ("artistic-1", " artistic ", "(?:perl )?artistic licen[cs]e(?: version)?(?: v?1(?: 0)?)?", "artistic 1 0"),
    ("boost-1", " boost ", "boost software licen[cs]e(?: version)?(?: v?1(?: 0)?)?", "bsl 1 0"),
    ("busl-1.1", " business ", "business source licen[cs]e(?: version)?(?: v?1 1)?", "busl 1 1"),
    ("sspl-1", " server side ", "server side public licen[cs]e(?: version)?(?: v?1)?", "sspl 1 0"),
    ("elastic-2", " elastic ", "elastic licen[cs]e(?: version)?(?: v?2(?: 0)?)?", "elastic 2 0"),
    ("commons-clause", " commons clause ", "commons clause(?: licen[cs]e condition)?", "commons clause"),
    ("zlib", " zlib", "zlib(?: libpng)? licen[cs]e", "zlib"),
    ("libpng", " libpng", "libpng licen[cs]e", "libpng"),
    ("unlicense", " unlicen", "unlicen[cs]e", "unlicense"),
    ("wtfpl", " wtfpl", "wtfpl(?: version 2)?", "wtfpl"),
    ("python-2", " python | psf ", "(?:python software foundation|psf) licen[cs]e(?: version)?(?: v?2(?: 0)?)?", "python 2 0"),
    ("php-3.01", " php ", "php licen[cs]e(?: version)?(?: v?3 0?1?)?", "php 3 01"),
    ("ruby", " ruby ", "ruby licen[cs]e", "ruby"),
    ("openssl", " openssl ", "openssl licen[cs]e", "openssl"),
    ("postgresql", " postgresql ", "postgresql licen[cs]e", "postgresql"),
    ("ncsa", " ncsa", "(?:university of illinois )?ncsa open source licen[cs]e", "ncsa"),
    ("w3c", " w3c ", "w3c software(?: notice and)? licen[cs]e", "w3c"),
    ("ofl-1.1", " open font ", "(?:sil )?open font licen[cs]e(?: version)?(?: v?1 1)?", "ofl 1 1"),
    ("odbl-1", " open database ", "open database licen[cs]e(?: version)?(?: v?1(?: 0)?)?", "odbl 1 0"),
    ("pddl-1", " public domain ", "public domain dedication and licen[cs]e", "pddl 1 0"),
    ("odc-by-1", " open data commons ", "open data commons attribution licen[cs]e", "odc by 1 0"),
    ("ogl-3", " open government ", "open government licen[cs]e(?: version)?(?: v?[123](?: 0)?)?", "ogl uk 3 0"),
    ("ms-pl", " microsoft ", "microsoft public licen[cs]e", "ms pl"),
    ("ms-rl", " microsoft ", "microsoft reciprocal licen[cs]e", "ms rl"),
    ("cecill-2", " cecill", "cecill(?: free software)?(?: licen[cs]e)?(?: version)?(?: v?2 [01])?", "cecill 2 1"),
    ("osl-3", " open software ", "open software licen[cs]e(?: version)?(?: v?3(?: 0)?)?", "osl 3 0"),
    ("afl-3", " academic free ", "academic free licen[cs]e(?: version)?(?: v?[23](?: [01])?)?", "afl 3 0"),
    ("upl-1", " universal permissive ", "universal permissive licen[cs]e", "upl 1 0"),
    ("mulan-2", " mulan ", "mulan permissive software licen[cs]e(?: version)?(?: v?2)?", "mulanpsl 2 0"),
    ("blueoak-1", " blue oak ", "blue oak model licen[cs]e", "blueoak 1 0 0"),
    ("cc0-1", " cc0 ", "cc0(?: 1 0)?(?: universal)?", "cc0 1 0"),
    ("cc-by-nc-nd", " cc ", "cc by nc nd(?: [1234] [05])?", "cc by nc nd 4 0"),
    ("cc-by-nc-sa", " cc ", "cc by nc sa(?: [1234] [05])?", "cc by nc sa 4 0"),
    ("cc-by-nc", " cc ", "cc by nc(?: [1234] [05])?", "cc by nc 4 0"),
    ("cc-by-nd", " cc ", "cc by nd(?: [1234] [05])?", "cc by nd 4 0"),
    ("cc-by-sa", " cc ", "cc by sa(?: [1234] [05])?", "cc by sa 4 0"),
    ("cc-by", " cc ", "cc by(?: [1234] [05])?", "cc by 4 0"),
    ("cc-by-nc-nd", " creative commons ", "creative commons attribution non ?commercial no ?deriv(?:ative)?s(?: [1234] [05])?", "cc by nc nd 3 0"),
    ("cc-by-nc-sa", " creative commons ", "creative commons attribution non ?commercial share ?alike(?: [1234] [05])?", "cc by nc sa 3 0"),
    ("cc-by-nc", " creative commons ", "creative commons attribution non ?commercial(?: [1234] [05])?", "cc by nc 3 0"),
    ("cc-by-nd", " creative commons ", "creative commons attribution no ?deriv(?:ative)?s(?: [1234] [05])?", "cc by nd 3 0"),
    ("cc-by-sa", " creative commons ", "creative commons attribution share ?alike(?: [1234] [05])?", "cc by sa 3 0"),
    ("cc-by", " creative commons ", "creative commons attribution(?: [1234] [05])?", "cc by 3 0"),
    ("cc", " creative commons ", "creative commons licen[cs]e", "cc by 2 0"),
)

#: Further licenses by their bare names: label and regex over words; every match has the word license in it.
NAMES = tuple(
    (x.split(" | ")[0], x.split(" | ")[1])
    for x in """
ecl-2 | educational community licen[cs]e(?: version)?(?: v?2(?: 0)?)?
nposl-3 | non ?profit open software licen[cs]e
qpl-1 | q public licen[cs]e(?: version)?(?: v?1(?: 0)?)?
rpl-1.5 | reciprocal public licen[cs]e(?: version)?(?: v?1 [15])?
rpsl-1 | realnetworks public source licen[cs]e
sissl-1.1 | sun industry standards source licen[cs]e
spl-1 | sun public licen[cs]e
sleepycat | sleepycat(?: software| public)? licen[cs]e
simpl-2 | simple public licen[cs]e
vsl-1 | vovida software licen[cs]e
watcom-1 | (?:sybase )?open watcom public licen[cs]e
xnet | x net licen[cs]e
zpl-2.1 | zope public licen[cs]e(?: version)?(?: v?[12] [01])?
ipl-1 | ibm public licen[cs]e
lpl-1.02 | lucent public licen[cs]e(?: version)?(?: v?1 02)?
lppl-1.3 | latex project public licen[cs]e(?: version)?(?: v?1 [0-3]c?)?
intel | intel open source licen[cs]e
motosoto | motosoto(?: open source)? licen[cs]e
multics | multics licen[cs]e
naumen | naumen public licen[cs]e
nokia | nokia open source licen[cs]e
oclc-2 | oclc research public licen[cs]e
ogtsl | open group test suite licen[cs]e
frameworx-1 | frameworx(?: open)? licen[cs]e
efl-2 | eiffel forum licen[cs]e(?: version)?(?: v?[12])?
entessa | entessa public licen[cs]e
fair | fair licen[cs]e
cua-opl-1 | cua office public licen[cs]e
cnri-python | cnri(?: open source)?(?: python)? licen[cs]e
catosl-1.1 | computer associates trusted open source licen[cs]e
aal | attribution assurance licen[cs]e
apsl-2 | apple public source licen[cs]e(?: version)?(?: v?[12](?: [012])?)?
apl-1 | adaptive public licen[cs]e
beerware | beer ?ware licen[cs]e
curl | curl licen[cs]e
ijg | independent jpeg group(?: s)? licen[cs]e
imagemagick | imagemagick licen[cs]e
libtiff | libtiff licen[cs]e
info-zip | info zip licen[cs]e
json | json licen[cs]e
ftl | freetype(?: project)? licen[cs]e
oldap-2.8 | openldap public licen[cs]e(?: version)?(?: v?2 [0-8])?
jasper-2 | jasper(?: software)? licen[cs]e
gnuplot | gnuplot licen[cs]e
tcl | tcl(?: tk)? licen[cs]e
vim | vim licen[cs]e
hpnd | pil software licen[cs]e
ntp | ntp licen[cs]e
unicode-3 | unicode licen[cs]e(?: agreement)?(?: v3)?
mit-0 | mit no attribution licen[cs]e
mit-cmu | cmu licen[cs]e
bsd-2-clause-patent | bsd(?: 2 clause)? (?:plus |and )?patent licen[cs]e
bsd-3-clause-clear | clear bsd licen[cs]e
sendmail | sendmail licen[cs]e
sgi-b-2 | sgi free software licen[cs]e(?: b)?(?: version)?(?: v?[12] [01])?
bitstream-vera | bitstream vera(?: font)? licen[cs]e
ufl-1 | ubuntu font licen[cs]e(?: version)?(?: v?1 0)?
gust-font | gust font(?: source)? licen[cs]e
arphic | arphic public licen[cs]e
ogl-1.0a | open game licen[cs]e(?: version)?(?: v?1 0a?)?
lal-1.3 | free art licen[cs]e
dsl | design science licen[cs]e
opl-1 | open publication licen[cs]e
osl-linux-doc | linux documentation project licen[cs]e
cdla-permissive-2 | community data licen[cs]e agreement permissive(?: version)?(?: v?[12] 0)?
cdla-sharing-1 | community data licen[cs]e agreement sharing
odc-dbcl | database contents licen[cs]e
nlod-2 | norwegian licen[cs]e for open government data
etalab-2 | (?:licen[cs]e ouverte )?open licen[cs]e (?:etalab|2 0)
dl-de-by-2 | data licen[cs]e germany attribution
cern-ohl-s-2 | cern open hardware licen[cs]e(?: version 2)? strongly reciprocal
cern-ohl-w-2 | cern open hardware licen[cs]e(?: version 2)? weakly reciprocal
cern-ohl-p-2 | cern open hardware licen[cs]e(?: version 2)? permissive
cern-ohl | cern open hardware licen[cs]e
solderpad | solderpad(?: hardware)? licen[cs]e
tapr-ohl-1 | tapr open hardware licen[cs]e
hippocratic-2.1 | hippocratic licen[cs]e(?: version)?(?: v?[123] [01])?
anti-996 | anti 996 licen[cs]e
parity-7 | parity public licen[cs]e
prosperity-3 | prosperity public licen[cs]e
polyform-noncommercial | polyform noncommercial licen[cs]e
polyform-small-business | polyform small business licen[cs]e
polyform-shield | polyform (?:shield|perimeter|strict|internal use) licen[cs]e
confluent | confluent community licen[cs]e
rsal-2 | redis source available licen[cs]e
timescale | timescale licen[cs]e
openrail | open ?rail(?: m)? licen[cs]e
llama | llama(?: [23])?(?: [123])? community licen[cs]e
cecill-b | cecill b(?: free software)? licen[cs]e
cecill-c | cecill c(?: free software)? licen[cs]e
mulan-publ-2 | mulan public licen[cs]e
npl-1.1 | netscape public licen[cs]e(?: version)?(?: v?1 [01])?
nokos-1 | nokos licen[cs]e
interbase | interbase public licen[cs]e
erlpl-1.1 | erlang public licen[cs]e
ypl-1.1 | yahoo public licen[cs]e
zimbra-1.3 | zimbra public licen[cs]e
sugarcrm | sugarcrm public licen[cs]e
plexus | plexus classworlds licen[cs]e
rscpl | ricoh source code public licen[cs]e
rsa-md | rsa message digest licen[cs]e
smppl | secure messaging protocol public licen[cs]e
smlnj | standard ml of new jersey licen[cs]e
tcp-wrappers | tcp wrappers licen[cs]e
tmate | tmate open source licen[cs]e
w3c-doc | w3c document licen[cs]e
xfree86-1.1 | xfree86 licen[cs]e(?: version)?(?: v?1 1)?
xinetd | xinetd licen[cs]e
zend-2 | zend(?: engine)? licen[cs]e(?: version)?(?: v?2 0)?
apache-style | apache style licen[cs]e
mit-style | mit style licen[cs]e
gpl-classpath | gpl with (?:the )?classpath exception(?: licen[cs]e)
shareware | shareware licen[cs]e
freeware | freeware licen[cs]e
proprietary | (?:proprietary|commercial) (?:software )?licen[cs]e
public-domain | public domain (?:licen[cs]e|mark licen[cs]e)
non-commercial | non ?commercial (?:use )?licen[cs]e
evaluation | evaluation licen[cs]e
academic | academic (?:use )?licen[cs]e
site | site licen[cs]e
""".strip().split("\n")
)

#: How a text names a license: form, priority, share of certainty.
FORMS = (
    ("spdx licen[cs]e identifier {id}(?: or later| only)?", 95, 1.0),
    ("(?<=spdx licen[cs]e identifier [a-z0-9 ]{{1,80}} (?:or|and) ){id}(?: or later| only)?", 95, 1.0),
    ("licen[cs]ed(?: to you)? under (?:the )?(?:terms of )?(?:the )?{name}", 90, 0.95),
    ("(?:released|distributed|published|provided|redistributed|available|covered|made available) under (?:the )?(?:terms (?:and conditions )?of )?(?:the )?{name}", 85, 0.95),
    ("(?:subject to|governed by|in accordance with|as permitted by|see) (?:the )?(?:terms (?:and conditions )?of )?(?:the )?{name}", 80, 0.9),
    ("{name}", 50, 0.7),
)

#: Notices and clauses: label, keywords, regex over words, certainty.
NOTICES = (
    ("mit", " hereby granted ", "permission is hereby granted free of charge to any person obtaining a copy", 1.0),
    ("mit", " without restriction ", "to deal in the software without restriction", 0.9),
    ("isc", " permission to use ", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", 1.0),
    ("bsd", " redistribution ", "redistribution and use in source and binary forms with or without modification are permitted", 1.0),
    ("bsd", " redistributions ", "redistributions of source code must retain the above copyright notice", 0.9),
    ("bsd-3-clause", " endorse ", "neither the name of .{1,80}? nor the names of its contributors may be used to endorse", 1.0),
    ("bsd-4-clause", " advertising ", "all advertising materials mentioning features or use of this software", 1.0),
    ("gpl", " free software ", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public licen[cs]e", 1.0),
    ("lgpl", " free software ", "this library is free software you can redistribute it and or modify it under the terms of the gnu (?:lesser|library) general public licen[cs]e", 1.0),
    ("gpl", " merchantability ", "without any warranty without even the implied warranty of merchantability", 0.8),
    ("apache-2", " compliance with the license", "you may not use this file except in compliance with the license", 1.0),
    ("mpl-2", " source code form ", "this source code form is subject to the terms of the mozilla public licen[cs]e", 1.0),
    ("zlib", " as is ", "this software is provided as is without any express or implied warranty", 0.8),
    ("boost-1", " machine executable ", "machine executable object code generated by a source language processor", 1.0),
    ("unlicense", " unencumbered ", "this is free and unencumbered software released into the public domain", 1.0),
    ("wtfpl", " what the ", "do what the fuck you want to public licen[cs]e", 1.0),
    ("public-domain", " public domain ", "(?:released|placed|dedicated|is) (?:in|into|to) the public domain", 0.9),
    ("public-domain", " public domain ", "public domain", 0.5),
    ("proprietary", " all rights reserved ", "all rights reserved", 0.5),
    ("proprietary", " proprietary ", "(?:proprietary and confidential|confidential and proprietary)", 0.9),
    ("proprietary", " written permission ", "may not be (?:copied|reproduced|distributed)(?: or (?:copied|reproduced|distributed|transmitted))* without (?:the )?(?:prior |express )*written permission", 0.9),
    ("non-commercial", " use only | purposes only ", "for (?:non ?commercial|personal|educational)(?: and (?:non ?commercial|educational|research))? (?:use|purposes) only", 0.8),
)


def rules() -> list[dict]:
    """All rules in order. A rule is a label, keywords, regex, priority and certainty."""
    made = [(label, f" {phrase} ", phrase, 99, 1.0) for phrase, label in BASE]
    for form, priority, sure in FORMS:
        for label, keyword, name, spdx in FAMILIES:
            made.append((label, " spdx " if "{id}" in form else keyword, form.format(name=f"(?:{name})", id=spdx), priority, sure))
    made += [(label, " licen", name, 50, 0.7) for label, name in NAMES]
    made += [(label, keyword, regex, 70, sure) for label, keyword, regex, sure in NOTICES]
    return [{"label": a, "keyword": b, "regex": f"(?<= ){c}(?= )", "priority": p, "sure": s, "place": i} for i, (a, b, c, p, s) in enumerate(made)]


RULE = "struct<label:string,keyword:string,regex:string,priority:int,sure:double,place:int>"


def flat(text: Column) -> Column:
    """The words of a text with one space before, between and after them; no words give two spaces or one."""
    return F.concat(F.lit(" "), F.trim(F.regexp_replace(ascii_lower(F.coalesce(text, F.lit(""))), f"[{NOT_ALNUM}]+", " ")), F.lit(" "))


def spaces(text: Column) -> Column:
    return F.length(text) - F.length(F.replace(text, F.lit(" ")))


def places(text: Column, regex: Column) -> Column:
    """(begin, end) in words, counted from 0, of the matches of a regex in a flat text."""
    zero = F.struct(F.lit(-1).alias("at"), F.array().cast("array<struct<begin:int,end:int>>").alias("out"))

    def step(state: Column, x: Column) -> Column:
        begin = state["at"] + spaces(x["0"])
        more = F.when(x["1"].isNotNull(), F.array(F.struct(begin.alias("begin"), (begin + spaces(x["1"]) + 1).alias("end")))).otherwise(F.array().cast("array<struct<begin:int,end:int>>"))
        return F.struct((begin + F.coalesce(spaces(x["1"]), F.lit(0))).alias("at"), F.concat(state["out"], more).alias("out"))

    pair = F.arrays_zip(F.split(text, regex, -1).alias("0"), F.regexp_extract_all(text, regex, F.lit(0)).alias("1"))
    return F.aggregate(pair, zero, step, lambda s: s["out"])


def detections(text: Column) -> Column:
    """All matches of a flat text, contained ones too: (begin, back, rank, label, sure, base), sorted so that what may
    contain a match stands before it."""
    groups: dict[str, list[dict]] = {}
    for r in rules():
        groups.setdefault(r["keyword"], []).append(r)
    table = F.from_json(F.lit(json.dumps([{"keywords": k.split("|"), "rules": v} for k, v in groups.items()])), f"array<struct<keywords:array<string>,rules:array<{RULE}>>>")
    tried = F.flatten(F.transform(F.filter(table, lambda g: F.exists(g["keywords"], lambda k: F.contains(text, k))), lambda g: g["rules"]))

    def found(r: Column) -> Column:
        return F.transform(places(text, r["regex"]), lambda p: F.struct(p["begin"].alias("begin"), (-p["end"]).alias("back"), (-r["priority"] * 1000 + r["place"]).alias("rank"), r["label"].alias("label"), r["sure"].alias("sure"), (r["priority"] == 99).alias("base")))

    return F.array_sort(F.flatten(F.transform(F.filter(tried, lambda r: F.regexp_like(text, r["regex"])), found)))


def kept(found: Column) -> Column:
    """Distinct labels of the matches that stay, and the highest certainty among them."""
    nothing = F.lit(None).cast("struct<rank:int,label:string,sure:double>")
    zero = F.struct(F.lit(-1).alias("upto"), F.array().cast("array<string>").alias("labels"), F.lit(0.0).alias("sure"), nothing.alias("last"))

    def step(s: Column, x: Column) -> Column:
        """labels and sure are of what stays before the last that stays."""
        end, own = -x["back"], F.struct(x["rank"].alias("rank"), x["label"].alias("label"), x["sure"].alias("sure"))
        inside = end <= s["upto"]
        overlaps = s["last"].isNotNull() & (x["begin"] < s["upto"])
        instead = F.struct(end.alias("upto"), s["labels"].alias("labels"), s["sure"].alias("sure"), own.alias("last"))
        more = F.struct(end.alias("upto"), with_last(s).alias("labels"), F.greatest(s["sure"], F.coalesce(s["last"]["sure"], F.lit(0.0))).alias("sure"), own.alias("last"))
        return F.when(inside | (overlaps & (s["last"]["rank"] <= x["rank"])), s).when(overlaps, instead).otherwise(more)

    return F.aggregate(found, zero, step, lambda s: F.struct(with_last(s).alias("labels"), F.greatest(s["sure"], F.coalesce(s["last"]["sure"], F.lit(0.0))).alias("sure")))


def with_last(s: Column) -> Column:
    return F.when(s["last"].isNull(), s["labels"]).otherwise(F.array_union(s["labels"], F.array(s["last"]["label"])))


def scanned(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, matches, labels, score of every row of docs(doc_id, text), without a shuffle.

    matches are (begin, end, label, base) in words, contained ones included; labels and score count those that stay. A null or empty text has no words and no matches; repeated rows each give a row; an empty table gives none;
    other columns are not read.
    """
    keywords = sorted({k for r in rules() for k in r["keyword"].split("|")})
    text = F.col("flat")
    gate = F.lit(False)
    for k in keywords:
        gate = gate | F.contains(text, F.lit(k))
    none = F.array().cast("array<struct<begin:int,back:int,rank:int,label:string,sure:double,base:boolean>>")
    read = docs.select("doc_id", flat(F.col("text")).alias("flat"))
    read = read.select("doc_id", F.when(text == "  ", F.lit(0)).otherwise(spaces(text) - 1).cast("long").alias("n_words"), F.when(gate, text).alias("flat"))
    full = read.select("doc_id", "n_words", F.when(text.isNotNull(), detections(text)).otherwise(none).alias("found"))
    out = full.select("doc_id", "n_words", "found", F.when(F.size("found") > 0, kept(F.col("found"))).alias("best"))
    spans = F.transform("found", lambda x: F.struct(x["begin"].cast("long").alias("begin"), (-x["back"]).cast("long").alias("end"), x["label"].alias("label"), x["base"].alias("base")))
    return out.select("doc_id", "n_words", spans.alias("matches"), F.coalesce("best.labels", F.array().cast("array<string>")).alias("labels"), F.coalesce("best.sure", F.lit(0.0)).alias("score"))


def digest(docs: DataFrame) -> DataFrame:
    """The contract's columns: base places and labels, and all labels."""
    base = F.filter("matches", lambda x: x["base"])
    rows = scanned(docs).select("doc_id", "n_words", "labels", "score", base.alias("base"))
    starts = F.transform("base", lambda x: x["begin"])
    own = F.array_distinct(F.transform("base", lambda x: x["label"]))
    return rows.select(
        "doc_id", "n_words", F.size("base").cast("long").alias("n_base"), F.array_min(starts).alias("first_word"), F.array_max(starts).alias("last_word"),
        F.concat_ws(",", F.array_sort(own)).alias("base_labels"), F.concat_ws(",", F.array_sort(F.array_union("labels", own))).alias("labels"), F.when(F.size("base") > 0, F.lit(1.0)).otherwise(F.col("score")).alias("score"),
    )


