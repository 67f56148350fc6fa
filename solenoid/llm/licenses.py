"""License scans [native]: ordered signature rules behind a keyword gate, overlaps settled by priority and containment.

A text's words are its runs of letters, digits and non-ASCII characters after A-Z is lower-cased; joined by single
blanks they make the line on which rules match, so that a match always begins and ends with a word. Rules are literal
rows (priority, label, keyword, pattern), some made from names and versions, some written one by one: a first cheap test of the raw text for the rules' own gate words gates the
work, then only rules whose keyword is among the text's words are tried. Both tests are lossless: every match of a rule
holds its keyword and one of its gate words as whole words. A detection is suppressed where one of higher
priority covers all its words, or one of equal priority covers it and more. Base phrases are rules too and are never
suppressed. All this is one projection: no shuffle, no join, no user function.

Null or empty text: no words, no labels, score 0. Repeated rows, and rows that tie in id, are scanned each; very long texts
are scanned whole, once for each rule tried. Of rules that tie in priority on the same words both labels stay. Extra columns
are not read. An empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.llm.common import LOWER, UPPER, documents, let, whole_text

LICENSE, LICENSED = ("license", "licence"), ("licensed", "licenced")
#: What stands between words, for regular expressions on raw text.
_GAP = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"


@dataclass(frozen=True)
class Signature:
    priority: int
    label: str
    keyword: str
    pattern: str
    base: bool = False
    #: Words of which every match holds one; none given: the keyword.
    gate: tuple[str, ...] = ()


#: Phrases that every user of the table counts, and their labels.
BASE = (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl"))

#: Label, keyword, name as words, versions. Every spelling of a name holds the keyword as a whole word; a
#: license whose spellings share no word has a row for each.
FAMILIES = (
    ("apache", "apache", r"apache(?: software)?", ("1.0", "1.1", "2.0")),
    ("mit", "mit", r"mit(?: x11)?", ()),
    ("mit", "expat", r"expat(?: x11)?", ()),
    ("mit-0", "mit", r"mit (?:0|no attribution)", ()),
    ("x11", "x11", r"x11", ()),
    ("isc", "isc", r"isc", ()),
    ("bsd", "bsd", r"(?:modified |new |simplified |revised )?bsd", ()),
    ("bsd-2-clause", "bsd", r"bsd 2 clause|2 clause bsd|simplified bsd", ()),
    ("bsd-2-clause", "freebsd", r"freebsd", ()),
    ("bsd-3-clause", "bsd", r"bsd 3 clause|3 clause bsd|modified bsd|new bsd", ()),
    ("bsd-4-clause", "bsd", r"bsd 4 clause|4 clause bsd|original bsd", ()),
    ("0bsd", "0bsd", r"0bsd", ()),
    ("0bsd", "zero", r"zero clause bsd", ()),
    ("gpl", "public", r"(?:gnu )?general public", ("1.0", "2.0", "3.0")),
    ("gpl", "gpl", r"(?:gnu )?gpl", ("1.0", "2.0", "3.0")),
    ("lgpl", "lesser", r"(?:gnu )?lesser general public", ("2.1", "3.0")),
    ("lgpl", "library", r"(?:gnu )?library general public", ("2.0",)),
    ("lgpl", "lgpl", r"(?:gnu )?lgpl", ("2.0", "2.1", "3.0")),
    ("agpl", "affero", r"(?:gnu )?affero general public", ("1.0", "3.0")),
    ("agpl", "agpl", r"(?:gnu )?agpl", ("1.0", "3.0")),
    ("gfdl", "documentation", r"(?:gnu )?free documentation", ("1.1", "1.2", "1.3")),
    ("mpl", "mozilla", r"mozilla public", ("1.0", "1.1", "2.0")),
    ("mpl", "mpl", r"mpl", ("1.0", "1.1", "2.0")),
    ("epl", "eclipse", r"eclipse public", ("1.0", "2.0")),
    ("edl", "eclipse", r"eclipse distribution", ("1.0",)),
    ("cddl", "cddl", r"cddl", ("1.0", "1.1")),
    ("cddl", "development", r"common development and distribution", ("1.0", "1.1")),
    ("cpl", "common", r"common public", ("1.0",)),
    ("eupl", "european", r"european union public", ("1.0", "1.1", "1.2")),
    ("cecill", "cecill", r"cecill", ("1.0", "1.1", "2.0", "2.1")),
    ("artistic", "artistic", r"artistic", ("1.0", "2.0")),
    ("bsl", "boost", r"boost software", ("1.0",)),
    ("busl", "business", r"business source", ("1.1",)),
    ("zlib", "zlib", r"zlib(?: libpng)?", ()),
    ("unlicense", "unlicense", r"the unlicense", ()),
    ("wtfpl", "wtfpl", r"wtfpl", ("1.0", "2.0")),
    ("python", "python", r"python(?: software foundation)?", ("2.0",)),
    ("postgresql", "postgresql", r"postgresql", ()),
    ("php", "php", r"php", ("3.0", "3.01")),
    ("ruby", "ruby", r"ruby", ()),
    ("openssl", "openssl", r"openssl", ()),
    ("ofl", "ofl", r"(?:sil )?ofl", ("1.0", "1.1")),
    ("ofl", "font", r"(?:sil )?open font", ("1.0", "1.1")),
    ("ms-pl", "microsoft", r"microsoft public", ()),
    ("ms-rl", "microsoft", r"microsoft reciprocal", ()),
    ("osl", "open", r"open software", ("1.0", "2.0", "2.1", "3.0")),
    ("afl", "academic", r"academic free", ("1.1", "1.2", "2.0", "2.1", "3.0")),
    ("ecl", "educational", r"educational community", ("1.0", "2.0")),
    ("upl", "universal", r"universal permissive", ("1.0",)),
    ("vim", "vim", r"vim", ()),
    ("ncsa", "ncsa", r"(?:university of illinois )?ncsa", ()),
    ("odbl", "odbl", r"odbl", ("1.0",)),
    ("odbl", "database", r"open database", ("1.0",)),
    ("odc-by", "odc", r"odc by", ("1.0",)),
    ("odc-by", "commons", r"open data commons attribution", ("1.0",)),
    ("pddl", "pddl", r"pddl", ("1.0",)),
    ("pddl", "dedication", r"public domain dedication and", ("1.0",)),
    ("sspl", "sspl", r"sspl", ("1.0",)),
    ("sspl", "server", r"server side public", ("1.0",)),
    ("elastic", "elastic", r"elastic", ("2.0",)),
    ("openrail", "openrail", r"(?:creativeml |bigcode )?openrail(?: m)?", ()),
    ("openrail", "rail", r"(?:creativeml |bigcode )?open rail(?: m)?", ()),
    ("llama", "llama", r"llama(?: [234])?(?: community)?", ()),
)
_CC_PARTS = {"by": r"(?:by|attribution)", "nc": r"(?:nc|non ?commercial)", "sa": r"(?:sa|share ?alike)", "nd": r"(?:nd|no ?deriv(?:ative)?s?(?: works)?)"}
_CC_KINDS = ("by", "by-sa", "by-nd", "by-nc", "by-nc-sa", "by-nc-nd")
_CC_VERSIONS = ("1.0", "2.0", "2.5", "3.0", "4.0")
#: Sentences of license texts and notices. Priority, label, keyword, pattern.
NOTICES = (
    (90, "mit", "hereby", r"permission is hereby granted free of charge to any person obtaining a copy"),
    (90, "isc", "fee", r"permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee"),
    (90, "bsd", "redistribution", r"redistribution and use in source and binary forms"),
    (85, "bsd-3-clause", "endorse", r"may be used to endorse or promote products derived from this software"),
    (90, "unlicense", "unencumbered", r"free and unencumbered software released into the public domain"),
    (70, "public-domain", "domain", r"(?:released|placed|dedicated|is) (?:in|into|to) the public domain"),
    (40, "public-domain", "domain", r"public domain"),
    (75, "cc0", "cc0", r"(?:creative commons )?cc0(?: 1 0)?(?: universal)?(?: license)?"),
    (75, "cc0", "zero", r"creative commons zero(?: 1 0)?(?: license)?"),
    (30, "creative-commons", "commons", r"creative commons(?: license)?"),
    (60, "proprietary", "proprietary", r"proprietary(?: and confidential)?(?: license)?"),
    (55, "commercial", "commercial", r"commercial license"),
    (20, "all-rights-reserved", "reserved", r"all rights reserved"),
    (10, "copyright", "copyright", r"copyright(?: c)? (?:19|20)[0-9]{2}(?: (?:19|20)[0-9]{2})?"),
    (5, "unknown-license", "licensed", r"licensed under"),
)
#: Phrases of notices, headers, short forms and addresses, written one by one. Priority, label, keyword,
#: pattern and, where the keyword is a common word, the gate's words.
PHRASES = (
    # permissive texts
    (88, "mit", "sublicense", r"to use copy modify merge publish distribute sublicense and(?: or)? sell copies of the software"),
    (84, "mit", "portions", r"this permission notice shall be included in all copies or substantial portions of the software"),
    (92, "0bsd", "fee", r"permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee is hereby granted the software is provided"),
    (84, "isc", "disclaims", r"the software is provided as is and the author disclaims all warranties with regard to this software"),
    (84, "bsd", "redistributions", r"redistributions of source code must retain the(?: above)? copyright notice"),
    (84, "bsd", "redistributions", r"redistributions in binary form must reproduce the(?: above)? copyright notice"),
    (86, "bsd-3-clause", "contributors", r"nor the names of(?: its| the)? contributors may be used to endorse or promote products"),
    (86, "bsd-4-clause", "advertising", r"all advertising materials mentioning features or use of this software must display"),
    (86, "bsd-2-clause-patent", "bsd", r"bsd 2 clause plus patent(?: licen[sc]e)?"),
    (86, "bsd-3-clause-clear", "bsd", r"(?:clear bsd|bsd 3 clause clear)(?: licen[sc]e)?"),
    (84, "hpnd", "historical", r"historical permission notice and disclaimer"),
    (84, "hpnd", "hpnd", r"hpnd(?: licen[sc]e)?"),
    (82, "hpnd", "documentation", r"permission to use copy modify and distribute this software and its documentation for any purpose"),
    (92, "bsl-1.0", "organization", r"permission is hereby granted free of charge to any person or organization obtaining a copy"),
    (84, "zlib", "misrepresented", r"the origin of this software must not be misrepresented"),
    (84, "zlib", "misrepresented", r"altered source versions must be plainly marked as such and must not be misrepresented"),
    (82, "zlib", "altered", r"may not be removed or altered from any source distribution"),
    (82, "zlib", "alter", r"to use this software for any purpose including commercial applications and to alter it"),
    (88, "unlicense", "compile", r"anyone is free to copy modify publish use compile sell or distribute this software"),
    (70, "unlicense", "unlicense", r"unlicense org"),
    (80, "wtfpl", "want", r"do what the fuck you want to public licen[sc]e", LICENSE),
    (80, "beerware", "beerware", r"beerware(?: licen[sc]e)?"),
    (80, "beerware", "beer", r"beer ware licen[sc]e|buy me a beer in return"),
    (80, "json", "evil", r"the software shall be used for good not evil"),
    (80, "json", "json", r"the json licen[sc]e", LICENSE),
    (80, "blueoak", "oak", r"blue oak model licen[sc]e"),
    (80, "fair", "fair", r"the fair licen[sc]e", LICENSE),
    (80, "w3c", "w3c", r"w3c software(?: notice)?(?: and document)?(?: notice)?(?: and)? licen[sc]e"),
    (80, "ijg", "jpeg", r"independent jpeg group(?: licen[sc]e)?"),
    (80, "libpng", "libpng", r"libpng licen[sc]e|png reference library licen[sc]e and libpng"),
    (80, "libtiff", "libtiff", r"libtiff licen[sc]e"),
    (80, "curl", "curl", r"curl licen[sc]e"),
    (80, "tcl", "tcl", r"tcl(?: tk)? licen[sc]e"),
    (80, "imagemagick", "imagemagick", r"imagemagick licen[sc]e"),
    (80, "unicode", "unicode", r"unicode(?: inc)? licen[sc]e(?: agreement)?|unicode terms of use"),
    (80, "icu", "icu", r"icu licen[sc]e"),
    (80, "info-zip", "zip", r"info zip licen[sc]e"),
    (80, "zpl", "zope", r"zope public licen[sc]e"),
    (80, "mulan-psl", "mulan", r"mulan (?:psl|permissive software licen[sc]e)(?: v2)?"),
    (80, "afl", "afl", r"licen[sc]ed under the afl", LICENSED),
    # apache texts
    (88, "apache-2.0", "compliance", r"you may not use this file except in compliance with the licen[sc]e"),
    (86, "apache-2.0", "writing", r"unless required by applicable law or agreed to in writing software distributed under the licen[sc]e", LICENSE),
    (88, "apache-2.0", "apache", r"(?:www )?apache org licen[sc]es licen[sc]e 2 0"),
    (86, "apache-1.1", "apache", r"this product includes software developed by the apache (?:software foundation|group)"),
    (78, "apache-contributors", "asf", r"licen[sc]ed to the(?: apache software foundation)? asf under one or more contributor licen[sc]e agreements"),
    # copyleft texts
    (88, "gpl", "redistribute", r"this program is free software you can redistribute it and(?: or)? modify it under the terms of the gnu general public licen[sc]e"),
    (89, "lgpl", "redistribute", r"this library is free software you can redistribute it and(?: or)? modify it under the terms of the gnu (?:lesser|library) general public licen[sc]e"),
    (89, "agpl", "affero", r"gnu affero general public licen[sc]e as published by the free software foundation"),
    (86, "gpl", "received", r"you should have received a copy of the gnu general public licen[sc]e along with", LICENSE),
    (87, "lgpl", "received", r"you should have received a copy of the gnu (?:lesser|library) general public licen[sc]e along with", LICENSE),
    (87, "agpl", "received", r"you should have received a copy of the gnu affero general public licen[sc]e along with", LICENSE),
    (78, "gpl-2.0-or-later", "version", r"either version 2 of the licen[sc]e or(?: at your option)? any later version", LICENSE),
    (78, "gpl-3.0-or-later", "version", r"either version 3 of the licen[sc]e or(?: at your option)? any later version", LICENSE),
    (78, "lgpl-2.1-or-later", "version", r"either version 2 1 of the licen[sc]e or(?: at your option)? any later version", LICENSE),
    (50, "gnu-text", "verbatim", r"permitted to copy and distribute verbatim copies of this licen[sc]e document"),
    (50, "gnu-address", "gnu", r"(?:www )?gnu org (?:licen[sc]es|copyleft)"),
    (85, "gfdl", "invariant", r"with no invariant sections no front cover texts and no back cover texts"),
    (76, "gpl-exception", "exception", r"(?:classpath|linking|gcc runtime library|font|bison|autoconf|libtool) exception"),
    (45, "copyleft", "copyleft", r"copyleft(?: licen[sc]e)?"),
    (86, "mpl-2.0", "mpl", r"if a copy of the mpl was not distributed with this file"),
    (86, "mpl-2.0", "mozilla", r"this source code form is subject to the terms of the mozilla public licen[sc]e v 2 0"),
    (86, "mpl-1.1", "mozilla", r"the contents of this file are subject to the mozilla public licen[sc]e version 1 1"),
    (70, "mpl", "mozilla", r"(?:www )?mozilla org mpl"),
    (86, "epl", "eclipse", r"made available under the terms of the eclipse public licen[sc]e"),
    (70, "epl", "eclipse", r"(?:www )?eclipse org legal epl v[12]0"),
    (80, "ibm-pl", "ibm", r"ibm public licen[sc]e"),
    (80, "apsl", "apple", r"apple public source licen[sc]e"),
    (80, "apsl", "apsl", r"apsl(?: [12] [0-2])?"),
    (80, "npl", "netscape", r"netscape public licen[sc]e"),
    (80, "spl", "sun", r"sun public licen[sc]e", LICENSE),
    (80, "sissl", "sun", r"sun industry standards source licen[sc]e", LICENSE),
    (80, "qpl", "q", r"q public licen[sc]e", LICENSE),
    (80, "lpl", "lucent", r"lucent public licen[sc]e"),
    (80, "rpl", "reciprocal", r"reciprocal public licen[sc]e"),
    (80, "watcom", "watcom", r"(?:sybase )?open watcom public licen[sc]e"),
    (80, "sleepycat", "sleepycat", r"(?:the )?sleepycat licen[sc]e"),
    (80, "lppl", "latex", r"latex project public licen[sc]e"),
    (80, "lppl", "lppl", r"lppl(?: 1 [0-3][ac]?)?"),
    (80, "nasa", "nasa", r"nasa open source agreement"),
    (80, "ncgl", "government", r"non commercial government licen[sc]e"),
    (80, "free-art", "art", r"free art licen[sc]e|licen[sc]e art libre", LICENSE),
    (80, "cern-ohl", "cern", r"cern open hardware licen[sc]e"),
    (80, "cern-ohl", "ohl", r"cern ohl(?: [psw])?"),
    (80, "tapr-ohl", "tapr", r"tapr open hardware licen[sc]e"),
    (80, "solderpad", "solderpad", r"solderpad hardware licen[sc]e"),
    (80, "parity", "parity", r"parity public licen[sc]e"),
    (80, "hippocratic", "hippocratic", r"hippocratic licen[sc]e"),
    (80, "anti-996", "996", r"anti 996 licen[sc]e"),
    # fonts, data, governments
    (75, "ofl", "font", r"with reserved font name"),
    (80, "ubuntu-font", "ubuntu", r"ubuntu font licen[sc]e"),
    (80, "bitstream-vera", "vera", r"bitstream vera(?: fonts?)?(?: copyright| licen[sc]e)?"),
    (80, "arphic", "arphic", r"arphic public licen[sc]e"),
    (80, "ipa-font", "ipa", r"ipa font licen[sc]e"),
    (80, "ogl", "government", r"(?:uk )?open government licen[sc]e(?: v| version)?(?: v?[123](?: 0)?)?"),
    (80, "open-parliament", "parliament", r"open parliament licen[sc]e"),
    (60, "crown-copyright", "crown", r"crown copyright"),
    (72, "us-government-work", "government", r"(?:is )?(?:a )?works? of the (?:united states|u s|us) government"),
    (80, "etalab", "ouverte", r"licence ouverte(?: open licence)?"),
    (80, "etalab", "etalab", r"etalab(?: 2 0)?"),
    (80, "dl-de", "datenlizenz", r"datenlizenz deutschland(?: namensnennung| zero)?(?: version)?(?: 2 0)?"),
    (80, "cdla-permissive", "permissive", r"community data licen[sc]e agreement permissive", LICENSE),
    (80, "cdla-sharing", "sharing", r"community data licen[sc]e agreement sharing", LICENSE),
    (76, "odc", "opendatacommons", r"opendatacommons org licen[sc]es"),
    # creative commons by address and by words
    (79, "cc-by", "creativecommons", r"creativecommons org licen[sc]es by(?: [1-4] [05])?"),
    (80, "cc-by-sa", "creativecommons", r"creativecommons org licen[sc]es by sa(?: [1-4] [05])?"),
    (80, "cc-by-nd", "creativecommons", r"creativecommons org licen[sc]es by nd(?: [1-4] [05])?"),
    (80, "cc-by-nc", "creativecommons", r"creativecommons org licen[sc]es by nc(?: [1-4] [05])?"),
    (82, "cc-by-nc-sa", "creativecommons", r"creativecommons org licen[sc]es by nc sa(?: [1-4] [05])?"),
    (82, "cc-by-nc-nd", "creativecommons", r"creativecommons org licen[sc]es by nc nd(?: [1-4] [05])?"),
    (80, "cc0", "creativecommons", r"creativecommons org publicdomain zero(?: 1 0)?"),
    (80, "public-domain", "creativecommons", r"creativecommons org publicdomain mark(?: 1 0)?"),
    (82, "cc0", "cc0", r"the person who associated cc0 with this work has (?:dedicated|waived)"),
    (50, "cc0", "waived", r"waived all copyright and related or neighbou?ring rights"),
    (50, "cc0", "reserved", r"no rights reserved"),
    (40, "creative-commons", "reserved", r"some rights reserved"),
    (50, "public-domain", "wrongs", r"all wrongs reserved"),
    # source available, models
    (80, "commons-clause", "clause", r"commons clause(?: licen[sc]e)?(?: condition)?"),
    (80, "polyform", "polyform", r"polyform (?:noncommercial|strict|shield|perimeter|small business|free trial|internal use) licen[sc]e"),
    (80, "prosperity", "prosperity", r"prosperity public licen[sc]e"),
    (80, "fsl", "functional", r"functional source licen[sc]e"),
    (80, "fair-source", "fair", r"fair source licen[sc]e", LICENSE),
    (80, "confluent", "confluent", r"confluent community licen[sc]e"),
    (80, "rsal", "redis", r"redis source available licen[sc]e"),
    (80, "timescale", "timescale", r"timescale licen[sc]e"),
    (80, "gemma", "gemma", r"gemma terms of use|gemma licen[sc]e"),
    (80, "qwen", "qwen", r"(?:tongyi )?qwen(?: research)? licen[sc]e(?: agreement)?"),
    (80, "falcon", "falcon", r"falcon(?: 180b)? llm licen[sc]e|falcon llm licen[sc]e"),
    (80, "openrail", "rail", r"bigscience(?: bloom)? rail(?: 1 0)?(?: licen[sc]e)?"),
    (80, "nvidia-open-model", "nvidia", r"nvidia open model licen[sc]e"),
    (80, "msr", "microsoft", r"microsoft research licen[sc]e"),
    # rights kept
    (62, "proprietary", "proprietary", r"(?:the )?confidential and proprietary(?: information| property)?(?: of)?"),
    (58, "proprietary", "unauthorized", r"unauthorized (?:copying|reproduction|duplication|distribution|use)(?: of this (?:file|software|document|publication))?"),
    (58, "proprietary", "internal", r"for internal use only|internal use only"),
    (56, "proprietary", "secrets", r"(?:contains )?trade secrets of"),
    (56, "all-rights-reserved", "reproduced", r"no part of this (?:publication|book|document|work|website) may be reproduced"),
    (54, "all-rights-reserved", "retrieval", r"stored in a retrieval system"),
    (54, "all-rights-reserved", "permission", r"without(?: the)?(?: prior)?(?: express)? written permission of"),
    (30, "by-permission", "permission", r"(?:used|reprinted|reproduced) (?:with|by)(?: kind)? permission"),
    (58, "non-commercial", "commercial", r"(?:for )?(?:personal and )?non commercial (?:use|purposes) only"),
    (58, "non-commercial", "noncommercial", r"(?:for )?noncommercial (?:use|purposes) only"),
    (58, "non-commercial", "commercial", r"(?:not for|no) commercial use|commercial use(?: is)? (?:prohibited|not permitted|forbidden)"),
    (50, "research-only", "research", r"for (?:non commercial )?research (?:use|purposes) only"),
    (50, "academic-only", "academic", r"for academic (?:use|purposes) only"),
    (50, "academic-only", "educational", r"for educational (?:use|purposes) only"),
    (50, "evaluation-only", "evaluation", r"for evaluation(?: use| purposes) only"),
    (50, "eula", "user", r"end user licen[sc]e agreement", LICENSE),
    (50, "eula", "eula", r"eula"),
    (40, "shareware", "shareware", r"shareware"),
    (40, "freeware", "freeware", r"freeware"),
    # pointers and kinds
    (35, "open-source", "open", r"open source licen[sc]e", LICENSE),
    (35, "open-source", "osi", r"osi approved(?: licen[sc]e)?"),
    (30, "dual-licensed", "dual", r"dual licen[sc]ed(?: under)?", LICENSED),
    (30, "multi-licensed", "multi", r"multi licen[sc]ed(?: under)?", LICENSED),
    (15, "license-reference", "see", r"see(?: the)? licen[sc]e(?: file| txt| md)? for", LICENSE),
    (15, "license-reference", "copying", r"see(?: the)?(?: file)? copying(?: lesser)? for"),
    (15, "license-reference", "found", r"licen[sc]e that can be found in the licen[sc]e file", LICENSE),
    (12, "warranty-disclaimer", "merchantability", r"(?:implied )?(?:warranty|warranties) of merchantability"),
    (12, "warranty-disclaimer", "warranty", r"without warranty of any kind(?: express or implied)?"),
    (12, "warranty-disclaimer", "liable", r"in no event shall the (?:authors?|copyright holders?|contributors|regents)(?: or(?: copyright holders| contributors))? be liable"),
    (10, "copyright", "©", r"©(?: copyright)? (?:19|20)[0-9]{2}"),
    (6, "unknown-license", "licensed", r"this (?:work|software|document|project|package|code|library|file|program|content|article|book|dataset) is licensed under"),
)


def _version(v: str) -> str:
    major, minor = v.split(".")
    return rf"v?{major}" + (r"(?: 0)?" if minor == "0" else rf" {minor}")


def signatures() -> tuple[Signature, ...]:
    """All rules, highest priority first; built from the families by rule."""
    out = [Signature(100, label, phrase.split()[0] if label != "gpl" else "general", phrase, True, LICENSE) for phrase, label in BASE]
    for label, keyword, name, versions in FAMILIES:
        full = rf"(?:{name})(?: licen[sc]e)?"
        out += [Signature(80, f"{label}-{v}", keyword, rf"{full}(?: version| v)? {_version(v)}(?: or(?: any)? later(?: version)?)?") for v in versions]
        out += [Signature(60, label, keyword, rf"(?:{name}) licen[sc]e", gate=LICENSE), Signature(65, label, keyword, rf"licen[sc]ed under(?: the)?(?: terms of)?(?: the)? {full}", gate=LICENSED)]
        out.append(Signature(95, label, "spdx", rf"spdx license identifier (?:{name}|{label.replace('-', ' ')})"))
    for kind in _CC_KINDS:
        name = rf"(?:creative commons|cc) {' '.join(_CC_PARTS[p] for p in kind.split('-'))}(?: license)?"
        for key, first in (("cc", r"cc"), ("commons", r"creative commons")):
            one = r"(?:licen[sc]ed under(?: an?| the)? )?" + name.replace("(?:creative commons|cc)", first)
            size = 10 * len(kind.split("-"))
            out += [Signature(50 + size // 5 + 20, f"cc-{kind}-{v}", key, rf"{one}(?: version)? {_version(v)}(?: international| unported)?") for v in _CC_VERSIONS]
            out.append(Signature(50 + size // 5, f"cc-{kind}", key, one))
    out += [Signature(*n) for n in NOTICES]
    out += [Signature(*n[:4], gate=n[4] if len(n) > 4 else ()) for n in PHRASES]
    return tuple(sorted(out, key=lambda s: (-s.priority, s.label, s.keyword, s.pattern)))


def gate(rules: tuple[Signature, ...]) -> str:
    """A regular expression that finds a gate word of any of the rules in raw text; a text without one matches no rule.

    Words are told apart by their first letter, so that most words of a text fail at once.
    """
    words = sorted({w for r in rules for w in r.gate or (r.keyword,)})
    by_first = "|".join(f"{first}(?:{'|'.join(w[1:] for w in words if w[0] == first)})" for first in dict.fromkeys(w[0] for w in words))
    return f"(?i)(?:{_GAP}|^)(?:{by_first})(?:{_GAP}|$)"


def _spaces(x: Column) -> Column:
    return F.length(x) - F.length(F.replace(x, F.lit(" "), F.lit("")))


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.translate(text, UPPER, LOWER), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"), lambda w: w != "")


def _rule_table(rules: tuple[Signature, ...]) -> Column:
    return F.array(*[F.struct(F.lit(r.priority).alias("priority"), F.lit(r.label).alias("label"), F.lit(r.keyword).alias("keyword"), F.lit(f" (?:{r.pattern})(?= )").alias("pattern"), F.lit(r.base).alias("base")) for r in rules])


def _hits(line: Column, rule: Column) -> Column:
    """A rule's detections on a line: a mark set before each match ends up on the word before it, so its place among the
    words is its first word's number; the match's blanks count its words."""
    marked = F.split(F.regexp_replace(line, rule.pattern, F.lit("\x01$0")), F.lit(" "), -1)
    starts = F.filter(F.transform(marked, lambda w, i: F.when(F.endswith(w, F.lit("\x01")), i)), lambda i: i.isNotNull())
    found = F.regexp_extract_all(line, rule.pattern, F.lit(0))
    return F.zip_with(starts, found, lambda i, m: F.struct(i.alias("start"), (i + _spaces(m)).alias("stop"), rule.label.alias("label"), rule.priority.alias("priority"), rule.base.alias("base")))


def _unsuppressed(hits: Column) -> Column:
    def covers(o: Column, h: Column) -> Column:
        wider = (o.stop - o.start) > (h.stop - h.start)
        return (o.start <= h.start) & (o.stop >= h.stop) & ((o.priority > h.priority) | ((o.priority == h.priority) & wider))

    return F.filter(hits, lambda h: h.base | ~F.exists(hits, lambda o: ~o.base & covers(o, h)))


def scan(docs: DataFrame, rules: tuple[Signature, ...] | None = None, text_col: str = "text") -> DataFrame:
    """doc_id, n_words and ``hits``: the detections left after suppression, each with start and stop (in words)."""
    rules = rules or signatures()
    text = whole_text(text_col)
    keywords = F.array(*[F.lit(k) for k in sorted({r.keyword for r in rules})])
    none = F.array().cast("array<struct<start:int,stop:int,label:string,priority:int,base:boolean>>")

    def detect(words: Column) -> Column:
        line = F.concat(F.lit(" "), F.array_join(words, " "), F.lit(" "))
        here = F.array_intersect(keywords, words)
        return let(F.struct(line.alias("line"), here.alias("here")), lambda x: let(F.flatten(F.transform(F.filter(_rule_table(rules), lambda r: F.array_contains(x.here, r.keyword)), lambda r: _hits(x.line, r))), _unsuppressed))

    gated = F.when(text.rlike(gate(rules)), let(words_of(text), detect)).otherwise(none)
    count = F.regexp_count(text, F.lit(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")).cast("long")
    return docs.select("doc_id", count.alias("n_words"), gated.alias("hits"))


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = scan(documents(spark, sf_dir)).withColumn("own", F.filter("hits", lambda h: h.base))
    names = lambda c: F.array_join(F.array_sort(F.array_distinct(F.transform(c, lambda h: h.label))), ",")
    start = F.transform("own", lambda h: h.start.cast("long"))
    best = F.array_max(F.transform("hits", lambda h: h.priority))
    return out.select("doc_id", "n_words", F.size("own").cast("long").alias("n_base"), F.array_min(start).alias("first_word"), F.array_max(start).alias("last_word"), names("own").alias("base_labels"), names("hits").alias("labels"), F.coalesce(best / 100.0, F.lit(0.0)).alias("score"))


QUERIES = {"op8_license_scan": op8_license_scan}
ORACLES: dict[str, str] = {}
