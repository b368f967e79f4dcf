"""Signature rules of the license scan: one line a license, from which its name, tag and address rules follow.

NAMES: label, pattern of the license's name, words that each match of the pattern holds (lower case). In patterns a
space stands for any run of white space and comment marks; all are matched without regard to case.
TAGS: label, identifiers used in ``SPDX-License-Identifier`` lines and in short notices. URLS: label, address patterns.
"""

from __future__ import annotations

import re
from typing import NamedTuple

V = r"(?:,? v(?:ersion |\.? ?)?)"


class Rule(NamedTuple):
    id: int
    label: str
    keyword: str
    pattern: str
    priority: int
    confidence: float


# Names of licenses, as their texts and notices write them.
NAMES = [
    ("mit", r"\bmit licen[cs]e\b", "mit"), ("mit", r"\blicen[cs]ed under (?:the )?(?:terms of the )?mit\b", "mit"), ("mit", r"permission is hereby granted, free of charge, to any person obtaining a copy", "permission is hereby granted"),
    ("mit-0", r"\bmit no attribution(?: licen[cs]e)?", "no attribution"), ("apache-2.0", rf"\bapache licen[cs]e{V}2(?:\.0)?\b", "apache"), ("apache-1.1", rf"\bapache(?: software)? licen[cs]e{V}1\.1\b", "apache"),
    ("apache-1.0", rf"\bapache(?: software)? licen[cs]e{V}1\.0\b", "apache"), ("apache", r"\bapache(?: software)? licen[cs]e\b", "apache"), ("gpl-1.0", rf"\b(?:gnu )?general public licen[cs]e{V}1(?:\.0)?\b", "general public"),
    ("gpl-2.0", rf"\b(?:gnu )?general public licen[cs]e{V}2(?:\.0)?\b", "general public"), ("gpl-3.0", rf"\b(?:gnu )?general public licen[cs]e{V}3(?:\.0)?\b", "general public"), ("gpl-2.0", r"\bgpl ?(?:v|version )2(?:\.0)?\b", "gpl"),
    ("gpl-3.0", r"\bgpl ?(?:v|version )3(?:\.0)?\b", "gpl"), ("gpl", r"\b(?:gnu )?general public licen[cs]e\b", "general public"), ("lgpl-2.0", rf"\blibrary general public licen[cs]e{V}2(?:\.0)?\b", "general public"),
    ("lgpl-2.1", rf"\blesser general public licen[cs]e{V}2\.1\b", "general public"), ("lgpl-3.0", rf"\blesser general public licen[cs]e{V}3(?:\.0)?\b", "general public"), ("lgpl", r"\b(?:gnu )?(?:lesser|library) general public licen[cs]e\b", "general public"),
    ("lgpl-2.1", r"\blgpl ?(?:v|version )2\.1\b", "lgpl"), ("lgpl-3.0", r"\blgpl ?(?:v|version )3(?:\.0)?\b", "lgpl"), ("agpl-3.0", rf"\baffero general public licen[cs]e{V}3(?:\.0)?\b", "general public"),
    ("agpl", r"\b(?:gnu )?affero general public licen[cs]e\b", "general public"), ("agpl-3.0", r"\bagpl ?(?:v|version )3(?:\.0)?\b", "agpl"), ("gfdl-1.3", rf"\bfree documentation licen[cs]e{V}1\.3\b", "documentation"),
    ("gfdl-1.2", rf"\bfree documentation licen[cs]e{V}1\.2\b", "documentation"), ("gfdl-1.1", rf"\bfree documentation licen[cs]e{V}1\.1\b", "documentation"), ("gfdl", r"\b(?:gnu )?free documentation licen[cs]e\b", "documentation"),
    ("bsd-2-clause", r"\b(?:simplified bsd|2-clause bsd|bsd 2-clause|bsd two-clause)(?: licen[cs]e)?\b", "bsd"), ("bsd-3-clause", r"\b(?:new bsd|modified bsd|revised bsd|3-clause bsd|bsd 3-clause|bsd three-clause)(?: licen[cs]e)?\b", "bsd"),
    ("bsd-4-clause", r"\b(?:original bsd|4-clause bsd|bsd 4-clause)(?: licen[cs]e)?\b", "bsd"), ("0bsd", r"\b(?:zero-clause bsd|bsd zero clause)(?: licen[cs]e)?\b", "bsd"), ("bsd", r"\bbsd(?:-style)? licen[cs]e\b", "bsd"),
    ("bsd", r"redistribution and use in source and binary forms, with or without modification", "redistribution and use"), ("isc", r"\bisc licen[cs]e\b", "isc"), ("isc", r"permission to use, copy, modify, and/?(?:or)? distribute this software for any purpose", "permission to use"),
    ("mpl-1.0", rf"\bmozilla public licen[cs]e{V}1\.0\b", "mozilla"), ("mpl-1.1", rf"\bmozilla public licen[cs]e{V}1\.1\b", "mozilla"), ("mpl-2.0", rf"\bmozilla public licen[cs]e{V}2(?:\.0)?\b", "mozilla"),
    ("mpl", r"\bmozilla public licen[cs]e\b", "mozilla"), ("epl-1.0", rf"\beclipse public licen[cs]e(?: -)?{V}1(?:\.0)?\b", "eclipse"), ("epl-2.0", rf"\beclipse public licen[cs]e(?: -)?{V}2(?:\.0)?\b", "eclipse"),
    ("epl", r"\beclipse public licen[cs]e\b", "eclipse"), ("edl-1.0", r"\beclipse distribution licen[cs]e\b", "eclipse"), ("cddl-1.0", rf"\bcommon development and distribution licen[cs]e{V}1\.0\b", "common development"),
    ("cddl-1.1", rf"\bcommon development and distribution licen[cs]e{V}1\.1\b", "common development"), ("cddl", r"\bcommon development and distribution licen[cs]e\b", "common development"), ("cpl-1.0", r"\bcommon public licen[cs]e\b", "common public"),
    ("cpal-1.0", r"\bcommon public attribution licen[cs]e\b", "common public"), ("ipl-1.0", r"\bibm public licen[cs]e\b", "ibm public"), ("artistic-1.0", rf"\bartistic licen[cs]e{V}1(?:\.0)?\b", "artistic"),
    ("artistic-2.0", rf"\bartistic licen[cs]e{V}2(?:\.0)?\b", "artistic"), ("artistic", r"\bartistic licen[cs]e\b", "artistic"), ("bsl-1.0", r"\bboost software licen[cs]e\b", "boost"), ("busl-1.1", r"\bbusiness source licen[cs]e\b", "business source"),
    ("zlib", r"\bzlib(?:/libpng)? licen[cs]e\b", "zlib"), ("libpng", r"\blibpng licen[cs]e\b", "libpng"), ("unlicense", r"\bthe unlicen[cs]e\b", "unlicen"), ("unlicense", r"free and unencumbered software released into the public domain", "public domain"),
    ("wtfpl", r"\bdo what the f\S* you want to public licen[cs]e\b", "do what the want to public"), ("wtfpl", r"\bwtfpl\b", "wtfpl"), ("cc0-1.0", r"\bcc0(?: 1\.0)?(?: universal)?(?: licen[cs]e)?\b", "cc0"), ("cc0-1.0", r"\bcreative commons zero(?: 1\.0)?(?: universal)?(?: licen[cs]e)?\b", "creative commons zero"),
    ("cc-by", r"\bcreative commons attribution(?: \d\.\d)?(?: international)? licen[cs]e\b", "creative commons"), ("cc-by-sa", r"\bcreative commons attribution[- ]share-?alike\b", "creative commons"), ("cc-by-nc", r"\bcreative commons attribution[- ]non-?commercial\b", "creative commons"),
    ("cc-by-nd", r"\bcreative commons attribution[- ]no-?deriv\w*\b", "creative commons"), ("cc-by-nc-sa", r"\bcreative commons attribution[- ]non-?commercial[- ]share-?alike\b", "creative commons"), ("cc-by-nc-nd", r"\bcreative commons attribution[- ]non-?commercial[- ]no-?deriv\w*\b", "creative commons"),
    ("cc", r"\bcreative commons(?: public)? licen[cs]e\b", "creative commons"), ("openssl", r"\bopenssl licen[cs]e\b", "openssl"), ("python-2.0", r"\bpython(?: software foundation)? licen[cs]e\b", "python"), ("php-3.01", r"\bphp licen[cs]e\b", "php"),
    ("ruby", r"\bruby licen[cs]e\b", "ruby"), ("perl", r"\bsame terms as perl itself\b", "same terms as perl"), ("postgresql", r"\bpostgresql licen[cs]e\b", "postgresql"), ("ncsa", r"\b(?:university of illinois/)?ncsa(?: open source)? licen[cs]e\b", "ncsa"),
    ("w3c", r"\bw3c software(?: notice and)? licen[cs]e\b", "w3c"), ("x11", r"\bx11 licen[cs]e\b", "x11"), ("afl-3.0", r"\bacademic free licen[cs]e\b", "academic free"), ("osl-3.0", r"\bopen software licen[cs]e\b", "open software"),
    ("eupl-1.1", rf"\beuropean union public licen[cs]e{V}1\.1\b", "european union"), ("eupl-1.2", rf"\beuropean union public licen[cs]e{V}1\.2\b", "european union"), ("eupl", r"\beuropean union public licen[cs]e\b", "european union"),
    ("cecill-2.1", r"\bcecill(?: free software)? licen[cs]e\b", "cecill"), ("ms-pl", r"\bmicrosoft public licen[cs]e\b", "microsoft"), ("ms-rl", r"\bmicrosoft reciprocal licen[cs]e\b", "microsoft"), ("upl-1.0", r"\buniversal permissive licen[cs]e\b", "universal permissive"),
    ("odbl-1.0", r"\bopen database licen[cs]e\b", "open database"), ("odc-by", r"\bopen data commons attribution licen[cs]e\b", "open data commons"), ("pddl-1.0", r"\bpublic domain dedication (?:and|&) licen[cs]e\b", "public domain"),
    ("ofl-1.1", r"\b(?:sil )?open font licen[cs]e\b", "open font"), ("vim", r"\bvim licen[cs]e\b", "vim"), ("sleepycat", r"\bsleepycat licen[cs]e\b", "sleepycat"), ("qpl-1.0", r"\bq public licen[cs]e\b", "q public"), ("nposl-3.0", r"\bnon-profit open software licen[cs]e\b", "non-profit"),
    ("json", r"\bthe software shall be used for good, not evil\b", "for good, not evil"), ("beerware", r"\bbeer-?ware licen[cs]e\b", "beer"), ("blueoak-1.0.0", r"\bblue oak model licen[cs]e\b", "blue oak"), ("mulanpsl-2.0", r"\bmulan permissive software licen[cs]e\b", "mulan"),
    ("sspl-1.0", r"\bserver side public licen[cs]e\b", "server side"), ("elastic-2.0", r"\belastic licen[cs]e\b", "elastic"), ("polyform", r"\bpolyform [\w ]{4,40}licen[cs]e\b", "polyform"), ("openrail", r"\b(?:creativeml )?open ?rail(?:-[ms]+)?(?: licen[cs]e)?\b", "rail"),
    ("public-domain", r"\b(?:is|are|placed|released|dedicated) (?:in|into|to) the public domain\b", "public domain"), ("proprietary", r"\ball rights reserved\b", "all rights reserved"), ("proprietary", r"\bproprietary and confidential\b", "proprietary and"),
    ("proprietary", r"\bend[- ]user licen[cs]e agreement\b", "licen"), ("apsl-1.0", rf"\bapple public source licen[cs]e{V}1(?:\.\d)?\b", "apple public source"), ("apsl-2.0", rf"\bapple public source licen[cs]e{V}2(?:\.0)?\b", "apple public source"),
    ("apsl", r"\bapple public source licen[cs]e\b", "apple public source"), ("rpl-1.5", r"\breciprocal public licen[cs]e\b", "reciprocal public"), ("spl-1.0", r"\bsun public licen[cs]e\b", "sun public"), ("sissl", r"\bsun industry standards source licen[cs]e\b", "industry standards"),
    ("bcl", r"\bbinary code licen[cs]e agreement\b", "binary code"), ("intel", r"\bintel open source licen[cs]e\b", "intel"), ("nokia", r"\bnokia open source licen[cs]e\b", "nokia"), ("lpl-1.02", r"\blucent public licen[cs]e\b", "lucent"),
    ("rscpl", r"\bricoh source code public licen[cs]e\b", "ricoh"), ("npl-1.0", rf"\bnetscape public licen[cs]e{V}1\.0\b", "netscape"), ("npl-1.1", rf"\bnetscape public licen[cs]e{V}1\.1\b", "netscape"), ("npl", r"\bnetscape public licen[cs]e\b", "netscape"),
    ("motosoto", r"\bmotosoto open source licen[cs]e\b", "motosoto"), ("cvw", r"\bmitre collaborative virtual workspace licen[cs]e\b", "mitre"), ("jabber", r"\bjabber open source licen[cs]e\b", "jabber"), ("naumen", r"\bnaumen public licen[cs]e\b", "naumen"),
    ("ngpl", r"\bnethack general public licen[cs]e\b", "nethack"), ("oclc-2.0", r"\boclc research public licen[cs]e\b", "oclc"), ("ogtsl", r"\bopen group test suite licen[cs]e\b", "open group"), ("frameworx-1.0", r"\bframeworx open licen[cs]e\b", "frameworx"),
    ("fair", r"\bthe fair licen[cs]e\b", "fair"), ("entessa", r"\bentessa public licen[cs]e\b", "entessa"), ("efl-2.0", rf"\beiffel forum licen[cs]e{V}2\b", "eiffel"), ("efl", r"\beiffel forum licen[cs]e\b", "eiffel"), ("ecl-1.0", rf"\beducational community licen[cs]e{V}1(?:\.0)?\b", "educational"),
    ("ecl-2.0", rf"\beducational community licen[cs]e{V}2(?:\.0)?\b", "educational"), ("ecl", r"\beducational community licen[cs]e\b", "educational"), ("catosl-1.1", r"\bcomputer associates trusted open source licen[cs]e\b", "computer associates"),
    ("cua-opl", r"\bcua office public licen[cs]e\b", "cua office"), ("aal", r"\battribution assurance licen[cs]e\b", "attribution assurance"), ("adobe", r"\badobe (?:systems )?(?:open )?source code licen[cs]e(?: agreement)?\b", "adobe source code"),
    ("aladdin", r"\baladdin free public licen[cs]e\b", "aladdin"), ("condor-1.1", r"\bcondor public licen[cs]e\b", "condor"), ("cnri-python", r"\bcnri(?: python)?(?: open source)? licen[cs]e\b", "cnri"), ("zpl-1.1", rf"\bzope public licen[cs]e{V}1\.1\b", "zope"),
    ("zpl-2.0", rf"\bzope public licen[cs]e{V}2\.0\b", "zope"), ("zpl-2.1", rf"\bzope public licen[cs]e{V}2\.1\b", "zope"), ("zpl", r"\bzope public licen[cs]e\b", "zope"), ("wxwindows", r"\bwxwindows library licen[cs]e\b", "wxwindows"),
    ("watcom-1.0", r"\bsybase open watcom public licen[cs]e\b", "watcom"), ("vsl-1.0", r"\bvovida software licen[cs]e\b", "vovida"), ("xnet", r"\bx\.net licen[cs]e\b", "x.net"), ("ijg", r"\bindependent jpeg group licen[cs]e\b", "jpeg group"), ("curl", r"\bcurl licen[cs]e\b", "curl"),
    ("ftl", r"\bfreetype(?: project)? licen[cs]e\b", "freetype"), ("bitstream-vera", r"\bbitstream vera(?: fonts?)? licen[cs]e\b", "bitstream"), ("gust-font", r"\bgust font licen[cs]e\b", "gust"), ("lppl-1.3", rf"\blatex project public licen[cs]e{V}1\.3[a-c]?\b", "latex project"),
    ("lppl", r"\blatex project public licen[cs]e\b", "latex project"), ("info-zip", r"\binfo-zip licen[cs]e\b", "info-zip"), ("tcl", r"\btcl/tk licen[cs]e\b", "tcl/tk"), ("icu", r"\bicu licen[cs]e\b", "icu"), ("unicode", r"\bunicode(?: data files and software)? licen[cs]e\b", "unicode"),
    ("hpnd", r"\bhistorical permission notice and disclaimer\b", "historical permission"), ("ntp", r"\bntp licen[cs]e\b", "ntp"), ("nlod-1.0", r"\bnorwegian licen[cs]e for open government data\b", "norwegian"), ("ogl-uk-3.0", rf"\bopen government licen[cs]e{V}3(?:\.0)?\b", "open government"),
    ("ogl-uk", r"\bopen government licen[cs]e\b", "open government"), ("etalab-2.0", r"\blicen[cs]e ouverte\b", "ouverte"), ("cdla-permissive-1.0", r"\bcommunity data licen[cs]e agreement[- ]+permissive\b", "community data permissive"),
    ("cdla-sharing-1.0", r"\bcommunity data licen[cs]e agreement[- ]+sharing\b", "community data sharing"), ("cal-1.0", r"\bcryptographic autonomy licen[cs]e\b", "cryptographic"), ("cern-ohl", r"\bcern open hardware licen[cs]e\b", "cern"), ("shl-0.5", r"\bsolderpad hardware licen[cs]e\b", "solderpad"),
    ("tapr-ohl-1.0", r"\btapr open hardware licen[cs]e\b", "tapr"), ("parity-7.0.0", r"\bparity public licen[cs]e\b", "parity"), ("prosperity", r"\bprosperity public licen[cs]e\b", "prosperity"), ("hippocratic-2.1", r"\bhippocratic licen[cs]e\b", "hippocratic"),
    ("anti-996", r"\banti-996 licen[cs]e\b", "anti-996"), ("commons-clause", r"\bcommons clause licen[cs]e condition\b", "commons clause"), ("confluent", r"\bconfluent community licen[cs]e\b", "confluent"), ("rsal", r"\bredis source available licen[cs]e\b", "redis"),
    ("timescale", r"\btimescale licen[cs]e\b", "timescale"), ("fsl-1.1", r"\bfunctional source licen[cs]e\b", "functional source"), ("llama", r"\bllama(?: \d(?:\.\d)?)? community licen[cs]e(?: agreement)?\b", "llama community"), ("nvidia", r"\bnvidia (?:source code|software) licen[cs]e\b", "nvidia"),
    ("otn", r"\boracle technology network licen[cs]e(?: agreement)?\b", "oracle"), ("ms-lpl", r"\bmicrosoft limited public licen[cs]e\b", "microsoft limited"), ("egenix-1.1.0", r"\begenix(?:\.com)? public licen[cs]e\b", "egenix"), ("erlpl-1.1", r"\berlang public licen[cs]e\b", "erlang"),
    ("sgi-b-2.0", rf"\bsgi free software licen[cs]e(?: b)?{V}2(?:\.0)?\b", "sgi free"), ("sgi-b", r"\bsgi free software licen[cs]e\b", "sgi free"), ("plexus", r"\bplexus classworlds licen[cs]e\b", "plexus"), ("miros", r"\bmir-?os licen[cs]e\b", "mir"), ("gl2ps", r"\bgl2ps licen[cs]e\b", "gl2ps"),
    ("nasa-1.3", r"\bnasa open source agreement\b", "nasa open source"), ("rpsl-1.0", r"\brealnetworks public source licen[cs]e\b", "realnetworks"), ("simpl-2.0", r"\bsimple public licen[cs]e\b", "simple public"), ("oset-2.1", r"\boset(?: foundation)? public licen[cs]e\b", "oset"),
    ("liliq", r"\blicen[cs]e libre du qu[eé]bec\b", "libre du"), ("ppl", r"\bpeer production licen[cs]e\b", "peer production"), ("gpl-classpath", r"\bgnu classpath exception to the licen[cs]e\b", "classpath"), ("apafml", r"\badobe postscript afm licen[cs]e\b", "postscript"),
]
TAGS = [
    ("mit", "MIT"), ("mit-0", "MIT-0"), ("apache-1.0", "Apache-1.0"), ("apache-1.1", "Apache-1.1"), ("apache-2.0", "Apache-2.0"), ("gpl-1.0", "GPL-1.0"), ("gpl-2.0", "GPL-2.0"), ("gpl-3.0", "GPL-3.0"), ("lgpl-2.0", "LGPL-2.0"),
    ("lgpl-2.1", "LGPL-2.1"), ("lgpl-3.0", "LGPL-3.0"), ("agpl-3.0", "AGPL-3.0"), ("gfdl-1.1", "GFDL-1.1"), ("gfdl-1.2", "GFDL-1.2"), ("gfdl-1.3", "GFDL-1.3"), ("bsd-2-clause", "BSD-2-Clause"), ("bsd-3-clause", "BSD-3-Clause"),
    ("bsd-4-clause", "BSD-4-Clause"), ("0bsd", "0BSD"), ("isc", "ISC"), ("mpl-1.0", "MPL-1.0"), ("mpl-1.1", "MPL-1.1"), ("mpl-2.0", "MPL-2.0"), ("epl-1.0", "EPL-1.0"), ("epl-2.0", "EPL-2.0"), ("cddl-1.0", "CDDL-1.0"), ("cddl-1.1", "CDDL-1.1"),
    ("cpl-1.0", "CPL-1.0"), ("cpal-1.0", "CPAL-1.0"), ("ipl-1.0", "IPL-1.0"), ("artistic-1.0", "Artistic-1.0"), ("artistic-2.0", "Artistic-2.0"), ("bsl-1.0", "BSL-1.0"), ("busl-1.1", "BUSL-1.1"), ("zlib", "Zlib"), ("libpng", "Libpng"),
    ("unlicense", "Unlicense"), ("wtfpl", "WTFPL"), ("cc0-1.0", "CC0-1.0"), ("cc-by", "CC-BY"), ("cc-by-sa", "CC-BY-SA"), ("cc-by-nc", "CC-BY-NC"), ("cc-by-nd", "CC-BY-ND"), ("cc-by-nc-sa", "CC-BY-NC-SA"), ("cc-by-nc-nd", "CC-BY-NC-ND"),
    ("openssl", "OpenSSL"), ("python-2.0", "Python-2.0"), ("php-3.01", "PHP-3.01"), ("ruby", "Ruby"), ("postgresql", "PostgreSQL"), ("ncsa", "NCSA"), ("w3c", "W3C"), ("x11", "X11"), ("afl-3.0", "AFL-3.0"), ("osl-3.0", "OSL-3.0"),
    ("eupl-1.1", "EUPL-1.1"), ("eupl-1.2", "EUPL-1.2"), ("cecill-2.1", "CECILL-2.1"), ("ms-pl", "MS-PL"), ("ms-rl", "MS-RL"), ("upl-1.0", "UPL-1.0"), ("odbl-1.0", "ODbL-1.0"), ("odc-by", "ODC-By-1.0"), ("pddl-1.0", "PDDL-1.0"), ("ofl-1.1", "OFL-1.1"),
    ("vim", "Vim"), ("sleepycat", "Sleepycat"), ("qpl-1.0", "QPL-1.0"), ("json", "JSON"), ("beerware", "Beerware"), ("blueoak-1.0.0", "BlueOak-1.0.0"), ("mulanpsl-2.0", "MulanPSL-2.0"), ("sspl-1.0", "SSPL-1.0"), ("elastic-2.0", "Elastic-2.0"),
]
URLS = [
    ("apache-2.0", r"apache\.org/licen[cs]es/LICENSE-2\.0"), ("gpl-2.0", r"gnu\.org/licen[cs]es/(?:old-licen[cs]es/)?gpl-2\.0"), ("gpl-3.0", r"gnu\.org/licen[cs]es/gpl(?:-3\.0)?\b"), ("lgpl-2.1", r"gnu\.org/licen[cs]es/(?:old-licen[cs]es/)?lgpl-2\.1"),
    ("lgpl-3.0", r"gnu\.org/licen[cs]es/lgpl(?:-3\.0)?\b"), ("agpl-3.0", r"gnu\.org/licen[cs]es/agpl(?:-3\.0)?\b"), ("gfdl", r"gnu\.org/licen[cs]es/fdl"), ("mit", r"opensource\.org/licen[cs]es/mit\b"), ("bsd-2-clause", r"opensource\.org/licen[cs]es/bsd-2-clause"),
    ("bsd-3-clause", r"opensource\.org/licen[cs]es/bsd-3-clause"), ("isc", r"opensource\.org/licen[cs]es/isc\b"), ("mpl-2.0", r"mozilla\.org/mpl/2\.0"), ("mpl-1.1", r"mozilla\.org/mpl/1\.1"), ("epl-2.0", r"eclipse\.org/legal/epl-2\.0"), ("epl-1.0", r"eclipse\.org/legal/epl-v10"),
    ("cc0-1.0", r"creativecommons\.org/publicdomain/zero/1\.0"), ("cc-by", r"creativecommons\.org/licen[cs]es/by/\d\.\d"), ("cc-by-sa", r"creativecommons\.org/licen[cs]es/by-sa/\d\.\d"), ("cc-by-nc", r"creativecommons\.org/licen[cs]es/by-nc/\d\.\d"),
    ("cc-by-nd", r"creativecommons\.org/licen[cs]es/by-nd/\d\.\d"), ("cc-by-nc-sa", r"creativecommons\.org/licen[cs]es/by-nc-sa/\d\.\d"), ("cc-by-nc-nd", r"creativecommons\.org/licen[cs]es/by-nc-nd/\d\.\d"), ("bsl-1.0", r"boost\.org/LICENSE_1_0"), ("unlicense", r"unlicen[cs]e\.org"),
]
#: Every rule's matches hold the words of one of these (lower case); a text without any of them is not looked at again.
GATES = ("licen", "spdx", "public domain", "permission", "redistribution", "rights reserved", "creative", "proprietary", "gpl", "bsd", "cc0", "cc-by", "wtfpl", "same terms", "not evil", "open", "under", "mozilla.org", "eclipse.org", "no attribution")


def _spaced(name: str) -> str:
    """Spaces of a name as any run of white space and comment marks; commas as optional."""
    for a, b in (("[- ]", r"[-\s*#/;]+"), (r"[\w ]", r"[\w\s*#/;]"), (" ?", r"[\s*#/;]*"), (", ", r",?[\s*#/;]+"), (" ", r"[\s*#/;]+")):
        name = name.replace(a, b)
    return name


def _needs_license(name: str) -> bool:
    """Whether the word stands outside all groups, so that each match holds it."""
    before = ""
    while before != name:
        before, name = name, re.sub(r"\(\?:[^()]*\)", "", name)
    return "licen[cs]e" in name


def rules() -> list[Rule]:
    """All rules in order. Priority: 4 tag line, 3 address or versioned name, 2 name."""
    out: list[Rule] = []

    def add(label: str, keyword: str, pattern: str, priority: int, confidence: float) -> None:
        out.append(Rule(len(out), label, keyword, "(?i)" + pattern, priority, confidence))

    for label, name in TAGS:
        word = name.replace(".", r"\.").replace("+", r"\+")
        add(label, "spdx", rf"SPDX-License-Identifier:\s*\(?{word}(?:-only|-or-later|\+|-\d\.\d)?(?![\w.-])", 4, 1.0)
        add(label, "licen", rf"\blicen[cs]ed?(?:\s+under)?(?:\s*[:=]\s*|\s+)(?:the\s+)?[\"']?{word.replace('-', r'[-\s]')}(?:[-\s]\d\.\d)?(?![\w-])", 3, 0.95)
    for label, url in URLS:
        add(label, {"mit": "opensource.org", "unlicense": "unlicen"}.get(label, url.replace("\\", "").split("/")[0]), url, 3, 0.95)
    for label, name, keyword in NAMES:
        loose = label in ("proprietary", "public-domain")
        add(label, f"{keyword} licen" if _needs_license(name) and "licen" not in keyword else keyword, _spaced(name), 3 if V in name else 2, 0.5 if loose else 0.9)
    return out
