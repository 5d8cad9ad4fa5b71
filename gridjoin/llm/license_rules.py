"""The signature rules of the license scan that are written by hand, the most telling first. licenses.py adds what a name and a version make.

A rule is (label, confidence, keyword, pattern). Patterns apply to lower-case words with one blank between them ("GPL-3.0+" reads
"gpl 3 0"), from the start of a word to the end of one. A rule is tried only where a word starts with its keyword, so each match of
the pattern has such a word; tests/llm/test_licenses.py holds every rule to that.
"""

# The rules.
RULES = (
    # Identifiers in a machine-readable line.
    ("gpl-2.0", 1.0, "spdx", r"spdx license identifier gpl 2 0(?: only| or later)?"),
    ("gpl-3.0", 1.0, "spdx", r"spdx license identifier gpl 3 0(?: only| or later)?"),
    ("lgpl-2.1", 1.0, "spdx", r"spdx license identifier lgpl 2 1(?: only| or later)?"),
    ("lgpl-3.0", 1.0, "spdx", r"spdx license identifier lgpl 3 0(?: only| or later)?"),
    ("agpl-3.0", 1.0, "spdx", r"spdx license identifier agpl 3 0(?: only| or later)?"),
    ("apache-2.0", 1.0, "spdx", r"spdx license identifier apache 2 0"),
    ("mit", 1.0, "spdx", r"spdx license identifier mit"),
    ("mit-0", 1.0, "spdx", r"spdx license identifier mit 0"),
    ("bsd-2-clause", 1.0, "spdx", r"spdx license identifier bsd 2 clause"),
    ("bsd-3-clause", 1.0, "spdx", r"spdx license identifier bsd 3 clause"),
    ("bsd-4-clause", 1.0, "spdx", r"spdx license identifier bsd 4 clause"),
    ("0bsd", 1.0, "spdx", r"spdx license identifier 0bsd"),
    ("isc", 1.0, "spdx", r"spdx license identifier isc"),
    ("zlib", 1.0, "spdx", r"spdx license identifier zlib"),
    ("mpl-2.0", 1.0, "spdx", r"spdx license identifier mpl 2 0"),
    ("epl-2.0", 1.0, "spdx", r"spdx license identifier epl 2 0"),
    ("eupl-1.2", 1.0, "spdx", r"spdx license identifier eupl 1 2"),
    ("cddl-1.0", 1.0, "spdx", r"spdx license identifier cddl 1 0"),
    ("boost-1.0", 1.0, "spdx", r"spdx license identifier bsl 1 0"),
    ("unlicense", 1.0, "spdx", r"spdx license identifier unlicense"),
    ("cc0-1.0", 1.0, "spdx", r"spdx license identifier cc0 1 0"),
    ("cc-by-4.0", 1.0, "spdx", r"spdx license identifier cc by 4 0"),
    ("cc-by-sa-4.0", 1.0, "spdx", r"spdx license identifier cc by sa 4 0"),
    ("ofl-1.1", 1.0, "spdx", r"spdx license identifier ofl 1 1"),
    ("wtfpl", 1.0, "spdx", r"spdx license identifier wtfpl"),
    # Sentences of the texts themselves.
    ("mit", 1.0, "hereby", r"permission is hereby granted free of charge to any person obtaining a copy"),
    ("mit", 0.95, "sublicense", r"use copy modify merge publish distribute sublicense and or sell copies of the software"),
    ("mit", 0.9, "substantial", r"shall be included in all copies or substantial portions of the software"),
    ("isc", 1.0, "permission", r"permission to use copy modify and (?:or )?distribute this software for any purpose with or without fee is hereby granted"),
    ("isc", 0.8, "permission", r"permission to use copy modify and (?:or )?distribute this software"),
    ("bsd", 0.95, "redistribution", r"redistribution and use in source and binary forms with or without modification are permitted"),
    ("bsd", 0.9, "redistributions", r"redistributions of source code must retain the above copyright notice"),
    ("bsd", 0.9, "redistributions", r"redistributions in binary form must reproduce the above copyright notice"),
    ("bsd-3-clause", 1.0, "endorse", r"may be used to endorse or promote products derived from this software without specific prior written permission"),
    ("bsd-4-clause", 1.0, "advertising", r"all advertising materials mentioning features or use of this software must display"),
    ("unlicense", 1.0, "unencumbered", r"this is free and unencumbered software released into the public domain"),
    ("unlicense", 0.9, "unencumbered", r"free and unencumbered software"),
    ("zlib", 1.0, "misrepresented", r"the origin of this software must not be misrepresented"),
    ("zlib", 0.95, "altered", r"altered source versions must be plainly marked as such"),
    ("boost-1.0", 1.0, "organization", r"granted free of charge to any person or organization obtaining a copy of the software"),
    ("wtfpl", 1.0, "fuck", r"you just do what the fuck you want to"),
    ("wtfpl", 0.95, "fuck", r"do what the fuck you want to public license(?: version 2)?"),
    ("gpl", 0.95, "redistribute", r"you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("lgpl", 0.95, "redistribute", r"you can redistribute it and or modify it under the terms of the gnu (?:lesser|library) general public license"),
    ("agpl", 0.95, "redistribute", r"you can redistribute it and or modify it under the terms of the gnu affero general public license"),
    ("gpl", 0.8, "copyleft", r"the gnu general public license is a free copyleft license"),
    ("gfdl", 0.95, "invariant", r"with no invariant sections(?: with)? no front cover texts and (?:with )?no back cover texts"),
    ("gfdl", 0.95, "granted", r"permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("apache-2.0", 1.0, "apache", r"licensed under the apache license version 2 0"),
    ("apache-2.0", 0.95, "apache", r"(?:http |https )?(?:www )?apache org licenses license 2 0"),
    ("apache", 0.9, "compliance", r"you may not use this file except in compliance with the license"),
    ("apache", 0.8, "basis", r"distributed on an as is basis without warranties or conditions of any kind"),
    ("mpl-2.0", 1.0, "mozilla", r"this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("mpl-1.1", 1.0, "mozilla", r"the contents of this file are subject to the mozilla public license version 1 1"),
    ("epl-2.0", 1.0, "eclipse", r"made available under the terms of the eclipse public license (?:v |version )?2 0"),
    ("epl-1.0", 1.0, "eclipse", r"made available under the terms of the eclipse public license (?:v |version )?1 0"),
    ("cddl-1.0", 0.95, "cddl", r"the contents of this file are subject to the terms of the common development and distribution license(?: the license)? cddl"),
    ("cc0-1.0", 0.95, "waived", r"has waived all copyright and related or neighboring rights"),
    ("cc-by-sa", 0.9, "sharealike", r"licensed under (?:the |a )?creative commons attribution sharealike(?: license)?"),
    ("ofl-1.1", 1.0, "sil", r"this font software is licensed under the sil open font license version 1 1"),
    ("proprietary", 0.9, "confidential", r"(?:is|contains) (?:the )?(?:proprietary and confidential|confidential and proprietary)(?: information)?"),
    ("proprietary", 0.9, "unauthorized", r"unauthorized (?:copying|use|reproduction|distribution)(?: of this file)?(?: via any medium)? is (?:strictly )?prohibited"),
    ("proprietary", 0.85, "express", r"no license express or implied|except as expressly (?:permitted|authorized) in writing"),
    ("proprietary", 0.8, "nondisclosure", r"(?:subject to|under) (?:a |the )?nondisclosure agreement"),
    # The family of the general public licenses, with versions.
    ("agpl-3.0", 0.95, "affero", r"gnu affero general public license (?:version )?(?:v |v)?3(?: 0)?(?: or (?:any |at your option any )?later(?: version)?)?"),
    ("agpl-1.0", 0.9, "affero", r"affero general public license (?:version )?(?:v |v)?1(?: 0)?"),
    ("agpl-3.0", 0.9, "agpl", r"(?:gnu )?agpl (?:version )?(?:v |v)?3(?: 0)?(?: or later| only)?"),
    ("agpl-3.0", 0.9, "agplv3", r"(?:gnu )?agplv3(?: 0)?"),
    ("lgpl-2.0", 0.95, "library", r"gnu library general public license (?:version )?(?:v |v)?2(?: 0)?"),
    ("lgpl-2.1", 0.95, "lesser", r"gnu lesser general public license (?:version )?(?:v |v)?2 1(?: or (?:any )?later(?: version)?)?"),
    ("lgpl-3.0", 0.95, "lesser", r"gnu lesser general public license (?:version )?(?:v |v)?3(?: 0)?(?: or (?:any )?later(?: version)?)?"),
    ("lgpl-2.1", 0.9, "lgpl", r"(?:gnu )?lgpl (?:version )?(?:v |v)?2 1(?: or later| only)?"),
    ("lgpl-3.0", 0.9, "lgpl", r"(?:gnu )?lgpl (?:version )?(?:v |v)?3(?: 0)?(?: or later| only)?"),
    ("lgpl-2.1", 0.9, "lgplv2", r"(?:gnu )?lgplv2(?: 1)?"),
    ("lgpl-3.0", 0.9, "lgplv3", r"(?:gnu )?lgplv3(?: 0)?"),
    ("gpl-1.0", 0.95, "general", r"gnu general public license (?:version )?(?:v |v)?1(?: 0)?"),
    ("gpl-2.0", 0.95, "general", r"gnu general public license (?:version )?(?:v |v)?2(?: 0)?(?: or (?:any |at your option any )?later(?: version)?)?"),
    ("gpl-3.0", 0.95, "general", r"gnu general public license (?:version )?(?:v |v)?3(?: 0)?(?: or (?:any |at your option any )?later(?: version)?)?"),
    ("gpl-2.0", 0.95, "license", r"version 2 of the (?:gnu general public )?license|gnu general public license as published by the free software foundation(?: either)? version 2"),
    ("gpl-3.0", 0.95, "general", r"version 3 of the gnu general public license|gnu general public license as published by the free software foundation(?: either)? version 3"),
    ("gpl-2.0", 0.9, "gpl", r"(?:gnu )?gpl (?:version )?(?:v |v)?2(?: 0)?(?: or later| only)?"),
    ("gpl-3.0", 0.9, "gpl", r"(?:gnu )?gpl (?:version )?(?:v |v)?3(?: 0)?(?: or later| only)?"),
    ("gpl-2.0", 0.9, "gplv2", r"(?:gnu )?gplv2(?: or later| only)?"),
    ("gpl-3.0", 0.9, "gplv3", r"(?:gnu )?gplv3(?: or later| only)?"),
    ("gfdl-1.2", 0.95, "documentation", r"gnu free documentation license (?:version )?(?:v |v)?1 2(?: or any later version)?"),
    ("gfdl-1.3", 0.95, "documentation", r"gnu free documentation license (?:version )?(?:v |v)?1 3(?: or any later version)?"),
    # Other licenses with versions.
    ("apache-2.0", 0.95, "apache", r"apache (?:software |public )?license (?:version )?(?:v |v)?2(?: 0)?"),
    ("apache-1.1", 0.95, "apache", r"apache (?:software |public )?license (?:version )?(?:v |v)?1 1"),
    ("apache-1.0", 0.95, "apache", r"apache (?:software |public )?license (?:version )?(?:v |v)?1 0"),
    ("apache-2.0", 0.9, "apache", r"apache 2 0(?: license)?|apache v2(?: 0)?"),
    ("mpl-1.0", 0.95, "mozilla", r"mozilla public license (?:version )?(?:v |v)?1 0"),
    ("mpl-1.1", 0.95, "mozilla", r"mozilla public license (?:version )?(?:v |v)?1 1"),
    ("mpl-2.0", 0.95, "mozilla", r"mozilla public license (?:version )?(?:v |v)?2(?: 0)?"),
    ("mpl-1.1", 0.9, "mpl", r"mpl (?:version )?(?:v |v)?1 1"),
    ("mpl-2.0", 0.9, "mpl", r"mpl (?:version )?(?:v |v)?2(?: 0)?"),
    ("epl-1.0", 0.95, "eclipse", r"eclipse public license (?:version )?(?:v |v)?1(?: 0)?"),
    ("epl-2.0", 0.95, "eclipse", r"eclipse public license (?:version )?(?:v |v)?2(?: 0)?"),
    ("epl-1.0", 0.85, "epl", r"epl (?:version )?(?:v |v)?1 0"),
    ("epl-2.0", 0.85, "epl", r"epl (?:version )?(?:v |v)?2 0"),
    ("cpl-1.0", 0.95, "common", r"common public license (?:version )?(?:v |v)?1(?: 0)?"),
    ("cddl-1.0", 0.95, "common", r"common development and distribution license(?: cddl)? (?:version )?(?:v |v)?1 0"),
    ("cddl-1.1", 0.95, "common", r"common development and distribution license(?: cddl)? (?:version )?(?:v |v)?1 1"),
    ("cddl-1.0", 0.85, "cddl", r"cddl (?:version )?(?:v |v)?1 0"),
    ("cddl-1.1", 0.85, "cddl", r"cddl (?:version )?(?:v |v)?1 1"),
    ("eupl-1.1", 0.95, "european", r"european union public licen[cs]e (?:version )?(?:v |v)?1 1"),
    ("eupl-1.2", 0.95, "european", r"european union public licen[cs]e (?:version )?(?:v |v)?1 2"),
    ("eupl-1.2", 0.85, "eupl", r"eupl (?:version )?(?:v |v)?1 2"),
    ("osl-3.0", 0.95, "open", r"open software license (?:version )?(?:v |v)?3(?: 0)?"),
    ("osl-2.1", 0.95, "open", r"open software license (?:version )?(?:v |v)?2 1"),
    ("afl-3.0", 0.95, "academic", r"academic free license (?:version )?(?:v |v)?3(?: 0)?"),
    ("afl-2.1", 0.95, "academic", r"academic free license (?:version )?(?:v |v)?2 1"),
    ("artistic-1.0", 0.95, "artistic", r"artistic license (?:version )?(?:v |v)?1(?: 0)?"),
    ("artistic-2.0", 0.95, "artistic", r"artistic license (?:version )?(?:v |v)?2(?: 0)?"),
    ("ofl-1.0", 0.95, "font", r"open font license (?:version )?(?:v |v)?1 0"),
    ("ofl-1.1", 0.95, "font", r"open font license (?:version )?(?:v |v)?1 1"),
    ("boost-1.0", 0.95, "boost", r"boost software license(?: (?:version )?(?:v |v)?1 0)?"),
    ("odbl-1.0", 0.95, "database", r"open database license(?: odbl)? (?:version )?(?:v |v)?1 0"),
    ("odc-by-1.0", 0.95, "odc", r"odc by(?: 1 0)?|odc attribution license(?: 1 0)?"),
    ("php-3.01", 0.95, "php", r"php license (?:version )?(?:v |v)?3 01"),
    ("php-3.0", 0.95, "php", r"php license (?:version )?(?:v |v)?3 0"),
    ("python-2.0", 0.95, "python", r"python software foundation license(?: (?:version )?(?:v |v)?2)?"),
    ("zpl-2.1", 0.95, "zope", r"zope public license(?: zpl)? (?:version )?(?:v |v)?2 1"),
    ("ms-pl", 0.95, "microsoft", r"microsoft public license(?: ms pl)?"),
    ("ms-rl", 0.95, "microsoft", r"microsoft reciprocal license(?: ms rl)?"),
    ("npl-1.1", 0.95, "netscape", r"netscape public license(?: (?:version )?(?:v |v)?1 [01])?"),
    ("lppl-1.3", 0.95, "latex", r"latex project public license(?: (?:version )?(?:v |v)?1 3[abc]?)?"),
    ("upl-1.0", 0.95, "universal", r"universal permissive license(?: (?:version )?(?:v |v)?1 0)?"),
    ("bsl-1.1", 0.95, "business", r"business source license(?: (?:version )?(?:v |v)?1 1)?"),
    ("sspl-1.0", 0.95, "server", r"server side public license(?: (?:version )?(?:v |v)?1)?"),
    ("elastic-2.0", 0.95, "elastic", r"elastic license(?: (?:version )?(?:v |v)?2 0)?"),
    # Clauses before or behind the name.
    ("0bsd", 0.9, "bsd", r"bsd (?:0|zero) clause(?: licen[cs]e)?|(?:0|zero) clause bsd(?: licen[cs]e)?"),
    ("bsd-2-clause", 0.9, "bsd", r"bsd (?:2|two) clause(?: licen[cs]e)?|(?:2|two) clause bsd(?: licen[cs]e)?"),
    ("bsd-3-clause", 0.9, "bsd", r"bsd (?:3|three) clause(?: licen[cs]e)?|(?:3|three) clause bsd(?: licen[cs]e)?"),
    ("bsd-4-clause", 0.9, "bsd", r"bsd (?:4|four) clause(?: licen[cs]e)?|(?:4|four) clause bsd(?: licen[cs]e)?"),
    ("bsd-2-clause", 0.85, "simplified", r"simplified bsd(?: licen[cs]e)?"),
    ("bsd-3-clause", 0.85, "bsd", r"(?:new|modified|revised) bsd(?: licen[cs]e)?"),
    ("bsd-4-clause", 0.85, "bsd", r"(?:original|old) bsd(?: licen[cs]e)?"),
    # Creative works.
    ("cc-by-nc-sa", 0.95, "cc", r"cc by nc sa"),
    ("cc-by-nc-nd", 0.95, "cc", r"cc by nc nd"),
    ("cc-by-nc", 0.95, "cc", r"cc by nc"),
    ("cc-by-nd", 0.95, "cc", r"cc by nd"),
    ("cc-by-sa", 0.95, "cc", r"cc by sa"),
    ("cc-by-4.0", 0.95, "cc", r"cc by 4 0"),
    ("cc-by-3.0", 0.95, "cc", r"cc by 3 0"),
    ("cc-by-2.5", 0.95, "cc", r"cc by 2 5"),
    ("cc-by-2.0", 0.95, "cc", r"cc by 2 0"),
    ("cc-by", 0.7, "cc", r"cc by"),
    ("cc-by-nc-sa", 0.95, "creative", r"creative commons attribution non(?: |)commercial share(?: |)alike"),
    ("cc-by-nc-nd", 0.95, "creative", r"creative commons attribution non(?: |)commercial no(?: |)deriv(?:ative)?s"),
    ("cc-by-nc", 0.95, "creative", r"creative commons attribution non(?: |)commercial"),
    ("cc-by-nd", 0.95, "creative", r"creative commons attribution no(?: |)deriv(?:ative)?s"),
    ("cc-by-sa", 0.95, "creative", r"creative commons attribution share(?: |)alike"),
    ("cc-by-4.0", 0.95, "creative", r"creative commons attribution 4 0(?: international)?"),
    ("cc-by-3.0", 0.95, "creative", r"creative commons attribution 3 0(?: unported)?"),
    ("cc-by", 0.85, "creative", r"creative commons attribution(?: licen[cs]e)?"),
    ("cc0-1.0", 0.95, "cc0", r"cc0(?: 1 0)?(?: universal)?"),
    ("cc0-1.0", 0.9, "creative", r"creative commons (?:cc0|zero)(?: 1 0)?(?: universal)?"),
    ("cc", 0.7, "creative", r"creative commons licen[cs]e|creativecommons org licenses"),
    ("cc-by", 0.9, "creativecommons", r"creativecommons org licenses by(?: [1-4] [05])?"),
    ("cc-by-sa", 0.9, "creativecommons", r"creativecommons org licenses by sa(?: [1-4] [05])?"),
    ("cc-by-nc", 0.9, "creativecommons", r"creativecommons org licenses by nc(?: [1-4] [05])?"),
    # Names alone.
    ("agpl", 0.8, "affero", r"(?:gnu )?affero general public license"),
    ("agpl", 0.6, "agpl", r"(?:gnu )?agpl"),
    ("lgpl", 0.8, "lesser", r"(?:gnu )?lesser general public license"),
    ("lgpl", 0.8, "library", r"gnu library general public license"),
    ("lgpl", 0.6, "lgpl", r"(?:gnu )?lgpl"),
    ("gpl", 0.8, "general", r"(?:gnu )?general public license"),
    ("gpl", 0.6, "gpl", r"(?:gnu )?gpl"),
    ("gfdl", 0.8, "documentation", r"gnu free documentation license"),
    ("gfdl", 0.6, "gfdl", r"gfdl"),
    ("apache", 0.8, "apache", r"apache (?:software |public )?licen[cs]e"),
    ("mpl", 0.8, "mozilla", r"mozilla public licen[cs]e"),
    ("epl", 0.8, "eclipse", r"eclipse public licen[cs]e"),
    ("cddl", 0.8, "common", r"common development and distribution license"),
    ("eupl", 0.8, "european", r"european union public licen[cs]e"),
    ("artistic", 0.7, "artistic", r"(?:perl )?artistic license"),
    ("ofl", 0.8, "font", r"(?:sil )?open font license"),
    ("odbl", 0.8, "database", r"open database license"),
    ("mit", 0.8, "mit", r"mit licen[cs]ed?|licensed under mit|mit style licen[cs]e"),
    ("mit", 0.8, "expat", r"expat licen[cs]e"),
    ("x11", 0.7, "x11", r"x11 licen[cs]e"),
    ("isc", 0.8, "isc", r"isc licen[cs]ed?"),
    ("bsd", 0.7, "bsd", r"bsd licen[cs]ed?|bsd style licen[cs]e"),
    ("zlib", 0.8, "zlib", r"zlib(?: libpng)? licen[cs]e"),
    ("unlicense", 0.7, "unlicense", r"the unlicense|unlicense org"),
    ("wtfpl", 0.8, "wtfpl", r"wtfpl"),
    ("public-domain", 0.8, "domain", r"(?:released|dedicated|placed) (?:in|into|to) the public domain"),
    ("public-domain", 0.5, "domain", r"in the public domain"),
    ("proprietary", 0.5, "reserved", r"all rights reserved"),
    ("or-later", 0.4, "later", r"(?:or|and) any later version"),
)
