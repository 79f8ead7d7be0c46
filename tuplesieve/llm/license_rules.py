"""Hand-written license signatures over plain words (A-Z lowered, punctuation dropped), in order of precedence.

Each rule: label, keyword (a part of one word that every match holds), priority, confidence, expression. Priorities:
5 machine-readable tags, 4 sentences of license texts and headers, 3 names with their versions, 2 references, 1 bare
names. Where detections overlap, licenses.unsuppressed decides."""

from __future__ import annotations

PRIORITIES = (1, 2, 3, 4, 5)

#: Parts of words of which every match of a rule holds one, beside the two words "cc by": texts without any are not read.
GATES = "licen gpl bsd apache spdx copyright permi software warrant creative cc0 cddl wtfpl domain redistribut attribution exception invariant advertising endorse proprietary unauthorized reserved liable openrail stuff forgive just distributed".split()

#: The signatures.
RULES: list[tuple[str, str, int, float, str]] = [
    # Machine-readable tags
    ("gpl-1.0", "spdx", 5, 1.0, "spdx license identifier gpl 1 0(?: only| or later)?"),
    ("gpl-2.0", "spdx", 5, 1.0, "spdx license identifier gpl 2 0(?: only)?"),
    ("gpl-2.0-or-later", "spdx", 5, 1.0, "spdx license identifier gpl 2 0 or later"),
    ("gpl-2.0-classpath", "spdx", 5, 1.0, "spdx license identifier gpl 2 0(?: only| or later)? with classpath exception 2 0"),
    ("gpl-2.0-syscall", "spdx", 5, 1.0, "spdx license identifier gpl 2 0(?: only| or later)? with linux syscall note"),
    ("gpl-3.0", "spdx", 5, 1.0, "spdx license identifier gpl 3 0(?: only)?"),
    ("gpl-3.0-or-later", "spdx", 5, 1.0, "spdx license identifier gpl 3 0 or later"),
    ("lgpl-2.0", "spdx", 5, 1.0, "spdx license identifier lgpl 2 0(?: only| or later)?"),
    ("lgpl-2.1", "spdx", 5, 1.0, "spdx license identifier lgpl 2 1(?: only| or later)?"),
    ("lgpl-3.0", "spdx", 5, 1.0, "spdx license identifier lgpl 3 0(?: only| or later)?"),
    ("agpl-3.0", "spdx", 5, 1.0, "spdx license identifier agpl 3 0(?: only| or later)?"),
    ("gfdl-1.3", "spdx", 5, 1.0, "spdx license identifier gfdl 1 3(?: only| or later)?"),
    ("apache-1.1", "spdx", 5, 1.0, "spdx license identifier apache 1 1"),
    ("apache-2.0", "spdx", 5, 1.0, "spdx license identifier apache 2 0"),
    ("apache-2.0-llvm", "spdx", 5, 1.0, "spdx license identifier apache 2 0 with llvm exception"),
    ("mit", "spdx", 5, 1.0, "spdx license identifier mit"),
    ("mit-0", "spdx", 5, 1.0, "spdx license identifier mit 0"),
    ("bsd-2-clause", "spdx", 5, 1.0, "spdx license identifier bsd 2 clause"),
    ("bsd-3-clause", "spdx", 5, 1.0, "spdx license identifier bsd 3 clause"),
    ("bsd-4-clause", "spdx", 5, 1.0, "spdx license identifier bsd 4 clause"),
    ("bsd-zero-clause", "spdx", 5, 1.0, "spdx license identifier 0bsd"),
    ("isc", "spdx", 5, 1.0, "spdx license identifier isc"),
    ("mpl-1.1", "spdx", 5, 1.0, "spdx license identifier mpl 1 1"),
    ("mpl-2.0", "spdx", 5, 1.0, "spdx license identifier mpl 2 0"),
    ("epl-1.0", "spdx", 5, 1.0, "spdx license identifier epl 1 0"),
    ("epl-2.0", "spdx", 5, 1.0, "spdx license identifier epl 2 0"),
    ("eupl-1.2", "spdx", 5, 1.0, "spdx license identifier eupl 1 2"),
    ("cddl-1.0", "spdx", 5, 1.0, "spdx license identifier cddl 1 0"),
    ("bsl-1.0", "spdx", 5, 1.0, "spdx license identifier bsl 1 0"),
    ("zlib", "spdx", 5, 1.0, "spdx license identifier zlib"),
    ("unlicense", "spdx", 5, 1.0, "spdx license identifier unlicense"),
    ("cc0-1.0", "spdx", 5, 1.0, "spdx license identifier cc0 1 0"),
    ("cc-by-4.0", "spdx", 5, 1.0, "spdx license identifier cc by 4 0"),
    ("cc-by-sa-4.0", "spdx", 5, 1.0, "spdx license identifier cc by sa 4 0"),
    ("ofl-1.1", "spdx", 5, 1.0, "spdx license identifier ofl 1 1"),
    ("artistic-2.0", "spdx", 5, 1.0, "spdx license identifier artistic 2 0"),
    ("wtfpl", "spdx", 5, 1.0, "spdx license identifier wtfpl"),
    ("python-2.0", "spdx", 5, 1.0, "spdx license identifier (?:python|psf) 2 0"),
    ("or-expression", "spdx", 5, 1.0, r"spdx license identifier (?:[a-z0-9]+ ){1,6}or (?:mit|apache|gpl|lgpl|bsd|mpl)(?: [0-9]+(?: [0-9]+)?)?"),
    ("linux-module-gpl", "module", 5, 0.9, "module license (?:dual (?:bsd|mit|mpl) )?gpl(?: v2| and additional rights)?"),
    ("npm-license-field", "license", 5, 0.8, r"license mit (?:author|repository|dependencies|main|version)"),
    ("pypi-classifier-mit", "osi", 5, 0.95, "license osi approved mit license"),
    ("pypi-classifier-bsd", "osi", 5, 0.95, "license osi approved bsd license"),
    ("pypi-classifier-apache", "osi", 5, 0.95, "license osi approved apache software license"),
    ("pypi-classifier-gpl", "osi", 5, 0.95, r"license osi approved gnu (?:lesser |affero )?general public license(?: v[23](?: or later)?)?(?: [al]?gplv[23]\+?)?"),
    # Sentences of the GNU licenses and of headers that name them
    ("gpl", "redistribute", 4, 0.98, "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("lgpl", "redistribute", 4, 0.98, "this (?:library|program) is free software you can redistribute it and or modify it under the terms of the gnu (?:lesser|library) general public license"),
    ("agpl", "redistribute", 4, 0.98, "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license"),
    ("gpl-2.0-or-later", "published", 4, 0.98, "gnu general public license as published by the free software foundation either version 2(?: of the license)?(?: or at your option any later version)?"),
    ("gpl-3.0-or-later", "published", 4, 0.98, "gnu general public license as published by the free software foundation either version 3(?: of the license)?(?: or at your option any later version)?"),
    ("gpl-2.0", "published", 4, 0.98, "gnu general public license version 2 as published by the free software foundation"),
    ("gpl-3.0", "published", 4, 0.98, "gnu general public license version 3 as published by the free software foundation"),
    ("lgpl-2.1-or-later", "published", 4, 0.98, "gnu lesser general public license as published by the free software foundation either version 2 1(?: of the license)?(?: or at your option any later version)?"),
    ("lgpl-2.0-or-later", "published", 4, 0.98, "gnu library general public license as published by the free software foundation either version 2(?: of the license)?(?: or at your option any later version)?"),
    ("lgpl-3.0-or-later", "published", 4, 0.98, "gnu lesser general public license as published by the free software foundation either version 3(?: of the license)?(?: or at your option any later version)?"),
    ("agpl-3.0-or-later", "published", 4, 0.98, "gnu affero general public license as published by the free software foundation either version 3(?: of the license)?(?: or at your option any later version)?"),
    ("gpl", "merchantability", 4, 0.6, "without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu (?:lesser |library |affero )?general public license for more details"),
    ("gpl", "temple", 4, 0.7, "write to the free software foundation inc 59 temple place(?: suite 330)? boston ma 02111 1307 usa"),
    ("gpl", "franklin", 4, 0.7, "free software foundation inc 51 franklin (?:street|st) fifth floor boston ma 02110 1301(?: usa)?"),
    ("gpl", "preamble", 4, 0.95, "preamble the gnu general public license is a free copyleft license for software and other kinds of works"),
    ("gpl-2.0", "preamble", 4, 0.95, "preamble the licenses for most software are designed to take away your freedom to share and change it"),
    ("agpl-3.0", "affero", 4, 0.95, "the gnu affero general public license is a free copyleft license for software and other kinds of works specifically designed to ensure cooperation with the community in the case of network server software"),
    ("gpl-3.0", "29", 4, 0.95, "gnu general public license version 3 29 june 2007"),
    ("gpl-2.0", "june", 4, 0.95, "gnu general public license version 2 june 1991"),
    ("lgpl-2.1", "february", 4, 0.95, "gnu lesser general public license version 2 1 february 1999"),
    ("lgpl-3.0", "june", 4, 0.95, "gnu lesser general public license version 3 29 june 2007"),
    ("agpl-3.0", "november", 4, 0.95, "gnu affero general public license version 3 19 november 2007"),
    ("gfdl", "invariant", 4, 0.95, "with no invariant sections no front cover texts and no back cover texts"),
    ("gfdl", "documentation", 4, 0.95, "permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("gpl-linking-exception", "exception", 4, 0.9, "as a special exception (?:the copyright holders of this library|if you link this library|the copyright holders) give you permission to link"),
    ("gpl-classpath-exception", "classpath", 4, 0.95, "subject to the classpath exception as provided"),
    ("gpl-font-exception", "font", 4, 0.9, "as a special exception if you create a document which uses this font"),
    ("gcc-runtime-exception", "runtime", 4, 0.9, "gcc runtime library exception(?: version 3 1)?"),
    # Apache
    ("apache-2.0", "apache", 4, 0.98, "licensed under the apache license version 2 0(?: the license)?(?: you may not use this file except in compliance with the license)?"),
    ("apache-2.0", "limitations", 4, 0.9, "see the license for the specific language governing permissions and limitations under the license"),
    ("apache-2.0", "warranties", 4, 0.8, "distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied"),
    ("apache-2.0", "contributor", 4, 0.9, "licensed to the apache software foundation asf under one or more contributor license agreements"),
    ("apache-2.0", "january", 4, 0.95, "apache license version 2 0 january 2004"),
    ("apache-2.0", "perpetual", 4, 0.85, "each contributor hereby grants to you a perpetual worldwide non exclusive no charge royalty free irrevocable copyright license"),
    ("apache-1.1", "apache", 4, 0.9, "this product includes software developed by the apache software foundation"),
    ("apache-1.0", "apache", 4, 0.9, "this product includes software developed by the apache group for use in the apache http server project"),
    ("apache-1.1", "endorse", 4, 0.85, "the names (?:the jakarta project|apache server)(?: [a-z]+){0,8} must not be used to endorse or promote products"),
    # MIT and its kin
    ("mit", "permission", 4, 0.97, "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("mit", "sublicense", 4, 0.9, "without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software"),
    ("mit", "substantial", 4, 0.9, "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("mit", "noninfringement", 4, 0.75, "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement"),
    ("x11", "consortium", 4, 0.95, "except as contained in this notice the name of the x consortium shall not be used in advertising"),
    ("mit-advertising", "advertising", 4, 0.85, "the name of (?:the )?(?:[a-z]+ ){1,4}(?:may|shall|must) not be used in advertising or (?:publicity|otherwise)"),
    ("mit-modern-variant", "granted", 4, 0.85, "permission is hereby granted without written agreement and without license or royalty fees to use copy modify and distribute this software"),
    ("hpnd", "fee", 4, 0.9, "permission to use copy modify and distribute this software and its documentation for any purpose and without fee is hereby granted"),
    ("hpnd-sell", "sell", 4, 0.9, "permission to use copy modify distribute and sell this software and its documentation for any purpose is hereby granted without fee"),
    ("ntp", "university", 4, 0.85, "permission to use copy modify and distribute this software and its documentation for any purpose with or without fee is hereby granted provided that the above copyright notice appears in all copies(?: and that)? [a-z ]{0,80}university"),
    ("isc", "fee", 4, 0.95, "permission to use copy modify and (?:or )?distribute this software for any purpose with or without fee is hereby granted"),
    ("isc", "disclaims", 4, 0.85, "the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness"),
    ("mit-0", "attribution", 4, 0.9, "mit no attribution(?: license)?"),
    ("json", "evil", 4, 0.98, "the software shall be used for good not evil"),
    ("curl", "permission", 4, 0.9, "copyright and permission notice copyright c 1996 (?:[a-z0-9]+ ){1,8}all rights reserved"),
    # BSD
    ("bsd", "redistribution", 4, 0.95, "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", "redistributions", 4, 0.85, "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"),
    ("bsd", "redistributions", 4, 0.85, "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution"),
    ("bsd-3-clause", "endorse", 4, 0.95, "neither the names? of (?:the |its )?(?:[a-z0-9]+ ){1,8}(?:nor the names of (?:its|their|any) contributors )?may be used to endorse or promote products derived from this software"),
    ("bsd-4-clause", "advertising", 4, 0.95, "all advertising materials mentioning features or use of this software must display the following acknowledge?ment"),
    ("bsd-4-clause-uc", "berkeley", 4, 0.95, "this product includes software developed by the university of california berkeley and its contributors"),
    ("bsd", "warranties", 4, 0.8, "this software is provided by the (?:copyright holders and contributors|regents and contributors|author) as is and any express or implied warranties"),
    ("bsd", "consequential", 4, 0.7, "be liable for any direct indirect incidental special exemplary or consequential damages"),
    ("bsd-2-clause-views", "views", 4, 0.95, "the views and conclusions contained in the software and documentation are those of the authors"),
    ("bsd-3-clause-clear", "patent", 4, 0.95, "no express or implied licenses to any party s patent rights are granted by this license"),
    ("bsd-nuclear", "nuclear", 4, 0.95, "you acknowledge that this software is not designed licensed or intended for use in the design construction operation or maintenance of any nuclear facility"),
    ("bsd-patent", "perpetual", 4, 0.85, "subject to the terms and conditions of this license each copyright holder and contributor hereby grants to those receiving rights under this license a perpetual worldwide"),
    # Mozilla, Eclipse and other weak copyleft
    ("mpl-2.0", "mozilla", 4, 0.98, "this source code form is subject to the terms of the mozilla public license v(?:ersion)? ?2 0"),
    ("mpl-2.0", "mpl", 4, 0.9, "if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("mpl-1.1", "mozilla", 4, 0.97, "the contents of this file are subject to the mozilla public license version 1 1"),
    ("mpl-1.0", "mozilla", 4, 0.97, "the contents of this file are subject to the mozilla public license version 1 0"),
    ("mpl-gpl-lgpl", "alternatively", 4, 0.9, "alternatively the contents of this file may be used under the terms of (?:either )?the gnu general public license version 2"),
    ("mpl-no-copyleft", "incompatible", 4, 0.95, "this source code form is incompatible with secondary licenses"),
    ("npl-1.1", "netscape", 4, 0.95, "the contents of this file are subject to the netscape public license version 1 1"),
    ("epl-1.0", "eclipse", 4, 0.97, "made available under the terms of the eclipse public license v(?:ersion)? ?1 0"),
    ("epl-2.0", "eclipse", 4, 0.97, "made available under the terms of the eclipse public license (?:v(?:ersion)? ?)?2 0"),
    ("epl", "accompanies", 4, 0.8, "this program and the accompanying materials are made available under the terms of the eclipse public license which accompanies this distribution"),
    ("edl-1.0", "eclipse", 4, 0.95, "eclipse distribution license v(?:ersion)? ?1 0 which is available at"),
    ("cpl-1.0", "common", 4, 0.95, "made available under the terms of the common public license v(?:ersion)? ?1 0"),
    ("ipl-1.0", "ibm", 4, 0.95, "the accompanying program is provided under the terms of this ibm public license"),
    ("cddl-1.0", "common", 4, 0.97, "the contents of this file are subject to the terms of the common development and distribution license(?: the license)?"),
    ("cddl-1.1", "cddl", 4, 0.95, "common development and distribution license cddl version 1 1"),
    ("cddl-gpl", "cddl", 4, 0.95, "either the gnu general public license version 2 only gpl or the common development and distribution license cddl"),
    ("eupl-1.1", "eupl", 4, 0.95, "licensed under the eupl version 1 1(?: or as soon they will be approved by the european commission)?"),
    ("eupl-1.2", "eupl", 4, 0.95, "licensed under the eupl(?: version 1 2)?(?: or later)?"),
    ("osl-3.0", "open", 4, 0.95, "licensed under the open software license version 3 0"),
    ("afl-3.0", "academic", 4, 0.95, "licensed under the academic free license version 3 0"),
    ("apsl-2.0", "apple", 4, 0.95, "this file contains original code and or modifications of original code as defined in and that are subject to the apple public source license"),
    ("rpl-1.5", "reciprocal", 4, 0.95, "unless explicitly acquired and licensed from licensor under another license the contents of this file are subject to the reciprocal public license"),
    ("qpl-1.0", "q", 4, 0.9, "may be distributed under the terms of the q public license as defined by trolltech"),
    ("sleepycat", "redistributions", 4, 0.9, "redistributions in any form must be accompanied by information on how to obtain complete source code"),
    ("lppl-1.3c", "latex", 4, 0.95, "this work may be distributed and or modified under the conditions of the latex project public license(?: either version 1 3c?)?"),
    ("artistic-2.0", "artistic", 4, 0.95, "everyone is permitted to copy and distribute verbatim copies of this license document but changing it is not allowed preamble this license establishes the terms under which a given free software package may be copied modified distributed and or redistributed artistic"),
    ("perl", "perl", 4, 0.95, "you can redistribute it and or modify it under the same terms as perl(?: 5)?(?: itself)?"),
    ("ruby", "redistribute", 4, 0.95, "you can redistribute it and or modify it under (?:either the terms of the|the same terms as) (?:2 clause bsdl|ruby)"),
    # Permissive others
    ("bsl-1.0", "boost", 4, 0.97, "distributed under the boost software license version 1 0"),
    ("zlib", "misrepresented", 4, 0.95, "the origin of this software must not be misrepresented you must not claim that you wrote the original software"),
    ("zlib", "altered", 4, 0.9, "altered source versions must be plainly marked as such and must not be misrepresented as being the original software"),
    ("libpng", "png", 4, 0.9, "this code is released under the libpng license"),
    ("libpng-2.0", "png", 4, 0.95, "png reference library license version 2"),
    ("ijg", "jpeg", 4, 0.95, "this software is based in part on the work of the independent jpeg group"),
    ("freetype", "freetype", 4, 0.95, "portions of this software are copyright (?:c )?(?:[0-9]+ )?the freetype project"),
    ("openssl", "openssl", 4, 0.95, "this product includes software developed by the openssl project for use in the openssl toolkit"),
    ("ssleay", "eric", 4, 0.95, "this product includes cryptographic software written by eric young"),
    ("php-3.01", "php", 4, 0.95, "this source file is subject to version 3 01 of the php license"),
    ("php-3.0", "php", 4, 0.95, "this source file is subject to version 3 0 of the php license"),
    ("zend-2.0", "zend", 4, 0.95, "this source file is subject to version 2 00 of the zend license"),
    ("python-2.0", "python", 4, 0.9, "python software foundation license version 2"),
    ("postgresql", "california", 4, 0.85, "in no event shall the university of california be liable to any party for direct indirect special incidental or consequential damages"),
    ("unicode", "unicode", 4, 0.95, "permission is hereby granted free of charge to any person obtaining a copy of the unicode data files"),
    ("icu", "icu", 4, 0.9, "icu license icu 1 8 1 and later"),
    ("ncsa", "illinois", 4, 0.95, "university of illinois ncsa open source license"),
    ("w3c", "w3c", 4, 0.95, "w3c software (?:and document )?notice and license"),
    ("ofl-1.1", "font", 4, 0.97, "this font software is licensed under the sil open font license version 1 1"),
    ("ecl-2.0", "educational", 4, 0.95, "licensed under the educational community license version 2 0"),
    ("upl-1.0", "universal", 4, 0.95, "the universal permissive license upl version 1 0"),
    ("blueoak-1.0.0", "oak", 4, 0.95, "blue oak model license(?: version)? 1 0 0"),
    ("beerware", "beer", 4, 0.97, "if we meet some day and you think this stuff is worth it you can buy me a beer in return"),
    ("wtfpl-2.0", "what", 4, 0.97, "you just do what the (?:fuck|f|hell) you want to"),
    ("unlicense", "unencumbered", 4, 0.97, "this is free and unencumbered software released into the public domain"),
    ("unlicense", "unlicense", 4, 0.9, "for more information please refer to http unlicense org"),
    ("public-domain", "domain", 4, 0.85, "(?:released|placed|dedicated) (?:in|into|to) the public domain(?: by (?:the|its) authors?)?"),
    ("sqlite-blessing", "forgiveness", 4, 0.97, "may you do good and not evil may you find forgiveness for yourself and forgive others"),
    ("fair", "usage", 4, 0.9, "usage of the works is permitted provided that this instrument is retained with the works"),
    # Creative Commons and data
    ("cc-by-4.0", "attribution", 4, 0.97, "licensed under (?:a |the )?creative commons attribution 4 0 (?:international|unported)(?: license)?"),
    ("cc-by-3.0", "attribution", 4, 0.97, "licensed under (?:a |the )?creative commons attribution 3 0 (?:international|unported|united states)(?: license)?"),
    ("cc-by-sa-4.0", "attribution", 4, 0.97, "creative commons attribution share ?alike 4 0 international(?: license)?"),
    ("cc-by-sa-3.0", "attribution", 4, 0.97, "creative commons attribution share ?alike 3 0 (?:unported|united states)(?: license)?"),
    ("cc-by-nc-4.0", "commercial", 4, 0.97, "creative commons attribution non ?commercial 4 0 international(?: license)?"),
    ("cc-by-nc-sa-4.0", "commercial", 4, 0.97, "creative commons attribution non ?commercial share ?alike 4 0 international(?: license)?"),
    ("cc-by-nc-nd-4.0", "commercial", 4, 0.97, "creative commons attribution non ?commercial no ?deriv(?:ative)?s 4 0 international(?: license)?"),
    ("cc-by-nd-4.0", "deriv", 4, 0.97, "creative commons attribution no ?deriv(?:ative)?s 4 0 international(?: license)?"),
    ("cc0-1.0", "waived", 4, 0.9, "(?:has|have) waived all copyright and related or neighboring rights"),
    ("cc0-1.0", "cc0", 4, 0.95, "cc0 1 0 universal(?: public domain dedication)?"),
    ("cc-by-4.0", "creativecommons", 4, 0.97, "creativecommons org licenses by 4 0"),
    ("cc-by-3.0", "creativecommons", 4, 0.97, "creativecommons org licenses by 3 0"),
    ("cc-by-sa-4.0", "creativecommons", 4, 0.97, "creativecommons org licenses by sa 4 0"),
    ("cc-by-sa-3.0", "creativecommons", 4, 0.97, "creativecommons org licenses by sa 3 0"),
    ("cc-by-nc-4.0", "creativecommons", 4, 0.97, "creativecommons org licenses by nc 4 0"),
    ("cc-by-nc-sa-4.0", "creativecommons", 4, 0.97, "creativecommons org licenses by nc sa 4 0"),
    ("cc-by-nc-nd-4.0", "creativecommons", 4, 0.97, "creativecommons org licenses by nc nd 4 0"),
    ("cc-by-nd-4.0", "creativecommons", 4, 0.97, "creativecommons org licenses by nd 4 0"),
    ("cc0-1.0", "creativecommons", 4, 0.97, "creativecommons org publicdomain zero 1 0"),
    ("odbl-1.0", "database", 4, 0.95, "made available under the open database license"),
    ("odc-by-1.0", "attribution", 4, 0.95, "open data commons attribution license"),
    ("pddl-1.0", "dedication", 4, 0.95, "open data commons public domain dedication and license"),
    ("ogl-uk-3.0", "government", 4, 0.95, "licensed under the open government licence v(?:ersion)? ?3 0"),
    # Source-available and proprietary
    ("busl-1.1", "business", 4, 0.95, "business source license 1 1"),
    ("sspl-1.0", "server", 4, 0.95, "server side public license(?: version 1| v 1)?"),
    ("elastic-2.0", "elastic", 4, 0.95, "licensed under the elastic license(?: 2 0)?"),
    ("commons-clause", "commons", 4, 0.95, "commons clause license condition v(?:ersion)? ?1 0"),
    ("polyform-noncommercial", "polyform", 4, 0.95, "polyform noncommercial license 1 0 0"),
    ("openrail", "openrail", 4, 0.9, "(?:bigscience |creativeml )?openrail(?: [a-z])?(?: license)?"),
    ("llama-community", "llama", 4, 0.9, "llama [0-9] (?:[0-9] )?community license(?: agreement)?"),
    ("proprietary", "confidential", 4, 0.9, "confidential and proprietary (?:information )?of"),
    ("proprietary", "unauthorized", 4, 0.9, "unauthorized (?:copying|reproduction|use|distribution) of this (?:file|software|document)(?: via any medium)? is strictly prohibited"),
    ("proprietary", "reproduced", 4, 0.8, "no part of this (?:publication|book|document|work) may be reproduced (?:stored )?(?:[a-z]+ ){0,12}without (?:the )?(?:prior )?(?:written )?permission"),
    ("eula", "agreement", 4, 0.85, "this end user license agreement eula is a legal agreement between you"),
    ("proprietary", "rights", 2, 0.8, "all rights reserved"),
    ("oracle-bcl", "oracle", 4, 0.9, "oracle binary code license agreement"),
    ("nvidia-eula", "nvidia", 4, 0.85, "nvidia corporation and its licensors retain all intellectual property and proprietary rights"),
    # Names with their versions
    ("gpl-1.0", "gpl", 3, 0.9, r"gpl(?: version| v)? ?1(?: 0)?(?: only| or later)?|gplv1"),
    ("gpl-2.0", "gpl", 3, 0.9, r"gpl(?: version| v)? ?2(?: 0)?(?: only| or later)?|gplv2"),
    ("gpl-3.0", "gpl", 3, 0.9, r"gpl(?: version| v)? ?3(?: 0)?(?: only| or later)?|gplv3"),
    ("gpl-2.0", "general", 3, 0.9, "gnu general public licen[cs]e(?: version| v)? ?2(?: 0)?(?: or (?:any )?later(?: version)?)?"),
    ("gpl-3.0", "general", 3, 0.9, "gnu general public licen[cs]e(?: version| v)? ?3(?: 0)?(?: or (?:any )?later(?: version)?)?"),
    ("lgpl-2.1", "lgpl", 3, 0.9, r"lgpl(?: version| v)? ?2 1(?: only| or later)?|lgplv2 1"),
    ("lgpl-3.0", "lgpl", 3, 0.9, r"lgpl(?: version| v)? ?3(?: 0)?(?: only| or later)?|lgplv3"),
    ("lgpl-2.1", "lesser", 3, 0.9, "gnu lesser general public licen[cs]e(?: version| v)? ?2 1"),
    ("lgpl-3.0", "lesser", 3, 0.9, "gnu lesser general public licen[cs]e(?: version| v)? ?3(?: 0)?"),
    ("agpl-3.0", "agpl", 3, 0.9, r"agpl(?: version| v)? ?3(?: 0)?(?: only| or later)?|agplv3"),
    ("agpl-3.0", "affero", 3, 0.9, "(?:gnu )?affero general public licen[cs]e(?: version| v)? ?3(?: 0)?"),
    ("apache-2.0", "apache", 3, 0.9, "apache(?: software)? (?:licen[cs]e )?(?:version |v )?2(?: 0)?|apache licen[cs]e v2(?: 0)?"),
    ("apache-1.1", "apache", 3, 0.9, "apache(?: software)? licen[cs]e (?:version |v )?1 1"),
    ("mpl-2.0", "mozilla", 3, 0.9, "mozilla public licen[cs]e (?:version |v )?2 0"),
    ("mpl-1.1", "mozilla", 3, 0.9, "mozilla public licen[cs]e (?:version |v )?1 1"),
    ("epl-1.0", "eclipse", 3, 0.9, "eclipse public licen[cs]e (?:version |v )?1 0"),
    ("epl-2.0", "eclipse", 3, 0.9, "eclipse public licen[cs]e (?:version |v )?2 0"),
    ("artistic-2.0", "artistic", 3, 0.9, "artistic licen[cs]e (?:version |v )?2 0"),
    ("bsl-1.0", "boost", 3, 0.9, "boost software licen[cs]e (?:version |v )?1 0"),
    ("ofl-1.1", "font", 3, 0.9, "(?:sil )?open font licen[cs]e (?:version |v )?1 1"),
    ("cc-by-4.0", "cc by", 3, 0.9, "cc by 4 0"),
    ("cc-by-3.0", "cc by", 3, 0.9, "cc by 3 0"),
    ("cc-by-2.0", "cc by", 3, 0.9, "cc by 2 [05]"),
    ("cc-by-sa-4.0", "cc by", 3, 0.9, "cc by sa 4 0"),
    ("cc-by-sa-3.0", "cc by", 3, 0.9, "cc by sa 3 0"),
    ("cc-by-nc-4.0", "cc by", 3, 0.9, "cc by nc 4 0"),
    ("cc-by-nc-3.0", "cc by", 3, 0.9, "cc by nc 3 0"),
    ("cc-by-nd-4.0", "cc by", 3, 0.9, "cc by nd 4 0"),
    ("cc-by-nc-sa-4.0", "cc by", 3, 0.9, "cc by nc sa 4 0"),
    ("cc-by-nc-sa-3.0", "cc by", 3, 0.9, "cc by nc sa 3 0"),
    ("cc-by-nc-nd-4.0", "cc by", 3, 0.9, "cc by nc nd 4 0"),
    ("cc-by-nc-nd-3.0", "cc by", 3, 0.9, "cc by nc nd 3 0"),
    ("bsd-2-clause", "clause", 3, 0.9, "(?:bsd 2 clause|2 clause bsd|two clause bsd)(?: licen[cs]e)?"),
    ("bsd-3-clause", "clause", 3, 0.9, "(?:bsd 3 clause|3 clause bsd|three clause bsd)(?: licen[cs]e)?"),
    ("bsd-4-clause", "clause", 3, 0.9, "(?:bsd 4 clause|4 clause bsd|four clause bsd)(?: licen[cs]e)?"),
    # References
    ("mit", "mit", 2, 0.9, "(?:released|licensed|distributed|available|published) under (?:the )?(?:terms of the )?mit(?: x11)? licen[cs]e"),
    ("bsd", "bsd", 2, 0.9, "(?:released|licensed|distributed|available|published) under (?:the |a )?(?:terms of the )?bsd(?: style)? licen[cs]e"),
    ("gpl", "general", 2, 0.85, "(?:released|licensed|distributed|available|published) under (?:the )?(?:terms of the )?(?:gnu )?general public licen[cs]e"),
    ("gpl", "gpl", 2, 0.85, "(?:released|licensed|distributed|available|published) under (?:the )?(?:terms of the )?(?:gnu )?gpl"),
    ("lgpl", "lgpl", 2, 0.85, "(?:released|licensed|distributed|available|published) under (?:the )?(?:terms of the )?(?:gnu )?lgpl"),
    ("apache", "apache", 2, 0.85, "(?:released|licensed|distributed|available|published) under (?:the )?(?:terms of the )?apache licen[cs]e"),
    ("cc", "creative", 2, 0.7, "(?:released|licensed|distributed|available|published) under (?:a |the )?creative commons(?: licen[cs]e)?"),
    ("mit", "mit", 2, 0.8, "see (?:the )?licen[cs]e file for (?:the )?(?:full )?mit(?: licen[cs]e)?"),
    ("license-file", "licen", 2, 0.4, "see (?:the )?(?:accompanying )?(?:file )?licen[cs]e(?: txt| md)? (?:file )?for (?:more )?(?:details|information|terms)"),
    ("license-file", "directory", 2, 0.4, "a copy of the licen[cs]e (?:is|can be found) (?:included )?in the (?:root|top level) (?:source )?directory"),
    ("dual", "dual", 2, 0.6, "dual licensed under (?:the )?(?:mit|gpl|apache|bsd|lgpl)"),
    # Bare names
    ("gpl", "general", 1, 0.6, "gnu general public licen[cs]e"),
    ("gpl", "gpl", 1, 0.6, "(?:gnu )?gpl"),
    ("lgpl", "lgpl", 1, 0.6, "(?:gnu )?lgpl"),
    ("lgpl", "general", 1, 0.6, "gnu (?:lesser|library) general public licen[cs]e"),
    ("agpl", "agpl", 1, 0.6, "(?:gnu )?agpl"),
    ("agpl", "affero", 1, 0.6, "(?:gnu )?affero general public licen[cs]e"),
    ("gfdl", "documentation", 1, 0.6, "gnu free documentation licen[cs]e"),
    ("apache", "apache", 1, 0.6, "apache(?: software)? licen[cs]e"),
    ("mit", "mit", 1, 0.6, "(?:the )?mit(?: x11)? licen[cs]e"),
    ("mit", "expat", 1, 0.6, "expat licen[cs]e"),
    ("bsd", "bsd", 1, 0.6, "bsd(?: style)? licen[cs]e"),
    ("bsd-2-clause", "bsd", 1, 0.6, "(?:simplified bsd|freebsd) licen[cs]e"),
    ("bsd-3-clause", "bsd", 1, 0.6, "(?:new|modified|revised) bsd licen[cs]e"),
    ("isc", "isc", 1, 0.6, "isc licen[cs]e"),
    ("mpl", "mozilla", 1, 0.6, "mozilla public licen[cs]e"),
    ("epl", "eclipse", 1, 0.6, "eclipse public licen[cs]e"),
    ("cddl", "cddl", 1, 0.6, "cddl"),
    ("eupl", "european", 1, 0.6, "european union public licen[cs]e"),
    ("artistic", "artistic", 1, 0.6, "artistic licen[cs]e"),
    ("boost", "boost", 1, 0.6, "boost software licen[cs]e"),
    ("zlib", "zlib", 1, 0.6, "zlib(?: libpng)? licen[cs]e"),
    ("unlicense", "unlicense", 1, 0.6, "(?:the )?unlicense"),
    ("wtfpl", "wtfpl", 1, 0.6, "wtfpl"),
    ("postgresql", "postgresql", 1, 0.6, "postgresql licen[cs]e"),
    ("psf", "python", 1, 0.6, "python software foundation licen[cs]e"),
    ("php", "php", 1, 0.6, "php licen[cs]e"),
    ("ofl", "font", 1, 0.6, "(?:sil )?open font licen[cs]e"),
    ("ms-pl", "microsoft", 1, 0.6, "microsoft public licen[cs]e"),
    ("ms-rl", "microsoft", 1, 0.6, "microsoft reciprocal licen[cs]e"),
    ("odbl", "database", 1, 0.6, "open database licen[cs]e"),
    ("cc0", "cc0", 1, 0.6, "cc0"),
    ("cc-by", "cc by", 1, 0.6, "cc by"),
    ("cc-by", "attribution", 1, 0.6, "creative commons attribution(?: licen[cs]e)?"),
    ("cc-by-sa", "cc by", 1, 0.6, "cc by sa"),
    ("cc-by-nc", "cc by", 1, 0.6, "cc by nc"),
    ("cc-by-nd", "cc by", 1, 0.6, "cc by nd"),
    ("cc-by-nc-sa", "cc by", 1, 0.6, "cc by nc sa"),
    ("cc-by-nc-nd", "cc by", 1, 0.6, "cc by nc nd"),
    ("public-domain", "domain", 1, 0.5, "in the public domain"),
]
