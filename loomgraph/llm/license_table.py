"""Signature rules of licenses, each written by hand, over normalised text.

Every entry is (label, pattern, keywords); a text must hold one of the keywords for the
pattern to run. Within a table, entries that come first rank higher. Fixed values.
"""

from __future__ import annotations

V = r"(?:version |v ?|ver )?"

# fixed values: sentences of license texts and notices, which stand for a license alone
SENTENCES = [
    ("mit", r"permission is hereby granted free of charge to any person obtaining a copy of this software", ["permission is hereby granted"]),
    ("mit", r"the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software", ["permission notice shall"]),
    ("mit", r"to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute", ["deal in the software"]),
    ("x11", r"except as contained in this notice the name of the x consortium shall not be used", ["x consortium"]),
    ("isc", r"permission to use copy modify and or distribute this software for any purpose with or without fee", ["permission to use copy"]),
    ("isc", r"the author disclaims all warranties with regard to this software", ["author disclaims"]),
    ("hpnd", r"permission to use copy modify and distribute this software and its documentation for any purpose and without fee", ["and its documentation"]),
    ("bsd", r"redistribution and use in source and binary forms with or without modification are permitted", ["redistribution and use"]),
    ("bsd", r"redistributions of source code must retain the above copyright notice", ["redistributions of source"]),
    ("bsd", r"redistributions in binary form must reproduce the above copyright notice", ["redistributions in binary"]),
    ("bsd-3-clause", r"neither the name of (?:the )?[^ ]+(?: [^ ]+){0,8} nor the names of its contributors may be used to endorse", ["nor the names of"]),
    ("bsd-4-clause", r"all advertising materials mentioning features or use of this software must display", ["advertising materials"]),
    ("bsd-protection", r"this software is provided by the copyright holders and contributors as is", ["copyright holders and contributors"]),
    ("gpl", r"free software you can redistribute it and or modify it under the terms of the gnu general public license", ["free software you can"]),
    ("gpl", r"you should have received a copy of the gnu general public license", ["should have received"]),
    ("gpl", r"this program is distributed in the hope that it will be useful but without any warranty", ["hope that it will be useful"]),
    ("gpl", r"the licenses for most software are designed to take away your freedom to share and change it", ["freedom to share"]),
    ("gpl-3.0", r"the gnu general public license is a free copyleft license for software and other kinds of works", ["copyleft license for"]),
    ("lgpl", r"you should have received a copy of the gnu (?:lesser|library) general public license", ["should have received"]),
    ("lgpl", r"this library is free software you can redistribute it and or modify it", ["library is free software"]),
    ("lgpl-2.1", r"this is the first released version of the lesser gpl", ["version of the lesser"]),
    ("agpl-3.0", r"you should have received a copy of the gnu affero general public license", ["affero"]),
    ("agpl-3.0", r"cooperation with the community in the case of network server software", ["network server software"]),
    ("gfdl", r"permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license", ["modify this document"]),
    ("gfdl", r"with no invariant sections no front cover texts and no back cover texts", ["invariant sections"]),
    ("apache", r"you may not use this file except in compliance with the license", ["except in compliance"]),
    ("apache-2.0", r"unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis", ["agreed to in writing"]),
    ("apache-2.0", r"licensed to the apache software foundation asf under one or more contributor license agreements", ["apache software foundation"]),
    ("apache-1.1", r"this product includes software developed by the apache software foundation", ["apache software foundation"]),
    ("mpl-2.0", r"this source code form is subject to the terms of the mozilla public license", ["source code form"]),
    ("mpl-2.0", r"if a copy of the mpl was not distributed with this file you can obtain one at", ["copy of the mpl"]),
    ("mpl-1.1", r"the contents of this file are subject to the mozilla public license", ["contents of this file"]),
    ("epl-1.0", r"the accompanying program is provided under the terms of this eclipse public license", ["accompanying program"]),
    ("epl-2.0", r"this program and the accompanying materials are made available under the terms of the eclipse public license", ["accompanying materials"]),
    ("cddl", r"the contents of this file are subject to the terms of the common development and distribution license", ["contents of this file"]),
    ("cpl", r"the accompanying program is provided under the terms of this common public license", ["accompanying program"]),
    ("artistic", r"the intent of this document is to state the conditions under which a package may be copied", ["intent of this document"]),
    ("artistic-2.0", r"this license establishes the terms under which a given free software package may be copied modified distributed", ["given free software package"]),
    ("zlib", r"this software is provided as is without any express or implied warranty in no event will the authors be held liable", ["in no event will the authors"]),
    ("zlib", r"altered source versions must be plainly marked as such", ["altered source versions"]),
    ("libpng", r"the png reference library is supplied as is", ["png reference library"]),
    ("bsl-1.0", r"permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation", ["person or organization"]),
    ("busl-1.1", r"the licensor hereby grants you the right to copy modify create derivative works redistribute and make non production use", ["non production use"]),
    ("busl-1.1", r"change date(?: [^ ]+){1,4} change license", ["change date"]),
    ("sspl-1.0", r"if you make the functionality of the program or a modified version available to third parties as a service", ["available to third parties as"]),
    ("elastic-2.0", r"you may not provide the software to third parties as a hosted or managed service", ["hosted or managed"]),
    ("commons-clause", r"without limiting other conditions in the license the grant of rights under the license will not include .{0,40}the right to sell", ["right to sell"]),
    ("unlicense", r"this is free and unencumbered software released into the public domain", ["unencumbered"]),
    ("unlicense", r"anyone is free to copy modify publish use compile sell or distribute this software", ["anyone is free to copy"]),
    ("wtfpl", r"everyone is permitted to copy and distribute verbatim or modified copies of this license document", ["verbatim or modified"]),
    ("cc0-1.0", r"to the extent possible under law (?:the )?[^ ]+(?: [^ ]+){0,10} waived all copyright and related or neighboring rights", ["neighboring rights"]),
    ("cc0-1.0", r"the person who associated a work with this deed has dedicated the work to the public domain", ["with this deed"]),
    ("cc-by", r"you must give appropriate credit provide a link to the license and indicate if changes were made", ["appropriate credit"]),
    ("cc-by-sa", r"if you remix transform or build upon the material you must distribute your contributions under the same license", ["under the same license"]),
    ("cc-by-nc", r"you may not use the material for commercial purposes", ["material for commercial"]),
    ("cc-by-nd", r"if you remix transform or build upon the material you may not distribute the modified material", ["modified material"]),
    ("psf-2.0", r"psf hereby grants licensee a nonexclusive royalty free world wide license", ["psf hereby"]),
    ("openssl", r"this product includes software developed by the openssl project", ["openssl project"]),
    ("ssleay", r"this product includes cryptographic software written by eric young", ["cryptographic software"]),
    ("php-3.0", r"this product includes php software freely available from", ["php software"]),
    ("ofl-1.1", r"this font software is licensed under the sil open font license", ["font software"]),
    ("ofl-1.1", r"the font software may be sold as part of a larger software package", ["font software may"]),
    ("odbl-1.0", r"this database is made available under the open database license", ["open database"]),
    ("ms-pl", r"if you use the software you accept this license if you do not accept the license do not use the software", ["accept this license"]),
    ("cecill", r"this software is governed by the cecill(?: b| c)? license under french law", ["under french law"]),
    ("eupl", r"this european union public licence the eupl applies to the work", ["the eupl applies"]),
    ("openrail", r"you agree not to use the model or derivatives of the model in any way that violates", ["derivatives of the model"]),
    ("json", r"the software shall be used for good not evil", ["good not evil"]),
    ("beerware", r"if we meet some day and you think this stuff is worth it you can buy me a beer", ["buy me a beer"]),
    ("ncsa", r"neither the names of(?: [^ ]+){1,12} nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior", ["neither the names of"]),
    ("unicode", r"permission is hereby granted free of charge to any person obtaining a copy of the unicode data files", ["unicode data files"]),
    ("tcl", r"the authors hereby grant permission to use copy modify distribute and license this software and its documentation for any purpose", ["hereby grant permission"]),
    ("public-domain", r"(?:dedicated to|released into|is in|placed in) the public domain", ["public domain"]),
    ("public-domain", r"the author (?:hereby )?disclaims copyright to this source code", ["disclaims copyright"]),
    ("public-domain", r"no copyright is claimed", ["copyright is claimed"]),
    ("all-rights-reserved", r"all rights reserved", ["all rights reserved"]),
    ("copyright", r"copyright (?:c )?(?:19|20)\d\d", ["copyright"]),
    ("copyright", r"c (?:19|20)\d\d by", [" c 19", " c 20"]),
    ("proprietary", r"proprietary and confidential", ["proprietary"]),
    ("proprietary", r"for internal use only", ["internal use"]),
    ("proprietary", r"may not be (?:copied|reproduced) without (?:prior )?(?:written )?permission", ["may not be"]),
    ("proprietary", r"unauthorized (?:copying|reproduction|use|distribution)(?: or (?:copying|reproduction|use|distribution))?(?: of this (?:file|material|document))? .{0,30}(?:strictly )?prohibited", ["unauthorized"]),
    ("proprietary", r"this (?:software|file|document) contains trade secrets", ["trade secrets"]),
    ("proprietary", r"no part of this (?:publication|document|work|book) may be reproduced", ["may be reproduced"]),
    ("non-commercial", r"(?:for|to) non ?commercial (?:use|purposes)(?: only)?", ["commercial"]),
    ("non-commercial", r"not for (?:commercial use|resale)", ["commercial use", "resale"]),
    ("academic", r"for (?:academic|educational|research)(?: and (?:academic|educational|research))? (?:use|purposes) only", ["purposes only", "use only"]),
    ("evaluation", r"for evaluation (?:purposes )?only", ["evaluation"]),
    ("as-is", r"provided as is without (?:any )?(?:express or implied )?warrant(?:y|ies)", ["as is"]),
    ("as-is", r"without warranties or conditions of any kind either express or implied", ["conditions of any kind"]),
    ("as-is", r"the implied warranties of merchantability and fitness for a particular purpose", ["merchantability"]),
    ("source-available", r"source available license", ["source available"]),
    ("free-reuse", r"free to (?:use|copy|share)(?: and (?:use|copy|share|modify|redistribute))* (?:this (?:work|text|file|software)|with attribution)", ["free to "]),
]

# fixed values: addresses that name a license (dots, slashes and dashes are blanks)
ADDRESSES = [
    ("apache-2.0", r"apache org licenses license 2 0", ["apache org"]),
    ("apache-1.1", r"apache org licenses license 1 1", ["apache org"]),
    ("agpl-3.0", r"gnu org licenses agpl(?: 3 0)?", ["gnu org"]),
    ("lgpl-2.1", r"gnu org licenses (?:old licenses )?lgpl 2 1", ["gnu org"]),
    ("lgpl-3.0", r"gnu org licenses lgpl 3 0", ["gnu org"]),
    ("lgpl", r"gnu org licenses lgpl", ["gnu org"]),
    ("gpl-2.0", r"gnu org licenses (?:old licenses )?gpl 2 0", ["gnu org"]),
    ("gpl-3.0", r"gnu org licenses gpl 3 0", ["gnu org"]),
    ("gpl", r"gnu org licenses(?: gpl)?", ["gnu org"]),
    ("gfdl", r"gnu org licenses fdl", ["gnu org"]),
    ("mit", r"opensource org licenses? mit(?: license)?", ["opensource org"]),
    ("bsd-2-clause", r"opensource org licenses? bsd 2 clause", ["opensource org"]),
    ("bsd-3-clause", r"opensource org licenses? bsd 3 clause", ["opensource org"]),
    ("isc", r"opensource org licenses? isc", ["opensource org"]),
    ("osi", r"opensource org licenses?", ["opensource org"]),
    ("mpl-2.0", r"mozilla org mpl 2 0", ["mozilla org"]),
    ("mpl-1.1", r"mozilla org mpl(?: mpl)? 1 1", ["mozilla org"]),
    ("mpl", r"mozilla org mpl", ["mozilla org"]),
    ("epl-1.0", r"eclipse org legal epl v10", ["eclipse org"]),
    ("epl-2.0", r"eclipse org legal epl (?:v20|2 0)", ["eclipse org"]),
    ("bsl-1.0", r"boost org license 1 0", ["boost org"]),
    ("unlicense", r"unlicense org", ["unlicense"]),
    ("wtfpl", r"wtfpl net", ["wtfpl"]),
    ("ofl-1.1", r"scripts sil org ofl", ["sil org"]),
    ("cc0-1.0", r"creativecommons org publicdomain zero 1 0", ["creativecommons org"]),
    ("public-domain", r"creativecommons org publicdomain mark 1 0", ["creativecommons org"]),
    ("cc-by-nc-nd", r"creativecommons org licenses by nc nd [1-4] [05]", ["creativecommons org"]),
    ("cc-by-nc-sa", r"creativecommons org licenses by nc sa [1-4] [05]", ["creativecommons org"]),
    ("cc-by-nc", r"creativecommons org licenses by nc [1-4] [05]", ["creativecommons org"]),
    ("cc-by-nd", r"creativecommons org licenses by nd [1-4] [05]", ["creativecommons org"]),
    ("cc-by-sa", r"creativecommons org licenses by sa [1-4] [05]", ["creativecommons org"]),
    ("cc-by-4.0", r"creativecommons org licenses by 4 0", ["creativecommons org"]),
    ("cc-by-3.0", r"creativecommons org licenses by 3 0", ["creativecommons org"]),
    ("cc-by", r"creativecommons org licenses by", ["creativecommons org"]),
    ("odbl-1.0", r"opendatacommons org licenses odbl", ["opendatacommons"]),
    ("odc-by-1.0", r"opendatacommons org licenses by", ["opendatacommons"]),
    ("pddl-1.0", r"opendatacommons org licenses pddl", ["opendatacommons"]),
    ("eupl", r"joinup ec europa eu .{0,40}eupl", ["europa eu"]),
    ("cecill", r"cecill info", ["cecill"]),
    ("psf-2.0", r"python org psf license", ["python org"]),
]

# fixed values: names of licenses
NAMES = [
    ("agpl-3.0", rf"(?:gnu )?affero general public license(?: {V}3)?(?: 0)?", ["affero"]),
    ("lgpl-2.0", r"(?:gnu )?library general public license (?:version |v )?2(?: 0)?(?! 1)", ["library general"]),
    ("lgpl-2.1", r"(?:gnu )?(?:lesser|library) general public license (?:version |v )?2(?: 1| 0)?", ["lesser", "library general"]),
    ("lgpl-3.0", r"(?:gnu )?lesser general public license (?:version |v )?3(?: 0)?", ["lesser"]),
    ("lgpl", r"(?:gnu )?(?:lesser|library) general public license", ["lesser", "library general"]),
    ("gpl-1.0", r"gnu general public license (?:version |v )1(?: 0)?", ["gnu general"]),
    ("gpl-2.0", r"gnu general public license (?:version |v )?2(?: 0)?", ["gnu general"]),
    ("gpl-3.0", r"gnu general public license (?:version |v )?3(?: 0)?", ["gnu general"]),
    ("gpl-classpath", r"gnu classpath exception|gpl with (?:the )?classpath exception", ["classpath"]),
    ("gpl", r"(?:the )?general public license", ["general public"]),
    ("gfdl", r"gnu free documentation license", ["free documentation"]),
    ("apache-1.1", rf"apache (?:software )?license {V}1 [01]", ["apache"]),
    ("apache-2.0", rf"apache (?:software )?license {V}2(?: 0)?", ["apache"]),
    ("apache", r"apache software license", ["apache software"]),
    ("cc0-1.0", r"(?:cc0|cc zero|creative commons zero)(?: 1 0)?(?: universal)?", ["cc0", "cc zero", "commons zero"]),
    ("cc-by-nc-nd", r"(?:cc by nc nd|creative commons attribution noncommercial no ?deriv\w*)(?: [1-4] [05])?", ["cc by", "commons"]),
    ("cc-by-nc-sa", r"(?:cc by nc sa|creative commons attribution noncommercial share ?alike)(?: [1-4] [05])?", ["cc by", "commons"]),
    ("cc-by-nc", r"(?:cc by nc|creative commons attribution non ?commercial)(?: [1-4] [05])?", ["cc by", "commons"]),
    ("cc-by-nd", r"(?:cc by nd|creative commons attribution no ?deriv\w*)(?: [1-4] [05])?", ["cc by", "commons"]),
    ("cc-by-sa", r"(?:cc by sa|creative commons attribution share ?alike)(?: [1-4] [05])?", ["cc by", "commons"]),
    ("cc-by-4.0", r"(?:cc by|creative commons attribution)(?: international)? 4 0", ["cc by", "commons"]),
    ("cc-by-3.0", r"(?:cc by|creative commons attribution)(?: unported)? 3 0", ["cc by", "commons"]),
    ("cc-by-2.0", r"(?:cc by|creative commons attribution) 2 [05]", ["cc by", "commons"]),
    ("cc-by", r"(?:cc by|creative commons attribution)", ["cc by", "commons attribution"]),
    ("cc", r"creative commons licen[cs]e", ["creative commons"]),
    ("mit", r"(?:mit|expat) license", ["mit license", "expat"]),
    ("mit-0", r"mit no attribution", ["mit no"]),
    ("mit-modern", r"mit style license|modern mit license", ["mit style", "modern mit"]),
    ("bsd-0-clause", r"(?:bsd zero clause|zero clause bsd|0bsd)(?: license)?", ["zero clause", "0bsd"]),
    ("bsd-1-clause", r"bsd 1 clause(?: license)?", ["bsd 1"]),
    ("bsd-2-clause", r"(?:bsd 2 clause|two clause bsd|simplified bsd|freebsd)(?: license)?", ["bsd"]),
    ("bsd-3-clause", r"(?:bsd 3 clause|three clause bsd|new bsd|modified bsd|revised bsd)(?: license)?", ["bsd"]),
    ("bsd-4-clause", r"(?:bsd 4 clause|four clause bsd|original bsd)(?: license)?", ["bsd"]),
    ("bsd", r"(?:berkeley software distribution|bsd)(?: style)? license", ["bsd", "berkeley"]),
    ("isc", r"isc license|internet systems consortium license", ["isc license", "internet systems"]),
    ("hpnd", r"historical permission notice and disclaimer", ["historical permission"]),
    ("mpl-1.0", rf"mozilla public license {V}1 0", ["mozilla"]),
    ("mpl-1.1", rf"mozilla public license {V}1 1", ["mozilla"]),
    ("mpl-2.0", rf"mozilla public license {V}2(?: 0)?", ["mozilla"]),
    ("mpl", r"mozilla public license", ["mozilla"]),
    ("npl-1.1", r"netscape public license", ["netscape"]),
    ("epl-1.0", rf"eclipse public license {V}1(?: 0)?", ["eclipse"]),
    ("epl-2.0", rf"eclipse public license {V}2(?: 0)?", ["eclipse"]),
    ("epl", r"eclipse public license", ["eclipse"]),
    ("edl-1.0", r"eclipse distribution license", ["eclipse"]),
    ("eupl-1.1", rf"european union public licen[cs]e {V}1 1", ["european union"]),
    ("eupl-1.2", rf"european union public licen[cs]e {V}1 2", ["european union"]),
    ("eupl", r"european union public licen[cs]e", ["european union"]),
    ("cddl-1.1", rf"common development and distribution license(?: cddl)? {V}1 1", ["common development"]),
    ("cddl", r"common development and distribution license", ["common development"]),
    ("cpal-1.0", r"common public attribution license", ["common public"]),
    ("cpl", r"common public license", ["common public"]),
    ("artistic-2.0", rf"artistic license {V}2(?: 0)?", ["artistic"]),
    ("artistic", r"(?:clarified )?artistic license", ["artistic"]),
    ("zlib", r"zlib(?: libpng)? license", ["zlib"]),
    ("libpng", r"libpng license", ["libpng"]),
    ("bsl-1.0", r"boost software license", ["boost"]),
    ("busl-1.1", r"business source license", ["business source"]),
    ("fsl-1.1", r"functional source license", ["functional source"]),
    ("sspl-1.0", r"server side public license", ["server side"]),
    ("elastic-2.0", r"elastic license(?: 2 0)?", ["elastic"]),
    ("commons-clause", r"commons clause(?: license)?", ["commons clause"]),
    ("polyform", r"polyform (?:noncommercial|small business|shield|strict|perimeter) license", ["polyform"]),
    ("unlicense", r"(?:the )?unlicense", ["unlicense"]),
    ("wtfpl", r"do what the \w+ you want to public license|wtfpl", ["what the", "wtfpl"]),
    ("psf-2.0", r"python software foundation license", ["python"]),
    ("zpl-2.1", r"zope public license", ["zope"]),
    ("postgresql", r"postgresql license", ["postgresql"]),
    ("openssl", r"openssl license", ["openssl"]),
    ("php-3.0", r"php license", ["php"]),
    ("ruby", r"ruby license", ["ruby"]),
    ("lppl-1.3c", r"latex project public license", ["latex project"]),
    ("vim", r"vim license", ["vim license"]),
    ("x11", r"x11 license", ["x11"]),
    ("curl", r"curl license", ["curl license"]),
    ("ftl", r"freetype (?:project )?license", ["freetype"]),
    ("ijg", r"independent jpeg group license", ["jpeg group"]),
    ("icu", r"icu license", ["icu license"]),
    ("unicode", r"unicode license(?: agreement)?", ["unicode license"]),
    ("ncsa", r"(?:university of illinois )?ncsa (?:open source )?license", ["ncsa"]),
    ("ofl-1.1", r"sil open font license", ["open font"]),
    ("odbl-1.0", r"open database license|open data commons open database", ["open database"]),
    ("odc-by-1.0", r"open data commons attribution", ["open data commons"]),
    ("pddl-1.0", r"public domain dedication and license", ["public domain"]),
    ("cdla-permissive", r"community data license agreement permissive", ["community data"]),
    ("cdla-sharing", r"community data license agreement sharing", ["community data"]),
    ("ogl-uk", r"open government licen[cs]e", ["open government"]),
    ("afl-3.0", r"academic free license", ["academic free"]),
    ("ecl-2.0", r"educational community license", ["educational community"]),
    ("osl-3.0", r"open software license", ["open software"]),
    ("ms-pl", r"microsoft public license", ["microsoft"]),
    ("ms-rl", r"microsoft reciprocal license", ["microsoft"]),
    ("ms-eula", r"microsoft software license terms", ["microsoft"]),
    ("cecill-b", r"cecill b(?: license)?", ["cecill"]),
    ("cecill-c", r"cecill c(?: license)?", ["cecill"]),
    ("cecill", r"cecill(?: license)?", ["cecill"]),
    ("mulan-2.0", r"mulan permissive software license", ["mulan"]),
    ("mulan-publ", r"mulan public license", ["mulan"]),
    ("upl-1.0", r"universal permissive license", ["universal permissive"]),
    ("ipl-1.0", r"ibm public license", ["ibm"]),
    ("apsl-2.0", r"apple public source license", ["apple public"]),
    ("sissl", r"sun industry standards source license", ["sun industry"]),
    ("spl-1.0", r"sun public license", ["sun public"]),
    ("intel-acpi", r"intel acpi software license", ["intel acpi"]),
    ("nvidia-eula", r"nvidia (?:software )?license agreement", ["nvidia"]),
    ("oracle-otn", r"oracle technology network license", ["oracle technology"]),
    ("bcl", r"oracle binary code license|sun binary code license", ["binary code license"]),
    ("qpl-1.0", r"q public license", ["q public"]),
    ("rpl-1.5", r"reciprocal public license", ["reciprocal public"]),
    ("sleepycat", r"sleepycat license", ["sleepycat"]),
    ("tcl", r"tcl tk license|tcl license", ["tcl"]),
    ("w3c", r"w3c (?:software )?(?:notice and )?license", ["w3c"]),
    ("watcom-1.0", r"sybase open watcom public license", ["watcom"]),
    ("xfree86-1.1", r"xfree86 license", ["xfree86"]),
    ("blueoak-1.0.0", r"blue oak model license", ["blue oak"]),
    ("hippocratic", r"hippocratic license", ["hippocratic"]),
    ("llama", r"llama(?: [23](?: \d)?)? community license(?: agreement)?", ["community license"]),
    ("gemma", r"gemma terms of use", ["gemma terms"]),
    ("openrail", r"(?:creativeml )?open ?rail(?: m)?(?: license)?", ["openrail", "open rail"]),
    ("eula", r"end user license agreement", ["end user license"]),
]

# fixed values: abbreviations that name a license by themselves
SHORT = [
    ("agpl-3.0", rf"agpl ?{V}3(?: 0)?(?: only| or later)?", ["agpl"]),
    ("lgpl-2.0", rf"lgpl ?{V}2(?: 0|(?! \d))(?: only| or later)?", ["lgpl"]),
    ("lgpl-2.1", rf"lgpl ?{V}2 1(?: only| or later)?", ["lgpl"]),
    ("lgpl-3.0", rf"lgpl ?{V}3(?: 0|(?! \d))(?: only| or later)?", ["lgpl"]),
    ("gpl-1.0", rf"gpl ?{V}1(?: 0|(?! \d))(?: only| or later)?", ["gpl"]),
    ("gpl-2.0", rf"gpl ?{V}2(?: 0|(?! \d))(?: only| or later)?", ["gpl"]),
    ("gpl-3.0", rf"gpl ?{V}3(?: 0|(?! \d))(?: only| or later)?", ["gpl"]),
    ("mpl-1.1", rf"mpl ?{V}1 1", ["mpl"]),
    ("mpl-2.0", rf"mpl ?{V}2(?: 0|(?! \d))", ["mpl"]),
    ("apache-2.0", rf"apache {V}2 0", ["apache"]),
    ("apache-2.0", r"asl 2 0", ["asl 2"]),
    ("gfdl", r"gfdl(?: 1 [123])?", ["gfdl"]),
    ("sspl-1.0", rf"sspl(?: {V}1(?: 0)?)?", ["sspl"]),
    ("cddl", r"cddl(?: 1 [01])?", ["cddl"]),
    ("eupl-1.2", r"eupl 1 2", ["eupl"]),
    ("eupl", r"eupl", ["eupl"]),
    ("odbl-1.0", r"odbl(?: 1 0)?", ["odbl"]),
    ("lppl-1.3c", r"lppl(?: 1 3c?)?", ["lppl"]),
    ("agpl", r"agpl", ["agpl"]),
    ("lgpl", r"lgpl", ["lgpl"]),
    ("gpl", r"gpl", ["gpl"]),
]

# fixed values: identifiers that mean a license only behind a word that says so
IDENTIFIERS = [
    ("mit-0", r"mit 0", [" mit 0 "]),
    ("mit", r"mit", [" mit "]),
    ("isc", r"isc", [" isc "]),
    ("apache-1.1", r"apache 1 1", ["apache"]),
    ("apache-2.0", rf"apache ?{V}2", ["apache"]),
    ("apache", r"apache", ["apache"]),
    ("mpl", rf"mpl(?! {V}\d)", [" mpl "]),
    ("zlib", r"zlib", ["zlib"]),
    ("bsl-1.0", r"bsl 1 0", [" bsl "]),
    ("busl-1.1", r"busl 1 1", ["busl"]),
    ("bsd-3-clause", r"bsd 3", [" bsd 3 "]),
    ("bsd-2-clause", r"bsd 2", [" bsd 2 "]),
    ("bsd", r"bsd", [" bsd "]),
    ("epl-1.0", r"epl 1 0", [" epl "]),
    ("epl-2.0", r"epl 2 0", [" epl "]),
    ("ofl-1.1", r"ofl(?: 1 1)?", [" ofl "]),
    ("psf-2.0", r"psf 2 0", [" psf "]),
    ("zpl-2.1", r"zpl 2 1", [" zpl "]),
    ("artistic-2.0", r"artistic 2 0", ["artistic"]),
    ("ncsa", r"ncsa", ["ncsa"]),
    ("afl-3.0", r"afl 3 0", [" afl "]),
    ("osl-3.0", r"osl 3 0", [" osl "]),
    ("ecl-2.0", r"ecl 2 0", [" ecl "]),
    ("ms-pl", r"ms pl", [" ms pl "]),
    ("ms-rl", r"ms rl", [" ms rl "]),
    ("upl-1.0", r"upl 1 0", [" upl "]),
    ("x11", r"x11", ["x11"]),
    ("hpnd", r"hpnd", ["hpnd"]),
    ("w3c", r"w3c", ["w3c"]),
    ("postgresql", r"postgresql", ["postgresql"]),
    ("curl", r"curl", [" curl "]),
    ("vim", r"vim", [" vim "]),
    ("ruby", r"ruby", [" ruby "]),
    ("php-3.0", r"php 3 0[01]?", [" php "]),
    ("json", r"json", [" json "]),
    ("beerware", r"beerware", ["beerware"]),
    ("unicode", r"unicode dfs 201[56]|unicode 3 0", ["unicode"]),
    ("cecill", r"cecill 2 [01]", ["cecill"]),
    ("blueoak-1.0.0", r"blueoak 1 0 0", ["blueoak"]),
    ("public-domain", r"public domain", ["public domain"]),
    ("proprietary", r"(?:proprietary|commercial|closed source)", ["proprietary", "commercial", "closed source"]),
    ("all-rights-reserved", r"unlicensed|none", ["unlicensed", " none "]),
]
#: What stands before an identifier.
AFTER = r"(?:spdx license identifier|licen[cs]ed?(?: (?:is|type|name))?(?: under)?(?: the)?) "
#: What before a name says that it is meant as the license of this text: weight, rank, form.
CONTEXTS = [
    (1.0, 6, r"spdx license identifier "),
    (1.0, 5, r"(?:this (?:work|text|file|software|program|page|article|content|dataset)) is (?:under|licensed under|subject to) (?:the )?"),
    (1.0, 4, r"(?:released|licensed|distributed|available|published|redistribute it(?: and or modify it)?|covered|provided) under (?:the )?(?:terms of )?(?:the )?(?:a )?"),
    (0.8, 3, r"licen[cs]e (?:is |type |name )?(?:the )?"),
]
