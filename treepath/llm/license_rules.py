"""Signature rules of the license scan, written by hand.

A rule is a regular expression over lower-case words one space apart. The literal in square brackets is its keyword:
every match holds it, and a text without it is not tried. Of a family, identifiers name it after an SPDX tag, bodies are
sentences of the license's own text, titles are its names.
"""

from __future__ import annotations

#: Label, identifiers, titles, bodies.
FAMILIES = (
    ("mit", "mit", ("[mit licen](?:s|c)e", "[expat] licen(?:s|c)e", "licen(?:s|c)e [mit]"), ("permission is [hereby granted free of charge] to any person obtaining a copy of this software", "the above copyright notice and this [permission notice shall be included] in all copies or substantial portions", "[in no event shall the authors] or copyright holders be liable for any claim")),
    ("mit-0", "mit 0", ("[mit no attribution]", "[mit 0] licen(?:s|c)e"), ()),
    ("x11", "x11", ("[x11] licen(?:s|c)e", "[mit x11]"), ("except as contained in this notice the name of the [x consortium] shall not be used",)),
    ("isc", "isc", ("[isc licen](?:s|c)e", "[internet systems consortium]"), ("permission to use copy modify and or [distribute this software for any purpose] with or without fee is hereby granted",)),
    ("bsd", "bsd", ("[bsd licen](?:s|c)e", "[bsd] style licen(?:s|c)e", "[bsd] (?:2|3|4) clause", "(?:2|3|4|two|three|four) [clause bsd]", "(?:new|modified|simplified|revised) [bsd]", "[berkeley software distribution]"), ("[redistributions of source code] must retain the above copyright notice", "[redistributions in binary form] must reproduce the above copyright notice", "neither the name of (?:\\S+ ){1,8}nor the names of its contributors may be used to [endorse or promote products]", "[redistribution and use in source and binary forms] with or without modification are permitted")),
    ("0bsd", "0bsd", ("[zero clause bsd]", "[0bsd]"), ()),
    ("apache", "apache", ("[apache licen](?:s|c)e", "[apache software licen](?:s|c)e", "[apache] (?:version |v)?2(?: 0)?", "[asl 2 0]"), ("[unless required by applicable law] or agreed to in writing software distributed under the licen(?:s|c)e is distributed on an as is basis", "[www apache org licenses]", "[you may not use this file except in compliance] with the licen(?:s|c)e")),
    ("gpl", "gpl", ("[gnu general public licen](?:s|c)e", "[gnu gpl]", "[gpl] (?:version |v ?)(?:1|2|3)", "[gplv2]", "[gplv3]", "[gpl] licen(?:s|c)ed?"), ("this program is free software you can redistribute it and or modify it [under the terms of the gnu general public] licen(?:s|c)e", "you should have received a copy of the [gnu general public licen](?:s|c)e along with", "[www gnu org licenses gpl]")),
    ("lgpl", "lgpl", ("[gnu lesser general public licen](?:s|c)e", "[gnu library general public licen](?:s|c)e", "[gnu lgpl]", "[lgpl] (?:version |v ?)?(?:2|3)", "[lgplv2]", "[lgplv3]"), ("this library is free software you can redistribute it and or modify it [under the terms of the gnu lesser]", "[www gnu org licenses lgpl]")),
    ("agpl", "agpl", ("(?:gnu )?[affero general public licen](?:s|c)e", "[gnu agpl]", "[agpl] (?:version |v ?)?(?:1|3)", "[agplv3]"), ("[remote network interaction] use with the gnu general public licen(?:s|c)e",)),
    ("gfdl", "gfdl", ("[gnu free documentation licen](?:s|c)e", "[gfdl]"), ("permission is granted to copy distribute and or modify this document [under the terms of the gnu free documentation]", "with no [invariant sections] no front cover texts")),
    ("mpl", "mpl", ("[mozilla public licen](?:s|c)e", "[mpl] (?:version |v ?)?(?:1|2) (?:0|1)"), ("this source code form is [subject to the terms of the mozilla public]", "[mozilla org mpl]")),
    ("epl", "epl", ("[eclipse public licen](?:s|c)e", "[epl] (?:version |v ?)?(?:1|2) 0"), ("[accompanying materials are made available under the terms of the eclipse]", "[eclipse org legal epl]")),
    ("edl", "edl", ("[eclipse distribution licen](?:s|c)e",), ()),
    ("cddl", "cddl", ("[common development and distribution licen](?:s|c)e", "[cddl] (?:version |v ?)?1 (?:0|1)"), ("the contents of this file are subject to the terms of the [common development and distribution]", "[when distributing the software include this license header]")),
    ("cpl", "cpl", ("[common public licen](?:s|c)e",), ("the accompanying program is provided under the terms of this [common public]",)),
    ("cpal", "cpal", ("[common public attribution licen](?:s|c)e",), ()),
    ("ipl", "ipl", ("[ibm public licen](?:s|c)e",), ()),
    ("npl", "npl", ("[netscape public licen](?:s|c)e",), ("the contents of this file are subject to the [netscape public]",)),
    ("spl", "spl", ("[sun public licen](?:s|c)e",), ()),
    ("qpl", "qpl", ("[q public licen](?:s|c)e", "[qt public licen](?:s|c)e"), ()),
    ("apsl", "apsl", ("[apple public source licen](?:s|c)e",), ("this file contains original code and or [modifications of original code as defined]",)),
    ("rpl", "rpl", ("[reciprocal public licen](?:s|c)e",), ()),
    ("osl", "osl", ("[open software licen](?:s|c)e", "[osl] (?:1|2|3) (?:0|1)"), ("licensed under the [open software licen](?:s|c)e version",)),
    ("afl", "afl", ("[academic free licen](?:s|c)e", "[afl] (?:1|2|3) (?:0|1|2)"), ("licensed under the [academic free licen](?:s|c)e version",)),
    ("ecl", "ecl", ("[educational community licen](?:s|c)e",), ()),
    ("eupl", "eupl", ("[european union public licen](?:s|c)e", "[eupl] (?:version |v ?)?1"), ("[licensed under the eupl]",)),
    ("cecill", "cecill", ("[cecill] (?:a|b|c|licen(?:s|c)e|v)", "[licence cecill]"), ("this software is governed by the [cecill]",)),
    ("ms-pl", "ms pl", ("[microsoft public licen](?:s|c)e", "[ms pl]"), ()),
    ("ms-rl", "ms rl", ("[microsoft reciprocal licen](?:s|c)e", "[ms rl]"), ()),
    ("artistic", "artistic", ("[artistic licen](?:s|c)e", "[perl artistic]"), ("the intent of this document is to state the conditions under which a [package may be copied]", "you can redistribute it and or modify it [under the same terms as perl] itself")),
    ("zlib", "zlib", ("[zlib licen](?:s|c)e", "[zlib libpng] licen(?:s|c)e"), ("[altered source versions must be plainly marked] as such", "the [origin of this software must not be misrepresented]")),
    ("libpng", "libpng", ("[libpng licen](?:s|c)e",), ("the png reference library is [supplied as is]",)),
    ("boost", "bsl 1 0", ("[boost software licen](?:s|c)e", "[boost org license]"), ("permission is hereby granted free of charge to any person or organization [obtaining a copy of the software and accompanying documentation]",)),
    ("unlicense", "unlicense", ("the [unlicense]", "[unlicense org]"), ("this is [free and unencumbered software] released into the public domain",)),
    ("wtfpl", "wtfpl", ("[wtfpl]", "do [what the fuck you want to] public licen(?:s|c)e"), ("you just do [what the fuck you want to]",)),
    ("public-domain", "public domain", ("[released into the public domain]", "[dedicated to the public domain]", "[placed in the public domain]", "this work is [in the public domain]"), ("the author [disclaims copyright to this source code]",)),
    ("cc0", "cc0", ("[cc0] (?:1 0|licen(?:s|c)e|universal)", "[creative commons zero]"), ("[publicdomain zero 1 0]", "has [waived all copyright and related] or neighboring rights")),
    ("cc-by", "cc by", ("[creative commons attribution] (?:1|2|3|4|licen(?:s|c)e|international|unported|generic)", "[cc by] (?:1|2|3|4|licen(?:s|c)e)"), ("[creativecommons org licenses by] (?:1|2|3|4)",)),
    ("cc-by-sa", "cc by sa", ("[creative commons attribution share] ?alike", "[cc by sa]"), ("[creativecommons org licenses by sa]",)),
    ("cc-by-nc", "cc by nc", ("[creative commons attribution non] ?commercial", "[cc by nc]"), ("[creativecommons org licenses by nc]",)),
    ("cc-by-nd", "cc by nd", ("[creative commons attribution no] ?deriv(?:s|atives)", "[cc by nd]"), ("[creativecommons org licenses by nd]",)),
    ("cc-by-nc-sa", "cc by nc sa", ("[creative commons attribution non] ?commercial share ?alike", "[cc by nc sa]"), ("[creativecommons org licenses by nc sa]",)),
    ("cc-by-nc-nd", "cc by nc nd", ("[creative commons attribution non] ?commercial no ?deriv(?:s|atives)", "[cc by nc nd]"), ("[creativecommons org licenses by nc nd]",)),
    ("ofl", "ofl", ("[sil open font licen](?:s|c)e", "[open font licen](?:s|c)e"), ("this font software is licensed [under the sil open font]", "with [reserved font name]")),
    ("ufl", "ufl", ("[ubuntu font licen](?:s|c)e",), ()),
    ("odbl", "odbl", ("[open database licen](?:s|c)e", "[odbl] (?:1|v1|licen(?:s|c)e)"), ("[opendatacommons org licenses odbl]",)),
    ("odc-by", "odc by", ("[open data commons attribution]", "[odc by]"), ("[opendatacommons org licenses by]",)),
    ("pddl", "pddl", ("[public domain dedication and licen](?:s|c)e",), ()),
    ("cdla", "cdla", ("[community data licen](?:s|c)e agreement", "[cdla] (?:permissive|sharing)"), ()),
    ("ogl", "ogl", ("[open government licen](?:s|c)e",), ("contains public sector information [licensed under the open government]",)),
    ("psf", "psf", ("[python software foundation licen](?:s|c)e", "[psf licen](?:s|c)e"), ("this licen(?:s|c)e agreement is between the [python software foundation]",)),
    ("php", "php", ("[php licen](?:s|c)e",), ("this product includes [php software freely available]",)),
    ("ruby", "ruby", ("[ruby licen](?:s|c)e", "[ruby s licen](?:s|c)e"), ("[under the same terms as ruby] itself",)),
    ("postgresql", "postgresql", ("[postgresql licen](?:s|c)e",), ("permission to use copy modify and distribute this software and its documentation for any purpose without fee and [without a written agreement]",)),
    ("openssl", "openssl", ("[openssl licen](?:s|c)e", "[ssleay licen](?:s|c)e"), ("this product includes software developed by the [openssl project]", "this product includes [cryptographic software written by eric young]")),
    ("ijg", "ijg", ("[independent jpeg group] licen(?:s|c)e",), ("this software is based in part on the [work of the independent jpeg group]",)),
    ("curl", "curl", ("[curl licen](?:s|c)e",), ()),
    ("vim", "vim", ("[vim licen](?:s|c)e",), ("there are no restrictions on distributing [unmodified copies of vim]",)),
    ("sleepycat", "sleepycat", ("[sleepycat licen](?:s|c)e",), ("information on how to obtain [complete source code for the db software]",)),
    ("upl", "upl", ("[universal permissive licen](?:s|c)e",), ("the [larger works] to which the software is contributed",)),
    ("ncsa", "ncsa", ("[university of illinois] ncsa", "[illinois open source licen](?:s|c)e"), ()),
    ("w3c", "w3c", ("[w3c software] (?:notice|licen(?:s|c)e|and)", "[w3c licen](?:s|c)e"), ("by obtaining using and or copying this work you agree that you have [read understood and will comply]",)),
    ("unicode", "unicode", ("[unicode licen](?:s|c)e", "[unicode dfs]"), ("to any person obtaining a copy of the [unicode data files]",)),
    ("bsl", "busl", ("[business source licen](?:s|c)e", "[busl 1 1]"), ("the licensor hereby grants you the right to copy modify create derivative works redistribute and make [non production use] of the licensed work", "[additional use grant]")),
    ("sspl", "sspl", ("[server side public licen](?:s|c)e", "[sspl] (?:version |v ?)?1"), ("if you make the functionality of the program or a modified version [available to third parties as a service]",)),
    ("elastic", "elastic", ("[elastic licen](?:s|c)e",), ("you may not provide the software to third parties as a [hosted or managed service]",)),
    ("polyform", "polyform", ("[polyform] (?:noncommercial|small|strict|shield|perimeter|free|internal)",), ()),
    ("commons-clause", "commons clause", ("[commons clause] (?:licen(?:s|c)e|condition)",), ("the grant of rights under the licen(?:s|c)e will not include and the licen(?:s|c)e does not grant to you the [right to sell the software]",)),
    ("openrail", "openrail", ("[openrail] (?:m|s|licen(?:s|c)e)", "[open rail licen](?:s|c)e", "[responsible ai licen](?:s|c)e"), ("[use based restrictions] as referenced in",)),
    ("llama", "llama", ("[llama] (?:2 |3 |3 1 |4 )?community licen(?:s|c)e",), ()),
    ("gemma", "gemma", ("[gemma terms of use]",), ()),
    ("proprietary", "licenseref proprietary", ("[proprietary and confidential]", "[proprietary licen](?:s|c)e"), ("[unauthorized copying of this file] via any medium is strictly prohibited", "this software is [the confidential and proprietary information] of")),
    ("all-rights-reserved", "licenseref all rights reserved", ("copyright (?:\\S+ ){1,8}[all rights reserved]",), ()),
    ("beerware", "beerware", ("[beerware licen](?:s|c)e", "the [beer ware licen](?:s|c)e"), ("you can [buy me a beer] in return",)),
    ("json", "json", ("[json licen](?:s|c)e",), ("the software shall be used [for good not evil]",)),
    ("tcl", "tcl", ("[tcl tk licen](?:s|c)e", "[tcl licen](?:s|c)e"), ()),
    ("icu", "icu", ("[icu licen](?:s|c)e",), ()),
    ("lppl", "lppl", ("[latex project public licen](?:s|c)e", "[lppl] (?:version )?1"), ("this work may be distributed and or modified under the conditions of the [latex project public]",)),
    ("mulan", "mulanpsl", ("[mulan psl]", "[mulan permissive software licen](?:s|c)e"), ()),
)
