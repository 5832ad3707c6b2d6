"""Signatures of licences, written by hand: label, phrases of which any must occur, confidence, and a regular expression
over a text's words, lower-case and single-spaced. Earlier ones have priority."""

from __future__ import annotations

SIGNATURES = r"""
mit-0 | mit 0|no attribution | 1.0 | mit (?:no attribution|0) licen[cs]e
mit-0 | mit 0 | 1.0 | spdx license identifier mit 0
mit | permission is hereby | 1.0 | permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files
mit | permission is hereby | 0.95 | permission is hereby granted free of charge to any person obtaining a copy
mit | the above copyright notice and this permission | 0.9 | the above copyright notice and this permission notice shall be included in all copies or substantial portions
mit | mit|expat|x11 | 1.0 | (?:licensed|released|distributed|published|available|provided|offered|redistributed) under (?:the )?(?:terms (?:and conditions )?of (?:the )?)?(?:mit|expat|x11)(?: licen[cs]e| licen[cs]ing terms)?
mit | mit|expat|x11 | 0.95 | (?:subject to|governed by|covered by) (?:the )?(?:terms (?:and conditions )?of (?:the )?)?(?:mit|expat|x11) licen[cs]e
mit | mit | 1.0 | spdx license identifier mit
mit | mit | 0.9 | mit (?:style )?licen[cs]ed
mit | mit|expat|x11 | 0.9 | (?:the )?(?:mit|expat|x11)(?: style)? licen[cs]e
mit | mit|expat|x11 | 0.8 | licen[cs]e (?:is )?(?:mit|expat|x11)
mit | opensource org licenses mit | 0.9 | opensource org licenses mit(?: license)?(?: php| html)?
apache-1.0 | apache | 1.0 | apache(?: software)? license(?: version| v)? 1 0
apache-1.1 | apache | 1.0 | apache(?: software)? license(?: version| v)? 1 1
apache-1.1 | apache software foundation | 0.8 | this product includes software developed by the apache software foundation
apache-2 | apache | 1.0 | licensed under the apache license version 2(?: 0)?(?: the license)?
apache-2 | apache | 1.0 | (?:licensed|released|distributed|published|available|provided) under (?:the )?(?:terms (?:and conditions )?of (?:the )?)?apache(?: software)?(?: licen[cs]e)?(?: version| v)? ?2(?: 0)?(?: licen[cs]e)?
apache-2 | apache | 0.95 | (?:subject to|governed by|covered by) (?:the )?(?:terms (?:and conditions )?of (?:the )?)?apache(?: software)? licen[cs]e(?: version| v)? ?2(?: 0)?
apache-2 | apache 2 | 1.0 | spdx license identifier apache 2 0
apache-2 | apache | 0.95 | apache(?: software)? licen[cs]e(?: version| v)? ?2(?: 0)?
apache-2 | apache | 0.9 | apache(?: version| v)? ?2(?: 0)? licen[cs]ed?
apache-2 | apache | 0.8 | licen[cs]e apache(?: version| v)? ?2(?: 0)?
apache-2 | apache org licenses | 0.95 | apache org licenses license 2 0(?: txt| html)?
apache-2 | apache | 0.85 | you may not use this file except in compliance with the license you may obtain a copy of the license at (?:http |https )?(?:www )?apache
apache | apache | 0.7 | (?:licensed|released|distributed|available) under (?:the )?apache(?: software)? licen[cs]e
apache | apache | 0.6 | apache(?: software)? licen[cs]e
0bsd | bsd | 1.0 | (?:0bsd|zero clause bsd|bsd zero clause) licen[cs]e
0bsd | 0bsd | 1.0 | spdx license identifier 0bsd
bsd-4-clause | bsd | 1.0 | (?:4 clause|four clause|original) bsd(?: licen[cs]e)?
bsd-4-clause | bsd 4 | 1.0 | bsd 4(?: clause)? licen[cs]e
bsd-4-clause | advertising materials | 0.9 | all advertising materials mentioning features or use of this software must display the following acknowledg(?:e)?ment
bsd-4-clause | bsd 4 | 1.0 | spdx license identifier bsd 4 clause
bsd-3-clause | bsd | 1.0 | (?:3 clause|three clause|new|modified|revised) bsd(?: style)?(?: licen[cs]e)?
bsd-3-clause | bsd 3 | 1.0 | spdx license identifier bsd 3 clause
bsd-3-clause | bsd 3 | 0.95 | bsd 3(?: clause)?(?: licen[cs]e)
bsd-3-clause | bsd 3 | 0.9 | licen[cs]e bsd 3(?: clause)?
bsd-3-clause | names of its contributors | 0.9 | neither the name of .{1,120}? nor the names of its contributors may be used to endorse or promote products
bsd-2-clause | bsd | 1.0 | (?:2 clause|two clause|simplified) bsd(?: style)?(?: licen[cs]e)?
bsd-2-clause | freebsd | 0.95 | freebsd licen[cs]e
bsd-2-clause | bsd 2 | 1.0 | spdx license identifier bsd 2 clause
bsd-2-clause | bsd 2 | 0.95 | bsd 2(?: clause)? licen[cs]e
bsd-2-clause | bsd 2 | 0.9 | licen[cs]e bsd 2(?: clause)?
bsd | redistribution and use | 0.9 | redistribution and use in source and binary forms with or without modification(?: are permitted)?
bsd | bsd | 0.9 | (?:licensed|released|distributed|published|available|provided) under (?:the |a )?(?:terms (?:and conditions )?of (?:the )?)?bsd(?: style)?(?: licen[cs]e)?
bsd | bsd | 0.8 | bsd(?: style)? licen[cs]ed?
bsd | bsd | 0.7 | licen[cs]e bsd
agpl-3 | affero | 1.0 | gnu affero general public licen[cs]e(?: version| v)? ?3(?: 0)?(?: only| or (?:any )?later(?: version)?)?
agpl-3 | agpl | 1.0 | (?:licensed|released|distributed|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?agpl(?: version)? ?v? ?3(?: 0)?
agpl-3 | agpl | 1.0 | spdx license identifier agpl 3 0(?: only| or later)?
agpl-3 | agpl | 0.9 | (?:gnu )?agpl ?v?3(?: 0)?(?: licen[cs]e)
agpl | affero | 0.9 | (?:gnu )?affero general public licen[cs]e
agpl | agpl | 0.8 | (?:licensed|released|distributed|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?agpl
agpl | agpl | 0.7 | agpl licen[cs]ed?
lgpl-2.1 | lesser general public | 1.0 | gnu lesser general public licen[cs]e(?: as published by the free software foundation either)?(?: version| v)? ?2 1(?: of the licen[cs]e)?
lgpl-2.1 | lgpl | 1.0 | (?:licensed|released|distributed|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?lgpl(?: version)? ?v? ?2 1
lgpl-2.1 | lgpl | 1.0 | spdx license identifier lgpl 2 1(?: only| or later)?
lgpl-2.1 | lgpl | 0.9 | lgpl ?v?2 1 licen[cs]e
lgpl-3 | lesser general public | 1.0 | gnu lesser general public licen[cs]e(?: version| v)? ?3(?: 0)?(?: only| or (?:any )?later(?: version)?)?
lgpl-3 | lgpl | 1.0 | (?:licensed|released|distributed|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?lgpl(?: version)? ?v? ?3(?: 0)?
lgpl-3 | lgpl | 1.0 | spdx license identifier lgpl 3 0(?: only| or later)?
lgpl-3 | lgpl | 0.9 | lgpl ?v?3(?: 0)? licen[cs]e
lgpl-2 | library general public | 1.0 | gnu library general public licen[cs]e(?:(?: version| v)? ?2(?: 0)?)?
lgpl-2 | lgpl | 1.0 | spdx license identifier lgpl 2 0(?: only| or later)?
lgpl | lesser general public | 0.9 | (?:gnu )?lesser general public licen[cs]e
lgpl | lgpl | 0.8 | (?:licensed|released|distributed|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?lgpl
lgpl | lgpl | 0.7 | lgpl licen[cs]ed?
gpl-1 | general public | 1.0 | gnu general public licen[cs]e(?: version| v) ?1(?: 0)?
gpl-1 | gpl | 1.0 | spdx license identifier gpl 1 0(?: only| or later)?
gpl-2 | general public | 1.0 | gnu general public licen[cs]e(?: as published by the free software foundation)?(?: either)?(?: version| v)? ?2(?: 0)?(?: of the licen[cs]e)?(?: only| or (?:at your option )?(?:any )?later(?: version)?)?
gpl-2 | gpl | 1.0 | (?:licensed|released|distributed|published|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?gpl(?: version)? ?v? ?2(?: 0)?(?: or (?:any )?later(?: version)?)?
gpl-2 | gpl | 1.0 | spdx license identifier gpl 2 0(?: only| or later)?
gpl-2 | gpl | 0.95 | (?:gnu )?gpl(?: version)? ?v?2(?: 0)? licen[cs]ed?
gpl-2 | gpl | 0.9 | licen[cs]e (?:gnu )?gpl(?: version)? ?v?2(?: 0)?
gpl-2 | gplv2 | 0.85 | gplv2(?: 0)?(?: only| or later)
gpl-2 | gnu org licenses | 0.9 | gnu org licenses (?:old licenses )?gpl 2 0(?: html| txt)?
gpl-3 | general public | 1.0 | gnu general public licen[cs]e(?: as published by the free software foundation)?(?: either)?(?: version| v)? ?3(?: 0)?(?: of the licen[cs]e)?(?: only| or (?:at your option )?(?:any )?later(?: version)?)?
gpl-3 | gpl | 1.0 | (?:licensed|released|distributed|published|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?gpl(?: version)? ?v? ?3(?: 0)?(?: or (?:any )?later(?: version)?)?
gpl-3 | gpl | 1.0 | spdx license identifier gpl 3 0(?: only| or later)?
gpl-3 | gpl | 0.95 | (?:gnu )?gpl(?: version)? ?v?3(?: 0)? licen[cs]ed?
gpl-3 | gpl | 0.9 | licen[cs]e (?:gnu )?gpl(?: version)? ?v?3(?: 0)?
gpl-3 | gplv3 | 0.85 | gplv3(?: 0)?(?: only| or later)
gpl-3 | gnu org licenses | 0.9 | gnu org licenses gpl 3 0(?: html| txt)?
gpl | redistribute it and or modify | 0.9 | free software you can redistribute it and or modify it under the terms of the gnu general public licen[cs]e
gpl | redistribute it and or modify | 0.8 | free software you can redistribute it and or modify it under the terms
gpl | general public | 0.9 | (?:licensed|released|distributed|published|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?general public licen[cs]e
gpl | gnu general public|gnu public | 0.8 | gnu (?:general )?public licen[cs]e
gpl | gpl | 0.85 | (?:licensed|released|distributed|published|available|provided) under (?:the )?(?:terms of (?:the )?)?(?:gnu )?gpl
gpl | gpl | 0.7 | (?:gnu )?gpl licen[cs]ed?
gpl | gnu org licenses | 0.7 | gnu org licenses gpl(?: html| txt)?
fdl-1.3 | free documentation | 1.0 | gnu free documentation licen[cs]e(?: version| v)? ?1 3(?: or any later version)?
fdl-1.2 | free documentation | 1.0 | gnu free documentation licen[cs]e(?: version| v)? ?1 2(?: or any later version)?
fdl-1.1 | free documentation | 1.0 | gnu free documentation licen[cs]e(?: version| v)? ?1 1(?: or any later version)?
fdl | free documentation | 0.9 | (?:gnu )?free documentation licen[cs]e
fdl | fdl | 0.8 | (?:licensed|released|available|published) under (?:the )?(?:gfdl|gnu fdl)
fdl | fdl | 1.0 | spdx license identifier gfdl 1 [123](?: only| or later)?
mpl-1.0 | mozilla public | 1.0 | mozilla public licen[cs]e(?: version| v)? ?1 0
mpl-1.1 | mozilla public | 1.0 | mozilla public licen[cs]e(?: version| v)? ?1 1
mpl-1.1 | mpl | 0.9 | (?:under (?:the )?)?mpl ?v?1 1(?: licen[cs]e)
mpl-2 | mozilla public | 1.0 | mozilla public licen[cs]e(?: version| v)? ?2(?: 0)?
mpl-2 | mozilla public | 0.95 | this source code form is subject to the terms of the mozilla public licen[cs]e
mpl-2 | mpl | 1.0 | spdx license identifier mpl 2 0
mpl-2 | mpl | 0.9 | (?:licensed|released|available|distributed) under (?:the )?mpl(?: version)? ?v? ?2(?: 0)?
mpl-2 | mozilla org mpl | 0.9 | mozilla org mpl 2 0
mpl | mozilla public | 0.8 | mozilla public licen[cs]e
epl-1 | eclipse public | 1.0 | eclipse public licen[cs]e(?: version| v)? ?1(?: 0)?
epl-2 | eclipse public | 1.0 | eclipse public licen[cs]e(?: version| v)? ?2(?: 0)?
epl-1 | epl | 1.0 | spdx license identifier epl 1 0
epl-2 | epl | 1.0 | spdx license identifier epl 2 0
epl-1 | epl | 0.9 | (?:licensed|released|available) under (?:the )?epl ?v?1(?: 0)?
epl-2 | epl | 0.9 | (?:licensed|released|available) under (?:the )?epl ?v?2(?: 0)?
epl | eclipse public | 0.8 | eclipse public licen[cs]e
edl-1 | eclipse distribution | 1.0 | eclipse distribution licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
eupl-1.2 | european union public | 1.0 | european union public licen[cs]e(?: version| v)? ?1 2
eupl-1.1 | european union public | 1.0 | european union public licen[cs]e(?: version| v)? ?1 1
eupl | european union public | 0.9 | european union public licen[cs]e
eupl-1.2 | eupl | 1.0 | (?:licensed under (?:the )?|spdx license identifier )eupl(?: version| v)? ?1 2
cddl-1.1 | common development | 1.0 | common development and distribution licen[cs]e(?: version| v)? ?1 1
cddl-1.0 | common development | 1.0 | common development and distribution licen[cs]e(?: version| v)? ?1 0
cddl | common development | 0.9 | common development and distribution licen[cs]e
cddl | cddl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )cddl(?:(?: version| v)? ?1(?: [01])?)?
cpl-1 | common public | 1.0 | common public licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
cpal-1 | common public attribution | 1.0 | common public attribution licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
ipl-1 | ibm public | 1.0 | ibm public licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
qpl-1 | q public | 1.0 | q public licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
spl-1 | sun public | 1.0 | sun public licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
npl-1 | netscape public | 1.0 | netscape public licen[cs]e(?:(?: version| v)? ?1(?: [01])?)?
apsl-2 | apple public source | 1.0 | apple public source licen[cs]e(?:(?: version| v)? ?2(?: 0)?)?
rpl-1.5 | reciprocal public | 1.0 | reciprocal public licen[cs]e(?:(?: version| v)? ?1 [15])?
lppl-1.3 | latex project public | 1.0 | latex project public licen[cs]e(?: version| v)? ?1 3(?:[ac]| ?c)?
lppl | latex project public | 0.9 | latex project public licen[cs]e
lppl | lppl | 0.9 | (?:distributed under (?:the )?|spdx license identifier )lppl(?: 1 3c)?
artistic-2 | artistic | 1.0 | artistic licen[cs]e(?: version| v)? ?2(?: 0)?
artistic-1 | artistic | 1.0 | artistic licen[cs]e(?: version| v)? ?1(?: 0)?
artistic | artistic | 0.9 | (?:licensed|released|distributed|available) under (?:the )?(?:terms of (?:the )?)?artistic licen[cs]e
artistic | artistic | 0.7 | artistic licen[cs]e
perl | perl itself | 0.9 | (?:under the same terms as|same terms as) perl itself
isc | permission to use | 0.95 | permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted
isc | permission to use | 0.9 | permission to use copy modify and or distribute this software for any purpose
isc | isc | 1.0 | spdx license identifier isc
isc | isc | 0.9 | (?:licensed|released|distributed|available) under (?:the )?(?:terms of (?:the )?)?isc(?: licen[cs]e)?
isc | isc | 0.85 | (?:the )?isc licen[cs]e
zlib | zlib|libpng | 0.95 | (?:the )?(?:zlib libpng|zlib|libpng) licen[cs]e
zlib | zlib | 1.0 | spdx license identifier zlib
zlib | zlib|libpng | 0.9 | (?:licensed|released|distributed|available) under (?:the )?(?:zlib libpng|zlib|libpng)
zlib | altered source versions | 0.85 | altered source versions must be plainly marked as such and must not be misrepresented
boost-1 | boost | 1.0 | boost software licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
boost-1 | boost | 0.9 | boost org license 1 0 txt
boost-1 | bsl | 1.0 | spdx license identifier bsl 1 0
boost-1 | boost | 0.8 | (?:licensed|released|distributed) under (?:the )?boost licen[cs]e
bsl-1.1 | business source | 1.0 | business source licen[cs]e(?:(?: version| v)? ?1 1)?
bsl-1.1 | busl | 1.0 | (?:licensed under (?:the )?|spdx license identifier )busl(?: 1 1)?
unlicense | unencumbered | 1.0 | this is free and unencumbered software released into the public domain
unlicense | unencumbered | 0.95 | free and unencumbered software released into the public domain
unlicense | unlicense | 1.0 | spdx license identifier unlicense
unlicense | unlicense | 0.95 | (?:licensed|released|distributed|available) under (?:the )?unlicense
unlicense | unlicense | 0.8 | the unlicense
wtfpl | do what the fuck | 1.0 | do what the fuck you want to(?: public licen[cs]e)?
wtfpl | wtfpl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )wtfpl
cc0-1 | cc0 | 1.0 | cc0(?: version)? ?1(?: 0)?(?: universal)?(?: public domain dedication)?(?: licen[cs]e)?
cc0-1 | cc0 | 1.0 | spdx license identifier cc0 1 0
cc0-1 | cc0 | 0.9 | (?:licensed|released|available|published|dedicated) under (?:the )?(?:creative commons )?cc0
cc0-1 | commons zero | 1.0 | creative commons zero(?:(?: version| v)? ?1(?: 0)?)?(?: universal)?(?: licen[cs]e)?
cc0-1 | creativecommons org publicdomain zero | 1.0 | creativecommons org publicdomain zero 1 0
cc0-1 | commons cc0 | 0.95 | creative commons cc0(?: licen[cs]e)?
cc-pdm | public domain mark | 0.9 | (?:creative commons )?public domain mark(?: 1 0)?
cc-by-nc-nd | creativecommons org licenses by nc nd | 1.0 | creativecommons org licenses by nc nd [1234] [05]
cc-by-nc-sa | creativecommons org licenses by nc sa | 1.0 | creativecommons org licenses by nc sa [1234] [05]
cc-by-nc | creativecommons org licenses by nc | 1.0 | creativecommons org licenses by nc [1234] [05]
cc-by-nd | creativecommons org licenses by nd | 1.0 | creativecommons org licenses by nd [1234] [05]
cc-by-sa | creativecommons org licenses by sa | 1.0 | creativecommons org licenses by sa [1234] [05]
cc-by | creativecommons org licenses by | 1.0 | creativecommons org licenses by [1234] [05]
cc | creative commons | 0.6 | (?:licensed|released|available|published|distributed) under (?:a |the )?creative commons(?: licen[cs]e)?
cc | creative commons | 0.5 | (?:a |the )?creative commons licen[cs]e
pddl-1 | public domain dedication and | 1.0 | (?:open data commons )?public domain dedication and licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
pddl-1 | pddl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )(?:odc )?pddl(?: 1 0)?
odbl-1 | open database | 1.0 | (?:open data commons )?open database licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
odbl-1 | odbl | 0.9 | (?:licensed|released|available|published) under (?:the )?odbl(?:(?: version| v)? ?1(?: 0)?)?
odc-by-1 | open data commons attribution | 1.0 | open data commons attribution licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
odc-by-1 | odc by | 0.9 | (?:licensed|released|available|published) under (?:the )?odc by(?: ?v?1(?: 0)?)?
ogl-uk-3 | open government | 1.0 | (?:uk )?open government licen[cs]e(?: version| v)? ?3(?: 0)?
ogl-uk | open government | 0.9 | (?:uk )?open government licen[cs]e
etalab-2 | licence ouverte|etalab | 1.0 | (?:licence ouverte|etalab open licen[cs]e)(?: version)? ?2(?: 0)?
dl-de-by-2 | datenlizenz deutschland | 1.0 | datenlizenz deutschland namensnennung(?: version)? 2(?: 0)?
ofl-1.1 | open font | 1.0 | sil open font licen[cs]e(?:(?: version| v)? ?1 [01])?
ofl-1.1 | ofl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )(?:sil )?ofl(?: 1 1)?
ms-pl | microsoft public | 1.0 | microsoft public licen[cs]e(?: ms pl)?
ms-pl | ms pl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )ms pl
ms-rl | microsoft reciprocal | 1.0 | microsoft reciprocal licen[cs]e(?: ms rl)?
ms-rl | ms rl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )ms rl
ms-eula | microsoft software | 0.7 | microsoft software licen[cs]e terms
python-2 | python|psf | 1.0 | (?:python software foundation|psf) licen[cs]e(?: agreement)?(?:(?: version| v)? ?2(?: 0)?)?
python-2 | python|psf | 1.0 | spdx license identifier (?:python 2 0|psf 2 0)
python-2 | python | 0.8 | (?:licensed|released|distributed) under (?:the )?(?:same licen[cs]e as python|python licen[cs]e)
php-3 | php | 1.0 | php licen[cs]e(?:(?: version| v)? ?3(?: 01?)?)?
php-3 | php | 1.0 | spdx license identifier php 3 01?
ruby | ruby | 0.9 | (?:licensed|released|distributed|available) under (?:the )?(?:same terms as ruby|ruby(?: s)? licen[cs]e)
ruby | ruby | 0.8 | ruby licen[cs]e
vim | vim | 0.9 | (?:the )?vim licen[cs]e
postgresql | postgresql | 1.0 | (?:the )?postgresql licen[cs]e
postgresql | postgresql | 1.0 | spdx license identifier postgresql
openssl | openssl | 1.0 | openssl(?: ssleay)? licen[cs]e
openssl | openssl project | 0.8 | this product includes software developed by the openssl project
curl | curl | 0.9 | (?:the )?curl licen[cs]e
libtiff | libtiff | 0.9 | libtiff licen[cs]e
ijg | independent jpeg | 0.9 | based in part on the work of the independent jpeg group
freetype | freetype | 1.0 | (?:the )?freetype(?: project)? licen[cs]e
icu | icu | 0.9 | (?:the )?icu licen[cs]e
unicode | unicode | 0.9 | unicode (?:inc )?(?:licen[cs]e agreement|terms of use)
w3c | w3c | 0.9 | w3c software(?: and document)?(?: notice and)? licen[cs]e
json | shall be used for good | 1.0 | the software shall be used for good not evil
json | json | 0.9 | (?:the )?json licen[cs]e
beerware | beerware|beer ware | 0.9 | (?:the )?(?:beerware|beer ware) licen[cs]e
ncsa | university of illinois | 1.0 | university of illinois(?: ncsa)?(?: open source)? licen[cs]e
ncsa | ncsa | 0.9 | ncsa open source licen[cs]e
upl-1 | universal permissive | 1.0 | universal permissive licen[cs]e(?:(?: version| v)? ?1(?: 0)?)?
upl-1 | upl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )upl(?: 1 0)?
sspl-1 | server side public | 1.0 | server side public licen[cs]e(?:(?: version| v)? ?1)?
sspl-1 | sspl | 0.9 | (?:licensed under (?:the )?|spdx license identifier )sspl(?: ?v?1(?: 0)?)?
elastic-2 | elastic | 1.0 | elastic licen[cs]e(?: version| v)? ?2(?: 0)?
elastic | elastic | 0.8 | (?:licensed|released|distributed) under (?:the )?elastic licen[cs]e
commons-clause | commons clause | 0.9 | commons clause(?: licen[cs]e)? condition(?: v1 0)?
polyform | polyform | 0.9 | polyform (?:noncommercial|shield|small business|perimeter|strict|internal use) licen[cs]e(?: 1 0 0)?
osl-3 | open software | 1.0 | open software licen[cs]e(?:(?: version| v)? ?3(?: 0)?)?
afl-3 | academic free | 1.0 | academic free licen[cs]e(?:(?: version| v)? ?[123](?: [01])?)?
ecl-2 | educational community | 1.0 | educational community licen[cs]e(?:(?: version| v)? ?2(?: 0)?)?
naumen | naumen public | 0.9 | naumen public licen[cs]e
nasa-1.3 | nasa open source | 1.0 | nasa open source agreement(?:(?: version| v)? ?1 3)?
cecill-2.1 | cecill | 1.0 | cecill(?: free software)? licen[cs]e(?: agreement)?(?:(?: version| v)? ?2(?: [01])?)?
cecill-b | cecill b | 1.0 | cecill b licen[cs]e
mulan-psl-2 | mulan | 1.0 | mulan (?:psl|permissive software licen[cs]e)(?: ?v?2)?
blueoak-1 | blue oak | 1.0 | blue oak model licen[cs]e(?:(?: version)? 1 0 0)?
hippocratic | hippocratic | 0.9 | hippocratic licen[cs]e(?:(?: version)? [123](?: [01])?)?
rail | rail | 0.9 | (?:bigscience |creativeml )?(?:open )?(?:openrail(?: m)?|rail(?: m)?) licen[cs]e
llama | llama | 0.9 | llama(?: [234](?: [123])?)? community licen[cs]e(?: agreement)?
ssh-openssh | as far as i am concerned | 0.8 | as far as i am concerned the code i have written for this software can be used freely
all-rights-reserved | all rights reserved | 0.7 | all rights reserved
all-rights-reserved | derechos | 0.6 | todos los derechos reservados
all-rights-reserved | droits | 0.6 | tous droits réservés
all-rights-reserved | rechte | 0.6 | alle rechte vorbehalten
proprietary | proprietary | 0.8 | proprietary and confidential
proprietary | confidential | 0.7 | confidential and proprietary
proprietary | unauthorized | 0.8 | unauthorized (?:copying|reproduction|distribution|use) of this (?:file|software|document|work)(?: via any medium)? is strictly prohibited
proprietary | may not|must not|no part of | 0.6 | (?:may not|must not|no part of this (?:publication|work|book) may) be (?:reproduced|copied|distributed|redistributed)
proprietary | end user licen | 0.6 | end user licen[cs]e agreement
public-domain | public domain | 0.9 | (?:released (?:in)?to|dedicated to|placed (?:in)?to?|placed in) the public domain
public-domain | public domain | 0.7 | (?:is|are) in the public domain
public-domain | public domain | 0.6 | public domain (?:work|software|text|book)
no-derivatives | reuse | 0.4 | no reuse allowed without permission
non-commercial | non commercial|noncommercial | 0.6 | for (?:non commercial|noncommercial) (?:use|purposes|research) only
personal-use | personal use | 0.5 | for personal use only
research-only | research | 0.5 | for research (?:use|purposes) only
no-warranty | as is | 0.6 | (?:the software is )?provided as is without warranty of any kind
no-warranty | warranty | 0.5 | without any warranty without even the implied warranty of merchantability
copyright-notice | copyright | 0.5 | copyright (?:c )?(?:19|20)[0-9]{2}(?: (?:19|20)[0-9]{2})?
copyright-notice | copyright | 0.4 | copyright (?:c )?by
free-to-use | free to use | 0.4 | free to use for any purpose
licence-file | license|licence | 0.4 | see (?:the )?(?:file )?licen[cs]e (?:file )?for (?:details|more information)
licence-file | copying|license | 0.4 | see (?:the )?(?:file )?(?:copying|license txt|license md)
"""


def signatures() -> list[tuple[str, str, float, str]]:
    """(label, phrases parted by "|" of which the text must hold any, confidence, regular expression), in order."""
    out = []
    for line in SIGNATURES.strip().split("\n"):
        label, keywords, weight, regex = line.split(" | ", 3)
        out.append((label, keywords, float(weight), regex))
    return out
