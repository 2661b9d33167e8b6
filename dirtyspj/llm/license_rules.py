"""Signature rules for licenses, written by hand.

One rule a line: label, priority (0 is the best), confidence, regular expression. Expressions are matched
against a text's words in lower case with one space between them, so ``2.0`` reads ``2 0`` and line ends
or punctuation between words make no difference. They begin and end at words.
"""

RULES = r"""
# identifiers
mit            | 0 | 1.0 | spdx license identifier mit
mit-0          | 0 | 1.0 | spdx license identifier mit 0
x11            | 0 | 1.0 | spdx license identifier x11
isc            | 0 | 1.0 | spdx license identifier isc
zlib           | 0 | 1.0 | spdx license identifier zlib
0bsd           | 0 | 1.0 | spdx license identifier 0bsd
bsd-1-clause   | 0 | 1.0 | spdx license identifier bsd 1 clause
bsd-2-clause   | 0 | 1.0 | spdx license identifier bsd 2 clause
bsd-3-clause   | 0 | 1.0 | spdx license identifier bsd 3 clause
bsd-4-clause   | 0 | 1.0 | spdx license identifier bsd 4 clause
apache-1.1     | 0 | 1.0 | spdx license identifier apache 1 1
apache-2.0     | 0 | 1.0 | spdx license identifier apache 2 0
gpl-1.0        | 0 | 1.0 | spdx license identifier gpl 1 0( only| or later)?
gpl-2.0        | 0 | 1.0 | spdx license identifier gpl 2 0( only| or later)?
gpl-3.0        | 0 | 1.0 | spdx license identifier gpl 3 0( only| or later)?
lgpl-2.0       | 0 | 1.0 | spdx license identifier lgpl 2 0( only| or later)?
lgpl-2.1       | 0 | 1.0 | spdx license identifier lgpl 2 1( only| or later)?
lgpl-3.0       | 0 | 1.0 | spdx license identifier lgpl 3 0( only| or later)?
agpl-1.0       | 0 | 1.0 | spdx license identifier agpl 1 0( only| or later)?
agpl-3.0       | 0 | 1.0 | spdx license identifier agpl 3 0( only| or later)?
gfdl-1.1       | 0 | 1.0 | spdx license identifier gfdl 1 1( only| or later)?
gfdl-1.2       | 0 | 1.0 | spdx license identifier gfdl 1 2( only| or later)?
gfdl-1.3       | 0 | 1.0 | spdx license identifier gfdl 1 3( only| or later)?
mpl-1.0        | 0 | 1.0 | spdx license identifier mpl 1 0
mpl-1.1        | 0 | 1.0 | spdx license identifier mpl 1 1
mpl-2.0        | 0 | 1.0 | spdx license identifier mpl 2 0
epl-1.0        | 0 | 1.0 | spdx license identifier epl 1 0
epl-2.0        | 0 | 1.0 | spdx license identifier epl 2 0
eupl-1.1       | 0 | 1.0 | spdx license identifier eupl 1 1
eupl-1.2       | 0 | 1.0 | spdx license identifier eupl 1 2
cddl-1.0       | 0 | 1.0 | spdx license identifier cddl 1 0
cddl-1.1       | 0 | 1.0 | spdx license identifier cddl 1 1
cpl-1.0        | 0 | 1.0 | spdx license identifier cpl 1 0
bsl-1.0        | 0 | 1.0 | spdx license identifier bsl 1 0
busl-1.1       | 0 | 1.0 | spdx license identifier busl 1 1
artistic-1.0   | 0 | 1.0 | spdx license identifier artistic 1 0
artistic-2.0   | 0 | 1.0 | spdx license identifier artistic 2 0
unlicense      | 0 | 1.0 | spdx license identifier unlicense
wtfpl          | 0 | 1.0 | spdx license identifier wtfpl
cc0-1.0        | 0 | 1.0 | spdx license identifier cc0 1 0
cc-by-3.0      | 0 | 1.0 | spdx license identifier cc by 3 0
cc-by-4.0      | 0 | 1.0 | spdx license identifier cc by 4 0
cc-by-sa-3.0   | 0 | 1.0 | spdx license identifier cc by sa 3 0
cc-by-sa-4.0   | 0 | 1.0 | spdx license identifier cc by sa 4 0
cc-by-nc-4.0   | 0 | 1.0 | spdx license identifier cc by nc 4 0
cc-by-nd-4.0   | 0 | 1.0 | spdx license identifier cc by nd 4 0
cc-by-nc-sa-4.0 | 0 | 1.0 | spdx license identifier cc by nc sa 4 0
cc-by-nc-nd-4.0 | 0 | 1.0 | spdx license identifier cc by nc nd 4 0
ofl-1.1        | 0 | 1.0 | spdx license identifier ofl 1 1
odbl-1.0       | 0 | 1.0 | spdx license identifier odbl 1 0
postgresql     | 0 | 1.0 | spdx license identifier postgresql
sspl-1.0       | 0 | 1.0 | spdx license identifier sspl 1 0
elastic-2.0    | 0 | 1.0 | spdx license identifier elastic 2 0
upl-1.0        | 0 | 1.0 | spdx license identifier upl 1 0
python-2.0     | 0 | 1.0 | spdx license identifier (python|psf) 2 0

# names with versions
gpl-1.0        | 1 | 0.9 | gnu general public licen[sc]e( gpl)? (v|version )?1( 0)?
gpl-2.0        | 1 | 0.9 | gnu general public licen[sc]e( gpl)? (v|version )?2( 0)?
gpl-3.0        | 1 | 0.9 | gnu general public licen[sc]e( gpl)? (v|version )?3( 0)?
gpl-2.0        | 1 | 0.9 | version 2 of the gnu general public licen[sc]e
gpl-3.0        | 1 | 0.9 | version 3 of the gnu general public licen[sc]e
gpl-1.0        | 1 | 0.9 | (gnu )?gpl( version| v)? 1( 0)?( only| or later)?
gpl-2.0        | 1 | 0.9 | (gnu )?gpl( version| v)? 2( 0)?( only| or later)?
gpl-3.0        | 1 | 0.9 | (gnu )?gpl( version| v)? 3( 0)?( only| or later)?
gpl-1.0        | 1 | 0.9 | (gnu )?gpl ?v?1( 0)?( only| or later)?
gpl-2.0        | 1 | 0.9 | (gnu )?gpl ?v?2( 0)?( only| or later)?
gpl-3.0        | 1 | 0.9 | (gnu )?gpl ?v?3( 0)?( only| or later)?
lgpl-2.0       | 1 | 0.9 | gnu (lesser|library) general public licen[sc]e( lgpl)? (v|version )?2( 0)?
lgpl-2.1       | 1 | 0.9 | gnu (lesser|library) general public licen[sc]e( lgpl)? (v|version )?2 1
lgpl-3.0       | 1 | 0.9 | gnu (lesser|library) general public licen[sc]e( lgpl)? (v|version )?3( 0)?
lgpl-2.0       | 1 | 0.9 | (gnu )?lgpl ?(v|version )?2( 0)?( only| or later)?
lgpl-2.1       | 1 | 0.9 | (gnu )?lgpl ?(v|version )?2 1( only| or later)?
lgpl-3.0       | 1 | 0.9 | (gnu )?lgpl ?(v|version )?3( 0)?( only| or later)?
agpl-1.0       | 1 | 0.9 | (gnu )?affero general public licen[sc]e (v|version )?1( 0)?
agpl-3.0       | 1 | 0.9 | gnu affero general public licen[sc]e( agpl)? (v|version )?3( 0)?
agpl-3.0       | 1 | 0.9 | (gnu )?agpl ?(v|version )?3( 0)?( only| or later)?
gfdl-1.1       | 1 | 0.9 | (gnu free documentation licen[sc]e|gfdl) (v|version )?1 1
gfdl-1.2       | 1 | 0.9 | (gnu free documentation licen[sc]e|gfdl) (v|version )?1 2
gfdl-1.3       | 1 | 0.9 | (gnu free documentation licen[sc]e|gfdl) (v|version )?1 3
apache-1.0     | 1 | 0.9 | apache (software )?licen[sc]e (v|version )?1 0
apache-1.1     | 1 | 0.9 | apache (software )?licen[sc]e (v|version )?1 1
apache-2.0     | 1 | 0.9 | apache (software )?licen[sc]e (v|version )?2( 0)?
apache-2.0     | 1 | 0.85 | apache ?v?2 0( licen[sc]e)?
mpl-1.0        | 1 | 0.9 | (mozilla public licen[sc]e|mpl)( mpl)? (v|version )?1 0
mpl-1.1        | 1 | 0.9 | (mozilla public licen[sc]e|mpl)( mpl)? (v|version )?1 1
mpl-2.0        | 1 | 0.9 | (mozilla public licen[sc]e|mpl)( mpl)? (v|version )?2( 0)?
epl-1.0        | 1 | 0.9 | (eclipse public licen[sc]e|epl)( epl)? (v|version )?1( 0)?
epl-2.0        | 1 | 0.9 | (eclipse public licen[sc]e|epl)( epl)? (v|version )?2( 0)?
edl-1.0        | 1 | 0.9 | eclipse distribution licen[sc]e (v|version )?1( 0)?
eupl-1.0       | 1 | 0.9 | (european union public licen[sc]e|eupl)( eupl)? (v|version )?1 0
eupl-1.1       | 1 | 0.9 | (european union public licen[sc]e|eupl)( eupl)? (v|version )?1 1
eupl-1.2       | 1 | 0.9 | (european union public licen[sc]e|eupl)( eupl)? (v|version )?1 2
cddl-1.0       | 1 | 0.9 | (common development and distribution licen[sc]e|cddl)( cddl)? (v|version )?1 0
cddl-1.1       | 1 | 0.9 | (common development and distribution licen[sc]e|cddl)( cddl)? (v|version )?1 1
cpl-1.0        | 1 | 0.9 | common public licen[sc]e (v|version )?1( 0)?
ipl-1.0        | 1 | 0.9 | ibm public licen[sc]e (v|version )?1( 0)?
osl-2.0        | 1 | 0.9 | open software licen[sc]e (v|version )?2 0
osl-2.1        | 1 | 0.9 | open software licen[sc]e (v|version )?2 1
osl-3.0        | 1 | 0.9 | open software licen[sc]e (v|version )?3( 0)?
afl-2.1        | 1 | 0.9 | academic free licen[sc]e (v|version )?2 1
afl-3.0        | 1 | 0.9 | academic free licen[sc]e (v|version )?3( 0)?
artistic-1.0   | 1 | 0.9 | artistic licen[sc]e (v|version )?1( 0)?
artistic-2.0   | 1 | 0.9 | artistic licen[sc]e (v|version )?2( 0)?
bsl-1.0        | 1 | 0.9 | boost software licen[sc]e (v|version )?1( 0)?
busl-1.1       | 1 | 0.9 | business source licen[sc]e (v|version )?1 1
sspl-1.0       | 1 | 0.9 | server side public licen[sc]e (v|version )?1( 0)?
elastic-1.0    | 1 | 0.9 | elastic licen[sc]e (v|version )?1( 0)?
elastic-2.0    | 1 | 0.9 | elastic licen[sc]e (v|version )?2( 0)?
zpl-2.0        | 1 | 0.9 | zope public licen[sc]e( zpl)? (v|version )?2 0
zpl-2.1        | 1 | 0.9 | zope public licen[sc]e( zpl)? (v|version )?2 1
lppl-1.0       | 1 | 0.9 | latex project public licen[sc]e (v|version )?1 0
lppl-1.2       | 1 | 0.9 | latex project public licen[sc]e (v|version )?1 2
lppl-1.3       | 1 | 0.9 | latex project public licen[sc]e (v|version )?1 3[abc]?
ofl-1.0        | 1 | 0.9 | (sil )?open font licen[sc]e (v|version )?1 0
ofl-1.1        | 1 | 0.9 | (sil )?open font licen[sc]e (v|version )?1 1
odbl-1.0       | 1 | 0.9 | open (data commons open )?database licen[sc]e( odbl)? (v|version )?1( 0)?
odc-by-1.0     | 1 | 0.9 | open data commons attribution licen[sc]e (v|version )?1( 0)?
pddl-1.0       | 1 | 0.9 | public domain dedication and licen[sc]e (v|version )?1( 0)?
php-3.0        | 1 | 0.9 | php licen[sc]e (v|version )?3 0
php-3.01       | 1 | 0.9 | php licen[sc]e (v|version )?3 01
python-2.0     | 1 | 0.9 | (python software foundation|psf) licen[sc]e (v|version )?2
qpl-1.0        | 1 | 0.9 | q public licen[sc]e (v|version )?1( 0)?
cecill-1.0     | 1 | 0.9 | cecill (free software licen[sc]e )?(v|version )?1( 0)?
cecill-2.0     | 1 | 0.9 | cecill (free software licen[sc]e )?(v|version )?2( 0)?
cecill-2.1     | 1 | 0.9 | cecill (free software licen[sc]e )?(v|version )?2 1
apsl-2.0       | 1 | 0.9 | apple public source licen[sc]e (v|version )?2( 0)?
wtfpl-2.0      | 1 | 0.9 | do what the [a-z]+ you want to public licen[sc]e (v|version )?2
openrail-m     | 1 | 0.9 | (bigscience|creativeml) open ?rail m( licen[sc]e)?
cc0-1.0        | 1 | 0.9 | (cc0|cc zero|creative commons zero) (v|version )?1 0( universal)?
cc-by-1.0      | 1 | 0.9 | (cc by|creative commons attribution) (licen[sc]e )?(v|version )?1 0
cc-by-2.0      | 1 | 0.9 | (cc by|creative commons attribution) (licen[sc]e )?(v|version )?2 0
cc-by-2.5      | 1 | 0.9 | (cc by|creative commons attribution) (licen[sc]e )?(v|version )?2 5
cc-by-3.0      | 1 | 0.9 | (cc by|creative commons attribution) (licen[sc]e )?(v|version )?3 0
cc-by-4.0      | 1 | 0.9 | (cc by|creative commons attribution) (licen[sc]e )?(v|version )?4 0
cc-by-sa-1.0   | 1 | 0.9 | (cc by sa|creative commons attribution share ?alike) (licen[sc]e )?(v|version )?1 0
cc-by-sa-2.0   | 1 | 0.9 | (cc by sa|creative commons attribution share ?alike) (licen[sc]e )?(v|version )?2 0
cc-by-sa-2.5   | 1 | 0.9 | (cc by sa|creative commons attribution share ?alike) (licen[sc]e )?(v|version )?2 5
cc-by-sa-3.0   | 1 | 0.9 | (cc by sa|creative commons attribution share ?alike) (licen[sc]e )?(v|version )?3 0
cc-by-sa-4.0   | 1 | 0.9 | (cc by sa|creative commons attribution share ?alike) (licen[sc]e )?(v|version )?4 0
cc-by-nc-2.0   | 1 | 0.9 | (cc by nc|creative commons attribution non ?commercial) (licen[sc]e )?(v|version )?2 0
cc-by-nc-2.5   | 1 | 0.9 | (cc by nc|creative commons attribution non ?commercial) (licen[sc]e )?(v|version )?2 5
cc-by-nc-3.0   | 1 | 0.9 | (cc by nc|creative commons attribution non ?commercial) (licen[sc]e )?(v|version )?3 0
cc-by-nc-4.0   | 1 | 0.9 | (cc by nc|creative commons attribution non ?commercial) (licen[sc]e )?(v|version )?4 0
cc-by-nd-2.0   | 1 | 0.9 | (cc by nd|creative commons attribution no ?deriv(s|atives)) (licen[sc]e )?(v|version )?2 0
cc-by-nd-3.0   | 1 | 0.9 | (cc by nd|creative commons attribution no ?deriv(s|atives)) (licen[sc]e )?(v|version )?3 0
cc-by-nd-4.0   | 1 | 0.9 | (cc by nd|creative commons attribution no ?deriv(s|atives)) (licen[sc]e )?(v|version )?4 0
cc-by-nc-sa-2.0 | 1 | 0.9 | (cc by nc sa|creative commons attribution non ?commercial share ?alike) (licen[sc]e )?(v|version )?2 0
cc-by-nc-sa-3.0 | 1 | 0.9 | (cc by nc sa|creative commons attribution non ?commercial share ?alike) (licen[sc]e )?(v|version )?3 0
cc-by-nc-sa-4.0 | 1 | 0.9 | (cc by nc sa|creative commons attribution non ?commercial share ?alike) (licen[sc]e )?(v|version )?4 0
cc-by-nc-nd-2.0 | 1 | 0.9 | (cc by nc nd|creative commons attribution non ?commercial no ?deriv(s|atives)) (licen[sc]e )?(v|version )?2 0
cc-by-nc-nd-3.0 | 1 | 0.9 | (cc by nc nd|creative commons attribution non ?commercial no ?deriv(s|atives)) (licen[sc]e )?(v|version )?3 0
cc-by-nc-nd-4.0 | 1 | 0.9 | (cc by nc nd|creative commons attribution non ?commercial no ?deriv(s|atives)) (licen[sc]e )?(v|version )?4 0

# grants, conditions and disclaimers
mit            | 2 | 0.95 | permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files
mit            | 2 | 0.8 | to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies
mit            | 2 | 0.6 | the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software
mit            | 2 | 0.3 | the software is provided as is without warranty of any kind express or implied
isc            | 2 | 0.95 | permission to use copy modify and (or )?distribute this software for any purpose with or without fee is hereby granted( provided that the above copyright notice and this permission notice appear in all copies)?
isc            | 2 | 0.6 | the software is provided as is and the author disclaims all warranties with regard to this software
hpnd           | 2 | 0.8 | permission to use copy modify and distribute this software and its documentation for any purpose( and)?( without fee)? is hereby granted
bsd            | 2 | 0.9 | redistribution and use in source and binary forms with or without modification are permitted( provided that the following conditions are met)?
bsd            | 2 | 0.7 | redistributions of source code must retain the (above )?copyright notice this list of conditions and the following disclaimer
bsd            | 2 | 0.7 | redistributions in binary form must reproduce the (above )?copyright notice this list of conditions and the following disclaimer
bsd-3-clause   | 2 | 0.8 | neither the names? of [a-z0-9 ]{0,60}nor the names of (its|their|the) contributors may be used to endorse or promote products derived from this software
bsd-4-clause   | 2 | 0.8 | all advertising materials mentioning features or use of this software must display the following acknowledge?ment
bsd            | 2 | 0.4 | this software is provided by the (copyright holders and contributors|regents and contributors|authors?) as is and any express or implied warranties
zlib           | 2 | 0.9 | this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software
zlib           | 2 | 0.8 | the origin of this software must not be misrepresented you must not claim that you wrote the original software
zlib           | 2 | 0.8 | altered source versions must be plainly marked as such and must not be misrepresented as being the original software
apache-2.0     | 2 | 0.9 | licen[sc]ed under the apache licen[sc]e version 2 0 the licen[sc]e you may not use this file except in compliance with the licen[sc]e
apache         | 2 | 0.5 | you may not use this (file|software|work) except in compliance with the licen[sc]e you may obtain a copy of the licen[sc]e at
apache         | 2 | 0.5 | distributed under the licen[sc]e is distributed on an as is basis without warranties or conditions of any kind either express or implied
apache-2.0     | 2 | 0.9 | subject to the terms and conditions of this licen[sc]e each contributor hereby grants to you a perpetual worldwide non exclusive no charge royalty free irrevocable copyright licen[sc]e
gpl            | 2 | 0.8 | under the terms of the gnu general public licen[sc]e as published by the free software foundation
gpl-2.0        | 2 | 0.85 | as published by the free software foundation (either )?version 2 of the licen[sc]e
gpl-3.0        | 2 | 0.85 | as published by the free software foundation (either )?version 3 of the licen[sc]e
gpl            | 2 | 0.6 | you should have received a copy of the gnu general public licen[sc]e along with this (program|software|library|file)
lgpl           | 2 | 0.8 | under the terms of the gnu (lesser|library) general public licen[sc]e as published by the free software foundation
lgpl           | 2 | 0.6 | you should have received a copy of the gnu (lesser|library) general public licen[sc]e along with this (program|software|library|file)
agpl           | 2 | 0.8 | under the terms of the gnu affero general public licen[sc]e as published by the free software foundation
agpl           | 2 | 0.6 | you should have received a copy of the gnu affero general public licen[sc]e along with this (program|software|library|file)
gpl            | 2 | 0.6 | the licen[sc]es for most software (and other practical works )?are designed to take away your freedom to share and change
gfdl           | 2 | 0.9 | permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation licen[sc]e
mpl-2.0        | 2 | 0.95 | this source code form is subject to the terms of the mozilla public licen[sc]e (v|version )?2 0
mpl-1.1        | 2 | 0.95 | the contents of this file are subject to the mozilla public licen[sc]e version 1 1
mpl            | 2 | 0.6 | if a copy of the mpl was not distributed with this file you can obtain one at
epl            | 2 | 0.8 | this program and the accompanying materials are made available under the terms of the eclipse public licen[sc]e
cddl           | 2 | 0.8 | the contents of this file are subject to the terms of the common development and distribution licen[sc]e
bsl-1.0        | 2 | 0.9 | permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this licen[sc]e
unlicense      | 2 | 0.95 | this is free and unencumbered software released into the public domain
unlicense      | 2 | 0.7 | released into the public domain by (its|the) authors?
unlicense      | 2 | 0.8 | anyone is free to copy modify publish use compile sell or distribute this software
cc0            | 2 | 0.8 | (to the extent possible under law )?the person who associated cc0 with a work has dedicated the work to the public domain
cc0            | 2 | 0.7 | has waived all copyright and related or neighbou?ring rights
cc-by          | 2 | 0.6 | you are free to share copy and redistribute the material in any medium or format
cc-by          | 2 | 0.5 | you must give appropriate credit provide a link to the licen[sc]e and indicate if changes were made
cc-by-sa       | 2 | 0.7 | if you remix transform or build upon the material you must distribute your contributions under the same licen[sc]e as the original
cc-by-nc       | 2 | 0.6 | you may not use the material for commercial purposes
cc-by-nd       | 2 | 0.6 | if you remix transform or build upon the material you may not distribute the modified material
wtfpl          | 2 | 0.9 | everyone is permitted to copy and distribute verbatim or modified copies of this licen[sc]e document
ofl            | 2 | 0.9 | this font software is licen[sc]ed under the sil open font licen[sc]e
artistic       | 2 | 0.7 | the intent of this document is to state the conditions under which a package may be copied
python         | 2 | 0.8 | this licen[sc]e agreement is between the python software foundation psf and the individual or organization
openssl        | 2 | 0.8 | this product includes software developed by the openssl project for use in the openssl toolkit
sspl           | 2 | 0.7 | offering the program as a service
busl           | 2 | 0.8 | the licen[sc]or hereby grants you the right to copy modify create derivative works redistribute and make non production use of the licen[sc]ed work
beerware       | 2 | 0.9 | if we meet some day and you think this stuff is worth it you can buy me a beer in return

# addresses
apache-2.0     | 2 | 0.9 | apache org licenses license 2 0
apache-1.1     | 2 | 0.9 | apache org licenses license 1 1
mit            | 2 | 0.85 | opensource org licenses? mit( license)?( php| html)?
mit            | 2 | 0.85 | https? [a-z0-9 ]{1,60}licen[sc]es? mit( license)?( txt)?
bsd            | 2 | 0.8 | opensource org licenses? bsd license( php)?
bsd-2-clause   | 2 | 0.85 | opensource org licenses? bsd 2 clause
bsd-3-clause   | 2 | 0.85 | opensource org licenses? bsd 3 clause
isc            | 2 | 0.85 | opensource org licenses? isc( license)?( php| html)?
isc            | 2 | 0.85 | https? [a-z0-9 ]{1,60}licen[sc]es? isc( license)?( txt)?
gpl-2.0        | 2 | 0.9 | gnu org (licenses|copyleft) (old licenses )?gpl 2 0
gpl-3.0        | 2 | 0.9 | gnu org (licenses|copyleft) gpl 3 0
gpl            | 2 | 0.8 | gnu org (licenses|copyleft) gpl( html| txt)?
lgpl-2.1       | 2 | 0.9 | gnu org (licenses|copyleft) (old licenses )?lgpl 2 1
lgpl-3.0       | 2 | 0.9 | gnu org (licenses|copyleft) lgpl 3 0
lgpl           | 2 | 0.8 | gnu org (licenses|copyleft) lgpl( html| txt)?
agpl-3.0       | 2 | 0.9 | gnu org licenses agpl( 3 0)?
gfdl           | 2 | 0.8 | gnu org (licenses|copyleft) fdl
mpl-1.1        | 2 | 0.9 | mozilla org mpl mpl 1 1
mpl-2.0        | 2 | 0.9 | mozilla org (en us )?mpl 2 0
epl-1.0        | 2 | 0.9 | eclipse org legal epl v10
epl-2.0        | 2 | 0.9 | eclipse org legal epl (v20|2 0)
bsl-1.0        | 2 | 0.9 | boost org license 1 0
unlicense      | 2 | 0.9 | unlicense org
wtfpl          | 2 | 0.9 | wtfpl net
ofl            | 2 | 0.9 | scripts sil org ofl
cc0-1.0        | 2 | 0.9 | creativecommons org publicdomain zero 1 0
public-domain  | 2 | 0.8 | creativecommons org publicdomain mark 1 0
cc-by-2.0      | 2 | 0.9 | creativecommons org licenses by 2 0
cc-by-2.5      | 2 | 0.9 | creativecommons org licenses by 2 5
cc-by-3.0      | 2 | 0.9 | creativecommons org licenses by 3 0
cc-by-4.0      | 2 | 0.9 | creativecommons org licenses by 4 0
cc-by-sa-2.0   | 2 | 0.9 | creativecommons org licenses by sa 2 0
cc-by-sa-2.5   | 2 | 0.9 | creativecommons org licenses by sa 2 5
cc-by-sa-3.0   | 2 | 0.9 | creativecommons org licenses by sa 3 0
cc-by-sa-4.0   | 2 | 0.9 | creativecommons org licenses by sa 4 0
cc-by-nc-3.0   | 2 | 0.9 | creativecommons org licenses by nc 3 0
cc-by-nc-4.0   | 2 | 0.9 | creativecommons org licenses by nc 4 0
cc-by-nd-3.0   | 2 | 0.9 | creativecommons org licenses by nd 3 0
cc-by-nd-4.0   | 2 | 0.9 | creativecommons org licenses by nd 4 0
cc-by-nc-sa-3.0 | 2 | 0.9 | creativecommons org licenses by nc sa 3 0
cc-by-nc-sa-4.0 | 2 | 0.9 | creativecommons org licenses by nc sa 4 0
cc-by-nc-nd-3.0 | 2 | 0.9 | creativecommons org licenses by nc nd 3 0
cc-by-nc-nd-4.0 | 2 | 0.9 | creativecommons org licenses by nc nd 4 0

# names without versions
gpl            | 4 | 0.7 | gnu general public licen[sc]e
gpl            | 4 | 0.6 | gnu gpl
gpl            | 4 | 0.6 | (licen[sc]ed|released|distributed|available|published) under (the )?(terms of the )?gpl
lgpl           | 4 | 0.7 | gnu (lesser|library) general public licen[sc]e
lgpl           | 4 | 0.6 | (gnu )?lgpl
agpl           | 4 | 0.7 | (gnu )?affero general public licen[sc]e
agpl           | 4 | 0.6 | (gnu )?agpl
gfdl           | 4 | 0.7 | gnu free documentation licen[sc]e
apache         | 4 | 0.7 | apache (software )?licen[sc]e
mit            | 4 | 0.7 | mit( expat| x11)?( style)? licen[sc]e
mit            | 4 | 0.7 | (licen[sc]ed|released|distributed|available|published) under (the )?(terms of the )?mit
mit            | 4 | 0.7 | expat licen[sc]e
x11            | 4 | 0.7 | x11 licen[sc]e
x11            | 4 | 0.7 | x consortium licen[sc]e
isc            | 4 | 0.7 | isc licen[sc]e
zlib           | 4 | 0.7 | zlib( libpng)? licen[sc]e
bsd            | 4 | 0.7 | (new |simplified |modified |revised |original |free )?bsd( style| type)? licen[sc]e
bsd-2-clause   | 4 | 0.8 | ((2|two) clause bsd|bsd (2|two) clause)( licen[sc]e)?
bsd-3-clause   | 4 | 0.8 | ((3|three) clause bsd|bsd (3|three) clause)( licen[sc]e)?
bsd-4-clause   | 4 | 0.8 | ((4|four) clause bsd|bsd (4|four) clause)( licen[sc]e)?
mpl            | 4 | 0.7 | mozilla public licen[sc]e
epl            | 4 | 0.7 | eclipse public licen[sc]e
edl            | 4 | 0.7 | eclipse distribution licen[sc]e
eupl           | 4 | 0.7 | european union public licen[sc]e
cddl           | 4 | 0.7 | common development and distribution licen[sc]e
cpl            | 4 | 0.6 | common public licen[sc]e
ipl            | 4 | 0.6 | ibm public licen[sc]e
osl            | 4 | 0.6 | open software licen[sc]e
afl            | 4 | 0.6 | academic free licen[sc]e
artistic       | 4 | 0.6 | (perl )?artistic licen[sc]e
bsl            | 4 | 0.7 | boost software licen[sc]e
busl           | 4 | 0.7 | business source licen[sc]e
sspl           | 4 | 0.7 | server side public licen[sc]e
elastic        | 4 | 0.6 | elastic licen[sc]e
zpl            | 4 | 0.7 | zope public licen[sc]e
lppl           | 4 | 0.7 | latex project public licen[sc]e
ofl            | 4 | 0.7 | (sil )?open font licen[sc]e
odbl           | 4 | 0.7 | (open (data commons open )?database licen[sc]e|odbl)
odc-by         | 4 | 0.7 | open data commons attribution licen[sc]e
pddl           | 4 | 0.7 | public domain dedication and licen[sc]e
ms-pl          | 4 | 0.7 | microsoft public licen[sc]e
ms-rl          | 4 | 0.7 | microsoft reciprocal licen[sc]e
postgresql     | 4 | 0.7 | postgresql licen[sc]e
python         | 4 | 0.7 | (python software foundation|psf) licen[sc]e
ruby           | 4 | 0.6 | ruby licen[sc]e
php            | 4 | 0.6 | php licen[sc]e
openssl        | 4 | 0.7 | openssl licen[sc]e
ncsa           | 4 | 0.7 | (university of illinois )?ncsa open source licen[sc]e
upl            | 4 | 0.7 | universal permissive licen[sc]e
vim            | 4 | 0.6 | vim licen[sc]e
cecill         | 4 | 0.7 | cecill( [bc])?( licen[sc]e)?
qpl            | 4 | 0.6 | q public licen[sc]e
apsl           | 4 | 0.7 | apple public source licen[sc]e
beerware       | 4 | 0.7 | beerware licen[sc]e
wtfpl          | 4 | 0.7 | (wtfpl|do what the [a-z]+ you want to public licen[sc]e)
unlicense      | 4 | 0.6 | the unlicen[sc]e
cc0            | 4 | 0.7 | (cc0|cc zero|creative commons zero)
cc0            | 4 | 0.5 | public domain dedication
cc-by          | 4 | 0.7 | (cc by|creative commons attribution)
cc-by-sa       | 4 | 0.7 | (cc by sa|creative commons attribution share ?alike)
cc-by-nc       | 4 | 0.7 | (cc by nc|creative commons attribution non ?commercial)
cc-by-nd       | 4 | 0.7 | (cc by nd|creative commons attribution no ?deriv(s|atives))
cc-by-nc-sa    | 4 | 0.7 | (cc by nc sa|creative commons attribution non ?commercial share ?alike)
cc-by-nc-nd    | 4 | 0.7 | (cc by nc nd|creative commons attribution non ?commercial no ?deriv(s|atives))
creative-commons | 5 | 0.4 | (under )?(a )?creative commons licen[sc]e

# of no single license
public-domain  | 5 | 0.5 | (in|into|to) the public domain
proprietary    | 6 | 0.3 | all rights reserved
proprietary    | 6 | 0.5 | (confidential and proprietary|proprietary and confidential)
proprietary    | 6 | 0.5 | unauthori[sz]ed (copying|reproduction|distribution|use) of this (file|software|document|material)
no-derivatives | 6 | 0.3 | no derivative works
non-commercial | 6 | 0.3 | for (non commercial|noncommercial) (use|purposes) only
copyright      | 7 | 0.3 | copyright( c| ©)? (19|20)\d\d
copyright      | 7 | 0.3 | © (19|20)\d\d
copyright      | 7 | 0.3 | ©(19|20)[0123456789][0123456789]
unspecified-license | 8 | 0.2 | (sub)?licen[sc]ed under( the)?( terms)?( of)?
unspecified-license | 8 | 0.2 | see the licen[sc]e file
unspecified-license | 8 | 0.2 | licen[sc]e agreement
"""
