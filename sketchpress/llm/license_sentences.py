"""Sentences by which licenses are known, one signature a line: license id | kind | keyword | expression.

The keyword is a word in lower case that every match holds. Blanks match any blanks and comment marks.
"""

SENTENCES = r"""
MIT|text|permission|permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files
MIT|text|copyright|the above copyright notice and this permission notice (?:\(including the next paragraph\) )?shall be included in all copies or substantial portions of the software
MIT|text|software|the software is provided "?as is"?, without warranty of any kind, express or implied, including but not limited to the warranties of merchantability
MIT|text|liable|in no event shall the authors or copyright holders be liable for any claim, damages or other liability
X11|text|advertising|except as contained in this notice, the names? of .{1,80}? shall not be used in advertising or otherwise to promote the sale, use or other dealings in this software
MIT-0|text|deal|to deal in the software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the software, and to permit persons to whom the software is furnished to do so\. ?the software is provided
ISC|text|permission|permission to use, copy, modify, (?:and/or|and) distribute this software for any purpose with or without fee is hereby granted
ISC|text|disclaims|the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness
ISC|text|tortious|whether in an action of contract, negligence or other tortious action, arising out of or in connection with the use or performance of this software
0BSD|text|permission|permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted\. ?the software is provided
HPND|text|permission|permission to use, copy, modify,? and distribute this software and its documentation for any purpose (?:and|is hereby granted) without fee
HPND|text|supporting|copyright notice and this permission notice appear in supporting documentation
BSD-3-Clause|text|endorse|neither the names? of .{1,80}? nor the names of (?:its|their|any) contributors may be used to endorse or promote products derived from this software without specific(?:,)? prior written permission
BSD-3-Clause|text|endorse|the names? of (?:the author|.{1,60}?) may not be used to endorse or promote products derived from this software without specific prior written permission
BSD-2-Clause|text|redistribution|redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met
BSD-2-Clause|text|redistributions|redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer
BSD-2-Clause|text|redistributions|redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation
BSD-2-Clause|text|disclaimed|any express or implied warranties, including, but not limited to, the implied warranties of merchantability and fitness for a particular purpose are disclaimed
BSD-2-Clause|text|procurement|procurement of substitute goods or services; loss of use, data, or profits; or business interruption
BSD-4-Clause|text|advertising|all advertising materials mentioning features or use of this software must display the following acknowledge?ment
BSD-4-Clause|text|california|this product includes software developed by the university of california, (?:berkeley|lawrence berkeley laboratory) and its contributors
BSD-1-Clause|text|redistributions|redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer\. ?this software is provided by
BSD-2-Clause-Patent|text|irrevocable|each copyright holder and contributor hereby grants to those receiving rights under this license a perpetual, worldwide, non-exclusive, no-charge, royalty-free, irrevocable
BSD-3-Clause-Clear|text|patent|no express or implied licenses to any party's patent rights are granted by this license
BSD-3-Clause-LBNL|text|obligation|you are under no obligation whatsoever to provide any bug fixes, patches, or upgrades to the features, functionality or performance of the source code
BSD-3-Clause-No-Nuclear|text|nuclear|you acknowledge that this software is not designed(?:,? licensed or intended| or intended)? for use in the design, construction, operation or maintenance of any nuclear facility
BSD-Source-Code|text|redistributions|redistributions of source code must retain the above copyright notice, this condition, and the following disclaimer
Apache-1.0|text|apache|this product includes software developed by the apache group for use in the apache http server project
Apache-1.1|text|apache|this product includes software developed by the apache software foundation
Apache-1.1|text|apache|products derived from this software may not be called "?apache"?, nor may "?apache"? appear in their name
Apache-2.0|text|compliance|you may not use this file except in compliance with the license
Apache-2.0|text|applicable|unless required by applicable law or agreed to in writing, software distributed under the license is distributed on an "?as is"? basis
Apache-2.0|text|contributor|subject to the terms and conditions of this license, each contributor hereby grants to you a perpetual, worldwide, non-exclusive, no-charge, royalty-free, irrevocable copyright license
Apache-2.0|text|patent|if you institute patent litigation against any entity \(including a cross-claim or counterclaim in a lawsuit\)
Apache-2.0|text|notice|if the work includes a "?notice"? text file as part of its distribution, then any derivative works that you distribute must include a readable copy
Apache-2.0|text|contributor|licensed to the apache software foundation \(asf\) under one or more contributor license agreements
GPL|text|redistribute|this (?:program|file|software|package|code) is free software[;:,] you can redistribute it and/or modify it under the terms of the gnu general public license
GPL-1.0|text|mercy|the license agreements of most software companies try to keep users at the mercy of those companies
GPL-2.0|text|option|either version 2 of the license,? or \(at your option\) any later version
GPL-2.0|text|freedom|the licenses for most software are designed to take away your freedom to share and change it
GPL-2.0|text|version|under the terms of (?:the gnu general public license,? )?version 2(?: only)?,? as published by the free software foundation
GPL-2.0|text|written|accompany it with a written offer, valid for at least three years, to give any third party
GPL-3.0|text|option|either version 3 of the license,? or \(at your option\) any later version
GPL-3.0|text|freedom|the licenses for most software and other practical works are designed to take away your freedom to share and change the works
GPL-3.0|text|convey|you may convey verbatim copies of the program's source code as you receive it, in any medium
GPL-3.0|text|keys|"?installation information"? for a user product means any methods, procedures, authorization keys, or other information required to install and execute modified versions
GPL|text|verbatim|everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed
GPL|text|warrant|this program is distributed in the hope that it will be useful, but without any warranty
GPL|text|received|you should have received a copy of the gnu general public license along with this
GPL|text|foundation|write to the free software foundation, inc\.,? (?:59 temple place|51 franklin st|675 mass ave)
LGPL|text|redistribute|this (?:library|program|file|package) is free software[;:,] you can redistribute it and/or modify it under the terms of the gnu (?:library|lesser) general public license
LGPL|text|received|you should have received a copy of the gnu (?:library|lesser) general public license along with this
LGPL-2.0|text|library|this license, the library general public license, applies to some specially designated free software foundation software
LGPL-2.1|text|lesser|this license, the lesser general public license, applies to some specially designated software packages
LGPL-2.1|text|option|either version 2\.1 of the license,? or \(at your option\) any later version
LGPL-3.0|text|incorporates|this version of the gnu lesser general public license incorporates the terms and conditions of version 3 of the gnu general public license
AGPL-3.0|text|affero|under the terms of the gnu affero general public license as published by the free software foundation
AGPL-3.0|text|remotely|your modified version must prominently offer all users interacting with it remotely through a computer network
AGPL-3.0|text|received|you should have received a copy of the gnu affero general public license along with this
AGPL-1.0|text|intended|if the program as you received it is intended to interact with users through a computer network and if, in the version you received, any user interacting with the program was given the opportunity
GPL-exception-classpath|text|exception|as a special exception, the copyright holders of this library give you permission to link this library with independent modules
GPL-exception-autoconf|text|autoconf|if you distribute this file as part of a program that contains a configuration script generated by autoconf
GPL-exception-bison|text|parser|as a special exception, you may create a larger work that contains part or all of the bison parser skeleton
GPL-exception-gcc|text|runtime|you have permission to propagate a work of target code formed by combining the runtime library with independent modules
GPL-exception-openssl|text|openssl|in addition, as a special exception, .{1,80}? gives? permission to link the code of (?:this program|portions of this program|portions) with the openssl library
GPL-exception-linux-syscall|text|kernel|this copyright does \*?not\*? cover user programs that use kernel services by normal system calls
GPL-exception-libtool|text|libtool|if you distribute this file as part of a program or library that is built using gnu libtool
GPL-exception-font|text|font|if you create a document which uses this font, and embed this font or unaltered portions of this font into the document
GFDL-1.3|text|document|permission is granted to copy, distribute and/or modify this document under the terms of the gnu free documentation license
GFDL-1.3|text|invariant|with no invariant sections, no front-cover texts, and no back-cover texts
MPL-1.1|text|subject|the contents of this file are subject to the mozilla public license version 1\.[01]
MPL-1.1|text|alternatively|alternatively, the contents of this file may be used under the terms of (?:either )?the .{1,120}? in which case the provisions of
MPL-1.1|text|initial|the initial developer of the original code is
MPL-2.0|text|subject|this source code form is subject to the terms of the mozilla public license, v\. ?2\.0
MPL-2.0|text|obtain|if a copy of the mpl was not distributed with this file, you can obtain one at
MPL-2.0|text|incompatible|this source code form is "?incompatible with secondary licenses"?
NPL-1.1|text|subject|the contents of this file are subject to the netscape public license
CDDL-1.0|text|subject|the contents of this file are subject to the terms of the common development and distribution license
CDDL-1.0|text|cddl|when distributing covered code, include this cddl header in each file
EPL-1.0|text|accompanying|this program and the accompanying materials are made available under the terms of the eclipse public license v1\.0
EPL-2.0|text|accompanying|this program and the accompanying materials are made available under the terms of the eclipse public license v?\.? ?2\.0
EPL-1.0|text|accompanying|the accompanying program is provided under the terms of this eclipse public license
EPL-2.0|text|secondary|this source code may also be made available under the following secondary licenses when the conditions for such availability
CPL-1.0|text|accompanying|the accompanying program is provided under the terms of this common public license
IPL-1.0|text|accompanying|the accompanying program is provided under the terms of this ibm public license
EUPL-1.2|text|licensed|licensed under the eupl(?:,| )? ?(?:version|v\.?)? ?1\.2
EUPL-1.1|text|licensed|licensed under the eupl(?:,| )? ?(?:version|v\.?)? ?1\.1
OSL-3.0|text|licensed|licensed under the open software license version 3\.0
AFL-3.0|text|licensed|licensed under the academic free license version 3\.0
APSL-2.0|text|apple|this file contains original code and/or modifications of original code as defined in and that are subject to the apple public source license
CECILL-2.1|text|cecill|this software is governed by the cecill ?(?:v?2(?:\.1)?)? license under french law
CECILL-B|text|cecill|this software is governed by the cecill-b license under french law
CECILL-C|text|cecill|this software is governed by the cecill-c license under french law
CPAL-1.0|text|attribution|the contents of this file are subject to the common public attribution license
SSPL-1.0|text|service|if you make the functionality of the program or a modified version available to third parties as a service, you must make the service source code available
BUSL-1.1|text|production|the licensor hereby grants you the right to copy, modify, create derivative works, redistribute, and make non-production use of the licensed work
BUSL-1.1|text|change|effective on the change date, or the fourth anniversary of the first publicly available distribution
Elastic-2.0|text|hosted|you may not provide the software to third parties as a hosted or managed service, where the service provides users with access to any substantial set of the features
PolyForm-Noncommercial-1.0.0|text|noncommercial|any noncommercial purpose is a permitted purpose
PolyForm-Small-Business-1.0.0|text|company|use of the software for the benefit of your company is use for a permitted purpose if your company has fewer than 100 total individuals
PolyForm-Shield-1.0.0|text|competes|any purpose is a permitted purpose, except for providing any product that competes with the software
LicenseRef-commons-clause|text|sell|the license does not grant to you, and you do not have, the right to sell the software
Parity-7.0.0|text|contribute|contribute software you develop, operate, or analyze with this software, including changes or additions to this software
BlueOak-1.0.0|text|contributor|everyone is free to use this software as long as they .{0,80}? each contributor licenses you to do everything with this software
BlueOak-1.0.0|text|contributor|each contributor licenses you to do everything with this software that would otherwise infringe that contributor's copyright in it
UPL-1.0|text|collectively|any person obtaining a copy of this software, associated documentation and/or data \(collectively the "?software"?\)
BSL-1.0|text|organization|permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license
BSL-1.0|text|executable|unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor
Zlib|text|permission|permission is granted to anyone to use this software for any purpose,? including commercial applications, and to alter it and redistribute it freely
Zlib|text|misrepresented|the origin of this software must not be misrepresented; you must not claim that you wrote the original software
Zlib|text|altered|altered source versions must be plainly marked as such, and must not be misrepresented as being the original software
Libpng|text|png|the png reference library is supplied "?as is"?
Libpng|text|contributing|the contributing authors and .{1,60}? disclaim all warranties, expressed or implied, including, without limitation, the warranties of merchantability
IJG|text|jpeg|this software is based in part on the work of the independent jpeg group
libtiff|text|permission|permission to use, copy, modify, distribute, and sell this software and its documentation for any purpose is hereby granted without fee
NTP|text|permission|permission to use, copy, modify, and distribute this software and its documentation for any purpose with or without fee is hereby granted
NCSA|text|deal|to deal with the software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense
NCSA|text|endorse|neither the names of .{1,120}? nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission\.? ?the software is provided
Unlicense|text|unencumbered|this is free and unencumbered software released into the public domain
Unlicense|text|relinquishment|we intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software
WTFPL|text|verbatim|everyone is permitted to copy and distribute verbatim or modified copies of this license document, and changing it is allowed as long as the name is changed
Beerware|text|beer|if we meet some day, and you think this stuff is worth it, you can buy me a beer
SQLite-blessing|text|blessing|the author disclaims copyright to this source code\. ?in place of a legal notice, here is a blessing
CC0-1.0|text|waived|(?:has )?waived all copyright and related or neighbou?ring rights
CC0-1.0|text|affirmer|affirmer hereby overtly, fully, permanently, irrevocably and unconditionally waives, abandons, and surrenders
CC-BY-4.0|text|attribution|you are free to share and adapt .{0,200}?under the following terms: attribution
CC-BY-4.0|text|attribution|this work is licensed under (?:a|the) creative commons attribution 4\.0 international license
CC-BY-3.0|text|attribution|this work is licensed under (?:a|the) creative commons attribution 3\.0 (?:unported|united states) license
CC-BY-SA-4.0|text|sharealike|this work is licensed under (?:a|the) creative commons attribution-sharealike 4\.0 international license
CC-BY-SA-3.0|text|attribution|this work is licensed under (?:a|the) creative commons attribution-share ?alike 3\.0 (?:unported|united states) license
CC-BY-NC-4.0|text|noncommercial|this work is licensed under (?:a|the) creative commons attribution-noncommercial 4\.0 international license
CC-BY-NC-SA-4.0|text|noncommercial|this work is licensed under (?:a|the) creative commons attribution-noncommercial-sharealike 4\.0 international license
CC-BY-NC-ND-4.0|text|noderivatives|this work is licensed under (?:a|the) creative commons attribution-noncommercial-noderivatives 4\.0 international license
CC-BY-ND-4.0|text|noderivatives|this work is licensed under (?:a|the) creative commons attribution-noderivatives 4\.0 international license
ODbL-1.0|text|database|any rights in individual contents of the database are licensed under the database contents license
ODC-By-1.0|text|commons|is made available under the open data commons attribution license
PDDL-1.0|text|dedication|is made available under the public domain dedication and license
CDLA-Permissive-2.0|text|recipient|a data recipient may use, modify, and share the data made available by data provider\(?s?\)? under this agreement
CDLA-Sharing-1.0|text|enhanced|if you publish data you receive or enhanced data:? .{0,60}?the data .{0,60}?must be published under this agreement
OGL-UK-3.0|text|sector|contains public sector information licensed under the open government licence v?3\.0
Etalab-2.0|text|etalab|(?:open licence|licence ouverte) ?(?:/ ?open licence)?,? (?:version )?2\.0.{0,40}?etalab
OFL-1.1|text|font|this font software is licensed under the sil open font license, version 1\.1
OFL-1.1|text|reserved|no modified version of the font software may use the reserved font name
FTL|text|freetype|portions of this software are copyright .{0,40}?the freetype project
FTL|text|freetype|this (?:file|software) is (?:part|based in part) (?:of|on) the (?:work of the )?freetype (?:project|team)
Bitstream-Vera|text|bitstream|no modified version .{0,40}?named "?bitstream"? or the word "?vera"?
Unicode-DFS-2016|text|unicode|permission is hereby granted, free of charge, to any person obtaining a copy of the unicode data files
ICU|text|icu|icu license - icu 1\.8\.1 and later
OpenSSL|text|openssl|this product includes software developed by the openssl project for use in the openssl toolkit
OpenSSL|text|cryptographic|this product includes cryptographic software written by eric young
SSLeay|text|young|this package is an ssl implementation written by eric young
PHP-3.01|text|php|products derived from this software may not be called "?php"?, nor may "?php"? appear in their name
PHP-3.01|text|php|this product includes php software, freely available from
Zend-2.0|text|zend|the zend license, version 2\.00
PSF-2.0|text|python|psf is making python available to licensee on an "?as is"? basis
PSF-2.0|text|licensee|psf hereby grants licensee a nonexclusive, royalty-free, world-wide license to reproduce, analyze, test, perform and/or display publicly
CNRI-Python|text|initiatives|this license agreement is between the corporation for national research initiatives
Ruby|text|verbatim|you may make and give away verbatim copies of the source form of the software without restriction, provided that you duplicate all of the original copyright notices
Artistic-1.0|text|artistic|the intent of this document is to state the conditions under which a package may be copied, such that the copyright holder maintains some semblance of artistic control
Artistic-2.0|text|package|this license establishes the terms under which a given free software package may be copied, modified, distributed, and/or redistributed
Perl|text|perl|this (?:library|program|module|package) is free software[;:,] you can redistribute it and/or modify it under the same terms as perl itself
PostgreSQL|text|permission|permission to use, copy, modify, and distribute this software and its documentation for any purpose, without fee, and without a written agreement is hereby granted
Sleepycat|text|accompanied|redistributions in any form must be accompanied by information on how to obtain complete source code for the db software
LPPL-1.3c|text|latex|this work may be distributed and/or modified under the conditions of the latex project public license
LPPL-1.3c|text|lppl|this work has the lppl maintenance status
W3C|text|obtaining|by obtaining,? (?:using )?and/or copying this work, you \(the licensee\) agree that you have read, understood, and will comply with the following terms
OLDAP-2.8|text|openldap|openldap is a registered trademark of the openldap foundation
Vim|text|vim|there are no restrictions on distributing unmodified copies of vim except that they must include this license text
QPL-1.0|text|patches|you may choose to distribute (?:the|your) (?:software|modifications) .{0,60}?patches.{0,200}?initial developer
TCL|text|terms|the following terms apply to all files associated with the software unless explicitly disclaimed in individual files
TCL|text|government|the government shall have only "?restricted rights"? in the software and related documentation as defined in the federal acquisition regulations
curl|text|stenberg|copyright \(c\) .{0,30}?daniel stenberg.{0,80}?and many contributors
Spencer-94|text|telephone|this software is not subject to any license of the american telephone and telegraph company
Xnet|text|california|and to permit persons to whom the software is furnished to do so, subject to the following conditions:? ?.{0,200}?laws of the state of california
AML|text|apple|in consideration of your agreement to abide by the following terms, and subject to these terms, apple grants you
NASA-1.3|text|originally|this open source agreement \("?agreement"?\) defines the rights of use, reproduction, distribution, modification and redistribution of certain computer software originally released by the united states government
LicenseRef-us-government|text|government|this (?:software|work) (?:was|is) (?:prepared|developed|a work) (?:by|of) (?:the |an )?(?:united states|u\.s\.) government .{0,80}?(?:is )?not subject to (?:domestic )?copyright protection
LicenseRef-nist|text|nist|nist-developed software is provided by nist as a public service
LicenseRef-us-works|text|pursuant|pursuant to title 17,? (?:section|united states code,? section) 105
MS-PL|text|compiled|if you distribute any portion of the software in compiled or object code form, you may only do so under a license that complies with this license
MS-RL|text|recipients|for any file you distribute that contains code from the software \(in source code or binary format\), you must provide recipients the source code to that file
LicenseRef-ms-eula|text|microsoft|these license terms are an agreement between microsoft corporation \(or based on where you live, one of its affiliates\) and you
Intel|text|intel|neither the name of intel corporation nor the names of its contributors may be used to endorse
Intel-ACPI|text|intel|intel grants, free of charge, to any person \("?licensee"?\) obtaining a copy of the source code appearing in this file
Nvidia|text|nvidia|nvidia corporation and its licensors retain all intellectual property and proprietary rights in and to this software
Nvidia|text|possessors|users and possessors of this source code are hereby granted a nonexclusive, royalty-free license to use this code
LicenseRef-qualcomm|text|patent|no express or implied licenses to any party's patent rights are granted by this license\. ?this software is provided by the copyright holders
LicenseRef-broadcom|text|broadcom|unless you and broadcom execute a separate written software license agreement governing use of this software
LicenseRef-openrail|text|derivatives|you agree not to use the model or derivatives of the model:? ?.{0,80}?in any way that violates any applicable
OpenRAIL-M|text|rail|(?:big ?science|creativeml) (?:open ?)?rail(?:-| )?m
LicenseRef-research-only|text|research|(?:may|can|shall|to) (?:only )?be used (?:only |solely |exclusively )?for (?:non-?commercial )?(?:academic )?research(?: purposes)?(?: only)?
LicenseRef-evaluation|text|evaluation|for (?:internal )?evaluation (?:and testing )?purposes only
LicenseRef-academic|text|free|free for (?:academic|educational) (?:and non-?commercial )?use
LicenseRef-personal-use|text|personal|for personal(?:,| and)? non-?commercial use only
LicenseRef-no-derivatives|notice|derivative|no derivative works? (?:is|are) (?:permitted|allowed)
LicenseRef-public-domain|notice|domain|(?:released|placed|dedicated|is|are) (?:in(?:to)?|to) the public domain
LicenseRef-public-domain|notice|domain|public domain (?:software|code|work|dedication)
LicenseRef-all-rights-reserved|notice|rights|all rights reserved
LicenseRef-copyright|notice|copyright|copyright (?:\(c\)|©)? ?(?:19|20)\d\d(?: ?[-,] ?(?:19|20)?\d\d)*
LicenseRef-copyright|notice|copyrighted|(?:is|are) copyrighted (?:material|works?|by)
LicenseRef-see-file|notice|license|(?:see|refer to) the (?:accompanying )?(?:file )?"?license(?:\.txt|\.md)?"? (?:file )?for (?:the )?(?:full )?(?:license|copyright|details|terms)
LicenseRef-see-file|notice|copying|(?:see|refer to) the (?:accompanying )?(?:file )?"?copying(?:\.txt|\.md)?"? (?:file )?for (?:the )?(?:full )?(?:license|copyright|details|terms)
LicenseRef-see-file|notice|licen|(?:license|licence) (?:information|terms|details) (?:is|are|can be) (?:found )?in the (?:accompanying )?(?:file )?"?(?:license|copying|notice)
LicenseRef-bsd-style|notice|governed|use of this source code is governed by an? (?:bsd|mit|apache)-style license that can be found in the license file
LicenseRef-proprietary|notice|permission|may not be (?:copied|reproduced|distributed)[^.]{0,80}? without (?:the )?(?:prior )?(?:express )?(?:written )?permission
LicenseRef-proprietary|notice|confidential|(?:proprietary and confidential|confidential and proprietary)
LicenseRef-proprietary|notice|unauthori|unauthori[sz]ed (?:copying|use|reproduction|distribution|disclosure) of this (?:file|software|document|material)
LicenseRef-proprietary|notice|secret|(?:unpublished|contains) (?:proprietary )?trade secrets? of
LicenseRef-proprietary|notice|reverse|you (?:may|shall|must) not (?:[a-z]+,? ){0,6}reverse[- ]engineer
LicenseRef-no-warranty|notice|warrant|(?:provided|distributed) "?as is"?,? without (?:any )?warrant(?:y|ies) of any kind
LicenseRef-no-warranty|notice|warrant|there is (?:absolutely )?no warranty (?:whatsoever|for this|to the extent permitted)
LicenseRef-copyleft|notice|copyleft|copyleft (?:licen[sc]e|notice|all wrongs reserved)
LicenseRef-commercial|notice|commercial|(?:under|requires|purchase) an? commercial licen[sc]e
LicenseRef-dual|notice|dual|dual[- ]licensed under
LicenseRef-eula|notice|agreement|end[- ]user licen[sc]e agreement
LicenseRef-shareware|notice|shareware|this (?:program|software|product) is shareware
LicenseRef-freeware|notice|freeware|this (?:program|software|product) is freeware
LicenseRef-trial|notice|trial|trial (?:version|period) (?:of|for|expires)
LicenseRef-tdm|notice|mining|text and data mining (?:is|are)? ?(?:not permitted|prohibited|reserved|opt-?out)
LicenseRef-no-ai-training|notice|train|(?:may not|must not|shall not|not) be used (?:to|for) train(?:ing)? (?:of )?(?:any )?(?:ai|artificial intelligence|machine learning|language) (?:models?|systems?)
LicenseRef-no-scraping|notice|scraping|(?:automated )?scraping (?:(?:and|or) crawling )?of this (?:site|content|website) is (?:prohibited|not permitted|forbidden)
"""
