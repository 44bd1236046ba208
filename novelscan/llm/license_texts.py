"""Signatures of licence bodies: sentences that only one licence, or one family, has.

Each is (label, keyword, pattern) over normalised words: lower case, single spaces, no punctuation.
"""

# --- fixed values: wording of public licences ---
SIGNATURES: tuple[tuple[str, str, str], ...] = (
    # permissive
    ("mit", "sublicense", r"to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to"),
    ("mit", "substantial", r"the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("mit", "noninfringement", r"fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable"),
    ("mit-0", "sublicense", r"distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so (?=the software is provided)"),
    ("x11", "consortium", r"except as contained in this notice the name of the x consortium shall not be used in advertising"),
    ("x11", "advertising", r"except as contained in this notice the names? of (?:\w+ ){1,8}shall not be used in advertising or otherwise to promote the sale"),
    ("isc", "fee", r"permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice"),
    ("0bsd", "fee", r"permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted(?! provided)"),
    ("hpnd", "documentation", r"permission to use copy modify (?:and )?distribute(?: and sell)? this software and its documentation for any purpose(?: and)?(?: is hereby granted)? without (?:written agreement|fee)"),
    ("ntp", "fee", r"permission to use copy modify and distribute this software and its documentation for any purpose with or without fee is hereby granted"),
    ("bsd", "redistribution", r"redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", "redistributions", r"redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation"),
    ("bsd-3-clause", "endorse", r"neither the names? of (?:\w+ ){1,14}nor the names of its contributors may be used to endorse or promote products derived from this software"),
    ("bsd-3-clause", "endorse", r"the names? of (?:\w+ ){1,10}may not be used to endorse or promote products derived from this software without (?:specific )?prior written permission"),
    ("bsd-4-clause", "advertising", r"all advertising materials mentioning features or use of this software must display the following acknowledge?ment"),
    ("bsd-protection", "propagate", r"you may propagate modified versions under the terms of this license alone"),
    ("zlib", "altered", r"altered source versions must be plainly marked as such and must not be misrepresented as being the original software"),
    ("zlib", "misrepresented", r"the origin of this software must not be misrepresented you must not claim that you wrote the original software"),
    ("zlib", "arising", r"in no event will the authors be held liable for any damages arising from the use of this software"),
    ("bsl-1.0", "executable", r"unless such copies or derivative works are solely in the form of machine executable object code generated by a source language processor"),
    ("unlicense", "unencumbered", r"this is free and unencumbered software released into the public domain"),
    ("unlicense", "relinquishment", r"we intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights"),
    ("wtfpl", "fuck", r"you just do what the fuck you want to"),
    ("beerware", "stuff", r"as long as you retain this notice you can do whatever you want with this stuff"),
    ("beerware", "beer", r"you think this stuff is worth it you can buy me a beer in return"),
    ("ncsa", "deal", r"to deal with the software without restriction including without limitation the rights"),
    ("postgresql", "agreement", r"permission to use copy modify and distribute this software and its documentation for any purpose without fee and without a written agreement is hereby granted"),
    ("psf-2.0", "psf", r"psf hereby grants licensee a nonexclusive royalty free world ?wide license"),
    ("python-2.0", "beopen", r"beopen python open source license agreement"),
    ("cnri-python", "cnri", r"cnri hereby grants licensee a nonexclusive royalty free world ?wide license"),
    ("openssl", "openssl", r"this product includes software developed by the openssl project for use in the openssl toolkit"),
    ("ssleay", "ssl", r"this package is an ssl implementation written by eric young"),
    ("ftl", "freetype", r"the freetype project is copyright|portions of this software are copyright .{0,60}the freetype project"),
    ("libtiff", "sell", r"permission to use copy modify distribute and sell this software and its documentation for any purpose is hereby granted without fee provided that"),
    ("libpng", "png", r"the png reference library is supplied as is"),
    ("ijg", "jpeg", r"this software is based in part on the work of the independent jpeg group"),
    ("unicode", "unicode", r"permission is hereby granted free of charge to any person obtaining a copy of the unicode data files"),
    ("w3c", "obtaining", r"by obtaining using and or copying this work you the licensee agree that you have read understood and will comply"),
    ("w3c", "royalty", r"permission to copy modify and distribute this (?:software and its documentation|work) with or without modification for any purpose and without fee or royalty is hereby granted"),
    ("php-3.01", "php", r"products derived from this software may not be called php nor may php appear in their name"),
    ("vim", "vim", r"there are no restrictions on distributing unmodified copies of vim"),
    ("zpl", "zope", r"the name zope corporation|zope corporation and contributors"),
    ("sleepycat", "db", r"redistributions in any form must be accompanied by information on how to obtain complete source code for the db software"),
    ("tcl", "authors", r"the authors hereby grant permission to use copy modify distribute and license this software and its documentation for any purpose"),
    ("mulanpsl-2.0", "mulan", r"mulan permissive software license"),
    ("upl-1.0", "larger", r"each of which is a larger work to which the software is contributed by such licensors"),
    ("blessing", "forgive", r"may you find forgiveness for yourself and forgive others"),
    ("blueoak-1.0.0", "contributor", r"each contributor licenses you to do everything with this software that would otherwise infringe"),
    # apache
    ("apache-2.0", "perpetual", r"each contributor hereby grants to you a perpetual worldwide non exclusive no charge royalty free irrevocable copyright license to reproduce"),
    ("apache-2.0", "counterclaim", r"if you institute patent litigation against any entity including a cross claim or counterclaim in a lawsuit alleging that the work"),
    ("apache-2.0", "compliance", r"you may not use this file except in compliance with the license you may obtain a copy of the license at http(?:s)? www apache org licenses license 2 0"),
    ("apache-2.0", "notice", r"if the work includes a notice text file as part of its distribution then any derivative works that you distribute must include a readable copy"),
    ("apache-1.1", "apache", r"this product includes software developed by the apache software foundation"),
    ("apache-1.0", "apache", r"this product includes software developed by the apache group for use in the apache http server project"),
    # gnu family
    ("gpl-2.0-or-later", "redistribute", r"redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version"),
    ("gpl-3.0-or-later", "redistribute", r"redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl-2.0-only", "redistribute", r"redistribute it and or modify it under the terms of the gnu general public license(?: version 2)? as published by the free software foundation(?: version 2 of the license)?(?= this program)"),
    ("lgpl-2.0-or-later", "library", r"under the terms of the gnu library general public license as published by the free software foundation either version 2 of the license or at your option any later version"),
    ("lgpl-2.1-or-later", "lesser", r"under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version"),
    ("lgpl-3.0-or-later", "lesser", r"under the terms of the gnu lesser general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("agpl-3.0-or-later", "affero", r"under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl-1.0", "mercy", r"the license agreements of most software companies try to keep users at the mercy of those companies"),
    ("gpl-2.0", "freedom", r"the licenses for most software are designed to take away your freedom to share and change it by contrast the gnu general public license is intended to guarantee your freedom to share and change free software"),
    ("gpl-2.0", "licensed", r"you must cause any work that you distribute or publish that in whole or in part contains or is derived from the program or any part thereof to be licensed as a whole"),
    ("gpl-3.0", "circumvention", r"protecting users legal rights from anti circumvention law"),
    ("gpl-3.0", "convey", r"you may convey a work based on the program or the modifications to produce it from the program in the form of source code"),
    ("gpl-3.0", "copyleft", r"the gnu general public license is a free copyleft license for software and other kinds of works"),
    ("agpl-3.0", "remotely", r"if you modify the program your modified version must prominently offer all users interacting with it remotely through a computer network"),
    ("lgpl-2.1", "libraries", r"this license the lesser general public license applies to some specially designated software packages typically libraries"),
    ("lgpl-2.0", "specially", r"this license the library general public license applies to some specially designated free software foundation software"),
    ("lgpl-3.0", "incorporates", r"this version of the gnu lesser general public license incorporates the terms and conditions of version 3 of the gnu general public license"),
    ("gfdl", "invariant", r"with no invariant sections no front cover texts and no back cover texts"),
    ("gfdl", "documentation", r"permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("gpl-classpath-exception", "exception", r"as a special exception the copyright holders of this library give you permission to link this library with independent modules"),
    ("gpl-gcc-exception", "exception", r"this gcc runtime library exception exception is an additional permission under section 7"),
    ("gpl-bison-exception", "bison", r"as a special exception you may create a larger work that contains part or all of the bison parser skeleton"),
    ("gpl-autoconf-exception", "autoconf", r"as a special exception .{0,120}configuration script generated by autoconf"),
    ("linux-syscall-note", "kernel", r"this copyright does not cover user programs that use kernel services by normal system calls"),
    ("llvm-exception", "compiling", r"as an exception if as a result of your compiling your source code portions of this software are embedded into an object form"),
    # weak copyleft
    ("mpl-1.1", "contents", r"the contents of this file are subject to the mozilla public license version 1 1"),
    ("mpl-1.0", "contents", r"the contents of this file are subject to the mozilla public license version 1 0"),
    ("mpl-2.0", "mozilla", r"this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("mpl-2.0", "mpl", r"if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("mpl-2.0", "incompatible", r"this source code form is incompatible with secondary licenses as defined by the mozilla public license"),
    ("npl-1.1", "netscape", r"the contents of this file are subject to the netscape public license"),
    ("cddl-1.0", "contents", r"the contents of this file are subject to the terms of the common development and distribution license"),
    ("cddl-1.0", "cddl", r"when distributing covered code include this cddl header in each file"),
    ("epl-1.0", "eclipse", r"this program and the accompanying materials are made available under the terms of the eclipse public license v(?:ersion)? ?1 0"),
    ("epl-2.0", "eclipse", r"this program and the accompanying materials are made available under the terms of the eclipse public license (?:v(?:ersion)? ?)?2 0"),
    ("epl-1.0", "accompanying", r"the accompanying program is provided under the terms of this eclipse public license agreement"),
    ("cpl-1.0", "accompanying", r"the accompanying program is provided under the terms of this common public license agreement"),
    ("ipl-1.0", "accompanying", r"the accompanying program is provided under the terms of this ibm public license agreement"),
    ("ms-pl", "trademarks", r"this license does not grant you rights to use any contributors name logo or trademarks"),
    ("ms-rl", "reciprocal", r"reciprocal grants for any file you distribute that contains code from the software"),
    ("apsl-2.0", "apple", r"this file contains original code and or modifications of original code as defined in and that are subject to the apple public source license"),
    ("artistic-1.0", "artistic", r"the intent of this document is to state the conditions under which a package may be copied such that the copyright holder maintains some semblance of artistic control"),
    ("artistic-2.0", "establishes", r"this license establishes the terms under which a given free software package may be copied modified distributed and or redistributed"),
    ("eupl-1.2", "eupl", r"licensed under the eupl(?: version)? 1 2"),
    ("cecill", "cecill", r"this software is governed by the cecill (?:b |c )?license under french law"),
    ("osl-3.0", "open", r"licensed under the open software license version 3 0"),
    ("afl-3.0", "academic", r"licensed under the academic free license version 3 0"),
    ("rpl-1.5", "reciprocal", r"reciprocal public license"),
    ("qpl-1.0", "unmodified", r"you may copy and distribute the software in unmodified form provided that the entire package"),
    ("lppl", "latex", r"this work may be distributed and or modified under the conditions of the latex project public license"),
    ("ofl-1.1", "font", r"this font software is licensed under the sil open font license version 1 1"),
    ("ofl-1.1", "font", r"neither the font software nor any of its individual components in original or modified versions may be sold by itself"),
    ("bitstream-vera", "bitstream", r"bitstream vera is a trademark of bitstream inc"),
    # content and data
    ("cc0-1.0", "affirmer", r"affirmer hereby overtly fully permanently irrevocably and unconditionally waives abandons and surrenders all of affirmer s copyright"),
    ("cc0-1.0", "waiving", r"the person who associated a work with this deed has dedicated the work to the public domain by waiving"),
    ("cc0-1.0", "neighboring", r"to the extent possible under law (?:\w+ ){1,8}(?:has|have) waived all copyright and related or neighboring rights"),
    ("cc-by", "creative", r"by exercising the licensed rights defined below you accept and agree to be bound by the terms and conditions of this creative commons attribution (?:\w+ ){0,4}public license"),
    ("cc-by-sa", "creative", r"the adapter s license you apply must be a creative commons license with the same license elements this version or later or a by sa compatible license"),
    ("cc-by-nc", "noncommercial", r"noncommercial means not primarily intended for or directed towards commercial advantage or monetary compensation"),
    ("cc-by-nd", "adapted", r"for the avoidance of doubt you do not have permission under this public license to share adapted material"),
    ("odbl-1.0", "database", r"this (?:data|database|\w+) is made available under the open database license"),
    ("odc-by-1.0", "commons", r"is made available under the open data commons attribution license"),
    ("pddl-1.0", "dedication", r"is made available under the public domain dedication and license"),
    ("cdla-permissive-1.0", "community", r"community data license agreement permissive"),
    ("cdla-sharing-1.0", "community", r"community data license agreement sharing"),
    ("ogl-uk-3.0", "government", r"contains public sector information licensed under the open government licence v3 0"),
    ("etalab-2.0", "ouverte", r"licence ouverte open licence"),
    # source available and models
    ("busl-1.1", "licensor", r"the licensor hereby grants you the right to copy modify create derivative works redistribute and make non production use of the licensed work"),
    ("sspl-1.0", "service", r"if you make the functionality of the program or a modified version available to third parties as a service you must make the service source code available"),
    ("elastic-2.0", "hosted", r"you may not provide the software to third parties as a hosted or managed service where the service provides users with access to any substantial set"),
    ("commons-clause", "sell", r"without limiting other conditions in the license the grant of rights under the license will not include .{0,60}right to sell the software"),
    ("polyform-noncommercial-1.0.0", "polyform", r"polyform noncommercial license"),
    ("polyform-shield-1.0.0", "polyform", r"polyform shield license"),
    ("polyform-small-business-1.0.0", "polyform", r"polyform small business license"),
    ("openrail", "restrictions", r"use based restrictions as referenced in paragraph 5 must be included as an enforceable provision"),
    ("llama", "monthly", r"the monthly active users of the products or services made available by or for licensee .{0,60}is greater than 700 million"),
    ("gemma", "gemma", r"use of gemma (?:is|models are) (?:governed by|subject to) the gemma terms of use|gemma is provided under and subject to the gemma terms of use"),
    ("json", "evil", r"the software shall be used for good not evil"),
    ("hippocratic", "hippocratic", r"hippocratic license"),
    ("sun-bcl", "sun", r"sun microsystems inc binary code license agreement"),
    ("oracle-bcl", "oracle", r"oracle binary code license agreement for the java se platform"),
    ("nvidia-eula", "cuda", r"nvidia cuda toolkit end user license agreement|license agreement for nvidia software development kits"),
    ("intel-ssl", "intel", r"intel simplified software license"),
    ("proprietary", "confidential", r"this (?:document|software|file) (?:contains|is) (?:the )?(?:proprietary and confidential|confidential and proprietary) (?:information|property)"),
    ("proprietary", "unauthorized", r"unauthorized (?:copying|reproduction|distribution|use) (?:or distribution )?of this (?:file|software|document|material) (?:\w+ ){0,6}is strictly prohibited"),
    ("proprietary", "reproduced", r"no part of this (?:publication|document|book|work) may be reproduced (?:distributed )?(?:stored in a retrieval system )?(?:or )?transmitted"),
)
# --- end of fixed values ---
