"""Unabridged public licence texts and headers, wrapped, commented, tagged."""

import textwrap

from countlens.llm import license_rules

MIT = """MIT License

Copyright (c) 2021 Some Body

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR
IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE
AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER
LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM,
OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE
SOFTWARE.
"""
APACHE = """Copyright 2020 Some Body

Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at

    http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software
distributed under the License is distributed on an "AS IS" BASIS,
WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.
See the License for the specific language governing permissions and
limitations under the License.
"""
BSD = """Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice,
   this list of conditions and the following disclaimer in the documentation
   and/or other materials provided with the distribution.
{more}
THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS"
AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE
DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE
FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL
DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR
SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER
CAUSED.
"""
NAME = """
3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission.
"""
GNU3 = """This program is free software: you can redistribute it and/or modify
it under the terms of the {name} as published by
the Free Software Foundation, either version 3 of the License, or
(at your option) any later version.

This program is distributed in the hope that it will be useful,
but WITHOUT ANY WARRANTY; without even the implied warranty of
MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the
{name} for more details.

You should have received a copy of the {name}
along with this program.  If not, see <https://www.gnu.org/licenses/>.
"""
GPL2 = """This program is free software; you can redistribute it and/or modify
it under the terms of the GNU General Public License as published by
the Free Software Foundation; either version 2 of the License, or
(at your option) any later version.
"""
ISC = """Permission to use, copy, modify, and/or distribute this software for any
purpose with or without fee is hereby granted, provided that the above
copyright notice and this permission notice appear in all copies.

THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH
REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY
AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT,
INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM
LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR
OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR
PERFORMANCE OF THIS SOFTWARE.
"""
MPL = """This Source Code Form is subject to the terms of the Mozilla Public
License, v. 2.0. If a copy of the MPL was not distributed with this
file, You can obtain one at https://mozilla.org/MPL/2.0/.
"""
UNLICENSE = """This is free and unencumbered software released into the public domain.

Anyone is free to copy, modify, publish, use, compile, sell, or
distribute this software, either in source code form or as a compiled
binary, for any purpose, commercial or non-commercial, and by any
means.
"""
PLAIN = [
    (MIT, "MIT"), (APACHE, "Apache"), (BSD.format(more=""), "BSD-2-Clause"), (BSD.format(more=NAME), "BSD-3-Clause"), (ISC, "ISC"), (MPL, "MPL"), (UNLICENSE, "Unlicense"),
    (GPL2, "GPL-or-later"), *((GNU3.format(name=n), f"{g}-or-later") for g, n in license_rules._GNU.items()),
]


def commented(text, sign, first="", last=""):
    return "\n".join(filter(None, [first, *((sign + " " + line).rstrip() for line in text.split("\n")), last]))


def test_real_texts_in_every_dress(spark):
    want, rows = {}, []
    for text, name in PLAIN:
        unwrapped = "\n\n".join(" ".join(p.split()) for p in text.split("\n\n"))
        narrow = "\n\n".join(textwrap.fill(" ".join(p.split()), 40) for p in text.split("\n\n"))
        dresses = [text, unwrapped, narrow, commented(text, "#"), commented(text, "//"), commented(text, " *", "/*", " */"), commented(text, "--"), commented(text, ";;"), text.replace("\n", "\r\n")]
        for dress in dresses:
            for around in (dress, "Some words before that end nowhere\n\n" + dress + "\nimport os\n"):
                want[len(rows)] = name
                rows.append((len(rows), around))
    got = {r["doc_id"]: r["licences"] for r in license_rules.licences(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == want


def test_tags_and_single_lines(spark):
    cases = [
        ("// SPDX-License-Identifier: MIT\nint x;", "MIT", ""), ("# SPDX-License-Identifier: Apache-2.0", "Apache", "2.0"),
        ("/* SPDX-License-Identifier: GPL-2.0-or-later */", "GPL-or-later", "2.0"), ("SPDX-License-Identifier: (MIT OR Apache-2.0)", "Apache,MIT", "2.0"),
        ("<!-- SPDX-License-Identifier: LGPL-2.1-only -->", "LGPL", "2.1"), ("a line without an end\nReleased under the MIT License.\nand more", "MIT", ""),
        ("Licensed under CC BY-SA 4.0.", "CC-BY-SA", "4.0"), ("nothing of the kind: no licence, no software", "", ""), ("", "", ""),
    ]
    df = spark.createDataFrame([(n, t, "extra") for n, (t, _, _) in enumerate(cases)], "doc_id long, text string, known string")
    for r in license_rules.licences(df).collect():
        assert (r["licences"], r["versions"]) == cases[r["doc_id"]][1:], cases[r["doc_id"]]


def test_sql_is_the_same_on_real_texts(spark):
    import duckdb
    import pandas as pd

    docs = pd.DataFrame({"doc_id": range(3 * len(PLAIN)), "text": [d for t, _ in PLAIN for d in (t, commented(t, "#"), "x " + commented(t, " *", "/*", "*/"))]})
    con = duckdb.connect()
    con.register("documents", docs)
    r = con.execute(license_rules.sql())
    cols = [d[0] for d in r.description]
    got = license_rules.licences(spark.createDataFrame(docs)).select(*cols).collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, r.fetchall()))
