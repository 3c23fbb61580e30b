"""The licence catalogue against notices and texts written down apart from it."""

from importlib.resources import files

import duckdb

from edgeloom.llm import licenses, queries

NOTICES = {
    "This work is licensed under the GNU General Public License, version 3.": "GPL-3.0",
    "Licensed under CC BY-NC 4.0.": "CC-BY-NC-4.0",
    "Released under the MIT License.": "MIT",
    "Licensed under the Apache License, Version 2.0.": "Apache-2.0",
    "This software is licensed under the terms of the GNU GPL v2": "GPL-2.0",
    "# This project is released under the GPLv3.": "GPL-3.0",
    "This program is distributed under version 3 of the GNU Lesser General Public License.": "LGPL-3.0",
    "This file is licensed under the terms of the Mozilla Public License, v. 2.0.": "MPL-2.0",
    "This file is licensed under the Mozilla Public License, v2.0.": "MPL-2.0",
    "Released under the 3-Clause BSD Licence": "BSD-3-Clause",
    "This code is licensed under the BSD 2-Clause License.": "BSD-2-Clause",
    "This work is licensed under a Creative Commons Attribution 4.0 International License.": "CC-BY-4.0",
    "This work is licensed under the Creative Commons Attribution-ShareAlike 4.0 International License.": "CC-BY-SA-4.0",
    "This work is licensed under CC BY-NC-ND 4.0": "CC-BY-NC-ND-4.0",
    "This work is released under CC0 1.0 Universal": "CC0-1.0",
    "This software is released under the Unlicense": "Unlicense",
    "This project is licensed under the ISC License.": "ISC",
    "All rights reserved.": None,
    "We wondered what is licensed under the MIT License.": None,
}
BSD = """Copyright (c) 2019, Somebody
All rights reserved.

Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice,
   this list of conditions and the following disclaimer in the documentation
   and/or other materials provided with the distribution.

{}THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS"
AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE
DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE
FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL
DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR
SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER
CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY,
OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE
OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.
"""
THIRD = """3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission.

"""


def test_notices(spark):
    docs = spark.createDataFrame([(i, f"some words\n  {t}\nmore words") for i, t in enumerate(NOTICES)], "doc_id long, text string")
    got = {r.doc_id: r.notices for r in licenses.scan(docs).collect()}
    assert {t: got[i] for i, t in enumerate(NOTICES)} == NOTICES


def test_whole_texts(spark):
    held = files("edgeloom.llm").joinpath("licence_texts")
    texts = [(n, held.joinpath(f"{n}.txt").read_text()) for n in ("Apache-2.0", "GPL-2.0", "GPL-3.0", "LGPL-3.0", "MPL-2.0", "CC-BY-4.0", "CC-BY-SA-4.0", "CC0-1.0", "Unlicense")]
    texts += [(n, t.replace("\n", "\r\n")) for n, t in texts[:2]]
    texts += [("GPL-3.0", texts[2][1].split("How to Apply")[0]), ("BSD-2-Clause", BSD.replace("All rights reserved.\n", "").format("")), ("BSD-3-Clause", "BSD 3-Clause License\n\n" + BSD.replace("All rights reserved.\n", "").format(THIRD)), ("BSD-3-Clause", BSD.format(THIRD))]
    docs = spark.createDataFrame([(i, t) for i, (_, t) in enumerate(texts)], "doc_id long, text string")
    got = {r.doc_id: r.licence for r in licenses.scan(docs).collect()}
    assert [got[i] for i in range(len(texts))] == [n for n, _ in texts]


def test_every_entry_has_one_licence():
    names = {}
    for name, text in licenses.LICENCES:
        assert names.setdefault(licenses.canonical(text), name) == name


def test_given_documents(spark):
    """Every document with one of the licence lines of the given table is found."""
    path = "/root/testdata/sf0.01"
    lines = [t for t in NOTICES if NOTICES[t]][:4]
    want = dict(duckdb.execute("SELECT line, count(*) FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM read_parquet(?)) WHERE line IN (SELECT unnest(?)) GROUP BY line", [f"{path}/documents.parquet", lines]).fetchall())
    rows = queries.op6_license_scan(spark, path).collect()
    assert len(want) == 4 and all(sum(r.notices == NOTICES[t] for r in rows) == n for t, n in want.items())
