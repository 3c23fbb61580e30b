"""Licence scans by canonical digest lookup (native).

A text is normalised - case, punctuation, copyright lines, equivalent spellings, white space - and the
SHA-256 of the result is hash-joined with the digests of known licences.  The same lookup is applied to
whole texts and, with ``notices``, to each line taken as an entire notice.  The catalogue is a constant
of this module and its folder ``licence_texts`` (its size does not follow the data), so it is broadcast.

The catalogue holds every spelling of a licence's name after every opening below, and whole texts of all
licences but CC-BY-NC-4.0, CC-BY-ND-4.0, CC-BY-NC-SA-4.0 and CC-BY-NC-ND-4.0, which are known by notice
only.  A text that was changed, or that names a project's own holder in a condition, has another digest.

Edge cases: null and empty texts, and texts that hold nothing but punctuation or copyright lines,
normalise to the empty string, which matches nothing; repeated rows are scanned separately; an empty
table gives an empty result; the id column is carried through whatever its value.
"""

from __future__ import annotations

import json
import re
from hashlib import sha256
from importlib.resources import files
from zlib import crc32

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Equivalent spellings (pattern, common form), applied to lower-case text in this order.
EQUIVALENTS = (
    ("licence", "license"),
    ("organisation", "organization"),
    ("non-infringement", "noninfringement"),
    ("non-commercial", "noncommercial"),
    ("https://", "http://"),
    ("copyright owner", "copyright holder"),
    ("per cent", "percent"),
    ("whilst", "while"),
)
COPYRIGHT_LINE = r"(?m)^[^\p{L}\p{N}\n]*(copyright|\(c\)|©)[^\n]*$"
NOT_WORD = r"[^\p{L}\p{N}\n]+"

# Licence texts and notices (public texts).
_MIT_GRANT = (
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated "
    'documentation files (the "Software"), to deal in the Software without restriction, including without limitation '
    "the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and "
    "to permit persons to whom the Software is furnished to do so, subject to the following conditions:\n\n"
    "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\n\n"
    'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE '
    "WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR "
    "COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR "
    "OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
_ISC_BODY = (
    "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
)
_ISC_DISCLAIMER = (
    'THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL '
    "IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, "
    "INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN "
    "AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR "
    "PERFORMANCE OF THIS SOFTWARE."
)
_BSD_OPENING = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the "
    "following conditions are met:\n\n"
)
_BSD_CONDITIONS = (
    "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
    "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following "
    "disclaimer in the documentation and/or other materials provided with the distribution.",
)
_BSD_NAMES = (
    "Neither the name of {} nor the names of its contributors may be used to endorse or promote products derived from "
    "this software without specific prior written permission."
)
_BSD_DISCLAIMER = (
    'THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, '
    "INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE "
    "DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, "
    "SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR "
    "SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, "
    "WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE "
    "OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
# Whose name the third BSD condition protects in texts without a project's own name.
_BSD_HOLDERS = ("the copyright holder", "the copyright holders", "the author", "the <organization>", "the University", "Google Inc.")


def _headed(body: str, *titles: str) -> list[str]:
    """The body under no title and each title, with the line that often follows the copyright line or without."""
    return [t + reserved + body for t in ("",) + titles for reserved in ("", "All rights reserved.\n\n")]


def _bsd(title: str, holders: tuple[str, ...] = ()) -> list[str]:
    """The BSD text with the title or without, its conditions numbered or marked by bullets."""
    out = []
    for third in [(_BSD_NAMES.format(h),) for h in holders] or [()]:
        conditions = _BSD_CONDITIONS + third
        for rows in ([f"{i}. {c}" for i, c in enumerate(conditions, 1)], [f"* {c}" for c in conditions]):
            body = _BSD_OPENING + "\n\n".join(rows) + "\n\n" + _BSD_DISCLAIMER
            out += _headed(body, f"{title}\n\n")
    return out


# Licences whose whole text is a file of ``licence_texts``; several files are several editions.
_TEXT_FILES = {
    "Apache-2.0": ("Apache-2.0.txt",),
    "GPL-3.0": ("GPL-3.0.txt", "GPL-3.0.unwrapped.txt"),
    "GPL-2.0": ("GPL-2.0.txt", "GPL-2.0.unwrapped.txt"),
    "LGPL-3.0": ("LGPL-3.0.txt",),
    "MPL-2.0": ("MPL-2.0.txt",),
    "CC-BY-4.0": ("CC-BY-4.0.txt",),
    "CC-BY-SA-4.0": ("CC-BY-SA-4.0.txt",),
    "CC0-1.0": ("CC0-1.0.txt",),
    "Unlicense": ("Unlicense.txt",),
}
_END = "END OF TERMS AND CONDITIONS"


def _file_texts(name: str) -> list[str]:
    """The file's text, the same without the appendix after its terms, and a public licence without what frames it."""
    text = files(__package__).joinpath("licence_texts", name).read_text(encoding="utf-8")
    out = [text]
    if _END in text:
        out += [text[: text.index(_END) + len(_END)], text[: text.index(_END)]]
    parts = re.split(r"(?m)^={20,}$", text)
    if len(parts) > 2:
        out.append(parts[-2])
    return out


def _unwrapped(text: str) -> str:
    """The text with a line per paragraph: a wrapped line that starts with 'copyright' would be taken for a notice."""
    return "\n\n".join(" ".join(p.split()) for p in re.split(r"\n\s*\n", text))


def _versions(names: tuple[str, ...], versions: tuple[str, ...]) -> list[str]:
    spelt = [f"{n}{sep}{v}" for n in names for v in versions for sep in (" ", " v", ", v. ", ", version ")]
    return spelt + [f"version {v} of the {n}" for n in names for v in versions]


def _public(code: str, words: str) -> list[str]:
    """Spellings of a Creative Commons 4.0 licence."""
    bases = [f"CC {code} 4.0", f"Creative Commons {code} 4.0", f"Creative Commons {words} 4.0"]
    long = [f"{b} International" for b in bases]
    return [b + tail for b in bases + long for tail in ("", " License")] + [f"{bases[2]} International ({bases[0]})", f"{bases[2]} International License ({bases[0]})", f"{bases[2]} International Public License"]


_GPL_NAMES = ("GNU General Public License", "GNU GPL", "GPL", "General Public License")
_LGPL_NAMES = ("GNU Lesser General Public License", "GNU LGPL", "LGPL", "Lesser General Public License")
# How notices name each licence.
SPELLINGS = {
    "MIT": ["MIT License", "MIT License (MIT)", "MIT", "Expat License", "MIT/Expat License"],
    "ISC": ["ISC License", "ISC License (ISC)", "ISC"],
    "0BSD": ["0BSD", "0BSD License", "Zero-Clause BSD License", "BSD Zero Clause License", "BSD 0-Clause License"],
    "Apache-2.0": _versions(("Apache License", "Apache Software License", "Apache"), ("2.0", "2")) + ["Apache 2.0 License", "Apache 2 License", "Apache-2.0 License", "Apache License, Version 2.0 (Apache-2.0)"],
    "BSD-3-Clause": ["BSD 3-Clause", "BSD 3-Clause License", "3-Clause BSD License", "3-Clause BSD", "Three-Clause BSD License", "New BSD License", "Modified BSD License", "Revised BSD License", 'BSD 3-Clause "New" or "Revised" License'],
    "BSD-2-Clause": ["BSD 2-Clause", "BSD 2-Clause License", "2-Clause BSD License", "2-Clause BSD", "Two-Clause BSD License", "Simplified BSD License", "FreeBSD License", 'BSD 2-Clause "Simplified" License'],
    "GPL-3.0": _versions(_GPL_NAMES, ("3", "3.0")) + ["GPLv3", "GNU GPLv3", "GPLv3 License", "GPL-3.0 License", "GNU GPLv3 License", "GPL-3.0-only"],
    "GPL-2.0": _versions(_GPL_NAMES, ("2", "2.0")) + ["GPLv2", "GNU GPLv2", "GPLv2 License", "GPL-2.0 License", "GNU GPLv2 License", "GPL-2.0-only"],
    "LGPL-3.0": _versions(_LGPL_NAMES, ("3", "3.0")) + ["LGPLv3", "GNU LGPLv3", "LGPLv3 License", "LGPL-3.0 License", "GNU LGPLv3 License", "LGPL-3.0-only"],
    "MPL-2.0": _versions(("Mozilla Public License", "MPL"), ("2.0", "2")) + ["MPLv2", "MPLv2.0", "MPL-2.0 License", "Mozilla Public License 2.0 (MPL-2.0)"],
    "CC-BY-4.0": _public("BY", "Attribution"),
    "CC-BY-SA-4.0": _public("BY-SA", "Attribution-ShareAlike") + _public("BY-SA", "Attribution-Share Alike"),
    "CC-BY-NC-4.0": _public("BY-NC", "Attribution-NonCommercial"),
    "CC-BY-ND-4.0": _public("BY-ND", "Attribution-NoDerivatives") + _public("BY-ND", "Attribution-NoDerivs"),
    "CC-BY-NC-SA-4.0": _public("BY-NC-SA", "Attribution-NonCommercial-ShareAlike"),
    "CC-BY-NC-ND-4.0": _public("BY-NC-ND", "Attribution-NonCommercial-NoDerivatives") + _public("BY-NC-ND", "Attribution-NonCommercial-NoDerivs"),
    "CC0-1.0": ["CC0", "CC0 1.0", "CC0 1.0 Universal", "CC0 License", "CC0 1.0 License", "CC0 1.0 Universal License", "Creative Commons CC0", "Creative Commons CC0 1.0", "Creative Commons CC0 1.0 Universal", "Creative Commons Zero", "Creative Commons Zero 1.0", "Creative Commons Zero v1.0 Universal", "CC0 1.0 Universal Public Domain Dedication", "CC0 1.0 Universal (CC0 1.0) Public Domain Dedication"],
    "Unlicense": ["Unlicense", "Unlicense License", "The Unlicense"],
}
# What stands before the name.
SUBJECTS = ("",) + tuple(f"this {x} is " for x in ("work", "project", "software", "program", "library", "package", "file", "code", "document"))
VERBS = ("licensed under", "released under", "distributed under", "made available under")
ARTICLES = ("", "the ", "a ", "the terms of the ")


def _notices() -> list[tuple[str, str]]:
    out = {}
    for name, spellings in SPELLINGS.items():
        for spelling in spellings:
            for article in ARTICLES:
                # a version in front of the name brings its own article
                if article == "a " and not spelling.startswith("Creative Commons") or article == "" and spelling.startswith("version"):
                    continue
                words = f"{'the terms of ' if article.startswith('the terms') else ''}{spelling}" if spelling.startswith("version") else article + spelling
                for subject in SUBJECTS:
                    for verb in VERBS:
                        text = f"{subject}{verb} {words}."
                        out.setdefault(canonical(text), (name, text))
    return list(out.values())


def _catalogue() -> tuple[tuple[str, str], ...]:
    isc = _ISC_BODY + ", provided that the above copyright notice and this permission notice appear in all copies.\n\n" + _ISC_DISCLAIMER
    zero = _ISC_BODY + ".\n\n" + _ISC_DISCLAIMER
    texts = [("MIT", t) for t in _headed(_MIT_GRANT, "MIT License\n\n", "The MIT License (MIT)\n\n", "The MIT License\n\n")]
    texts += [("ISC", t) for t in _headed(isc, "ISC License\n\n", "The ISC License\n\n", "ISC License (ISC)\n\n")]
    texts += [("0BSD", t) for t in _headed(zero, "Zero-Clause BSD\n\n", "BSD Zero Clause License\n\n", "Zero-Clause BSD License\n\n")]
    for title in ("BSD 3-Clause License", "The 3-Clause BSD License", "BSD-3-Clause", "New BSD License"):
        texts += [("BSD-3-Clause", t) for t in _bsd(title, _BSD_HOLDERS)]
    for title in ("BSD 2-Clause License", "The 2-Clause BSD License", "BSD-2-Clause", "Simplified BSD License"):
        texts += [("BSD-2-Clause", t) for t in _bsd(title)]
    for name, held in _TEXT_FILES.items():
        texts += [(name, x) for f in held for t in _file_texts(f) for x in (t, _unwrapped(t))]
    return tuple(dict.fromkeys(texts + _notices()))


def canonical_lines(text: Column) -> Column:
    """Array of the text's normalised lines; copyright lines and lines without words become empty."""
    s = F.lower(F.coalesce(text, F.lit("")))
    for a, b in EQUIVALENTS:
        s = F.replace(s, F.lit(a), F.lit(b))
    s = F.regexp_replace(s, COPYRIGHT_LINE, "")
    s = F.regexp_replace(s, NOT_WORD, " ")
    return F.transform(F.split(s, "\n"), lambda line: F.trim(line))


def canonical_text(lines: Column) -> Column:
    return F.array_join(F.filter(lines, lambda line: line != ""), " ")


def canonical(text: str) -> str:
    """The same normalisation for one string on the driver (catalogue entries only)."""
    s = text.lower()
    for a, b in EQUIVALENTS:
        s = s.replace(a, b)
    s = re.sub(r"(?m)^[^\w\n]*(copyright|\(c\)|©)[^\n]*$", "", s)
    s = re.sub(r"[^a-z0-9\n]+", " ", s)
    return " ".join(x.strip() for x in s.split("\n") if x.strip())


#: (licence, text): whole texts and one-line notices.
LICENCES = _catalogue()


def known_licences(spark: SparkSession, licences: tuple[tuple[str, str], ...] = LICENCES) -> DataFrame:
    rows = sorted({(sha256(canonical(t).encode()).hexdigest(), name) for name, t in licences})
    return spark.createDataFrame(rows, "digest string, licence string")


def _hash_table(names: dict[str, str]) -> tuple[Column, int]:
    """A constant array of maps (notice to licence), dealt by checksum, so that a lookup compares a few keys only."""
    slots = max(1, len(names) // 2)
    buckets: list[dict[str, str]] = [{} for _ in range(slots)]
    for text, name in sorted(names.items()):
        buckets[crc32(text.encode()) % slots][text] = name
    return F.from_json(F.lit(json.dumps(buckets)), "array<map<string,string>>"), slots


def scan(docs: DataFrame, licences: tuple[tuple[str, str], ...] = LICENCES) -> DataFrame:
    """Per document: doc_id, digest of the whole normalised text, licence (null if unknown), n_notices, notices.

    notices: licences of lines that are whole notices, distinct, sorted, joined by a comma (null if none).
    Lines are looked up where they are: the catalogue of notices is a constant table, so no line is exploded
    or shuffled; the whole-text digests are hash-joined with the broadcast catalogue.
    """
    spark = docs.sparkSession
    known = known_licences(spark, licences)
    names = {canonical(t): name for name, t in licences}
    lines = docs.select("doc_id", canonical_lines(F.col("text")).alias("lines"))
    digest = F.sha2(canonical_text(F.col("lines")).cast("binary"), 256).alias("digest")
    table, slots = _hash_table(names)
    named = F.transform(F.filter("lines", lambda x: F.length(x).isin(*sorted({len(t) for t in names}))), lambda x: F.element_at(F.get(table, F.crc32(x.cast("binary")) % slots), x))
    lines = lines.select("doc_id", digest, named.alias("named"))
    hits = F.filter("named", lambda x: x.isNotNull())
    looked = lines.withColumn("hits", hits)
    joined = looked.join(F.broadcast(known), "digest", "left")
    found = F.array_sort(F.array_distinct("hits"))
    return joined.select("doc_id", "digest", "licence", F.size("hits").cast("long").alias("n_notices"), F.when(F.size("hits") > 0, F.array_join(found, ",")).alias("notices"))
