"""License scan by canonical digests; DataFrame functions only.

A text's canonical form drops copyright lines, case, punctuation and line breaks, and gives equivalent
spellings one form. Its digest is joined by hash with the digests of known licenses, so only entire
texts match, never parts of them. A second form finds licenses in their usual layouts: it drops only lines that
name a holder or a year, and list markers. The lines of a text are looked up in the same way among the known
one-line notices. The known texts are constants of this module, short ones as texts and long ones as their
digests, so the table's size is bounded.

Null and empty texts have an empty canonical form and no license. Repeated rows give repeated results;
an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: what stands between words
SEPARATORS = r"(?:https?://|[^a-z0-9])+"

#: canonical forms are made by these replacements in turn, after lower-casing (pattern, replacement)
STEPS = (
    (r"(?m)^[ \t*#/;]*(?:copyright|\(c\)|©|all rights reserved)[^\n]*$", " "),
    (SEPARATORS, " "),
    (r"\b(sub )?licence", "$1license"),
    (r"\bsub license", "sublicense"),
    (r"\blicense?s?ed\b", "licensed"),
    (r"\b(?:v|ver|version) ?([0-9])", "version $1"),
    (r"\bnon commercial", "noncommercial"),
    (r"\bcopyright owner", "copyright holder"),
    (r"\bwhilst\b", "while"),
    (r"\bfulfil\b", "fulfill"),
    (r"\bthe gnu general public license version", "gnu gpl version"),
    (r"\b([0-9]+) 0\b", "$1"),
)

#: the steps from the third on; a text without this is not changed by them
SPELLINGS = STEPS[2:]
SPELLING_HINT = r"licen[cs]|\bv(?:er|ersion)? ?[0-9]|non commercial|copyright owner|whilst|fulfil|[0-9] 0\b"

#: a second form for entire licenses: only real notice lines and list markers go before the other steps
LAYOUT_STEPS = (
    (r"(?m)^[ \t*#/;]+", " "),
    (
        r"(?m)^[ \t]*(?:(?:copyright[ \t:]*)?(?:©|\(c\)[ \t]*[0-9<\[{])|copyright[ \t:]*\(c\)|all rights reserved"
        r"|copyright(?![ \t]*\r?$|[ \t]+(?:notices?|holders?|owners?|licen[cs]es?|laws?|interests?|statements?|disclaimers?|and|or|in|to|on|of|as|is|are)\b))[^\n]*$",
        " ",
    ),
    (r"(?m)(^|[:.;][ \t]++)[ \t]*+(?:[•·-]|\(?[0-9]{1,2}[.)])[ \t]+", "$1 "),
    *STEPS[1:],
)
#: every text of a known license has one of these
LICENSE_HINT = r"(?i)licen[cs]e|permission|redistribution"

#: every line that is one of the known notices has this
HINT = r"(?i)licen[cs]e|\bCC0"

_PERMISSION = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
_ISC_NOTICE = ", provided that the above copyright notice and this permission notice appear in all copies."
_ISC_WARRANTY = (
    ' THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY'
    " SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN"
    " CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
)
_MIT_BODY = (
    'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation'
    " the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above"
    " copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."
    ' THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL'
    " THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER"
    " DEALINGS IN THE SOFTWARE."
)
_BSD_HEAD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this"
    " list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other"
    " materials provided with the distribution."
)
_BSD_THIRD = " 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_TAIL = (
    ' THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR'
    " PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF"
    " SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE)"
    " ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
#: known texts and notices: (license id, text); public license wordings, kept verbatim
KNOWN = (
    ("MIT", _MIT_BODY),
    ("MIT", "MIT License " + _MIT_BODY),
    ("MIT", "The MIT License " + _MIT_BODY),
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "SPDX-License-Identifier: MIT"),
    ("ISC", _PERMISSION + _ISC_NOTICE + _ISC_WARRANTY),
    ("ISC", "ISC License " + _PERMISSION + _ISC_NOTICE + _ISC_WARRANTY),
    ("ISC", "SPDX-License-Identifier: ISC"),
    ("0BSD", _PERMISSION + "." + _ISC_WARRANTY),
    ("BSD-2-Clause", _BSD_HEAD + _BSD_TAIL),
    ("BSD-2-Clause", "SPDX-License-Identifier: BSD-2-Clause"),
    ("BSD-3-Clause", _BSD_HEAD + _BSD_THIRD + _BSD_TAIL),
    ("BSD-3-Clause", "SPDX-License-Identifier: BSD-3-Clause"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "Licensed under the GNU General Public License, version 3."),
    ("GPL-3.0-only", "SPDX-License-Identifier: GPL-3.0-only"),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC0-1.0", "Released under CC0 1.0."),
)


#: SPDX identifiers whose one-line notices are known beside the above (fixed values)
IDENTIFIERS = (
    "0BSD AGPL-3.0-only AGPL-3.0-or-later Apache-1.1 Artistic-2.0 BSL-1.0 BSD-4-Clause CC-BY-4.0 CC-BY-SA-4.0 CC-BY-NC-4.0 CC0-1.0 EPL-1.0 EPL-2.0 EUPL-1.2 GPL-2.0-only GPL-2.0-or-later GPL-3.0-or-later"
    " LGPL-2.1-only LGPL-2.1-or-later LGPL-3.0-only LGPL-3.0-or-later MPL-2.0 MIT-0 OFL-1.1 PostgreSQL Python-2.0 Unlicense WTFPL Zlib"
).split()
KNOWN += (
    *((x, f"SPDX-License-Identifier: {x}") for x in IDENTIFIERS),
    ("Apache-2.0", 'Licensed under the Apache License, Version 2.0 (the "License");'),
    ("Apache-2.0", 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License.'),
)

#: digests of both forms of complete public license texts, too long to stand here (fixed values):
#: (license id, first form, second form)
FULL_TEXTS = (
    ("Apache-2.0", "aab36fdd23bdb9d942c7763d1af85f1c", "1fb475cf05b29e46bc3e3eea1abfbfc2"),
    ("Apache-2.0", "190973a0f0a9a580db4c80b7c0c32a76", "3aa3439300284a039cf99113d5c531ba"),
    ("Artistic-1.0-Perl", "7fcf35f5ad3314fa9254c4e56baaceb8", "4cfd30ab53c20cbb5ff2aa0d9b57939f"),
    ("CC0-1.0", "051963003b5c219734bed0ccfaf8875d", "5044f7441993c787292ea92dc1efde5e"),
    ("GFDL-1.2", "618fe188c03a6ba7b07a9cef10853bc4", "ad04821f755fdb724fa96dfb9de11f51"),
    ("GFDL-1.3", "5cd1be8836258a15bbf731f3424b7d9f", "4aa3cc4a53385d9f09f18e2f0fba2842"),
    ("GPL-1.0", "738cc3b112640d95d4cd79a58967ecea", "96f8bdb5fc10a115cd4e84e4a6eed7dd"),
    ("GPL-2.0", "e374d0b43c25aed1a2b28951fe92a546", "d4f73036cc2aa255b9adfd227e4912b3"),
    ("GPL-3.0", "b74e0df6729f862107ffbf0576af1172", "313ed51df39f97da9997dccfa2afddd4"),
    ("LGPL-2.0", "63ac11b5b2fcfe811ff161b9e5def0c5", "3590233752ad38a3393131042435baec"),
    ("LGPL-2.1", "b0e44c745072418c0ff11407a0bc4ffc", "48f0be504d5a67702d76d197b770dec1"),
    ("LGPL-3.0", "b31b7335bc37919e8cdd79154e04d88d", "0dbc4783eda1bbc2f2e0f29b271f99a3"),
    ("MPL-1.1", "177e78e22c7d8b7fa37d78902ef4edbb", "fa017d663038225cb6e558586c1b1233"),
    ("MPL-2.0", "2bdc7f9d2db6d02cf32ef3ae3e6ff1a5", "b861886a4ee828fc1c0dc303dac66397"),
    ("Zlib", "c8509dae8dc0557bb29ef1c77b16975c", "2d68b17310a32a5ee86b5adbf052f7de"),
)

#: looked up by the second form alone
MORE_KNOWN = (
    ("MIT", "The MIT License (MIT) " + _MIT_BODY),
    ("MIT", "MIT License (MIT) " + _MIT_BODY),
    ("ISC", "The ISC License " + _PERMISSION + _ISC_NOTICE + _ISC_WARRANTY),
    ("BSD-2-Clause", "BSD 2-Clause License " + _BSD_HEAD + _BSD_TAIL),
    ("BSD-3-Clause", "BSD 3-Clause License " + _BSD_HEAD + _BSD_THIRD + _BSD_TAIL),
)


def _replaced(text: Column, steps: tuple) -> Column:
    """The steps by Java's engine. It takes a stack frame a round of a loop over alternatives, which a long run of
    other characters overflows; nothing follows the separators, so the possessive loop, which takes none, matches the same."""
    for pattern, new in steps:
        text = F.regexp_replace(text, pattern + "+" if pattern == SEPARATORS else pattern, new)
    return text


def canonical(text: Column, steps: tuple = STEPS) -> Column:
    return F.trim(_replaced(F.lower(F.coalesce(text, F.lit(""))), steps))


def spelt(words: Column) -> Column:
    """The remaining steps on a text that has been through the first two; most texts need none."""
    return F.trim(F.when(words.rlike(SPELLING_HINT), _replaced(words, SPELLINGS)).otherwise(words))


def known_entries() -> Column:
    """Array of (digest, license_id) of the known texts; made by the same expressions and folded to a constant."""
    entry = lambda digest, name: F.struct(digest.alias("digest"), F.lit(name).alias("license_id"))
    return F.array(*(entry(F.md5(canonical(F.lit(text))), name) for name, text in KNOWN), *(entry(F.lit(digest), name) for name, digest, _ in FULL_TEXTS))


def known_table(spark) -> DataFrame:
    """(digest, license_id): one row per distinct canonical form."""
    return spark.range(1).select(F.explode(known_entries()).alias("x")).groupBy("x.digest").agg(F.min("x.license_id").alias("license_id"))


def layout_table(spark) -> DataFrame:
    """(layout, layout_license): one row per distinct second form."""
    entry = lambda digest, name: F.struct(digest.alias("layout"), F.lit(name).alias("name"))
    entries = F.array(*(entry(F.md5(canonical(F.lit(text), LAYOUT_STEPS)), name) for name, text in KNOWN + MORE_KNOWN), *(entry(F.lit(layout), name) for name, _, layout in FULL_TEXTS))
    return spark.range(1).select(F.explode(entries).alias("x")).groupBy("x.layout").agg(F.min("x.name").alias("layout_license"))


def scan(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(doc_id, canonical_digest, license_id, notices) per row of docs.

    license_id is the known license whose entire text the document is, else null. notices are the
    distinct licenses that its single lines name in full, sorted and joined by commas.
    """
    text = F.col("text")
    lines = F.transform(F.filter(F.split(text, "\n"), lambda x: x.rlike(HINT)), lambda x: F.md5(canonical(x)))
    # most texts have no such line, so the constant table is seldom looked at
    named = F.transform("lines", lambda d: F.array_min(F.transform(F.filter(known_entries(), lambda k: k["digest"] == d), lambda k: k["license_id"])))
    source = docs.select(F.col(id_column).cast("long").alias("doc_id"), F.coalesce(F.col(text_column).cast("string"), F.lit("")).alias("text"))
    words = source.select("doc_id", "text", _replaced(F.lower(text), STEPS[:2]).alias("words"))
    digests = words.select("doc_id", F.md5(spelt(F.col("words"))).alias("canonical_digest"), lines.alias("lines"), F.when(text.rlike(LICENSE_HINT), F.md5(canonical(text, LAYOUT_STEPS))).alias("layout"))
    digests = digests.join(F.broadcast(layout_table(docs.sparkSession)), "layout", "left")
    return digests.join(F.broadcast(known_table(docs.sparkSession)), F.col("canonical_digest") == F.col("digest"), "left").select(
        "doc_id", "canonical_digest", F.coalesce("license_id", "layout_license").alias("license_id"), F.array_join(F.array_sort(F.array_distinct(F.array_compact(named))), ",").alias("notices")
    )


def scan_sql() -> str:
    """The scan of the documents table in DuckDB's SQL."""

    def form(x: str) -> str:
        x = f"lower(coalesce({x}, ''))"
        for pattern, new in STEPS:
            x = f"regexp_replace({x}, '{pattern}', '{new.replace('$', chr(92))}', 'g')"
        return f"trim({x})"

    known = ", ".join("('{}', '{}')".format(name, text.replace("'", "''")) for name, text in KNOWN)
    full = ", ".join(f"('{name}', '{digest}')" for name, digest, _ in FULL_TEXTS)
    return f"""
    WITH known AS (SELECT digest, min(n) AS license_id FROM (SELECT n, md5({form("t")}) AS digest FROM (VALUES {known}) v(n, t) UNION ALL SELECT n, d FROM (VALUES {full}) f(n, d)) GROUP BY digest),
    d AS (SELECT doc_id, md5({form("text")}) AS canonical_digest, text FROM documents),
    named AS (SELECT doc_id, string_agg(license_id, ',' ORDER BY license_id) AS notices
              FROM (SELECT DISTINCT doc_id, license_id FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d) l JOIN known ON md5({form("line")}) = digest)
              GROUP BY doc_id)
    SELECT d.doc_id, d.canonical_digest, k.license_id, coalesce(n.notices, '') AS notices
    FROM d LEFT JOIN known k ON k.digest = d.canonical_digest LEFT JOIN named n ON n.doc_id = d.doc_id"""
