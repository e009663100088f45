"""Licence scanning by canonical digests.

A text is brought to a canonical form: lower case, copyright lines out, equivalent spellings made one, punctuation and
white space reduced to single spaces. The SHA-256 of the whole form is joined with the digests of known licence texts.
Lines that speak of a licence are looked up in the same way as texts of their own, among known notices.

A copyright line begins with a notice: the word or sign, and then the sign, a year or a place for one. A line of running
text that happens to begin with the word stays, so how a text is wrapped makes no difference; a notice that has itself
been wrapped loses its first line only.

Null and empty texts, and those that have nothing but copyright lines and punctuation, have an empty form that matches
nothing. Repeated rows are looked up once each. Built-in functions only; the known texts are a table of fixed size.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Spellings that count as the same, as patterns over lower-case text and what they become.
SPELLINGS = (
    (r"licence", "license"),
    (r"licens(?:ed|ing)", "license"),
    (r"https?://(?:www\.)?", ""),
    (r"(^|[ ,(\t\r\n])v(?:ersion|er)?[. \t\r\n]*([0-9])", "$1version $2"),
    (r"\(c\)|©|&copy;", "copyright"),
    (r"non[- \t\r\n]*commercial", "noncommercial"),
    (r"non[- \t\r\n]*infringement", "noninfringement"),
    (r"merchantibility", "merchantability"),
    (r"sub[- \t\r\n]*license", "sublicense"),
    (r"per[ \t\r\n]+cent", "percent"),
    (r"[‘’“”'\"`´]", ""),
)
# A line that only says whose the text is. Lines end with \n alone.
COPYRIGHT_LINE = r"(?md)^[^\p{L}\p{N}\n©(]*(?:copyright[ \t:]*(?:\(c\)|©|&copy;|[<\[{]|[0-9]{4})|(?:\(c\)|©|&copy;)[ \t]*(?:copyright[ \t]*)?[<\[{0-9])[^\n]*$"
RESERVED_LINE = r"(?md)^[^\p{L}\p{N}\n]*all rights reserved[^\p{L}\p{N}\n]*$"
NOT_WORD = r"[^\p{L}\p{N}]+"

_PERMISSION = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
_DISCLAIMED = """THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""

_BSD = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"
_BSD_1 = "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer."
_BSD_2 = "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_BSD_3 = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_DISCLAIMED = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""

# Licence texts and notices with their public identifiers.
KNOWN = (
    ("MIT", "text", """MIT License

Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""),
    ("ISC", "text", f"ISC License\n\n{_PERMISSION}, provided that the above copyright notice and this permission notice appear in all copies.\n\n{_DISCLAIMED}"),
    ("0BSD", "text", f"Zero-Clause BSD\n\n{_PERMISSION}.\n\n{_DISCLAIMED}"),
    ("BSD-2-Clause", "text", "\n\n".join(("BSD 2-Clause License", _BSD, _BSD_1, _BSD_2, _BSD_DISCLAIMED))),
    ("BSD-2-Clause", "text", "\n\n".join((_BSD, _BSD_1, _BSD_2, _BSD_DISCLAIMED))),
    ("BSD-3-Clause", "text", "\n\n".join(("BSD 3-Clause License", _BSD, _BSD_1, _BSD_2, _BSD_3, _BSD_DISCLAIMED))),
    ("BSD-3-Clause", "text", "\n\n".join((_BSD, _BSD_1, _BSD_2, _BSD_3, _BSD_DISCLAIMED))),
    ("Zlib", "text", """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.

Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:

1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.

2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.

3. This notice may not be removed or altered from any source distribution."""),
    ("BSL-1.0", "text", """Boost Software License - Version 1.0 - August 17th, 2003

Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:

The copyright notices in the Software and this entire statement, including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE, TITLE AND NON-INFRINGEMENT. IN NO EVENT SHALL THE COPYRIGHT HOLDERS OR ANYONE DISTRIBUTING THE SOFTWARE BE LIABLE FOR ANY DAMAGES OR OTHER LIABILITY, WHETHER IN CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""),
    ("Unlicense", "text", """This is free and unencumbered software released into the public domain.

Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.

In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.

For more information, please refer to <https://unlicense.org/>"""),
    ("Apache-2.0", "notice", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "notice", "SPDX-License-Identifier: Apache-2.0"),
    ("MIT", "notice", "Released under the MIT License."),
    ("MIT", "notice", "Licensed under the MIT License."),
    ("MIT", "notice", "SPDX-License-Identifier: MIT"),
    ("GPL-3.0", "notice", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-2.0", "notice", "This work is licensed under the GNU General Public License, version 2."),
    ("GPL-3.0", "notice", "SPDX-License-Identifier: GPL-3.0"),
    ("CC-BY-4.0", "notice", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "notice", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "notice", "Licensed under CC BY-NC 4.0."),
)

# SHA-256 of the canonical forms of long licences, whole and as published.
WHOLE_TEXTS = (
    ("Apache-2.0", "bd7dc84ca04398284e9d9f6067b98db3095ea1f7e640897943fb8329b3c9edbc"),
    ("Artistic-1.0-Perl", "e8b78262a838b2b19fcf6d45caae5ba4d7f93e5ed04dfe3c29f9d73d2c7a4e45"),
    ("CC0-1.0", "bf6f11a3e3203b521aa2102e155b930faeef073e1f45a2b6478ebc49032185a2"),
    ("GFDL-1.2", "53ee35bd2eb6c16d6fc02ed90673c3734f68e04da499174f9fa970f306657a13"),
    ("GFDL-1.3", "cee85f8f5584c7acb56660c45b99a04a07bb23a4493b4a3a79bc8bfa1cfea2af"),
    ("GPL-1.0", "7d45e49856c8fd23e0b0bd1221524158efd396f448128a21a192534ff1ec35da"),
    ("GPL-2.0", "a38a01cb50c5bd03b305b58dd7a2fdeaee1579a5da949237522f8cfd7d0b6cc9"),
    ("GPL-3.0", "12ea8389e1ba48a7eaac8f38e5d9979beeea48dd1e443f66392a76477d881acc"),
    ("LGPL-2.0", "feda361645ada29406e73e0e767177022bbe33e056bd755ae28b62a3734cc748"),
    ("LGPL-2.1", "97114c49a9779c09cb5e5ccbf96e5aded130e31aba39b5ed27b7c11225071299"),
    ("LGPL-3.0", "91b5d3e9e307d305f7c91670699dcefa38a95bc0127f171027869fadcae9f986"),
    ("MPL-1.1", "06178c4d9f60b21e2676ab3b692c9390c877610539d1347768b2a32c9b48afc0"),
    ("MPL-2.0", "af814228fcd9e16a3e2788cda70dadf4f58413abf6678b8863cb969eee0386f4"),
)


def canonical(text: Column) -> Column:
    form = F.regexp_replace(F.regexp_replace(F.lower(text), COPYRIGHT_LINE, ""), RESERVED_LINE, "")
    for pattern, to in SPELLINGS:
        form = F.regexp_replace(form, pattern, to)
    return F.trim(F.regexp_replace(form, NOT_WORD, " "))


def known(spark) -> DataFrame:
    """Digests of the known texts: a handful of rows, however large the corpus."""
    rows = spark.createDataFrame([(name, kind, text) for name, kind, text in KNOWN], "license string, kind string, text string")
    whole = spark.createDataFrame([(name, "text", digest) for name, digest in WHOLE_TEXTS], "license string, kind string, digest string")
    return rows.select("license", "kind", F.sha2(canonical(F.col("text")), 256).alias("digest")).distinct().unionByName(whole)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", licenses: DataFrame | None = None) -> DataFrame:
    """doc_id, the digest of the canonical text, license (null: none known) and notices, the licences that lines name.

    licenses: digests of known texts (license, kind, digest), those of `known` by default. A digest with several licences
    counts as the first of them by name."""
    listed = known(docs.sparkSession)
    # A dozen notices are literals of the plan.
    notices = F.create_map(*[F.lit(x) for r in listed.where("kind = 'notice'").orderBy("digest").collect() for x in (r["digest"], r["license"])])
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.regexp_like(x, F.lit(r"(?i)licen[cs]e|spdx")))
    source = docs.select(F.col(id_col).alias("doc_id"), F.sha2(canonical(text), 256).alias("canonical_sha256"), F.transform(lines, lambda x: F.sha2(canonical(x), 256)).alias("line_digests"))
    texts = (listed if licenses is None else licenses).where("kind = 'text'").groupBy(F.col("digest").alias("canonical_sha256")).agg(F.min("license").alias("license"))
    joined = source.join(F.broadcast(texts) if licenses is None else texts, "canonical_sha256", "left")
    named = F.filter(F.transform("line_digests", lambda d: F.try_element_at(notices, d)), lambda x: x.isNotNull())
    return joined.select("doc_id", "canonical_sha256", "license", F.array_sort(F.array_distinct(named)).alias("notices"), F.size("line_digests").alias("n_license_lines"))


def sql() -> str:
    """The same for documents, in DuckDB's SQL."""
    q = lambda x: "'" + x.replace("'", "''") + "'"

    def form(column: str) -> str:
        out = f"lower({column})"
        for line in (COPYRIGHT_LINE, RESERVED_LINE):
            out = f"regexp_replace({out}, {q(line.replace('(?md)', '(?m)'))}, '', 'g')"
        for pattern, to in SPELLINGS:
            out = f"regexp_replace({out}, {q(pattern)}, {q(to.replace('$', chr(92)))}, 'g')"
        return f"trim(regexp_replace({out}, {q(NOT_WORD)}, ' ', 'g'), ' ')"

    rows = ", ".join(f"({q(name)}, {q(kind)}, {q(text)})" for name, kind, text in KNOWN)
    whole = ", ".join(f"({q(name)}, {q(digest)})" for name, digest in WHOLE_TEXTS)
    return f"""
with known as (select distinct name, kind, sha256({form("body")}) digest from (values {rows}) t(name, kind, body) union all select name, 'text', digest from (values {whole}) w(name, digest)),
d as materialized (select row_number() over () rid, doc_id, coalesce(text, '') body from documents),
l as (select rid, unnest(string_split(body, chr(10))) line from d),
f as (select rid, sha256({form("line")}) digest from l where regexp_matches(line, '(?i)licen[cs]e|spdx')),
n as (select rid, count(*) n, string_agg(distinct name, ',' order by name) names from f left join known on known.kind = 'notice' and known.digest = f.digest group by rid)
select doc_id, sha256({form("body")}) canonical_sha256, k.name license, coalesce(n.names, '') notices, coalesce(n.n, 0) n_license_lines
from d left join known k on k.kind = 'text' and k.digest = sha256({form("body")}) left join n using (rid)"""
