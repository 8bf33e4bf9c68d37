"""License scan by canonical digest lookup.

A document gives several entire texts: itself, and each of its lines, for notices inside other texts. Each that
names a licence is brought to a canonical form, hashed, and joined by its digest with the known
licence texts. The form is lower case, without copyright statements and lines that are only a licence's title, with
equivalent spellings made equal, and with one space for everything that isn't a letter or digit, so wrapping,
quotation marks, bullets and comment signs make no difference. The table of known texts is fixed and small, so the
join is broadcast; only texts with a cue that every known text has are hashed, which :func:`known_digests` checks.

A copyright statement is a line that starts with a mark and is not a licence's own prose about copyright ("copyright
holders ...", "copyright notice ..."), which wrapping can put first; ``(c)`` counts if a year, a name's "by" or the word follows.

Null and empty texts match nothing. Repeated rows are scanned one by one. An empty table gives
an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ordermine.llm.text import documents, lines, whole
from ordermine.storage import save

#: Every known text has one of these, in any case; in texts of several lines its words may stand apart.
CUE = r"(?i)licen[cs]|permission|redistribution|public[^\p{L}\p{N}]+domain|without[^\p{L}\p{N}]+warrant"
#: Lines that start like a copyright statement, and those of them that are prose.
MARK = r"(?i)^[^a-z0-9]*(copyright|©|all rights reserved[^a-z0-9]*$|\(c\)[^a-z0-9]*(copyright|by |[0-9]{4}))"
PROSE = (
    r"(?i)^[^a-z0-9]*copyright[^a-z0-9]*"
    r"($|(notices?|holders?|owners?|owned|laws?|licen[cs]es?|statements?|interests?|protection|permissions?|and|or|in|is|of|to|the above)([^a-z0-9]|$))"
)
#: A line that is a licence's title and nothing else.
TITLE = (
    r"(?i)^[^a-z0-9]*(the )?((mit|isc|zlib|x11|expat|(new |simplified |modified |revised )?bsd|bsd[- ][023][- ]clause|[023][- ]clause bsd"
    r"|bsd zero[- ]clause|zero[- ]clause bsd|boost software)[^a-z0-9]+licen[cs]e([^a-z]*version 1[.]0[^\n]{0,24})?|unlicen[cs]e)"
    r"([^a-z0-9]*(mit|isc|expat|0bsd|bsd|bsd-[023]-clause))?[^a-z0-9]*$"
)
#: Equivalent spellings, the canonical one second, as they stand once punctuation is a space.
SPELLINGS = (
    ("licence", "license"),
    ("sub license", "sublicense"),
    ("non infringement", "noninfringement"),
    ("non commercial", "noncommercial"),
    ("third part", "thirdpart"),
    ("organisation", "organization"),
    ("merchantibility", "merchantability"),
    ("acknowledgement", "acknowledgment"),
    ("favour", "favor"),
    ("per cent", "percent"),
    ("https ", "http "),
    ("version v", "version "),
)
#: Licence texts and notices in public use, and parts that several of them share.
_ISC_END = (
    'THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL '
    "IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, "
    "INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN "
    "ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF "
    "THIS SOFTWARE."
)
_BSD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the "
    "following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of "
    "conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, "
    "this list of conditions and the following disclaimer in the documentation and/or other materials provided with the "
    "distribution."
)
_BSD_END = (
    'THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, '
    "INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE "
    "DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, "
    "SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR "
    "SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, "
    "WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF "
    "THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
KNOWN = {
    "MIT": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated "
        'documentation files (the "Software"), to deal in the Software without restriction, including without limitation '
        "the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to "
        "permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright "
        "notice and this permission notice shall be included in all copies or substantial portions of the Software. THE "
        'SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE '
        "WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR "
        "COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR "
        "OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
        "Released under the MIT License.",
        "Licensed under the MIT License.",
        "This project is licensed under the MIT License.",
        "SPDX-License-Identifier: MIT",
    ),
    "ISC": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby "
        f"granted, provided that the above copyright notice and this permission notice appear in all copies. {_ISC_END}",
        "SPDX-License-Identifier: ISC",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        'Licensed under the Apache License, Version 2.0 (the "License");',
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with '
        "the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by "
        "applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, "
        "WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language "
        "governing permissions and limitations under the License.",
        "SPDX-License-Identifier: Apache-2.0",
    ),
    "BSD-2-Clause": (
        f"{_BSD} {_BSD_END}",
        "Released under the BSD 2-Clause License.",
        "SPDX-License-Identifier: BSD-2-Clause",
    ),
    "BSD-3-Clause": (
        f"{_BSD} 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or "
        f"promote products derived from this software without specific prior written permission. {_BSD_END}",
        "Released under the BSD 3-Clause License.",
        "SPDX-License-Identifier: BSD-3-Clause",
    ),
    "0BSD": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby "
        f"granted. {_ISC_END}",
        "SPDX-License-Identifier: 0BSD",
    ),
    "Zlib": (
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held "
        "liable for any damages arising from the use of this software. Permission is granted to anyone to use this software "
        "for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the "
        "following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote "
        "the original software. If you use this software in a product, an acknowledgment in the product documentation would "
        "be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be "
        "misrepresented as being the original software. 3. This notice may not be removed or altered from any source "
        "distribution.",
        "SPDX-License-Identifier: Zlib",
    ),
    "BSL-1.0": (
        "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and "
        'accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, '
        "and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the "
        "Software is furnished to do so, all subject to the following: The copyright notices in the Software and this entire "
        "statement, including the above license grant, this restriction and the following disclaimer, must be included in all "
        "copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or "
        "derivative works are solely in the form of machine-executable object code generated by a source language processor. "
        'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE '
        "WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE, TITLE AND NON-INFRINGEMENT. IN NO EVENT SHALL THE "
        "COPYRIGHT HOLDERS OR ANYONE DISTRIBUTING THE SOFTWARE BE LIABLE FOR ANY DAMAGES OR OTHER LIABILITY, WHETHER IN "
        "CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN "
        "THE SOFTWARE.",
        "Distributed under the Boost Software License, Version 1.0.",
        "SPDX-License-Identifier: BSL-1.0",
    ),
    "Unlicense": (
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, "
        "use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any "
        "purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author "
        "or authors of this software dedicate any and all copyright interest in the software to the public domain. We make "
        "this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend "
        "this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software "
        'under copyright law. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING '
        "BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO "
        "EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT "
        "OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE. "
        "For more information, please refer to <https://unlicense.org>",
        "SPDX-License-Identifier: Unlicense",
    ),
    "GPL-2.0": (
        "This work is licensed under the GNU General Public License, version 2.",
        "SPDX-License-Identifier: GPL-2.0-only",
    ),
    "GPL-3.0": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public "
        "License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later "
        "version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the "
        "implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more "
        "details. You should have received a copy of the GNU General Public License along with this program. If not, see "
        "<https://www.gnu.org/licenses/>.",
        "This work is licensed under the GNU General Public License, version 3.",
        "SPDX-License-Identifier: GPL-3.0-only",
    ),
    "LGPL-3.0": (
        "This work is licensed under the GNU Lesser General Public License, version 3.",
        "SPDX-License-Identifier: LGPL-3.0-only",
    ),
    "MPL-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "SPDX-License-Identifier: MPL-2.0",
    ),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "SPDX-License-Identifier: CC-BY-4.0"),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0.", "SPDX-License-Identifier: CC-BY-SA-4.0"),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "SPDX-License-Identifier: CC-BY-NC-4.0"),
    "CC0-1.0": ("This work is dedicated to the public domain.", "SPDX-License-Identifier: CC0-1.0"),
}


def canonical(text: Column) -> Column:
    """The form of a text that is hashed."""
    own = F.filter(lines(text), lambda x: ~((x.rlike(MARK) & ~x.rlike(PROSE)) | x.rlike(TITLE)))
    out = F.regexp_replace(F.lower(F.array_join(own, "\n")), r"[^\p{L}\p{N}]+", " ")
    for one, other in SPELLINGS:
        out = F.replace(out, F.lit(one), F.lit(other))
    return F.trim(out)


def known_digests(spark: SparkSession) -> DataFrame:
    """``license``, ``digest`` of the known texts."""
    texts = [(name, text) for name, many in KNOWN.items() for text in many]
    table = spark.createDataFrame(texts, "license string, text string")
    if table.where(~F.col("text").rlike(CUE)).count():
        raise ValueError("a known text lacks every cue")
    return table.select("license", F.md5(canonical(F.col("text"))).alias("digest")).distinct()


def scan(docs: DataFrame) -> DataFrame:
    """Per row: ``doc_id``, ``license`` (of the entire text, else null), ``n_notices`` (lines that are known
    texts) and ``notices`` (their licences, sorted, comma-joined).

    Texts are not shuffled: what is hashed travels as a digest, with its document's id and hash and its place (0: the
    whole text, k: line k). Rows alike in both are told what one of them is told.
    """
    docs = documents(docs, "doc_id", "text")
    cued = F.filter(F.transform(lines(whole()), lambda x, k: F.struct((k + 1).alias("at"), x.alias("x"))), lambda s: s["x"].rlike(CUE))
    every = F.concat(F.array(F.struct(F.lit(0).alias("at"), whole().alias("x"))), cued)
    asked = docs.where(F.col("text").rlike(CUE)).select("doc_id", F.xxhash64("text").alias("of"), F.explode(every).alias("s"))
    asked = asked.select("doc_id", "of", "s.at", F.md5(canonical(F.col("s.x"))).alias("digest"))
    known = known_digests(docs.sparkSession)  # fixed and small
    hits = asked.join(F.broadcast(known), "digest").groupBy("doc_id", "of").agg(
        F.max(F.when(F.col("at") == 0, F.col("license"))).alias("license"),
        F.collect_set(F.when(F.col("at") > 0, F.struct("at", "license"))).alias("found"),
    )
    hits = save(hits).select(F.col("doc_id").alias("_id"), F.col("of").alias("_of"), "license", "found")
    body = docs.select("doc_id", F.xxhash64("text").alias("of"))
    return body.join(hits, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("of") == F.col("_of")), "left").select(
        "doc_id",
        "license",
        F.coalesce(F.size("found"), F.lit(0)).cast("long").alias("n_notices"),
        F.coalesce(F.array_join(F.array_sort(F.array_distinct("found.license")), ","), F.lit("")).alias("notices"),
    )


def sql() -> str:
    """The same scan for DuckDB."""
    quote = lambda x: "'" + x.replace("'", "''") + "'"
    values = ", ".join(f"({quote(n)}, {quote(t)})" for n, many in KNOWN.items() for t in many)

    def form(x: str) -> str:
        drop = f"(regexp_matches(x, {quote(MARK)}) and not regexp_matches(x, {quote(PROSE)})) or regexp_matches(x, {quote(TITLE)})"
        x = f"lower(array_to_string([x for x in string_split({x}, chr(10)) if not ({drop})], chr(10)))"
        x = f"regexp_replace({x}, '[^\\p{{L}}\\p{{N}}]+', ' ', 'g')"
        for one, other in SPELLINGS:
            x = f"replace({x}, {quote(one)}, {quote(other)})"
        return f"md5(trim({x}))"

    return f"""
with known as (select distinct license, {form("text")} digest from (values {values}) v(license, text)
), d as (select row_number() over (order by doc_id) rid, doc_id, coalesce(text, '') t from documents
), l as (select rid, unnest(string_split(t, chr(10))) line from d
), n as (
  select rid, count(*) n, string_agg(distinct license, ',' order by license) notices
  from (select rid, {form("line")} digest from l where regexp_matches(line, '{CUE}')) join known using (digest) group by rid
), w as (select rid, license from (select rid, {form("t")} digest from d where regexp_matches(t, '{CUE}')) join known using (digest))
select doc_id, license, coalesce(n.n, 0)::bigint n_notices, coalesce(notices, '') notices
from d left join n using (rid) left join w using (rid)
"""
