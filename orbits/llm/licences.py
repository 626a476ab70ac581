"""Licence scans by canonical digests.

A text is brought to a canonical form (case, copyright lines, equivalent
spellings, punctuation and white space) and hashed; equal hashes join it to a
library of known licences. Whole texts are looked up so, and single lines among
the library's notices.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from orbits.llm.text import NO_WORD, digest, lower_ascii, settled

# Known licence texts and notices by their public identifiers, the wording as published.
FULL_TEXTS = {
    "MIT": """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "ISC": """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.

THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.""",
    "BSD-2-Clause": """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.

THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.""",
    "BSD-3-Clause": """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.

3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.

THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.""",
    "Zlib": """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.

Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:

1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.

2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.

3. This notice may not be removed or altered from any source distribution.""",
    "BSL-1.0": """Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:

The copyright notices in the Software and this entire statement, including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE, TITLE AND NON-INFRINGEMENT. IN NO EVENT SHALL THE COPYRIGHT HOLDERS OR ANYONE DISTRIBUTING THE SOFTWARE BE LIABLE FOR ANY DAMAGES OR OTHER LIABILITY, WHETHER IN CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "0BSD": """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.

THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.""",
    "Unlicense": """This is free and unencumbered software released into the public domain.

Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.

In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.

For more information, please refer to <https://unlicense.org>""",
    "Apache-2.0": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at

http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.""",
}
# Title lines that stand above those texts in the usual licence files.
TITLES = {
    "MIT": ("MIT License", "The MIT License", "The MIT License (MIT)"),
    "ISC": ("ISC License", "The ISC License", "ISC License (ISC)"),
    "BSD-2-Clause": ("BSD 2-Clause License", "The 2-Clause BSD License", 'BSD 2-Clause "Simplified" License'),
    "BSD-3-Clause": ("BSD 3-Clause License", "The 3-Clause BSD License", 'BSD 3-Clause "New" or "Revised" License'),
    "Zlib": ("zlib License", "The zlib License", "The zlib/libpng License"),
    "BSL-1.0": ("Boost Software License - Version 1.0 - August 17th, 2003", "Boost Software License 1.0"),
    "0BSD": ("BSD Zero Clause License", "Zero-Clause BSD"),
    "Unlicense": ("The Unlicense", "Unlicense"),
}
# Digests of whole licence texts as published, titles and appendices included.
WHOLE = {
    "3f3112fe3656909b8bf79c7ec7988f83a43b47aeadf2b7d62205aaf449d9f1be": "Apache-2.0",
    "ceb13cdc7143ca5f58fb64136b9b542b00470d4db4dbcee1328c6250bf845b08": "GPL-2.0",
    "f5cfbbb24ed8ef3c98f0b56ac2a9127dde55115b9e97d2a20a56c94190ba52bd": "GPL-3.0",
    "aae2b222477171fb64e298e7965e768a9a6f85320646b266c94399ac029d42be": "LGPL-3.0",
    "8f0473f9c917c507827dca355168119bb065ca1a9dab0e366988bcdba5fa039b": "MPL-2.0",
}
NOTICES = {
    "Licensed under the Apache License, Version 2.0.": "Apache-2.0",
    "Licensed under the Apache License 2.0": "Apache-2.0",
    "SPDX-License-Identifier: Apache-2.0": "Apache-2.0",
    "Released under the MIT License.": "MIT",
    "Licensed under the MIT License.": "MIT",
    "MIT License": "MIT",
    "SPDX-License-Identifier: MIT": "MIT",
    "Licensed under CC BY-NC 4.0.": "CC-BY-NC-4.0",
    "Licensed under CC BY 4.0.": "CC-BY-4.0",
    "Licensed under CC BY-SA 4.0.": "CC-BY-SA-4.0",
    "Licensed under the Creative Commons Attribution-NonCommercial 4.0 International License.": "CC-BY-NC-4.0",
    "Licensed under the Creative Commons Attribution 4.0 International License.": "CC-BY-4.0",
    "This work is licensed under the GNU General Public License, version 3.": "GPL-3.0",
    "This work is licensed under the GNU General Public License, version 2.": "GPL-2.0",
    "Licensed under the GNU Lesser General Public License, version 3.": "LGPL-3.0",
    "SPDX-License-Identifier: GPL-3.0-only": "GPL-3.0",
    "SPDX-License-Identifier: GPL-2.0-only": "GPL-2.0",
    "SPDX-License-Identifier: BSD-3-Clause": "BSD-3-Clause",
    "SPDX-License-Identifier: BSD-2-Clause": "BSD-2-Clause",
    "Licensed under the BSD 3-Clause License.": "BSD-3-Clause",
    "Licensed under the Mozilla Public License 2.0.": "MPL-2.0",
    "SPDX-License-Identifier: MPL-2.0": "MPL-2.0",
}
# Spellings that count as equal, each with the form kept.
SPELLINGS = {
    "http://": "https://",
    "licence": "license",
    "sub-license": "sublicense",
    "non-commercial": "noncommercial",
    "non-infringement": "noninfringement",
    "acknowledgement": "acknowledgment",
    "organisation": "organization",
    "merchantibility": "merchantability",
    "copyright owner": "copyright holder",
    "per cent": "percent",
    "wilful": "willful",
    "judgement": "judgment",
    "favour": "favor",
    "programme": "program",
}
# Signs beyond ASCII that count as punctuation or as white space: quotes, dashes, bullets, spaces.
QUOTES = "\u2018\u2019\u201a\u201b\u201c\u201d\u201e\u201f\u00ab\u00bb\u2039\u203a\u2032\u2033"
DASHES = "\u2010\u2011\u2012\u2013\u2014\u2015\u2212\ufe58\ufe63\uff0d"
OTHERS = "\u2022\u25cf\u25aa\u00b7\u2026\u00a7\u00b6\u00a0\u2002\u2003\u2009\u200a\u202f\u3000\u200b\ufeff"
COPYRIGHT_LINE = r"(^|\n)[ \t#/*;-]*(copyright|\(c\)|©|all rights reserved)[^\n]*"


_PLAIN = "'" * len(QUOTES) + "-" * len(DASHES) + " " * len(OTHERS)


def canonical(text: Column) -> Column:
    """The canonical form: ASCII lower case, no copyright lines, one spelling, words parted by single spaces, whatever
    quotes, dashes and bullets stand between them."""
    low = lower_ascii(F.coalesce(text, F.lit("")))
    plain = F.when(F.octet_length(low) == F.char_length(low), low).otherwise(F.translate(low, QUOTES + DASHES + OTHERS, _PLAIN))
    out = F.regexp_replace(plain, COPYRIGHT_LINE, "\n")
    for spelling, kept in SPELLINGS.items():
        out = F.replace(out, F.lit(spelling), F.lit(kept))
    return F.trim(F.regexp_replace(out, NO_WORD, " "))


def fingerprint(text: Column) -> Column:
    return F.sha2(F.encode(canonical(text), "utf-8"), 256)


def library(spark: SparkSession, texts: dict[str, str], by_text: bool = False) -> DataFrame:
    """(digest, licence) of known texts, by the same canonical form. The library is a fixed list, so it's broadcast."""
    rows = [(b, a) if by_text else (a, b) for a, b in texts.items()]
    known = spark.createDataFrame(rows, "licence string, text string").select(fingerprint(F.col("text")).alias("digest"), "licence")
    return F.broadcast(known.groupBy("digest").agg(F.min("licence").alias("licence")))


def titled_texts() -> dict[str, str]:
    """Whole texts to their names, with and without each usual title line."""
    texts = {text: name for name, text in FULL_TEXTS.items()}
    return texts | {f"{title}\n\n{FULL_TEXTS[name]}": name for name, titles in TITLES.items() for title in titles}


def whole_texts(spark: SparkSession) -> DataFrame:
    """(digest, licence) of whole texts, with and without a title line, and of the long licences."""
    known = library(spark, titled_texts(), True).unionByName(spark.createDataFrame(list(WHOLE.items()), "digest string, licence string"))
    return F.broadcast(known)


def scan(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, digest (of the whole canonical text), licence (null: unknown), n_notices and
    notices (identifiers of licence notices standing on lines of their own, sorted, comma-joined).

    A null text has the digest of the empty one, which is no licence; texts of any length are taken whole. Repeated rows and ids each keep a row; a null id
    is kept. Extra columns are ignored; an empty table gives no rows."""
    spark = docs.sparkSession
    rows = docs.select("doc_id", digest(F.col("text")).alias("text_key"), fingerprint(F.col("text")).alias("digest"))
    whole = rows.join(whole_texts(spark).withColumnRenamed("digest", "known"), F.col("digest") == F.col("known"), "left").drop("known")
    # every notice holds the word, so other lines can't be one
    lines = (
        docs.where(F.col("text").rlike("(?i)licen[cs]e"))
        .select("doc_id", settled(digest(F.col("text"))).alias("text_key"), "text")
        .select("doc_id", "text_key", F.explode(F.split("text", "\n")).alias("line"))
        .where(F.col("line").rlike("(?i)licen[cs]e"))
        .select("doc_id", "text_key", fingerprint(F.col("line")).alias("known"))
    )
    found = lines.join(library(spark, NOTICES, True).withColumnRenamed("digest", "known"), "known")
    counted = found.groupBy("doc_id", "text_key", "licence").count()
    ids = counted.groupBy(F.col("doc_id").alias("n_id"), F.col("text_key").alias("n_key")).agg(
        F.sum("count").alias("n_notices"), F.array_join(F.array_sort(F.collect_list("licence")), ",").alias("notices")
    )
    # repeated rows count a notice once each: bring them back to one row's share
    copies = docs.where(F.col("text").rlike("(?i)licen[cs]e")).groupBy(F.col("doc_id").alias("c_id"), digest(F.col("text")).alias("c_key")).count()
    share = ids.join(copies, F.col("n_id").eqNullSafe(F.col("c_id")) & (F.col("n_key") == F.col("c_key"))).select(
        "n_id", "n_key", (F.col("n_notices") / F.col("count")).cast("long").alias("n_notices"), "notices"
    )
    out = whole.join(share, F.col("doc_id").eqNullSafe(F.col("n_id")) & (F.col("text_key") == F.col("n_key")), "left")
    return out.select("doc_id", "digest", "licence", F.coalesce("n_notices", F.lit(0)).cast("long").alias("n_notices"), F.coalesce("notices", F.lit("")).alias("notices"))


def _quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def _sql_digest(text: str) -> str:
    capitals, small = string.ascii_uppercase + QUOTES + DASHES + OTHERS, string.ascii_lowercase + _PLAIN
    out = f"regexp_replace(translate(coalesce({text}, ''), {_quoted(capitals)}, {_quoted(small)}), {_quoted(COPYRIGHT_LINE)}, chr(10), 'g')"
    for spelling, kept in SPELLINGS.items():
        out = f"replace({out}, {_quoted(spelling)}, {_quoted(kept)})"
    return f"sha256(trim(regexp_replace({out}, {_quoted(NO_WORD)}, ' ', 'g'), ' '))"


def sql() -> str:
    """DuckDB's form of scan()."""
    full = ", ".join(f"({_quoted(b)}, {_quoted(a)})" for a, b in titled_texts().items())
    long = ", ".join(f"({_quoted(b)}, {_quoted(a)})" for a, b in WHOLE.items())
    notes = ", ".join(f"({_quoted(b)}, {_quoted(a)})" for a, b in NOTICES.items())
    return f"""
WITH full_texts AS (SELECT min(licence) AS licence, {_sql_digest("text")} AS digest FROM (VALUES {full}) t(licence, text) GROUP BY digest
  UNION ALL SELECT licence, digest FROM (VALUES {long}) t(licence, digest)),
notes AS (SELECT min(licence) AS licence, {_sql_digest("text")} AS digest FROM (VALUES {notes}) t(licence, text) GROUP BY digest),
d AS (SELECT row_number() OVER () AS rid, doc_id, text, {_sql_digest("text")} AS digest FROM documents),
l AS (
  SELECT rid, n.licence FROM (
    SELECT rid, {_sql_digest("line")} AS known FROM (SELECT rid, unnest(string_split(text, chr(10))) AS line FROM d)
    WHERE regexp_matches(line, '(?i)licen[cs]e')
  ) JOIN notes n ON n.digest = known
), c AS (SELECT rid, count(*) AS n_notices, string_agg(DISTINCT licence, ',' ORDER BY licence) AS notices FROM l GROUP BY rid)
SELECT doc_id, d.digest, f.licence, coalesce(n_notices, 0)::BIGINT AS n_notices, coalesce(notices, '') AS notices
FROM d LEFT JOIN full_texts f ON f.digest = d.digest LEFT JOIN c USING (rid)
"""
