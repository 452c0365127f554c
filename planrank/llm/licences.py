"""Licence scans by canonical digests, with DataFrame and SQL functions only.

A text is brought to a canonical form: small letters, no copyright lines, one blank for every other run of signs than letters and
digits, and one spelling for words that have several. The digest of a whole canonical text is looked up among those of known
licence texts by a hash join; so is that of every single line, among those of known one-line notices. The catalogue has short texts,
which are brought to the same form by the same expressions, and digests of long ones (DIGESTS, made by catalogue_entry()); callers may
add texts of their own. Its size doesn't follow the input's, so it is broadcast, and no document is shuffled.

Only canonical texts and lines with a known number of words are hashed, which leaves out nothing that could be equal.

Defined results: null, empty and unknown texts have no licence and no notices; a very long text is judged whole; of known texts that
are equal in canonical form the name that sorts first counts; repeated rows are judged one by one; a null id stays null; an empty table
gives an empty result; columns other than the id and text are not carried, so none can clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Pairs of spellings that count as equal, the first of which becomes the second.
SPELLINGS = (
    ("acknowledgement", "acknowledgment"),
    ("analogue", "analog"),
    ("analyse", "analyze"),
    ("artefact", "artifact"),
    ("authorisation", "authorization"),
    ("authorised", "authorized"),
    ("calibre", "caliber"),
    ("cancelled", "canceled"),
    ("capitalisations", "capitalizations"),
    ("catalogue", "catalog"),
    ("categorise", "categorize"),
    ("centre", "center"),
    ("emphasised", "emphasized"),
    ("favour", "favor"),
    ("favourite", "favorite"),
    ("fulfil", "fulfill"),
    ("fulfilment", "fulfillment"),
    ("https", "http"),
    ("initialise", "initialize"),
    ("judgement", "judgment"),
    ("labelling", "labeling"),
    ("labour", "labor"),
    ("licence", "license"),
    ("maximise", "maximize"),
    ("modelled", "modeled"),
    ("modelling", "modeling"),
    ("offence", "offense"),
    ("optimise", "optimize"),
    ("organisation", "organization"),
    ("organise", "organize"),
    ("practise", "practice"),
    ("programme", "program"),
    ("realise", "realize"),
    ("recognise", "recognize"),
    ("signalling", "signaling"),
    ("sublicence", "sublicense"),
    ("utilisation", "utilization"),
    ("whilst", "while"),
    ("wilful", "willful"),
)

_WARRANTY = (
    'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, '
    "FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER "
    "LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
_BSD = (
    'THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED '
    "WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY "
    "DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF "
    "USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING "
    "NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
_BSD_HEAD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:\n"
    "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.\n"
    "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or "
    "other materials provided with the distribution.\n"
)
_PERMIT = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
_ISC_END = (
    'THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND '
    "FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, "
    "DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
)
_MIT = (
    'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the '
    "Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the "
    "Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:\n"
    "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\n"
)
_APACHE_NOTICE = (
    'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at\n'
    "http://www.apache.org/licenses/LICENSE-2.0\n"
    'Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS '
    "OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."
)
_ZLIB = (
    "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.\n"
    "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:\n"
    "1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an "
    "acknowledgment in the product documentation would be appreciated but is not required.\n"
    "2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.\n"
    "3. This notice may not be removed or altered from any source distribution."
)
_UNLICENSE = (
    "This is free and unencumbered software released into the public domain.\n"
    "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, "
    "commercial or non-commercial, and by any means.\n"
    "In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. "
    "We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of "
    "relinquishment in perpetuity of all present and future rights to this software under copyright law.\n"
    'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A '
    "PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR "
    "OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.\n"
    "For more information, please refer to <https://unlicense.org/>"
)

#: Known whole texts.
TEXTS = {
    "0BSD": f"BSD Zero Clause License\n{_PERMIT}.\n{_ISC_END}",
    "Apache-2.0|notice": _APACHE_NOTICE,
    "BSD-2-Clause": _BSD_HEAD + _BSD,
    "BSD-3-Clause": _BSD_HEAD
    + "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.\n"
    + _BSD,
    "ISC": f"ISC License\n{_PERMIT}, provided that the above copyright notice and this permission notice appear in all copies.\n{_ISC_END}",
    "MIT": f"MIT License\n{_MIT}{_WARRANTY}",
    "MIT|untitled": f"{_MIT}{_WARRANTY}",
    "Unlicense": _UNLICENSE,
    "Zlib": _ZLIB,
}

#: Known long texts, as digest and number of words in canonical form. "|terms": up to the end of the terms and conditions.
DIGESTS = {
    "Apache-2.0": ("4bc3c949c895ead14c0dc8c6e33fd6ed118359acaad7c084c4d563cd526a878d", 1596),
    "Apache-2.0|terms": ("108490d21e2d3edc9128233e48fabc169818d0c7c5f0bbdd58231a367d2d6c87", 1419),
    "Artistic-1.0-Perl": ("08f1dc258c8f9e175155356aa1dd0dead8cfdec586bc1bb4c8b1452699a91702", 983),
    "CC0-1.0": ("96bdc7f63190fb4bd1ae584b890300ed7517d858b34c945642a3b9b2f1612a5f", 1088),
    "GFDL-1.2": ("94541e73869af10ab6bd68a29575eede324e54e7d5237e7386d12444f593af60", 3315),
    "GFDL-1.3": ("a92fdbaeafedd9cbeb812ebbded06ee07e3b1427c81cfc333e682109c594d826", 3732),
    "GPL-1.0": ("8f586b09c093668e2db772bdcfc1d5dc0b03e0e862fccbff035e1bf134e9b224", 2067),
    "GPL-1.0|terms": ("6375a768fd262bf5281905a9585411d2d0fb4ea15cb08cfcba49f73fedb82abc", 1641),
    "GPL-2.0": ("efe73660e5476cf0368fc0fc143f624ff9d1b73c4484b14a9969dd20c5786821", 2975),
    "GPL-2.0|terms": ("e1270b653c300290e7c039142bccb8776f9b5d14e8a05bc4e87dc7d1614a3b34", 2504),
    "GPL-3.0": ("eaab5d82fdcca441d83a1913bbf07e4de3a739e190578c0bffde24f84e93bb2a", 5684),
    "GPL-3.0|terms": ("ac6b52d57c0104e687039148f7b8e370e04c9bb5705bb786f8ef814eb65e8636", 5241),
    "LGPL-2.0": ("61af4dcea4e412e8ccfb8877fd2762bd6d962f8d42a9fa2c06cf7b4613f2c908", 4200),
    "LGPL-2.0|terms": ("504542bce5421b0f5a7e63ddb55443ccb300b27a65ba6bfc1370fed16a3af260", 3865),
    "LGPL-2.1": ("4d55922bdeafabde164d75448bbfb0b474bf952bbb541325364010900acd9891", 4401),
    "LGPL-2.1|terms": ("48d2010e70a815a564f914b0c7c1e80d7a6843793348fed3684c957112fe0aa4", 4065),
    "LGPL-3.0": ("aae2b222477171fb64e298e7965e768a9a6f85320646b266c94399ac029d42be", 1231),
    "MPL-1.1": ("f77c59051c0127d677dcce7ba0d4733294974749a7b4155250912498d92767d6", 3760),
    "MPL-2.0": ("95f6a0d094cf3da6a140310541c7b576789031b600469b70877b34f97918e4c9", 2414),
}

#: Known one-line notices and the licence that each names.
NOTICES = {
    "All rights reserved.": "proprietary",
    "Distributed under the Boost Software License, Version 1.0.": "BSL-1.0",
    "Licensed under CC BY 4.0.": "CC-BY-4.0",
    "Licensed under CC BY-NC 4.0.": "CC-BY-NC-4.0",
    "Licensed under CC BY-SA 4.0.": "CC-BY-SA-4.0",
    "Licensed under the Apache License, Version 2.0.": "Apache-2.0",
    "Licensed under the BSD License.": "BSD",
    "Licensed under the MIT License.": "MIT",
    "Released under the Apache License, Version 2.0.": "Apache-2.0",
    "Released under the MIT License.": "MIT",
    "SPDX-License-Identifier: Apache-2.0": "Apache-2.0",
    "SPDX-License-Identifier: BSD-2-Clause": "BSD-2-Clause",
    "SPDX-License-Identifier: BSD-3-Clause": "BSD-3-Clause",
    "SPDX-License-Identifier: GPL-2.0-only": "GPL-2.0-only",
    "SPDX-License-Identifier: GPL-3.0-or-later": "GPL-3.0-or-later",
    "SPDX-License-Identifier: MIT": "MIT",
    "SPDX-License-Identifier: MPL-2.0": "MPL-2.0",
    "This file is part of the public domain.": "public-domain",
    "This work is licensed under the GNU General Public License, version 2.": "GPL-2.0",
    "This work is licensed under the GNU General Public License, version 3.": "GPL-3.0",
    "This work is licensed under the GNU Lesser General Public License, version 3.": "LGPL-3.0",
}

#: A line that says whose the copyright is, in small letters; (?md) so that lines end at \n alone.
COPYRIGHT_LINE = r"^[^a-z0-9\n]*(copyright|©)[^\n]*([0-9]{4}|\(c\)|©)[^\n]*$|^[^a-z0-9\n]*\(c\) [^\n]*$"
SIGNS = r"[^a-z0-9\n]+"


def plain_lines(text: Column) -> Column:
    """Small letters and digits with single blanks, line by line, without copyright lines."""
    return F.regexp_replace(F.regexp_replace(F.lower(text), F.lit(f"(?md){COPYRIGHT_LINE}"), F.lit("")), F.lit(SIGNS), F.lit(" "))


def joined(lines: Column) -> Column:
    """All lines as one."""
    return F.trim(F.regexp_replace(lines, F.lit(r"[ \n]+"), F.lit(" ")))


def respelt(plain: Column) -> Column:
    """One spelling of each word."""
    spelling = F.create_map(*[F.lit(x) for pair in SPELLINGS for x in pair])
    return F.array_join(F.transform(F.split(plain, " "), lambda w: F.coalesce(F.try_element_at(spelling, w), w)), " ")


def catalogue_entry(texts: DataFrame) -> DataFrame:
    """name, digest and words of each text (name, text) in canonical form: an entry of DIGESTS."""
    plain = respelt(joined(plain_lines(F.col("text"))))
    return texts.select("name", F.sha2(plain, 256).alias("digest"), _words(plain).alias("words"))


def _known(df: DataFrame, entries: dict[str, str], name: str, digests: dict[str, tuple[str, int]] | None = None) -> DataFrame:
    """Digest and name of each known text, in canonical form; some dozens of rows."""
    spark = df.sparkSession
    rows = catalogue_entry(spark.createDataFrame(list(entries.items()), "name string, text string"))
    if digests:
        rows = rows.unionByName(spark.createDataFrame([(k, *v) for k, v in digests.items()], "name string, digest string, words int"))
    return rows.groupBy("digest", "words").agg(F.min("name").alias(name))


def _words(plain: Column) -> Column:
    return F.length(plain) - F.length(F.replace(plain, F.lit(" "))) + 1


def scan(df: DataFrame, id_column: str = "doc_id", text_column: str = "text", more: dict[str, str] | None = None) -> DataFrame:
    """id, license (of the whole text, or null), notices (sorted names of one-line notices) and digest (of a text that may be known).

    `more` has further texts by name, a catalogue as small as the fixed one. Names up to a bar count: "Apache-2.0|terms" is "Apache-2.0". Respelling changes no number of words, so only texts and lines with as many words as some known one are respelt and hashed.
    """
    whole = _known(df, {**TEXTS, **(more or {})}, "license", DIGESTS).withColumn("license", F.substring_index("license", "|", 1))
    known = _known(df, {f"{name}|{k}": text for k, (text, name) in enumerate(NOTICES.items())}, "notice").collect()  # the catalogue's own size
    rows = df.select(F.col(id_column).alias("id"), plain_lines(F.col(text_column)).alias("lines")).withColumn("one", joined(F.col("lines")))
    digest = F.when(_words(F.col("one")).isin([r["words"] for r in whole.select("words").collect()]), F.sha2(respelt(F.col("one")), 256))
    few = F.filter(F.transform(F.split("lines", "\n"), lambda x: F.trim(x)), lambda x: _words(x).isin(sorted({r["words"] for r in known})))
    found = F.array_intersect(F.transform(few, lambda x: F.sha2(respelt(x), 256)), F.array(*[F.lit(r["digest"]) for r in known]))
    named = F.create_map(*[F.lit(x) for r in known for x in (r["digest"], r["notice"].partition("|")[0])])
    rows = rows.select("id", digest.alias("digest"), F.array_sort(F.array_distinct(F.transform(found, lambda d: F.element_at(named, d)))).alias("notices"))
    out = rows.join(F.broadcast(whole.select("digest", "license")), "digest", "left")
    return out.select(F.col("id").alias(id_column), "license", F.coalesce("notices", F.array().cast("array<string>")).alias("notices"), "digest")


def report(found: DataFrame, id_column: str = "doc_id") -> DataFrame:
    return found.select(id_column, "license", F.size("notices").cast("long").alias("n_notices"), F.concat_ws(",", "notices").alias("notices"))


def oracle() -> str:
    """The same in DuckDB."""
    quoted = lambda x: "'" + x.replace("'", "''") + "'"
    spelling = "MAP {" + ", ".join(f"{quoted(a)}: {quoted(b)}" for a, b in SPELLINGS) + "}"
    lines = lambda x: f"regexp_replace(regexp_replace(lower({x}), {quoted('(?m)' + COPYRIGHT_LINE)}, '', 'g'), {quoted(SIGNS)}, ' ', 'g')"
    one = lambda x: f"trim(regexp_replace({lines(x)}, '[ \n]+', ' ', 'g'))"
    spelt = lambda x: f"array_to_string(list_transform(string_split({x}, ' '), lambda w: coalesce({spelling}[w], w)), ' ')"
    values = lambda rows: ", ".join(f"({quoted(a)}, {quoted(b)})" for a, b in rows)
    return f"""
WITH t AS MATERIALIZED (SELECT string_split(min(name), '|')[1] AS license, digest FROM (
  SELECT name, sha256({spelt(one('text'))}) AS digest FROM (VALUES {values(TEXTS.items())}) v(name, text)
  UNION ALL SELECT * FROM (VALUES {values((k, v[0]) for k, v in DIGESTS.items())}) w(name, digest)) GROUP BY 2),
n AS MATERIALIZED (SELECT name, {spelt(one('text'))} AS c FROM (VALUES {values((b, a) for a, b in NOTICES.items())}) v(name, text)),
l AS MATERIALIZED (SELECT doc_id, {spelt('trim(x)')} AS c FROM (SELECT doc_id, unnest(string_split({lines('text')}, chr(10))) AS x FROM documents)),
f AS (SELECT doc_id, count(DISTINCT name) AS k, string_agg(DISTINCT name, ',' ORDER BY name) AS notices FROM l JOIN n USING (c) GROUP BY 1)
SELECT d.doc_id, t.license, CAST(coalesce(f.k, 0) AS BIGINT) AS n_notices, coalesce(f.notices, '') AS notices
FROM documents d LEFT JOIN t ON t.digest = sha256({spelt(one('d.text'))}) LEFT JOIN f ON f.doc_id = d.doc_id"""
