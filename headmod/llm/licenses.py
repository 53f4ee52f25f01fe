"""Licence scans by canonical digest, in DataFrame expressions only.

An entire text is brought to a canonical form: lower case, without copyright lines, punctuation and white
space as single blanks, equivalent spellings made equal. Its SHA-256 is joined to the digests of known
licences. The corpus is not shuffled while the known digests are few (``broadcast_rows``, checked); more of
them make an ordinary hash join on the digest.

The known table holds texts and digests; more licences are more rows of it. Matching is of entire texts, as the method
is: a licence line inside a document is not a match.

Null texts are read as empty; texts that are empty in canonical form have no digest and no licence.
Known licences of equal form count as the one with the smallest identifier. Repeated rows are each reported, texts of any
length are read whole, and an empty table gives no rows. Only
key and text columns are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from headmod.llm.common import read_table

#: Fixed spellings that count as equal, from the first to the second.
SPELLINGS = (
    ("licence", "license"), ("acknowledgement", "acknowledgment"), ("analogue", "analog"), ("artefact", "artifact"),
    ("authoris", "authoriz"), ("behaviour", "behavior"), ("catalogue", "catalog"), ("centre", "center"), ("colour", "color"),
    ("copyright holder", "copyright owner"), ("favour", "favor"), ("fulfil ", "fulfill "), ("honour", "honor"),
    ("judgement", "judgment"), ("labour", "labor"), ("organis", "organiz"), ("per cent", "percent"), ("programme", "program"),
    ("recognis", "recogniz"), ("sub license", "sublicense"), ("non commercial", "noncommercial"), ("whilst", "while"),
    ("wilful", "willful"), ("https", "http"),
)
COPYRIGHT_LINE = r"(^|\n)[ \t*#/;-]*(copyright[ \t:]+(\(c\)|©|[0-9]{4}|<year>|\[year\])|\(c\)[ \t]|©|all rights reserved)[^\n]*"
MARKS = r"[^\p{L}\p{N}]+"

_AS_IS = """THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE
WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT
HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM,
OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_BSD_AS_IS = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES,
INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN
NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR
CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS;
OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING
NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_BSD_HEAD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the
following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer
in the documentation and/or other materials provided with the distribution."""
_BSD_NAME = """3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products
derived from this software without specific prior written permission."""
_ISC_GRANT = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
_ISC_AS_IS = """THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR
CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT,
NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""
_MIT_BODY = f"""Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated
documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use,
copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the
Software is furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.

{_AS_IS}"""
_ZLIB_BODY = """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held
liable for any damages arising from the use of this software.

Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and
redistribute it freely, subject to the following restrictions:

1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use
this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.
2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution."""
#: Fixed texts of licences and of notices that stand for one.
KNOWN = (
    ("MIT", f"MIT License\n\nCopyright (c) <year> <holders>\n\n{_MIT_BODY}"),
    ("MIT", _MIT_BODY),
    ("ISC", f"ISC License\n\nCopyright (c) <year> <owner>\n\n{_ISC_GRANT}, provided that the above copyright notice and this permission notice appear in all copies.\n\n{_ISC_AS_IS}"),
    ("0BSD", f"BSD Zero Clause License\n\nCopyright (c) <year> <owner>\n\n{_ISC_GRANT}.\n\n{_ISC_AS_IS}"),
    ("BSD-2-Clause", f"BSD 2-Clause License\n\nCopyright (c) <year>, <owner>\nAll rights reserved.\n\n{_BSD_HEAD}\n\n{_BSD_AS_IS}"),
    ("BSD-2-Clause", f"{_BSD_HEAD}\n\n{_BSD_AS_IS}"),
    ("BSD-3-Clause", f"BSD 3-Clause License\n\nCopyright (c) <year>, <owner>\nAll rights reserved.\n\n{_BSD_HEAD}\n{_BSD_NAME}\n\n{_BSD_AS_IS}"),
    ("BSD-3-Clause", f"{_BSD_HEAD}\n{_BSD_NAME}\n\n{_BSD_AS_IS}"),
    ("Zlib", f"zlib License\n\n(C) <year> <holders>\n\n{_ZLIB_BODY}"),
    ("Zlib", _ZLIB_BODY),
    ("MIT", "Released under the MIT License."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
)

#: Fixed digests of the canonical forms of full licence texts as their stewards publish them.
KNOWN_DIGESTS = (
    ("Apache-2.0", "4bc3c949c895ead14c0dc8c6e33fd6ed118359acaad7c084c4d563cd526a878d"),
    ("Artistic-1.0-Perl", "64e91f5cc481723b420f8e1ecf131ec7eba02da96cf0a78bb4b764fb30984f7a"),
    ("BSD-3-Clause", "21ce5e311a0ef74591e636cf6d0a236029bcaa0ee86324ac68d5748657aa8651"),
    ("CC0-1.0", "96bdc7f63190fb4bd1ae584b890300ed7517d858b34c945642a3b9b2f1612a5f"),
    ("GFDL-1.2", "66919c3537107c2c9f5219f6ba4c41fe9c0d7c14d885087e3db69494463a778e"),
    ("GFDL-1.3", "525fd4384869c81c4cbd264822942ae15202284aed28fb120ba01fc119dda9ff"),
    ("GPL-1.0", "9afd2a0837407af373a8d2fd5fa246e7ab95ded1f8b20bde740e7c7c1525cd70"),
    ("GPL-2.0", "39fd2d64822d059bba18173590e22f9d95d836209aef6efd30b983b346aa4354"),
    ("GPL-3.0", "6fbe9ba081ea7329eeee78176dded7a73d43ee2eb9574a683988634e96aa3c31"),
    ("LGPL-2.0", "8e8ffd5752111302160e6ee7d7d229c3ff9fc6431363cfc44be8cfd0f64c24c6"),
    ("LGPL-2.1", "5ce6fa0934cb8db1e96d36322f81fd98d11cc658ec86c71b9519d9c723a13041"),
    ("LGPL-3.0", "aae2b222477171fb64e298e7965e768a9a6f85320646b266c94399ac029d42be"),
    ("MPL-1.1", "f77c59051c0127d677dcce7ba0d4733294974749a7b4155250912498d92767d6"),
    ("MPL-2.0", "95f6a0d094cf3da6a140310541c7b576789031b600469b70877b34f97918e4c9"),
)


def canonical(text: Column) -> Column:
    """Canonical form of a text column; null counts as empty."""
    out = F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), COPYRIGHT_LINE, "\n")
    out = F.trim(F.regexp_replace(out, MARKS, " "))
    for a, b in SPELLINGS:
        out = F.replace(out, F.lit(a), F.lit(b))
    return out


def canonical_digest(text: Column) -> Column:
    form = canonical(text)
    return F.when(form != "", F.sha2(form, 256))


def known_licenses(spark: SparkSession, known=KNOWN, digests=KNOWN_DIGESTS) -> DataFrame:
    """digest, license_id of known texts, and of known digests."""
    pairs = lambda rows, c: spark.range(1).select(F.explode(F.array(*(F.struct(F.lit(a).alias("license_id"), F.lit(t).alias(c)) for a, t in rows))).alias("l"))
    rows = pairs(known, "text").select(canonical_digest(F.col("l.text")).alias("digest"), "l.license_id")
    if digests:
        rows = rows.unionByName(pairs(digests, "digest").select("l.digest", "l.license_id"))
    return rows.where("digest is not null").groupBy("digest").agg(F.min("license_id").alias("license_id"))


def match_licenses(docs: DataFrame, known: DataFrame, key: str = "doc_id", text: str = "text", broadcast_rows: int = 100_000) -> DataFrame:
    """key, digest, license_id (null if none is known) of every row."""
    few = known.limit(broadcast_rows + 1).count() <= broadcast_rows
    rows = docs.select(F.col(key), canonical_digest(F.col(text)).alias("digest"))
    return rows.join(F.broadcast(known) if few else known, "digest", "left").select(key, "digest", "license_id")


def op8_license_scan(spark, sf_dir: str) -> DataFrame:
    return match_licenses(read_table(spark, sf_dir, "documents"), known_licenses(spark))


def _oracle() -> str:
    def form(t: str) -> str:
        line, out = COPYRIGHT_LINE, f"lower(coalesce({t}, ''))"
        out = f"trim(regexp_replace(regexp_replace({out}, '{line}', chr(10), 'g'), '{MARKS}', ' ', 'g'))"
        for a, b in SPELLINGS:
            out = f"replace({out}, '{a}', '{b}')"
        return out

    digests = ", ".join(f"('{a}', '{d}')" for a, d in KNOWN_DIGESTS)
    quoted = ", ".join("('{}', '{}')".format(a, t.replace("'", "''")) for a, t in KNOWN)
    return f"""
with known as (select sha256(f) as digest, min(license_id) as license_id from (select license_id, {form("t")} as f from (values {quoted}) v(license_id, t)) where f <> '' group by 1 union all select d, i from (values {digests}) v(i, d)),
d as (select doc_id, {form("text")} as f from documents)
select doc_id, case when f <> '' then sha256(f) end as digest, license_id from d left join known on known.digest = (case when f <> '' then sha256(f) end)
"""


QUERIES = {"op8_license_scan": op8_license_scan}
ORACLES = {"op8_license_scan": _oracle()}
