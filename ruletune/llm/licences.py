"""Licence scans by canonical digests.

A text is put into a canonical form (lower case; copyright lines away; punctuation and runs of blanks as one blank; equivalent
spellings as one), and the SHA-256 digest of the whole form is joined with the digests of known licences.  The same is done with each
line, for one-line notices.  Texts are compared whole: a licence inside other text is no whole-text match.

Null or wordless text: null digest, no match.  Two known names with one canonical form: the first by name.  Null ids and repeated
rows stay rows.  The join lets Spark choose how the known digests travel, by their size.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import map_columns

# Spellings that licence matching treats as one (public matching guidelines).
EQUIVALENT = {
    "acknowledgement": "acknowledgment", "analogue": "analog", "analyse": "analyze", "artefact": "artifact", "authorisation": "authorization",
    "authorised": "authorized", "calibre": "caliber", "cancelled": "canceled", "capitalisations": "capitalizations", "catalogue": "catalog",
    "categorise": "categorize", "centre": "center", "emphasised": "emphasized", "favour": "favor", "favourite": "favorite", "fulfil": "fulfill",
    "fulfilment": "fulfillment", "initialise": "initialize", "judgement": "judgment", "labelling": "labeling", "labour": "labor",
    "licence": "license", "licences": "licenses", "licenced": "licensed", "maximise": "maximize", "modelled": "modeled", "modelling": "modeling",
    "offence": "offense", "optimise": "optimize", "organisation": "organization", "organise": "organize", "practise": "practice",
    "programme": "program", "realise": "realize", "recognise": "recognize", "signalling": "signaling", "sublicence": "sublicense",
    "utilisation": "utilization", "whilst": "while", "wilful": "willful", "noncommercial": "non commercial", "copyright owner": "copyright holder",
    "sub license": "sublicense", "sub licence": "sublicense", "per cent": "percent", "https": "http",
}
_SINGLE = {k: v for k, v in EQUIVALENT.items() if " " not in k}
_DOUBLE = {tuple(k.split()): v for k, v in EQUIVALENT.items() if " " in k}
_COPYRIGHT = re.compile(r"^[^\w\n]*(copyright\b(?=[^\n]*(\d{4}|\(c\)|©|<year>))|\(c\)\s|©|all rights reserved)[^\n]*$", re.M)
_PUNCTUATION = re.compile(r"[\W_]+")

# Short public licence texts, and notices of one line, by licence identifier.
LICENCES = {
    "0BSD": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "Zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
}
NOTICES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "MIT": "Released under the MIT License.",
}


def canonical(text: str | None) -> str:
    """The form of a text that digests are taken of; empty if it has no word."""
    text = (text or "").lower()
    if "copyright" in text or "(c)" in text or "©" in text or "all rights reserved" in text:
        text = _COPYRIGHT.sub(" ", text)
    words = [_SINGLE.get(w, w) for w in _PUNCTUATION.sub(" ", text).split()]
    if any(a in words for a, _ in _DOUBLE):
        joined, i = [], 0
        while i < len(words):
            pair = _DOUBLE.get(tuple(words[i : i + 2]))
            joined.append(pair or words[i])
            i += 2 if pair else 1
        words = joined
    return " ".join(words)


def digest(text: str | None) -> str | None:
    form = canonical(text)
    return hashlib.sha256(form.encode()).hexdigest() if form else None


def known_digests(spark: SparkSession, texts: dict[str, str]) -> DataFrame:
    """(digest, licence) of known texts."""
    rows: dict[str, str] = {}
    for name, text in sorted(texts.items()):
        if found := digest(text):
            rows.setdefault(found, name)
    return spark.createDataFrame(sorted(rows.items()), "digest string, licence string")


def scan(docs: DataFrame, known: DataFrame | None = None, notices: dict[str, str] | None = None) -> DataFrame:
    """(doc_id, digest, licence, notices) for every row of `docs` (doc_id, text).

    `known` has the digests of whole licences (digest, licence); `notices` are one-line texts by licence, of which `notices`
    lists those that a whole line equals, in order of name, comma-joined.
    """
    spark = docs.sparkSession
    known = known_digests(spark, LICENCES | {f"{k} (notice)": v for k, v in NOTICES.items()}) if known is None else known
    lines = {canonical(v): k for k, v in sorted((NOTICES if notices is None else notices).items(), reverse=True)}
    lines.pop("", None)
    longest = max((len(x.split()) for x in lines), default=0)
    heads = {x.split()[0] for x in lines}
    heads |= {k.split()[0] for k, v in EQUIVALENT.items() if v.split()[0] in heads}

    def make() -> Callable[..., list]:
        def noticed(text: str | None) -> str:
            found = set()
            for line in (text or "").split("\n"):
                # A notice is known by its first words; longer lines can hold it only if punctuation or copyright marks vanish, so the form decides.
                form = canonical(line) if any(h in line.lower() for h in heads) else ""
                if form and form.count(" ") < longest and form in lines:
                    found.add(lines[form])
            return ",".join(sorted(found))

        def work(ids, texts):
            rows = texts.to_pylist()
            return [ids, [digest(t) for t in rows], [noticed(t) for t in rows]]

        return work

    made = map_columns(docs, ["doc_id", "text"], "doc_id long, digest string, notices string", make)
    best = known.groupBy("digest").agg(F.min("licence").alias("licence"))
    return made.join(best, "digest", "left").select("doc_id", "digest", "licence", "notices")
