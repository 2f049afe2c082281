"""Licence scan by sentences: normalised sentences are looked up among known licence sentences, and the sequence of their
identifiers is matched against ordered licence rules.

A text becomes normalised words: lower-cased, without quotes, list marks and other punctuation, `licence` as `license`. A sentence may start
at the text's start, behind a full stop, question or exclamation mark, colon or semicolon before white space, or on a new line, and
ends before the next such place or a later one; as licence texts are wrapped, a line break inside a sentence means nothing. Known
sentences are a trie of words, so the longest one that starts at a place is found in one walk, however many lines it takes.

Known are sentences of licence texts and notices, and references ("released under the MIT License", "SPDX-License-Identifier:
Apache-2.0") that are made from licence names and phrases. A rule is a sequence of identifiers in order. Rules are tried longest first; of
the ways to take a rule's sentences from those not yet taken, the one that ends first counts, and of these the one whose
sentences stand latest; other recognised sentences may stand between them.

Defined results: null, empty and licence-free texts yield empty arrays; repeated rows are scanned each for itself; texts of any
length are scanned whole; an empty table gives an empty result; extra columns are passed through, replaced where they clash with an
added column.
"""

from __future__ import annotations

import re
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vecbucket.llm.common import table

# Sentences of public licences and notices, by identifier.
SENTENCES = {
    "mit-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "mit-notice": "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "as-is": "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT.",
    "mit-liability": "IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "isc-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "bsd-grant": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "bsd-source": "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
    "bsd-binary": "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "bsd-endorse": "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "apache-head": "Licensed under the Apache License, Version 2.0 (the \"License\");",
    "apache-head-you": "you may not use this file except in compliance with the License.",
    "apache-copy": "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    "apache-basis": "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "gpl-hope": "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.",
    "mpl-head": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "mpl-copy": "If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "rights": "All rights reserved.",
    "isc-as-is": "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS.",
    "isc-liability": "IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "0bsd-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.",
    "bsd-disclaimer": "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.",
    "bsd-liability": "IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "bsd-advert": "All advertising materials mentioning features or use of this software must display the following acknowledgement:",
    "zlib-as-is": "This software is provided 'as-is', without any express or implied warranty.",
    "zlib-liability": "In no event will the authors be held liable for any damages arising from the use of this software.",
    "zlib-grant": "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:",
    "zlib-origin": "The origin of this software must not be misrepresented; you must not claim that you wrote the original software.",
    "zlib-altered": "Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.",
    "zlib-notice": "This notice may not be removed or altered from any source distribution.",
    "unlicense-public": "This is free and unencumbered software released into the public domain.",
    "unlicense-grant": "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "unlicense-dedicate": "In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain.",
    "unlicense-benefit": "We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors.",
    "boost-grant": "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the \"Software\") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:",
    "cc0-dedicate": "To the extent possible under law, the author(s) have dedicated all copyright and related and neighboring rights to this software to the public domain worldwide.",
    "cc0-waive": "To the extent possible under law, the person who associated CC0 with this work has waived all copyright and related or neighboring rights to this work.",
    "cc0-copy": "You should have received a copy of the CC0 Public Domain Dedication along with this software.",
    "wtfpl-copy": "Everyone is permitted to copy and distribute verbatim or modified copies of this license document, and changing it is allowed as long as the name is changed.",
    "eupl-head": "Licensed under the EUPL, Version 1.2 or - as soon they will be approved by the European Commission - subsequent versions of the EUPL (the \"Licence\");",
    "eupl-you": "You may not use this work except in compliance with the Licence.",
    "apache-term-use": "TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION",
    "apache-term-copyright": "Grant of Copyright License.",
    "apache-term-patent": "Grant of Patent License.",
    "apache-term-redistribution": "You may reproduce and distribute copies of the Work or Derivative Works thereof in any medium, with or without modifications, and in Source or Object form, provided that You meet the following conditions:",
    "apache-term-contribution": "Submission of Contributions.",
    "apache-term-trademarks": "This License does not grant permission to use the trade names, trademarks, service marks, or product names of the Licensor, except as required for reasonable and customary use in describing the origin of the Work and reproducing the content of the NOTICE file.",
    "gpl-verbatim": "Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed.",
    "gpl-preamble": "The GNU General Public License is a free, copyleft license for software and other kinds of works.",
    "gpl2-preamble": "The licenses for most software are designed to take away your freedom to share and change it.",
    "agpl-preamble": "The GNU Affero General Public License is a free, copyleft license for software and other kinds of works, specifically designed to ensure cooperation with the community in the case of network server software.",
    "lgpl-supplement": "This version of the GNU Lesser General Public License incorporates the terms and conditions of version 3 of the GNU General Public License, supplemented by the additional permissions listed below.",
    "cc-consideration": "By exercising the Licensed Rights (defined below), You accept and agree to be bound by the terms and conditions of this Creative Commons Public License.",
    "ofl-head": "This Font Software is licensed under the SIL Open Font License, Version 1.1.",
    "ofl-copy": "This license is copied below, and is also available with a FAQ at:",
    "epl-notice": "This program and the accompanying materials are made available under the terms of the Eclipse Public License v2.0 which accompanies this distribution.",
    "psf-grant": "PSF is making Python available to Licensee on an \"AS IS\" basis.",
    "cddl-head": "The contents of this file are subject to the terms of the Common Development and Distribution License (the \"License\").",
}

# Licence identifiers and the names by which texts refer to them; the identifier itself is a name too.
NAMES = {
    "MIT": ("MIT License", "MIT"),
    "Apache-2.0": ("Apache License, Version 2.0", "Apache License 2.0", "Apache License v2.0", "Apache 2.0", "Apache 2.0 License", "Apache 2 License"),
    "BSD-2-Clause": ("BSD 2-Clause License", "2-Clause BSD License", "Simplified BSD License"),
    "BSD-3-Clause": ("BSD 3-Clause License", "3-Clause BSD License", "New BSD License", "Modified BSD License"),
    "BSD-4-Clause": ("BSD 4-Clause License", "Original BSD License"),
    "0BSD": ("Zero-Clause BSD License", "BSD Zero Clause License"),
    "ISC": ("ISC License",),
    "Zlib": ("zlib License",),
    "BSL-1.0": ("Boost Software License, Version 1.0", "Boost Software License 1.0"),
    "Unlicense": (),
    "WTFPL": ("Do What The F*ck You Want To Public License",),
    "CC0-1.0": ("Creative Commons Zero v1.0 Universal", "CC0 1.0 Universal", "CC0 1.0", "CC0"),
    "CC-BY-3.0": ("Creative Commons Attribution 3.0 Unported License", "CC BY 3.0"),
    "CC-BY-4.0": ("Creative Commons Attribution 4.0 International License", "CC BY 4.0"),
    "CC-BY-SA-3.0": ("Creative Commons Attribution-ShareAlike 3.0 Unported License", "CC BY-SA 3.0"),
    "CC-BY-SA-4.0": ("Creative Commons Attribution-ShareAlike 4.0 International License", "CC BY-SA 4.0"),
    "CC-BY-ND-4.0": ("Creative Commons Attribution-NoDerivatives 4.0 International License", "CC BY-ND 4.0"),
    "CC-BY-NC-4.0": ("Creative Commons Attribution-NonCommercial 4.0 International License", "CC BY-NC 4.0"),
    "CC-BY-NC-SA-4.0": ("Creative Commons Attribution-NonCommercial-ShareAlike 4.0 International License", "CC BY-NC-SA 4.0"),
    "CC-BY-NC-ND-4.0": ("Creative Commons Attribution-NonCommercial-NoDerivatives 4.0 International License", "CC BY-NC-ND 4.0"),
    "MPL-1.1": ("Mozilla Public License, Version 1.1", "Mozilla Public License 1.1", "MPL 1.1"),
    "MPL-2.0": ("Mozilla Public License, Version 2.0", "Mozilla Public License 2.0", "Mozilla Public License, v. 2.0", "MPL 2.0"),
    "EPL-1.0": ("Eclipse Public License 1.0", "Eclipse Public License v1.0"),
    "EPL-2.0": ("Eclipse Public License 2.0", "Eclipse Public License v2.0"),
    "EUPL-1.2": ("European Union Public Licence 1.2", "EUPL, Version 1.2", "EUPL 1.2"),
    "CDDL-1.0": ("Common Development and Distribution License 1.0", "CDDL 1.0"),
    "OFL-1.1": ("SIL Open Font License, Version 1.1", "SIL Open Font License 1.1"),
    "Artistic-2.0": ("Artistic License 2.0",),
    "PSF-2.0": ("Python Software Foundation License", "PSF License"),
    "PostgreSQL": ("PostgreSQL License",),
    "MS-PL": ("Microsoft Public License",),
    "NCSA": ("University of Illinois/NCSA Open Source License",),
    "AFL-3.0": ("Academic Free License 3.0", "Academic Free License v3.0"),
    "ODbL-1.0": ("Open Database License 1.0", "Open Data Commons Open Database License", "ODbL 1.0"),
    "GFDL-1.3": ("GNU Free Documentation License, Version 1.3",),
}
# The GNU family; each version may stand alone or with any later one.
GNU = {
    "GPL-2.0": ("GNU General Public License", "GPL", "version 2"),
    "GPL-3.0": ("GNU General Public License", "GPL", "version 3"),
    "LGPL-2.1": ("GNU Lesser General Public License", "LGPL", "version 2.1"),
    "LGPL-3.0": ("GNU Lesser General Public License", "LGPL", "version 3"),
    "AGPL-3.0": ("GNU Affero General Public License", "AGPL", "version 3"),
}
# Phrases before a licence's name.
VERBS = ("licensed", "released", "distributed", "published", "provided", "available", "made available")
THINGS = ("work", "code", "software", "project", "file", "program", "library", "package", "repository", "document", "page", "text", "data", "dataset")


def _names() -> dict[str, tuple[str, ...]]:
    """Names of all licences, those of the GNU family made from their parts."""
    out = {key: (*names, key) for key, names in NAMES.items()}
    for key, (long, short, version) in GNU.items():
        number = version.split()[1]
        forms = [f"{long}, {version}", f"{long} {version}", f"{long} v{number}", f"{long} {number}", f"{short} {version}", f"{short}v{number}", f"{short} v{number}", f"{short}-{number}"]
        out[f"{key}-only"] = (*forms, f"{key}-only", key)
        out[f"{key}-or-later"] = (*(f"{f}{tail}" for f in forms for tail in (" or later", " or any later version", ", or (at your option) any later version")), f"{key}-or-later", f"{key}+")
    return out


def beginnings() -> list[str]:
    """What may stand before a licence's name in a reference."""
    begins = [f"{verb} under" for verb in VERBS] + [f"this {thing} is {verb} under" for thing in THINGS for verb in VERBS] + ["license"]
    return [f"{begin}{article}" for begin in begins for article in ("", " the", " the terms of the", " a")]


def _notices() -> tuple[dict[str, str], list[tuple[str, str, tuple[str, ...]]]]:
    """The GNU family's notices: a sentence each for `only` and `or later`, and their rules."""
    sentences, rules = {}, []
    for key, (long, _, version) in GNU.items():
        for kind, tail in (("only", ""), ("or-later", ", or (at your option) any later version")):
            for thing in ("program", "library", "software"):
                sentences[f"this {thing} is free software: you can redistribute it and/or modify it under the terms of the {long} as published by the Free Software Foundation, either {version} of the License{tail}" if tail else f"this {thing} is free software: you can redistribute it and/or modify it under the terms of the {long} as published by the Free Software Foundation, {version} of the License"] = f"free:{key}-{kind}"
                sentences[f"this {thing} is free software; you can redistribute it and/or modify it under the terms of the {long} as published by the Free Software Foundation; {'either ' if tail else ''}{version} of the License{tail}"] = f"free:{key}-{kind}"
        rules += [(f"{key}-{kind}", "notice", (f"free:{key}-{kind}", "gpl-hope")) for kind in ("only", "or-later")]
        rules += [(f"{key}-{kind}", "notice", (f"free:{key}-{kind}",)) for kind in ("only", "or-later")]
    return sentences, rules


# Fixed values: (licence, kind, sentence identifiers in order).
TEXT_RULES = (
    ("MIT", "text", ("mit-grant", "mit-notice", "as-is", "mit-liability")),
    ("MIT", "text", ("mit-grant", "mit-notice")),
    ("BSD-4-Clause", "text", ("bsd-grant", "bsd-source", "bsd-binary", "bsd-advert", "bsd-disclaimer")),
    ("BSD-3-Clause", "text", ("bsd-grant", "bsd-source", "bsd-binary", "bsd-endorse", "bsd-disclaimer", "bsd-liability")),
    ("BSD-3-Clause", "text", ("bsd-grant", "bsd-source", "bsd-binary", "bsd-endorse")),
    ("BSD-2-Clause", "text", ("bsd-grant", "bsd-source", "bsd-binary", "bsd-disclaimer", "bsd-liability")),
    ("BSD-2-Clause", "text", ("bsd-grant", "bsd-source", "bsd-binary")),
    ("Apache-2.0", "notice", ("apache-head", "apache-head-you", "apache-copy", "apache-basis")),
    ("Apache-2.0", "text", ("apache-term-use", "apache-term-copyright", "apache-term-patent", "apache-term-redistribution", "apache-term-contribution", "apache-term-trademarks")),
    ("MPL-2.0", "notice", ("mpl-head", "mpl-copy")),
    ("ISC", "text", ("isc-grant", "isc-as-is", "isc-liability")),
    ("ISC", "text", ("isc-grant",)),
    ("0BSD", "text", ("0bsd-grant", "isc-as-is", "isc-liability")),
    ("Zlib", "text", ("zlib-as-is", "zlib-liability", "zlib-grant", "zlib-origin", "zlib-altered", "zlib-notice")),
    ("Unlicense", "text", ("unlicense-public", "unlicense-grant", "unlicense-dedicate", "unlicense-benefit")),
    ("Unlicense", "text", ("unlicense-public", "unlicense-grant")),
    ("BSL-1.0", "text", ("boost-grant",)),
    ("CC0-1.0", "notice", ("cc0-dedicate", "cc0-copy")),
    ("CC0-1.0", "notice", ("cc0-dedicate",)),
    ("CC0-1.0", "notice", ("cc0-waive",)),
    ("WTFPL", "text", ("wtfpl-copy",)),
    ("EUPL-1.2", "notice", ("eupl-head", "eupl-you", "apache-basis")),
    ("EUPL-1.2", "notice", ("eupl-head",)),
    ("OFL-1.1", "notice", ("ofl-head", "ofl-copy")),
    ("OFL-1.1", "notice", ("ofl-head",)),
    ("EPL-2.0", "notice", ("epl-notice",)),
    ("PSF-2.0", "text", ("psf-grant",)),
    ("CDDL-1.0", "notice", ("cddl-head",)),
    ("GPL-3.0-only", "text", ("gpl-verbatim", "gpl-preamble")),
    ("GPL-2.0-only", "text", ("gpl-verbatim", "gpl2-preamble")),
    ("AGPL-3.0-only", "text", ("gpl-verbatim", "agpl-preamble")),
    ("LGPL-3.0-only", "text", ("gpl-verbatim", "lgpl-supplement")),
)

# Every known sentence holds one of these words, so a text without any is not cut into words at all.
_TRIGGER = re.compile(r"licen[sc]e|permi|warrant|redistribut|liab|reserved|copyright|obtain|unencumbered|cc0|spdx|\bunder\b|software|conditions|contributions|verbatim|patent|anyone|benefit|PSF|compliance|freedom|notice|original", re.I)
_WORD = re.compile(r"\w+(?:[./+-]+\w+)*\+?")
_END = re.compile(r"[.!?:;][^\w\s]*(?=\s)|\n")
_SPELLING = {"licence": "license", "licences": "licenses", "licenced": "licensed"}
_IDENTIFIER = ""  # the trie's key under which a sentence's identifier stands


def words_of(text: str) -> list[tuple[str, int, int]]:
    """Normalised words with their places."""
    out = []
    for m in _WORD.finditer(text):
        word = m.group().lower()
        out.append((_SPELLING.get(word, word), m.start(), m.end()))
    return out


def normalise(sentence: str) -> str:
    return " ".join(w for w, _, _ in words_of(sentence))


@lru_cache(maxsize=1)
def known() -> dict[str, str]:
    """Identifier by normalised sentence; references that are put together from a beginning and a name are not listed."""
    spdx = {f"SPDX-License-Identifier: {key}": f"ref:{key}" for key in _names()}
    out = {normalise(text): key for text, key in {**spdx, **_notices()[0], **{text: key for key, text in SENTENCES.items()}}.items()}
    for sentence in [*out, *map(normalise, beginnings())]:
        if not _TRIGGER.search(sentence):
            raise ValueError(f"no trigger word in {sentence!r}")
    return out


@lru_cache(maxsize=1)
def rules() -> tuple[tuple[str, str, tuple[str, ...]], ...]:
    """All rules, longest first."""
    references = [(key, "reference", (f"ref:{key}",)) for key in _names()]
    return tuple(sorted([*TEXT_RULES, *_notices()[1], *references], key=lambda r: -len(r[2])))


def _grow(root: dict, sentence: str) -> dict:
    for word in sentence.split(" "):
        root = root.setdefault(word, {})
    return root


@lru_cache(maxsize=1)
def _tries() -> tuple[dict, dict]:
    """Known sentences, and references: every beginning's last node goes on with one shared trie of names."""
    fixed, names, references = {}, {}, {}
    for sentence, key in known().items():
        _grow(fixed, sentence)[_IDENTIFIER] = key
    for key, forms in _names().items():
        for form in forms:
            _grow(names, normalise(form))[_IDENTIFIER] = f"ref:{key}"
    ends = [_grow(references, normalise(begin)) for begin in beginnings()]
    for node in ends:
        for word, rest in names.items():
            if word in node:
                raise ValueError(f"a name and a beginning go on with {word!r}")
            node[word] = rest
    return fixed, references


def recognise(text: str | None) -> list[tuple[str, int, int]]:
    """(identifier, start, end) of the known sentences of a text, in order; places in code points. The longest sentence at a place wins, and the
    next one starts behind it."""
    if not text or not _TRIGGER.search(text):
        return []
    words, tries = words_of(text), _tries()
    breaks = [m.end() for m in _END.finditer(text)]
    opens, b = [], 0  # whether a sentence may start at a word
    for i, (_, start, _) in enumerate(words):
        opens.append(i == 0 or b < len(breaks) and breaks[b] <= start)
        while b < len(breaks) and breaks[b] <= start:
            b += 1
    found, i = [], 0
    while i < len(words):
        best = None
        for root in tries if opens[i] else ():
            node, j = root.get(words[i][0]), i + 1
            while node is not None:
                if _IDENTIFIER in node and (j == len(words) or opens[j]) and (best is None or j >= best[1]):
                    best = node[_IDENTIFIER], j
                if j == len(words):
                    break
                node, j = node.get(words[j][0]), j + 1
        if best:
            end = words[best[1] - 1][2]
            while end < len(text) and text[end] in ".;:!?\"')":
                end += 1
            found.append((best[0], words[i][1], end))
        i = best[1] if best else i + 1
    return found


def take_rule(keys: list[str], used: set[int], rule: tuple[str, ...]) -> list[list[int]]:
    """The places of a rule's sentences, match by match; `used` places are not taken, and those of matches are added to it."""
    wanted = set(rule)
    places = [p for p, key in enumerate(keys) if key in wanted and p not in used]
    out = []
    while True:
        chains: list[list[int] | None] = [[]] + [None] * len(rule)  # by length: the latest places of that many first sentences
        for p in places:
            for n in range(len(rule) - 1, -1, -1):
                if rule[n] == keys[p] and chains[n] is not None:
                    chains[n + 1] = [*chains[n], p]
            if chains[-1]:
                break
        if not chains[-1]:
            return out
        out.append(chains[-1])
        used.update(chains[-1])
        last = chains[-1][-1]
        held = set(chains[-1])
        places = _extending([p for p in places if p < last and p not in held], keys, rule) + [p for p in places if p > last]


def _extending(places: list[int], keys: list[str], rule: tuple[str, ...]) -> list[int]:
    """The places that extend some chain of the rule's first sentences; no other can ever be part of a match."""
    reached, out = {0}, []
    for p in places:
        steps = {n + 1 for n in reached if n < len(rule) and rule[n] == keys[p]}
        if steps:
            out.append(p)
            reached |= steps
    return out


def match_rules(found: list[tuple[str, int, int]]) -> list[tuple[str, str, int, int]]:
    """(licence, kind, start, end), by place; a sentence serves one match."""
    keys, used, out = [f[0] for f in found], set(), []
    present = set(keys)
    for licence, kind, rule in rules():
        if present.issuperset(rule):
            out += [(licence, kind, found[c[0]][1], found[c[-1]][2]) for c in take_rule(keys, used, rule)]
    return sorted(out, key=lambda x: (x[2], x[3], x[0]))


MATCH = T.StructType([T.StructField("license", T.StringType()), T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType())])


def scan(df: DataFrame, text: str = "text") -> DataFrame:
    """Add sentence_ids (recognised sentences in order) and matches (license, kind, start, end)."""
    base = df.select([c for c in df.columns if c not in ("sentence_ids", "matches")])
    schema = T.StructType([*base.schema.fields, T.StructField("sentence_ids", T.ArrayType(T.StringType())), T.StructField("matches", T.ArrayType(MATCH))])
    kind = pa.list_(pa.struct([("license", pa.string()), ("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(batches):
        for batch in batches:
            ids, matches = [], []
            for value in batch.column(batch.schema.get_field_index(text)):
                found = recognise(value.as_py())
                ids.append([f[0] for f in found])
                matches.append([dict(zip(MATCH.names, m)) for m in match_rules(found)])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(ids, pa.list_(pa.string())), pa.array(matches, kind)], names=schema.names)

    return base.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")
    return found.select("doc_id", F.array_sort(F.array_distinct(F.col("matches.license"))).alias("licenses"), F.size("matches").cast("long").alias("n_matches"), "sentence_ids", "matches")
