"""License scans by sentence rules [native].

Texts are cut into sentences: a sentence ends behind . ! ? : ; with white space after
it, or at a blank line (a line of comment signs alone counts as blank). Lines in
between are joined, so wrapped and comment-prefixed licence texts are found; each line
of a sentence of several lines is tried by itself as well, so notices without a full
stop are. Every candidate is normalised (lower case, only letters and digits, one blank
between words: comment signs go) and looked up among the known licence sentences.

A document's identifiers in order are matched against the rules in their order, most
specific first. A rule's sentences must follow each other with at most ``GAP`` unknown
or foreign sentences between two of them; another first sentence begins anew. A match
takes its sentences: later rules do not see them, so a BSD-3-Clause text is not a
BSD-2-Clause text as well.

The catalogue is a fixed list in this module or a table of the caller's; it is
broadcast only if it has at most ``CATALOGUE_ROWS`` rows, else joined by hash.

Defined results: null or empty texts and texts without a known sentence have an
empty list of identifiers and licences; a licence found several times is listed
once, with the number of its matches; repeated rows come back each (they are told
apart by id and text); rows with a null id come back too; extra columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CATALOGUE_ROWS = 100_000
#: Other sentences allowed between two sentences of a rule.
GAP = 3

_CC = {"by": "Attribution", "by-sa": "Attribution-ShareAlike", "by-nd": "Attribution-NoDerivatives", "by-nc": "Attribution-NonCommercial", "by-nc-sa": "Attribution-NonCommercial-ShareAlike", "by-nc-nd": "Attribution-NonCommercial-NoDerivatives"}
_CC_VERSIONS = {"4.0": "International", "3.0": "Unported"}

# Sentence name, sentence as it stands in public licence texts and notices.
SENTENCES: list[tuple[str, str]] = [
    ("all-rights", "All rights reserved."),
    ("apache2-notice", "Licensed under the Apache License, Version 2.0."),
    ("apache2-notice-long", 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License.'),
    ("apache2-copy", "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"),
    ("apache2-copy-line", "You may obtain a copy of the License at"),
    ("apache2-url", "http://www.apache.org/licenses/LICENSE-2.0"),
    ("apache2-url", "https://www.apache.org/licenses/LICENSE-2.0"),
    ("apache2-as-is", 'Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.'),
    ("apache2-see", "See the License for the specific language governing permissions and limitations under the License."),
    ("mit-released", "Released under the MIT License."),
    ("mit-licensed", "Licensed under the MIT License."),
    ("mit-project", "This project is licensed under the MIT License."),
    ("mit-grant", 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:'),
    ("mit-notice", "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."),
    ("mit-as-is", 'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT.'),
    ("mit-liability", "IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."),
    ("isc-grant", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("isc-grant", "Permission to use, copy, modify, and distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("zero-bsd-grant", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted."),
    ("isc-as-is", 'THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS.'),
    ("zlib-as-is", "This software is provided 'as-is', without any express or implied warranty."),
    ("zlib-liable", "In no event will the authors be held liable for any damages arising from the use of this software."),
    ("zlib-grant", "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:"),
    ("bsl-grant", 'Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:'),
    ("bsl-notice", "Distributed under the Boost Software License, Version 1.0."),
    ("gpl3-notice", "This work is licensed under the GNU General Public License, version 3."),
    ("gpl3-free", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("gpl3-free", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 3 of the License, or (at your option) any later version."),
    ("gpl2-free", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version."),
    ("gpl2-only", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License version 2 as published by the Free Software Foundation."),
    ("gpl-hope", "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE."),
    ("gpl-see", "See the GNU General Public License for more details."),
    ("gpl-received", "You should have received a copy of the GNU General Public License along with this program."),
    ("lgpl21-free", "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version."),
    ("lgpl3-free", "This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("lgpl-hope", "This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE."),
    ("lgpl-see", "See the GNU Lesser General Public License for more details."),
    ("agpl3-free", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("agpl-see", "See the GNU Affero General Public License for more details."),
    ("epl2-notice", "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at"),
    ("epl1-notice", "All rights reserved. This program and the accompanying materials are made available under the terms of the Eclipse Public License v1.0 which accompanies this distribution, and is available at"),
    ("cc0", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."),
    ("bsd-head", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"),
    ("bsd-source", "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer."),
    ("bsd-binary", "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."),
    ("bsd-endorse", "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."),
    ("bsd-disclaimer", 'THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.'),
    ("mpl2-notice", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("mpl2-copy", "If a copy of the MPL was not distributed with this file, You can obtain one at"),
    ("unlicense", "This is free and unencumbered software released into the public domain."),
    ("wtfpl", "This program is free software. It comes without any warranty, to the extent permitted by applicable law."),
]
SENTENCES += [(f"cc-{kind}-{v}", f"Licensed under CC {kind.upper()} {v}.") for kind in _CC for v in _CC_VERSIONS]
SENTENCES += [(f"cc-{kind}-{v}-long", f"This work is licensed under a Creative Commons {name} {v} {where} License.") for kind, name in _CC.items() for v, where in _CC_VERSIONS.items()]

# Licence, the sentences that must follow each other; the most specific rule comes first.
RULES: list[tuple[str, tuple[str, ...]]] = [
    ("Apache-2.0", ("apache2-notice-long", "apache2-copy", "apache2-as-is", "apache2-see")),
    ("Apache-2.0", ("apache2-notice-long", "apache2-copy-line", "apache2-url", "apache2-as-is", "apache2-see")),
    ("Apache-2.0", ("apache2-notice-long",)),
    ("Apache-2.0", ("apache2-notice",)),
    ("MIT", ("mit-grant", "mit-notice", "mit-as-is", "mit-liability")),
    ("MIT", ("mit-grant", "mit-notice", "mit-as-is")),
    ("MIT", ("mit-released",)),
    ("MIT", ("mit-licensed",)),
    ("MIT", ("mit-project",)),
    ("ISC", ("isc-grant", "isc-as-is")),
    ("0BSD", ("zero-bsd-grant", "isc-as-is")),
    ("Zlib", ("zlib-as-is", "zlib-liable", "zlib-grant")),
    ("BSL-1.0", ("bsl-grant",)),
    ("BSL-1.0", ("bsl-notice",)),
    ("AGPL-3.0-or-later", ("agpl3-free", "gpl-hope", "agpl-see")),
    ("LGPL-2.1-or-later", ("lgpl21-free", "lgpl-hope", "lgpl-see")),
    ("LGPL-3.0-or-later", ("lgpl3-free", "lgpl-hope", "lgpl-see")),
    ("GPL-3.0-or-later", ("gpl3-free", "gpl-hope", "gpl-see")),
    ("GPL-2.0-or-later", ("gpl2-free", "gpl-hope", "gpl-see")),
    ("GPL-2.0-only", ("gpl2-only", "gpl-hope", "gpl-see")),
    ("GPL-3.0-only", ("gpl3-notice",)),
    ("EPL-2.0", ("epl2-notice",)),
    ("EPL-1.0", ("epl1-notice",)),
    ("CC0-1.0", ("cc0",)),
    ("BSD-3-Clause", ("all-rights", "bsd-head", "bsd-source", "bsd-binary", "bsd-endorse")),
    ("BSD-3-Clause", ("bsd-head", "bsd-source", "bsd-binary", "bsd-endorse")),
    ("BSD-2-Clause", ("all-rights", "bsd-head", "bsd-source", "bsd-binary")),
    ("BSD-2-Clause", ("bsd-head", "bsd-source", "bsd-binary")),
    ("MPL-2.0", ("mpl2-notice", "mpl2-copy")),
    ("MPL-2.0", ("mpl2-notice",)),
    ("Unlicense", ("unlicense",)),
    ("WTFPL", ("wtfpl",)),
]
RULES += [(f"CC-{kind.upper()}-{v}", (f"cc-{kind}-{v}{form}",)) for kind in _CC for v in _CC_VERSIONS for form in ("", "-long")]
RULES += [("Proprietary", ("all-rights",))]

#: A sentence ends behind . ! ? : ; and white space, or at blank lines; lines of signs alone count as blank.
SENTENCE_END = r"(?<=[.!?:;])[ \t\r\n]+|\n(?:[ \t\r#*;%/!<>|-]*\n)+"


def normalised(sentence: Column) -> Column:
    """Lower case (ASCII), signs other than letters and digits as single blanks, trimmed."""
    low = F.translate(sentence, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.trim(F.regexp_replace(low, r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", " "))


def normal_form(sentence: str) -> str:
    """The same of one sentence on the driver, for the catalogue."""
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in sentence)
    spaced = "".join(c if (c.isascii() and c.isalnum()) or ord(c) > 127 else " " for c in low)
    return " ".join(x for x in spaced.split(" ") if x)


def parts_of(sentence: str) -> list[str]:
    """A catalogue sentence cut where texts are cut, in normal form."""
    return [p for p in map(normal_form, re.split(SENTENCE_END, sentence)) if p]


def catalogue_rows(sentences: list[tuple[str, str]] | None = None) -> list[tuple[str, str]]:
    """(sentence, id) in normal form: the parts of a sentence are numbered; a part that an earlier one has keeps that one's id."""
    rows: dict[str, str] = {}
    used: set[str] = set()
    for name, text in sentences or SENTENCES:
        for k, part in enumerate(parts_of(text)):
            key = name if k == 0 else f"{name}+{k}"
            while part not in rows and key in used:  # another wording under the same name
                key += "'"
            used.add(rows.setdefault(part, key))
    return list(rows.items())


def ordered_rules(sentences: list[tuple[str, str]] | None = None, rules: list[tuple[str, tuple[str, ...]]] | None = None) -> list[tuple[str, tuple[str, ...]]]:
    """(licence, ids in order): the rules by the ids of all parts, with a rule for each wording of a sentence."""
    ids = dict(catalogue_rows(sentences))
    wordings: dict[str, list[tuple[str, ...]]] = {}
    for name, text in sentences or SENTENCES:
        wordings.setdefault(name, []).append(tuple(ids[p] for p in parts_of(text)))
    out: list[tuple[str, tuple[str, ...]]] = []
    for name, steps in rules or RULES:
        chains: list[tuple[str, ...]] = [()]
        for step in steps:
            chains = [c + w for c in chains for w in wordings[step]]
        out += [(name, c) for c in chains]
    return out


def catalogue(spark: SparkSession, sentences: list[tuple[str, str]] | None = None) -> DataFrame:
    """The known sentences as a table."""
    rows = F.array(*[F.struct(F.lit(a).alias("sentence"), F.lit(b).alias("id")) for a, b in catalogue_rows(sentences)])
    return spark.range(1).select(F.inline(rows))


def known_sentences(docs: DataFrame, known: DataFrame) -> DataFrame:
    """(doc_id, tag, pos, line, id) of what the catalogue knows: whole sentences are line 0, their single lines go from 1."""
    lengths = known.select(F.min(F.length("sentence")).alias("low"), F.max(F.length("sentence")).alias("high"), F.count("*").alias("n")).first()
    cut = docs.select("doc_id", F.xxhash64("text").alias("tag"), F.posexplode(F.split("text", SENTENCE_END)).alias("pos", "raw"))
    cut = cut.where(F.length("raw") >= F.lit(lengths["low"]))
    lines = F.when(F.locate("\n", "raw") > 0, F.concat(F.array("raw"), F.split("raw", "\n"))).otherwise(F.array("raw"))
    each = cut.select("doc_id", "tag", "pos", F.posexplode(lines).alias("line", "raw")).where(F.length("raw") >= F.lit(lengths["low"]))
    found = each.select("doc_id", "tag", "pos", "line", normalised(F.col("raw")).alias("sentence")).where(F.length("sentence") <= F.lit(lengths["high"]))
    listed = F.broadcast(known) if lengths["n"] <= CATALOGUE_ROWS else known
    return found.join(listed, "sentence").select("doc_id", "tag", "pos", "line", "id")


def matched(found: Column, rules: list[tuple[str, tuple[str, ...]]], gap: int) -> Column:
    """The licences of one document's sentences (pos, line, id), with repeats: the rules in turn, each on what the earlier ones left."""
    item = "array<struct<pos:int,line:int,id:string>>"
    none = F.array().cast(item)

    def scan_rule(left: Column, steps: Column) -> Column:
        def step(state: Column, x: Column) -> Column:
            chain = state["chain"]
            near = (F.size(chain) > 0) & (x["pos"] <= F.element_at(chain, -1)["pos"] + 1 + gap)
            goes_on = near & (x["id"] == F.get(steps, F.size(chain)))
            longer = F.when(goes_on, F.concat(chain, F.array(x))).when(x["id"] == F.get(steps, F.lit(0)), F.array(x)).when(near, chain).otherwise(none)
            whole = F.size(longer) == F.size(steps)
            return F.struct(F.when(whole, none).otherwise(longer).alias("chain"), F.when(whole, F.concat(state["taken"], longer)).otherwise(state["taken"]).alias("taken"), (state["n"] + F.when(whole, 1).otherwise(0)).alias("n"))

        return F.aggregate(left, F.struct(none.alias("chain"), none.alias("taken"), F.lit(0).alias("n")), step)

    def apply(state: Column, rule: Column) -> Column:
        done = scan_rule(state["left"], rule["steps"])
        then = lambda d: F.struct(F.array_except(state["left"], d["taken"]).alias("left"), F.concat(state["hits"], F.array_repeat(rule["license"], d["n"])).alias("hits"))
        tried = F.element_at(F.transform(F.array(done), then), 1)  # the scan's result is used twice but made once
        return F.when(F.exists(state["left"], lambda x: x["id"] == F.get(rule["steps"], F.lit(0))), tried).otherwise(state)

    listed = F.array(*[F.struct(F.lit(name).alias("license"), F.array(*map(F.lit, steps)).alias("steps")) for name, steps in rules])
    return F.aggregate(listed, F.struct(found.cast(item).alias("left"), F.array().cast("array<string>").alias("hits")), apply, lambda s: s["hits"])


def scan(docs: DataFrame, sentences: list[tuple[str, str]] | None = None, rules: list[tuple[str, tuple[str, ...]]] | None = None, gap: int = GAP) -> DataFrame:
    """(doc_id, n_known, ids, licenses, n_matches): known sentences in order of the text, licences in alphabetical order."""
    known = catalogue(docs.sparkSession, sentences)
    found = known_sentences(docs, known).groupBy("doc_id", "tag").agg(F.sort_array(F.collect_set(F.struct("pos", "line", "id"))).alias("found"))
    hit = found.select(F.col("doc_id").alias("doc_of"), F.col("tag").alias("tag_of"), "found", matched(F.col("found"), ordered_rules(sentences, rules), gap).alias("hits"))
    keys = docs.select("doc_id", F.xxhash64("text").alias("tag"))
    out = keys.join(hit.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("doc_of")) & (F.col("tag") == F.col("tag_of")), "left")
    none = F.array().cast("array<string>")
    return out.select(
        "doc_id",
        F.coalesce(F.size("found"), F.lit(0)).cast("long").alias("n_known"),
        F.coalesce(F.transform("found", lambda x: x["id"]), none).alias("ids"),
        F.coalesce(F.array_sort(F.array_distinct("hits")), none).alias("licenses"),
        F.coalesce(F.size("hits"), F.lit(0)).cast("long").alias("n_matches"),
    )
