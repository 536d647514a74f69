"""License scan with a positional rare-token index, natively.

Templates are word sequences with mandatory key phrases. One aggregation counts, for every template word, the
documents that hold it; the words of highest inverse document frequency become each template's posting list of
(word, relative position, weight). A file is looked up by those words only: each hit proposes the place where the
template would begin, the other postings are read at their relative positions from there, and the weights found at
one place are summed. A place counts when its share of the weights is high enough and every key phrase stands
where the template has it. Short phrases are templates of their own whose key phrase is the phrase, so that their
places are exact.

The index is bounded by the templates, which are a parameter; it travels as literals inside the plan.

Defined results: null or empty text has no words, no places, labels ``""`` and score 0; repeated rows are scanned
alike; ties between words of equal frequency are decided by the word; an empty table gives an empty result; other
columns of the input are kept unless an output has their name.
"""

from __future__ import annotations

import json
import math
import re
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from simreuse.llm.text import ascii_lower, whole

WORD = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


@dataclass(frozen=True)
class Template:
    label: str
    text: str
    keys: tuple[str, ...] = ()
    base: bool = False
    words: tuple[str, ...] = field(init=False, default=())

    def __post_init__(self):
        object.__setattr__(self, "words", tuple(WORD.findall(self.text.lower())))

    def places_of_keys(self) -> list[tuple[int, tuple[str, ...]]]:
        out = []
        for key in self.keys or (self.text,):
            k = tuple(WORD.findall(key.lower()))
            at = next((i for i in range(len(self.words)) if self.words[i : i + len(k)] == k), None)
            if at is None:
                raise ValueError(f"key phrase {key!r} is not in the template {self.label}")
            out.append((at, k))
        return out


#: The phrases of the base rule and their labels.
BASE = (
    Template("mit", "under the mit license", base=True),
    Template("apache-2", "apache license version 2", base=True),
    Template("cc-by-nc", "cc by nc", base=True),
)

#: Wordings of common public licences and notices.
KNOWN = (
    Template("gpl-3", "licensed under the gnu general public license version 3", ("gnu general public license version 3",)),
    Template("gpl-2", "licensed under the gnu general public license version 2", ("gnu general public license version 2",)),
    Template("lgpl", "gnu lesser general public license", ("lesser general public license",)),
    Template("agpl-3", "gnu affero general public license version 3", ("affero general public license",)),
    Template("mpl-2", "subject to the terms of the mozilla public license v 2 0", ("mozilla public license",)),
    Template("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", ("permission is hereby granted free of charge",)),
    Template("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", ("redistribution and use in source and binary forms",)),
    Template("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", ("with or without fee is hereby granted",)),
    Template("apache-2", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis", ("distributed on an as is basis",)),
    Template("cc-by", "licensed under cc by 4 0", ("cc by 4",)),
    Template("cc-by-sa", "licensed under cc by sa 4 0", ("cc by sa",)),
    Template("cc-by-nc", "creative commons attribution noncommercial", ("attribution noncommercial",)),
    Template("cc-by-sa", "creative commons attribution sharealike", ("attribution sharealike",)),
    Template("cc0", "cc0 1 0 universal public domain dedication", ("cc0 1 0 universal",)),
    Template("unlicense", "this is free and unencumbered software released into the public domain", ("free and unencumbered software",)),
    Template("all-rights-reserved", "all rights reserved", ("all rights reserved",)),
    Template(
        "mit",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. The Software is provided as is, without warranty of any kind, express or implied, including but not limited to the warranties of merchantability, fitness for a particular purpose and noninfringement.",
        ("to deal in the software without restriction",),
    ),
    Template(
        "isc",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. The software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness. In no event shall the author be liable for any special, direct, indirect, or consequential damages",
        ("the author disclaims all warranties with regard to this software",),
    ),
    Template(
        "bsd",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
        ("redistributions of source code must retain the above copyright notice",),
    ),
    Template(
        "apache-2",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
        ("you may not use this file except in compliance with the license",),
    ),
    Template(
        "gpl-3",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.",
        ("either version 3 of the license",),
    ),
    Template(
        "gpl-2",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.",
        ("either version 2 of the license",),
    ),
    Template(
        "mpl-2",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
        ("if a copy of the mpl was not distributed with this file",),
    ),
    Template(
        "unlicense",
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
        ("anyone is free to copy modify publish use compile sell or distribute this software",),
    ),
    Template(
        "zlib",
        "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions",
        ("alter it and redistribute it freely",),
    ),
    Template(
        "bsl-1",
        "Boost Software License - Version 1.0. Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license",
        ("boost software license version 1 0",),
    ),
)


def license_words(text: Column) -> Column:
    r"""Words ``[^\x00-\x2F\x3A-\x60\x7B-\x7F]+`` after lower-casing A-Z."""
    low = F.regexp_replace(ascii_lower(whole(text)), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", " ")
    bare = F.btrim(low)
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, " "))


def document_frequencies(docs: DataFrame, vocabulary: set[str]) -> tuple[dict[str, int], int]:
    """Documents that hold each word of a bounded vocabulary, and all documents."""
    known = F.array_intersect(license_words(F.col("text")), F.lit(sorted(vocabulary)))
    rows = docs.select(F.explode(F.concat(known, F.array(F.lit(" ")))).alias("w")).groupBy("w").count().collect()  # vocabulary + 1 rows
    found = {r["w"]: r["count"] for r in rows}
    return found, found.pop(" ", 0)


def postings(t: Template, df: dict[str, int], n_docs: int, rare: int) -> list[tuple[str, int, float]]:
    """(word, position, weight) of the template's ``rare`` words of highest inverse document frequency."""
    idf = lambda w: math.log((n_docs + 1) / (df.get(w, 0) + 1)) + 1
    best = sorted(set(t.words), key=lambda w: (-idf(w), w))[:rare]
    return [(w, i, idf(w)) for i, w in enumerate(t.words) if w in best]


#: Kinds of the two constants: where a looked-up word stands, and what each template holds.
_LOOKUP = "map<string,array<struct<t:int,p:int>>>"
_INDEX = "array<struct<label:string,posts:array<struct<w:string,p:int,x:double>>,keys:array<struct<p:int,ws:array<string>>>>>"


def index_of(templates: Sequence[Template], lists: list[list[tuple[str, int, float]]]) -> tuple[dict, list]:
    """The two constants. Every template is looked up by its rarest word; since others than base ones may lack it, also by the next two."""
    lookup: dict[str, list] = {}
    index = []
    for k, (t, posts) in enumerate(zip(templates, lists)):
        total = sum(x for _, _, x in posts)
        tops = list(dict.fromkeys(w for w, _, _ in sorted(posts, key=lambda x: (-x[2], x[0]))))[: 1 if t.base else 3]
        for w, p, _ in posts:
            if w in tops:
                lookup.setdefault(w, []).append({"t": k, "p": p})
        keys = [{"p": p, "ws": list(ws)} for p, ws in t.places_of_keys()]
        index.append({"label": t.label, "posts": [{"w": w, "p": p, "x": x / total} for w, p, x in posts], "keys": keys})
    return lookup, index


def scan(docs: DataFrame, known: tuple[Template, ...] = KNOWN, base: tuple[Template, ...] = BASE, rare: int = 8, share: float = 0.7) -> DataFrame:
    """All columns of ``docs`` and n_words, n_base, first_word, last_word, base_labels, labels, score.

    ``score`` is the greatest share of a template's weights that stand at one place, 0 without a verified template.
    """
    templates = (*base, *known)
    df, n_docs = document_frequencies(docs, {w for t in templates for w in t.words})
    lookup, index = index_of(templates, [postings(t, df, n_docs, rare) for t in templates])
    looked, n = sorted(lookup), len(base)
    places = F.from_json(F.lit(json.dumps(lookup)), _LOOKUP)
    held = F.from_json(F.lit(json.dumps(index)), _INDEX)

    w = F.col("_words")
    # Positions of looked-up words: the only words of a file that are touched more than once.
    hits = F.filter(F.transform(w, lambda x, i: F.when(x.isin(looked), i)), lambda i: i.isNotNull())
    starts = F.array_distinct(F.flatten(F.transform(hits, lambda i: F.transform(F.element_at(places, F.get(w, i)), lambda p: F.struct(p["t"].alias("t"), (i - p["p"]).alias("at"))))))

    def stands(c: Column) -> Column:
        ahead = lambda k: c["at"] + k["p"]
        return F.forall(F.get(held, c["t"])["keys"], lambda k: F.when((ahead(k) >= 0) & (ahead(k) < F.size(w)), F.slice(w, F.greatest(ahead(k) + 1, F.lit(1)), F.size(k["ws"])) == k["ws"]).otherwise(F.lit(False)))

    def weight(c: Column) -> Column:
        found = F.aggregate(F.get(held, c["t"])["posts"], F.lit(0.0), lambda a, p: a + F.when(F.get(w, c["at"] + p["p"]) == p["w"], p["x"]).otherwise(F.lit(0.0)))
        return F.least(found, F.lit(1.0))

    # A base phrase holds its key phrase whole, so its weight is always 1.
    scored = F.transform(F.filter(starts, stands), lambda c: F.struct(c["t"].alias("t"), c["at"].alias("at"), F.when(c["t"] < n, F.lit(1.0)).otherwise(weight(c)).alias("weight")))
    none = F.array().cast("array<struct<t:int,at:int,weight:double>>")
    found = docs.withColumn("_words", license_words(F.col("text"))).withColumn("_found", F.when(F.exists(w, lambda x: x.isin(looked)), F.filter(scored, lambda x: x["weight"] >= share)).otherwise(none))
    of_base = F.transform(F.filter("_found", lambda x: x["t"] < n), lambda x: x["at"])

    def joined(upto: int) -> Column:
        names = F.transform(F.filter("_found", lambda x: x["t"] < upto), lambda x: F.get(held, x["t"])["label"])
        return F.array_join(F.array_sort(F.array_distinct(names)), ",")

    return found.withColumns(
        {
            "n_words": F.size(w).cast("long"),
            "n_base": F.size(of_base).cast("long"),
            "first_word": F.array_min(of_base).cast("long"),
            "last_word": F.array_max(of_base).cast("long"),
            "base_labels": joined(n),
            "labels": joined(len(templates)),
            "score": F.coalesce(F.array_max(F.transform("_found", lambda x: x["weight"])), F.lit(0.0)),
        }
    ).drop("_words", "_found")
