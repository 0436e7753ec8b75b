"""Licence scan by a positional index of rare words, in column expressions only.

Every template has key phrases. The corpus tells how rare each of their words is, and the rarest few words of each template
are its entries in the index: word -> (template, position). A template is looked at only in files that hold all its entries.
There, a hit at position p says where the template would start, and the starts on which all entries of a template agree, the
intersection of its postings by relative position, are its placements. All its words are then compared at their relative
positions, and a placement counts if every word of the key phrases stands in its place. A key phrase can't stand anywhere
without the template's entries, so no placement is missed.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tessera.llm.native import let, lower_ascii

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]"


@dataclass(frozen=True)
class Template:
    label: str
    text: str
    keys: tuple[str, ...]
    base: bool = False

    @property
    def words(self) -> list[str]:
        return self.text.split()

    @property
    def required(self) -> list[int]:
        """Positions of the words of the key phrases."""
        w, found = self.words, set()
        for key in self.keys:
            k = key.split()
            found |= {p for i in range(len(w) - len(k) + 1) if w[i : i + len(k)] == k for p in range(i, i + len(k))}
        return sorted(found)


# Words of whole licence texts and notices.
MIT = """permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the
software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute
sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following
conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software
the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of
merchantability fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any
claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software
or the use or other dealings in the software"""
ISC = """permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the
above copyright notice and this permission notice appear in all copies the software is provided as is and the author disclaims all
warranties with regard to this software including all implied warranties of merchantability and fitness in no event shall the author be
liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits
whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this
software"""
BSD = """redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions
are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer
redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the
documentation and or other materials provided with the distribution"""
APACHE = """licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may
obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing
software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or
implied see the license for the specific language governing permissions and limitations under the license"""
GPL = """this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published
by the free software foundation either version {} of the license or at your option any later version this program is distributed in the
hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular
purpose see the gnu general public license for more details"""

# The base phrases, then the method's own templates with their key phrases.
TEMPLATES = (
    Template("cc-by", "cc by", ("cc by",), True),
    Template("gpl", "general public license", ("general public license",), True),
    Template("reserved", "all rights reserved", ("all rights reserved",), True),
    Template("apache-2.0", "licensed under the apache license version 2 0", ("apache license version 2",)),
    Template("apache-2.0", APACHE, ("you may not use this file except in compliance with the license", "apache license version 2 0")),
    Template("mit", "released under the mit license", ("mit license",)),
    Template("mit", MIT, ("permission is hereby granted free of charge",)),
    Template("isc", ISC, ("permission to use copy modify and or distribute this software for any purpose",)),
    Template("cc-by-nc", "licensed under cc by nc 4 0", ("cc by nc",)),
    Template("cc-by-sa", "licensed under cc by sa 4 0", ("cc by sa",)),
    Template("gpl-3.0", "this work is licensed under the gnu general public license version 3", ("gnu general public license version 3",)),
    Template("gpl-2.0", "this work is licensed under the gnu general public license version 2", ("gnu general public license version 2",)),
    Template("gpl-3.0", GPL.format(3), ("free software foundation either version 3 of the license",)),
    Template("gpl-2.0", GPL.format(2), ("free software foundation either version 2 of the license",)),
    Template("lgpl", "this work is licensed under the gnu lesser general public license", ("gnu lesser general public license",)),
    Template("agpl", "this work is licensed under the gnu affero general public license", ("gnu affero general public license",)),
    Template("bsd", BSD, ("redistribution and use in source and binary forms",)),
    Template("mpl-2.0", "subject to the terms of the mozilla public license version 2 0", ("mozilla public license",)),
)
#: Entries of a template in the index, or as many as its key phrases have words.
ENTRIES = 3
#: Score of a file that only a base phrase was found in.
BASE_SCORE = 0.5


def file_words(text: Column) -> Column:
    """The words of a text, by what lies between them, which is many times faster than to match them."""
    return F.array_remove(F.split(lower_ascii(F.coalesce(text, F.lit(""))), f"{BETWEEN}+", -1), "")


def document_frequencies(docs: DataFrame, templates: tuple[Template, ...] = TEMPLATES) -> dict[str, int]:
    """In how many rows each word of the key phrases occurs; the result has one row for each of these words at most."""
    words = sorted({t.words[p] for t in templates for p in t.required})
    # The outer form, for the optimizer would else find the words anew for a filter on their number.
    held = docs.select(F.explode_outer(F.array_intersect(file_words(F.col("text")), F.array(*map(F.lit, words)))).alias("word"))
    return {r.word: r["count"] for r in held.groupBy("word").count().collect() if r.word is not None}


def index_of(frequencies: dict[str, int], n_docs: int, templates: tuple[Template, ...] = TEMPLATES) -> list[list[tuple[str, int]]]:
    """For each template the (word, position) of highest inverse document frequency in its key phrases."""
    idf = lambda w: math.log((n_docs + 1) / (frequencies.get(w, 0) + 1))
    return [sorted(sorted(((t.words[p], p) for p in t.required), key=lambda e: (-idf(e[0]), e))[:ENTRIES], key=lambda e: e[1]) for t in templates]


def scan_licenses(docs: DataFrame, templates: tuple[Template, ...] = TEMPLATES) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, and ``places``: (template, start, share).

    ``share`` is the share of a template's words that stand in their places; the score is the largest of a verified own
    template, BASE_SCORE with base phrases alone, else 0. A null text is an empty one; repeated rows stay; other columns
    aren't read.
    """
    postings = index_of(document_frequencies(docs, templates), docs.count(), templates)
    listed = [{"t": i, "label": t.label, "base": t.base, "words": t.words, "required": t.required, "entries": [{"w": w, "t": i, "p": p} for w, p in e]} for i, (t, e) in enumerate(zip(templates, postings, strict=True))]
    known = F.from_json(F.lit(json.dumps(listed)), "array<struct<t:int,label:string,base:boolean,words:array<string>,required:array<int>,entries:array<struct<w:string,t:int,p:int>>>>")
    entries = F.array(*map(F.lit, sorted({w for e in postings for w, _ in e})))
    words = F.col("words")
    held = F.array_intersect(words, entries)
    alive = F.filter("known", lambda t: F.forall(t["entries"], lambda e: F.array_contains(F.col("held"), e["w"])))
    looked_up = F.flatten(F.transform(F.col("alive"), lambda t: t["entries"]))
    wanted = F.array_distinct(F.transform(F.col("postings"), lambda e: e["w"]))
    hits = F.filter(F.transform(words, lambda w, i: F.struct(w.alias("w"), i.alias("i"))), lambda h: F.array_contains(F.col("wanted"), h["w"]))
    starts = F.flatten(F.transform(hits, lambda h: F.transform(F.filter(F.col("postings"), lambda e: e["w"] == h["w"]), lambda e: F.struct(e["t"].alias("t"), (h["i"] - e["p"]).alias("at")))))

    def agreed(sorted_: Column) -> Column:
        """Starts that as many hits name as their template has entries; each entry names a start once at most."""
        return F.filter(sorted_, lambda s, i: F.get(sorted_, i + F.size(F.get(F.col("known"), s["t"])["entries"]) - 1).eqNullSafe(s))

    def fits(place: Column, template: Column) -> Column:
        same = lambda k: (place["at"] + k >= 0) & F.get(words, F.greatest(place["at"] + k, F.lit(0))).eqNullSafe(F.get(template["words"], k))
        matched = F.aggregate(F.sequence(F.lit(0), F.size(template["words"]) - 1), F.lit(0), lambda a, k: a + F.when(same(k), 1).otherwise(0))
        # Words that every file lacks before its start or after its end can't match, but the placement itself may still hold.
        return F.struct(F.forall(template["required"], same).alias("holds"), template["label"].alias("label"), template["base"].alias("base"), place["at"].alias("start"), (matched / F.size(template["words"])).alias("share"))

    found = F.filter(F.transform(F.col("starts"), lambda s: let(F.get(F.col("known"), s["t"]), lambda t: fits(s, t))), lambda x: x["holds"])
    place, start = "array<struct<holds:boolean,label:string,base:boolean,start:int,share:double>>", "array<struct<t:int,at:int>>"
    rows = docs.select("doc_id", file_words(F.col("text")).alias("words"), known.alias("known"))
    rows = rows.select("*", held.alias("held"))
    rows = rows.select("doc_id", "words", "known", F.when(F.size("held") > 0, alive).otherwise(F.filter("known", lambda _: F.lit(False))).alias("alive"))
    rows = rows.select("doc_id", "words", "known", looked_up.alias("postings"))
    rows = rows.select("*", wanted.alias("wanted"))
    rows = rows.select("doc_id", "words", "known", F.when(F.size("wanted") > 0, let(F.sort_array(starts), agreed)).otherwise(F.array()).cast(start).alias("starts"))
    rows = rows.select("doc_id", F.size(words).cast("long").alias("n_words"), F.when(F.size("starts") > 0, found).otherwise(F.array()).cast(place).alias("places"))
    base = F.filter("places", lambda x: x["base"])
    own = F.filter("places", lambda x: ~x["base"])
    names = lambda a: F.array_join(F.array_sort(F.array_distinct(F.transform(a, lambda x: x["label"]))), ",")
    return rows.select(
        "doc_id",
        "n_words",
        F.size(base).cast("long").alias("n_base"),
        F.array_min(F.transform(base, lambda x: x["start"])).cast("long").alias("first_word"),
        F.array_max(F.transform(base, lambda x: x["start"])).cast("long").alias("last_word"),
        names(base).alias("base_labels"),
        names(F.col("places")).alias("labels"),
        F.coalesce(F.array_max(F.transform(own, lambda x: x["share"])), F.when(F.size(base) > 0, BASE_SCORE).otherwise(0.0)).alias("score"),
        "places",
    )


def license_oracle(templates: tuple[Template, ...] = TEMPLATES) -> str:
    """The digest as SQL: every template is tried at every position."""
    quote = lambda ws: "[" + ", ".join(f"'{w}'" for w in ws) + "]"
    values = ", ".join(f"({i}, '{t.label}', {str(t.base).lower()}, {quote(t.words)}, {t.required})" for i, t in enumerate(templates))
    return f"""
WITH t(id, label, base, tw, req) AS (VALUES {values}),
d AS (SELECT doc_id, row_number() OVER () AS r, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}') AS w FROM documents),
s AS (SELECT r, label, base, CAST(p AS BIGINT) AS start, CAST(len(list_filter(range(len(tw)), lambda k: p + k >= 0 AND w[p + k + 1] = tw[k + 1])) AS DOUBLE) / len(tw) AS share
  FROM d, t, unnest(range(-len(tw), len(w))) AS u(p)
  WHERE p + req[1] >= 0 AND w[p + req[1] + 1] = tw[req[1] + 1] AND len(list_filter(req, lambda k: p + k < 0 OR w[p + k + 1] IS DISTINCT FROM tw[k + 1])) = 0),
g AS (SELECT r, count(*) FILTER (base) AS n_base, min(start) FILTER (base) AS first_word, max(start) FILTER (base) AS last_word,
  string_agg(DISTINCT label, ',' ORDER BY label) FILTER (base) AS base_labels, string_agg(DISTINCT label, ',' ORDER BY label) AS labels,
  coalesce(max(share) FILTER (NOT base), {BASE_SCORE}) AS score FROM s GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word, coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(CAST(score AS DOUBLE), 0.0) AS score
FROM d LEFT JOIN g USING (r)"""
