"""License scan by template markup compiled to token automata.

A template is licence wording with markup: ``[[ ... ]]`` encloses an optional region and ``<<name:least..most>>`` a
replaceable one of so many words. It is compiled to an automaton whose arcs are words or, in replaceable regions,
any word; optional regions are skipped by empty moves, which are closed over when compiling. A text carries the
template's licence when some run of its words takes the automaton from start to end, so the mandatory wording must match
exactly and all of it. Beside the templates there is a base list of plain phrases.

Words are runs of ASCII letters and digits and of all other non-ASCII characters, lower-cased for A-Z; in UTF-8 that is
a property of single bytes, so texts are handled as bytes.

Defined results. Null and empty texts: no words, no labels, score 0. Very long texts: scanned whole. Null or repeated ids
and repeated rows: scanned like any others. Overlapping matches all count as places. Other columns: not read by the query.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StringType, StructField, StructType

from .common import table

#: The base phrases and their labels.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Label and wording of the templates, as the licences' own texts and customary notices have them.
TEMPLATES = (
    ("mit", "[[released|licensed|distributed]] under [[the terms of]] the mit [[x11]] license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice [[including the next paragraph]] shall be included in all copies or substantial portions of the software [[the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement]]"),
    ("mit-0", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so the software is provided as is"),
    ("apache-2", "[[released|licensed|distributed]] under [[the terms of]] the apache license version 2 [[0]]"),
    ("apache-2", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at [[http|https]] [[www]] apache org licenses license 2 0 [[unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied]]"),
    ("gpl-3", "[[this work|this program|this file|this software]] [[is]] licensed under the gnu general public license [[as published by the free software foundation]] [[either]] version 3 [[or later|or any later version]]"),
    ("gpl-3", "<<program:0..6>> is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or [[at your option]] any later version"),
    ("gpl-2", "licensed under the gnu general public license [[as published by the free software foundation]] [[either]] version 2"),
    ("gpl-2", "<<program:0..6>> is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or [[at your option]] any later version"),
    ("lgpl", "[[released|licensed|distributed]] under [[the terms of]] the gnu lesser general public license [[as published by the free software foundation]] [[either]] [[version]] <<version:0..2>>"),
    ("lgpl", "you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version <<version:1..2>> of the license or [[at your option]] any later version"),
    ("agpl-3", "under the terms of the gnu affero general public license as published by the free software foundation [[either]] version 3"),
    ("bsd-2", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met [[1]] redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer [[2]] redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution"),
    ("bsd-3", "[[3]] neither the name of <<holder:1..12>> nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("isc", "permission to use copy modify and [[or]] distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies [[the software is provided as is and <<author:1..6>> disclaims all warranties with regard to this software]]"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the <<who:1..4>> be held liable for any damages arising from the use of this software permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely"),
    ("boost", "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license"),
    ("boost", "distributed under the boost software license version 1 0"),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0 [[if a copy of the mpl was not distributed with this file you can obtain one at]] [[http|https]] [[mozilla org mpl 2 0]]"),
    ("epl-2", "this program and the accompanying materials are made available under the terms of the eclipse public license [[v]] 2 0 which [[accompanies this distribution and]] is available at"),
    ("unlicense", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software"),
    ("wtfpl", "everyone is permitted to copy and distribute verbatim or modified copies of this license document and changing it is allowed as long as the name is changed"),
    ("cc-by-nc", "licensed under [[a]] [[creative commons]] cc by nc <<version:0..2>>"),
    ("cc-by-nc", "licensed under [[a|the]] creative commons attribution non commercial <<version:0..2>> [[international|unported]] license"),
    ("cc-by", "licensed under [[a|the]] creative commons attribution <<version:0..2>> [[international|unported]] license"),
    ("cc-by-sa", "licensed under [[a|the]] creative commons attribution share alike <<version:0..2>> [[international|unported]] license"),
    ("cc0", "[[dedicated to the public domain under]] [[creative commons]] cc0 <<version:0..2>> universal [[public domain dedication]]"),
    ("all-rights-reserved", "copyright [[c]] <<year:0..3>> <<holder:0..8>> all rights reserved"),
)

_TO_SPACE = bytes(c if c >= 0x80 or chr(c).isalnum() else 0x20 for c in range(256))


def words_of(text: bytes) -> list[bytes]:
    return text.lower().translate(_TO_SPACE).split()


class Template:
    """The automaton of one template: for each state the words, or any word, that lead on."""

    def __init__(self, label: str, markup: str):
        self.label = label
        nodes: list[tuple[str, object]] = []
        for opt, var, word in re.findall(r"\[\[(.*?)\]\]|<<\w+:(\d+\.\.\d+)>>|(\S+)", markup):
            if opt:
                nodes.append(("opt", [tuple(x.split()) for x in opt.split("|")]))
            elif var:
                least, most = map(int, var.split(".."))
                nodes += [("any", True)] * least + [("any", False)] * (most - least)
            else:
                nodes.append(("word", word.encode()))
        self.anchor = self._anchor(nodes)
        self.arcs: list[dict[bytes, set[int]]] = [{}]
        self.wild: list[set[int]] = [set()]
        empty: list[set[int]] = [set()]

        def new() -> int:
            self.arcs.append({})
            self.wild.append(set())
            empty.append(set())
            return len(self.arcs) - 1

        at = 0
        for kind, x in nodes:
            end = new()
            if kind == "word":
                self.arcs[at].setdefault(x, set()).add(end)
            elif kind == "any":
                self.wild[at].add(end)
                if not x:
                    empty[at].add(end)
            else:
                empty[at].add(end)
                for alt in x:
                    s = at
                    for i, w in enumerate(alt):
                        t = end if i == len(alt) - 1 else new()
                        if region := re.fullmatch(r"<<\w+:(\d+)\.\.(\d+)>>", w):  # a replaceable region within an optional one
                            least, most = map(int, region.groups())
                            for j in range(most):
                                u = t if j == most - 1 else new()
                                self.wild[s].add(u)
                                if j >= least:
                                    empty[s].add(t)
                                s = u
                        else:
                            self.arcs[s].setdefault(w.encode(), set()).add(t)
                            s = t
            at = end
        self.end = at
        self.close: list[frozenset[int]] = []
        for s in range(len(self.arcs)):
            seen, todo = {s}, [s]
            while todo:
                for t in empty[todo.pop()] - seen:
                    seen.add(t)
                    todo.append(t)
            self.close.append(frozenset(seen))
        self.firsts = {w for s in self.close[0] for w in self.arcs[s]}
        self.any_first = any(self.wild[s] for s in self.close[0])  # begins with a replaceable region

    @staticmethod
    def _anchor(nodes: list[tuple[str, object]]) -> bytes:
        """The longest run of mandatory words; a text without it needs no run of the automaton."""
        runs, run = [], []
        for kind, x in [*nodes, ("stop", None)]:
            if kind == "word":
                run.append(x)
            else:
                runs.append(run)
                run = []
        return b" " + b" ".join(max(runs, key=lambda r: (sum(map(len, r)), len(r)))) + b" "

    def ends(self, words: list[bytes], start: int) -> int:
        """Where the longest match that begins at ``start`` ends; -1 if there is none."""
        now, best = set(self.close[0]), -1
        for i in range(start, len(words)):
            go = {t for s in now for t in self.arcs[s].get(words[i], ())}
            go.update(*(self.wild[s] for s in now))
            if not go:
                break
            now = set().union(*(self.close[t] for t in go))
            if self.end in now:
                best = i + 1
        return best

    def find(self, words: list[bytes], joined: bytes) -> list[tuple[int, int]]:
        if self.anchor not in joined:
            return []
        out, least = [], 0
        for i, w in enumerate(words):
            if i >= least and (self.any_first or w in self.firsts) and (e := self.ends(words, i)) > 0:
                out.append((i, e))
                least = e
        return out


def scan(text: bytes, templates: list[Template], phrases: dict[bytes, str]) -> tuple[int, list[tuple[int, str, int]], list[tuple[int, int, str]]]:
    """Number of words, places of base phrases (start, label, words) and template matches (start, end, label)."""
    words = words_of(text)
    joined = b" " + b" ".join(words) + b" "
    base, found = [], []
    for p, label in phrases.items():
        at, word, counted = joined.find(b" " + p + b" "), 0, 0
        while at >= 0:
            word, counted = word + joined.count(b" ", counted, at), at
            base.append((word, label, p.count(b" ") + 1))
            at = joined.find(b" " + p + b" ", at + 1)
    for t in templates:
        found += [(i, e, t.label) for i, e in t.find(words, joined)]
    return len(words), base, found


_SPANS = "array<struct<start:bigint,end:bigint,label:string>>"


def license_scan(df: DataFrame, templates=TEMPLATES, phrases: dict[str, str] | None = None, text_col: str = "text") -> DataFrame:
    """``df`` without the text, with counts, places, labels, score and ``spans`` (word offsets of every match)."""
    plain = {k.encode(): v for k, v in (PHRASES if phrases is None else phrases).items()}
    added = ["n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans"]
    kept = [c for c in df.columns if c not in {text_col, *added}]
    kinds = [LongType()] * 4 + [StringType()] * 2 + [DoubleType()]
    spans = df.sparkSession.createDataFrame([], f"spans {_SPANS}").schema.fields
    schema = StructType([*df.select(*kept).schema.fields, *(StructField(n, k) for n, k in zip(added, kinds)), *spans])
    span_type = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("label", pa.string())]))
    types = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), span_type]

    def one(text: bytes, automata: list[Template]) -> tuple:
        n, base, found = scan(text, automata, plain)
        starts = [b[0] for b in base]
        all_spans = sorted({(s, s + k, label) for s, label, k in base} | set(found))
        covered, upto = 0, 0
        for s, e, _ in all_spans:
            covered += max(0, e - max(s, upto))
            upto = max(upto, e)
        labels = {b[1] for b in base}
        score = min(1.0, covered / n) if n else 0.0
        return (n, len(base), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels)), ",".join(sorted(labels | {f[2] for f in found})), score, [{"start": s, "end": e, "label": x} for s, e, x in all_spans])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automata = [Template(label, markup) for label, markup in templates]
        for b in batches:
            rows = [one(t or b"", automata) for t in b.column(len(kept)).to_pylist()]
            cols = list(zip(*rows)) or [[]] * len(added)
            yield pa.RecordBatch.from_arrays([*b.columns[: len(kept)], *(pa.array(c, t) for c, t in zip(cols, types))], [*kept, *added])

    return df.select(*kept, F.col(text_col).cast("binary").alias("__text")).mapInArrow(run, schema)


def op7_license(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = license_scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")


QUERIES = {"op7_license": op7_license}
#: The base part in SQL; the template part is tested against a brute-force version.
ORACLES: dict[str, str] = {}
