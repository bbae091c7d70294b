"""License scans with a trained paragraph classifier, in DataFrame expressions only.

A paragraph is what lines make together: a line that does not end a sentence (``.``, ``!``, ``?``, ``:``) is wrapped and
goes on in the next one, a blank line ends it.  Sparse logistic regression over word 1- to 3-grams (softmax, L1
penalty), trained on the driver from the notices below, gives each license family and an unknown class a score.  The
unknown class learns from licenses of no listed family and from sentences that use the same words.  Probabilities are
calibrated by a temperature, fitted on notices left out of training; a family is predicted only at ``accept`` or more,
a probability fitted on whole families of strangers left out of training.  Weights are whole millionths, so sums are
exact in any order.

A prediction is confirmed by comparing the paragraph with the notices of its family: the share of a notice's word
pairs that the paragraph holds, pairs weighed by how few families use them, must reach ``CONFIRM`` for one of them.
Text around a notice in its paragraph costs nothing, and words that all licenses share count for little.

Every paragraph is judged, but one that holds none of ``anchors`` needs no scores: the anchors are chosen from the
notices such that no paragraph without one can reach ``CONFIRM`` for any notice.

Edge cases: null and empty texts have no paragraph; repeated paragraphs are counted each time; ties between
families go to the first by name; repeated rows and null ids each get their row (the work has a key per row, and
paragraphs meet their verdict by their whole text); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import durable

# Notices by family, as the licenses themselves or common usage word them.
NOTICES = {
    "agpl": ("This program is free software under the GNU Affero General Public License version 3.", "Licensed under the GNU Affero General Public License, version 3.", "SPDX-License-Identifier: AGPL-3.0-only", "Released under the AGPL v3 license.",
             "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    "apache": ("Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
               "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
               "SPDX-License-Identifier: Apache-2.0", "This project is released under the Apache License 2.0.", "Distributed under the terms of the Apache License Version 2.0"),
    "bsd": ("Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:", "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
            "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
            "Licensed under the BSD 3-Clause License.", "SPDX-License-Identifier: BSD-3-Clause", "Use of this source code is governed by a BSD-style license.", "Released under the BSD License."),
    "cc-by": ("This work is licensed under a Creative Commons Attribution 4.0 International License.", "Licensed under CC BY 4.0.", "SPDX-License-Identifier: CC-BY-4.0", "Available under the Creative Commons Attribution license."),
    "cc-by-nc": ("This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.", "Licensed under CC BY-NC 4.0.", "SPDX-License-Identifier: CC-BY-NC-4.0", "Available under CC BY-NC 4.0 for noncommercial use."),
    "cc0": ("To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work under CC0 1.0.", "Licensed under CC0 1.0 Universal public domain dedication.", "SPDX-License-Identifier: CC0-1.0"),
    "gpl": ("This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
            "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
            "You should have received a copy of the GNU General Public License along with this program. If not, see https://www.gnu.org/licenses/.",
            "SPDX-License-Identifier: GPL-3.0-or-later", "Released under the GPL version 2 license.", "Licensed under the GNU General Public License, version 2."),
    "lgpl": ("This library is free software under the terms of the GNU Lesser General Public License version 2.1.", "Licensed under the GNU Lesser General Public License, version 3.", "SPDX-License-Identifier: LGPL-2.1-or-later", "Released under the LGPL license.",
             "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version."),
    "mit": ("Released under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
            "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.", "SPDX-License-Identifier: MIT", "This project is licensed under the MIT License.", "Licensed under the terms of the MIT license."),
    "mpl": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.", "SPDX-License-Identifier: MPL-2.0", "Licensed under the Mozilla Public License 2.0."),
    "unlicense": ("This is free and unencumbered software released into the public domain.", "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.", "SPDX-License-Identifier: Unlicense", "Released under the Unlicense."),
}
UNKNOWN = "unknown"
# Notices of licenses of no family above, by license, and sentences that use the same words.
STRANGERS = {
    "epl": ("Licensed under the Eclipse Public License 2.0.", "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0/.", "SPDX-License-Identifier: EPL-2.0"),
    "isc": ("Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.", "Licensed under the ISC License.", "SPDX-License-Identifier: ISC"),
    "zlib": ("This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.", "Released under the zlib license.", "SPDX-License-Identifier: Zlib"),
    "boost": ("Distributed under the Boost Software License, Version 1.0.", "SPDX-License-Identifier: BSL-1.0", "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license to use, reproduce, display, distribute, execute, and transmit the Software"),
    "eupl": ("Licensed under the EUPL, Version 1.2 or later.", "SPDX-License-Identifier: EUPL-1.2"),
    "cddl": ("The contents of this file are subject to the terms of the Common Development and Distribution License.", "SPDX-License-Identifier: CDDL-1.0"),
    "artistic": ("Released under the Artistic License 2.0.", "This library is free software; you may redistribute it under the same terms as the language itself."),
    "wtfpl": ("This work is free. You can redistribute it and/or modify it under the terms of the Do What You Want To Public License, Version 2.", "SPDX-License-Identifier: WTFPL"),
    "warranty": ("THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT.", "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES ARE DISCLAIMED.", "All rights reserved.", "Proprietary and confidential. Unauthorized copying of this file is strictly prohibited."),
    "prose": ("The city council renewed the fishing license of the harbour for another year.", "Drivers must carry their license at all times.", "The public library is open to the general public on Sundays.",
              "Permission to build the bridge was granted in version two of the plan.", "He was released under the terms of his contract.", "Copyright law is taught in the second year.",
              "The software was released in the public square of the town.", "A license fee is charged under certain conditions.", "Our creative team won the common attribution prize.",
              "The terms of the agreement are under review.", "This work was paid by the general fund.", "The apache helicopter flew over the village.", "She studied at MIT and then in Paris.",
              "The source of the river lies in the mountains, and its form is the work of ice.", "You can obtain a copy of the report at the office of the foundation.", "The version of the story that he told was free of any charge against her.",
              "The program of the evening was distributed at the door.", "The author of the work received the prize for the second time, and all of the copies were sold.", "If not, see the notice on the door of the library for more details.",
              "Anyone is free to use the path for any purpose, provided that the gate is closed.", "The following conditions apply to all of the rooms, with or without a view.", "It is hoped that this will be useful to the people who live in the town."),
}
#: Strangers that train the unknown class; the others are left out, to fit ``accept``.
TAUGHT = ("prose", "warranty", "zlib", "boost", "cddl", "wtfpl", "isc")
CONFIRM, MILLION, WHOLE = 0.6, 1_000_000, 720_720
_TOKEN = r"[a-z0-9.+-]*[a-z0-9]"
_WRAP = r"([^.!?:\n])\n"
FAMILIES = [*sorted(NOTICES), UNKNOWN]


def tokens_of(text: str) -> list[str]:
    return re.findall(_TOKEN, text.lower())


def grams_of(text: str) -> list[str]:
    w = tokens_of(text)
    return sorted({" ".join(w[i : i + n]) for n in (1, 2, 3) for i in range(len(w) - n + 1)})


def pairs_of(text: str) -> list[str]:
    w = tokens_of(text)
    return sorted({" ".join(w[i : i + 2]) for i in range(len(w) - 1)}) or w


def fit(texts: list[tuple[str, str]], steps: int = 400, rate: float = 2.0, penalty: float = 3e-4) -> dict[str, np.ndarray]:
    """Weights by gram and family of a softmax regression with an L1 penalty, by proximal gradient steps on a fixed,
    small corpus; "" is the bias.  A text's grams share one unit, so long notices do not shout."""
    grams = {g: i for i, g in enumerate(sorted({g for t, _ in texts for g in grams_of(t)}))}
    x, y = np.zeros((len(texts), len(grams))), np.zeros((len(texts), len(FAMILIES)))
    for k, (t, f) in enumerate(texts):
        own = [grams[g] for g in grams_of(t)]
        x[k, own] = len(own) ** -0.5
        y[k, FAMILIES.index(f)] = 1
    y /= y.sum(axis=0).clip(1)  # families weigh alike
    y *= len(texts) / max(1, (y.sum(axis=0) > 0).sum())
    share = y.sum(axis=1, keepdims=True)
    w, b = np.zeros((len(grams), len(FAMILIES))), np.zeros(len(FAMILIES))
    for _ in range(steps):
        s = x @ w + b
        p = np.exp(s - s.max(axis=1, keepdims=True))
        d = (share * p / p.sum(axis=1, keepdims=True) - y) / len(texts)
        w -= rate * (x.T @ d)
        w = np.sign(w) * np.maximum(np.abs(w) - rate * penalty, 0)
        b -= rate * d.sum(axis=0)
    return {g: w[i] for g, i in grams.items() if w[i].any()} | {"": b}


def probabilities(weights: dict[str, np.ndarray], text: str, temperature: float = 1.0) -> np.ndarray:
    s = sum((weights[g] for g in grams_of(text) if g in weights), np.zeros(len(FAMILIES)))
    s = (s + weights[""]) / temperature
    p = np.exp(s - s.max())
    return p / p.sum()


_MODEL: list = []


def model() -> tuple[dict[str, list[int]], float]:
    """Weights in millionths, temperature included, and the probability from which a family is accepted; trained once."""
    if not _MODEL:
        known = [(t, f) for f, ts in sorted(NOTICES.items()) for t in ts]
        taught = [(t, UNKNOWN) for f in TAUGHT for t in STRANGERS[f]]
        texts = known + taught
        folds = [fit([x for i, x in enumerate(texts) if i % 5 != k]) for k in range(5)]
        loss = {c: -sum(np.log(probabilities(folds[i % 5], t, c)[FAMILIES.index(f)] + 1e-12) for i, (t, f) in enumerate(texts)) for c in (0.5, 1.0, 1.5, 2.0, 3.0, 4.0, 6.0)}
        best = min(loss, key=loss.get)
        weights = fit(texts)
        top = lambda t, w: probabilities(w, t, best)[:-1].max()
        wanted = [top(t, weights) for t, _ in known]
        strange = [top(t, weights) for f in STRANGERS if f not in TAUGHT for t in STRANGERS[f]]
        cuts = np.arange(0.2, 0.91, 0.01)
        errors = [sum(x < c for x in wanted) + sum(x >= c for x in strange) for c in cuts]
        least = [float(c) for c, e in zip(cuts, errors, strict=True) if e == min(errors)]
        accept = round(least[len(least) // 2], 2)
        whole = {g: [round(MILLION * float(x) / best) for x in w] for g, w in sorted(weights.items())}
        _MODEL.extend([{g: w for g, w in whole.items() if any(w) or not g}, accept])
    return _MODEL[0], _MODEL[1]


def templates() -> list[tuple[str, dict[str, int]]]:
    """(family, weight by pair) of each notice; a pair weighs WHOLE over the number of licenses, strangers too, that use it."""
    used: dict[str, set[str]] = {}
    for f, ts in [*NOTICES.items(), *((f, ts) for f, ts in STRANGERS.items() if f != "prose")]:
        for t in ts:
            for p in pairs_of(t):
                used.setdefault(p, set()).add(f)
    return [(f, {p: WHOLE // len(used[p]) for p in pairs_of(t)}) for f, ts in NOTICES.items() for t in ts]


# Words too common to be anchors.
COMMON = frozenset("the and this that these those with without under from for are is not you your may can have has should will any all such its out been were was they them their than then into over only other more most some same each about after before".split())


@lru_cache(maxsize=1)
def anchors() -> tuple[str, ...]:
    """Words such that every paragraph that reaches CONFIRM for a notice has one: without them, the notice's other pairs
    do not weigh enough.  Chosen greedily, long words first; a word that the others make needless goes."""
    every = [(sum(t.values()), [(set(p.split()), v) for p, v in t.items()]) for _, t in templates()]

    def short(ws: set[str]) -> list:
        return [t for t in every if sum(v for p, v in t[1] if not p & ws) >= CONFIRM * t[0]]

    out: list[str] = []
    while left := short(set(out)):
        gain: dict[str, float] = {}
        for total, pairs in left:
            for p, v in pairs:
                for w in p - COMMON - set(out):
                    if len(w) >= 3:
                        gain[w] = gain.get(w, 0) + min(len(w), 12) ** 2 * v / total
        out.append(min(gain, key=lambda w: (-gain[w], w)))
    for w in list(out):
        if not short({x for x in out if x != w}):
            out.remove(w)
    return tuple(sorted(w for w in out if not any(x != w and x in w for x in out)))  # they are looked for as parts of words


def _tokens(line: Column) -> Column:
    return F.regexp_extract_all(F.lower(line), F.lit(_TOKEN), F.lit(0))


def _runs(words: Column, n: int) -> Column:
    at = F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(words) - (n - 1)))
    return F.when(F.size(words) >= n, F.transform(at, lambda i: F.array_join(F.slice(words, i, n), " "))).otherwise(F.array().cast("array<string>"))


def _anchored(text: Column) -> Column:
    out = F.lit(False)
    for a in anchors():
        out = out | F.contains(text, F.lit(a))
    return out


def judged(found: DataFrame) -> DataFrame:
    """(paragraph, family, probability, similarity, confirmed) for distinct paragraphs."""
    spark = found.sparkSession
    weights, accept = model()
    found = found.withColumn("words", _tokens(F.col("paragraph")))
    grams = F.array_distinct(F.concat(*[_runs(F.col("words"), n) for n in (1, 2, 3)], F.array(F.lit(""))))
    table = spark.createDataFrame([(g, w) for g, w in weights.items()], "gram string, w array<long>")  # fixed: the trained vocabulary
    scored = found.select("paragraph", F.explode(grams).alias("gram")).join(F.broadcast(table), "gram").groupBy("paragraph")
    scored = scored.agg(*[F.sum(F.col("w")[k]).alias(f"s{k}") for k in range(len(FAMILIES))])
    scores = F.array(*[f"s{k}" for k in range(len(FAMILIES))])
    known = F.array(*[f"s{k}" for k in range(len(FAMILIES) - 1)])
    top = F.array_max(scores)
    p = F.aggregate(F.transform(scores, lambda s: F.exp((s - top) / float(MILLION))), F.lit(0.0), lambda a, x: a + x)
    best = F.array_position(known, F.array_max(known)).cast("int")
    names = F.array(*map(F.lit, FAMILIES))
    out = scored.select("paragraph", F.element_at(names, best).alias("guess"), (F.exp((F.array_max(known) - top) / float(MILLION)) / p).alias("probability"))
    out = out.join(found, "paragraph").withColumn("pair", F.explode(F.array_distinct(F.when(F.size("words") > 1, _runs(F.col("words"), 2)).otherwise(F.col("words")))))
    rows = [(f, i, sum(t.values()), q, v) for i, (f, t) in enumerate(templates()) for q, v in t.items()]
    table = spark.createDataFrame(rows, "guess string, notice int, total long, pair string, v long")  # fixed: the notices' pairs
    shared = out.join(F.broadcast(table), ["guess", "pair"], "left").groupBy("paragraph", "guess", "probability", "notice").agg(F.sum("v").alias("v"), F.first("total").alias("total"))
    near = shared.groupBy("paragraph", "guess", "probability").agg(F.coalesce(F.max(F.col("v") / F.col("total")), F.lit(0.0)).alias("similarity"))
    confirmed = (F.col("probability") >= accept) & (F.col("similarity") >= CONFIRM)
    return near.select("paragraph", F.when(F.col("probability") >= accept, F.col("guess")).otherwise(F.lit(UNKNOWN)).alias("family"), "probability", "similarity", confirmed.alias("confirmed"))


def scanned(docs: DataFrame) -> DataFrame:
    """(doc_id, n_paragraphs, n_confirmed, families, best_probability): paragraphs with an anchor, those confirmed, their
    families, sorted and joined by a comma, and the best probability of a confirmed one.  Texts are parsed once."""
    joined = F.split(F.regexp_replace(F.lower("text"), _WRAP, "$1 "), "\n")
    kept = F.when(_anchored(F.lower("text")), F.filter(joined, _anchored))
    rows = durable(docs.select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("doc_id"), kept.alias("paragraphs")))
    held = rows.select("row", F.explode("paragraphs").alias("paragraph"))
    known = judged(held.select("paragraph").distinct())
    per = held.groupBy("row", "paragraph").agg(F.count("*").alias("n")).join(known, "paragraph").groupBy("row").agg(
        F.sum("n").alias("n_paragraphs"), F.sum(F.when(F.col("confirmed"), F.col("n")).otherwise(0)).alias("n_confirmed"),
        F.array_join(F.array_sort(F.collect_set(F.when(F.col("confirmed"), F.col("family")))), ",").alias("families"),
        F.round(F.max(F.when(F.col("confirmed"), F.col("probability"))), 6).alias("best_probability"),
    )
    out = rows.drop("paragraphs").join(per, "row", "left")
    return out.select(
        "doc_id", F.coalesce("n_paragraphs", F.lit(0)).cast("long").alias("n_paragraphs"), F.coalesce("n_confirmed", F.lit(0)).cast("long").alias("n_confirmed"),
        F.coalesce("families", F.lit("")).alias("families"), "best_probability",
    )


def sql() -> str:
    """The same scan as DuckDB SQL, with the trained weights spelled out."""
    weights, accept = model()
    q = lambda x: "'" + x.replace("'", "''") + "'"
    table = ",\n".join(f"({q(g)}, {w})" for g, w in weights.items())
    notices = ",\n".join(f"({q(f)}, {i}, {sum(t.values())}, {q(p)}, {v})" for i, (f, t) in enumerate(templates()) for p, v in t.items())
    sums = ", ".join(f"sum(w[{k + 1}])::BIGINT AS s{k}" for k in range(len(FAMILIES)))
    scores, known = (", ".join(f"s{k}" for k in range(n)) for n in (len(FAMILIES), len(FAMILIES) - 1))
    runs = " UNION ALL ".join(f"SELECT paragraph, array_to_string(words[i : i + {n - 1}], ' ') AS gram FROM (SELECT paragraph, words, unnest(range(1, len(words) - {n - 2})) AS i FROM p)" for n in (1, 2, 3))
    has = lambda c: " OR ".join(f"contains({c}, {q(a)})" for a in anchors())
    confirmed = f"probability >= {accept} AND similarity >= {CONFIRM}"
    return f"""
WITH model(gram, w) AS (VALUES {table}),
notice(guess, notice, total, pair, v) AS (VALUES {notices}),
l AS (SELECT doc_id, paragraph FROM (SELECT doc_id, unnest(string_split(regexp_replace(lower(text), '{_WRAP}', '\\1 ', 'g'), chr(10))) AS paragraph FROM documents WHERE {has('lower(text)')}) WHERE {has('paragraph')}),
p AS (SELECT paragraph, regexp_extract_all(paragraph, '{_TOKEN}') AS words FROM (SELECT DISTINCT paragraph FROM l)),
g AS (SELECT DISTINCT paragraph, gram FROM ({runs} UNION ALL SELECT paragraph, '' FROM p)),
s AS (SELECT paragraph, {sums} FROM g JOIN model USING (gram) GROUP BY paragraph),
a AS (SELECT paragraph, [{scores}] AS v, [{known}] AS k FROM s),
b AS (SELECT paragraph, {FAMILIES}[list_position(k, list_max(k))] AS guess,
  exp((list_max(k) - list_max(v)) / {MILLION}.0::DOUBLE) / list_sum(list_transform(v, lambda x: exp((x - list_max(v)) / {MILLION}.0::DOUBLE))) AS probability FROM a),
n AS (SELECT b.*, unnest(list_distinct(CASE WHEN len(words) > 1 THEN list_transform(range(1, len(words)), lambda i: array_to_string(words[i : i + 1], ' ')) ELSE words END)) AS pair FROM b JOIN p USING (paragraph)),
c AS (SELECT paragraph, guess, probability, coalesce(max(v / total::DOUBLE), 0) AS similarity FROM (
  SELECT paragraph, n.guess, probability, notice, sum(v)::BIGINT AS v, first(total) AS total FROM n LEFT JOIN notice ON n.guess = notice.guess AND n.pair = notice.pair GROUP BY ALL) GROUP BY ALL),
d AS (SELECT doc_id, count(*)::BIGINT AS n_paragraphs, sum(({confirmed})::INT)::BIGINT AS n_confirmed,
  array_to_string(list_sort(list_distinct(coalesce(list(guess) FILTER ({confirmed}), []))), ',') AS families, round(max(probability) FILTER ({confirmed}), 6) AS best_probability
  FROM l JOIN c USING (paragraph) GROUP BY doc_id)
SELECT doc_id, coalesce(n_paragraphs, 0)::BIGINT AS n_paragraphs, coalesce(n_confirmed, 0)::BIGINT AS n_confirmed, coalesce(families, '') AS families, best_probability
FROM documents LEFT JOIN d USING (doc_id)
"""
