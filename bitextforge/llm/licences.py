"""Licence scans: a trained paragraph classifier in plain SQL, confirmed against templates.

A multinomial logistic regression over the presence of word 1- and 2-grams tells licence
families from other prose that speaks of licences, rights or permissions (the unknown
class). It is trained once on the driver, on notices, on pieces of them as hard-wrapped
lines show them, and on variants with words lost and foreign words added. Other notices and
other prose, which it has not seen, calibrate its temperature and the bias of the unknown
class. A prediction holds only if it is likely enough and if enough of the paragraph's
grams occur in the family's templates.

On the cluster all is DataFrame operations. The paragraphs of a text are its lines, and the
runs of lines that a hard wrap has cut (a line that ends in no stop, and the next one).
Only what cannot be confirmed is not classified: paragraphs without any gram that the
trained weights draw towards some family, and those of which the templates hold too few
grams. The others are reduced to their distinct texts first (so a line held by a third of
all documents is classified once), their grams join the model's table, whose size is fixed
by the templates, and sums per paragraph give the classes. What is confirmed goes back to
the documents by a salted join.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Notices by family; standard texts or their usual openings.
TEMPLATES = {
    "mit": [
        "Released under the MIT License.",
        "Licensed under the MIT license",
        "MIT License",
        "This project is licensed under the terms of the MIT license.",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
        "SPDX-License-Identifier: MIT",
    ],
    "apache": [
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.",
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
        "Apache License 2.0",
        "SPDX-License-Identifier: Apache-2.0",
    ],
    "gpl": [
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "Released under the GNU General Public License version 2 or later",
        "You should have received a copy of the GNU General Public License along with this program.",
        "Licensed under the GPL v3",
        "SPDX-License-Identifier: GPL-3.0-or-later",
    ],
    "lgpl": [
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License",
        "Licensed under the GNU Lesser General Public License, version 2.1.",
        "SPDX-License-Identifier: LGPL-2.1-only",
    ],
    "agpl": [
        "Licensed under the GNU Affero General Public License, version 3.",
        "under the terms of the GNU Affero General Public License as published by the Free Software Foundation",
        "SPDX-License-Identifier: AGPL-3.0-only",
    ],
    "bsd": [
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "Licensed under the BSD 3-Clause License",
        "Released under the BSD license.",
        "SPDX-License-Identifier: BSD-3-Clause",
    ],
    "mpl": [
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "Licensed under the Mozilla Public License, version 2.0.",
        "SPDX-License-Identifier: MPL-2.0",
    ],
    "cc_by": [
        "This work is licensed under a Creative Commons Attribution 4.0 International License.",
        "Licensed under CC BY 4.0.",
        "Available under the Creative Commons Attribution License CC BY 4.0",
    ],
    "cc_by_sa": [
        "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
        "Licensed under CC BY-SA 4.0.",
        "Text is available under the Creative Commons Attribution-ShareAlike License CC BY-SA 3.0",
    ],
    "cc_by_nc": [
        "Licensed under CC BY-NC 4.0.",
        "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
        "For noncommercial use only under the Creative Commons CC BY-NC license 4.0",
    ],
    "public_domain": [
        "This is free and unencumbered software released into the public domain.",
        "To the extent possible under law, the author has dedicated all copyright and related rights to the public domain worldwide, CC0 1.0.",
        "SPDX-License-Identifier: CC0-1.0",
        "This work is in the public domain.",
    ],
    "reserved": [
        "Copyright 2020 Example Ltd. All rights reserved.",
        "All rights reserved. No part of this publication may be reproduced without prior written permission.",
        "Proprietary and confidential. Unauthorized copying of this file is strictly prohibited.",
    ],
}
#: Prose with the same words that grants nothing.
OTHER = [
    "He lost his driving licence after the accident and had to take the bus to work.",
    "The city council voted to license more taxi drivers this year.",
    "She asked for permission to leave the room early.",
    "The court ruled that the copyright claim had no merit.",
    "The warranty of the washing machine ended in March.",
    "A fishing license costs ten dollars and can be bought at the lake.",
    "Apache helicopters flew over the valley in the morning.",
    "Students at MIT built a robot that can climb stairs.",
    "The general public was invited to the opening of the museum.",
    "The public domain of the park is open from dawn to dusk.",
    "The terms of the agreement were not published.",
    "The free software movement began in the eighties.",
    "They redistributed the food to families in need.",
    "The pharmacy needs a licence to sell these drugs.",
    "The reserved seats are in the first row, all others are free.",
    "His version of the story differs from hers, and two people heard it.",
    "The Mozilla Foundation is based in California.",
    "Creative people are common in this town, attribution is due to the school.",
    "License plates are made in this factory.",
    "The bill on copyright was debated in parliament for three days.",
    "They had permission to use the hall without charge.",
    "The conditions on the road were bad, and the source of the noise was unknown.",
    "The singer's licensing deal was worth millions.",
    "The warrant for his arrest was issued on Monday.",
    "You may see all of this by the lake, or only hear it from the road.",
    "This is the work of one man, and you can see it only by night.",
    "All of them came by train or by bus, and only two came later.",
    "Tea or coffee, by the cup or by the pot, all day, and this is not all.",
    "An example may show it: you write this on a file card, or you may copy it by hand.",
    "She said that you or he may be under the bridge, or by the river.",
    "The following week all the people who work there may only come by car.",
    "This version or that one, you may later find both under the table.",
    "He may notice that all of it is only an example, or you may tell him.",
]
#: Notices and prose that are not trained on; they calibrate.
HELD_BACK = {
    "mit": ["This code is released under the MIT license.", "Distributed under the MIT License, see the file LICENSE.", "the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies"],
    "apache": ["This project is licensed under the Apache License 2.0.", "you may not use this file except in compliance with the License. You may obtain a copy of the License at"],
    "gpl": ["Distributed under the terms of the GNU General Public License v3.", "This software is free: you can redistribute it under the GNU GPL version 2."],
    "lgpl": ["Distributed under the GNU Lesser General Public License version 3."],
    "agpl": ["Distributed under the terms of the GNU Affero General Public License v3."],
    "bsd": ["Distributed under the BSD 2-Clause License.", "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer"],
    "mpl": ["This file is subject to the Mozilla Public License 2.0."],
    "cc_by": ["Licensed under the Creative Commons Attribution 4.0 License.", "This text is licensed under CC BY 4.0."],
    "cc_by_sa": ["This text is licensed under CC BY-SA 4.0.", "Available under the Creative Commons Attribution-ShareAlike License."],
    "cc_by_nc": ["This text is licensed under CC BY-NC 4.0.", "Available under the Creative Commons Attribution-NonCommercial License."],
    "public_domain": ["This text is released into the public domain.", "dedicated to the public domain under CC0 1.0."],
    "reserved": ["Copyright 2015 The Authors. All rights reserved.", "No part of this book may be reproduced without written permission."],
}
#: Further prose that grants nothing.
HELD_BACK_OTHER = [
    "The licence of the restaurant was withdrawn by the council.",
    "He asked for the permission of the general to leave.",
    "The public library of the city holds two copies of the source.",
    "Copyright law differs between the two countries.",
    "The version of the report that was published in May has no warranty of truth.",
    "She has a license to fly small planes.",
    "All rooms of the hotel were reserved for the guests of the wedding.",
    "The terms and conditions of the sale are written on the back.",
    "Creative work in common rooms is free of charge for members.",
    "The software of the machine must be used with care.",
]
WORD = "[a-z]+|[0-9]+(?:[.][0-9]+)*"
UNKNOWN = "unknown"
FAMILIES = (*TEMPLATES, UNKNOWN)


def grams(text: str) -> set[str]:
    w = re.findall(WORD, text.lower())
    return {*w, *(f"{a} {b}" for a, b in zip(w, w[1:], strict=False))}


def _variants(rng, text: str, n: int) -> list[str]:
    """The text with some words lost and foreign ones added."""
    w, out = text.split(), [text]
    for _ in range(n - 1):
        kept = [x for x in w if rng.random() > 0.12] or w
        for _ in range(rng.integers(0, 1 + len(w) // 3)):
            kept.insert(rng.integers(0, len(kept) + 1), "".join(rng.choice(list("abcdefghijklmnoprstuvw"), rng.integers(3, 9))))
        out.append(" ".join(kept))
    return out


def _pieces(rng, text: str, n: int) -> list[str]:
    """Runs of words as a hard wrap would cut them."""
    w = text.split()
    return [" ".join(w[(at := int(rng.integers(0, len(w) - 8))) : at + int(rng.integers(8, 16))]) for _ in range(n)] if len(w) > 14 else []


def _rows(rng, notices: dict, other: list[str], variants: int) -> list[tuple[str, int]]:
    rows = []
    for k, f in enumerate(FAMILIES):
        texts = other if f == UNKNOWN else notices[f]
        for t in texts:
            rows += [(v, k) for v in (*_variants(rng, t, variants), *_pieces(rng, t, variants // 2))]
        # paragraphs of several sentences
        rows += [(" ".join(texts[i] for i in rng.permutation(len(texts))[:2]), k) for _ in range(variants) if len(texts) > 1]
    return rows


def _matrix(rows, at):
    x = np.zeros((len(rows), len(at) + 2))
    for r, (text, _) in enumerate(rows):
        words = re.findall(WORD, text.lower())
        x[r, [at[g] for g in grams(text) if g in at]] = 1
        x[r, -2] = sum(w not in at for w in set(words)) / max(len(set(words)), 1)
        x[r, -1] = 1
    return x, np.eye(len(FAMILIES))[[k for _, k in rows]]


def _softmax(z):
    p = np.exp(z - z.max(axis=1, keepdims=True))
    return p / p.sum(axis=1, keepdims=True)


@lru_cache(maxsize=1)
def train(variants: int = 10, ridge: float = 2e-4, steps: int = 250) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray]:
    """(weights of every gram, bias, weights of the share of foreign words), calibrated; one number for each of FAMILIES."""
    rng = np.random.default_rng(10)
    vocabulary = sorted(set().union(*(grams(t) for f in TEMPLATES.values() for t in f), *(grams(t) for t in OTHER)))
    at = {g: i for i, g in enumerate(vocabulary)}
    x, y = _matrix(_rows(rng, TEMPLATES, OTHER, variants), at)
    w, v = np.zeros((x.shape[1], len(FAMILIES))), 0
    for _ in range(steps):  # gradient descent with momentum
        v = 0.9 * v - 0.5 * (x.T @ (_softmax(x @ w) - y) / len(x) + ridge * w)
        w = w + v
    x, y = _matrix(_rows(rng, HELD_BACK, HELD_BACK_OTHER, 3), at)
    z, best = x @ w, (np.inf, 1.0, 0.0)
    for scale in np.linspace(0.4, 3, 27):
        for shift in np.linspace(-2, 2, 21):
            s = z * scale
            s[:, -1] += shift
            loss = -(y * np.log(_softmax(s) + 1e-12)).sum()
            if loss < best[0]:
                best = (loss, scale, shift)
    w = w * best[1]
    w[-1, -1] += best[2]
    return {g: w[i] for g, i in at.items()}, w[-1], w[-2]


def _either(words: list[str]) -> str:
    """A pattern of any of the words, by common beginnings: a long list of them is not tried one by one."""
    heads: dict[str, list[str]] = {}
    for w in sorted(words):
        heads.setdefault(w[:1], []).append(w[1:])
    return "(?:" + "|".join(re.escape(h) + (_either(t) if t != [""] else "") for h, t in sorted(heads.items(), reverse=True)) + ")"


@lru_cache(maxsize=2)
def cues(least: float = 0.0) -> str:
    """A pattern of the words whose weight draws a paragraph towards some family and away from the unknown class.

    At `least` 0 nothing is confirmed without it: it then has all such words, and the pairs
    of other words that draw so, and where no gram draws to a family, the bias and the share
    of foreign words, which draw to the unknown class, decide.
    """
    weights, _, _ = train()
    scale = max(float(np.abs(w).max()) for w in weights.values())
    drawn = {g: (w[:-1] - w[-1]).max() / scale for g, w in weights.items()}
    if least:
        words, pairs = [g for g, x in drawn.items() if re.fullmatch("[a-z]{2,}", g) and x >= least], []
    else:
        words = [g for g, x in drawn.items() if " " not in g and x > 0]
        pairs = [g.split() for g, x in drawn.items() if " " in g and x > 0 and not set(g.split()) & set(words)]
    letters = [_either([w for w in words if w[0].isalpha()]), *(f"{a}[^a-z0-9]+{b}" for a, b in pairs)]
    # a number is a cue wherever its digits stand
    return "|".join([rf"(?i)(?<![a-z])(?:{'|'.join(letters)})(?![a-z])", *(re.escape(w) for w in words if w[0].isdigit())])


@lru_cache(maxsize=1)
def _held() -> dict[str, set[str]]:
    """The grams of each family's templates."""
    return {f: set().union(*(grams(t) for t in ts)) for f, ts in TEMPLATES.items()}


def model_table(spark) -> DataFrame:
    """(gram, weights, in_template): a few thousand rows, one for each gram of the templates."""
    weights, _, _ = train()
    held = _held()
    return spark.createDataFrame([(g, [float(x) for x in w], [int(g in held[f]) for f in TEMPLATES]) for g, w in weights.items()], "gram string, weights array<double>, in_template array<int>")


#: Share of a paragraph's grams that a family's templates hold, below which the family is not confirmed.
CONFIRM = 0.4
WORDS = f"regexp_extract_all(lower(paragraph), '{WORD}', 0)"
#: The distinct grams of words w; without words the one gram is a blank.
GRAMS = "array_distinct(concat(w, transform(sequence(1, greatest(size(w) - 1, 1)), i -> concat(coalesce(get(w, i - 1), ''), ' ', coalesce(get(w, i), '')))))"


def may_be_confirmed(confirm: float = CONFIRM):
    """Whether so many of a paragraph's grams are in any template: all that classify confirms passes, and little else."""
    held = sorted(set().union(*_held().values()))
    enough = lambda g: F.size(F.filter(g, lambda x: x.isin(held))) >= F.lit(confirm) * F.size(g)
    return F.exists(F.expr(f"transform(array({WORDS}), w -> {GRAMS})"), enough)


def classify(paragraphs: DataFrame, least: float = 0.5, confirm: float = CONFIRM) -> DataFrame:
    """(paragraph, family, probability, confirmed) of distinct paragraphs."""
    n, m = len(FAMILIES), len(TEMPLATES)
    _, bias, foreign = train()
    # a condition on w would be moved below the exchange that scan uses twice
    rows = paragraphs.select("paragraph", F.expr(WORDS).alias("w")).select("paragraph", F.explode_outer(F.expr(GRAMS)).alias("gram")).filter("gram <> ' '")
    # how often a word stands in the paragraph matters for the share of foreign words alone
    rows = rows.join(F.broadcast(model_table(paragraphs.sparkSession)), "gram", "left")
    single = ~F.col("gram").contains(" ")
    sums = [F.sum(F.col("weights")[i]).alias(f"s{i}") for i in range(n)] + [F.sum(F.col("in_template")[i]).alias(f"t{i}") for i in range(m)]
    per = rows.groupBy("paragraph").agg(*sums, F.sum((single & F.col("weights").isNull()).cast("int")).alias("lost"), F.sum(single.cast("int")).alias("words"), F.count("*").alias("grams"))
    score = [F.coalesce(f"s{i}", F.lit(0.0)) + F.lit(float(bias[i])) + F.lit(float(foreign[i])) * F.col("lost") / F.col("words") for i in range(n)]
    out = per.withColumn("z", F.array(*score)).withColumn("top", F.array_max("z"))
    out = out.withColumn("p", F.expr("1 / aggregate(z, 0D, (s, x) -> s + exp(x - top))")).withColumn("k", F.expr("cast(array_position(z, top) - 1 as int)"))
    family = F.element_at(F.array(*(F.lit(f) for f in FAMILIES)), F.col("k") + 1)
    shared = F.element_at(F.array(*(F.coalesce(f"t{i}", F.lit(0)) for i in range(m)), F.lit(0)), F.col("k") + 1)
    held = (family != UNKNOWN) & (F.col("p") >= least) & (shared >= confirm * F.col("grams"))
    return out.select("paragraph", F.when(held, family).otherwise(UNKNOWN).alias("family"), F.col("p").alias("probability"), held.alias("confirmed"))


#: Documents of a paragraph go to so many tasks.
SALT = 32


def paragraphs(docs: DataFrame) -> DataFrame:
    """(doc_id, paragraph, n, is_line, n_cued): distinct lines, and wrapped runs of lines, that may be confirmed; n_cued of them hold a cue word.

    A document's other lines with a cue word are one row, whose paragraph is empty.
    """
    joined = "regexp_replace(text, '([^\\\\s.!?:;])[ \\t]*\\r?\\n(?=[ \\t]*[^\\\\s])', '$1 ')"
    runs = "if(joined = text, array(), split(joined, '\\r?\\n'))"  # without a wrapped line the runs are the lines
    kinds = f"array(named_struct('line', true, 'p', split(text, '\\r?\\n')), named_struct('line', false, 'p', {runs}))"
    rows = docs.select("doc_id", "text", F.expr(joined).alias("joined")).select("doc_id", F.explode(F.expr(kinds)).alias("k")).select("doc_id", "k.line", F.explode("k.p").alias("paragraph"))
    cued = F.col("line") & F.expr(f"paragraph RLIKE {_text(cues(0.25))}")
    held = F.when(F.expr(f"lower(paragraph) RLIKE {_text(cues())}") & may_be_confirmed(), F.col("paragraph")).otherwise("")
    rows = rows.select("doc_id", "line", cued.alias("cued"), held.alias("paragraph")).filter("cued or paragraph <> ''")
    found = rows.groupBy("doc_id", "paragraph").agg(F.count_if("line").alias("n_lines"), F.count_if(~F.col("line")).alias("n_runs"), F.count_if("cued").alias("n_cued"))
    return found.select("doc_id", "paragraph", F.when(F.col("n_lines") > 0, F.col("n_lines")).otherwise(F.col("n_runs")).alias("n"), (F.col("n_lines") > 0).alias("is_line"), "n_cued")


def _text(value: str) -> str:
    return "'" + value.replace("\\", "\\\\").replace("'", "\\'") + "'"


def scan(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, n_cued (lines with a word that the weights draw clearly to a family), n_licensed, families (sorted), family, probability.

    A wrapped run counts where none of its lines is licensed by itself. family is that of
    most licensed paragraphs (ties: the first by name) or unknown; probability is the least
    of the licensed paragraphs', null without any. Null, empty and blank texts have no
    paragraphs. Rows of one id share their paragraphs; rows with a null id get none.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    found = paragraphs(docs.filter("doc_id is not null"))
    # n is never 0; that it and n_cued are asked for here leaves this branch the same exchange as the other one's, which Spark then makes once
    known = classify(found.filter("n > 0 and n_cued >= 0").select("paragraph").distinct()).filter("confirmed")
    salt = F.xxhash64("doc_id")
    salted = found.withColumn("salt", F.when(F.col("paragraph") == "", salt).otherwise(F.pmod(salt, F.lit(SALT))))
    spread = known.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALT - 1).cast("long"))))
    met = salted.join(spread, ["paragraph", "salt"], "left")
    one = F.struct("family", "n", "probability", "paragraph", "is_line")
    per = met.groupBy("doc_id").agg(F.sum("n_cued").alias("n_cued"), F.collect_list(F.when(F.col("confirmed"), one)).alias("all"))
    lines = F.filter("all", lambda x: x["is_line"])
    per = per.withColumn("lines", F.transform(lines, lambda x: F.trim(x["paragraph"])))
    per = per.withColumn("held", F.filter("all", lambda x: x["is_line"] | ~F.exists("lines", lambda y: F.contains(x["paragraph"], y))))
    per = per.withColumn("families", F.array_sort(F.array_distinct(F.transform("held", lambda x: x["family"]))))
    of = lambda f: F.aggregate(F.filter("held", lambda x: x["family"] == f), F.lit(0).cast("long"), lambda s, x: s + x["n"])
    per = per.withColumn("top", F.array_min(F.transform("families", lambda f: F.struct((-of(f)).alias("c"), f.alias("f")))))
    per = per.select("doc_id", "n_cued", F.aggregate("held", F.lit(0).cast("long"), lambda s, x: s + x["n"]).alias("n_licensed"), "families", F.col("top.f").alias("family"), F.array_min(F.transform("held", lambda x: x["probability"])).alias("probability"))
    out = docs.select("doc_id").join(per, "doc_id", "left")
    return out.select("doc_id", F.coalesce("n_cued", F.lit(0)).alias("n_cued"), F.coalesce("n_licensed", F.lit(0)).alias("n_licensed"), F.coalesce("families", F.array().cast("array<string>")).alias("families"), F.coalesce("family", F.lit(UNKNOWN)).alias("family"), "probability")
