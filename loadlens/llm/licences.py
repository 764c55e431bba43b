"""Licence scans: a trained classifier of paragraphs, confirmed by templates, in DataFrame operations only.

Every line, and every run of words of a block between blank lines (windows of ``WIDTHS`` words, overlapping by
half, so that a wrapped notice is whole in one), is scored if a template can be confirmed in it or it has a cue word. The
first is exact: a text that confirms a template has one of any set of its bigrams that is larger than what may be missing
(``gate``). Scores are from a sparse logistic regression over word unigrams and bigrams, with one class per licence
family and one for text that is none of them. The weights are trained on the driver, once, from the notices and plain
sentences below, each with words left out or added by a fixed rule, and make one small broadcast table. Probabilities are
calibrated by a temperature chosen on notices and sentences that were left out of a first training; less than ``least``
for the best family, or more for no family, is unknown. A family is confirmed if ``needed`` of the bigrams of one of its
notices are in the paragraph: half of a long notice, three quarters of a short one.

Windows count, once a block and family, where no line of the document confirms that family.

Notices of families that are not in ``TEMPLATES``, and notices in other languages than theirs, are out of scope: they
are unknown. Words are runs of Latin letters (up to ß-ÿ), digits and inner full stops.

Documents without a paragraph that cues get no row in paragraphs() and family null in scan(). Nulls and empty texts have
none. Repeated rows (id and text) share one scan, whose numbers count the paragraphs of all of them. Extra columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import math
import random
import re

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .work import cut, small_table

# Public notices that name a licence family, and SPDX identifiers.
TEMPLATES = {
    "agpl": ["under the terms of the gnu affero general public license as published by the free software foundation", "licensed under the gnu affero general public license version 3", "gnu affero general public license version 3 19 november 2007", "you should have received a copy of the gnu affero general public license along with this program"],
    "apache": ["licensed under the apache license version 2.0", "you may not use this file except in compliance with the license", "you may obtain a copy of the license at http www.apache.org licenses license 2.0", "licensed to the apache software foundation under one or more contributor license agreements", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis", "released under the apache 2.0 license", "this project is licensed under the apache license", "apache license version 2.0 january 2004"],
    "artistic": ["you can redistribute it and or modify it under the terms of the artistic license 2.0", "licensed under the artistic license 2.0", "under the same terms as perl itself"],
    "boost": ["distributed under the boost software license version 1.0", "boost software license version 1.0 august 17th 2003"],
    "bsd": ["redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software", "released under the bsd license", "licensed under the bsd 3 clause license", "use of this source code is governed by a bsd style license"],
    "cc": ["licensed under cc by nc 4.0", "licensed under cc by 4.0", "licensed under cc by sa 4.0", "this work is licensed under a creative commons attribution license", "licensed under a creative commons attribution noncommercial license", "creative commons attribution sharealike 4.0 international license", "creative commons attribution noncommercial noderivatives 4.0 international license", "esta obra está bajo una licencia creative commons", "cette oeuvre est mise à disposition selon les termes de la licence creative commons", "dieses werk ist unter einer creative commons lizenz vom typ namensnennung zugänglich"],
    "epl": ["this program and the accompanying materials are made available under the terms of the eclipse public license", "licensed under the eclipse public license version 2.0"],
    "gfdl": ["permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license", "licensed under the gnu free documentation license version 1.3"],
    "gpl": ["this work is licensed under the gnu general public license version 3", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license", "as published by the free software foundation either version 3 of the license or at your option any later version", "you should have received a copy of the gnu general public license along with this program", "gnu general public license version 3 29 june 2007", "gnu general public license version 2 june 1991", "released under the gnu general public license", "licensed under the gpl version 2 or later", "released under the gpl 3.0", "este programa es software libre puede redistribuirlo y o modificarlo bajo los términos de la licencia pública general de gnu", "dieses programm ist freie software sie können es unter den bedingungen der gnu general public license weitergeben", "ce programme est un logiciel libre vous pouvez le redistribuer et ou le modifier selon les termes de la licence publique générale gnu"],
    "isc": ["permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "licensed under the isc license", "released under the isc license"],
    "lgpl": ["this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license", "licensed under the gnu lesser general public license", "you should have received a copy of the gnu lesser general public license along with this library", "gnu lesser general public license version 3 29 june 2007"],
    "mit": ["released under the mit license", "licensed under the mit license", "this project is licensed under the terms of the mit license", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software", "use of this source code is governed by an mit style license"],
    "mpl": ["this source code form is subject to the terms of the mozilla public license v. 2.0", "if a copy of the mpl was not distributed with this file you can obtain one at", "licensed under the mozilla public license version 2.0"],
    "ofl": ["this font software is licensed under the sil open font license version 1.1", "sil open font license version 1.1 26 february 2007"],
    "proprietary": ["all rights reserved", "confidential and proprietary unauthorized copying is prohibited", "unauthorized copying of this file via any medium is strictly prohibited", "no license is granted without written permission", "no part of this publication may be reproduced stored or transmitted in any form without the prior written permission of the publisher", "todos los derechos reservados", "alle rechte vorbehalten", "tous droits réservés"],
    "public domain": ["this is free and unencumbered software released into the public domain", "anyone is free to copy modify publish use compile sell or distribute this software", "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work", "cc0 1.0 universal public domain dedication", "this work is dedicated to the public domain", "the author has placed this work in the public domain"],
    "zlib": ["in no event will the authors be held liable for any damages arising from the use of this software", "the origin of this software must not be misrepresented you must not claim that you wrote the original software"],
}
IDENTIFIERS = {
    "agpl": ["agpl 3.0 only", "agpl 3.0 or later"], "apache": ["apache 2.0"], "artistic": ["artistic 2.0"], "boost": ["bsl 1.0"], "bsd": ["bsd 2 clause", "bsd 3 clause"], "cc": ["cc by 4.0", "cc by sa 4.0", "cc by nc 4.0"], "epl": ["epl 2.0"], "gfdl": ["gfdl 1.3 or later"],
    "gpl": ["gpl 2.0 only", "gpl 2.0 or later", "gpl 3.0 only", "gpl 3.0 or later"], "isc": ["isc"], "lgpl": ["lgpl 2.1 or later", "lgpl 3.0 only"], "mit": ["mit"], "mpl": ["mpl 2.0"], "ofl": ["ofl 1.1"], "public domain": ["cc0 1.0", "unlicense"], "zlib": ["zlib"],
}
# Sentences, many with the cue words, that grant nothing.
PLAIN = [
    "the driver lost a license after the accident", "she applied for a fishing license in spring", "the software license costs more each year", "poetic license let the author bend the facts", "the shop needs a license to sell wine", "he asked permission to leave the room", "copyright law was debated in parliament", "the city licensed new taxis",
    "the board gave permission to build", "their license fee rose again", "the museum released a new catalogue", "under the old bridge the water was still", "public opinion of the general changed", "version two of the plan was better", "the source of the river was found", "a general license to hunt was issued by the county",
    "the terms of the contract were read aloud", "the foundation published its report on free schools", "you can modify the recipe and use any later version of the sauce", "the public library is open under the terms of the new schedule", "all citizens reserved the right to vote", "the warranty covers damages arising from the use of the oven", "he received a copy of the letter along with the parcel",
    "the identifier on the box was wrong", "anyone is free to join the walk on sunday", "the author has waived the fee for the reading", "software distributed on disks was common then", "permission to land was granted by the tower", "the above notice was pinned to the door", "in no event will the match be played in the rain", "the origin of the song must not be forgotten",
    "la licencia de conducir vence en junio", "el ayuntamiento concedió el permiso de obra", "los derechos de los trabajadores fueron discutidos", "el programa de radio es libre y se emite por la noche", "der führerschein wurde ihm entzogen", "die rechte der mieter wurden gestärkt", "das programm der partei ist frei zugänglich", "die lizenz für den verein wurde verlängert",
    "le permis de construire a été accordé", "les droits des passagers sont protégés", "le programme de la soirée est libre", "la licence de pêche coûte plus cher", "the committee approved the budget for the coming year", "rain fell over the northern hills all week", "the train to the coast leaves at noon", "students compiled a list of conditions for the strike",
]
# Very common words; pairs of them say nothing of a licence.
COMMON = set("a all an and any are as at be by can for from has have if in is it its may must no not of on one or out shall so such that the their then there these this to under up use was were which will with without you your".split())
CUES = r"(?i)licen[sc]|lizenz|copyright|permission|redistribut|rights reserved|derechos reservados|rechte vorbehalten|droits réservés|public domain|spdx"
NONE = "unknown"
#: words of windows over line ends; a notice of up to half as many words is whole in one
WIDTHS = (10, 20, 40, 60)
_OTHER = "[^a-z0-9.ß-ÿ]+"


def _normal(text: str) -> list[str]:
    return re.sub(_OTHER, " ", text.lower()).replace(". ", " ").strip(" .").split()


def _pairs(words: list[str]) -> list[str]:
    return [f"{a} {b}" for a, b in zip(words, words[1:], strict=False)]


def _grams(words: list[str]) -> set[str]:
    return set(words) | set(_pairs(words))


@functools.lru_cache(1)
def notices() -> list[tuple[str, list[str]]]:
    """(family, words) of every notice."""
    tags = [(family, f"spdx license identifier {x}") for family, own in IDENTIFIERS.items() for x in own]
    return [(family, _normal(t)) for family, t in [*((f, t) for f, own in TEMPLATES.items() for t in own), *tags]]


def needed(pairs: int, overlap: float = 0.5) -> int:
    """Of so many bigrams of a notice, how many confirm it."""
    return max(1, math.ceil((overlap if pairs > 6 else max(overlap, 0.75)) * pairs - 1e-9))


def _trie(words: set[str]) -> str:
    """Regex of any of the words, that reads each character once."""
    by: dict[str, set[str]] = {}
    for w in words:
        if w:
            by.setdefault(w[0], set()).add(w[1:])
    parts = [re.escape(c) + _trie(rest) for c, rest in sorted(by.items())]
    if not parts:
        return ""
    body = parts[0] if len(parts) == 1 else f"(?:{'|'.join(parts)})"
    return f"(?:{body})?" if "" in words else body


def _looked_for(overlap: float) -> set[str]:
    """So many bigrams of each notice that a text which confirms it has one of them: rare ones first."""
    some = set()
    for _, words in notices():
        pairs = sorted(set(_pairs(words)), key=lambda p: (sum(w in COMMON for w in p.split()), -max(map(len, p.split())), p))
        some |= set(pairs[: len(pairs) - needed(len(pairs), overlap) + 1])
    return some


def gate(overlap: float = 0.5) -> str:
    """Regex over words joined by blanks, found wherever a notice is confirmed."""
    return f"(?:^| )(?:{_trie(_looked_for(overlap))})(?: |$)"


def words_of_gate(overlap: float = 0.5) -> str:
    """Regex of a few words, one of which is in every text that passes the gate: quick to look for in raw texts in lower case."""
    left, chosen = _looked_for(overlap), set()
    while left:
        seen: dict[str, int] = {}
        for p in left:
            for w in set(p.split()) - COMMON or set(p.split()):
                seen[w] = seen.get(w, 0) + 1
        best = max(seen, key=lambda w: (seen[w], len(w), w))
        chosen.add(best)
        left = {p for p in left if best not in p.split()}
    return _trie({w for w in chosen if not any(o != w and o in w for o in chosen)})


# ---- training ---------------------------------------------------------------------------------------


def examples(texts: list[tuple[str, list[str]]], variants: int = 12, seed: int = 5) -> list[tuple[set[str], str]]:
    """Grams and class of notices and plain sentences, each with words dropped and words around it."""
    draw = random.Random(seed)
    filler = sorted({w for s in PLAIN for w in _normal(s)})
    out = []
    for family, words in texts:
        for i in range(variants):
            kept = [w for w in words if i == 0 or draw.random() > 0.1]
            around = [draw.choice(filler) for _ in range(draw.randint(0, 10) if i else 0)]
            k = draw.randint(0, len(around))
            out.append((_grams(around[:k] + kept + around[k:]), family))
    return out


def _matrix(data: list[tuple[set[str], str]], at: dict[str, int]) -> np.ndarray:
    x = np.zeros((len(data), len(at)), np.float32)
    for i, (grams, _) in enumerate(data):
        x[i, [at[g] for g in grams if g in at]] = 1 / math.sqrt(len(grams) or 1)
    return x


def _softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def _fit(data: list[tuple[set[str], str]], classes: list[str], rounds: int, ridge: float) -> tuple[dict[str, int], np.ndarray, np.ndarray]:
    """(place of each gram, weights, biases) by Adam on the log loss; every class weighs alike."""
    at = {g: i for i, g in enumerate(sorted(set().union(*(x for x, _ in data))))}
    x, y = _matrix(data, at), np.array([classes.index(c) for _, c in data])
    share = 1.0 / np.bincount(y, minlength=len(classes))[y]
    share = (share / share.sum()).astype(np.float32)
    w, b = np.zeros((len(at), len(classes)), np.float32), np.zeros(len(classes), np.float32)
    moments = [np.zeros_like(v) for v in (w, w, b, b)]
    for t in range(1, rounds + 1):
        pull = _softmax(x @ w + b)
        pull[np.arange(len(y)), y] -= 1
        pull *= share[:, None]
        for i, (value, grad) in enumerate(((w, x.T @ pull + ridge * w), (b, pull.sum(axis=0)))):
            m, v = moments[2 * i], moments[2 * i + 1]
            m += 0.1 * (grad - m)
            v += 0.001 * (grad * grad - v)
            value -= 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return at, w, b


@functools.lru_cache(4)
def train(rounds: int = 80, ridge: float = 1e-5, seed: int = 5) -> tuple[dict[str, list[float]], list[str], list[float], float]:
    """(weights of each gram, classes, biases, temperature)."""
    texts = [*notices(), *((NONE, _normal(s)) for s in PLAIN)]
    classes = [*sorted(TEMPLATES), NONE]
    out = set(range(3, len(texts), 5))  # whole notices and sentences that the first training does not see
    first = _fit(examples([t for i, t in enumerate(texts) if i not in out], seed=seed), classes, rounds, ridge)
    held = examples([t for i, t in enumerate(texts) if i in out], seed=seed + 1)
    z, y = _matrix(held, first[0]) @ first[1] + first[2], np.array([classes.index(c) for _, c in held])
    loss = lambda temp: -np.log(np.maximum(_softmax(z / temp)[np.arange(len(y)), y], 1e-12)).mean()
    temperature = min((0.5 * 1.2**i for i in range(16)), key=loss)
    at, w, b = _fit(examples(texts, seed=seed), classes, rounds, ridge)
    return {g: [round(float(v), 5) for v in w[i]] for g, i in at.items()}, classes, [float(v) for v in b], float(temperature)


# ---- scanning ---------------------------------------------------------------------------------------


def _words(text: Column) -> Column:
    clean = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.lower(text), _OTHER, " "), r"\. ", " "), r"^[ .]+|[ .]+$", "")
    return F.filter(F.split(clean, " "), lambda x: x != "")


def _all_grams(words: Column) -> Column:
    pairs = F.when(F.size(words) > 1, F.transform(F.sequence(F.lit(1), F.size(words) - 1), lambda i: F.concat_ws(" ", F.element_at(words, i.cast("int")), F.element_at(words, (i + 1).cast("int"))))).otherwise(F.array().cast("array<string>"))
    return F.array_union(words, pairs)


def paragraphs(docs: DataFrame, id_col: str = "doc_id", text: str = "text", least: float = 0.5, overlap: float = 0.5, longest: int = 200) -> DataFrame:
    """id, paragraph (from 0), text_hash, family, probability, overlap and confirmed of every paragraph that cues.

    A line of more than ``longest`` words is read in windows of that many words that overlap by half. Blocks have numbers from -1 down.
    """
    spark = docs.sparkSession
    weights, classes, bias, temperature = train()
    found = F.lit(gate(overlap))
    whole = F.rlike(F.lower(text), F.lit(words_of_gate(overlap))) & F.rlike(F.concat_ws(" ", _words(F.col(text))), found)
    some = docs.where(F.col(text).rlike(CUES) | whole).select(F.col(id_col).alias("id"), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("text_hash"), F.col(text).alias("text"))
    each_line = F.transform(F.split("text", "\n"), lambda x, i: F.struct(i.alias("paragraph"), x.alias("part")))
    each_block = F.transform(F.split("text", r"\n[ \t\r]*\n"), lambda x, i: F.struct((-1 - i).alias("paragraph"), x.alias("part")))
    of_line = F.col("paragraph") >= 0
    hit = lambda words: F.rlike(F.concat_ws(" ", words), found)
    parts = some.select("id", "text_hash", F.explode(F.concat(each_line, each_block)).alias("p")).select("id", "text_hash", "p.*").withColumn("words", _words(F.col("part")))
    parts = parts.where((of_line & F.col("part").rlike(CUES)) | hit(F.col("words")))
    widths = F.when(of_line, F.array(F.lit(longest))).otherwise(F.array(*[F.lit(w) for w in WIDTHS]))
    runs = parts.withColumn("width", F.explode(widths)).withColumn("from", F.explode(F.expr("sequence(1, greatest(1, size(words) - width div 2), cast(width div 2 as int))")))
    windows = runs.select("id", "text_hash", "paragraph", (F.col("from").cast("long") * (1 << 20) + F.col("width")).alias("at"), F.slice("words", F.col("from").cast("int"), F.col("width")).alias("words"))
    windows = windows.where(of_line | hit(F.col("words")))
    windows = cut(windows, "windows")
    grams = windows.withColumn("grams", _all_grams(F.col("words")))
    key = ["id", "text_hash", "paragraph", "at"]
    table = F.broadcast(small_table(spark, list(weights.items()), "gram string, w array<double>"))  # fixed: a row per gram of the notices
    each = grams.select(*key, F.size("grams").alias("size"), F.explode("grams").alias("gram")).join(table, "gram", "left")
    scored = each.groupBy(*key).agg(*[F.sum(F.get("w", F.lit(i)) / F.sqrt("size")).alias(c) for i, c in enumerate(classes)])
    logits = scored.select(*key, *[((F.coalesce(F.col(f"`{c}`"), F.lit(0.0)) + bias[i]) / temperature).alias(c) for i, c in enumerate(classes)])
    top = F.greatest(*[F.col(f"`{c}`") for c in classes])
    total = sum((F.exp(F.col(f"`{c}`") - top) for c in classes), F.lit(0.0))
    best = F.greatest(*[F.struct((F.exp(F.col(f"`{c}`") - top) / total).alias("p"), F.lit(c).alias("family")) for c in classes])
    judged = logits.select(*key, best.alias("best"))
    rows = [(family, i, x, len(pairs), needed(len(pairs), overlap)) for i, (family, words) in enumerate(notices()) for pairs in [set(_pairs(words))] for x in sorted(pairs)]
    template = F.broadcast(small_table(spark, rows, "family string, template int, gram string, size int, need int"))  # fixed
    matched = grams.select(*key, F.explode("grams").alias("gram")).join(template, "gram").groupBy(*key, "family", "template").agg((F.count("*") / F.first("size")).alias("share"), (F.count("*") >= F.first("need")).alias("enough")).groupBy(*key, "family").agg(F.max(F.struct("enough", "share")).alias("best")).select(*key, "family", "best.*")
    a, b = judged.alias("a"), matched.alias("b")
    same = F.col("a.id").eqNullSafe(F.col("b.id")) & (F.col("a.family") == F.col("b.family"))
    for k in key[1:]:
        same = same & (F.col(f"a.{k}") == F.col(f"b.{k}"))
    a = judged.select(*key, "best.family", F.col("best.p").alias("probability")).alias("a")
    both = a.join(b, same, "left").select("a.*", F.coalesce("b.share", F.lit(0.0)).alias("overlap"), F.coalesce("b.enough", F.lit(False)).alias("enough"))
    confirmed = (F.col("family") != NONE) & (F.col("probability") >= least) & F.col("enough")
    each = cut(both.withColumn("confirmed", confirmed).drop("enough"), "judged")
    # a block has a row for each family that it confirms and no line does
    sure = each.where("confirmed").groupBy("id", "text_hash", "family").agg(F.max(of_line).alias("by_line"))
    by = sure.select(F.col("id").alias("_i"), F.col("text_hash").alias("_t"), F.col("family").alias("_f"), "by_line")
    runs = each.where(~of_line & F.col("confirmed")).join(by, F.col("id").eqNullSafe(F.col("_i")) & (F.col("text_hash") == F.col("_t")) & (F.col("family") == F.col("_f"))).where("NOT by_line").select(each.columns)
    each = each.where(of_line).withColumn("own", F.lit("")).unionByName(runs.withColumn("own", F.col("family")))
    one = each.groupBy("id", "text_hash", "paragraph", "own").agg(F.max(F.struct("confirmed", "overlap", "probability", "family")).alias("m"))
    return one.select(F.col("id").alias(id_col), "text_hash", "paragraph", F.when(F.col("m.confirmed"), F.col("m.family")).otherwise(NONE).alias("family"), F.col("m.probability").alias("probability"), F.col("m.overlap").alias("overlap"), F.col("m.confirmed").alias("confirmed"))


def scan(docs: DataFrame, id_col: str = "doc_id", text: str = "text", **how: float) -> DataFrame:
    """Every row's id, its confirmed families (sorted), family (the one that most paragraphs name; ties by name) and numbers of cueing and confirmed paragraphs."""
    found = paragraphs(docs, id_col, text, **how)
    families = found.groupBy(id_col, "text_hash", "family").agg(F.count("*").alias("n"), F.sum(F.col("confirmed").cast("long")).alias("sure"))
    own = F.filter(F.collect_list(F.struct("sure", "family")), lambda x: x["sure"] > 0)
    per_doc = families.groupBy(F.col(id_col).alias("_id"), F.col("text_hash").alias("_hash")).agg(F.sum("n").alias("cues"), F.sum("sure").alias("confirmed"), F.array_sort(F.transform(own, lambda x: x["family"])).alias("families"), F.array_sort(F.transform(own, lambda x: F.struct((-x["sure"]).alias("n"), x["family"].alias("family")))).alias("_order"))
    base = docs.select(F.col(id_col), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("_h"))
    out = base.join(per_doc, base[id_col].eqNullSafe(per_doc["_id"]) & (F.col("_h") == F.col("_hash")), "left")
    return out.select(id_col, F.get("_order", F.lit(0))["family"].alias("family"), F.coalesce("families", F.array().cast("array<string>")).alias("families"), F.coalesce("cues", F.lit(0)).alias("cue_paragraphs"), F.coalesce("confirmed", F.lit(0)).alias("confirmed_paragraphs"))
