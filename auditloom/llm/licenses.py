"""License scan with a positional rare-token index, in DataFrame functions only.

A template is a run of words with mandatory key phrases in it. The index holds, for each template, its words
of the highest inverse document frequency in the scanned corpus, with all their places in the template. A
file is looked up by the index words that it has; every hit names a template and the word where it would
start. Hits of one template that agree on the start are intersected: where two rare words or more stand in
the right distance from one another, the template is a candidate. There its key phrases are verified, in
the span of the template and a few words around it, so words put in or left out elsewhere don't hide it.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Label and phrase of the base licences, which are wanted word for word.
BASE = (
    ("mit", "under the mit license"),
    ("apache-2", "apache license version 2"),
    ("cc-by-nc", "cc by nc"),
)
#: Label, key phrases, and the words of the notice that they stand in.
OWN = (
    ("mit", ("permission is hereby granted free of charge to any person",), "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software"),
    ("mit", ("the above copyright notice and this permission notice shall be included",), "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("mit", ("mit license",), "released under the terms of the mit license"),
    ("apache-2", ("apache org licenses license 2 0",), "you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0"),
    ("apache-2", ("apache license version 2",), "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license"),
    ("gpl-3", ("gnu general public license version 3",), "licensed under the gnu general public license version 3"),
    ("gpl-3", ("gnu general public license", "version 3 of the license"), "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version"),
    ("gpl-2", ("gnu general public license version 2",), "licensed under the gnu general public license version 2"),
    ("gpl-2", ("gnu general public license", "version 2 of the license"), "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version"),
    ("lgpl", ("gnu lesser general public license",), "you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation"),
    ("agpl-3", ("gnu affero general public license",), "you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation"),
    ("bsd", ("redistribution and use in source and binary forms",), "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", ("neither the name of", "endorse or promote products"), "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission"),
    ("mpl-2", ("mozilla public license",), "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0"),
    ("cc-by", ("creative commons attribution",), "this work is licensed under a creative commons attribution 4 0 international license"),
    ("cc-by-sa", ("cc by sa",), "licensed under cc by sa"),
    ("cc-by-nd", ("cc by nd",), "licensed under cc by nd"),
    ("cc0", ("cc0 1 0 universal",), "cc0 1 0 universal public domain dedication"),
    ("unlicense", ("free and unencumbered software released into the public domain",), "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software"),
    ("isc", ("permission to use copy modify and or distribute this software",), "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies"),
)
#: Rare words indexed for each template, how many of them must agree on the start, and words around a notice that are searched.
RARE_WORDS, AGREEING, SLACK = 6, 2, 8
_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words_of(text: Column) -> Column:
    lowered = F.translate(F.coalesce(text, F.lit("")), string.ascii_uppercase, string.ascii_lowercase)
    return F.regexp_extract_all(lowered, F.lit(_WORD), F.lit(0))


def templates() -> list[dict]:
    """Base templates first: they are their own key phrase and are searched without words around."""
    base = [{"base": True, "label": label, "keys": [phrase], "words": phrase.split(), "slack": 0} for label, phrase in BASE]
    return base + [{"base": False, "label": label, "keys": list(keys), "words": whole.split(), "slack": SLACK} for label, keys, whole in OWN]


def document_frequencies(docs: DataFrame) -> dict[str, int]:
    """In how many documents each licence word stands; one small row for each of a fixed set of words."""
    vocabulary = sorted({w for t in templates() for w in t["words"]})
    found = docs.select(F.explode(F.array_intersect(words_of(F.col("text")), F.array(*map(F.lit, vocabulary)))).alias("word"))
    counts = {r["word"]: r["count"] for r in found.groupBy("word").count().collect()}
    return {w: counts.get(w, 0) for w in vocabulary}


def rare_words(words: list[str], df: dict[str, int], n: int = RARE_WORDS) -> list[str]:
    """The words of a template with the highest inverse document frequency of those that occur at all, first ones first."""
    return sorted((w for w in dict.fromkeys(words) if df[w]), key=lambda w: (df[w], words.index(w)))[:n]


def scan(docs: DataFrame) -> DataFrame:
    """Rows (doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score), one per row of ``docs``.

    score is the best share of a verified template's distinct words found in its span (0 without a licence). Null
    and empty texts have no words, no labels (empty strings) and score 0. Repeated rows are scanned one by
    one; other columns are ignored. An empty table gives no rows.
    """
    held, df = templates(), document_frequencies(docs)
    index: dict[str, list[tuple[int, int]]] = {}
    for n, t in enumerate(held):
        rare = rare_words(t["words"], df)
        for at, w in enumerate(t["words"]):
            if w in rare:
                index.setdefault(w, []).append((n, at))
    rows = docs.select("doc_id", words_of(F.col("text")).alias("words"))
    if index:
        known = sorted(index)
        postings = F.create_map(*[x for w in known for x in (F.lit(w), F.array(*[F.struct(F.lit(n).alias("t"), F.lit(at).alias("at")) for n, at in index[w]]))])
        place = F.transform("words", lambda w, i: F.when(w.isin(known), F.struct(w.alias("w"), i.alias("i"))))
        # Only files that hold two rare words at least are looked up place by place.
        some = F.size(F.array_intersect("words", F.array(*map(F.lit, known)))) >= AGREEING
        rows = rows.withColumn("places", F.when(some, F.filter(place, lambda p: p.isNotNull())))
        starts = F.flatten(F.transform("places", lambda p: F.transform(postings[p["w"]], lambda q: F.struct(q["t"].alias("t"), (p["i"] - q["at"]).alias("start")))))
        rows = rows.withColumn("hits", F.array_sort(starts)).drop("places")
        agreed = F.array_distinct(F.filter("hits", lambda h, i: (i >= AGREEING - 1) & (h == F.get("hits", i - (AGREEING - 1)))))
        rows = rows.withColumn("starts", agreed).drop("hits")
        facts = F.array(*[F.struct(F.lit(len(t["words"])).alias("n"), F.lit(t["slack"]).alias("slack"), F.array(*[F.lit(f" {k} ") for k in t["keys"]]).alias("keys"), F.array(*map(F.lit, dict.fromkeys(t["words"]))).alias("words")) for t in held])

        def span(c: Column) -> Column:
            fact = facts[c["t"]]
            low = F.greatest(c["start"] - fact["slack"], F.lit(0))
            return F.slice(F.col("words"), low + 1, F.greatest(c["start"] + fact["n"] + fact["slack"] - low, F.lit(0)))

        spanned = F.transform("starts", lambda c: F.struct(c["t"].alias("t"), c["start"].alias("start"), span(c).alias("span")))
        rows = rows.withColumn("spans", spanned).drop("starts")
        verified = F.filter("spans", lambda c: F.forall(facts[c["t"]]["keys"], lambda k: F.contains(F.concat(F.lit(" "), F.array_join(c["span"], " "), F.lit(" ")), k)))
        share = lambda c: F.size(F.array_intersect(facts[c["t"]]["words"], c["span"])) / F.size(facts[c["t"]]["words"])
        measured = F.transform(verified, lambda c: F.struct(c["t"].alias("t"), c["start"].alias("start"), share(c).alias("share")))
        rows = rows.select("doc_id", "words", F.coalesce(measured, F.array().cast("array<struct<t:int,start:int,share:double>>")).alias("found"))
    else:
        rows = rows.withColumn("found", F.array().cast("array<struct<t:int,start:int,share:double>>"))
    labels, n_base = F.array(*[F.lit(t["label"]) for t in held]), len(BASE)
    base = F.filter("found", lambda c: c["t"] < n_base)
    starts = F.transform(base, lambda c: c["start"].cast("long"))
    text_of = lambda c: F.array_join(F.array_sort(F.array_distinct(F.transform(c, lambda x: labels[x["t"]]))), ",")
    return rows.select(
        "doc_id", F.size("words").cast("long").alias("n_words"), F.size(base).cast("long").alias("n_base"), F.array_min(starts).alias("first_word"), F.array_max(starts).alias("last_word"),
        text_of(base).alias("base_labels"), text_of(F.col("found")).alias("labels"), F.coalesce(F.array_max(F.transform("found", lambda c: c["share"])), F.lit(0.0)).alias("score"),
    )
