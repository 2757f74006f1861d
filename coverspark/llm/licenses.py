"""License phrases found by diagonal voting.

All rolling word k-gram hashes of all texts are joined with the positions of
the same grams in the templates.  Hits of one document and template with one
offset between text and template lie on a diagonal; hits that follow each
other on it form spans, spans on neighbouring diagonals (inserted or missing words)
merge, and a span is verified by a second hash of its grams and by the share
of the template that it covers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import written
from .quality import mixed, word_hashes
from .textkernels import Words, in_chunks

GRAM = 2
_MARK = 0x5EED5EED5EED5EED  # the hash value that stands for "one text" among the grams
# fixed values: phrases that give a base label wherever their words stand consecutively
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
# fixed values: well-known sentences of public licenses; the label needs most of the sentence
TEMPLATES = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit-text",
    "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software": "mit-text",
    "licensed under the apache license version 2 0": "apache-2.0",
    "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis": "apache-2.0",
    "you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation": "gpl-text",
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "redistribution and use in source and binary forms with or without modification are permitted": "bsd",
    "mozilla public license": "mpl",
    "creative commons attribution": "cc-by",
    "all rights reserved": "all-rights-reserved",
}
_CLASS = np.full(256, 32, np.uint8)
for _c in range(256):
    if _c >= 128 or chr(_c).isdigit() or (chr(_c).isalpha() and _c < 128):
        _CLASS[_c] = ord(chr(_c).lower()) if _c < 128 else _c
_TABLE = _CLASS.tobytes()


def license_words(text: str | None) -> bytes:
    """Lower-cased (A-Z only) runs of letters, digits and non-ASCII characters, one space between them."""
    return b" ".join((text or "").encode("utf-8", "surrogatepass").translate(_TABLE).split())


def grams(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, word position, hash, second hash) of all grams, and words per text."""
    words = Words(texts)
    h = word_hashes(words)
    n = np.maximum(words.count - GRAM + 1, 0)
    base = np.cumsum(n) - n
    at = np.arange(int(n.sum())) - np.repeat(base, n)
    k = at + np.repeat(words.first, n)
    with np.errstate(over="ignore"):
        a, b = h[k] if len(k) else h[:0], h[k + 1] if len(k) else h[:0]
        one = mixed(a * np.uint64(0x9E3779B97F4A7C15) + b)
        two = mixed(a + b * np.uint64(0xC2B2AE3D27D4EB4F) + np.uint64(1))
    return np.repeat(np.arange(len(texts)), n), at, one.view(np.int64), two.view(np.int64), words.count


def template_grams(phrases: dict[str, str]) -> list[tuple]:
    """(template, label, words of the template, position, hash, second hash)."""
    out = []
    for t, (phrase, label) in enumerate(phrases.items()):
        _, at, one, two, n = grams([license_words(phrase)])
        out += [(t, label, int(n[0]), int(p), int(a), int(b)) for p, a, b in zip(at, one, two)]
    return out


def gram_rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Every gram of every text as (id, key, pos, h, g), and one row with pos
    -1 and h ``_MARK`` per text that holds its number of words in g."""
    schema = "id long, key long, pos int, h long, g long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, keys = batch.column("id"), batch.column("key")
            texts = [license_words(t) for t in batch.column("text").to_pylist()]
            for a, z in in_chunks(texts):
                text, at, one, two, count = grams(texts[a:z])
                m = z - a
                which = pa.array(np.concatenate((np.arange(m), text)) + a, pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.take(which),
                        keys.take(which),
                        pa.array(np.concatenate((np.full(m, -1), at)).astype(np.int32)),
                        pa.array(np.concatenate((np.full(m, _MARK, np.int64), one))),
                        pa.array(np.concatenate((count.astype(np.int64), two))),
                    ],
                    names=["id", "key", "pos", "h", "g"],
                )

    own = docs.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(F.lit(5), F.coalesce(F.col(text_col), F.lit(""))).alias("key"), F.col(text_col).alias("text"))
    return own.mapInArrow(run, schema)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", base: dict[str, str] = BASE, templates: dict[str, str] = TEMPLATES, min_cover: float = 0.7, max_shift: int = 2) -> tuple[DataFrame, DataFrame]:
    """(texts, spans).

    texts: (id, key, copies, n_words), one row for each id and text.
    spans: (id, key, template, label, is_base, start, words, score), one row a
    verified span.  A base phrase counts only if it is whole and consecutive;
    another template counts from ``min_cover`` of its grams on: a diagonal that
    reaches it is a span with what diagonals at most ``max_shift`` words off
    add, and where none does, the diagonals from one on to ``2 * max_shift``
    words further are taken together, so no span is longer than that.  A null text
    has no words.
    """
    spark = docs.sparkSession
    known = template_grams(base | templates)
    mark = (-1, "", 0, -1, _MARK, None, False)
    t = spark.createDataFrame([mark, *[(*r, r[0] < len(base)) for r in known]], "template int, label string, size int, tpos int, th long, tg long, is_base boolean")
    voted = gram_rows(docs, id_col, text_col).join(F.broadcast(t), F.col("h") == F.col("th"))  # the templates are fixed
    voted = voted.filter((F.col("pos") == -1) | (F.col("g") == F.col("tg")))
    voted = voted.select("id", "key", "template", (F.col("pos") - F.col("tpos")).alias("diagonal"), "tpos", F.when(F.col("template") == -1, F.col("g")).alias("n_words"))
    hits = written(voted.groupBy("id", "key", "template", "diagonal").agg(F.collect_set("tpos").alias("places"), F.max("n_words").alias("n_words"), F.count("*").alias("votes")), "votes")
    texts = hits.filter("template = -1").select("id", "key", F.col("votes").alias("copies"), "n_words")
    facts = t.select("template", "label", "size", "is_base").distinct()
    found = hits.filter("template >= 0").select("id", "key", "template", "diagonal", "places").join(F.broadcast(facts), "template")
    whole = found.filter("is_base").filter(F.size("places") == F.col("size") - GRAM + 1)
    exact = whole.select("id", "key", "template", "label", "is_base", F.col("diagonal").cast("long").alias("start"), F.col("size").alias("words"), F.lit(1.0).alias("score"))
    spread = 2 * max_shift
    near = found.filter(~F.col("is_base")).withColumn("grams", F.col("size") - GRAM + 1)
    line = Window.partitionBy("id", "key", "template").orderBy("diagonal")
    alone = F.size("places") / F.col("grams")
    # all of a template on one diagonal is a span by itself; most of it takes in what its neighbours add
    reach = {"own": line.rangeBetween(0, 0), "near": line.rangeBetween(-max_shift, max_shift), "ahead": line.rangeBetween(0, spread)}
    span = {
        n: F.struct(
            (F.size(F.array_distinct(F.flatten(F.collect_list("places").over(w)))) / F.col("grams")).alias("score"),
            F.min(F.col("diagonal") + F.array_min("places")).over(w).alias("start"),
            F.max(F.col("diagonal") + F.array_max("places") + GRAM).over(w).alias("stop"),
        )
        for n, w in reach.items()
    }
    near = near.withColumns({"alone": alone, "around": F.max((alone >= min_cover).cast("int")).over(line.rangeBetween(-spread, spread)) == 1, **span})
    own = near.filter(F.col("alone") >= min_cover).select("id", "key", "template", "label", F.when(F.col("alone") >= 1, F.col("own")).otherwise(F.col("near")).alias("s"))
    # of windows that overlap, the first that reaches the share is the span
    merged = near.filter(~F.col("around") & (F.col("ahead.score") >= min_cover)).withColumn("before", F.lag("diagonal").over(line))
    merged = merged.filter(F.coalesce(F.col("diagonal") - F.col("before") > spread, F.lit(True)))
    loose = own.unionByName(merged.select("id", "key", "template", "label", F.col("ahead").alias("s")))
    loose = loose.select("id", "key", "template", "label", F.lit(False).alias("is_base"), F.col("s.start").cast("long").alias("start"), (F.col("s.stop") - F.col("s.start")).cast("int").alias("words"), F.col("s.score").alias("score"))
    return texts, exact.unionByName(loose)


def license_labels(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """Per row: id, n_words, n_base, first_word, last_word, base_labels,
    labels, score.  Rows repeated come out repeated."""
    texts, spans = scan(docs, id_col, text_col, **options)
    based = F.col("is_base")
    joined = lambda c: F.array_join(F.sort_array(F.collect_set(c)), ",")
    own = spans.groupBy("id", "key").agg(
        F.sum(F.when(based, 1).otherwise(0)).cast("long").alias("n_base"),
        F.min(F.when(based, F.col("start"))).alias("first_word"),
        F.max(F.when(based, F.col("start"))).alias("last_word"),
        joined(F.when(based, F.col("label"))).alias("base_labels"),
        joined("label").alias("labels"),
        F.max("score").alias("score"),
    )
    t, s = texts.alias("t"), own.alias("s")
    both = t.join(s, F.col("t.id").eqNullSafe(F.col("s.id")) & (F.col("t.key") == F.col("s.key")), "left")
    none = F.lit("")
    out = both.select(
        F.col("t.id").alias(id_col), "t.n_words", F.coalesce("s.n_base", F.lit(0)).alias("n_base"), "s.first_word", "s.last_word",
        F.coalesce("s.base_labels", none).alias("base_labels"), F.coalesce("s.labels", none).alias("labels"), F.coalesce("s.score", F.lit(0.0)).alias("score"), "t.copies",
    )
    return out.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).drop("copy", "copies")
