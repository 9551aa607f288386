"""License scan by diagonal voting.

All word k-grams of all texts are hashed in Arrow batches (a polynomial prefix hash over bytes, so that a
gram's hash is one subtraction and one product); k is ``LONG_GRAM`` for whole license texts and notices and ``GRAM`` for
phrases of at most ``SHORT`` words. Grams whose hash is that of some template gram leave the
scan, with their position and words; the set of template hashes is fixed by the templates, not by the data. They are
joined to template positions in Spark, compared word for word, and vote for their offset diagonal (text position minus
template position). Neighbouring diagonals that touch are merged: words added to or left out of a license move it by
a few diagonals. A merged run's parts stand in the order of the template and do not overlap in it; its score is the share of the template's
grams that it verifies. Templates may have any length.

Null texts are empty. Rows are told apart by a number of their own, so repeated rows and null or repeated ids
each keep their own result. A table of no rows gives none.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from incidence_engine.llm.common import table, text_or_empty, written
from incidence_engine.shipping import ship_package

# The base phrases and their labels.
BASE = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}
# Opening sentences of public licenses, in the words of this module, and their labels.
NOTICES = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction": "mit",
    "you may not use this file except in compliance with the license you may obtain a copy of the license at": "apache",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation": "gpl",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted": "isc",
    "this is free and unencumbered software released into the public domain": "unlicense",
    "this source code form is subject to the terms of the mozilla public license": "mpl",
    "this work is licensed under a creative commons attribution": "cc-by",
    "licensed under cc by nc": "cc-by-nc",
    "licensed under cc by sa": "cc-by-sa",
    "licensed under cc by nd": "cc-by-nd",
    "released under the mit license": "mit",
    "licensed under the apache license version 2 0": "apache-2.0",
    "licensed under the gnu general public license version 3": "gpl-3.0",
    "licensed under the gnu general public license version 2": "gpl-2.0",
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license version 2 0": "mpl",
    "bsd license": "bsd",
}
# Texts of public licenses, in lower-case words, and their labels.
TEXTS = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction "
    "including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is "
    "furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software "
    "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and "
    "noninfringement in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from "
    "out of or in connection with the software or the use or other dealings in the software": "mit",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice "
    "appear in all copies the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness "
    "in no event shall the author be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action "
    "of contract negligence or other tortious action arising out of or in connection with the use or performance of this software": "isc",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the "
    "above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the "
    "following disclaimer in the documentation and or other materials provided with the distribution": "bsd",
}
GRAM, LONG_GRAM, SHORT = 2, 4, 10


@dataclass(frozen=True)
class Template:
    words: tuple[str, ...]
    label: str
    base: bool

    @property
    def gram(self) -> int:
        return GRAM if self.base or len(self.words) <= SHORT else LONG_GRAM


def templates() -> list[Template]:
    base = [Template(tuple(phrase.split()), label, True) for phrase, label in BASE.items()]
    return base + [Template(tuple(text.split()), label, False) for text, label in (NOTICES | TEXTS).items()]


_ODD = 0x9E3779B97F4A7C15
_powers: list = []


def _tables(n: int):
    """Powers of the multiplier and of its inverse modulo 2**64, for texts of up to n bytes."""
    import numpy as np

    if not _powers or len(_powers[0]) < n + 1:
        size = max(n + 1, 1 << 17)
        inverse = pow(_ODD, -1, 1 << 64)
        for base in (_ODD, inverse):
            column = np.full(size, base, dtype=np.uint64)
            column[0] = 1
            _powers.append(np.multiply.accumulate(column))
        del _powers[:-2]
    return _powers[-2], _powers[-1]


_WORD = bytes(1 if 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 else 0 for b in range(256))


def grams(text: str, *ks: int):
    """(lower-cased bytes, word starts, word ends, hashes of all k-grams for each k)."""
    import numpy as np

    raw = text.encode("utf-8", "surrogatepass").lower()  # A-Z only
    data = np.frombuffer(raw, dtype=np.uint8)
    inside = np.zeros(len(data) + 2, dtype=np.int8)
    inside[1:-1] = np.frombuffer(_WORD, dtype=np.uint8)[data]
    edges = np.flatnonzero(np.diff(inside))
    starts, ends = edges[::2], edges[1::2]
    if not len(starts):
        return raw, starts, ends, *[np.empty(0, dtype=np.uint64) for _ in ks]
    power, inverse = _tables(len(data) + 1)
    prefix = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * power[: len(data)], out=prefix[1:])
    word = (prefix[ends] - prefix[starts]) * inverse[starts]
    out = []
    for k in ks:
        n = max(len(starts) - k + 1, 0)
        rolled = np.zeros(n, dtype=np.uint64)
        for i in range(k if n else 0):
            rolled = rolled * np.uint64(0xD6E8FEB86659FD93) + word[i : i + n]
        out.append(rolled)
    return raw, starts, ends, *out


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", known: list[Template] | None = None,
         band: int = 3, coverage: float = 0.75) -> tuple[DataFrame, DataFrame]:
    """(texts, spans).

    texts: (row, key, n_words), one row per row of ``docs``. spans: (row, template, label, base, first, last, score),
    one for each merged run of diagonals whose score reaches ``coverage`` (templates of at most ``SHORT`` words and base
    phrases: 1, as a single word tells short ones apart); first and last count words from 0, last exclusive.
    """
    spark = docs.sparkSession
    ship_package(spark)
    known = known or templates()
    wanted: list[tuple] = []
    for number, template in enumerate(known):
        k = template.gram
        hashes = grams(" ".join(template.words), k)[3]
        for at, value in enumerate(hashes.tolist()):
            signed = value - (1 << 64) if value >> 63 else value
            wanted.append((signed, k, number, at, " ".join(template.words[at : at + k])))
    sizes = sorted({t.gram for t in known})
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa
        from pyspark import TaskContext

        sought = [np.array(sorted({w[0] % (1 << 64) for w in wanted if w[1] == k}), dtype=np.uint64) for k in sizes]
        number = TaskContext.get().partitionId() << 33
        hit = pa.list_(pa.struct([("pos", pa.int64()), ("k", pa.int32()), ("hash", pa.int64()), ("gram", pa.string())]))
        for batch in batches:
            counts, hits = [], []
            for body in batch.column(1):
                raw, starts, ends, *every = grams(body.as_py(), *sizes)
                counts.append(len(starts))
                own = []
                for k, known_hashes, rolled in zip(sizes, sought, every):
                    slot = np.searchsorted(known_hashes, rolled)
                    at = np.flatnonzero(known_hashes[np.minimum(slot, len(known_hashes) - 1)] == rolled)
                    own += [
                        {
                            "pos": int(p),
                            "k": k,
                            "hash": int(rolled[p].astype(np.int64)),
                            "gram": b" ".join(raw[starts[q] : ends[q]] for q in range(p, p + k)).decode("utf-8", "replace"),
                        }
                        for p in at
                    ]
                hits.append(own)
            rows = np.arange(number, number + batch.num_rows)
            number += batch.num_rows
            yield pa.RecordBatch.from_arrays(
                [pa.array(rows), batch.column(0), pa.array(counts, type=pa.int64()), pa.array(hits, type=hit)],
                names=["row", key, "n_words", "hits"],
            )

    found = written(
        docs.select(F.col(key), text_or_empty(text).alias("__text")).mapInArrow(
            run, f"row long, `{key}` {kind}, n_words long, hits array<struct<pos:long,k:int,hash:long,gram:string>>"
        ),
        "grams",
    )
    positions = spark.createDataFrame(wanted, "hash long, k int, template int, at long, gram string")
    hits = found.where(F.size("hits") > 0).select("row", F.explode("hits").alias("h")).select("row", "h.*")
    # templates are constants of this module: a few hundred rows whatever the input
    joined = hits.join(F.broadcast(positions.withColumnRenamed("gram", "__g")), ["hash", "k"]).where("gram = __g")
    # a place of the text and one of the template meet once on their diagonal, so votes count grams
    votes = joined.groupBy("row", "template", (F.col("pos") - F.col("at")).alias("diagonal")).agg(
        F.min("pos").alias("first"), F.max("pos").alias("last"), F.min("at").alias("low"), F.max("at").alias("high"), F.count(F.lit(1)).alias("seen")
    )
    # one place of a template: runs of touching neighbour diagonals, in text order
    place = Window.partitionBy("row", "template").orderBy("first", "diagonal")
    before = [F.lag(c).over(place) for c in ("diagonal", "last", "high")]
    facts = spark.createDataFrame(
        [(i, len(t.words) - t.gram + 1, t.gram, len(t.words) <= SHORT, t.label, t.base) for i, t in enumerate(known)],
        "template int, grams int, k int, short boolean, label string, base boolean",
    )
    # only gapped or shifted runs join: a complete run is a place of its own
    sized = votes.join(F.broadcast(facts), "template")
    sized = sized.withColumn("whole", F.col("seen") == F.col("grams"))
    apart = (
        before[0].isNull()
        | F.col("whole")
        | F.col("base")  # a base phrase stands in one piece or not at all
        | F.lag("whole").over(place)
        | (F.abs(F.col("diagonal") - before[0]) > band)
        | (F.col("first") - before[1] > band + F.col("k"))
        | (F.col("low") <= before[2])  # not in the order of the template
    )
    runs = sized.withColumn("__new", F.when(apart, 1).otherwise(0)).withColumn("place", F.sum("__new").over(place))
    spans = runs.groupBy("row", "template", "place", "grams", "k", "short", "label", "base").agg(
        F.min("first").alias("first"), F.max("last").alias("__last"), F.sum("seen").alias("seen")
    )
    spans = spans.withColumn("last", F.col("__last") + F.col("k")).withColumn("score", (F.col("seen") / F.col("grams")).cast("double"))
    spans = spans.where(F.when(F.col("base") | F.col("short"), F.col("score") == 1.0).otherwise(F.col("score") >= coverage))
    spans = spans.select("row", "template", "label", "base", "first", "last", "score")
    return found.select("row", key, "n_words"), spans


def licenses_of_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op6: license phrases and labels of every document."""
    texts, spans = scan(table(spark, sf_dir, "documents"))
    base = F.col("base")
    found = spans.groupBy("row").agg(
        F.count_if(base).alias("n_base"),
        F.min(F.when(base, F.col("first"))).alias("first_word"),
        F.max(F.when(base, F.col("first"))).alias("last_word"),
        F.array_join(F.array_sort(F.collect_set(F.when(base, F.col("label")))), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.collect_set("label")), ",").alias("labels"),
        F.max("score").alias("score"),
    )
    return texts.join(found, "row", "left").select(
        "doc_id",
        "n_words",
        F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"),
        "first_word",
        "last_word",
        F.coalesce("base_labels", F.lit("")).alias("base_labels"),
        F.coalesce("labels", F.lit("")).alias("labels"),
        F.coalesce("score", F.lit(0.0)).alias("score"),
    )
