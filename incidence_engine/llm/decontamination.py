"""Benchmark decontamination by template windows, in DataFrame expressions only.

Texts become templates: numbers, names (capitalised words inside a sentence) and units that follow a number turn into
typed placeholders, one token for one token, so that token i of the template is token i of the text. All
windows of ``window`` template tokens are hashed and joined to the windows of the benchmark: a question whose numbers,
names or units were changed still has the same windows. Slot consistency then separates a re-parameterised
question from a mere look-alike: where the benchmark repeats a value, the document must repeat its own. That is judged for each occurrence
of an item in a document, because two copies with different values would contradict each other: for hits on one diagonal (place in
the document minus place in the item), for neighbouring diagonals together (words were put in or left out) and for all hits
together. One consistent occurrence is a leak.

The scan emits one (position, hash) row for each token and nothing else; texts are read again only for the documents
that a window hit. The benchmark's windows are broadcast when they are at most ``broadcast_rows`` rows, else joined
by shuffle. A document is identified by its id and the hash of its text, so null and repeated ids are safe: rows with both
equal are the same document and share one result. Null and empty texts have no window and match nothing; a text of fewer
tokens than a window is one window of its own length.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from incidence_engine.llm.common import small_side, table, text_or_empty, written

NUMBER, NAME, UNIT = "\ue000", "\ue001", "\ue002"  # private-use characters
# Units that follow a number.
UNITS = (
    "km", "m", "cm", "mm", "mi", "mile", "miles", "ft", "feet", "foot", "in", "inch", "inches", "yd", "yards",
    "kg", "g", "mg", "t", "lb", "lbs", "oz", "pounds", "grams", "l", "ml", "liter", "liters", "litre", "litres", "gallons",
    "s", "sec", "second", "seconds", "min", "minute", "minutes", "h", "hr", "hour", "hours", "day", "days", "week", "weeks",
    "month", "months", "year", "years", "percent", "degrees", "dollar", "dollars", "euro", "euros", "cent", "cents",
    "usd", "eur", "mph", "kmh", "hz", "khz", "mhz", "ghz", "kb", "mb", "gb", "tb", "w", "kw", "v", "a", "j", "kj", "n", "pa",
)


@dataclass(frozen=True)
class Rules:
    """When a document counts as a leak of an item: at least ``least`` of its windows and the share ``coverage`` of them;
    at most the share ``conflicts`` of the item's repeated slot values may map to several values. Diagonals up to ``shift`` apart are neighbours."""

    window: int = 6
    coverage: float = 0.3
    least: int = 2
    conflicts: float = 0.25
    broadcast_rows: int = 500_000
    shift: int = 3


_BREAK = r"[^\p{L}\p{N}\x{E000}-\x{E002}]+"


def template(text: Column) -> Column:
    """Template tokens of a text, aligned with :func:`values`."""
    out = F.regexp_replace(text, r"(?<=[\p{Ll}\p{N},;] )\p{Lu}\p{Ll}+(?![\p{L}\p{N}])", NAME)
    out = F.regexp_replace(F.lower(out), r"\p{Nd}+", NUMBER)
    out = F.regexp_replace(out, f"(?<={NUMBER} )(?:{'|'.join(UNITS)})(?![\\p{{L}}\\p{{N}}])", UNIT)
    return F.filter(F.split(out, _BREAK, -1), lambda t: t != "")


def values(text: Column) -> Column:
    """The text's own tokens in lower case."""
    return F.filter(F.split(F.lower(text), _BREAK, -1), lambda t: t != "")


def window_hashes(tokens: Column, window: int) -> Column:
    """array<long>: hash of each window of ``tokens``; one for a shorter list, none for an empty one."""
    last = F.greatest(F.size(tokens) - window + 1, F.lit(1))
    some = F.transform(F.sequence(F.lit(1), last), lambda i: F.xxhash64(F.slice(tokens, i, window)))
    return F.when(F.size(tokens) > 0, some).otherwise(F.array().cast("array<bigint>"))


def text_key(text: str = "text") -> Column:
    return F.xxhash64(text_or_empty(text))


def benchmark_windows(items: DataFrame, window: int, item: str = "item_id", text: str = "text") -> DataFrame:
    """(item, hash, at, windows, slots): slots are (offset in the window, value) of its placeholders."""
    body = text_or_empty(text)
    tokens = items.select(F.col(item).alias("item"), template(body).alias("t"), values(body).alias("v"))
    listed = tokens.select("item", "t", "v", window_hashes(F.col("t"), window).alias("h"))
    rows = listed.select("item", "t", "v", F.size("h").alias("windows"), F.posexplode_outer("h").alias("at", "hash")).where("hash is not null")
    inside = F.arrays_zip(
        F.sequence(F.lit(0), F.size(F.slice("t", F.col("at") + 1, window)) - 1).alias("o"),
        F.slice("t", F.col("at") + 1, window).alias("t"),
        F.slice("v", F.col("at") + 1, window).alias("v"),
    )
    rows = rows.withColumn("inside", inside)
    slots = F.filter("inside", lambda x: x["t"].rlike(f"[{NUMBER}{NAME}{UNIT}]"))
    return rows.select(
        "item", "hash", "at", "windows", F.transform(slots, lambda x: F.struct(x["o"].alias("o"), x["v"].alias("v"))).alias("slots")
    ).distinct()


def with_occurrences(hits: DataFrame, shift: int) -> DataFrame:
    """The hits, once for each occurrence they may belong to: occurrence is (0, 0) for all of the document and item, (1, n) for
    the n-th run of neighbouring diagonals, (2, d) for the diagonal d. Hits of a single diagonal are one occurrence."""
    same = Window.partitionBy("__id", "__key", "item")
    line = F.col("pos") - F.col("at")
    hits = hits.withColumn("__line", line).withColumn("__one", F.min(line).over(same) == F.max(line).over(same))
    step = F.col("__line") - F.lag("__line").over(same.orderBy("__line"))
    hits = hits.withColumn("__step", (F.coalesce(step, F.lit(0)) > shift).cast("int"))
    hits = hits.withColumn("__run", F.sum("__step").over(same.orderBy("__line").rowsBetween(Window.unboundedPreceding, 0)))

    def named(level: int, number: Column) -> Column:
        return F.struct(F.lit(level).alias("level"), number.cast("long").alias("number"))

    every = named(0, F.lit(0))
    some = F.when(F.col("__one"), F.array(every)).otherwise(F.array(every, named(1, F.col("__run")), named(2, F.col("__line"))))
    return hits.withColumn("occurrence", F.explode(some)).drop("__line", "__one", "__step", "__run")


def leaks(docs: DataFrame, items: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id",
          item_text: str = "text", rules: Rules | None = None) -> DataFrame:
    """(key, text_key, item, windows, item_windows, coverage, slots, changed, conflicts), one row for each leak.

    windows: distinct windows of the item that the document holds, of its fullest consistent occurrence if all together contradict
    each other; the other counts are of the same occurrence. slots: placeholders in them; changed: those whose value differs;
    conflicts: values of the item that map to several values. Other columns of either table are ignored.
    """
    rules = rules or Rules()
    w = rules.window
    known = written(benchmark_windows(items, w, item, item_text), "benchmark")
    small = known.count() <= rules.broadcast_rows
    body = text_or_empty(text)
    tokens = docs.select(F.col(key).alias("__id"), text_key(text).alias("__key"), template(body).alias("t"))
    hashes = tokens.select("__id", "__key", window_hashes(F.col("t"), w).alias("h"))
    # the outer form: for the inner one a test of the array's size is pushed down, which repeats the tokenising per window
    rows = hashes.select("__id", "__key", F.posexplode_outer("h").alias("pos", "hash"))
    hits = rows.join(F.broadcast(known) if small else known, "hash")
    # identical rows of the same document would count twice: distinct places only
    hits = written(hits.select("__id", "__key", "pos", "item", "at", "windows", "slots"), "hits")
    hits = written(with_occurrences(hits, rules.shift), "occurrences")
    doc = ["__id", "__key"]
    voted = hits.groupBy(*doc, "item", "occurrence", "at").agg(F.first("windows").alias("item_windows"))
    voted = voted.groupBy(*doc, "item", "occurrence").agg(F.count(F.lit(1)).alias("windows"), F.max("item_windows").alias("item_windows"))
    voted = voted.withColumn("coverage", F.col("windows") / F.col("item_windows"))
    enough = F.least(F.lit(rules.least), F.col("item_windows"))
    voted = voted.where((F.col("windows") >= enough) & (F.col("coverage") >= rules.coverage))

    places = hits.where(F.size("slots") > 0).select(*doc, "item", "occurrence", "pos", "at", F.explode("slots").alias("s"))
    places = places.select(
        *doc, "item", "occurrence", (F.col("at") + F.col("s.o")).alias("slot"), (F.col("pos") + F.col("s.o")).alias("place"), F.col("s.v").alias("own")
    ).distinct()
    wanted = small_side(written(places.select(*doc).distinct(), "slotted"))
    same = F.col("a.__id").eqNullSafe(F.col("b.__id")) & (F.col("a.__key") == F.col("b.__key"))
    again = docs.select(F.col(key).alias("__id"), text_key(text).alias("__key"), body.alias("__text")).alias("a")
    again = again.join(wanted.alias("b"), same, "left_semi")
    told = again.select("__id", "__key", F.posexplode_outer(values(F.col("__text"))).alias("place", "value")).distinct()
    same = same & (F.col("a.place") == F.col("b.place"))
    paired = places.alias("a").join(told.alias("b"), same).select("a.__id", "a.__key", "item", "occurrence", "slot", "own", "value")
    mapped = paired.groupBy(*doc, "item", "occurrence", "own").agg(
        F.count_distinct("slot").alias("slots"),
        F.count_distinct(F.when(F.col("own") != F.col("value"), F.col("slot"))).alias("changed"),
        F.count_distinct("value").alias("images"),
    )
    judged = mapped.groupBy(*doc, "item", "occurrence").agg(
        F.sum("slots").alias("slots"),
        F.sum("changed").alias("changed"),
        F.count_if(F.col("images") > 1).alias("conflicts"),
        F.count(F.lit(1)).alias("__values"),
    )
    same = F.col("a.__id").eqNullSafe(F.col("b.__id")) & (F.col("a.__key") == F.col("b.__key"))
    same = same & F.col("a.item").eqNullSafe(F.col("b.item")) & (F.col("a.occurrence") == F.col("b.occurrence"))
    both = voted.alias("a").join(judged.alias("b"), same, "left")
    zero = F.lit(0).cast("long")
    consistent = F.coalesce(F.col("conflicts") <= rules.conflicts * F.col("__values"), F.lit(True))
    told = both.where(consistent).select(
        "a.__id",
        "a.__key",
        "a.item",
        # all together first, then the fullest
        (F.col("a.occurrence.level") > 0).alias("__part"),
        (-F.col("windows")).alias("__less"),
        "a.occurrence",
        "windows",
        F.col("item_windows").cast("long").alias("item_windows"),
        "coverage",
        *[F.coalesce(c, zero).alias(c) for c in ("slots", "changed", "conflicts")],
    )
    shown = ["windows", "item_windows", "coverage", "slots", "changed", "conflicts"]
    order = ["__part", "__less", "conflicts", "changed", "occurrence"]
    best = told.groupBy("__id", "__key", "item").agg(F.min(F.struct(*order, *[c for c in shown if c not in order])).alias("best"))
    return best.select(
        F.col("__id").alias(key), F.col("__key").alias("text_key"), F.col("item").alias(item), *[F.col(f"best.{c}").alias(c) for c in shown]
    )


def decontaminate(docs: DataFrame, items: DataFrame, rules: Rules | None = None) -> DataFrame:
    """``docs`` (doc_id, text, ...) without the documents that leak an item; columns are unchanged."""
    found = leaks(docs, items, rules=rules).select(F.col("doc_id").alias("__id"), F.col("text_key").alias("__key")).distinct()
    same = F.col("doc_id").eqNullSafe(F.col("__id")) & (text_key() == F.col("__key"))
    return docs.join(small_side(written(found, "leaks")), same, "left_anti")


def leaked_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op4: the documents that hold benchmark items, exact or re-parameterised."""
    found = leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    exact = F.when(F.col("changed") == 0, "exact").otherwise("reparameterised")
    return found.withColumn("kind", exact).drop("text_key")
