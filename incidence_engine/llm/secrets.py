"""Secret scan: keyword and key-shape patterns, plus windowed entropy of candidate strings.

Everything is a DataFrame expression over one row: no shuffle, no Python, whole texts.

Positions. A pattern's matches and the gaps between them (``regexp_extract_all`` and ``split`` with the
same pattern see the same matches) are zipped; running sums of their lengths in code points give
start and end. This is done only in rows that a cheap test lets through. Running sums and maxima are taken block by block
(a fold that appends to a list copies the list at each step), and overlaps follow from running maxima over sorted spans, so the
work follows the length of a text however many matches it has.

Entropy. A candidate is a maximal run of token characters with a digit. A window of ``WIDTH``
characters slides over it; the counts per character, packed into a few integers, are updated by the one that enters and the one
that leaves, and with them the sum S of c * log2 c, from which the window's entropy is
log2(WIDTH) - S / WIDTH. A candidate is reported when its best window reaches the threshold of its
character class and no allow-list rule names it.

Nulls are empty texts; an empty text has no span. Repeated rows get repeated results.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.llm.common import table, text_or_empty

# The base patterns, their order, and the length a match needs.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"  # the runs of AKIA[A-Z0-9]+ with 20 characters or more
HEX = r"[0-9a-f]{24,}"  # the runs of [0-9a-f]+ with 24 characters or more
ASSIGN_LEAST = 6
KINDS = ("assign", "access", "hex", "entropy_hex", "entropy_mixed", "entropy_single")

CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"
ALPHABET = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz+/_=-"
WIDTH = 20
COUNT_BITS, PACKED = 5, 12  # a window's counts fit five bits, twelve of them a long
BLOCK = 128


@dataclass(frozen=True)
class Rules:
    """Thresholds in bits for a window of ``WIDTH`` characters, and what is never reported.

    ``least_run``: a candidate without an unbroken alphanumeric run of this length is a path or a
    slug. ``placeholders``: a pattern (case is ignored) of strings that documentation uses.
    """

    hex_bits: float = 2.9
    mixed_bits: float = 3.6
    single_bits: float = 3.4
    least_run: int = 16
    placeholders: str = "example|sample|dummy|placeholder|xxxx|0123456789|abcdefgh|deadbeef|qwerty"
    extra_allowed: tuple[str, ...] = field(default=())


def _matches(text: Column, pattern: str, keep) -> Column:
    """array<struct<start, end, s>> of the matches m (with group 2 in ``g``) for which keep(m, g)."""
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    second = F.regexp_extract_all(text, F.lit(pattern), F.lit(2)) if pattern == ASSIGN else whole
    zipped = F.zip_with(
        F.split(text, pattern, -1),
        F.zip_with(whole, second, lambda m, g: F.struct(m.alias("m"), g.alias("g"))),
        lambda gap, x: F.struct(
            F.char_length(gap).alias("gap"), F.char_length(x["m"]).alias("len"), x["m"].alias("m"), x["g"].alias("g")
        ),
    )

    def placed(z: Column) -> Column:
        before = _before(F.transform(z, lambda x: x["gap"] + F.coalesce(x["len"], F.lit(0))), lambda a, b: a + b, F.lit(0))
        every = F.zip_with(
            z, before, lambda x, at: F.struct((at + x["gap"]).alias("start"), (at + x["gap"] + x["len"]).alias("end"), x["m"].alias("m"), x["g"].alias("g"))
        )
        kept = F.filter(every, lambda x: x["m"].isNotNull() & keep(x["m"], x["g"]))
        return F.transform(kept, lambda x: F.struct(x["start"], x["end"], x["m"].alias("s")))

    return _bound(zipped, placed)


def _bound(value: Column, use) -> Column:
    """``use(value)`` with the value computed once."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def _before(items: Column, combine, zero: Column, levels: int = 2) -> Column:
    """For each element of an array the combination of all earlier ones: inside its block of ``BLOCK``, and of the blocks before."""

    def run(v: Column) -> Column:
        if not levels:
            return F.transform(v, lambda x, i: F.aggregate(F.slice(v, F.lit(1), i), zero, combine))
        start = lambda i: F.floor(i / BLOCK).cast("int")
        numbers = F.sequence(F.lit(0), start(F.size(v) - 1))
        blocks = F.transform(numbers, lambda b: F.aggregate(F.slice(v, b * BLOCK + 1, F.lit(BLOCK)), zero, combine))

        def joined(above: Column) -> Column:
            own = lambda x, i: combine(
                F.get(above, start(i)), F.aggregate(F.slice(v, start(i) * BLOCK + 1, i % BLOCK), zero, combine)
            )
            return F.transform(v, own)

        return F.when(F.size(v) > 0, _bound(_before(blocks, combine, zero, levels - 1), joined)).otherwise(v)

    return _bound(items, run)


def _spans(text: Column, test: Column, pattern: str, keep=None) -> Column:
    keep = keep or (lambda m, g: F.lit(True))
    return F.when(test, _matches(text, pattern, keep)).otherwise(
        F.array().cast("array<struct<start:int,end:int,s:string>>")
    )


def best_entropy(s: Column, width: int = WIDTH) -> Column:
    """Largest Shannon entropy (bits) of a window of ``width`` characters of ``s``; -1 if shorter."""
    ids = F.transform(F.split(s, ""), lambda c: F.instr(F.lit(ALPHABET), c))
    ids = F.filter(ids, lambda i: i > 0)
    leaving = F.concat(F.array_repeat(F.lit(0), width), ids)
    moves = F.filter(
        F.zip_with(ids, leaving, lambda a, b: F.struct(a.alias("a"), b.alias("b"))), lambda x: x["a"].isNotNull()
    )
    weight = F.array(*[F.lit(c * math.log2(c) if c else 0.0) for c in range(width + 2)])
    unit = F.array(*[F.lit(1 << COUNT_BITS * i).cast("long") for i in range(PACKED)])
    longs = -(-(len(ALPHABET) + 1) // PACKED)

    def at(counts: Column, i: Column) -> Column:
        moved = F.call_function("shiftright", F.get(counts, F.floor(i / PACKED).cast("int")), i % PACKED * COUNT_BITS)
        return moved.bitwiseAND(F.lit((1 << COUNT_BITS) - 1)).cast("int")

    def step(state: Column, x: Column) -> Column:
        a, b, counts = x["a"], x["b"], state["counts"]
        more = at(counts, a)
        less = F.when(b > 0, at(counts, b)).otherwise(F.lit(0))
        grown = F.element_at(weight, more + 2) - F.element_at(weight, more + 1)
        shrunk = F.when(b > 0, F.element_at(weight, less + 1) - F.element_at(weight, F.greatest(less, F.lit(1)))).otherwise(
            F.lit(0.0)
        )
        total = F.when(a == b, state["sum"]).otherwise(state["sum"] + grown - shrunk)
        seen = state["seen"] + 1
        bits = F.when(seen >= width, F.lit(math.log2(width)) - total / F.lit(float(width))).otherwise(F.lit(-1.0))
        none = F.lit(0).cast("long")
        changed = F.transform(
            counts,
            lambda c, i: c
            + F.when(F.floor(a / PACKED) == i, F.get(unit, a % PACKED)).otherwise(none)
            - F.when((b > 0) & (F.floor(b / PACKED) == i), F.get(unit, b % PACKED)).otherwise(none),
        )
        return F.struct(
            changed.alias("counts"), total.alias("sum"), seen.alias("seen"), F.greatest(state["best"], bits).alias("best")
        )

    first = F.struct(
        F.array_repeat(F.lit(0).cast("long"), longs).alias("counts"),
        F.lit(0.0).alias("sum"),
        F.lit(0).alias("seen"),
        F.lit(-1.0).alias("best"),
    )
    return F.aggregate(moves, first, step, lambda state: state["best"])


def character_class(s: Column) -> Column:
    """entropy_hex, entropy_mixed (both cases and digits) or entropy_single."""
    return (
        F.when(s.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$"), F.lit("entropy_hex"))
        .when(s.rlike("[a-z]") & s.rlike("[A-Z]"), F.lit("entropy_mixed"))
        .otherwise(F.lit("entropy_single"))
    )


def _allowed(s: Column, rules: Rules) -> Column:
    out = ~s.rlike("[A-Za-z0-9+]{%d}" % rules.least_run) | F.lower(s).rlike(rules.placeholders)
    out = out | s.rlike(r"^[0-9+/_=-]+$")  # numbers, dates, rules of dashes
    return out | s.isin(*rules.extra_allowed) if rules.extra_allowed else out


def _apart(runs: Column, base: Column) -> Column:
    """The runs (disjoint, in order) that overlap no base span: none that begins before ends inside, and the next one begins behind."""
    far = (1 << 31) - 1

    def item(x: Column, is_base: int) -> Column:
        s = F.lit(None).cast("string") if is_base else x["s"]
        return F.struct(x["start"].cast("int").alias("start"), F.lit(is_base).alias("base"), x["end"].cast("int").alias("end"), s.alias("s"))

    def swept(v: Column) -> Column:
        ends = _before(F.transform(v, lambda x: F.when(x["base"] == 1, x["end"]).otherwise(F.lit(0))), lambda a, b: F.greatest(a, b), F.lit(0))
        starts = F.transform(F.reverse(v), lambda x: F.when(x["base"] == 1, x["start"]).otherwise(F.lit(far)))
        following = F.reverse(_before(starts, lambda a, b: F.least(a, b), F.lit(far)))
        told = F.zip_with(
            F.zip_with(v, ends, lambda x, e: F.struct(x.alias("x"), e.alias("top"))),
            following,
            lambda y, n: F.struct(y["x"].alias("x"), ((y["x"]["base"] == 0) & (y["top"] <= y["x"]["start"]) & (n >= y["x"]["end"])).alias("free")),
        )
        return F.transform(F.filter(told, lambda y: y["free"]), lambda y: F.struct(y["x"]["start"], y["x"]["end"], y["x"]["s"]))

    both = F.concat(F.transform(base, lambda x: item(x, 1)), F.transform(runs, lambda x: item(x, 0)))
    return _bound(F.sort_array(both), swept)


def scan(docs: DataFrame, text: str = "text", rules: Rules | None = None) -> DataFrame:
    """``docs`` plus ``secret_spans``: array<struct<start, rank, kind, end>>, in order of start, then rank.

    Offsets are code points, ends exclusive. An existing column of that name is replaced. Base kinds
    (assign, access, hex) are always reported; entropy kinds only outside base spans.
    """
    rules = rules or Rules()
    body = text_or_empty(text)
    marks = F.contains(body, F.lit("=")) | F.contains(body, F.lit(":"))
    assign = _spans(
        body,
        marks & body.rlike("[pPsStTaA](?i:assword|asswd|ecret|oken|pi_?key)[\"']?\\x20*[:=]"),
        ASSIGN,
        lambda m, g: F.char_length(g) >= ASSIGN_LEAST,
    )
    access = _spans(body, F.contains(body, F.lit("AKIA")), ACCESS)
    hexes = _spans(body, body.rlike(HEX), HEX)
    candidates = _spans(
        body,
        body.rlike(r"[0-9][A-Za-z0-9+/_=-]{10}|[A-Za-z0-9+/_=-]{10}[0-9]") & body.rlike(CANDIDATE),
        CANDIDATE,
        lambda m, g: m.rlike("[0-9]") & ~_allowed(m, rules),
    )
    names = {f"__{k}": v for k, v in (("assign", assign), ("access", access), ("hex", hexes), ("cand", candidates))}
    found = docs.withColumns(names)

    def plain(column: str, kind: str) -> Column:
        return F.transform(
            F.col(column),
            lambda x: F.struct(
                x["start"].cast("long").alias("start"),
                F.lit(KINDS.index(kind)).alias("rank"),
                F.lit(kind).alias("kind"),
                x["end"].cast("long").alias("end"),
            ),
        )

    base = F.concat(plain("__assign", "assign"), plain("__access", "access"), plain("__hex", "hex"))
    found = found.withColumn("__base", base)

    def reaches(x: Column) -> Column:
        bits, kind = x["bits"], x["kind"]
        return (
            ((kind == "entropy_hex") & (bits >= rules.hex_bits))
            | ((kind == "entropy_mixed") & (bits >= rules.mixed_bits))
            | ((kind == "entropy_single") & (bits >= rules.single_bits))
        )

    outside = F.when(F.size("__base") == 0, F.col("__cand")).otherwise(_apart(F.col("__cand"), F.col("__base")))
    scored = F.transform(
        outside,
        lambda x: F.struct(x["start"], x["end"], character_class(x["s"]).alias("kind"), best_entropy(x["s"]).alias("bits")),
    )
    added = F.transform(
        F.filter(scored, reaches),
        lambda x: F.struct(
            x["start"].cast("long").alias("start"),
            (F.lit(3) + F.instr(F.lit("hms"), F.substring(x["kind"], 9, 1)) - 1).alias("rank"),
            x["kind"].alias("kind"),
            x["end"].cast("long").alias("end"),
        ),
    )
    spans = F.when(
        (F.size("__base") > 0) | (F.size("__cand") > 0), F.sort_array(F.concat(F.col("__base"), added))
    ).otherwise(F.array().cast("array<struct<start:bigint,rank:int,kind:string,end:bigint>>"))
    return found.withColumn("secret_spans", spans).drop(*names, "__base")


def redact(docs: DataFrame, text: str = "text", rules: Rules | None = None, mask: str = "[secret]") -> DataFrame:
    """``docs`` with each span replaced by ``mask``; overlapping spans share one mask."""
    scanned = scan(docs, text, rules)
    body = text_or_empty(text)
    zero = F.lit(0).cast("long")

    def cut(x: Column) -> Column:
        """The text between the spans, in sections of ``BLOCK`` gaps: cutting a long text gap by gap would read it from its start each time."""
        spans = x["spans"]
        ends = _before(F.transform(spans, lambda y: y["end"]), lambda a, b: F.greatest(a, b), zero)
        gaps = F.zip_with(spans, ends, lambda y, e: F.struct(e.alias("from"), y["start"].alias("to")))
        # a span that begins inside an earlier one leaves no gap
        gaps = F.filter(gaps, lambda y: y["to"] >= y["from"])

        def sections(g: Column) -> Column:
            numbers = F.sequence(F.lit(0), F.floor((F.size(g) - 1) / BLOCK).cast("int"))

            def pieces(number: Column) -> Column:
                own = F.slice(g, number * BLOCK + 1, F.lit(BLOCK))
                low, high = F.get(own, F.lit(0))["from"], F.element_at(own, -1)["to"]
                section = F.struct(low.alias("low"), x["body"].substr((low + 1).cast("int"), (high - low).cast("int")).alias("s"))
                part = lambda z: F.transform(
                    own, lambda y: z["s"].substr((y["from"] - z["low"] + 1).cast("int"), (y["to"] - y["from"]).cast("int"))
                )
                return F.array_join(_bound(section, part), mask)

            return F.array_join(F.transform(numbers, pieces), mask)

        tail = F.array_max(F.transform(spans, lambda y: y["end"]))
        return F.concat(_bound(gaps, sections), F.lit(mask), x["body"].substr((tail + 1).cast("int"), F.char_length(x["body"])))

    clean = _bound(F.struct(body.alias("body"), F.col("secret_spans").alias("spans")), cut)
    return scanned.withColumn(
        text, F.when(F.size("secret_spans") > 0, clean).otherwise(F.col(text))
    ).drop("secret_spans")


def joined(spans: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")


def secrets_of_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op2: spans of secrets in every document."""
    scanned = scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
    spans = F.col("secret_spans")

    def number(rank: int) -> Column:
        return F.size(F.filter(spans, lambda x: x["rank"] == rank)).cast("long")

    return scanned.select(
        "doc_id",
        number(0).alias("n_assign"),
        number(1).alias("n_access"),
        number(2).alias("n_hex"),
        F.sha2(joined(F.filter(spans, lambda x: x["rank"] < 3)), 256).alias("base_sha256"),
        joined(spans).alias("spans"),
    )
