"""Masked pseudo-likelihood of documents by a bidirectional window network in numpy.

Every word is predicted from the two words on each side, itself hidden: a hidden layer adds one learned vector per context word, scaled by its
place, and an output tree gives the word's probability. A document's score is the sum of the conditional log-probabilities of its words.

No two words share a probability:

* two softmax layers (``CLASSES`` by ``MEMBERS``) choose a leaf; the most frequent words have a leaf of their own;
* the next words, in alphabetical order, are dealt over the other leaves, and a binary tree under each tells its words apart;
* the last leaf is for words outside the vocabulary, which are then spelled: each byte, and the end, has its share of the occurrences that follow
  the three bytes before it in such words (their hash picks one of ``SLOTS`` rows), so every word of any corpus has a probability.

The vocabulary holds the words that occur at least twice, at most ``VOCABULARY`` of them, and the more frequent ones if there are more: that is the
bound of the model. The tree's biases start from the counts, so training starts at the unigram model.

Everything is learned from all documents and gathered by shuffle, so it grows with the corpus:

1. all words are counted; what is brought to the driver is the vocabulary and the spelling table;
2. texts become numbers, written once;
3. trainers, as many as the corpus has words for (``SHARE`` words each, ``TRAINERS`` at least), learn from texts dealt to them by hash, in ``ROUNDS`` rounds of which
   each takes its own part of the texts; after a round, each row of the parameters is the mean of the trainers' changes, weighted by how often they
   met it. Dealing and order follow from keys and texts, not from how the table is cut into partitions, so the scores do as well;
4. one pass over the numbers scores the documents.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.llm.common import drop_written, table, text_or_empty, written
from incidence_engine.shipping import ship_package

SIDE = 2
PLACES = tuple(p for p in range(-SIDE, SIDE + 1) if p)
CLASSES = MEMBERS = 32
LEAVES = CLASSES * MEMBERS
DIRECT = 517  # words with a leaf of their own
BUCKETS = LEAVES - 1 - DIRECT
DEPTH = 7  # of the tree under a bucket, at most
VOCABULARY = DIRECT + (BUCKETS << DEPTH)  # numbers fit 16 bits
HIDDEN = 32
SLOTS = 4096
END = 256
SHARE, TRAINERS, ROUNDS = 4_000_000, 8, 2
DENSE = ("place", "hidden", "classes", "class_bias", "members", "member_bias")
SPARSE = ("embed", "nodes")
CHUNK = 512  # rows of a sparse parameter in one piece of an exchange


# words


def _blocks(batches: Iterator, column: int, most: int = 16 << 20) -> Iterator:
    """(table of rows, their texts) of about ``most`` bytes of text at a time, in the order of the rows; a longer text stands alone."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    held, size = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        ends = np.cumsum(pc.binary_length(batch.column(column)).to_numpy(zero_copy_only=False).astype(np.int64))
        start = 0
        while start < batch.num_rows:
            base = ends[start - 1] if start else 0
            end = max(int(np.searchsorted(ends, base + most - size, "right")), start if held else start + 1)
            if end > start:
                held.append(batch.slice(start, end - start))
                size += int(ends[end - 1] - base)
            if end < batch.num_rows or size >= most:
                yield pa.Table.from_batches(held).combine_chunks()
                held, size = [], 0
            start = end
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def split_words(texts):
    """(words of all texts in a row, words of each text): what stands between ASCII white space, A-Z lower-cased; an Arrow array of strings."""
    import numpy as np
    import pyarrow.compute as pc

    lists = pc.ascii_split_whitespace(pc.ascii_lower(texts))
    flat = lists.flatten()
    real = pc.binary_length(flat).to_numpy(zero_copy_only=False) > 0
    sizes = pc.list_value_length(lists).to_numpy(zero_copy_only=False)
    sizes = np.bincount(np.repeat(np.arange(len(texts)), sizes)[real], minlength=len(texts))
    return (flat if real.all() else flat.filter(real)), sizes


def _one(column):
    """A chunked column as one array."""
    import pyarrow as pa

    return column.combine_chunks() if isinstance(column, pa.ChunkedArray) and column.num_chunks != 1 else column.chunk(0)


def word_counts(docs: DataFrame, text: str = "text", most: int = 32 << 20) -> DataFrame:
    """(word, n): how often each word stands in all texts."""
    ship_package(docs.sparkSession)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for block in _blocks(batches, 0, most):
            found = split_words(_one(block.column(0)))[0].value_counts()
            yield pa.RecordBatch.from_arrays([found.field(0), found.field(1)], names=["word", "n"])

    parts = docs.select(text_or_empty(text).alias("t")).mapInArrow(run, "word string, n long")
    return parts.groupBy("word").agg(F.sum("n").alias("n"))


def spelling(words):
    """(row of the spelling table, next byte, word) for every byte and every end of an Arrow array of words."""
    import numpy as np

    offsets = np.frombuffer(words.buffers()[1], dtype=np.int32, count=len(words) + words.offset + 1)[words.offset :].astype(np.int64)
    data = np.frombuffer(words.buffers()[2], dtype=np.uint8)[offsets[0] : offsets[-1]] if offsets[-1] > offsets[0] else np.zeros(0, np.uint8)
    sizes = np.diff(offsets)
    owner = np.repeat(np.arange(len(sizes)), sizes + 1)
    at = np.arange(len(owner)) - np.repeat(np.cumsum(sizes + 1) - sizes - 1, sizes + 1)
    full = np.zeros(len(owner), dtype=np.int64)
    last = np.zeros(len(owner), dtype=bool)
    last[np.cumsum(sizes + 1) - 1] = True
    full[~last] = data
    context = np.zeros(len(owner), dtype=np.int64)
    for back in (3, 2, 1):
        before = np.zeros(len(owner), dtype=np.int64)
        before[back:] = full[:-back]
        context = context << 8 | np.where(at >= back, before, 0)
    slot = (context * 0x9E3779B1 & 0xFFFFFFFF) >> 20
    return slot, np.where(last, END, full), owner


def spelling_counts(rare: DataFrame) -> DataFrame:
    """(slot_next long, n double) from (word, n)."""
    ship_package(rare.sparkSession)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        total = np.zeros(SLOTS * (END + 1))
        for batch in batches:
            if batch.num_rows:
                slot, following, owner = spelling(batch.column(0))
                times = batch.column(1).to_numpy()[owner]
                total += np.bincount(slot * (END + 1) + following, times, len(total))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["slot_next", "n"])

    parts = rare.select("word", "n").mapInArrow(run, "slot_next long, n double")
    return parts.groupBy("slot_next").agg(F.sum("n").alias("n"))


@dataclass
class Words:
    """A vocabulary: ``words`` by number, their counts, the tree's depth, the counted occurrences of all words, and the spelling table."""

    words: object
    n: object
    depth: int
    total: int
    spell: object

    @property
    def rare(self) -> int:
        return len(self.words)

    @property
    def outside(self) -> int:
        return len(self.words) + 1

    def numbers(self, flat):
        """(number of each word, log-probability of its spelling or 0) of an Arrow array of words."""
        import numpy as np
        import pyarrow.compute as pc

        coded = flat.dictionary_encode()
        every, indices = coded.dictionary, coded.indices.to_numpy()
        found = pc.index_in(every, value_set=self.words)
        missing = pc.is_null(found).to_numpy(zero_copy_only=False)
        number = found.fill_null(self.rare).to_numpy(zero_copy_only=False).astype(np.uint16)
        spelled = np.zeros(len(every))
        if missing.any():
            slot, following, owner = spelling(every.filter(missing))
            spelled[missing] = np.bincount(owner, self.spell[slot, following], int(missing.sum()))
        return number.take(indices), spelled.take(indices)


def vocabulary(counts: DataFrame, most: int = VOCABULARY) -> Words:
    """The vocabulary of (word, n): at most ``most`` words that occur twice or more, by levels of their counts (64 to a doubling)."""
    import numpy as np
    import pyarrow as pa

    level = F.floor(F.log2("n") * 64).cast("int")
    levels = counts.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("words"), F.sum("n").alias("n")).collect()
    bar, room = None, most
    for row in sorted(levels, key=lambda r: -r["level"]):
        room -= row["words"]
        if room < 0 or row["level"] < 64:
            break
        bar = row["level"]
    known = counts.where(level >= bar) if bar is not None else counts.limit(0)
    rows = known.select("word", "n").toArrow()
    words, n = np.array(rows.column("word").to_pylist(), dtype=object), rows.column("n").to_numpy().astype(np.float64)
    ranked = np.array(sorted(range(len(words)), key=lambda i: (-n[i], words[i])), dtype=np.int64)
    rest = np.array(sorted(ranked[DIRECT:].tolist(), key=lambda i: words[i]), dtype=np.int64)
    order = np.concatenate([ranked[:DIRECT], rest])
    depth = max(0, int(np.ceil(np.log2(max(len(rest), 1) / BUCKETS))))
    spelled = spelling_counts(counts.where(level < bar) if bar is not None else counts).toArrow()
    seen = np.full(SLOTS * (END + 1), 0.05)
    seen[spelled.column("slot_next").to_numpy()] += spelled.column("n").to_numpy()
    seen = seen.reshape(SLOTS, END + 1)
    spell = np.log(seen / seen.sum(axis=1, keepdims=True)).astype(np.float32)
    return Words(pa.array(words[order].tolist(), type=pa.string()), n[order], depth, sum(r["n"] for r in levels), spell)


# the network


def start(words: Words, seed: int = 5) -> dict:
    """Small random vectors, and biases that give every word its share of the corpus."""
    import numpy as np

    draw = np.random.default_rng(seed)
    random = lambda scale, *shape: (draw.standard_normal(shape) * scale).astype(np.float32)
    leaf, position = places_in_tree(words.rare, words.depth)
    mass = np.full(LEAVES, 0.05)
    np.add.at(mass, leaf[:-1], words.n)
    mass[LEAVES - 1] += words.total - words.n.sum()
    mass = mass.reshape(CLASSES, MEMBERS)
    width = 1 << words.depth
    heap = np.zeros((BUCKETS, 2 * width))
    inside = position[:-1] >= 0
    heap[:, width:] = 0.05
    heap[leaf[:-1][inside] - DIRECT, width + position[:-1][inside]] += words.n[inside]
    for node in range(width - 1, 0, -1):
        heap[:, node] = heap[:, 2 * node] + heap[:, 2 * node + 1]
    bias = np.zeros((BUCKETS, width))
    for node in range(1, width):
        bias[:, node] = np.log(heap[:, 2 * node + 1] / heap[:, 2 * node])
    return {
        # the last column of a node's row is its bias
        "nodes": np.concatenate([np.zeros((BUCKETS * width, HIDDEN), np.float32), bias.reshape(-1, 1).astype(np.float32)], axis=1),
        "embed": random(0.3, words.rare + 2, HIDDEN),
        "place": np.ones((len(PLACES), HIDDEN), np.float32) + random(0.1, len(PLACES), HIDDEN),
        "hidden": np.zeros(HIDDEN, np.float32),
        "classes": random(0.05, HIDDEN, CLASSES),
        "class_bias": np.log(mass.sum(axis=1)).astype(np.float32),
        "members": random(0.05, CLASSES, HIDDEN, MEMBERS),
        "member_bias": np.log(mass).astype(np.float32),
    }


def places_in_tree(words: int, depth: int):
    """(leaf, place in its bucket or -1) by word number; the last one is for words outside the vocabulary."""
    import numpy as np

    number = np.arange(words + 1)
    leaf = np.where(number < DIRECT, number, DIRECT + ((number - DIRECT) >> depth))
    position = np.where(number < DIRECT, -1, (number - DIRECT) & ((1 << depth) - 1))
    leaf[words], position[words] = LEAVES - 1, -1
    return leaf, position


def _soft(logits, target, share: bool):
    """(log-probability of each column's target, probabilities or None); ``logits`` has a column per case and is overwritten."""
    import numpy as np

    columns = np.arange(logits.shape[1])
    logits -= logits.max(axis=0)
    own = logits[target, columns]
    np.exp(logits, out=logits)
    total = logits.sum(axis=0)
    own -= np.log(total)
    if not share:
        return own, None
    logits /= total
    logits[target, columns] -= 1
    return own, logits


class Network:
    """Forward and backward passes of a model for the words of a vocabulary."""

    def __init__(self, model: dict, depth: int):
        import numpy as np

        self.model, self.depth, self.words = model, depth, len(model["embed"]) - 2
        leaf, position = places_in_tree(self.words, depth)
        self.group, self.member = (leaf // MEMBERS).astype(np.uint8), (leaf % MEMBERS).astype(np.uint8)
        self.position, self.bucket = position, (leaf - DIRECT).astype(np.int64) << depth

    def run(self, target, context, learn: bool = False):
        """:meth:`over` for words on their own: a row of neighbours' numbers per place in ``context``, and each word laid out between its own."""
        import numpy as np

        width = 2 * SIDE + 1
        flat = np.concatenate([context[:SIDE], target[None], context[SIDE:]]).T.ravel()
        return self.over(flat, np.arange(len(target)) * width + SIDE, learn)

    def over(self, flat, where, learn: bool = False):
        """Log-probability of the words at ``where`` in ``flat``; with ``learn`` gradients of the sum of their negatives too.

        Words share their neighbours, so each position of ``flat`` is looked up once, and its gradient is summed over the places it is met from before it is
        added to its row. Gradients of ``embed`` and ``nodes`` are (rows, gradients by row, times met); a row that is next to none of the words has 0 times.
        """
        import numpy as np

        m = self.model
        target = flat[where]
        order = np.argsort(target.astype(np.uint16), kind="stable")  # by leaf, and by node at each level of the trees
        target, at = target[order], where[order]
        group, member = self.group[target], self.member[target]
        vectors = m["embed"].take(flat, axis=0)
        size = len(flat) - 2 * SIDE
        beside = [slice(SIDE + p, SIDE + p + size) for p in PLACES]
        h, one = vectors[beside[0]] * m["place"][0], np.empty_like(vectors[SIDE:-SIDE])
        for s, own in zip(beside[1:], m["place"][1:]):
            h += np.multiply(vectors[s], own, out=one)
        h = h.take(at - SIDE, axis=0)
        h += m["hidden"]
        np.tanh(h, out=h)
        log_p, error = _soft(m["classes"].T @ h.T + m["class_bias"][:, None], group, learn)
        log_p = log_p.astype(np.float64)
        edges = np.searchsorted(group, np.arange(CLASSES + 1)).tolist()
        grads, back = {}, None
        if learn:
            grads = {"classes": (error @ h).T, "class_bias": error.sum(axis=1)}
            grads |= {k: np.zeros_like(m[k]) for k in ("members", "member_bias")}
            back = error.T @ m["classes"].T
        for c in range(CLASSES):
            a, b = edges[c], edges[c + 1]
            if a == b:
                continue
            own, error = _soft(m["members"][c].T @ h[a:b].T + m["member_bias"][c][:, None], member[a:b], learn)
            log_p[a:b] += own
            if learn:
                grads["members"][c] = (error @ h[a:b]).T
                grads["member_bias"][c] = error.sum(axis=1)
                back[a:b] += error.T @ m["members"][c].T
        inside = slice(*np.searchsorted(target, [min(DIRECT, self.words), self.words]).tolist())
        if self.depth and inside.start < inside.stop:
            place = self.position[target[inside]] + (1 << self.depth)
            down = np.arange(self.depth, 0, -1)[:, None]
            node = self.bucket[target[inside]] + (place >> down)
            right = (place >> (down - 1) & 1).astype(np.float32)
            own = m["nodes"].take(node.ravel(), axis=0).reshape(*node.shape, HIDDEN + 1)
            hidden = h[inside]
            logit = np.einsum("lnh,nh->ln", own[:, :, :HIDDEN], hidden) + own[:, :, HIDDEN]
            away = np.exp(np.clip((1 - 2 * right) * logit, -60, 60))
            log_p[inside] -= np.log1p(away).sum(axis=0)
            if learn:
                slope = (1 - 2 * right) * (away / (1 + away))
                back[inside] += np.einsum("ln,lnh->nh", slope, own[:, :, :HIDDEN])
                rows, met, times = _by_row(node, (s[:, None] * hidden for s in slope), len(m["nodes"]))
                bias = np.bincount(node.ravel(), slope.ravel(), len(m["nodes"]))[rows]
                grads["nodes"] = rows, np.concatenate([met, bias[:, None].astype(np.float32)], axis=1), times
        out = np.empty(len(target))
        out[order] = log_p
        if not learn:
            return out, None
        back *= 1 - h * h
        grads["hidden"] = np.ones(len(back), h.dtype) @ back
        wide, seen = np.zeros((size, HIDDEN), h.dtype), np.zeros(size)
        wide[at - SIDE], seen[at - SIDE] = back, 1
        change, met = np.zeros_like(vectors), np.zeros(len(flat))
        for s, own in zip(beside, m["place"]):
            change[s] += np.multiply(wide, own, out=one)
            met[s] += seen
        grads["place"] = np.stack([np.ones(size, h.dtype) @ np.multiply(wide, vectors[s], out=one) for s in beside])
        rows, total, _ = _by_row(flat[None], [change], len(m["embed"]))
        grads["embed"] = rows, total, np.bincount(flat, met, len(m["embed"]))[rows]
        return out, grads


def _by_row(numbers, changes, rows: int):
    """(rows met, sum of ``changes`` for each, times met): for each line of ``numbers``, ``changes`` has an array with a row per number."""
    import numpy as np

    times = np.bincount(numbers.ravel(), minlength=rows)
    met = np.flatnonzero(times)
    half = HIDDEN // 2  # two columns are added as one complex number
    start, columns = np.empty(rows, dtype=np.int64), np.arange(half)
    start[met] = np.arange(len(met)) * half
    total = np.zeros(len(met) * half, np.complex64)
    for own, change in zip(numbers, changes):
        np.add.at(total, (start.take(own)[:, None] + columns).ravel(), change.astype(np.float32, copy=False).view(np.complex64).ravel())
    return met, total.view(np.float32).reshape(len(met), HIDDEN), times[met]


class Trainer:
    """Gradients scaled by their history, element by element for dense parameters and row by row for sparse ones."""

    def __init__(self, model: dict, depth: int, step: int, rate: float = 0.08):
        import numpy as np

        self.begin = model
        self.model = {k: v.copy() for k, v in model.items()}
        self.network, self.step, self.rate, self.tokens = Network(self.model, depth), step, rate, 0
        self.past = {k: np.full(v.shape if k in DENSE else len(v), 1e-6, np.float32) for k, v in model.items()}
        self.times = {k: np.zeros(len(model[k])) for k in SPARSE}
        self.waiting: list = []

    def learn(self, flat, where) -> None:
        """Take in the words at ``where`` in ``flat``; every ``step`` of them make an update."""
        self.waiting.append((flat, where))
        if sum(len(w) for _, w in self.waiting) >= self.step:
            flat, where = joined(self.waiting)
            end = len(where) // self.step * self.step
            for s in range(0, end, self.step):
                self._update(*part_of(flat, where, s, s + self.step))
            self.waiting = [part_of(flat, where, end, len(where))]

    def finish(self) -> None:
        flat, where = joined(self.waiting)
        if len(where):
            self._update(flat, where)
        self.waiting = []

    def _update(self, flat, where) -> None:
        import numpy as np

        _, grads = self.network.over(flat, where, learn=True)
        self.tokens += len(where)
        for k, g in grads.items():
            if k in SPARSE:
                rows, g, times = g
                self.times[k][rows] += times
                past = self.past[k].take(rows) + np.einsum("rh,rh->r", g, g) / g.shape[1]
                self.past[k][rows] = past
                g *= (-self.rate / np.sqrt(past))[:, None]
                g += self.model[k].take(rows, axis=0)
                self.model[k][rows] = g
            else:
                self.past[k] += np.square(g)
                self.model[k] -= self.rate / 4 * g / np.sqrt(self.past[k])

    def changes(self) -> Iterator:
        """(parameter, piece, rows, weights, changes) as numpy arrays: dense parameters as one flat row."""
        import numpy as np

        flat = np.concatenate([(self.model[k] - self.begin[k]).ravel() for k in DENSE])
        yield "dense", 0, np.zeros(1, np.int32), np.full(1, self.tokens, np.float32), flat[None].astype(np.float32)
        for k in SPARSE:
            met = np.flatnonzero(self.times[k])
            for piece in np.unique(met // CHUNK).tolist():
                rows = met[met // CHUNK == piece]
                change = (self.model[k][rows] - self.begin[k][rows]).astype(np.float16)
                yield k, piece, (rows % CHUNK).astype(np.int32), self.times[k][rows].astype(np.float32), change


# documents


def numbered(docs: DataFrame, words: Words, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, place long, n_tokens long, spelled double, numbers binary): the 16-bit numbers of each text's words, the log-probability of the
    spellings of words outside the vocabulary, and a hash of key and text. One row per row; a null text is empty."""
    spark = docs.sparkSession
    ship_package(spark)
    kind = docs.schema[key].dataType.simpleString()
    shared = spark.sparkContext.broadcast(words)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for block in _blocks(batches, 2, 8 << 20):
            flat, sizes = split_words(_one(block.column(2)))
            number, spelled = shared.value.numbers(flat)
            ends = np.cumsum(sizes)
            sums = np.concatenate([[0.0], np.cumsum(spelled)])
            data = pa.py_buffer(number.tobytes())
            offsets = pa.py_buffer(np.concatenate([[0], 2 * ends]).astype(np.int32).tobytes())
            packed = pa.Array.from_buffers(pa.binary(), len(sizes), [None, offsets, data])
            yield pa.RecordBatch.from_arrays(
                [_one(block.column(0)), _one(block.column(1)), pa.array(sizes.astype(np.int64)), pa.array(sums[ends] - sums[ends - sizes]), packed],
                names=[key, "place", "n_tokens", "spelled", "numbers"],
            )

    body = text_or_empty(text)
    rows = docs.select(F.col(key), F.xxhash64(F.col(key), body).alias("place"), body.alias("__text"))
    return rows.mapInArrow(run, f"`{key}` {kind}, place long, n_tokens long, spelled double, numbers binary")


def laid_out(numbers: list, outside: int):
    """(numbers of texts in a row, ``SIDE`` times ``outside`` before, between and after them; positions of the words)."""
    import numpy as np

    sizes = np.array([len(x) for x in numbers], dtype=np.int64)
    ids = np.concatenate([np.zeros(0, np.uint16), *numbers])
    where = np.arange(len(ids)) + SIDE * (1 + np.repeat(np.arange(len(sizes)), sizes))
    flat = np.full(len(ids) + SIDE * (len(sizes) + 1), outside, dtype=np.int64)
    flat[where] = ids
    return flat, where


def joined(parts: list):
    """Several of :func:`laid_out` as one."""
    import numpy as np

    ahead = np.cumsum([0] + [len(f) for f, _ in parts]).tolist()
    flat = np.concatenate([np.zeros(0, np.int64), *(f for f, _ in parts)])
    return flat, np.concatenate([np.zeros(0, np.int64), *(w + a for (_, w), a in zip(parts, ahead))])


def part_of(flat, where, start: int, end: int):
    """The words ``start`` to ``end`` of :func:`laid_out` with the positions next to them."""
    if start >= end:
        return flat[:0], where[:0]
    first = where[start] - SIDE
    return flat[first : where[end - 1] + SIDE + 1], where[start:end] - first


def windows(numbers: list, outside: int):
    """(targets, context numbers by place) of texts given as arrays of numbers."""
    import numpy as np

    flat, where = laid_out(numbers, outside)
    return flat[where], np.stack([flat[where + place] for place in PLACES])


def _gathered(batches: Iterator, column: int, most: int = 200_000) -> Iterator:
    """(batch, first row, row after the last, numbers of each text) of about ``most`` words at a time."""
    import numpy as np

    for batch in batches:
        first, size, numbers = 0, 0, []
        for row, packed in enumerate(batch.column(column)):
            numbers.append(np.frombuffer(packed.as_py(), dtype=np.uint16))
            size += len(numbers[-1])
            if size >= most:
                yield batch, first, row + 1, numbers
                first, size, numbers = row + 1, 0, []
        if numbers:
            yield batch, first, batch.num_rows, numbers


def fit(docs: DataFrame, words: Words, rounds: int = ROUNDS, share: int = SHARE, trainers: int = TRAINERS) -> dict:
    """A model from the documents of :func:`numbered`. Without any word it is the start model.

    ``share``: words of a trainer; ``trainers``: how many there are at least. Both are given numbers, so the model follows from the documents alone.
    """
    import numpy as np

    spark = docs.sparkSession
    model, depth, outside = start(words), words.depth, words.outside
    crew = max(trainers, -(-words.total // share))
    step = int(np.clip(words.total // crew // rounds // 150, 256, 8192))
    for round_ in range(rounds if words.total else 0):
        shared = spark.sparkContext.broadcast(model)

        def train(batches: Iterator, shared=shared) -> Iterator:
            import pyarrow as pa

            names = ["parameter", "piece", "trainer", "rows", "weights", "change"]
            current, trainer = None, None

            def out() -> Iterator:
                trainer.finish()
                for parameter, piece, *arrays in trainer.changes() if trainer.tokens else ():
                    packed = [pa.array([a.tobytes()], type=pa.binary()) for a in arrays]
                    own = [pa.array([parameter]), pa.array([piece], type=pa.int32()), pa.array([current], type=pa.int32())]
                    yield pa.RecordBatch.from_arrays([*own, *packed], names=names)

            for batch, first, last, numbers in _gathered(batches, 1):
                owners = batch.column(0).to_numpy()[first:last]
                for owner in np.unique(owners).tolist():
                    if owner != current:
                        if trainer is not None:
                            yield from out()
                        current, trainer = owner, Trainer(shared.value, depth, step)
                    trainer.learn(*laid_out([x for x, o in zip(numbers, owners) if o == owner], outside))
            if trainer is not None:
                yield from out()

        part = docs.where(F.pmod(F.shiftright("place", 20), F.lit(rounds)) == round_)
        dealt = part.select(F.pmod("place", F.lit(crew)).cast("int").alias("trainer"), "numbers", "place")
        dealt = dealt.repartition(4 * crew, "trainer").sortWithinPartitions("trainer", "place").select("trainer", "numbers")
        schema = "parameter string, piece int, trainer int, rows binary, weights binary, change binary"
        changes = dealt.mapInArrow(train, schema).repartition(crew, "parameter", "piece").sortWithinPartitions("parameter", "piece", "trainer")
        for row in changes.mapInArrow(_mean_changes, "parameter string, piece int, rows binary, change binary").toArrow().to_pylist():
            rows = np.frombuffer(row["rows"], np.int32) + row["piece"] * CHUNK
            change = np.frombuffer(row["change"], np.float32)
            if row["parameter"] != "dense":
                model[row["parameter"]][rows] += change.reshape(len(rows), -1)
                continue
            at = 0
            for k in DENSE:
                model[k] = model[k] + change[at : at + model[k].size].reshape(model[k].shape)
                at += model[k].size
        shared.destroy()
    return model


def _mean_changes(batches: Iterator) -> Iterator:
    """(parameter, piece, rows, change) from the trainers' changes, sorted by parameter and piece: means weighted by the times a row was met."""
    import numpy as np
    import pyarrow as pa

    current, total, weight = None, None, None

    def out() -> pa.RecordBatch:
        rows = np.flatnonzero(weight)
        mean = (total[rows] / weight[rows, None]).astype(np.float32)
        packed = [pa.array([a.tobytes()], type=pa.binary()) for a in (rows.astype(np.int32), mean)]
        names = ["parameter", "piece", "rows", "change"]
        return pa.RecordBatch.from_arrays([pa.array([current[0]]), pa.array([current[1]], type=pa.int32()), *packed], names=names)

    for batch in batches:
        for row in batch.to_pylist():
            dense = row["parameter"] == "dense"
            rows, times = np.frombuffer(row["rows"], np.int32), np.frombuffer(row["weights"], np.float32).astype(np.float64)
            change = np.frombuffer(row["change"], np.float32 if dense else np.float16).reshape(len(rows), -1)
            if (row["parameter"], row["piece"]) != current:
                if current is not None:
                    yield out()
                current = row["parameter"], row["piece"]
                total, weight = np.zeros((1 if dense else CHUNK, change.shape[1])), np.zeros(1 if dense else CHUNK)
            total[rows] += change * times[:, None]
            weight[rows] += times
    if current is not None:
        yield out()


def log_probabilities(network: Network, target, context, step: int = 16384):
    """Log-probability of each target."""
    import numpy as np

    parts = [network.run(target[s : s + step], context[:, s : s + step])[0] for s in range(0, len(target), step)]
    return np.concatenate([np.zeros(0), *parts])


def text_log_probabilities(network: Network, flat, where, step: int = 16384):
    """Log-probability of each word of :func:`laid_out`."""
    import numpy as np

    parts = [network.over(*part_of(flat, where, s, min(s + step, len(where))))[0] for s in range(0, len(where), step)]
    return np.concatenate([np.zeros(0), *parts])


def scored(docs: DataFrame, model: dict, words: Words, key: str = "doc_id") -> DataFrame:
    """(key, n_tokens long, log_prob double, score double) of the documents of :func:`numbered`: sum and mean of the words' log-probabilities.

    One row per row; a text without words gets 0 for all three.
    """
    spark = docs.sparkSession
    kind = docs.schema[key].dataType.simpleString()
    shared = spark.sparkContext.broadcast((model, words.depth, words.outside))

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        model, depth, outside = shared.value
        network = Network(model, depth)
        for batch, first, last, numbers in _gathered(batches, 3):
            sizes = np.array([len(x) for x in numbers], dtype=np.int64)
            sums = np.concatenate([[0.0], np.cumsum(text_log_probabilities(network, *laid_out(numbers, outside)))])
            ends = np.cumsum(sizes)
            sums = sums[ends] - sums[ends - sizes] + batch.column(2).to_numpy()[first:last]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(first, last - first), pa.array(sizes), pa.array(sums), pa.array(sums / np.maximum(sizes, 1))],
                names=[key, "n_tokens", "log_prob", "score"],
            )

    rows = docs.select(F.col(key), "n_tokens", "spelled", "numbers")
    return rows.mapInArrow(run, f"`{key}` {kind}, n_tokens long, log_prob double, score double")


def score_texts(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_tokens, log_prob, score) of ``docs`` under a model learned from all of them; other columns are left out."""
    counts = written(word_counts(docs, text), "words")
    words = vocabulary(counts)
    drop_written(counts)
    rows = written(numbered(docs, words, key, text), "numbers")
    return scored(rows, fit(rows, words), words, key)


def score_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op10: the pseudo-log-likelihood of every document under a network learned from all."""
    return score_texts(table(spark, sf_dir, "documents").select("doc_id", "text"))
