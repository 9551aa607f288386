"""Order-preserving packing of documents into token windows by dynamic programming.

The documents of a partition form one token stream in their order. A window may end where a
document or a sentence ends (inside an unpunctuated stretch: every ``stride`` tokens). The cost of a
plan is its padding plus a penalty, in tokens, for each end that truncates a document: ``sentence``
at a sentence boundary, ``hard`` elsewhere, none at a document's end. With boundary positions p and
window W, the best cost of a plan that ends at j is

    cost(j) = penalty(j) + W - p(j) + min over i, p(j) - p(i) <= W, of cost(i) + p(i)

a minimum over a sliding window, kept in a monotone queue: linear time in the boundaries.

Each input partition is packed on its own in one pass over the scan: no shuffle, and the plan is a
function of the partition's rows, so a retried task repeats it. The stream is solved in stretches of
``stretch`` tokens, which bounds memory; a stretch hands its unfinished window on. Only a
partition's last window can be short; where that costs less, it is laid out as windows whose
lengths are powers of two, which are not padded.
"""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.llm.common import table, text_or_empty
from incidence_engine.llm.tokens import END_OF_DOCUMENT, encoder, sentence_enders, vocabulary
from incidence_engine.shipping import ship_package

WINDOW = 2048


def window_ends(positions: list[int], penalties: list[float], window: int) -> tuple[list[float], list[int]]:
    """Least cost of a plan that ends at each boundary, and the boundary before it.

    ``positions`` ascend from 0 in steps of at most ``window``; the first one starts the stream.
    """
    cost, previous = [0.0] * len(positions), [0] * len(positions)
    queue: deque[tuple[float, int, int]] = deque()  # cost + position ascending, position ascending
    for j in range(1, len(positions)):
        key = cost[j - 1] + positions[j - 1]
        while queue and queue[-1][0] > key:
            queue.pop()
        queue.append((key, positions[j - 1], j - 1))
        at = positions[j]
        while queue[0][1] < at - window:
            queue.popleft()
        best, _, i = queue[0]
        cost[j], previous[j] = best + penalties[j] + window - at, i
    return cost, previous


def split_tail(length: int, window: int, hard: float) -> list[int]:
    """Lengths of the windows for a last stretch: powers of two first where that is cheaper."""
    best, plan, parts, rest = float("inf"), [length], [], length
    while True:
        padding = 0 if rest == 0 or rest & (rest - 1) == 0 else window - rest
        cuts = len(parts) + (rest > 0) - 1
        if padding + hard * cuts < best:
            best, plan = padding + hard * cuts, parts + [rest] * (rest > 0)
        if rest == 0:
            return plan
        top = 1 << (rest.bit_length() - 1)
        parts, rest = [*parts, top], rest - top


class _Stream:
    """The part of a partition's token stream that is not yet laid out."""

    def __init__(self, path: str, window: int, sentence: float, hard: float, stride: int, first_sequence: int):
        import numpy as np

        self.np, self.window, self.sentence, self.hard, self.stride = np, window, sentence, hard, stride
        self.encode, self.enders = encoder(path), sentence_enders(path)
        self.sequence = first_sequence
        self.ids: list = []  # arrays
        self.docs: list[list] = []  # [doc_id, start in the stream (may be negative), tokens]
        self.size = 0

    def add(self, doc_id, text: str) -> None:
        ids = self.encode(text)
        ids.append(END_OF_DOCUMENT)
        self.docs.append([doc_id, self.size, len(ids)])
        self.ids.append(self.np.array(ids, dtype="<u4"))
        self.size += len(ids)

    def _boundaries(self, ids):
        np = self.np
        ends = np.array([start + tokens for _, start, tokens in self.docs], dtype=np.int64)
        known = ids < len(self.enders)
        sentences = np.flatnonzero(self.enders[np.where(known, ids, 0)] & known) + 1
        at = np.union1d(ends, sentences)
        gaps = np.diff(np.concatenate([[0], at]))
        long = np.flatnonzero(gaps > self.stride)
        extra = [np.arange(at[g] - gaps[g] + self.stride, at[g], self.stride) for g in long]
        at_all = np.union1d(at, np.concatenate(extra)) if extra else at
        penalty = np.full(len(at_all), float(self.hard))
        penalty[np.isin(at_all, sentences)] = self.sentence
        penalty[np.isin(at_all, ends)] = 0.0
        return [0, *at_all.tolist()], [0.0, *penalty.tolist()]

    def lay_out(self, last: bool, with_ids: bool) -> dict | None:
        """Pieces of the finished windows; the rest stays. ``last``: nothing stays."""
        np = self.np
        if not self.size:
            return None
        ids = np.concatenate(self.ids)
        positions, penalties = self._boundaries(ids)
        cost, previous = window_ends(positions, penalties, self.window)
        j = len(positions) - 1
        if not last:
            near = range(j, -1, -1)
            near = [k for k in near if positions[k] > self.size - self.window] or [j]
            j = min(near, key=lambda k: (cost[k], k))
        done, cuts = positions[j], [positions[j]]
        while j:
            j = previous[j]
            cuts.append(positions[j])
        cuts.reverse()
        if last:
            start = cuts[-2] if len(cuts) > 1 else 0
            tail = split_tail(cuts[-1] - start, self.window, self.hard)
            cuts = [*cuts[:-1], *(start + int(x) for x in np.cumsum(tail))]
        pieces = self._pieces(ids, np.array(cuts, dtype=np.int64), with_ids)
        self.sequence += len(cuts) - 1
        self.ids, self.size = [ids[done:]], self.size - done
        self.docs = [[d, start - done, tokens] for d, start, tokens in self.docs if start + tokens > done]
        return pieces

    def _pieces(self, ids, cuts, with_ids: bool) -> dict:
        np = self.np
        starts = np.array([start for _, start, _ in self.docs], dtype=np.int64)
        end = cuts[-1]
        edges = np.union1d(cuts, starts[(starts > 0) & (starts < end)])
        low, high = edges[:-1], edges[1:]
        doc = np.searchsorted(starts, low, side="right") - 1
        window = np.searchsorted(cuts, low, side="right") - 1
        view = memoryview(ids)
        out = {
            "doc_id": [self.docs[d][0] for d in doc.tolist()],
            "start": low - starts[doc],
            "length": high - low,
            "ids_crc32": np.array([zlib.crc32(view[a:b]) for a, b in zip(low.tolist(), high.tolist())], dtype=np.int64),
            "doc_tokens": np.array([self.docs[d][2] for d in doc.tolist()], dtype=np.int64),
            "sequence_id": self.sequence + window,
            "offset": low - cuts[window],
        }
        if with_ids:
            out["ids"] = [ids[a:b].astype("i4") for a, b in zip(low.tolist(), high.tolist())]
        return out


def pack(
    docs: DataFrame,
    key: str = "doc_id",
    text: str = "text",
    path: str | None = None,
    window: int = WINDOW,
    sentence: float = 1.0,
    hard: float = 12.0,
    stride: int = 32,
    stretch: int = 1 << 19,
    with_ids: bool = False,
) -> DataFrame:
    """Pieces of all documents: (key, start, length, ids_crc32, doc_tokens, sequence_id, offset[, ids]).

    A null text is an empty one, a single end-of-document token. Null and repeated keys are carried
    as they are; each row is a document of its own. Sequence ids are the partition's number
    times 2**32 plus a count from 0; other columns of ``docs`` are ignored. No documents, no rows.
    """
    ship_package(docs.sparkSession)
    path = path or vocabulary()
    kind = docs.schema[key].dataType.simpleString()
    schema = f"`{key}` {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    schema += ", ids array<int>" * with_ids

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        stream = _Stream(path, window, sentence, hard, stride, part << 32)

        def rows(pieces: dict, id_type) -> pa.RecordBatch:
            arrays = [pa.array(pieces["doc_id"], type=id_type)]
            arrays += [pa.array(pieces[n], type=pa.int64()) for n in ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")]
            names = [key, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
            if with_ids:
                arrays.append(pa.array(pieces["ids"], type=pa.list_(pa.int32())))
                names.append("ids")
            return pa.RecordBatch.from_arrays(arrays, names=names)

        id_type = None
        for batch in batches:
            id_type = batch.column(0).type
            for doc_id, body in zip(batch.column(0).to_pylist(), batch.column(1)):
                stream.add(doc_id, body.as_py())
                if stream.size >= stretch:
                    yield rows(stream.lay_out(False, with_ids), id_type)
        if pieces := stream.lay_out(True, with_ids):
            yield rows(pieces, id_type)

    return docs.select(F.col(key), text_or_empty(text).alias("__text")).mapInArrow(run, schema)


def pack_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op1: all documents in windows of 2048 tokens."""
    return pack(table(spark, sf_dir, "documents"))
