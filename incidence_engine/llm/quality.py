"""Quality classifier: a byte-level convolutional network in numpy.

A text's bytes get learned vectors; filters of ``WIDTH`` bytes are applied every ``STEP`` bytes (so windows overlap by
half) over the whole text, whatever its length. Filter outputs are max-pooled in chunks of ``CHUNK`` windows; the mean
and the maximum over a text's chunks feed one logistic unit: one probability per document.

Training is on the driver, on at most ``sample`` labelled documents of at most ``sample_bytes`` together (documented bounds, chosen by the hash of their
id); scoring is one pass over the scan in Arrow batches, no shuffle, and sees every byte.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.llm.common import table, text_or_empty
from incidence_engine.shipping import ship_package

WIDTH, STEP, CHUNK = 16, 8, 64
DEPTH, FILTERS = 8, 32
PAD = 256
THRESHOLD = 0.3


def initial(seed: int = 11) -> dict:
    import numpy as np

    draw = np.random.default_rng(seed)
    kind = np.float32
    return {
        "embed": (draw.standard_normal((PAD + 1, DEPTH)) * 0.5 * (np.arange(PAD + 1) != PAD)[:, None]).astype(kind),
        "filters": (draw.standard_normal((WIDTH * DEPTH, FILTERS)) / (WIDTH * DEPTH) ** 0.5).astype(kind),
        "bias": np.zeros(FILTERS, kind),
        "out": np.zeros(2 * FILTERS, kind),
        "offset": np.zeros(1, kind),
    }


def _laid_out(texts: list[bytes]):
    """(bytes padded to windows, window rows of each text, first row of each chunk, chunks of each text).

    Each text fills rows of STEP bytes and is followed by a row of padding; window r is rows r and r + 1.
    """
    import numpy as np

    rows = np.array([max(1, -(-len(t) // STEP)) for t in texts], dtype=np.int64)
    starts = np.concatenate([[0], np.cumsum(rows + WIDTH // STEP - 1)])
    data = np.full(int(starts[-1]) * STEP, PAD, dtype=np.int16)
    for text, at in zip(texts, starts[:-1].tolist()):
        data[at * STEP : at * STEP + len(text)] = np.frombuffer(text, dtype=np.uint8)
    chunks = -(-rows // CHUNK)
    local = np.arange(int(chunks.sum())) - np.repeat(np.cumsum(chunks) - chunks, chunks)
    first = np.repeat(starts[:-1], chunks) + local * CHUNK
    last = np.minimum(first + CHUNK, np.repeat(starts[:-1] + rows, chunks))
    return data, first, last, chunks


def _forward(model: dict, data, first, last, chunks) -> dict:
    import numpy as np

    rows = model["embed"][data].reshape(-1, STEP * DEPTH)
    half = STEP * DEPTH
    response = rows[:-1] @ model["filters"][:half] + rows[1:] @ model["filters"][half:]
    # odd intervals lie between chunks (the padding row of a text) and are dropped
    bounds = np.empty(2 * len(first), dtype=np.int64)
    bounds[::2], bounds[1::2] = first, last
    limit = len(response)
    peak = np.maximum.reduceat(np.vstack([response, response[-1:]]), np.minimum(bounds, limit), axis=0)[::2]
    active = np.maximum(peak + model["bias"], 0)
    begin = np.concatenate([[0], np.cumsum(chunks)[:-1]])
    mean = np.add.reduceat(active, begin, axis=0) / chunks[:, None].astype(np.float32)
    top = np.maximum.reduceat(active, begin, axis=0)
    logit = mean @ model["out"][:FILTERS] + top @ model["out"][FILTERS:] + model["offset"][0]
    return {"response": response, "peak": peak, "active": active, "mean": mean, "top": top, "logit": logit, "begin": begin}


def probabilities(model: dict, texts: list[bytes], batch_bytes: int = 1 << 20) -> list[float]:
    """One probability per text; texts are batched up to ``batch_bytes``, a longer one is a batch of its own."""
    import numpy as np

    out, at = [], 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end]) <= batch_bytes):
            size, end = size + len(texts[end]), end + 1
        logit = _forward(model, *_laid_out(texts[at:end]))["logit"].astype(np.float64)
        out += (1 / (1 + np.exp(-np.clip(logit, -500, 500)))).tolist()
        at = end
    return out


def _gradients(model: dict, texts: list[bytes], labels) -> dict:
    import numpy as np

    data, first, last, chunks = _laid_out(texts)
    seen = _forward(model, data, first, last, chunks)
    error = (1 / (1 + np.exp(-seen["logit"])) - labels).astype(np.float32) / len(texts)
    out = {"offset": error.sum(keepdims=True), "out": np.concatenate([error @ seen["mean"], error @ seen["top"]])}
    owner = np.repeat(np.arange(len(texts)), chunks)
    back = (error / chunks)[owner][:, None] * model["out"][:FILTERS]
    is_top = seen["active"] == seen["top"][owner]
    ties = np.add.reduceat(is_top.astype(np.float32), seen["begin"], axis=0)
    back = back + is_top * (error[:, None] * model["out"][FILTERS:] / ties)[owner]
    back = (back * (seen["active"] > 0)).astype(np.float32)
    out["bias"] = back.sum(axis=0)
    # only windows that won a pool get a gradient
    lengths = last - first
    chunk_of = np.repeat(np.arange(len(first)), lengths)
    window = np.arange(int(lengths.sum())) - np.repeat(np.cumsum(lengths) - lengths, lengths) + np.repeat(first, lengths)
    won = seen["response"][window] == seen["peak"][chunk_of]
    used = np.flatnonzero(won.any(axis=1))
    won, chunk_of, window = won[used], chunk_of[used], window[used]
    spread = np.add.reduceat(won.astype(np.float32), np.flatnonzero(np.diff(chunk_of, prepend=-1)), axis=0)
    slope = won * (back / np.maximum(spread, 1))[chunk_of]
    ids = data.reshape(-1, STEP)
    ids = np.hstack([ids[window], ids[window + 1]])
    vectors = model["embed"][ids].reshape(len(window), -1)
    out["filters"] = vectors.T @ slope
    inner = (slope @ model["filters"].T).reshape(-1, DEPTH)
    flat = ids.ravel()
    out["embed"] = np.stack([np.bincount(flat, inner[:, d], PAD + 1) for d in range(DEPTH)], axis=1).astype(np.float32)
    out["embed"][PAD] = 0
    return out


def train(texts: list[bytes], labels: list[int], epochs: int = 15, batch: int = 32, rate: float = 4e-3, seed: int = 11, least: int = 800) -> dict:
    """Adam on the logistic loss, at least ``least`` steps; the same rows in the same order give the same model."""
    import numpy as np

    model = initial(seed)
    if not texts:
        return model
    marks = np.array(labels, dtype=np.float32)
    share = float(np.clip(marks.mean(), 0.02, 0.98))
    model["offset"][:] = np.log(share / (1 - share))
    draw = np.random.default_rng(seed + 1)
    first = {k: np.zeros_like(v) for k, v in model.items()}
    second = {k: np.zeros_like(v) for k, v in model.items()}
    rounds = -(-len(texts) // batch)
    epochs = max(epochs, -(-least // rounds))
    total, step = epochs * rounds, 0
    for _ in range(epochs):
        order = draw.permutation(len(texts))
        for at in range(0, len(order), batch):
            rows = order[at : at + batch]
            step += 1
            speed = rate * min(1, step / 20) * (1 - 0.9 * step / total)
            for k, g in _gradients(model, [texts[r] for r in rows], marks[rows]).items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.99 * second[k] + 0.01 * g * g
                model[k] -= speed * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-7)
    return model


def fold(key: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 5; a null id counts as an empty text."""
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % 5


def fit(docs: DataFrame, labels: DataFrame, sample: int = 4000, sample_bytes: int = 64 << 20, epochs: int = 15) -> dict:
    """A model of ``labels.quality`` (0 or 1) from ``docs``, outside fold 0.

    At most ``sample`` labelled rows, those with the smallest hash of their id, are brought to the driver, in that order as long as their texts
    together have at most ``sample_bytes`` bytes; a longer text is left out. Rows with a null label or id are left out; an id that
    stands in several rows or labels counts once for each different pair of text and label, ordered by them. Without any row the untrained model scores 0.5.
    """
    marked = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & (fold() != 0))
    order = [F.xxhash64("doc_id"), F.col("doc_id"), F.col("quality")]
    marked = marked.select("doc_id", "quality").distinct().orderBy(*order).limit(sample)
    texts = docs.select("doc_id", text_or_empty().alias("text"))
    # at most ``sample`` rows of two numbers
    found = texts.join(F.broadcast(marked), "doc_id").select("doc_id", "quality", F.octet_length("text").alias("size"), F.sha2("text", 256).alias("sum"), "text")
    sizes = found.select("doc_id", "quality", "size", "sum").distinct().orderBy(*order, "sum").limit(sample)
    spent, wanted = 0, []
    for row in sizes.collect():
        if spent + row["size"] <= sample_bytes:
            spent += row["size"]
            wanted.append((row["doc_id"], row["quality"], row["sum"]))
    if not wanted:
        return train([], [], epochs)
    chosen = docs.sparkSession.createDataFrame(
        [(*w, n) for n, w in enumerate(wanted)], f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, quality long, sum string, place long"
    )
    rows = found.withColumn("quality", F.col("quality").cast("long")).join(F.broadcast(chosen), ["doc_id", "quality", "sum"])
    rows = rows.groupBy("place").agg(F.first("quality").alias("quality"), F.first("text").alias("text")).collect()
    rows.sort(key=lambda r: r["place"])
    return train([r["text"].encode("utf-8", "surrogatepass") for r in rows], [r["quality"] for r in rows], epochs)


def scored(docs: DataFrame, model: dict, text: str = "text", name: str = "score") -> DataFrame:
    """All rows and columns of ``docs`` and a probability ``name`` (an old column of that name is replaced)."""
    ship_package(docs.sparkSession)

    @F.pandas_udf("double")
    def score(bodies):
        import pandas as pd

        return pd.Series(probabilities(model, [t.encode("utf-8", "surrogatepass") for t in bodies]), dtype="float64")

    return docs.withColumn(name, score(text_or_empty(text)))


def keep_good(docs: DataFrame, model: dict, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` whose probability reaches ``threshold``; columns are unchanged."""
    columns = docs.columns
    marked = scored(docs, model, name="__score")
    return marked.where(F.col("__score") >= threshold).select(*[F.col(f"`{c}`") for c in columns])


def quality_of_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op9: a quality score for every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(docs, table(spark, sf_dir, "labels"))
    out = scored(docs, model)
    return out.select(
        "doc_id",
        (fold() == 0).alias("held_out"),
        "score",
        F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).alias("predicted"),
    )
