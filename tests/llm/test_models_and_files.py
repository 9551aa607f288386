"""Vectors, archives, quality, language-model scores and the pipeline."""

import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from incidence_engine.llm import components, quality, scoring, vectors, warc

# vectors


def brute_links(rows, cosine):
    def usable(v):
        return v is not None and len(v) and all(x is not None and np.isfinite(x) for x in v) and any(v)

    unit = {i: np.array(v, float) / np.linalg.norm(v) for i, (k, v) in enumerate(rows) if k is not None and usable(v)}
    links = {i: 0 for i in range(len(rows))}
    near = {i: set() for i in unit}
    for i in unit:
        for j in unit:
            if i != j and len(unit[i]) == len(unit[j]) and unit[i] @ unit[j] >= cosine:
                links[i] += 1
                near[i].add(j)
    label = {i: rows[i][0] for i in range(len(rows))}
    changed = True
    while changed:
        changed = False
        for i, others in near.items():
            low = min([label[i], *(label[j] for j in others)])
            changed |= low != label[i]
            label[i] = low
    return links, label


def test_near_vectors(spark):
    draw = np.random.default_rng(2)
    rows = [(i, draw.standard_normal(32).astype(np.float32).tolist()) for i in range(120)]
    for i in range(40):  # near copies, in chains
        rows.append((200 + i, (np.array(rows[i % 9][1]) + draw.standard_normal(32) * 0.12).astype(np.float32).tolist()))
    rows += [(300 + i, rows[3][1]) for i in range(5)] + [(400, [2 * x for x in rows[3][1]])]
    rows += [(500, None), (501, [0.0] * 32), (502, [float("nan")] * 32), (503, [None] * 32), (504, []), (505, [1.0, 2.0]), (506, [2.0, 4.0]), (None, rows[3][1])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("node", F.lit("x"))
    links, label = brute_links(rows, 0.95)
    want = {k: (links[i], label[i]) for i, (k, _) in enumerate(rows)}
    for block in (2000, 7):
        got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in vectors.near_vectors(frame, block=block).collect()}
        assert got == want
    assert vectors.near_vectors(frame.limit(0)).count() == 0


def test_recall_on_table(spark, sf):
    from incidence_engine.llm.common import table

    rows = [(r["vec_id"], r["embedding"]) for r in table(spark, sf, "embeddings").collect()]
    draw = np.random.default_rng(5)
    rows += [(10_000 + i, (np.array(v) + draw.standard_normal(64) * 0.03).astype(np.float32).tolist()) for i, v in rows[:200]]
    x = np.array([v for _, v in rows])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    truth = int((x @ x.T >= 0.95).sum()) - len(x)
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    found = vectors.near_vectors(frame).agg(F.sum("n_links")).first()[0]
    assert truth >= 200 and 0.99 * truth <= found <= truth


def test_components_of_chain(spark):
    n = 300
    order = list(range(n))
    random.Random(0).shuffle(order)
    edges = spark.createDataFrame([(order[i], order[i + 1]) for i in range(n - 1)] + [(1000, 1001), (5, None), (7, 7)], "a long, b long")
    got = {r["node"]: r["component"] for r in components.connected_components(edges).collect()}
    assert got == {**{i: 0 for i in range(n)}, 1000: 1000, 1001: 1000}
    assert components.connected_components(edges.limit(0)).count() == 0


# archives


def test_loser_tree():
    draw = random.Random(4)
    for k in range(0, 9):
        runs = [sorted(draw.choices(range(30), k=draw.randint(0, 12))) for _ in range(k)]
        got = [(runs[r][n], r, n) for r, n in warc.loser_tree_merge(runs)]
        assert got == sorted((x, r, n) for r, run in enumerate(runs) for n, x in enumerate(run))


def test_records():
    body = "<p>é</p>\r\n\r\nWARC/1.1".encode() * 9
    digest = hashlib.sha256(body).hexdigest()
    raw = warc.build_record(7, "http://a b/é\n", 5, body, digest, None)
    got = warc.parse_record(raw)
    assert got["payload"] == body and got["payload_digest"] == digest and got["page_id"] == 7 and got["refers_to"] is None
    again = warc.parse_record(warc.build_record(None, None, -1, body, digest, 7))
    assert (again["page_id"], again["refers_to"], again["payload_bytes"], again["record_type"]) == (None, 7, len(body), "revisit")
    with pytest.raises(ValueError):
        warc.parse_record(raw[:-9])
    with pytest.raises(ValueError):
        warc.parse_record(raw.replace(b"<p>", b"<q>", 1))
    assert warc.url_key("https://www.Example.com:443/a/b?z=1&a=2#f") == "com,example)/a/b?a=2&z=1"
    assert warc.url_key(None) == "" and warc.url_key("nonsense") == "nonsense)/"


def test_archives_round_trip(spark):
    from incidence_engine.llm.common import new_folder

    long = "<html>" + "x" * 200_000
    rows = [(1, "http://b.org/", "a" * 99), (2, "http://b.org/", "a" * 99), (5, "http://a.org/", long), (3, "http://a.org/", long), (4, None, long),
            (6, "u", None), (7, "u", ""), (None, "http://a.org/x", "q" * 100), (8, "http://a.org/x", "q" * 100), (8, "http://a.org/x", "q" * 100)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit(0)).withColumn("payload", F.lit(0))
    for broadcast in (True, False):
        folder = new_folder(spark, "archives")
        index = warc.archive(pages.repartition(3), folder) if broadcast else warc.archive(pages.repartition(2), folder)
        got = warc.read_archives(index, folder, with_payload=True).collect()
        assert len(got) == len(rows)
        for r in got:
            kind = {5: ("revisit", 3), 4: ("revisit", 3), None: ("revisit", 8)}.get(r["page_id"], ("response", None))
            assert (r["record_type"], r["refers_to"]) == kind
        assert {r["payload_bytes"] for r in got if r["page_id"] == 4} == {len(long)}
        order = [(r["urlkey"], r["seconds"]) for r in index.orderBy("part", "position").collect()]
        assert order == sorted(order)
    assert warc.archive(pages.limit(0), new_folder(spark, "archives")).count() == 0
    captures = spark.createDataFrame([(1, "d", 200), (2, "d", 200), (3, "e", 200)], "page_id long, digest string, bytes long")
    for most in (10, 0):
        assert {r["page_id"]: r["keeper"] for r in warc.revisits(captures, broadcast_rows=most).collect()} == {1: None, 2: 1, 3: None}


# quality


def test_network_covers_whole_text():
    model = quality.initial()
    model["out"][:] = np.linspace(-1, 1, len(model["out"]))
    base = [b"", b"a", b"hello world " * 700]
    first = quality.probabilities(model, base)
    assert quality.probabilities(model, base, batch_bytes=1) == pytest.approx(first, abs=1e-5)
    changed = base[2][:-30] + b"\xff!\x00Z" * 7 + b"##"
    assert quality.probabilities(model, [changed])[0] != pytest.approx(first[2], abs=1e-7)


def test_gradients():
    model = {k: v.astype(np.float64) for k, v in quality.initial(3).items()}
    draw = np.random.default_rng(0)
    model["out"] = draw.standard_normal(len(model["out"]))
    texts, labels = [b"some text, longer than a chunk " * 40, b"xx", b"###!!!" * 9], np.array([1.0, 0.0, 0.0])

    def loss():
        z = quality._forward(model, *quality._laid_out(texts))["logit"]
        return float(np.mean(np.logaddexp(0, z) - labels * z))

    grads = quality._gradients(model, texts, labels)
    for name, at in (("filters", (5, 3)), ("bias", (2,)), ("out", (1,)), ("out", (30,)), ("embed", (ord("t"), 1)), ("offset", (0,))):
        old, step = model[name][at], 1e-5
        model[name][at] = old + step
        up = loss()
        model[name][at] = old - step
        down = loss()
        model[name][at] = old
        assert grads[name][at] == pytest.approx((up - down) / (2 * step), abs=2e-4)


def test_quality_held_out(spark):
    folder = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{folder}/{n}.parquet") for n in ("documents", "labels"))
    model = quality.fit(docs, labels)
    got = {r["doc_id"]: r["score"] for r in quality.scored(docs.withColumn("score", F.lit("x")), model).collect()}
    held = [(r["quality"], got[r["doc_id"]]) for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0]
    good, bad = [s for q, s in held if q], [s for q, s in held if not q]
    assert sum(s >= 0.3 for s in good) >= 0.97 * len(good)
    assert sum(a > b for a in good for b in bad) > 0.95 * len(good) * len(bad)
    odd = spark.createDataFrame([(None, None), (1, ""), (2, "x" * 300_000)], "doc_id long, text string")
    rows = quality.scored(odd, model).collect()
    assert all(0 <= r["score"] <= 1 for r in rows) and rows[0]["score"] == rows[1]["score"]
    assert quality.keep_good(odd.limit(0), model).count() == 0
    empty = quality.fit(docs.limit(0), labels)
    assert quality.probabilities(empty, [b"x"]) == [0.5]


def test_quality_sample_is_bounded_and_ordered(spark):
    texts = [(i, f"{'good words here' if i % 2 else '### $$$ !!!'} {i}") for i in range(60)] + [(3, "another text of three"), (3, None), (None, "no id"), (70, "x" * 5000)]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)] * 2 + [(3, 0), (None, 1), (5, None), (70, 1)], "doc_id long, quality int")
    first = quality.fit(docs, labels, epochs=1)
    again = quality.fit(docs.repartition(7), labels.repartition(5), epochs=1)
    assert all((first[k] == again[k]).all() for k in first)
    small, same = quality.fit(docs, labels, sample_bytes=200, epochs=1), quality.fit(docs.where("doc_id < 70"), labels, sample_bytes=200, epochs=1)
    assert any((first[k] != small[k]).any() for k in first) and all((small[k] == same[k]).all() for k in small)


def test_quality_query_on_documents(spark):
    rows = quality.quality_of_documents(spark, "/root/testdata/sf0.001").collect()
    ids = [r["doc_id"] for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id").collect()]
    assert sorted(r["doc_id"] for r in rows) == sorted(ids)
    for r in rows:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)


# archives through their query


def test_archive_query_on_pages(spark, tmp_path):
    rows = [(r["page_id"], r["url"], r["html"]) for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()]
    rows += [(10_000 + i, rows[i % 3][1], rows[i % 5][2]) for i in range(40)] + [(20_000, "http://a/", None), (20_001, None, "é" * 50), (20_002, "x", "é" * 50), (20_003, "y", "é" * 49), (20_004, "z", "é" * 49)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    keeper = {}
    for page, _, html in sorted(rows, key=lambda r: r[0]):
        keeper.setdefault((html or "").encode(), page)
    got = {r["page_id"]: r for r in warc.archived_pages(spark, str(tmp_path)).collect()}
    assert sorted(got) == sorted(r[0] for r in rows)
    revisits = 0
    for page, _, html in rows:
        body = (html or "").encode()
        first = keeper[body]
        again = len(body) >= 100 and first != page
        revisits += again
        r = got[page]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(body), hashlib.sha256(body).hexdigest())
        assert (r["record_type"], r["refers_to"]) == (("revisit", first) if again else ("response", None))
    assert revisits >= 40


# language-model scores


def small_words(extra=(), depth=None):
    """A vocabulary of the most frequent word, words with leaves, and words under trees of two levels."""
    import pyarrow as pa

    names = [f"w{i}" for i in range(scoring.DIRECT + 3 * scoring.BUCKETS - 5)]
    n = np.array([2.0 + 5000 // (i + 1) for i in range(len(names))])
    spell = np.log(np.full((scoring.SLOTS, 257), 1 / 257, np.float32))
    return scoring.Words(pa.array(names), n, 2, int(n.sum()) + 100, spell)


def one_by_one(model, words, own, context):
    """Log-probability of one word by a plain walk through the output tree."""
    h = np.tanh(model["hidden"] + sum(model["place"][k] * model["embed"][c] for k, c in enumerate(context)))
    number = int(own)
    bucket = None
    if number == words.rare:
        leaf = scoring.LEAVES - 1
    elif number < scoring.DIRECT:
        leaf = number
    else:
        bucket, rest = divmod(number - scoring.DIRECT, 1 << words.depth)
        leaf = scoring.DIRECT + bucket
    c, m = divmod(leaf, scoring.MEMBERS)
    a = h @ model["classes"] + model["class_bias"]
    b = h @ model["members"][c] + model["member_bias"][c]
    out = a[c] - np.log(np.exp(a).sum()) + b[m] - np.log(np.exp(b).sum())
    if bucket is not None:
        node = 1
        for bit in range(words.depth - 1, -1, -1):
            right = rest >> bit & 1
            row = model["nodes"][(bucket << words.depth) + node]
            x = h @ row[:-1] + row[-1]
            out -= np.log1p(np.exp(-x if right else x))
            node = 2 * node + right
    return out


def shaken(words, seed=3):
    model, draw = scoring.start(words), np.random.default_rng(seed)
    return {k: v + draw.standard_normal(v.shape).astype(np.float32) * 0.2 for k, v in model.items()}


def test_scores_match_single_words():
    words = small_words()
    model = shaken(words)
    draw = np.random.default_rng(1)
    texts = [draw.integers(0, words.rare + 1, n).astype(np.uint16) for n in (7, 0, 1, 40, 300)]
    target, context = scoring.windows(texts, words.outside)
    assert len(target) == sum(map(len, texts))
    network = scoring.Network(model, words.depth)
    fast, at = scoring.log_probabilities(network, target, context, step=64), 0
    for ids in texts:
        padded = [words.outside] * 2 + ids.tolist() + [words.outside] * 2
        for i, own in enumerate(ids):
            want = one_by_one(model, words, own, [padded[i], padded[i + 1], padded[i + 3], padded[i + 4]])
            assert fast[at] == pytest.approx(want, abs=1e-4)
            at += 1
    # all words, and the leaf of words that are spelled, share one unit of probability with the tree's open places
    everything = np.arange(words.rare + 1)
    p = np.exp(network.run(everything, np.repeat(context[:, :1], len(everything), axis=1))[0])
    assert 0.9 < p.sum() <= 1 + 1e-4 and len(np.unique(np.round(np.log(p), 9))) == len(p)


def test_gradients_match_differences():
    words = small_words()
    model = {k: v.astype(np.float64) for k, v in shaken(words).items()}
    draw = np.random.default_rng(2)
    target, context = scoring.windows([draw.integers(0, words.rare + 1, 60).astype(np.uint16)], words.outside)
    network = scoring.Network(model, words.depth)
    _, grads = network.run(target, context, learn=True)
    for k in (*scoring.DENSE, *scoring.SPARSE):
        if k in scoring.SPARSE:
            met, g, times = grads[k]
            full = np.zeros(model[k].shape)
            full[met] = g
            assert times.sum() == (4 * len(target) if k == "embed" else 2 * ((target >= scoring.DIRECT) & (target < words.rare)).sum())
        else:
            full = grads[k]
        for flat in np.argsort(-np.abs(full).ravel())[:: max(1, np.count_nonzero(full) // 5)][:6]:
            at = np.unravel_index(flat, full.shape)
            old = model[k][at]
            model[k][at] = old + 1e-5
            up = -network.run(target, context)[0].sum()
            model[k][at] = old - 1e-5
            down = -network.run(target, context)[0].sum()
            model[k][at] = old
            assert full[at] == pytest.approx((up - down) / 2e-5, rel=2e-3, abs=2e-3)


def test_a_step_looks_up_and_adds_each_position_once(monkeypatch):
    words = small_words()
    model, draw = shaken(words), np.random.default_rng(4)
    texts = [draw.integers(0, words.rare + 1, n).astype(np.uint16) for n in (1, 0, 90, 2, 400)]
    target, context = scoring.windows(texts, words.outside)
    flat, where = scoring.laid_out(texts, words.outside)
    network, added, inner = scoring.Network(model, words.depth), [], scoring._by_row
    want, by_word = network.run(target, context, learn=True)
    monkeypatch.setattr(scoring, "_by_row", lambda numbers, *rest: added.append(numbers.size) or inner(numbers, *rest))
    got, grads = network.over(flat, where, learn=True)
    below = (target >= scoring.DIRECT) & (target < words.rare)
    assert sorted(added) == sorted([len(target) + 2 * (len(texts) + 1), words.depth * below.sum()])  # not four times the words
    assert np.allclose(got, want, atol=1e-5)
    for k in scoring.DENSE:
        assert np.allclose(grads[k], by_word[k], rtol=1e-3, atol=1e-3)
    for k in scoring.SPARSE:
        both = []
        for rows, g, times in (grads[k], by_word[k]):
            full = np.zeros((len(model[k]), g.shape[1] + 1))
            full[rows, :-1], full[rows, -1] = g, times
            both.append(full)
        assert np.allclose(*both, rtol=1e-3, atol=1e-3)
    # words taken in pieces of any size see the same neighbours
    pieces = [scoring.part_of(flat, where, s, min(s + 64, len(where))) for s in range(0, len(where), 64)]
    assert np.allclose(np.concatenate([network.over(*p)[0] for p in pieces]), want, atol=1e-5)
    again, at = scoring.joined(pieces)
    assert np.allclose(network.over(again, at)[0], want, atol=1e-5)


def test_spelling_is_a_distribution(spark):
    words = ["abc", "abd", "", "é", "x" * 5000, "abc"]
    rare = spark.createDataFrame([(w, i + 1) for i, w in enumerate(words)], "word string, n long")
    total = {r["slot_next"]: r["n"] for r in scoring.spelling_counts(rare).collect()}
    want = {}
    for i, w in enumerate(words):
        body = w.encode()
        for at in range(len(body) + 1):
            before = (b"\0\0\0" + body)[at : at + 3]
            slot = (int.from_bytes(before, "big") * 0x9E3779B1 & 0xFFFFFFFF) >> 20
            key = slot * 257 + (body[at] if at < len(body) else scoring.END)
            want[key] = want.get(key, 0) + i + 1
    assert total == want


def test_model_beats_unigrams_on_other_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    seen, other = docs.where("doc_id % 5 <> 0"), docs.where("doc_id % 5 = 0")
    counts = scoring.word_counts(seen, most=100_000)
    plain = {}
    for r in seen.collect():
        for w in (r["text"] or "").encode().lower().split():
            plain[w.decode()] = plain.get(w.decode(), 0) + 1
    assert {r["word"]: r["n"] for r in counts.collect()} == plain
    words = scoring.vocabulary(counts)
    assert words.total == sum(plain.values()) and len(words.words) == sum(n > 1 for n in plain.values())
    assert all(plain[w] == n for w, n in zip(words.words.to_pylist(), words.n))
    cut = scoring.vocabulary(counts, 300)  # fewer words than occur twice: the more frequent ones
    assert 200 < len(cut.words) <= 300 and min(cut.n) > max(n for w, n in plain.items() if w not in set(cut.words.to_pylist()))
    mean = lambda rows: sum(r["log_prob"] for r in rows) / sum(r["n_tokens"] for r in rows)
    held = scoring.numbered(other, words)
    model = scoring.fit(scoring.numbered(seen, words), words)
    assert mean(scoring.scored(held, model, words).collect()) > mean(scoring.scored(held, scoring.start(words), words).collect()) + 0.3


def test_scores_do_not_hang_on_partitions(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    one, many = (
        {r["doc_id"]: r["score"] for r in scoring.score_texts(d).collect()} for d in (docs.coalesce(1), docs.repartition(8))
    )
    assert one.keys() == many.keys() and max(abs(one[k] - many[k]) for k in one) < 1e-3


def test_scoring_odd_input(spark):
    odd = spark.createDataFrame(
        [(1, None), (None, ""), (2, "word"), (2, "word"), (3, "w " * 250_000), (4, " \n\t "), (5, "WORD once")], "doc_id long, text string"
    )
    odd = odd.withColumn("score", F.lit("x")).withColumn("place", F.lit("x")).withColumn("numbers", F.lit("x"))
    rows = scoring.score_texts(odd.coalesce(1)).collect()
    assert [(r["doc_id"], r["n_tokens"]) for r in rows] == [(1, 0), (None, 0), (2, 1), (2, 1), (3, 250_000), (4, 0), (5, 2)]
    assert rows[0]["log_prob"] == rows[5]["log_prob"] == 0 and rows[2]["log_prob"] == rows[3]["log_prob"] < 0
    assert rows[4]["score"] == pytest.approx(rows[4]["log_prob"] / 250_000)
    assert rows[6]["score"] < rows[2]["score"]
    assert scoring.score_texts(odd.limit(0)).count() == 0
    alone = scoring.score_texts(odd.where("doc_id = 5")).collect()  # no word occurs twice: all are spelled
    assert alone[0]["n_tokens"] == 2 and alone[0]["log_prob"] < 0


# pipeline


def test_pipeline_stages(spark):
    import corpus_pipeline
    from incidence_engine.llm.common import table, written

    sf = "/root/testdata/sf0.01"
    docs = table(spark, sf, "documents")
    left = [docs.count()]
    for at, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = written(stage(spark, docs, sf), "stage")
        if at < 4:
            assert out.columns == docs.columns
            assert out.select("doc_id").exceptAll(docs.select("doc_id")).count() == 0
            docs = out
            left.append(out.count())
    assert left[0] > left[1] > left[2] > left[3] == left[4] > 0.5 * left[0]
    assert docs.where(F.char_length("text") != F.col("n_chars")).count() == 0
    assert out.agg(F.countDistinct("doc_id")).first()[0] == left[4]
    whole = corpus_pipeline.run(spark, sf)
    assert whole.count() == out.count()


def test_pipeline_odd_documents(spark, sf):
    import corpus_pipeline

    rows = [(1, None, "en", "s", None), (2, "", None, None, 0), (None, "the of and " * 30, "en", "s", 330), (3, "api_key = abcdef123456 the of", "en", "s", 29)] * 2
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for source in (docs, docs.limit(0)):
        out = source
        for _, stage in corpus_pipeline.STAGES:
            out = stage(spark, out, sf)
        out.collect()
