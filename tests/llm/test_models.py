"""Held-out accuracy of the fitted scores, WARC round trips and the pipeline's edges."""

import hashlib
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from fieldindex.llm import quality, toxicity, warc
from fieldindex.llm._labelled import all_labelled
from fieldindex.llm._shared import scratch

SF = "/root/testdata/sf0.01"


def auc(rows):
    pos, neg = [r.score for r in rows if r.y], [r.score for r in rows if not r.y]
    return np.mean([(p > n) + (p == n) / 2 for p in pos for n in neg])


@pytest.mark.parametrize("query,label,least", [(quality.op6_quality, "quality", 0.95), (toxicity.op9_toxicity, "toxic", 0.85)])
def test_held_out_scores(spark, query, label, least):
    labels = spark.read.parquet(f"{SF}/labels.parquet").selectExpr("doc_id", f"{label} as y")
    rows = query(spark, SF).join(labels, "doc_id").where("held_out").collect()
    if label == "toxic":
        assert np.mean([r.predicted == r.y for r in rows]) > 0.93
    assert auc(rows) > least and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in rows)


def test_models_without_labels_or_texts(spark):
    docs = spark.createDataFrame([(1, "a fine text", 9), (2, None, 9), (2, "", 9), (None, "x", 9)], "doc_id long, text string, label int")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for fit, score, keep in ((quality.fit_quality, quality.score_quality, quality.keep_good), (toxicity.fit_toxicity, toxicity.score_toxicity, toxicity.keep_ordinary)):
        model = fit(docs, none)
        assert score(docs, model).count() == 4
        assert keep(docs, model).columns == docs.columns
        one = fit(docs, spark.createDataFrame([(1, 1, 1), (1, 0, 0), (7, None, None)], none.schema))
        assert all(r.score >= 0.5 for r in score(docs, one).collect())
        assert score(docs.limit(0), model).count() == 0


def test_additive_model_learns_an_interaction():
    rng = np.random.default_rng(1)
    x = rng.random((4000, len(quality.FEATURES)))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    m = quality.AdditiveModel().fit(x, y)
    assert ((m.margins(x) > 0) == y).mean() > 0.9 and (1, 0) in m.pairs


def _toxicity_model(least=3.0):
    ordinary = [b"the cat sat on the mat".split(), b"a dog and the cat ran".split(), b"you sat down".split()] * 4
    toxic = [b"you are a fool".split(), b"shut up you fool".split(), b"the fool shut up".split()] * 3
    pairs, corpus = {}, {}
    for c, texts in enumerate((ordinary, toxic)):
        for words in texts:
            for u, v in zip([toxicity.START, *words[:-1]], words):
                pairs.setdefault((u, v), [0, 0])[c] += 1
                corpus[v] = corpus.get(v, 0) + 2
    corpus[b"elsewhere"] = 5  # only in documents without labels
    words = {w: [sum(n[c] for (_, v), n in pairs.items() if v == w) for c in (0, 1)] + [sum(v == w for _, v in pairs), corpus[w]] for w in corpus}
    before = {u: [sum(n[c] for (x, _), n in pairs.items() if x == u) for c in (0, 1)] for u, _ in pairs}
    tokens = tuple(sum(n[c] for n in pairs.values()) for c in (0, 1))
    totals = toxicity.Totals(tokens, len(pairs), len({v for _, v in pairs}), sum(corpus.values()), len(corpus))
    m = toxicity.ToxicityModel({w: tuple(x) for w, x in words.items()}, {k: tuple(x) for k, x in pairs.items()}, before, totals, least)
    m.common = {w: tuple(x[2:]) for w, x in words.items()}  # all words, not only those that a score needs
    return m, corpus


def test_kneser_ney_sums_to_one():
    m, corpus = _toxicity_model()
    assert m.own[1] and m.own_pairs[0]
    for u in (toxicity.START, b"the", b"you", b"shut", b"fool", b"never"):
        for c in (0, 1):
            assert abs(sum(m.probability(c, u, v) for v in [*corpus, b"unknown word"]) - 1) < 1e-12
    # the word before matters, rare expressions are smoothed into what both share, and what isn't needed cancels
    assert m.log_ratio(b"the", b"fool") > 1 and m.log_ratio(b"the", b"cat") < 0
    for u, v in ((b"never", b"elsewhere"), (b"you", b"down"), (b"a", b"dog")):
        if v not in m.marked:
            assert abs(m.log_ratio(u, v) - np.log(m.probability(1, u, v) / m.probability(0, u, v))) < 1e-12


def test_evidence_is_the_difference_of_normalised_log_likelihoods():
    m, _ = _toxicity_model()
    for text in (b"You fool, shut up!", b"the cat sat on elsewhere", b"x", b""):
        words = toxicity.words_of(text)
        logs = [sum(np.log(m.probability(c, u, v)) for u, v in zip([toxicity.START, *words[:-1]], words)) for c in (0, 1)]
        assert abs(m.evidence([text])[0] - ((logs[1] - logs[0]) / len(words) if words else 0)) < 1e-9
    long = b"the cat sat on the mat " * 50_000 + b"you fool"
    assert m.evidence([long])[0] < m.evidence([b"you fool"])[0]


def test_warc_round_trip_of_chunks(spark):
    big = "é" * 200_000
    rows = [(5, "http://a/\n", big), (3, None, big), (9, "u", None), (8, "u", ""), (None, "n", big), (2, "v", "x" * 99), (1, "w", "x" * 99), (6, "p", "line\r\n\r\nWARC/1.1\r\n" * 9)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(2)
    root = scratch(spark, "w")
    runs = warc.archive(pages, root)
    back = warc.read_archives(runs, root, payloads=True).collect()
    texts = {}
    for r in sorted(back, key=lambda r: r.chunk_no):
        texts.setdefault((r.record_id, r.record_type), []).append(bytes(r.chunk))
    for i, _, t in rows:
        kind = "revisit" if t == big and i != 3 else "response"
        assert b"".join(texts[(i, kind)]) == (b"" if kind == "revisit" else (t or "").encode())
    assert {(r.record_id, r.refers_to) for r in back if r.record_type == "revisit"} == {(5, 3), (None, 3)}
    small = warc.archive(pages.withColumn("chunk", F.lit(1)).withColumn("row_key", F.lit("x")), root + "s", chunk=1000)  # many chunks over batches
    again = warc.read_archives(small, root + "s").collect()
    key = lambda r: (str(r.record_id), r.payload_digest, r.payload_bytes, r.record_type, str(r.refers_to))
    assert sorted({key(r) for r in again}) == sorted({key(r) for r in back})
    assert {r.payload_digest for r in again} == {hashlib.sha256((t or "").encode()).hexdigest() for _, _, t in rows}
    none = warc.archive(pages.limit(0), root + "e")
    assert warc.read_archives(none, root + "e").count() == 0


def test_repeated_rows_have_records_of_their_own(spark):
    pages = spark.createDataFrame([(4, "u", "y" * 200)] * 2 + [(9, "u", "y" * 200)] * 2, "page_id long, url string, html string")
    root = scratch(spark, "w")
    runs = warc.archive(pages, root)
    names, refers = [], []
    for r in runs.collect():
        with open(f"{root.removeprefix('file://')}/{r.file}", "rb") as f:
            f.seek(r.start)
            for h, pieces in warc._records(f, r.length):
                list(pieces)
                names.append(h["WARC-Record-ID"])
                refers.append(h.get("WARC-Refers-To"))
    assert len(set(names)) == 4 and refers.count(None) == 2 and set(refers) - {None} < set(names)


def test_no_exchange_carries_a_payload(spark):
    pages = spark.createDataFrame([(4, "u", "y" * 200)], "page_id long, url string, html string")
    rows = pages.selectExpr("page_id as record_id", "url", "encode(html, 'UTF-8') as payload")
    cut = warc.chunk_rows(rows, F.col("payload"), ["record_id"])._jdf.queryExecution().executedPlan().toString()
    told = warc.typed(warc.record_table(rows, scratch(spark, "c"), F.col("payload")))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in cut and "payload_digest" in told
    assert not any(w in told for w in ("payload#", "chunk#", "html"))


def test_pipeline_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = kept
        kept = warc.written(stage(spark, kept, SF), name)
        assert kept.columns == docs.columns and kept.count() <= before.count()
        assert kept.join(before.select("doc_id"), "doc_id", "left_anti").isEmpty()
    pieces = corpus_pipeline.STAGES[-1][1](spark, kept, SF)
    assert pieces.select("doc_id").distinct().count() == kept.count() > 0.5 * docs.count()


def test_toxicity_counts_every_labelled_document(spark):
    """Pairs, words and contexts of all labelled rows that aren't held out, however many, against a plain count."""
    rng = np.random.default_rng(3)
    texts = [" ".join(f"w{i}" for i in rng.integers(0, 9, rng.integers(0, 12))) for _ in range(300)]
    rows = [(i, t) for i, t in enumerate(texts)] + [(7, texts[7]), (7, "w1 other"), (400, texts[3]), (None, "w1 w2")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in [*range(300), 400]], "doc_id long, toxic int")
    sample = all_labelled(docs, labels, "toxic", 4, 2)
    seen, weight = {}, {}
    for i, t in rows:
        if i is not None and zlib.crc32(str(i).encode()) % 4 != 2:
            seen[t, int(i % 3 == 0)] = set(zip([toxicity.START, *(words := toxicity.words_of(t.encode()))[:-1]], words))
            weight[t, int(i % 3 == 0)] = weight.get((t, int(i % 3 == 0)), 0) + 1
    assert {(r.text, r.label): r.weight for r in sample.collect()} == weight and sample.count() == len(seen)
    counts = {}
    for (_, c), pairs in seen.items():
        for p in pairs:
            counts.setdefault(p, [0, 0])[c] += 1
    different, bits, bitmap = toxicity.often_pairs(sample, sample.count())
    got = {(bytes(r.u), bytes(r.v)): [r.a0 + r.b0, r.a1 + r.b1] for r in toxicity.sample_pairs(sample, bits, bitmap).collect()}
    assert different == len(counts) and got == {p: n for p, n in counts.items() if max(n) > toxicity.RARE}
    for r in toxicity.context_words(sample).collect():
        w = bytes(r.word)
        assert [r.a0 + r.b0, r.a1 + r.b1] == [sum(n[c] for (_, v), n in counts.items() if v == w) for c in (0, 1)]
        assert [r.of_a0 + r.of_b0, r.of_a1 + r.of_b1] == [sum(n[c] for (u, _), n in counts.items() if u == w) for c in (0, 1)]
    before = {bytes(r.v): r.continuations for r in toxicity.continuations(sample, frozenset([b"w1", b"w2"])).collect()}
    assert before == {w: len({u for u, v in counts if v == w}) for w in (b"w1", b"w2")}
