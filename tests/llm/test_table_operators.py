"""Sharding, mixing, embeddings, HTML and the pipeline."""

import hashlib
import math
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F

from tests.llm.conftest import ODD
from tidelake.llm import compression_quality as cq
from tidelake.llm import queries
from tidelake.llm import string_kernel_toxicity as sk
from tidelake.llm.embedding_dedup import near_vectors
from tidelake.llm.html_blocks import blocks
from tidelake.llm.html_lstm import extract, extract_main_text, made_examples, trained, vectorise, Labeller
from tidelake.llm.mixing import DIMS, form_topic, mix_sources, rake, word_tokens
from tidelake.llm.sharding import rendezvous, shard_records
from tidelake.llm.shingles import utf8, word_hashes
from tidelake.llm.string_tiling import tile

SF = "/root/testdata/sf0.01"


def winner(key, weights):
    u = [(int(hashlib.md5(f"{key}:{i}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52 for i in range(len(weights))]
    return min((-math.log(x) / w, i) for i, (x, w) in enumerate(zip(u, weights, strict=True)) if w > 0)[1]


def test_sharding(spark, docs_pdf):
    got = queries.op6(spark, SF).toPandas()
    assert len(got) == len(docs_pdf) and set(got.law) == {"key"}
    text = dict(zip(docs_pdf.doc_id, docs_pdf.text, strict=True))
    for r in got.itertuples():
        raw = text[r.doc_id].encode()
        assert (r.size, r.text_crc32, r.shard, r.grown_shard) == (len(raw) + 1, zlib.crc32(raw), winner(r.doc_id, [1] * 16), winner(r.doc_id, [1] * 17))
        assert r.grown_shard in (r.shard, 16)
    for _, g in got.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))


def test_weights_and_odd_rows(spark, odd, none):
    ids = spark.range(20_000).select("id", rendezvous(F.col("id"), [1, 3, 0, 2]).alias("s")).groupBy("s").count().collect()
    share = {r.s: r["count"] / 20_000 for r in ids}
    assert 2 not in share and abs(share[0] - 1 / 6) < 0.02 and abs(share[1] - 0.5) < 0.02
    out = shard_records(odd, [1, 1]).toPandas()
    assert len(out) == len(ODD) and {"h", "n"} <= set(out.columns)
    for _, g in out.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))
    assert shard_records(none, [1, 1]).count() == 0


def ipf(cells, dims, power, sweeps=400):
    x = cells.w.to_numpy(float).copy()
    total = x.sum()
    targets = {}
    for d in dims:
        s = cells.groupby(d).w.sum() ** power
        targets[d] = (s / s.sum()).to_dict()
    for _ in range(sweeps):
        for d in dims:
            own = pd.Series(x).groupby(cells[d].to_numpy()).sum()
            x = x * np.array([targets[d][v] * total / own[v] for v in cells[d]])
    return x, targets


def test_raking_against_numpy(spark):
    r = np.random.default_rng(1)
    cells = pd.DataFrame([(f"s{a}", f"l{b}", f"t{c}", float(r.integers(1, 1000))) for a in range(6) for b in range(3) for c in range(3)], columns=[*DIMS, "w"])
    want, targets = ipf(cells, DIMS, 0.5)
    got = rake(spark.createDataFrame(cells), dict.fromkeys(DIMS, 0.5)).toPandas().merge(cells.assign(want=want), on=[*DIMS, "w"])
    assert len(got) == len(cells) and np.allclose(got.x, got.want, rtol=1e-4)
    for d in DIMS:
        share = got.groupby(d).x.sum() / got.x.sum()
        assert all(abs(share[v] - t) < 1e-5 for v, t in targets[d].items())


def test_mixing(spark, odd, none):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = mix_sources(docs).toPandas()
    assert (out.u < out.p).all() and set(docs.columns) <= set(out.columns) and 100 < len(out) < 900
    again = mix_sources(docs.repartition(3)).toPandas()
    assert set(out.doc_id) == set(again.doc_id)
    # what is kept, with its weight, has the raked shares within sampling error
    kept = out.assign(t=out.tokens * out.weight).groupby("lang").t.sum()
    all_ = docs.select("lang", word_tokens(F.col("text")).alias("w")).toPandas().groupby("lang").w.sum() ** 0.7
    assert (abs(kept / kept.sum() - all_ / all_.sum()) < 0.12).all()
    given = mix_sources(docs, {"lang": {"en": 1.0}}, share=None).toPandas()
    assert set(given.lang) == {"en"} and set(given.doc_id) == {r.doc_id for r in docs.where("lang = 'en'").collect()}
    assert mix_sources(none).count() == 0
    got = mix_sources(odd, share=1e9).toPandas()
    assert len(got) >= 5 and list(got.columns[:6]) == odd.columns
    topics = {r[0] for r in docs.select(form_topic(F.col("text"))).distinct().collect()}
    assert len(topics) >= 4


def brute_links(vecs, share=0.95):
    ok = {i for i, (_, v) in enumerate(vecs) if v and all(x is not None and math.isfinite(x) for x in v) and any(v)}
    n, root = [0] * len(vecs), list(range(len(vecs)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in ok:
        for b in ok:
            if a < b and len(vecs[a][1]) == len(vecs[b][1]):
                x, y = np.array(vecs[a][1], float), np.array(vecs[b][1], float)
                if x @ y / math.sqrt(x @ x) / math.sqrt(y @ y) >= share:
                    n[a] += 1
                    n[b] += 1
                    root[max(find(a), find(b))] = min(find(a), find(b))
    low = {}
    for i, (k, _) in enumerate(vecs):
        low[find(i)] = min(low.get(find(i), k), k)
    return sorted((k, n[i], low[find(i)], k == low[find(i)]) for i, (k, _) in enumerate(vecs))


def test_near_vectors(spark):
    r = np.random.default_rng(3)
    vecs = []
    for c in r.standard_normal((30, 16)):
        for _ in range(r.integers(1, 12)):
            vecs.append((c + r.standard_normal(16) * r.choice([0, 0.1, 0.25])).astype(np.float32).tolist())
    vecs += [None, [], [0.0] * 16, [math.nan] + [1.0] * 15, [math.inf] + [1.0] * 15, [None] + [1.0] * 15, [1.0, 2.0], [2.0, 4.0], vecs[0], vecs[0]]
    rows = [(int(i), v) for i, v in zip(r.permutation(len(vecs)), vecs, strict=True)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    for cell, block in ((2500, 4096), (40, 16)):
        got = sorted(tuple(x) for x in near_vectors(df, margin=100.0, cell_rows=cell, block=block).collect())
        assert got == brute_links(rows), (cell, block)
    assert near_vectors(df.where("false")).count() == 0
    assert near_vectors(df.where("embedding is null")).collect()[0].kept


def test_recall_of_the_query(spark):
    pdf = pd.read_parquet(f"{SF}/embeddings.parquet")
    want = brute_links([(int(i), [float(x) for x in v]) for i, v in zip(pdf.vec_id, pdf.embedding, strict=True)])
    got = sorted(tuple(x) for x in queries.op5(spark, SF).collect())
    assert sum(g[1] for g in got) >= 0.99 * sum(w[1] for w in want) and all(g[1] <= w[1] for g, w in zip(got, want, strict=True))


def test_blocks():
    page = "<head><title>t</title></head><body><p>a&amp;b  <b>c</b>d<br>e<p>f<!-- x --><script>g</p></script>h<ul><li>i<li>j</ul>k &nbsp; l<img alt='>'>m <a href=x>n</a"
    assert [b.text for b in blocks(page)] == ["a&b cd e", "fh", "i", "j", "k lm n"]
    assert blocks(None) == blocks("") == []


def test_labeller_gradients():
    net = Labeller()
    data = made_examples(3, 1)
    pack, y = Labeller.pack([vectorise(b) for b, _ in data]), np.concatenate([y for _, y in data])
    for n in net.w:
        net.w[n] = net.w[n].astype(np.float64)
    grad, _ = net.gradients(pack, y)
    for n in ("xf", "hb", "out", "path"):
        at = np.unravel_index(np.abs(grad[n]).argmax(), grad[n].shape)
        ends = []
        for e in (1e-2, -1e-2):
            net.w[n][at] += e
            ends.append(net.gradients(pack, y)[1])
            net.w[n][at] -= e
        assert abs((ends[0] - ends[1]) / 2e-2 - grad[n][at]) < 0.02 * abs(grad[n][at]) + 1e-4, n


def test_main_text(spark):
    net = trained()
    made = made_examples(150, 999)
    p, y = net.probabilities(Labeller.pack([vectorise(b) for b, _ in made])), np.concatenate([y for _, y in made])
    assert ((p >= 0.5) == y).mean() > 0.97
    pages = pd.read_parquet(f"{SF}/pages.parquet")
    got = {r.page_id: r for r in queries.op4(spark, SF).collect()}
    for i, h in zip(pages.page_id, pages.html, strict=True):
        want = "\n".join(b.text for b in blocks(h) if "article" in b.path)
        assert got[i].text == want and got[i].n_chars == len(want)
    odd = spark.createDataFrame([(1, "u", None, 1), (1, "u", "", 2), (None, None, "<p>", 3)], "page_id long, url string, html string, text int")
    assert [r.text for r in extract_main_text(odd).collect()] == ["", "", ""]
    assert extract_main_text(odd.where("false")).count() == 0
    assert extract(["<p>x</p>" * 3000], net)


def test_pipeline(spark, odd, tmp_path):
    import corpus_pipeline as cp
    from tests.llm.test_ngram_jaccard import brute

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    state, sizes = docs, [docs.count()]
    for k, (_, stage) in enumerate(cp.STAGES):
        out = stage(spark, state, SF)
        out.write.parquet(str(tmp_path / str(k)))
        before, state = state, spark.read.parquet(str(tmp_path / str(k)))
        sizes.append(state.count())
        if k < 4:
            assert state.columns == docs.columns
        if k == 0:  # every row by itself, with a model fitted on the same labelled rows
            labels = spark.read.parquet(f"{SF}/labels.parquet")
            model = sk.fit(cq.training_rows(docs, labels, "toxic", F.lit(True), sk.TRAIN_ROWS))
            values = sk.UnitValues(model.landmarks)
            assert sorted(r.doc_id for r in state.collect()) == sorted(r.doc_id for r in docs.collect() if sk.scores([r.text], model, values)[0] < cp.TOXIC_FROM)
        if k == 2:  # every document tiled with every item
            hashed = lambda t: word_hashes(*utf8(pa.array([t or ""])))[0]
            items = [h for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect() if len(h := hashed(r.text))]
            covers = lambda h: any(sum(n for *_, n in tile(h, i, min(5, len(i)))) >= 0.4 * len(i) for i in items)
            assert sorted(r.doc_id for r in state.collect()) == sorted(r.doc_id for r in before.collect() if not covers(hashed(r.text)))
        if k == 1:
            rows = [(r.doc_id, r.text) for r in before.collect()]
            want = {i for i, (_, c) in brute(rows, 5, 80, 100).items() if i == c}
            assert {r.doc_id for r in state.collect()} == want
    assert sizes[0] > sizes[1] > sizes[2] > sizes[3] > sizes[4] == sizes[5] > 100
    for name, stage in cp.STAGES:
        assert stage(spark, odd, SF).count() <= len(ODD), name
        assert stage(spark, odd.where("false"), SF).count() == 0, name
    assert {r.doc_id for r in cp.near_duplicates(spark, odd, SF).collect()} == {1, 2, 3, 4, 5, 6, 7, None}
