"""Links of vectors that lie near few directions, kept shares of the pipeline, and pages without the tags of the head."""

import html
import random
import re
import time

import numpy as np
from tidelake import _tokenizer_assets
import pytest

from tidelake.llm import compression_quality as cq
from tidelake.llm.embedding_dedup import near_vectors
from tidelake.llm.html_blocks import blocks
from tidelake.llm.html_lstm import PageMaker, extract, trained
from tidelake.llm.ngram_jaccard import ngram_jaccard_classes
from tidelake.llm.secrets import KINDS, all_spans, base_spans, encoder, looks_random
from tidelake.llm.string_tiling import find_leaks


def test_no_link_of_low_rank_vectors_is_missed(spark):
    r = np.random.default_rng(12)
    basis = r.standard_normal((6, 64))
    x = r.standard_normal((1500, 6))
    near = x + 0.3 * np.sqrt((x * x).sum(1, keepdims=True)) * (lambda e: e / np.sqrt((e * e).sum(1, keepdims=True)))(r.standard_normal(x.shape))
    v = np.vstack([x, near]) @ basis
    u = v / np.sqrt((v * v).sum(1, keepdims=True))
    want = ((u @ u.T) >= 0.95).sum(1) - 1
    df = spark.createDataFrame([(i, a.tolist()) for i, a in enumerate(v)], "vec_id long, embedding array<double>")
    got = {a.vec_id: a.n_links for a in near_vectors(df, cell_rows=30).collect()}
    assert sum(want) > 1000 and [got[i] for i in range(len(v))] == want.tolist()


def test_rows_kept_by_the_pipeline_meet_the_targets(spark):
    import corpus_pipeline as cp

    rows = [(i, "ten short words are in this text as it is", "xx" if i % 50 == 0 else "en", "s") for i in range(6000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    kept = cp.mixing(spark, docs, "").toPandas()
    target = 0.02**0.7 / (0.02**0.7 + 0.98**0.7)
    assert list(kept.columns) == docs.columns and (kept.lang == "xx").sum() == 120
    assert abs((kept.lang == "xx").mean() - target) < 0.006


def test_head_without_end_tag():
    said = lambda page: [b.text for b in blocks(page)]
    assert said("<html><head><title>t</title><article><p>one</p><p>two</article></html>") == ["one", "two"]
    assert said("<head><meta charset=x><link rel=y><style>s{}</style><a href=x>l</a> m<p>n") == ["l m", "n"]
    assert said("<head><title>t</title>\n<script>x</script></head>\n<body>b") == ["b"]


def test_fallback_text_is_left_out():
    said = lambda page: [b.text for b in blocks(page)]
    for name in ("object", "canvas", "audio", "video"):
        assert said(f"<div>a<{name} x='y'><p>none <a href=z>of</a> <b>this</b></p></{name}>b</div>c") == ["a", "b", "c"]
        assert said(f"<div>a<{name}>never closed</div>c") == ["a", "c"]
    assert said("<object>x<object>y</object>z</object>w") == ["w"]


def made_page(maker, depth, wrapper, around_each):
    """A page without an article element: menu, main text in ``depth`` wrappers, a reader's comment, footer."""
    text = [maker.prose(5, 40) for _ in range(6)] + [" ".join(maker.prose(20, 40) for _ in range(30))]
    start, end = f"<{wrapper}>" * depth, f"</{wrapper.split()[0]}>" * depth
    said = [f"<p>{x}</p>" for x in text]
    body = "".join(start + x + end for x in said) if around_each else start + "".join(said) + end
    page = f'<body><nav><ul><li><a href=x>Home</a></li><li><a href=y>About</a></li></ul></nav><div class="content"><h1>Title here</h1>{body}</div>'
    page += f'<div class="comments"><p>{maker.prose(5, 20)}</p></div><footer><p>&copy; 2024 all rights</p></footer></body>'
    return page, "\n".join(["Title here", *(" ".join(html.unescape(x).split()) for x in text)])


@pytest.mark.parametrize("around_each", [False, True])
@pytest.mark.parametrize("wrapper", ["div", 'div class="row"', "section"])
def test_main_text_at_every_depth(wrapper, around_each):
    maker, net = PageMaker(321), trained()
    made = [made_page(maker, depth, wrapper, around_each) for depth in range(31) for _ in range(2)]
    got = extract([page for page, _ in made], net)
    assert np.mean([g == want for g, (_, want) in zip(got, made, strict=True)]) > 0.95
    held = [len(set(g.split("\n")) & set(want.split("\n"))) / len(set(want.split("\n"))) for g, (_, want) in zip(got, made, strict=True)]
    assert min(held) > 0.6 and np.mean(held) > 0.99


def test_paths_know_all_open_elements():
    page = "<nav>" + "<div>" * 50_000 + "x" + "</div>" * 49_999 + "y</div></nav></div></nav><p class='" + " ".join(f"c{chr(97 + i)}" for i in range(20)) + "'>z"
    x, y, z = blocks(page)
    assert "nav" in x.path and "nav" in y.path and len(x.path) == 3 and "nav" not in z.path and ".ct" in z.path


def test_spans_of_very_long_texts():
    enc = encoder(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    r = random.Random(4)
    run = lambda n: "".join(r.choice("abcdefghjkmnpqrstuvwxyzABCDEFGHJKLMNPQRSTUVWXYZ23456789") for _ in range(n))
    text = " ".join(x for _ in range(3000) for x in (run(24), "password=" + run(12), "00ff" * 8, "plain words of it"))
    base = base_spans(text)
    want = [(m.start(), m.end(), "token") for m in re.finditer(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{16,}", text[:30_000])]
    want = [s for s in want if s[1] < 29_000 and not any(a < s[1] and s[0] < b for a, b, _ in base) and looks_random(text[s[0] : s[1]], enc, 2.0)]
    start = time.thread_time()
    got = all_spans(text, enc, 2.0)
    assert time.thread_time() - start < 5
    assert len(want) > 100 and [s for s in got if s[2] == "token" and s[1] < 29_000] == want
    assert [s for s in got if s[2] != "token"] == sorted(base, key=lambda s: (s[0], KINDS.index(s[2])))


def test_a_very_long_text_in_every_text_operator(spark):
    long = " ".join(f"w{i % 977}" for i in range(400_000))
    docs = spark.createDataFrame([(1, long), (2, long + " more"), (3, "a few words only here")], "doc_id long, text string")
    assert sorted(tuple(r) for r in ngram_jaccard_classes(docs).select("doc_id", "component_id").collect()) == [(1, 1), (2, 1), (3, 3)]
    bench = spark.createDataFrame([(9, " ".join(f"w{i}" for i in range(100, 160)))], "item_id long, text string")
    assert [tuple(r) for r in find_leaks(docs, bench).select("doc_id", "coverage").orderBy("doc_id").collect()] == [(1, 1.0), (2, 1.0)]


def test_quality_scores_against_brute_force(spark):
    """The share of two sizes, compressed a slice at a time, through the fitted curve: once more with plain calls."""
    import zstandard as z

    good, bad = "A calm and even sentence of words.", "!!! BUY now %% BUY $$$"
    model = cq.fit([(f"{good} {i} " * 20, 1) if i % 4 < 2 else (f"{bad} {i} " * 20, 0) for i in range(60)])

    def size(parts, dictionary):
        c = z.ZstdCompressor(dict_data=z.ZstdCompressionDict(dictionary, dict_type=z.DICT_TYPE_AUTO), compression_params=z.ZstdCompressionParameters.from_level(cq.LEVEL, format=z.FORMAT_ZSTD1_MAGICLESS, write_content_size=False, write_dict_id=False, write_checksum=False))
        empty = len(c.compress(b"")) - 1
        return sum(len(c.compress(p)) - empty for p in parts)

    texts = [good * 3, bad * 300, "", "é mixed " + good + bad]
    want = []
    for t in texts:
        views = [[v[i : i + n] for i in range(0, len(v), n)] for v, n in ((t.encode(), cq.BYTE_SLICE), (cq.shapes(t), cq.SHAPE_SLICE))]
        x = 0.0
        for k, parts in enumerate(views):
            g, b = (size(parts, d) for d in model.dictionaries[2 * k : 2 * k + 2])
            x += 10 * model.weights[k] * (b - g) / (b + g + cq.DAMP)
        want.append(1 / (1 + np.exp(-(x + model.weights[2]))))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = [r.score for r in cq.quality_scores(df, model).orderBy("doc_id").collect()]
    assert np.allclose(got, want, atol=0.01) and got[0] > 0.9 > 0.1 > got[1]


def test_planted_links_in_clustered_vectors(spark):
    """Pairs planted at 0.951 to 0.99 in 60 tight and loose clusters, over many cells; the table's odd columns are not read."""
    r = np.random.default_rng(3)
    centers = r.standard_normal((60, 64))
    x = centers[r.integers(0, 60, 1500)] * r.choice([0.2, 1.0, 1.5], (1500, 1)) + r.standard_normal((1500, 64))
    u = x / np.sqrt((x * x).sum(1, keepdims=True))
    e = r.standard_normal(u.shape)
    e -= (e * u).sum(1, keepdims=True) * u
    e /= np.sqrt((e * e).sum(1, keepdims=True))
    cos = r.choice([0.951, 0.96, 0.99], (1500, 1))
    v = np.vstack([u, cos * u + np.sqrt(1 - cos * cos) * e])
    want = ((v @ v.T) >= 0.95).sum(1) - 1
    df = spark.createDataFrame([(i, a.tolist(), 1, 2, 3) for i, a in enumerate(v)], "vec_id long, embedding array<double>, cell int, v int, component_id int")
    got = {a.vec_id: a.n_links for a in near_vectors(df, cell_rows=60).collect()}
    assert want.sum() >= 3000 and [got[i] for i in range(len(v))] == want.tolist()
