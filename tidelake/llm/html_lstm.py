"""HTML main text by a recurrent block labeller.

Each block of a page becomes a vector: embeddings of its hashed tag path and of its hashed words, and a few measures. A
bidirectional LSTM in numpy reads the whole sequence of a page's blocks, so that each label knows what stands before and
behind it; blocks labelled as main text are joined. The network is trained here, on made pages whose main text is known
by construction: containers, class names, order, nesting and damage vary, and the words are random, so that the
labels have to come from structure.
"""

from __future__ import annotations

import math
import random
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidelake.llm.html_blocks import Block, blocks
from tidelake.llm.shingles import utf8, word_hashes

PATH_BUCKETS, WORD_BITS, PATH_DIM, WORD_DIM, MEASURES, HIDDEN = 4096, 8, 20, 8, 9, 24
#: Bounds of the training: made pages, passes over them.
PAGES, EPOCHS = 700, 9


def _hash(s: str, n: int) -> int:
    return zlib.crc32(s.encode("utf-8", "surrogatepass")) % n


@lru_cache(50_000)
def _path(path: tuple[str, ...]) -> list[int]:
    return [_hash(p, PATH_BUCKETS) for p in path[:-1]] + [_hash("leaf:" + path[-1], PATH_BUCKETS)]


def vectorise(page: list[Block]) -> tuple[list[list[int]], list[list[int]], np.ndarray]:
    """Path buckets, word buckets (of every word) and measures of each block, from its whole text."""
    n, rows = len(page), []
    h, first = word_hashes(*utf8(pa.array([b.text.encode("utf-8", "surrogatepass") for b in page], pa.binary())))
    buckets = (h >> np.uint64(64 - WORD_BITS)).tolist()
    words = [buckets[a:b] for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]
    for k, b in enumerate(page):
        signs = sum(map(b.text.count, ".,;:!?"))
        rows.append((min(math.log1p(len(b.text)) / 6, 1.5), b.linked, signs / len(b.text) * 10, k / n, k == 0, k == n - 1, min(len(b.path), 24) / 24, b.text[-1] in ".!?", min(n, 60) / 60))
    return [_path(b.path) for b in page], words, np.array(rows, np.float32).reshape(n, MEASURES)


class Labeller:
    """Embeddings, two LSTMs and a logistic output; parameters are float32 arrays in ``w``."""

    def __init__(self, seed: int = 11):
        r = np.random.default_rng(seed)
        d, h = PATH_DIM + WORD_DIM + MEASURES, HIDDEN
        g = lambda *s: (r.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.w = {"path": g(PATH_BUCKETS, PATH_DIM) * 3, "word": g(1 << WORD_BITS, WORD_DIM) * 2, "out": g(2 * h, 1)[:, 0], "bias": np.zeros(1, np.float32)}
        for side in "fb":
            self.w |= {"x" + side: g(d, 4 * h), "h" + side: g(h, 4 * h), "c" + side: np.r_[np.ones(h), np.zeros(3 * h)].astype(np.float32)}

    @staticmethod
    def pack(pages: list[tuple]) -> dict:
        """Flat block arrays of several pages and the padded layout (steps, pages)."""
        sizes = np.array([len(p[0]) for p in pages])
        steps = int(sizes.max())
        flat = {"p": [x for p in pages for x in p[0]], "w": [x for p in pages for x in p[1]], "m": np.concatenate([p[2] for p in pages])}
        out = {"m": flat["m"], "sizes": sizes}
        for k in "pw":
            n = np.array([len(x) for x in flat[k]])
            out[k] = (np.fromiter((i for x in flat[k] for i in x), np.int64, n.sum()), np.repeat(np.arange(len(n)), n), np.maximum(n, 1).astype(np.float32))
        page = np.repeat(np.arange(len(sizes)), sizes)
        step = np.arange(len(page)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        out |= {"page": page, "fwd": step, "bwd": sizes[page] - 1 - step, "steps": steps}
        return out

    def _embed(self, b: dict) -> np.ndarray:
        x = np.zeros((len(b["m"]), PATH_DIM + WORD_DIM + MEASURES), np.float32)
        for k, name, a, e, power in (("p", "path", 0, PATH_DIM, 0.5), ("w", "word", PATH_DIM, PATH_DIM + WORD_DIM, 1.0)):
            idx, owner, n = b[k]
            if len(idx):
                starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
                x[owner[starts], a:e] = np.add.reduceat(self.w[name][idx], starts, axis=0)
            x[:, a:e] /= (n**power)[:, None]
        x[:, PATH_DIM + WORD_DIM :] = b["m"]
        return x

    def _run(self, x: np.ndarray, b: dict, side: str) -> tuple[np.ndarray, dict]:
        h, steps, pages = HIDDEN, b["steps"], len(b["sizes"])
        at = b["fwd" if side == "f" else "bwd"]
        z = np.zeros((steps, pages, 4 * h), np.float32)
        z[at, b["page"]] = x @ self.w["x" + side] + self.w["c" + side]
        hs, cs = np.zeros((steps + 1, pages, h), np.float32), np.zeros((steps + 1, pages, h), np.float32)
        gates = np.zeros((steps, pages, 4 * h), np.float32)
        for t in range(steps):
            a = z[t] + hs[t] @ self.w["h" + side]
            a[:, : 3 * h] = 1 / (1 + np.exp(-np.clip(a[:, : 3 * h], -30, 30)))
            a[:, 3 * h :] = np.tanh(a[:, 3 * h :])
            gates[t] = a
            cs[t + 1] = a[:, :h] * cs[t] + a[:, h : 2 * h] * a[:, 3 * h :]
            hs[t + 1] = a[:, 2 * h : 3 * h] * np.tanh(cs[t + 1])
        return hs[1:][at, b["page"]], {"hs": hs, "cs": cs, "gates": gates, "at": at}

    def probabilities(self, b: dict) -> np.ndarray:
        x = self._embed(b)
        top = np.hstack([self._run(x, b, s)[0] for s in "fb"])
        return 1 / (1 + np.exp(-np.clip(top @ self.w["out"] + self.w["bias"], -30, 30)))

    def gradients(self, b: dict, y: np.ndarray) -> tuple[dict, float]:
        """Cross-entropy over blocks and its gradients, by back-propagation through both directions."""
        x, h = self._embed(b), HIDDEN
        runs = {s: self._run(x, b, s) for s in "fb"}
        top = np.hstack([runs[s][0] for s in "fb"])
        p = 1 / (1 + np.exp(-np.clip(top @ self.w["out"] + self.w["bias"], -30, 30)))
        d = ((p - y) / len(y)).astype(np.float32)
        grad = {"out": top.T @ d, "bias": d.sum(keepdims=True)}
        dtop, dx = d[:, None] * self.w["out"], np.zeros_like(x)
        for i, s in enumerate("fb"):
            r = runs[s][1]
            at, steps = r["at"], b["steps"]
            dh_out = np.zeros((steps, len(b["sizes"]), h), np.float32)
            dh_out[at, b["page"]] = dtop[:, i * h : (i + 1) * h]
            dz = np.zeros_like(r["gates"])
            dh, dc = np.zeros_like(dh_out[0]), np.zeros_like(dh_out[0])
            for t in range(steps - 1, -1, -1):
                g, c = r["gates"][t], np.tanh(r["cs"][t + 1])
                f, inp, o, new = g[:, :h], g[:, h : 2 * h], g[:, 2 * h : 3 * h], g[:, 3 * h :]
                dh = dh + dh_out[t]
                dc = dc + dh * o * (1 - c * c)
                dz[t] = np.hstack([dc * r["cs"][t] * f * (1 - f), dc * new * inp * (1 - inp), dh * c * o * (1 - o), dc * inp * (1 - new * new)])
                dh, dc = dz[t] @ self.w["h" + s].T, dc * f
            flat = dz[at, b["page"]]
            grad["x" + s], grad["c" + s] = x.T @ flat, flat.sum(0)
            grad["h" + s] = r["hs"][:-1].reshape(-1, h).T @ dz.reshape(-1, 4 * h)
            dx += flat @ self.w["x" + s].T
        for k, name, a, e, power in (("p", "path", 0, PATH_DIM, 0.5), ("w", "word", PATH_DIM, PATH_DIM + WORD_DIM, 1.0)):
            idx, owner, n = b[k]
            grad[name] = np.zeros_like(self.w[name])
            np.add.at(grad[name], idx, (dx[:, a:e] / (n**power)[:, None])[owner])
        eps = 1e-7
        return grad, float(-(y * np.log(p + eps) + (1 - y) * np.log(1 - p + eps)).mean())


#: Words that name the parts of made pages, by our own choice.
_PARTS = {
    "nav": "nav menu navbar navigation breadcrumb breadcrumbs topnav links toc tabs pagination pager".split(), "header": "header masthead topbar banner site-header branding logo".split(),
    "footer": "footer site-footer bottom copyright colophon legal foot".split(), "sidebar": "sidebar aside related widget rail right-col trending popular recommended more".split(),
    "ad": "ad ads advert advertisement adbox sponsor sponsored promo banner-ad".split(), "notice": "notice cookie cookie-notice consent alert gdpr banner-notice newsletter subscribe popup modal disclaimer message".split(),
    "comments": "comments comment discussion replies responses comment-list reply user-comment feedback".split(), "form": "form search login signup contact searchform subscribe-form".split(),
    "share": "share social sharing tools tags meta-links".split(),
    "main": "content main article post entry entry-content article-body story text body-text page-content main-content".split(), "plain": "wrap wrapper container row page inner outer col grid layout section box".split(),
}
_PHRASES = "accept all cookies|subscribe to our newsletter|sign up|log in|home|about us|contact|all rights reserved|privacy policy|terms of use|share this|related articles|read more|leave a comment|reply|advertisement|sponsored|search|next|previous|comments|follow us|mehr lesen|impressum|datenschutz|kommentare|accueil|mentions légales|commentaires|inicio|aviso legal|comentarios".split("|")
_MAIN = "\x01"


class PageMaker:
    """Made pages; blocks of main text start with a mark."""

    def __init__(self, seed: int):
        self.r = random.Random(seed)
        syl = [a + b + c for a in ("", *"bcdfghlmnprstv", "th", "st", "ch") for b in (*"aeiou", "ie", "é", "ü") for c in ("", *"nrstl")]
        self.words = ["".join(self.r.choice(syl) for _ in range(self.r.choice([1, 1, 2, 2, 3]))) for _ in range(3000)]

    def prose(self, lo: int, hi: int) -> str:
        r = self.r
        out = []
        for _ in range(r.randint(1, 4) if hi > 25 else 1):
            s = [r.choice(self.words) for _ in range(r.randint(lo, hi))]
            s[0] = s[0].capitalize()
            if r.random() < 0.4:
                s[r.randrange(len(s))] += ","
            out.append(" ".join(s) + ("." if r.random() < 0.9 else r.choice(["", "!", "?", ":", " &copy;", "&amp;"])))
        text = " ".join(out)
        return text.upper() if r.random() < 0.03 else text

    def small(self) -> str:
        return self.r.choice(_PHRASES).capitalize() if self.r.random() < 0.45 else self.prose(1, 12)

    def mark(self, kind: str) -> str:
        r = self.r
        name = r.choice(_PARTS[kind])
        if r.random() < 0.2:
            name += " " + r.choice(self.words)
        return r.choice([f' class="{name}"', f' class="{name}"', f' id="{name}"', f' class="{r.choice(self.words)} {name}"'])

    def links(self, n: int) -> str:
        r = self.r
        items = [f'<a href="/{r.choice(self.words)}">{self.small() if r.random() < 0.3 else r.choice(self.words)}</a>' for _ in range(n)]
        how = r.random()
        if how < 0.6:
            return "<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>"
        return "".join(f"<{t}>{x}</{t}>" for x in items) if (t := r.choice(["div", "p", "span"])) else ""

    def part(self, kind: str) -> str:
        """A part that is not main text."""
        r = self.r
        tag = {"nav": "nav", "header": "header", "footer": "footer", "sidebar": "aside", "form": "form", "comments": "section"}.get(kind, "div")
        own = tag not in ("div", "section") and r.random() < 0.6
        head = f"<{tag}{self.mark(kind) if r.random() < 0.4 else ''}>" if own else f"<{(tag := r.choice(['div', 'div', 'section', 'ul' if kind == 'nav' else 'div']))}{self.mark(kind)}>"
        if kind == "nav":
            body = self.links(r.randint(2, 8))
        elif kind == "comments":
            body = (f"<h3>{self.small()}</h3>" if r.random() < 0.6 else "") + "".join(f"<div{self.mark('comments')}>" + (f"<b>{r.choice(self.words)}</b>" if r.random() < 0.5 else "") + f"<p>{self.prose(4, 40)}</p></div>" for _ in range(r.randint(1, 5)))
        elif kind == "form":
            body = "".join(r.choice([f"<label>{self.small()}</label><input type=text>", f"<button>{self.small()}</button>", f"<p>{self.small()}</p>", f"<select><option>{r.choice(self.words)}</option></select>"]) for _ in range(r.randint(1, 4)))
        elif kind == "sidebar":
            body = f"<h3>{self.small()}</h3>" + (self.links(r.randint(2, 6)) if r.random() < 0.6 else f"<p>{self.prose(5, 30)}</p>" * 1)
        elif kind in ("ad", "notice"):
            body = r.choice([self.prose(4, 14), f"<p>{self.prose(4, 30)}</p>", f"<a href='/x'>{self.small()}</a>", f"<p>{self.small()}</p><button>{self.small()}</button>"])
        elif kind == "footer":
            body = r.choice([f"&copy; 2024 {r.choice(self.words)} &middot; {self.small()}", f"<p>{self.prose(3, 25)}</p>", self.links(r.randint(2, 5)) + f"<p>&copy; {self.small()}</p>"])
        else:
            body = r.choice([self.small(), f"<p>{self.small()}</p>", f"<div>{r.choice(self.words)}</div>" + self.links(r.randint(1, 4)), f"<h2>{self.small()}</h2>"])
        return head + (self.wrapped(body) if r.random() < 0.5 else body) + f"</{tag}>"

    def main(self) -> str:
        r = self.r
        m = lambda lo, hi: _MAIN + self.inline(self.prose(lo, hi))
        out = [f"<h1>{m(2, 10)}</h1>"] if r.random() < 0.85 else []
        if out and r.random() < 0.15:
            out = [f"<header>{out[0]}</header>"]
        for _ in range(r.choice([1, 2, 3, 5, 8, 12, 20])):
            how = r.random()
            if how < 0.72:
                p = m(1, 8) if r.random() < 0.2 else m(5, 45)
                out.append(f"<p>{p}</p>" if r.random() < 0.8 else r.choice([f"<p><b>{p}<br>", f"<p>{p}", f"<div>{p}</div>", f"<p{self.mark('plain')}>{p}</p>"]))
            elif how < 0.79:
                out.append(f"<h{(k := r.choice([2, 2, 3]))}>{m(2, 7)}</h{k}>")
            elif how < 0.85:
                out.append("<ul>" + "".join(f"<li>{m(2, 15)}</li>" for _ in range(r.randint(1, 5))) + "</ul>")
            elif how < 0.89:
                out.append(f"<blockquote>{m(5, 25)}</blockquote>")
            elif how < 0.92:
                out.append("<table>" + "".join(f"<tr><td>{m(1, 4)}</td><td>{m(1, 4)}</td></tr>" for _ in range(r.randint(1, 4))) + "</table>")
            elif how < 0.94:
                out.append(f"<figure><img src=x><figcaption>{m(3, 12)}</figcaption></figure>")
            else:
                out.append(self.part(r.choice(["ad", "ad", "sidebar", "notice", "share", "form", "nav"])))
        if r.random() < 0.3:  # wrappers around runs of blocks, and around single ones
            a = r.randrange(len(out)) if out else 0
            b = a + r.choice([1, 1, 3, 9])
            out = [*out[:a], self.wrapped("".join(out[a:b])), *out[b:]] if r.random() < 0.3 else [self.wrapped(x) for x in out]
        return self.wrapped("".join(out))

    def wrapped(self, body: str) -> str:
        """The body in a run of wrappers, bare or with plain names, of any depth."""
        r = self.r
        if r.random() < 0.6:
            return body
        t = r.choice(["div", "div", "div", "section", "span", "center"])
        bare = r.random() < 0.5
        for _ in range(r.choice([1, 1, 2, 3, 4, 6, 9, 14, 22, 30])):
            body = f"<{t}{'' if bare or r.random() < 0.4 else self.mark('plain')}>{body}</{t}>"
        return body

    def inline(self, text: str) -> str:
        r = self.r
        w = text.split(" ")
        if len(w) > 4 and r.random() < 0.3:
            k = r.randrange(len(w) - 2)
            t = r.choice(["b", "i", "em", 'a href="/x"', "span"])
            w[k], w[k + 1] = f"<{t}>{w[k]}", f"{w[k + 1]}</{t.split()[0]}>"
        return " ".join(w)

    def page(self) -> str:
        r = self.r
        how = r.random()
        body = self.main()
        if how < 0.45:
            body = f"<article{self.mark('main') if r.random() < 0.3 else ''}>{body}</article>"
        elif how < 0.6:
            body = f"<main{self.mark('main') if r.random() < 0.3 else ''}>{body}</main>"
        elif how < 0.95:
            body = f"<{(t := r.choice(['div', 'div', 'section', 'td']))}{self.mark('main')}>{body}</{t}>"
        if r.random() < 0.15:
            body = f"<main>{body}</main>"
        body = self.wrapped(body)
        before = [self.part(k) for k in ("notice", "header", "nav", "ad", "form") if r.random() < {"nav": 0.85, "header": 0.5, "ad": 0.45}.get(k, 0.2)]
        after = [self.part(k) for k in ("share", "comments", "sidebar", "ad", "footer") if r.random() < {"footer": 0.85, "comments": 0.4, "sidebar": 0.4}.get(k, 0.25)]
        if r.random() < 0.25:
            r.shuffle(before)
        if r.random() < 0.25:
            before.append(self.part("sidebar"))
        if r.random() < 0.2 and how < 0.6:
            body = body.replace("</article>", self.part("comments") + "</article>") if "</article>" in body else body
        doc = "".join(before) + body + "".join(after)
        doc = self.wrapped(doc)
        doc = f'<!DOCTYPE html><html lang="en"><head><meta charset="utf-8"><title>{self.prose(2, 9)}</title><style>p{{margin:0}}</style><script>var t="</p>";</script></head><body>{doc}</body></html>'
        return doc[: r.randint(len(doc) // 2, len(doc))] if r.random() < 0.12 else doc


def made_examples(pages: int, seed: int) -> list[tuple[list[Block], np.ndarray]]:
    maker, out = PageMaker(seed), []
    while len(out) < pages:
        b = blocks(maker.page())
        if b:
            y = np.array([_MAIN in x.text for x in b], np.float32)
            out.append(([Block(x.text.replace(_MAIN, "").strip() or "a", x.path, x.linked) for x in b], y))
    return out


def train(pages: int = PAGES, epochs: int = EPOCHS, seed: int = 7, batch: int = 32, rate: float = 0.006) -> Labeller:
    """Adam with a falling rate over batches of pages of like length."""
    net, r = Labeller(), np.random.default_rng(seed)
    data = sorted(((vectorise(b), y) for b, y in made_examples(pages, seed)), key=lambda x: len(x[1]))
    packs = [(Labeller.pack([v for v, _ in data[i : i + batch]]), np.concatenate([y for _, y in data[i : i + batch]])) for i in range(0, len(data), batch)]
    m, v, k = {n: np.zeros_like(a) for n, a in net.w.items()}, {n: np.zeros_like(a) for n, a in net.w.items()}, 0
    for epoch in range(epochs):
        for i in r.permutation(len(packs)):
            grad, _ = net.gradients(*packs[i])
            norm = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
            k += 1
            step = rate * (1 - 0.9 * epoch / max(1, epochs - 1))
            for n, g in grad.items():
                g = g * min(1.0, 1.0 / (norm + 1e-9))
                m[n] = 0.9 * m[n] + 0.1 * g
                v[n] = 0.99 * v[n] + 0.01 * g * g
                net.w[n] -= step * (m[n] / (1 - 0.9**k)) / (np.sqrt(v[n] / (1 - 0.99**k)) + 1e-8)
    return net


@lru_cache(1)
def trained() -> Labeller:
    """The network, trained once in this process."""
    return train()


def extract(pages: list[str | None], net: Labeller, threshold: float = 0.5, group: int = 64) -> list[str]:
    """Main text of whole pages: the blocks labelled as such, in page order, joined by line ends."""
    found = [blocks(p) for p in pages]
    out = [""] * len(pages)
    order = sorted((i for i, b in enumerate(found) if b), key=lambda i: len(found[i]))
    start = 0
    while start < len(order):
        # pages of like length together; a very long page makes its group smaller, so the padded size stays bounded
        part = order[start : start + max(1, min(group, 40_000 // max(1, len(found[order[min(start + group, len(order)) - 1]]))))]
        start += len(part)
        p = net.probabilities(Labeller.pack([vectorise(found[i]) for i in part]))
        at = 0
        for i in part:
            n = len(found[i])
            out[i] = "\n".join(b.text for b, q in zip(found[i], p[at : at + n], strict=True) if q >= threshold)
            at += n
    return out


def _extract(broadcast, threshold: float):
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = Labeller()
        net.w = broadcast.value
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                text = extract(part.column(2).to_pylist(), net, threshold)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], schema=schema)

    return run


def extract_main_text(pages: DataFrame, net: Labeller | None = None, threshold: float = 0.5) -> DataFrame:
    """One row per page: page_id, url, text, n_chars (code points).

    Null and empty pages, and pages without main text, have an empty text; repeated rows and null ids are kept as they
    come; other columns are not read; an empty table gives an empty result. Pages are read whole.
    """
    b = pages.sparkSession.sparkContext.broadcast((net or trained()).w)  # some 40,000 numbers
    slim = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return slim.mapInArrow(_extract(b, threshold), "page_id long, url string, text string, n_chars long")
