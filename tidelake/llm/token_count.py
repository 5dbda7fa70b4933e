"""Token counts with a whole-token shortcut over a sentencepiece BPE vocabulary.

Offline proof, once for each worker:
1. the normaliser only puts a word mark in front and in place of each space, and no piece has a mark after another
   character, so no merge crosses a place where a mark follows another character;
2. no piece has a line end in it, so none crosses a line end, which costs the same tokens everywhere;
3. the vocabulary strings that encode alone as one token are found by encoding each of them.
A text is then a sequence of pre-tokens whose counts add up. Pre-tokens proven whole count one without encoding; the
others are merged by the library once and remembered. A model for which 1 or 2 fails is encoded whole.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MARK = "▁"
_PARTS = re.compile(" +[^ \n]*|\n[^ \n]*")


class PieceCounter:
    """Exact token counts under a sentencepiece model; at most ``limit`` merged pre-tokens are remembered."""

    def __init__(self, path: str, limit: int = 400_000):
        import sentencepiece

        self.sp = sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.limit = limit
        pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i))]
        probe = "a  bé 　ﬁ́ c "
        plain = "".join(sp.encode(probe, out_type=str)) == MARK + probe.replace(" ", MARK) and not sp.encode("")
        self.split = plain and not any(re.search(f"[^{MARK}]{MARK}", p) or "\n" in p for p in pieces)
        self.memo: dict[str, int] = {}
        self.whole: dict[str, int] = {}
        if self.split:
            names = [p[1:].replace(MARK, " ") for p in pieces if p[0] == MARK and p != MARK]
            self.whole = {n: 1 for n, ids in zip(names, sp.encode(names, num_threads=1), strict=True) if len(ids) == 1}
            self.mark = len(sp.encode("a ")) - len(sp.encode("a"))
            self._forget()

    def _forget(self) -> None:
        self.memo = {**self.whole, "": self.mark}

    @staticmethod
    def pre_tokens(text: str) -> list[str]:
        """Pre-tokens without the mark in front, which the library adds; those after a line end start with it instead."""
        text = text.replace(MARK, " ")
        if text[0] == " " or "  " in text:
            return [p[1:] if p[0] == " " else p for p in _PARTS.findall(" " + text)]
        return text.replace("\n", " \n").split(" ")

    def counts(self, texts: list[str | None]) -> list[int]:
        if not self.split:
            return [len(x) for x in self.sp.encode([t or "" for t in texts], num_threads=1)]
        out = []
        for text in texts:
            found = self.pre_tokens(text) if text else []
            new = [k for k in {*found} if k not in self.memo]
            if new:
                if len(self.memo) > self.limit:
                    self._forget()
                    new = [k for k in {*found} if k not in self.memo]
                for k, ids in zip(new, self.sp.encode(new, num_threads=1), strict=True):
                    self.memo[k] = len(ids) - (self.mark if k[0] == "\n" else 0)
            out.append(sum(map(self.memo.__getitem__, found)))
        return out


@lru_cache(2)
def _counter(path: str) -> PieceCounter:
    return PieceCounter(path)


def _run(path: str, limit: int):
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("over_limit", pa.bool_())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(path)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = part.column(1).to_pylist()
                n = counter.counts(texts)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(t.encode("utf-8", "surrogatepass")) if t else 0 for t in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n])], schema=schema)

    return run


def token_counts(docs: DataFrame, model_path: str, limit: int = 4096, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: ``doc_id``, ``n_bytes`` (UTF-8), ``n_tokens``, ``over_limit`` (more than ``limit`` tokens).

    Null and empty texts have 0 of both; repeated rows and null ids are kept as they come; other columns are not read.
    ``model_path`` must exist on every executor.
    """
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return slim.mapInArrow(_run(model_path, limit), "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
