"""Thin queries over the operators: whole tables, production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidelake.llm import compression_quality, string_kernel_toxicity
from tidelake.llm.embedding_dedup import near_vectors
from tidelake.llm.html_lstm import extract_main_text
from tidelake.llm.mixing import SWEEPS_A_ROUND, TEMPER, mix_sources
from tidelake.llm.ngram_jaccard import ngram_jaccard_classes
from tidelake.llm.secrets import find_secrets
from tidelake.llm.sharding import shard_records
from tidelake.llm.string_tiling import find_leaks
from tidelake.llm.token_count import token_counts

#: Raking rounds of the query: a fixed number, so that another engine can repeat it.
MIX_ROUNDS = 3

Query = Callable[[SparkSession, str], DataFrame]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer(name: str) -> str:
    from tidelake import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1(spark, sf_dir):
    return ngram_jaccard_classes(table(spark, sf_dir, "documents"), width=3, share=(90, 100)).select("doc_id", "n_shingles", "component_id")


def held_out(n: int, r: int):
    return F.pmod(F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")), F.lit(n)) == r


def op2(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = string_kernel_toxicity.fit(compression_quality.training_rows(docs, labels, "toxic", ~held_out(3, 1), string_kernel_toxicity.TRAIN_ROWS))
    out = string_kernel_toxicity.toxicity_scores(docs, model)
    return out.select("doc_id", held_out(3, 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op3(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = compression_quality.fit(compression_quality.training_rows(docs, labels, "quality", ~held_out(5, 0)))
    out = compression_quality.quality_scores(docs, model)
    return out.select("doc_id", held_out(5, 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op4(spark, sf_dir):
    return extract_main_text(table(spark, sf_dir, "pages"))


def op5(spark, sf_dir):
    return near_vectors(table(spark, sf_dir, "embeddings"))


def op6(spark, sf_dir):
    out = shard_records(table(spark, sf_dir, "documents"), [1.0] * 16, [1.0] * 17, keep=["doc_id"])
    return out.select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")


def op7(spark, sf_dir):
    from tidelake import _tokenizer_assets

    return find_secrets(table(spark, sf_dir, "documents"), tokenizer("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, digest=True)


def op8(spark, sf_dir):
    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).select("doc_id", "item_id", "coverage", F.size("tiles").alias("n_tiles"))


def op9(spark, sf_dir):
    out = mix_sources(table(spark, sf_dir, "documents"), keep=["doc_id", "source", "lang"], rounds=MIX_ROUNDS, tolerance=0.0)
    return out.withColumns({c: F.round(c, 9) for c in ("p", "weight")})


def op10(spark, sf_dir):
    return token_counts(table(spark, sf_dir, "documents"), tokenizer("piece_bpe_32k.model"))


QUERIES: dict[str, Query] = {
    "op1_ngram_jaccard": op1, "op2_toxicity": op2, "op3_quality": op3, "op4_html_text": op4, "op5_embedding_dedup": op5,
    "op6_sharding": op6, "op7_secrets": op7, "op8_decontamination": op8, "op9_mixing": op9, "op10_token_counts": op10,
}

def mixing_sql() -> str:
    """The same raking as a chain of steps: as many sweeps over the three marginals as ``op9`` makes."""
    share = lambda c: f"(length(text) - length(replace(text, '{c}', ''))) / greatest(length(text), 1)"
    steps = [f"""d as (select doc_id, coalesce(source, '') as s, coalesce(lang, '') as l, case when length(text) < 300 then 'brief' when {share("|")} > 0.02 then 'table' when {share("!")} > 0.02 then 'shouting' when length(text) > 8000 then 'long' else 'prose' end as t,
        cast(length(text) - length(replace(replace(text, ' ', ''), chr(10), '')) + 1 as double) as tokens, cast(cast('0x' || substr(md5(doc_id || ':17'), 1, 13) as bigint) as double) / {1 << 52} as u from (select doc_id, source, lang, coalesce(text, '') as text from documents))""",
        "c as (select s, l, t, sum(tokens) as w from d group by all)", "m as (select *, sum(w) over () as total, " + ", ".join(f"sum(w) over (partition by {k}) as own_{k}" for k in "slt") + " from c)",
        "x0 as (select s, l, t, w, w as x, total, " + ", ".join(f"pow(own_{k}, {TEMPER}) / sum(pow(own_{k}, {TEMPER}) * w / own_{k}) over () as t_{k}" for k in "slt") + " from m)"]
    n = 0
    for _ in range(MIX_ROUNDS * SWEEPS_A_ROUND):
        for k in "slt":
            steps.append(f"x{n + 1} as materialized (select * replace (x * t_{k} * total / sum(x) over (partition by {k}) as x) from x{n})")
            n += 1
    steps.append(f"r as (select s, l, t, 0.5 * x / w as rate from x{n})")
    return f"with {', '.join(steps)} select doc_id, s as source, l as lang, t as topic, tokens, round(least(rate, 1), 9) as p, round(rate / least(rate, 1), 9) as weight, u from d join r using (s, l, t) where u < least(rate, 1)"


_REACH = """reach(x, y) as (select id, id from node union select r.x, l.y from reach r join link l on r.y = l.x)"""

SQL: dict[str, str] = {
    "op1_ngram_jaccard": f"""
        with recursive words as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') as w from documents),
        node as (select doc_id as id, case when len(w) = 0 then [] else list_distinct(list_transform(range(1, greatest(len(w) - 2, 1) + 1), lambda i: array_to_string(w[i:i + 2], ' '))) end as s from words),
        each as (select id, len(s) as n, unnest(s) as s from node),
        link as (select a.id as x, b.id as y from each a join each b on a.s = b.s and a.id <> b.id group by a.id, b.id, a.n, b.n having 100 * count(*) >= 90 * (a.n + b.n - count(*))),
        {_REACH}
        select id as doc_id, cast(len(any_value(s)) as bigint) as n_shingles, min(y) as component_id from node join reach on id = x group by id""",
    "op5_embedding_dedup": f"""
        with recursive node as (select vec_id as id, embedding::double[] as v from embeddings),
        fit as (select id, v from node where v is not null and len(list_filter(v, lambda c: c is null or not isfinite(c))) = 0 and len(list_filter(v, lambda c: c <> 0)) > 0),
        link as (select a.id as x, b.id as y from fit a join fit b on a.id <> b.id and list_cosine_similarity(a.v, b.v) >= 0.95),
        {_REACH}
        select id as vec_id, (select count(*) from link where x = id) as n_links, min(y) as component_id, id = min(y) as kept from node join reach on id = x group by id""",
    "op9_mixing": mixing_sql(),
}
