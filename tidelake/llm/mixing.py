"""Mixing sources to target weights by iterative proportional fitting, with DataFrame functions only.

The corpus is first aggregated to cells (one for each source, language and topic that occurs). Fitting rakes the cells'
token weights to the target share of each source, each language and each topic in turn; the fitted weight over the
cell's tokens is the rate at which its documents are wanted. Documents are then kept by a hash of their id with the
calibrated probability of their cell, so a rerun keeps the same documents.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tidelake.llm.common import P, materialise

DIMS = ("source", "lang", "topic")
#: Exponent of the default targets: shares in proportion to tokens ** TEMPER.
TEMPER = 0.7
SWEEPS_A_ROUND, ROUNDS, TOLERANCE = 6, 8, 1e-6
#: A cell table of at most this many rows is broadcast to the documents.
BROADCAST_CELLS = 50_000


def form_topic(text: Column) -> Column:
    """A topic that needs no model: the form of the text (table, shouting, numeric, brief, long, prose)."""
    n = F.greatest(F.length(text), F.lit(1))
    share = lambda c: (F.length(text) - F.length(F.replace(text, F.lit(c), F.lit("")))) / n
    return (
        F.when(F.coalesce(F.length(text), F.lit(0)) < 300, "brief").when(share("|") > 0.02, "table").when(share("!") > 0.02, "shouting")
        .when(F.length(text) > 8000, "long").otherwise("prose")
    )


def word_tokens(text: Column) -> Column:
    """Words as tokens: white space between them counted, plus one; null and empty texts have none."""
    gaps = F.length(text) - F.length(F.replace(F.replace(text, F.lit(" "), F.lit("")), F.lit("\n"), F.lit("")))
    return F.when(F.coalesce(F.length(text), F.lit(0)) == 0, F.lit(0)).otherwise(gaps + 1).cast("double")


def tempered(cells: DataFrame, dim: str, power: float) -> Column:
    """Target share of a cell's value of ``dim``: its tokens ** power, normalised over the values."""
    own = F.sum("w").over(W.partitionBy(dim))
    raised = F.pow(own, F.lit(power))
    # each value's share is counted once by spreading it over its cells by weight
    return raised / F.sum(F.when(own > 0, raised * F.col("w") / own)).over(W.partitionBy())


def rake(cells: DataFrame, targets: dict[str, dict[str, float] | float], rounds: int = ROUNDS, tolerance: float = TOLERANCE) -> DataFrame:
    """cells: one row for each combination of dims with weight ``w``; adds ``x``, raked to the targets of each dim.

    A target is a map from value to share, or an exponent for tempered shares. Shares are normalised over the values
    present; a value without a share gets 0. Cells of weight 0 stay at 0.
    """
    one = cells.coalesce(1)  # as many rows as combinations; all windows below run where these rows are
    for d, t in targets.items():
        if isinstance(t, dict):
            pairs = [x for k, v in t.items() for x in (F.lit(k), F.lit(float(v)))]
            raw = F.coalesce(F.create_map(*pairs)[F.col(d)], F.lit(0.0)) if pairs else F.lit(0.0)
            own = F.sum("w").over(W.partitionBy(d))
            one = one.withColumn(f"t_{d}_raw", F.when(own > 0, raw).otherwise(0.0))
            one = one.withColumn(f"t_{d}", F.col(f"t_{d}_raw") / F.sum(F.when(own > 0, F.col(f"t_{d}_raw") * F.col("w") / own)).over(W.partitionBy())).drop(f"t_{d}_raw")
        else:
            one = one.withColumn(f"t_{d}", tempered(one, d, float(t)))
    one = materialise(one.withColumn("total", F.sum("w").over(W.partitionBy())).withColumn("x", F.col("w").cast("double")), "cells")
    for _ in range(rounds):
        one = one.coalesce(1)
        for _ in range(SWEEPS_A_ROUND):
            for d in targets:
                own = F.sum("x").over(W.partitionBy(d))
                one = one.withColumn("x", F.when(own > 0, F.col("x") * F.col(f"t_{d}") * F.col("total") / own).otherwise(0.0))
        off = F.lit(0.0)
        for d in targets:
            off = F.greatest(off, F.abs(F.sum("x").over(W.partitionBy(d)) / F.col("total") - F.col(f"t_{d}")))
        one = materialise(one.withColumn("off", F.when(F.col("x") > 0, off).otherwise(0.0)), "cells")
        if (one.agg(F.max("off")).first()[0] or 0.0) < tolerance:
            break
        one = one.drop("off")
    return one.drop("off")


def sampling_rates(fitted: DataFrame, share: float | None = None) -> DataFrame:
    """Adds ``rate`` (fitted over available tokens, scaled to ``share`` of all tokens), ``p`` (the rate up to 1) and ``weight``
    (rate over p: what a kept document still counts for). Without a share the largest rate is 1, so nothing is short."""
    ratio = F.when(F.col("w") > 0, F.col("x") / F.col("w")).otherwise(0.0)
    scale = F.lit(1.0) / F.max(ratio).over(W.partitionBy()) if share is None else F.lit(float(share))
    return fitted.coalesce(1).withColumn("rate", F.coalesce(ratio * scale, F.lit(0.0))).withColumn("p", F.least(F.lit(1.0), "rate")).withColumn("weight", F.when(F.col("p") > 0, F.col("rate") / F.col("p")).otherwise(0.0))


def mix_sources(docs: DataFrame, targets: dict[str, dict[str, float] | float] | None = None, share: float | None = 0.5, seed: int = 17, topic: Column | None = None, keep: list[str] | None = None, rounds: int = ROUNDS, tolerance: float = TOLERANCE) -> DataFrame:
    """The kept documents, with ``topic``, ``tokens``, ``p`` (probability), ``weight`` and ``u`` (the id's number in [0, 1)); kept if u < p.

    Null sources, languages and topics are values of their own (''). Null ids share one number for each text; repeated
    rows share their fate. Empty texts have no tokens and go by their cell's rate (0 where a cell has no tokens at all).
    An empty table gives an empty result. Columns of these names that the input has are replaced. ``keep``: columns to carry.
    """
    targets = targets or dict.fromkeys(DIMS, TEMPER)
    text = F.col("text")
    blank = lambda c: F.coalesce(c.cast("string"), F.lit(""))
    made = {P + "source": blank(F.col("source")), P + "lang": blank(F.col("lang")), P + "topic": blank(topic if topic is not None else form_topic(text)), "tokens": word_tokens(text)}
    new = ("topic", "tokens", "p", "weight", "u")
    carried = [c for c in (docs.columns if keep is None else keep) if c not in new]
    # md5 as other engines have it too; 52 bits are exact as a double
    name = F.coalesce(F.col("doc_id").cast("string"), F.md5(F.coalesce(text, F.lit(""))))
    u = F.conv(F.substring(F.md5(F.concat(name, F.lit(f":{seed}"))), 1, 13), 16, 10).cast("double") / float(1 << 52)
    df = docs.select(*[F.col(f"`{c}`") for c in carried], *[v.alias(k) for k, v in made.items()], u.alias("u"))
    names = {P + d: d for d in DIMS}
    cells = docs.select(*[v.alias(k) for k, v in made.items()]).groupBy(*names).agg(F.sum("tokens").alias("w"), F.count("*").alias("docs")).withColumnsRenamed(names)
    rates = materialise(sampling_rates(rake(materialise(cells, "cells"), targets, rounds, tolerance), share).select(*[F.col(d).alias(k) for k, d in names.items()], "p", "weight"), "rates")
    few = rates.count() <= BROADCAST_CELLS
    out = df.join(F.broadcast(rates) if few else rates, list(names)).where(F.col("u") < F.col("p"))
    return out.select(*carried, F.col(P + "topic").alias("topic"), "tokens", "p", "weight", "u")
