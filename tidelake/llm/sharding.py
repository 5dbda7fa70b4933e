"""Sharding by weighted rendezvous hashing of stable record keys.

Every shard gets a score for a key, ``-weight / ln(u)`` with ``u`` in (0, 1) from a hash of (key, shard); the key goes
to the shard with the largest score. A new shard adds a score and changes none, so it only takes records into itself.
Everything is a projection; the slot inside a shard is a rank inside a bounded piece of it plus the sizes of the
pieces before, so no shard is ever sorted in one task.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from tidelake.llm.common import P

#: A shard is numbered in this many pieces. Piece counts (shards x pieces rows) are all that is summed up in order.
PIECES = 1024
#: 2 ** 52: hashes are cut to 52 bits so that they are exact as doubles.
_BITS = 4503599627370496


def _unit(key: Column, shard: int) -> Column:
    """A number in (0, 1) from (key, shard); the same in any engine that has md5."""
    h = F.conv(F.substring(F.md5(F.concat(key.cast("string"), F.lit(f":{shard}"))), 1, 13), 16, 10).cast("double")
    return (h + 0.5) / float(_BITS)


def rendezvous(key: Column, weights: Sequence[float]) -> Column:
    """Index of the shard that wins ``key``; shards of weight 0 win nothing; ties go to the lowest index; a null key goes by the text ''."""
    if not any(w > 0 for w in weights) or any(w < 0 for w in weights):
        raise ValueError("weights must be non-negative, one of them positive")
    key = F.coalesce(key.cast("string"), F.lit(""))
    # the largest -w / ln(u) is the smallest -ln(u) / w
    scored = F.array(*[F.struct((-F.log(_unit(key, i)) / float(w)).alias("s"), F.lit(i).alias("i")) for i, w in enumerate(weights) if w > 0])
    return F.array_min(scored)["i"]


def shard_records(docs: DataFrame, weights: Sequence[float], grown: Sequence[float] | None = None, key: str = "doc_id", text: str = "text", pieces: int = PIECES, keep: Sequence[str] | None = None) -> DataFrame:
    """Adds ``size``, ``text_crc32``, ``law``, ``shard``, ``slot`` and (with ``grown``) ``grown_shard`` to the rows.

    ``keep``: the input columns to carry (all by default); leave the text out and it is read but never shuffled.
    Null texts count as empty. Rows with equal keys share the shard and get different slots, in the order of
    key, checksum, size (ties in any order). Columns of these names that the input has are replaced.
    """
    raw = F.coalesce(F.col(text).cast("string"), F.lit(""))
    made = {
        "size": (F.octet_length(raw) + 1).cast("long"), "text_crc32": F.crc32(F.encode(raw, "UTF-8")), "law": F.lit("key"), "shard": rendezvous(F.col(key), weights),
        "grown_shard": rendezvous(F.col(key), grown) if grown else F.lit(None).cast("int"), P + "key": F.col(key),
    }
    carried = [c for c in (docs.columns if keep is None else keep) if c not in made and c != "slot"]
    df = docs.select(*[F.col(f"`{c}`") for c in carried], *[v.alias(k) for k, v in made.items()])
    df = df.withColumn(P + "piece", F.pmod(F.xxhash64(P + "key", "text_crc32"), F.lit(pieces)).cast("int"))
    before = W.partitionBy("shard").orderBy(P + "piece").rowsBetween(W.unboundedPreceding, -1)
    counts = df.groupBy("shard", P + "piece").agg(F.count("*").alias(P + "c"))
    offsets = counts.select("shard", P + "piece", F.coalesce(F.sum(P + "c").over(before), F.lit(0)).alias(P + "at"))
    rank = F.row_number().over(W.partitionBy("shard", P + "piece").orderBy(P + "key", "text_crc32", "size"))
    # offsets: len(weights) * pieces rows at most, whatever the input
    out = df.withColumn(P + "r", rank).join(F.broadcast(offsets), ["shard", P + "piece"])
    return out.withColumn("slot", F.col(P + "at") + F.col(P + "r") - 1).drop(*[P + c for c in ("piece", "at", "r", "key")])
