"""Packing by optimal length buckets and token-budget batches.

The global histogram has a bin for each distinct length. Dynamic programming over
it places the bucket boundaries that minimise padding. Inside a bucket documents
are ranked across shards, and each run of as many as fit the token budget is a
batch.

The histogram comes to the driver. It cannot be large: k distinct lengths take at
least k * (k - 1) / 2 tokens, so 100 TB have some millions at the very most, and
each layer of the programme costs k log k.

Null texts are empty and have length 0; a document longer than the budget is a
batch alone, however long. Repeated rows are packed each. Ties: documents of one
length share a bucket and stand in the order of their shard and doc_id; rows with
a null doc_id are dealt to shards by their other columns. Empty tables give empty
results. Other columns pass through; one that is called like a result is replaced
by it.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, join_checked, packed, text_of, words_of


@dataclass(frozen=True)
class PackingParams:
    buckets: int = 16
    token_budget: int = 16_384
    rows_per_shard: int = 100_000
    least_shards: int = 64


def optimal_edges(lengths: np.ndarray, counts: np.ndarray, buckets: int) -> list[int]:
    """Largest lengths of the buckets that minimise padding. ``lengths`` ascend and are distinct.

    The cost of a bucket obeys the quadrangle inequality, so the best boundary
    moves one way only and each layer is solved by halving, all halves of a
    depth at a time.
    """
    k = len(lengths)
    if k == 0:
        return []
    n, s = np.concatenate([[0], np.cumsum(counts)]), np.concatenate([[0], np.cumsum(lengths * counts)])
    layers = min(buckets, k)
    big = np.iinfo(np.int64).max // 4
    best = np.full(k + 1, big, np.int64)
    best[0] = 0
    back = np.zeros((layers + 1, k + 1), np.int32)
    for layer in range(1, layers + 1):
        new = np.full(k + 1, big, np.int64)
        lo, hi, first, last = (np.array([v]) for v in (layer, k, layer - 1, k - 1))
        while len(lo):
            j = (lo + hi) // 2
            size = np.minimum(last, j - 1) - first + 1
            starts = np.cumsum(size) - size
            i = np.arange(size.sum()) - np.repeat(starts - first, size)
            at = np.repeat(j, size)
            cost = best[i] + lengths[at - 1] * (n[at] - n[i]) - (s[at] - s[i])
            least = np.minimum.reduceat(cost, starts)
            cut_at = np.minimum.reduceat(np.where(cost == np.repeat(least, size), i, k + 1), starts)
            new[j], back[layer, j] = least, cut_at
            lo, hi, first, last = (np.concatenate(pair) for pair in ((lo, j + 1), (j - 1, hi), (first, cut_at), (cut_at, last)))
            on = lo <= hi
            lo, hi, first, last = lo[on], hi[on], first[on], last[on]
        best = new
    edges, j = [], k
    for layer in range(layers, 0, -1):
        edges.append(int(lengths[j - 1]))
        j = int(back[layer, j])
    return edges[::-1]


def token_lengths(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with n_tokens: white-space tokens of the whole text."""
    return docs.withColumn("n_tokens", F.size(words_of(text_of(text))).cast("long"))


def pack(docs: DataFrame, params: PackingParams = PackingParams()) -> DataFrame:
    """``docs`` (with doc_id, n_tokens) with bucket_len, batch_id, slot.

    batch_id counts from 0 inside a bucket; slot is the document's place in its batch.
    """
    other = [F.col(f"`{c}`") for c, kind in docs.dtypes if c != "doc_id" and "map<" not in kind and "variant" not in kind]
    dealt = F.coalesce(F.pmod("doc_id", F.lit(2**62)), F.pmod(F.xxhash64(*other), F.lit(2**62)))
    slim = cut(docs.select("doc_id", "n_tokens", dealt.alias("_deal")))
    histogram = slim.groupBy("n_tokens").agg(F.count(F.lit(1)).alias("n")).orderBy("n_tokens").toArrow()
    lengths, counts = (histogram.column(c).to_numpy() for c in ("n_tokens", "n"))
    edges = optimal_edges(lengths, counts, params.buckets)
    shards = params.least_shards
    while shards * params.rows_per_shard < int(counts.sum()):
        shards *= 2
    bucket = F.lit(edges[-1] if edges else 0)
    for edge in reversed(edges[:-1]):
        bucket = F.when(F.col("n_tokens") <= edge, F.lit(edge)).otherwise(bucket)
    keyed = {"bucket_len": bucket.cast("long"), "_shard": F.pmod("_deal", F.lit(shards)).cast("int")}
    counts = slim.withColumns(keyed).groupBy("bucket_len", "_shard").count()
    before = Window.partitionBy("bucket_len").orderBy("_shard").rowsBetween(Window.unboundedPreceding, -1)
    starts = cut(counts.select(F.struct("bucket_len", "_shard").alias("_key"), F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_start")))
    own = Window.partitionBy("_key").orderBy("doc_id", "n_tokens")
    results = ("bucket_len", "batch_id", "slot")
    rows, whole = packed(docs.drop(*results), "doc_id", "n_tokens", dealt.alias("_deal"))
    ranked = rows.withColumns(keyed).drop("_deal").withColumn("_key", F.struct("bucket_len", "_shard")).withColumn("_rank", F.row_number().over(own) - 1)
    placed = join_checked(ranked, starts, "_key", how="inner").withColumn("_place", F.col("_start") + F.col("_rank"))
    capacity = F.greatest(F.lit(1), F.floor(F.lit(params.token_budget) / F.greatest(F.col("bucket_len"), F.lit(1)))).cast("long")
    return placed.select(f"{whole}.*", "bucket_len", F.floor(F.col("_place") / capacity).cast("long").alias("batch_id"), (F.col("_place") % capacity).cast("long").alias("slot"))
