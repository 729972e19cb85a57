"""Exact duplicates by deterministic block naming.

A text without its white space is cut into blocks of a fixed number of bytes.
Equal blocks get equal integer names: distinct blocks are sorted within their
partition, and partition and rank make the name. Adjacent names are then named in
pairs, level by level, until each document has one name. Names stand for contents
one to one, so no hash collision can join two texts.

A group may hold a third of all rows: names are counted where they are given, and
the few with a large share travel to the rows by broadcast, the others by shuffle.

Null texts are empty; all empty texts are one group. Repeated rows are members of
their group like others; exactly one row of a group is kept. Ties: of equally long
texts the smallest doc_id stays, nulls last, then the first row. Very long texts
are named whole, block by block. Other columns are not read. An empty table gives
an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, Scratch, join_hot, packed, stored, text_of

BLOCK_BYTES = 16_384


def normalised(text: Column) -> Column:
    return F.translate(text, SPACES, "")


def _named(distinct: DataFrame, keys: list[str]) -> DataFrame:
    """``distinct`` with ``name``: the place of its sorted partition and its rank in there, from 1.

    Equal keys meet in one partition by their hash and are sorted there, so a
    task that runs again gives the same names.
    """
    return distinct.sortWithinPartitions(*keys).withColumn("name", F.monotonically_increasing_id() + 1)


def _block_names(blocks: DataFrame, placed: DataFrame, tables: Scratch) -> DataFrame:
    """(row, seq, of, name). Contents are shuffled once, to name the distinct ones.

    Names go back to the rows by fingerprints of the blocks; should two distinct
    blocks share one, by the blocks themselves.
    """
    mark = [F.xxhash64("block").alias("h"), F.hash("block").alias("g"), F.octet_length("block").alias("n")]
    fresh = _named(blocks.groupBy("block").agg(F.count(F.lit(1)).alias("copies")), ["block"])
    slim = tables.put(fresh.select(*mark, "name", "copies"))
    if slim.groupBy("h", "g", "n").count().where("count > 1").isEmpty():
        return join_hot(tables.put(placed.select("row", "seq", "of", *mark)), slim, ["h", "g", "n"], "copies")
    return join_hot(tables.put(placed), tables.put(fresh), ["block"], "copies")


def document_names(docs: DataFrame, tables: Scratch, text: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, row, n_chars, sha (binary), level, name: (level, name) is the text's identity."""
    longest = docs.agg(F.max(F.octet_length(F.col(text)))).first()[0] or 0
    levels = max(0, (max(1, -(-longest // block_bytes)) - 1).bit_length())
    clean = normalised(text_of(text)).cast("binary")
    cuts = F.transform(
        F.sequence(F.lit(0), F.greatest(F.lit(0), F.floor((F.octet_length("_clean") - 1) / block_bytes)).cast("int")),
        lambda i: F.struct(i.alias("seq"), F.substring(F.col("_clean"), i * block_bytes + 1, F.lit(block_bytes)).alias("block")))
    only_blocks = docs.select(clean.alias("_clean")).select(F.explode(cuts).alias("b")).select("b.block")
    placed = docs.select(
        "doc_id", F.monotonically_increasing_id().alias("row"), F.char_length(text_of(text)).cast("long").alias("n_chars"), clean.alias("_clean")
    ).select("doc_id", "row", "n_chars", F.unhex(F.sha2("_clean", 256)).alias("sha"), F.explode(cuts).alias("b"))
    first = F.col("b.seq") == 0
    placed = placed.select(
        "row", F.col("b.seq").alias("seq"), F.col("b.block").alias("block"),
        F.when(first, F.struct("doc_id", "n_chars", "sha")).alias("of"))
    named = tables.put(_block_names(only_blocks, placed, tables))
    ends = named.groupBy("row").agg(F.max("seq").alias("_last")).where("_last > 0") if levels else None
    named = named.withColumn("_last", F.lit(0)) if ends is None else named.join(ends, "row", "left").withColumn("_last", F.coalesce("_last", F.lit(0)))
    done: DataFrame | None = None
    for level in range(levels + 1):
        finished = named.where("_last = 0").select("row", F.lit(level).alias("level"), "name", "of")
        done = finished if done is None else done.unionByName(finished)
        if level == levels:
            break
        pairs = tables.put(named.where("_last > 0").groupBy("row", F.floor(F.col("seq") / 2).cast("int").alias("seq")).agg(
            F.max(F.when(F.col("seq") % 2 == 0, F.col("name"))).alias("left"),
            F.coalesce(F.max(F.when(F.col("seq") % 2 == 1, F.col("name"))), F.lit(0)).alias("right"),
            F.first("of", ignorenulls=True).alias("of"),
            F.floor(F.max("_last") / 2).cast("int").alias("_last")))
        fresh = tables.put(_named(pairs.groupBy("left", "right").agg(F.count(F.lit(1)).alias("copies")), ["left", "right"]))
        named = tables.put(join_hot(pairs, fresh, ["left", "right"], "copies").select("row", "seq", "name", "of", "_last"))
    return tables.put(done.select("row", "level", "name", "of.*"))


def exact_groups(docs: DataFrame, text: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256.

    Of equal texts the row with the most code points stays, then the smallest
    doc_id, then the first row.
    """
    tables = Scratch(docs.sparkSession)
    named = document_names(docs, tables, text, block_bytes)
    best = F.max(F.struct(F.col("n_chars"), (-F.col("doc_id")).alias("minus_id"), (-F.col("row")).alias("minus_row")))
    groups = tables.put(named.groupBy("level", "name").agg(F.count(F.lit(1)).alias("group_size"), best.alias("_best")).withColumn("copies", F.col("group_size")))
    result = stored(join_hot(named, groups, ["level", "name"], "copies").select(
        "doc_id", (-F.col("_best.minus_id")).alias("keep_id"), "group_size",
        (F.col("row") == -F.col("_best.minus_row")).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256")))
    tables.clear()
    return result


def without_copies(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with one row of each group of equal texts.

    Rows are found again by doc_id and text digest. Only if a row is repeated as
    a whole, which the slim table tells, are repetitions dropped after that.
    """
    found = exact_groups(docs, text).where("kept").select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_sha"))
    rows, whole = packed(docs, "doc_id", F.col(text).alias("_text"))
    rows = rows.withColumn("_digest", F.sha2(normalised(text_of("_text")).cast("binary"), 256))
    same = F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_digest") == F.col("_sha"))
    kept = rows.join(found, same, "left_semi")
    if not docs.groupBy("doc_id").count().where("count > 1").isEmpty():
        kept = kept.withColumn("_size", F.char_length(text_of("_text")))
        best = kept.groupBy(F.col("doc_id").alias("_id"), F.col("_digest").alias("_sha")).agg(F.max("_size").alias("_most"))
        kept = kept.join(best, same & (F.col("_size") == F.col("_most")), "left_semi").dropDuplicates(["doc_id", "_digest"])
    return kept.select(f"{whole}.*")
