"""N-gram Jaccard join by vertical partitioning, with components of the links.

All distinct word shingles have one global order: first the rare ones by their
hash, then the frequent ones by frequency. Two sets can reach the threshold only
if they share a shingle of their prefixes in that order, so prefixes give the
candidate pairs. A pair's overlap is counted by vertical partitioning: the order
is cut into fragments, each fragment's segments of the two sets are intersected
on their own, and the partial counts are summed per pair.

Equal sets are one node, so copies are never paired. Shingles whose posting lists
turn out long are moved to the frequent end of the order and the prefixes are cut
anew. Candidates are first taken in stars, each posting list against the member
with the fewest shingles of its own; links found there are closed into
components, and then all remaining pairs across components that share a prefix
shingle are taken, a list in blocks and by bands of size, so that no task holds a
whole list. No list is cut short. A parity bitmap of each set, whose distance
never exceeds the sets' difference, discards hopeless pairs before they are
counted.

A word is known by a 64-bit hash into which its bytes are mixed eight at a time, a
shingle by a 64-bit mix of its words' hashes, a set by 128 bits over its members. Two different shingles fall
together once in 2^64 pairs; then an overlap is one too large.

Nulls: a null text is empty, has no shingles and no links; a null doc_id is never
a component's smallest. Repeated rows, and rows that share a doc_id, are documents
of their own. Ties: of sets that could be a list's hub any may serve, the result
is the same. Very long texts are read whole, in pieces that end at white space.
Empty tables give empty results. Extra columns are not read.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, join_hot, ship, stored, text_of

ship(__name__)


@dataclass(frozen=True)
class JaccardParams:
    width: int = 4  # words in a shingle
    percent: int = 85  # least similarity
    fragments: int = 4  # pieces of the global order
    frequent: int = 500_000  # entries of the frequency order that are sent to executors, at most; the rest is ordered by hash
    window: int = 1_000_000  # shingles that are counted together when frequencies are estimated
    least_seen: int = 3  # occurrences in a window that make a shingle a candidate for the frequency order
    long_list: int = 2_000  # sets in a posting list from which its shingle moves to the frequent end
    rounds: int = 3  # times that prefixes are cut anew for that, at most
    block: int = 1_000  # sets of a posting list that are compared in one place
    passes: int = 4  # parts of the shingles whose posting lists are counted in turn, at most
    least_pass: int = 1_000_000  # postings that make a part worth a pass
    filter_bits: int = 1 << 26  # of the bitmaps that name needed documents and shingles

    @property
    def least_size(self) -> int:
        """Sets with fewer shingles link with no other set."""
        return -(-self.percent // (100 - self.percent)) if self.percent < 100 else 2**31 - 1


_PIECE = 1 << 18  # bytes of text that are hashed together
_LONG = 64  # bytes of a word from which it is hashed by itself
_SPACE = re.compile(rb"[ \t-\r]")
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOW_BYTES = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Starts and hashes of the words of a lower-cased text: eight bytes at a time are mixed in, after the length.

    Words of up to eight bytes cannot collide at one length; longer ones as random numbers do; the longest go through a library hash.
    """
    n, data = len(text), np.frombuffer(text + bytes(8), np.uint8)
    solid = np.zeros(n + 2, np.int8)
    np.logical_not(_IS_SPACE[data[:n]], out=solid[1:-1].view(bool))
    edge = np.diff(solid)
    starts = np.flatnonzero(edge == 1)
    length = np.flatnonzero(edge == -1) - starts
    eight = np.ndarray((n + 1,), "<u8", data, strides=(1,))
    out = _mix(_mix(length.astype(np.uint64) * np.uint64(0xA0761D6478BD642F) + np.uint64(0x2545F4914F6CDD1D)) ^ (eight[starts] & _LOW_BYTES[np.minimum(length, 8)]))
    at, rest = 8, np.flatnonzero((length > 8) & (length <= _LONG))
    while len(rest):
        part = eight[starts[rest] + at] & _LOW_BYTES[np.minimum(length[rest] - at, 8)]
        out[rest] = _mix(out[rest] * np.uint64(0xE7037ED1A0B428DB) ^ part)
        at += 8
        rest = rest[length[rest] > at]
    for i in np.flatnonzero(length > _LONG):
        out[i] = int.from_bytes(hashlib.blake2b(text[starts[i]:starts[i] + length[i]], digest_size=8).digest(), "little")
    return starts, out


class Shingler:
    """Sorted distinct shingle hashes of texts, many texts at a time."""

    def __init__(self, width: int):
        self.width = width

    def words(self, text: bytes) -> np.ndarray:
        """Hashes of the words in order, a piece of the text at a time."""
        found, at = [np.empty(0, np.uint64)], 0
        while at < len(text):
            end = at + _PIECE
            if end < len(text):
                space = _SPACE.search(text, end)
                end = space.start() if space else len(text)
            found.append(word_hashes(text[at:end].lower())[1])  # of bytes: A-Z only
            at = end
        return np.concatenate(found)

    def sets(self, texts: pa.Array) -> Iterator[np.ndarray]:
        """For each text, its sorted distinct shingle hashes."""
        held, size = [], 0
        for value in texts.cast(pa.large_binary()):
            text = value.as_py()
            if len(text) > _PIECE:
                yield from self._together(held)
                held, size = [], 0
                words = self.words(text)
                yield self._set(words, self.shingles(words))
                continue
            held.append(text)
            size += len(text)
            if size > _PIECE:
                yield from self._together(held)
                held, size = [], 0
        yield from self._together(held)

    def _together(self, texts: list[bytes]) -> Iterator[np.ndarray]:
        if not texts:
            return
        starts, words = word_hashes(b" ".join(texts).lower())
        ends = np.cumsum([len(t) + 1 for t in texts])
        bounds = np.searchsorted(starts, [0, *ends])
        joined = self.shingles(words)
        for a, b in zip(bounds[:-1], bounds[1:]):
            yield self._set(words[a:b], joined[a:max(a, b - self.width + 1)])

    def _set(self, words: np.ndarray, joined: np.ndarray) -> np.ndarray:
        if len(words) >= self.width:
            ordered = np.sort(joined)
            fresh = np.ones(len(ordered), bool)
            np.not_equal(ordered[1:], ordered[:-1], out=fresh[1:])
            return ordered[fresh]
        return self.short(words) if len(words) else np.empty(0, np.uint64)

    def shingles(self, words: np.ndarray) -> np.ndarray:
        n = len(words) - self.width + 1
        if n <= 0:
            return np.empty(0, np.uint64)
        out = words[:n].copy()
        for k in range(1, self.width):
            out = _mix(out * np.uint64(0xE7037ED1A0B428DB) + words[k:n + k])
        return out

    def short(self, words: np.ndarray) -> np.ndarray:
        out = np.array([len(words)], np.uint64)
        for w in words:
            out = _mix(out * np.uint64(0x8EBC6AF09C88C6E3) + w)
        return _mix(out + np.uint64(0x589965CC75374CC3))


def set_id(s: np.ndarray) -> tuple[int, int]:
    """Two integers for a set: the sum and the parity of its members, which are evenly spread hashes themselves."""
    return int(np.add.reduce(s).view(np.int64)), int(np.bitwise_xor.reduce(s).view(np.int64))


def parity_bitmap(s: np.ndarray) -> bytes:
    """A bit for each residue of the hashes: the parity of the members there. At least two bits a member."""
    bits = 1 << max(6, int(2 * len(s) - 1).bit_length())
    return np.packbits(np.bincount((s >> np.uint64(7)).astype(np.int64) & (bits - 1), minlength=bits).astype(np.uint8) & 1, bitorder="little").tobytes()


FOLD_WORDS = 16


def parity_fold(s: np.ndarray) -> np.ndarray:
    """The parity bitmap at a fixed width, as integers: for comparisons inside a join's condition."""
    bits = np.bincount((s >> np.uint64(20)).astype(np.int64) & (64 * FOLD_WORDS - 1), minlength=64 * FOLD_WORDS).astype(np.uint8) & 1
    return np.packbits(bits, bitorder="little").view(np.int64)


def parity_distance(a: bytes, b: bytes) -> int:
    """At most the size of the sets' symmetric difference."""
    x, y = (np.frombuffer(v, np.uint8) for v in sorted((a, b), key=len))
    while len(y) > len(x):
        y = y[:len(y) // 2] ^ y[len(y) // 2:]
    return int(np.bitwise_count(x ^ y).sum())


def _rested(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The batches; after each one the worker gives back the memory that Arrow still holds."""
    for batch in batches:
        yield batch
        del batch
        pa.default_memory_pool().release_unused()


def _texts(batch: pa.RecordBatch) -> pa.Array:
    return batch.column(batch.schema.get_field_index("text"))


def _described(docs: DataFrame, params: JaccardParams) -> DataFrame:
    """Rows of two kinds: (doc_id, n, hi, lo) of every document, and (frequent shingle as hi, seen) estimates. A task counts a set once."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, met, held, size = Shingler(params.width), set(), [], 0
        schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("hi", pa.int64()), ("lo", pa.int64()), ("seen", pa.int64())])

        def frequent() -> pa.RecordBatch:
            values, counts = np.unique(np.concatenate(held), return_counts=True)
            on = counts >= params.least_seen
            none = pa.nulls(int(on.sum()), pa.int64())
            return pa.RecordBatch.from_arrays([none, none, pa.array(values[on].view(np.int64)), none, pa.array(counts[on].astype(np.int64))], schema=schema)

        for batch in _rested(batches):
            n, hi, lo = [], [], []
            for s in shingler.sets(_texts(batch)):
                key = set_id(s) if len(s) else (None, None)
                n.append(len(s))
                hi.append(key[0])
                lo.append(key[1])
                if len(s) >= params.least_size and key not in met:
                    met.add(key)
                    held.append(s)
                    size += len(s)
                if size >= params.window:
                    yield frequent()
                    held, size = [], 0
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(hi, pa.int64()), pa.array(lo, pa.int64()), pa.nulls(len(n), pa.int64())], schema=schema)
        if held:
            yield frequent()

    return docs.mapInArrow(run, "doc_id long, n long, hi long, lo long, seen long")


Order = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]  # hashes ascending, their counts, their rank by count from 1, and a bitmap of their last bits
_LAST = np.uint64((1 << 23) - 1)


def _order(hashes: np.ndarray, counts: np.ndarray) -> Order:
    by = np.argsort(hashes)
    hashes, counts = hashes[by], counts[by]
    rank = np.empty(len(hashes), np.int64)
    rank[np.lexsort((hashes, counts))] = np.arange(1, len(hashes) + 1)
    last, bits = (hashes & _LAST).astype(np.int64), np.zeros(1 << 20, np.uint8)
    np.bitwise_or.at(bits, last >> 3, np.uint8(1) << (last & 7).astype(np.uint8))
    return hashes, counts, rank, bits


def _frequency_order(described: DataFrame, tables: Scratch, params: JaccardParams) -> Order:
    """At most ``frequent`` entries, from a count on that the histogram of counts gives."""
    counted = tables.put(described.where("seen IS NOT NULL").groupBy("hi").agg(F.sum("seen").alias("count")))
    least, total = 1, 0
    for r in counted.groupBy(F.floor(F.log2(F.col("count").cast("double")) * 8).alias("size")).agg(F.count(F.lit(1)).alias("n"), F.min("count").alias("low")).orderBy(F.desc("size")).collect():
        total += r["n"]
        if total > params.frequent:
            break
        least = r["low"]
    else:
        least = 0
    rows = counted.where(F.col("count") >= least).select("hi", "count")
    table = rows.toArrow() if total <= params.frequent or least > 1 else rows.limit(0).toArrow()
    return _order(table.column("hi").to_numpy().view(np.uint64), table.column("count").to_numpy())


def _with_long_lists(order: Order, hubs: DataFrame, params: JaccardParams) -> Order | None:
    """The order with the shingles of long lists that it lacks, as many as there is room for; None if it lacks none."""
    room = params.frequent - len(order[0])
    found = hubs.where(F.col("m") > params.long_list).orderBy(F.desc("m"), "token").select("token", "m").limit(params.frequent).toArrow()
    hashes, counts = found.column("token").to_numpy().view(np.uint64), found.column("m").to_numpy()
    fresh = np.flatnonzero(~np.isin(hashes, order[0]))[:max(0, room)]
    if not len(fresh):
        return None
    return _order(np.concatenate([order[0], hashes[fresh]]), np.concatenate([order[1], counts[fresh]]))


def ranks(s: np.ndarray, order: Order) -> np.ndarray:
    """0 for a shingle outside the frequency order, else its rank."""
    hashes, _, rank, bits = order
    out = np.zeros(len(s), np.int64)
    maybe = np.flatnonzero(_marked(bits, (s & _LAST).astype(np.int64)))
    if len(maybe):
        at = np.minimum(np.searchsorted(hashes, s[maybe]), len(hashes) - 1)
        out[maybe] = np.where(hashes[at] == s[maybe], rank[at], 0)
    return out


def _lists(values: tuple[np.ndarray, ...]) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum([len(v) for v in values])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(values)))


def _nodes(docs: DataFrame, order, params: JaccardParams) -> DataFrame:
    """(node, hi, lo, n, tokens, bitmap, fold) of each distinct set that can link with another; tokens: its prefix in the global order."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, met = Shingler(params.width), set()
        for batch in _rested(batches):
            rows = []
            for s in shingler.sets(_texts(batch)):
                size = len(s)
                if size < params.least_size or (key := set_id(s)) in met:
                    continue
                met.add(key)
                keep = size - (-(-params.percent * size // 100)) + 1
                r = ranks(s, order.value)
                light = s[r == 0][:keep]
                if len(light) < keep:
                    heavy = np.flatnonzero(r)
                    light = np.concatenate([light, s[heavy[np.argsort(r[heavy])[:keep - len(light)]]]])
                rows.append((*key, size, light.view(np.int64), parity_bitmap(s), parity_fold(s)))
            if rows:
                hi, lo, n, tokens, bitmap, fold = zip(*rows)
                yield pa.RecordBatch.from_arrays([pa.array(hi, pa.int64()), pa.array(lo, pa.int64()), pa.array(n, pa.int32()), _lists(tokens), pa.array(bitmap, pa.binary()), _lists(fold)], names=["hi", "lo", "n", "tokens", "bitmap", "fold"])

    made = docs.select("text").mapInArrow(run, "hi long, lo long, n int, tokens array<long>, bitmap binary, fold array<long>")
    return made.dropDuplicates(["hi", "lo"]).withColumn("node", F.monotonically_increasing_id())


def _hubs(nodes: DataFrame, tables: Scratch, params: JaccardParams) -> DataFrame:
    """(token, hub, hub_n, hub_pos, m) of each shingle in two prefixes or more: the set with the fewest shingles before it, and their number.

    An aggregate, summed before the shuffle: no task sees a list. Which set is the hub changes the work, never the result.
    Most shingles are in one prefix only and are known as such after the shuffle alone, so the shingles are dealt into
    parts by their hash, and the shuffle files of one part go before the next: the disk holds one part's.
    """
    tokens = nodes.select("node", "n", F.posexplode("tokens").alias("pos", "token"))
    postings = nodes.agg(F.sum(F.size("tokens"))).first()[0] or 0
    passes = max(1, min(params.passes, postings // params.least_pass))
    parts = []
    for k in range(passes):
        tables.settle()
        parts.append(tables.put(_first_in_lists(tokens if passes == 1 else tokens.where(F.pmod(F.xxhash64("token"), F.lit(passes)) == k))))
    return reduce(DataFrame.union, parts)


def _first_in_lists(tokens: DataFrame) -> DataFrame:
    # place, size, and a number that favours one node in all lists where these are equal
    most = lambda c, bits: F.least(F.col(c), F.lit((1 << bits) - 1)).cast("long")
    first = most("pos", 20) * (1 << 43) + most("n", 23) * (1 << 20) + F.xxhash64("node").bitwiseAND(F.lit((1 << 20) - 1))
    return tokens.groupBy("token").agg(F.min_by("node", first).alias("hub"), F.min_by("n", first).alias("hub_n"), F.min_by("pos", first).alias("hub_pos"), F.count(F.lit(1)).alias("m")).where("m > 1")


def _bits(places: DataFrame, params: JaccardParams):
    """The bitmap of the places (column p, from 0), on all executors. Its size is ``filter_bits``, whatever the input."""
    number = F.col("p") + 1
    rows = places.groupBy(F.bitmap_bucket_number(number).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(number)).alias("bits")).collect()
    whole = np.zeros(max(4096, params.filter_bits // 8), np.uint8)
    for r in rows:  # bucket 1 holds the first 32,768 places
        at = (r["bucket"] - 1) * 4096
        whole[at:at + 4096] |= np.frombuffer(r["bits"], np.uint8)[:len(whole) - at]
    return places.sparkSession.sparkContext.broadcast(whole)


def _marked(bits: np.ndarray, place: np.ndarray) -> np.ndarray:
    return (bits[place >> 3] >> (place & 7).astype(np.uint8) & 1).astype(bool)


def _live(nodes: DataFrame, hubs: DataFrame, params: JaccardParams) -> DataFrame:
    """(token, node, n, pos) with the token's hub: the postings of lists with two sets or more. Others are left behind by a bitmap before the shuffle."""
    wanted = _bits(hubs.select(F.pmod("token", F.lit(params.filter_bits)).alias("p")), params)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _rested(batches):
            tokens = batch.column(2)
            length = np.diff(tokens.offsets.to_numpy())
            value = tokens.flatten().to_numpy()
            first = np.cumsum(length) - length
            on = np.flatnonzero(_marked(wanted.value, value & (params.filter_bits - 1)))
            row = np.repeat(np.arange(len(length)), length)[on]
            columns = [value[on], batch.column(0).to_numpy()[row], batch.column(1).to_numpy()[row], (on - first[row]).astype(np.int32)]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["token", "node", "n", "pos"])

    return nodes.select("node", "n", "tokens").mapInArrow(run, "token long, node long, n int, pos int").join(hubs, "token")


def _reachable(na: Column, nb: Column, percent: int) -> Column:
    return F.least(na, nb) * 100 >= F.greatest(na, nb) * percent


def _in_place(na: Column, pa_: Column, nb: Column, pb: Column, percent: int) -> Column:
    """The positional filter: what is left from the shared shingle on can still reach the threshold."""
    return F.least(na - pa_, nb - pb) * (100 + percent) >= (na + nb) * percent


def _segments(docs: DataFrame, needed: DataFrame, order, params: JaccardParams) -> DataFrame:
    """(node, fragment, members) of the sets in ``needed`` (node, hi, lo, doc_id)."""
    place = F.pmod(F.xxhash64("doc_id"), F.lit(params.filter_bits))
    wanted = _bits(needed.select(place.alias("p")), params)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, met = Shingler(params.width), set()
        for batch in _rested(batches):
            on = np.flatnonzero(_marked(wanted.value, batch.column(1).to_numpy(zero_copy_only=False)))
            if not len(on):
                continue
            hi, lo, fragment, members = [], [], [], []
            for s in shingler.sets(_texts(batch).take(pa.array(on))):
                if len(s) < params.least_size or (key := set_id(s)) in met:
                    continue
                met.add(key)
                heavy = ranks(s, order.value) > 0
                part = np.where(heavy, 0, 1 + (s >> np.uint64(32)).astype(np.int64) * (params.fragments - 1) // (1 << 32))
                for f in np.unique(part):
                    hi.append(key[0])
                    lo.append(key[1])
                    fragment.append(int(f))
                    members.append(s[part == f].tobytes())
            if hi:
                yield pa.RecordBatch.from_arrays([pa.array(hi, pa.int64()), pa.array(lo, pa.int64()), pa.array(fragment, pa.int32()), pa.array(members, pa.binary())], names=["hi", "lo", "fragment", "members"])

    made = docs.select("text", place.alias("place")).mapInArrow(run, "hi long, lo long, fragment int, members binary")
    return made.join(needed.select("hi", "lo", "node"), ["hi", "lo"]).dropDuplicates(["node", "fragment"]).select("node", "fragment", "members")


def _close_enough(pairs: DataFrame, nodes: DataFrame, params: JaccardParams) -> DataFrame:
    """Pairs (a, na, b, nb) whose bitmaps do not rule them out."""
    bitmap = lambda side, name: nodes.select(F.col("node").alias(side), F.col("bitmap").alias(name))
    both = pairs.join(bitmap("a", "x"), "a").join(bitmap("b", "y"), "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _rested(batches):
            c = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            far = np.array([parity_distance(x, y) for x, y in zip(c["x"].to_pylist(), c["y"].to_pylist())], np.int64)
            both_n = c["na"].to_numpy(zero_copy_only=False).astype(np.int64) + c["nb"].to_numpy(zero_copy_only=False)
            # similarity p % needs a difference of at most (100 - p) / (100 + p) of the sizes' sum
            keep = pa.array(far * (100 + params.percent) <= both_n * (100 - params.percent))
            yield pa.RecordBatch.from_arrays([c[n].filter(keep) for n in ("a", "na", "b", "nb")], names=["a", "na", "b", "nb"])

    return both.select("a", "na", "b", "nb", "x", "y").mapInArrow(run, "a long, na int, b long, nb int")


def _verified(docs: DataFrame, pairs: DataFrame, nodes: DataFrame, groups: DataFrame, order, tables: Scratch, params: JaccardParams) -> DataFrame:
    """The pairs (a, b) that link: partial overlaps by fragment, summed per pair."""
    ids = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    needed = tables.put(ids.join(nodes.select("node", "hi", "lo"), "node").join(groups.select("hi", "lo", "doc_id"), ["hi", "lo"]))
    segments = tables.put(_segments(docs, needed, order, params))  # so that both joins deal plain rows, and a star's hub can be split
    left = segments.select(F.col("node").alias("a"), "fragment", F.col("members").alias("x"))
    right = segments.select(F.col("node").alias("b"), "fragment", F.col("members").alias("y"))
    split = pairs.withColumn("fragment", F.explode(F.sequence(F.lit(0), F.lit(params.fragments - 1))))
    met = split.join(left, ["a", "fragment"]).join(right, ["b", "fragment"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _rested(batches):
            x, y = (batch.column(i).to_pylist() for i in (4, 5))
            common = [len(np.intersect1d(np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64), assume_unique=True)) for p, q in zip(x, y)]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(4)), pa.array(common, pa.int64())], names=["a", "na", "b", "nb", "common"])

    partial = met.select("a", "na", "b", "nb", "x", "y").mapInArrow(run, "a long, na int, b long, nb int, common long")
    summed = partial.groupBy("a", "b", "na", "nb").agg(F.sum("common").alias("common"))
    return summed.where(F.col("common") * 100 >= (F.col("na") + F.col("nb") - F.col("common")) * params.percent).select("a", "b")


def components(links: DataFrame, tables: Scratch) -> DataFrame:
    """(node, root): the smallest node reachable. Stars are made smaller in turn until every node has one parent, itself without one."""
    edges = tables.put(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    while True:
        ends = edges.select(F.col("u").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down")).unionAll(edges.select("v", F.lit(0), F.lit(1)))
        if ends.groupBy("node").agg(F.sum("up").alias("up"), F.max("down").alias("down")).where("up > 1 OR up = 1 AND down = 1").isEmpty():
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        both = edges.union(edges.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        # large star: neighbours above a node go to the least of its neighbourhood
        large = tables.put(both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct())
        # small star: a node and its neighbours below go to the least of them
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct(F.col("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        edges = tables.put(small)


def _across(live: DataFrame, nodes: DataFrame, found: DataFrame, tables: Scratch, params: JaccardParams) -> DataFrame:
    """Pairs (a, na, b, nb) of sets in different components that share a prefix shingle, as far as sizes, places and folded bitmaps allow.

    Pairs with a list's hub have been looked at, so lists of two are done. Of the others' members only those
    outside the hub's component meet the rest. A list is dealt into blocks by its length and into bands of
    size of which only neighbours can link: its keys grow with it, not its tasks.
    """
    p = params.percent
    named = tables.put(live.where("m > 2").join(found, "node", "left").select("token", "node", "n", "pos", "hub", "m", F.coalesce("root", "node").alias("root")))
    others = named.where("node <> hub")
    mixed = others.groupBy("token").agg(F.min("root").alias("_low"), F.max("root").alias("_high")).where("_low <> _high").select("token")
    homes = tables.put(named.where("node = hub").select("token", F.col("root").alias("home"), F.col("m").alias("copies")).join(mixed, "token"))
    rest = tables.put(join_hot(others, homes, ["token"], "copies").join(nodes.select("node", "fold"), "node"))
    tables.settle()
    # bands four times as wide as sizes that link can lie apart; a set meets its own and, near an edge, the next one
    reach = 1.001 * math.log(100 / p)
    band = lambda far: F.floor((F.log(F.col("n").cast("double")) + far) / (4 * reach)).cast("int")
    blocks = F.ceil(F.col("m") / params.block).cast("int")
    side = lambda df, s: df.select("token", "_band", "_block", *[F.col(c).alias(f"{c}_{s}") for c in ("node", "n", "pos", "root", "home", "fold")])
    y = side(rest.withColumns({"_band": band(0.0), "_block": F.pmod(F.xxhash64("node"), blocks).cast("int")}), "y")
    x = side(rest.where("root <> home").withColumn("_band", F.explode(F.sequence(band(-reach), band(reach)))).withColumn("_block", F.explode(F.sequence(F.lit(0), blocks - 1))), "x")
    apart = sum((F.bit_count(F.get("fold_x", F.lit(k)).bitwiseXOR(F.get("fold_y", F.lit(k)))) for k in range(FOLD_WORDS)), F.lit(0))
    once = "root_x <> root_y AND (root_y = home_y OR node_x < node_y)"
    met = x.join(y, ["token", "_band", "_block"]).where(once).where(
        _reachable(F.col("n_x"), F.col("n_y"), p) & _in_place(F.col("n_x"), F.col("pos_x"), F.col("n_y"), F.col("pos_y"), p)
        & (apart * (100 + p) <= (F.col("n_x") + F.col("n_y")) * (100 - p)))
    first = F.col("node_x") < F.col("node_y")
    pick = lambda c, d: F.when(first, F.col(c)).otherwise(F.col(d))
    return met.select(pick("node_x", "node_y").alias("a"), pick("n_x", "n_y").alias("na"), pick("node_y", "node_x").alias("b"), pick("n_y", "n_x").alias("nb")).distinct()


def jaccard_components(docs: DataFrame, params: JaccardParams = JaccardParams(), text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    spark, tables, p = docs.sparkSession, Scratch(docs.sparkSession), params.percent
    texts = docs.select("doc_id", text_of(text).alias("text"))
    described = tables.put(_described(texts, params))
    members = described.where("n IS NOT NULL").select("doc_id", "n", "hi", "lo")
    groups = tables.put(members.where("n > 0").groupBy("hi", "lo").agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("copies")))
    order = _frequency_order(described, tables, params)
    before = tables.made
    for _ in range(params.rounds):
        tables.drop(before)  # of the round before
        sent = spark.sparkContext.broadcast(order)
        nodes = tables.put(_nodes(texts, sent, params))
        hubs = _hubs(nodes, tables, params)
        order = _with_long_lists(order, hubs, params)
        if order is None:
            break
    live = tables.put(_live(nodes, hubs, params))
    tables.settle()
    stars = live.where(F.col("node") != F.col("hub")).where(
        _reachable(F.col("n"), F.col("hub_n"), p) & _in_place(F.col("n"), F.col("pos"), F.col("hub_n"), F.col("hub_pos"), p))
    stars = tables.put(_close_enough(stars.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("hub").alias("b"), F.col("hub_n").alias("nb")).distinct(), nodes, params))
    links = tables.put(_verified(texts, stars, nodes, groups, sent, tables, params))
    found = components(links, tables)
    tables.settle()
    done = stars.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    late = tables.put(_close_enough(_across(live, nodes, found, tables, params), nodes, params).join(done, ["a", "b"], "left_anti").select("a", "na", "b", "nb"))
    tables.settle()
    if not late.isEmpty():
        links = tables.put(links.union(_verified(texts, late, nodes, groups, sent, tables, params)))
        found = components(links, tables)
    ends = found.select("node", "root").union(found.select("root", "root").distinct())
    linked = tables.put(ends.join(nodes.select("node", "hi", "lo"), "node").join(groups, ["hi", "lo"]).select("hi", "lo", "root", "doc_id"))
    least = linked.groupBy("root").agg(F.min("doc_id").alias("least"))
    labels = groups.join(linked.join(least, "root").select("hi", "lo", "least"), ["hi", "lo"], "left")
    labels = tables.put(labels.select("hi", "lo", "copies", F.coalesce("least", "doc_id").alias("component_id")))
    worded = join_hot(members.where("n > 0"), labels, ["hi", "lo"], "copies").select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    bare = members.where("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    result = stored(worded.unionByName(bare))
    tables.clear()
    return result
