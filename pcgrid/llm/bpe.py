"""Byte-level BPE encoding and decoding with contiguous rank arrays.

The vocabulary file is a parameter. A text is cut into special tokens and words;
the bytes of a short word are merged by an array of part boundaries and an array
of the ranks of adjacent parts: find the lowest rank, delete the boundary behind
it, refresh the two ranks beside it. Words longer than ``SHORT`` bytes merge by a
heap over linked parts, in the same order, so a run of a million letters costs
n log n. Words met before come from a bounded cache.

Nulls: a null text is empty and has no tokens. Repeated rows are encoded each;
an empty table gives an empty result. Extra columns are not read.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship, text_of

ship(__name__)

SHORT = 96
CACHE_WORDS = 300_000
_NONE = 1 << 30


def byte_letters() -> dict[str, int]:
    """The printable letter that the vocabulary file writes for each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class BytePairCoder:
    def __init__(self, path: str):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        raw = lambda s: bytes(letters[c] for c in s)
        self.specials = {t["content"]: t["id"] for t in spec.get("added_tokens") or []}
        vocab = {token: i for token, i in spec["model"]["vocab"].items() if token not in self.specials}
        self.piece = {i: raw(token) for token, i in vocab.items()} | {i: s.encode() for s, i in self.specials.items()}
        self.byte_id = [0] * 256
        for i, piece in self.piece.items():
            if len(piece) == 1:
                self.byte_id[piece[0]] = i
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, pair in enumerate(spec["model"]["merges"]):
            left, right = pair.split(" ") if isinstance(pair, str) else pair
            self.merge[vocab[left], vocab[right]] = (rank, vocab[left + right])
        self.word = regex.compile(r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
        self.special = regex.compile("|".join(map(regex.escape, sorted(self.specials, key=len, reverse=True)))) if self.specials else None
        self.cache: dict[str, tuple[int, ...]] = {}

    def merge_short(self, ids: list[int]) -> list[int]:
        """``ids`` are the parts; ``ranks[i]`` is the rank of joining part i with the next one."""
        look = self.merge.get
        ranks = [m[0] if (m := look(p)) else _NONE for p in zip(ids, ids[1:])]
        while ranks:
            low = min(ranks)
            if low == _NONE:
                break
            i = ranks.index(low)
            ids[i] = look((ids[i], ids[i + 1]))[1]
            del ids[i + 1], ranks[i]
            if i:
                ranks[i - 1] = m[0] if (m := look((ids[i - 1], ids[i]))) else _NONE
            if i < len(ranks):
                ranks[i] = m[0] if (m := look((ids[i], ids[i + 1]))) else _NONE
        return ids

    def merge_long(self, ids: list[int]) -> list[int]:
        """The same merges in the same order by a heap; parts are linked by their neighbours' places."""
        n, look = len(ids), self.merge.get
        before, after, alive = [*range(-1, n - 1)], [*range(1, n), -1], [True] * n
        heap = [(m[0], i, ids[i], ids[i + 1]) for i in range(n - 1) if (m := look((ids[i], ids[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i] if alive[i] else -1
            if j < 0 or ids[i] != a or ids[j] != b:
                continue
            ids[i], alive[j], after[i] = look((a, b))[1], False, after[j]
            if after[j] >= 0:
                before[after[j]] = i
            for left, right in ((before[i], i), (i, after[i])):
                if left >= 0 and right >= 0 and (m := look((ids[left], ids[right]))):
                    heapq.heappush(heap, (m[0], left, ids[left], ids[right]))
        return [x for x, on in zip(ids, alive) if on]

    def encode_word(self, word: str) -> tuple[int, ...]:
        ids = [self.byte_id[b] for b in word.encode("utf-8")]
        found = tuple(self.merge_short(ids) if len(ids) <= SHORT else self.merge_long(ids))
        if len(word) <= SHORT:
            if len(self.cache) >= CACHE_WORDS:
                self.cache.clear()
            self.cache[word] = found
        return found

    def _plain(self, text: str, out: list[int]) -> None:
        known, put = self.cache.get, out.extend
        for word in self.word.findall(text):
            put(known(word) or self.encode_word(word))

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        at = 0
        if self.special is not None:
            for m in self.special.finditer(text):
                self._plain(text[at:m.start()], out)
                out.append(self.specials[m[0]])
                at = m.end()
        self._plain(text[at:] if at else text, out)
        return out

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.piece.__getitem__, ids)).decode("utf-8", "replace")


def _mapped(docs: DataFrame, path: str, make, schema: str) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        coder = BytePairCoder(path)
        for batch in batches:
            for at in range(0, len(batch), 256):
                yield make(coder, batch.iloc[at:at + 256])

    return docs.select("doc_id", text_of().alias("text")).mapInPandas(run, schema)


def encode_documents(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids of every whole text."""
    return _mapped(docs, path, lambda coder, rows: pd.DataFrame({"doc_id": rows["doc_id"].to_numpy(), "ids": [coder.encode(t) for t in rows["text"]]}), "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id, text from ids."""
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        coder = BytePairCoder(path)
        for batch in batches:
            yield pd.DataFrame({"doc_id": batch["doc_id"], "text": [coder.decode(list(ids)) for ids in batch["ids"]]})

    return encoded.select("doc_id", "ids").mapInPandas(run, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encode, then decode those ids, in one pass."""
    def digests(coder: BytePairCoder, rows: pd.DataFrame) -> pd.DataFrame:
        out = []
        for doc_id, text in zip(rows["doc_id"], rows["text"]):
            ids = coder.encode(text)
            out.append((doc_id, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(coder.decode(ids).encode()).hexdigest()))
        return pd.DataFrame(out, columns=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return _mapped(docs, path, digests, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from pcgrid import _tokenizer_assets

    return str(_tokenizer_assets.path(name))
