"""Byte-level BPE encoding and decoding with a two-tier lookup.

Tier one: a minimal perfect hash over the vocabulary resolves pre-tokens that are tokens themselves;
the stored token is compared byte by byte, as the hash sends strangers somewhere too.
Tier two: other pre-tokens are merged with a heap of candidate pairs over a linked list of bytes.

Null texts count as empty and give no ids; ids of repeated rows are equal; very long texts are encoded
whole; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from heapq import heapify, heappop, heappush
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession

from seriesmend.llm.common import id_and_text, slices, trim
from seriesmend.llm.pretokens import PieceMemo


class MinimalPerfectHash:
    """Hash and displace: keys fall in small buckets; a bucket of several keys gets a seed that sends
    them to free places, larger buckets first, and a bucket of one key names a place that is left.
    n keys fill exactly n places."""

    def __init__(self, keys: list[bytes], per_bucket: int = 4):
        self.n, self.buckets = len(keys), max(1, -(-len(keys) // per_bucket))
        if len(set(keys)) < len(keys):
            raise ValueError("keys must differ")
        self.salt = 0
        while len(np.unique(h := self._hash(keys))) < len(keys):  # two keys of one hash would never part
            self.salt += 1
        bucket = (h % np.uint64(self.buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        edges = np.searchsorted(bucket[order], np.arange(self.buckets + 1))
        sizes = edges[1:] - edges[:-1]
        taken = np.zeros(self.n, bool)
        self.seeds, self.direct = np.zeros(self.buckets, np.uint64), sizes == 1
        for size in range(int(sizes.max()), 1, -1):
            left, seed = np.flatnonzero(sizes == size), 0
            while len(left):
                seed += 1
                places = self._place(h[order[edges[left][:, None] + np.arange(size)]], np.uint64(seed))
                ranked = np.sort(places, axis=1)
                fits = ~taken[places].any(axis=1) & (ranked[:, 1:] != ranked[:, :-1]).all(axis=1)
                owner = np.full(self.n, -1)
                who = np.flatnonzero(fits)[::-1]
                owner[places[who].ravel()] = np.repeat(who, size)
                won = who[(owner[places[who]] == who[:, None]).all(axis=1)]
                taken[places[won].ravel()] = True
                self.seeds[left[won]] = seed
                left = np.delete(left, won)
        self.seeds[self.direct] = np.flatnonzero(~taken)

    def _hash(self, keys: list[bytes]) -> np.ndarray:
        if self.salt:
            return np.fromiter((xxhash.xxh3_64_intdigest(k, seed=self.salt) for k in keys), np.uint64, len(keys))
        return np.fromiter(map(xxhash.xxh3_64_intdigest, keys), np.uint64, len(keys))

    def _place(self, h: np.ndarray, seed) -> np.ndarray:
        with np.errstate(over="ignore"):
            x = h ^ (seed * np.uint64(0x9E3779B97F4A7C15))
            x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
            x = x ^ (x >> np.uint64(29))
        return (x % np.uint64(self.n)).astype(np.int64)

    def places(self, keys: list[bytes]) -> np.ndarray:
        h = self._hash(keys)
        bucket = (h % np.uint64(self.buckets)).astype(np.int64)
        return np.where(self.direct[bucket], self.seeds[bucket].astype(np.int64), self._place(h, self.seeds[bucket]))


class BytePairCodec:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        if not ranks:
            raise ValueError("the vocabulary is empty")
        self.ranks = ranks
        keys = list(ranks)
        self.hash = MinimalPerfectHash(keys)
        places = self.hash.places(keys)
        self.key_at: list[bytes] = [b""] * len(keys)
        self.id_at = [0] * len(keys)
        for place, key in zip(places.tolist(), keys):
            self.key_at[place], self.id_at[place] = key, ranks[key]
        self.tokens = {i: k for k, i in ranks.items()}
        self.memo = PieceMemo(pattern, self.encode_pretokens, most=400_000, split=lambda text, find: find(text))

    @classmethod
    def load(cls, path: str, pattern: str) -> BytePairCodec:
        with open(path, "rb") as lines:
            return cls({base64.b64decode(k): int(v) for k, v in map(bytes.split, lines)}, pattern)

    def encode_pretokens(self, words: list[str]) -> tuple[list, np.ndarray, np.ndarray]:
        raw = [w.encode() for w in words]
        key_at, id_at, merge = self.key_at, self.id_at, self.merge
        found = [[id_at[p]] if key_at[p] == w else merge(w) for p, w in zip(self.hash.places(raw).tolist(), raw)]
        lengths = np.fromiter(map(len, found), np.int64, len(found))
        return words, np.fromiter(chain.from_iterable(found), np.uint32, int(lengths.sum())), lengths

    def merge(self, word: bytes) -> list[int]:
        """Joins the neighbours of lowest rank, leftmost first, until no pair is a token.

        parts[i] is the token that begins at byte i; the heap holds rank * width + start, and an entry is
        stale when its pair no longer stands there."""
        ranks, n = self.ranks, len(word)
        after, before, end = list(range(1, n + 1)), list(range(-1, n - 1)), list(range(1, n + 1))
        get, width = ranks.get, n + 1
        heap = [r * width + i for i in range(n - 1) if (r := get(word[i : i + 2])) is not None]
        heapify(heap)
        while heap:
            rank, i = divmod(heappop(heap), width)
            j = after[i] if end[i] else n
            if j >= n or get(word[i : end[j]]) != rank:
                continue
            end[i], after[i], k = end[j], after[j], after[j]
            end[j] = 0
            if k < n:
                before[k] = i
                if (r := get(word[i : end[k]])) is not None:
                    heappush(heap, r * width + i)
            if (k := before[i]) >= 0 and (r := get(word[k : end[i]])) is not None:
                heappush(heap, r * width + k)
        out, i = [], 0
        while i < n:
            out.append(ranks[word[i : end[i]]])
            i = after[i]
        return out

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        return self.memo(texts)

    def decode(self, ids) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


_codecs: dict[tuple[str, str], BytePairCodec] = {}


def codec(path: str, pattern: str) -> BytePairCodec:
    """One for each worker process."""
    if (path, pattern) not in _codecs:
        _codecs[path, pattern] = BytePairCodec.load(path, pattern)
    return _codecs[path, pattern]


def _coded(column: pa.Array, path: str, pattern: str):
    coder = codec(path, pattern)
    ids, n = coder.encode(column.fill_null("").to_pylist())
    edges = np.concatenate([[0], np.cumsum(n)]).tolist()
    return coder, [ids[a:b] for a, b in zip(edges, edges[1:])], n


def encode_documents(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and its token ids."""

    def run(batches):
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                _, ids, _ = _coded(part["text"], path, pattern)
                yield pa.RecordBatch.from_arrays([part["doc_id"], pa.array([x.astype(np.int32) for x in ids], pa.list_(pa.int32()))], ["doc_id", "ids"])

    return id_and_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """The bytes of each row of encode_documents."""

    def run(batches):
        coder = codec(path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array([coder.decode(x or []) for x in batch["ids"].to_pylist()], pa.binary())], ["doc_id", "bytes"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, bytes binary")


def round_trip(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encodes, decodes and digests each text in one pass, so ids never leave the worker."""

    def run(batches):
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                coder, ids, n = _coded(part["text"], path, pattern)
                yield pa.RecordBatch.from_arrays(
                    [
                        part["doc_id"],
                        pa.array(n, pa.int64()),
                        pa.array([hashlib.sha256(x.astype("<u4").tobytes()).hexdigest() for x in ids], pa.string()),
                        pa.array([hashlib.sha256(coder.decode(x.tolist())).hexdigest() for x in ids], pa.string()),
                    ],
                    ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                )
        codec(path, pattern).memo.clear()
        trim()

    return id_and_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from seriesmend import _tokenizer_assets

    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
