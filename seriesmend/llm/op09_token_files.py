"""Token ids in Arrow's file format: record batches of fixed-size lists, for random access without copies.

Documents go in ascending id order into shards. A shard is one Arrow file whose rows are sequences of
`length` ids with a mask of the same length; its ids run on from row to row and the tail of the last row
is padding, masked out. A second small Arrow file beside it has each document's place in the shard. As
batches have one size and lists one length, sequence s of a shard is batch s // rows, row s % rows.

Null texts count as empty and hold the end id alone; rows with equal ids stand one after the other; null
ids come first; a very long text runs over as many sequences as it takes; an empty table gives no
documents; extra columns are ignored.
"""

from __future__ import annotations

import uuid
import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.llm.common import id_and_text, materialise, shared_folder, slices, spread, table
from seriesmend.llm.pretokens import PieceMemo, spelled
from seriesmend.llm.storage import create, mapped, opened

class LibraryEncoder:
    """Ids of whole texts by the tokenizers library, as it gives them without special tokens added around a text.

    The library sees each distinct piece of a worker's texts once. Pieces without white space inside are handed
    over in lines, many to a call; a line feed between them is a pre-token of its own, and the ids part where
    its id stands. Tokens added to the vocabulary are matched before a text falls into pieces, so a text that
    spells one goes to the library whole."""

    def __init__(self, path: str, pattern: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values() if t.content]
        self.largest = max(self.tokenizer.get_vocab(with_added_tokens=True).values(), default=0)
        (self.feed,) = self.tokenizer.encode("\n", add_special_tokens=False).ids
        self.memo = PieceMemo(pattern, self._pieces)

    def _library(self, texts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _lines(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of each text with the line feed before it. texts: without white space but for a blank in front"""
        calls = self._library(["\n" + "\n".join(texts[at : at + 1000]) for at in range(0, len(texts), 1000)])
        ids = np.fromiter(chain.from_iterable(calls), np.uint32, sum(map(len, calls)))
        return ids, np.diff(np.append(np.flatnonzero(ids == self.feed), len(ids)))

    def _pieces(self, pieces: list) -> tuple[list, np.ndarray, np.ndarray]:
        after_blank, after_feed, rest = [], [], []
        for p in pieces:
            (rest if type(p) is tuple or p == "\n" else after_feed if p[:1] == "\n" else after_blank).append(p)
        ids, n = self._lines([f" {p}" for p in after_blank])
        more, k = self._lines([p[1:] for p in after_feed])
        found = self._library([spelled(p) for p in rest])
        flat = np.concatenate([ids[ids != self.feed], more, np.fromiter(chain.from_iterable(found), np.uint32)])
        return after_blank + after_feed + rest, flat, np.concatenate([n - 1, k, np.fromiter(map(len, found), np.int64, len(found))])

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts end to end, and how many each has."""
        whole = [i for i, x in enumerate(texts) if any(t in x for t in self.added)]
        if not whole:
            return self.memo(texts)
        held = set(whole)
        ids, n = self.memo([x for i, x in enumerate(texts) if i not in held])
        parts = iter(np.split(ids, np.cumsum(n)[:-1]) if len(n) else [])
        out = [np.array(self._library([x])[0], np.uint32) if i in held else next(parts) for i, x in enumerate(texts)]
        return np.concatenate(out), np.array(list(map(len, out)), np.int64)


_encoders: dict[tuple[str, str], LibraryEncoder] = {}


def encoder(path: str, pattern: str) -> LibraryEncoder:
    """One for each worker process and tokenizer."""
    if (path, pattern) not in _encoders:
        _encoders[path, pattern] = LibraryEncoder(path, pattern)
    return _encoders[path, pattern]


class ShardWriter:
    """Takes runs of ids, writes whole batches of sequences as they fill."""

    def __init__(self, uri: str, dtype: str, length: int, rows: int):
        self.uri, self.dtype, self.length, self.rows = uri, np.dtype(dtype), length, rows
        self.schema = pa.schema([("ids", pa.list_(pa.from_numpy_dtype(self.dtype), length)), ("mask", pa.list_(pa.bool_(), length))])
        self.sink = create(uri)
        self.file = pa.ipc.new_file(self.sink, self.schema)
        self.waiting: list[np.ndarray] = []
        self.held = self.total = 0

    def add(self, ids: np.ndarray) -> None:
        self.waiting.append(ids.astype(self.dtype))
        self.held += len(ids)
        self.total += len(ids)
        if self.held >= (each := self.rows * self.length):
            flat = np.concatenate(self.waiting)
            whole = len(flat) // each * each
            for at in range(0, whole, each):
                self._write(flat[at : at + each], each)
            self.waiting, self.held = [flat[whole:]], len(flat) - whole

    def _write(self, flat: np.ndarray, real: int) -> None:
        mask = np.arange(len(flat)) < real
        lists = [pa.FixedSizeListArray.from_arrays(pa.array(x), self.length) for x in (flat, mask)]
        self.file.write_batch(pa.RecordBatch.from_arrays(lists, schema=self.schema))

    def close(self) -> None:
        if self.held:
            flat = np.concatenate(self.waiting)
            self._write(np.concatenate([flat, np.zeros(-len(flat) % self.length, self.dtype)]), len(flat))
        self.file.close()
        self.sink.close()


class ShardReader:
    """Sequences of a shard. Of a file on a mounted store nothing is read but the pages that a view touches, and ids
    are views of the mapping; of any other store a sequence costs the read of its batch."""

    def __init__(self, uri: str):
        self.file = pa.ipc.open_file(mapped(uri))
        self.length = self.file.schema.field("ids").type.list_size
        self.rows = self.file.get_batch(0).num_rows if self.file.num_record_batches else 1
        self.at, self.flat = -1, np.zeros(0, np.uint32)

    def _batch(self, k: int) -> np.ndarray:
        if k != self.at:
            self.at, self.flat = k, self.file.get_batch(k)["ids"].flatten().to_numpy()
        return self.flat

    def sequence(self, s: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids and mask of sequence s."""
        row = self.file.get_batch(s // self.rows).slice(s % self.rows, 1)
        return row["ids"].flatten().to_numpy(), row["mask"].flatten().to_numpy(zero_copy_only=False)

    def run(self, start: int, n: int):
        """Ids start .. start + n of the shard, in pieces, one for each batch that they touch."""
        each = self.rows * self.length
        while n > 0:
            k, low = divmod(start, each)
            piece = self._batch(k)[low : low + n]
            yield piece
            start, n = start + len(piece), n - len(piece)


def by_ranges(docs: DataFrame, parts: int, most: int = 4096) -> DataFrame:
    """docs in id order over partitions. Bounds come from the ids alone, where Spark's own range exchange would
    read the texts to sample them; a tree of comparisons finds a row's range."""
    if parts < 2 or parts > most:
        return docs.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id")
    found = docs.select("doc_id").approxQuantile("doc_id", [i / parts for i in range(1, parts)], 1 / (8 * parts))
    cuts = sorted({int(x) for x in found})

    def tree(low: int, high: int):
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(F.col("doc_id") < F.lit(cuts[mid]), tree(low, mid)).otherwise(tree(mid + 1, high))

    at = F.when(F.col("doc_id").isNull(), F.lit(0)).otherwise(tree(0, len(cuts)))
    return docs.repartitionById(len(cuts) + 1, at.cast("int")).sortWithinPartitions("doc_id")


PLACES = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64())])


def write_shards(docs: DataFrame, tokenizer: str, pattern: str, end_id: int, folder: str | None = None, length: int = 2048, rows: int = 128, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Writes the shards and returns their list in order: shard, uri, n_docs, n_tokens, first (ids in all shards before it)."""
    spark = docs.sparkSession
    folder = folder or shared_folder(spark)

    def write(batches):
        encode, shard, places, out = encoder(tokenizer, pattern), TaskContext.get().partitionId(), [], None
        uri = f"{folder}/{shard:06d}-{uuid.uuid4().hex}.arrow"
        dtype = "uint16" if max(encode.largest, end_id) < 1 << 16 else "uint32"
        for batch in batches:
            for part in slices(batch, "text", 3 << 20):
                out = out or ShardWriter(uri, dtype, length, rows)
                ids, n = encode(part["text"].fill_null("").to_pylist())
                edges = np.concatenate([[0], np.cumsum(n)])
                places.append(pa.RecordBatch.from_arrays([part["doc_id"], pa.array(out.total + edges[:-1] + np.arange(len(n))), pa.array(n + 1)], schema=PLACES))
                out.add(np.insert(ids, edges[1:], end_id))
        if out:
            out.close()
            with create(f"{uri}.places") as sink, pa.ipc.new_file(sink, PLACES) as index:
                for p in places:
                    index.write_batch(p)
            yield pa.RecordBatch.from_pylist([{"shard": shard, "uri": uri, "n_docs": sum(p.num_rows for p in places), "n_tokens": out.total}])

    dealt = by_ranges(id_and_text(docs, id_col, text_col), spread(docs, 24 << 20))
    shards = materialise(dealt.mapInArrow(write, "shard long, uri string, n_docs long, n_tokens long"))
    first, listed = 0, []
    for row in sorted(shards.collect(), key=lambda r: r["shard"]):  # a row a shard, not a document
        listed.append((*row, first))
        first += row["n_tokens"]
    return spark.createDataFrame(listed, "shard long, uri string, n_docs long, n_tokens long, first long")


def read_documents(shards: DataFrame) -> DataFrame:
    """Each document as the files have it: doc_id, start, n_tokens, ids_crc32."""

    def read(batches):
        for batch in batches:
            for shard in batch.to_pylist():
                reader = ShardReader(shard["uri"])
                index = pa.ipc.open_file(opened(f"{shard['uri']}.places"))
                for k in range(index.num_record_batches):
                    places = index.get_batch(k)
                    sums = []
                    for start, n in zip(places["start"].to_pylist(), places["n_tokens"].to_pylist()):
                        crc = 0
                        for piece in reader.run(start, n):
                            crc = zlib.crc32(piece.astype("<u4"), crc)
                        sums.append(crc)
                    starts = pa.array(places["start"].to_numpy() + shard["first"])
                    yield pa.RecordBatch.from_arrays([places["doc_id"], starts, places["n_tokens"], pa.array(sums, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    dealt = shards.select("shard", "uri", "first").repartition(max(1, min(shards.count(), 100_000)), F.col("shard"))
    return dealt.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op9_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from seriesmend import _tokenizer_assets

    docs = table(spark, sf_dir, "documents")
    return read_documents(write_shards(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN, end_id=2))
