"""Short test items inside long documents: size-partitioned MinHash containment, verified exactly.

Items are partitioned by the size m of their set of word n-grams. An item of which a document holds the
threshold share misses at most m - ceil(threshold * m) of its n-grams, so of its m - ceil(threshold * m) + 1
least hashes, its bottom sketch, the document holds one at least: a sketch whose length follows from
the partition finds every such document however long it is, where signatures of one length for all sizes
would fade with the ratio of sizes. A document's n-grams that hit a sketch name candidate items, and for
these the whole sets of both are compared, n-gram by n-gram in their own words.

Words and n-grams are as in the n-gram join; an item or document of fewer than n words has one n-gram, its
whole sequence, and matches the same sequence only. Null or empty items and documents match nothing;
repeated rows each give their rows; an empty table gives no rows; extra columns are ignored. The index of
items is broadcast when it has at most `most_grams` n-grams; beyond that the items go in as many parts,
each read from the item table by hash, and the documents are searched for one part after the other.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.llm.common import byte_texts, id_and_text, slices, table
from seriesmend.llm.shingles import shingle_hashes, shingles


class ItemIndex:
    def __init__(self, items: list[tuple[int, bytes]], threshold: int, n_words: int):
        sets = [np.unique(x) for x in shingle_hashes([t for _, t in items], n_words)]
        self.size = np.fromiter(map(len, sets), np.int64, len(sets))
        self.ids = [i for i, _ in items]
        self.need = -(-threshold * self.size // 100)
        keys, owner = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for m in np.unique(self.size[self.size > 0]).tolist():  # a partition: one sketch length
            length = m - -(-threshold * m // 100) + 1
            members = np.flatnonzero(self.size == m)
            keys.append(np.concatenate([sets[i][:length] for i in members]))
            owner.append(np.repeat(members, length))
        flat, of = np.concatenate(keys), np.concatenate(owner)
        order = np.argsort(flat, kind="stable")
        flat, self.sketch_owner = flat[order], of[order]
        self.sketch, first = np.unique(flat, return_index=True)
        self.edges = np.append(first, len(flat))
        self.n_words, self.texts, self.spelled = n_words, [t for _, t in items], {}

    def _item(self, i: int) -> set[bytes]:
        if i not in self.spelled:
            self.spelled[i] = shingles(self.texts[i], self.n_words)
        return self.spelled[i]

    def search(self, texts: list[bytes]) -> list[tuple[int, int, int]]:
        """(row, item, n-grams in common) of all pairs that meet the threshold."""
        grams = shingle_hashes(texts, self.n_words)
        if not len(self.sketch) or not grams:
            return []
        flat = np.concatenate(grams)
        row = np.repeat(np.arange(len(grams)), [len(x) for x in grams])
        at = np.minimum(np.searchsorted(self.sketch, flat), len(self.sketch) - 1)
        hit = np.flatnonzero(self.sketch[at] == flat)
        met = {(r, i) for r, k in zip(row[hit].tolist(), at[hit].tolist()) for i in self.sketch_owner[self.edges[k] : self.edges[k + 1]].tolist()}
        found, own, last = [], set(), -1
        for r, i in sorted(met):
            if r != last:
                own, last = shingles(texts[r], self.n_words), r
            common = len(own & self._item(i))
            if common >= self.need[i]:
                found.append((r, i, common))
        return found


_indexes: dict[str, ItemIndex] = {}


def index(key: str, shared, threshold: int, n_words: int) -> ItemIndex:
    if key not in _indexes:
        _indexes.clear()
        _indexes[key] = ItemIndex(shared.value, threshold, n_words)
    return _indexes[key]


def contained(docs: DataFrame, items: DataFrame, threshold: int = 80, n_words: int = 5, most_grams: int = 2_000_000, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """doc_id, item_id, item_size, common, containment of each pair that meets the threshold (hundredths)."""
    spark = docs.sparkSession
    items = items.select(F.col(item_col).cast("long").alias("item_id"), F.coalesce(F.col(item_text).cast("string"), F.lit("")).alias("text"))
    # an item of b bytes has at most b / 2 n-grams
    bound = items.agg(F.sum(F.octet_length("text") / 2 + 1)).first()[0] or 0
    parts = int(bound // most_grams) + 1
    docs = id_and_text(docs, id_col, text_col)
    out = None
    for part in range(parts):
        own = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part) if parts > 1 else items
        rows = own.toArrow()
        shared = spark.sparkContext.broadcast(list(zip(rows["item_id"].to_pylist(), byte_texts(rows["text"].combine_chunks() if rows.num_rows else pa.array([], pa.string())))))
        found = _search(docs, shared, uuid.uuid4().hex, threshold, n_words)
        out = found if out is None else out.unionByName(found)
    return out


def _search(docs: DataFrame, shared, key: str, threshold: int, n_words: int) -> DataFrame:
    def run(batches):
        look = index(key, shared, threshold, n_words)
        for batch in batches:
            for part in slices(batch, "text", 2 << 20):
                found = look.search(byte_texts(part["text"]))
                ids = part["doc_id"].take(pa.array([r for r, _, _ in found], pa.int64()))
                size = [int(look.size[i]) for _, i, _ in found]
                common = [k for _, _, k in found]
                yield pa.RecordBatch.from_arrays([ids, pa.array([look.ids[i] for _, i, _ in found], pa.int64()), pa.array(size, pa.int64()), pa.array(common, pa.int64()), pa.array([k / m for k, m in zip(common, size)], pa.float64())], ["doc_id", "item_id", "item_size", "common", "containment"])

    return docs.mapInArrow(run, "doc_id long, item_id long, item_size long, common long, containment double")


def clean(docs: DataFrame, items: DataFrame, threshold: int = 80, n_words: int = 5) -> DataFrame:
    """The rows of docs that hold no item; all columns stay. Only the ids of documents with leaks are shuffled."""
    leaks = contained(docs, items, threshold, n_words).select(F.col("doc_id").alias("__leaking")).distinct()
    return docs.join(leaks, docs["doc_id"].eqNullSafe(leaks["__leaking"]), "left_anti")


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contained(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


SQL = r"""
WITH texts AS (
  SELECT 0 AS kind, doc_id AS id, text FROM documents UNION ALL SELECT 1, item_id, text FROM benchmark),
words AS (
  SELECT kind, id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w
  FROM texts),
grams AS (
  SELECT kind, id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) END) AS s
  FROM words),
sizes AS (SELECT id, count(*) AS m FROM grams WHERE kind = 1 GROUP BY id)
SELECT doc_id, item_id, CAST(m AS BIGINT) AS item_size, CAST(k AS BIGINT) AS common, CAST(k AS DOUBLE) / m AS containment
FROM (SELECT d.id AS doc_id, i.id AS item_id, count(*) AS k FROM grams d JOIN grams i ON d.s = i.s AND d.kind = 0 AND i.kind = 1 GROUP BY 1, 2)
JOIN sizes ON sizes.id = item_id
WHERE 100 * k >= 80 * m
"""
