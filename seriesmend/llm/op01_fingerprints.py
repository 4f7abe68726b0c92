"""Canonical exact digests of documents.

A text is folded (NFKC, case folding, NFKC again, white space runs to one blank, ends stripped) and hashed
with 128-bit xxh3. Rows of equal digest form a bucket; inside a bucket of several documents the folded
bytes are compared: the least and the greatest of them are equal exactly when all are, and both come from
partial aggregates, so a bucket of any size is compared without meeting in one task. Should a bucket
hold different texts, its digests are extended by a SHA-256 of the folded bytes.

An exact digest knows equal and unequal: likeness is 1.0 or 0.0. Null texts count as empty; repeated rows
and ties share a digest; rows with null ids come last in descending order; an empty table gives no rows;
a lone document is its own next; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from unicodedata import normalize

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.llm.common import id_and_text, join_facts, materialise, spread, table


def fold(text: str) -> bytes:
    folded = normalize("NFKC", normalize("NFKC", text).casefold())
    return " ".join(folded.split()).encode()


def digest(folded: bytes) -> str:
    return xxhash.xxh3_128_hexdigest(folded)


def _folded(batches):
    for batch in batches:
        folded = [fold(x or "") for x in batch["text"].to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array(map(digest, folded), pa.string()), pa.array(folded, pa.binary()), pa.array([hashlib.sha256(x).hexdigest() for x in folded], pa.string()), batch["doc_id"]], ["fingerprint", "folded", "sha", "doc_id"])


#: Bits of the set that holds back texts of lone digests, and of one row that makes it up (Spark's bitmaps).
SET_BITS, ROW_BITS = 1 << 24, 1 << 15


def _slot(doc_id):
    return F.pmod(F.xxhash64(doc_id), F.lit(SET_BITS))


def collisions(docs: DataFrame, prints: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Digests whose buckets hold unequal folded texts. prints: doc_id, fingerprint of each row.

    A bit set of fixed size, over hashed ids of rows in shared buckets, keeps most lone texts out of the
    comparison; those that slip through are compared with nothing."""
    shared = prints.groupBy("fingerprint").agg(F.count("*").alias("n")).where("n > 1")
    slots = join_facts(prints.select("fingerprint", "doc_id"), shared, "fingerprint", "n", prints.count()).select(_slot(F.col("doc_id")).alias("slot"))
    rows = slots.groupBy(F.bitmap_bucket_number("slot").alias("row")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("bits")).collect()
    bits = np.zeros((SET_BITS // ROW_BITS + 1, ROW_BITS // 8), np.uint8)
    for r in rows:
        bits[r["row"]] = np.frombuffer(r["bits"], np.uint8)
    held = docs.sparkSession.sparkContext.broadcast(bits)
    texts = id_and_text(docs, id_col, text_col)
    texts = texts.withColumn("row", F.bitmap_bucket_number(_slot(F.col("doc_id")))).withColumn("bit", F.bitmap_bit_position(_slot(F.col("doc_id"))))

    def run(batches):
        for batch in batches:
            row, bit = batch["row"].to_numpy(), batch["bit"].to_numpy()
            hit = held.value[row, bit >> 3] >> (bit & 7).astype(np.uint8) & 1
            yield from _folded([batch.filter(pa.array(hit == 1))])

    folded = texts.mapInArrow(run, "fingerprint string, folded binary, sha string, doc_id long")
    return folded.groupBy("fingerprint").agg(F.min("folded").alias("least"), F.max("folded").alias("greatest")).where("least != greatest").select("fingerprint")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint of each row, with collisions told apart."""
    rows = materialise(id_and_text(docs, id_col, text_col).mapInArrow(_folded, "fingerprint string, folded binary, sha string, doc_id long").select("doc_id", "fingerprint", "sha"))
    clashing = collisions(docs, rows, id_col, text_col).withColumn("clash", F.lit(True))
    return rows.join(clashing, "fingerprint", "left").select("doc_id", F.when(F.col("clash"), F.concat("fingerprint", F.lit("-"), "sha")).otherwise(F.col("fingerprint")).alias("fingerprint"))


def groups(prints: DataFrame) -> DataFrame:
    """fingerprint, its smallest doc_id and its number of rows."""
    return prints.groupBy("fingerprint").agg(F.min("doc_id").alias("first_doc_id"), F.count("*").alias("n_docs"))


def edited(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _pairs(batches):
    """Rows come by part, and in a part in order; the last of a part is the first row of the next, lent."""
    held = None
    for batch in batches:
        rows = {k: [] for k in ("doc_id", "n_chars", "edited_sha256", "digest", "edited_digest", "sha", "edited_sha", "near_edited", "near_next")}
        for part, doc, text, lent in zip(*(batch[c].to_pylist() for c in ("part", "doc_id", "text", "lent"))):
            text = text or ""
            own = None
            if held is not None and held[0] == part:
                _, before, was, was_folded = held
                own = fold(text)
                new = edited(was, text)
                new_folded = fold(new)
                for k, v in zip(rows, (before, len(was), hashlib.sha256(new.encode()).hexdigest(), digest(was_folded), digest(new_folded), hashlib.sha256(was_folded).hexdigest(), hashlib.sha256(new_folded).hexdigest(), float(was_folded == new_folded), float(was_folded == own))):
                    rows[k].append(v)
            held = None if lent else (part, doc, text, own if own is not None else fold(text))
        yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(rows.values(), (pa.int64(), pa.int64(), *[pa.string()] * 5, pa.float64(), pa.float64()))], list(rows))


def with_next(docs: DataFrame) -> DataFrame:
    """doc_id, text dealt by descending id into parts, each with a copy of the row that follows it.

    The parts' bounds and first ids come from ids alone and number as many as the parts; a text crosses
    the network once, a part's first row twice."""
    parts = spread(docs, 24 << 20)
    least = np.iinfo(np.int64).min  # stands for a null id
    key = F.coalesce(F.col("doc_id"), F.lit(int(least)).cast("long"))
    cuts = np.array(sorted({-int(x) for x in docs.select(key.alias("key")).approxQuantile("key", [i / parts for i in range(1, parts)], 1 / (8 * parts))}) if parts > 1 else [], np.float64)

    def part_of(ids: np.ndarray) -> np.ndarray:
        return np.searchsorted(cuts, -ids.astype(np.float64), side="left")

    def number(batches):
        for batch in batches:
            ids = batch["doc_id"].fill_null(int(least)).to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(part_of(ids), pa.int64()), pa.array(ids)], ["part", "id"])

    found = docs.select("doc_id").mapInArrow(number, "part long, id long").groupBy("part").agg(F.max("id").alias("head")).orderBy("part").collect()
    to = {r["head"]: found[i - 1]["part"] for i, r in enumerate(found)}  # the very first row also follows the last part
    heads = np.array(sorted(to), np.int64)
    borrower = np.array([to[h] for h in heads.tolist()], np.int64)

    def deal(batches):
        for batch in batches:
            ids = batch["doc_id"].fill_null(int(least)).to_numpy()
            at = np.searchsorted(heads, ids)
            lent = np.flatnonzero(heads[np.minimum(at, len(heads) - 1)] == ids)
            rows = np.concatenate([np.arange(len(ids)), lent])
            part = np.concatenate([part_of(ids), borrower[at[lent]]])
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), *(batch[c].take(pa.array(rows)) for c in ("doc_id", "text")), pa.array(np.arange(len(rows)) >= len(ids))], ["part", "doc_id", "text", "lent"])

    dealt = docs.mapInArrow(deal, "part long, doc_id long, text string, lent boolean")
    return dealt.repartitionById(max(parts, 1), F.col("part").cast("int")).sortWithinPartitions("part", "lent", F.desc_nulls_last("doc_id"), "text")


def edits(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each document against its edited self and its next document."""
    docs = id_and_text(docs, id_col, text_col)
    rows = materialise(with_next(docs).mapInArrow(_pairs, "doc_id long, n_chars long, edited_sha256 string, digest string, edited_digest string, sha string, edited_sha string, near_edited double, near_next double"))
    prints = rows.select("doc_id", F.col("digest").alias("fingerprint"))
    clashing = materialise(collisions(docs, prints).withColumn("clash", F.lit(True)))
    for name, sha in () if clashing.isEmpty() else (("digest", "sha"), ("edited_digest", "edited_sha")):
        rows = rows.join(clashing.withColumnRenamed("fingerprint", name), name, "left").withColumn(name, F.when(F.col("clash"), F.concat(name, F.lit("-"), sha)).otherwise(F.col(name))).drop("clash")
    return rows.select("doc_id", "n_chars", "edited_sha256", F.col("digest").alias("fingerprint"), F.col("edited_digest").alias("edited_fingerprint"), "near_edited", "near_next")


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edits(table(spark, sf_dir, "documents"))
