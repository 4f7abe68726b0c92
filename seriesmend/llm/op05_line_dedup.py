"""Line dedup that can be undone: sharded cuckoo filters in front of exact reference counts.

A line's key is the line stripped of [\\x20\\x09-\\x0D] at both ends, A-Z lower-cased; its digest has 128 bits.
The exact tables are the postings (key, document) and, from partial aggregates, each key's reference count
(documents that hold it) and first document; a key that a third of all documents hold is one row there.
Each shard (a range of digests; there are as many as keep a shard's filter small) has a cuckoo filter over
its repeated keys, which stops the lines of one document before the exact join. Where all filters together
stay below a fixed size they are broadcast; beyond it postings and filters are dealt by shard, the filter
first, and a task streams postings past one filter at a time. A large shard's postings are salted over tasks.
Removing a document takes its postings out, lowers counts and deletes keys from the filters, so a line that
only the removed document had kept from others comes back to the next holder.

Keys of at least `least` code points in at least two documents lose their lines everywhere but in the
document of smallest id, which keeps all its own. Null or empty texts are one empty line. Rows of equal
ids count as one document, null ids as one that comes last. An empty table gives no rows; a text of any
length is split whole; extra columns stay as they are, whatever their names (LineIndex.kept_rows).
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from seriesmend.llm.common import NULL_ID, byte_texts, id_and_text, ids_of, join_facts, materialise, release, slices, table, trim, unused, width

SPACE = b"\x20\x09\x0a\x0b\x0c\x0d"
SLOTS, FINGER = 4, np.uint16


def key_of(line: bytes) -> bytes:
    return line.strip(SPACE).lower()


def _long_enough(key: bytes, least: int) -> bool:
    return len(key) >= least and (len(key) >= 4 * least or len(key) - sum(b & 0xC0 == 0x80 for b in key) >= least)


class CuckooFilter:
    """Keys are the two 64-bit halves of a digest. A key may stand in two buckets of four 16-bit fingers;
    inserting, finding and deleting work on whole arrays."""

    def __init__(self, buckets: int, table_: np.ndarray | None = None):
        self.buckets = buckets  # a power of two
        self.table = np.zeros((buckets, SLOTS), FINGER) if table_ is None else table_

    @classmethod
    def of(cls, high: np.ndarray, low: np.ndarray) -> CuckooFilter:
        buckets = 1 << max(2, int(np.ceil(np.log2(max(1, len(high)) / (SLOTS * 0.8) + 1))))
        while True:
            made = cls(buckets)
            if made.insert(high, low):
                return made
            buckets *= 2

    def _spots(self, high: np.ndarray, low: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        finger = np.maximum(low >> np.uint64(48), np.uint64(1)).astype(FINGER)
        return finger, (high & np.uint64(self.buckets - 1)).astype(np.int64)

    def _other(self, finger: np.ndarray, bucket: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return bucket ^ ((finger.astype(np.uint64) * np.uint64(0x5BD1E9955BD1E995) >> np.uint64(20)).astype(np.int64) & (self.buckets - 1))

    def insert(self, high: np.ndarray, low: np.ndarray, rounds: int = 500) -> bool:
        """False, with nothing promised of the table, when some key finds no place: take a larger filter."""
        finger, bucket = self._spots(high, low)
        for r in range(rounds):
            for _ in range(2):  # free slots of the one bucket, then of the other
                order = np.argsort(bucket, kind="stable")
                finger, bucket = finger[order], bucket[order]
                first = np.append(True, bucket[1:] != bucket[:-1])[: len(bucket)]
                nth = np.arange(len(bucket)) - np.maximum.accumulate(np.where(first, np.arange(len(bucket)), 0))
                free = self.table[bucket] == 0
                pick = free & (np.cumsum(free, axis=1) - 1 == nth[:, None])
                fits = pick.any(axis=1)
                self.table[bucket[fits], pick[fits].argmax(axis=1)] = finger[fits]
                finger, bucket = finger[~fits], bucket[~fits]
                if not len(finger):
                    return True
                bucket = self._other(finger, bucket)
            # in each full bucket one of the waiting keys takes the place of another, which moves to its other bucket
            at, one = np.unique(bucket, return_index=True)
            slot = (finger[one].astype(np.int64) + r) % SLOTS
            out = self.table[at, slot]
            self.table[at, slot] = finger[one]
            finger, bucket = np.append(out, np.delete(finger, one)), np.append(self._other(out, at), np.delete(bucket, one))
        return False

    def holds(self, high: np.ndarray, low: np.ndarray) -> np.ndarray:
        finger, bucket = self._spots(high, low)
        here, there = self.table[bucket], self.table[self._other(finger, bucket)]
        return (here == finger[:, None]).any(axis=1) | (there == finger[:, None]).any(axis=1)

    def delete(self, high: np.ndarray, low: np.ndarray) -> None:
        """Of keys that were inserted."""
        for f, b in zip(*self._spots(high, low)):
            for at in (int(b), int(self._other(np.array([f]), np.array([b]))[0])):
                if len(found := np.flatnonzero(self.table[at] == f)):
                    self.table[at, found[0]] = 0
                    break


def _shard(key, bits: int):
    """A digest's shard: its first bits, at most 24."""
    return F.shiftright(F.conv(F.hex(F.substring(key, 1, 3)), 16, 10).cast("int"), 24 - bits)


def _halves(keys: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    pairs = np.frombuffer(b"".join(keys), ">u8").astype(np.uint64).reshape(-1, 2)
    return pairs[:, 0], pairs[:, 1]


def postings(docs: DataFrame, least: int) -> DataFrame:
    """docs: doc_id, text. Returns key (16 bytes), doc_id: once for each key of a document."""

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, "text", 4 << 20)):
            keys, owners = [], []
            for i, text in enumerate(byte_texts(batch["text"])):
                own = {xxhash.xxh3_128_digest(k) for x in text.split(b"\n") if _long_enough(k := key_of(x), least)}
                keys += own
                owners += [i] * len(own)
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), pa.array(ids_of(batch["doc_id"])[np.array(owners, np.int64)])], ["key", "doc_id"])
        trim()

    return docs.mapInArrow(run, "key binary, doc_id long")


def counted(rows: DataFrame) -> DataFrame:
    """key, references, first_doc_id: exact counts of distinct documents."""
    return rows.distinct().groupBy("key").agg(F.count("*").alias("refs"), F.min("doc_id").alias("first_doc_id"))


def filters_of(repeated: DataFrame, bits: int) -> DataFrame:
    """shard, buckets, filter: a cuckoo filter over the keys of each shard."""

    def build(group: pa.Table) -> pa.Table:
        made = CuckooFilter.of(*_halves(group["key"].to_pylist()))
        return pa.table({"shard": pa.array([group["shard"][0].as_py()], pa.int32()), "buckets": pa.array([made.buckets], pa.int64()), "filter": pa.array([made.table.tobytes()], pa.binary())})

    return repeated.select("key", _shard(F.col("key"), bits).alias("shard")).groupBy("shard").applyInArrow(build, "shard int, buckets long, filter binary")


def _passing(rows: DataFrame, filters: DataFrame, bits: int, most_bytes: int) -> DataFrame:
    """The postings whose keys the filters hold."""
    size = filters.agg(F.sum(F.octet_length("filter"))).first()[0] or 0
    return _passing_all(rows, filters, bits) if size <= most_bytes else _passing_by_shard(rows, filters, bits)


def _passing_all(rows: DataFrame, filters: DataFrame, bits: int) -> DataFrame:
    held = {r["shard"]: (r["buckets"], r["filter"]) for r in filters.collect()}  # below the bound of _passing
    shared, shift = rows.sparkSession.sparkContext.broadcast(held), np.uint64(64 - bits)

    def run(batches):
        made = {s: CuckooFilter(b, np.frombuffer(t, FINGER).reshape(b, SLOTS)) for s, (b, t) in shared.value.items()}
        for batch in batches:
            high, low = _halves(batch["key"].to_pylist())
            shard = (high >> shift).astype(np.int64)
            hit = np.zeros(len(high), bool)
            order = np.argsort(shard, kind="stable")
            edges = np.flatnonzero(np.append(True, np.diff(shard[order]) != 0)) if len(order) else []
            for own in np.split(order, edges[1:]) if len(order) else []:
                if (f := made.get(int(shard[own[0]]))) is not None:
                    hit[own] = f.holds(high[own], low[own])
            yield batch.filter(pa.array(hit))
        made.clear()
        release(shared)
        trim()

    return rows.mapInArrow(run, "key binary, doc_id long")


def _passing_by_shard(rows: DataFrame, filters: DataFrame, bits: int, each: int = 4_000_000) -> DataFrame:
    """Postings and filters dealt by (shard, salt), sorted so that a filter comes before what it is to be asked."""
    salts = max(1, rows.count() // max(1, filters.count()) // each)
    salt = F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int")
    asked = rows.select(_shard(F.col("key"), bits).alias("shard"), salt.alias("salt"), F.lit(1).alias("kind"), "key", "doc_id", F.lit(0).cast("long").alias("buckets"))
    held = filters.select("shard", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), F.lit(0).alias("kind"), F.col("filter").alias("key"), F.lit(0).cast("long").alias("doc_id"), "buckets")

    def run(batches):
        now, made = None, None
        for batch in batches:
            kind, shard = batch["kind"].to_numpy(), batch["shard"].to_numpy()
            edges = np.append(np.flatnonzero(np.append(True, (np.diff(shard) != 0) | (np.diff(kind) != 0))), len(kind)) if len(kind) else []
            for a, b in zip(edges, edges[1:]):
                part = batch.slice(a, b - a)
                if kind[a] == 0:
                    now, made = shard[a], CuckooFilter(part["buckets"][0].as_py(), np.frombuffer(part["key"][0].as_py(), FINGER).reshape(-1, SLOTS))
                elif now == shard[a]:
                    yield part.filter(pa.array(made.holds(*_halves(part["key"].to_pylist())))).select(["key", "doc_id"])

    dealt = held.unionByName(asked).repartition(max(width(rows.sparkSession), filters.count() * salts // 8), "shard", "salt").sortWithinPartitions("shard", "salt", "kind")
    return dealt.mapInArrow(run, "key binary, doc_id long")


@dataclass(frozen=True)
class LineIndex:
    """What line dedup knows of a corpus. Tables in the shared folder; each change gives a new index."""

    postings: DataFrame
    counts: DataFrame
    filters: DataFrame
    least: int = 10
    bits: int = 12  # of a digest that name its shard
    most_bytes: int = 64 << 20  # of filters that are broadcast

    @classmethod
    def build(cls, docs: DataFrame, least: int = 10, id_col: str = "doc_id", text_col: str = "text") -> LineIndex:
        rows = materialise(postings(id_and_text(docs, id_col, text_col), least))
        counts = materialise(counted(rows).where("refs > 1"))
        bits = min(24, max(12, (counts.count() >> 18).bit_length()))  # some 2^18 keys, 1 MB of filter, a shard
        return cls(rows, counts, materialise(filters_of(counts, bits)), least, bits)

    def insert(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> LineIndex:
        """With more documents. Only keys of the new ones are counted again."""
        new = materialise(postings(id_and_text(docs, id_col, text_col), self.least))
        return self._changed(materialise(self.postings.unionByName(new)), new)

    def delete(self, ids: DataFrame) -> LineIndex:
        """Without the documents of ids (doc_id)."""
        gone = ids.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(int(NULL_ID))).alias("doc_id")).distinct()
        return self._changed(materialise(self.postings.join(gone, "doc_id", "left_anti").select("key", "doc_id")), self.postings.join(gone, "doc_id", "left_semi"))

    def _changed(self, rows: DataFrame, touched: DataFrame) -> LineIndex:
        keys = touched.select("key").distinct()
        again = counted(rows.join(keys, "key", "left_semi")).where("refs > 1")
        counts = materialise(self.counts.join(keys, "key", "left_anti").unionByName(again))
        before = self.counts.join(keys, "key", "left_semi").select("key")
        after = again.select("key")
        moves = before.join(after, "key", "left_anti").withColumn("into", F.lit(False)).unionByName(after.join(before, "key", "left_anti").withColumn("into", F.lit(True)))

        def update(state: pa.Table, change: pa.Table) -> pa.Table:
            into = np.array(change["into"].to_pylist(), bool)
            halves = _halves(change["key"].to_pylist()) if change.num_rows else (np.zeros(0, np.uint64),) * 2
            shard = (state if state.num_rows else change)["shard"][0].as_py()
            made = CuckooFilter(4)
            if state.num_rows:
                made = CuckooFilter(state["buckets"][0].as_py(), np.frombuffer(state["filter"][0].as_py(), FINGER).reshape(-1, SLOTS).copy())
            made.delete(*(x[~into] for x in halves))
            full = not made.insert(*(x[into] for x in halves)) if into.any() else False
            return pa.table({"shard": pa.array([shard], pa.int32()), "buckets": pa.array([0 if full else made.buckets], pa.int64()), "filter": pa.array([b"" if full else made.table.tobytes()], pa.binary())})

        moved = moves.withColumn("shard", _shard(F.col("key"), self.bits))
        filters = materialise(self.filters.groupBy("shard").cogroup(moved.groupBy("shard")).applyInArrow(update, "shard int, buckets long, filter binary"))
        full = filters.where("buckets = 0").select("shard")  # these outgrew their size and are built anew from the counts
        renewed = filters_of(counts.withColumn("shard", _shard(F.col("key"), self.bits)).join(full, "shard", "left_semi"), self.bits)
        return replace(self, postings=rows, counts=counts, filters=materialise(filters.where("buckets > 0").unionByName(renewed)))

    def dropped(self) -> DataFrame:
        """doc_id, keys: those whose lines the document loses."""
        rows = materialise(_passing(self.postings, self.filters, self.bits, self.most_bytes))
        total = self.counts.agg(F.sum("refs")).first()[0] or 0
        rows = join_facts(rows, self.counts, "key", "refs", total).where("doc_id != first_doc_id")
        return rows.groupBy("doc_id").agg(F.collect_set("key").alias("keys"))

    def kept_rows(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", counts: bool = False) -> DataFrame:
        """All columns of docs, the text without the lines it loses; with counts also n_lines, n_dropped."""
        id_, keys_ = unused(docs, "__id"), unused(docs, "__keys")
        gone = self.dropped().toDF(id_, keys_)
        joined = docs.join(gone, F.coalesce(docs[id_col].cast("long"), F.lit(int(NULL_ID))) == gone[id_], "left").drop(id_)
        least, added = self.least, ["n_lines", "n_dropped"] if counts else []

        def run(batches):
            for batch in (part for whole in batches for part in slices(whole, text_col, 4 << 20)):
                texts, n, dropped = [], [], []
                for text, keys in zip(byte_texts(batch[text_col]), batch[keys_].to_pylist()):
                    lines = text.split(b"\n")
                    stay = lines
                    if keys:
                        gone = set(keys)
                        stay = [x for x in lines if not (_long_enough(k := key_of(x), least) and xxhash.xxh3_128_digest(k) in gone)]
                    texts.append(b"\n".join(stay))
                    n.append(len(lines))
                    dropped.append(len(lines) - len(stay))
                others = [c for c in batch.schema.names if c not in (text_col, keys_)]
                columns = [*(batch[c] for c in others), pa.array(texts, pa.binary()).cast(pa.string()), *(pa.array(x, pa.int64()) for x in (n, dropped)[: len(added)])]
                yield pa.RecordBatch.from_arrays(columns, [*others, text_col, *added])
            trim()

        kept = joined.select(*(c for c in docs.columns if c != text_col), text_col, keys_)
        schema = T.StructType([f for f in kept.schema.fields if f.name not in (text_col, keys_)]).add(text_col, T.StringType())
        for name in added:
            schema = schema.add(name, T.LongType())
        return kept.mapInArrow(run, schema).select(*docs.columns, *added)

    def kept(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """doc_id, text, n_lines, n_dropped of each row."""
        return self.kept_rows(id_and_text(docs, id_col, text_col), counts=True)


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return LineIndex.build(docs).kept(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


SQL = r"""
WITH lines AS (SELECT doc_id, generate_subscripts(l, 1) AS pos, unnest(l) AS line FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents)),
keyed AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines),
often AS (SELECT k, min(doc_id) AS first FROM keyed WHERE length(k) >= 10 GROUP BY k HAVING count(DISTINCT doc_id) > 1),
marked AS (SELECT keyed.*, coalesce(often.first <> doc_id, false) AS gone FROM keyed LEFT JOIN often USING (k))
SELECT doc_id, count(*) AS n_lines, CAST(sum(CASE WHEN gone THEN 1 ELSE 0 END) AS BIGINT) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
