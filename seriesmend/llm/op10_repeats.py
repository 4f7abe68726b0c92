"""Removal of long byte strings that an earlier document has, by prefix-free parsing.

Documents are parsed into phrases by rolling-hash triggers (prefix_free). A window of `length` bytes stands
under the same trigger wherever it occurs, so only phrases of triggers that several documents have can
repeat (shared_keys). Those phrases make the dictionary, cut into ranges by trigger; in a range, suffixes of
its distinct phrases are put in order, and each run of suffixes that agree on `length` bytes takes the
smallest document of its phrases. As neighbouring phrases share length - 1 bytes, a window never leaves
its phrase and the order of the parse isn't needed to tell windows apart. A block of documents sends each
distinct phrase once, with its smallest document, so what arrives of a passage that a third of all
documents hold grows with blocks; answers go back to blocks, which hold the parse, and mark their texts.

Windows never cross documents; null texts count as empty; texts shorter than `length` keep everything; rows
with equal ids count as one document and don't remove from one another; null ids come after all others and
count as one document; ties can't arise; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.llm.common import NULL_ID, binary_column, blob_of, byte_texts, id_and_text, ids_of, ragged, slices, spread, table
from seriesmend.llm.prefix_free import dictionary, phrases, window_order
from seriesmend.llm.shared_keys import pack, shared_keys, unpack

#: Bits by which triggers are compared across documents; chance meetings only cost time.
KEY_BITS = 48


def _triggers(length: int):
    def keys_of(texts: pa.Array):
        data, offsets = blob_of(texts)
        text, _, _, trigger = phrases(data, offsets, length)
        return trigger, np.bincount(text, minlength=len(texts)), {}

    return keys_of


def _shared_phrases(joined: DataFrame, ranges: int, length: int, most: int = 1 << 17) -> DataFrame:
    """Of doc_id, text, keys: packed rows of each block, its distinct phrases by trigger range and its parse."""

    def run(batches):
        task, made = TaskContext.get().partitionId(), 0
        ids, hashes, firsts, counts, triggers, blobs, lengths = [], [], [], [], [], [], []
        held = 0

        def flush():
            nonlocal ids, hashes, firsts, counts, triggers, blobs, lengths, held, made
            if not ids:
                return
            doc, h, first, count, trigger = map(np.concatenate, (ids, hashes, firsts, counts, triggers))
            blob = np.concatenate(blobs)
            size = count + length - 1
            number, one = dictionary(blob, np.cumsum(size) - size, size)
            least = np.full(len(one), NULL_ID)
            np.minimum.at(least, number, doc)
            where = ((trigger[one] >> np.uint64(40)) * np.uint64(ranges) >> np.uint64(24)).astype(np.int64)
            order = np.argsort(where, kind="stable")  # phrases are numbered by range from here on
            renamed = np.empty(len(one), np.int64)
            renamed[order] = np.arange(len(one))
            one, least, where = one[order], least[order], where[order]
            starts = (np.cumsum(size) - size)[one]
            name = (task << 24) | made
            made += 1
            rows = [(name % ranges, name, 1, pack(doc, h, first.astype(np.int32), renamed[number].astype(np.int32), count.astype(np.uint16)))]
            edges = np.append(np.flatnonzero(np.append(True, where[1:] != where[:-1])), len(where))
            for a, b in zip(edges, edges[1:]):
                rows.append((int(where[a]), name, 0, pack(np.arange(a, b, dtype=np.int32), least[a:b], count[one[a:b]].astype(np.uint16), blob[ragged(starts[a:b], size[one[a:b]])])))
            ids, hashes, firsts, counts, triggers, blobs, lengths, held = [], [], [], [], [], [], [], 0
            for at in range(0, len(rows), 256):
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[at : at + 256]), (pa.int32(), pa.int64(), pa.int32(), pa.binary()))], ["range", "block", "kind", "payload"])

        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                data, offsets = blob_of(part["text"])
                text, first, count, trigger = phrases(data, offsets, length)
                keys = part["keys"]
                shared = np.zeros(len(text), bool)
                edges = np.searchsorted(text, np.arange(part.num_rows + 1))
                for i in range(part.num_rows):
                    own = slice(edges[i], edges[i + 1])
                    shared[own] = np.isin((trigger[own] >> np.uint64(64 - KEY_BITS)).astype(np.int64), keys[i].values.to_numpy())
                text, first, count, trigger = text[shared], first[shared], count[shared], trigger[shared]
                if not len(text):
                    continue
                marks = np.array([xxhash.xxh3_64_intdigest(x) for x in byte_texts(part["text"])], np.uint64)
                ids.append(ids_of(part["doc_id"])[text])
                hashes.append(marks[text])
                firsts.append(first)
                counts.append(count)
                triggers.append(trigger)
                blobs.append(data[ragged(offsets[text] + first, count + length - 1)])
                held += len(text)
                if held >= most:
                    yield from flush()
        yield from flush()

    return joined.mapInArrow(run, "range int, block long, kind int, payload binary")


def _least_documents(length: int):
    """A range: its dictionary in suffix order, and for each window of each block's phrases the smallest document."""

    def match(group: pa.Table) -> pa.Table:
        kind, blocks, payload = group["kind"].to_numpy(), group["block"].to_numpy(), group["payload"]
        out = [(int(blocks[i]), 1, payload[i].as_py()) for i in np.flatnonzero(kind == 1).tolist()]
        sent = np.flatnonzero(kind == 0).tolist()
        if sent:
            parts = [unpack(payload[i].as_py(), np.int32, np.int64, np.uint16, np.uint8) for i in sent]
            name, least, count, blob = (np.concatenate(x) for x in zip(*parts))
            count = count.astype(np.int64)
            size = count + length - 1
            starts = np.cumsum(size) - size
            number, one = dictionary(blob, starts, size)
            smallest = np.full(len(one), NULL_ID)
            np.minimum.at(smallest, number, least)
            n = count[one]
            order, new = window_order(blob, np.repeat(starts[one], n) + ragged(np.zeros(len(n), np.int64), n), length)
            owner = np.repeat(np.arange(len(one)), n)
            run = np.flatnonzero(new)
            found = np.empty(len(order), np.int64)
            found[order] = np.repeat(np.minimum.reduceat(smallest[owner[order]], run), np.diff(np.append(run, len(order))))
            at = np.cumsum(n) - n
            low = 0
            for i, (own, *_) in zip(sent, parts):
                s = slice(low, low + len(own))
                low += len(own)
                flat = found[ragged(at[number[s]], count[s])]
                out.append((int(blocks[i]), 2, pack(own, count[s].astype(np.uint16), np.diff(flat, prepend=0))))
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*out) if out else ((), (), ()), (pa.int64(), pa.int32(), pa.binary()))], ["block", "kind", "payload"])

    return match


def _mark(length: int):
    """A block: spans of each of its documents that an earlier one has."""

    def collect(group: pa.Table) -> pa.Table:
        kind, payload = group["kind"].to_numpy(), group["payload"]
        parse, names, counts, steps = None, [], [], []
        for i in range(len(kind)):
            if kind[i] == 1:
                parse = unpack(payload[i].as_py(), np.int64, np.uint64, np.int32, np.int32, np.uint16)
            else:
                own, count, diff = unpack(payload[i].as_py(), np.int32, np.uint16, np.int64)
                names.append(own)
                counts.append(count.astype(np.int64))
                steps.append(np.cumsum(diff))
        doc, mark, first, number, count = parse
        count = count.astype(np.int64)
        name, n, least = map(np.concatenate, (names, counts, steps))
        at = np.empty(len(name), np.int64)
        at[name] = np.cumsum(n) - n
        row = np.repeat(np.arange(len(doc)), count)
        window = first.astype(np.int64)[row] + ragged(np.zeros(len(count), np.int64), count)
        gone = least[ragged(at[number], count)] < doc[row]
        row, window = row[gone], window[gone]
        if not len(row):
            return pa.Table.from_arrays([pa.array([], pa.int64()), pa.array([], pa.int64()), pa.array([], pa.binary())], ["doc_id", "mark", "spans"])
        new = np.append(True, (np.diff(window) != 1) | (doc[row][1:] != doc[row][:-1]) | (mark[row][1:] != mark[row][:-1]))
        a = np.flatnonzero(new)
        spans = np.stack([window[a], window[np.append(a[1:], len(window)) - 1] + length], 1).astype(np.int32)
        who, seal = doc[row[a]], mark[row[a]]
        b = np.append(np.flatnonzero(np.append(True, (who[1:] != who[:-1]) | (seal[1:] != seal[:-1]))), len(who))
        return pa.Table.from_arrays([pa.array(who[b[:-1]]), pa.array(seal[b[:-1]].astype(np.int64)), binary_column(spans.view(np.uint8).reshape(-1), b * 8)], ["doc_id", "mark", "spans"])

    return collect


def merged(spans: np.ndarray) -> np.ndarray:
    """Maximal runs of overlapping or touching spans."""
    spans = spans[np.argsort(spans[:, 0], kind="stable")]
    far = np.maximum.accumulate(spans[:, 1])
    first = np.flatnonzero(np.append(True, spans[1:, 0] > far[:-1]))
    return np.stack([spans[first, 0], far[np.append(first[1:], len(far)) - 1]], 1)


def _cut(batches):
    """doc_id, text bytes and found spans to the kept bytes and the removed runs."""
    for batch in batches:
        kept, runs = [], []
        for text, found in zip(byte_texts(batch["text"]), batch["found"].to_pylist()):
            own = b""
            if found:
                mark = np.uint64(xxhash.xxh3_64_intdigest(text)).astype(np.int64)
                own = b"".join(x["spans"] for x in found if x["mark"] == mark)
            spans = merged(np.frombuffer(own, np.int32).reshape(-1, 2)).tolist() if own else []
            at, pieces = 0, []
            for a, b in spans:
                pieces.append(text[at:a])
                at = b
            kept.append(b"".join([*pieces, text[at:]]))
            runs.append(spans)
        yield batch["doc_id"], byte_texts(batch["text"]), kept, runs


def repeated_spans(docs: DataFrame, length: int = 50) -> DataFrame:
    """docs: doc_id (not null), text. Returns doc_id, found: spans (pairs of int32, end exclusive) by text mark."""
    ranges = spread(docs, 3 << 20)
    keys = shared_keys(docs, _triggers(length), ranges, bits=KEY_BITS).where("size(keys) > 0")
    keys = keys.groupBy("doc_id").agg(F.array_distinct(F.flatten(F.collect_list("keys"))).alias("keys"))
    joined = docs.join(keys, "doc_id").select("doc_id", "text", "keys")
    answered = _shared_phrases(joined, ranges, length).groupBy("range").applyInArrow(_least_documents(length), "block long, kind int, payload binary")
    spans = answered.groupBy("block").applyInArrow(_mark(length), "doc_id long, mark long, spans binary")
    return spans.groupBy("doc_id").agg(F.collect_list(F.struct("mark", "spans")).alias("found"))


def _found(docs: DataFrame, id_col: str, text_col: str, length: int) -> DataFrame:
    docs = id_and_text(docs, id_col, text_col).withColumn("doc_id", F.coalesce("doc_id", F.lit(int(NULL_ID))))
    return docs.join(repeated_spans(docs, length), "doc_id", "left").select("doc_id", "text", "found")


def remove_repeats(docs: DataFrame, length: int = 50, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, kept (bytes), spans (array of start, end in bytes) of each row."""

    def run(batches):
        for ids, _, kept, runs in _cut(batches):
            spans = pa.array([[{"start": a, "end": b} for a, b in r] for r in runs], pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))
            yield pa.RecordBatch.from_arrays([ids, pa.array(kept, pa.binary()), spans], ["doc_id", "kept", "spans"])

    return _found(docs, id_col, text_col, length).mapInArrow(run, "doc_id long, kept binary, spans array<struct<start: int, end: int>>").withColumn("doc_id", F.nullif("doc_id", F.lit(int(NULL_ID))))


def op10_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    def run(batches):
        for ids, texts, kept, runs in _cut(batches):
            yield pa.RecordBatch.from_arrays(
                [ids, *(pa.array(x, pa.int64()) for x in (map(len, texts), [len(t) - len(k) for t, k in zip(texts, kept)], map(len, runs))), pa.array([hashlib.sha256(x).hexdigest() for x in kept], pa.string())],
                ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"],
            )

    found = _found(table(spark, sf_dir, "documents"), "doc_id", "text", 50)
    return found.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string").withColumn("doc_id", F.nullif("doc_id", F.lit(int(NULL_ID))))
