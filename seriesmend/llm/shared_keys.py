"""Which keys of a document occur in other documents too.

A task packs the keys of a run of documents (a block) into one row for each key range: sorted, as
differences, zstd over byte planes. A key of several documents of the block leaves as one entry, its
smallest document, marked; the block's other holders are already decided. So a key that a third of all
documents hold reaches its range once for each block. The range's task merges the blocks, finds keys with
more than one document, and answers each block in one packed row.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame

from seriesmend.llm.common import ids_back, ids_of, ragged, slices, trim


def squeeze(data: bytes) -> bytes:
    return zstandard.compress(data, 1)


def expand(data: bytes) -> bytes:
    return zstandard.decompress(data)


def pack(*columns: np.ndarray) -> bytes:
    """Arrays as bytes: each a count, an item size and its planes."""
    parts = []
    for c in columns:
        planes = np.ascontiguousarray(c).view(np.uint8).reshape(len(c), c.dtype.itemsize).T
        parts.append(np.array([len(c), c.dtype.itemsize], np.int64).tobytes() + planes.tobytes())
    return squeeze(b"".join(parts))


def unpack(data: bytes, *dtypes) -> list[np.ndarray]:
    raw, at, out = expand(data), 0, []
    for dtype in dtypes:
        n, size = np.frombuffer(raw, np.int64, 2, at)
        planes = np.frombuffer(raw, np.uint8, n * size, at + 16).reshape(size, n)
        out.append(np.ascontiguousarray(planes.T).reshape(-1).view(dtype) if n else np.zeros(0, dtype))
        at += 16 + n * size
    return out


def pack_sorted(keys: np.ndarray) -> np.ndarray:
    return np.diff(keys, prepend=np.uint64(0)).astype(np.uint64)


def unpack_sorted(steps: np.ndarray) -> np.ndarray:
    return np.cumsum(steps, dtype=np.uint64)


Keys = Callable[[pa.Array], tuple[np.ndarray, np.ndarray, dict[str, np.ndarray]]]


def shared_keys(docs: DataFrame, keys_of: Keys, ranges: int, extra: str = "", bits: int = 48, block: int = 1 << 20, keep=None, bytes_each: int = 1 << 20) -> DataFrame:
    """doc_id, extra columns, keys array<long>: those of each row that another doc_id has too, ascending.

    docs: doc_id, text. keys_of: texts -> flat uint64 keys, how many each text has, extra columns by name
    (numbers). keep: (extra columns, counts of shared keys) -> rows whose
    keys are returned; others get an empty list. Every row comes back; rows with equal ids count as one
    document."""
    shift = np.uint64(64 - bits)
    range_shift = np.uint64(bits - 24)

    def encode(batches):
        ids, keys, counts, extras, made, held = [], [], [], [], 0, 0
        task = TaskContext.get().partitionId()

        def flush():
            nonlocal ids, keys, counts, extras, made, held
            if not ids:
                return
            doc = np.concatenate(ids)
            n = np.concatenate(counts)
            more = {k: np.concatenate([e[k] for e in extras]) for k in extras[0]}
            flat = np.concatenate(keys) >> shift
            rank = np.empty(len(doc), np.int64)
            rank[np.argsort(doc, kind="stable")] = np.arange(len(doc))
            own = np.repeat(rank, n)
            order = np.argsort(own, kind="stable")
            flat, own = flat[order], own[order]
            order = np.argsort(flat, kind="stable")
            flat, own = flat[order], np.sort(doc)[own[order]]
            fresh = np.ones(len(flat), bool)  # drops repeats of a key in a document
            fresh[1:] = (flat[1:] != flat[:-1]) | (own[1:] != own[:-1])
            flat, own = flat[fresh], own[fresh]
            first = np.ones(len(flat), bool)
            first[1:] = flat[1:] != flat[:-1]
            starts = np.flatnonzero(first)
            several = np.diff(np.append(starts, len(flat))) > 1
            name = (task << 24) | made
            made += 1
            head = {"doc": doc, **more}
            body = pa.RecordBatch.from_arrays([pa.array(v) for v in head.values()], list(head))
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, body.schema) as w:
                w.write_batch(body)
            later = ~first
            rows = [(name % ranges, name, 1, squeeze(sink.getvalue().to_pybytes())), (name % ranges, name, 2, pack(pack_sorted(flat[later]), own[later]))]
            flat, own = flat[first], own[first]
            where = ((flat >> range_shift) * np.uint64(ranges)) >> np.uint64(24)
            edges = np.searchsorted(where, np.arange(ranges + 1, dtype=np.uint64))
            for b in np.flatnonzero(edges[1:] > edges[:-1]).tolist():
                s = slice(edges[b], edges[b + 1])
                rows.append((b, name, 0, pack(pack_sorted(flat[s]), own[s], several[s])))
            ids, keys, counts, extras, held = [], [], [], [], 0
            for at in range(0, len(rows), 512):
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[at : at + 512]), (pa.int32(), pa.int64(), pa.int32(), pa.binary()))], ["range", "block", "kind", "payload"])

        for batch in batches:
            for part in slices(batch, "text", bytes_each):
                flat, n, more = keys_of(part["text"])
                ids.append(ids_of(part["doc_id"]))
                keys.append(flat)
                counts.append(n)
                extras.append(more)
                held += len(flat) + len(n)
                if held >= block:
                    yield from flush()
        yield from flush()
        trim()

    def match(group: pa.Table) -> pa.Table:
        kind = group["kind"].to_numpy()
        blocks = group["block"].to_numpy()
        payload = group["payload"]
        flat, own, several, block_of = [], [], [], []
        for i in np.flatnonzero(kind == 0).tolist():
            k, d, m = unpack(payload[i].as_py(), np.uint64, np.int64, bool)
            flat.append(unpack_sorted(k))
            own.append(d)
            several.append(m)
            block_of.append(np.full(len(d), blocks[i]))
        out = [(int(blocks[i]), int(kind[i]), payload[i].as_py()) for i in np.flatnonzero(kind != 0).tolist()]
        if flat:
            flat, own, several, block_of = map(np.concatenate, (flat, own, several, block_of))
            order = np.argsort(flat, kind="stable")
            flat, own, several, block_of = flat[order], own[order], several[order], block_of[order]
            starts = np.flatnonzero(np.append(True, flat[1:] != flat[:-1]))
            spread_ = np.minimum.reduceat(own, starts) != np.maximum.reduceat(own, starts)
            hit = np.repeat(spread_ | np.logical_or.reduceat(several, starts), np.diff(np.append(starts, len(flat))))
            flat, own, block_of = flat[hit], own[hit], block_of[hit]
            order = np.argsort(block_of, kind="stable")
            flat, own, block_of = flat[order], own[order], block_of[order]
            edges = np.append(np.flatnonzero(np.append(True, block_of[1:] != block_of[:-1])), len(block_of)) if len(block_of) else [0]
            for a, b in zip(edges, edges[1:]):
                out.append((int(block_of[a]), 2, pack(pack_sorted(flat[a:b]), own[a:b])))
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*out) if out else ((), (), ()), (pa.int64(), pa.int32(), pa.binary()))], ["block", "kind", "payload"])

    def collect(group: pa.Table) -> pa.Table:
        kind, payload = group["kind"].to_numpy(), group["payload"]
        head = None
        flat, own = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for i in range(len(kind)):
            if kind[i] == 1:
                head = pa.ipc.open_stream(expand(payload[i].as_py())).read_all()
            else:
                k, d = unpack(payload[i].as_py(), np.uint64, np.int64)
                flat.append(unpack_sorted(k))
                own.append(d)
        flat, own = np.concatenate(flat), np.concatenate(own)
        order = np.lexsort((flat, own))
        flat, own = flat[order], own[order]
        doc = head["doc"].to_numpy()
        low, high = np.searchsorted(own, doc, "left"), np.searchsorted(own, doc, "right")
        length = high - low
        if keep is not None:
            length = np.where(keep({c: head[c].to_numpy(zero_copy_only=False) for c in head.column_names[1:]}, length), length, 0)
        lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(length)), pa.int32()), pa.array(flat[ragged(low, length)].astype(np.int64)))
        return pa.Table.from_arrays([ids_back(doc), *(head[c] for c in head.column_names[1:]), lists, pa.array(high - low, pa.int64())], ["doc_id", *head.column_names[1:], "keys", "n_shared"])

    packed = docs.mapInArrow(encode, "range int, block long, kind int, payload binary")
    answered = packed.groupBy("range").applyInArrow(match, "block long, kind int, payload binary")
    return answered.groupBy("block").applyInArrow(collect, f"doc_id long, {extra + ', ' if extra else ''}keys array<long>, n_shared long")
