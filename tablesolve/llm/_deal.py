"""Signatures dealt over shards in compressed blobs, and the pairs that share one."""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
import zstandard

#: Members up to which all pairs of a signature are compared at once.
SMALL = 4
DOC, SAME, PAIR, MEMBER = 0, 1, 2, 3
ROWS, BLOBS = "kind int, key long, a long, b long", "lot int, shard int, blob binary"


def groups(key: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order by key, and the start and size of each group in that order."""
    order = np.argsort(key, kind="stable")
    ranked = key[order]
    start = np.flatnonzero(np.concatenate([[True], ranked[1:] != ranked[:-1]])) if len(key) else np.zeros(0, np.int64)
    return order, start, np.diff(np.append(start, len(key)))


def row_batch(kind, key, a, b) -> pa.RecordBatch:
    n = len(a)
    full = lambda x, t: np.broadcast_to(np.asarray(x, t), n)
    return pa.RecordBatch.from_arrays([pa.array(full(kind, np.int32)), pa.array(full(key, np.int64)), pa.array(np.asarray(a, np.int64)), pa.array(full(b, np.int64))], ["kind", "key", "a", "b"])


def deal(ids: np.ndarray, sig: np.ndarray, doc: np.ndarray, rows: list, shards: int, press: zstandard.ZstdCompressor) -> pa.RecordBatch:
    """Blobs of a slice's signatures for each shard; sig[k] is one of the row doc[k], whose name is ids[doc[k]].

    Signatures that many rows of the slice share stay here but for one row, as members and pairs;
    they and the given rows go along in one blob more.
    """
    shard = (((sig >> np.uint64(32)) * np.uint64(shards)) >> np.uint64(32)).astype(np.int64)
    key = (shard << 32) | (sig & np.uint64(0xFFFFFFFF)).astype(np.int64)
    order, start, size = groups(key)
    key, doc = key[order], doc[order]
    group = np.repeat(np.arange(len(start)), size)
    large = np.repeat(size > SMALL, size)
    rep = np.zeros(len(start), np.int64)
    if len(start):
        low = np.minimum.reduceat(ids[doc], start)
        rep = low[group]
    lead = np.ones(len(key), bool)
    if large.any():
        spots = np.flatnonzero(large & (ids[doc] == rep))
        _, once = np.unique(group[spots], return_index=True)
        lead[large] = False
        lead[spots[once]] = True
        member = large
        rows.append((MEMBER, key[member], ids[doc[member]], 0))
        pair = np.unique(np.stack([rep[member], ids[doc[member]]]), axis=1)
        rows.append((PAIR, 0, *pair[:, pair[0] != pair[1]]))
    # the low bit of the place tells that the key has members that stay here
    place = 2 * doc + large
    key, place = key[lead], place[lead]
    edge = np.searchsorted(key, np.arange(shards + 1, dtype=np.int64) << 32)
    full = np.flatnonzero(np.diff(edge))
    blobs = []
    for s in full:
        p = place[edge[s] : edge[s + 1]]
        used, at = np.unique(p >> 1, return_inverse=True)
        used = np.diff(ids[used], prepend=0).tobytes()
        small = np.uint16 if len(ids) < 1 << 15 else np.uint32
        blobs.append(pickle.dumps((key[edge[s] : edge[s + 1]].astype(np.uint32), (2 * at + (p & 1)).astype(small), press.compress(used)), protocol=5))
    blobs.append(pickle.dumps(rows, protocol=5))
    lot = int(ids.sum() % shards)
    return pa.RecordBatch.from_arrays([pa.array([*full.tolist(), lot], pa.int32()), pa.array([*full.tolist(), -1], pa.int32()), pa.array(blobs, pa.binary())], ["lot", "shard", "blob"])


def match(repeated: bool = False):
    """Candidate pairs of each shard, and the members of keys whose pairs are not all among them.

    repeated: a name can come from several slices; it then counts once for each key.
    """

    def shard(number: int, blobs: list[bytes]):
        parts = [pickle.loads(x) for x in blobs]
        sig = np.concatenate([p[0] for p in parts])
        plain = zstandard.ZstdDecompressor()
        doc = np.concatenate([np.cumsum(np.frombuffer(plain.decompress(p[2]), np.int64))[p[1] >> 1] for p in parts])
        held = np.concatenate([(p[1] & 1).astype(bool) for p in parts])
        if repeated:
            order = np.lexsort((doc, sig))
            sig, doc, held = sig[order], doc[order], held[order]
            fresh = np.flatnonzero(np.concatenate([[True], (sig[1:] != sig[:-1]) | (doc[1:] != doc[:-1])]))
            sig, doc, held = sig[fresh], doc[fresh], np.logical_or.reduceat(held, fresh)
        order, start, size = groups(sig)
        keep = np.repeat(size > 1, size)
        order = order[keep]
        if not len(order):
            return
        sig, doc, held = sig[order], doc[order], held[order]
        _, start, size = groups(sig)
        low = np.minimum.reduceat(doc, start)
        open_ = (size > SMALL) | np.logical_or.reduceat(held, start)
        pairs = [np.stack([np.repeat(low, size), doc])]
        for k in range(2, SMALL + 1):
            for x in start[~open_ & (size == k)][None, :] if k > 2 else ():
                pairs += [np.sort(np.stack([doc[x + i], doc[x + j]]), axis=0) for i in range(k) for j in range(i)]
        pair = np.unique(np.concatenate(pairs, axis=1), axis=1)
        pair = pair[:, pair[0] != pair[1]]
        yield row_batch(PAIR, 0, *pair)
        wide = np.repeat(open_, size)
        if wide.any():
            yield row_batch(MEMBER, (number << 32) | sig[wide].astype(np.int64), doc[wide], 0)

    def run(batches):
        held: dict[int, list[bytes]] = {}
        for batch in batches:
            for s, blob in zip(batch.column("shard").to_pylist(), batch.column("blob").to_pylist(), strict=True):
                if s < 0:
                    for row in pickle.loads(blob):
                        yield row_batch(*row)
                else:
                    held.setdefault(s, []).append(blob)
        while held:
            yield from shard(*held.popitem())

    return run
