"""Removal of repeated passages with a compressed FM-index for each shard.

Every window of 13 words goes to the shard of its minimizer (the least fingerprint of its
word triples), so equal windows meet in one shard and neighbouring windows mostly travel
together as one piece of text. A shard indexes its distinct pieces: BWT in a wavelet matrix,
with words that occur once in the shard as separators, because no repeat contains them. The
pieces are then streamed through backward search; a window whose interval holds two or more
suffixes is repeated, and its occurrences are located by sampled suffix positions.

Input slices are the unit of exchange: a slice sends each of its distinct pieces once and gets
back, for each, the windows that start in an earlier document, so a passage that a third of
all documents share costs one piece for each slice. The texts themselves are read again at the
end. A slice is known again by its content; input that need not be dealt alike each time, as it
comes from a shuffle, is written to the shared folder first.
"""

from __future__ import annotations

import hashlib
import pickle

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession

from tablesolve.llm._fm import FMIndex, expand
from tablesolve.llm._session import cut, partitions
from tablesolve.llm._text import Words, binary_column, classes, mix, run_hashes, slices, take_ranges, text_bytes

#: Words of a window, and of the runs whose least fingerprint is its minimizer.
WINDOW, INNER = 13, 3
#: Bytes of text in a slice.
SLICE = 8 << 20
#: Compression of what is exchanged.
LEVEL = 3
_ODD = mix(np.arange(11, 11 + INNER, dtype=np.uint64)) | np.uint64(1)


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """The minimum of each stretch of that width."""
    done = 1
    while 2 * done <= width:
        x = np.minimum(x[:-done], x[done:])
        done *= 2
    return np.minimum(x[: len(x) - (width - done)], x[width - done :]) if width > done else x


class Pieces:
    """Maximal runs of a slice's windows that have one minimizer, and the distinct ones among them."""

    def __init__(self, words: Words, window: int):
        self.words, self.window = words, window
        h = words.hashes()
        many = max(0, len(h) - window + 1)
        self.start = self.count = np.zeros(0, np.int64)
        self.minimizer = np.zeros(0, np.uint64)
        if many:
            inner = np.zeros(len(h) - INNER + 1, np.uint64)
            for k in range(INNER):
                inner += h[k : k + len(inner)] * _ODD[k]
            low = _least(mix(inner), window - INNER + 1)
            inside = words.row[:many] == words.row[window - 1 :]
            fresh = np.ones(many, bool)
            fresh[1:] = (low[1:] != low[:-1]) | (words.row[1:many] != words.row[: many - 1]) | ~inside[:-1]
            edge = np.append(np.flatnonzero(fresh | ~inside), many)
            start, size = edge[:-1], np.diff(edge)
            good = inside[start]
            self.start, self.count, self.minimizer = start[good], size[good], low[start[good]]
        self.stop = self.start + self.count + window - 1
        self.kind, self.first = classes(run_hashes(h, self.start, self.stop))

    def text(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        w = self.words
        return take_ranges(w.data, w.starts[self.start[which]], w.ends[self.stop[which] - 1])


def _key(ids: np.ndarray, batch: pa.RecordBatch) -> int:
    """Names a slice by its ids and texts; slices of one name hold the same rows and get the same hits."""
    data, at = text_bytes(batch.column("text"))
    return xxhash.xxh64_intdigest(ids.tobytes() + at.tobytes() + data.tobytes(), seed=11) - (1 << 63)


def _spread(window: int, shards: int):
    """For each slice a blob of its distinct pieces for each shard."""

    def run(batches):
        press = zstandard.ZstdCompressor(level=LEVEL)
        for batch in slices(batches, most=SLICE):
            ids = batch.column("doc_id").cast(pa.int64()).to_numpy(zero_copy_only=False)
            words = Words(batch.column("text"))
            pieces = Pieces(words, window)
            n = len(pieces.first)
            least, most = np.full(n, np.iinfo(np.int64).max), np.full(n, np.iinfo(np.int64).min)
            doc = ids[words.row[pieces.start]]
            np.minimum.at(least, pieces.kind, doc)
            np.maximum.at(most, pieces.kind, doc)
            shard = ((mix(pieces.minimizer[pieces.first]) >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)
            order = np.argsort(shard, kind="stable")
            edge = np.searchsorted(shard[order], np.arange(shards + 1))
            full, blobs = np.flatnonzero(np.diff(edge)), []
            for s in full:
                own = order[edge[s] : edge[s + 1]]
                data, at = pieces.text(pieces.first[own])
                blobs.append(press.compress(pickle.dumps((own.astype(np.uint32), least[own], most[own], np.diff(at).astype(np.uint32), data.tobytes()), protocol=5)))
            yield pa.RecordBatch.from_arrays([pa.array(full, pa.int64()), pa.array([_key(ids, batch)] * len(full), pa.int64()), pa.array(blobs, pa.binary())], ["shard", "slice", "blob"])

    return run


def _repeats(words: Words, h: np.ndarray, least: np.ndarray, kind: np.ndarray, first: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """For each distinct piece's windows, one after another, the smallest document they start in; and their limits."""
    size = words.first[first + 1] - words.first[first]
    known = np.full(len(first), np.iinfo(np.int64).max)
    np.minimum.at(known, kind, least)
    limit = np.concatenate([[0], np.cumsum(size - window + 1)])
    earliest = np.repeat(known, size - window + 1)
    place, piece = expand(words.first[first], words.first[first + 1])
    ids, _ = classes(h[place])
    ids = np.where(np.bincount(ids)[ids] > 1, ids + 1, 0) if len(ids) else ids
    # stretches of a piece without a word of its own, long enough for a window
    change = np.ones(len(ids) + 1, bool)
    change[1:-1] = ((ids[1:] > 0) != (ids[:-1] > 0)) | (piece[1:] != piece[:-1])
    edge = np.flatnonzero(change)
    lo, hi = edge[:-1], edge[1:]
    good = (ids[lo] > 0) & (hi - lo >= window)
    lo, hi = lo[good], hi[good]
    if not len(lo):
        return earliest, limit
    spot, _ = expand(lo, hi)
    gap = np.cumsum(hi - lo)[:-1]
    seq, used = classes(ids[spot])
    seq, origin = np.insert(seq + 1, gap, 0), np.insert(spot, gap, -1)
    index = FMIndex(seq, len(used) + 1)
    begin, _ = expand(lo, hi - window + 1)
    at = np.searchsorted(origin, begin) if not len(gap) else begin - np.repeat(lo - np.concatenate([[0], gap + np.arange(1, len(gap) + 1)]), hi - lo - window + 1)
    low, high = np.zeros(len(at), np.int64), np.zeros(len(at), np.int64)
    for k in range(0, len(at), 1 << 17):
        part = at[k : k + (1 << 17)]
        low[k : k + (1 << 17)], high[k : k + (1 << 17)] = index.search(seq[part[:, None] + np.arange(window)], least=2)
    found = np.flatnonzero(high > low)
    if not len(found):
        return earliest, limit
    same, one = classes(low[found])
    rows, _ = expand(low[found][one], high[found][one])
    holder = known[piece[origin[index.locate(rows)]]]
    size_of = (high - low)[found][one]
    smallest = np.minimum.reduceat(holder, np.cumsum(size_of) - size_of)
    owner = piece[begin[found]]
    offset = begin[found] - (np.cumsum(size) - size)[owner]
    earliest[limit[owner] + offset] = smallest[same]
    return earliest, limit


def _search(window: int):
    """Index and search each shard; the hits of each slice."""

    def shard(rows: list[tuple[int, bytes]], plain, press):
        parts = [(key, *pickle.loads(plain.decompress(blob))) for key, blob in rows]
        source = np.repeat(np.array([p[0] for p in parts]), [len(p[1]) for p in parts])
        number, least, most, size = (np.concatenate([p[k] for p in parts]) for k in (1, 2, 3, 4))
        data = np.frombuffer(b"".join(p[5] for p in parts), np.uint8)
        words = Words((data, np.concatenate([[0], np.cumsum(size, dtype=np.int64)])))
        h = words.hashes()
        kind, first = classes(run_hashes(h, words.first[:-1], words.first[1:]))
        earliest, limit = _repeats(words, h, least, kind, first, window)
        soonest = np.minimum.reduceat(earliest, limit[:-1])
        late = np.flatnonzero(soonest[kind] < most)
        spot, owner = expand(limit[kind[late]], limit[kind[late] + 1])
        value = earliest[spot]
        hit = value < most[late][owner]
        spot, owner, value = spot[hit], owner[hit], value[hit]
        if not len(spot):
            return
        fresh = np.ones(len(spot), bool)
        fresh[1:] = (spot[1:] != spot[:-1] + 1) | (owner[1:] != owner[:-1]) | (value[1:] != value[:-1])
        edge = np.append(np.flatnonzero(fresh), len(spot))
        own, many = late[owner[edge[:-1]]], np.diff(edge)
        found = np.stack([number[own].astype(np.int64), spot[edge[:-1]] - limit[kind[own]], many, value[edge[:-1]]])
        order = np.argsort(source[own], kind="stable")
        keys, begin = np.unique(source[own][order], return_index=True)
        blobs = [press.compress(x.tobytes()) for x in np.split(found[:, order], begin[1:], axis=1)]
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array([False] * len(keys)), pa.array(blobs, pa.binary())], ["slice", "texts", "blob"])

    def run(batches):
        plain, press = zstandard.ZstdDecompressor(), zstandard.ZstdCompressor(level=LEVEL)
        held: dict[int, list] = {}
        for batch in batches:
            for s, key, blob in zip(*(batch.column(c).to_pylist() for c in ("shard", "slice", "blob")), strict=True):
                held.setdefault(s, []).append((key, blob))
        while held:
            yield from shard(held.popitem()[1], plain, press)

    return run


def _texts(batches):
    press = zstandard.ZstdCompressor(level=LEVEL)
    for batch in slices(batches, most=SLICE):
        ids = batch.column("doc_id").cast(pa.int64()).to_numpy(zero_copy_only=False)
        data, at = text_bytes(batch.column("text"))
        blob = press.compress(pickle.dumps((ids, at, data.tobytes()), protocol=5))
        yield pa.RecordBatch.from_arrays([pa.array([_key(ids, batch)], pa.int64()), pa.array([True]), pa.array([blob], pa.binary())], ["slice", "texts", "blob"])


def _kept(window: int, with_text: bool):
    """Per document: its words without those of windows that start in an earlier document."""

    def finish(blob: bytes, found: list[bytes], plain):
        ids, at, raw = pickle.loads(plain.decompress(blob))
        words = Words((np.frombuffer(raw, np.uint8), at))
        cover = np.zeros(words.n + 1, np.int64)
        if found:
            pieces = Pieces(words, window)
            number, offset, many, value = np.concatenate([np.frombuffer(plain.decompress(x), np.int64).reshape(4, -1) for x in found], axis=1)
            order = np.argsort(pieces.kind, kind="stable")
            edge = np.searchsorted(pieces.kind[order], np.arange(len(pieces.first) + 1))
            k, which = expand(edge[number], edge[number + 1])
            begin = pieces.start[order[k]] + offset[which]
            late = ids[words.row[begin]] > value[which]
            begin, many = begin[late], many[which][late]
            np.add.at(cover, begin, 1)
            np.add.at(cover, begin + many + window - 1, -1)
        keep = np.flatnonzero(np.cumsum(cover)[:-1] == 0)
        row = words.row[keep]
        last = np.ones(len(keep), bool)
        last[:-1] = row[1:] != row[:-1]
        spaced = words.data.copy()
        spaced[(spaced >= 0x09) & (spaced <= 0x0D)] = 0x20
        data, at = take_ranges(spaced, words.starts[keep], words.ends[keep] + ~last)
        limit = at[np.searchsorted(row, np.arange(len(ids) + 1))]
        view = data.tobytes()
        n_words = np.diff(words.first)
        left = np.bincount(row, minlength=len(ids))
        columns = [pa.array(ids), pa.array(n_words), pa.array(n_words - left)]
        if with_text:
            return pa.RecordBatch.from_arrays([*columns, binary_column(data, limit, pa.large_string()).cast(pa.string())], ["doc_id", "n_words", "n_removed", "kept"])
        sha = [hashlib.sha256(view[a:b]).hexdigest() for a, b in zip(limit[:-1], limit[1:], strict=True)]
        return pa.RecordBatch.from_arrays([*columns, pa.array(sha, pa.string())], ["doc_id", "n_words", "n_removed", "kept_sha256"])

    def run(batches):
        plain = zstandard.ZstdDecompressor()
        texts: dict[int, list[bytes]] = {}
        found: dict[int, list[bytes]] = {}
        for batch in batches:
            for key, whole, blob in zip(*(batch.column(c).to_pylist() for c in ("slice", "texts", "blob")), strict=True):
                if whole:
                    texts.setdefault(key, []).append(blob)
                else:
                    found.setdefault(key, []).append(blob)
        while texts:
            key, blobs = texts.popitem()
            hits = found.pop(key, [])
            for blob in blobs:
                yield finish(blob, hits, plain)
        if found:
            raise RuntimeError("the documents were partitioned differently when they were read again")

    return run


def _dealt_alike(docs: DataFrame) -> bool:
    """Whether reading again gives the same rows in the same order: files or given rows, projected and filtered."""
    plan = docs._jdf.queryExecution().optimizedPlan()
    while plan.nodeName() in ("Project", "Filter"):
        plan = plan.children().head()
    return plan.children().isEmpty() and plan.nodeName() != "LogicalRDD"


def remove_repeats(docs: DataFrame, spark: SparkSession, window: int = WINDOW, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed and kept_sha256 (or the kept text) for each document.

    A word goes if a window over it also starts in a document of a smaller doc_id. Null, empty
    and blank texts have no words; texts shorter than a window stay whole; an empty table gives
    no rows; further columns are ignored. Rows are judged one by one, so repeated rows and ids are
    fine: rows of one doc_id do not make each other's windows repeated. Words are compared by
    64-bit fingerprints.
    """
    parts = partitions(spark)
    shards = 4 * parts
    last = "kept string" if with_text else "kept_sha256 string"
    docs = docs.select("doc_id", "text")
    docs = docs if _dealt_alike(docs) else cut(docs, spark)
    kind = "slice long, texts boolean, blob binary"
    pieces = docs.mapInArrow(_spread(window, shards), "shard long, slice long, blob binary")
    hits = pieces.repartition(parts, "shard").mapInArrow(_search(window), kind)
    both = docs.mapInArrow(_texts, kind).unionByName(hits)
    return both.repartition(parts, "slice").mapInArrow(_kept(window, with_text), f"doc_id long, n_words long, n_removed long, {last}")


def brute_force(docs: list[tuple], window: int = WINDOW) -> list[tuple]:
    """The same with a dictionary of all windows, for tests."""
    import re

    cut = {d: re.findall(r"[^\x20\x09-\x0D]+", t or "") for d, t in docs}
    first: dict = {}
    for d in sorted(cut):
        for k in range(len(cut[d]) - window + 1):
            first.setdefault(tuple(cut[d][k : k + window]), d)
    out = []
    for d, w in cut.items():
        gone = {k + j for k in range(len(w) - window + 1) if first[tuple(w[k : k + window])] < d for j in range(window)}
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        out.append((d, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return out
