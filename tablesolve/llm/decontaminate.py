"""Benchmark decontamination by an FM-index for each training shard.

A shard is a slice of one input partition, so nothing is shuffled. Words that no benchmark
item has become separators; stretches that are too short to hold a window are not indexed.
Benchmark windows are searched backwards through the wavelet matrix, their occurrences are
located by sampled suffix positions, and overlapping spans are merged for removal.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tablesolve.llm._fm import FMIndex, expand
from tablesolve.llm._text import Words, slices

#: Words of a window.
WINDOW = 10
#: Bytes of benchmark text that are sent to the workers at once; more is handled in blocks.
BLOCK_BYTES = 32 << 20


class Phrases:
    """Distinct windows of a block of benchmark items, as ids of the block's words."""

    def __init__(self, ids: list[str], texts: list[str], window: int):
        words = Words(pa.array(texts, pa.large_string()), "alnum", lower=True)
        self.vocab, coded = np.unique(words.hashes(), return_inverse=True)
        coded = coded + 1
        self.items = ids
        self.window = window
        self.near = np.zeros(1 << 20, bool)
        self.near[(self.vocab >> np.uint64(44)).astype(np.int64)] = True
        size = np.diff(words.first)
        found: dict[int, dict[bytes, set[int]]] = {}
        for i, n in enumerate(size):
            own = coded[words.first[i] : words.first[i + 1]].astype(np.int32)
            for k in range(0, max(1, n - window + 1) if n else 0):
                w = own[k : k + window]
                found.setdefault(len(w), {}).setdefault(w.tobytes(), set()).add(i)
        self.groups = []
        for n, windows in sorted(found.items()):
            table = np.frombuffer(b"".join(windows), np.int32).reshape(-1, n)
            owner = [sorted(x) for x in windows.values()]
            first = np.cumsum([0, *map(len, owner)])
            self.groups.append((table, first, np.array([y for x in owner for y in x], np.int64)))
        self.least = min((t.shape[1] for t, _, _ in self.groups), default=0)

    def code(self, hashes: np.ndarray) -> np.ndarray:
        """Ids of words, 0 for words that no item has."""
        out = np.zeros(len(hashes), np.int32)
        if len(self.vocab):
            at = np.flatnonzero(self.near[(hashes >> np.uint64(44)).astype(np.int64)])
            k = np.minimum(np.searchsorted(self.vocab, hashes[at]), len(self.vocab) - 1)
            same = self.vocab[k] == hashes[at]
            out[at[same]] = k[same] + 1
        return out


def _runs(ids: np.ndarray, row: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Stretches of known words of one document that are long enough."""
    known = ids > 0
    change = np.ones(len(ids) + 1, bool)
    change[1:-1] = (known[1:] != known[:-1]) | (row[1:] != row[:-1])
    edge = np.flatnonzero(change)
    start, stop = edge[:-1], edge[1:]
    good = known[start] & (stop - start >= least) if len(start) else np.zeros(0, bool)
    return start[good], stop[good]


def find(words: Words, phrases: Phrases) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For a shard: which words are hit, and pairs of (row, item) that occur."""
    hit = np.zeros(words.n + 1, np.int64)
    nothing = np.zeros(0, np.int64)
    if not words.n or not phrases.least:
        return hit[:-1] > 0, nothing, nothing
    ids = phrases.code(words.hashes())
    start, stop = _runs(ids, words.row, phrases.least)
    if not len(start):
        return hit[:-1] > 0, nothing, nothing
    place, _ = expand(start, stop)
    gap = np.cumsum(stop - start)[:-1]
    seq = np.insert(ids[place], gap, 0)
    where = np.insert(place, gap, -1)
    index = FMIndex(seq, len(phrases.vocab) + 1)
    rows, items = [nothing], [nothing]
    for table, first, owner in phrases.groups:
        lo, hi = index.search(table)
        spots, window = expand(lo, hi)
        if not len(spots):
            continue
        at = where[index.locate(spots)]
        np.add.at(hit, at, 1)
        np.add.at(hit, at + table.shape[1], -1)
        k, source = expand(first[window], first[window + 1])
        rows.append(words.row[at[source]])
        items.append(owner[k])
    pair = np.unique(np.stack([np.concatenate(rows), np.concatenate(items)]), axis=1)
    return np.cumsum(hit)[:-1] > 0, pair[0], pair[1]


def _spans(hit: np.ndarray, words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Merged spans of hit words, none reaching over two documents."""
    change = np.ones(len(hit) + 1, bool)
    if len(hit):
        change[1:-1] = (hit[1:] != hit[:-1]) | (words.row[1:] != words.row[:-1])
    edge = np.flatnonzero(change) if len(hit) else np.zeros(1, np.int64)
    start, stop = edge[:-1], edge[1:]
    good = hit[start] if len(start) else np.zeros(0, bool)
    return start[good], stop[good]


_HITS = "doc_id long, n_words long, spans array<struct<start:long,stop:long>>, items array<string>"


def _search(phrases: Phrases):
    kind = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))

    def run(batches):
        for batch in slices(batches):
            words = Words(batch.column("text"), "alnum", lower=True)
            hit, rows, items = find(words, phrases)
            start, stop = _spans(hit, words)
            spans: list = [[] for _ in range(batch.num_rows)]
            for r, s, e in zip(words.row[start], start - words.first[words.row[start]], stop - words.first[words.row[start]], strict=True):
                spans[r].append({"start": int(s), "stop": int(e)})
            named: list = [[] for _ in range(batch.num_rows)]
            for r, i in zip(rows, items, strict=True):
                named[r].append(phrases.items[i])
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").cast(pa.int64()), pa.array(np.diff(words.first)), pa.array(spans, kind), pa.array(named, pa.list_(pa.string()))],
                ["doc_id", "n_words", "spans", "items"],
            )

    return run


def _remove(parts: list[Phrases]):
    """Removal under all blocks of items at once, so that it does not matter how they are dealt."""

    def run(batches):
        for batch in slices(batches):
            words = Words(batch.column("text"), "alnum", lower=True)
            hit = np.zeros(words.n, bool)
            for p in parts:
                hit |= find(words, p)[0]
            start, stop = _spans(hit, words)
            texts = batch.column("text").to_pylist()
            rows = words.row[start]
            for r in np.unique(rows):
                raw, base, out, done = texts[r].encode(), words.at[r], [], 0
                for s, e in zip(words.starts[start[rows == r]], words.ends[stop[rows == r] - 1], strict=True):
                    out.append(raw[done : s - base])
                    done = e - base
                texts[r] = b" ".join([*out, raw[done:]]).decode()
            yield batch.set_column(batch.schema.get_field_index("text"), "text", pa.array(texts, batch.schema.field("text").type))

    return run


def blocks(benchmark: DataFrame, window: int = WINDOW, most: int = BLOCK_BYTES) -> list[Phrases]:
    """The items in blocks that fit into a worker; the driver measures their size first."""
    items = benchmark.select(F.col("item_id").cast("string").alias("item_id"), "text").filter("text is not null")
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n = max(1, -(-int(total) // most))
    out = []
    for b in range(n):
        rows = items.filter(F.pmod(F.xxhash64("item_id"), F.lit(n)) == b).collect()
        out.append(Phrases([r.item_id for r in rows], [r.text for r in rows], window))
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, spark: SparkSession, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, spans (merged, in words, end exclusive) and items (sorted) for each document.

    Null and empty texts have no words and no hits; items without words match nothing; a text
    of fewer words than a window is one window. With several blocks of items, the spans of a
    document are united by an aggregate on doc_id, which must then be unique.
    """
    docs = docs.select("doc_id", "text")
    found = [docs.mapInArrow(_search(p), _HITS) for p in blocks(benchmark, window)]
    if len(found) == 1:
        return found[0].withColumn("items", F.array_sort(F.array_distinct("items")))
    out = found[0]
    for x in found[1:]:
        out = out.unionByName(x)
    spans = F.array_sort(F.flatten(F.collect_list("spans")))
    merged = F.aggregate(
        spans,
        F.array().cast("array<struct<start:long,stop:long>>"),
        lambda acc, x: F.when(
            (F.size(acc) > 0) & (F.element_at(acc, F.greatest(F.size(acc), F.lit(1)))["stop"] >= x["start"]),
            F.concat(F.slice(acc, F.lit(1), F.size(acc) - 1), F.array(F.struct(F.try_element_at(acc, F.lit(-1))["start"].alias("start"), F.greatest(F.try_element_at(acc, F.lit(-1))["stop"], x["stop"]).alias("stop")))),
        ).otherwise(F.concat(acc, F.array(x))),
    )
    return out.groupBy("doc_id").agg(F.max("n_words").alias("n_words"), merged.alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, spark: SparkSession, window: int = WINDOW) -> DataFrame:
    """The documents without the text from the first to the last word of each hit span; a space stays.

    A row is judged by itself, so repeated rows are fine; all columns stay.
    """
    return docs.mapInArrow(_remove(blocks(benchmark, window)), docs.schema)


def report(hits: DataFrame) -> DataFrame:
    """The digest columns of ``contamination``'s rows."""
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda acc, s: acc + s["stop"] - s["start"])
    return hits.select(
        "doc_id",
        "n_words",
        n_hit.alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"),
        (n_hit > 0).alias("contaminated"),
    )


def brute_force(docs: list[tuple], items: list[tuple], window: int = WINDOW) -> list[tuple]:
    """The same digest by plain comparison, for tests."""
    import re

    low = {i: chr(i + 32) for i in range(65, 91)}
    cut = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(low))
    grams: dict = {}
    for i, t in items:
        w = cut(t)
        for k in range(max(1, len(w) - window + 1) if w else 0):
            grams.setdefault(tuple(w[k : k + window]), set()).add(str(i))
    out = []
    for d, t in docs:
        w, hit, found = cut(t), set(), set()
        for n in {len(g) for g in grams}:
            for k in range(len(w) - n + 1):
                if own := grams.get(tuple(w[k : k + n])):
                    hit |= set(range(k, k + n))
                    found |= own
        out.append((d, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)))
    return out
