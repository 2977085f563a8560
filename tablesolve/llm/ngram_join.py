"""Exact Jaccard join of word n-gram sets with PartEnum signatures.

Sets are grouped into bands of sizes so that partners of the wanted similarity lie in one
band or in two neighbouring ones, where they differ in at most k elements. The hash domain
is cut into n1 = k // 2 + 1 + SPARE parts: in more than SPARE of them two partners differ in at
most one element, so that of a part's three sub-parts at least two are equal. A signature is the
hash of what a set has in two sub-parts of a part, hence partners share one. Signatures of
nothing are left out where at most SPARE parts of a set have such, as one good part then remains.
For k of 1 to 3 there is one part, of which subsets of 3, 5 or 6 sub-parts are enumerated.

Rows that share a signature are compared with one pivot of it. Where that leaves more than one
component, the rows outside the signature's largest component are compared with all of it and with
each other: pair by pair in small clusters, in large ones by an inverted index over blocks of
members. Compared pairs first meet by sketches of their sets, which rule out most of those that
do not link and none of the others; only the rest get their texts. No link between components is
lost, and a group of near copies costs one comparison for each member and one look into the index
for each row that stays apart.
"""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tablesolve.llm._deal import BLOBS, DOC, MEMBER, PAIR, ROWS, SAME, deal, match
from tablesolve.llm._fm import expand
from tablesolve.llm._graph import components, pivot_pairs, split_buckets
from tablesolve.llm._session import cut, partitions, release
from tablesolve.llm._text import Words, mix, slices

#: Parts that a set may have with an empty signature without emitting it.
SPARE = 2
#: Sub-parts for a single part in which up to k elements may differ.
_SINGLE = {1: 3, 2: 5, 3: 6}
#: Comparisons of a cluster that are made pair by pair, and rows of a block of the index and of sketches.
PAIRS, BLOCK, SKETCH_BLOCK = 64, 500, 1000
#: Buckets of a sketch at most; larger sets have fewer than one bucket an element.
SKETCH_BITS = 1 << 16


class Shingles:
    """Distinct n-word shingles of texts, as sorted fingerprints."""

    def __init__(self, n: int):
        self.n = n

    def sets(self, column) -> list[np.ndarray]:
        words = Words(column, "white", lower=True)
        h = words.hashes()
        odd = mix(np.arange(1, self.n + 1, dtype=np.uint64)) | np.uint64(1)
        many = max(0, len(h) - self.n + 1)
        gram = np.zeros(many, np.uint64)
        for k in range(self.n):
            gram += h[k : k + many] * odd[k]
        gram = mix(gram)
        out = []
        for lo, hi in zip(words.first[:-1], words.first[1:], strict=True):
            if hi - lo >= self.n:
                out.append(np.unique(gram[lo : hi - self.n + 1]))
            elif hi > lo:
                out.append(mix(np.array([(h[lo:hi] * odd[: hi - lo]).sum() + np.uint64(hi - lo)], np.uint64)))
            else:
                out.append(np.zeros(0, np.uint64))
        return out


class PartEnum:
    """Signatures for the similarity num/den: partners share at least one."""

    def __init__(self, num: int, den: int):
        self.num, self.den = num, den
        self.top: list[int] = [0]

    def band(self, size: int) -> int:
        while self.top[-1] < size:
            self.top.append(max(self.top[-1] + 1, (self.top[-1] + 1) * self.den // self.num))
        return int(np.searchsorted(self.top, size))

    def signatures(self, u: np.ndarray) -> np.ndarray:
        """u: a set's fingerprints in order, so that each sub-part is a stretch of them."""
        sums = np.zeros(len(u) + 1, np.uint64)
        np.cumsum(mix(u ^ np.uint64(0x5851F42D4C957F2D)), out=sums[1:])
        high = u >> np.uint64(32)
        own = self.band(len(u))
        return np.concatenate([self._instance(b, sums, high) for b in (own, own + 1)])

    def _instance(self, band: int, sums: np.ndarray, high: np.ndarray) -> np.ndarray:
        while len(self.top) <= band:
            self.band(self.top[-1] + 1)
        k = 2 * (self.den - self.num) * self.top[band] // (self.den + self.num)
        salt = np.uint64(band) << np.uint64(40)
        if k == 0:
            return mix(sums[-1:] + mix(np.array([salt])))
        n1, n2, gone = (1, _SINGLE[k], k) if k in _SINGLE else (k // 2 + 1 + SPARE, 3, 1)
        m = n1 * n2
        edge = np.searchsorted((high * np.uint64(m)) >> np.uint64(32), np.arange(m + 1, dtype=np.uint64))
        part = (sums[edge[1:]] - sums[edge[:-1]]).reshape(n1, n2)
        some = np.diff(edge).reshape(n1, n2) > 0
        picks = np.array(list(itertools.combinations(range(n2), n2 - gone)))
        odd = mix(np.arange(1, n2 + 1, dtype=np.uint64)) | np.uint64(1)
        spot = mix(salt + np.arange(n1 * len(picks), dtype=np.uint64)).reshape(n1, len(picks))
        sig = (part * odd)[:, picks].sum(axis=2, dtype=np.uint64) + spot
        full = some[:, picks].any(axis=2)
        skip = n1 > 1 and (~full.all(axis=1)).sum() <= SPARE
        return mix(sig[full] if skip else sig.ravel())


def linked(a: np.ndarray, b: np.ndarray, num: int, den: int) -> bool:
    if not len(a) or not len(b) or den * min(len(a), len(b)) < num * max(len(a), len(b)):
        return False
    both = np.sort(np.concatenate([a, b]), kind="stable")
    same = int((both[1:] == both[:-1]).sum())
    return den * same >= num * (len(a) + len(b) - same)


def _sign(n: int, num: int, den: int, shards: int):
    """Signatures of a slice, in one blob for each shard, and the rows that are known already."""

    def run(batches):
        cutter, enum, press = Shingles(n), PartEnum(num, den), zstandard.ZstdCompressor(level=1)
        for batch in slices(batches, most=2 << 20):
            ids = batch.column("doc_id").cast(pa.int64()).to_numpy(zero_copy_only=False)
            sets = cutter.sets(batch.column("text"))
            rows = [(DOC, np.zeros(len(ids)), ids, np.array([len(u) for u in sets]))]
            first: dict = {}
            same: list = []
            for k in np.argsort(ids, kind="stable"):
                u = sets[k]
                if len(u):
                    rep = first.setdefault((len(u), u[:4].tobytes(), u.sum()), k)
                    if rep != k and np.array_equal(sets[rep], u):
                        same.append((ids[rep], ids[k]))
                        sets[k] = u[:0]
            if same:
                rows.append((SAME, 0, *np.array(same).T))
            own = [enum.signatures(u) if len(u) else u for u in sets]
            sig = np.concatenate([np.zeros(0, np.uint64), *own])
            yield deal(ids, sig, np.repeat(np.arange(len(ids)), [len(x) for x in own]), rows, shards, press)

    return run


def _sketch(u: np.ndarray) -> bytes:
    """For each bucket of a set, whether it holds an odd number of elements; one to two buckets an element."""
    m = min(SKETCH_BITS, 64 << max(0, (len(u) - 1).bit_length() - 6))
    odd = np.bincount((u & np.uint64(m - 1)).astype(np.int64), minlength=m) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def may_link(a: bytes, b: bytes, size_a: int, size_b: int, num: int, den: int) -> bool:
    """False only for sets that do not link: they differ in at least as many elements as their sketches in bits."""
    if den * min(size_a, size_b) < num * max(size_a, size_b):
        return False
    x, y = (np.frombuffer(s, np.uint64) for s in (a, b))
    m = min(len(x), len(y))
    # of half as many buckets, each is the sum of two
    x, y = (np.bitwise_xor.reduce(s.reshape(-1, m), axis=0) for s in (x, y))
    return (den + num) * int(np.bitwise_count(x ^ y).sum()) <= (den - num) * (size_a + size_b)


def _packed(n: int):
    def run(batches):
        cutter, press = Shingles(n), zstandard.ZstdCompressor(level=3)
        for batch in slices(batches):
            sets = cutter.sets(batch.column("text"))
            texts = [press.compress((t or "").encode()) for t in batch.column("text").to_pylist()]
            columns = [batch.column("doc_id").cast(pa.int64()), pa.array([len(u) for u in sets], pa.int64()), pa.array([_sketch(u) for u in sets], pa.binary()), pa.array(texts, pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, ["id", "size", "sketch", "packed"])

    return run


def _sieved(num: int, den: int):
    def run(batches):
        for batch in batches:
            sides = [batch.column(c).to_pylist() for c in ("sketch_a", "sketch", "size_a", "size")]
            good = [may_link(*row, num, den) for row in zip(*sides, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(good, pa.bool_()))

    return run


def _checked(n: int, num: int, den: int):
    def run(batches):
        cutter, plain = Shingles(n), zstandard.ZstdDecompressor()
        for whole in batches:
            for lo in range(0, whole.num_rows, 256):
                batch = whole.slice(lo, 256)
                pivot = batch.column("a").to_pylist()
                lead = {a: x for a, x in zip(pivot, batch.column("packed_a").to_pylist(), strict=True)}
                sets = cutter.sets(pa.array([plain.decompress(x).decode() for x in [*lead.values(), *batch.column("packed").to_pylist()]], pa.large_string()))
                at = {a: k for k, a in enumerate(lead)}
                good = [linked(sets[at[a]], sets[len(at) + k], num, den) for k, a in enumerate(pivot)]
                yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(good, pa.bool_()))

    return run


def _verify(pairs: DataFrame, texts: DataFrame, spark: SparkSession, n: int, num: int, den: int) -> DataFrame:
    """The pairs (a, b) whose shingle sets are similar enough: what the sketches leave, by exact intersection."""

    def attached(pairs: DataFrame, columns: list[str]) -> DataFrame:
        both = texts.select(F.col("id").alias("b"), *columns).join(pairs, "b")
        lead = texts.select(F.col("id").alias("a"), *(F.col(c).alias(f"{c}_a") for c in columns))
        return both.join(lead.hint("merge"), "a")

    sieved = attached(pairs, ["size", "sketch"]).filter(F.least("size", "size_a") * den >= F.greatest("size", "size_a") * num)
    sieved = cut(sieved.select("a", "b", "size_a", "size", "sketch_a", "sketch").mapInArrow(_sieved(num, den), "a long, b long"), spark)
    release(spark)
    found = cut(attached(sieved, ["packed"]).select("a", "b", "packed_a", "packed").mapInArrow(_checked(n, num, den), "a long, b long"), spark)
    release(spark, sieved)
    return found


def jaccard_components(docs: DataFrame, spark: SparkSession, n: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """doc_id, n_shingles and component_id (smallest linked doc_id) for each document.

    A text of fewer than n words is one shingle; null, empty and blank texts have none and
    link with nothing. Documents of equal sets link. doc_id is unique; an empty table gives
    no rows; further columns are ignored.
    """
    parts = partitions(spark)
    shards = 3 * parts
    signed = docs.select("doc_id", "text").mapInArrow(_sign(n, num, den, shards), BLOBS)
    rows = cut(signed.repartition(parts, "lot").select("shard", "blob").mapInArrow(match(), ROWS), spark)
    release(spark)
    edges = rows.filter(f"kind = {SAME}").select("a", "b")
    tried = cut(rows.filter(f"kind = {PAIR}").select("a", "b").distinct(), spark)
    member = rows.filter(f"kind = {MEMBER}").select("key", F.col("a").alias("id"))
    known = member.select("id").union(tried.select("a")).union(tried.select("b")).distinct()
    # the texts of all that is ever compared, read once
    texts = docs.select("doc_id", "text").mapInArrow(_packed(n), "id long, size long, sketch binary, packed binary").join(known, "id")
    texts = cut(texts, spark)
    release(spark)

    def verify(pairs: DataFrame) -> DataFrame:
        return _verify(pairs, texts, spark, n, num, den)

    first = verify(tried)
    edges = cut(edges.union(first), spark)
    release(spark, first)
    labels = components(edges, spark)
    for last in (False, True):
        named = cut(split_buckets(member, labels), spark)
        if named.isEmpty():
            break
        member = named.drop("label")
        if last:
            found = _clusters(named, labels, texts, spark, verify, n, num, den)
        else:
            pairs = cut(pivot_pairs(named, edges, tried), spark)
            found = verify(pairs)
            release(spark, pairs, tried)
        if not found.isEmpty():
            edges = edges.union(found)
            older, labels = labels, components(edges, spark)
            release(spark, older)
    release(spark, texts)
    out = rows.filter(f"kind = {DOC}").select(F.col("a").alias("doc_id"), F.col("b").alias("n_shingles"))
    return out.join(labels.withColumnRenamed("id", "doc_id"), "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("label", "doc_id").alias("component_id"))


def _clusters(named: DataFrame, labels: DataFrame, texts: DataFrame, spark: SparkSession, verify, n: int, num: int, den: int) -> DataFrame:
    """Links between components that share a key: rows outside a key's largest component against it and each other."""
    count = named.groupBy("key", "label").agg(F.count(F.lit(1)).alias("n"))
    top = count.groupBy("key").agg(F.max_by("label", F.struct("n", (-F.col("label")).alias("label"))).alias("cluster"))
    apart = cut(named.join(top, "key").filter("label <> cluster").select("cluster", "id", "label").distinct(), spark)
    whole = apart.select("cluster").distinct()
    inside = labels.join(whole, labels["label"] == whole["cluster"]).select("cluster", "id", "label")
    alone = whole.select("cluster", F.col("cluster").alias("id"), F.col("cluster").alias("label"))
    member = cut(inside.union(alone).union(apart).distinct(), spark)
    size = member.groupBy("cluster").agg(F.count(F.lit(1)).alias("n_all"))
    size = cut(size.join(apart.groupBy("cluster").agg(F.count(F.lit(1)).alias("n_apart")), "cluster"), spark)
    few = size.filter(F.col("n_all") * F.col("n_apart") <= PAIRS).select("cluster")
    left = apart.join(few, "cluster").select("cluster", F.col("id").alias("x"), F.col("label").alias("lx"))
    right = member.select("cluster", F.col("id").alias("y"), F.col("label").alias("ly"))
    pairs = left.join(right, "cluster").filter("lx <> ly").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    pairs = cut(pairs, spark)
    links = verify(pairs)
    many = cut(size.filter(F.col("n_all") * F.col("n_apart") > PAIRS), spark)
    release(spark, pairs)
    if many.isEmpty():
        return links

    def dealt(df: DataFrame, sized: DataFrame, own: str, other: str, columns: list[str]) -> DataFrame:
        rows = df.join(sized, "cluster").withColumn(own, F.pmod(F.xxhash64("id"), F.col(f"{own}s")))
        rows = rows.withColumn(other, F.explode(F.sequence(F.lit(0).cast("long"), F.col(f"{other}s") - 1)))
        # named anew, as both sides come from the same tables
        names = ["cluster", "block", "chunk", "id", "label", *columns]
        return rows.join(texts, "id").select(*names).toDF(*names)

    def met(apart: DataFrame, member: DataFrame, sizes: DataFrame, most: int, columns: list[str], look, schema: str) -> DataFrame:
        sized = sizes.select("cluster", F.ceil(F.col("n_all") / most).alias("blocks"), F.ceil(F.col("n_apart") / most).alias("chunks"))
        keys = ["cluster", "block", "chunk"]
        queries = dealt(apart, sized, "chunk", "block", columns).groupBy(*keys)
        return queries.cogroup(dealt(member, sized, "block", "chunk", columns).groupBy(*keys)).applyInPandas(look, schema)

    # by sketches first: only rows that may link get their texts
    spots = met(apart, member, many, SKETCH_BLOCK, ["size", "sketch"], _likely(num, den), "cluster long, id long, label long, asks boolean")
    spots = cut(spots.distinct(), spark)
    asking, asked = spots.filter("asks").drop("asks"), spots.filter("not asks").drop("asks")
    left = asking.groupBy("cluster").agg(F.count(F.lit(1)).alias("n_apart")).join(asked.groupBy("cluster").agg(F.count(F.lit(1)).alias("n_all")), "cluster")
    found = met(asking, asked, left, BLOCK, ["packed"], _looked_up(n, num, den), "a long, b long")
    return cut(links.union(found).distinct(), spark)


def _likely(num: int, den: int):
    """The rows on both sides whose sketches do not rule out a link to another component."""

    def run(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        none = pd.DataFrame({"cluster": [], "id": [], "label": [], "asks": []}).astype({"cluster": "int64", "id": "int64", "label": "int64", "asks": "bool"})
        if not len(x) or not len(y):
            return none
        # by size, so that what fits a row's size is one stretch of each width
        y = y.sort_values("size", kind="stable").reset_index(drop=True)
        width = y["sketch"].str.len().to_numpy() // 8
        levels = {int(w): (spot := np.flatnonzero(width == w), y["size"].to_numpy()[spot], y["label"].to_numpy()[spot], np.frombuffer(b"".join(y["sketch"].iloc[spot]), np.uint64).reshape(-1, w)) for w in np.unique(width)}
        folded: dict[tuple[int, int], np.ndarray] = {}
        asks, asked = np.zeros(len(x), bool), np.zeros(len(y), bool)
        for k, (size, label, sketch) in enumerate(zip(x["size"].to_numpy(), x["label"].to_numpy(), x["sketch"], strict=True)):
            own = np.frombuffer(sketch, np.uint64)
            for w, (spot, sizes, labels, table) in levels.items():
                lo, hi = np.searchsorted(sizes, -(-num * size // den), "left"), np.searchsorted(sizes, size * den // num, "right")
                if lo >= hi:
                    continue
                m = min(w, len(own))
                if (w, m) not in folded:
                    folded[w, m] = np.bitwise_xor.reduce(table.reshape(len(table), -1, m), axis=1)
                bits = np.bitwise_count(folded[w, m][lo:hi] ^ np.bitwise_xor.reduce(own.reshape(-1, m), axis=0)).sum(axis=1, dtype=np.int64)
                good = ((den + num) * bits <= (den - num) * (size + sizes[lo:hi])) & (labels[lo:hi] != label)
                asks[k] |= good.any()
                asked[spot[lo:hi][good]] = True
        out = [t.loc[some, ["cluster", "id", "label"]].assign(asks=side) for t, some, side in ((x, asks, True), (y, asked, False)) if some.any()]
        return pd.concat(out) if out else none

    return run


def _looked_up(n: int, num: int, den: int):
    """One link from each row to each other component, by an inverted index over the block's members."""

    def run(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        if not len(x) or not len(y):
            return pd.DataFrame({"a": [], "b": []}, dtype="int64")
        cutter, plain = Shingles(n), zstandard.ZstdDecompressor()
        sets = [cutter.sets(pa.array([plain.decompress(p).decode() for p in part["packed"]], pa.large_string())) for part in (x, y)]
        size = np.array([len(u) for u in sets[1]])
        owner = np.repeat(np.arange(len(size)), size)
        value = np.concatenate(sets[1])
        order = np.argsort(value, kind="stable")
        value, owner = value[order], owner[order]
        ids, label = y["id"].to_numpy(), y["label"].to_numpy()
        out = []
        for own, lx, u in zip(x["id"].to_numpy(), x["label"].to_numpy(), sets[0], strict=True):
            spot, _ = expand(np.searchsorted(value, u, "left"), np.searchsorted(value, u, "right"))
            same = np.bincount(owner[spot], minlength=len(size))
            good = np.flatnonzero((den * same >= num * (len(u) + size - same)) & (label != lx) & (same > 0))
            _, first = np.unique(label[good], return_index=True)
            out += [(min(own, ids[k]), max(own, ids[k])) for k in good[first]]
        return pd.DataFrame(out, columns=["a", "b"]).astype("int64")

    return run


def brute_force(docs: list[tuple], n: int, num: int, den: int) -> list[tuple]:
    """The same by comparing all pairs, for tests."""
    import re

    low = {i: chr(i + 32) for i in range(65, 91)}
    sets = {}
    for d, t in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(low))
        sets[d] = {tuple(w[k : k + n]) for k in range(max(1, len(w) - n + 1) if w else 0)}
    up = {d: d for d in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            x, y = sets[a], sets[b]
            if x and y and den * min(len(x), len(y)) >= num * max(len(x), len(y)) and den * len(x & y) >= num * len(x | y):
                p, q = sorted((root(a), root(b)))
                up[q] = p
    return [(d, len(sets[d]), root(d)) for d in ids]
