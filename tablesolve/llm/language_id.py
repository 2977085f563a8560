"""Language identification with error-correcting output codes.

Each language has a codeword; each bit is a binary classifier over hashed byte n-grams
that tells the languages with a 1 from those with a 0. A text goes to the language whose
codeword has the least weighted loss against the classifiers' margins; a text whose two
best codewords are close is flagged as ambiguous. All labelled rows of the training part
are counted; what reaches the driver is one count for each language and hashed n-gram.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tablesolve.llm._text import slices, text_bytes

#: Hash buckets of n-grams.
BUCKETS = 1 << 14
#: Codewords of more languages than this are drawn at random instead of listed in full.
FULL_CODE = 7
#: Texts whose best two codewords have a probability ratio under this are ambiguous.
AMBIGUOUS = 1.5


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def _grams(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bucket of each byte trigram, row limits, and whether at least two of its bytes are letters."""
    data, at = text_bytes(column)
    keep = np.full(256, 0x20, np.uint8)
    keep[0x41:0x5B] = np.arange(0x61, 0x7B)
    keep[0x61:0x7B] = np.arange(0x61, 0x7B)
    keep[0x80:] = np.arange(0x80, 0x100)
    low = keep[data].astype(np.uint32)
    if not len(low):
        return np.zeros(0, np.int64), at, np.zeros(0, bool)
    padded = np.concatenate([low, np.full(2, 0x20, np.uint32)])
    one, two = padded[1:-1].copy(), padded[2:].copy()
    # a text's last grams end in spaces, whatever row comes next
    last = at[1:][np.diff(at) > 0] - 1
    one[last] = two[last] = two[np.maximum(last - 1, 0)] = 0x20
    code = (low << np.uint32(16)) | (one << np.uint32(8)) | two
    bucket = ((code * np.uint32(2654435761)) >> np.uint32(18)).astype(np.int64)
    letters = ((low != 0x20).astype(np.int8) + (one != 0x20) + (two != 0x20)) >= 2
    return bucket, at, letters


def _sums(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(values, dtype=np.float64)])
    return total[at[1:]] - total[at[:-1]]


def _count(names: list[str]):
    def run(batches):
        table = np.zeros((len(names), BUCKETS), np.int64)
        for batch in slices(batches):
            bucket, at, good = _grams(batch.column("text"))
            lang = np.array([names.index(x) for x in batch.column("lang").to_pylist()], np.int64)
            row = np.repeat(lang, np.diff(at))
            table += np.bincount(row[good] * BUCKETS + bucket[good], minlength=table.size).reshape(table.shape)
        at = np.flatnonzero(table)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(table.ravel()[at])], ["cell", "n"])

    return run


def codewords(n: int, seed: int = 5) -> np.ndarray:
    """A matrix of -1 and 1 with a row for each language: all splits of few languages, drawn ones of many."""
    if n <= 1:
        return np.ones((n, 1), np.int8)
    if n <= FULL_CODE:
        rest = np.array(list(itertools.product([-1, 1], repeat=n - 1)))[:-1]
        return np.concatenate([np.ones((len(rest), 1)), rest], axis=1).T.astype(np.int8)
    rng = np.random.default_rng(seed)
    bits = 15 * int(np.ceil(np.log2(n)))
    best = max((rng.choice([-1, 1], (n, bits)).astype(np.int8) for _ in range(50)), key=lambda m: min((a != b).sum() for a, b in itertools.combinations(m, 2)))
    return best[:, np.abs(best.sum(axis=0)) < n]


class Model:
    """Weights of the bit classifiers and the codewords of the languages."""

    def __init__(self, names: list[str], counts: np.ndarray):
        self.names, self.code = names, codewords(len(names))
        share = (counts + 0.5) / (counts.sum(axis=1, keepdims=True) + 0.5 * BUCKETS)
        self.weights = np.zeros((BUCKETS, self.code.shape[1]), np.float32)
        self.trust = np.ones(self.code.shape[1])
        for j, bit in enumerate(self.code.T):
            if (bit > 0).all() or (bit < 0).all():
                continue
            w = np.log(share[bit > 0].mean(axis=0)) - np.log(share[bit < 0].mean(axis=0))
            self.weights[:, j] = w
            margin = share @ w * bit  # mean margin of each language on its own side
            self.trust[j] = max(0.05, min(1.0, float(margin.min())))

    def predict(self, column, has_letter: list[bool]) -> tuple[list[str], np.ndarray, np.ndarray]:
        bucket, at, good = _grams(column)
        n = np.maximum(1, _sums(good, at))
        loss = np.zeros((len(at) - 1, len(self.names)))
        for j in range(self.code.shape[1]):
            margin = _sums(np.where(good, self.weights[bucket, j], 0), at) / n
            for k, bit in enumerate(self.code[:, j]):
                loss[:, k] += self.trust[j] * np.logaddexp(0, -4 * bit * margin)
        if not self.names:
            return ["und"] * len(loss), np.zeros(len(loss)), np.ones(len(loss), bool)
        like = np.exp(-(loss - loss.min(axis=1, keepdims=True)) * np.sqrt(n)[:, None] / 4)
        like /= like.sum(axis=1, keepdims=True)
        best = like.argmax(axis=1)
        top = np.sort(like, axis=1)[:, ::-1]
        ambiguous = top[:, 0] < AMBIGUOUS * top[:, 1] if len(self.names) > 1 else np.zeros(len(loss), bool)
        ok = np.array(has_letter, bool)
        return [self.names[b] if o else "und" for b, o in zip(best, ok, strict=True)], np.where(ok, top[:, 0], 0.0), ambiguous | ~ok


def train(docs: DataFrame) -> Model:
    """Counts over every row with a text and a lang outside the held-out quarter."""
    rows = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    names = sorted(r.lang for r in rows.select("lang").distinct().collect())
    counts = np.zeros(len(names) * BUCKETS, np.int64)
    if names:
        cells = rows.select("text", "lang").mapInArrow(_count(names), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toPandas()
        counts[cells["cell"].to_numpy()] = cells["n"].to_numpy()
    return Model(names, counts.reshape(len(names), BUCKETS))


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """The documents with lang_pred, score (0 to 1) and ambiguous.

    ``und`` with score 0 for a null text and for one without a letter, and for every text if
    nothing was learned. Columns of docs that have one of the three names are replaced; all others
    stay as they are. A row is judged by itself, so repeated rows and ids are fine.
    """
    kind = "lang_pred string, score double, ambiguous boolean"
    own = [c.split()[0] for c in kind.split(", ")]
    kept = [f for f in docs.schema.fields if f.name.lower() not in own]

    def run(batches):
        for batch in slices(batches):
            # the last column is the flag, whatever the others are called
            lang, score, unsure = model.predict(batch.column("text"), batch.column(len(kept)).to_pylist())
            columns = [*(batch.column(k) for k in range(len(kept))), pa.array(lang, pa.string()), pa.array(score), pa.array(unsure)]
            yield pa.RecordBatch.from_arrays(columns, [*(f.name for f in kept), *own])

    flag = "letter"
    while flag in {f.name.lower() for f in kept}:
        flag += "_"
    marked = docs.select(*(F.col(f"`{f.name}`") for f in kept), F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)).alias(flag))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept), kind])
    return marked.mapInArrow(run, schema)
