"""Sanitisation of personal data, with terms that reveal it found from corpus statistics.

Addresses, card and phone numbers are found by pattern; each distinct value is a protected
entity. All words of a document are candidate terms of its entities. With p(e) the share of documents that hold the
entity and p(e|t) its share among those that hold the term, a term discloses
log(p(e|t)/p(e)) / log(1/p(e)) of the entity's information, 1 if it gives it away. A term that
was seen with the entity in two or more documents and discloses at least a threshold is
generalised to its first letter, or removed beyond a second threshold, wherever it stands in a
document that holds the entity.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tablesolve.llm._session import cut
from tablesolve.llm._text import Words, slices

KINDS = ["email", "ip", "card", "phone", "term"]
#: Shares of an entity's information from which a term is generalised, and removed.
GENERALISE, REMOVE = 0.8, 0.95
#: Documents in which a term must occur with the entity; of one document, every word seen nowhere else would disclose.
SUPPORT = 2
_PAIRS = 500_000

# The patterns of the base matches.
EMAIL = r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"
IP = r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"
CARD = r"[0-9]([\x20-]?[0-9])+"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
TERM = r"[A-Za-z\x80-\U0010FFFF]+"


def luhn(digits: str) -> bool:
    odd, even = digits[::-2], digits[-2::-2]
    return (sum(map(int, odd)) + sum(sum(divmod(2 * int(d), 10)) for d in even)) % 10 == 0


def _byte(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) <= 3 and int(part or 0) <= 255


def entities(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, stop) of the base matches, by kind and then by place."""
    out = []
    if "@" in text:
        out += [(0, *m.span()) for m in re.finditer(EMAIL, text)]
    out += [(1, *m.span()) for m in re.finditer(IP, text) if all(map(_byte, m[0].split(".")))]
    for m in re.finditer(CARD, text):
        digits = re.sub(r"[\x20-]", "", m[0])
        if 16 <= len(digits) <= 19 and luhn(digits):
            out.append((2, *m.span()))
    if "+" in text:
        out += [(3, *m.span()) for m in re.finditer(PHONE, text) if 8 <= sum(c.isdigit() for c in m[0]) <= 15]
    return out


def _terms(text: str, spans: list[tuple[int, int, int]]) -> list[tuple[str, int, int]]:
    """(term, start, stop) of the words that are in no entity."""
    cover = bytearray(len(text))
    for _, s, e in spans:
        cover[s:e] = b"\x01" * (e - s)
    return [(m[0], *m.span()) for m in re.finditer(TERM, text) if cover.find(1, *m.span()) < 0]


def _codes(terms: list[tuple[str, int, int]]) -> np.ndarray:
    return Words(pa.array([t[0] for t in terms], pa.large_string()), "letters", lower=True).hashes().astype(np.int64)


_FOUND = "doc_id long, base array<struct<kind:int,start:int,stop:int>>, names array<long>"


def _find(batches):
    span = pa.struct([("kind", pa.int32()), ("start", pa.int32()), ("stop", pa.int32())])
    for batch in slices(batches):
        base, names = [], []
        for text in batch.column("text").to_pylist():
            text = text or ""
            spans = entities(text)
            base.append([{"kind": k, "start": s, "stop": e} for k, s, e in spans])
            names.append(sorted({xxhash.xxh64_intdigest(re.sub(r"[^a-z0-9@.]", "", text[s:e].lower()), seed=k) - (1 << 63) for k, s, e in spans}))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(base, pa.list_(span)), pa.array(names, pa.list_(pa.int64()))], ["doc_id", "base", "names"])


def _together(batches):
    """entity, term of each document, once each."""
    for batch in slices(batches):
        for text, names in zip(batch.column("text").to_pylist(), batch.column("names").to_pylist(), strict=True):
            term = np.unique(_codes(_terms(text or "", entities(text or ""))))
            step = max(1, _PAIRS // max(1, len(term)))
            for k in range(0, len(names), step):
                own = np.array(names[k : k + step], np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(own, len(term))), pa.array(np.tile(term, len(own)))], ["entity", "term"])


def _places(batches):
    """doc_id and every occurrence of the terms that are told of its entities."""
    mark = pa.struct([("start", pa.int32()), ("stop", pa.int32()), ("disclosure", pa.float64())])
    for batch in slices(batches):
        out = []
        for text, told in zip(batch.column("text").to_pylist(), batch.column("told").to_pylist(), strict=True):
            most: dict = {}
            for x in told:
                most[x["term"]] = max(most.get(x["term"], 0.0), x["disclosure"])
            terms = _terms(text or "", entities(text or ""))
            out.append([{"start": a, "stop": b, "disclosure": most[c]} for (_, a, b), c in zip(terms, _codes(terms).tolist(), strict=True) if c in most])
        yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(out, pa.list_(mark))], ["doc_id", "terms"])


def _frequency(batches):
    """Documents of each term, added up within the partition as far as memory is bounded."""
    held: list[tuple[np.ndarray, np.ndarray]] = []

    def merged() -> pa.RecordBatch:
        term, n = (np.concatenate(x) for x in zip(*held, strict=True))
        order = np.argsort(term)
        term = term[order]
        start = np.flatnonzero(np.concatenate([[True], term[1:] != term[:-1]]))
        out = term[start], np.add.reduceat(n[order], start)
        held.clear()
        held.append(out)
        return pa.RecordBatch.from_arrays([pa.array(out[0].astype(np.int64)), pa.array(out[1])], ["term", "n"])

    for batch in slices(batches):
        words = Words(batch.column("text"), "letters", lower=True)
        h, row = words.hashes(), words.row
        if not len(h):
            continue
        order = np.argsort(h, kind="stable")
        h, row = h[order], row[order]
        fresh = np.concatenate([[True], h[1:] != h[:-1]])
        once = (fresh | np.concatenate([[True], row[1:] != row[:-1]])).astype(np.int64)
        start = np.flatnonzero(fresh)
        held.append((h[start], np.add.reduceat(once, start)))
        if sum(len(t) for t, _ in held) > 1_000_000:
            yield merged()
            held.clear()
    if held:
        yield merged()


def disclosing(docs: DataFrame, found: DataFrame) -> DataFrame:
    """entity, term, disclosure of the pairs at or over the lower threshold.

    Counted over all documents; an entity that every document holds has nothing to disclose.
    """
    total = F.lit(float(max(1, found.count())))
    names = found.select("doc_id", F.explode("names").alias("entity"))
    # one document's entity has no pair with enough support
    holds = names.groupBy("entity").agg(F.count(F.lit(1)).alias("n_entity")).filter((F.col("n_entity") >= SUPPORT) & (F.col("n_entity") < total))
    own = names.join(holds, "entity").groupBy("doc_id").agg(F.collect_list("entity").alias("names"))
    pairs = docs.join(own, "doc_id").select("text", "names").mapInArrow(_together, "entity long, term long")
    pairs = pairs.groupBy("entity", "term").agg(F.count(F.lit(1)).alias("both")).filter(F.col("both") >= SUPPORT)
    term = docs.select("text").mapInArrow(_frequency, "term long, n long").groupBy("term").agg(F.sum("n").alias("n_term"))
    known = pairs.join(holds, "entity").join(term, "term")
    given = F.least(F.lit(1.0), F.col("both") / F.greatest("n_term", "both"))
    share = 1 - F.log(given) / F.log(F.col("n_entity") / total)
    return known.select("entity", "term", share.alias("disclosure")).filter(F.col("disclosure") >= GENERALISE)


def scan(docs: DataFrame, spark: SparkSession) -> DataFrame:
    """doc_id, base and terms (start, stop, disclosure) for each document.

    A null text is an empty one; an empty table gives no rows; doc_id is unique; further columns
    are ignored. Terms are only touched in documents that hold the entity they reveal.
    """
    docs = docs.select("doc_id", "text")
    found = cut(docs.mapInArrow(_find, _FOUND), spark)
    told = disclosing(docs, found)
    told = told.groupBy("entity").agg(F.collect_list(F.struct("term", "disclosure")).alias("told"))
    names = found.select("doc_id", F.explode("names").alias("entity"))
    told = names.join(told, "entity").groupBy("doc_id").agg(F.flatten(F.collect_list("told")).alias("told"))
    hits = docs.join(told, "doc_id").mapInArrow(_places, "doc_id long, terms array<struct<start:int,stop:int,disclosure:double>>")
    none = F.array().cast("array<struct<start:int,stop:int,disclosure:double>>")
    return found.select("doc_id", "base").join(hits, "doc_id", "left").withColumn("terms", F.coalesce("terms", none))


def _cleaned(batches):
    for batch in batches:
        out = []
        for text, base, terms in zip(*(batch.column(c).to_pylist() for c in ("text", "base", "terms")), strict=True):
            marks = [(s["start"], s["stop"], f"[{KINDS[s['kind']].upper()}]") for s in base or ()]
            marks += [(t["start"], t["stop"], "" if t["disclosure"] >= REMOVE else (text or "")[t["start"]][:1] + "*") for t in terms or ()]
            parts, done = [], 0
            for s, e, put in sorted(marks):
                if s >= done:
                    parts += [(text or "")[done:s], put]
                    done = e
            out.append(None if text is None else "".join(parts) + text[done:])
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out, pa.string())], ["doc_id", "text"])


def sanitise(docs: DataFrame, spark: SparkSession) -> DataFrame:
    """doc_id and the text with entities masked and disclosing terms generalised or removed."""
    joined = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(scan(docs, spark), "doc_id", "left")
    return joined.mapInArrow(_cleaned, "doc_id long, text string")


def report(found: DataFrame) -> DataFrame:
    """The digest columns of ``scan``'s rows."""
    names = F.array(*map(F.lit, KINDS))
    base = F.transform("base", lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["stop"].cast("string")))
    terms = F.transform("terms", lambda s: F.concat_ws(":", F.lit("term"), s["start"].cast("string"), s["stop"].cast("string")))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    return found.select(
        "doc_id",
        *map(count, range(4)),
        F.sha2(F.array_join(base, ",").cast("binary"), 256).alias("base_sha256"),
        F.array_join(F.concat(base, terms), ",").alias("spans"),
        F.size("terms").cast("long").alias("n_terms"),
    )


def brute_force(docs: list[tuple]) -> list[tuple]:
    """Base counts and digest, and the number of disclosing terms, by plain counting, for tests."""
    import math
    from collections import Counter

    fold = {i: chr(i + 32) for i in range(65, 91)}
    spans = {d: entities(t or "") for d, t in docs}
    words = {d: {w.translate(fold) for w in re.findall(TERM, t or "")} for d, t in docs}
    frequency = Counter(w for own in words.values() for w in own)
    near, holds = {}, {}
    for d, t in docs:
        for name in {(k, re.sub(r"[^a-z0-9@.]", "", t[s:e].lower())) for k, s, e in spans[d]}:
            holds.setdefault(name, set()).add(d)
            for w, a, b in _terms(t or "", spans[d]):
                near.setdefault((name, w.translate(fold)), set()).add((d, a, b))
    hits: dict = {d: set() for d in spans}
    for (name, w), spots in near.items():
        both = len({d for d, _, _ in spots})
        n = len(holds[name])
        if both < SUPPORT:
            continue
        n_term = max(both, frequency[w])
        if both >= SUPPORT and n < len(docs) and 1 - math.log(min(1, both / n_term)) / math.log(n / len(docs)) >= GENERALISE:
            for d, a, b in spots:
                hits[d].add((a, b))
    out = []
    for d, own in spans.items():
        said = ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in own)
        out.append((d, *(sum(k == i for k, _, _ in own) for i in range(4)), hashlib.sha256(said.encode()).hexdigest(), len(hits[d])))
    return out
