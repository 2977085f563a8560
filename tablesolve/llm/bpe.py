"""BPE encoding and decoding by tree concatenation.

A text is cut where an added token stands, and what lies between is normalised as a whole. Such a
stretch is cut into leaves of LEAF characters wherever they fall, the leaves are encoded side by
side, and neighbours are joined in a tree: a window around each join is encoded again, and
grows until it shares a token with either side. Every pair of neighbouring tokens of the joined
sequence then stands side by side in some encoding made by the library, which makes the sequence
the encoding of the whole. Stretches up to a leaf are one leaf and have no joins.

The library's splits are found from left to right and depend on what follows alone, except that an
apostrophe may begin a split or belong to the signs before it; so no leaf and no window begins
with an apostrophe before a letter. Vocabularies must drop spaces and split there, which is checked; so
a leaf is encoded as its words, and a worker keeps the library's ids of short words.
"""

from __future__ import annotations

import bisect
import functools
import hashlib
import itertools
import os
import re
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from tablesolve.llm._text import slices, take_ranges

#: Characters of a leaf.
LEAF = 1 << 10
#: Characters on either side of a join in the first window.
WINDOW = 16
#: Leaves that are encoded at once, and words that the library encodes at once.
BATCH, WORDS = 128, 32
#: Words whose ids a worker keeps, and the characters of the longest of them.
KEPT, SHORT = 1 << 19, 48


class Leaf:
    """The tokens of a leaf as those of its words; where they stand is found when asked for."""

    def __init__(self, text: str, known: list[bytes], library):
        self.text, self.known, self.library = text, known, library
        self.ids = np.frombuffer(b"".join(known), np.uint32)

    def token(self, at: int) -> tuple[int, int] | None:
        """The first token that begins at a character, and the character at which it ends."""
        begin, end = self.text.rfind(" ", 0, at + 1) + 1, self.text.find(" ", at)
        limits = self.library.encode(self.text[begin : end if end >= 0 else len(self.text)], add_special_tokens=False).offsets
        for i, (x, y) in enumerate(limits):
            if begin + x == at:
                return sum(map(len, self.known[: self.text.count(" ", 0, begin)])) // 4 + i, begin + y
        return None


class Window:
    """The tokens of a window around a join."""

    def __init__(self, ids: list[int], limits: list[tuple[int, int]]):
        self.ids, self.limits = np.array(ids, np.uint32), limits

    def token(self, at: int) -> tuple[int, int] | None:
        i = bisect.bisect_left(self.limits, (at, 0))
        return (i, self.limits[i][1]) if i < len(self.limits) and self.limits[i][0] == at else None


class Piece(NamedTuple):
    """The tokens first..last of an encoding whose text begins at base; none of them begins before begin."""

    begin: int
    base: int
    made: Leaf | Window
    first: int
    last: int

    @property
    def ids(self) -> np.ndarray:
        return self.made.ids[self.first : self.last]


class Node(NamedTuple):
    """The characters lo..hi of a stretch and the pieces of their encoding."""

    lo: int
    hi: int
    pieces: list[Piece]


class TreeEncoder:
    def __init__(self, path: str, leaf: int = LEAF, window: int = WINDOW):
        from tokenizers import Tokenizer, normalizers

        self.path, self.leaf, self.window = path, leaf, window
        self.library = tok = Tokenizer.from_file(path)
        tok.no_truncation()
        tok.no_padding()
        self.normalise = (lambda s, f=tok.normalizer: f.normalize_str(s)) if tok.normalizer else (lambda s: s)
        added = [(t.content, i) for i, t in tok.get_added_tokens_decoder().items()]
        self.special = dict(added)
        self.marks = re.compile("|".join(re.escape(x) for x, _ in sorted(added, key=lambda t: -len(t[0])))) if added else None
        tokens = [tok.id_to_token(i) or "" for i in range(max(tok.get_vocab().values()) + 1)]
        self.joined = tok.decoder is None and tok.decode([0, 1, 0], skip_special_tokens=False) == " ".join(tokens[i] for i in (0, 1, 0))
        self.token_at = np.cumsum([0, *(len(t.encode()) + 1 for t in tokens)])
        self.token_bytes = np.frombuffer("".join(t + " " for t in tokens).encode(), np.uint8)
        # from here on it encodes parts of normalised text
        tok.normalizer = normalizers.Sequence([])
        tok.encode_special_tokens = True
        one, other, *spaced = (tok.encode(x, add_special_tokens=False).ids for x in ("a", "b", "a b", " a  b "))
        if any(x != one + other for x in spaced):
            raise ValueError("the vocabulary joins white space with words")
        self.kept: dict[str, bytes] = {}

    def encode(self, column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of all texts one after another, the texts' limits among them, and each text's joins."""
        stretches: list[str] = []
        parts: list[tuple[int, int]] = []  # text, and the added token or -1 for the next stretch
        for k, text in enumerate(column.to_pylist()):
            text, done = text or "", 0
            for m in self.marks.finditer(text) if self.marks else ():
                stretches.append(self.normalise(text[done : m.start()]))
                parts += [(k, -1), (k, self.special[m[0]])]
                done = m.end()
            stretches.append(self.normalise(text[done:]))
            parts.append((k, -1))
        coded = self._stretches(stretches)
        size, joins = np.zeros(len(column), np.int64), np.zeros(len(column), np.int64)
        out = [np.zeros(0, np.uint32)]
        for k, code in parts:
            ids, n = next(coded) if code < 0 else (np.array([code], np.uint32), 0)
            out.append(ids)
            size[k] += len(ids)
            joins[k] += n
        return np.concatenate(out), np.concatenate([[0], np.cumsum(size)]), joins

    def _cut(self, text: str, at: int) -> int:
        """A place at which a part may begin, at most one before the given one."""
        return at - (text[at : at + 1] == "'" and text[at + 1 : at + 2].isalpha()) if at else 0

    def _leaves(self, texts: list[str]) -> list[Leaf]:
        cut = [t.split(" ") for t in texts]
        if len(self.kept) > KEPT:
            self.kept.clear()
        new = list(set().union(*cut).difference(self.kept))
        for group in _batches(new, WORDS):
            made = self.library.encode(" ".join(group), add_special_tokens=False)
            begin = list(itertools.accumulate([len(w) + 1 for w in group], initial=0))
            place = np.searchsorted([x for x, _ in made.offsets], begin).tolist()
            ids = np.array(made.ids, np.uint32).tobytes()
            self.kept.update(zip(group, [ids[4 * i : 4 * j] for i, j in itertools.pairwise(place)], strict=True))
        out = [Leaf(t, [self.kept[w] for w in words], self.library) for t, words in zip(texts, cut, strict=True)]
        for w in new:
            if len(w) > SHORT:
                del self.kept[w]
        return out

    def _stretches(self, texts: list[str]):
        """Ids and number of joins of each stretch, in order."""
        cuts = [[0, *(self._cut(t, a) for a in range(self.leaf, len(t), self.leaf)), len(t)] for t in texts]
        leaves = ((k, a, b) for k, own in enumerate(cuts) for a, b in itertools.pairwise(own))
        nodes: list[Node] = []
        for group in _batches(leaves, BATCH):
            for (k, a, b), made in zip(group, self._leaves([texts[k][a:b] for k, a, b in group]), strict=True):
                if a == 0 and b == len(texts[k]):
                    yield made.ids, 0
                    continue
                nodes.append(Node(a, b, _pieces(made, a, a, 0, len(made.ids))))
                if b == len(texts[k]):
                    whole = self._tree(texts[k], nodes)
                    yield np.concatenate([np.zeros(0, np.uint32), *(p.ids for p in whole.pieces)]), len(cuts[k]) - 2
                    nodes = []

    def _tree(self, text: str, nodes: list[Node]) -> Node:
        while len(nodes) > 1:
            nodes = [self._join(text, *nodes[k : k + 2]) if k + 1 < len(nodes) else nodes[k] for k in range(0, len(nodes), 2)]
        return nodes[0]

    def _join(self, text: str, left: Node, right: Node) -> Node:
        at, reach = right.lo, self.window
        while True:
            a, b = max(left.lo, self._cut(text, max(left.lo, at - reach))), min(right.hi, at + reach)
            mid = self.library.encode(text[a:b], add_special_tokens=False)
            limits, ids = mid.offsets, mid.ids
            # the first token of the left half, and the last of the right one, that the window has too
            own = [(j, a + x, a + y) for j, (x, y) in enumerate(limits) if j == 0 or limits[j - 1][1] <= x]
            head = (left.pieces[:0], 0) if a == left.lo else None
            tail = (right.pieces[:0], len(ids)) if b == right.hi else None
            for j, x, y in own if head is None else ():
                if a < x < at and (found := _same(left.pieces, x, y, ids[j])):
                    k, i = found
                    head = ([*left.pieces[:k], left.pieces[k]._replace(last=i)], j)
                    break
            for j, x, y in reversed(own) if tail is None else ():
                if at < x < b and (found := _same(right.pieces, x, y, ids[j])):
                    k, i = found
                    tail = ([right.pieces[k]._replace(begin=x, first=i), *right.pieces[k + 1 :]], j)
                    break
            if head and tail and head[1] <= tail[1]:
                middle = _pieces(Window(ids, limits), a + limits[head[1]][0], a, head[1], tail[1]) if head[1] < tail[1] else []
                return Node(left.lo, right.hi, [*head[0], *middle, *tail[0]])
            reach *= 2

    def decode(self, ids: np.ndarray, at: np.ndarray) -> list[bytes]:
        """The library's decoding of each text's ids; without a decoder it is tokens and spaces."""
        if not self.joined:
            return [self.library.decode(ids[a:b].tolist(), skip_special_tokens=False).encode() for a, b in zip(at[:-1], at[1:], strict=True)]
        data, limit = take_ranges(self.token_bytes, self.token_at[ids], self.token_at[ids.astype(np.int64) + 1])
        view, limit = data.tobytes(), limit[at]
        return [view[a : max(a, b - 1)] for a, b in zip(limit[:-1], limit[1:], strict=True)]


def _pieces(made: Leaf | Window, begin: int, base: int, first: int, last: int) -> list[Piece]:
    return [Piece(begin, base, made, first, last)] if last > first else []


def _same(pieces: list[Piece], start: int, end: int, code: int) -> tuple[int, int] | None:
    """The piece, and the place in its encoding, of the token that stands for the characters start..end."""
    k = bisect.bisect_right(pieces, start, key=lambda p: p.begin) - 1
    if k < 0:
        return None
    p = pieces[k]
    found = p.made.token(start - p.base)
    if found is None:
        return None
    i, stop = found
    return (k, i) if p.first <= i < p.last and stop == end - p.base and p.made.ids[i] == code else None


def _batches(rows, n: int):
    group = []
    for row in rows:
        group.append(row)
        if len(group) == n:
            yield group
            group = []
    if group:
        yield group


@functools.lru_cache(maxsize=1)
def _coder(path: str) -> TreeEncoder:
    """One a worker, which keeps it from task to task."""
    return TreeEncoder(path)


def _coded(path: str, digest: bool):
    def run(batches):
        # tasks run side by side already: threads of the library beside them only wait for each other
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        coder = _coder(path)
        for batch in slices(batches):
            ids, at, joins = coder.encode(batch.column("text"))
            doc, size = batch.column("doc_id").cast(pa.int64()), pa.array(np.diff(at))
            if digest:
                raw = [ids[a:b].astype("<u4").tobytes() for a, b in zip(at[:-1], at[1:], strict=True)]
                sha = [pa.array([hashlib.sha256(x).hexdigest() for x in xs], pa.string()) for xs in (raw, coder.decode(ids, at))]
                yield pa.RecordBatch.from_arrays([doc, size, *sha, pa.array(joins)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "n_joins"])
            else:
                yield pa.RecordBatch.from_arrays([doc, size, pa.ListArray.from_arrays(at.astype(np.int32), ids.astype(np.int32))], ["doc_id", "n_tokens", "ids"])

    return run


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids for each document; a null text is an empty one and has no ids."""
    return docs.select("doc_id", "text").mapInArrow(_coded(path, False), "doc_id long, n_tokens long, ids array<int>")


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, the digests of the ids and of the decoded text, and n_joins, the joins of its tree.

    A null text is an empty one; repeated rows and ids give a row each; an empty table gives none;
    further columns are ignored.
    """
    return docs.select("doc_id", "text").mapInArrow(_coded(path, True), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, n_joins long")


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from tablesolve import _tokenizer_assets

    return _tokenizer_assets.path(name)
