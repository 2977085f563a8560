"""The corpus operators against brute force, on fixtures with the hard cases and on the small table."""

from __future__ import annotations

import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest
from conftest import SF, SMALL, same_rows
from pyspark.sql import functions as F

from tablesolve.llm import bpe, decontaminate, exact_dedup, language_id, line_dedup, ngram_join, pii, queries, secret_scan, substring_dedup, url_filter
from tablesolve.llm._fm import FMIndex

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rank_ int, norm string"


def frame(spark, rows, parts=3):
    """Documents with further columns whose names the operators use themselves."""
    full = [(d, t, "en", "s", 0 if t is None else len(t), 1, "x") for d, t in rows]
    return spark.createDataFrame(full, SCHEMA).repartition(parts)


@pytest.fixture(scope="session")
def docs(spark):
    rows = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").collect()
    return [tuple(r) for r in rows]


@pytest.fixture(scope="session")
def hard():
    """Nulls, blanks, short and very long texts, ties and repeated texts."""
    rng = random.Random(5)
    words = lambda n: " ".join(f"w{rng.randrange(3000)}" for _ in range(n))
    passage = words(60)
    out = [(0, None), (1, ""), (2, " \n\t"), (3, "one two"), (4, "One  two"), (5, "a " * 300), (6, "a " * 200), (7, passage), (8, passage), (9, passage.replace(" ", "\n"))]
    out += [(10, words(20_000)), (11, "x" * 50_000)]
    for k in range(40):
        own = passage.split()
        own[rng.randrange(60)] = f"y{k}"
        out.append((100 - k, f"{words(5)} {' '.join(own)}"))
    return out


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_queries_equal_sql(spark, duck, name):
    same_rows(queries.queries()[name](spark, SF), duck, queries.oracle_sql()[name])


def test_secret_scan(spark, docs, hard):
    more = [(10**6, "token=token:abcdefghijklmnop PassWord : 'AAAABBBBCCCCDDDD.='"), (10**6 + 1, "é secret=token:abcdefghijklmnop AKIAAKIA1 AKIA" + "A" * 20)]
    rows = docs + [(10**5 + d, t) for d, t in hard] + more
    got = sorted(tuple(r)[:5] for r in secret_scan.scan_secrets(frame(spark, rows), spark).collect())
    assert got == sorted((d, *secret_scan.brute_force(t)) for d, t in rows)


def test_secret_battery_tells_random_from_structured(spark):
    rng = random.Random(1)
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    secret = ["".join(rng.choice(alphabet) for _ in range(44)) for _ in range(60)]
    plain = ["".join(rng.choice(["ation", "ment", "able", "inter"]) for _ in range(9))[:44].ljust(44, "e") for _ in range(300)]
    version = ["release1release1release1release1release1aaaa"[:44] for _ in range(20)]
    rows = [(k, f"see {t} here") for k, t in enumerate(secret + plain + version)]
    found = {r.doc_id for r in secret_scan.scan_secrets(frame(spark, rows), spark).filter("n_random > 0").collect()}
    assert len(found & set(range(60))) >= 50
    assert not found - set(range(60))


def test_long_random_keys_without_decoys(spark):
    rng = random.Random(4)
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
    rows = [(k, "see " + "".join(rng.choice(alphabet) for _ in range(63)) + "7 here") for k in range(10)]
    rows += [(100 + k, f"see {t} here") for k, t in enumerate(["release1" * 8, "module/version12/module/version13/module/version14/module/version15"])]
    found = {r.doc_id for r in secret_scan.scan_secrets(frame(spark, rows), spark).filter("n_random > 0").collect()}
    assert len(found) >= 9 and not found & {100, 101}
    assert secret_scan.scan_secrets(frame(spark, rows[:1]), spark).first().n_random == 1


def test_random_keys_without_digits(spark):
    rng = random.Random(6)
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
    keys = ["".join(rng.choice(a) for _ in range(n)) for a, n in ((letters, 24), (letters, 44), (letters[26:], 64), (letters + "+/", 44)) for _ in range(10)]
    plain = ["internationalizationconfigurationenvironmentmanagement", "ApplicationServerConnectionHandlerFactoryBuilder", "docs/general/information/about/the/university/community"] * 4
    rows = [(k, f"see {t} here") for k, t in enumerate(keys + plain)]
    found = {r.doc_id for r in secret_scan.scan_secrets(frame(spark, rows), spark).filter("n_random > 0").collect()}
    print([len(found & set(range(k, k + 10))) for k in range(0, 40, 10)])
    assert len(found & set(range(40))) >= 34 and not found - set(range(40))


def test_pii(spark, docs, hard):
    more = [(10**6, "x 1.2.3.4 999.1.1.1 4111 1111 1111 1111 +1 (988) 555-2485 a@b.c+d@e.fg 0000000000001.2.3.4")]
    more += [(10**6 + k, "common, zebracorn ann@x.example.com") for k in range(1, 4)]
    more += [(2 * 10**6 + k, "a common word") for k in range(60)]
    rows = docs + [(10**5 + d, t) for d, t in hard] + more
    found = pii.scan(frame(spark, rows), spark)
    got = sorted((r[0], *r[1:6], r.n_terms) for r in pii.report(found).collect())
    assert got == sorted(pii.brute_force(rows))
    clean = {r.doc_id: r.text for r in pii.sanitise(frame(spark, rows), spark).filter("doc_id > 1000000").collect()}
    assert clean[10**6 + 1] == "common,  [EMAIL]"


def test_pii_far_and_repeated_terms(spark):
    gap = "some common word " * 40
    rows = [(k, f"Zebracorn ann@x.example.com {gap}Zebracorn {gap}李小 Bo") for k in range(3)] + [(10 + k, gap) for k in range(60)]
    clean = {r.doc_id: r.text for r in pii.sanitise(frame(spark, rows), spark).collect()}
    assert clean[0] == f" [EMAIL] {gap} {gap} " and clean[10] == gap
    got = sorted((r[0], *r[1:6], r.n_terms) for r in pii.report(pii.scan(frame(spark, rows), spark)).collect())
    assert got == sorted(pii.brute_force(rows))


def test_substring_dedup(spark, docs, hard):
    for rows in (hard, docs):
        got = sorted(map(tuple, substring_dedup.remove_repeats(frame(spark, rows), spark).collect()))
        assert got == sorted(substring_dedup.brute_force(rows))


def test_substring_dedup_of_repeated_rows(spark):
    long = " ".join(f"w{k}" for k in range(30))
    rows = [(1, "a b c"), (1, "a b c"), (2, long), (2, long), (2, "x " + long), (3, long), (3, long)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for own in (df.repartition(2), df.coalesce(1), spark.createDataFrame(df.rdd.coalesce(2), df.schema)):
        got = sorted((r.doc_id, r.n_words, r.n_removed) for r in substring_dedup.remove_repeats(own, spark).collect())
        assert got == [(1, 3, 0), (1, 3, 0), (2, 30, 0), (2, 30, 0), (2, 31, 0), (3, 30, 30), (3, 30, 30)]


def test_substring_text(spark, hard):
    kept = {r.doc_id: r.kept for r in substring_dedup.remove_repeats(frame(spark, hard), spark, with_text=True).collect()}
    want = {r[0]: r[3] for r in substring_dedup.brute_force(hard)}
    assert {d: hashlib.sha256(t.encode()).hexdigest() for d, t in kept.items()} == want


@pytest.mark.parametrize("sizes", [{}, {"leaf": 64, "window": 4}, {"leaf": 7, "window": 1}])
def test_bpe_equals_library(sizes):
    from tokenizers import Tokenizer

    rng = random.Random(2)
    letters, odd = "abcdefghijklmnopqrstuvwxyzABC", "'sé.ß1İJ̌Σ<|>中日🙂́ǅ-_ "
    texts = ["", " ", "a<|endoftext|>b <|startoftext|>", "<|ENDOFTEXT|>x", "ΑΣ ΟΔΟΣ.", "don't it's 12,3  x y", "ab" * 4000, "é" * 5000, "🙂" * 2000, "'s" * 3000]
    texts += ["".join(rng.choice(letters) for _ in range(n)) for n in (300, 9000)] + ["".join(rng.choice(letters + odd * 2) for _ in range(n)) for n in (300, 9000)]
    library = Tokenizer.from_file(bpe.vocabulary_path())
    coder = bpe.TreeEncoder(bpe.vocabulary_path(), **sizes)
    ids, at, joins = coder.encode(pa.array(texts))
    assert joins.sum() > 0
    for text, a, b, decoded in zip(texts, at[:-1], at[1:], coder.decode(ids, at), strict=True):
        want = library.encode(text, add_special_tokens=False).ids
        assert ids[a:b].tolist() == want
        assert decoded.decode() == library.decode(want, skip_special_tokens=False)


def test_bpe_tree_on_every_cut(spark, docs):
    """Leaves of few characters, so that joins fall on every kind of place of real and of odd texts."""
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe.vocabulary_path())
    rng = random.Random(7)
    texts = [t[:3000] for _, t in docs[:40] if t]
    texts += ["".join(rng.choice(["'", "'s", "'re", "'ll", "st", "!", "''", " ", "x", "7", "é", "lla", "\n"]) for _ in range(400)) for _ in range(60)]
    want = [library.encode(t, add_special_tokens=False).ids for t in texts]
    for leaf, window in ((5, 1), (11, 2), (16, 3), (33, 8)):
        ids, at, joins = bpe.TreeEncoder(bpe.vocabulary_path(), leaf, window).encode(pa.array(texts))
        assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:], strict=True)] == want
        assert joins.sum() > sum(map(len, texts)) // leaf // 2


def test_bpe_refuses_vocabularies_that_join_white_space(tmp_path):
    from tokenizers import Tokenizer, models

    path = str(tmp_path / "joins.json")
    Tokenizer(models.BPE(vocab={"a": 0, "b": 1, " ": 2}, merges=[])).save(path)
    with pytest.raises(ValueError, match="white space"):
        bpe.TreeEncoder(path)


def test_bpe_query(spark, docs, hard):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe.vocabulary_path())
    rows = docs[:50] + [(10**5 + d, t) for d, t in hard]
    rows += [(10**6, docs[3][1]), (10**6, docs[3][1])]
    found = [tuple(r) for r in bpe.round_trip(frame(spark, rows), bpe.vocabulary_path()).collect()]
    assert all(j == 0 or n > 0 for _, n, _, _, j in found) and sum(j > 0 for *_, j in found) >= 20
    got = sorted(r[:4] for r in found)
    want = []
    for d, t in rows:
        ids = library.encode(t or "", add_special_tokens=False).ids
        want.append((d, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
    assert got == sorted(want)


@pytest.mark.parametrize("most", [decontaminate.BLOCK_BYTES, 2000])
def test_decontamination(spark, docs, hard, most, monkeypatch):
    items = [tuple(r) for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").select("item_id", "text").collect()]
    items += [(901, None), (902, ""), (903, "ONE two"), (904, "w1 w2 w3")]
    rows = docs + [(10**5 + d, t) for d, t in hard]
    bench = spark.createDataFrame(items, "item_id long, text string")
    blocks = decontaminate.blocks
    monkeypatch.setattr(decontaminate, "blocks", lambda b, w=10: blocks(b, w, most))
    got = sorted(map(tuple, decontaminate.report(decontaminate.contamination(frame(spark, rows), bench, spark)).collect()))
    assert got == sorted(decontaminate.brute_force(rows, items))


@pytest.mark.parametrize("most", [1 << 20, 1])
def test_removal_does_not_depend_on_blocks(spark, most, monkeypatch):
    """Two items whose spans overlap, in one block and in one each."""
    monkeypatch.setattr(decontaminate, "blocks", lambda b, window, f=decontaminate.blocks: f(b, window, most))
    word = [f"w{k}" for k in range(1, 26)]
    items = spark.createDataFrame([("a", " ".join(word[:12])), ("b", " ".join(word[7:20]))], "item_id string, text string")
    df = frame(spark, [(1, " ".join(["before", *word[:20], "after"])), (1, " ".join(word[20:])), (2, None)])
    got = sorted((r.doc_id, " ".join((r.text or "null").split())) for r in decontaminate.decontaminate(df, items, spark).collect())
    assert got == [(1, "before after"), (1, " ".join(word[20:])), (2, "null")]


def test_decontaminated_texts_are_clean(spark, docs):
    bench = spark.read.parquet(f"{SMALL}/benchmark.parquet")
    items = [tuple(r) for r in bench.select("item_id", "text").collect()]
    out = [(r.doc_id, r.text) for r in decontaminate.decontaminate(frame(spark, docs), bench, spark).collect()]
    assert not any(r[5] for r in decontaminate.brute_force(out, items))
    hit = {r[0] for r in decontaminate.brute_force(docs, items) if r[5]}
    assert hit and {d: t for d, t in out if d not in hit} == {d: t for d, t in docs if d not in hit}


def test_index_finds_every_occurrence():
    rng = np.random.default_rng(4)
    seq = rng.integers(0, 5, 400)
    index = FMIndex(seq, 5)
    for n in (1, 2, 3, 6):
        patterns = np.unique(np.lib.stride_tricks.sliding_window_view(seq, n), axis=0)
        patterns = patterns[(patterns > 0).all(axis=1)]
        lo, hi = index.search(patterns)
        for p, a, b in zip(patterns, lo, hi, strict=True):
            want = [k for k in range(len(seq) - n + 1) if (seq[k : k + n] == p).all()]
            assert sorted(index.locate(np.arange(a, b))) == want


def test_suffixes_in_order():
    """Also where stretches repeat, so that it takes several rounds; only suffixes that are not told apart yet are sorted again."""
    from tablesolve.llm import _fm

    rng = np.random.default_rng(6)
    for n in (1, 2, 7, 60, 300):
        for sigma in (1, 2, 4, 90):
            seq = rng.integers(0, sigma, n)
            seq[n // 2 : n // 2 + n // 3] = seq[: n // 3]
            gaps = np.cumsum(seq == 0)
            own = [[(0, gaps[k]) if x == 0 else (1, x) for k, x in enumerate(seq)][j:] for j in range(n)]
            assert _fm.suffix_order(seq).tolist() == sorted(range(n), key=own.__getitem__)
    code, first = substring_dedup.classes(np.array([9, 4, 9, 7, 4], np.uint64))
    assert code.tolist() == [0, 1, 0, 2, 1] and first.tolist() == [0, 1, 3]


def test_substring_search_hashes_a_shard_once(monkeypatch):
    calls, hashes = [], substring_dedup.Words.hashes
    docs = pa.RecordBatch.from_pydict({"doc_id": [1, 2], "text": ["a b c d e f g h i j k l m n", "x a b c d e f g h i j k l m n"]})
    dealt = list(substring_dedup._spread(13, 1)(iter([docs])))
    monkeypatch.setattr(substring_dedup.Words, "hashes", lambda self: calls.append(1) or hashes(self))
    assert sum(b.num_rows for b in substring_dedup._search(13)(iter(dealt))) == 1
    assert len(calls) == 1


def test_language_id_on_held_out_rows(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = queries.op6_language_id(spark, SF).join(docs.select("doc_id", "lang"), "doc_id")
    right = out.filter("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double"))).first()[0]
    assert right > 0.97


def test_language_id_edges(spark):
    rows = [(0, None), (1, ""), (2, "123 !?"), (3, "der die das und ist nicht"), (4, "the of and to in is that")] + [(10 + k, "der die das und ist nicht ein" if k % 2 else "the of and to in is that it") for k in range(40)]
    df = spark.createDataFrame([(d, t, "de" if t and "der" in t else "en" if t and "the" in t else None) for d, t in rows], "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in language_id.identify(df.select("doc_id", "text"), language_id.train(df)).collect()}
    assert [got[k].lang_pred for k in range(5)] == ["und", "und", "und", "de", "en"]
    assert got[0].score == 0 and 0 <= got[3].score <= 1
    none = language_id.identify(df.select("doc_id", "text"), language_id.train(df.limit(0)))
    assert {r.lang_pred for r in none.collect()} == {"und"}


def test_language_id_columns_that_clash(spark, docs):
    df = frame(spark, docs[:30]).withColumn("has_letter_", F.lit(1)).withColumn("score", F.lit("s")).withColumn("Lang_Pred", F.lit(2)).withColumn("letter", F.lit(3)).withColumn("letter_", F.lit(4))
    out = language_id.identify(df, language_id.train(df))
    assert out.columns == ["doc_id", "text", "lang", "source", "n_chars", "rank_", "norm", "has_letter_", "letter", "letter_", "lang_pred", "score", "ambiguous"]
    rows = out.collect()
    assert len(rows) == 30 and all(r.has_letter_ == 1 and r.letter == 3 and r.letter_ == 4 and 0 <= r.score <= 1 for r in rows)


def test_language_id_equals_plain_reference(spark, docs):
    """Counts, weights and decoding again in plain Python, from the text's bytes."""
    import math

    df = frame(spark, docs[:80]).withColumn("lang", F.element_at(F.array(F.lit("en"), F.lit("fr"), F.lit("de")), (F.col("doc_id") % 3 + 1).cast("int")))
    rows = df.select("doc_id", "text", "lang").collect()

    def grams(text):
        low = bytes(b + 32 if 65 <= b <= 90 else b if b >= 128 or 97 <= b <= 122 else 32 for b in (text or "").encode())
        low += b"  "
        three = [low[k : k + 3] for k in range(len(low) - 2)]
        return [((int.from_bytes(g, "big") * 2654435761) & 0xFFFFFFFF) >> 18 for g in three if sum(b != 32 for b in g) >= 2]

    import zlib

    names = ["de", "en", "fr"]
    count = {n: [0] * language_id.BUCKETS for n in names}
    for r in rows:
        if r.text is not None and zlib.crc32(str(r.doc_id).encode()) % 4 != 2:
            for g in grams(r.text):
                count[r.lang][g] += 1
    total = {n: sum(count[n]) + 0.5 * language_id.BUCKETS for n in names}
    share = {n: [(c + 0.5) / total[n] for c in count[n]] for n in names}
    code = language_id.codewords(3)
    bits = []
    for j in range(code.shape[1]):
        pro, con = ([n for n, c in zip(names, code[:, j]) if c == side] for side in (1, -1))
        w = [math.log(sum(share[n][g] for n in pro) / len(pro)) - math.log(sum(share[n][g] for n in con) / len(con)) for g in range(language_id.BUCKETS)] if pro and con else [0.0] * language_id.BUCKETS
        trust = max(0.05, min(1.0, min(sum(x * y for x, y in zip(share[n], w)) * c for n, c in zip(names, code[:, j])))) if pro and con else 1.0
        bits.append((w, trust))
    got = {r.doc_id: r for r in language_id.identify(df.select("doc_id", "text"), language_id.train(df)).collect()}
    for r in rows:
        own = grams(r.text)
        n = max(1, len(own))
        loss = []
        for k in range(3):
            loss.append(sum(t * math.log1p(math.exp(-4 * int(code[k, j]) * sum(w[g] for g in own) / n)) for j, (w, t) in enumerate(bits)))
        like = [math.exp(-(x - min(loss)) * math.sqrt(n) / 4) for x in loss]
        best = max(range(3), key=lambda k: like[k])
        letters = any(c.isalpha() for c in r.text or "")
        near = sorted(like)[-2] / max(like) > 1 - 1e-3
        assert near or got[r.doc_id].lang_pred == (names[best] if letters else "und")
        assert abs(got[r.doc_id].score - (max(like) / sum(like) if letters else 0)) < 1e-3


def test_codewords_differ():
    for n in (2, 4, 7, 12):
        m = language_id.codewords(n)
        assert len({r.tobytes() for r in m}) == n


def test_line_dedup(spark, docs):
    rng = random.Random(1)
    base = [f"w{rng.randrange(5000)}" for _ in range(40)]
    rows = [(0, None), (1, ""), (2, " \n\n"), (3, "a b c\na b c"), (4, "One two, three four five!\none  TWO three four five\nshort")]
    for k in range(40):
        own = list(base)
        for _ in range(rng.choice([0, 1, 2])):
            own[rng.randrange(40)] = f"x{rng.randrange(10**6)}"
        rows.append((10 + k, " ".join(own)))
    rows += [(1000 + d, t) for d, t in docs[:25]]
    df = frame(spark, rows)
    got = sorted(map(tuple, line_dedup.line_classes(df, spark).collect()))
    assert got == sorted(line_dedup.brute_force(rows))
    assert any(not r[4] for r in got)


def test_line_dedup_recall_on_documents(spark, duck, docs):
    """Of all pairs of different lines, whole and of any size, the share that lies in one class."""
    of = {(r.doc_id, r.line_no): (r.class_doc, r.class_line) for r in line_dedup.line_classes(frame(spark, docs), spark).collect()}
    label = {x: of[d, k] for d, t in docs for k, x in enumerate(line_dedup.normalised(t)) if len(x) >= line_dedup.LEAST_CHARS}
    names = list(label)
    size = np.array([len(x) for x in names])
    bag = np.zeros((len(names), 64), np.int32)
    for k, x in enumerate(names):
        np.add.at(bag[k], np.frombuffer(x.encode("utf-32-le"), np.uint32) % 64, 1)
    pairs = []
    for k in range(len(names)):
        gap = bag[k + 1 :] - bag[k]
        far = np.maximum(np.maximum(gap, 0).sum(axis=1), np.maximum(-gap, 0).sum(axis=1))
        pairs += [(k, int(j)) for j in np.flatnonzero(5 * far <= np.maximum(size[k + 1 :], size[k])) + k + 1]
    duck.register("sides", pa.table({"a": [names[a] for a, _ in pairs], "b": [names[b] for _, b in pairs]}))
    links = duck.execute("SELECT a, b FROM sides WHERE levenshtein(a, b) * 5 <= greatest(length(a), length(b))").fetchall()
    found = [label[a] == label[b] for a, b in links]
    print(len(found), "pairs, recall", sum(found) / len(found))
    assert len(found) >= 30 and sum(found) >= 0.95 * len(found)


def test_line_dedup_links_by_edit_similarity(spark):
    """Recall against edit similarity alone, in lines of 5 to 40 words that differ by a letter, a word or more."""
    rng = random.Random(3)
    letters = "abcdefghijklmnopqrstuvwxyz"
    word = lambda: "".join(rng.choice(letters) for _ in range(rng.randrange(2, 10)))
    rows, kinds = [], []
    for n in (5, 10, 20, 40):
        for kind in ("letter", "word", "tenth of letters", "sixth of letters") * 40:
            a = [word() for _ in range(n)]
            b = list(a)
            if kind == "word":
                b[rng.randrange(n)] = word()
            b = list(" ".join(b))
            for _ in range({"letter": 1, "word": 0, "sixth of letters": len(b) // 6}.get(kind, len(b) // 10)):
                k = rng.choice([i for i, c in enumerate(b) if c != " "])
                b[k] = rng.choice(letters)
            rows += [(2 * len(kinds), " ".join(a)), (2 * len(kinds) + 1, "".join(b))]
            kinds.append((n, kind))
    got = {r.doc_id: r.class_doc for r in line_dedup.line_classes(frame(spark, rows), spark).collect()}
    share: dict = {}
    for k, kind in enumerate(kinds):
        want = {r[0]: r[2] for r in line_dedup.brute_force(rows[2 * k : 2 * k + 2])}
        if want[2 * k] == want[2 * k + 1]:
            share.setdefault(kind, []).append(got[2 * k] == got[2 * k + 1])
    print({kind: (len(x), sum(x) / len(x)) for kind, x in share.items()})
    share = {kind: sum(x) / len(x) for kind, x in share.items()}
    # edits of letters all over a line leave few of its n-grams: the README gives the recall
    assert all(x >= 0.95 for (n, kind), x in share.items() if kind == "letter" or kind == "word" and n > 5)
    assert all(x >= 0.65 for (_, kind), x in share.items() if kind in ("word", "tenth of letters"))


def test_edit_distances(duck):
    rng = random.Random(8)
    words = ["ab", "a", "the", "cdé", "xyz", "of", "abc", "漢字"]
    pairs = [tuple(" ".join(rng.choice(words) for _ in range(rng.randrange(0, 14))) for _ in "ab") for _ in range(400)]
    duck.register("distances", pa.table({"a": [a for a, _ in pairs], "b": [b for _, b in pairs]}))
    for *both, want in duck.execute("SELECT a, b, levenshtein(a, b) FROM distances").fetchall():
        a, b = (x.encode().decode("latin-1") for x in both)  # the other engine counts bytes
        assert line_dedup.edit_distance(a, b, 1000) == want
        assert line_dedup.aligned(a.split(" "), b.split(" ")) >= want
        assert all((line_dedup.edit_distance(a, b, k) <= k) == (want <= k) for k in (0, 2, 5, 9))


def test_edit_distances_of_many_pairs(duck):
    rng = random.Random(8)
    a, b, far = [], [], []
    for k in range(240):
        letters, n = ("ab", "abcdefgh ", "日本語中文字 é")[k % 3], (9, 40, 63, 64, 65, 127, 128, 129, 200, 300)[k % 10]
        x = [rng.choice(letters) for _ in range(n)]
        y = list(x)
        for _ in range(n * rng.choice((0, 5, 19, 20, 21, 30)) // 100):
            at = rng.randrange(len(y))
            y[at : at + rng.randrange(2)] = [rng.choice(letters)] * rng.randrange(2)
        a.append("".join(x)), b.append("".join(y))
        far.append(line_dedup.edit_distance(a[-1], b[-1], 1000))
    want = [d * 100 <= max(len(x), len(y)) * 20 for x, y, d in zip(a, b, far, strict=True)]
    for few in (0, line_dedup.FEW):
        line_dedup.FEW, kept = few, line_dedup.FEW
        try:
            assert line_dedup.all_linked(a, b).tolist() == want
        finally:
            line_dedup.FEW = kept
    assert line_dedup.all_linked([], []).tolist() == []


def test_line_dedup_reads_its_texts_once_and_compares_in_lots(spark, monkeypatch):
    monkeypatch.setattr(line_dedup, "LEAST_PAIRS", 2)
    passes = spark.sparkContext.accumulator(0)

    def counted(batches):
        for batch in batches:
            passes.add(batch.num_rows)
            yield batch

    rows = [(k, f"the same line of words {k % 3}\nanother line number {k}") for k in range(30)]
    df = frame(spark, rows).mapInArrow(counted, "doc_id long, text string")
    assert sorted(map(tuple, line_dedup.line_classes(df, spark).collect())) == sorted(line_dedup.brute_force(rows))
    assert passes.value == len(rows)


def test_line_dedup_matches_keys_in_parts(spark, docs, monkeypatch):
    """The blobs of keys go to their shards a part at a time, and any number of parts gives the same classes."""
    passes, match = [], line_dedup.match
    monkeypatch.setattr(line_dedup, "match", lambda *a: passes.append(1) or match(*a))
    own = frame(spark, docs[:40])
    several = sorted(tuple(r) for r in line_dedup.line_classes(own, spark).collect())
    assert len(passes) == line_dedup.MATCHES > 1
    monkeypatch.setattr(line_dedup, "MATCHES", 1)
    assert sorted(tuple(r) for r in line_dedup.line_classes(own, spark).collect()) == several


def test_line_dedup_runs_built_in_functions_only(spark, monkeypatch):
    plans, cut = [], line_dedup.cut
    monkeypatch.setattr(line_dedup, "cut", lambda df, own: plans.append(df._jdf.queryExecution().executedPlan().toString()) or cut(df, own))
    own = spark.read.parquet(f"{SMALL}/documents.parquet").filter("doc_id < 15")
    out = line_dedup.line_classes(own, spark)
    plans.append(out._jdf.queryExecution().executedPlan().toString())
    assert out.count() >= 15 and len(plans) > line_dedup.MATCHES
    assert not any(word in plan for plan in plans for word in ("Python", "Arrow", "Pandas"))


def test_line_dedup_bounds_by_pieces_change_no_link(spark):
    rng = random.Random(1)
    rows = []
    for k in range(150):
        n, letters = rng.choice([9, 60, 127, 128, 200, 900, 2000]), "abcdefgh " if k % 3 else "äß漢 字b"
        a = [rng.choice(letters) for _ in range(n)]
        b = list(a)
        for _ in range(n * rng.choice((0, 5, 12, 19, 20, 21, 23, 30)) // 100):
            at = rng.randrange(len(b))
            b[at : at + rng.randrange(2)] = [rng.choice(letters)] * rng.randrange(2)
        b = b[n // 10 :] if k % 5 == 0 else b
        most = max(len(a), len(b)) * 20 // 100
        rows.append((k, "".join(a), "".join(b), len(a), len(b), most))
    df = spark.createDataFrame(rows, "k int, a_norm string, b_norm string, a_size int, b_size int, most int")
    got = [x.good for x in df.select("k", line_dedup._linked().alias("good")).orderBy("k").collect()]
    assert got == line_dedup.all_linked([x[1] for x in rows], [x[2] for x in rows]).tolist()
    assert 20 < sum(got) < 150


def test_line_dedup_of_short_lines(spark):
    rows = [(1, "Read more\n\n---\n版权所有\nOK"), (2, "read more!\n\n---\n版权所有。\nok\n保留所有权利请勿转载本文内容"), (3, "保留所有权利请勿转载本文内容")]
    got = sorted(map(tuple, line_dedup.line_classes(frame(spark, rows), spark).collect()))
    assert [(d, k) for d, k, *_, kept in got if not kept] == [(2, 0), (2, 3), (2, 4), (3, 0)]
    assert got == sorted(line_dedup.brute_force(rows))


def test_url_rules(spark):
    urls = [None, "", "no scheme", "HTTP://WWW.Example.COM/en/7?x", "http://a.example.com/en/8", "http://example.net/de/8/x", "http://b.net/de/1", "ftp://x.org/es/#t", "http://notexample.com/en/7", "a://b://c.com/en/", "http://free-bets.example.com/fr/1.html", "http://free-bets.example.com/fr/1"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.filter_urls(pages, url_filter.listed_urls(pages, url_filter.LISTED_LABELS), spark, url_filter.RULES).collect()}
    assert got[0] == got[1] == got[2] == ("", "", None, "allow")
    assert got[3] == ("www.example.com", "/en/7", "example.com/en/7", "allow")
    assert got[4][2:] == ("com/en/", "block")
    assert got[5][2:] == ("example.net/de/8", "block")
    assert got[6][2:] == ("net/de/", "allow")
    assert got[7] == ("x.org", "/es/", "org/es/", "block")
    assert got[8][2:] == ("com/en/", "block")
    assert got[9][:2] == ("b:", "//c.com/en/")
    assert got[10][3] == got[11][3] == "block"


def test_exact_dedup_with_heavy_digests(spark):
    rows = [(k, "hot  text" if k % 2 else "hot text") for k in range(3000)] + [(10**6 + k, f"t{k % 700}") for k in range(2000)] + [(10**7, None), (10**7 + 1, "")]
    got = {r.doc_id: r for r in exact_dedup.exact_groups(frame(spark, rows, 7), spark, slots=4).collect()}
    assert len(got) == len(rows)
    assert got[5].keep_id == 1 and got[5].group_size == 3000 and got[1].kept and not got[0].kept
    assert got[10**6 + 700].keep_id == 10**6 and got[10**7 + 1].keep_id == 10**7
    heavy = exact_dedup.heavy_candidates(frame(spark, rows, 7).select(F.unhex(F.sha2(exact_dedup.normalised(F.col("text")).cast("binary"), 256)).alias("digest")), 4)
    assert hashlib.sha256(b"hottext").digest() in {bytes(r.digest) for r in heavy.collect()}


@pytest.mark.parametrize(("n", "num"), [(4, 85), (5, 80)])
def test_jaccard_join(spark, docs, hard, n, num):
    for rows in (hard, docs):
        got = sorted(map(tuple, ngram_join.jaccard_components(frame(spark, rows), spark, n, num, 100).collect()))
        assert got == sorted(ngram_join.brute_force(rows, n, num, 100))


def test_partners_share_a_signature():
    rng = np.random.default_rng(9)
    enum = ngram_join.PartEnum(85, 100)
    for size in [*range(1, 40), 100, 333, 1000]:
        for _ in range(20):
            a = np.unique(rng.integers(0, 2**63, size).astype(np.uint64) * np.uint64(2) + np.uint64(1))
            b = np.unique(np.concatenate([a[rng.random(len(a)) > 0.07], rng.integers(0, 2**63, max(0, size // 15)).astype(np.uint64)]))
            if ngram_join.linked(a, b, 85, 100):
                assert len(np.intersect1d(enum.signatures(a), enum.signatures(b)))


def test_sketches_keep_links():
    rng = np.random.default_rng(8)
    draw = lambda k: rng.integers(0, 1 << 63, k, dtype=np.uint64)
    apart = 0
    for size in (0, 1, 5, 63, 64, 65, 300, 2000, 70_000):
        for share in (0.0, 0.5, 0.79, 0.8, 0.81, 0.9, 1.0):
            both = draw(round(size * 2 * share / (1 + share)))
            a, b = (np.unique(np.concatenate([both, draw(size - len(both))])) for _ in range(2))
            may = ngram_join.may_link(ngram_join._sketch(a), ngram_join._sketch(b), len(a), len(b), 80, 100)
            assert may or not ngram_join.linked(a, b, 80, 100)
            apart += not may
    assert apart > 5
    a = draw(100)
    assert ngram_join.may_link(ngram_join._sketch(a), ngram_join._sketch(a[:80]), 100, 80, 80, 100)


def test_empty_tables(spark):
    df = frame(spark, [(1, "x")]).limit(0)
    bench = spark.createDataFrame([], "item_id long, text string")
    assert secret_scan.scan_secrets(df, spark).count() == 0
    assert pii.report(pii.scan(df, spark)).count() == 0
    assert substring_dedup.remove_repeats(df, spark).count() == 0
    assert bpe.round_trip(df, bpe.vocabulary_path()).count() == 0
    assert decontaminate.contamination(df, bench, spark).count() == 0
    assert decontaminate.contamination(frame(spark, [(1, "x")]), bench, spark).first().n_words == 1
    assert language_id.identify(df, language_id.train(df)).count() == 0
    assert line_dedup.line_classes(df, spark).count() == 0
    assert exact_dedup.exact_groups(df, spark).count() == 0
    assert ngram_join.jaccard_components(df, spark).count() == 0


def test_pipeline(spark, tmp_path):
    import corpus_pipeline

    first = spark.read.parquet(f"{SMALL}/documents.parquet")
    docs = [tuple(r) for r in first.select("doc_id", "text").collect()]
    items = [tuple(r) for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").select("item_id", "text").collect()]
    out = {r.doc_id: r for r in corpus_pipeline.run(spark, SMALL).collect()}
    left = [(d, t) for d, t in docs if t and any(c.isalpha() for c in t)]
    best: dict = {}
    for d, t in left:
        key = "".join(t.split(" ")).translate({9: None, 10: None, 11: None, 12: None, 13: None})
        best[key] = min(best.get(key, (1, 0)), (-len(t), d))
    stay = {d for _, d in best.values()}
    left = [(d, t) for d, t in left if d in stay]
    head = {d for d, _, c in ngram_join.brute_force(left, 5, 80, 100) if c == d}
    assert set(out) == head
    hit = {r[0] for r in decontaminate.brute_force(docs, items) if r[5]}
    coder = bpe.TreeEncoder(bpe.vocabulary_path())
    for d, t in left:
        if d in head and d not in hit:
            assert out[d].ids == coder.encode(pa.array([t]))[0].tolist()
