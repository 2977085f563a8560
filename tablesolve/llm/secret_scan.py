"""Secret scan: fixed patterns, and a randomness test battery under false-discovery control.

All of it is DataFrame expressions. Besides the patterns' matches, every long token of the
base64 characters is a candidate. Its encoding is inferred from its characters, and three tests
ask whether it could be a random string of that encoding: chi-squared uniformity over the
alphabet, the number of runs above and below the middle, and serial correlation. The battery's
value is the least of the three p-values, corrected for their number.

Structured tokens can pass such tests by chance, short ones more often. How often is told by
generated decoys: words and numbers strung together in several styles, DECOYS of them for each
kind of token and band of lengths. A band's threshold is the lowest one at which the decoys'
passing rate, applied to the band's candidates, foresees at most a share of FALSE_SHARE false
discoveries. So a band has evidence whatever other tokens the table holds.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tablesolve.llm._session import cut

# The kinds of the base matches and their patterns.
ASSIGN = r"""(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
KINDS = ["assign", "access", "hex", "random"]

#: Characters of a candidate at least.
SHORTEST = 20
#: Share of false discoveries that is accepted in each band of lengths.
FALSE_SHARE = 0.05
#: Lower limits of the bands of lengths.
BANDS = [20, 24, 28, 32, 40, 48, 64, 96, 128]
#: Steps of the histogram of p-values.
STEPS = 100
#: Styles of decoys: case of words, what joins them, and per cent of words with a number.
STYLES = [("lower", "", 0), ("upper", "", 0), ("title", "", 0), ("upper", "_", 0), ("lower", "-", 0), ("title", "/", 0), ("lower", "", 40), ("title", "", 40), ("upper", "_", 40), ("lower", "-", 40), ("lower", "/", 40)]
#: Generated decoys of each style and band.
DECOYS = 500
#: Words of decoys: frequent ones of several languages, and of names in programs and paths.
_WORDS = """the and that with from this which have were their there about would other these people after first because between
under through before during without general information development international government university community application
administration configuration environment authentication connection database service server client request response handler manager
factory builder controller component interface document content index image style script source static public private system user
account session message error value number string object function method class module package version release update install build
test data file path name type list item page view model table column field query result report status order product customer price
und der die das nicht eine werden verfahren entwicklung gesellschaft regierung wirtschaft verbindung einstellung les des une pour
dans avec sont developpement gouvernement entreprise los las una para como desarrollo gobierno informacion sistema""".split()
_TOKEN = rf"[A-Za-z0-9+/_=-]{{{SHORTEST},}}"
_DIGIT, _LOWER, _UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def _spans(text: Column, pattern: str, kind: int, group: int = 0, least: int = 0) -> Column:
    """Spans (start, kind, stop, token) in code points of the pattern's leftmost matches whose group is long enough."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    part = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else found
    rows = F.arrays_zip(F.slice(F.split(text, pattern, -1), F.lit(1), F.size(found)).alias("gap"), found.alias("hit"), part.alias("part"))
    none = "array<struct<start:int,kind:int,stop:int,token:string>>"
    start = F.struct(F.lit(0).alias("at"), F.array().cast(none).alias("out"))

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + F.char_length(x["gap"])
        stop = begin + F.char_length(x["hit"])
        span = F.struct(begin.alias("start"), F.lit(kind).alias("kind"), stop.alias("stop"), (x["hit"] if kind == 3 else F.lit("")).alias("token"))
        return F.struct(stop.alias("at"), F.when(F.char_length(x["part"]) >= least, F.concat(acc["out"], F.array(span))).otherwise(acc["out"]).alias("out"))

    return F.when(text.rlike(pattern), F.aggregate(rows, start, step, lambda acc: acc["out"])).otherwise(F.array().cast(none))


def _tail(z: Column) -> Column:
    """Upper tail of the normal distribution by a logistic approximation (within 0.0002)."""
    z = F.greatest(F.least(z, F.lit(40.0)), F.lit(-40.0))
    return F.lit(1.0) / (F.lit(1.0) + F.exp(F.lit(1.5976) * z + F.lit(0.07056) * z * z * z))


def alphabet(token: Column) -> Column:
    """The inferred encoding's symbols in order: hex, letters of one case or two, base32, one case with digits, base62 or base64."""
    return (
        F.when(token.rlike("^[0-9a-f]+$"), _DIGIT + _LOWER[:6])
        .when(token.rlike("^[0-9A-F]+$"), _DIGIT + _UPPER[:6])
        .when(token.rlike("^[A-Z]+=*$"), _UPPER)
        .when(token.rlike("^[a-z]+=*$"), _LOWER)
        .when(token.rlike("^[A-Za-z]+=*$"), _UPPER + _LOWER)
        .when(token.rlike("^[A-Z2-7]+=*$"), _UPPER + "234567")
        .when(token.rlike("^[a-z0-9]+$"), _DIGIT + _LOWER)
        .when(token.rlike("^[A-Z0-9]+$"), _DIGIT + _UPPER)
        .when(token.rlike("^[A-Za-z0-9]+$"), _UPPER + _LOWER + _DIGIT)
        .when(token.rlike("[_-]"), _UPPER + _LOWER + _DIGIT + "-_")
        .otherwise(_UPPER + _LOWER + _DIGIT + "+/")
    )


def _battery(df: DataFrame) -> DataFrame:
    """Adds p, the battery's value for the column token: near 0 for structured tokens."""
    f = F.expr
    df = df.withColumn("alpha", alphabet(F.col("token"))).withColumn("size", F.char_length("alpha").cast("double"))
    df = df.withColumn("sym", f("filter(transform(sequence(1, char_length(token)), i -> instr(alpha, substring(token, i, 1)) - 1), x -> x >= 0)"))
    df = df.withColumn("n", F.greatest(F.size("sym"), F.lit(2)).cast("double"))
    df = df.withColumn("squares", f("aggregate(array_distinct(sym), 0D, (acc, s) -> acc + pow(size(filter(sym, x -> x = s)), 2))"))
    df = df.withColumn("free", F.col("size") - 1).withColumn("chi", F.col("squares") * F.col("size") / F.col("n") - F.col("n"))
    wilson = (F.pow(F.greatest(F.col("chi"), F.lit(0.0)) / F.col("free"), 1 / 3) - (1 - 2 / (9 * F.col("free")))) / F.sqrt(2 / (9 * F.col("free")))
    df = df.withColumn("p_uniform", _tail(wilson))
    df = df.withColumn("high", f("size(filter(sym, x -> x >= size / 2))").cast("double")).withColumn("low", F.col("n") - F.col("high"))
    df = df.withColumn("runs", f("1D + size(filter(sequence(1, greatest(size(sym) - 1, 1)), i -> (get(sym, i) >= size / 2) <> (get(sym, i - 1) >= size / 2)))"))
    pairs = 2 * F.col("high") * F.col("low")
    spread = pairs * (pairs - F.col("n")) / (F.col("n") * F.col("n") * (F.col("n") - 1))
    df = df.withColumn("p_runs", F.when(spread > 0, 2 * _tail(F.abs(F.col("runs") - (pairs / F.col("n") + 1)) / F.sqrt(spread))).otherwise(0.0))
    df = df.withColumn("mean", f("aggregate(sym, 0D, (acc, x) -> acc + x) / n"))
    df = df.withColumn("spread", f("aggregate(sym, 0D, (acc, x) -> acc + (x - mean) * (x - mean))"))
    df = df.withColumn("lag", f("aggregate(sequence(1, greatest(size(sym) - 1, 1)), 0D, (acc, i) -> acc + (get(sym, i) - mean) * (get(sym, i - 1) - mean))"))
    df = df.withColumn("p_serial", F.when(F.col("spread") > 0, 2 * _tail(F.abs(F.col("lag") / F.col("spread") + 1 / F.col("n")) * F.sqrt("n"))).otherwise(0.0))
    return df.withColumn("p", F.least(F.lit(1.0), 3 * F.least("p_uniform", "p_runs", "p_serial")))


def _band(n: Column) -> Column:
    out = F.lit(0)
    for k, low in enumerate(BANDS):
        out = F.when(n >= low, k).otherwise(out)
    return out


def decoys(spark: SparkSession) -> DataFrame:
    """token: structured strings of each style, from the shortest to the longest band.

    Which words follow each other depends on the token's number alone, so the same decoys are made
    every time. A style is a case of words, what joins them and how often a number comes after one.
    """
    lengths = [n for low, high in zip(BANDS, [*BANDS[1:], 2 * BANDS[-1]], strict=True) for n in (low, (low + high) // 2)]
    rows = spark.range(len(STYLES) * len(lengths) * (DECOYS // 2), numPartitions=8)
    which = lambda *parts: F.xxhash64(F.col("id"), *map(F.lit, parts))
    case, glue, often = (F.element_at(F.array(*(F.lit(style[c]) for style in STYLES)), (F.col("id") % len(STYLES) + 1).cast("int")) for c in range(3))
    size = F.element_at(F.array(*map(F.lit, lengths)), (F.floor(F.col("id") / len(STYLES)) % len(lengths) + 1).cast("int"))
    rows = rows.select("id", case.alias("case"), glue.alias("glue"), often.alias("often"), size.alias("size"), F.array(*map(F.lit, _WORDS)).alias("words"))
    pieces = []
    for k in range(40):
        word = F.element_at("words", (F.pmod(which("w", k), F.lit(len(_WORDS))) + 1).cast("int"))
        word = F.when(F.col("case") == "upper", F.upper(word)).when(F.col("case") == "title", F.initcap(word)).otherwise(word)
        number = F.when(F.pmod(which("n", k), F.lit(100)) < F.col("often"), F.pmod(which("d", k), F.lit(10_000)).cast("string")).otherwise("")
        pieces.append(F.concat(word, number))
    return rows.select(F.substring(F.array_join(F.array(*pieces), "\x00"), 1, 4 * BANDS[-1]).alias("t"), "glue", "size").select(F.expr("substring(replace(t, chr(0), glue), 1, size)").alias("token"))


def _kind(token: Column) -> Column:
    """Tokens with digits, letters of one case and others are controlled apart, so that words do not raise the threshold of keys."""
    return F.when(token.rlike("[0-9]"), 0).when(token.rlike("^([a-z]+|[A-Z]+)=*$"), 1).when(token.rlike("^[A-Za-z]+=*$"), 2).otherwise(3)


def _steps(tokens: DataFrame) -> dict[tuple[int, int], list[int]]:
    """A histogram of p for each kind and band: one row each and step is gathered, however large the table."""
    out: dict = {}
    for r in tokens.groupBy("kind", "band", F.floor(F.least(F.col("p"), F.lit(0.999)) * STEPS).cast("int").alias("step")).count().collect():
        out.setdefault((r["kind"], r["band"]), [0] * STEPS)[r["step"]] += r["count"]
    return out


def thresholds(tokens: DataFrame, spark: SparkSession) -> dict[tuple[int, int], int]:
    """The lowest step for each kind and band at which false discoveries stay below FALSE_SHARE."""
    null = _steps(_battery(decoys(spark)).select("p", _kind(F.col("token")).alias("kind"), _band(F.char_length("token")).alias("band")))
    out = {}
    for own, found in _steps(tokens).items():
        made, all_ = null.get(own, [0] * STEPS), sum(found)
        for step in range(1, STEPS):
            if sum(found[step:]) and (sum(made[step:]) + 0.5) / (sum(made) + 1) * all_ <= FALSE_SHARE * sum(found[step:]):
                out[own] = step
                break
    return out


def scan_secrets(docs: DataFrame, spark: SparkSession) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans and n_random for each document.

    A null text is an empty one and has no spans; an empty table gives no rows; further columns
    are ignored. doc_id is unique. Spans of the battery that overlap a base span are left out.
    """
    text = F.col("text")
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    base = [_spans(text, ASSIGN, 0, 1, 12), _spans(text, ACCESS, 1), _spans(text, HEX, 2)]
    found = rows.select("doc_id", F.concat(*base).alias("base"), _spans(text, _TOKEN, 3).alias("tokens"))
    clash = lambda t: F.exists("base", lambda b: (b["start"] < t["stop"]) & (t["start"] < b["stop"]))
    found = cut(found.withColumn("tokens", F.filter("tokens", lambda t: ~clash(t))), spark)
    tokens = _battery(found.select("doc_id", F.explode("tokens").alias("t")).select("doc_id", "t.start", "t.stop", "t.token"))
    tokens = cut(tokens.select("doc_id", "start", "stop", "p", _kind(F.col("token")).alias("kind"), _band(F.char_length("token")).alias("band")), spark)
    limit = F.lit(None).cast("int")
    for (kind, band), step in thresholds(tokens, spark).items():
        limit = F.when((F.col("kind") == kind) & (F.col("band") == band), step).otherwise(limit)
    random = tokens.filter(F.floor(F.least(F.col("p"), F.lit(0.999)) * STEPS) >= limit)
    random = random.groupBy("doc_id").agg(F.collect_list(F.struct("start", F.lit(3).alias("kind"), "stop")).alias("random"))
    plain = F.transform("base", lambda b: F.struct(b["start"].alias("start"), b["kind"].alias("kind"), b["stop"].alias("stop")))
    out = found.select("doc_id", F.array_sort(plain).alias("base")).join(random, "doc_id", "left")
    out = out.withColumn("random", F.coalesce("random", F.array().cast("array<struct<start:int,kind:int,stop:int>>")))
    count = lambda k: F.size(F.filter("base", lambda b: b["kind"] == k)).cast("long")
    names = F.array(*map(F.lit, KINDS))
    show = lambda a: F.array_join(F.transform(a, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["stop"].cast("string"))), ",")
    return out.select(
        "doc_id",
        count(0).alias("n_assign"),
        count(1).alias("n_access"),
        count(2).alias("n_hex"),
        F.sha2(show(F.col("base")).cast("binary"), 256).alias("base_sha256"),
        show(F.array_sort(F.concat("base", "random"))).alias("spans"),
        F.size("random").cast("long").alias("n_random"),
    )


def brute_force(text: str | None) -> tuple[int, int, int, str]:
    """Counts and digest of the base matches by the contract's own patterns, for tests."""
    import hashlib
    import re

    text = text or ""
    assign = r"""((?:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
    own = [[m.span() for m in re.finditer(assign, text, re.I | re.A) if len(m[2]) >= 12]]
    own += [[m.span() for m in re.finditer(p, text) if m.end() - m.start() >= n] for p, n in ((r"AKIA[A-Z0-9]+", 18), (r"[0-9a-f]+", 16))]
    flat = sorted((s, k, e) for k, spans in enumerate(own) for s, e in spans)
    said = ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in flat)
    return (*map(len, own), hashlib.sha256(said.encode()).hexdigest())
