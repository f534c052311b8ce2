"""Secret scan: pattern matches plus a randomness test battery, in DataFrame expressions only.

Base kinds are three patterns. The battery looks at every further run of key-like characters that
mixes letters with digits. Its encoding is inferred (hex, base32, base62, base64, base64url, decimal),
and three statistics are taken over that alphabet: chi-squared against uniform letters, runs about
the alphabet's middle, and lag-one serial correlation. A discovery is a *random key*, so the null
hypothesis is an ordinary run: one whose letters are as uneven as those of words (``ORDINARY``). Its
chi-squared is non-central, and how far below that a run's lies is its p-value; a run that the runs
or the serial test finds patterned (below ``PATTERNED``) is ordinary whatever its letters.
Within each stratum of encoding and length Benjamini-Hochberg bounds the share of ordinary runs
among those reported, so the more ordinary runs a corpus has, the more a key must stand out; long
keys do, and runs too short to (``least_length``) are not judged. The cut comes from a histogram of
p-values of fixed size: no stratum is ever sorted in one task.

Defined results: null or empty text has no span; spans count code points, end exclusive;
overlapping kinds are all listed; repeated rows give repeated results; very long runs are
taken whole. Columns named ``_base`` and ``_spans`` are the result's; all others are untouched.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from keyweave.llm._shared import text_of, written

#: The base patterns; the first has the tested part as group 2.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
KINDS = ["assign", "access", "hex", "random"]
MIN_LENGTH = {"assign": 6, "access": 20, "hex": 24}
#: Runs that the battery judges.
RUN = r"[A-Za-z0-9+/_=-]{20,}"
FDR = 0.05
#: Bins of the p-value histogram, and decades of p that they cover.
P_BINS, P_DECADES = 400, 20
#: How uneven ordinary runs are at least: the chance that two of their letters are equal, as in words with capitals and digits;
#: and the p-value of the runs or the serial test below which a run is patterned.
ORDINARY, PATTERNED = 0.035, 1e-3

_UPPER, _LOWER, _DIGITS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789"
#: (encoding, pattern, alphabet in its own order), the first that fits holds.
ENCODINGS = [
    ("decimal", r"^[0-9]+$", _DIGITS),
    ("hex", r"^[0-9a-f]+$", _DIGITS + "abcdef"),
    ("HEX", r"^[0-9A-F]+$", _DIGITS + "ABCDEF"),
    ("base32", r"^[A-Z2-7]+=*$", _UPPER + "234567"),
    ("base62", r"^[A-Za-z0-9]+=*$", _UPPER + _LOWER + _DIGITS),
    ("base64", r"^[A-Za-z0-9+/]+=*$", _UPPER + _LOWER + _DIGITS + "+/"),
    ("base64url", r"^[A-Za-z0-9_-]+=*$", _UPPER + _LOWER + _DIGITS + "-_"),
]


#: Matches placed in one go; further ones go on from where these end, so a text of very many matches costs no square of them.
CHUNK = 256


def match_spans(text: Column, pattern: str) -> Column:
    """Leftmost non-overlapping matches as array<struct<start,end,match>> in code points.

    The pieces between matches and the matches themselves alternate, so running lengths place them.
    """
    found = F.arrays_zip(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("m"), F.split(text, pattern, -1).alias("g"))
    empty = F.array().cast("array<struct<start:int,end:int,match:string>>")

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["g"])
        end = start + F.length(x["m"])
        return F.struct(F.concat(acc["out"], F.array(F.struct(start.alias("start"), end.alias("end"), x["m"].alias("match")))).alias("out"), end.alias("at"))

    def placed(chunk: Column, at: Column) -> Column:
        return F.aggregate(chunk, F.struct(empty.alias("out"), at.alias("at")), step, lambda acc: acc["out"])

    def chunked(all_: Column) -> Column:
        size = F.lit(CHUNK)
        chunks = F.transform(F.sequence(F.lit(0), F.ceil(F.size(all_) / CHUNK).cast("int") - 1), lambda i: F.slice(all_, i * size + 1, size))
        width = F.transform(chunks, lambda c: F.aggregate(c, F.lit(0), lambda n, x: n + F.length(x["g"]) + F.length(x["m"])))
        starts = F.aggregate(width, F.array(F.lit(0)), lambda acc, w: F.concat(acc, F.array(F.element_at(acc, -1) + w)))
        both = F.transform(F.array(F.struct(chunks.alias("c"), starts.alias("s"))), lambda b: F.transform(b["c"], lambda c, i: placed(c, F.get(b["s"], i))))
        return F.flatten(both[0])

    # a one-element array binds the matches to a lambda variable, so they are found once
    matches = F.transform(F.array(found), lambda f: F.filter(f, lambda x: x["m"].isNotNull()))
    return F.when(text.rlike(pattern), F.transform(matches, lambda f: F.when(F.size(f) > CHUNK, chunked(f)).otherwise(placed(f, F.lit(0))))[0]).otherwise(empty)


def _kind(spans: Column, kind: str) -> Column:
    rank = KINDS.index(kind)
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(rank).alias("kind"), s["end"].alias("end")))


def _listed(spans: Column) -> Column:
    """kind:start:end by start, then kind, comma-joined."""
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(F.sort_array(spans), lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"], s["end"])), ",")


def _normal_tail(z: Column) -> Column:
    """Two-sided normal tail, by the logistic cubic approximation."""
    a = F.abs(z)
    return F.greatest(F.lit(1e-12), F.lit(2.0) / (F.lit(1.0) + F.exp(F.lit(1.5976) * a + F.lit(0.07056) * a * a * a)))


def _normal_below(z: Column) -> Column:
    """P(Z <= z): the logistic cubic approximation, and beyond three deviations the tail's own bound."""
    tail = F.exp(-z * z / 2) / (F.abs(z) * math.sqrt(2 * math.pi))
    return F.when(z < -3, F.greatest(tail, F.lit(1e-30))).otherwise(F.lit(1.0) / (F.lit(1.0) + F.exp(F.lit(-1.5976) * z - F.lit(0.07056) * z * z * z)))


def _unevenness(size: float) -> float:
    """Non-centrality that an ordinary run's chi-squared has for each of its characters."""
    return max(0.25, ORDINARY * size - 1)


def _below_ordinary(chi, n, size, unevenness, root=F.pow):
    """z of chi-squared under the non-central distribution of ordinary runs (cube-root approximation)."""
    df, nc = size - 1, unevenness * n
    spread = (df + 2 * nc) / ((df + nc) * (df + nc))
    return (root(chi / (df + nc), F.lit(1 / 3) if root is F.pow else 1 / 3) - (1 - spread * 2 / 9)) / root(spread * 2 / 9, F.lit(0.5) if root is F.pow else 0.5)


def least_length(size: int, fdr: float = FDR) -> int:
    """The shortest run over ``size`` letters that a perfectly even key could be told from ordinary runs at all: p <= fdr if it were alone."""
    n = 2
    while True:
        if 0.5 * math.erfc(-_below_ordinary(size - 1.0, n, size, _unevenness(size), pow) / math.sqrt(2)) <= fdr:
            return n
        n += 1


def battery(run: Column) -> Column:
    """struct<encoding, n, p, p_ordinary> of one run of characters: p of Fisher's union of the three tests if it were random (small: it
    is not), and p_ordinary if it were an ordinary run (small: it is random)."""
    body = F.regexp_replace(run, "=+$", "")
    encoding, alphabet = F.when(F.lit(False), F.lit("")), F.when(F.lit(False), F.lit(""))
    for name, pattern, letters in ENCODINGS:
        encoding, alphabet = encoding.when(run.rlike(pattern), F.lit(name)), alphabet.when(run.rlike(pattern), F.lit(letters))
    encoding, alphabet = encoding.otherwise(F.lit("mixed")), alphabet.otherwise(F.lit(_UPPER + _LOWER + _DIGITS + "+/-_="))

    def tests(v: Column) -> Column:
        x, size, n = v["x"], v["size"].cast("double"), F.size(v["x"]).cast("double")
        mid, last = (size - 1) / 2, F.size(x) - 1
        counts = F.transform(F.sequence(F.lit(0), v["size"] - 1), lambda s: F.size(F.filter(x, lambda y: y == s)).cast("double"))
        chi = F.aggregate(counts, F.lit(0.0), lambda a, c: a + c * c) * size / n - n
        df = size - 1
        z_chi = (F.pow(F.greatest(chi, F.lit(0.0)) / df, F.lit(1 / 3)) - (1 - 2 / (9 * df))) / F.sqrt(2 / (9 * df))
        p_chi = F.when(z_chi > 0, _normal_tail(z_chi) / 2).otherwise(F.lit(0.5))
        high = F.size(F.filter(x, lambda y: y > mid)).cast("double")
        low = n - high
        runs = F.lit(1.0) + F.size(F.filter(F.sequence(F.lit(1), last), lambda i: (F.get(x, i) > mid) != (F.get(x, i - 1) > mid)))
        mean = 2 * high * low / n + 1
        var = (mean - 1) * (mean - 2) / (n - 1)
        p_runs = F.when((high > 0) & (low > 0) & (var > 0), _normal_tail((runs - mean) / F.sqrt(var))).otherwise(F.lit(1e-12))
        avg = F.aggregate(x, F.lit(0.0), lambda a, y: a + y) / n
        spread = F.aggregate(x, F.lit(0.0), lambda a, y: a + (y - avg) * (y - avg))
        lagged = F.aggregate(F.sequence(F.lit(1), last), F.lit(0.0), lambda a, i: a + (F.get(x, i) - avg) * (F.get(x, i - 1) - avg))
        p_lag = F.when(spread > 0, _normal_tail(lagged / spread * F.sqrt(n))).otherwise(F.lit(1e-12))
        half = -(F.log(F.greatest(p_chi, F.lit(1e-12))) + F.log(p_runs) + F.log(p_lag))
        fisher = F.exp(-half) * (1 + half + half * half / 2)
        uneven = F.greatest(F.lit(0.25), F.lit(ORDINARY) * size - 1)
        even = _normal_below(_below_ordinary(F.greatest(chi, F.lit(0.0)), n, size, uneven))
        ordinary = F.when((p_runs < PATTERNED) | (p_lag < PATTERNED), F.lit(1.0)).otherwise(even)
        return F.struct(v["encoding"].alias("encoding"), F.size(x).alias("n"), F.least(fisher, F.lit(1.0)).alias("p"), F.least(ordinary, F.lit(1.0)).alias("p_ordinary"))

    bound = F.struct(body.alias("body"), encoding.alias("encoding"), alphabet.alias("alphabet"))
    coded = F.transform(
        F.array(bound),
        lambda b: F.struct(
            F.filter(F.transform(F.split(b["body"], ""), lambda c: F.call_function("instr", b["alphabet"], c) - 1), lambda i: i >= 0).alias("x"),
            F.length(b["alphabet"]).alias("size"),
            b["encoding"].alias("encoding"),
        ),
    )
    return F.transform(coded, lambda v: F.when(F.size(v["x"]) >= 2, tests(v)))[0]


def _judged(text: Column, base: Column) -> Column:
    """Runs beside the base spans that mix letters with digits and are long enough for their encoding: array<struct<start,end,t>>."""
    least = {name: least_length(len(letters)) for name, _, letters in ENCODINGS} | {"mixed": least_length(66)}
    enough = F.create_map(*[F.lit(x) for pair in least.items() for x in pair])

    def judged(runs: Column, spans: Column) -> Column:
        free = F.filter(runs, lambda r: ~F.exists(spans, lambda b: (b["start"] < r["end"]) & (r["start"] < b["end"])))
        mixed = F.filter(free, lambda r: r["match"].rlike("[0-9]") & r["match"].rlike("[A-Za-z]"))
        tested = F.transform(mixed, lambda r: F.struct(r["start"].alias("start"), r["end"].alias("end"), battery(r["match"]).alias("t")))
        return F.filter(tested, lambda r: r["t"].isNotNull() & (r["t"]["n"] >= F.try_element_at(enough, r["t"]["encoding"])))

    return F.transform(F.array(F.struct(match_spans(text, RUN).alias("r"), base.alias("b"))), lambda x: judged(x["r"], x["b"]))[0]


def _stratum(t: Column) -> Column:
    return F.concat_ws("/", t["encoding"], F.floor(F.log2(t["n"])).cast("string"))


def _p_bin(p: Column) -> Column:
    """Bin of a p-value: it lies at or below 10 ** (-bin * P_DECADES / P_BINS)."""
    return F.least(F.floor(-F.log10(F.greatest(p, F.lit(10.0**-P_DECADES))) * (P_BINS / P_DECADES)), F.lit(P_BINS)).cast("int")


def scan(docs: DataFrame, text: str = "text", fdr: float | None = FDR) -> DataFrame:
    """Each row of ``docs`` plus ``_base`` and ``_spans``: arrays of struct<start, kind, end>.

    The scanned rows are written once, since the false-discovery cut needs all candidates first
    (fdr None: no cut, every run at p <= FDR counts). Candidate runs that overlap a base span are left to it.
    """
    t = text_of(text)
    kept = {
        "assign": F.filter(match_spans(t, ASSIGN), lambda s: F.length(F.regexp_extract(s["match"], ASSIGN, 2)) >= MIN_LENGTH["assign"]),
        "access": F.filter(match_spans(t, ACCESS), lambda s: F.length(s["match"]) >= MIN_LENGTH["access"]),
        # maximal runs, so asking for the length in the pattern finds the same matches
        "hex": match_spans(t, HEX[:-1] + "{%d,}" % MIN_LENGTH["hex"]),
    }
    # the two result columns carry what is found until the cut is known: no helper column, so none of the user's is lost
    rows = docs.withColumn("_base", F.concat(*[_kind(v, k) for k, v in kept.items()]))
    rows = written(rows.withColumn("_spans", _judged(t, F.col("_base"))), "secret-scan")

    run = F.col("r.t")
    cells = rows.select(F.explode("_spans").alias("r")).groupBy(_stratum(run).alias("s"), _p_bin(run["p_ordinary"]).alias("b")).count()
    # at most encodings x log2(length) x P_BINS cells; smallest p first is the largest bin first
    line = W.partitionBy("s")
    ranked = cells.withColumn("m", F.sum("count").over(line)).withColumn("rank", F.sum("count").over(line.orderBy(F.desc("b"))))
    share = F.col("rank") / F.col("m") if fdr is not None else F.lit(1.0)
    cut = ranked.where(F.pow(F.lit(10.0), -F.col("b") * P_DECADES / P_BINS) <= F.lit(FDR if fdr is None else fdr) * share).groupBy("s").agg(F.min("b").alias("b"))
    # one row for each stratum at most: encodings x log2(length)
    cuts = {r["s"]: r["b"] for r in cut.collect()}
    cut_of = F.create_map(*[F.lit(x) for pair in cuts.items() for x in pair]) if cuts else F.create_map(F.lit(""), F.lit(0))
    random_like = F.filter("_spans", lambda r: (r["t"]["encoding"] != "decimal") & (_p_bin(r["t"]["p_ordinary"]) >= F.coalesce(F.try_element_at(cut_of, _stratum(r["t"])), F.lit(P_BINS + 1))))
    return rows.withColumn("_spans", F.sort_array(F.concat("_base", _kind(random_like, "random")))).withColumn("_base", F.sort_array("_base"))


def digest(scanned: DataFrame) -> DataFrame:
    def count(kind: str) -> Column:
        return F.size(F.filter("_base", lambda s: s["kind"] == KINDS.index(kind))).cast("long").alias(f"n_{kind}")

    return scanned.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(_listed(F.col("_base")), 256).alias("base_sha256"), _listed(F.col("_spans")).alias("spans"))


def redacted(scanned: DataFrame, text: str = "text", mark: str = "[secret]") -> DataFrame:
    """The scanned rows with every span (overlaps merged) replaced by ``mark``; other texts stay as they are."""
    init = F.struct(F.lit("").alias("out"), F.lit(0).alias("at"))

    def step(a: Column, s: Column) -> Column:
        fresh = F.concat(a["out"], F.substring(F.col(text), a["at"] + 1, s["start"] - a["at"]), F.lit(mark))
        return F.struct(F.when(s["start"] >= a["at"], fresh).otherwise(a["out"]).alias("out"), F.greatest(a["at"], s["end"]).alias("at"))

    joined = F.aggregate("_spans", init, step, lambda a: F.concat(a["out"], F.substring(F.col(text), a["at"] + 1, F.length(text))))
    return scanned.withColumn(text, F.when(F.size("_spans") > 0, joined).otherwise(F.col(text))).drop("_base", "_spans")
