"""Random keys among ordinary runs: what is found, what is wrongly reported, and what the false-discovery control changes."""

import random
from string import ascii_letters, digits

import pytest
from pyspark.sql import functions as F

from keyweave.llm import secret_scan

WORDS = "time year people way day man thing woman life child world school state family student group country problem hand part place case week company system program question work number night point home water room mother area money story fact month lot right study book eye job word business issue side kind head house service friend father power hour game line end member law car city community name president team minute idea kid body information back parent face others level office door health person art war history party result change morning reason research girl guy moment air teacher force education".split()


def ordinary(rng, n):
    """An identifier, path or slug of words with a few digits."""
    out = ""
    while len(out) < n:
        out += rng.choice(WORDS).capitalize() if rng.random() < 0.5 else rng.choice(WORDS)
        if rng.random() < 0.4:
            out += str(rng.randrange(1, 30))
    return out[: n - 2] + "x7"


def key(rng, n):
    return "9x" + "".join(rng.choice(ascii_letters + digits) for _ in range(n - 2))


def found(spark, texts, **more):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return {r["doc_id"] for r in secret_scan.digest(secret_scan.scan(df, **more)).collect() if "random" in r["spans"]}


@pytest.mark.parametrize("n,recall", [(40, 0.55), (64, 0.97)])
def test_keys_among_ordinary_runs(spark, n, recall):
    rng = random.Random(n)
    texts = [key(rng, n) if k % 20 == 0 else ordinary(rng, n) for k in range(2000)]
    got = found(spark, texts)
    planted = set(range(0, 2000, 20))
    assert len(got & planted) >= recall * len(planted)
    assert len(got - planted) <= secret_scan.FDR * max(1, len(got))


def test_control_changes_what_is_reported(spark):
    """Without the control every run at p <= FDR counts; with it the many ordinary runs raise the bar."""
    rng = random.Random(3)
    texts = [ordinary(rng, 48) for _ in range(3000)] + [key(rng, 48) for _ in range(30)]
    with_control, without = found(spark, texts), found(spark, texts, fdr=None)
    assert with_control < without
    false = lambda s: sum(k < 3000 for k in s)
    assert false(with_control) <= secret_scan.FDR * max(1, len(with_control)) + 1 and false(without) > false(with_control)
    assert len(with_control) - false(with_control) >= 10


def test_short_runs_are_not_judged(spark):
    sizes = {name: secret_scan.least_length(len(a)) for name, _, a in secret_scan.ENCODINGS}
    assert 2 < sizes["base64"] <= sizes["base62"] < min(sizes["base32"], sizes["hex"]) and max(sizes.values()) < 300
    n = secret_scan.least_length(62)
    assert secret_scan.least_length(62, 0.001) > n
    assert found(spark, [key(random.Random(1), 20)] * 3) <= {0, 1, 2}


def test_columns_of_the_user_stay(spark):
    rows = [(1, "password=abcdef", 7, 8, 9, 10)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _t int, _runs int, _hit int, s int")
    out = secret_scan.scan(df)
    assert out.columns == df.columns + ["_base", "_spans"] and tuple(out.drop("_base", "_spans").first()) == rows[0]


def test_very_many_matches(spark):
    text = "password=abcdef " * 3000 + "x" + "é token: secret99" * 2
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    spans = df.select(F.expr("1").alias("k"), secret_scan.match_spans(F.col("text"), secret_scan.ASSIGN).alias("s")).first()["s"]
    import re

    want = [(m.start(), m.end()) for m in re.finditer(r"""(?:(?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?(?:[A-Za-z0-9+/_.=-]+)""", text)]
    assert [(s["start"], s["end"]) for s in spans] == want
