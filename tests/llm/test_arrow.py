"""Token store, automaton, Jaccard join, substring removal, HTML text and decontamination against brute force and libraries."""

import hashlib
import random
import struct
import zlib
from collections import defaultdict

import numpy as np
from keyweave import _tokenizer_assets
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from keyweave.llm import _vector, bpe_automaton, decontaminate, html_main_text, jaccard_join, queries, substring_dedup, token_store
from keyweave.llm._graph import components

BYTES, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
ODD = ["", "  ", "\n", "a\n\n  b\r\n\tc  ", "<|endoftext|>", "x  <|endoftext|> y\n <|endoftext|>\n", "<|startoftext|> Hi<|endoftext|>it's I'LL 123 déjà ÀÉ İstanbul ΣΑΣ ﬁ é x\x85y\xa0z \x1c a\x1fb 日本語 🎉👍🏽 aaaaaaaaaaaa", "́abc  ̧", "ß ẞ Ǆ ŉ 's's 't", " z  q    w"]


@pytest.fixture(scope="module")
def sample(docs):
    return ODD + [t or "" for t in docs.values()]


def test_token_encoder(sample):
    want = Tokenizer.from_file(BYTES).encode_batch(sample, add_special_tokens=False)
    got = token_store.encoder(BYTES).encode(sample, struct.pack("<I", 2))
    for w, g, t in zip(want, got, sample):
        assert np.frombuffer(g, "<u4").tolist() == w.ids + [2], t[:60]


def test_token_store_query(spark, sf, docs):
    got = {r["doc_id"]: r for r in queries.op1_token_store(spark, sf).collect()}
    tok, start = Tokenizer.from_file(BYTES), 0
    for i in sorted(docs):
        ids = np.array(tok.encode(docs[i] or "", add_special_tokens=False).ids + [2], "<u4")
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)


def test_token_store_files(spark, odd, empty, tmp_path, monkeypatch):
    monkeypatch.setattr(token_store, "SHARD_BYTES", 200)
    out = f"file://{tmp_path}/store"
    rows = token_store.store_and_index(odd, BYTES, 2, out=out).orderBy("start").collect()
    assert len(rows) == odd.count() and rows[0]["doc_id"] is None and [r["start"] for r in rows] == list(np.cumsum([0] + [r["n_tokens"] for r in rows])[:-1])
    assert len({r["shard"] for r in rows}) > 1
    dictionary = bytes(spark.read.parquet(f"{out}/dictionary").first()[0])
    seven = next(r for r in rows if r["doc_id"] == 7)
    file = next((tmp_path / "store" / "shards" / f"shard={seven['shard']}").glob("part-*")).read_bytes()
    ids = token_store.read_document(file, dictionary, 7)
    text = next(r["text"] for r in odd.collect() if r["doc_id"] == 7)
    assert ids.tolist() == Tokenizer.from_file(BYTES).encode(text, add_special_tokens=False).ids + [2]
    assert token_store.read_document(file, dictionary, 12345) is None
    with pytest.raises(ValueError):
        token_store.read_document(file, dictionary + b"x", 7)
    assert token_store.store_and_index(empty, BYTES, 2).count() == 0


def test_automaton_is_the_tokenizer(sample):
    c, tok = bpe_automaton.codec(WORDS), Tokenizer.from_file(WORDS)
    for t, e in zip(sample, tok.encode_batch(sample, add_special_tokens=False)):
        n, ids, text = c.texts(t)
        assert (n, ids) == (len(e.ids), " ".join(map(str, e.ids))), t[:60]
        assert text == tok.decode(e.ids, skip_special_tokens=False) == c.decode(e.ids)
        assert c.encode(t) == e.ids


def test_automaton_of_small_vocabularies():
    """Random merges: the automaton's only path is what applying the merges in order gives."""
    rng = random.Random(4)
    for _ in range(30):
        vocab, merges = {c: i for i, c in enumerate("abc")}, []
        for _ in range(12):
            u, v = rng.choice(list(vocab)), rng.choice(list(vocab))
            if u + v not in vocab:
                vocab[u + v] = len(vocab)
                merges.append((u, v))
        a = bpe_automaton.TokenAutomaton(vocab, merges)
        for _ in range(60):
            word = "".join(rng.choice("abc") for _ in range(rng.randrange(1, 12)))
            parts = list(word)
            for u, v in merges:
                k, new = 0, []
                while k < len(parts):
                    if parts[k : k + 2] == [u, v]:
                        new.append(u + v)
                        k += 2
                    else:
                        new.append(parts[k])
                        k += 1
                parts = new
            assert a.emit(a.encode(word)) == parts, (merges, word)
    with pytest.raises(ValueError):
        a.encode("z")


def test_automaton_query_and_round_trip(spark, sf, odd, empty, docs, sha):
    got = {r["doc_id"]: r for r in queries.op3_bpe_automaton(spark, sf).collect()}
    tok = Tokenizer.from_file(WORDS)
    for i, t in docs.items():
        e = tok.encode(t or "", add_special_tokens=False)
        assert (got[i]["n_tokens"], got[i]["ids_sha256"], got[i]["decoded_sha256"]) == (len(e.ids), sha(" ".join(map(str, e.ids))), sha(tok.decode(e.ids, skip_special_tokens=False)))
    encoded = bpe_automaton.encode_documents(odd, WORDS)
    back = {r["doc_id"]: r["text"] for r in bpe_automaton.decode_ids(encoded, WORDS).collect()}
    assert back[3] == back[2] == "" and back[8] == back[9] == "one</w>"
    assert bpe_automaton.digest(odd, WORDS).count() == odd.count() and bpe_automaton.digest(empty, WORDS).count() == 0


def shingles(text, words, k):
    w = words("".join(c.lower() if c.isascii() else c for c in text or ""))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])


def linked(sets, num, den):
    parent = {i: i for i in sets}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    seen = defaultdict(list)
    for i in sorted(sets):
        both = defaultdict(int)
        for s in sets[i]:
            for j in seen[s]:
                both[j] += 1
            seen[s].append(i)
        for j, n in both.items():
            if den * n >= num * (len(sets[i]) + len(sets[j]) - n):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in sets}


def test_jaccard_query(spark, sf, docs, words):
    got = {r["doc_id"]: r for r in queries.op4_jaccard_join(spark, sf).collect()}
    sets = {i: shingles(t, words, 3) for i, t in docs.items()}
    want = linked(sets, 90, 100)
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in got.items()} == {i: (len(sets[i]), want[i]) for i in docs}


@pytest.mark.parametrize("k,num", [(5, 80), (3, 90), (1, 50)])
def test_jaccard_chains_and_hot_groups(spark, words, k, num):
    """A large group of near copies, chains of gradual edits, a passage all share, and short texts."""
    rng = random.Random(9)
    base = [f"b{i}" for i in range(60)]
    texts = []
    for _ in range(120):
        w = list(base)
        for _ in range(rng.randrange(0, 4)):
            w[rng.randrange(60)] = f"e{rng.randrange(10**6)}"
        texts.append(" ".join(w))
    chain = [f"c{i}" for i in range(80)]
    for i in range(30):
        chain[i * 2] = f"d{i}"
        texts.append(" ".join(chain))
    passage = " ".join(f"p{i}" for i in range(15))
    texts += [passage + " " + " ".join(f"q{rng.randrange(10**6)}" for _ in range(40)) for _ in range(40)]
    texts += ["one two", "One Two", "one two three", "one", "", None, "x y z w v u t s r q p", "x y z w v u t s r q p o"]
    rng.shuffle(texts)
    got = {r["doc_id"]: r["component_id"] for r in jaccard_join.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), k=k, num=num, den=100).collect()}
    assert got == linked({i: shingles(t, words, k) for i, t in enumerate(texts)}, num, 100)


def test_jaccard_odd_rows(spark, odd, empty):
    got = jaccard_join.near_duplicates(odd).collect()
    assert len(got) == odd.count()
    by = {r["doc_id"]: r["component_id"] for r in got}
    assert by[6] == by[1] == 1 and by[8] == by[9] == 8 and by[2] == 2 and by[3] == 3 and by[None] is None
    assert jaccard_join.near_duplicates(empty).count() == 0
    kept = jaccard_join.one_of_each(odd)
    assert kept.columns == odd.columns and {r["doc_id"] for r in kept.collect()} == {1, 2, 3, None, 4, 5, 7, 8}


def test_components(spark):
    rng = random.Random(3)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(260)] + [(i, i + 1) for i in range(400, 460)] + [(500, i) for i in range(501, 560)]
    parent = {x: x for e in edges for x in e if e[0] != e[1]}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for a, b in edges:
        if a != b:
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for x in parent}


def without_repeats(texts, words, k):
    """{id: kept words}, by the rule: windows that start earlier elsewhere lose their words."""
    first, out = set(), {}
    for i in sorted(texts):
        w, gone = words(texts[i]), set()
        for s in range(len(w) - k + 1):
            window = tuple(w[s : s + k])
            if window in first:
                gone.update(range(s, s + k))
            first.add(window)
        out[i] = [x for p, x in enumerate(w) if p not in gone]
    return out


def test_substring_query(spark, sf, docs, words, sha):
    got = {r["doc_id"]: r for r in queries.op5_substring_dedup(spark, sf).collect()}
    want = without_repeats(docs, words, 20)
    for i, t in docs.items():
        n = len(words(t))
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"]) == (n, n - len(want[i]), sha(" ".join(want[i])))


@pytest.mark.parametrize("hot", [20_000, 2])
def test_substring_hard_cases(spark, words, monkeypatch, hot):
    monkeypatch.setattr(substring_dedup, "HOT", hot)
    monkeypatch.setattr(substring_dedup, "RUN_WINDOWS", 50)
    rng = random.Random(6)
    passage = [f"p{i}" for i in range(30)]
    texts = {i: " ".join([f"u{rng.randrange(10**6)}" for _ in range(rng.randrange(40))] + passage[rng.randrange(4) :] + [f"v{rng.randrange(10**6)}" for _ in range(rng.randrange(30))]) for i in range(60)}
    texts |= {100: "a " * 100, 101: "a b " * 60, 102: " ".join(passage * 4), 103: texts[5], 104: "short text", 105: "", 106: "x\n" * 19, 107: "x\t" * 45}
    got = {r["doc_id"]: r["kept"] for r in substring_dedup.deduplicate(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert got == {i: " ".join(w) for i, w in without_repeats(texts, words, 20).items()}


def test_substring_odd_rows(spark, odd, empty):
    rows = [r for r in substring_dedup.deduplicate(odd).collect()]
    assert len(rows) == odd.count() and [r["n_removed"] for r in rows if r["doc_id"] == 6] == [26]
    assert substring_dedup.deduplicate(empty).count() == 0


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body><nav><ul><li><a href="/a">Menu, one, two</a></li></ul></nav>
<header><h1>Site</h1></header><div class="cookie-notice">We use cookies, really, truly</div><div id="content"><h1>Head</h1><p>First, with <b>bold</b>,
  and a <a href=x>link</a> &amp; more &lt;text&gt;, long enough to count as a paragraph of the article.<p>Second &copy; one<br>two<ul><li>x<li>y</ul><table><tr><td>c1<td>c2</table>
<form>form text</form><div class="comments"><p>Reader, comment, text, long, with, commas</p></div><aside>side</aside></div><div class="sidebar"><p>Side, bar, text</p></div><footer>foot</footer></body></html>"""


def test_html_main_text():
    assert html_main_text.main_text(PAGE) == "Head\nFirst, with bold, and a link & more <text>, long enough to count as a paragraph of the article.\nSecond © one two\nx\ny\nc1\nc2"
    assert html_main_text.main_text(None) == html_main_text.main_text("") == html_main_text.main_text("<p> </p>") == ""
    assert html_main_text.main_text("plain &amp; text") == "plain & text"
    assert html_main_text.main_text("<div><p>open, never closed") == "open, never closed"
    deep = "<div>" * 3000 + "text, deep, down" + "</div>" * 3000
    assert html_main_text.main_text(deep) == "text, deep, down"


def test_html_query(spark, sf):
    """The given pages have one article each, written out plainly between two tags."""
    import html as h
    import re

    got = {r["page_id"]: r for r in queries.op6_html_main_text(spark, sf).collect()}
    for r in spark.read.parquet(f"{sf}/pages.parquet").collect():
        inner = re.search("<article>(.*?)</article>", r["html"], re.S)[1].replace("<br>", " ")
        blocks = (re.sub(r"\s+", " ", h.unescape(re.sub("<[^>]*>", "", b))).strip() for b in re.split("</?(?:p|h1)>", inner))
        want = "\n".join(b for b in blocks if b)
        assert got[r["page_id"]]["text"] == want and got[r["page_id"]]["n_chars"] == len(want)
    odd = spark.createDataFrame([(1, None, None), (None, "u", "<p>x"), (1, None, None)], "page_id long, url string, html string")
    assert sorted(r["text"] for r in html_main_text.extract(odd).collect()) == ["", "", "x"]


def distance(a, b):
    """Least edits of ``a`` against any part of ``b``."""
    row = [0] * (len(b) + 1)
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return min(row)


def test_alignment():
    rng = random.Random(8)
    for _ in range(200):
        a = bytes(rng.choice(b"abcd") for _ in range(rng.randrange(8, 30)))
        b = bytearray(a)
        for _ in range(rng.randrange(0, 5)):
            b[rng.randrange(len(b))] = rng.choice(b"abcd")
        b = bytes(rng.choice(b"abcd") for _ in range(5)) + bytes(b) + b"dd"
        want = distance(a, b)
        got = decontaminate.align(a, b, 5)
        assert (got[0] if got else None) == (want if want <= 5 else None)


def test_lemma_loses_nothing():
    """Every region within the edit budget is in a band that reaches its bound."""
    rng = random.Random(12)
    item = "".join(rng.choice("abcdefghij klmnop") for _ in range(300))
    index = decontaminate.Index([(1, item)])
    missed = 0
    for _ in range(150):
        start = rng.randrange(len(item) - 96)
        at = min((a for a, _ in decontaminate.cut(item.encode()) if a >= 0), key=lambda a: abs(a - start))
        piece = list(item[at : at + 96])
        for _ in range(decontaminate.budget(96)[0]):
            p, kind = rng.randrange(len(piece)), rng.randrange(3)
            piece[p : p + 1] = [] if kind == 0 else [rng.choice("xyz")] if kind == 1 else [piece[p], rng.choice("xyz")]
        text = "".join(rng.choice("qrstuv wxyz") for _ in range(200)) + "".join(piece) + "tail " * 10
        data = np.frombuffer(text.encode(), np.uint8)
        missed += not index.matches(data, np.array([0, len(data)]))
    assert missed == 0


def test_contamination(spark, sf, docs):
    bench = {r["item_id"]: r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    got = {(r["doc_id"], r["item_id"]): r for r in queries.op9_decontaminate(spark, sf).collect()}
    exact = {(d, i) for d, t in docs.items() for i, b in bench.items() if b in (t or "")}
    assert exact and exact <= set(got)
    for (d, i), r in got.items():
        assert bench[i].lower() in docs[d].lower() or r["edits"] > 0 or r["segments"] > 0
        if (d, i) in exact:
            assert docs[d][r["start"] : r["end"]].count(bench[i][:40])


def test_contamination_odd_rows(spark, odd, empty):
    item = "w0x0 w1x1 w2x2 w3x3 w4x4 w5x5 w6x6 w7x7 w8x8"
    bench = spark.createDataFrame([(1, item), (2, None), (3, ""), (4, "short"), (None, item), (1, item)], "item_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontaminate.find_contamination(odd, bench).collect()} == {(5, 1)}
    assert decontaminate.find_contamination(empty, bench).count() == 0 and decontaminate.find_contamination(odd, bench.limit(0)).count() == 0
    left = decontaminate.clean(odd, bench)
    assert left.columns == odd.columns and left.count() == odd.count() - 1


def test_vector_words_and_hashes():
    texts = ["a bb  ccc", None, "", " x", "y ", "\tä ß\n", "a bb"]
    batch = pa.RecordBatch.from_arrays([pa.array(range(7)), pa.array(texts)], names=["i", "t"]).slice(0)
    for size in (1, 4, 1 << 20):
        words = []
        for first, end, data, offsets in _vector.steps(batch, 1, size):
            s, e, bounds = _vector.words(data, offsets)
            h = _vector.EXACT.ranges(data, s, e)
            for r in range(end - first):
                words.append([(data[a:z].tobytes().decode(), int(x)) for a, z, x in zip(s[bounds[r] : bounds[r + 1]], e[bounds[r] : bounds[r + 1]], h[bounds[r] : bounds[r + 1]])])
        assert [[w for w, _ in x] for x in words] == [(t or "").split() for t in texts]
        assert words[0][:2] == words[6]
    assert hashlib.sha256(b"").hexdigest()
