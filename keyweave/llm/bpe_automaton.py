"""BPE encoding and decoding through a tokenization automaton.

The merges are compiled, one gadget after another, into a deterministic automaton over
token labels: a path spells a word exactly if its labels are the word's BPE tokens. Each
merge (u, v) makes one new state - the state entered by u, now without its v arc - and one
new label uv, whose arcs run from every state that had an arc u at that time and enter the
state that v entered then. So a state is (parent state, removed label), all states entered
by one label are versions of one chain, and the whole automaton has one state per merge.

A word is encoded by table-driven transitions: from each state the labels that spell what comes
next are looked up, and the one path to the word's end is followed. An arc is looked up in a table
of what removed it (spans of the tree of states), so no chain of states is walked; making the
automaton deterministic over single symbols as well needs about one state a word (36,000 states
after 60,000 words) and took 1.8 times as long. Decoding emits the arc labels. Pre-split pieces go
through a bounded memory of pieces seen.

Defined results: null or empty text has no ids and decodes to the empty text; special
tokens' strings in a text become their ids; repeated rows are encoded alike; texts of any
length are taken whole.
"""

from __future__ import annotations

import hashlib
import json
import re
from bisect import bisect_right
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyweave.llm._shared import kept, map_arrow, text_of

#: Pieces in each of the two generations that a worker remembers.
MEMORY = 220_000
#: Transitions looked up before that a worker keeps in its table.
ARCS = 300_000

#: Pieces of these characters only are composed already, fold one to one, and hold no white space.
_LATIN = re.compile("[!-~\\u00c0-\\u00d6\\u00d8-\\u00f6\\u00f8-\\u00ff]+")


def _byte_letters() -> dict[int, str]:
    """Byte-level letters of the two-byte Latin letters: printable bytes stand for themselves, the rest from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letter = {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in plain)}
    return {c: "".join(letter[b] for b in chr(c).encode()) for c in range(0xC0, 0x100)}


_BYTE_LETTERS = _byte_letters()


def _latin_rule(spec: dict) -> re.Pattern | None:
    """A splitter for _LATIN pieces, if the file lower-cases and splits as expected; else None and the library splits all."""
    steps = {n["type"] for n in (spec.get("normalizer") or {}).get("normalizers", [])}
    rules = [p["pattern"]["Regex"] for p in (spec.get("pre_tokenizer") or {}).get("pretokenizers", []) if p["type"] == "Split"]
    if steps != {"NFC", "Replace", "Lowercase"} or len(rules) != 1 or not rules[0].endswith(r"|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"):
        return None
    letters = "a-z\u00df-\u00f6\u00f8-\u00ff"
    return re.compile(rules[0].replace(r"[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+", f"[{letters}]+|[0-9]|[^{letters}0-9]+"))


class Memory:
    """A bounded map of two generations: what is still asked for moves to the young one, the rest goes."""

    def __init__(self, size: int = MEMORY):
        self.size, self.young, self.old = size, {}, {}

    def get(self, key):
        got = self.young.get(key)
        if got is None:
            got = self.old.get(key)
            if got is not None:
                self.put(key, got)
        return got

    def put(self, key, value):
        if len(self.young) >= self.size:
            self.old, self.young = self.young, {}
        self.young[key] = value
        return value


class TokenAutomaton:
    """Deterministic automaton of one vocabulary's BPE tokenizations of single words."""

    def __init__(self, vocab: dict[str, int], merges: list[tuple[str, str]], end: str = ""):
        self.vocab, self.labels = vocab, {i: t for t, i in vocab.items()}
        self.parent, self.removed = [-1], [-1]  # state 0: after a start or any label, nothing forbidden
        self.after: dict[int, int] = {}  # label -> state its arcs enter now
        self.born: dict[int, tuple[int, int]] = {}  # label -> (its left part, the last state that existed at its birth)
        current: dict[int, int] = {}
        self._arcs: dict[int, bool] = {}
        self.without_arcs: set[int] = set()
        for u, v in merges:
            left, right, whole = vocab[u], vocab[v], vocab[u + v]
            if not self._derive(current.get(left, 0), right):
                # v never stands behind u any more when this merge's turn comes: it does nothing
                if whole not in self.born:
                    self.without_arcs.add(whole)
                continue
            self.without_arcs.discard(whole)
            entered = current.get(right, 0)
            if whole not in self.born:
                self.born[whole] = (left, len(self.parent))
                current[whole] = entered
            self.parent.append(current.get(left, 0))
            self.removed.append(right)
            current[left] = len(self.parent) - 1
        self.after = current
        self.spans = self._spans()
        # labels by their symbols; a node is [label or -1, following nodes]
        self.trie: list = [-1, {}]
        for token, label in vocab.items():
            node = self.trie
            for symbol in [*token[: -len(end)], end] if end and token.endswith(end) else token:
                node = node[1].setdefault(symbol, [-1, {}])
            node[0] = label

    def _derive(self, state: int, label: int) -> bool:
        """Is there an arc with this label out of this state of the automaton as it is now? (for the compilation, while states are added)"""
        while label not in self.without_arcs:
            left, since = self.born.get(label, (-1, 0))
            while state > since and state > 0:
                if self.removed[state] == label:
                    return False
                state = self.parent[state]
            # state is now the version that existed when the label was born
            if left < 0:
                return True
            label = left
        return False

    def _spans(self) -> dict[int, tuple[list[int], list[int], list[int]]]:
        """For each label the states that removed it, as spans of all states below them; no two of one label overlap."""
        below: list[list[int]] = [[] for _ in self.parent]
        for state, parent in enumerate(self.parent[1:], 1):
            below[parent].append(state)
        self.enter, leave, clock, stack = [0] * len(self.parent), [0] * len(self.parent), 0, [0]
        while stack:
            state = stack.pop()
            if state < 0:
                leave[~state] = clock
                continue
            self.enter[state] = clock
            clock += 1
            stack.append(~state)
            stack.extend(below[state])
        by_label: dict[int, list[tuple[int, int, int]]] = {}
        for state, label in enumerate(self.removed[1:], 1):
            by_label.setdefault(label, []).append((self.enter[state], leave[state], state))
        return {label: tuple(map(list, zip(*sorted(spans), strict=True))) for label, spans in by_label.items()}

    def has_arc(self, state: int, label: int) -> bool:
        """Is there an arc with this label out of this state of the final automaton?

        It is there unless the state, or one it came from, removed it - or removed its left part
        before the label was born, and so on down the left parts.
        """
        key = state << 20 | label
        known = self._arcs.get(key)
        if known is not None:
            return known
        if len(self._arcs) >= ARCS:
            self._arcs.clear()
        here, limit, part, out = self.enter[state], len(self.parent), label, True
        while out and part >= 0:
            if part in self.without_arcs:
                out = False
                break
            spans = self.spans.get(part)
            if spans is not None:
                i = bisect_right(spans[0], here) - 1
                out = not (i >= 0 and spans[1][i] > here and spans[2][i] <= limit)
            part, limit = self.born.get(part, (-1, 0))
        self._arcs[key] = out
        return out

    def encode(self, symbols: str, end: str = "") -> list[int]:
        """Labels of the only path that spells ``symbols``, the last symbol marked by ``end``.

        Longest labels are tried first and given up where no path goes on from them. Since only
        one path spells a word, the first that reaches its end is it; a label that led nowhere
        at a place is not tried there again, so the steps stay below labels times places.
        """
        n, after, arcs, trie = len(symbols), self.after, self._arcs, self.trie
        state, at = 0, 0
        path: list[tuple[list, int, int]] = []  # untried labels, state and place before each label taken
        taken: list[int] = []
        dead: set[tuple[int, int]] = set()
        while True:
            options, node, i = [], trie, at
            while i < n:
                node = node[1].get(symbols[i])
                if node is None:
                    break
                i += 1
                if i == n and end:
                    node = node[1].get(end)
                    if node is None:
                        break
                if node[0] >= 0:
                    options.append((node[0], i))
            while True:
                if options:
                    label, to = options.pop()
                    ok = arcs.get(state << 20 | label)
                    if not (self.has_arc(state, label) if ok is None else ok) or dead and (label, to) in dead:
                        continue
                    taken.append(label)
                    if to == n:
                        return taken
                    path.append((options, state, at))
                    state, at = after.get(label, 0), to
                    break
                if not path:
                    if n == 0:
                        return []
                    raise ValueError(f"no path spells {symbols!r}")
                dead.add((taken.pop(), at))
                options, state, at = path.pop()

    def emit(self, ids: list[int]) -> list[str]:
        return [self.labels[i] for i in ids]


class WordCodec:
    """Encode and decode whole texts as the tokenizer file says: its own normalizer and splitter, this automaton for words."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.tokenizer = Tokenizer.from_file(path)
        model = spec["model"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.end = model.get("end_of_word_suffix") or ""
        self.automaton = TokenAutomaton(model["vocab"], merges, self.end)
        self.names = self.automaton.labels | {i: t for t, i in self.special.items()}
        self._words, self._pieces = Memory(), Memory()
        self._latin = _latin_rule(spec)

    def _word(self, w: str) -> tuple[int, ...]:
        ids = self._words.get(w)
        if ids is None:
            ids = self._words.put(w, tuple(self.automaton.encode(w, self.end)))
        return ids

    def _split(self, text: str) -> list[str]:
        """The words of a text in byte letters, as the file's normalizer and splitter make them."""
        if self._latin and _LATIN.fullmatch(text):
            return [w if w.isascii() else w.translate(_BYTE_LETTERS) for w in self._latin.findall(text.lower())]
        normal = self.tokenizer.normalizer.normalize_str(text) if self.tokenizer.normalizer else text
        return [w for w, _ in self.tokenizer.pre_tokenizer.pre_tokenize_str(normal)]

    def _plain(self, text: str) -> list[int]:
        out: list[int] = []
        for w in self._split(text):
            out.extend(self._word(w))
        return out

    def encode(self, text: str) -> list[int]:
        """Ids of one text; the special tokens' strings split it first."""
        if not any([name in text for name in self.special]):
            return self._plain(text)
        out: list[int] = []
        while True:
            at, _, name = min(((p, -len(s), s) for s in self.special if (p := text.find(s)) >= 0), default=(-1, 0, ""))
            if at < 0:
                break
            out.extend(self._plain(text[:at]))
            out.append(self.special[name])
            text = text[at + len(name) :]
        return out + self._plain(text)

    def decode(self, ids: list[int]) -> str:
        """Arc labels joined as the tokenizer file's decoder does (none: one blank between labels)."""
        return " ".join([self.names[i] for i in ids])

    def texts(self, text: str | None) -> tuple[int, str, str]:
        """(number of ids, decimal ids joined by blanks, decoded text).

        No split of this vocabulary reaches over ASCII white space, so the text goes piece by piece.
        """
        ids, out, count, pieces = [], [], 0, self._pieces
        for raw in (text or "").encode().split():
            got = pieces.young.get(raw) or pieces.get(raw)
            if got is None:
                found = self.encode(raw.decode())
                got = pieces.put(raw, (len(found), " ".join(map(str, found)), self.decode(found)))
            if got[0]:
                count += got[0]
                ids.append(got[1])
                out.append(got[2])
        return count, " ".join(ids), " ".join(out)


    def forget(self) -> None:
        """Drop what was remembered, so that a reused worker is small again."""
        self._words, self._pieces = Memory(), Memory()
        self.automaton._arcs.clear()


KEPT = "word codecs"


def codec(path: str) -> WordCodec:
    """The codec of a file, which a worker keeps until a task of another kind comes."""
    codecs = kept.setdefault(KEPT, {})
    if path not in codecs:
        codecs[path] = WordCodec(path)
    return codecs[path]


def encode_documents(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, ids array<int>): the ids of every whole text. ``path`` must be readable by every executor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            for start in range(0, b.num_rows, 256):
                part = b.slice(start, 256)
                ids = [[int(x) for x in c.texts(t)[1].split()] for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])
        c.forget()

    return map_arrow(docs.select(F.col(doc_id).alias("doc_id"), text_of(text).alias("text")), run, "doc_id long, ids array<int>", KEPT)


def decode_ids(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.decode(x or []) for x in b.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return map_arrow(encoded.select("doc_id", "ids"), run, "doc_id long, text string", KEPT)


def digest(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every whole text, in one pass without a shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            n, ids, out = [], [], []
            for t in b.column(1):
                k, i, d = c.texts(t.as_py())
                n.append(k)
                ids.append(hashlib.sha256(i.encode()).hexdigest())
                out.append(hashlib.sha256(d.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(out, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            )
        c.forget()

    return map_arrow(docs.select(F.col(doc_id).alias("doc_id"), text_of(text).alias("text")), run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", KEPT)
