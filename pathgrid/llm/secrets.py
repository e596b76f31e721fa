"""Secret scans by grammar inference.

Base patterns find credentials of three kinds in all documents; the strings they find are the labelled
credentials. Other long tokens of the documents show what ordinary ones look like. Each set gives a
probabilistic prefix tree over character classes, whose states are merged where Hoeffding's bound cannot tell
their futures apart (red and blue states, as in stochastic merging). The automata score every candidate of every
text, base spans too, by its log-likelihood per symbol above that of an ordinary token. A token that is in no
base span is added as a span of kind ``format`` if it scores at least the margin, which is set on strings that no
automaton was fitted on: where recall less ``FALSE_WEIGHT`` times the share of ordinary tokens above it is best.
(Ordinary tokens that score as three quarters of the credentials do are taken for unlabelled credentials there.)
Base spans always stay.

The fit is bounded: of each kind the ``examples`` distinct strings of least hash among all documents, of at most
``LONGEST`` characters (longer ones are left out of the fit, not cut); half of the ordinary and a quarter of the
credentials only measure the margin and the recall. Scoring reads candidates of any length whole.

Defined results: null text counts as empty; spans are in code points, end exclusive; an assignment's span is
the whole match, its score that of the value; without credentials or without ordinary tokens there is no
automaton, no score and no added span; equal rows get equal spans.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathgrid.llm.words import code_points, text_chunks

#: The base patterns.
ASSIGN = re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
KEYWORDS = ("password", "passwd", "secret", "token", "api_key", "apikey")
KINDS = ("assign", "access", "hex", "format")
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST, TOKEN_LEAST = 12, 18, 16, 12
LONGEST, FALSE_WEIGHT, LEAST_MARGIN = 256, 10.0, 0.25

SYMBOLS = {c: s for s, chars in {"d": "0123456789", "h": "abcdef", "l": "ghijklmnopqrstuvwxyz", "H": "ABCDEF", "U": "GHIJKLMNOPQRSTUVWXYZ"}.items() for c in chars}
END = "$"
ALPHABET = "dhlHU+/_=-." + END


def _class_table(chars: str) -> np.ndarray:
    out = np.zeros(0x110000, bool)
    out[[ord(c) for c in chars]] = True
    return out


_HEX = _class_table("0123456789abcdef")
_TOKEN = _class_table("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-.")
_CODES = np.zeros(128, np.int64)
for _c in range(128):
    _CODES[_c] = max(0, ALPHABET.find(SYMBOLS.get(chr(_c), chr(_c))))


def _runs(points: np.ndarray, table: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    edge = np.flatnonzero(np.diff(table[points].view(np.int8), prepend=0, append=0))
    start, end = edge[0::2], edge[1::2]
    long = end - start >= least
    return start[long], end[long]


def _trimmed(points: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans without the full stops at their ends."""
    other = np.flatnonzero(points != 46)
    first = np.searchsorted(other, start)
    last = np.searchsorted(other, end) - 1
    some = first <= last
    return other[first[some]], other[last[some]] + 1


def _assignments(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches that do not overlap; the pattern is tried only where a keyword stands."""
    low = text.replace("İ", "i").lower()
    at = {k: low.find(k) for k in KEYWORDS}
    at = {k: v for k, v in at.items() if v >= 0}
    pos = 0
    while at:
        for k in [k for k, v in at.items() if v < pos]:
            at[k] = low.find(k, pos)
            if at[k] < 0:
                del at[k]
        if not at:
            return
        here = min(at.values())
        m = ASSIGN.match(text, here)
        if m:
            if len(m[1]) >= ASSIGN_LEAST:
                yield m.span()
            pos = m.end()
        else:
            pos = here + 1


def find_spans(texts: list[str]) -> tuple[list[list[tuple[int, int, int]]], list[list[tuple[int, int]]]]:
    """Base spans of each text as (start, kind, end), and its other long tokens as (start, end).

    A token neither starts nor ends with a full stop.
    """
    points = code_points("\n".join(texts) + "\n")
    first = np.concatenate([[0], np.cumsum([len(t) + 1 for t in texts])])
    base: list[list[tuple[int, int, int]]] = [[] for _ in texts]
    others: list[list[tuple[int, int]]] = [[] for _ in texts]
    for table, least, keep in ((_HEX, HEX_LEAST, True), (_TOKEN, TOKEN_LEAST, False)):
        start, end = _runs(points, table, least)
        if not keep and len(start):
            start, end = _trimmed(points, start, end)
            start, end = start[end - start >= least], end[end - start >= least]
        doc = np.searchsorted(first, start, side="right") - 1
        for d, s, e in zip(doc.tolist(), (start - first[doc]).tolist(), (end - first[doc]).tolist(), strict=True):
            if keep:
                base[d].append((s, 2, e))
            else:
                others[d].append((s, e))
    for d, text in enumerate(texts):
        base[d] += [(s, 0, e) for s, e in _assignments(text)]
        if "AKIA" in text:
            base[d] += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if len(m[0]) >= ACCESS_LEAST]
        base[d].sort()
        if base[d] and others[d]:
            others[d] = [(s, e) for s, e in others[d] if not any(s < be and bs < e for bs, _, be in base[d])]
    return base, others


def symbols(token: str) -> str:
    return "".join(SYMBOLS.get(c, c) for c in token)


class Automaton:
    """A probabilistic automaton merged from the prefix tree of its examples."""

    def __init__(self, words: list[str], alpha: float = 0.05) -> None:
        self.next: list[dict[str, int]] = [{}]
        self.count: list[dict[str, int]] = [{}]
        for w in words:
            q = 0
            for s in w:
                self.count[q][s] = self.count[q].get(s, 0) + 1
                if s not in self.next[q]:
                    self.next[q][s] = len(self.next)
                    self.next.append({})
                    self.count.append({})
                q = self.next[q][s]
            self.count[q][END] = self.count[q].get(END, 0) + 1
        self.bound = math.sqrt(0.5 * math.log(2 / alpha))
        self.merge_all()
        total = np.array([[sum(c.values())] for c in self.count], np.float64)
        count = np.array([[c.get(s, 0) for s in ALPHABET] for c in self.count], np.float64)
        self.step = np.array([[n.get(s, 0) for s in ALPHABET] for n in self.next], np.int64)
        self.logp = np.log((count + 0.5) / (total + 0.5 * len(ALPHABET)))

    def differ(self, a: int, b: int) -> bool:
        """Do the futures of two states differ by more than chance allows?"""
        todo = [(a, b)]
        while todo:
            p, q = todo.pop()
            cp, cq = self.count[p], self.count[q]
            n, m = sum(cp.values()), sum(cq.values())
            if not n or not m:
                continue
            limit = self.bound * (1 / math.sqrt(n) + 1 / math.sqrt(m))
            if any(abs(cp.get(s, 0) / n - cq.get(s, 0) / m) > limit for s in cp.keys() | cq.keys()):
                return True
            todo += [(self.next[p][s], self.next[q][s]) for s in self.next[q] if s in self.next[p] and self.next[p][s] != self.next[q][s]]
        return False

    def fold(self, red: int, blue: int) -> None:
        """Adds the tree below ``blue`` to ``red`` and what follows it."""
        todo = [(red, blue)]
        while todo:
            p, q = todo.pop()
            for s, n in self.count[q].items():
                self.count[p][s] = self.count[p].get(s, 0) + n
            for s, child in self.next[q].items():
                if s in self.next[p]:
                    todo.append((self.next[p][s], child))
                else:
                    self.next[p][s] = child

    def merge_all(self) -> None:
        red = [0]
        blue = [(0, s) for s in sorted(self.next[0])]
        while blue:
            blue.sort(key=lambda x: -self.count[x[0]].get(x[1], 0))
            parent, s = blue.pop(0)
            state = self.next[parent][s]
            if state in red:
                continue
            for r in red:
                if not self.differ(r, state):
                    self.next[parent][s] = r
                    self.fold(r, state)
                    break
            else:
                red.append(state)
            blue = [(r, x) for r in red for x in sorted(self.next[r]) if self.next[r][x] not in red]
        number = {r: i for i, r in enumerate(red)}
        self.next = [{s: number[q] for s, q in self.next[r].items()} for r in red]
        self.count = [self.count[r] for r in red]

    def likelihood(self, word: str) -> float:
        """Mean log probability of a symbol; unseen symbols get half a count and lead to the start state."""
        points = code_points(word)
        codes = np.array([max(0, ALPHABET.find(chr(p))) for p in points], np.int64)
        return float(self.likelihoods(codes, np.array([0]), np.array([len(codes)]))[0]) if len(codes) else 0.0

    def likelihoods(self, codes: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """The same of many spans of symbol codes: all advance by one symbol at a time."""
        size = end - start
        order = np.argsort(-size, kind="stable")
        at, longest = start[order], size[order]
        state, total = np.zeros(len(order), np.int64), np.zeros(len(order))
        left = len(order)
        for i in range(int(longest[0]) if len(order) else 0):
            while longest[left - 1] <= i:
                left = int(np.searchsorted(-longest, -i, side="left"))
            symbol = codes[at[:left] + i]
            total[:left] += self.logp[state[:left], symbol]
            state[:left] = self.step[state[:left], symbol]
        out = np.empty(len(order))
        out[order] = total / np.maximum(longest, 1)
        return out


@dataclass
class Grammar:
    """The fitted automata, the margin, and what the strings left out of the fit say about it."""

    credential: list[Automaton] = field(default_factory=list)
    ordinary: Automaton | None = None
    margin: float = math.inf
    recall: dict[str, float] = field(default_factory=dict)
    false_rate: float = 0.0

    def scores(self, points: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Of each span: log-likelihood per symbol of the best credential automaton above that of an ordinary token."""
        codes = _CODES[np.minimum(points, 127)]
        best = np.max([a.likelihoods(codes, start, end) for a in self.credential], axis=0)
        return best - self.ordinary.likelihoods(codes, start, end)

    def score(self, token: str) -> float:
        points = code_points(token)
        return float(self.scores(points, np.array([0]), np.array([len(points)]))[0])


def _order(value: str) -> int:
    return int.from_bytes(hashlib.blake2b(value.encode(), digest_size=7).digest(), "big")


def fit(by_kind: dict[int, list[str]], false_weight: float = FALSE_WEIGHT) -> Grammar:
    """The grammar of example strings (kinds 0 to 2: credentials, 3: ordinary), in any order."""
    mine: dict[int, list[str]] = {}
    test: dict[int, list[str]] = {}
    for k, values in by_kind.items():
        every = 2 if k == 3 else 4
        ordered = sorted(set(values), key=lambda v: (_order(v), v))
        test[k] = ordered[::every] if len(ordered) >= 2 * every else []
        mine[k] = sorted(symbols(v) for v in (ordered if not test[k] else [v for i, v in enumerate(ordered) if i % every]))
    known = [k for k in range(3) if mine.get(k)]
    if not known or not mine.get(3):
        return Grammar()
    g = Grammar([Automaton(mine[k]) for k in known], Automaton(mine[3]))

    def scores(values: list[str]) -> np.ndarray:
        size = np.fromiter(map(len, values), np.int64, len(values))
        return g.scores(code_points("".join(values)), np.cumsum(size) - size, np.cumsum(size)) if values else np.zeros(0)

    plain, real = np.sort(scores(test[3])), np.sort(np.concatenate([scores(test[k]) for k in known]))
    g.margin = LEAST_MARGIN
    if len(real):
        plain = plain[plain < np.quantile(real, 0.25)]
        level = np.unique(np.concatenate([plain, real]))
        above = lambda x: 1 - np.searchsorted(x, level, side="left") / max(1, len(x))
        best = int(np.argmax(above(real) - false_weight * above(plain)))
        g.margin = max(LEAST_MARGIN, float(level[best] + level[max(0, best - 1)]) / 2)
    g.false_rate = float((plain >= g.margin).mean()) if len(plain) else 0.0
    g.recall = {KINDS[k]: float((scores(test[k]) >= g.margin).mean()) for k in known if test[k]}
    return g


def learn(docs: DataFrame, examples: int = 2_000, ordinary: int = 8_000, false_weight: float = FALSE_WEIGHT) -> Grammar:
    """The grammar of the documents' own credentials.

    All documents are read; a task keeps the ``examples`` (or ``ordinary``) distinct strings of least hash of each
    kind, and so does every later step, so that many reach the driver in the end.
    """
    most = [examples] * 3 + [ordinary]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict[str, int]] = [{} for _ in most]

        def cut(k: int) -> None:
            held[k] = dict(sorted(held[k].items(), key=lambda x: (x[1], x[0]))[: most[k]])

        for batch in batches:
            for _, _, texts in text_chunks(batch.column(0)):
                for text, base, others in zip(texts, *find_spans(texts), strict=True):
                    found = [(kind, ASSIGN.match(text, s)[1] if kind == 0 else text[s:e]) for s, kind, e in base]
                    for kind, value in found + [(3, text[s:e]) for s, e in others]:
                        if len(value) <= LONGEST and value not in held[kind]:
                            held[kind][value] = _order(value)
                for k in range(4):
                    if len(held[k]) > 4 * most[k]:
                        cut(k)
        for k in range(4):
            cut(k)
            yield pa.RecordBatch.from_arrays([pa.array([k] * len(held[k]), pa.int32()), pa.array(list(held[k]), pa.string()), pa.array(list(held[k].values()), pa.int64())], ["kind", "value", "place"])

    found = docs.select("text").mapInArrow(run, "kind int, value string, place long").distinct()
    limit = F.when(F.col("kind") == 3, ordinary).otherwise(examples)
    for keys in (("kind", F.pmod(F.col("place"), F.lit(64))), ("kind",)):  # salted first
        w = Window.partitionBy(*keys).orderBy("place", "value")
        found = found.withColumn("__n", F.row_number().over(w)).where(F.col("__n") <= limit).drop("__n")
    rows = found.collect()
    return fit({k: [r["value"] for r in rows if r["kind"] == k] for k in range(4)}, false_weight)


def scan(docs: DataFrame, grammar: Grammar | None = None) -> DataFrame:
    """doc_id and ``spans``: array of (kind, start, stop, score), by start, then kind as listed in KINDS."""
    g = grammar if grammar is not None else learn(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("score", pa.float64())]))
        for batch in batches:
            for a, b, texts in text_chunks(batch.column(1)):
                rows = []  # (text, start, kind, end, start and end of what is scored)
                for d, (text, base, others) in enumerate(zip(texts, *find_spans(texts), strict=True)):
                    rows += [(d, s, k, e, *(ASSIGN.match(text, s).span(1) if k == 0 else (s, e))) for s, k, e in base]
                    rows += [(d, s, 3, e, s, e) for s, e in others]
                first = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
                score = [None] * len(rows)
                if rows and g.credential:
                    at = np.array([(first[r[0]] + r[4], first[r[0]] + r[5]) for r in rows], np.int64)
                    score = g.scores(code_points("".join(texts)), at[:, 0], at[:, 1]).tolist()
                out: list[list[dict]] = [[] for _ in texts]
                for (d, s, k, e, *_), x in sorted(zip(rows, score, strict=True), key=lambda r: r[0][:4]):
                    if k < 3 or (x is not None and x >= g.margin):
                        out[d].append({"kind": KINDS[k], "start": s, "stop": e, "score": x})
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(out, kind)], ["doc_id", "spans"])

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"]).mapInArrow(run, "doc_id long, spans array<struct<kind: string, start: bigint, stop: bigint, score: double>>")


def joined(spans: str = "spans") -> F.Column:
    """Digest form of a span column: kind:start:stop, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")


def base_digest(text_spans: list[tuple[int, int, int]]) -> str:
    return hashlib.sha256(",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in text_spans).encode()).hexdigest()
