"""Hierarchical multi-length packing.

Every document is tokenised once and cut into windows of several context sizes. A document longer than the
largest window first gives full largest windows; what is left is routed to the tier of the smallest context
that holds it. Tiers are packed from the longest to the shortest: a window starts with a document of its own
tier and the gap is filled with whole documents of shorter tiers (best fit), then with a cut one, so windows
leave full. Windows are dealt into step groups of equal token counts.

All of it happens inside the task that reads the documents: nothing is shuffled, a task holds one bounded
pool of token ids, and a retried task gives the same rows. At the end of a task the rest of the pool is cut
along the binary digits of its size, so it needs no padding either.

Defined results: null text counts as empty (one end id); a null doc_id stays null; repeated rows are packed
as often as they occur, and ``doc_number``, unique to each input row, tells their pieces apart; a word of any
length is tokenised whole; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import bisect
import re
import unicodedata
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from pathgrid.llm.words import code_points, span_hashes, text_chunks

SCHEMA = "doc_id long, doc_number long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long, tier int, step_group long"
END_ID = 1


def _ranges(points: list[int]) -> str:
    out, i = [], 0
    while i < len(points):
        j = i
        while j + 1 < len(points) and points[j + 1] == points[j] + 1:
            j += 1
        out.append(f"\\u{points[i]:04x}-\\u{points[j]:04x}")
        i = j + 1
    return "".join(out)


def _byte_characters() -> dict[int, str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    return {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}


class WordPieces:
    """The given tokenizer, with the pieces of each word remembered.

    The vocabulary splits a text into words before it merges characters, so a text's ids are those of its
    words, one after another. For texts in Latin characters the words are found here, for a whole batch at
    once, and looked up by 64-bit hash in an open-addressed table; only words not seen before reach the
    tokenizer's merges. Any other text goes to the tokenizer whole.
    """

    #: Fixed values of the tokenizer's splitting rule: an apostrophe and these letters are a word of their own.
    SUFFIXES = ("s", "t", "m", "d", "re", "ve", "ll")
    SLOTS = 1 << 21
    REMEMBERED = 1_000_000
    MOST_IDS = 1 << 23  # ids of all words that are remembered; a batch may add its own on top

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.merge = self.model.model.tokenize
        self.bytes = _byte_characters()
        low = [c for c in range(0x21, 0x250) if not 0x7F <= c <= 0xA0 and c != 0x130]
        self.foreign = re.compile(f"[^ \\t\\n\\r{_ranges(low)}]")
        self.special = tuple(t.content for t in self.model.get_added_tokens_decoder().values())
        self.kind = np.zeros(0x300, np.int8)  # 0 space, 1 letter, 2 number, 3 other
        for c in range(0x21, 0x300):
            self.kind[c] = {"L": 1, "N": 2}.get(unicodedata.category(chr(c))[0], 3)
        self.forget()

    def forget(self) -> None:
        self.keys, self.at = np.zeros(self.SLOTS, np.uint64), np.zeros(self.SLOTS, np.int32)
        self.first, self.size = np.zeros(self.REMEMBERED + 1, np.int64), np.zeros(self.REMEMBERED + 1, np.int32)
        self.flat, self.words, self.used = np.zeros(1 << 20, np.uint32), 0, 0

    def plain(self, text: str) -> bool:
        return not self.foreign.search(text) and not any(s in text for s in self.special)

    def whole(self, text: str) -> np.ndarray:
        return np.asarray(self.model.encode(text, add_special_tokens=False).ids, dtype="<u4")

    def pieces(self, word: str) -> list[int]:
        return [t.id for t in self.merge(word if word.isascii() else word.encode().decode("latin-1").translate(self.bytes))]

    def split(self, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Start and end of each word in lower-case code points that end with a space."""
        kind = self.kind[points]
        begins = np.empty(len(points), bool)
        begins[0] = True
        np.not_equal(kind[1:], kind[:-1], out=begins[1:])
        begins |= kind == 2
        quote = np.flatnonzero(points == 39)
        if len(quote):
            quote = quote[(quote == 0) | (kind[quote - 1] != 3)]
            padded = np.concatenate([points, np.zeros(3, points.dtype)])
            for suffix in self.SUFFIXES:
                hit = quote[np.logical_and.reduce([padded[quote + 1 + i] == ord(c) for i, c in enumerate(suffix)])]
                begins[hit + 1] = False
                begins[hit + 1 + len(suffix)] = True
        edge = np.flatnonzero(begins)
        full = kind[edge] != 0
        return edge[full], np.append(edge[1:], len(points))[full]

    def place(self, h: np.ndarray) -> np.ndarray:
        """Slot of each hash: its own, or the free one where it belongs."""
        mask = np.uint64(self.SLOTS - 1)
        slot = h & mask
        todo = np.arange(len(h))
        while len(todo):
            there = self.keys[slot[todo]]
            todo = todo[(there != h[todo]) & (there != 0)]
            slot[todo] = (slot[todo] + np.uint64(1)) & mask
        return slot

    def learn(self, h: np.ndarray, words: list[str]) -> None:
        ids = [self.pieces(w) for w in words]
        n = np.fromiter(map(len, ids), np.int32, len(ids))
        flat = np.fromiter(chain.from_iterable(ids), np.uint32, int(n.sum()))
        while self.used + len(flat) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.used : self.used + len(flat)] = flat
        number = self.words + 1 + np.arange(len(h), dtype=np.int32)
        self.first[number], self.size[number] = self.used + np.cumsum(n) - n, n
        self.words, self.used = self.words + len(h), self.used + len(flat)
        left = np.arange(len(h))
        while len(left):
            slot = self.place(h[left])
            self.keys[slot], self.at[slot] = h[left], number[left]
            left = left[self.keys[slot] != h[left]]

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each text, without the end id."""
        out: list = [None] * len(texts)
        plain = [i for i, t in enumerate(texts) if self.plain(t)]
        for i in set(range(len(texts))).difference(plain):
            out[i] = self.whole(texts[i])
        if not plain:
            return out
        joined = " ".join([texts[i].lower() for i in plain]) + " "
        points = code_points(joined)
        start, end = self.split(points)
        h = span_hashes(points, start, end)
        h[h == 0] = 1
        number = self.lookup(h)
        if len(miss := np.flatnonzero(number == 0)):
            fresh, where = np.unique(h[miss], return_index=True)
            if self.words and (self.words + len(fresh) > self.REMEMBERED or self.used > self.MOST_IDS):
                self.forget()
                return self.encode(texts)
            if len(fresh) > self.REMEMBERED:
                return self.slowly(texts, out, plain)
            at = miss[where]
            self.learn(fresh, [joined[a:b] for a, b in zip(start[at].tolist(), end[at].tolist(), strict=True)])
            number[miss] = self.lookup(h[miss])
        n = self.size[number].astype(np.int64)
        stop = np.cumsum(n)
        ids = self.flat[np.arange(stop[-1] if len(stop) else 0) - np.repeat(stop - n - self.first[number], n)]
        bounds = np.searchsorted(start, np.cumsum([len(texts[i]) + 1 for i in plain]))
        cut = np.concatenate([[0], stop])[bounds]
        begin = 0
        for i, b in zip(plain, cut.tolist(), strict=True):
            out[i], begin = ids[begin:b], b
        return out

    def slowly(self, texts: list[str], out: list, plain: list[int]) -> list[np.ndarray]:
        for i in plain:
            out[i] = self.whole(texts[i])
        return out

    def lookup(self, h: np.ndarray) -> np.ndarray:
        """Number of each known word, 0 for others."""
        slot = self.place(h)
        return np.where(self.keys[slot] == h, self.at[slot], 0)


class Packer:
    """One task's windows. A piece is (doc, start, ids, doc_tokens); doc is (doc_id, doc_number), ids are bytes of four per token."""

    def __init__(self, task: int, tiers: tuple[int, ...], pool_tokens: int, step_tokens: int) -> None:
        self.tiers, self.top = tuple(sorted(tiers)), max(tiers)
        self.pool_tokens, self.step_tokens = pool_tokens, step_tokens
        self.next_window, self.next_group = task << 33, task << 33
        self.held, self.next_doc = 0, task << 33
        self.pool: list[list[tuple]] = [[] for _ in self.tiers]  # by tier, sorted by (length, arrival)
        self.arrival = 0
        self.open: dict[int, tuple[int, int]] = {}  # tier -> (step group, tokens in it)
        self.out: list[tuple] = []

    def group_of(self, size: int) -> int:
        group, filled = self.open.get(size, (None, 0))
        if group is None or filled + size > self.step_tokens:
            group, filled = self.next_group, 0
            self.next_group += 1
        self.open[size] = (group, filled + size)
        return group

    def emit(self, pieces: list[tuple], size: int) -> None:
        group, at = self.group_of(size), 0
        for doc, start, ids, total in pieces:
            n = len(ids) // 4
            self.out.append((*doc, start, n, ids, total, self.next_window, at, size, group))
            at += n
        self.next_window += 1

    def route(self, doc, start: int, ids: bytes, total: int) -> None:
        n = len(ids) // 4
        if not n:
            return
        self.arrival += 1
        bisect.insort(self.pool[bisect.bisect_left(self.tiers, n)], (n, self.arrival, doc, start, ids, total))
        self.held += n

    def add(self, doc_id, ids: bytes) -> None:
        total, at, step, doc = len(ids) // 4, 0, self.top * 4, (doc_id, self.next_doc)
        self.next_doc += 1
        while len(ids) - at >= step:
            self.emit([(doc, at // 4, ids[at : at + step], total)], self.top)
            at += step
        self.route(doc, at // 4, ids[at:], total)
        if self.held >= self.pool_tokens:
            self.pack(self.pool_tokens // 8)

    def take_fitting(self, gap: int, below: int) -> tuple | None:
        """The longest pooled piece of the tiers up to ``below`` that fits the gap."""
        for k in range(min(below, bisect.bisect_left(self.tiers, gap)), -1, -1):
            tier = self.pool[k]
            i = bisect.bisect_right(tier, (gap, float("inf"))) - 1
            if i >= 0:
                return tier.pop(i)
        return None

    def take_shortest(self) -> tuple | None:
        return next((tier.pop(0) for tier in self.pool if tier), None)

    def fill(self, size: int, own: int) -> bool:
        """Packs one window of ``size`` that starts with a piece of tier ``own``."""
        if self.held < size:
            return False
        pieces, gap = [], size
        got = self.pool[own].pop() if self.pool[own] and self.pool[own][-1][0] <= size else self.take_fitting(size, own)
        while gap:
            if got is None:
                got = self.take_fitting(gap, len(self.tiers) - 1) or self.take_shortest()
            n, _, doc, start, ids, total = got
            self.held -= n
            if n > gap:
                self.route(doc, start + gap, ids[gap * 4 :], total)
                ids, n = ids[: gap * 4], gap
            pieces.append((doc, start, ids, total))
            gap -= n
            got = None
        self.emit(pieces, size)
        return True

    def pack(self, leave: int) -> None:
        """Windows of the longest tier first; the pool keeps at most about ``leave`` tokens."""
        for own in range(len(self.tiers) - 1, -1, -1):
            size = self.tiers[own]
            while self.pool[own] and self.held > leave and self.fill(size, own):
                pass
        while self.held > max(leave, self.top) and self.fill(self.top, len(self.tiers) - 1):
            pass

    def finish(self) -> None:
        self.pack(0)
        while self.held:
            self.fill(min(self.top, 1 << (self.held.bit_length() - 1)), len(self.tiers) - 1)

    def rows(self) -> pa.RecordBatch:
        cols = list(zip(*self.out, strict=True)) or [[]] * 10
        self.out = []
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
        names = ("doc_id", "doc_number", "start", "length", "ids", "doc_tokens", "sequence_id", "offset", "tier", "step_group")
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)


@lru_cache(maxsize=2)
def word_pieces(path: str) -> WordPieces:
    """One per Python worker: workers are reused, and so are the words they have seen."""
    return WordPieces(path)


def default_vocabulary() -> str:
    from pathgrid import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def pack_documents(docs: DataFrame, vocabulary: str | None = None, tiers: tuple[int, ...] = (256, 512, 1024, 2048), pool_tokens: int = 1_000_000, step_tokens: int = 65_536) -> DataFrame:
    """Pieces of documents in windows: SCHEMA. ``ids`` are little-endian 32-bit token ids.

    ``tiers`` are powers of two; ``pool_tokens`` bounds what a task holds; ``step_tokens`` is the size of a
    step group, in which all windows have one length (the last groups of a task may be smaller).
    """
    if any(t & (t - 1) or t < 1 for t in tiers):
        raise ValueError("context sizes must be powers of two")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        pieces = word_pieces(vocabulary or default_vocabulary())
        packer = Packer(TaskContext.get().partitionId(), tiers, pool_tokens, step_tokens)
        end = np.asarray([END_ID], dtype="<u4").tobytes()
        for batch in batches:
            ids = batch.column(0).to_pylist()
            for at, to, texts in text_chunks(batch.column(1)):
                for doc, tokens in zip(ids[at:to], pieces.encode(texts), strict=True):
                    packer.add(doc, tokens.tobytes() + end)
                if packer.out:
                    yield packer.rows()
        packer.finish()
        if packer.out:
            yield packer.rows()

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"]).mapInArrow(run, SCHEMA)
