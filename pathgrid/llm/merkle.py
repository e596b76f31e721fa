"""Merkle trees over sections, paragraphs and pieces of a text.

A paragraph is a line; a section is a run of paragraphs that a blank line ends, or a paragraph whose digest
is divisible by eight; a paragraph is cut into pieces of about four words where a hash of the last eight
characters says so. All cuts depend on nearby text alone, so an edit changes the pieces it touches and the
branches above them. The root is a digest of all below it: equal roots mean equal texts.

A fingerprint holds the tree: the root, then (after colons, in base 64) sections, paragraphs and pieces in order,
the first two as 32 bits of their digest and the number of their children, the last as 24 bits of their hash. Two
fingerprints are compared from the top: a branch that both hold is shared whole, only the children of differing
branches are looked at, and pieces under differing paragraphs are matched last. Likeness is the share of pieces
under shared branches; what is left locates the edit.

Defined results: null text counts as empty (one empty paragraph, no pieces; two empty texts have likeness 1);
documents with equal doc_id follow each other in the order of their texts; null doc_ids come last.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgrid.llm.words import _U, _power_tables, chunks, code_points, mix

REACH, MASK = 8, 3
NOWHERE = "CAST(array() AS array<struct<part: int, guest: int>>)"


def _pieces(texts: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Of each text: where its pieces begin, and their 64-bit hashes."""
    points = code_points("".join(texts))
    size = np.fromiter(map(len, texts), np.int64, len(texts))
    first = np.concatenate([[0], np.cumsum(size)])
    n = len(points)
    if not n:
        return [(np.zeros(0, np.int64), np.zeros(0, _U)) for _ in texts]
    up, down = _power_tables(n + 1)
    total = np.zeros(n + 1, _U)
    np.cumsum((points.astype(_U) + _U(1)) * up[:n], out=total[1:])
    line = points == 10
    space = np.flatnonzero(line | (points == 32)) + 1
    space = space[space < n]
    text_of = np.searchsorted(first, space, side="right") - 1
    back = np.maximum(space - REACH, first[text_of])
    local = mix((total[space] - total[back]) * down[back])
    cut = np.zeros(n, bool)
    cut[space[line[space - 1] | (local & _U(MASK) == 0)]] = True
    cut[first[:-1][size > 0]] = True
    begin = np.flatnonzero(cut)
    end = np.append(begin[1:], n)
    h = mix((total[end] - total[begin]) * down[begin] + (end - begin).astype(_U))
    at = np.searchsorted(begin, first)
    return [(begin[a:b] - f, h[a:b]) for a, b, f in zip(at[:-1], at[1:], first[:-1], strict=True)]


def _digest(*parts: bytes) -> bytes:
    return hashlib.blake2b(b"".join(parts), digest_size=16).digest()


def _branches(text: str) -> tuple[bytes, list[tuple[int, int, bytes]], list[tuple[int, int, bytes]]]:
    """Root, sections and paragraphs; the last two as (start, end, digest)."""
    paragraphs, at = [], 0
    for line in text.split("\n"):
        paragraphs.append((at, at + len(line), hashlib.blake2b(line.encode("utf-8", "surrogatepass"), digest_size=16).digest()))
        at += len(line) + 1
    sections, run = [], []
    for p in paragraphs:
        run.append(p)
        if p[0] == p[1] or p[2][0] & 7 == 0:
            sections.append((run[0][0], p[1], _digest(*(d for _, _, d in run))))
            run = []
    if run:
        sections.append((run[0][0], run[-1][1], _digest(*(d for _, _, d in run))))
    return _digest(len(text).to_bytes(8, "big"), *(d for _, _, d in sections)), sections, paragraphs


class Tree(NamedTuple):
    """What a fingerprint says. Children stand in order of their parents."""

    root: str
    sections: np.ndarray
    paragraphs_of: np.ndarray
    paragraphs: np.ndarray
    pieces_of: np.ndarray
    pieces: np.ndarray

    def encode(self) -> str:
        upper = [np.stack(x, 1).astype(">u4").tobytes() for x in ((self.sections, self.paragraphs_of), (self.paragraphs, self.pieces_of))]
        lower = (self.pieces.astype(">u4").view(np.uint8).reshape(-1, 4)[:, 1:]).tobytes()
        return ":".join([self.root, *(base64.b64encode(x).decode() for x in (*upper, lower))])


def decode(fingerprint: str) -> Tree:
    root, *parts = fingerprint.split(":")
    raw = [base64.b64decode(x) for x in parts]
    sections, paragraphs = (np.frombuffer(x, ">u4").reshape(-1, 2).astype(np.int64) for x in raw[:2])
    three = np.frombuffer(raw[2], np.uint8).reshape(-1, 3).astype(np.int64)
    return Tree(root, sections[:, 0], sections[:, 1], paragraphs[:, 0], paragraphs[:, 1], three[:, 0] << 16 | three[:, 1] << 8 | three[:, 2])


def _short(digests: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(d[:4] for d in digests), ">u4").astype(np.int64)


def trees(texts: list[str]) -> list[tuple[Tree, np.ndarray]]:
    """The tree of each text, and where its pieces begin."""
    out = []
    for text, (begin, h) in zip(texts, _pieces(texts), strict=True):
        root, sections, paragraphs = _branches(text)
        first = np.array([p[0] for p in paragraphs] + [len(text) + 1], np.int64)
        of = np.diff(np.searchsorted(begin, first))
        top = np.array([s[0] for s in sections] + [len(text) + 1], np.int64)
        out.append((Tree(root.hex(), _short([d for *_, d in sections]), np.diff(np.searchsorted(first[:-1], top)), _short([d for *_, d in paragraphs]), of, (h >> _U(40)).astype(np.int64)), begin))
    return out


def fingerprints(texts: list[str]) -> list[str]:
    return [t.encode() for t, _ in trees(texts)]


def _alone(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Which elements of x have no partner in y; each of y serves once."""
    order = np.argsort(x, kind="stable")
    xs, ys = x[order], np.sort(y)
    rank = np.arange(len(xs)) - np.searchsorted(xs, xs, side="left")
    out = np.empty(len(x), bool)
    out[order] = rank >= np.searchsorted(ys, xs, side="right") - np.searchsorted(ys, xs, side="left")
    return out


def differing(a: Tree, b: Tree) -> tuple[np.ndarray, np.ndarray]:
    """Which pieces of each tree lie under branches that the other lacks and have no partner there either."""
    if a.root == b.root:
        return np.zeros(len(a.pieces), bool), np.zeros(len(b.pieces), bool)
    open_a, open_b = _alone(a.sections, b.sections), _alone(b.sections, a.sections)
    for child, n in (("paragraphs", "paragraphs_of"), ("pieces", "pieces_of")):
        at_a, at_b = np.flatnonzero(np.repeat(open_a, getattr(a, n))), np.flatnonzero(np.repeat(open_b, getattr(b, n)))
        x, y = getattr(a, child), getattr(b, child)
        open_a, open_b = np.zeros(len(x), bool), np.zeros(len(y), bool)
        open_a[at_a], open_b[at_b] = _alone(x[at_a], y[at_b]), _alone(y[at_b], x[at_a])
    return open_a, open_b


def tree_likeness(a: Tree, b: Tree) -> float:
    if a.root == b.root:
        return 1.0
    total = len(a.pieces) + len(b.pieces)
    x, y = differing(a, b)
    return 1 - float(x.sum() + y.sum()) / total if total else 0.0


def likeness(a: str, b: str) -> float:
    """Share of the pieces of two fingerprints that lie under branches both hold; 1 if the roots are equal."""
    return tree_likeness(decode(a), decode(b))


def _spans(begin: np.ndarray, size: int, open_pieces: np.ndarray) -> list[tuple[int, int]]:
    """The pieces as spans of the text; adjacent ones are one span."""
    ends = np.append(begin[1:], size)
    edge = np.flatnonzero(np.diff(open_pieces.view(np.int8), prepend=0, append=0))
    return [(int(begin[i]), int(ends[j - 1])) for i, j in zip(edge[0::2].tolist(), edge[1::2].tolist(), strict=True)]


def changed_spans(old: str, new: str) -> list[tuple[int, int]]:
    """Spans of ``new`` under branches that ``old`` lacks."""
    (a, _), (b, begin) = trees([old, new])
    return _spans(begin, len(new), differing(a, b)[1])


def tree_nodes(docs: DataFrame) -> DataFrame:
    """All nodes: doc_id, level (0 root, 1 section, 2 paragraph, 3 piece), ordinal, start, stop, digest (hex)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), [t or "" for t in batch.column(1).to_pylist()]
            for a, b in chunks(texts, 1_000_000):
                out = []
                for doc, text, (begin, h) in zip(ids[a:b], texts[a:b], _pieces(texts[a:b]), strict=True):
                    root, sections, paragraphs = _branches(text)
                    out.append((doc, 0, 0, 0, len(text), root.hex()))
                    for level, nodes in ((1, sections), (2, paragraphs)):
                        out += [(doc, level, i, s, e, d.hex()) for i, (s, e, d) in enumerate(nodes)]
                    ends = np.append(begin[1:], len(text)).tolist()
                    out += [(doc, 3, i, s, e, f"{int(d):016x}") for i, (s, e, d) in enumerate(zip(begin.tolist(), ends, h, strict=True))]
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], ["doc_id", "level", "ordinal", "start", "stop", "digest"])

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"]).mapInArrow(run, "doc_id long, level int, ordinal long, start long, stop long, digest string")


def edited(text: str, following: str) -> str:
    """The last half of the code points replaced by the first as many of the following text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def fingerprint_edits(docs: DataFrame, rows_in_range: int = 20_000, most_ranges: int = 20_000) -> DataFrame:
    """Each document's fingerprint, that of its edited text, their likeness, that to the next document's, and where
    the edited text's branches differ (``edits``: start:stop of code points, comma-joined).

    The next document is the one of the next smaller doc_id; after the last comes the first. Ids are cut into
    ranges at values found by one aggregate over the id column; a document whose id is a cut is the greatest
    of its range, and is also sent to the range above it, as the follower of the smallest id there. So the
    texts are shuffled once, no window spans the table and only the cuts (``most_ranges`` at most) reach the
    driver.
    """
    own = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.coalesce(docs["text"], F.lit("")).alias("text"))
    n, top = own.agg(F.count(F.lit(1)), F.max("doc_id")).first()
    ranges = int(min(most_ranges, max(1, n // rows_in_range + 1), n or 1))
    ranges = int(min(most_ranges, max(ranges, min(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), n // 50 + 1))))
    cuts: list[int] = []
    if ranges > 1:
        cuts = sorted({c for c in own.agg(F.percentile_approx("doc_id", [i / ranges for i in range(1, ranges)], 100_000)).first()[0] or () if c is not None and c < top})
    edges = np.array(cuts, np.int64)

    @F.pandas_udf("int")
    def range_of(ids: pd.Series) -> pd.Series:
        """Twice the number of the id's range, and 1 more if the id is the cut above it."""
        value = ids.to_numpy()
        part = np.searchsorted(edges, value, side="left")
        cut = np.append(edges, 0)[part] == value
        return pd.Series((part * 2 + (cut & (part < len(edges)))).astype(np.int32))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = None  # the row whose follower has not been seen: (part, guest, doc_id, text, fingerprint)
        for batch in batches:
            rows = list(zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True))
            for a, b in chunks([r[3] for r in rows], 1_000_000):
                line = [] if before is None else [before]
                line += [(*r, t) for r, (t, _) in zip(rows[a:b], trees([r[3] for r in rows[a:b]]), strict=True)]
                before = line[-1]
                pairs = [(x, y) for x, y in zip(line, line[1:], strict=False) if x[1] == 0 and x[0] == y[0]]
                if pairs:
                    changed = [edited(x[3], y[3]) for x, y in pairs]
                    new = trees(changed)
                    found = [_spans(begin, len(t), differing(x[4], tree)[1]) for (x, _), t, (tree, begin) in zip(pairs, changed, new, strict=True)]
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array([x[2] for x, _ in pairs], pa.int64()),
                            pa.array([len(x[3]) for x, _ in pairs], pa.int64()),
                            pa.array([hashlib.sha256(t.encode("utf-8", "surrogatepass")).hexdigest() for t in changed]),
                            pa.array([x[4].encode() for x, _ in pairs]),
                            pa.array([t.encode() for t, _ in new]),
                            pa.array([tree_likeness(x[4], t) for (x, _), (t, _) in zip(pairs, new, strict=True)], pa.float64()),
                            pa.array([tree_likeness(x[4], y[4]) for x, y in pairs], pa.float64()),
                            pa.array([",".join(f"{i}:{j}" for i, j in spans) for spans in found], pa.string()),
                        ],
                        ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next", "edits"],
                    )

    at = own.withColumn("__of", F.when(F.col("doc_id").isNull(), 0).otherwise(range_of(F.coalesce("doc_id", F.lit(0)))))
    guest = F.when(F.col("__of") % 2 == 1, F.array(F.struct((F.expr("__of div 2") + 1).cast("int").alias("part"), F.lit(1).alias("guest")))).otherwise(F.expr(NOWHERE))
    last = F.lit(True) if top is None else F.coalesce(F.col("doc_id") == int(top), F.lit(False))
    wrap = F.when(last, F.expr("array(named_struct('part', 0, 'guest', 2))")).otherwise(F.expr(NOWHERE))
    here = F.array(F.struct(F.expr("CAST(__of div 2 AS INT)").alias("part"), F.lit(0).alias("guest")))
    placed = at.withColumn("__place", F.explode(F.concat(here, guest, wrap))).select(F.col("__place.part").alias("part"), F.col("__place.guest").alias("guest"), "doc_id", "text")
    dealt = placed.repartition("part").sortWithinPartitions("part", "guest", F.col("doc_id").desc_nulls_last(), "text")
    return dealt.mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, edits string")
