"""Language identification by rank-order profiles.

A text is its letters, with one blank for each run of other characters, and its profile is its most frequent
runs of one to three of these (ties by code), most frequent first. Each language has a profile learned from
labelled texts. The distance is the sum, over the text's profile, of how far each run stands out of its place
in the language's profile (the profile size for a run that is not there); the nearest language wins.

Characters beyond the basic plane are folded into 16 bits. Defined results: null text, and text without
letters, gives ``und`` with score 0; ties go to the first language in order of name; without any labelled
text everything is ``und``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgrid.llm.words import code_points, letter_table, text_chunks

BLANK = 0x20


def gram_counts(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Index of the text, code and count of each run of one to three letters or blanks, by text and code."""
    points = code_points("\n".join(t.lower() for t in texts) + "\n")
    size = np.fromiter((len(t.lower()) + 1 for t in texts), np.int64, len(texts))
    doc = np.repeat(np.arange(len(texts), dtype=np.uint64), size)
    letter = letter_table()[points]
    letter[np.cumsum(size) - 1] = False
    c = np.where(letter, points & 0xFFFF, BLANK).astype(np.uint64)
    # one blank for a run of others, and one before the first letter of each text
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    before = np.flatnonzero(letter & ~np.concatenate([[False], letter[:-1]]))
    opening = before[(before == 0) | (doc[np.maximum(before - 1, 0)] != doc[before])]
    c, doc = np.insert(c[keep], np.searchsorted(np.flatnonzero(keep), opening), BLANK), np.insert(doc[keep], np.searchsorted(np.flatnonzero(keep), opening), doc[opening])
    if len(c) < 2:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    one = c[c != BLANK] | (doc[c != BLANK] << np.uint64(48))
    same2, same3 = doc[1:] == doc[:-1], doc[2:] == doc[:-2]
    two = ((c[:-1] << np.uint64(16)) | c[1:] | (doc[1:] << np.uint64(48)))[same2]
    three = ((c[:-2] << np.uint64(32)) | (c[1:-1] << np.uint64(16)) | c[2:] | (doc[2:] << np.uint64(48)))[same3]
    keys = np.concatenate([one, two, three])
    keys.sort()
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    count = np.diff(np.append(first, len(keys)))
    keys = keys[first]
    return (keys >> np.uint64(48)).astype(np.int64), keys & np.uint64((1 << 48) - 1), count


def ranked(doc: np.ndarray, code: np.ndarray, count: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The ``size`` most frequent of each text: text, code, rank from 0."""
    order = np.argsort((doc.astype(np.uint64) << np.uint64(32)) | (np.uint64(0xFFFFFFFF) - count.astype(np.uint64)), kind="stable")
    d = doc[order]
    first = np.flatnonzero(np.concatenate([[True], d[1:] != d[:-1]])) if len(d) else np.zeros(0, np.int64)
    rank = np.arange(len(d)) - np.repeat(first, np.diff(np.append(first, len(d))))
    top = rank < size
    return d[top], code[order][top], rank[top]


class Profiles:
    def __init__(self, ranks: dict[str, list[int]], size: int, text_size: int) -> None:
        self.langs, self.size, self.text_size = sorted(ranks), size, text_size
        self.codes = np.unique(np.array([c for v in ranks.values() for c in v], np.uint64))
        self.rank = np.full((len(self.codes) + 1, len(self.langs)), -1, np.int32)
        for j, lang in enumerate(self.langs):
            self.rank[np.searchsorted(self.codes, np.array(ranks[lang], np.uint64)), j] = np.arange(len(ranks[lang]))

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        d, code, rank = ranked(*gram_counts(texts), self.text_size)
        n = np.bincount(d, minlength=len(texts))
        at = np.minimum(np.searchsorted(self.codes, code), max(len(self.codes) - 1, 0))
        known = self.codes[at] == code if len(self.codes) else np.zeros(len(code), bool)
        place = self.rank[np.where(known, at, len(self.codes))]
        out = np.where(place < 0, self.size, np.minimum(np.abs(place - rank[:, None]), self.size))
        dist = np.stack([np.bincount(d, out[:, j], minlength=len(texts)) for j in range(len(self.langs))], 1)
        best = dist.argmin(1)
        near = np.sort(dist, axis=1)
        second = near[:, 1] if len(self.langs) > 1 else np.full(len(texts), 1.0) * self.size * np.maximum(n, 1)
        score = np.where(n > 0, second / np.maximum(near[:, 0] + second, 1e-9), 0.0)
        return [self.langs[b] if k else "und" for b, k in zip(best.tolist(), n.tolist(), strict=True)], np.clip(score, 0, 1).tolist()


def learn(labelled: DataFrame, size: int = 400, text_size: int = 300, sample_docs: int = 50_000, most_langs: int = 500) -> Profiles | None:
    """Profiles from rows of (doc_id, text, lang): at most about ``sample_docs`` of them, drawn by a hash of the id.

    Counts are added up on the executors; the driver receives ``size`` codes for each of at most
    ``most_langs`` languages (more raise ``ValueError``).
    """
    own = labelled.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select(F.col("doc_id").cast("string").alias("doc_id"), "text", "lang")
    n = own.select("lang").count()
    if n > sample_docs:
        own = own.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(1_000_000 * sample_docs / n) + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs = batch.column(1).to_pylist()
            names = sorted(set(langs))
            number = np.array([names.index(x) for x in langs], np.int64)
            for a, b, texts in text_chunks(batch.column(0)):
                doc, code, count = gram_counts(texts)
                key, where = np.unique((number[a:b][doc].astype(np.uint64) << np.uint64(48)) | code, return_inverse=True)
                total = np.bincount(where, count, minlength=len(key)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array([names[i] for i in (key >> np.uint64(48)).tolist()]), pa.array((key & np.uint64((1 << 48) - 1)).astype(np.int64)), pa.array(total)], ["lang", "code", "n"])

    counts = own.select("text", "lang").mapInArrow(run, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    tops = counts.groupBy("lang").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("n")).alias("n"), "code"))), 1, size).alias("top"))
    rows = tops.limit(most_langs + 1).collect()
    if len(rows) > most_langs:
        raise ValueError(f"more than {most_langs} languages")
    return Profiles({r["lang"]: [t["code"] for t in r["top"]] for r in rows}, size, text_size) if rows else None


def identify(docs: DataFrame, profiles: Profiles | None) -> DataFrame:
    """doc_id, lang_pred, score of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, texts in text_chunks(batch.column(1)):
                lang, score = profiles.predict(texts) if profiles else (["und"] * (b - a), [0.0] * (b - a))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(lang, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"]).mapInArrow(run, "doc_id long, lang_pred string, score double")
