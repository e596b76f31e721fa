"""Toxicity by class-conditional Kneser-Ney models.

Words of labelled texts give two models of the next character within a word, one of toxic and one of ordinary
texts. Their highest order counts, after up to ``ORDER - 1`` characters from the word's start on, are kept by
class; below it both back off to the same Kneser-Ney continuation counts, gathered from both classes, so a
rare expression is smoothed alike in both and only evidence of a class tells them apart. A text's two
log-likelihoods are divided by its length; their difference, over the whole text and over its strongest words,
is mapped to a score from 0 to 1 by a logistic fit on labelled texts that no count was taken from.

All labelled rows and all their runs of characters are counted, on the executors: a word gives its runs, the
runs that share the last two characters before their last one have all their contexts and shorter runs among
them, so each such group computes its own smoothed probabilities. Runs of six characters are limited by the
languages more than by the rows (290,000 distinct ones in 0.5 GB). The table of log-likelihood ratios, 12
bytes a run, is broadcast up to ``MOST_BROADCAST`` rows; a larger one is joined to the runs of the distinct
words of the texts, and their values to the texts.

Defined results: null text counts as empty; a text without words scores as a difference of 0 does; rows whose
label is null, or whose doc_id is in ``held_out``, teach nothing; several labels of a doc_id count as toxic
if one does; repeated rows count as often as they occur and score alike; without labels of both classes all
scores are 0; words of any length count whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgrid.llm.words import HashIndex, batch_points, bounded_words, code_points, mix, span_hashes, text_chunks, word_hashes
from pathgrid.runtime import checkpointed

ORDER, DISCOUNT = 6, 0.75
LEFT, RIGHT = 0x02, 0x03  # control characters that no word holds
MOST_PER_WORD = 12.0
PART = 256  # characters of a word in one row of the word table; longer words have several
MOST_BROADCAST = 5_000_000  # ratios, 12 bytes each
MOST_MARKS = 2_000_000  # labels to broadcast, 12 bytes each
FIT_SHARE = 4  # one in so many labelled rows is kept for the logistic fit


def _parts(word: str) -> list[tuple[str, int]]:
    """The marked word in parts, and how many first characters of each are context only."""
    marked = f"{chr(LEFT)}{word}{chr(RIGHT)}"
    if len(marked) <= PART:
        return [(marked, 1)]
    return [(marked[max(0, a - ORDER + 1) : a + PART], min(a, ORDER - 1) or 1) for a in range(0, len(marked), PART)]


def word_table_of(labelled: DataFrame) -> DataFrame:
    """h (hash of a lower-case word), part, piece, skip, toxic, ordinary: how often each word occurs in texts of
    each class; ``labelled``: text, toxic (0, 1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[int, list] = {}

        def flush() -> pa.RecordBatch:
            rows = [(h, i, piece, skip, c[1], c[0]) for h, c in counts.items() for i, (piece, skip) in enumerate(_parts(c[2]))]
            counts.clear()
            kinds = (pa.int64(), pa.int32(), pa.string(), pa.int32(), pa.int64(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["h", "part", "piece", "skip", "toxic", "ordinary"])

        for batch in batches:
            toxic = batch.column(1).to_pylist()
            for a, b, texts in text_chunks(batch.column(0)):
                points, first = batch_points(texts)
                start, end, h = word_hashes(points)
                label = np.array(toxic[a:b], np.int64)[np.searchsorted(first, start, side="right") - 1]
                keys, at, where = np.unique(h, return_index=True, return_inverse=True)
                n = np.bincount(where * 2 + label, minlength=2 * len(at)).reshape(-1, 2).tolist()
                for k, s, e, (x, y) in zip(keys.view(np.int64).tolist(), start[at].tolist(), end[at].tolist(), n, strict=True):
                    c = counts.get(k)
                    if c is None:
                        counts[k] = [x, y, points[s:e].tobytes().decode("utf-32-le", "surrogatepass")]
                    else:
                        c[0] += x
                        c[1] += y
                if len(counts) > 100_000:
                    yield flush()
        if counts:
            yield flush()

    found = labelled.mapInArrow(run, "h long, part int, piece string, skip int, toxic long, ordinary long")
    return found.groupBy("h", "part").agg(F.first("piece").alias("piece"), F.first("skip").alias("skip"), F.sum("toxic").alias("toxic"), F.sum("ordinary").alias("ordinary"))


def gram_table_of(words: DataFrame) -> DataFrame:
    """gram, toxic, ordinary: runs of at most ORDER characters that end at each character of the marked word."""
    ends = F.when(F.length("piece") > F.col("skip"), F.sequence(F.col("skip") + 1, F.length("piece"))).otherwise(F.expr("CAST(array() AS array<int>)"))
    cut = F.transform(ends, lambda i: F.substring("piece", F.greatest(F.lit(1), i - ORDER + 1), F.least(i, F.lit(ORDER))))
    grams = words.select(F.explode(cut).alias("gram"), "toxic", "ordinary")
    return grams.groupBy("gram").agg(F.sum("toxic").alias("toxic"), F.sum("ordinary").alias("ordinary"))


def with_short_runs(grams: DataFrame) -> DataFrame:
    """Adds ``low``: the continuation probability of the last character, after the one before it if the gram has
    three characters or more. The table of single characters is broadcast: there are 1.1 million code points."""
    last, two, three = F.expr("right(gram, 1)"), F.expr("right(gram, 2)"), F.expr("right(gram, 3)")
    pairs = grams.select(two.alias("two")).distinct()
    c1 = pairs.groupBy(F.expr("right(two, 1)").alias("last")).agg(F.count(F.lit(1)).alias("c1"))
    all1 = c1.agg(F.sum("c1").alias("n"), F.count(F.lit(1)).alias("k"))
    p1 = c1.crossJoin(all1).select("last", ((F.greatest(F.col("c1") - DISCOUNT, F.lit(0.0)) + DISCOUNT * F.col("k") / (F.col("k") + 1)) / F.col("n")).alias("p1"))
    c2 = grams.where(F.length("gram") >= 3).select(three.alias("three")).distinct().groupBy(F.expr("right(three, 2)").alias("two")).agg(F.count(F.lit(1)).alias("c2"))
    c2 = c2.withColumn("context", F.expr("left(two, 1)")).withColumn("last", F.expr("right(two, 1)"))
    all2 = c2.groupBy("context").agg(F.sum("c2").alias("n"), F.count(F.lit(1)).alias("k"))
    p2 = c2.join(F.broadcast(all2), "context").join(F.broadcast(p1), "last").select("two", ((F.greatest(F.col("c2") - DISCOUNT, F.lit(0.0)) + DISCOUNT * F.col("k") * F.col("p1")) / F.col("n")).alias("p2"))
    own = grams.withColumn("two", two).withColumn("last", last)
    return own.join(F.broadcast(p1), "last").join(p2, "two", "left").select("gram", "toxic", "ordinary", F.when(F.length("gram") >= 3, F.col("p2")).otherwise(F.col("p1")).alias("low"))


def _letters(grams: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of the grams, one row each, at the right end; and their sizes."""
    size = np.fromiter(map(len, grams), np.int64, len(grams))
    out = np.zeros((len(grams), ORDER), np.uint32)
    row = np.repeat(np.arange(len(grams)), size)
    at = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)
    out[row, ORDER - size[row] + at] = code_points("".join(grams))
    return out, size


def _chains(letters: np.ndarray, first: int) -> list[np.ndarray]:
    """Hashes of the runs of 0, 1, 2, ... letters that end ``first`` letters before the end."""
    h = np.full(len(letters), 0x2545F4914F6CDD1D, np.uint64)
    out = [h]
    for c in range(ORDER - 1 - first, -1, -1):
        h = mix(h * np.uint64(0x9E3779B97F4A7C15) + letters[:, c].astype(np.uint64) + np.uint64(1))
        out.append(h)
    return out


def shared_backoff(letters: np.ndarray, size: np.ndarray, low: np.ndarray) -> np.ndarray:
    """For each gram the Kneser-Ney probability of its last letter after its context less the first letter.

    Counts are continuation counts: in how many distinct longer runs a run occurs as the end. ``low`` has the
    probabilities of the runs of one and two letters; the grams must be whole groups of one two-letter context.
    """
    ends, contexts = _chains(letters, 0), _chains(letters, 1)
    out, lower_keys, lower_p = low.copy(), np.zeros(0, np.uint64), np.zeros(0)
    for m in range(3, ORDER):
        longer = np.flatnonzero(size > m)
        if not len(longer):
            break
        pick = longer[np.unique(ends[m + 1][longer], return_index=True)[1]]  # one of each distinct longer run
        keys, at, count = np.unique(ends[m][pick], return_index=True, return_counts=True)
        one = pick[at]
        _, group = np.unique(contexts[m - 1][one], return_inverse=True)
        total, kinds = np.bincount(group, count)[group], np.bincount(group)[group]
        lower = low[one] if m == 3 else lower_p[np.searchsorted(lower_keys, ends[m - 1][one])]
        p = (np.maximum(count - DISCOUNT, 0) + DISCOUNT * kinds * lower) / total
        lower_keys, lower_p = keys, p
        own = np.flatnonzero(size == m + 1)
        out[own] = p[np.searchsorted(keys, ends[m][own])]
    return out


def ratio_rows(grams: DataFrame) -> DataFrame:
    """h, ratio: log-likelihood ratios of all grams, and of their contexts for letters not seen after them."""

    def run(rows: pa.Table) -> pa.Table:
        names = rows.column("gram").to_pylist()
        h, ratio = ratio_table(names, *(rows.column(c).to_numpy() for c in ("toxic", "ordinary", "low")))
        return pa.table({"h": pa.array(h.view(np.int64)), "ratio": pa.array(ratio.astype(np.float32))})

    grouped = with_short_runs(grams).groupBy(F.expr("right(left(gram, length(gram) - 1), 2)").alias("context"))
    return grouped.applyInArrow(run, "h long, ratio float")


def ratio_table(grams: list[str], toxic: np.ndarray, ordinary: np.ndarray, low: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    p = shared_backoff(*_letters(grams), low)
    context = _hashes([g[:-1] for g in grams]) ^ np.uint64(1)
    keys, first, group = np.unique(context, return_index=True, return_inverse=True)
    logs, spare = [], []
    for count in (toxic, ordinary):
        c = count.astype(np.float64)
        total, kinds = np.bincount(group, c)[group], np.bincount(group, c > 0)[group]
        seen = np.maximum(total, 1)
        left = np.where(total > 0, DISCOUNT * kinds / seen, 1.0)
        logs.append(np.log(np.where(total > 0, np.maximum(c - DISCOUNT, 0) / seen, 0.0) + left * p))
        spare.append(np.log(left))
    return np.concatenate([_hashes(grams), keys]), np.concatenate([logs[0] - logs[1], (spare[0] - spare[1])[first]])


def _hashes(grams: list[str]) -> np.ndarray:
    size = np.fromiter(map(len, grams), np.int64, len(grams))
    end = np.cumsum(size)
    return span_hashes(code_points("".join(grams)), end - size, end)


@dataclass
class Model:
    """Log-likelihood ratios by hash: of a gram, or (unseen next character) of a context; and the logistic fit.

    ``table`` (h, ratio) holds them instead of the arrays if they are too many to broadcast.
    """

    keys: np.ndarray
    ratio: np.ndarray
    weights: np.ndarray
    table: DataFrame | None = None

    def word_ratios(self, points: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Of each word: log-likelihood as toxic less that as ordinary."""
        if not len(start) or not len(self.keys):
            return np.zeros(len(start))
        marked, begin, stop = bounded_words(points, start, end, LEFT, RIGHT)
        word = np.repeat(np.arange(len(begin)), stop - begin)
        at = np.flatnonzero(np.arange(len(marked)) != begin[word])
        low = np.maximum(begin[word[at]], at - ORDER + 1)
        gram, context = span_hashes(marked, low, at + 1), span_hashes(marked, low, at)
        known, value = self._find(gram)
        seen, other = self._find(context ^ np.uint64(1))
        each = np.where(known, value, np.where(seen, other, 0.0))
        return np.clip(np.bincount(word[at], each, minlength=len(begin)), -MOST_PER_WORD, MOST_PER_WORD)

    def _find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(self.keys, h), len(self.keys) - 1)
        return self.keys[at] == h, self.ratio[at]

    def features(self, texts: list[str], memory: _Memory) -> np.ndarray:
        """Of each text: difference of the length-normalised log-likelihoods (by word), and the mean of its
        strongest words (one of thirty, three at least)."""
        points, first = batch_points(texts)
        start, end, h = word_hashes(points)
        value = memory.values(self, points, start, end, h)
        doc = np.searchsorted(first, start, side="right") - 1
        n = np.bincount(doc, minlength=len(texts))
        mean = np.bincount(doc, value, minlength=len(texts)) / np.maximum(n, 1)
        order = np.lexsort((-value, doc))
        rank = np.arange(len(order)) - np.repeat(np.cumsum(n) - n, n)
        take = np.maximum(3, n // 30)
        top = rank < take[doc[order]]
        strong = np.bincount(doc[order][top], value[order][top], minlength=len(texts)) / take
        return np.stack([np.clip(mean, -2, 2), strong], 1)


class _Memory:
    """Ratios of the words a worker has met."""

    def __init__(self) -> None:
        self.index = HashIndex()
        self.value = np.zeros(self.index.most + 1)

    def values(self, model: Model, points: np.ndarray, start: np.ndarray, end: np.ndarray, h: np.ndarray) -> np.ndarray:
        h = np.where(h == 0, np.uint64(1), h)
        number = self.index.lookup(h)
        miss = np.flatnonzero(number == 0)
        if len(miss):
            fresh, where = np.unique(h[miss], return_index=True)
            if self.index.used + len(fresh) > self.index.most:
                self.index.clear()
                if len(fresh) > self.index.most // 2:
                    return model.word_ratios(points, start, end)
                return self.values(model, points, start, end, h)
            at = miss[where]
            ratios = model.word_ratios(points, start[at], end[at])
            self.value[self.index.add(fresh)] = ratios
            number[miss] = self.index.lookup(h[miss])
        return self.value[number]


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, steps: int = 30) -> np.ndarray:
    """Weights and intercept, classes weighted alike (Newton)."""
    a = np.hstack([x, np.ones((len(x), 1))])
    weight = np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y == 0).sum())) * len(y)
    w = np.zeros(a.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        g = a.T @ (weight * (p - y)) + ridge * len(y) * np.r_[w[:-1], 0]
        hess = (a * (weight * p * (1 - p) + 1e-9)[:, None]).T @ a + ridge * len(y) * np.diag(np.r_[np.ones(len(w) - 1), 1e-6])
        step = np.linalg.solve(hess, g)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def _word_runs(words: DataFrame) -> DataFrame:
    """h, gram, context: hashes of the runs of each word, for the join with the ratios."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pieces, skip = batch.column(1).to_pylist(), batch.column(2).to_numpy()
            size = np.fromiter(map(len, pieces), np.int64, len(pieces))
            begin = np.cumsum(size) - size
            of = np.repeat(np.arange(len(pieces)), size)
            at = np.flatnonzero(np.arange(len(of)) - begin[of] >= skip[of])
            points = code_points("".join(pieces))
            low = np.maximum(begin[of[at]], at - ORDER + 1)
            gram, context = span_hashes(points, low, at + 1), span_hashes(points, low, at) ^ np.uint64(1)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(of[at])), pa.array(gram.view(np.int64)), pa.array(context.view(np.int64))], ["h", "gram", "context"])

    return words.select("h", "piece", "skip").mapInArrow(run, "h long, gram long, context long")


def _features_by_join(own: DataFrame, names: list[str], table: DataFrame) -> DataFrame:
    """The same features with the ratios as a table: distinct words meet the ratios, and the texts their words."""
    keyed = own.withColumn("__key", F.md5(F.coalesce("text", F.lit("")).cast("binary")))
    texts = keyed.groupBy("__key").agg(F.first("text").alias("text"))
    runs = _word_runs(checkpointed(word_table_of(texts.select("text", F.lit(0).alias("toxic")))))
    known, other = table.select(F.col("h").alias("gram"), F.col("ratio").alias("__a")), table.select(F.col("h").alias("context"), F.col("ratio").alias("__b"))
    value = F.greatest(F.lit(-MOST_PER_WORD), F.least(F.lit(MOST_PER_WORD), F.sum(F.coalesce("__a", "__b", F.lit(0.0)).cast("double"))))
    values = runs.join(known, "gram", "left").join(other, "context", "left").groupBy("h").agg(value.alias("v"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, some in text_chunks(batch.column(1)):
                points, first = batch_points(some)
                start, _, h = word_hashes(points)
                doc = np.searchsorted(first, start, side="right") - 1
                order = np.lexsort((h, doc))
                cut = np.flatnonzero(np.concatenate([[True], (doc[order][1:] != doc[order][:-1]) | (h[order][1:] != h[order][:-1])])) if len(order) else order
                n = np.diff(np.append(cut, len(order)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a).take(pa.array(doc[order][cut])), pa.array(h[order][cut].view(np.int64)), pa.array(n)], ["__key", "h", "n"])

    each = texts.mapInArrow(run, "__key string, h long, n long").join(values, "h").groupBy("__key").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("v")).alias("s"), F.reverse(F.array_sort(F.collect_list(F.struct("v", "n")))).alias("w"))
    take = F.greatest(F.lit(3), F.expr("n div 30"))
    top = F.expr("aggregate(w, named_struct('left', greatest(3L, n div 30), 's', 0D), (a, x) -> named_struct('left', a.left - least(a.left, x.n), 's', a.s + least(a.left, x.n) * x.v), a -> a.s)")
    found = each.select("__key", F.greatest(F.lit(-2.0), F.least(F.lit(2.0), F.col("s") / F.col("n"))).alias("mean"), (top / take).alias("strong"))
    return keyed.join(found, "__key", "left").select(*names, F.coalesce("mean", F.lit(0.0)).alias("mean"), F.coalesce("strong", F.lit(0.0)).alias("strong"))


def features(docs: DataFrame, model: Model, keep: tuple[str, ...], text: str = "text") -> tuple[DataFrame, list[str]]:
    """c0, c1, ... (the kept columns), mean and strong of every row; and the names of the former."""
    names = [f"c{i}" for i in range(len(keep))]  # kept columns may have any name
    own = docs.select(*[F.col(f"`{c}`").alias(n) for c, n in zip(keep, names, strict=True)], F.col(f"`{text}`").alias("text"))
    if model.table is not None:
        return _features_by_join(own, names, model.table), names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory = _Memory()
        for batch in batches:
            for a, b, texts in text_chunks(batch.column(len(keep))):
                f = model.features(texts, memory)
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(a, b - a) for i in range(len(keep))), pa.array(f[:, 0]), pa.array(f[:, 1])], [*names, "mean", "strong"])

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in own.schema.fields[:-1])
    return own.mapInArrow(run, f"{schema}, mean double, strong double"), names


def train(docs: DataFrame, labels: DataFrame, held_out: F.Column | None = None, fit_docs: int = 8_000, most_broadcast: int = MOST_BROADCAST) -> Model:
    """Fits the models on all labelled documents outside ``held_out`` (a condition on doc_id).

    One in ``FIT_SHARE`` labelled rows, by a hash of the id, is left out of the counts; of these at most about
    ``fit_docs`` of each class give two features each to the driver, for the three weights of the logistic fit.
    """
    none = Model(np.zeros(0, np.uint64), np.zeros(0, np.float32), np.zeros(0))
    own = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    if held_out is not None:
        own = own.where(~held_out)
    marks = own.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max((F.col("toxic") > 0).cast("int")).alias("toxic"))
    n = {r["toxic"]: r["n"] for r in marks.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not n.get(0) or not n.get(1):
        return none
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where(F.col("text").isNotNull())
    labelled = texts.join(F.broadcast(marks) if sum(n.values()) <= MOST_MARKS else marks, "doc_id")
    place = F.pmod(F.xxhash64(F.col("doc_id"), F.lit("fit")), F.lit(1_000_000))
    fit = place % FIT_SHARE == 0
    grams = gram_table_of(word_table_of(labelled.where(~fit).select("text", "toxic")))
    table = checkpointed(ratio_rows(checkpointed(grams)))
    if table.limit(most_broadcast + 1).count() > most_broadcast:
        model = Model(none.keys, none.ratio, none.weights, table)
    else:
        got = table.toArrow()
        keys, ratio = got.column("h").to_numpy().view(np.uint64), got.column("ratio").to_numpy()
        order = np.argsort(keys)
        model = Model(keys[order], ratio[order], none.weights)
    few = place < F.when(F.col("toxic") == 1, int(1e6 * min(1, FIT_SHARE * fit_docs / n[1])) + 1).otherwise(int(1e6 * min(1, FIT_SHARE * fit_docs / n[0])) + 1)
    got, _ = features(labelled.where(fit & few), model, ("toxic",))
    rows = got.toArrow()
    x, y = np.stack([rows.column(c).to_numpy() for c in ("mean", "strong")], 1), rows.column("c0").to_numpy().astype(np.float64)
    if len(np.unique(y)) == 2:
        model.weights = fit_logistic(x, y)
    return model


def score(docs: DataFrame, model: Model, keep: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """The kept columns and ``__score`` of every row."""
    got, names = features(docs, model, keep, text)
    if len(model.weights):
        a, b, c = (float(w) for w in model.weights)
        value = 1 / (1 + F.exp(-F.greatest(F.lit(-30.0), F.least(F.lit(30.0), a * F.col("mean") + b * F.col("strong") + c))))
    else:
        value = F.lit(0.0)
    return got.select(*[F.col(n).alias(c) for c, n in zip(keep, names, strict=True)], value.alias("__score"))
