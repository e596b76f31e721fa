"""Near-duplicate classes by improved consistent weighted sampling.

A text is the set of its runs of five words, weighted by sublinear term frequency and by inverse document
frequency. Runs found in at most ``COMMON`` of all documents have full weight; more common ones less, down to
a half. Each run draws once from its own hash (improved consistent weighted sampling), the least draw of each
of 128 bins is the bin's sample, and bins that stay empty borrow from others by a fixed rule, so a text of any
size costs one draw a run. Sixteen bands of four samples find candidates (a pair of similarity 0.8 is missed
with probability 0.0002); the weighted Jaccard similarity of their texts decides. A pair also counts if its unweighted similarity reaches the threshold: a very large group of
near copies makes its own runs common, and must not fall apart by that. So a text whose weights change its
samples is also signed without weights, and two texts meet by either kind. Pairs whose estimate is four standard
deviations below the threshold are left out, of which 0.00003 are similar.

Equal texts are one node. In a bucket of at most ``SMALL`` rows all rows are compared by four bits of each
sample, and pairs that may be similar go on. In a larger one each row is paired with the ``NEAREST`` rows
most like it, in each of its buckets, so pairs grow with the rows and not with their square, and a class
holds together through its closest pairs. Buckets are first worked off where their rows are; of a large one
only rows that no forwarded row surely resembles go on to meet those of other tasks, ``FORWARD`` at most from
each 50,000 rows. That is a first pass and only saves work: a second one compares, in every bucket of over
``SMALL`` different texts, all rows of different classes found so far, so no tie between classes is left out.
Its buckets are cut into blocks, so that no task holds a whole one, and pairs are checked inside the block where
they meet: only links that join classes leave it.

Defined results: null text counts as empty; texts without words are equal only to equal texts; a class id is
the least doc_id of the class (null only if it has none).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgrid.llm.graphs import components
from pathgrid.llm.words import _U, mix, shingle_hashes, text_chunks
from pathgrid.runtime import checkpointed

SIZE, THRESHOLD = 5, 0.8
BINS, BANDS, ROWS = 128, 16, 4
SKETCH = BINS // 2  # bytes: four bits of each sample
COMMON, LEAST_WEIGHT = 0.02, 0.5
MAYBE, SURELY = THRESHOLD - 0.15, THRESHOLD + 0.07  # estimates have a standard deviation of 0.037
SMALL, NEAREST, FORWARD, CHUNK = 32, 5, 256, 2048
SALTS = 64
BLOCK = 16_000_000  # characters of each side of a block in the second pass
MOST_BROADCAST = 500_000  # large buckets; a row is a bucket's key, its sizes and a text's key
_LOW = _U((1 << 48) - 1)


def weighted_sets(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Text, 48-bit hash and count of each distinct run of words, by text and hash."""
    h, doc = shingle_hashes(texts, SIZE)
    keys = (doc.astype(_U) << _U(48)) | (h >> _U(16))
    keys.sort()
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    count = np.diff(np.append(first, len(keys)))
    keys = keys[first]
    return (keys >> _U(48)).astype(np.int64), keys & _LOW, count


class Weights:
    """Inverse document frequency of the common runs; all others have weight 1."""

    def __init__(self, common: np.ndarray, share: np.ndarray) -> None:
        order = np.argsort(common)
        self.keys = common[order]
        self.idf = np.maximum(LEAST_WEIGHT, np.log(np.maximum(1 / np.minimum(share[order], 1), 1)) / np.log(1 / COMMON))

    def of(self, h: np.ndarray, count: np.ndarray) -> np.ndarray:
        tf = 1 + np.log(count)
        if not len(self.keys):
            return tf
        at = np.minimum(np.searchsorted(self.keys, h), len(self.keys) - 1)
        return tf * np.where(self.keys[at] == h, np.minimum(self.idf[at], 1), 1)


def common_runs(docs: DataFrame, block: int = 2000) -> Weights:
    """Exact document frequencies of the runs that at least ``COMMON`` of the documents hold.

    Two passes over the texts. The first counts within blocks of documents and forwards what half of ``COMMON`` of a block
    holds (its count less what a run that is not forwarded may have): a run that is common over all stays above the bound
    that these sums leave. The second counts each of those runs in every document, so nothing is estimated or left out.
    About (mean runs of a document) / COMMON * 2 hashes at most reach the driver.
    """

    def least(n: int) -> int:  # less one it is below COMMON * n, so a common run is forwarded by one block at least
        return max(int(np.ceil(n * COMMON / 2)), 2 if n * COMMON > 1 else 1)

    def forward(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        n = runs = 0

        def work() -> pa.RecordBatch:
            keys, counts = np.unique(np.concatenate(held), return_counts=True)
            more = counts - (least(n) - 1)
            left = more > 0
            held.clear()
            out = [np.append(keys[left].astype(np.int64), -1), np.append(more[left], least(n) - 1), np.append(np.zeros(left.sum(), np.int64), n)]
            return pa.RecordBatch.from_arrays([pa.array(x) for x in out], ["run", "n", "docs"])

        for batch in batches:
            for a, b, texts in text_chunks(batch.column(0)):
                held.append(weighted_sets(texts)[1])
                n, runs = n + b - a, runs + len(held[-1])
                if n >= block or (runs >= 4_000_000 and n * COMMON > 1):
                    yield work()
                    n = runs = 0
        if n:
            yield work()

    found = checkpointed(docs.select("text").mapInArrow(forward, "run long, n long, docs long").groupBy("run").agg(F.sum("n").alias("n"), F.sum("docs").alias("docs")))
    total = found.where("run = -1").first()
    if total is None:
        return Weights(np.zeros(0, _U), np.zeros(0))
    maybe = found.where((F.col("run") >= 0) & (F.col("n") + total["n"] >= COMMON * total["docs"])).select("run").toPandas()["run"].to_numpy(np.int64).astype(_U)
    maybe.sort()
    if not len(maybe):
        return Weights(maybe, np.zeros(0))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(len(maybe), np.int64)
        for batch in batches:
            for _, _, texts in text_chunks(batch.column(0)):
                h = weighted_sets(texts)[1]
                at = np.minimum(np.searchsorted(maybe, h), len(maybe) - 1)
                counts += np.bincount(at[maybe[at] == h], minlength=len(maybe))
        some = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(counts[some])], ["run", "n"])

    rows = docs.select("text").mapInArrow(count, "run long, n long").groupBy("run").agg(F.sum("n").alias("n")).where(F.col("n") >= COMMON * total["docs"]).toPandas()
    return Weights(maybe[rows["run"].to_numpy(np.int64)], rows["n"].to_numpy(np.float64) / total["docs"])


def _uniform(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two numbers above 0 and below 1 from each hash."""
    return ((x >> _U(32)).astype(np.float64) + 0.5) / 2**32, ((x & _U(0xFFFFFFFF)).astype(np.float64) + 0.5) / 2**32


def samples(texts: list[str], weights: Weights) -> tuple[np.ndarray, np.ndarray]:
    """64-bit sample of each bin for each text, and which texts have any."""
    return _samples(len(texts), *weighted_sets(texts), weights)


def both_samples(texts: list[str], weights: Weights) -> tuple[np.ndarray, np.ndarray, int]:
    """Samples of the texts that have any, then those without weights where they differ; whose they are; how many come first."""
    doc, h, count = weighted_sets(texts)
    out, has = _samples(len(texts), doc, h, count, weights)
    other = np.zeros(len(texts), bool)
    other[doc[weights.of(h, count) != 1]] = True
    own, of = other[doc], np.flatnonzero(other)
    plain, _ = _samples(len(of), (np.cumsum(other) - 1)[doc[own]], h[own], np.ones(own.sum(), np.int64), Weights(np.zeros(0, _U), np.zeros(0)))
    differ = (plain != out[of]).any(1)
    return np.concatenate([out[has], plain[differ]]), np.concatenate([np.flatnonzero(has), of[differ]]), int(has.sum())


def _samples(n: int, doc: np.ndarray, h: np.ndarray, count: np.ndarray, weights: Weights) -> tuple[np.ndarray, np.ndarray]:
    out = np.zeros((n, BINS), _U)
    has = np.bincount(doc, minlength=n) > 0
    if not len(h):
        return out, has
    w = weights.of(h, count)
    u1, u2 = _uniform(mix(h + _U(0x632BE59BD9B4E019)))
    u3, u4 = _uniform(mix(h + _U(0xD6E8FEB86659FD93)))
    last = mix(h + _U(0xA0761D6478BD642F))
    beta = ((last >> _U(8)).astype(np.float64) + 0.5) / 2**56
    place = (last & _U(0xFF)).astype(np.int64) % BINS
    r, c = -np.log(u1 * u2), -np.log(u3 * u4)
    t = np.floor(np.log(w) / r + beta)
    a = c / np.exp(r * (t - beta) + r)
    index = np.arange(len(h), dtype=_U)
    packed = ((a.view(_U) >> _U(24)) << _U(24)) | index if len(h) < 1 << 24 else None
    if packed is None:
        raise ValueError("too many runs at once")
    best = np.full(n * BINS, np.iinfo(np.uint64).max, _U)
    np.minimum.at(best, doc * BINS + place, packed)
    full = best != np.iinfo(np.uint64).max
    pick = (best[full] & _U((1 << 24) - 1)).astype(np.int64)
    flat = np.zeros(n * BINS, _U)
    flat[full] = mix(h[pick] ^ mix(t[pick].astype(np.int64).astype(_U) + _U(77)))
    out = flat.reshape(n, BINS)
    filled = full.reshape(n, BINS)
    row, empty = np.nonzero(~filled & has[:, None])
    for attempt in range(1, 4 * BINS + 1):
        if not len(row):
            break
        source = (mix(empty.astype(_U) * _U(1009) + _U(attempt)) % _U(BINS)).astype(np.int64) if attempt <= 3 * BINS else (empty + attempt - 3 * BINS) % BINS
        ok = filled[row, source]
        out[row[ok], empty[ok]] = out[row[ok], source[ok]]
        row, empty = row[~ok], empty[~ok]
    return out, has


def band_keys(sample: np.ndarray) -> np.ndarray:
    parts = sample[:, : BANDS * ROWS].reshape(len(sample), BANDS, ROWS)
    key = np.zeros((len(sample), BANDS), _U)
    for i in range(ROWS):
        key = mix(key + parts[:, :, i] + _U(i + 1))
    return mix(key + np.arange(BANDS, dtype=_U) * _U(0x9E3779B97F4A7C15))


def pack_sketch(sample: np.ndarray) -> np.ndarray:
    low = (sample & _U(15)).astype(np.uint8)
    return low[:, 0::2] << 4 | low[:, 1::2]


def _alike(sketch: np.ndarray, some: slice | None = None) -> np.ndarray:
    """Estimated similarity of the given rows (first axis) to all rows."""
    return _estimates(sketch if some is None else sketch[some], sketch)


def _estimates(part: np.ndarray, sketch: np.ndarray) -> np.ndarray:
    equal = np.zeros((len(part), len(sketch)), np.int16)
    for j in range(sketch.shape[1]):  # one byte after another keeps the arrays small
        x = part[:, j, None] ^ sketch[None, :, j]
        equal += ((x & 15) == 0).astype(np.int16)
        equal += (x < 16).astype(np.int16)
    return (equal / np.float32(BINS) - np.float32(1 / 16)) / np.float32(1 - 1 / 16)


_ZEROS = np.array([(x & 15 == 0) + (x < 16) for x in range(256)], np.uint8)


def link_small(sketch: np.ndarray, order: np.ndarray, first: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of rows that may be similar, of all buckets of 2 to ``SMALL`` rows: those at ``order[first : first + size]``."""
    left, right = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for n in range(2, SMALL + 1):
        at = first[size == n]
        i, j = np.triu_indices(n, 1)
        step = max(1, 200_000 // len(i))
        for begin in range(0, len(at), step):
            some = at[begin : begin + step, None]
            x, y = order[some + i].ravel(), order[some + j].ravel()
            equal = _ZEROS[sketch[x] ^ sketch[y]].sum(1, dtype=np.int64)
            ok = (equal / BINS - 1 / 16) / (1 - 1 / 16) >= MAYBE
            left.append(x[ok])
            right.append(y[ok])
    return np.concatenate(left), np.concatenate(right)


def _distinct(pairs: np.ndarray) -> np.ndarray:
    """Each unordered pair of numbers below 2^31 once, the lesser first."""
    low, high = pairs.min(1, initial=1 << 31), pairs.max(1, initial=0)
    code = np.unique(low << 31 | high)
    return np.stack([code >> 31, code & ((1 << 31) - 1)], 1)


def link_bucket(sketch: np.ndarray) -> tuple[list[int], list[tuple[int, int]]]:
    """Rows of one bucket that go on to meet others, and pairs that may be similar."""
    n = len(sketch)
    if n <= SMALL:
        i, j = np.nonzero(np.triu(_alike(sketch) >= MAYBE, 1))
        return list(range(n)), list(zip(i.tolist(), j.tolist(), strict=True))
    order = np.lexsort(sketch.T[::-1]) if n > CHUNK else np.arange(n)
    links: set[tuple[int, int]] = set()
    onward: list[int] = []
    for begin in range(0, max(1, n - CHUNK // 2), CHUNK // 2):
        rows = order[begin : begin + CHUNK]
        alike = np.concatenate([_alike(sketch[rows], slice(i, i + 256)) for i in range(0, len(rows), 256)])
        np.fill_diagonal(alike, -1)
        k = min(NEAREST, len(rows) - 1)
        near = np.argpartition(-alike, k - 1, axis=1)[:, :k]
        good = np.take_along_axis(alike, near, 1) >= MAYBE
        for i, j in zip(np.repeat(rows, k)[good.ravel()].tolist(), rows[near.ravel()[good.ravel()]].tolist(), strict=True):
            links.add((i, j) if i < j else (j, i))
        free = np.ones(len(rows), bool)
        for i in np.argsort(alike.max(1), kind="stable").tolist():  # the loneliest first
            if free[i]:
                onward.append(int(rows[i]))
                free &= alike[i] < SURELY
    few = FORWARD if len(onward) <= FORWARD else FORWARD // 2
    onward = list(dict.fromkeys(onward))
    return onward if len(onward) <= FORWARD else onward[:few] + onward[few :: max(1, (len(onward) - few) // few)][:few], sorted(links)


def signatures(docs: DataFrame, weights: Weights) -> DataFrame:
    """__key, sketch, bands and bytes of each distinct text with words, with and (if they differ) without weights. ``docs``: __key (binary), text."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, texts in text_chunks(batch.column(1)):
                s, of, n_weighted = both_samples(texts, weights)
                keys = batch.column(0).slice(a, b - a).take(pa.array(of))
                plain = np.arange(len(of)) >= n_weighted
                bands = pa.ListArray.from_arrays(np.arange(len(s) + 1, dtype=np.int32) * BANDS, pa.array(band_keys(s).view(np.int64).ravel()))
                small = pack_sketch(s).tobytes()
                length = pa.array(np.array([len(t) for t in texts], np.int64)[of])
                yield pa.RecordBatch.from_arrays([keys, pa.FixedSizeBinaryArray.from_buffers(pa.binary(SKETCH), len(s), [None, pa.py_buffer(small)]).cast(pa.binary()), bands, pa.array(plain), length], ["__key", "sketch", "bands", "plain", "length"])

    signed = docs.mapInArrow(sign, "__key binary, sketch binary, bands array<long>, plain boolean, length long")
    return signed.groupBy("__key", "plain").agg(F.first("sketch").alias("sketch"), F.first("bands").alias("bands"), F.first("length").alias("length"))


def _whole_groups(batches: Iterator[pa.RecordBatch], name: str) -> Iterator[pa.Table]:
    """Tables of rows sorted by a column that hold all rows of each of its values."""
    rest: pa.Table | None = None
    for batch in batches:
        rows = pa.Table.from_batches([batch])
        if rest is not None:
            rows = pa.concat_tables([rest, rows])
        value = rows.column(name).to_numpy()
        cut = int(np.searchsorted(value, value[-1], side="left")) if len(value) else 0
        if cut:
            yield rows.slice(0, cut)
        rest = rows.slice(cut)
    if rest is not None and rest.num_rows:
        yield rest


def candidates(signed: DataFrame) -> DataFrame:
    """First pass: pairs a, b (keys of texts) of one bucket; and, with null a and b, the large buckets."""

    def near_by(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Works off the buckets within up to 50,000 rows; passes leaders and links on."""
        held: list[pa.RecordBatch] = []

        def work() -> Iterator[pa.RecordBatch]:
            rows = pa.Table.from_batches(held)
            held.clear()
            keys, packed = rows.column(0).combine_chunks(), rows.column(1).combine_chunks()
            sketch = np.frombuffer(b"".join(packed.to_pylist()), np.uint8).reshape(-1, SKETCH)
            bands = np.concatenate([c.flatten().to_numpy() for c in rows.column(2).chunks]).view(_U).reshape(-1, BANDS)
            links = [np.zeros((0, 2), np.int64)]
            for j in range(BANDS):
                order = np.argsort(bands[:, j], kind="stable")
                key = bands[order, j]
                first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
                size = np.diff(np.append(first, len(key)))
                links.append(np.stack(link_small(sketch, order, first, size), 1))
                lead, weight = np.ones(len(key), bool), np.ones(len(key), np.int64)
                for f, n in zip(first[size > SMALL].tolist(), size[size > SMALL].tolist(), strict=True):
                    own = order[f : f + n]
                    leaders, pairs = link_bucket(sketch[own])
                    lead[f : f + n] = False
                    lead[[f + i for i in leaders]] = True
                    weight[f + leaders[0]] += n - len(leaders)
                    links.append(own[np.array(pairs, np.int64).reshape(-1, 2)])
                some = pa.array(order[lead])
                yield pa.RecordBatch.from_arrays([pa.array(key[lead].astype(np.int64)), keys.take(some), packed.take(some), pa.nulls(len(some), pa.binary()), pa.array(weight[lead])], ["band", "a", "sketch", "b", "n"])
            found = _distinct(np.concatenate(links))
            if len(found):
                spread = mix(np.arange(len(found), dtype=_U)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(spread), keys.take(pa.array(found[:, 0])), pa.nulls(len(found), pa.binary()), keys.take(pa.array(found[:, 1])), pa.array(np.zeros(len(found), np.int64))], ["band", "a", "sketch", "b", "n"])

        n = 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= 50_000:
                yield from work()
                n = 0
        if held:
            yield from work()

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows sorted by band: links pass, leaders of one band are compared."""
        for rows in _whole_groups(batches, "band"):
            passed = rows.filter(pc.is_valid(rows.column("b")))
            out = set(zip(passed.column("a").to_pylist(), passed.column("b").to_pylist(), strict=True))
            led = rows.filter(pc.is_null(rows.column("b")))
            band, weight = led.column("band").to_numpy(), led.column("n").to_numpy()
            first = np.flatnonzero(np.concatenate([[True], band[1:] != band[:-1]])) if len(band) else np.zeros(0, np.int64)
            size = np.diff(np.append(first, len(band)))
            large = band[first][np.add.reduceat(weight, first) > SMALL] if len(band) else band
            many = size > 1
            if many.any():
                own = led.filter(pa.array(np.repeat(many, size)))
                keys, sketch = own.column("a").to_pylist(), np.frombuffer(b"".join(own.column("sketch").to_pylist()), np.uint8).reshape(-1, SKETCH)
                size = size[many]
                at = np.cumsum(size) - size
                out.update((keys[i], keys[j]) for i, j in zip(*(x.tolist() for x in link_small(sketch, np.arange(len(keys)), at, size)), strict=True))
                for f, n in zip(at[size > SMALL].tolist(), size[size > SMALL].tolist(), strict=True):
                    _, links = link_bucket(sketch[f : f + n])
                    out.update((keys[f + i], keys[f + j]) for i, j in links)
            pairs = list({(x, y) if x < y else (y, x) for x, y in out if x != y})
            none, nulls = pa.nulls(len(large), pa.binary()), pa.nulls(len(pairs), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.concat_arrays([pa.array([x for x, _ in pairs], pa.binary()), none]), pa.concat_arrays([pa.array([y for _, y in pairs], pa.binary()), none]), pa.concat_arrays([nulls, pa.array(large, pa.int64())])], ["a", "b", "band"])

    led = signed.select("__key", "sketch", "bands").mapInArrow(near_by, "band long, a binary, sketch binary, b binary, n long")
    return led.repartition("band").sortWithinPartitions("band").mapInArrow(meet, "a binary, b binary, band long").distinct()


def in_large_buckets(signed: DataFrame, large: DataFrame) -> DataFrame:
    """band, __key, sketch, length: the rows of the large buckets. ``large``: band."""
    few = large.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST
    return signed.select("__key", "sketch", "length", F.explode("bands").alias("band")).join(F.broadcast(large) if few else large, "band")


def block_links(texts: list[str], code: np.ndarray, pairs: np.ndarray, weights: Weights, threshold: float) -> list[tuple[int, int]]:
    """Links between similar texts of one block that join all the classes which its pairs join; at most one less than texts.

    ``pairs`` (a matrix of booleans over the texts) are checked exactly, those of one text at a time, unless links found
    before have already joined their classes (``code``).
    """
    doc, h, count = weighted_sets(texts)
    w = weights.of(h, count)
    _, run = np.unique(h, return_inverse=True)
    start = np.searchsorted(doc, np.arange(len(texts) + 1))
    total, each = np.bincount(doc, w, len(texts)), np.diff(start)
    own, label, out = np.zeros(len(run)), code.copy(), []
    for p in np.flatnonzero(pairs.any(1)).tolist():
        others = np.flatnonzero(pairs[p])
        mine = slice(start[p], start[p + 1])
        own[run[mine]] = w[mine]
        others = others[label[others] != label[p]]
        for begin in range(0, len(others), 256):
            q = others[begin : begin + 256]
            q = q[label[q] != label[p]]
            if not len(q):
                continue
            n = each[q]
            of = np.repeat(np.arange(len(q)), n)
            at = np.arange(n.sum()) + np.repeat(start[q] - (np.cumsum(n) - n), n)
            mass = own[run[at]]
            low, both = np.bincount(of, np.minimum(mass, w[at]), len(q)), np.bincount(of, mass > 0, len(q))
            like = np.maximum(low / np.maximum(total[p] + total[q] - low, 1e-12), both / np.maximum(each[p] + n - both, 1))
            for x in q[like >= threshold].tolist():
                if label[x] != label[p]:
                    out.append((p, x))
                    label[label == label[x]] = label[p]
        own[run[mine]] = 0
    return out


def across(rows: DataFrame, roots: DataFrame, few: bool, texts: DataFrame, weights: Weights, threshold: float = THRESHOLD) -> DataFrame:
    """Second pass: links a, b of similar texts that share a large bucket and are of different classes so far.

    Of a bucket all rows outside its largest class meet all rows, block against block, and a block has the texts: pairs are
    estimated and checked where they meet, and only links that join classes leave it, one less than its texts at most. So
    pairs of a large group never become rows. Blocks hold ``CHUNK`` texts and about ``BLOCK`` characters of each side.
    ``rows``: band, __key, sketch, length; ``roots``: node, root; ``few``: can buckets be broadcast? ``texts``: __key, text.
    """
    named = rows.join(roots.select(F.col("node").alias("__key"), "root"), "__key", "left").withColumn("root", F.coalesce("root", "__key"))
    parts = named.groupBy("band", "root").agg(F.count(F.lit(1)).alias("n"), F.sum("length").alias("m"))
    buckets = parts.groupBy("band").agg(F.sum("n").alias("all"), F.sum("m").alias("chars"), F.max(F.struct("n", "root", "m")).alias("main")).where(F.col("all") > F.col("main.n"))
    blocks = lambda n, m: F.ceil(F.greatest(n / CHUNK, m / BLOCK))
    buckets = buckets.select("band", F.col("main.root").alias("main"), blocks(F.col("all"), F.col("chars")).alias("nj"), blocks(F.col("all") - F.col("main.n"), F.col("chars") - F.col("main.m")).alias("ni"))
    cells = """concat(transform(sequence(0L, ni - 1), x -> named_struct('i', x, 'j', pmod(h, nj), 'other', false)),
        IF(root = main, CAST(array() AS array<struct<i: bigint, j: bigint, other: boolean>>), transform(sequence(0L, nj - 1), x -> named_struct('i', pmod(h, ni), 'j', x, 'other', true))))"""
    placed = named.join(F.broadcast(buckets) if few else buckets, "band").withColumn("h", F.xxhash64("__key"))
    dealt = placed.select("band", "__key", "root", "sketch", F.explode(F.expr(cells)).alias("c"))
    dealt = dealt.select(F.xxhash64("band", "c.i", "c.j").alias("cell"), "__key", "root", "sketch", F.col("c.other").alias("other")).join(texts, "__key")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole_groups(batches, "cell"):
            cell = table.column("cell").to_numpy()
            first = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]]))
            for f, e in zip(first.tolist(), [*first[1:].tolist(), len(cell)], strict=True):
                rows_ = table.slice(f, e - f)
                other, keys = rows_.column("other").to_numpy(), rows_.column("__key").to_pylist()
                left, right = np.flatnonzero(other), np.flatnonzero(~other)
                if not len(left) or not len(right):
                    continue
                sketch = np.frombuffer(b"".join(rows_.column("sketch").to_pylist()), np.uint8).reshape(-1, SKETCH)
                roots_, text = {}, {}
                row_class = np.array([roots_.setdefault(r, len(roots_)) for r in rows_.column("root").to_pylist()], np.int64)
                of = np.array([text.setdefault(k, len(text)) for k in keys], np.int64)  # a text may be on both sides, with two sketches
                like = np.zeros((len(text), len(text)), bool)  # a bit of a pair instead of two numbers: a block may have millions
                for begin in range(0, len(left), 256):
                    some = left[begin : begin + 256]
                    i, j = np.nonzero((row_class[some][:, None] != row_class[right]) & (_estimates(sketch[some], sketch[right]) >= MAYBE))
                    i, j = of[some[i]], of[right[j]]
                    like[np.minimum(i, j), np.maximum(i, j)] = True
                used = np.flatnonzero(like.any(0) | like.any(1))
                if not len(used):
                    continue
                like = like[np.ix_(used, used)]
                at = np.zeros(len(text), np.int64)
                at[of] = np.arange(len(of))
                strings = rows_.column("text").take(pa.array(at[used])).to_pylist()
                names = list(text)
                links = [(names[used[x]], names[used[y]]) for x, y in block_links(strings, row_class[at[used]], like, weights, threshold)]
                if links:
                    yield pa.RecordBatch.from_arrays([pa.array([min(x) for x in links], pa.binary()), pa.array([max(x) for x in links], pa.binary())], ["a", "b"])

    return dealt.repartition("cell").sortWithinPartitions("cell").mapInArrow(compare, "a binary, b binary").distinct()


def similarities(left: list[str], right: list[str], weights: Weights) -> tuple[np.ndarray, np.ndarray]:
    """Weighted and unweighted Jaccard similarity of each pair of texts."""
    n = len(left)
    d1, h1, c1 = weighted_sets(left)
    d2, h2, c2 = weighted_sets(right)
    key = np.concatenate([(d1.astype(_U) << _U(48)) | h1, (d2.astype(_U) << _U(48)) | h2])
    w = np.concatenate([weights.of(h1, c1), weights.of(h2, c2)])
    order = np.argsort(key, kind="stable")
    key, w = key[order], w[order]
    pair = np.flatnonzero(key[1:] == key[:-1])
    doc = (key >> _U(48)).astype(np.int64)
    low = np.bincount(doc[pair], np.minimum(w[pair], w[pair + 1]), minlength=n)
    total, both, each = np.bincount(doc, w, minlength=n), np.bincount(doc[pair], minlength=n), np.bincount(doc, minlength=n)
    return low / np.maximum(total - low, 1e-12), both / np.maximum(each - both, 1)


def verified(docs: DataFrame, pairs: DataFrame, weights: Weights, threshold: float = THRESHOLD) -> DataFrame:
    """The pairs whose texts are similar: a, b, similarity. ``docs``: __key, __rep (is it its key's row), text."""
    texts = docs.where("__rep").select("__key", "text")
    one = pairs.join(texts.select(F.col("__key").alias("a"), F.col("text").alias("__ta")), "a")
    two = one.join(texts.select(F.col("__key").alias("b"), F.col("text").alias("__tb")), "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, left in text_chunks(batch.column(2), 250_000):
                w, plain = similarities(left, batch.column(3).slice(a, b - a).to_pylist(), weights)
                s = np.maximum(w, plain)
                ok = pa.array(s >= threshold)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a).filter(ok), batch.column(1).slice(a, b - a).filter(ok), pa.array(s).filter(ok)], ["a", "b", "similarity"])

    return two.select("a", "b", "__ta", "__tb").mapInArrow(run, "a binary, b binary, similarity double").distinct()


def merged(roots: DataFrame, links: DataFrame) -> DataFrame:
    """node, root after more links, which are followed between roots only."""
    ra, rb = (roots.select(F.col("node").alias(x), F.col("root").alias(f"__{x}")) for x in ("a", "b"))
    between = links.join(ra, "a", "left").join(rb, "b", "left").select(F.coalesce("__a", "a").alias("a"), F.coalesce("__b", "b").alias("b")).where("a != b").distinct()
    found = checkpointed(components(between))
    nodes = roots.union(found.select("node", F.col("node").alias("root")).join(roots.select("node"), "node", "left_anti"))
    up = found.select(F.col("node").alias("root"), F.col("root").alias("__up"))
    return checkpointed(nodes.join(up, "root", "left").select("node", F.coalesce("__up", "root").alias("root")))


def text_key(text: F.Column) -> F.Column:
    return F.unhex(F.md5(F.coalesce(text, F.lit("")).cast("binary")))


def spare_copies(rows: DataFrame, hot: DataFrame, key: str = "__key", doc_id: str = "__id") -> DataFrame:
    """Rows without those copies of a hot text that do not represent it, so that a join by text is not skewed.

    ``hot`` (__hot, __hot_id) has the texts of over a thousandth of all rows and is broadcast.
    """
    both = rows.join(F.broadcast(hot), F.col(key) == F.col("__hot"), "left")
    return both.where(F.col("__hot").isNull() | F.col(doc_id).eqNullSafe(F.col("__hot_id"))).drop("__hot", "__hot_id")


def classes(docs: DataFrame, threshold: float = THRESHOLD) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Of each distinct text (by ``__key``): its representative doc_id and its class.

    Returns the documents with __key; the table __key, __rep_id, __class (class id), __class_key; and the hot texts.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    own = docs.select("doc_id", "text").withColumn("__key", text_key(F.col("text")))
    weights = common_runs(docs)
    keys = checkpointed(own.groupBy("__key").agg(F.min(F.col("doc_id").cast("long")).alias("__rep_id"), F.count(F.lit(1)).alias("__n")))
    total = keys.agg(F.sum("__n")).first()[0] or 0
    hot = keys.where((F.col("__n") > total / 1000) & (F.col("__n") > 1)).select(F.col("__key").alias("__hot"), F.col("__rep_id").alias("__hot_id"))
    keys = keys.drop("__n")
    signed = checkpointed(signatures(own.select("__key", text.alias("text")), weights))
    found = checkpointed(candidates(signed))

    def texts_of(ends: DataFrame) -> DataFrame:
        reps = keys.join(ends, "__key", "left_semi")
        involved = spare_copies(own.select(F.col("__key"), F.col("doc_id").cast("long").alias("__id"), text.alias("text")), hot)
        return involved.join(reps, "__key").where(F.col("__id").eqNullSafe(F.col("__rep_id"))).select("__key", "text")

    pairs = found.where("a IS NOT NULL").select("a", "b")
    ends = pairs.select(F.col("a").alias("__key")).union(pairs.select(F.col("b").alias("__key"))).distinct()
    roots = components(checkpointed(verified(texts_of(ends).withColumn("__rep", F.lit(True)), pairs, weights, threshold)))
    large = found.where("a IS NULL").select("band")
    n_large = large.count()
    if n_large:
        rows = checkpointed(in_large_buckets(signed, large))
        left_out = checkpointed(across(rows, roots, n_large <= MOST_BROADCAST, texts_of(rows.select("__key").distinct()), weights, threshold))
        if left_out.limit(1).count():
            roots = merged(roots, left_out)
    linked = roots.withColumnRenamed("node", "__key").join(keys, "__key")
    least = linked.groupBy("root").agg(F.min(F.struct(F.col("__rep_id").isNull().alias("n"), F.col("__rep_id").alias("i"), F.col("__key").alias("k"))).alias("m"))
    named = linked.join(least, "root").select("__key", F.col("m.i").alias("__class"), F.col("m.k").alias("__class_key"))
    named = checkpointed(named)
    table = keys.join(named, "__key", "left").select("__key", "__rep_id", F.when(F.col("__class_key").isNull(), F.col("__rep_id")).otherwise(F.col("__class")).alias("__class"), F.coalesce("__class_key", "__key").alias("__class_key"))
    return own, table, hot


def near_duplicate_classes(docs: DataFrame) -> DataFrame:
    """doc_id, class_id (least doc_id of the class) and whether the row is the one that stays, for every row.

    Copies of a text that has over a thousandth of all rows are dealt over ``SALTS`` tasks; fewer than a thousand
    texts have so many, so their table is broadcast.
    """
    own, table, hot = classes(docs)
    rows = own.select(F.col("doc_id").cast("long").alias("doc_id"), "__key")
    hot = F.broadcast(hot.select("__hot"))
    salt = F.when(F.col("__hot").isNotNull(), F.pmod(F.xxhash64("doc_id"), F.lit(SALTS))).otherwise(F.lit(0)).cast("int")
    dealt = rows.join(hot, F.col("__key") == F.col("__hot"), "left").withColumn("__salt", salt).drop("__hot")
    every = F.when(F.col("__hot").isNotNull(), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    spread = table.join(hot, F.col("__key") == F.col("__hot"), "left").withColumn("__salt", F.explode(every)).drop("__hot")
    joined = dealt.join(spread, ["__key", "__salt"])
    stays = F.col("doc_id").eqNullSafe(F.col("__class")) & (F.col("__key") == F.col("__class_key"))
    return joined.select("doc_id", F.col("__class").alias("class_id"), stays.alias("stays"))


def keep_one_of_each_class(docs: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, one for each class: that of the least doc_id; repeated rows once."""
    _, table, hot = classes(docs.select("doc_id", "text"))
    kept = table.where(F.col("__key") == F.col("__class_key")).select("__key", "__rep_id")
    own = docs.select(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(docs.columns)])  # columns may have any name
    name = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    rows = spare_copies(own.withColumn("__key", text_key(F.col(name["text"]))).withColumn("__id", F.col(name["doc_id"]).cast("long")), hot)
    return rows.join(kept, "__key").where(F.col("__id").eqNullSafe(F.col("__rep_id"))).dropDuplicates(["__key"]).select(*[F.col(n).alias(c) for c, n in name.items()])
